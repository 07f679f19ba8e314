"""Toxicity: a linear classifier on character n-grams whose features are scaled by naive Bayes log-count ratios.

A text's features are the distinct byte n-grams (A-Z lowered, white space as blanks) of the lengths in `GRAMS`, hashed
into `BUCKETS`. Log-count ratios and weights are learnt in one task from at most `FIT_ROWS` labelled
texts, picked by a hash of the id, as many toxic ones as others where there are enough. Margins of three-fold
cross-validation calibrate the model's slope and intercept, and the odds of the pick are then put back. Empty and null texts have no feature and get the intercept's score. All rows are scored.
"""

from __future__ import annotations

import numpy as np
import pyarrow as pa
from pyspark.sql import Column, DataFrame
from pyspark.sql import functions as F

from onepass.llm.common import mix, slices, text_bytes
from onepass.llm.linear import fit_line, fit_logistic, sigmoid

GRAMS = (4, 7, 8)
BUCKETS = 1 << 20
FIT_ROWS = 4_000  # bound of the sample that is fitted

_FOLD = bytes(32 if c in b"\t\n\x0b\x0c\r" else c + 32 if 65 <= c <= 90 else c for c in range(256))


def gram_buckets(text: bytes, grams=GRAMS, buckets: int = BUCKETS) -> np.ndarray:
    """Distinct hashed n-grams, ascending. The text counts as having a blank at both ends."""
    if not text:
        return np.empty(0, np.int32)
    code = x = np.frombuffer(b" " + text.translate(_FOLD) + b" ", np.uint8).astype(np.uint64)
    shift = np.uint64(64 - (buckets.bit_length() - 1))
    found = [np.empty(0, np.uint64)]
    with np.errstate(over="ignore"):
        for n in range(2, min(max(grams), len(x)) + 1):
            code = (code[:-1] << np.uint64(8)) | x[n - 1 :]
            if n in grams:
                found.append(mix(code) >> shift)
    out = np.concatenate(found).astype(np.int32)
    out.sort()
    return out[np.flatnonzero(np.diff(out, prepend=-1))]


def nb_ratios(flat: np.ndarray, rows_y: np.ndarray, buckets: int, alpha: float = 1.0) -> np.ndarray:
    """log of (share of the bucket among toxic features) over (share among others), both smoothed."""
    p = np.bincount(flat, rows_y, buckets) + alpha
    q = np.bincount(flat, 1.0 - rows_y, buckets) + alpha
    return np.log((p / p.sum()) / (q / q.sum()))


def pick_labelled(labels: DataFrame, rows: int) -> tuple[DataFrame, int, int]:
    """(doc_id, y) of at most `rows` labelled ids, half of them of class 1 where there are as many, and both classes' counts."""
    counts = {r.y: r.n for r in labels.groupBy("y").agg(F.count("*").alias("n")).collect()}
    pos, neg = counts.get(1, 0), counts.get(0, 0)
    order = F.xxhash64("doc_id", F.lit("fit"))
    ones = labels.where("y = 1").orderBy(order, "doc_id").limit(rows // 2)
    others = labels.where("y = 0").orderBy(order, "doc_id").limit(rows - min(pos, rows // 2))
    return ones.union(others), pos, neg


def fit_toxicity(docs: DataFrame, labels: DataFrame, id_col: str = "doc_id", text_col: str = "text", grams=GRAMS, buckets: int = BUCKETS, fit_rows: int = FIT_ROWS, ridge: float = 1.0) -> tuple[np.ndarray, float]:
    """(bucket weights, intercept) from `labels(doc_id, y)` and the texts; (zeros, log-odds) where a class is missing."""
    chosen, pos, neg = pick_labelled(labels.select("doc_id", F.col("y").cast("int").alias("y")), fit_rows)
    if not pos or not neg:
        return np.zeros(buckets, np.float32), float(np.log((pos + 0.5) / (neg + 0.5)))
    slim = docs.select(docs[id_col].alias("doc_id"), docs[text_col].cast("string").alias("text"))
    picked = slim.join(F.broadcast(chosen), "doc_id").select("text", "y")  # at most fit_rows ids

    def features(batches):
        for batch in batches:
            for part in slices(batch):
                texts = [gram_buckets(t, grams, buckets) for t in text_bytes(part.column(0))]
                yield pa.RecordBatch.from_arrays([pa.array([t.tobytes() for t in texts], pa.binary()), part.column(1)], ["f", "y"])

    def fit(batches):
        parts, ys, sizes = [], [], []
        for batch in batches:
            for part in slices(batch, 64):
                parts.append(np.frombuffer(b"".join(part.column(0).to_pylist()), np.int32))
                sizes += [len(x) // 4 for x in part.column(0).to_pylist()]
                ys += part.column(1).to_pylist()
        y = np.array(ys, np.float64)
        if not 0 < y.sum() < len(y):
            return
        sizes = np.array(sizes)
        flat, starts = np.concatenate(parts), np.concatenate([[0], np.cumsum(sizes)])
        del parts

        def model(rows):
            if len(rows) == len(y):
                f, at = flat, starts
            else:
                f, at = np.concatenate([flat[starts[i] : starts[i + 1]] for i in rows]), np.concatenate([[0], np.cumsum(sizes[rows])])
            ratio = nb_ratios(f, np.repeat(y[rows], sizes[rows]), buckets)
            return fit_logistic(f, at, y[rows], ratio, None, ridge, 25)

        # Rows come in a fixed order, so folds by place are fixed, too; each class is dealt out evenly.
        fold, margin = np.empty(len(y), int), np.zeros(len(y))
        for c in (0, 1):
            fold[y == c] = np.arange((y == c).sum()) % 3
        for k in range(3):
            away = np.flatnonzero(fold == k)
            if 0 < y[fold != k].sum() < (fold != k).sum():
                w, b = model(np.flatnonzero(fold != k))
                margin[away] = [b + w[flat[starts[i] : starts[i + 1]]].sum() for i in away]
        slope, shift = fit_line(margin[:, None], y)
        weights, bias = model(np.arange(len(y)))
        weights, bias = weights * slope, slope * bias + shift
        bias += np.log(pos / neg) - np.log(y.sum() / (len(y) - y.sum()))
        yield pa.RecordBatch.from_arrays([pa.array([weights.astype("<f4").tobytes()], pa.binary()), pa.array([bias])], ["w", "b"])

    # A fixed order makes the fit repeatable; the sample is bounded, so one task may hold it.
    got = picked.mapInArrow(features, "f binary, y int").repartition(1).sortWithinPartitions("y", "f").mapInArrow(fit, "w binary, b double").collect()
    if not got:
        return np.zeros(buckets, np.float32), float(np.log(pos / neg))
    return np.frombuffer(got[0].w, "<f4").copy(), got[0].b


def score_toxicity(docs: DataFrame, model: tuple[np.ndarray, float], id_col: str = "doc_id", text_col: str = "text", grams=GRAMS) -> DataFrame:
    """doc_id, score: one row per row of `docs`. The model is a fixed megabyte, sent with the task."""
    weights, bias = model
    shared = docs.sparkSession.sparkContext.broadcast((weights, bias))
    buckets = len(weights)

    def run(batches):
        w, b = shared.value
        for batch in batches:
            for part in slices(batch):
                raw = [b + float(w[gram_buckets(t, grams, buckets)].sum(dtype=np.float64)) for t in text_bytes(part.column(1))]
                yield pa.RecordBatch.from_arrays([part.column(0), pa.array(sigmoid(raw) if raw else [], pa.float64())], ["doc_id", "score"])

    return docs.select(docs[id_col].cast("long").alias("doc_id"), docs[text_col].cast("string").alias("text")).mapInArrow(run, "doc_id long, score double")


def held_out(doc_id: Column, folds: int = 5) -> Column:
    return F.crc32(doc_id.cast("string")) % folds == 0


def op3_toxicity(spark, sf_dir: str) -> DataFrame:
    """Scores of all `documents`, learnt from `labels.toxic` of the rows that are not held out."""
    docs = spark.read.parquet(f"{sf_dir}/documents.parquet")
    labels = spark.read.parquet(f"{sf_dir}/labels.parquet").where(F.col("toxic").isin(0, 1))
    y = labels.groupBy("doc_id").agg(F.max("toxic").cast("int").alias("y"))
    scored = score_toxicity(docs, fit_toxicity(docs, y.where(~held_out(F.col("doc_id")))))
    return scored.select("doc_id", F.coalesce(held_out(F.col("doc_id")), F.lit(False)).alias("held_out"), "score", F.when(F.col("score") >= 0.5, 1).otherwise(0).alias("predicted"))
