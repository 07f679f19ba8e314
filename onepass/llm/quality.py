"""Quality: co-training of a text-content classifier and a page-metadata classifier that teach each other.

View A sees only the text (shares of symbols, repeats, letters, lines ..., each cut at quantiles); view B sees only
metadata (source, language, recorded length). Both start from labelled rows. In each of `ROUNDS` rounds each view scores
all unlabelled rows, and the `TEACH_ROWS` it is surest of become training rows of the other view alone; they are found
task by task, each of which hands on no more than its own surest. Then each view is calibrated, and their odds are
combined, on a part of the labelled rows that trained neither. The bound of the fit is `FIT_ROWS` labelled rows, picked by
a hash of the id; quantiles are those of all rows, and every row is scored.
Null texts are empty; null metadata is a value of its own; without both classes among the labels every score is the
share of good labels (0.5 without labels).
"""

from __future__ import annotations

import numpy as np
import pyarrow as pa
from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from onepass.llm.common import Scratch, slices, text_bytes, words_of
from onepass.llm.linear import fit_line, fit_logistic, sigmoid

FIT_ROWS = 6_000
TEACH_ROWS = 450  # of each view in each round, both classes in the proportion of the labels
ROUNDS = 3
SURE = 0.95  # a view teaches a row to the other when its own probability is beyond this or its opposite
BINS = 12
META_BUCKETS = 512
_SYMBOL = np.zeros(256, bool)
_SYMBOL[list(b"#$%&*+/<=>@[\\]^_`{|}~!")] = True
_STATS = 14


def content_stats(text: bytes) -> list[float]:
    """Fourteen numbers of a text, every one defined for the empty text."""
    words = words_of(text)
    n = len(words)
    if not n:
        return [0.0] * _STATS
    raw = np.frombuffer(text, np.uint8)
    size = len(raw)
    upper = int(((raw >= 65) & (raw <= 90)).sum())
    lower = int(((raw >= 97) & (raw <= 122)).sum())
    counts: dict[bytes, int] = {}
    get = counts.get
    for w in words:
        counts[w] = get(w, 0) + 1
    lines = text.split(b"\n")
    same_next = sum(map(bytes.__eq__, words, words[1:]))
    pairs = len(set(zip(words, words[1:])))
    return [
        np.log1p(n),
        len(counts) / n,
        max(counts.values()) / n,
        same_next / n,
        pairs / max(1, n - 1),
        float(_SYMBOL[raw].sum()) / size,
        size / n,
        upper / max(1, upper + lower),
        float(((raw >= 48) & (raw <= 57)).sum()) / size,
        text.count(b"|") / n,
        text.count(b"!") / n,
        (text.count(b".") + text.count(b",")) / n,
        len(set(lines)) / len(lines),
        len(lines) / n,
    ]


def _bucket(value: str) -> int:
    import zlib

    return zlib.crc32(value.encode()) % META_BUCKETS


def meta_features(source, lang, n_chars) -> list[int]:
    size = "null" if n_chars is None else str(int(np.log2(max(1, n_chars)) * 2))
    return sorted({_bucket(f"source={source}"), _bucket(f"lang={lang}"), _bucket(f"size={size}"), _bucket(f"lang={lang}&size={size}")})


def binned(stats: np.ndarray, edges: np.ndarray) -> np.ndarray:
    """One feature per number: which of its quantile bins it falls in."""
    return np.stack([np.searchsorted(edges[j], stats[:, j], side="right") + j * (BINS + 1) for j in range(stats.shape[1])], axis=1)


class View:
    """A calibrated logistic model on one-hot features; rows are lists of feature numbers."""

    def __init__(self, size: int, ridge: float):
        self.size, self.ridge, self.w, self.b = size, ridge, np.zeros(size), 0.0

    def fit(self, rows: list, y: np.ndarray, weight: np.ndarray) -> None:
        sizes = np.array([len(r) for r in rows])
        flat = np.concatenate([np.asarray(r, np.int64) for r in rows])
        self.w, self.b = fit_logistic(flat, np.concatenate([[0], np.cumsum(sizes)]), y, np.ones(self.size), weight, self.ridge, 80)

    def margin(self, rows: list) -> np.ndarray:
        return np.array([self.b + self.w[np.asarray(r, np.int64)].sum() for r in rows])


FEATURES = "doc_id long, stats array<double>, source string, lang string, n_chars long"


def quality_features(docs: DataFrame) -> DataFrame:
    """doc_id, stats, source, lang, n_chars: what both views see of each row."""

    def run(batches):
        for batch in batches:
            for part in slices(batch):
                stats = [content_stats(t) for t in text_bytes(part.column(1))]
                yield pa.RecordBatch.from_arrays([part.column(0), pa.array(stats, pa.list_(pa.float64())), *(part.column(i) for i in (2, 3, 4))], ["doc_id", "stats", "source", "lang", "n_chars"])

    kinds = (("doc_id", "long"), ("text", "string"), ("source", "string"), ("lang", "string"), ("n_chars", "long"))
    return docs.select(*[docs[c].cast(kind).alias(c) for c, kind in kinds]).mapInArrow(run, FEATURES)


def _stats(column) -> np.ndarray:
    return np.array(column.to_pylist(), float).reshape(-1, _STATS)


def surest(unlabelled: DataFrame, views: dict, edges: np.ndarray, counts: dict) -> list:
    """Rows (teacher, label, p, order, stats, source, lang, n_chars) that each view is surest of, `counts[label]` each.

    A task keeps its surest alone; about sqrt(tasks) tasks merge what they kept, and one task merges those.
    """
    spark = unlabelled.sparkSession
    shared = spark.sparkContext.broadcast((views["a"].w, views["a"].b, views["b"].w, views["b"].b, edges))
    schema = "teacher string, label int, p double, order long, stats array<double>, source string, lang string, n_chars long"
    names = [c.split()[0] for c in schema.split(", ")]

    def best(rows: list) -> list:
        out = []
        for teacher in "ab":
            for label, sign in ((1, -1), (0, 1)):
                own = sorted((r for r in rows if r[0] == teacher and r[1] == label), key=lambda r: (sign * r[2], r[3]))
                out += own[: counts[label]]
        return out

    def batch_of(rows: list) -> pa.RecordBatch:
        kinds = (pa.string(), pa.int32(), pa.float64(), pa.int64(), pa.list_(pa.float64()), pa.string(), pa.string(), pa.int64())
        return pa.RecordBatch.from_arrays([pa.array(c, t) for c, t in zip(list(zip(*rows)) or [[]] * 8, kinds)], names)

    def score(batches):
        aw, ab, bw, bb, cuts = shared.value
        rows: list = []
        for batch in batches:
            if not batch.num_rows:
                continue
            stats, order = _stats(batch.column(1)), batch.column(5).to_numpy()
            metas = list(zip(*(batch.column(i).to_pylist() for i in (2, 3, 4))))
            pa_, pb = sigmoid(aw[binned(stats, cuts)].sum(axis=1) + ab), sigmoid(np.array([bw[meta_features(*m)].sum() for m in metas]) + bb)
            for teacher, p in (("a", pa_), ("b", pb)):
                for label, sign in ((1, -1), (0, 1)):
                    sure = np.flatnonzero(p >= SURE if label else p <= 1 - SURE)
                    for i in sure[np.lexsort((order[sure], sign * p[sure]))][: counts[label]].tolist():
                        rows.append((teacher, label, float(p[i]), int(order[i]), stats[i].tolist(), *metas[i]))
            rows = best(rows)
        yield batch_of(rows)

    def merge(batches):
        yield batch_of(best([r for b in batches for r in zip(*(c.to_pylist() for c in b.columns))]))

    found = unlabelled.mapInArrow(score, schema)
    tasks = unlabelled.rdd.getNumPartitions()
    if tasks > 64:
        found = found.repartition(int(np.sqrt(tasks)) + 1).mapInArrow(merge, schema)
    return [tuple(r) for r in found.repartition(1).mapInArrow(merge, schema).collect()]  # at most 2 * TEACH_ROWS


def co_train(labelled: list, edges: np.ndarray, teach, rounds: int = ROUNDS) -> dict:
    """The fitted model of rows (stats, metadata features, y). teach(views, share) gives the unlabelled rows to learn in a
    round, as (teacher, label, key, stats, metadata features). Every fifth labelled row is kept for calibration."""
    y = np.array([r[2] for r in labelled], float)
    fold = np.arange(len(y)) % 5 == 4
    train, keep = np.flatnonzero(~fold), np.flatnonzero(fold)
    a_rows, b_rows = list(binned(np.array([r[0] for r in labelled]), edges)), [r[1] for r in labelled]
    views = {"a": View(_STATS * (BINS + 1), 1.0), "b": View(META_BUCKETS, 3.0)}
    taught: dict[str, dict] = {"a": {}, "b": {}}

    def fit(name, rows):
        extra = [taught[name][k] for k in sorted(taught[name])]
        views[name].fit([*(rows[i] for i in train), *(x for x, _ in extra)], np.concatenate([y[train], [label for _, label in extra]]), np.concatenate([np.ones(len(train)), np.full(len(extra), 0.3)]))

    for step in range(rounds + 1):
        fit("a", a_rows), fit("b", b_rows)
        if step == rounds:
            break
        for teacher, label, key, stats, meta in teach(views, y[train].mean()):
            pupil = "b" if teacher == "a" else "a"
            taught[pupil][key] = (meta if pupil == "b" else binned(np.array([stats]), edges)[0], float(label))
    a, b = views["a"], views["b"]
    cal = keep if 0 < y[keep].sum() < len(keep) else train
    out = {"edges": edges, "aw": a.w, "ab": a.b, "bw": b.w, "bb": b.b}
    ma, mb, yc = a.margin([a_rows[i] for i in cal]), b.margin([b_rows[i] for i in cal]), y[cal]
    out["ca"], out["cb"] = fit_line(ma[:, None], yc), fit_line(mb[:, None], yc)
    both = np.stack([out["ca"][0] * ma + out["ca"][1], out["cb"][0] * mb + out["cb"][1]], axis=1)
    out["c"] = fit_line(both, yc)
    return out


def fit_quality(docs: DataFrame, labels: DataFrame, fit_rows: int = FIT_ROWS, teach_rows: int = TEACH_ROWS, features: DataFrame | None = None, scratch: Scratch | None = None) -> dict | float:
    """The model, or the share of good labels where they lack a class. `labels(doc_id, quality)`. features: the written
    `quality_features` of docs, if they are there already."""
    y = labels.where(F.col("quality").isin(0, 1)).groupBy(F.col("doc_id").alias("y_id")).agg(F.max("quality").cast("double").alias("y"))
    counted = y.agg(F.count("*").alias("n"), F.sum("y").alias("s")).first()
    if not counted.n or not 0 < counted.s < counted.n:
        return (counted.s / counted.n) if counted.n else 0.5
    if features is None:
        features = (scratch or Scratch(docs.sparkSession)).table(quality_features(docs))
    order = F.xxhash64("y_id", F.lit("quality"))
    chosen = y.orderBy(order, "y_id").limit(fit_rows)  # the bound of the fit
    rows = features.join(F.broadcast(chosen), F.col("doc_id") == F.col("y_id")).orderBy("doc_id", "stats").collect()
    if not 0 < sum(r.y for r in rows) < len(rows):
        return counted.s / counted.n
    probs = [i / (BINS + 1) for i in range(1, BINS + 1)]
    cuts = features.agg(*[F.percentile_approx(F.get("stats", F.lit(j)), probs, 10_000).alias(f"q{j}") for j in range(_STATS)]).first()
    edges = np.array([cuts[f"q{j}"] for j in range(_STATS)])
    ordered = features.join(y.select("y_id"), F.col("doc_id") == F.col("y_id"), "left_anti").withColumn("order", F.xxhash64("doc_id", "stats"))

    def teach(views, share):
        counts = {1: max(1, int(teach_rows * share)), 0: max(1, int(teach_rows * (1 - share)))}
        return [(r[0], r[1], r[3], r[4], meta_features(*r[5:])) for r in surest(ordered, views, edges, counts)]

    return co_train([(r.stats, meta_features(r.source, r.lang, r.n_chars), r.y) for r in rows], edges, teach)


def _apply(m: dict | float, stats: np.ndarray, metas: list) -> tuple[np.ndarray, np.ndarray, np.ndarray]:
    """Calibrated chances of good quality by content, by metadata and by both."""
    if isinstance(m, float):
        return tuple(np.full(len(metas), m) for _ in range(3))
    ma = m["aw"][binned(stats, m["edges"])].sum(axis=1) + m["ab"]
    mb = np.array([m["bw"][meta_features(*r)].sum() for r in metas]) + m["bb"]
    la, lb = (c[0] * np.clip(x, -30, 30) + c[1] for c, x in ((m["ca"], ma), (m["cb"], mb)))
    return sigmoid(la), sigmoid(lb), sigmoid(m["c"][0] * np.clip(la, -30, 30) + m["c"][1] * np.clip(lb, -30, 30) + m["c"][2])


def score_features(features: DataFrame, model: dict | float) -> DataFrame:
    """doc_id, p_content, p_metadata, score: one row per row of `features`."""
    shared = features.sparkSession.sparkContext.broadcast(model)

    def run(batches):
        for batch in batches:
            if batch.num_rows:
                found = _apply(shared.value, _stats(batch.column(1)), list(zip(*(batch.column(i).to_pylist() for i in (2, 3, 4)))))
                yield pa.RecordBatch.from_arrays([batch.column(0), *(pa.array(x, pa.float64()) for x in found)], ["doc_id", "p_content", "p_metadata", "score"])

    return features.mapInArrow(run, "doc_id long, p_content double, p_metadata double, score double")


def score_quality(docs: DataFrame, model: dict | float, carry: list[str] | None = None) -> DataFrame:
    """doc_id, p_content, p_metadata, score: one row per row of `docs`. `carry`: columns of `docs` to bring instead of doc_id alone."""
    from pyspark.sql.types import DoubleType, StructField, StructType

    shared = docs.sparkSession.sparkContext.broadcast(model)
    carry = ["doc_id"] if carry is None else carry
    extra = len(carry)

    def run(batches):
        m = shared.value
        for batch in batches:
            for part in slices(batch):
                if not part.num_rows:
                    continue
                stats = np.array([content_stats(t) for t in text_bytes(part.column(extra))]).reshape(-1, _STATS)
                found = _apply(m, stats, list(zip(*(part.column(extra + i).to_pylist() for i in (1, 2, 3)))))
                yield pa.RecordBatch.from_arrays([*part.columns[:extra], *(pa.array(x, pa.float64()) for x in found)], [*carry, "p_content", "p_metadata", "score"])

    schema = StructType([docs.schema[c] for c in carry] + [StructField(c, DoubleType()) for c in ("p_content", "p_metadata", "score")])
    used = [docs[c].cast(kind).alias(f"_{c}") for c, kind in (("text", "string"), ("source", "string"), ("lang", "string"), ("n_chars", "long"))]
    return docs.select(*[docs[c] for c in carry], *used).mapInArrow(run, schema)


def op10_quality_classifier(spark, sf_dir: str) -> DataFrame:
    """Scores of all `documents`; kept where the score is at least 0.5."""
    docs = spark.read.parquet(f"{sf_dir}/documents.parquet")
    features = Scratch(spark).table(quality_features(docs))
    model = fit_quality(docs, spark.read.parquet(f"{sf_dir}/labels.parquet"), features=features)
    return score_features(features, model).withColumn("kept", F.col("score") >= 0.5)
