"""Substring dedup of paragraphs: MinHash banding tuned for recall, exact Jaccard on colliding units, components.

Every word of a text is in some unit, of two kinds that are compared among themselves only:

* paragraphs: lines (between line feeds) of `MIN_WORDS` words or more, as wholes;
* segments: each line is cut into stretches of words at places that the words themselves decide (a place is a cut where
  the hash of the words on its two sides is the smallest within `REACH` words either way), so a passage that stands in
  different lines, at any place in them, is cut alike. A line of up to 2 * REACH + 1 words is one segment.

Units whose sets of five-word shingles (of all words, where there are fewer) have a Jaccard similarity of 0.8 or more are
linked; linked ones are a component, and one with two members or more is repeated. Repeated segments count only in runs
of neighbours, across lines, that have `MIN_WORDS` words or more together. Of each component the first unit, in the order
of (doc_id, place), is the one to stay and the others are copies to remove. Segments of paragraphs that go as copies
go with them: they are neither first nor copy, so what is kept of a passage is not itself lost.

Null and empty texts and lines without words have no unit. A null doc_id comes before all others. Rows that share doc_id
and text are one document; rows that share only the doc_id are not.
"""

from __future__ import annotations

import re

import numpy as np
import pyarrow as pa
from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from onepass.llm.common import _LOWER, Scratch, bitmap, in_bitmap, mix, shingle_hashes, slices, tasks, text_bytes, worker_cache
from onepass.llm.minhash import Signer, link_classes, tune_bands

MIN_WORDS = 20
REACH = 8
SHINGLE = 5
ROWS = 2
MISS = 5e-4  # a pair at exactly the threshold shares no band with at most this probability; equal units always do
WORD_CACHE = 200_000
FLUSH = 1 << 20  # band keys that a task holds before it sends them on
WIDTHS = (5, 7)  # bytes of a class and of a band key on their way; the bucket says the four bits above them

# The hash of two neighbouring words p and q, of 31 bits each, is (p * A + q * B) % M; a prime M
CUT_A, CUT_B, CUT_M = 1_103_515_245, 334_214_467, 2_147_483_647


class WordNumbers(dict):
    """word bytes -> first eight bytes of its MD5 (which SQL has, too); forgets everything once it is full."""

    def __missing__(self, word: bytes) -> int:
        import hashlib

        if len(self) >= WORD_CACHE:
            self.clear()
        got = self[word] = int.from_bytes(hashlib.md5(word).digest()[:8], "little")
        return got


class Layout:
    """Words of some texts one behind the other, and their units: arrays text, line, number (0: paragraph, else the
    segment's in its line), ordinal (the segment's in its text), lo and hi (words)."""

    def __init__(self, texts: list[bytes], ids: WordNumbers):
        from itertools import chain

        lines = [(i, j, words) for i, t in enumerate(texts) for j, x in enumerate(t.translate(_LOWER).split(b"\n")) if (words := x.split())]
        size = np.array([len(x[2]) for x in lines], np.int64)
        total = int(size.sum())
        self.words = np.fromiter(map(ids.__getitem__, chain.from_iterable(x[2] for x in lines)), np.uint64, total)
        start = np.cumsum(size) - size
        cuts = np.sort(np.concatenate([start, self._cuts(size, start)]))
        of = np.repeat(np.arange(len(lines)), size)[cuts] if total else cuts
        text, line = (np.array([x[k] for x in lines], np.int64) for k in (0, 1))
        whole = np.flatnonzero(size >= MIN_WORDS)
        nth = np.arange(len(cuts))
        own, first = text[of], np.flatnonzero(np.diff(of, prepend=-1))
        number = nth - np.repeat(first, np.diff(np.append(first, len(cuts)))) + 1
        head = np.flatnonzero(np.diff(own, prepend=-1))
        ordinal = nth - np.repeat(head, np.diff(np.append(head, len(cuts))))
        none = np.zeros(len(whole), np.int64)
        self.text, self.line = np.concatenate([text[whole], own]), np.concatenate([line[whole], line[of]])
        self.number, self.ordinal = np.concatenate([none, number]), np.concatenate([none, ordinal])
        self.lo, self.hi = np.concatenate([start[whole], cuts]), np.concatenate([start[whole] + size[whole], np.append(cuts[1:], total)[: len(cuts)]])
        self.shingles = shingle_hashes(self.words, SHINGLE) if total >= SHINGLE else np.empty(0, np.uint64)

    def _cuts(self, size: np.ndarray, start: np.ndarray) -> np.ndarray:
        """Words that a segment begins with within a line: their pair's hash is below those of REACH places before and
        not above those of REACH places behind, all within the line."""
        long = size > 2 * REACH + 1
        if not long.any():
            return np.empty(0, np.int64)
        p = (self.words & np.uint64(0x7FFFFFFF)).astype(np.int64)
        key = np.zeros(len(p), np.int64)
        key[1:] = (p[:-1] * CUT_A + p[1:] * CUT_B) % CUT_M
        inner = size[long] - 2 * REACH - 1
        at = np.repeat(start[long] + REACH + 1 - (np.cumsum(inner) - inner), inner) + np.arange(int(inner.sum()))
        for j in range(1, REACH + 1):
            at = at[key[at] < key[at - j]]
            at = at[key[at] <= key[at + j]]
        return at

    def _reduce(self, what, values: np.ndarray, few: np.ndarray) -> np.ndarray:
        """`what.reduceat` of each unit's shingle values; those of units of fewer words are one value each, in `few`."""
        out = np.empty(len(self.lo), values.dtype)
        short = self.hi - self.lo < SHINGLE
        out[short] = few
        lo, hi = self.lo[~short], self.hi[~short] - SHINGLE + 1
        if len(lo):
            out[~short] = what.reduceat(np.append(values, values[:1]), np.ravel(np.column_stack([lo, hi])))[::2]
        return out

    def few(self) -> np.ndarray:
        """Hash of all words of each unit of fewer than SHINGLE words, in order."""
        size = self.hi - self.lo
        out = np.zeros(len(size), np.uint64)
        for k in range(1, SHINGLE):
            at = np.flatnonzero(size == k)
            if len(at):
                out[at] = shingle_hashes(self.words, k)[self.lo[at]]
        return out[size < SHINGLE]

    def classes(self) -> np.ndarray:
        """[units, 2]: 128 bits of the bag of a unit's shingles and its kind; equal bags are equal sets."""
        few, kind = self.few(), mix((self.number > 0).astype(np.uint64) + np.uint64(7))
        with np.errstate(over="ignore"):
            return np.column_stack([mix(self._reduce(np.add, mix(self.shingles + np.uint64(s)), mix(few + np.uint64(s))) * np.uint64(0x9E3779B97F4A7C15) + kind) for s in (11, 23)])

    def minima(self, signer: Signer) -> np.ndarray:
        x, few = (self.shingles >> np.uint64(32)).astype(np.uint32), (self.few() >> np.uint64(32)).astype(np.uint32)
        return np.column_stack([self._reduce(np.minimum, x * a + b, few * a + b) for a, b in zip(signer.a, signer.b)])

    def keys(self, minima: np.ndarray, signer: Signer) -> np.ndarray:
        """[units, bands] as unsigned numbers; those of paragraphs and segments differ."""
        keys = signer.band_keys(minima)
        kind = mix((self.number > 0).astype(np.uint64) + np.uint64(3))
        return mix(keys ^ kind[:, None])

    def sets(self, units: np.ndarray) -> tuple[np.ndarray, np.ndarray]:
        """(flat, ends): the sets of the units, one behind the other."""
        size = np.maximum(self.hi[units] - self.lo[units] - SHINGLE + 1, 1)
        owner = np.repeat(np.arange(len(units)), size)
        at = np.arange(int(size.sum())) - np.repeat(np.cumsum(size) - size - self.lo[units], size)
        short = (self.hi - self.lo < SHINGLE)[units]
        of = np.cumsum(self.hi - self.lo < SHINGLE) - 1  # a short unit's place among the short ones
        flat = np.zeros(len(owner), np.uint64)
        plain = ~short[owner]
        flat[plain] = self.shingles[at[plain]]
        if short.any():
            flat[~plain] = self.few()[of[units[short]]]
        order = np.lexsort((flat, owner))
        flat, owner = flat[order], owner[order]
        new = np.ones(len(flat), bool)
        new[1:] = (flat[1:] != flat[:-1]) | (owner[1:] != owner[:-1])
        return flat[new], np.searchsorted(owner[new], np.arange(len(units) + 1))


def _wanted_keys(docs: DataFrame, signer: Signer, scratch: Scratch) -> tuple[np.ndarray, np.ndarray]:
    """Bitmaps, of at most 32 MB each, of the classes that have several members and of the band keys of several classes.

    Only 44 bits of a hash and 16 of a class travel, packed by hash into buckets, and what a task meets again is sent
    once, so a very common unit costs a few bytes a task. What passes by chance is dropped by the exact counts later.
    """
    bits = int(np.clip(np.ceil(np.log2(16 * tasks(docs.sparkSession))), 6, 20))

    def send(batches):
        ids = worker_cache("numbers", WordNumbers)
        held: list[list[np.ndarray]] = [[], []]
        count = 0

        def flush():
            rows = [[], [], []]
            for kind, parts in enumerate(held):
                x = np.sort(np.concatenate(parts)) if parts else np.empty(0, np.uint64)
                parts.clear()
                new = np.ones(len(x), bool)
                new[1:] = x[1:] != x[:-1]
                if kind == 0:  # a class that a task meets twice is sent twice
                    new[1:2] = True
                    new[2:] |= x[2:] != x[:-2]
                x = x[new]
                low = 20 if kind == 0 else 4
                bucket = (x >> np.uint64(64 - bits)).astype(np.int64)
                edge = np.flatnonzero(np.diff(bucket, prepend=-1))
                body = (x >> np.uint64(low)).astype("<u8").view(np.uint8).reshape(-1, 8)[:, : WIDTHS[kind]]
                for a, b in zip(edge.tolist(), [*edge[1:].tolist(), len(x)]):
                    rows[0].append(int(bucket[a])), rows[1].append(kind), rows[2].append(body[a:b].tobytes())
            return pa.RecordBatch.from_arrays([pa.array(rows[0], pa.int64()), pa.array(rows[1], pa.int32()), pa.array(rows[2], pa.binary())], ["bucket", "kind", "body"])

        for batch in batches:
            for part in slices(batch):
                at = Layout(text_bytes(part.column(0)), ids)
                if not len(at.lo):
                    continue
                classes, keys = at.classes()[:, 0], at.keys(at.minima(signer), signer)
                held[0].append(classes & ~np.uint64((1 << 20) - 1))
                # The class's 16 bits take the place of the lowest of the key's.
                held[1].append(((keys & ~np.uint64((1 << 20) - 1)) | ((classes & np.uint64(0xFFFF)) << np.uint64(4))[:, None]).ravel())
                count += keys.size
                if count >= FLUSH:
                    yield flush()
                    count = 0
        yield flush()

    def meet(batches):
        name, parts = None, []

        def judge():
            kind, raw = name[1], b"".join(parts)
            width = WIDTHS[kind]
            x = np.zeros((len(raw) // width, 8), np.uint8)
            x[:, :width] = np.frombuffer(raw, np.uint8).reshape(-1, width)
            x = x.view("<u8").ravel().astype(np.uint64) << np.uint64(20 if kind == 0 else 4)
            x = np.sort(x | (np.uint64(name[0] >> (bits - 4)) << np.uint64(60)))
            if kind == 1:
                x = np.unique(x) & ~np.uint64((1 << 20) - 1)
            again = np.unique(x[1:][x[1:] == x[:-1]])
            return pa.RecordBatch.from_arrays([pa.array(np.full(len(again), kind, np.int32)), pa.array(again.view(np.int64))], ["kind", "h"])

        for batch in batches:
            for key in zip(*(c.to_pylist() for c in batch.columns)):
                if name is not None and key[:2] != name:
                    yield judge()
                    parts = []
                name = key[:2]
                parts.append(key[2])
        if parts:
            yield judge()

    sent = docs.select("text").mapInArrow(send, "bucket long, kind int, body binary")
    dealt = sent.repartition(F.col("bucket")).sortWithinPartitions("bucket", "kind")
    again = scratch.table(dealt.mapInArrow(meet, "kind int, h long"))
    out = []
    for kind in (0, 1):
        own = again.where(F.col("kind") == kind).select("h")
        out.append(bitmap(own, int(np.clip(np.ceil(np.log2(64 * max(1, own.count()))), 16, 28))))
    scratch.drop(again)
    return out[0], out[1]


def _signed(docs: DataFrame, signer: Signer, scratch: Scratch) -> DataFrame:
    """doc_id, row_key, line, number, ordinal, words, c1, c2 and, where a band key may be shared with another class, n,
    bands (those keys), bits and shingles: units that may be repeated."""
    classes_of, keys_of = (docs.sparkSession.sparkContext.broadcast(x) for x in _wanted_keys(docs, signer, scratch))

    def run(batches):
        ids, often, shared = worker_cache("numbers", WordNumbers), classes_of.value, keys_of.value
        for batch in batches:
            for part in slices(batch):
                at = Layout(text_bytes(part.column(2)), ids)
                if not len(at.lo):
                    continue
                classes = at.classes()
                minima = at.minima(signer)
                keys = at.keys(minima, signer)
                hit = in_bitmap(shared, keys.ravel()).reshape(keys.shape)
                some = hit.any(axis=1)
                keep = np.flatnonzero(some | in_bitmap(often, classes[:, 0]))
                some = some[keep]
                near = keep[some]
                flat, ends = at.sets(near)
                _, bits = signer.keys_and_bits(minima[near])
                size = np.zeros(len(keep), np.int64)
                size[some] = np.diff(ends)
                nothing = pa.array(~some)

                def lists(values: np.ndarray, counts: np.ndarray) -> pa.Array:
                    every = np.zeros(len(keep), np.int64)
                    every[some] = counts
                    return pa.ListArray.from_arrays(pa.array(np.concatenate([[0], np.cumsum(every)]).astype(np.int32)), pa.array(values.view(np.int64)), mask=nothing)

                own = pa.array(at.text[keep])
                yield pa.RecordBatch.from_arrays(
                    [part.column(0).take(own), part.column(1).take(own), *(pa.array(x[keep]) for x in (at.line, at.number, at.ordinal, at.hi - at.lo)), *(pa.array(classes[keep, k].view(np.int64)) for k in (0, 1)), pa.array(size),
                     lists(keys[near][hit[near]], hit[near].sum(axis=1)), lists(bits.ravel(), np.full(len(near), bits.shape[1])), lists(flat, np.diff(ends))],
                    ["doc_id", "row_key", "line", "number", "ordinal", "words", "c1", "c2", "n", "bands", "bits", "shingles"],
                )

    return scratch.table(docs.mapInArrow(run, "doc_id long, row_key long, line long, number long, ordinal long, words long, c1 long, c2 long, n long, bands array<long>, bits array<long>, shingles array<long>"))


def repeated_paragraphs(docs: DataFrame, id_col: str = "doc_id", text_col: str = "text", num: int = 80, den: int = 100, miss: float = MISS, scratch: Scratch | None = None) -> DataFrame:
    """One row for each repeated unit: doc_id, row_key (of the text), paragraph (line number from 0), segment (0: the
    whole line), n_words, c1 and c2 (its component), first (whether it stays) and keeper_doc_id, keeper_paragraph,
    keeper_segment (the component's first unit). Units that are not first are the copies to remove."""
    scratch = scratch or Scratch(docs.sparkSession)
    signer = Signer(tune_bands(num / den, miss, ROWS), ROWS)
    text = docs[text_col].cast("string")
    slim = docs.select(docs[id_col].cast("long").alias("doc_id"), F.xxhash64(text).alias("row_key"), text.alias("text"))
    signed = _signed(slim, signer, scratch)
    near = signed.where("n > 0").groupBy("c1", "c2").agg(F.first(F.struct("n", "bands", "bits", "shingles")).alias("s"))
    near = scratch.table(near.select(F.col("c1").alias("id"), "c1", "c2", "s.n", "s.bands", "s.bits", "s.shingles"))
    linked = link_classes(near.drop("shingles"), lambda wanted: near.select("c1", "c2", "shingles").join(wanted, ["c1", "c2"], "left_semi"), num, den, signer.bands * signer.rows, scratch)
    scratch.drop(near)
    place = ["doc_id", "row_key", "line", "number"]
    named = signed.select(*place, "ordinal", "words", "c1", "c2").join(linked.withColumnRenamed("id", "c1"), "c1", "left")
    named = named.select(*place, "ordinal", "words", F.coalesce("component", "c1").alias("c1"), F.when(F.col("component").isNull(), F.col("c2")).otherwise(0).alias("c2")).dropDuplicates(place)
    again = named.groupBy("c1", "c2").agg(F.count("*").alias("m")).where("m > 1").select("c1", "c2")
    units = scratch.table(named.join(again, ["c1", "c2"]))
    scratch.drop(signed)

    def first_of(rows: DataFrame) -> DataFrame:
        return rows.groupBy("c1", "c2").agg(F.min(F.struct(*place)).alias("keeper"))

    def marked(rows: DataFrame, firsts: DataFrame) -> DataFrame:
        is_first = F.col("doc_id").eqNullSafe(F.col("keeper.doc_id")) & (F.struct(*place[1:]) == F.struct(*[f"keeper.{c}" for c in place[1:]]))
        return rows.join(firsts, ["c1", "c2"]).select(*place, "words", "c1", "c2", "keeper", is_first.alias("first"))

    wholes = units.where("number = 0")
    wholes = scratch.table(marked(wholes, first_of(wholes)))
    # Runs of repeated neighbours: the difference of a segment's ordinal and its rank is the same along a run.
    from pyspark.sql import Window

    by_text = Window.partitionBy("doc_id", "row_key")
    runs = units.where("number > 0").withColumn("run", F.col("ordinal") - F.row_number().over(by_text.orderBy("ordinal")))
    gone = wholes.where("not first").select(F.col("doc_id").alias("gone_id"), F.col("row_key").alias("gone_key"), F.col("line").alias("gone_line"))
    lost = F.col("doc_id").eqNullSafe(F.col("gone_id")) & (F.col("row_key") == F.col("gone_key")) & (F.col("line") == F.col("gone_line"))
    parts = runs.withColumn("together", F.sum("words").over(Window.partitionBy("doc_id", "row_key", "run"))).join(gone, lost, "left_anti")
    parts = scratch.table(parts)
    parts = marked(parts.where(F.col("together") >= MIN_WORDS), first_of(parts))
    out = wholes.union(parts)
    return out.select(
        "doc_id", "row_key", F.col("line").alias("paragraph"), F.col("number").alias("segment"), F.col("words").alias("n_words"), "c1", "c2", "first",
        F.col("keeper.doc_id").alias("keeper_doc_id"), F.col("keeper.line").alias("keeper_paragraph"), F.col("keeper.number").alias("keeper_segment"),
    )


_WORD = re.compile(rb"[^\x20\x09-\x0d]+")


def without(text: str, gone: set[tuple[int, int]]) -> str:
    """The text without the units (line, number) in `gone`; a line whose every segment goes, goes as a line."""
    raw = text.encode()
    lines = raw.split(b"\n")
    at = Layout([raw], WordNumbers())
    segments: dict[int, list[int]] = {}
    base: dict[int, int] = {}
    for line, number, lo in zip(at.line.tolist(), at.number.tolist(), at.lo.tolist()):
        if number:
            base.setdefault(line, lo)
            segments.setdefault(line, []).append(lo - base[line])
    out = []
    for i, line in enumerate(lines):
        if (i, 0) in gone:
            continue
        own = segments.get(i, [])
        left = [k for k in range(len(own)) if (i, k + 1) not in gone]
        if len(left) == len(own):
            out.append(line)
        elif left:
            words = [m.start() for m in _WORD.finditer(line)]
            edge = [0, *(words[k] for k in own[1:]), len(line)]
            out.append(b"".join(line[edge[k] : edge[k + 1]] for k in left))
    return b"\n".join(out).decode()


def remove_paragraphs(docs: DataFrame, repeated: DataFrame, id_col: str = "doc_id", text_col: str = "text") -> DataFrame:
    """`docs` without the units that `repeated_paragraphs` says are copies; rows are matched by id and text."""
    import pandas as pd

    gone = repeated.where("not first").groupBy(F.col("doc_id").alias("_gone_id"), F.col("row_key").alias("_gone_key")).agg(F.collect_set(F.struct("paragraph", "segment")).alias("_gone"))
    fits = docs[id_col].cast("long").eqNullSafe(gone["_gone_id"]) & (F.xxhash64(docs[text_col].cast("string")) == gone["_gone_key"])
    out = docs.join(gone, fits, "left")

    def cut(text, gone):
        return pd.Series([t if t is None or g is None else without(t, {(x["paragraph"], x["segment"]) for x in g}) for t, g in zip(text, gone)], dtype=object)

    cut.__annotations__ = {"text": pd.Series, "gone": pd.Series, "return": pd.Series}
    return out.withColumn(text_col, F.pandas_udf(cut, "string")(F.col(text_col), F.col("_gone"))).drop("_gone", "_gone_id", "_gone_key")


def op4_paragraph_dedup(spark, sf_dir: str) -> DataFrame:
    """All repeated paragraphs and passages of `documents`: every member of each component, the first one, too."""
    found = repeated_paragraphs(spark.read.parquet(f"{sf_dir}/documents.parquet"))
    role = F.when(F.col("first"), "first").otherwise("copy").alias("role")
    return found.select("doc_id", "paragraph", "segment", "n_words", role, "keeper_doc_id", "keeper_paragraph", "keeper_segment")


OP4_SQL = f"""
WITH RECURSIVE lines AS (
  SELECT doc_id, unnest(range(0, len(ls))) AS line, unnest(ls) AS t
  FROM (SELECT doc_id, string_split(translate(coalesce(text, ''), 'ABCDEFGHIJKLMNOPQRSTUVWXYZ', 'abcdefghijklmnopqrstuvwxyz'), chr(10)) AS ls FROM documents)
), words AS (
  SELECT doc_id, line, len(ws) AS m, unnest(range(0, len(ws))) AS pos, unnest(ws) AS w
  FROM (SELECT doc_id, line, regexp_extract_all(t, '[^\\x20\\x09-\\x0D]+') AS ws FROM lines)
), numbers AS (
  SELECT w, CAST(md5_number_upper(w) % 2147483648 AS BIGINT) AS p FROM (SELECT DISTINCT w FROM words)
), keys AS (
  SELECT doc_id, line, m, pos, w, (lag(p) OVER (PARTITION BY doc_id, line ORDER BY pos) * {CUT_A} + p * {CUT_B}) % {CUT_M} AS k
  FROM words JOIN numbers USING (w)
), cuts AS (
  SELECT doc_id, line, m, pos, w, pos = 0 OR (
    pos > {REACH} AND pos < m - {REACH}
    AND k < min(k) OVER (PARTITION BY doc_id, line ORDER BY pos ROWS BETWEEN {REACH} PRECEDING AND 1 PRECEDING)
    AND k <= min(k) OVER (PARTITION BY doc_id, line ORDER BY pos ROWS BETWEEN 1 FOLLOWING AND {REACH} FOLLOWING)) AS cut
  FROM keys
), numbered AS (
  SELECT doc_id, line, m, pos, w, sum(cut::INT) OVER (PARTITION BY doc_id, line ORDER BY pos) AS number FROM cuts
), units AS (
  SELECT doc_id, line, CAST(0 AS BIGINT) AS number, list(w ORDER BY pos) AS ws FROM numbered WHERE m >= {MIN_WORDS} GROUP BY doc_id, line
  UNION ALL
  SELECT doc_id, line, CAST(number AS BIGINT), list(w ORDER BY pos) FROM numbered GROUP BY doc_id, line, number
), sets AS (
  SELECT doc_id, line, number, len(ws) AS n_words, number > 0 AS part,
    list_sort(list_distinct(list_transform(range(1, greatest(len(ws) - {SHINGLE - 2}, 2)), lambda i: array_to_string(ws[i : i + {SHINGLE - 1}], ' ')))) AS ss
  FROM units
), classes AS (
  SELECT ss, part, len(ss) AS n, row_number() OVER () AS c FROM sets GROUP BY ss, part
), shingles AS (
  SELECT c, n, part, unnest(ss) AS sh FROM classes
), links AS (
  SELECT x, y FROM (SELECT a.c AS x, b.c AS y, a.n AS nx, b.n AS ny, count(*) AS i FROM shingles a JOIN shingles b ON a.sh = b.sh AND a.part = b.part AND a.c <> b.c GROUP BY ALL)
  WHERE 100 * i >= 80 * (nx + ny - i)
), reach(id, r) AS (
  SELECT c, c FROM classes
  UNION
  SELECT reach.id, links.y FROM reach JOIN links ON links.x = reach.r
), named AS (
  SELECT doc_id, line, number, n_words, cluster, row_number() OVER (PARTITION BY doc_id, number > 0 ORDER BY line, number) AS ordinal
  FROM sets JOIN classes USING (ss, part) JOIN (SELECT id AS c, min(r) AS cluster FROM reach GROUP BY id) USING (c)
), repeated AS (
  SELECT * FROM (SELECT *, count(*) OVER (PARTITION BY cluster) AS members FROM named) WHERE members > 1
), wholes AS (
  SELECT *, first_value({{'d': doc_id, 'l': line, 'n': number}}) OVER (PARTITION BY cluster ORDER BY doc_id, line) AS keeper FROM repeated WHERE number = 0
), runs AS (
  SELECT *, ordinal - row_number() OVER (PARTITION BY doc_id ORDER BY ordinal) AS run FROM repeated WHERE number > 0
), parts AS (
  SELECT *, first_value({{'d': doc_id, 'l': line, 'n': number}}) OVER (PARTITION BY cluster ORDER BY doc_id, line, number) AS keeper
  FROM (SELECT *, sum(n_words) OVER (PARTITION BY doc_id, run) AS together FROM runs) r
  WHERE NOT EXISTS (SELECT 1 FROM wholes w WHERE w.doc_id = r.doc_id AND w.line = r.line AND (w.keeper.d <> w.doc_id OR w.keeper.l <> w.line))
), found AS (
  SELECT doc_id, line, number, n_words, keeper FROM wholes
  UNION ALL
  SELECT doc_id, line, number, n_words, keeper FROM parts WHERE together >= {MIN_WORDS}
)
SELECT doc_id, line AS paragraph, number AS segment, n_words, CASE WHEN keeper.d = doc_id AND keeper.l = line AND keeper.n = number THEN 'first' ELSE 'copy' END AS role,
  keeper.d AS keeper_doc_id, keeper.l AS keeper_paragraph, keeper.n AS keeper_segment
FROM found
"""
