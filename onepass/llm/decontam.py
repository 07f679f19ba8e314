"""Benchmark decontamination by spaced seeds: masks that ignore some token positions, joined between corpus and benchmark.

Tokens are white-space words, A-Z lowered. A seed is the hash of the tokens at a mask's chosen positions, so a
substituted word at an ignored position does not hide a match. Corpus positions whose seed may be in the benchmark are
found during the scan against two bits a seed in a bitmap of fixed size; the exact join and the check follow on those
alone, so the bitmap's false hits cost time, not correctness. A hit fixes an alignment (item, diagonal); an alignment counts when
some `SPAN` consecutive words of it (or the whole item, when it is shorter) agree in at least `AGREE` of the words.
Null and empty texts match nothing. Items shorter than `SPAN` are cut into one block more than words may differ, so that
one block at least is whole; the blocks are their seeds. Items that share an id are judged as one with the text of any.
"""

from __future__ import annotations

from itertools import chain

import numpy as np
import pyarrow as pa
from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from onepass.llm.common import _GOLD, Scratch, WordIds, bitmap, in_bitmap, list_array, mix, text_bytes, word_hashes, words_of, worker_cache

# Chosen positions of each mask
MASKS = ["1111011", "110100111", "1010110011", "1100101011"]

SPAN = 13
AGREE = 0.8
BITS = 24  # the bitmap has 2^BITS bits (2 MB), whatever the benchmark's size
TEXT_BLOCK = 1 << 18  # bytes of texts whose seeds are made at once
STRETCHES = 1000  # that leave a scan together


def mask_offsets(masks=None) -> list[np.ndarray]:
    return [np.flatnonzero([c == "1" for c in m]) for m in (MASKS if masks is None else masks)]


def seeds(words: np.ndarray, offsets: np.ndarray, which: int) -> np.ndarray:
    """Hash of the chosen words at each position where the mask fits: their hashes, multiplied by place, added and mixed."""
    n = len(words) - int(offsets[-1])
    if n <= 0:
        return np.empty(0, np.uint64)
    out = np.full(n, np.uint64(which + 1))
    factor = 1
    with np.errstate(over="ignore"):
        for o in offsets:
            factor = factor * int(_GOLD) % 2**64
            out += words[o : o + n] * np.uint64(factor)
        return mix(out)


def block_seeds(words: np.ndarray, agree: float) -> list[tuple[int, int, int]]:
    """(-length, place, seed) of the blocks of a short item: one more than the words that may differ."""
    blocks = len(words) - int(np.ceil(agree * len(words) - 1e-9)) + 1
    edge = [len(words) * k // blocks for k in range(blocks + 1)]
    return [(a - b, a, int(seeds(words[a:b], np.arange(b - a), 1000 + b - a)[0])) for a, b in zip(edge, edge[1:]) if b > a]


def benchmark_seeds(benchmark: DataFrame, id_col: str, text_col: str, masks=None, span: int = SPAN, agree: float = AGREE) -> DataFrame:
    """(item_id, words, mask, at, seed): mask >= 0 for spaced seeds, -length for the blocks of items shorter than `span`."""
    offsets = mask_offsets(masks)
    short = max(span, *(int(o[-1]) + 1 for o in offsets))

    def run(batches):
        ids = worker_cache("words", WordIds)
        for batch in batches:
            rows = []
            for item, text in zip(batch.column(0).to_pylist(), text_bytes(batch.column(1))):
                words = word_hashes(text, ids)
                if not len(words):
                    continue
                found = block_seeds(words, agree) if len(words) < short else [(m, i, int(s)) for m, o in enumerate(offsets) for i, s in enumerate(seeds(words, o, m))]
                rows += [(item, words.view(np.int64), m, i, np.uint64(s).view(np.int64)) for m, i, s in found]
            cols = list(zip(*rows)) or [[]] * 5
            yield pa.RecordBatch.from_arrays([pa.array(cols[0], batch.column(0).type), list_array(list(cols[1])), pa.array(cols[2], pa.int32()), pa.array(cols[3], pa.int32()), pa.array(cols[4], pa.int64())], ["item_id", "words", "mask", "item_at", "seed"])

    kind = benchmark.schema[id_col].dataType.simpleString()
    return benchmark.select(benchmark[id_col].alias("item_id"), benchmark[text_col].cast("string").alias("text")).mapInArrow(run, f"item_id {kind}, words array<long>, mask int, item_at int, seed long")


def seed_bitmap(seeded: DataFrame) -> np.ndarray:
    """Two bits of each seed that occurs: its first BITS bits as a place, and the next BITS bits as another."""
    return bitmap(seeded.select(F.explode(F.array("seed", F.shiftleft("seed", BITS))).alias("h")), BITS)


def may_occur(words: np.ndarray, s: np.ndarray) -> np.ndarray:
    """Places in `s` of the seeds that have both their bits in the bitmap."""
    first = np.flatnonzero(in_bitmap(words, s))
    return first[in_bitmap(words, s[first] << np.uint64(BITS))]


def text_blocks(texts: list[bytes], size: int = TEXT_BLOCK):
    """(a, b) of stretches of texts that have `size` bytes together, or are one text."""
    a, total = 0, 0
    for b, text in enumerate(texts):
        if total and total + len(text) > size:
            yield a, b
            a, total = b, 0
        total += len(text)
    if a < len(texts):
        yield a, len(texts)


def contaminated_spans(docs: DataFrame, benchmark: DataFrame, id_col: str = "doc_id", text_col: str = "text", item_col: str = "item_id", item_text_col: str = "text", masks=None, span: int = SPAN, agree: float = AGREE, scratch: Scratch | None = None) -> DataFrame:
    """doc_id, item_id, start, n_words, n_agree: the best alignment of each item in each document, in words of the document."""
    spark = docs.sparkSession
    scratch = scratch or Scratch(spark)
    offsets = mask_offsets(masks)
    least = min(int(o[-1]) + 1 for o in offsets)
    seeded = scratch.table(benchmark_seeds(benchmark, item_col, item_text_col, masks, span, agree))
    shorts = sorted(-r.mask for r in seeded.where("mask < 0").select("mask").distinct().collect())  # fewer than `span` lengths
    shared = spark.sparkContext.broadcast(seed_bitmap(seeded))

    masked = [(m, o, m) for m, o in enumerate(offsets)] + [(-n, np.arange(n), 1000 + n) for n in shorts]

    def hits_of(words, ends, kept_bits):
        """(text, place, mask, seed), sorted, of the texts words[ends[i - 1]:ends[i]]."""
        found = []
        for mask, o, which in masked:
            s = seeds(words, o, which)
            at = may_occur(kept_bits, s)
            text = np.searchsorted(ends, at, "right")
            inside = at + o[-1] < ends[text]
            at, text = at[inside], text[inside]
            found += zip(text.tolist(), (at - np.where(text > 0, ends[text - 1], 0)).tolist(), [mask] * len(at), s[at].view(np.int64).tolist())
        return sorted(found)

    def scan(batches):
        ids, bits = worker_cache("words", WordIds), shared.value
        kind = pa.list_(pa.struct([("pos", pa.int32()), ("mask", pa.int32()), ("seed", pa.int64())]))
        make = lambda doc, at, kept, hits: pa.RecordBatch.from_arrays([pa.array(doc, pa.int64()), pa.array(at, pa.int32()), list_array(kept), pa.array(hits, kind)], ["doc_id", "lo", "stretch", "hits"])
        for batch in batches:
            keys, texts = batch.column(0).to_pylist(), text_bytes(batch.column(1))
            out = [], [], [], []
            for low, high in text_blocks(texts):
                split = [words_of(t) for t in texts[low:high]]
                ends = np.cumsum([len(w) for w in split])
                words = np.fromiter(map(ids.__getitem__, chain.from_iterable(split)), np.uint64, int(ends[-1]))
                mine = hits_of(words, ends, bits)
                # Hits that lie close share one stretch of the document, wide enough to judge any span over them.
                a = 0
                while a < len(mine):
                    text, b = mine[a][0], a + 1
                    while b < len(mine) and mine[b][0] == text and mine[b][1] - mine[b - 1][1] <= 2 * span:
                        b += 1
                    begin = int(ends[text]) - len(split[text])
                    lo = max(0, mine[a][1] - span)
                    hi = min(len(split[text]), mine[b - 1][1] + 2 * span + least)
                    for column, x in zip(out, (keys[low + text], lo, words[begin + lo : begin + hi].view(np.int64), [{"pos": p, "mask": m, "seed": s} for _, p, m, s in mine[a:b]])):
                        column.append(x)
                    a = b
                if len(out[0]) >= STRETCHES:
                    yield make(*out)
                    out = [], [], [], []
            yield make(*out)

    slim = docs.select(docs[id_col].cast("long").alias("doc_id"), docs[text_col].cast("string").alias("text"))
    found = scratch.table(slim.mapInArrow(scan, "doc_id long, lo int, stretch array<long>, hits array<struct<pos:int,mask:int,seed:long>>"))
    each = found.select("doc_id", "lo", F.xxhash64("stretch").alias("sid"), F.inline("hits"))
    aligned = each.join(seeded.drop("words"), ["mask", "seed"]).select("doc_id", "lo", "sid", "item_id", (F.col("pos") - F.col("item_at")).alias("diagonal")).distinct()
    items = seeded.groupBy(F.col("item_id").alias("i")).agg(F.first("words").alias("words"))
    stretches = found.select(F.col("doc_id").alias("d"), F.col("lo").alias("l"), F.xxhash64("stretch").alias("s"), "stretch").dropDuplicates(["d", "l", "s"])
    pairs = aligned.join(stretches, F.col("doc_id").eqNullSafe(F.col("d")) & (F.col("lo") == F.col("l")) & (F.col("sid") == F.col("s"))).join(items, F.col("item_id").eqNullSafe(F.col("i"))).select("doc_id", "item_id", "lo", "diagonal", "stretch", "words")

    def verify(batches):
        for batch in batches:
            out = []
            flats = [(c.values.to_numpy(), c.offsets.to_numpy()) for c in (batch.column(4), batch.column(5))]
            for k, (doc, item, lo, diagonal) in enumerate(zip(*(batch.column(i).to_pylist() for i in range(4)))):
                x, y = (v[o[k] : o[k + 1]] for v, o in flats)
                first = max(0, lo - diagonal)  # item words that the stretch overlaps
                last = min(len(y), lo + len(x) - diagonal)
                need = min(span, len(y))
                if last - first < need:
                    continue
                same = (y[first:last] == x[first + diagonal - lo : last + diagonal - lo]).astype(np.int64)
                total = np.concatenate([[0], np.cumsum(same)])
                good = np.flatnonzero(total[need:] - total[:-need] >= np.ceil(agree * need - 1e-9))
                if len(good):
                    a, b = int(good[0]), int(good[-1]) + need
                    out.append((doc, item, first + a + diagonal, b - a, int(total[b] - total[a])))
            cols = list(zip(*out)) or [[]] * 5
            yield pa.RecordBatch.from_arrays([pa.array(cols[0], pa.int64()), pa.array(cols[1], batch.column(1).type), *(pa.array(c, pa.int64()) for c in cols[2:])], ["doc_id", "item_id", "start", "n_words", "n_agree"])

    kind = benchmark.schema[item_col].dataType.simpleString()
    judged = pairs.mapInArrow(verify, f"doc_id long, item_id {kind}, start long, n_words long, n_agree long")
    best = judged.groupBy("doc_id", "item_id").agg(F.max(F.struct("n_agree", (-F.col("n_words")).alias("w"), (-F.col("start")).alias("s"))).alias("b"))
    return best.select("doc_id", "item_id", (-F.col("b.s")).alias("start"), (-F.col("b.w")).alias("n_words"), F.col("b.n_agree").alias("n_agree"))


def op6_decontamination(spark, sf_dir: str) -> DataFrame:
    """Every (document, benchmark item) that overlap, with the place and size of the overlap."""
    return contaminated_spans(spark.read.parquet(f"{sf_dir}/documents.parquet"), spark.read.parquet(f"{sf_dir}/benchmark.parquet"))
