"""Shared pieces: scratch tables in the cluster's shared folder, word hashing, stable numeric helpers."""

from __future__ import annotations

import uuid

import numpy as np
import pyarrow as pa
from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F

from onepass.sources.tables import shared_dir

WORD_CACHE = 400_000  # distinct words a worker remembers before it forgets them all; bounds memory, not results


_FOLDERS: list = []


def _sweep() -> None:
    """Removes what Scratch made, when the driver's Python ends in good order and its session still answers."""
    for spark, root in _FOLDERS:
        try:
            path = spark._jvm.org.apache.hadoop.fs.Path(root)
            path.getFileSystem(spark._jsc.hadoopConfiguration()).delete(path, True)
        except Exception:  # the session is gone, and with it the way to its folders
            return


class Scratch:
    """Tables written as Parquet below the shared folder. They cut lineage and survive a lost executor. What a result
    still reads stays until the driver ends; tables that are no longer read are dropped on the way."""

    def __init__(self, spark: SparkSession):
        import atexit

        self.spark = spark
        self.root = f"{shared_dir(spark)}/scratch-{uuid.uuid4().hex}"
        self.made = 0
        if not _FOLDERS:
            atexit.register(_sweep)
        _FOLDERS.append((spark, self.root))

    def table(self, df: DataFrame) -> DataFrame:
        path = f"{self.root}/{self.made}"
        self.made += 1
        df.write.parquet(path)
        out = self.spark.read.schema(df.schema).parquet(path)
        out._scratch_path = path
        return out

    def drop(self, *tables: DataFrame | None) -> None:
        for df in tables:
            path = getattr(df, "_scratch_path", None)
            if path:
                jpath = self.spark._jvm.org.apache.hadoop.fs.Path(path)
                jpath.getFileSystem(self.spark._jsc.hadoopConfiguration()).delete(jpath, True)


def tasks(spark: SparkSession) -> int:
    return int(spark.conf.get("spark.sql.shuffle.partitions"))


def only(df: DataFrame, **columns) -> DataFrame:
    """Just the named inputs under names of our own, so that extra or clashing columns of the table do no harm."""
    return df.select(*[df[src].cast(kind).alias(dst) if kind else df[src].alias(dst) for dst, (src, kind) in columns.items()])


# ---- words and hashes (NumPy, per Arrow batch) -----------------------------------------------------------------

_LOWER = bytes(c + 32 if 65 <= c <= 90 else c for c in range(256))
_M1, _M2 = np.uint64(0xBF58476D1CE4E5B9), np.uint64(0x94D049BB133111EB)  # fixed values: odd 64-bit mixing constants
_GOLD = np.uint64(0x9E3779B97F4A7C15)


def mix(x: np.ndarray) -> np.ndarray:
    """A bijective 64-bit finaliser, so that sums and products of hashes spread over all bits."""
    x = (x ^ (x >> np.uint64(30))) * _M1
    x = (x ^ (x >> np.uint64(27))) * _M2
    return x ^ (x >> np.uint64(31))


def worker_cache(key, make):
    """One object per Python worker, kept over the tasks that the worker runs one after another while they ask for the
    same key. Another key's object goes first, so that a worker of several stages does not hold the words of each."""
    import sys
    import types

    held = sys.modules.setdefault("_onepass_worker_cache", types.ModuleType("_onepass_worker_cache")).__dict__
    if held.get("key") != key:
        held.pop("object", None)
        release_memory()
        held["object"], held["key"] = make(), key
    return held["object"]


def release_memory() -> None:
    """Gives what this process has freed back to the system, where its allocators can."""
    import ctypes
    import gc

    gc.collect()
    pa.default_memory_pool().release_unused()
    if hasattr(libc := ctypes.CDLL(None), "malloc_trim"):
        libc.malloc_trim(0)


class WordIds(dict):
    """word bytes -> 64-bit xxHash; forgets everything once it is full."""

    def __missing__(self, word: bytes) -> int:
        import xxhash

        if len(self) >= WORD_CACHE:
            self.clear()
        got = self[word] = xxhash.xxh64_intdigest(word)
        return got


def words_of(text: bytes) -> list[bytes]:
    """A-Z lowered, split at the six ASCII white-space bytes; everything else belongs to words."""
    return text.translate(_LOWER).split()


def word_hashes(text: bytes, ids: WordIds) -> np.ndarray:
    words = words_of(text)
    return np.fromiter(map(ids.__getitem__, words), np.uint64, len(words))


def shingle_hashes(words: np.ndarray, k: int) -> np.ndarray:
    """Hashes of all runs of k words, in order; a shorter sequence is one shingle, an empty one has none."""
    if not len(words):
        return words
    k = min(k, len(words))
    out = np.zeros(len(words) - k + 1, np.uint64)
    with np.errstate(over="ignore"):
        for j in range(k):
            out = mix(out * _GOLD + words[j : len(words) - k + 1 + j] + np.uint64(j + 1))
        return out if k == 1 else mix(out + np.uint64(k))


def shingle_set(words: np.ndarray, k: int) -> np.ndarray:
    return np.unique(shingle_hashes(words, k))


def shingle_sets(texts: list[bytes], k: int, ids: WordIds, min_words: int = 0) -> tuple[np.ndarray, np.ndarray, np.ndarray]:
    """(kept, flat, ends): which texts have at least `min_words` words, and their sets, one behind the other: the set of
    the i-th kept text is flat[ends[i]:ends[i + 1]]. As `shingle_set` of each, without its cost for each."""
    from itertools import chain

    words = [words_of(t) for t in texts]
    kept = np.array([i for i, w in enumerate(words) if len(w) >= min_words], np.int64)
    words = [words[i] for i in kept]
    counts = np.array([len(w) for w in words], np.int64)
    total = int(counts.sum())
    flat = np.fromiter(map(ids.__getitem__, chain.from_iterable(words)), np.uint64, total)
    owner = np.repeat(np.arange(len(words)), counts)
    hashes, owners = [], []
    if total >= k:
        out = shingle_hashes(flat, k)
        inside = owner[: total - k + 1] == owner[k - 1 :]
        hashes.append(out[inside]), owners.append(owner[: total - k + 1][inside])
    begins = np.cumsum(counts) - counts
    for i in np.flatnonzero((counts > 0) & (counts < k)).tolist():
        hashes.append(shingle_hashes(flat[begins[i] : begins[i] + counts[i]], k)), owners.append(np.array([i]))
    if not hashes:
        return kept, np.empty(0, np.uint64), np.zeros(len(words) + 1, np.int64)
    h, o = np.concatenate(hashes), np.concatenate(owners)
    order = np.lexsort((h, o))
    h, o = h[order], o[order]
    new = np.concatenate([[True], (h[1:] != h[:-1]) | (o[1:] != o[:-1])])
    h, o = h[new], o[new]
    return kept, h, np.searchsorted(o, np.arange(len(words) + 1))


def text_bytes(column) -> list[bytes]:
    """Texts of an Arrow column as UTF-8 bytes; null counts as empty."""
    if isinstance(column, pa.ChunkedArray):
        column = column.combine_chunks()
    return [b"" if x is None else x for x in column.cast(pa.binary()).to_pylist()]


def slices(batch: pa.RecordBatch, rows: int = 256):
    for at in range(0, batch.num_rows, rows):
        yield batch.slice(at, rows)


def list_array(parts: list[np.ndarray], kind=pa.int64(), dtype=np.int64) -> pa.Array:
    ends = np.zeros(len(parts) + 1, np.int32)
    np.cumsum([len(x) for x in parts], out=ends[1:])
    flat = np.concatenate(parts) if parts else np.empty(0, dtype)
    return pa.ListArray.from_arrays(pa.array(ends), pa.array(flat.view(dtype) if flat.dtype.itemsize == np.dtype(dtype).itemsize else flat.astype(dtype), kind))


# ---- bitmaps of hashes, bounded in size -----------------------------------------------------------------------


def bitmap(hashes: DataFrame, bits: int) -> np.ndarray:
    """Bits of the tops of `hashes(h)`, OR-ed on the executors: at most 2^bits / 64 words reach the driver, as Arrow."""
    words = hashes.groupBy(F.shiftrightunsigned("h", 64 - bits + 6).alias("w")).agg(F.expr(f"bit_or(shiftleft(1L, cast(shiftrightunsigned(h, {64 - bits}) & 63 as int)))").alias("b")).toArrow()
    out = np.zeros(1 << (bits - 6), np.int64)
    for part in words.to_batches():
        out[part.column(0).to_numpy()] = part.column(1).to_numpy()
    return out.view(np.uint64)


def bitmap_bits(n: int) -> int:
    """About 16 bits a value, between 2^16 and 2^28 (32 MB): beyond, more values pass, and the exact steps that follow
    drop them."""
    return int(np.clip(np.ceil(np.log2(16 * max(1, n))), 16, 28))


def in_bitmap(words: np.ndarray, h: np.ndarray) -> np.ndarray:
    slot = h.view(np.uint64) >> np.uint64(64 - (len(words) * 64).bit_length() + 1)
    return (words[(slot >> np.uint64(6)).astype(np.int64)] >> (slot & np.uint64(63))) & np.uint64(1) != 0


# ---- connected components ---------------------------------------------------------------------------------------


ONE_TASK_EDGES = 1_000_000  # contracted graphs of at most so many edges (16 MB) are finished in one task


def local_roots(n: int, i: np.ndarray, j: np.ndarray) -> np.ndarray:
    """Smallest index reachable from each of n nodes over the edges i-j."""
    root = np.arange(n)
    while len(i):
        a, b = root[i], root[j]
        low = np.minimum(a, b)
        before = root.copy()
        np.minimum.at(root, a, low)
        np.minimum.at(root, b, low)
        while True:
            up = root[root]
            if (up == root).all():
                break
            root = up
        if (root == before).all():
            break
    return root


def components(edges: DataFrame, scratch: Scratch) -> DataFrame:
    """(id, component): the smallest id reachable over `edges(src, dst)`, for every id that has an edge.

    Each round lets every node hook onto its smallest neighbour, shortens the hooks to roots by pointer jumping, and
    contracts the edges, until few enough edges are left for one task of bounded size. Only minima are aggregated, so a
    hub costs no more than its edges; at least half of the roots that still have edges vanish in a round.
    """
    live = scratch.table(edges.select("src", "dst").where("src <> dst").distinct())
    steps: list[DataFrame] = []
    while (n := live.count()) > ONE_TASK_EDGES:
        both = live.union(live.select("dst", "src"))
        hook = scratch.table(both.groupBy(F.col("src").alias("id")).agg(F.min("dst").alias("m")).select("id", F.least("id", "m").alias("up")))
        while True:
            top = hook.select(F.col("id").alias("up"), F.col("up").alias("top"))
            new = scratch.table(hook.join(top, "up").select("id", F.col("top").alias("up"), (F.col("top") != F.col("up")).alias("moved")))
            done = not new.where("moved").head(1)
            scratch.drop(hook)
            hook = new.select("id", "up")
            hook._scratch_path = new._scratch_path
            if done:
                break
        steps.append(hook)
        a = hook.select(F.col("id").alias("src"), F.col("up").alias("s"))
        b = hook.select(F.col("id").alias("dst"), F.col("up").alias("d"))
        nxt = scratch.table(live.join(a, "src").join(b, "dst").where("s <> d").select(F.least("s", "d").alias("src"), F.greatest("s", "d").alias("dst")).distinct())
        scratch.drop(live)
        live = nxt

    def finish(batches):
        src, dst = [], []
        for batch in batches:
            src.append(batch.column(0).to_numpy()), dst.append(batch.column(1).to_numpy())
        if src:
            s, d = np.concatenate(src), np.concatenate(dst)
            ids = np.unique(np.concatenate([s, d]))
            roots = local_roots(len(ids), np.searchsorted(ids, s), np.searchsorted(ids, d))
            yield pa.RecordBatch.from_arrays([pa.array(ids), pa.array(ids[roots])], ["id", "up"])

    if n:
        steps.append(live.coalesce(1).mapInArrow(finish, "id long, up long"))
    if not steps:
        return edges.sparkSession.createDataFrame([], "id long, component long")
    out = steps[0].select("id", F.col("up").alias("component"))
    for step in steps[1:]:
        later = step.select(F.col("id").alias("component"), F.col("up").alias("further"))
        out = out.join(later, "component", "left").select("id", F.coalesce("further", "component").alias("component"))
    out = scratch.table(out)
    scratch.drop(live, *steps)
    return out
