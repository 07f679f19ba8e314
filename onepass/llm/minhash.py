"""b-bit MinHash linking of sets, exact in its links, for documents (op1) and paragraphs (op4).

One scan makes, per item, the size of its shingle set, a 128-bit hash of the whole set (equal sets form one class), band
keys over full minima, and a packed signature that keeps two low bits of every minimum in two bit planes. Classes that
share a band key are candidates. Instead of all pairs of a bucket:

* each member is tested against one pivot of its bucket. The collision-corrected similarity of the packed signatures
  (bit counts) drops pairs that are `SIGMAS` standard errors below the threshold; the rest are confirmed on full sets;
* members that are connected by now need no more tests. Those outside a bucket's largest component are compared with all
  members of other components in blocks, by products of 0/1 rows over the blocks' shingles; only links come out.

So no link between different texts is lost within a bucket, and a bucket of one group of copies costs one test per
member. What banding itself can miss is bounded by the bands: (1 - s^rows)^bands at similarity s.
"""

from __future__ import annotations

import numpy as np
import pyarrow as pa
from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from onepass.llm.common import Scratch, WordIds, components, list_array, local_roots, mix, shingle_sets, slices, text_bytes, worker_cache

SIGMAS = 6.0
BITMAP_BITS = 24
OUTSIDE_BLOCK, MEMBER_BLOCK = 256, 2048  # members of a bucket that meet in one task
SET_BLOCK = 1 << 20  # shingles that they have together, so that large sets make more blocks
TABLE = 4_000_000  # 0/1 numbers of four bytes that a comparison holds at once, twice


def tune_bands(threshold: float, miss: float, rows: int) -> int:
    """Bands of `rows` rows so that a pair at the threshold is missed with a probability of at most `miss`."""
    return int(np.ceil(np.log(miss) / np.log1p(-(threshold**rows))))


class Signer:
    """Minima of bands * rows hash functions, as band keys and packed low bits."""

    def __init__(self, bands: int, rows: int, seed: int = 5):
        rng = np.random.default_rng(seed)
        self.bands, self.rows = bands, rows
        k = bands * rows
        self.a = rng.integers(0, 1 << 32, k, dtype=np.uint64).astype(np.uint32) | np.uint32(1)
        self.b = rng.integers(0, 1 << 32, k, dtype=np.uint64).astype(np.uint32)
        self.longs = -(-k // 64)

    def minima(self, flat: np.ndarray, ends: np.ndarray) -> np.ndarray:
        """Row by row, of the sets flat[ends[i]:ends[i + 1]]; the largest number for an empty one."""
        out = np.full((len(ends) - 1, len(self.a)), 0xFFFFFFFF, np.uint32)
        some = np.flatnonzero(np.diff(ends))
        if len(some):
            x, at = (flat >> np.uint64(32)).astype(np.uint32), ends[:-1][some]
            for j in range(len(self.a)):
                h = x * self.a[j]
                h += self.b[j]
                out[some, j] = np.minimum.reduceat(h, at)
        return out

    def band_keys(self, minima: np.ndarray) -> np.ndarray:
        """[n, bands], unsigned."""
        key = np.broadcast_to(np.arange(1, self.bands + 1, dtype=np.uint64), (len(minima), self.bands)).copy()
        by_band = minima.reshape(len(minima), self.bands, self.rows)
        with np.errstate(over="ignore"):
            for j in range(self.rows):
                key = mix(key * np.uint64(0x9E3779B97F4A7C15) + by_band[:, :, j])
        return key

    def keys_and_bits(self, minima: np.ndarray) -> tuple[np.ndarray, np.ndarray]:
        """Row by row: band keys [n, bands] and the two planes [n, 2 * longs], as int64."""
        n = len(minima)
        wide = minima.astype(np.uint64)
        key = self.band_keys(minima)
        low = mix(wide + np.uint64(1))
        planes = np.zeros((n, 2, self.longs * 64), np.uint8)
        planes[:, 0, : wide.shape[1]] = (low & np.uint64(1)).astype(np.uint8)
        planes[:, 1, : wide.shape[1]] = ((low >> np.uint64(1)) & np.uint64(1)).astype(np.uint8)
        packed = np.packbits(planes, axis=2, bitorder="little").reshape(n, 16 * self.longs).view(np.int64)
        return key.view(np.int64), packed


def estimate(bits_a: str, bits_b: str, k: int):
    """Similarity from two packed signatures: the share of equal 2-bit values, corrected for equality by chance (1/4)."""
    longs = -(-k // 64)
    differ = " + ".join(f"bit_count(({bits_a}[{i}] ^ {bits_b}[{i}]) | ({bits_a}[{i + longs}] ^ {bits_b}[{i + longs}]))" for i in range(longs))
    return F.expr(f"((1 - ({differ}) / {float(k)}) - 0.25) / 0.75")


def margin(threshold: float, k: int) -> float:
    match = 0.25 + 0.75 * threshold
    return float(SIGMAS * np.sqrt(match * (1 - match) / k) / 0.75)


def whole_text(text: bytes):
    yield 0, text


def sign_items(docs: DataFrame, split, shingle: int, signer: Signer, min_words: int = 0) -> DataFrame:
    """One row per item of `docs(doc_id long, text string)`: doc_id, item, n, c1, c2, bands, bits.

    `split(text)` yields (item number, item text). An item without words has n = 0 and a class of its own.
    """

    def run(batches):
        ids = worker_cache("words", WordIds)
        import xxhash

        for batch in batches:
            for part in slices(batch):
                doc, item, n, c = [], [], [], []
                pieces = [(key, number, piece) for key, text in zip(part.column(0).to_pylist(), text_bytes(part.column(1))) for number, piece in split(text)]
                kept, flat, ends = shingle_sets([p[2] for p in pieces], shingle, ids, min_words)
                if not len(kept):
                    continue
                raw, at = flat.tobytes(), (8 * ends).tolist()
                for i, k in enumerate(kept.tolist()):
                    key, number, _ = pieces[k]
                    doc.append(key), item.append(number), n.append((at[i + 1] - at[i]) // 8)
                    c.append(xxhash.xxh3_128_digest(raw[at[i] : at[i + 1]] if at[i + 1] > at[i] else f"empty {key} {number}".encode()))
                keys, bits = signer.keys_and_bits(signer.minima(flat, ends))
                cc = np.frombuffer(b"".join(c), np.int64).reshape(-1, 2)
                yield pa.RecordBatch.from_arrays(
                    [pa.array(doc, pa.int64()), pa.array(item, pa.int64()), pa.array(n, pa.int64()), pa.array(cc[:, 0].copy()), pa.array(cc[:, 1].copy()), list_array(list(keys)), list_array(list(bits))],
                    ["doc_id", "item", "n", "c1", "c2", "bands", "bits"],
                )

    return docs.mapInArrow(run, "doc_id long, item long, n long, c1 long, c2 long, bands array<long>, bits array<long>")


def id_bitmap(ids: DataFrame, column: str, bits: int = BITMAP_BITS) -> np.ndarray:
    """Bits of the top of Spark's xxhash64 (of a long: xxHash64 of its eight bytes with seed 42); at most 2^bits / 64 rows reach the driver, whatever the table's size."""
    words = ids.select(F.xxhash64(column).alias("h")).groupBy(F.shiftrightunsigned("h", 64 - bits + 6).cast("int").alias("w")).agg(F.expr(f"bit_or(shiftleft(1L, cast(shiftrightunsigned(h, {64 - bits}) & 63 as int)))").alias("b")).collect()
    out = np.zeros(1 << (bits - 6), np.int64)
    for r in words:
        out[r.w] = r.b
    return out


def candidate_sets(docs: DataFrame, split, shingle: int, wanted: DataFrame, min_words: int = 0) -> DataFrame:
    """(c1, c2, shingles) of the classes in `wanted(c1, c2)`, by a second scan that sends on only what may be wanted."""
    shared = docs.sparkSession.sparkContext.broadcast(id_bitmap(wanted, "c1"))
    shift = 64 - BITMAP_BITS

    def run(batches):
        import xxhash

        ids, bitmap = worker_cache("words", WordIds), shared.value.tolist()
        for batch in batches:
            for part in slices(batch):
                c, sets = [], []
                pieces = [piece for text in text_bytes(part.column(1)) for _, piece in split(text)]
                kept, flat, ends = shingle_sets(pieces, shingle, ids, max(1, min_words))
                raw, at = flat.tobytes(), ends.tolist()
                for i in range(len(kept)):
                    digest = xxhash.xxh3_128_digest(raw[8 * at[i] : 8 * at[i + 1]])
                    slot = xxhash.xxh64_intdigest(digest[:8], 42) >> shift
                    if (bitmap[slot >> 6] >> (slot & 63)) & 1:
                        c.append(digest), sets.append(flat[at[i] : at[i + 1]])
                cc = np.frombuffer(b"".join(c), np.int64).reshape(-1, 2)
                yield pa.RecordBatch.from_arrays([pa.array(cc[:, 0].copy()), pa.array(cc[:, 1].copy()), list_array(sets)], ["c1", "c2", "shingles"])

    found = docs.mapInArrow(run, "c1 long, c2 long, shingles array<long>")
    return found.join(wanted.select("c1", "c2"), ["c1", "c2"], "left_semi").dropDuplicates(["c1", "c2"])


def link_classes(classes: DataFrame, sets_of, num: int, den: int, k: int, scratch: Scratch) -> DataFrame:
    """(id, component) for the ids of `classes(id, c1, c2, n, bands, bits)` that have a link; k minima were kept.

    A link is den * |intersection| >= num * |union|, confirmed on the sets that `sets_of(wanted)` returns.
    """
    spark = classes.sparkSession
    threshold = num / den
    slack = margin(threshold, k)
    rows = classes.where("n > 0").select("id", F.explode("bands").alias("key"))
    shared = rows.groupBy("key").agg(F.count("*").alias("m")).where("m > 1")
    live = scratch.table(rows.join(shared, "key").select("key", "id", "m"))
    mass = live.groupBy("id").agg(F.sum("m").alias("mass"))
    slim = scratch.table(classes.join(mass, "id").select("id", "c1", "c2", "n", "bits", "mass"))
    sets = scratch.table(sets_of(slim.select("c1", "c2")).join(slim.select("id", "c1", "c2"), ["c1", "c2"]).select("id", "shingles"))
    sig = slim.select("id", "n", "bits")

    def judge(pairs: DataFrame) -> DataFrame:
        """(a, b, linked): the verdict on each pair."""
        est = (
            pairs.join(sig.select(F.col("id").alias("a"), F.col("n").alias("na"), F.col("bits").alias("ba")), "a")
            .join(sig.select(F.col("id").alias("b"), F.col("n").alias("nb"), F.col("bits").alias("bb")), "b")
            .select("a", "b", "na", "nb", estimate("ba", "bb", k).alias("est"))
        )
        est = scratch.table(est)
        # Sizes alone bound the similarity, too: |intersection| <= the smaller set.
        maybe = est.where((F.col("est") >= threshold - slack) & (F.least("na", "nb") * den >= F.greatest("na", "nb") * num)).select("a", "b")
        exact = (
            maybe.join(sets.select(F.col("id").alias("a"), F.col("shingles").alias("sa")), "a")
            .join(sets.select(F.col("id").alias("b"), F.col("shingles").alias("sb")), "b")
            .select("a", "b", F.size(F.array_intersect("sa", "sb")).cast("long").alias("inter"))
        )
        union = F.col("na") + F.col("nb") - F.col("inter")
        out = scratch.table(est.join(exact, ["a", "b"], "left").select("a", "b", F.coalesce(F.col("inter") * den >= union * num, F.lit(False)).alias("linked")))
        scratch.drop(est)
        return out

    # One pivot for each bucket, the member that shares most buckets.
    pivots = live.join(slim.select("id", "mass"), "id").groupBy("key").agg(F.max(F.struct("mass", (-F.col("id")).alias("neg"))).alias("p")).select("key", (-F.col("p.neg")).alias("pivot"))
    dealt = scratch.table(live.join(pivots, "key").where("id <> pivot").select("key", "id", F.least("id", "pivot").alias("a"), F.greatest("id", "pivot").alias("b")))
    seen = judge(dealt.select("a", "b").distinct())
    edges = scratch.table(seen.where("linked").select(F.col("a").alias("src"), F.col("b").alias("dst")))
    comp = components(edges, scratch)
    rest = dealt.join(seen, ["a", "b"]).select("key", "id")
    # Bands repeat each other's buckets: one of each set of members is enough.
    same = rest.groupBy("key").agg(F.count("*").alias("m"), F.min("id").alias("i"), F.max("id").alias("j"), F.expr("bit_xor(xxhash64(id))").alias("h"))
    rest = scratch.table(rest.join(same.groupBy("m", "i", "j", "h").agg(F.min("key").alias("key")).where("m > 1").select("key"), "key"))
    scratch.drop(live, dealt)
    # What is open in a bucket: members outside its largest component, against all others. In blocks, inside a task,
    # so that only links come out; sets travel once for each block that they meet.
    named = rest.join(comp, "id", "left").join(slim.select("id", F.col("n").alias("size")), "id").select("key", "id", "size", F.coalesce("component", "id").alias("component"))
    parts = named.groupBy("key", "component").agg(F.count("*").alias("n"), F.sum("size").alias("size"))
    most = parts.groupBy("key").agg(F.max(F.struct("n", "component", "size")).alias("t"), F.sum("n").alias("m"), F.sum("size").alias("size"), F.count("*").alias("c")).where("c > 1")
    blocks = lambda n, size, block: F.ceil(F.greatest(n / block, size / SET_BLOCK)).cast("int")
    most = most.select("key", F.col("t.component").alias("top"), blocks(F.col("m") - F.col("t.n"), F.col("size") - F.col("t.size"), OUTSIDE_BLOCK).alias("obs"), blocks(F.col("m"), F.col("size"), MEMBER_BLOCK).alias("mbs"))
    placed = scratch.table(named.drop("size").join(most, "key"))
    scratch.drop(rest)
    mine = lambda blocks: F.pmod(F.xxhash64("id"), F.col(blocks)).cast("int")
    every = lambda blocks: F.explode(F.sequence(F.lit(0), F.col(blocks) - 1))
    outside = placed.where("component <> top").select("key", "id", "component", mine("obs").alias("ob"), every("mbs").alias("mb"), F.lit(True).alias("asks"))
    members = placed.select("key", "id", "component", every("obs").alias("ob"), mine("mbs").alias("mb"), F.lit(False).alias("asks"))
    met = outside.union(members).join(sets, "id")

    def compare(key, table):
        asks = table.column("asks").to_numpy()
        ids, comps = table.column("id").to_numpy(), table.column("component").to_numpy()
        tokens = table.column("shingles").combine_chunks()
        flat, ends = tokens.values.to_numpy(), tokens.offsets.to_numpy()
        size = np.diff(ends)
        us, vs = np.flatnonzero(asks), np.flatnonzero(~asks)
        us, vs = us[np.argsort(ids[us], kind="stable")], vs[np.argsort(ids[vs], kind="stable")]
        # Only which components are linked matters, so links of a task are kept as a forest over its components.
        names, named_at = np.unique(comps, return_inverse=True)
        root = np.arange(len(names))
        at = 0
        while at < len(us):
            # As many rows as keep a table of rows x their shingles within TABLE numbers, however large the sets are.
            total = np.cumsum(size[us[at : at + 64]])
            count = max(1, int(np.searchsorted(total * np.arange(1, len(total) + 1), TABLE, side="right")))
            rows = us[at : at + count]
            at += count
            vocabulary, where = np.unique(np.concatenate([flat[ends[r] : ends[r + 1]] for r in rows]), return_inverse=True)
            a = np.zeros((len(rows), len(vocabulary)), np.float32)
            a[np.repeat(np.arange(len(rows)), size[rows]), where] = 1
            step = max(1, TABLE // max(1, len(vocabulary)))
            for lo in range(0, len(vs), step):
                cols = vs[lo : lo + step]
                t = np.concatenate([flat[ends[c] : ends[c + 1]] for c in cols])
                at_t = np.minimum(np.searchsorted(vocabulary, t), len(vocabulary) - 1)
                hit = vocabulary[at_t] == t
                b = np.zeros((len(cols), len(vocabulary)), np.float32)
                b[np.repeat(np.arange(len(cols)), size[cols])[hit], at_t[hit]] = 1
                inter = np.rint(a @ b.T).astype(np.int64)
                union = size[rows][:, None] + size[cols][None, :] - inter
                i, j = np.nonzero((den * inter >= num * union) & (comps[rows][:, None] != comps[cols][None, :]))
                if len(i):
                    pairs = np.unique(named_at[rows[i]] * len(names) + named_at[cols[j]])
                    root = local_roots(len(names), np.concatenate([np.arange(len(names)), pairs // len(names)]), np.concatenate([root, pairs % len(names)]))
        moved = np.flatnonzero(root != np.arange(len(names)))
        return pa.table({"src": pa.array(names[moved], pa.int64()), "dst": pa.array(names[root[moved]], pa.int64())})

    more = scratch.table(met.groupBy("key", "ob", "mb").applyInArrow(compare, "src long, dst long"))
    out = components(edges.union(more), scratch) if more.head(1) else comp
    scratch.drop(placed, slim, sets, seen, edges, more)
    return out
