"""Exact substring dedup of bytes: shards of a corpus are suffix-sorted by external induced sorting with common prefixes."""

from __future__ import annotations

import numpy as np
import pyarrow as pa
from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from onepass.llm.common import Scratch, bitmap, bitmap_bits, in_bitmap, mix, slices, text_bytes

LENGTH = 200
GRAM = 40


def gram_hashes(x: np.ndarray, k: int) -> np.ndarray:
    """64-bit hash of every k bytes, by doubling."""
    table = mix(np.arange(1, 257, dtype=np.uint64))
    with np.errstate(over="ignore"):
        base = np.uint64(0x9E3779B97F4A7C15)
        have, width, power = table[x], 1, base
        out, done = None, 0
        while True:
            if k >> (width.bit_length() - 1) & 1:
                # append a block of `width` bytes behind what is there
                out = have if out is None else out[: len(have) - done] * power + have[done:]
                done += width
                if done == k:
                    return out
            have = have[:-width] * power + have[width:]
            width, power = 2 * width, power * power


def window_minima(h: np.ndarray, w: int) -> np.ndarray:
    """Smallest value in each window of w."""
    n, low, width = len(h) - w + 1, h, 1
    while 2 * width <= w:
        low = np.minimum(low[:-width], low[width:])
        width *= 2
    return np.minimum(low[:n], low[w - width : w - width + n])


def stretches(text: bytes, length: int = LENGTH, gram: int = GRAM, count: bool = True) -> tuple[np.ndarray, np.ndarray, np.ndarray, np.ndarray]:
    """(key, first, last, grams): the starts of `length`-byte strings in runs of equal key. Equal strings have equal
    keys: the key stands for the smallest hash of the grams that a string holds. grams: how often that gram stands in the
    stretch; with two or more, the stretch may repeat itself."""
    x = np.frombuffer(text, np.uint8)
    if len(x) < length:
        none = np.empty(0, np.int64)
        return none, none, none, none
    h, w = gram_hashes(x, gram), length - gram + 1
    least = window_minima(h, w)
    first = np.flatnonzero(np.concatenate([[True], least[1:] != least[:-1]]))
    last = np.append(first[1:], len(least)) - 1
    key = least[first]
    spread = mix(key).view(np.int64)  # minima are small numbers; bitmaps and shuffles want even ones
    if not count:
        return spread, first, last, first
    # A gram is the smallest of some string where its hash equals the largest of the minima around it.
    edge = np.zeros(w - 1, np.uint64)
    around = ~window_minima(~np.concatenate([edge, least, edge]), w)
    at = np.flatnonzero(h == around)
    names, which = np.unique(h[at], return_inverse=True)
    big = len(h) + 1
    order = np.sort(which * big + at)
    mine = np.searchsorted(names, key) * big
    grams = np.searchsorted(order, mine + last + w) - np.searchsorted(order, mine + first)
    return spread, first, last, grams


# ---- external induced sorting of one shard ----------------------------------------------------------------------

# Symbols of a shard. Bytes 0xFE and 0xFF never occur in UTF-8, so bytes move up by two.
END, SEPARATOR, BYTE0 = 0, 1, 2
BLOCK = 1 << 16  # tuples that are induced from at once
QUEUE_BYTES = 2 << 20  # tuples of a queue kept in memory, far fewer than a shard makes; what comes beyond goes to files
TUPLE = 5  # bytes of a tuple: four of a position, one of a common prefix


class BucketQueue:
    """A monotone priority queue of (position, common prefix) tuples by first symbol: induction delivers each symbol's
    tuples in their order, so a queue per symbol is all the order there is to keep. Beyond its memory it appends to one
    file a symbol, and reads them back in blocks."""

    def __init__(self, limit: int = QUEUE_BYTES, folder: str | None = None):
        self.ram: list[list[tuple[np.ndarray, np.ndarray]]] = [[] for _ in range(256)]
        self.files: dict[int, list[int]] = {}
        self.held, self.limit, self.folder, self.dir, self.current = 0, limit, folder, None, None

    def put(self, symbol: int, at: np.ndarray, common: np.ndarray) -> None:
        self.ram[symbol].append((at, common))
        self.held += TUPLE * len(at)
        if self.held > self.limit:
            self.spill()

    def _path(self, symbol: int) -> str:
        import os
        import tempfile

        if self.dir is None:
            if self.folder is not None:
                os.makedirs(self.folder, exist_ok=True)
            self.dir = tempfile.mkdtemp(prefix="suffix-queue-", dir=self.folder)
        return f"{self.dir}/{symbol}"

    def spill(self) -> None:
        for symbol, chunks in enumerate(self.ram):
            if chunks and symbol != self.current:
                at, common = np.concatenate([c[0] for c in chunks]), np.concatenate([c[1] for c in chunks])
                with open(self._path(symbol), "ab") as f:
                    for lo in range(0, len(at), BLOCK):
                        self.files.setdefault(symbol, []).append(len(at[lo : lo + BLOCK]))
                        f.write(at[lo : lo + BLOCK].astype("<i4").tobytes() + common[lo : lo + BLOCK].tobytes())
                self.ram[symbol] = []
        self.held = 0 if self.current is None else TUPLE * sum(len(a) for a, _ in self.ram[self.current])

    def blocks(self, symbol: int, last_first: bool = False):
        """The symbol's tuples in order (or from the last), while more may still be put."""
        if last_first:
            chunks = self.ram[symbol]
            if chunks:
                at, common = np.concatenate([c[0] for c in chunks]), np.concatenate([c[1] for c in chunks])
                for hi in range(len(at), 0, -BLOCK):
                    yield at[max(0, hi - BLOCK) : hi], common[max(0, hi - BLOCK) : hi]
            yield from self._stored(symbol, True)
            return
        # What is in files came first, what is in memory follows; a symbol that is being read is not spilled.
        self.current = symbol
        yield from self._stored(symbol, False)
        done = 0
        while done < len(chunks := self.ram[symbol]):
            # Many small chunks are read as one; the queue keeps the whole in their place.
            at, common = chunks[done] if len(chunks) == done + 1 else (np.concatenate([c[0] for c in chunks[done:]]), np.concatenate([c[1] for c in chunks[done:]]))
            chunks[done:] = [(at, common)]
            done += 1
            for lo in range(0, len(at), BLOCK):
                yield at[lo : lo + BLOCK], common[lo : lo + BLOCK]
        self.current = None

    def _stored(self, symbol: int, last_first: bool):
        """What the symbol's file holds, in its order or from its end, about BLOCK tuples at a time."""
        sizes = list(self.files.get(symbol, []))
        starts = np.concatenate([[0], np.cumsum(sizes)]).astype(np.int64)
        runs, a = [], 0
        while a < len(sizes):
            b = a + 1
            while b < len(sizes) and starts[b + 1] - starts[a] <= BLOCK:
                b += 1
            runs.append((a, b))
            a = b
        for a, b in reversed(runs) if last_first else runs:
            with open(self._path(symbol), "rb") as f:
                f.seek(TUPLE * int(starts[a]))
                raw = f.read(TUPLE * int(starts[b] - starts[a]))
            cut = TUPLE * (starts[a : b + 1] - starts[a])
            parts = [(np.frombuffer(raw, "<i4", n, int(x)), np.frombuffer(raw, np.uint8, n, int(x) + 4 * n)) for x, n in zip(cut, sizes[a:b])]
            yield np.concatenate([p[0] for p in parts]), np.concatenate([p[1] for p in parts])

    def close(self) -> None:
        import shutil

        if self.dir is not None:
            shutil.rmtree(self.dir, ignore_errors=True)


class Inducer:
    """From tuples in order to the tuples that stand one place before them, with the prefixes that they share."""

    def __init__(self, symbols: np.ndarray, wanted: np.ndarray, queue: BucketQueue, cap: int):
        self.symbols, self.wanted, self.queue, self.cap = symbols, wanted, queue, cap
        self.low = np.zeros(256, np.uint8)  # least common prefix met since a symbol's last tuple
        self.seen = np.zeros(256, bool)  # symbols that have a tuple
        n = np.arange(BLOCK + 2)
        self.log = np.where(n > 0, np.floor(np.log2(np.maximum(n, 1))), 0).astype(np.int8)

    def take(self, at: np.ndarray, common: np.ndarray) -> None:
        n = len(at)
        if not n:
            return
        before = at - 1
        ok = ((at > 0) & self.wanted[before]).nonzero()[0]
        least = int(common.min())
        if not len(ok):
            np.minimum(self.low, least, out=self.low)
            return
        q = before[ok]
        target = self.symbols[q]
        order = np.argsort(target, kind="stable")
        ok, q, target = ok[order], q[order], target[order]
        table = [common]
        while (1 << len(table)) <= n:
            half = 1 << (len(table) - 1)
            table.append(np.minimum(table[-1][:-half], table[-1][half:]))
        head = np.concatenate([[True], target[1:] != target[:-1]])
        start = np.where(head, 0, np.concatenate([[0], ok[:-1] + 1]))
        width = ok - start + 1
        level = self.log[width]
        low = np.empty(len(ok), np.uint8)
        for k in range(len(table)):
            sel = (level == k).nonzero()[0]
            if len(sel):
                t = table[k]
                low[sel] = np.minimum(t[start[sel]], t[ok[sel] - (1 << k) + 1])
        first = head.nonzero()[0]
        low[first] = np.minimum(low[first], self.low[target[first]])
        shared = np.minimum(low.astype(np.int16) + 1, self.cap).astype(np.uint8)
        shared[first] = np.where(self.seen[target[first]], shared[first], 0)
        ends = np.append(first[1:], len(ok))
        # What was met after each symbol's last tuple of the block.
        suffix = np.minimum.accumulate(common[::-1])[::-1]
        np.minimum(self.low, least, out=self.low)
        final = ok[ends - 1]
        self.low[target[first]] = np.where(final + 1 < n, suffix[np.minimum(final + 1, n - 1)], self.cap)
        self.seen[target[first]] = True
        for a, b in zip(first.tolist(), ends.tolist()):
            self.queue.put(int(target[a]), q[a:b], shared[a:b])


def _words(padded: np.ndarray, at: np.ndarray) -> np.ndarray:
    """Eight symbols at each place as one big-endian number."""
    view = np.lib.stride_tricks.sliding_window_view(padded, 8)
    return np.ascontiguousarray(view[at]).view(">u8").ravel().astype(np.uint64)


def sort_starred(symbols: np.ndarray, starred: np.ndarray, room: np.ndarray, cap: int) -> tuple[np.ndarray, np.ndarray]:
    """The suffixes at `starred` in order, up to `cap` symbols or their separator, and the prefix each shares with the
    one before it. Words of eight symbols refine the order; only suffixes that are still equal go on."""
    padded = np.concatenate([symbols, np.zeros(cap + 24, np.uint8)])
    at = starred.copy()
    common = np.zeros(len(at), np.int16)
    active = np.arange(len(at), dtype=np.int32)
    group = np.zeros(len(at), np.int32)
    off, groups = 0, 1
    while off < cap and len(active) > 1:
        # As many symbols as fit beside the group's number in one 64-bit key, so that one plain sort does.
        b = 8 if groups == 1 else (64 - (groups - 1).bit_length()) // 8
        p = at[active]
        left = np.clip(room[p] - off, 0, b)
        w = _words(padded, p + off) >> np.uint64(64 - 8 * b)
        short = (left < b).nonzero()[0]
        if len(short):
            cut = ((b - left[short]) * 8).astype(np.uint64)
            w[short] = np.where(left[short] > 0, (w[short] >> np.minimum(cut, np.uint64(63))) << np.minimum(cut, np.uint64(63)), np.uint64(0))
        order = np.argsort(w if groups == 1 else (group.astype(np.uint64) << np.uint64(8 * b)) | w)
        p, w, left, group = p[order], w[order], left[order], group[order]
        at[active] = p
        same = group[1:] == group[:-1]
        x = w[1:] ^ w[:-1]
        ended = np.minimum(left[1:], left[:-1])
        tie = same & (x == 0) & (ended == b) & (off + b < cap)
        split = (same & ~tie).nonzero()[0]
        xs = x[split]
        lead = np.zeros(len(xs), np.int16)
        for k in range(1, b):
            lead += xs < np.uint64(1 << (8 * k))
        lead[xs == 0] = b
        common[active[1:][split]] = np.minimum(off + np.minimum(lead, ended[split]), cap)
        off += b
        # Those in a tie with a neighbour go on; a new group starts at each that does not tie with the one before.
        stays = np.concatenate([tie, [False]]) | np.concatenate([[False], tie])
        new = np.cumsum(~np.concatenate([[False], tie]))[stays]
        active = active[stays]
        group = np.cumsum(np.concatenate([[0], new[1:] != new[:-1]]), dtype=np.int32) if len(new) else new.astype(np.int32)
        groups = int(group[-1]) + 1 if len(group) else 0
    return at, common.astype(np.uint8)


def repeated_starts(pieces: list[bytes], length: int = LENGTH, limit: int = QUEUE_BYTES, folder: str | None = None) -> list[np.ndarray]:
    """Per piece, the starts of `length`-byte strings that start anywhere else in the pieces, ascending.

    Suffixes of the pieces are sorted by induction: those of type S with an L before them ("starred") are sorted first;
    one sweep up the symbols induces all L suffixes from them, one sweep down induces all S suffixes from those. Tuples
    carry their common prefix with the one before; a string repeats where it is at least `length`.
    """
    if not 1 <= length <= 250:
        raise ValueError("length must be from 1 to 250")
    if not pieces:
        return []
    if sum(map(len, pieces)) + len(pieces) >= 1 << 31:
        raise ValueError("a shard holds less than 2 GB")
    sizes = np.array([len(p) for p in pieces])
    starts = np.concatenate([[0], np.cumsum(sizes + 1)])[:-1]
    total = int(sizes.sum()) + len(pieces) + 1
    s = np.full(total, SEPARATOR, np.uint8)
    for a, piece in zip(starts.tolist(), pieces):
        s[a : a + len(piece)] = np.frombuffer(piece, np.uint8) + BYTE0
    s[-1] = END
    n = total
    ends = np.ones(n, bool)  # of runs of one symbol
    np.not_equal(s[1:], s[:-1], out=ends[:-1])
    run_end = np.flatnonzero(ends).astype(np.int32)
    del ends
    rises = np.ones(len(run_end), bool)
    np.greater(s[run_end[:-1] + 1], s[run_end[:-1]], out=rises[:-1])
    lengths = np.diff(run_end, prepend=np.int32(-1))
    is_s = np.repeat(rises, lengths)
    run_left = np.repeat(run_end, lengths)
    run_left -= np.arange(-1, n - 1, dtype=np.int32)
    del run_end, rises, lengths
    is_l = ~is_s
    cap = length
    star = (np.flatnonzero(is_s[1:] & is_l[:-1]) + 1).astype(np.int32)
    # Symbols up to the separator of the piece, which no comparison passes.
    stops = np.append(starts + sizes, n - 1).astype(np.int32)
    room = np.repeat(stops, np.diff(np.concatenate([[-1], stops])))
    room -= np.arange(-1, n - 1, dtype=np.int32)
    star, star_common = sort_starred(s, star, room, cap)
    star_symbol = s[star]
    bounds = np.searchsorted(star_symbol, np.arange(257))
    repeated = np.zeros(n, bool)

    def mark(at, common, previous):
        hit = (common >= cap).nonzero()[0]
        if len(hit):
            repeated[at[hit]] = True
            repeated[at[hit[hit > 0] - 1]] = True
            if hit[0] == 0 and previous is not None:
                repeated[previous] = True

    def seam(a: int, b: int) -> int:
        return int(min(run_left[a], run_left[b], cap))

    ups, downs = BucketQueue(limit, folder), BucketQueue(limit, folder)
    try:
        up = Inducer(s, is_l, ups, cap)
        for c in range(256):
            last = None
            for at, common in ups.blocks(c):
                mark(at, common, last)
                up.take(at, common)
                last = int(at[-1])
            a, b = bounds[c], bounds[c + 1]
            if b > a:
                common = star_common[a:b].copy()
                common[0] = 0 if last is None else seam(last, int(star[a]))
                for lo in range(a, b, BLOCK):
                    up.take(star[lo : min(b, lo + BLOCK)], common[lo - a : min(b, lo + BLOCK) - a])
        down = Inducer(s, is_s, downs, cap)
        down.queue.put(END, np.array([n - 1], np.int32), np.zeros(1, np.uint8))
        down.seen[END] = True
        for c in range(255, -1, -1):
            last = None
            for at, common in downs.blocks(c):
                mark(at, common, last)
                down.take(at, common)
                last = int(at[-1])
            above = None  # prefix that the tuple above shares with the next one down
            for at, common in ups.blocks(c, last_first=True):
                at, common = at[::-1], common[::-1]
                if above is None:
                    above = 0 if last is None else seam(last, int(at[0]))
                    if above >= cap:
                        repeated[[last, int(at[0])]] = True
                down.take(at, np.concatenate([[above], common[:-1]]).astype(np.uint8))
                above = int(common[-1])
    finally:
        ups.close()
        downs.close()
    return [np.flatnonzero(repeated[a : a + max(0, z - length + 1)]) for a, z in zip(starts.tolist(), sizes.tolist())]


# ---- a corpus as shards -----------------------------------------------------------------------------------------

SHARD_BYTES = 2 << 20  # keys are sorted together up to about so many bytes; a key of more is split by its next grams


def finer(text: bytes, first: int, last: int, length: int = LENGTH, gram: int = GRAM) -> list[tuple[int, int, int]]:
    """(key, first, last) within the stretch of string starts first..last, all of one smallest gram: runs of starts that
    have the two next smallest grams in common, too. Equal strings have equal grams, so they have equal finer keys."""
    x = np.frombuffer(text, np.uint8)[first : last + length]
    h, w, top = gram_hashes(x, gram), length - gram + 1, np.uint64(0xFFFFFFFFFFFFFFFF)
    least = window_minima(h, w)
    second = window_minima(np.where(h == least[0], top, h), w)
    if second.min() == top:
        third = second
    else:
        # The third smallest depends on the second of each window: windows are judged by runs of equal second.
        edge = np.flatnonzero(np.concatenate([[True], second[1:] != second[:-1]]))
        third = np.empty_like(second)
        for a, b in zip(edge.tolist(), [*edge[1:].tolist(), len(second)]):
            own = h[a : b - 1 + w]
            third[a:b] = window_minima(np.where((own == least[0]) | (own == second[a]), top, own), w)
    with np.errstate(over="ignore"):
        both = mix(mix(least + np.uint64(1)) ^ mix(second + np.uint64(2)) * np.uint64(0x9E3779B97F4A7C15) ^ mix(third + np.uint64(3)) * np.uint64(0xC2B2AE3D27D4EB4F))
    edge = np.flatnonzero(np.concatenate([[True], both[1:] != both[:-1]]))
    return [(int(both[a].view(np.int64)), first + a, first + b - 1) for a, b in zip(edge.tolist(), [*edge[1:].tolist(), len(both)])]


def _place_hash(row: int, first: np.ndarray) -> np.ndarray:
    with np.errstate(over="ignore"):
        return mix(np.uint64(row & 0xFFFFFFFFFFFFFFFF) * np.uint64(0x9E3779B97F4A7C15) + first.astype(np.uint64)).view(np.int64)


def repeated_spans(docs: DataFrame, length: int = LENGTH, gram: int = GRAM, scratch: Scratch | None = None, limit: int = QUEUE_BYTES, shard_bytes: int = SHARD_BYTES) -> DataFrame:
    """(row_key, spans array<struct<lo, hi>>) of the bytes of `docs(row_key long, text string)` that a string of
    `length` bytes covers which starts anywhere else too. Spans of a row may overlap.

    1. Each row's string starts fall into stretches of equal key (`stretches`); keys that occur once are dropped.
    2. Stretches of equal bytes are one class; in a class of two or more every string repeats.
    3. Keys that have several classes, or a stretch that may repeat itself, are shards to sort: one member's bytes of each class go to the key's task, which
       suffix-sorts them by induction and reports the strings that repeat. Equal strings always meet: they share a key.
       A key of more than `shard_bytes` is split by the two next smallest grams, which equal strings share as well.
    Queues spill to the shared folder where that is a path of the file system, else to the task's own temporary one.
    """
    import xxhash

    scratch = scratch or Scratch(docs.sparkSession)
    spark = docs.sparkSession
    folder = f"{scratch.root}/queues".removeprefix("file:").replace("///", "/")
    folder = folder if folder.startswith("/") else None

    def keys(batches):
        for batch in batches:
            for part in slices(batch):
                found = [np.repeat(key, np.minimum(grams, 2)) for key, _, _, grams in (stretches(t, length, gram) for t in text_bytes(part.column(1)))]
                yield pa.RecordBatch.from_arrays([pa.array(np.concatenate(found) if found else np.empty(0, np.int64))], ["h"])

    often = scratch.table(docs.mapInArrow(keys, "h long").groupBy("h").agg(F.count("*").alias("n")).where("n > 1").select("h"))
    shared = spark.sparkContext.broadcast(bitmap(often, bitmap_bits(often.count())))

    def alive(batches):
        repeated = shared.value
        for batch in batches:
            for part in slices(batch):
                out = [[], [], [], [], [], [], []]
                for row, text in zip(part.column(0).to_pylist(), text_bytes(part.column(1))):
                    key, first, last, grams = stretches(text, length, gram)
                    for i in np.flatnonzero(in_bitmap(repeated, key)).tolist():
                        digest = xxhash.xxh3_128_digest(text[first[i] : last[i] + length])
                        out[3].append(digest), out[1].append(int(first[i])), out[2].append(int(last[i])), out[0].append(int(key[i])), out[4].append(row)
                    sel = np.flatnonzero(in_bitmap(repeated, key))
                    out[5].append(_place_hash(row, first[sel])), out[6].append(grams[sel] > 1)
                cc = np.frombuffer(b"".join(out[3]), np.int64).reshape(-1, 2)
                place = np.concatenate(out[5]) if out[5] else np.empty(0, np.int64)
                yield pa.RecordBatch.from_arrays([pa.array(out[0], pa.int64()), pa.array(cc[:, 0].copy()), pa.array(cc[:, 1].copy()), pa.array(out[4], pa.int64()), pa.array(out[1], pa.int64()), pa.array(out[2], pa.int64()), pa.array(place), pa.array(np.concatenate(out[6]) if out[6] else np.empty(0, bool))], ["h", "c1", "c2", "row_key", "first", "last", "place", "selfish"])

    placed = scratch.table(docs.mapInArrow(alive, "h long, c1 long, c2 long, row_key long, first long, last long, place long, selfish boolean"))
    classes = scratch.table(placed.groupBy("h", "c1", "c2").agg(F.count("*").alias("n"), F.min("place").alias("place"), F.max("selfish").alias("selfish"), F.max(F.col("last") - F.col("first") + length).alias("size")))
    several = classes.groupBy("h").agg(F.count("*").alias("k"), F.max("selfish").alias("selfish"), F.sum("size").alias("size")).where("k > 1 or selfish").select("h", "size")
    large = several.where(F.col("size") > shard_bytes).select("h")
    split = spark.sparkContext.broadcast(bitmap(large, bitmap_bits(large.count())))
    to_sort = scratch.table(classes.join(several, "h").select("h", "c1", "c2", "place"))
    wanted = spark.sparkContext.broadcast(bitmap(to_sort.select(F.col("place").alias("h")), bitmap_bits(to_sort.count())))

    def content(batches):
        repeated, members, hot = shared.value, wanted.value, split.value
        for batch in batches:
            for part in slices(batch):
                out = [[], [], [], [], []]
                for row, text in zip(part.column(0).to_pylist(), text_bytes(part.column(1))):
                    key, first, last, _ = stretches(text, length, gram, False)
                    sel = np.flatnonzero(in_bitmap(repeated, key))
                    sel = sel[in_bitmap(members, _place_hash(row, first[sel]))]
                    for i, is_hot in zip(sel.tolist(), in_bitmap(hot, key[sel]).tolist()):
                        a, b = int(first[i]), int(last[i])
                        digest = xxhash.xxh3_128_digest(text[a : b + length])
                        for k, lo, hi in finer(text, a, b, length, gram) if is_hot else [(int(key[i]), a, b)]:
                            out[0].append(int(key[i])), out[1].append(digest), out[2].append(k), out[3].append(lo - a), out[4].append(text[lo : hi + length])
                cc = np.frombuffer(b"".join(out[1]), np.int64).reshape(-1, 2)
                yield pa.RecordBatch.from_arrays([pa.array(out[0], pa.int64()), pa.array(cc[:, 0].copy()), pa.array(cc[:, 1].copy()), *(pa.array(out[i], pa.int64()) for i in (2, 3)), pa.array(out[4], pa.binary())], ["h", "c1", "c2", "k", "off", "piece"])

    def sort_shard(batches):
        pieces, names, size, last_key = [], [], 0, None

        def flush():
            out = [[], [], []]
            for (c1, c2, off), at in zip(names, repeated_starts(pieces, length, limit, folder)):
                if len(at):
                    at = at + off
                    cut = np.flatnonzero(np.diff(at) > 1)
                    lo, hi = at[np.append(0, cut + 1)], at[np.append(cut, len(at) - 1)]
                    out[0].append(c1), out[1].append(c2), out[2].append([{"a": int(a), "b": int(b)} for a, b in zip(lo, hi)])
            pieces.clear(), names.clear()
            kind = pa.list_(pa.struct([("a", pa.int64()), ("b", pa.int64())]))
            return pa.RecordBatch.from_arrays([pa.array(out[0], pa.int64()), pa.array(out[1], pa.int64()), pa.array(out[2], kind)], ["c1", "c2", "runs"])

        for batch in batches:
            for part in slices(batch, 1024):
                for key, c1, c2, off, piece in zip(*(c.to_pylist() for c in part.columns)):
                    if key != last_key and size >= shard_bytes:
                        yield flush()
                        size = 0
                    if names and key == last_key and names[-1] == (c1, c2, off):
                        continue  # the same class again: rows of equal key stand together, in the order of their class
                    pieces.append(piece), names.append((c1, c2, off))
                    size, last_key = size + len(piece), key
        if pieces:
            yield flush()

    sent = docs.mapInArrow(content, "h long, c1 long, c2 long, k long, off long, piece binary")
    shards = sent.join(several, "h", "left_semi").select("k", "c1", "c2", "off", "piece").repartition(F.col("k")).sortWithinPartitions("k", "c1", "c2", "off")
    judged = scratch.table(shards.mapInArrow(sort_shard, "c1 long, c2 long, runs array<struct<a:long,b:long>>"))
    whole = classes.where("n > 1").select("c1", "c2", F.lit(None).cast("array<struct<a:bigint,b:bigint>>").alias("runs"), F.lit(True).alias("whole"))
    partly = judged.join(classes.where("n = 1").select("c1", "c2"), ["c1", "c2"]).select("c1", "c2", "runs", F.lit(False).alias("whole"))
    verdict = whole.union(partly)
    hits = placed.select("c1", "c2", "row_key", "first", "last").join(verdict, ["c1", "c2"]).select("row_key", "first", "last", "runs", "whole")
    every = hits.where("whole").select("row_key", F.col("first").alias("lo"), (F.col("last") + length).alias("hi"))
    some = hits.where("not whole").select("row_key", "first", F.explode("runs").alias("r")).select("row_key", (F.col("first") + F.col("r.a")).alias("lo"), (F.col("first") + F.col("r.b") + length).alias("hi"))
    return every.union(some).groupBy("row_key").agg(F.collect_list(F.struct("lo", "hi")).alias("spans"))


def _merge(spans: list[tuple[int, int]]) -> list[tuple[int, int]]:
    out: list[list[int]] = []
    for lo, hi in sorted(spans):
        if out and lo <= out[-1][1]:
            out[-1][1] = max(out[-1][1], hi)
        else:
            out.append([lo, hi])
    return [(a, b) for a, b in out]


def remove_repeats(docs: DataFrame, id_col: str = "doc_id", text_col: str = "text", length: int = LENGTH, keep_bytes: bool = False, scratch: Scratch | None = None, limit: int = QUEUE_BYTES, shard_bytes: int = SHARD_BYTES) -> DataFrame:
    """doc_id, n_bytes, n_removed, n_spans, kept_sha256 (and the kept bytes, when asked for): one row per row of `docs`.

    Every byte is removed that a string of `length` bytes covers which also starts anywhere else, in the same text or
    another, as the texts came in. Null texts are empty. Rows that share id and text repeat each other.
    """
    scratch = scratch or Scratch(docs.sparkSession)
    base = docs.select(docs[id_col].cast("long").alias("doc_id"), docs[text_col].cast("string").alias("text"))
    keyed = base.select("doc_id", F.xxhash64("doc_id", "text").alias("row_key"), "text")
    spans = scratch.table(repeated_spans(keyed.select("row_key", "text"), length, scratch=scratch, limit=limit, shard_bytes=shard_bytes))
    touched = keyed.sparkSession.sparkContext.broadcast(bitmap(spans.select(F.col("row_key").alias("h")), bitmap_bits(spans.count())))

    # Only rows that may have spans are sent to meet them; the others are finished where they are read.
    def send(batches):
        for batch in batches:
            for part in slices(batch):
                yield part.filter(pa.array(in_bitmap(touched.value, part.column(1).to_numpy())))

    def stay(batches):
        none = pa.list_(pa.int64())
        for batch in batches:
            for part in slices(batch):
                own = part.filter(pa.array(~in_bitmap(touched.value, part.column(1).to_numpy())))
                nothing = pa.nulls(own.num_rows, none)
                yield from cut([pa.RecordBatch.from_arrays([own.column(0), own.column(2), nothing, nothing], ["doc_id", "text", "lo", "hi"])])

    def cut(batches):
        import hashlib

        for batch in batches:
            for part in slices(batch):
                rows = []
                for doc, text, lo, hi in zip(part.column(0).to_pylist(), text_bytes(part.column(1)), part.column(2).to_pylist(), part.column(3).to_pylist()):
                    gone = _merge(list(zip(lo, hi))) if lo else []
                    kept, at = [], 0
                    for a, b in gone:
                        kept.append(text[at:a])
                        at = b
                    left = b"".join([*kept, text[at:]])
                    rows.append((doc, len(text), len(text) - len(left), len(gone), hashlib.sha256(left).hexdigest(), left))
                cols = list(zip(*rows)) or [[]] * 6
                arrays = [pa.array(c, t) for c, t in zip(cols, (pa.int64(), pa.int64(), pa.int64(), pa.int64(), pa.string()))]
                names = ["doc_id", "n_bytes", "n_removed", "n_spans", "kept_sha256"]
                if keep_bytes:
                    arrays.append(pa.array(cols[5], pa.binary()))
                    names.append("kept")
                yield pa.RecordBatch.from_arrays(arrays, names)

    kinds = "doc_id long, n_bytes long, n_removed long, n_spans long, kept_sha256 string" + (", kept binary" if keep_bytes else "")
    sent = keyed.mapInArrow(send, "doc_id long, row_key long, text string").join(spans, "row_key", "left").select("doc_id", "text", F.col("spans.lo").alias("lo"), F.col("spans.hi").alias("hi"))
    return keyed.mapInArrow(stay, kinds).union(sent.mapInArrow(cut, kinds))


def op7_suffix_array_dedup(spark, sf_dir: str) -> DataFrame:
    """All `documents`, 200 bytes."""
    return remove_repeats(spark.read.parquet(f"{sf_dir}/documents.parquet"))
