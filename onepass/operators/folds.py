"""Per-task folds: Arrow batches of points in, one packed matrix out."""

from __future__ import annotations

import numpy as np
import pyarrow as pa


def block_of(batch: pa.RecordBatch, size: int, has_y: bool, weighted: bool, packed: bool, missing: str, fill: np.ndarray | None):
    """(z, w, rows left out): the batch as a block of points, the constant first."""
    n = batch.num_rows
    z = np.ones((n, size))
    bad = np.zeros(n, bool)
    at = 0
    if packed:
        d = size - 1 - has_y
        xs = batch.column("xs")
        whole = xs.null_count == 0 and len(xs.values) and xs.flatten().null_count == 0
        lengths = np.diff(xs.offsets.to_numpy()) if n else np.zeros(0, int)
        if whole and (lengths == d).all():
            z[:, 1 : d + 1] = xs.flatten().to_numpy(zero_copy_only=False).reshape(n, d)
        else:
            for i, row in enumerate(xs.to_pylist()):
                if row is not None and len(row) == d:
                    z[i, 1 : d + 1] = [np.nan if v is None else v for v in row]
                else:
                    z[i, 1 : d + 1] = np.nan
        at = d
    for i in range(size - 1 - at):
        z[:, at + i + 1] = batch.column(f"v{i}").to_numpy(zero_copy_only=False)
    w = batch.column("w").to_numpy(zero_copy_only=False).astype(float) if weighted else None
    off = ~np.isfinite(z)
    if off.any():
        if missing == "error":
            raise ValueError("a value is null, NaN or infinite (missing='error')")
        if missing == "drop":
            bad |= off.any(axis=1)
        else:
            z = np.where(off, 0.0 if fill is None else fill[None, :], z)
    if w is not None:
        bad |= ~np.isfinite(w)
    if bad.any():
        z, w = z[~bad], None if w is None else w[~bad]
    return z, w, int(bad.sum())


def product(z: np.ndarray, w: np.ndarray | None, form: str = "block", triangular: bool = True) -> np.ndarray:
    """Sum of z z' over the rows: one block product, or row by row; the upper triangle alone or the full square."""
    if form == "block":
        return z.T @ (z if w is None else z * w[:, None])
    p = z.shape[1]
    out = np.zeros((p, p))
    if triangular:
        for a in range(p):
            out[a, a:] = (z[:, a] if w is None else z[:, a] * w) @ z[:, a:]
        return out + np.triu(out, 1).T
    for row, weight in zip(z, np.ones(len(z)) if w is None else w):
        out += weight * np.outer(row, row)
    return out


FOLD_SCHEMA = "part int, dropped long, shift array<double>, packed array<double>"
_FOLD_TYPES = (pa.int32(), pa.int64(), pa.list_(pa.float64()), pa.list_(pa.float64()))


def _fold_row(part: int, dropped: int, shift: np.ndarray, packed: np.ndarray) -> pa.RecordBatch:
    values = (part, dropped, shift.tolist(), packed.tolist())
    return pa.RecordBatch.from_arrays([pa.array([v], t) for v, t in zip(values, _FOLD_TYPES)], ["part", "dropped", "shift", "packed"])


def fold_blocks(size: int, has_y: bool, weighted: bool, packed: bool, missing: str, shift: np.ndarray | None, fill=None, form: str = "block", triangular: bool = True):
    """A mapInArrow function: (part, dropped, shift, packed) once per task that has rows. Without a shift, a task takes
    the mean of the first batch that has a row to count."""

    def run(batches):
        total, dropped, seen, about = np.zeros((size, size)), 0, False, shift
        for batch in batches:
            if not batch.num_rows:
                continue
            seen = True
            z, w, out = block_of(batch, size, has_y, weighted, packed, missing, fill)
            dropped += out
            if not len(z):
                continue
            if about is None:
                about = np.append(0.0, z[:, 1:].mean(axis=0))
            total += product(z - about, w, form, triangular)
        if seen:
            yield _fold_row(_task(), dropped, np.zeros(size) if about is None else about, total[np.triu_indices(size)])

    return run


def _task() -> int:
    from pyspark import TaskContext

    context = TaskContext.get()
    return context.partitionId() if context else 0


def _moved(packed: np.ndarray, size: int, by: np.ndarray) -> np.ndarray:
    """The packed sums of z z' as sums of (z + by)(z + by)', where by has a zero for the constant."""
    if not by.any():
        return packed
    full = np.zeros((size, size))
    full[np.triu_indices(size)] = packed
    full += np.triu(full, 1).T
    sums = full[0].copy()
    full += np.outer(sums, by) + np.outer(by, sums) + full[0, 0] * np.outer(by, by)
    return full[np.triu_indices(size)]


def merged(rows) -> tuple[np.ndarray | None, np.ndarray | None, int]:
    """(packed, point, dropped) of rows (part, dropped, shift, packed), added in the order of their parts about the point
    of the first that has weight; compensated, so many parts lose no digits."""
    rows = sorted(rows, key=lambda r: r[0])
    if not rows:
        return None, None, 0
    point = np.asarray(next((r for r in rows if r[3][0]), rows[0])[2])
    total, lost = np.zeros(len(rows[0][3])), np.zeros(len(rows[0][3]))
    for r in rows:
        x = np.asarray(r[3])
        if x[0]:
            x = _moved(x, len(point), np.asarray(r[2]) - point)
        x = x - lost
        new = total + x
        lost = (new - total) - x
        total = new
    return total, point, sum(r[1] for r in rows)


def add_packed(batches):
    """Second level: the packed matrices of a task, brought to one point and added."""
    rows = [r for b in batches for r in zip(*(b.column(c).to_pylist() for c in ("part", "dropped", "shift", "packed")))]
    if rows:
        total, point, dropped = merged(rows)
        yield _fold_row(min(r[0] for r in rows), dropped, point, total)


TILE_SCHEMA = "ti int, tj int, r int, body binary"


def _tile_batch(rows: list[tuple]) -> pa.RecordBatch:
    cols = list(zip(*rows)) or [[]] * 4
    return pa.RecordBatch.from_arrays([*(pa.array(c, pa.int32()) for c in cols[:3]), pa.array(cols[3], pa.binary())], ["ti", "tj", "r", "body"])


def fold_tiles(pairs: list[tuple[int, int]], cuts: list[int], shift: np.ndarray, args: tuple, counts: bool):
    """A mapInArrow function: the rows of some tiles, each summed over the task, and how many rows it left out."""

    def run(batches):
        total, dropped = {}, 0
        for batch in batches:
            if not batch.num_rows:
                continue
            z, w, out = block_of(batch, *args)
            z, dropped = z - shift, dropped + out
            for i, j in pairs:
                right = z[:, cuts[j] : cuts[j + 1]]
                block = z[:, cuts[i] : cuts[i + 1]].T @ (right if w is None else right * w[:, None])
                if (i, j) in total:
                    total[i, j] += block
                else:
                    total[i, j] = block
        for (i, j), block in total.items():
            for lo in range(0, len(block), 64):
                yield _tile_batch([(i, j, lo + k, row.tobytes()) for k, row in enumerate(block[lo : lo + 64])])
        if counts:
            yield _tile_batch([(-1, -1, 0, np.array([float(dropped)]).tobytes())])

    return run


def add_tile_rows(batches):
    """Sums of rows that stand together by (ti, tj, r); one row is held at a time."""
    name, total, done = None, None, []
    for batch in batches:
        for *key, body in zip(*(c.to_pylist() for c in batch.columns)):
            x = np.frombuffer(body)
            if key == name:
                total = total + x
                continue
            if name is not None:
                done.append((*name, total.tobytes()))
                if len(done) >= 64:
                    yield _tile_batch(done)
                    done = []
            name, total = key, x
    if name is not None:
        yield _tile_batch([*done, (*name, total.tobytes())])


def tile_entries(tile: int):
    """A mapInArrow function: rows of tiles to (a, b, v) with a <= b."""

    def run(batches):
        for batch in batches:
            for ti, tj, r, body in zip(*(c.to_pylist() for c in batch.columns)):
                v = np.frombuffer(body)
                a, first = ti * tile + r, tj * tile
                skip = max(0, a - first)
                n = len(v) - skip
                if n > 0:
                    yield pa.RecordBatch.from_arrays([pa.array(np.full(n, a, np.int32)), pa.array(np.arange(first + skip, first + skip + n, dtype=np.int32)), pa.array(v[skip:])], ["a", "b", "v"])

    return run


def fold_by_key(size: int, has_y: bool, weighted: bool, packed: bool, missing: str, shift: np.ndarray, keys: list[str], fill=None, limit: int = 20_000):
    """A mapInArrow function: one packed matrix per key and task. A task that meets more than `limit` keys hands on what
    it has and starts anew, so its memory is bounded; the shuffle that follows adds the parts."""

    def run(batches):
        held: dict[tuple, np.ndarray] = {}

        def flush():
            if held:
                names = list(held)
                cols = [pa.array([k[i] for k in names], kinds[i]) for i in range(len(keys))]
                yield pa.RecordBatch.from_arrays([*cols, pa.array([held[k].tolist() for k in names], pa.list_(pa.float64()))], [*keys, "packed"])
                held.clear()

        tri, kinds = np.triu_indices(size), []
        for batch in batches:
            if not batch.num_rows:
                continue
            kinds = [batch.column(k).type for k in keys]
            table = pa.table({k: batch.column(k) for k in keys})
            codes = {}
            which = np.fromiter((codes.setdefault(k, len(codes)) for k in zip(*(table.column(k).to_pylist() for k in keys))), np.int64, batch.num_rows)
            order = np.argsort(which, kind="stable")
            cuts = np.searchsorted(which[order], np.arange(len(codes) + 1))
            names = list(codes)
            for g, name in enumerate(names):
                part = batch.take(pa.array(order[cuts[g] : cuts[g + 1]]))
                z, w, _ = block_of(part, size, has_y, weighted, packed, missing, fill)
                if not len(z):
                    continue
                flat = product(z - shift, w)[tri]
                held[name] = held[name] + flat if name in held else flat
                if len(held) > limit:
                    yield from flush()
        yield from flush()

    return run


SPARSE_PAIRS = 1 << 21  # products that a task holds before it adds those of equal place


def fold_sparse(batches):
    """Rows (idx array<int>, val array<double>) to (a, b, v) with a <= b; index 0 is the constant, idx counts from 1. Rows
    of equal length are multiplied together as arrays; a null row counts towards (-1, -1)."""
    keys, sums, held = [], [], 0

    def added():
        k, x = np.concatenate(keys), np.concatenate(sums)
        names, which = np.unique(k, return_inverse=True)
        return names, np.bincount(which, x, len(names))

    def rows_of(a, b, x):
        return pa.RecordBatch.from_arrays([pa.array(a.astype(np.int32)), pa.array(b.astype(np.int32)), pa.array(x)], ["a", "b", "v"])

    def out(names, x):
        return rows_of(names >> 32, names & 0xFFFFFFFF, x)

    for batch in batches:
        idx, val = batch.column(0), batch.column(1)
        gone = idx.null_count
        if gone:
            yield rows_of(np.array([-1]), np.array([-1]), np.array([float(gone)]))
            live = idx.is_valid()
            idx, val = idx.filter(live), val.filter(live)
        ends = idx.offsets.to_numpy()
        at, x = idx.values.to_numpy(zero_copy_only=False).astype(np.int64), val.values.to_numpy(zero_copy_only=False)
        size = np.diff(ends)
        for n in np.unique(size).tolist():
            rows = np.flatnonzero(size == n)
            i, j = np.triu_indices(n + 1)
            step = max(1, SPARSE_PAIRS // len(i))
            for lo in range(0, len(rows), step):
                place = ends[:-1][rows[lo : lo + step]][:, None] + np.arange(n)
                a, v = np.zeros((len(place), n + 1), np.int64), np.ones((len(place), n + 1))
                order = np.argsort(at[place], axis=1)
                a[:, 1:], v[:, 1:] = np.take_along_axis(at[place], order, 1), np.take_along_axis(x[place], order, 1)
                keys.append(((a[:, i] << 32) + a[:, j]).ravel()), sums.append((v[:, i] * v[:, j]).ravel())
                held += len(keys[-1])
                if held >= SPARSE_PAIRS:
                    names, total = added()
                    if len(names) > SPARSE_PAIRS // 2:
                        yield out(names, total)
                        keys, sums, held = [], [], 0
                    else:
                        keys, sums, held = [names], [total], len(names)
    if keys:
        yield out(*added())
