"""Phase 1: one scan of the points makes the matrix. Strategies differ in mechanism, not in what they return.

native  one aggregate for each distinct entry, partial and final hash aggregation in the JVM; for few variables
arrow   each task folds Arrow batches with a BLAS product and emits one packed row; the default beyond
tiled   the matrix is cut into tiles, folded in groups that fit a task, for matrices larger than a task's memory
sparse  coordinates of non-zero values are multiplied within rows of equal count; for mostly zero points
tree    the classic tree aggregation over an RDD, for comparison
"""

from __future__ import annotations

import time
from dataclasses import dataclass, replace
from decimal import Decimal

import numpy as np
from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from onepass.design import DesignSpec
from onepass.errors import EmptyMoments, PrecisionError, SpecError, TooWide
from onepass.moments import Moments, entries, unpack
from onepass.operators import folds

NATIVE_ENTRIES = 91  # beyond, so many aggregates no longer compile into one stage
TASK_BYTES = 512 << 20  # two matrices must fit
COLLECT_PARTS = 512  # more packed rows than these are added on the executors first


@dataclass(frozen=True)
class Plan:
    strategy: str
    p: int
    entries: int
    matrix_bytes: int


def choose(spec: DesignSpec, exact: bool = False) -> Plan:
    d = len(spec.names)
    p, m = d + 1 + (spec.y is not None), entries(d, spec.y is not None)
    size = 2 * 8 * p * p
    if exact or (m <= NATIVE_ENTRIES and spec.packed() is None):
        return Plan("native", p, m, size)
    return Plan("arrow" if size <= TASK_BYTES else "tiled", p, m, size)


def summarize(df: DataFrame, spec: DesignSpec, strategy: str = "auto", shift="none", exact: bool = False, form: str = "block", triangular: bool = True, tile: int = 2048) -> Moments:
    """The summary of `df` under `spec`.

    shift: 'none', 'pilot' (a point near the data; with the arrow strategy, which 'auto' then takes, each task takes the
    mean of its first batch and the parts are brought to one point as they are added, so there is still one scan; the
    others read some rows first) or a vector for x and y. exact: integer columns only, summed as decimals, equal in any order. form and triangular:
    block product or sum of outer products, half or full square (arrow strategy).
    """
    plan = choose(spec, exact)
    own = isinstance(shift, str) and shift == "pilot"
    if strategy == "auto":
        strategy = "arrow" if own and plan.matrix_bytes <= TASK_BYTES else plan.strategy
    began = time.perf_counter()
    vector = np.zeros(plan.p)
    if own:
        vector = "pilot" if strategy == "arrow" and not exact else pilot(df, spec)
    elif not isinstance(shift, str):
        vector[1:] = np.asarray(shift, float)
    elif shift != "none":
        raise SpecError(f"shift={shift!r}")
    if exact:
        out = _exact(df, spec)
    elif strategy == "native":
        out = _native(df, spec, vector)
    elif strategy == "arrow":
        if plan.matrix_bytes > TASK_BYTES:
            raise TooWide(f"{plan.p} x {plan.p} doubles twice do not fit a task; use strategy='tiled'")
        out = _arrow(df, spec, vector, form, triangular)
    elif strategy == "tiled":
        out = _tiled(df, spec, vector, tile)
    elif strategy == "sparse":
        out = _sparse(df, spec)
    elif strategy == "tree":
        out = _tree(df, spec, vector)
    else:
        raise SpecError(f"strategy={strategy!r}")
    return replace(out, fingerprint=spec.fingerprint(), timings={"summarize": time.perf_counter() - began})


def _moments(spec: DesignSpec, mat: np.ndarray, vector=None, dropped: int = 0) -> Moments:
    return Moments(spec.names, mat, spec.y_name, vector, dropped)


def pilot(df: DataFrame, spec: DesignSpec, rows: int = 1000) -> np.ndarray:
    """Means over a few rows that a scan meets first, zeros for the constant and where nothing is finite."""
    cols = spec.columns(df)
    few = df.select(*[c.alias(f"v{i}") for i, (_, c) in enumerate(cols)]).limit(rows)
    got = few.agg(*[F.avg(F.when(F.abs(F.col(f"v{i}")) < 1e300, F.col(f"v{i}"))).alias(f"v{i}") for i in range(len(cols))]).first()
    return np.array([0.0, *(v or 0.0 for v in got)])


def usable(column):
    """Neither null, NaN nor infinite; names the column once, so an expression behind it is computed once."""
    return F.coalesce(column * 0.0 == 0.0, F.lit(False))


def values(df: DataFrame, spec: DesignSpec, keep: list[str] | None = None) -> DataFrame:
    """keep, v0 .. (x, then y), w when weighted, and one: 1.0, or null in rows that the missing policy leaves out, whose
    other values are null, too. No filter: a filter would be pushed below the projection and compute each expression
    again, and sums pass over nulls anyhow."""
    keep = list(keep or [])
    cols = spec.columns(df)
    names = [f"v{i}" for i in range(len(cols))]
    weight = ["w"] if spec.weight else []
    z = df.select(*[df[k] for k in keep], *[c.alias(v) for v, (_, c) in zip(names, cols)], *([df[spec.weight].cast("double").alias("w")] if weight else []))
    must = weight
    if spec.missing == "drop":
        must = [*names, *weight]
    elif spec.missing == "error":
        z = z.select(*keep, *[F.when(usable(F.col(v)), F.col(v)).otherwise(F.raise_error(F.lit(f"missing value in {v}"))).alias(v) for v in names], *weight)
    else:
        fill = _fill(df, spec)
        z = z.select(*keep, *[F.when(usable(F.col(v)), F.col(v)).otherwise(0.0 if fill is None else float(fill[i + 1])).alias(v) for i, v in enumerate(names)], *weight)
    if not must:
        return z.withColumn("one", F.lit(1.0))
    ok = must[0] and F.coalesce(sum((F.col(v) * 0.0 for v in must[1:]), F.col(must[0]) * 0.0) == 0.0, F.lit(False))
    z = z.select(*keep, *names, *weight, ok.alias("ok"))
    return z.select(*keep, *[F.when(F.col("ok"), F.col(v)).alias(v) for v in [*names, *weight]], F.when(F.col("ok"), 1.0).alias("one"))


def clean(df: DataFrame, spec: DesignSpec) -> tuple[DataFrame, int]:
    """The rows of `values` that count, for strategies and rivals that need rows; and the number of variables."""
    z = values(df, spec).where("one is not null").drop("one")
    return z, len(z.columns) - (spec.weight is not None)


def cross_moments(names: list[str], shift=None, weight: str | None = None, one: str | None = None):
    """The aggregates, one for each distinct entry: a list of ((a, b), Column). Usable in any groupBy().agg()."""
    shift = np.zeros(len(names) + 1) if shift is None else shift
    v = [F.col(one) if one else F.lit(1.0), *((F.col(c) - float(s)) if s else F.col(c) for c, s in zip(names, shift[1:]))]
    w = F.col(weight) if weight else None
    out = []
    for a in range(len(v)):
        for b in range(a, len(v)):
            term = v[b] if a == 0 else v[a] * v[b]
            out.append(((a, b), F.sum(term if w is None else term * w)))
    return out


def _native(df: DataFrame, spec: DesignSpec, vector: np.ndarray) -> Moments:
    z = values(df, spec)
    k = len(vector) - 1
    aggs = cross_moments([f"v{i}" for i in range(k)], vector, "w" if spec.weight else None, "one")
    row = z.agg(*[c.alias(f"m{a}_{b}") for (a, b), c in aggs], (F.count(F.lit(1)) - F.count("one")).alias("dropped")).first()
    mat = np.zeros((k + 1, k + 1))
    for (a, b), _ in aggs:
        mat[a, b] = mat[b, a] = row[f"m{a}_{b}"] or 0.0
    return _moments(spec, mat, vector, row.dropped)


def exact_long(df: DataFrame, columns: list[str], precision: int = 18) -> DataFrame:
    """(a, b, v decimal(38,0)) of integer columns: sums that no order of rows changes. Index 0 is the constant."""
    if 2 * precision > 38:
        raise PrecisionError(f"products of {precision}-digit integers do not fit 38 digits")
    kind = f"decimal({precision},0)"
    v = [F.lit(1).cast(kind), *(F.col(c).cast(kind) for c in columns)]
    cells = [(a, b) for a in range(len(v)) for b in range(a, len(v))]
    whole = df.agg(*[F.try_sum((v[a] * v[b]).cast("decimal(38,0)")).alias(f"m{a}_{b}") for a, b in cells])
    stacked = ", ".join(f"{a}, {b}, m{a}_{b}" for a, b in cells)
    return whole.select(F.expr(f"stack({len(cells)}, {stacked}) as (a, b, v)"))


def _exact(df: DataFrame, spec: DesignSpec) -> Moments:
    cols = spec.columns(df)
    names = [f"v{i}" for i in range(len(cols))]
    ints = df.select(*[c.cast("decimal(18,0)").alias(v) for v, (_, c) in zip(names, cols)]).na.drop()
    mat = np.zeros((len(names) + 1,) * 2)
    for r in exact_long(ints, names).collect():  # one row an entry
        if r.v is None and ints.head(1):
            raise PrecisionError(f"entry ({r.a}, {r.b}) overflows 38 digits")
        mat[r.a, r.b] = mat[r.b, r.a] = float(r.v or Decimal(0))
    return _moments(spec, mat)


def _fill(df: DataFrame, spec: DesignSpec) -> np.ndarray | None:
    if spec.missing != "mean":
        return None
    cols = spec.columns(df)
    got = df.select(*[c.alias(f"v{i}") for i, (_, c) in enumerate(cols)]).agg(*[F.avg(F.when(usable(F.col(f"v{i}")), F.col(f"v{i}"))) for i in range(len(cols))]).first()
    return np.array([1.0, *(v or 0.0 for v in got)])


def partials(df: DataFrame, spec: DesignSpec, vector=None, form: str = "block", triangular: bool = True) -> DataFrame:
    """One packed matrix for each task with rows, about the point in `shift`. The projection is native, so only its
    columns are read. vector: that point, None for zero, 'pilot' for one of each task's own."""
    size = len(spec.names) + 1 + (spec.y is not None)
    own = isinstance(vector, str)
    fold = folds.fold_blocks(size, spec.y is not None, spec.weight is not None, spec.packed() is not None, spec.missing, None if own else np.zeros(size) if vector is None else vector, _fill(df, spec), form, triangular)
    return spec.project(df).mapInArrow(fold, folds.FOLD_SCHEMA)


def combine(parts: DataFrame, tasks: int) -> tuple[np.ndarray | None, np.ndarray | None, int]:
    """(packed sum, its point, rows left out) of the packed matrices, in the order of their parts. With many of them,
    about sqrt(tasks) combiners add most of them first, so that the driver gets few."""
    if tasks > COLLECT_PARTS:
        few = int(np.sqrt(tasks)) + 1
        parts = parts.repartition(few, F.pmod("part", F.lit(few))).mapInArrow(folds.add_packed, folds.FOLD_SCHEMA)
    return folds.merged(parts.collect())


def _arrow(df: DataFrame, spec: DesignSpec, vector, form: str, triangular: bool) -> Moments:
    parts = partials(df, spec, vector, form, triangular)
    total, point, dropped = combine(parts, parts.rdd.getNumPartitions())
    size = len(spec.names) + 1 + (spec.y is not None)
    return _moments(spec, np.zeros((size, size)) if total is None else unpack(total, size), point, dropped)


def _tree(df: DataFrame, spec: DesignSpec, vector: np.ndarray, depth: int = 2) -> Moments:
    z = values(df, spec)
    k, weighted = len(vector) - 1, spec.weight is not None

    def add(total, row):
        if row[-1] is None:
            return total[0], total[1] + 1
        x = np.append(1.0, row[:k]) - vector
        return total[0] + np.outer(x, x) * (row[k] if weighted else 1.0), total[1]

    mat, dropped = z.rdd.map(tuple).treeAggregate((np.zeros((k + 1, k + 1)), 0), add, lambda a, b: (a[0] + b[0], a[1] + b[1]), depth)
    return _moments(spec, mat, vector, dropped)


def _tiles(df: DataFrame, spec: DesignSpec, vector, tile: int, task_bytes: int) -> DataFrame:
    """(ti, tj, r, body): summed rows of tiles as bytes, ti <= tj; the count of rows left out as tile -1.

    The tiles are dealt into groups that fit `task_bytes` together. Each group is a fold of its own over the data, which
    sums its tiles in memory and ships every row of them once a task; rows are then added where they meet, a row at a
    time. So neither the shuffle nor any task's memory grows with the number of batches.
    """
    size = len(spec.names) + 1 + (spec.y is not None)
    vector = np.zeros(size) if vector is None else vector
    cuts = [*range(0, size, tile), size]
    pairs = [(i, j) for i in range(len(cuts) - 1) for j in range(i, len(cuts) - 1)]
    per_group = max(1, task_bytes // (8 * tile * tile))
    args = (size, spec.y is not None, spec.weight is not None, spec.packed() is not None, spec.missing, _fill(df, spec))
    out = None
    for at in range(0, len(pairs), per_group):
        one = spec.project(df).mapInArrow(folds.fold_tiles(pairs[at : at + per_group], cuts, vector, args, at == 0), folds.TILE_SCHEMA)
        out = one if out is None else out.union(one)
    return out.repartition("ti", "tj", "r").sortWithinPartitions("ti", "tj", "r").mapInArrow(folds.add_tile_rows, folds.TILE_SCHEMA)


def tiled_long(df: DataFrame, spec: DesignSpec, vector=None, tile: int = 2048, task_bytes: int = TASK_BYTES) -> DataFrame:
    """(a, b, v), a <= b, of a matrix of any width; it stays distributed."""
    return _tiles(df, spec, vector, tile, task_bytes).where("ti >= 0").mapInArrow(folds.tile_entries(tile), "a int, b int, v double")


def _tiled(df: DataFrame, spec: DesignSpec, vector: np.ndarray, tile: int) -> Moments:
    mat, dropped = np.zeros((len(vector),) * 2), 0
    for batch in _tiles(df, spec, vector, tile, TASK_BYTES).toArrow().to_batches():  # only where the whole fits the driver; else use tiled_long
        for ti, tj, r, body in zip(*(c.to_pylist() for c in batch.columns)):
            x = np.frombuffer(body)
            if ti < 0:
                dropped = int(x[0])
            else:
                mat[ti * tile + r, tj * tile : tj * tile + len(x)] = x
    return _moments(spec, np.triu(mat) + np.triu(mat, 1).T, vector, dropped)


def sparse_long(df: DataFrame, idx: str, val: str) -> DataFrame:
    """(a, b, v) of rows given as indices (from 1) and values of the non-zero variables."""
    parts = df.select(F.col(idx).cast("array<int>"), F.col(val).cast("array<double>")).mapInArrow(folds.fold_sparse, "a int, b int, v double")
    return parts.groupBy("a", "b").agg(F.sum("v").alias("v"))


def _sparse(df: DataFrame, spec: DesignSpec) -> Moments:
    """Rows that are left out travel as a null list, and are counted as the entry (-1, -1)."""
    if spec.weight:
        raise SpecError("the sparse strategy takes no weight")
    z = values(df, spec)
    k = len(z.columns) - 1
    kept = F.filter(F.array(*[F.struct(F.lit(i + 1).alias("i"), F.col(f"v{i}").alias("v")) for i in range(k)]), lambda s: s["v"] != 0)
    rows = z.select(F.when(F.col("one").isNotNull(), kept).alias("s")).select(F.col("s.i").alias("idx"), F.col("s.v").alias("val"))
    found = {(r.a, r.b): r.v for r in sparse_long(rows, "idx", "val").collect()}  # one row an entry
    dropped = int(found.pop((-1, -1), 0))
    mat = np.zeros((k + 1, k + 1))
    for (a, b), v in found.items():
        mat[a, b] = mat[b, a] = v
    return _moments(spec, mat, None, dropped)


def extrema(df: DataFrame, spec: DesignSpec) -> dict[str, tuple[float, float]]:
    """variable: (smallest, largest) over the rows that the missing policy keeps; None where there are none. They are no
    sums, so they cannot be taken away again when rows go, and are kept apart from the summary."""
    z = values(df, spec)
    names = [n for n, _ in spec.columns(df)]
    row = z.agg(*[f(F.when(F.col("one").isNotNull(), F.col(f"v{i}"))).alias(f"{f.__name__}{i}") for i in range(len(names)) for f in (F.min, F.max)]).first()
    return {n: (row[f"min{i}"], row[f"max{i}"]) for i, n in enumerate(names)}


def summarize_sample(df: DataFrame, spec: DesignSpec, fraction: float, seed: int = 0, scale_up: bool = False) -> tuple[Moments, np.ndarray]:
    """The summary of a sample (scaled up to the whole when asked) and the standard errors of the variables' means."""
    m = summarize(df.sample(fraction=fraction, seed=seed), spec)
    if m.n <= 1:
        raise EmptyMoments("the sample has too few rows")
    errors = m._spread(1) * np.sqrt((1 - fraction) / m.n)
    return (m.scale(1 / fraction) if scale_up else m), errors


def summarize_progressive(df: DataFrame, spec: DesignSpec, fractions, key: str):
    """Summaries of growing shares of the rows: disjoint hash buckets of `key`, each read once, each step added."""
    total, before = None, 0.0
    for share in fractions:
        bucket = F.pmod(F.xxhash64(df[key]), F.lit(10_000))
        part = summarize(df.where((bucket >= int(before * 10_000)) & (bucket < int(share * 10_000))), spec)
        total, before = part if total is None else total + part, share
        yield total
