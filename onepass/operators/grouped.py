"""One matrix per key, rollups of them without a rescan, increments, and rolling matrices."""

from __future__ import annotations

import numpy as np
from pyspark.sql import DataFrame, Window
from pyspark.sql import functions as F

from onepass.design import DesignSpec
from onepass.moments import Moments, entries, unpack
from onepass.operators import folds
from onepass.operators.summarize import NATIVE_ENTRIES, _fill, cross_moments, summarize, values


def _cells(p: int):
    return [(a, b) for a in range(p) for b in range(a, p)]


def summarize_by(df: DataFrame, spec: DesignSpec, keys: list[str], strategy: str = "auto", shift=None) -> DataFrame:
    """keys, packed (upper triangle by rows): one row per group. Partial sums per task come before the shuffle, so a
    key with a third of the rows sends no more than one row per task."""
    p = len(spec.names) + 1 + (spec.y is not None)
    vector = np.zeros(p) if shift is None else np.append(0.0, shift)
    m = entries(len(spec.names), spec.y is not None)
    if strategy == "native" or (strategy == "auto" and m <= NATIVE_ENTRIES and spec.packed() is None):
        aggs = cross_moments([f"v{i}" for i in range(p - 1)], vector, "w" if spec.weight else None, "one")
        out = values(df, spec, keys).groupBy(*keys).agg(*[c.alias(f"m{a}_{b}") for (a, b), c in aggs], F.count("one").alias("used")).where("used > 0")
        return out.select(*keys, F.array(*[F.col(f"m{a}_{b}") for (a, b), _ in aggs]).alias("packed"))
    fold = folds.fold_by_key(p, spec.y is not None, spec.weight is not None, spec.packed() is not None, spec.missing, vector, keys, _fill(df, spec))
    schema = ", ".join([f"`{k}` {df.schema[k].dataType.simpleString()}" for k in keys] + ["packed array<double>"])
    parts = spec.project(df, keys).mapInArrow(fold, schema)
    sums = parts.groupBy(*keys).agg(*[F.sum(F.get("packed", F.lit(i))).alias(f"s{i}") for i in range(m)]) if m <= 400 else None
    if sums is not None:
        return sums.select(*keys, F.array(*[F.col(f"s{i}") for i in range(m)]).alias("packed"))
    each = parts.select(*keys, F.posexplode("packed").alias("k", "v")).groupBy(*keys, "k").agg(F.sum("v").alias("v"))
    return each.groupBy(*keys).agg(F.transform(F.array_sort(F.collect_list(F.struct("k", "v"))), lambda s: s["v"]).alias("packed"))


def to_long(grouped: DataFrame, keys: list[str], p: int) -> DataFrame:
    """keys, a, b, v."""
    cells = _cells(p)
    a = F.array(*[F.lit(a) for a, _ in cells])
    b = F.array(*[F.lit(b) for _, b in cells])
    return grouped.select(*keys, F.posexplode("packed").alias("k", "v")).select(*keys, F.get(a, F.col("k")).alias("a"), F.get(b, F.col("k")).alias("b"), "v")


def rollup(grouped: DataFrame, keys: list[str], p: int, cube: bool = False) -> DataFrame:
    """keys (null where rolled up), a, b, v, from `summarize_by`'s rows alone. Keys must not be null themselves."""
    long = to_long(grouped, keys, p)
    cells = long.select(*keys, F.concat_ws(",", "a", "b").alias("cell"), "a", "b", "v")
    grouper = cells.cube if cube else cells.rollup
    sets = grouper(*keys, "a", "b").agg(F.sum("v").alias("v"), F.grouping("a").alias("ga"), F.grouping("b").alias("gb"))
    if not cube:
        # In a rollup, later keys vanish first, so cells come first in the order of the grouping sets.
        sets = cells.rollup("a", "b", *keys).agg(F.sum("v").alias("v"), F.grouping("a").alias("ga"), F.grouping("b").alias("gb"))
    return sets.where("ga = 0 and gb = 0").select(*keys, "a", "b", "v")


def moments_of(row, spec: DesignSpec) -> Moments:
    p = len(spec.names) + 1 + (spec.y is not None)
    return Moments(spec.names, unpack(np.array(row.packed), p), spec.y_name, None, 0, spec.fingerprint())


def increments(df: DataFrame, spec: DesignSpec, part: str) -> dict:
    """A summary for each value of `part` (a load date, say): kept, they give any union by adding, any removal by subtracting."""
    return {r[part]: moments_of(r, spec) for r in summarize_by(df, spec, [part]).collect()}


def append_rows(total: Moments, new_rows: DataFrame, spec: DesignSpec) -> Moments:
    return total + summarize(new_rows, spec)


def delete_rows(total: Moments, gone_rows: DataFrame, spec: DesignSpec) -> Moments:
    return total - summarize(gone_rows, spec)


def rolling(df: DataFrame, spec: DesignSpec, partition: list[str], order: str, preceding: int) -> DataFrame:
    """partition, order, n and the entries m{a}_{b} over a frame of the last `preceding` + 1 rows."""
    cols = spec.columns(df)
    z = df.select(*partition, order, *[c.alias(f"v{i}") for i, (_, c) in enumerate(cols)])
    frame = Window.partitionBy(*partition).orderBy(order).rowsBetween(-preceding, 0)
    aggs = cross_moments([f"v{i}" for i in range(len(cols))])
    return z.select(*partition, order, *[c.over(frame).alias(f"m{a}_{b}") for (a, b), c in aggs])


def summarize_by_grouped_map(df: DataFrame, spec: DesignSpec, keys: list[str]) -> DataFrame:
    """As `summarize_by`, by a grouped map: all rows of a key in one task. A check for small data, never a default."""
    import pyarrow as pa

    p = len(spec.names) + 1 + (spec.y is not None)
    args = (p, spec.y is not None, spec.weight is not None, spec.packed() is not None, spec.missing, _fill(df, spec))

    def one(key, table):
        total = np.zeros((p, p))
        for batch in table.to_batches():
            z, w, _ = folds.block_of(batch, *args)
            total += folds.product(z, w)
        return pa.table({**{k: pa.array([v.as_py()], v.type) for k, v in zip(keys, key)}, "packed": pa.array([total[np.triu_indices(p)].tolist()], pa.list_(pa.float64()))})

    schema = ", ".join([f"`{k}` {df.schema[k].dataType.simpleString()}" for k in keys] + ["packed array<double>"])
    return spec.project(df, keys).groupBy(*keys).applyInArrow(one, schema)
