"""Joins, sets and rankings that users need around the summary, as plain DataFrame plans."""

from __future__ import annotations

from pyspark.sql import Column, DataFrame, Window
from pyspark.sql import functions as F


def as_of_join(left: DataFrame, right: DataFrame, key: str, ts: str, values: list[str], tie: str, before: bool = False) -> DataFrame:
    """Each left row with the values of the latest right row of its key that is not later (`before`: earlier).

    Both sides are merged and sorted once per key; the last right row so far is carried along. `tie` orders equal times.
    """
    side = F.lit(1 if before else 0)
    a = left.select("*", F.lit(None).cast("struct<" + ",".join(f"{v}:{right.schema[v].dataType.simpleString()}" for v in values) + ">").alias("_r"), (1 - side).alias("_o"))
    b = right.select(key, ts, F.struct(*values).alias("_r"), side.alias("_o"), F.col(tie).alias(tie)) if tie in right.columns else right.select(key, ts, F.struct(*values).alias("_r"), side.alias("_o"))
    both = a.withColumn("_left", F.lit(True)).unionByName(b.withColumn("_left", F.lit(False)), allowMissingColumns=True)
    w = Window.partitionBy(key).orderBy(ts, "_o", tie).rowsBetween(Window.unboundedPreceding, 0)
    out = both.withColumn("_m", F.last("_r", ignorenulls=True).over(w)).where("_left")
    return out.select(*left.columns, *[F.col(f"_m.{v}").alias(f"asof_{v}") for v in values])


def interval_join(left: DataFrame, right: DataFrame, key: str, ts: str, seconds: int) -> DataFrame:
    """Pairs of one key whose right time lies in [left time, left time + seconds). Time is cut into steps of that length,
    so that an equality join on (key, step) finds all of them; each left row looks into two steps."""
    step = lambda c: F.floor(F.unix_micros(F.col(c).cast("timestamp")) / (seconds * 1_000_000))
    a = left.select(*[F.col(c).alias(f"l_{c}") for c in left.columns]).withColumn("_s", F.explode(F.array(step(f"l_{ts}"), step(f"l_{ts}") + 1)))
    b = right.select(*[F.col(c).alias(f"r_{c}") for c in right.columns]).withColumn("_s2", step(f"r_{ts}"))
    gap = F.unix_micros(F.col(f"r_{ts}").cast("timestamp")) - F.unix_micros(F.col(f"l_{ts}").cast("timestamp"))
    return a.join(b, (F.col(f"l_{key}") == F.col(f"r_{key}")) & (F.col("_s") == F.col("_s2"))).where((gap >= 0) & (gap < seconds * 1_000_000)).drop("_s", "_s2")


def band_join(df: DataFrame, value: str, bands: list[tuple[str, float, float]]) -> DataFrame:
    """Each row with the bands (name, low, high, both included) that hold its value; the bands are a literal array, so
    nothing is joined at all."""
    listed = F.array(*[F.struct(F.lit(n).alias("band"), F.lit(float(a)).alias("low"), F.lit(float(b)).alias("high")) for n, a, b in bands])
    return df.withColumn("_b", F.explode(F.filter(listed, lambda s: (F.col(value) >= s["low"]) & (F.col(value) <= s["high"])))).select(*df.columns, F.col("_b.band").alias("band"))


def semi(df: DataFrame, other: DataFrame, key: str) -> DataFrame:
    return df.join(other.select(key), key, "left_semi")


def anti(df: DataFrame, other: DataFrame, key: str) -> DataFrame:
    return df.join(other.select(key), key, "left_anti")


def top_k(df: DataFrame, k: int, by: list[Column], group: list[str] | None = None) -> DataFrame:
    """The first k rows, of each group when groups are named; ties are cut by the order given."""
    if not group:
        return df.orderBy(*by).limit(k)
    return df.withColumn("_k", F.row_number().over(Window.partitionBy(*group).orderBy(*by))).where(F.col("_k") <= k).withColumnRenamed("_k", "rank")


def salted_sum(df: DataFrame, keys: list[str], values: dict[str, Column], salts: int = 16) -> DataFrame:
    """Sums in two steps, first by key and salt: for aggregates whose partial step is not enough for a hot key."""
    first = df.withColumn("_salt", F.pmod(F.xxhash64(*df.columns), F.lit(salts))).groupBy(*keys, "_salt").agg(*[F.sum(c).alias(n) for n, c in values.items()])
    return first.groupBy(*keys).agg(*[F.sum(n).alias(n) for n in values])
