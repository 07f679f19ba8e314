"""Packed points and the vertical layout (one row for each value of a point), and the ways between them."""

from __future__ import annotations

from pyspark.sql import Column, DataFrame
from pyspark.sql import functions as F

from onepass.design import DesignSpec
from onepass.operators.summarize import clean


def point_id(columns: list[str]) -> Column:
    """An id made of columns that together are unique; computed from values, so a retried task gives the same one."""
    return F.struct(*columns)


def with_point_id(df: DataFrame, columns: list[str], name: str = "i") -> DataFrame:
    return df.withColumn(name, point_id(columns))


def to_vertical(df: DataFrame, spec: DesignSpec, id_columns: list[str], keep_zero: bool = True) -> DataFrame:
    """(i, j, v): j = 0 is the constant, then x, then y. Rows with missing values are left out."""
    from onepass.operators.summarize import usable

    cols = spec.columns(df)
    z = df.select(point_id(id_columns).alias("i"), *[c.alias(f"v{k}") for k, (_, c) in enumerate(cols)])
    for k in range(len(cols)):
        z = z.where(usable(F.col(f"v{k}")))
    values = F.array(F.lit(1.0), *[F.col(f"v{k}") for k in range(len(cols))])
    out = z.select("i", F.posexplode(values).alias("j", "v"))
    return out if keep_zero else out.where("v <> 0")


def from_vertical(vertical: DataFrame, p: int) -> DataFrame:
    """(i, z array<double>): the points again; absent entries are zero."""
    got = vertical.groupBy("i").agg(F.map_from_entries(F.collect_list(F.struct("j", "v"))).alias("m"))
    return got.select("i", F.array(*[F.coalesce(F.element_at("m", F.lit(j)), F.lit(0.0)) for j in range(p)]).alias("z"))


def pivot_vertical(vertical: DataFrame, p: int) -> DataFrame:
    """(i, `0`, `1`, ..): the points as columns."""
    return vertical.groupBy("i").pivot("j", list(range(p))).agg(F.first("v")).na.fill(0.0)


def to_packed(df: DataFrame, spec: DesignSpec) -> DataFrame:
    """(z array<double>) with the constant first."""
    z, k = clean(df, spec)
    return z.select(F.array(F.lit(1.0), *[F.col(f"v{i}") for i in range(k)]).alias("z"))


def replicate_rows(df: DataFrame, times: int) -> DataFrame:
    """Every row `times` times, made in the stage that reads it."""
    return df.withColumn("_copy", F.explode(F.sequence(F.lit(1), F.lit(times)))).drop("_copy")


def replicate_columns(spec: DesignSpec, to: int) -> DesignSpec:
    """The design with its x repeated until there are `to` of them; the summary is singular from the first copy on."""
    from onepass.design import Term

    base = [t for t in spec.x]
    x = []
    for k in range(to):
        t = base[k % len(base)]
        name, sql = (t.name, t.sql) if isinstance(t, Term) else (t, f"`{t}`")
        x.append(t if k < len(base) else Term(f"{name}#{k // len(base)}", sql))
    return DesignSpec(tuple(x), spec.y, spec.intercept, spec.weight, spec.missing)
