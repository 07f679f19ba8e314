"""Which columns make up a point, and how they become doubles. Resolved against the schema alone, never by a scan."""

from __future__ import annotations

import hashlib
from dataclasses import dataclass

from pyspark.sql import Column, DataFrame
from pyspark.sql import functions as F
from pyspark.sql import types as T

from onepass.errors import SpecError


@dataclass(frozen=True)
class Term:
    """A named SQL expression."""

    name: str
    sql: str


@dataclass(frozen=True)
class OneHot:
    """Indicators of the levels of a column; the first level is the reference and has none when `drop_first`."""

    column: str
    levels: tuple = ()
    drop_first: bool = True

    def kept(self) -> tuple:
        return self.levels[1:] if self.drop_first else self.levels


@dataclass(frozen=True)
class ArrayColumn:
    """A packed numeric array of d values."""

    column: str
    d: int


def as_double(column: Column, kind: T.DataType, name: str) -> Column:
    if isinstance(kind, (T.NumericType, T.DecimalType)):
        return column.cast("double")
    if isinstance(kind, T.BooleanType):
        return column.cast("int").cast("double")
    if isinstance(kind, T.DateType):
        return F.unix_date(column).cast("double")
    if isinstance(kind, (T.TimestampType, T.TimestampNTZType)):
        return F.unix_micros(column.cast("timestamp")).cast("double") / 86_400_000_000.0
    if isinstance(kind, T.DayTimeIntervalType):
        return column.cast("interval second").cast("decimal(18,6)").cast("double")
    raise SpecError(f"column {name} of type {kind.simpleString()} is not numeric")


@dataclass(frozen=True)
class DesignSpec:
    """x: names, Terms, OneHots or one ArrayColumn; y: a name or Term; weight: a name.

    missing: 'drop' leaves a row out that holds null, NaN or an infinity anywhere; 'zero' and 'mean' replace such values
    ('mean' costs a pass of its own); 'error' fails on the first.
    """

    x: tuple
    y: str | Term | None = None
    intercept: bool = True
    weight: str | None = None
    missing: str = "drop"

    def __post_init__(self):
        object.__setattr__(self, "x", tuple([self.x] if isinstance(self.x, (str, Term, OneHot, ArrayColumn)) else self.x))
        if self.missing not in ("drop", "zero", "mean", "error"):
            raise SpecError(f"missing={self.missing!r}")

    @property
    def names(self) -> list[str]:
        out: list[str] = []
        for t in self.x:
            if isinstance(t, OneHot):
                out += [f"{t.column}={v}" for v in t.kept()]
            elif isinstance(t, ArrayColumn):
                out += [f"{t.column}_{i}" for i in range(t.d)]
            else:
                out.append(t.name if isinstance(t, Term) else t)
        return out

    @property
    def y_name(self) -> str | None:
        return self.y.name if isinstance(self.y, Term) else self.y

    def fingerprint(self) -> str:
        return hashlib.sha256(repr((self.names, self.y_name, self.weight, self.missing)).encode()).hexdigest()[:16]

    def with_levels(self, df: DataFrame, limit: int = 1000) -> DesignSpec:
        """The same design with the levels of its OneHots looked up, at most `limit` of each column."""
        terms = []
        for t in self.x:
            if isinstance(t, OneHot) and not t.levels:
                got = [r[0] for r in df.select(t.column).where(F.col(t.column).isNotNull()).distinct().orderBy(t.column).limit(limit + 1).collect()]
                if len(got) > limit:
                    raise SpecError(f"column {t.column} has more than {limit} levels")
                t = OneHot(t.column, tuple(got), t.drop_first)
            terms.append(t)
        return DesignSpec(tuple(terms), self.y, self.intercept, self.weight, self.missing)

    def _one(self, df: DataFrame, t) -> Column:
        if isinstance(t, Term):
            column = F.expr(t.sql)
            return as_double(column, df.select(column.alias("c")).schema["c"].dataType, t.name)
        if t not in df.columns:
            raise SpecError(f"no column {t}")
        return as_double(df[t], df.schema[t].dataType, t)

    def packed(self) -> ArrayColumn | None:
        return self.x[0] if len(self.x) == 1 and isinstance(self.x[0], ArrayColumn) else None

    def columns(self, df: DataFrame) -> list[tuple[str, Column]]:
        """x's columns, then y, as doubles."""
        out: list[tuple[str, Column]] = []
        for t in self.x:
            if isinstance(t, OneHot):
                if not t.levels:
                    raise SpecError(f"levels of {t.column} are not given; use with_levels(df)")
                out += [(f"{t.column}={v}", (df[t.column] == F.lit(v)).cast("int").cast("double")) for v in t.kept()]
            elif isinstance(t, ArrayColumn):
                kind = df.schema[t.column].dataType
                if not isinstance(kind, T.ArrayType) or not isinstance(kind.elementType, T.NumericType):
                    raise SpecError(f"column {t.column} of type {kind.simpleString()} is not a numeric array")
                out += [(f"{t.column}_{i}", F.get(df[t.column], F.lit(i)).cast("double")) for i in range(t.d)]
            else:
                out.append((t.name if isinstance(t, Term) else t, self._one(df, t)))
        if self.y is not None:
            out.append((self.y_name, self._one(df, self.y)))
        return out

    def project(self, df: DataFrame, keys: list[str] | None = None) -> DataFrame:
        """Keys, then v0 .. (x, then y) as doubles, then w when weighted. A packed array stays one column, xs."""
        out = [df[k] for k in keys or []]
        array = self.packed()
        if array is not None:
            out.append(df[array.column].cast("array<double>").alias("xs"))
            if self.y is not None:
                out.append(self._one(df, self.y).alias("v0"))
        else:
            out += [c.alias(f"v{i}") for i, (_, c) in enumerate(self.columns(df))]
        if self.weight:
            out.append(df[self.weight].cast("double").alias("w"))
        return df.select(*out)
