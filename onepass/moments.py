"""The small matrix that models read: the sum of z z' over points z = (1, x, y), and what follows from it alone."""

from __future__ import annotations

from dataclasses import dataclass, field, replace

import numpy as np
from pyspark.sql import DataFrame, SparkSession

from onepass.errors import EmptyMoments, IncompatibleMoments, SpecError


def pack(full: np.ndarray) -> np.ndarray:
    return full[np.triu_indices(len(full))]


def unpack(packed: np.ndarray, size: int) -> np.ndarray:
    full = np.zeros((size, size))
    full[np.triu_indices(size)] = packed
    return full + np.triu(full, 1).T


def entries(d: int, with_y: bool = True) -> int:
    """Distinct entries of the symmetric matrix for d variables."""
    p = d + 1 + with_y
    return p * (p + 1) // 2


@dataclass(frozen=True)
class Moments:
    """`mat` is taken about `shift` (0 for the constant): differences of large numbers then keep their digits."""

    names: tuple
    mat: np.ndarray
    y: str | None = None
    shift: np.ndarray | None = None
    dropped: int = 0
    fingerprint: str = ""
    timings: dict = field(default_factory=dict, compare=False)

    def __post_init__(self):
        object.__setattr__(self, "names", tuple(self.names))
        if self.mat.shape != (self.p, self.p):
            raise SpecError(f"{self.mat.shape} does not fit {self.p} rows")
        if self.shift is None:
            object.__setattr__(self, "shift", np.zeros(self.p))

    @property
    def d(self) -> int:
        return len(self.names)

    @property
    def p(self) -> int:
        return len(self.names) + 1 + (self.y is not None)

    @property
    def variables(self) -> list[str]:
        return [*self.names, *([self.y] if self.y is not None else [])]

    @property
    def n(self) -> float:
        return float(self.mat[0, 0])

    def full(self) -> np.ndarray:
        """The matrix about zero."""
        return self.about(np.zeros(self.p)).mat if np.any(self.shift) else self.mat

    def about(self, shift: np.ndarray) -> Moments:
        """The same summary taken about another point."""
        t = np.eye(self.p)
        t[1:, 0] = (self.shift - shift)[1:]
        return replace(self, mat=t @ self.mat @ t.T, shift=np.asarray(shift, float))

    L = property(lambda self: self.full()[0, 1 : self.d + 1])
    Q = property(lambda self: self.full()[1 : self.d + 1, 1 : self.d + 1])
    Q1 = property(lambda self: self.full()[: self.d + 1, : self.d + 1])

    def _y(self) -> int:
        if self.y is None:
            raise SpecError("the summary has no y")
        return self.p - 1

    xy = property(lambda self: self.full()[1 : self.d + 1, self._y()])
    xy1 = property(lambda self: self.full()[: self.d + 1, self._y()])
    yy = property(lambda self: float(self.full()[self._y(), self._y()]))
    ysum = property(lambda self: float(self.full()[0, self._y()]))

    # ---- additivity -------------------------------------------------------------------------------------------

    def _fits(self, other: Moments) -> Moments:
        if (self.names, self.y) != (other.names, other.y) or self.fingerprint != other.fingerprint:
            raise IncompatibleMoments("the summaries have different designs")
        return other if np.array_equal(self.shift, other.shift) else other.about(self.shift)

    def __add__(self, other: Moments) -> Moments:
        return replace(self, mat=self.mat + self._fits(other).mat, dropped=self.dropped + other.dropped)

    def __sub__(self, other: Moments) -> Moments:
        return replace(self, mat=self.mat - self._fits(other).mat, dropped=self.dropped - other.dropped)

    def scale(self, r: float) -> Moments:
        return replace(self, mat=self.mat * r)

    # ---- changes of variables, without a scan -----------------------------------------------------------------

    def affine(self, t: np.ndarray, names, y: str | None = None) -> Moments:
        """The summary of z' = T z, where T keeps the constant (first row 1, 0, ..)."""
        t = np.asarray(t, float)
        # z = S z_shifted, with S lifting the shift back in; so z' = (T S) z_shifted.
        lift = np.eye(self.p)
        lift[1:, 0] = self.shift[1:]
        both = t @ lift
        shift = both[:, 0].copy()
        shift[0] = 0.0
        local = both.copy()
        local[1:, 0] = 0.0
        return Moments(names, local @ self.mat @ local.T, y, shift, self.dropped)

    def _index(self, column) -> int:
        if isinstance(column, str):
            if column not in self.variables:
                raise SpecError(f"no variable {column}")
            return self.variables.index(column) + 1
        return int(column) + 1

    def select(self, columns, y: str | None = ...) -> Moments:
        """Only some variables (names, numbers or 0/1 flags), in the order given; y stays unless another is named."""
        columns = list(columns)
        if columns and len(columns) == self.d and all(isinstance(c, (bool, np.bool_)) for c in columns):
            columns = [i for i, c in enumerate(columns) if c]
        y = self.y if y is ... else y
        rows = [0, *(self._index(c) for c in columns), *([self._index(y)] if y is not None else [])]
        names = [self.variables[r - 1] for r in rows[1 : len(columns) + 1]]
        return Moments(names, self.mat[np.ix_(rows, rows)], y, self.shift[rows], self.dropped)

    def with_target(self, column: str) -> Moments:
        return self.select([v for v in self.variables if v != column], column)

    def standardize(self, ddof: int = 0) -> Moments:
        t = np.diag(np.append(1.0, 1 / self._spread(ddof)))
        t[1:, 0] = -self._mean_all() * np.diag(t)[1:]
        return self.affine(t, self.names, self.y)

    # ---- moments ----------------------------------------------------------------------------------------------

    def _some(self) -> None:
        if self.n <= 0:
            raise EmptyMoments("no rows")

    def central(self) -> np.ndarray:
        """Sums of products about the mean, of x and y."""
        self._some()
        m = self.mat[0, 1:] / self.n
        return self.mat[1:, 1:] - self.n * np.outer(m, m)

    def _mean_all(self) -> np.ndarray:
        self._some()
        return self.shift[1:] + self.mat[0, 1:] / self.n

    def _spread(self, ddof: int = 0) -> np.ndarray:
        return np.sqrt(np.maximum(np.diag(self.central()), 0) / max(self.n - ddof, 1e-300))

    def mean(self) -> np.ndarray:
        return self._mean_all()[: self.d]

    def std(self, ddof: int = 1) -> np.ndarray:
        return self._spread(ddof)[: self.d]

    def covariance(self, ddof: int = 1) -> np.ndarray:
        return self.central()[: self.d, : self.d] / (self.n - ddof)

    def constant(self) -> np.ndarray:
        """Which of x and y do not vary (beyond rounding of the sums)."""
        c = np.diag(self.central())
        return c <= 1e-12 * np.maximum(np.diag(self.mat)[1:], 1e-300)

    def correlation(self, with_y: bool = False) -> np.ndarray:
        """NaN in the rows of constant variables."""
        c = self.central()
        s = np.sqrt(np.maximum(np.diag(c), 0))
        s[self.constant()] = np.nan
        rho = c / np.outer(s, s)
        np.fill_diagonal(rho, np.where(np.isnan(s), np.nan, 1.0))
        return rho if with_y else rho[: self.d, : self.d]

    def profile(self) -> list[dict]:
        return [{"variable": v, "n": self.n, "mean": float(m), "std": float(s)} for v, m, s in zip(self.variables, self._mean_all(), self._spread(1))]

    # ---- tables -----------------------------------------------------------------------------------------------

    def to_long(self, spark: SparkSession, digits: int | None = None) -> DataFrame:
        """(a, b, v), a <= b: 0 is the constant, the last index is y if there is one."""
        f = self.full()
        rows = [(a, b, float(f[a, b]) if digits is None else significant(float(f[a, b]), digits)) for a in range(self.p) for b in range(a, self.p)]
        return spark.createDataFrame(rows, "a int, b int, v double")

    @staticmethod
    def from_long(df: DataFrame, names, y: str | None = None) -> Moments:
        p = len(names) + 1 + (y is not None)
        full = np.zeros((p, p))
        for r in df.select("a", "b", "v").collect():  # (d+2)(d+3)/2 rows
            full[r.a, r.b] = full[r.b, r.a] = r.v
        return Moments(names, full, y)

    def to_df(self, spark: SparkSession) -> DataFrame:
        schema = "fingerprint string, names array<string>, y string, dropped long, shift array<double>, packed array<double>"
        return spark.createDataFrame([(self.fingerprint, list(self.names), self.y, self.dropped, self.shift.tolist(), pack(self.mat).tolist())], schema)

    def save(self, spark: SparkSession, path: str, mode: str = "error") -> None:
        self.to_df(spark).write.mode(mode).parquet(path)

    @staticmethod
    def load(spark: SparkSession, path: str) -> Moments:
        """The sum of the summaries saved at `path`."""
        total = None
        for r in spark.read.parquet(path).collect():  # one row a save
            p = len(r.names) + 1 + (r.y is not None)
            one = Moments(r.names, unpack(np.array(r.packed), p), r.y, np.array(r.shift), r.dropped, r.fingerprint)
            total = one if total is None else total + one
        if total is None:
            raise EmptyMoments(path)
        return total


def significant(v: float, digits: int = 9) -> float:
    """Rounded to so many significant digits; no negative zero."""
    return float(f"{v:.{digits - 1}e}") + 0.0


@dataclass(frozen=True)
class CentralMoments:
    """(n, mean, sums of products about the mean): the merge that never subtracts large numbers."""

    n: float
    mean: np.ndarray
    c: np.ndarray

    @staticmethod
    def of(m: Moments) -> CentralMoments:
        return CentralMoments(m.n, m._mean_all(), m.central())

    def merge(self, other: CentralMoments) -> CentralMoments:
        n = self.n + other.n
        if not n:
            return self
        delta = other.mean - self.mean
        return CentralMoments(n, self.mean + delta * other.n / n, self.c + other.c + np.outer(delta, delta) * (self.n * other.n / n))

    def moments(self, names, y: str | None = None) -> Moments:
        p = len(self.mean) + 1
        mat = np.zeros((p, p))
        mat[0, 0], mat[1:, 1:] = self.n, self.c
        return Moments(names, mat, y, np.append(0.0, self.mean))
