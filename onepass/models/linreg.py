"""Least squares from the summary, with its inference, and scoring by native expressions."""

from __future__ import annotations

import time
from dataclasses import dataclass, field

import numpy as np
from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F

from onepass.design import DesignSpec
from onepass.errors import SingularMoments, SpecError
from onepass.moments import Moments


@dataclass(frozen=True)
class LinearModel:
    names: tuple  # of the coefficients, the intercept first when there is one
    beta: np.ndarray
    intercept: bool
    target: str
    n: float
    sse: float
    sst: float
    rank: int
    std_err: np.ndarray
    aliased: tuple = ()
    timings: dict = field(default_factory=dict, compare=False)

    @property
    def sigma2(self) -> float:
        free = self.n - self.rank
        return self.sse / free if free > 0 else float("nan")

    def summary(self) -> dict:
        k = self.rank - self.intercept
        r2 = 1 - self.sse / self.sst if self.sst > 0 else float("nan")
        free = self.n - self.rank
        with np.errstate(divide="ignore", invalid="ignore"):
            t = self.beta / self.std_err
            f = ((self.sst - self.sse) / k) / self.sigma2 if k and self.sigma2 > 0 else float("nan")
        adjusted = 1 - (1 - r2) * (self.n - self.intercept) / free if free > 0 else float("nan")
        return {"n": self.n, "k": k, "sse": self.sse, "sst": self.sst, "r2": r2, "adjusted_r2": adjusted, "sigma2": self.sigma2, "f": float(f), "t": dict(zip(self.names, t.tolist()))}

    def coefficients(self) -> dict:
        return dict(zip(self.names, self.beta.tolist()))

    def to_df(self, spark: SparkSession) -> DataFrame:
        t = self.summary()["t"]
        clean = lambda v: None if not np.isfinite(v) else float(v)
        return spark.createDataFrame([(n, clean(b), clean(e), clean(t[n])) for n, b, e in zip(self.names, self.beta, self.std_err)], "variable string, beta double, std_err double, t double")


def independent(r: np.ndarray, tol: float = 1e-9) -> list[int]:
    """Indices, in order, of columns of a unit-diagonal matrix that do not depend on earlier ones."""
    kept: list[int] = []
    for j in range(len(r)):
        if not np.isfinite(r[j, j]) or r[j, j] <= 0:
            continue
        left = r[j, j] - (r[j, kept] @ np.linalg.solve(r[np.ix_(kept, kept)], r[kept, j]) if kept else 0.0)
        if left > tol:
            kept.append(j)
    return kept


def _solve(a: np.ndarray, b: np.ndarray, solver: str) -> tuple[np.ndarray, np.ndarray]:
    """(solution, inverse) of a symmetric system with unit diagonal."""
    if solver == "cholesky":
        c = np.linalg.cholesky(a)
        inv = np.linalg.inv(c)
        return inv.T @ (inv @ b), inv.T @ inv
    if solver == "lu":
        return np.linalg.solve(a, b), np.linalg.inv(a)
    if solver == "inverse":
        inv = np.linalg.inv(a)
        return inv @ b, inv
    if solver == "eig":
        w, u = np.linalg.eigh(a)
        keep = w > 1e-10 * max(w.max(initial=0.0), 1e-300)
        inv = (u[:, keep] / w[keep]) @ u[:, keep].T
        return inv @ b, inv
    raise SpecError(f"solver={solver!r}")


def fit_linear(m: Moments, target: str | None = None, solver: str = "cholesky", on_singular: str = "error", intercept: bool = True, ridge: float = 0.0) -> LinearModel:
    """Coefficients of `target` (default: the summary's y) on the other variables.

    The system is solved about the mean and scaled to a unit diagonal, so badly scaled or far-off data lose no digits.
    on_singular: 'error' names the dependent columns, 'pinv' gives the solution of minimum norm (of the scaled
    coefficients), 'pivot' leaves them out (NaN, listed in `aliased`). ridge: added to each variable's sum of squares,
    not to the intercept's.
    """
    began = time.perf_counter()
    if target is not None and target != m.y:
        m = m.with_target(target)
    y = m._y()
    if intercept:
        c = m.central()
        a, b, sst = c[: m.d, : m.d], c[: m.d, -1], float(c[-1, -1])
    else:
        f = m.full()
        a, b, sst = f[1 : m.d + 1, 1 : m.d + 1], f[1 : m.d + 1, y], float(f[y, y])
    diag = np.diag(a).copy()
    if intercept:
        diag[m.constant()[: m.d]] = 0.0
    s = np.sqrt(np.where(diag > 0, diag, 1.0))
    r = a / np.outer(s, s)
    r[diag <= 0, :] = 0
    r[:, diag <= 0] = 0
    rb = np.where(diag > 0, b / s, 0.0)
    if ridge:
        r = r + np.diag(ridge / s**2)
    kept = independent(r)
    aliased = tuple(m.names[j] for j in range(m.d) if j not in kept)
    if aliased and on_singular == "error":
        raise SingularMoments(aliased)
    beta, inverse = np.full(m.d, np.nan), np.full((m.d, m.d), np.nan)
    if aliased and on_singular == "pinv":
        g, inv = _solve(r, rb, "eig")
        beta, inverse = g / s, inv / np.outer(s, s)
    elif kept:
        g, inv = _solve(r[np.ix_(kept, kept)], rb[kept], solver)
        beta[kept] = g / s[kept]
        inverse[np.ix_(kept, kept)] = inv / np.outer(s[kept], s[kept])
    used = np.nan_to_num(beta)
    sse = max(0.0, float(sst - 2 * used @ b + used @ a @ used))
    if sse < 1e-13 * sst:
        sse = 0.0
    rank = len(kept) + intercept
    sigma2 = sse / (m.n - rank) if m.n > rank else float("nan")
    with np.errstate(invalid="ignore"):
        errors = np.sqrt(sigma2 * np.diag(inverse))
    names = m.names
    if intercept:
        mean = m.mean()
        beta0 = float(m._mean_all()[-1] - used @ mean)
        inv0 = np.nan_to_num(inverse)
        beta, errors = np.append(beta0, beta), np.append(np.sqrt(sigma2 * (1 / m.n + mean @ inv0 @ mean)), errors)
        names = ("intercept", *names)
    return LinearModel(tuple(names), beta, intercept, m.y, m.n, sse, sst, rank, errors, () if on_singular == "pinv" else aliased, {**m.timings, "solve": time.perf_counter() - began})


def evaluate(model: LinearModel, test: Moments) -> dict:
    """SSE, MSE and R2 on the rows that `test` summarizes: a quadratic form, no scan."""
    if test.y != model.target:
        test = test.with_target(model.target)
    coef = model.coefficients()
    v = np.array([-coef.get("intercept", 0.0), *(-np.nan_to_num(coef[n]) for n in test.names), 1.0])
    # About the shift: y - b'x = (y - sy) - b'(x - sx) + rest.
    v[0] += float(v[1:] @ test.shift[1:])
    sse = max(0.0, float(v @ test.mat @ v))
    sst = float(test.central()[-1, -1])
    return {"n": test.n, "sse": sse, "mse": sse / test.n if test.n else float("nan"), "r2": 1 - sse / sst if sst > 0 else float("nan")}


def prediction(df: DataFrame, spec: DesignSpec, model: LinearModel):
    """One native expression; variables without a coefficient are left out."""
    cols, coef = dict(spec.columns(df)), model.coefficients()
    out = F.lit(coef.get("intercept", 0.0))
    for n in model.names:
        if n != "intercept" and np.isfinite(coef[n]):
            out = out + cols[n] * coef[n]
    return out


def predict(df: DataFrame, spec: DesignSpec, model: LinearModel, name: str = "prediction") -> DataFrame:
    return df.withColumn(name, prediction(df, spec, model))


def residuals(df: DataFrame, spec: DesignSpec, model: LinearModel, name: str = "residual") -> DataFrame:
    return df.withColumn(name, dict(spec.columns(df))[spec.y_name] - prediction(df, spec, model))


def cross_validate(df: DataFrame, spec: DesignSpec, folds: int, id_column, ridge: float = 0.0, fold=None) -> list[dict]:
    """One scan: a summary per fold; each fold's model is fitted on the total without it and judged on it alone."""
    from onepass.operators.grouped import moments_of, summarize_by

    fold = F.pmod(F.xxhash64(id_column), F.lit(folds)) if fold is None else fold
    parts = {r["_fold"]: moments_of(r, spec) for r in summarize_by(df.withColumn("_fold", fold.cast("int")), spec, ["_fold"]).collect()}
    total = None
    for p in parts.values():
        total = p if total is None else total + p
    return [{"fold": k, **evaluate(fit_linear(total - p, ridge=ridge), p)} for k, p in sorted(parts.items())]


def diagnose(m: Moments) -> dict:
    """Condition number of the correlation matrix and variance inflation of each variable (inf where it depends)."""
    r = m.correlation()
    w = np.linalg.eigvalsh(np.nan_to_num(r))
    cond = float(w.max() / w.min()) if w.min() > 1e-12 else float("inf")
    vif = {}
    for j, n in enumerate(m.names):
        rest = [k for k in range(m.d) if k != j]
        try:
            r2 = float(r[j, rest] @ np.linalg.solve(r[np.ix_(rest, rest)], r[rest, j])) if rest else 0.0
            vif[n] = 1 / (1 - r2) if r2 < 1 - 1e-10 else float("inf")
        except np.linalg.LinAlgError:
            vif[n] = float("nan")
    return {"condition": cond, "vif": vif}
