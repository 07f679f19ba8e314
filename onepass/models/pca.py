"""Principal components from the summary."""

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
class PcaModel:
    names: tuple
    loadings: np.ndarray  # one column a component
    eigenvalues: np.ndarray
    share: np.ndarray
    mean: np.ndarray
    scale: np.ndarray
    total: float
    timings: dict = field(default_factory=dict, compare=False)

    @property
    def k(self) -> int:
        return len(self.eigenvalues)

    def to_df(self, spark: SparkSession) -> DataFrame:
        return spark.createDataFrame([(i + 1, float(v), float(s)) for i, (v, s) in enumerate(zip(self.eigenvalues, self.share))], "component int, eigenvalue double, share double")

    def loadings_df(self, spark: SparkSession) -> DataFrame:
        return spark.createDataFrame([(c + 1, n, float(self.loadings[i, c])) for c in range(self.k) for i, n in enumerate(self.names)], "component int, variable string, loading double")


def _leading(a: np.ndarray, k: int, solver: str, tol: float = 1e-12, most: int = 5000) -> tuple[np.ndarray, np.ndarray]:
    """k leading eigenpairs by iteration: one vector at a time with deflation, or a subspace at once."""
    rng = np.random.default_rng(0)
    if solver == "subspace":
        q, _ = np.linalg.qr(rng.standard_normal((len(a), min(len(a), k + 4))))
        old = np.zeros(q.shape[1])
        for _ in range(most):
            q, _ = np.linalg.qr(a @ q)
            w, s = np.linalg.eigh(q.T @ a @ q)
            if np.allclose(w, old, rtol=tol, atol=tol):
                break
            old = w
        order = np.argsort(-w)[:k]
        return w[order], (q @ s)[:, order]
    values, vectors, rest = [], [], a.copy()
    for _ in range(k):
        v = rng.standard_normal(len(a))
        v /= np.linalg.norm(v)
        old = 0.0
        for _ in range(most):
            u = rest @ v
            value = float(v @ u)
            norm = np.linalg.norm(u)
            if norm == 0 or abs(value - old) <= tol * max(1.0, abs(value)):
                break
            v, old = u / norm, value
        values.append(value)
        vectors.append(v)
        rest = rest - value * np.outer(v, v)
    return np.array(values), np.stack(vectors, axis=1)


def fit_pca(m: Moments, basis: str = "correlation", k: int | None = None, min_share: float | None = None, solver: str = "eigh", constant: str = "error", ddof: int = 0) -> PcaModel:
    """Components of the correlation matrix (or 'covariance', with divisor n - ddof), by descending variance.

    constant: what to do with variables that do not vary under 'correlation': 'error', 'drop' them, or 'zero' (they
    correlate with nothing). solver: 'eigh', 'svd', or for few components of very many variables 'power', 'subspace'.
    The largest loading of each component, in absolute value, is positive.
    """
    began = time.perf_counter()
    if basis == "correlation":
        flat = m.constant()[: m.d]
        if flat.any():
            if constant == "error":
                raise SingularMoments(n for n, f in zip(m.names, flat) if f)
            if constant == "drop":
                m = m.select([n for n, f in zip(m.names, flat) if not f])
        a = m.correlation()
        if constant == "zero":
            a = np.where(np.isnan(a), 0.0, a)
        scale = m.std(0)
    elif basis == "covariance":
        a, scale = m.covariance(ddof), np.ones(m.d)
    else:
        raise SpecError(f"basis={basis!r}")
    if solver == "eigh":
        values, vectors = np.linalg.eigh(a)
        values, vectors = values[::-1], vectors[:, ::-1]
    elif solver == "svd":
        vectors, values, _ = np.linalg.svd(a, hermitian=True)
    elif solver in ("power", "subspace"):
        values, vectors = _leading(a, min(k or m.d, m.d), solver)
    else:
        raise SpecError(f"solver={solver!r}")
    values = np.where(np.abs(values) < 1e-12 * max(1.0, np.abs(values).max(initial=0.0)), 0.0, values)
    total = float(np.trace(a))
    share = values / total if total else values
    if min_share is not None:
        k = int(np.searchsorted(np.cumsum(share), min_share - 1e-12)) + 1
    k = len(values) if k is None else min(k, len(values))
    vectors = vectors[:, :k]
    sign = np.sign(vectors[np.argmax(np.abs(vectors) > np.abs(vectors).max(axis=0) - 1e-9, axis=0), np.arange(k)])
    return PcaModel(m.names, vectors * np.where(sign == 0, 1, sign), values[:k], share[:k], m.mean(), np.where(scale > 0, scale, 1.0), total, {**m.timings, "solve": time.perf_counter() - began})


def pca_residual(model: PcaModel, k: int) -> float:
    """Mean squared error of reconstruction from k components, in the basis of the fit: the variance left out."""
    return float(model.total - model.eigenvalues[:k].sum())


def pca_transform(df: DataFrame, spec: DesignSpec, model: PcaModel, k: int | None = None, keep: list[str] | None = None, mechanism: str = "auto") -> DataFrame:
    """keep and pc_1 .. pc_k. Few variables: native expressions; many: one product per Arrow batch."""
    k = model.k if k is None else k
    cols = dict(DesignSpec(spec.x).columns(df))
    keep = df.columns if keep is None else keep
    if mechanism == "auto":
        mechanism = "native" if len(model.names) * k <= 400 else "arrow"
    if mechanism == "native":
        z = [(cols[n] - float(mu)) / float(s) for n, mu, s in zip(model.names, model.mean, model.scale)]
        return df.select(*keep, *[sum((z[i] * float(model.loadings[i, c]) for i in range(1, len(z))), z[0] * float(model.loadings[0, c])).alias(f"pc_{c + 1}") for c in range(k)])
    import pyarrow as pa

    u, mean, scale = model.loadings[:, :k], model.mean, model.scale
    wide = df.select(*keep, F.array(*[cols[n] for n in model.names]).alias("_x"))

    def run(batches):
        for b in batches:
            x = np.array([[np.nan if v is None else v for v in row] for row in b.column("_x").to_pylist()]).reshape(b.num_rows, len(mean))
            y = ((x - mean) / scale) @ u
            yield pa.RecordBatch.from_arrays([*b.columns[: len(keep)], *(pa.array(y[:, c]) for c in range(k))], [*keep, *(f"pc_{c + 1}" for c in range(k))])

    schema = ", ".join([f"`{c}` {df.schema[c].dataType.simpleString()}" for c in keep] + [f"pc_{c + 1} double" for c in range(k)])
    return wide.mapInArrow(run, schema)


def pca_inverse(df: DataFrame, model: PcaModel, k: int | None = None) -> DataFrame:
    """`df`'s columns and the variables rebuilt from pc_1 .. pc_k."""
    k = model.k if k is None else k
    out = []
    for i, n in enumerate(model.names):
        e = F.lit(0.0)
        for c in range(k):
            e = e + F.col(f"pc_{c + 1}") * float(model.loadings[i, c])
        out.append((e * float(model.scale[i]) + float(model.mean[i])).alias(f"{n}_rebuilt"))
    return df.select("*", *out)


def fit_pcr(m: Moments, k: int):
    """Regression of y on the k leading components, from the same summary: (PcaModel, LinearModel on pc_1 ..)."""
    from onepass.models.linreg import fit_linear

    model = fit_pca(m.select(m.names, None), k=k)
    t = np.zeros((k + 2, m.p))
    t[0, 0] = 1.0
    w = model.loadings / model.scale[:, None]
    t[1 : k + 1, 1 : m.d + 1] = w.T
    t[1 : k + 1, 0] = -(model.mean @ w)
    t[k + 1, m.p - 1] = 1.0
    return model, fit_linear(m.affine(t, [f"pc_{c + 1}" for c in range(k)], m.y))
