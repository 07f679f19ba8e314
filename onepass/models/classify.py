"""Gaussian classification from one summary per class: naive (variances alone), shared covariance or one per class."""

from __future__ import annotations

from dataclasses import dataclass

import numpy as np
from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from onepass.design import DesignSpec
from onepass.errors import SpecError
from onepass.operators.grouped import moments_of, summarize_by


@dataclass(frozen=True)
class GaussianClassifier:
    labels: list
    prior: np.ndarray
    mean: np.ndarray
    precision: np.ndarray  # one matrix a class
    log_det: np.ndarray

    def scores(self, x: np.ndarray) -> np.ndarray:
        d = x[:, None, :] - self.mean[None, :, :]
        return np.log(self.prior) - 0.5 * (np.einsum("nki,kij,nkj->nk", d, self.precision, d) + self.log_det)


def fit_classifier(df: DataFrame, spec: DesignSpec, label: str, kind: str = "naive", ridge: float = 1e-6) -> GaussianClassifier:
    """One scan: counts, means and covariances of each class are read off its summary."""
    groups = {r[label]: moments_of(r, spec) for r in summarize_by(df.where(F.col(label).isNotNull()), spec, [label]).collect()}
    groups = {k: groups[k] for k in sorted(groups)}
    n = np.array([g.n for g in groups.values()])
    cov = np.stack([g.covariance(0) for g in groups.values()])
    if kind == "shared":
        cov = np.repeat(np.einsum("k,kij->ij", n / n.sum(), cov)[None], len(n), axis=0)
    elif kind == "naive":
        cov = np.stack([np.diag(np.diag(c)) for c in cov])
    elif kind != "full":
        raise SpecError(f"kind={kind!r}")
    cov = cov + ridge * np.eye(cov.shape[1])
    return GaussianClassifier(list(groups), n / n.sum(), np.stack([g.mean() for g in groups.values()]), np.linalg.inv(cov), np.linalg.slogdet(cov)[1])


def classify(df: DataFrame, spec: DesignSpec, model: GaussianClassifier, name: str = "predicted", keep: list[str] | None = None) -> DataFrame:
    import pyarrow as pa

    keep = df.columns if keep is None else keep
    cols = [c for _, c in DesignSpec(spec.x).columns(df)]
    d = len(cols)
    kind = "long" if isinstance(model.labels[0], int) else "string"

    def run(batches):
        for b in batches:
            x = np.array([[np.nan if v is None else v for v in row] for row in b.column("_x").to_pylist()]).reshape(b.num_rows, d)
            best = model.scores(x).argmax(axis=1)
            yield pa.RecordBatch.from_arrays([*b.columns[: len(keep)], pa.array([model.labels[i] for i in best], pa.int64() if kind == "long" else pa.string())], [*keep, name])

    schema = ", ".join([f"`{c}` {df.schema[c].dataType.simpleString()}" for c in keep] + [f"{name} {kind}"])
    return df.select(*keep, F.array(*cols).alias("_x")).mapInArrow(run, schema)
