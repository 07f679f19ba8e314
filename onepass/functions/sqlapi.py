"""SQL surface: scoring functions as native expressions or SQL functions, the fold as a table function, views of models."""

from __future__ import annotations

from pyspark.sql import Column, DataFrame, SparkSession
from pyspark.sql import functions as F


def linear_score(x: Column, beta: Column) -> Column:
    """Intercept and dot product of an array of variables with an array of coefficients (intercept first)."""
    return F.get(beta, F.lit(0)) + F.aggregate(F.zip_with(x, F.slice(beta, 2, F.size(x)), lambda a, b: a * b), F.lit(0.0), lambda s, v: s + v)


def standardize(x: Column, mean: Column, scale: Column) -> Column:
    return (x - mean) / scale


def mask_bits(mask: Column, d: int) -> Column:
    """0/1 flags of a mask, variable 0 first."""
    return F.array(*[F.shiftright(mask, j).bitwiseAND(1).cast("int") for j in range(d)])


SQL_FUNCTIONS = {
    "linear_score": "CREATE OR REPLACE TEMPORARY FUNCTION linear_score(x ARRAY<DOUBLE>, beta ARRAY<DOUBLE>) RETURNS DOUBLE RETURN beta[0] + aggregate(zip_with(x, slice(beta, 2, size(x)), (a, b) -> a * b), 0D, (s, v) -> s + v)",
    "standardize": "CREATE OR REPLACE TEMPORARY FUNCTION standardize(x DOUBLE, mean DOUBLE, scale DOUBLE) RETURNS DOUBLE RETURN (x - mean) / scale",
    "mask_bits": "CREATE OR REPLACE TEMPORARY FUNCTION mask_bits(mask BIGINT, d INT) RETURNS ARRAY<INT> RETURN transform(sequence(0, d - 1), j -> cast(shiftright(mask, j) & 1 as int))",
}


def fold_moments_udtf():
    """fold_moments(TABLE(z)) over rows (z array<double>): (a, b, v) of each input partition; sum by (a, b) on top."""
    from pyspark.sql.functions import udtf

    class FoldMoments:
        def __init__(self):
            self.rows, self.total = [], None

        def _flush(self):
            import numpy as np

            if self.rows:
                z = np.array(self.rows, float)
                z = np.column_stack([np.ones(len(z)), z])
                self.total = z.T @ z if self.total is None else self.total + z.T @ z
                self.rows = []

        def eval(self, row):
            z = row["z"]
            if z is not None and all(v is not None and v - v == 0 for v in z):
                self.rows.append(z)
                if len(self.rows) >= 4096:
                    self._flush()

        def terminate(self):
            self._flush()
            if self.total is not None:
                for a in range(len(self.total)):
                    for b in range(a, len(self.total)):
                        yield a, b, float(self.total[a, b])

    return udtf(FoldMoments, returnType="a: int, b: int, v: double")


def register(spark: SparkSession) -> None:
    for text in SQL_FUNCTIONS.values():
        spark.sql(text)
    spark.udtf.register("fold_moments", fold_moments_udtf())


def register_views(spark: SparkSession, moments=None, pca=None, linear=None) -> None:
    """moments_long, pca_loadings, linreg_coef: the models as views."""
    for name, df in (("moments_long", moments and moments.to_long(spark)), ("pca_loadings", pca and pca.loadings_df(spark)), ("linreg_coef", linear and linear.to_df(spark))):
        if isinstance(df, DataFrame):
            df.createOrReplaceTempView(name)
