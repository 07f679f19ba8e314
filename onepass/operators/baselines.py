"""The slower ways to the same matrix, and to the same models, that the one-pass fold is measured against.

Each returns a `Moments` (or a model's numbers), so that all compare on the same output.
"""

from __future__ import annotations

import time
import warnings

import numpy as np
from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from onepass.design import DesignSpec
from onepass.errors import TooWide
from onepass.moments import Moments
from onepass.operators.layout import from_vertical, to_vertical
from onepass.operators.summarize import clean
from onepass.sources.tables import swept, work_folder


class RamLimit(MemoryError):
    """The data set does not fit the limit that was set for one process."""


def _of_long(long: DataFrame, spec: DesignSpec) -> Moments:
    return Moments.from_long(long, spec.names, spec.y_name)


def sql_vertical_long(df: DataFrame, spec: DesignSpec, id_columns: list[str], join: str = "merge", sparse: bool = False) -> DataFrame:
    """(a, b, v): the vertical layout joined with itself on the point, products summed by pair of variables.

    join: 'merge', 'shuffle_hash' or 'bucketed' (written as tables bucketed by point first, so the join moves nothing).
    """
    spark = df.sparkSession
    x = to_vertical(df, spec, id_columns, keep_zero=not sparse)
    if join == "bucketed":
        name = f"vertical_{abs(hash((spec.fingerprint(), time.time_ns())))}"
        flat = x.select(F.xxhash64("i").alias("h"), F.to_json("i").alias("i"), "j", "v")
        swept(spark, "table", name)
        flat.write.bucketBy(8, "h").sortBy("h").saveAsTable(name)
        x = spark.table(name)
        left, right = (x.select(F.col("h").alias("h"), "i", F.col("j").alias(c), F.col("v").alias(f"v{c}")) for c in "ab")
        joined = left.hint("merge").join(right, ["h", "i"])
    else:
        left, right = (x.select("i", F.col("j").alias(c), F.col("v").alias(f"v{c}")) for c in "ab")
        joined = left.hint(join).join(right, "i")
    return joined.where("a <= b").groupBy("a", "b").agg(F.sum(F.col("va") * F.col("vb")).alias("v"))


def sql_vertical(df: DataFrame, spec: DesignSpec, id_columns: list[str], join: str = "merge") -> Moments:
    return _of_long(sql_vertical_long(df, spec, id_columns, join), spec)


def sparse_product_long(df: DataFrame, spec: DesignSpec, id_columns: list[str]) -> DataFrame:
    return sql_vertical_long(df, spec, id_columns, sparse=True)


def sparse_product(df: DataFrame, spec: DesignSpec, id_columns: list[str]) -> Moments:
    """The product that skips zeros."""
    return _of_long(sparse_product_long(df, spec, id_columns), spec)


def array_join_long(df: DataFrame, spec: DesignSpec, id_columns: list[str], chunk: int = 64) -> DataFrame:
    """(a, b, v): arrays of one variable's values over a chunk of about `chunk` points, joined chunk by chunk. Points are
    dealt into chunks by a hash of their id; how many chunks there are follows from the number of points."""
    blocks = max(1, -(-df.count() // chunk))
    v = to_vertical(df, spec, id_columns).select(F.pmod(F.xxhash64("i"), F.lit(blocks)).alias("block"), "i", "j", "v")
    chunks = v.groupBy("block", "j").agg(F.transform(F.array_sort(F.collect_list(F.struct("i", "v"))), lambda s: s["v"]).alias("values"))
    left, right = (chunks.select("block", F.col("j").alias(k), F.col("values").alias(f"v{k}")) for k in "ab")
    dot = F.aggregate(F.zip_with("va", "vb", lambda x, y: x * y), F.lit(0.0), lambda s, x: s + x)
    return left.join(right, "block").where("a <= b").groupBy("a", "b").agg(F.sum(dot).alias("v"))


def array_join(df: DataFrame, spec: DesignSpec, id_columns: list[str]) -> Moments:
    return _of_long(array_join_long(df, spec, id_columns), spec)


def transpose_dense_long(df: DataFrame, spec: DesignSpec, id_columns: list[str], path: str | None = None) -> DataFrame:
    """(a, b, v): the transpose is written out as rows of variables first, then multiplied with the points."""
    spark = df.sparkSession
    v = to_vertical(df, spec, id_columns)
    turned = v.select(F.col("j").alias("a"), "i", F.col("v").alias("va"))
    if path:
        turned.write.mode("overwrite").parquet(path)
        turned = spark.read.parquet(path)
    packed = from_vertical(v, len(spec.names) + 1 + (spec.y is not None))
    rows = turned.join(packed, "i").select("a", F.posexplode("z").alias("b", "vb"), "va")
    return rows.where("a <= b").groupBy("a", "b").agg(F.sum(F.col("va") * F.col("vb")).alias("v"))


def transpose_dense(df: DataFrame, spec: DesignSpec, id_columns: list[str], path: str | None = None) -> Moments:
    return _of_long(transpose_dense_long(df, spec, id_columns, path), spec)


def block_crossprod(df: DataFrame, spec: DesignSpec, block: int = 1024) -> Moments:
    """The library's distributed block matrices: transpose times matrix, in full. Points are packed into blocks where they
    lie, once, and written; the last block of a partition is filled up with zeros, which add nothing. The product is cut
    along the points, so that a task meets about 64 blocks."""
    import pyarrow as pa
    from pyspark.mllib.common import callMLlibFunc
    from pyspark.mllib.linalg import MatrixUDT
    from pyspark.mllib.linalg.distributed import BlockMatrix
    from pyspark.sql.types import IntegerType, LongType, StructField, StructType

    z, k = clean(df, spec)
    spark, width = df.sparkSession, k + 1
    dense = "struct<type:tinyint,numRows:int,numCols:int,colPtrs:array<int>,rowIndices:array<int>,values:array<double>,isTransposed:boolean>"

    def pack(batches):
        from pyspark import TaskContext

        part, at, full = TaskContext.get().partitionId(), 0, np.zeros((block, width))
        number = 0

        def out():
            cells = [full[:, a : a + block] for a in range(0, width, block)]
            row = [{"type": 1, "numRows": block, "numCols": c.shape[1], "values": c.ravel(order="F"), "isTransposed": False} for c in cells]
            kind = pa.struct([("type", pa.int8()), ("numRows", pa.int32()), ("numCols", pa.int32()), ("colPtrs", pa.list_(pa.int32())), ("rowIndices", pa.list_(pa.int32())), ("values", pa.list_(pa.float64())), ("isTransposed", pa.bool_())])
            return pa.RecordBatch.from_arrays([pa.array([part] * len(row), pa.int32()), pa.array([number] * len(row), pa.int64()), pa.array(range(len(row)), pa.int64()), pa.array(row, kind)], ["part", "number", "c", "m"])

        for batch in batches:
            x = np.column_stack([np.ones(batch.num_rows), *(c.to_numpy(zero_copy_only=False) for c in batch.columns)])
            while len(x):
                take = min(block - at, len(x))
                full[at : at + take] = x[:take]
                x, at = x[take:], at + take
                if at == block:
                    yield out()
                    number, at = number + 1, 0
        if at:
            full[at:] = 0
            yield out()

    # Small row groups: the reader takes thousands of rows at a time within one, and a row is a block here.
    path = f"{work_folder(spark)}/blocks"
    z.select(*[f"v{i}" for i in range(k)]).mapInArrow(pack, f"part int, number long, c long, m {dense}").write.option("parquet.block.size", 4 << 20).option("parquet.block.size.row.check.min", 8).parquet(path)
    kinds = StructType([StructField("part", IntegerType()), StructField("number", LongType()), StructField("c", LongType()), StructField("m", MatrixUDT())])
    blocks = spark.read.schema(kinds).parquet(path)
    ends = blocks.agg(F.max("part").alias("part"), F.max("number").alias("number"), F.sum((F.col("c") == 0).cast("long")).alias("n")).first()
    if ends.n is None:
        return Moments(spec.names, np.zeros((width, width)), spec.y_name)
    parts = ends.part + 1
    placed = blocks.select(F.struct((F.col("number") * parts + F.col("part")).alias("_1"), F.col("c").alias("_2")).alias("_1"), F.col("m").alias("_2"))
    java = callMLlibFunc("createBlockMatrix", placed, block, block, (ends.number + 1) * parts * block, width)
    m = BlockMatrix(java, block, block)
    product = m.transpose()._java_matrix_wrapper.call("multiply", java, -(-ends.n // 64))
    return Moments(spec.names, BlockMatrix(product, block, block).toLocalMatrix().toArray(), spec.y_name)


def row_gramian(df: DataFrame, spec: DesignSpec) -> Moments:
    """The library's Gramian of a row matrix."""
    from pyspark.mllib.linalg.distributed import RowMatrix

    z, _ = clean(df, spec)
    return Moments(spec.names, RowMatrix(z.rdd.map(lambda r: [1.0, *r])).computeGramianMatrix().toArray(), spec.y_name)


def _vectors(df: DataFrame, spec: DesignSpec) -> DataFrame:
    """(x vector, y) for the library's own models."""
    from pyspark.ml.feature import VectorAssembler

    z, k = clean(df, spec)
    d = k - (spec.y is not None)
    out = VectorAssembler(inputCols=[f"v{i}" for i in range(d)], outputCol="x").transform(z)
    return out.select("x", *([F.col(f"v{d}").alias("y")] if spec.y is not None else []))


def library_correlation(df: DataFrame, spec: DesignSpec) -> np.ndarray:
    from pyspark.ml.stat import Correlation

    return Correlation.corr(_vectors(df, DesignSpec(spec.x, None, True, None, spec.missing)), "x").head()[0].toArray()


def library_pca(df: DataFrame, spec: DesignSpec, k: int) -> np.ndarray:
    """Shares of the variance of the leading components of the standardized points."""
    from pyspark.ml.feature import PCA, StandardScaler

    x = _vectors(df, DesignSpec(spec.x, None, True, None, spec.missing))
    scaled = StandardScaler(withMean=True, withStd=True, inputCol="x", outputCol="z").fit(x).transform(x)
    return PCA(k=k, inputCol="z", outputCol="p").fit(scaled).explainedVariance.toArray()


def library_regression(df: DataFrame, spec: DesignSpec) -> np.ndarray:
    """Coefficients, the intercept first, by the library's normal equations."""
    from pyspark.ml.regression import LinearRegression

    m = LinearRegression(featuresCol="x", labelCol="y", solver="normal", regParam=0.0).fit(_vectors(df, spec))
    return np.append(m.intercept, m.coefficients.toArray())


def _one_process(df: DataFrame, spec: DesignSpec, add, ram_limit: int | None) -> np.ndarray:
    """All points, a one before each, pass through one Python process (one task), which folds them block by block:
    add(square, block) -> square. So memory does not grow with the points, and the driver receives the square alone."""
    import pyarrow as pa

    z, k = clean(df, spec)
    if ram_limit is not None and (n := z.count()) * (k + 1) * 8 > ram_limit:
        raise RamLimit(f"{n} points of {k + 1} doubles exceed {ram_limit} bytes")

    def run(batches):
        out = np.zeros((k + 1, k + 1))
        for batch in batches:
            if batch.num_rows:
                out = add(out, np.column_stack([np.ones(batch.num_rows), *(c.to_numpy(zero_copy_only=False) for c in batch.columns)]))
        yield pa.RecordBatch.from_arrays([pa.array([out.tobytes()], pa.binary())], ["square"])

    names = [f"v{i}" for i in range(k)]
    got = z.select(*names).coalesce(1).mapInArrow(run, "square binary").collect()
    return np.frombuffer(got[0].square).reshape(k + 1, k + 1).copy() if got else np.zeros((k + 1, k + 1))


def _more_rows(r: np.ndarray, block: np.ndarray) -> np.ndarray:
    """The triangle of a QR decomposition, square, after further rows."""
    return np.linalg.qr(np.vstack([r, block]), mode="r")


def in_memory_product(df: DataFrame, spec: DesignSpec, ram_limit: int | None = None) -> Moments:
    """All points through one process, one dense product of each block."""
    return Moments(spec.names, _one_process(df, spec, lambda out, z: out + z.T @ z, ram_limit), spec.y_name)


def export_then_product(df: DataFrame, spec: DesignSpec, path: str) -> Moments:
    """Written out, read again by a single process, multiplied there."""
    import pyarrow.parquet as pq

    z, k = clean(df, spec)
    z.write.mode("overwrite").parquet(path)
    t = pq.read_table(path)
    x = np.column_stack([np.ones(t.num_rows), *(t.column(f"v{i}").to_numpy() for i in range(k))])
    return Moments(spec.names, x.T @ x, spec.y_name)


def grouped_agg_udf(df: DataFrame, spec: DesignSpec) -> Moments:
    """A Python aggregate function for each entry. It has no partial aggregation: every row goes to one task."""
    import pandas as pd

    warnings.warn("grouped_agg_udf sends all rows to one task; strategy='native' has partial aggregation", stacklevel=2)

    def dot(a, b) -> float:
        return float((a * b).sum())

    dot.__annotations__ = {"a": pd.Series, "b": pd.Series, "return": float}
    total = F.pandas_udf(dot, "double")
    z, k = clean(df, spec)
    z = z.withColumn("c", F.lit(1.0))
    names = ["c", *[f"v{i}" for i in range(k)]]
    cells = [(a, b) for a in range(k + 1) for b in range(a, k + 1)]
    row = z.agg(*[total(names[a], names[b]).alias(f"m{a}_{b}") for a, b in cells]).first()
    mat = np.zeros((k + 1, k + 1))
    for a, b in cells:
        mat[a, b] = mat[b, a] = row[f"m{a}_{b}"]
    return Moments(spec.names, mat, spec.y_name)


def pca_in_memory(df: DataFrame, spec: DesignSpec, scale: bool = True, ram_limit: int | None = None) -> tuple[np.ndarray, np.ndarray]:
    """(eigenvalues, loadings) by singular values of the standardized points, taken from the triangle of their QR
    decomposition: below and right of the ones it is that of the centred points."""
    r = _one_process(df, DesignSpec(spec.x, None, True, None, spec.missing), _more_rows, ram_limit)
    n, x = round(r[0, 0] ** 2), r[1:, 1:]
    size = np.sqrt((x**2).sum(axis=0))
    flat = size <= 1e-13 * np.sqrt((r[:, 1:] ** 2).sum(axis=0))  # constant, up to rounding
    x = np.where(flat, 0.0, x / np.where(flat, 1.0, size / np.sqrt(n) if scale else 1.0))
    _, s, vt = np.linalg.svd(x, full_matrices=False)
    return s**2 / n, vt.T


def lm_in_memory(df: DataFrame, spec: DesignSpec, ram_limit: int | None = None) -> np.ndarray:
    """Coefficients, the intercept first, by QR of the points."""
    r = _one_process(df, spec, _more_rows, ram_limit)
    return np.linalg.solve(r[:-1, :-1], r[:-1, -1])


def standardized_product(df: DataFrame, spec: DesignSpec) -> np.ndarray:
    """The correlation matrix by two passes: means and deviations, then products of standardized values."""
    z, k = clean(df, DesignSpec(spec.x, None, True, None, spec.missing))
    names = [f"v{i}" for i in range(k)]
    first = z.agg(*[F.avg(v).alias(f"a{v}") for v in names], *[F.stddev_pop(v).alias(f"s{v}") for v in names], F.count("*").alias("n")).first()
    zs = [(F.col(v) - first[f"a{v}"]) / first[f"s{v}"] for v in names]
    row = z.agg(*[F.sum(zs[a] * zs[b]).alias(f"m{a}_{b}") for a in range(k) for b in range(a, k)]).first()
    rho = np.zeros((k, k))
    for a in range(k):
        for b in range(a, k):
            rho[a, b] = rho[b, a] = row[f"m{a}_{b}"] / first.n
    return rho


def gibbs_rescan(df: DataFrame, spec: DesignSpec, sweeps: int, seed: int = 0, c: float | None = None) -> list[int]:
    """The sampler that goes back to the points for every evaluation: sweeps x variables passes. Tiny data only."""
    from onepass.models.varsel import GPrior, log_posterior
    from onepass.operators.summarize import summarize

    d = len(spec.names)
    if d > 20:
        raise TooWide("the rescanning sampler is for a handful of variables")
    rng, mask, out = np.random.default_rng(seed), 0, []
    for _ in range(sweeps):
        for j in range(d):
            m = summarize(df, spec, "native")  # the pass that the one-pass way saves
            prior = GPrior(c)
            l0, l1 = log_posterior(m, mask & ~(1 << j), prior), log_posterior(m, mask | (1 << j), prior)
            mask = mask | (1 << j) if rng.random() < 1 / (1 + np.exp(np.clip(l0 - l1, -700, 700))) else mask & ~(1 << j)
        out.append(mask)
    return out


def package_product(path: str, column: str, rows: int) -> None:
    """The rival that holds all points in one process: reads `rows` points from Parquet and multiplies them. For a process
    of its own (`plans.costs.measure_process`); so are the two below."""
    z = _points(path, column, rows)
    z.T @ z


def package_pca(path: str, column: str, rows: int) -> None:
    z = _points(path, column, rows)[:, 1:]
    z = z - z.mean(axis=0)
    sd = z.std(axis=0)
    np.linalg.svd(z / np.where(sd > 0, sd, 1), full_matrices=False)


def package_regression(path: str, column: str, rows: int) -> None:
    z = _points(path, column, rows)
    np.linalg.lstsq(z[:, :-1], z[:, -1], rcond=None)


def _points(path: str, column: str, rows: int) -> np.ndarray:
    import pyarrow.dataset as ds

    held, n = [], 0
    while n < rows:  # more points than the files have are the same ones again
        for batch in ds.dataset(path).to_batches(columns=[column]):
            x = batch.column(0)
            part = x.values.to_numpy().reshape(len(x), -1)[: rows - n] if len(x) else np.empty((0, 0))
            if len(part):
                held.append(part)
                n += len(part)
            if n >= rows:
                break
    x = np.concatenate(held)
    return np.column_stack([np.ones(len(x)), x])
