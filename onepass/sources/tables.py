"""Reading and writing: the given tables, common formats, and a store of summaries by date."""

from __future__ import annotations

from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F

from onepass.moments import Moments

FORMATS = ("parquet", "orc", "csv", "json", "text")


def table(spark: SparkSession, sf_dir: str, name: str) -> DataFrame:
    return spark.read.parquet(f"{sf_dir}/{name}.parquet")


_MADE: list = []


def _sweep() -> None:
    """Removes folders and tables that were made on the way, when the driver's Python ends and its session still answers."""
    for spark, kind, name in _MADE:
        try:
            if kind == "table":
                spark.sql(f"DROP TABLE IF EXISTS {name}")
            else:
                path = spark._jvm.org.apache.hadoop.fs.Path(name)
                path.getFileSystem(spark._jsc.hadoopConfiguration()).delete(path, True)
        except Exception:  # the session is gone, and with it the way to what it made
            return


def swept(spark: SparkSession, kind: str, name: str) -> str:
    import atexit

    if not _MADE:
        atexit.register(_sweep)
    _MADE.append((spark, kind, name))
    return name


def shared_dir(spark: SparkSession) -> str:
    """The folder that driver and executors share: `spark.checkpoint.dir`. Where it is unset, a folder of our own, but only
    if driver and executors are one process: on a cluster that is an error, as executors would not see it."""
    root = spark.conf.get("spark.checkpoint.dir", None)
    if not root:
        if not spark.sparkContext.master.startswith("local") or spark.sparkContext.master.startswith("local-cluster"):
            raise ValueError("spark.checkpoint.dir is not set: a cluster needs a folder that all executors share")
        import tempfile

        root = f"{tempfile.gettempdir()}/onepass-shared"
        if spark.sparkContext._jsc.sc().getCheckpointDir().isEmpty():
            spark.sparkContext.setCheckpointDir(root)
    return root.rstrip("/")


def work_folder(spark: SparkSession) -> str:
    """A new folder's path below the shared one, swept at the end."""
    import uuid

    return swept(spark, "folder", f"{shared_dir(spark)}/work-{uuid.uuid4().hex}")


def read(spark: SparkSession, path: str, kind: str = "parquet", schema: str | None = None, **options) -> DataFrame:
    """Text formats need a schema: inferring one costs a scan of its own."""
    reader = spark.read.format(kind).options(**options)
    if schema is None and kind in ("csv", "json"):
        raise ValueError(f"{kind} needs a schema")
    return (reader.schema(schema) if schema else reader).load(path)


def write(df: DataFrame, path: str, kind: str = "parquet", partition_by=(), mode: str = "error", **options) -> None:
    df.write.format(kind).mode(mode).options(**options).partitionBy(*partition_by).save(path)


def write_bucketed(df: DataFrame, name: str, key: str, buckets: int) -> None:
    """Joins and groups on `key` then need no exchange."""
    df.write.mode("overwrite").bucketBy(buckets, key).sortBy(key).saveAsTable(name)


def save_partition(spark: SparkSession, m: Moments, store: str, date: str) -> None:
    m.to_df(spark).withColumn("dt", F.lit(date)).write.mode("overwrite").option("partitionOverwriteMode", "dynamic").partitionBy("dt").parquet(store)


def load_partitions(spark: SparkSession, store: str, first: str | None = None, last: str | None = None) -> Moments:
    """The sum of the stored summaries of a range of dates; only their directories are read."""
    import numpy as np

    from onepass.errors import EmptyMoments
    from onepass.moments import unpack

    df = spark.read.parquet(store)
    if first is not None:
        df = df.where(F.col("dt") >= first)
    if last is not None:
        df = df.where(F.col("dt") <= last)
    total = None
    for r in df.collect():  # one row a date
        p = len(r.names) + 1 + (r.y is not None)
        one = Moments(r.names, unpack(np.array(r.packed), p), r.y, np.array(r.shift), r.dropped, r.fingerprint)
        total = one if total is None else total + one
    if total is None:
        raise EmptyMoments(store)
    return total
