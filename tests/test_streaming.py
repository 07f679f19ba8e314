"""Streams give what the same rows give in a batch."""

import os

import numpy as np
from pyspark.sql import functions as F

from onepass.design import DesignSpec
from onepass.functions.sqlapi import linear_score, mask_bits, register, register_views, standardize
from onepass.models.linreg import fit_linear
from onepass.operators.summarize import summarize
from onepass.sources.tables import table
from onepass.streaming.windows import keyed_state, load_total, run_to_memory, running_total, summarize_stream

SPEC = DesignSpec("value")


def split(spark, sf, tmp_path, parts):
    events = table(spark, sf, "events")
    events.repartitionByRange(parts, "event_id").write.parquet(str(tmp_path / "in"))
    # Files are taken by their time: make it that of their rows, else the watermark drops whole files as late.
    for i, f in enumerate(sorted((tmp_path / "in").glob("*.parquet"))):
        os.utime(f, (1_000_000_000 + i, 1_000_000_000 + i))
    return spark.readStream.schema(events.schema).option("maxFilesPerTrigger", 1).parquet(str(tmp_path / "in")), events


def test_windows_and_late_rows(spark, sf, tmp_path):
    sdf, events = split(spark, sf, tmp_path, 3)
    got = run_to_memory(summarize_stream(sdf, SPEC, "ts"), "w1").toPandas().set_index("start")
    want = summarize_stream(events, SPEC, "ts").toPandas().set_index("start")
    assert 0 < len(got) < len(want)
    assert np.allclose(got.drop(columns="end").sort_index(), want.loc[got.index].drop(columns="end").sort_index(), rtol=1e-9)


def test_running_total_ignores_replays(spark, sf, tmp_path):
    sdf, events = split(spark, sf, tmp_path, 3)
    for checkpoint in ("c1", "c2"):  # the second run replays every batch under the same ids
        running_total(sdf, SPEC, str(tmp_path / "store"), str(tmp_path / checkpoint)).awaitTermination()
        assert load_total(spark, str(tmp_path / "store")).n == events.count()
    assert np.allclose(load_total(spark, str(tmp_path / "store")).full(), summarize(events, SPEC).full())


def test_keyed_state(spark, sf, tmp_path):
    sdf, events = split(spark, sf, tmp_path, 2)
    run_to_memory(keyed_state(sdf, SPEC, "event_type"), "k1", "update")
    got = {r.event_type: r.n for r in spark.sql("select event_type, max(n) as n from k1 group by event_type").collect()}
    assert got == {r.event_type: float(r["count"]) for r in events.groupBy("event_type").count().collect()}


def test_sql_surface(spark, sf):
    register(spark)
    row = spark.sql("select linear_score(array(1D, 2D), array(10D, 3D, 4D)) as a, standardize(5D, 1D, 2D) as b, mask_bits(5, 4) as c").first()
    assert (row.a, row.b, row.c) == (21.0, 2.0, [1, 0, 1, 0])
    df = spark.range(1).select(linear_score(F.array(F.lit(1.0), F.lit(2.0)), F.array(F.lit(10.0), F.lit(3.0), F.lit(4.0))).alias("a"), standardize(F.lit(5.0), F.lit(1.0), F.lit(2.0)).alias("b"), mask_bits(F.lit(5), 3).alias("c"))
    assert tuple(df.first()) == (21.0, 2.0, [1, 0, 1])
    m = summarize(table(spark, sf, "part"), DesignSpec("p_size", "p_retailprice"))
    register_views(spark, moments=m, linear=fit_linear(m))
    assert spark.table("moments_long").count() == 6 and spark.table("linreg_coef").count() == 2


def test_late_rows_are_counted(spark, tmp_path):
    from onepass.streaming.windows import late_rows, summarize_stream

    def add(name, rows):
        spark.createDataFrame(rows, "ts timestamp_ntz, value double").coalesce(1).write.mode("append").parquet(str(tmp_path / "in"))

    import datetime as dt

    at = lambda h, m=0: dt.datetime(2024, 1, 1, h, m)
    add("a", [(at(1), 1.0), (at(9), 2.0)])
    sdf = spark.readStream.schema("ts timestamp_ntz, value double").parquet(str(tmp_path / "in"))
    out = summarize_stream(sdf, DesignSpec("value"), "ts", size="1 hour")
    run = lambda: out.writeStream.format("noop").outputMode("append").option("checkpointLocation", str(tmp_path / "state")).trigger(availableNow=True).start()
    run().awaitTermination()
    add("b", [(at(2), 5.0), (at(9, 30), 1.0)])
    query = run()
    query.awaitTermination()
    assert late_rows(query) == 1
