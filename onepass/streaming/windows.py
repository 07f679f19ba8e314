"""Moments of streams: per window with a watermark, running totals that a replay does not change, and per-key state."""

from __future__ import annotations

from pyspark.sql import Column, DataFrame, SparkSession
from pyspark.sql import functions as F

from onepass.design import DesignSpec
from onepass.operators.summarize import cross_moments, usable


def window_of(ts: str, kind: str = "tumbling", size: str = "1 day", slide: str | None = None) -> Column:
    if kind == "session":
        return F.session_window(ts, size)
    return F.window(ts, size, slide) if kind == "sliding" else F.window(ts, size)


def summarize_stream(sdf: DataFrame, spec: DesignSpec, ts: str, watermark: str = "10 minutes", kind: str = "tumbling", size: str = "1 day", slide: str | None = None, keys=()) -> DataFrame:
    """(keys, start, end, m{a}_{b} ..): native sums per window, so state is one row a window and key. Works on batch
    and streaming frames alike; ts is cast to timestamp, as watermarks need."""
    cols = spec.columns(sdf)
    z = sdf.select(*keys, sdf[ts].cast("timestamp").alias("ts"), *[c.alias(f"v{i}") for i, (_, c) in enumerate(cols)])
    for i in range(len(cols)):
        z = z.where(usable(F.col(f"v{i}")))
    z = z.withWatermark("ts", watermark)
    aggs = cross_moments([f"v{i}" for i in range(len(cols))])
    out = z.groupBy(*keys, window_of("ts", kind, size, slide).alias("w")).agg(*[c.alias(f"m{a}_{b}") for (a, b), c in aggs])
    return out.select(*keys, F.col("w.start").alias("start"), F.col("w.end").alias("end"), *[f"m{a}_{b}" for (a, b), _ in aggs])


def running_total(sdf: DataFrame, spec: DesignSpec, store: str, checkpoint: str):
    """A writer that keeps one packed summary per micro-batch under `store`, named by batch: a replayed batch overwrites
    itself and adds nothing. The total is `load_total`. Returns the started query."""
    from onepass.operators.summarize import summarize

    def keep(batch: DataFrame, batch_id: int) -> None:
        m = summarize(batch, spec)
        m.save(batch.sparkSession, f"{store}/batch={batch_id}", mode="overwrite")

    return sdf.writeStream.foreachBatch(keep).option("checkpointLocation", checkpoint).trigger(availableNow=True).start()


def load_total(spark: SparkSession, store: str):
    from onepass.moments import Moments

    return Moments.load(spark, store)


def run_to_memory(out: DataFrame, name: str, mode: str = "append") -> DataFrame:
    """Drives a stream over what is there and returns what it emitted."""
    query = out.writeStream.format("memory").queryName(name).outputMode(mode).trigger(availableNow=True).start()
    query.awaitTermination()
    return out.sparkSession.table(name)


def keyed_state(sdf: DataFrame, spec: DesignSpec, key: str):
    """(key, n, packed): running summary of each key by arbitrary stateful processing; state is one packed row a key."""
    import numpy as np
    import pandas as pd

    names = [f"v{i}" for i in range(len(spec.columns(sdf)))]
    p = len(names) + 1
    tri = np.triu_indices(p)
    z = sdf.select(key, *[c.alias(v) for v, (_, c) in zip(names, spec.columns(sdf))])

    def update(k, frames, state):
        total = np.array(state.get[0]) if state.exists else np.zeros(len(tri[0]))
        for f in frames:
            x = f[names].to_numpy(float)
            x = np.column_stack([np.ones(len(x)), x])[np.isfinite(x).all(axis=1)]
            total = total + (x.T @ x)[tri]
        state.update((total.tolist(),))
        yield pd.DataFrame({key: [k[0]], "n": [float(total[0])], "packed": [total.tolist()]})

    kind = sdf.schema[key].dataType.simpleString()
    return z.groupBy(key).applyInPandasWithState(update, f"{key} {kind}, n double, packed array<double>", "packed array<double>", "update", "NoTimeout")


def late_rows(query) -> int:
    """Rows that a started query has left out so far because they came after the watermark had passed them."""
    return sum(o.get("numRowsDroppedByWatermark", 0) for p in query.recentProgress for o in p["stateOperators"])
