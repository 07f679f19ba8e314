"""Cost and accuracy measures, and what a plan does: operations, bytes, scans, exchanges, times and their ratios."""

from __future__ import annotations

import io
import re
import time
from contextlib import redirect_stdout

import numpy as np
from pyspark.sql import DataFrame

from onepass.design import DesignSpec
from onepass.moments import Moments, entries


def flops(n: float, d: int, triangular: bool = True) -> float:
    """Multiply-adds of the summary."""
    return n * (entries(d) if triangular else (d + 2) ** 2)


def summary_bytes(d: int) -> int:
    return 8 * entries(d)


def data_bytes(n: float, d: int) -> float:
    return 8.0 * n * d


def phase2_flops(model: str, d: int, iterations: int = 1000, k: int = 20) -> float:
    """Order of the operations of the solve, which no longer depend on n."""
    return {"pca": 9.0 * d**3, "linear": d**3 / 3 + 2 * d**2, "sampler": iterations * d * (k**3 / 3 + k**2)}[model]


def measure(fn, repeats: int = 3, label: str = "", limit: float | None = None, spark=None) -> dict:
    """Mean wall time of some runs; outcome 'fail' when memory or the run breaks, 'stop' beyond `limit` seconds.

    With a session, a run that passes the limit is stopped: its jobs are a group of their own, which is cancelled. Without
    one, a run is judged when it has ended; `measure_process` stops those that are no jobs.
    """
    import threading
    import uuid

    times, outcome, error = [], "ok", None
    for _ in range(repeats):
        began, group, late = time.perf_counter(), f"measure-{uuid.uuid4().hex}", threading.Event()
        timer = None
        if spark is not None:
            spark.sparkContext.setJobGroup(group, label, interruptOnCancel=True)
            if limit is not None:
                timer = threading.Timer(limit, lambda: (late.set(), spark.sparkContext.cancelJobGroup(group)))
                timer.start()
        try:
            fn()
        except Exception as e:  # whatever breaks a run is its outcome
            outcome, error = ("stop" if late.is_set() else "fail"), f"{type(e).__name__}: {str(e)[:200]}"
            break
        finally:
            if timer is not None:
                timer.cancel()
            if spark is not None:
                for name in ("spark.jobGroup.id", "spark.job.description", "spark.job.interruptOnCancel"):
                    spark.sparkContext.setLocalProperty(name, None)
        times.append(time.perf_counter() - began)
        if limit is not None and times[-1] > limit:
            outcome = "stop"
            break
    return {"label": label, "seconds": float(np.mean(times)) if times else None, "runs": len(times), "outcome": outcome, "error": error}


def measure_process(function: str, args: list, repeats: int = 3, label: str = "", limit: float | None = None, ram: int | None = None) -> dict:
    """As `measure`, for a rival that works in one process: `function` ('module:name') runs in a process of its own, with
    at most `ram` bytes of address space, and is killed beyond `limit` seconds. It returns the seconds of its own work."""
    import json
    import subprocess
    import sys
    from pathlib import Path

    module, name = function.split(":")
    cap = f"import resource; resource.setrlimit(resource.RLIMIT_AS, ({ram}, {ram}))\n" if ram else ""
    code = f"{cap}import json, sys, time\nimport {module} as m\nargs = json.loads(sys.argv[1])\nbegan = time.perf_counter()\nm.{name}(*args)\nprint(time.perf_counter() - began)"
    times, outcome, error = [], "ok", None
    for _ in range(repeats):
        try:
            run = subprocess.run([sys.executable, "-c", code, json.dumps(args)], capture_output=True, text=True, timeout=limit, cwd=Path(__file__).resolve().parents[2])
        except subprocess.TimeoutExpired:
            outcome = "stop"
            break
        if run.returncode:
            outcome, error = "fail", run.stderr.strip().splitlines()[-1][:200] if run.stderr.strip() else f"exit {run.returncode}"
            break
        times.append(float(run.stdout.split()[-1]))
    return {"label": label, "seconds": float(np.mean(times)) if times else None, "runs": len(times), "outcome": outcome, "error": error}


def read_bytes(df: DataFrame, columns: list[str] | None = None) -> int:
    """Bytes of the column chunks that a scan of `columns` (default all) reads from the Parquet files of `df`: what the
    I/O of one pass is. Files are looked at by their footers; for the reports of a bench."""
    spark = df.sparkSession
    jvm, conf = spark._jvm, spark._jsc.hadoopConfiguration()
    total, wanted = 0, None if columns is None else set(columns)
    for f in df.inputFiles():
        footer = jvm.org.apache.parquet.hadoop.ParquetFileReader.open(jvm.org.apache.parquet.hadoop.util.HadoopInputFile.fromPath(jvm.org.apache.hadoop.fs.Path(f), conf))
        try:
            for block in footer.getFooter().getBlocks():
                for chunk in block.getColumns():
                    if wanted is None or chunk.getPath().toArray()[0] in wanted:
                        total += chunk.getTotalSize()
        finally:
            footer.close()
    return total


def measure_layout(df: DataFrame, spec: DesignSpec, id_columns: list[str], path: str) -> dict:
    """Seconds of what is kept apart from every other time: writing the points, the vertical layout, packing it again."""
    from onepass.operators.layout import from_vertical, to_vertical

    out, p = {}, len(spec.names) + 1 + (spec.y is not None)
    for name, what in (("load", lambda: df), ("vertical", lambda: to_vertical(df, spec, id_columns)), ("pack", lambda: from_vertical(to_vertical(df, spec, id_columns), p))):
        began = time.perf_counter()
        what().write.mode("overwrite").parquet(f"{path}/{name}")
        out[name] = time.perf_counter() - began
    return out


def speedup(seconds: dict) -> dict:
    """Time at the fewest workers over each time."""
    base = seconds[min(seconds)]
    return {k: base / v for k, v in seconds.items()}


def linearity(seconds: dict) -> float:
    """Slope of log time on log n: 1 is linear."""
    n, t = np.log(list(seconds)), np.log(list(seconds.values()))
    return float(np.polyfit(n, t, 1)[0])


def ratios(seconds: dict, base: str) -> dict:
    return {k: (v / seconds[base] if v is not None and seconds[base] else None) for k, v in seconds.items()}


def sweeps_per_second(iterations: int, seconds: float) -> float:
    return iterations / seconds


def errors(m: Moments, exact: Moments) -> dict:
    a, b = m.full(), exact.full()
    return {"max_abs": float(np.abs(a - b).max()), "max_rel": float((np.abs(a - b) / np.maximum(np.abs(b), 1e-300)).max())}


def angle(u: np.ndarray, v: np.ndarray) -> float:
    """Largest principal angle between two column spaces."""
    qu, qv = np.linalg.qr(u)[0], np.linalg.qr(v)[0]
    return float(np.arccos(np.clip(np.linalg.svd(qu.T @ qv, compute_uv=False).min(), -1, 1)))


def explained(df: DataFrame) -> str:
    out = io.StringIO()
    with redirect_stdout(out):
        df.explain("formatted")
    return out.getvalue()


def plan_facts(df: DataFrame) -> dict:
    """Scans, exchanges, joins and Python steps of a plan, and the columns that each scan reads."""
    text = explained(df)
    tree = text.split("\n\n")[0]
    return {
        "scans": len(re.findall(r"Scan parquet", tree)),
        "exchanges": len(re.findall(r"(?<!Broadcast)Exchange", tree)),
        "nested_loops": len(re.findall(r"BroadcastNestedLoop|CartesianProduct", tree)),
        "python": len(re.findall(r"MapInArrow|MapInPandas|ArrowEvalPython|FlatMapGroups", tree)),
        "read_schema": re.findall(r"ReadSchema: (.*)", text),
        "pushed": re.findall(r"PushedFilters: (.*)", text),
    }
