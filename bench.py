"""Headline queries at $BENCH_SF_DIR on local[$BENCH_CPUS]: one JSON line with seconds, and the shapes of the paper's tables.

queries: seconds of each headline query after one warm-up. tables: the paper's tables on points of d = 100 (joined TPC-H-like
measures, their columns repeated, so singular) and d = 90 (their first ninety): summary by n against every rival
(6, 7), models in one process (5), correlation (8), phase 1 and phase 2 (9), tasks (10). Each time is a mean of three;
"stop" is beyond LIMIT seconds (the run is cancelled), "fail" is memory or an error.
"""

from __future__ import annotations

import json
import os
import shutil
import sys
import tempfile
import time

CPUS = int(os.environ.get("BENCH_CPUS", "8"))
SF = os.environ.get("BENCH_SF_DIR", "/root/testdata/sf0.1")
LIMIT = float(os.environ.get("BENCH_LIMIT", "20"))
RAM = int(os.environ.get("BENCH_RAM", str(4 << 30)))  # of a rival that works in one process
POINTS = [10_000, 100_000, 1_000_000]
D = 100
HEADLINE = [
    "moments_lineitem_native",
    "moments_lineitem_arrow",
    "moments_embeddings",
    "moments_replicated_rows",
    "moments_by_flag",
    "correlation_lineitem",
    "correlation_embeddings",
    "pca_embeddings",
    "linreg_planted",
    "linreg_wide",
    "varsel_top_model",
    "stream_window_tumbling",
]
BASELINES = ["moments_sql_vertical", "moments_sparse"]


def session(cpus: int):
    os.environ.setdefault("OMP_NUM_THREADS", "1")
    from pyspark.sql import SparkSession

    spark = (
        SparkSession.builder.master(f"local[{cpus}]")
        .config("spark.sql.shuffle.partitions", str(cpus))
        .config("spark.driver.memory", "8g")
        .config("spark.ui.enabled", "false")
        .config("spark.ui.showConsoleProgress", "false")
        .config("spark.sql.session.timeZone", "UTC")
        .config("spark.sql.execution.arrow.maxRecordsPerBatch", "16384")
        .getOrCreate()
    )
    spark.sparkContext.setLogLevel("ERROR")
    return spark


def timed(fn, warm: bool = True) -> float:
    if warm:
        fn()
    began = time.perf_counter()
    fn()
    return round(time.perf_counter() - began, 3)


def brief(got: dict):
    return round(got["seconds"], 3) if got["outcome"] == "ok" else got["outcome"]


def write_points(spark, folder: str) -> int:
    """Points of d = 100 and the target as one array, with an id, in CPUS files; their number."""
    from pyspark.sql import functions as F

    from onepass.workloads import WIDE, wide

    base = [F.expr(sql).cast("double") for _, sql, _ in WIDE[:-1]]
    x = F.array(*[base[k % len(base)] for k in range(D)], F.col("o_totalprice").cast("double"))
    wide(spark, SF).select(F.monotonically_increasing_id().alias("id"), x.alias("z")).repartition(CPUS).write.parquet(folder)
    return spark.read.parquet(folder).count()


def tables(spark, folder: str) -> dict:
    from pyspark.sql import functions as F

    from onepass.design import ArrayColumn, DesignSpec
    from onepass.models.linreg import fit_linear
    from onepass.models.pca import fit_pca
    from onepass.models.varsel import sample_masks
    from onepass.operators import baselines as B
    from onepass.operators.layout import replicate_rows
    from onepass.operators.summarize import summarize
    from onepass.plans.costs import linearity, measure, measure_process, read_bytes, speedup

    n0 = write_points(spark, folder)
    df = spark.read.parquet(folder)
    everything = DesignSpec(ArrayColumn("z", D + 1))

    def points(n: int):
        """n points: a share of the file's rows, or all of them several times."""
        if n <= n0:
            return df.where(F.pmod(F.xxhash64("id"), F.lit(1_000_000)) < int(1_000_000 * n / n0))
        return replicate_rows(df, -(-n // n0))

    out = {"d": D, "points_on_disk": n0, "bytes_read_a_pass": read_bytes(df, ["z"]), "limit_s": LIMIT, "ram": RAM}
    summarize(points(POINTS[-1]), everything, "arrow")  # warm-up
    rivals = {
        "one_pass": (lambda n: summarize(points(n), everything, "arrow"), 3),
        "sql_vertical": (lambda n: B.sql_vertical(points(n), everything, ["id"]), 1),
        "array_join": (lambda n: B.array_join(points(n), everything, ["id"]), 1),
        "sparse_product": (lambda n: B.sparse_product(points(n), everything, ["id"]), 1),
        "block_crossprod": (lambda n: B.block_crossprod(points(n), everything), 1),
    }
    six = {}
    for name, (run, repeats) in rivals.items():
        six[name] = {}
        for n in POINTS:
            before = list(six[name].values())
            # What was stopped at fewer points is not tried with more.
            six[name][n] = before[-1] if before and isinstance(before[-1], str) else brief(measure(lambda n=n: run(n), repeats, name, LIMIT, spark))
    for name in ("product", "pca", "regression"):
        six[f"in_one_process_{name}"] = {n: brief(measure_process(f"onepass.operators.baselines:package_{name}", [folder, "z", n], 3, name, 4 * LIMIT, RAM)) for n in POINTS}
    out["seconds_by_n"] = six
    out["ratio_to_one_pass"] = {name: {n: round(v / six["one_pass"][n], 1) if not isinstance(v, str) and not isinstance(six["one_pass"][n], str) else v for n, v in by.items()} for name, by in six.items() if name != "one_pass"}
    ok = {n: v for n, v in six["one_pass"].items() if not isinstance(v, str)}
    out["rows_per_s"], out["slope"] = {n: round(n / v) for n, v in ok.items()}, round(linearity(ok), 2) if len(ok) > 1 else None
    # Models at d = 90: the summary, then each model from it.
    spec = DesignSpec(ArrayColumn("x", 90), "y")
    some = lambda n: points(n).select(F.slice("z", 1, 90).alias("x"), F.get("z", F.lit(D)).alias("y"))
    nine = {}
    for n in POINTS[1:]:
        one = measure(lambda n=n: summarize(some(n), spec, "arrow", shift="pilot"), 3, "phase 1", 4 * LIMIT, spark)
        m = summarize(some(n), spec, "arrow", shift="pilot")
        nine[n] = {
            "phase_1": brief(one),
            "correlation": brief(measure(lambda m=m: m.correlation())),
            "pca": brief(measure(lambda m=m: fit_pca(m))),
            "regression": brief(measure(lambda m=m: fit_linear(m, on_singular="pivot"))),
            "selection_1000_sweeps": brief(measure(lambda m=m: sample_masks(spark, m, iters=1000, seed=1, update="rank1").count(), 1, spark=spark)),
        }
    out["phases_d90"] = nine
    last = nine[POINTS[-1]]["selection_1000_sweeps"]
    out["sweeps_per_s_d90"] = round(1000 / last, 1) if not isinstance(last, str) else last
    by_tasks = {}
    for k in (1, 2, 4, 8):  # as many tasks at once as there would be instances
        if k <= CPUS:
            by_tasks[k] = brief(measure(lambda k=k: summarize(replicate_rows(df.coalesce(k), -(-POINTS[-1] // n0)), everything, "arrow"), 3, f"{k} tasks", 4 * LIMIT, spark))
    out["seconds_by_tasks"] = by_tasks
    numbers = {k: v for k, v in by_tasks.items() if not isinstance(v, str)}
    out["speedup"] = {k: round(v, 2) for k, v in speedup(numbers).items()}
    return out


def main() -> None:
    sys.path.insert(0, os.path.dirname(os.path.abspath(__file__)))
    from onepass.workloads import queries

    spark, catalog, out = session(CPUS), queries(), {}
    for name in HEADLINE:
        out[name] = timed(lambda name=name: catalog[name](spark, SF).collect())
    for name in BASELINES:
        out[name] = timed(lambda name=name: catalog[name](spark, SF).collect(), warm=False)
    got = {"metric": "headline_total", "value": round(sum(out[n] for n in HEADLINE), 3), "unit": "sec", "queries": out, "sf": os.path.basename(SF.rstrip("/")), "cpus": CPUS}
    got["ratio_sql_vertical"] = round(out["moments_sql_vertical"] / out["moments_lineitem_arrow"], 1)
    folder = tempfile.mkdtemp(prefix="onepass-bench-")  # one machine: local files are shared here
    try:
        got["tables"] = tables(spark, f"{folder}/points")
    finally:
        shutil.rmtree(folder, ignore_errors=True)
    print(json.dumps(got))


if __name__ == "__main__":
    main()
