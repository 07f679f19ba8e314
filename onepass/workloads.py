"""The paper's experiments on the given tables, by name, and their SQL for a second engine where SQL can express them.

Values that depend on the order of floating-point additions are rounded on both sides, to nine significant digits or to
a fixed number of decimals; exact ones are not.
"""

from __future__ import annotations

import uuid

import numpy as np
from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F

from onepass.design import ArrayColumn, DesignSpec, OneHot, Term
from onepass.moments import Moments, significant
from onepass.models.classify import classify, fit_classifier
from onepass.models.linreg import cross_validate, diagnose, evaluate, fit_linear, predict, residuals
from onepass.models.pca import fit_pca, fit_pcr, pca_residual, pca_transform
from onepass.models.varsel import GPrior, average_beta, diagnose_chain, enumerate_masks, inclusion, sample_masks, size_distribution, stepwise, sweep_c, top_models
from onepass.operators import baselines as B
from onepass.operators.grouped import increments, rolling, rollup, summarize_by, to_long
from onepass.operators.layout import replicate_columns, replicate_rows
from onepass.operators.relational import anti, as_of_join, band_join, interval_join, salted_sum, semi, top_k
from onepass.operators.summarize import exact_long, extrema, summarize, summarize_progressive, summarize_sample, tiled_long
from onepass.sources.tables import table
from onepass import subset_sql as S
from onepass.streaming.windows import run_to_memory, summarize_stream

# ---- designs ------------------------------------------------------------------------------------------------------

# (name, Spark SQL, SQL of the other engine)
SHIP = ("ship_day", "unix_date(cast(l_shipdate as date))", "date_diff('day', DATE '1970-01-01', CAST(l_shipdate AS DATE))")
LI = [("l_quantity",) * 3, ("l_extendedprice",) * 3, ("l_discount",) * 3, ("l_tax",) * 3, ("l_linenumber",) * 3, SHIP]
CENTS = [(f"c{i}", f"cast(round({c} * 100) as bigint)", f"CAST(round({c} * 100) AS BIGINT)") for i, c in enumerate(["l_quantity", "l_extendedprice", "l_discount", "l_tax"])] + [("l_linenumber",) * 3, SHIP]
NOISE = "((l_orderkey * 7919 + l_linenumber * 104729 + l_partkey * 31) % 1000) / 1000.0 - 0.4995"
PLANTED = ("y", f"3 + 2 * l_quantity - 50 * l_discount + 0.01 * {SHIP[1]} + {NOISE}", f"3 + 2 * l_quantity - 50 * l_discount + 0.01 * {SHIP[2]} + {NOISE}")
POINT = ["l_orderkey", "l_linenumber", "l_partkey", "l_suppkey", "l_extendedprice", "l_shipdate"]
LETTERS = "".join(map(chr, [*range(ord("A"), ord("Z") + 1), *range(ord("À"), ord("Þ") + 1)]))


def _count(characters: str) -> str:
    """SQL of how many of the characters a text has; a plain mapping is much cheaper than a pattern."""
    return f"(length(text) - length(translate(text, '{characters}', '')))"


DOC = [
    ("chars", "ln(1 + n_chars)", "ln(1 + n_chars)"),
    ("spaces", "ln(1 + length(text) - length(replace(text, ' ', '')))", "ln(1 + length(text) - length(replace(text, ' ', '')))"),
    ("digit", f"{_count('0123456789')} / n_chars", f"{_count('0123456789')} / n_chars"),
    ("punct", f"{_count('.,;:!?')} / n_chars", f"{_count('.,;:!?')} / n_chars"),
    ("newline", "(length(text) - length(replace(text, '\\n', ''))) / n_chars", "(length(text) - length(replace(text, chr(10), ''))) / n_chars"),
    ("upper", f"{_count(LETTERS)} / n_chars", f"{_count(LETTERS)} / n_chars"),
]
WIDE = [*LI, ("p_size",) * 3, ("p_retailprice",) * 3, ("c_acctbal",) * 3, ("s_acctbal",) * 3, ("o_totalprice",) * 3]
WIDE_SQL = "lineitem JOIN part ON l_partkey = p_partkey JOIN orders ON l_orderkey = o_orderkey JOIN customer ON o_custkey = c_custkey JOIN supplier ON l_suppkey = s_suppkey"
EV = [("event_hour", "hour(ts)", "hour(ts)"), ("event_day", "dayofweek(ts)", "dayofweek(ts) + 1"), ("k", "cast(get_json_object(props, '$.k') as double)", "CAST(json_extract_string(props, '$.k') AS DOUBLE)")]


def terms(columns) -> tuple:
    return tuple(n if n == sql else Term(n, sql) for n, sql, _ in columns)


def spec(columns, y=None, **more) -> DesignSpec:
    return DesignSpec(terms(columns), None if y is None else terms([y])[0], **more)


def wide(spark: SparkSession, d: str) -> DataFrame:
    t = lambda n: table(spark, d, n)
    return (
        t("lineitem")
        .join(t("part"), F.col("l_partkey") == F.col("p_partkey"))
        .join(t("orders"), F.col("l_orderkey") == F.col("o_orderkey"))
        .join(t("customer"), F.col("o_custkey") == F.col("c_custkey"))
        .join(t("supplier"), F.col("l_suppkey") == F.col("s_suppkey"))
    )


def labelled(spark: SparkSession, d: str) -> DataFrame:
    return table(spark, d, "documents").join(table(spark, d, "labels"), "doc_id").where("n_chars > 0")


# ---- rounding on both sides ---------------------------------------------------------------------------------------


def sig(column="v", digits: int = 9):
    return (F.format_string(f"%.{digits - 1}e", F.col(column)).cast("double") + F.lit(0.0)).alias(column)


def sig_sql(e: str, digits: int = 9) -> str:
    return f"CAST(format('{{:.{digits - 1}e}}', CAST({e} AS DOUBLE)) AS DOUBLE) + 0.0"


def rounded(long: DataFrame, keys=("a", "b"), digits: int = 9) -> DataFrame:
    return long.select(*keys, sig("v", digits))


def frame(spark: SparkSession, rows: list, schema: str) -> DataFrame:
    return spark.createDataFrame(rows, schema)


# ---- SQL of the other engine --------------------------------------------------------------------------------------


def cells_sql(source: str, exprs: list[str], value=sig_sql, keys: str = "", kind: str = "DOUBLE", having: str = "") -> str:
    """(keys, a, b, v) of the summary of some expressions: one aggregation, then one row for each entry."""
    z = [f"CAST(1 AS {kind})", *(f"CAST({e} AS {kind})" for e in exprs)]
    cells = [(a, b) for a in range(len(z)) for b in range(a, len(z))]
    sums = ", ".join(f"sum(z{a} * z{b}) AS m{a}_{b}" for a, b in cells)
    zs = ", ".join(f"{e} AS z{i}" for i, e in enumerate(z))
    k = f"{keys}, " if keys else ""
    group = f" GROUP BY {having or keys}" if keys else ""
    parts = " UNION ALL ".join(f"SELECT {k}CAST({a} AS INTEGER) AS a, CAST({b} AS INTEGER) AS b, {value(f'm{a}_{b}')} AS v FROM s" for a, b in cells)
    return f"WITH z AS (SELECT {k}{zs} FROM {source}), s AS (SELECT {k}{sums} FROM z{group}) {parts}"


def exact_sql(e: str) -> str:
    return f"CAST({e} AS DOUBLE)"


def solve_sql(source: str, xs: list[tuple[str, str]], y: str, digits: int = 6, where: str = "") -> str:
    """(variable, beta) of least squares, by elimination on centered sums in a recursive query."""
    d = len(xs)
    cols = ", ".join(f"CAST({e} AS DOUBLE) AS x{i}" for i, (_, e) in enumerate(xs))
    means = ", ".join([*(f"avg(x{i}) AS a{i}" for i in range(d)), "avg(y) AS ay"])
    c = [f"(x{i} - a{i})" for i in range(d)] + ["(y - ay)"]
    rows = "[" + ", ".join("[" + ", ".join(f"sum({c[i]} * {c[j]})" for j in range(d + 1)) + "]" for i in range(d)) + "]"
    step = (
        f"list_transform(range(1, {d + 1}), lambda r: CASE WHEN r = k + 1 THEN list_transform(m[k + 1], lambda v: v / m[k + 1][k + 1]) "
        f"ELSE list_transform(range(1, {d + 2}), lambda j: m[r][j] - m[r][k + 1] * m[k + 1][j] / m[k + 1][k + 1]) END)"
    )
    names = " UNION ALL ".join(f"SELECT '{n}' AS variable, {sig_sql(f'm[{i + 1}][{d + 1}]', digits)} AS beta FROM f" for i, (n, _) in enumerate(xs))
    b0 = " - ".join(["ay", *(f"m[{i + 1}][{d + 1}] * a{i}" for i in range(d))])
    return (
        f"WITH RECURSIVE t AS (SELECT {cols}, CAST({y} AS DOUBLE) AS y FROM {source} {where}), mu AS (SELECT {means} FROM t), "
        f"s AS (SELECT {rows} AS m FROM t, mu), g(k, m) AS (SELECT 0, m FROM s UNION ALL SELECT k + 1, {step} FROM g WHERE k < {d}), "
        f"f AS (SELECT m FROM g WHERE k = {d}) SELECT 'intercept' AS variable, {sig_sql(b0, digits)} AS beta FROM f, mu UNION ALL {names}"
    )


# ---- queries ------------------------------------------------------------------------------------------------------

LI_SQL = cells_sql("lineitem", [c[2] for c in LI])


def _li(spark, d):
    return table(spark, d, "lineitem"), spec(LI)


def _summary(strategy, **more):
    def run(spark, d):
        df, s = _li(spark, d)
        return summarize(df, s, strategy, **more).to_long(spark, 9)

    return run


def _long(fn, *args, **more):
    def run(spark, d):
        df, s = _li(spark, d)
        return rounded(fn(df, s, *args, **more))

    return run


def _moments(fn, *args):
    def run(spark, d):
        df, s = _li(spark, d)
        return fn(df, s, *args).to_long(spark, 9)

    return run


def _scratch(spark) -> str:
    """A folder of our own below the shared one; swept when the driver's Python ends."""
    from onepass.sources.tables import work_folder

    return work_folder(spark)


def moments_lineitem_exact(spark, d):
    ints = table(spark, d, "lineitem").select(*[F.expr(sql).cast("decimal(18,0)").alias(n) for n, sql, _ in CENTS])
    return exact_long(ints, [n for n, _, _ in CENTS]).select("a", "b", F.col("v").cast("double").alias("v"))


def moments_transpose(spark, d):
    df, s = _li(spark, d)
    return rounded(B.transpose_dense_long(df, s, POINT, _scratch(spark)))


EMB = DesignSpec(ArrayColumn("embedding", 64), "label")
EMB_SQL = "SELECT vec_id, list_concat([CAST(1 AS DOUBLE)], CAST(embedding AS DOUBLE[]), [CAST(label AS DOUBLE)]) AS z FROM embeddings"


def emb_cells(times: int) -> str:
    return (
        f"WITH p AS ({EMB_SQL}), u AS (SELECT vec_id, unnest(range(0, 66)) AS j, unnest(z) AS v FROM p) "
        f"SELECT CAST(a.j AS INTEGER) AS a, CAST(b.j AS INTEGER) AS b, round({times} * sum(a.v * b.v), 7) + 0.0 AS v FROM u a JOIN u b ON a.vec_id = b.vec_id AND a.j <= b.j GROUP BY ALL"
    )


def _decimals(long: DataFrame, digits: int) -> DataFrame:
    return long.select("a", "b", (F.round("v", digits) + F.lit(0.0)).alias("v"))


def moments_embeddings(spark, d):
    return _decimals(summarize(table(spark, d, "embeddings"), EMB).to_long(spark), 7)


def moments_replicated_rows(spark, d):
    return _decimals(summarize(replicate_rows(table(spark, d, "embeddings"), 8), EMB).to_long(spark), 7)


def moments_replicated_cols(spark, d):
    return summarize(wide(spark, d), replicate_columns(spec(WIDE), 100)).to_long(spark, 9)


def moments_replicated_cols_sql() -> str:
    base = cells_sql(WIDE_SQL, [c[2] for c in WIDE])
    k = len(WIDE)
    return (
        f"WITH base AS ({base}), pairs AS (SELECT a, b, v FROM base UNION SELECT b, a, v FROM base), "
        f"i AS (SELECT CAST(0 AS INTEGER) AS j, 0 AS k UNION ALL SELECT CAST(range AS INTEGER), 1 + (range - 1) % {k} FROM range(1, 101)) "
        "SELECT x.j AS a, y.j AS b, v FROM i x JOIN i y ON x.j <= y.j JOIN pairs ON pairs.a = x.k AND pairs.b = y.k"
    )


STEPS = [1000, 100, 10, 1]


def moments_sampled_n(spark, d):
    """n in steps of ten: keys divisible by 1000, 100, 10, 1; exact sums."""
    out = None
    for m in STEPS:
        ints = table(spark, d, "lineitem").where(F.col("l_orderkey") % m == 0).select(*[F.expr(sql).cast("decimal(18,0)").alias(n) for n, sql, _ in CENTS])
        one = exact_long(ints, [n for n, _, _ in CENTS]).select(F.lit(m).alias("step"), "a", "b", F.col("v").cast("double").alias("v"))
        out = one if out is None else out.union(one)
    return out


def moments_sampled_n_sql() -> str:
    each = [f"SELECT CAST({m} AS INTEGER) AS step, a, b, v FROM ({cells_sql(f'lineitem WHERE l_orderkey % {m} = 0', [c[2] for c in CENTS], exact_sql, kind='HUGEINT')})" for m in STEPS]
    return " UNION ALL ".join(each)


FLAGS = ["l_returnflag", "l_linestatus"]


def moments_by_flag(spark, d):
    return rounded(to_long(summarize_by(table(spark, d, "lineitem"), spec(LI), FLAGS), FLAGS, 7), [*FLAGS, "a", "b"])


def _rolled(cube: bool):
    def run(spark, d):
        return rounded(rollup(summarize_by(table(spark, d, "lineitem"), spec(LI), FLAGS, "arrow"), FLAGS, 7, cube), [*FLAGS, "a", "b"])

    return run


def flag_sql(sets: str) -> str:
    return cells_sql("lineitem", [c[2] for c in LI], keys="l_returnflag, l_linestatus", having=sets)


ORD = [("order_day", "unix_date(cast(o_orderdate as date))", "date_diff('day', DATE '1970-01-01', CAST(o_orderdate AS DATE))"), ("custkey", "o_custkey", "o_custkey")]
ORD_Y = ("o_totalprice",) * 3


def _by_year(spark, d):
    df = table(spark, d, "orders").withColumn("year", F.year("o_orderdate"))
    return increments(df, spec(ORD, ORD_Y), "year")


def moments_incremental(spark, d):
    """The total from a summary of each year."""
    total = None
    for _, m in sorted(_by_year(spark, d).items()):
        total = m if total is None else total + m
    return total.to_long(spark, 9)


def moments_minus(spark, d):
    """The total without its first year, by subtraction."""
    parts = _by_year(spark, d)
    total = sum((m for y, m in sorted(parts.items())[1:]), parts[min(parts)])
    return (total - parts[min(parts)]).to_long(spark, 9)


ORD_CELLS = [*(c[2] for c in ORD), "o_totalprice"]


def _pairs_sql(source: str, names: list[str], exprs: list[str], fn: str, digits: int) -> str:
    each = [f"SELECT '{a}' AS x, '{b}' AS y, round({fn}({x}, {y}), {digits}) + 0.0 AS v FROM {source}" for i, (a, x) in enumerate(zip(names, exprs)) for b, y in list(zip(names, exprs))[i + 1 :]]
    return " UNION ALL ".join(each)


def _pairs(spark, names, matrix, digits: int) -> DataFrame:
    return frame(spark, [(names[i], names[j], round(float(matrix[i, j]), digits) + 0.0) for i in range(len(names)) for j in range(i + 1, len(names))], "x string, y string, v double")


def correlation_lineitem(spark, d):
    df, s = _li(spark, d)
    m = summarize(df, s, shift="pilot")
    return _pairs(spark, m.names, m.correlation(), 9)


def correlation_embeddings(spark, d):
    m = summarize(table(spark, d, "embeddings"), DesignSpec(ArrayColumn("embedding", 64)))
    return _pairs(spark, [str(i) for i in range(64)], m.correlation(), 8)


CORR_EMB_SQL = """
WITH u AS (SELECT vec_id, unnest(range(0, 64)) AS j, unnest(CAST(embedding AS DOUBLE[])) AS v FROM embeddings)
SELECT CAST(a.j AS VARCHAR) AS x, CAST(b.j AS VARCHAR) AS y, round(corr(a.v, b.v), 8) + 0.0 AS v FROM u a JOIN u b ON a.vec_id = b.vec_id AND a.j < b.j GROUP BY a.j, b.j
"""


def covariance_orders(spark, d):
    m = summarize(table(spark, d, "orders"), spec(ORD, ORD_Y), shift="pilot")
    c = m.central() / (m.n - 1)
    return frame(spark, [(m.variables[i], m.variables[j], significant(float(c[i, j]))) for i in range(3) for j in range(i + 1, 3)], "x string, y string, v double")


def covariance_orders_sql() -> str:
    names = ["order_day", "custkey", "o_totalprice"]
    each = [f"SELECT '{a}' AS x, '{b}' AS y, {sig_sql(f'covar_samp({x}, {y})')} AS v FROM orders" for i, (a, x) in enumerate(zip(names, ORD_CELLS)) for b, y in list(zip(names, ORD_CELLS))[i + 1 :]]
    return " UNION ALL ".join(each)


def profile_lineitem(spark, d):
    """(variable, n, mean, std, low, high): the summary's moments and, beside them, the extremes."""
    df, s = _li(spark, d)
    m, e = summarize(df, s, shift="pilot"), extrema(df, s)
    rows = [(p["variable"], p["n"], significant(p["mean"], 9), significant(p["std"], 8), *e[p["variable"]]) for p in m.profile()]
    return frame(spark, rows, "variable string, n double, mean double, std double, low double, high double")


PROFILE_SQL = " UNION ALL ".join(
    f"SELECT '{n}' AS variable, CAST(count(*) AS DOUBLE) AS n, {sig_sql(f'avg({e})', 9)} AS mean, {sig_sql(f'stddev_samp({e})', 8)} AS std, CAST(min({e}) AS DOUBLE) AS low, CAST(max({e}) AS DOUBLE) AS high FROM lineitem"
    for n, _, e in LI
)


def pca_two_vars(spark, d):
    m = summarize(table(spark, d, "lineitem"), DesignSpec(("l_quantity", "l_extendedprice")), shift="pilot")
    return frame(spark, [(i + 1, round(float(v), 8)) for i, v in enumerate(fit_pca(m).eigenvalues)], "component int, eigenvalue double")


PCA_TWO_SQL = """
WITH r AS (SELECT abs(corr(l_quantity, l_extendedprice)) AS r FROM lineitem)
SELECT CAST(1 AS INTEGER) AS component, round(1 + r, 8) AS eigenvalue FROM r UNION ALL SELECT CAST(2 AS INTEGER), round(1 - r, 8) FROM r
"""


def pca_scores(spark, d):
    """Scores on both components of two variables, with the sign rule of the loadings."""
    df, s = table(spark, d, "lineitem"), DesignSpec(("l_quantity", "l_extendedprice"))
    model = fit_pca(summarize(df, s, shift="pilot"))
    out = pca_transform(df, s, model, keep=POINT[:4])
    return out.agg(F.count("*").alias("n"), (F.round(F.sum(F.col("pc_1") * F.col("pc_1")) / F.count("*"), 7)).alias("var_1"), F.round(F.sum(F.col("pc_2") * F.col("pc_2")) / F.count("*"), 7).alias("var_2"), (F.round(F.sum(F.col("pc_1") * F.col("pc_2")) / F.count("*"), 7) + F.lit(0.0)).alias("cov"))


PCA_SCORES_SQL = """
WITH r AS (SELECT abs(corr(l_quantity, l_extendedprice)) AS r, count(*) AS n FROM lineitem)
SELECT n, round(1 + r, 7) AS var_1, round(1 - r, 7) AS var_2, 0.0::DOUBLE AS cov FROM r
"""


def _components(model, spark):
    return model.to_df(spark).select("component", F.round("eigenvalue", 6).alias("eigenvalue"), F.round("share", 6).alias("share"))


def pca_embeddings(spark, d):
    return _components(fit_pca(summarize(table(spark, d, "embeddings"), DesignSpec(ArrayColumn("embedding", 64)))), spark)


def pca_documents(spark, d):
    return _components(fit_pca(summarize(labelled(spark, d), spec(DOC), shift="pilot")), spark)


def pca_invariants(spark, d):
    """What must hold of any decomposition: trace, orthonormal loadings, reconstruction of the matrix."""
    m = summarize(table(spark, d, "embeddings"), DesignSpec(ArrayColumn("embedding", 64)))
    p = fit_pca(m)
    u, rho = p.loadings, m.correlation()
    return frame(spark, [(round(float(p.eigenvalues.sum()), 6), bool(np.abs(u.T @ u - np.eye(64)).max() < 1e-9), bool(np.abs(u @ np.diag(p.eigenvalues) @ u.T - rho).max() < 1e-9), round(pca_residual(p, 64), 6) + 0.0)], "trace double, orthonormal boolean, rebuilt boolean, residual double")


def pca_solvers(spark, d):
    """Leading three eigenvalues by each solver."""
    m = summarize(labelled(spark, d), spec(DOC), shift="pilot")
    return frame(spark, [(s, i + 1, round(float(v), 6)) for s in ("eigh", "svd", "power", "subspace") for i, v in enumerate(fit_pca(m, k=3, solver=s).eigenvalues)], "solver string, component int, eigenvalue double")


def pcr_documents(spark, d):
    _, model = fit_pcr(summarize(labelled(spark, d), spec(DOC, ("quality",) * 3), shift="pilot"), 3)
    return _coef(spark, model)


def _coef(spark, model, digits: int = 6) -> DataFrame:
    return frame(spark, [(n, significant(float(b), digits) if np.isfinite(b) else None) for n, b in zip(model.names, model.beta)], "variable string, beta double")


def linreg_single(spark, d):
    m = summarize(table(spark, d, "lineitem"), DesignSpec("l_quantity", "l_extendedprice"), shift="pilot")
    f = fit_linear(m)
    return frame(spark, [(significant(f.beta[1], 7), significant(f.beta[0], 7), round(f.summary()["r2"], 9))], "slope double, intercept double, r2 double")


LINREG_SINGLE_SQL = f"SELECT {sig_sql('regr_slope(l_extendedprice, l_quantity)', 7)} AS slope, {sig_sql('regr_intercept(l_extendedprice, l_quantity)', 7)} AS intercept, round(regr_r2(l_extendedprice, l_quantity), 9) AS r2 FROM lineitem"


def linreg_exact_fit(spark, d):
    m = summarize(table(spark, d, "part"), DesignSpec(Term("x", "pmod(p_partkey, 1000)"), "p_retailprice"), shift="pilot")
    f = fit_linear(m)
    return frame(spark, [(round(float(f.beta[0]), 7), round(float(f.beta[1]), 9), round(f.sse, 6))], "intercept double, slope double, sse double")


LINREG_EXACT_SQL = "SELECT round(regr_intercept(p_retailprice, p_partkey % 1000), 7) AS intercept, round(regr_slope(p_retailprice, p_partkey % 1000), 9) AS slope, 0.0::DOUBLE AS sse FROM part"
PLANT_X = [LI[0], LI[2], SHIP]


def linreg_planted(spark, d):
    return _coef(spark, fit_linear(summarize(table(spark, d, "lineitem"), spec(PLANT_X, PLANTED), shift="pilot")))


def linreg_documents(spark, d):
    return _coef(spark, fit_linear(summarize(labelled(spark, d), spec(DOC, ("quality",) * 3), shift="pilot")))


def linreg_wide(spark, d):
    return _coef(spark, fit_linear(summarize(wide(spark, d), spec(WIDE[:-1], WIDE[-1]), shift="pilot")))


def linreg_events(spark, d):
    return _coef(spark, fit_linear(summarize(table(spark, d, "events"), spec(EV, ("value",) * 3), shift="pilot")))


def linreg_onehot(spark, d):
    """One-hot levels, the first of which is the reference."""
    levels = ("A", "N", "R")
    s = DesignSpec(("l_quantity", OneHot("l_returnflag", levels)), "l_extendedprice")
    return _coef(spark, fit_linear(summarize(table(spark, d, "lineitem"), s, shift="pilot")))


def linreg_solvers(spark, d):
    m = summarize(table(spark, d, "lineitem"), spec(PLANT_X, PLANTED), shift="pilot")
    return frame(spark, [(s, n, significant(float(b), 6)) for s in ("cholesky", "lu", "inverse", "eig") for n, b in fit_linear(m, solver=s).coefficients().items()], "solver string, variable string, beta double")


def linreg_solvers_sql() -> str:
    one = solve_sql("lineitem", [(c[0], c[2]) for c in PLANT_X], PLANTED[2])
    return f"SELECT solver, variable, beta FROM ({one}), (VALUES ('cholesky'), ('lu'), ('inverse'), ('eig')) AS s(solver)"


def linreg_singular(spark, d):
    """A copied column: the pivoting policy drops the copy and fits as if it were not there."""
    s = DesignSpec((*terms(PLANT_X), Term("copy", "l_quantity")), terms([PLANTED])[0])
    f = fit_linear(summarize(table(spark, d, "lineitem"), s, shift="pilot"), on_singular="pivot")
    return frame(spark, [(n, significant(float(b), 6)) for n, b in zip(f.names, f.beta) if np.isfinite(b)], "variable string, beta double")


def linreg_residuals(spark, d):
    """Residuals add up to nothing against the constant and every variable."""
    df, s = table(spark, d, "lineitem"), spec(PLANT_X, PLANTED)
    out = residuals(df, s, fit_linear(summarize(df, s, shift="pilot")))
    return out.agg(F.count("*").alias("n"), (F.round(F.avg("residual"), 6) + F.lit(0.0)).alias("against_1"), (F.round(F.avg(F.col("residual") * F.col("l_quantity")), 5) + F.lit(0.0)).alias("against_quantity"), (F.round(F.avg(F.col("residual") * F.col("l_discount")), 6) + F.lit(0.0)).alias("against_discount"))


LINREG_RESIDUALS_SQL = "SELECT count(*) AS n, 0.0::DOUBLE AS against_1, 0.0::DOUBLE AS against_quantity, 0.0::DOUBLE AS against_discount FROM lineitem"


def linreg_predict(spark, d):
    df, s = table(spark, d, "part"), DesignSpec(Term("x", "pmod(p_partkey, 1000)"), "p_retailprice")
    return predict(df, s, fit_linear(summarize(df, s, shift="pilot"))).select("p_partkey", F.round("prediction", 5).alias("prediction"))


def linreg_inference(spark, d):
    """Standard errors and t of the slopes."""
    f = fit_linear(summarize(table(spark, d, "lineitem"), spec(PLANT_X, PLANTED), shift="pilot"))
    t = f.summary()["t"]
    return frame(spark, [(n, significant(float(e), 6), significant(t[n], 6)) for n, e in zip(f.names[1:], f.std_err[1:])], "variable string, std_err double, t double")


def linreg_variants(spark, d):
    """From one summary: without an intercept, on two of three variables, and with another variable as the target."""
    m = summarize(table(spark, d, "lineitem"), spec(PLANT_X, PLANTED), shift="pilot")
    fits = {"origin": fit_linear(m, intercept=False), "subset": fit_linear(m.select(["l_quantity", "ship_day"])), "target": fit_linear(m, target="l_quantity")}
    return frame(spark, [(k, n, significant(float(b), 6)) for k, f in fits.items() for n, b in f.coefficients().items()], "variant string, variable string, beta double")


def linreg_variants_sql() -> str:
    x = [(c[0], c[2]) for c in PLANT_X]
    each = {
        "origin": S.through_origin("lineitem", [n for n, _ in x], [e for _, e in x], PLANTED[2]),
        "subset": solve_sql("lineitem", [x[0], x[2]], PLANTED[2]),
        "target": solve_sql("lineitem", [*x[1:], ("y", PLANTED[2])], x[0][1]),
    }
    return " UNION ALL ".join(f"SELECT '{k}' AS variant, variable, beta FROM ({sql})" for k, sql in each.items())


def library_checks(spark, d):
    """The library's own correlation, components and regression: (check, item, v)."""
    df, s = _li(spark, d)
    rho = B.library_correlation(df, s)
    rows = [("correlation", f"{s.names[i]},{s.names[j]}", round(float(rho[i, j]), 9) + 0.0) for i in range(6) for j in range(i + 1, 6)]
    rows += [("share", str(i + 1), round(float(v), 6)) for i, v in enumerate(B.library_pca(labelled(spark, d), spec(DOC), 3))]
    beta = B.library_regression(df, spec(PLANT_X, PLANTED))
    rows += [("regression", n, significant(float(b), 6)) for n, b in zip(["intercept", *(c[0] for c in PLANT_X)], beta)]
    return frame(spark, rows, "check string, item string, v double")


def linreg_cv(spark, d):
    """Folds by key; R2 on rows that a fold's model has not seen."""
    rows = cross_validate(table(spark, d, "lineitem"), spec(PLANT_X, PLANTED), 5, F.col("l_orderkey"), fold=F.col("l_orderkey") % 5)
    return frame(spark, [(int(r["fold"]), float(r["n"]), round(r["mse"], 4)) for r in rows], "fold int, n double, mse double")


def linreg_ridge(spark, d):
    m = summarize(table(spark, d, "lineitem"), spec(PLANT_X, PLANTED), shift="pilot")
    return frame(spark, [(float(r), n, significant(float(b), 6)) for r in (0.0, 1e3, 1e6) for n, b in fit_linear(m, ridge=r).coefficients().items()], "ridge double, variable string, beta double")


def linreg_collinearity(spark, d):
    g = diagnose(summarize(labelled(spark, d), spec(DOC), shift="pilot"))
    return frame(spark, [(n, significant(v, 5)) for n, v in g["vif"].items()], "variable string, vif double")


def linreg_holdout(spark, d):
    """A model judged on held-out rows by their summary alone."""
    df, s = table(spark, d, "lineitem"), spec(PLANT_X, PLANTED)
    train, test = (summarize(df.where(f"l_orderkey % 10 {op} 0"), s, shift="pilot") for op in ("<>", "="))
    e = evaluate(fit_linear(train), test)
    return frame(spark, [(e["n"], round(e["mse"], 5), round(e["r2"], 7))], "n double, mse double, r2 double")


def _doc_moments(spark, d) -> Moments:
    return summarize(labelled(spark, d), spec(DOC, ("quality",) * 3), shift="pilot")


DOC_NAMES = [c[0] for c in DOC]


def varsel_exhaustive_documents(spark, d):
    return enumerate_masks(spark, _doc_moments(spark, d)).select("mask", "k", F.round("probability", 5).alias("probability"))


def varsel_top_model(spark, d):
    return top_models(sample_masks(spark, _doc_moments(spark, d), seed=1), DOC_NAMES, 1).select("mask", F.concat_ws(",", "variables").alias("variables"))


def _median(chain: DataFrame, names) -> DataFrame:
    """The median model: variables in more than half of the draws."""
    return inclusion(chain, names).select("variable", (F.col("probability") > 0.5).alias("selected"))


def varsel_inclusion(spark, d):
    return _median(sample_masks(spark, _doc_moments(spark, d), seed=1, chains=4), DOC_NAMES)


def varsel_models(spark, d):
    return top_models(sample_masks(spark, _doc_moments(spark, d), seed=1, chains=4), DOC_NAMES, 10)


def varsel_sizes(spark, d):
    return size_distribution(sample_masks(spark, _doc_moments(spark, d), seed=1, chains=4))


def varsel_rank1(spark, d):
    return _median(sample_masks(spark, _doc_moments(spark, d), seed=1, chains=4, update="rank1"), DOC_NAMES)


def varsel_random_scan(spark, d):
    return _median(sample_masks(spark, _doc_moments(spark, d), seed=1, chains=4, scan="random", init="full"), DOC_NAMES)


def varsel_convergence(spark, d):
    return diagnose_chain(sample_masks(spark, _doc_moments(spark, d), seed=1, chains=4))


def varsel_average_beta(spark, d):
    m = _doc_moments(spark, d)
    b = average_beta(m, sample_masks(spark, m, seed=1))
    return frame(spark, [(n, float(v)) for n, v in zip(["intercept", *DOC_NAMES], b)], "variable string, beta double")


C_SWEEP = [40, 400, 4000, 40000]


def varsel_c_sweep(spark, d):
    return sweep_c(spark, _doc_moments(spark, d), C_SWEEP).select("c", F.round("expected_k", 4).alias("expected_k"))


VS_NOISE = [LI[3], LI[4], LI[1], ("p_size",) * 3, ("p_retailprice",) * 3]


def varsel_planted(spark, d):
    """Three true variables among five that do nothing: which have an inclusion of more than 0.9."""
    df = table(spark, d, "lineitem").join(table(spark, d, "part"), F.col("l_partkey") == F.col("p_partkey"))
    m = summarize(df, spec([*PLANT_X, *VS_NOISE], PLANTED), shift="pilot")
    got = inclusion(sample_masks(spark, m, iters=500, seed=3), m.names)
    return got.select("variable", (F.col("probability") > 0.9).alias("selected"))


PLANT_VS = [*PLANT_X, *VS_NOISE]
PLANT_VS_SQL = "lineitem JOIN part ON l_partkey = p_partkey"


def varsel_wide100(spark, d):
    """The same eight variables repeated until there are 100, so that masks are wider than a long and most subsets are
    singular: a variable is selected if one of its copies is in more than half of the draws."""
    df = table(spark, d, "lineitem").join(table(spark, d, "part"), F.col("l_partkey") == F.col("p_partkey"))
    m = summarize(df, replicate_columns(spec(PLANT_VS, PLANTED), 100), shift="pilot")
    got = inclusion(sample_masks(spark, m, iters=1000, seed=3, update="rank1", chains=2), m.names)
    return got.groupBy(F.substring_index("variable", "#", 1).alias("variable")).agg((F.sum("probability") > 0.5).alias("selected"))


def stepwise_documents(spark, d):
    m = _doc_moments(spark, d)
    rows = [(direction, c, ",".join(stepwise(m, direction, c)["variables"])) for direction in ("forward", "backward", "both") for c in ("aic", "bic", "f", "posterior")]
    return frame(spark, rows, "direction string, criterion string, variables string")


def classify_embeddings(spark, d):
    df = table(spark, d, "embeddings").select("vec_id", "embedding", F.col("label").cast("long").alias("label"))
    s = DesignSpec(ArrayColumn("embedding", 64))
    out = classify(df, s, fit_classifier(df, s, "label"), keep=["vec_id", "label"])
    return out.groupBy("label").agg(F.count("*").alias("n"), F.sum((F.col("label") == F.col("predicted")).cast("int")).alias("right"))


# ---- what the tables of times are made of; rows are measurements, so they have no SQL --------------------------------


def _seconds(fn) -> float:
    import time

    began = time.perf_counter()
    fn()
    return time.perf_counter() - began


def scale_n(spark, d):
    """(n, seconds) of the summary of the embeddings, replicated by powers of two."""
    base = table(spark, d, "embeddings")
    n0 = base.count()
    rows = [(n0 * r, _seconds(lambda r=r: summarize(replicate_rows(base, r), EMB))) for r in (1, 4, 16, 64)]
    return frame(spark, rows, "n long, seconds double")


def scale_cores(spark, d):
    """(tasks, seconds) of one summary whose points are dealt to so many tasks."""
    base = replicate_rows(table(spark, d, "embeddings").repartition(8), 32)
    rows = [(k, _seconds(lambda k=k: summarize(base.coalesce(k), EMB))) for k in (1, 2, 4, 8)]
    return frame(spark, rows, "tasks int, seconds double")


def phase_split(spark, d):
    """(phase, n, seconds): the summary at two sizes, then the three models from it, which do not depend on n."""
    base, rows = table(spark, d, "embeddings"), []
    n0 = base.count()
    for r in (1, 16):
        m = summarize(replicate_rows(base, r), EMB)
        rows.append(("summarize", n0 * r, m.timings["summarize"]))
        rows.append(("pca", n0 * r, _seconds(lambda: fit_pca(m))))
        rows.append(("regression", n0 * r, _seconds(lambda: fit_linear(m, on_singular="pinv"))))
        rows.append(("selection", n0 * r, _seconds(lambda: sample_masks(spark, m, iters=100, update="rank1").collect())))
    return frame(spark, rows, "phase string, n long, seconds double")


def linreg_in_memory(spark, d):
    """The rival of the regression that holds all points: coefficients by decomposition of the points themselves."""
    df = table(spark, d, "lineitem")
    beta = B.lm_in_memory(df, spec(PLANT_X, PLANTED))
    return frame(spark, [(n, significant(float(b), 6)) for n, b in zip(["intercept", *(c[0] for c in PLANT_X)], beta)], "variable string, beta double")


def pca_two_vars_in_memory(spark, d):
    values, _ = B.pca_in_memory(table(spark, d, "lineitem"), DesignSpec(("l_quantity", "l_extendedprice")))
    return frame(spark, [(i + 1, round(float(v), 8)) for i, v in enumerate(values)], "component int, eigenvalue double")


def varsel_rescan(spark, d):
    """The sampler that goes back to the points for every evaluation: its last subset, on three variables."""
    s = spec(PLANT_X, PLANTED)
    mask = B.gibbs_rescan(table(spark, d, "lineitem"), s, 2, seed=1)[-1]
    return frame(spark, [(n, bool(mask >> j & 1)) for j, n in enumerate(s.names)], "variable string, selected boolean")


def correlation_two_pass(spark, d):
    """The rival of the correlation matrix: means first, then products of standardized values."""
    df, s = _li(spark, d)
    return _pairs(spark, s.names, B.standardized_product(df, s), 9)


EV_SPEC = DesignSpec("value")


def _stream(kind, size, slide=None, keys=()):
    def run(spark, d):
        out = summarize_stream(table(spark, d, "events"), EV_SPEC, "ts", kind=kind, size=size, slide=slide, keys=keys)
        return out.select(*keys, F.date_format("start", "yyyy-MM-dd HH:mm:ss").alias("start"), F.col("m0_0").alias("n"), F.round("m0_1", 2).alias("s"), F.round("m1_1", 4).alias("q"))

    return run


def stream_micro_batches(spark, d):
    """The same windows by a real stream; the last window stays open behind the watermark."""
    source = table(spark, d, "events")
    sdf = spark.readStream.schema(source.schema).parquet(f"{d}/events.parque[t]")
    got = run_to_memory(summarize_stream(sdf, EV_SPEC, "ts", size="1 day"), f"windows_{uuid.uuid4().hex}")
    return got.select(F.date_format("start", "yyyy-MM-dd HH:mm:ss").alias("start"), F.col("m0_0").alias("n"), F.round("m0_1", 2).alias("s"), F.round("m1_1", 4).alias("q"))


def window_sql(slide_days: int = 1) -> str:
    sums = f"CAST(count(*) AS DOUBLE) AS n, round(sum(value), 2) AS s, round(sum(value * value), 4) AS q"
    days = " UNION ALL ".join(f"SELECT date_trunc('day', ts) - INTERVAL {k} DAY AS start, value FROM events" for k in range(slide_days))
    return f"SELECT strftime(start, '%Y-%m-%d %H:%M:%S') AS start, {sums} FROM ({days}) GROUP BY 1"


SESSION_SQL = f"""
WITH e AS (SELECT user_id, ts, value, CASE WHEN ts - lag(ts) OVER w < INTERVAL 30 MINUTE THEN 0 ELSE 1 END AS cut FROM events WINDOW w AS (PARTITION BY user_id ORDER BY ts, event_id)),
s AS (SELECT user_id, ts, value, sum(cut) OVER (PARTITION BY user_id ORDER BY ts ROWS UNBOUNDED PRECEDING) AS k FROM e)
SELECT user_id, strftime(min(ts), '%Y-%m-%d %H:%M:%S') AS start, CAST(count(*) AS DOUBLE) AS n, round(sum(value), 2) AS s, round(sum(value * value), 4) AS q FROM s GROUP BY user_id, k
"""


def moments_rolling(spark, d):
    """Moments of each user's last eight events."""
    out = rolling(table(spark, d, "events"), EV_SPEC, ["user_id"], "event_id", 7)
    return out.select("user_id", "event_id", F.col("m0_0").alias("n"), F.round("m0_1", 2).alias("s"), F.round("m1_1", 4).alias("q"))


ROLLING_SQL = f"SELECT user_id, event_id, CAST(count(*) OVER w AS DOUBLE) AS n, round(sum(value) OVER w, 2) AS s, round(sum(value * value) OVER w, 4) AS q FROM events WINDOW w AS (PARTITION BY user_id ORDER BY event_id ROWS 7 PRECEDING)"


def moments_weighted(spark, d):
    """Quantity as a weight on price and discount."""
    s = DesignSpec(("l_extendedprice", "l_discount"), weight="l_quantity")
    return summarize(table(spark, d, "lineitem"), s, "arrow").to_long(spark, 9)


WEIGHTED_SQL = " UNION ALL ".join(
    f"SELECT CAST({a} AS INTEGER) AS a, CAST({b} AS INTEGER) AS b, {sig_sql(f'sum(l_quantity * {x} * {y})')} AS v FROM lineitem"
    for a, x in enumerate(["1", "l_extendedprice", "l_discount"])
    for b, y in enumerate(["1", "l_extendedprice", "l_discount"])
    if a <= b
)


def moments_progressive(spark, d):
    """n after each share of the rows, and the whole at the end."""
    df, s = _li(spark, d)
    last = None
    for last in summarize_progressive(df, s, [0.1, 0.3, 1.0], "l_orderkey"):
        pass
    return last.to_long(spark, 9)


def moments_sample(spark, d):
    df, s = _li(spark, d)
    m, e = summarize_sample(df, s, 0.2, seed=4, scale_up=True)
    return frame(spark, [(n, float(a), float(b)) for n, a, b in zip(m.names, m.mean(), e)], "variable string, mean double, std_err double")


def moments_udtf(spark, d):
    from onepass.functions.sqlapi import register

    register(spark)
    table(spark, d, "part").select(F.array(F.col("p_size").cast("double"), "p_retailprice").alias("z")).createOrReplaceTempView("fold_input")
    return rounded(spark.sql("SELECT a, b, SUM(v) AS v FROM fold_moments(TABLE(fold_input)) GROUP BY a, b"))


# ---- operators around the summary -----------------------------------------------------------------------------------


def join_as_of(spark, d):
    """Each purchase with the value of the user's latest view before it."""
    e = table(spark, d, "events").select("event_id", "user_id", "ts", "event_type", "value")
    left, right = e.where("event_type = 'purchase'"), e.where("event_type = 'view'").select("event_id", "user_id", "ts", "value")
    return as_of_join(left, right, "user_id", "ts", ["value"], "event_id").select("event_id", F.col("asof_value").alias("seen"))


JOIN_AS_OF_SQL = """
SELECT event_id, (SELECT value FROM events v WHERE v.event_type = 'view' AND v.user_id = p.user_id AND v.ts <= p.ts ORDER BY v.ts DESC, v.event_id DESC LIMIT 1) AS seen
FROM events p WHERE event_type = 'purchase'
"""


def join_interval(spark, d):
    e = table(spark, d, "events").select("event_id", "user_id", "ts", "event_type")
    return interval_join(e.where("event_type = 'view'"), e.where("event_type = 'purchase'"), "user_id", "ts", 6 * 3600).select("l_event_id", "r_event_id")


JOIN_INTERVAL_SQL = """
SELECT l.event_id AS l_event_id, r.event_id AS r_event_id FROM events l JOIN events r ON l.user_id = r.user_id AND r.ts >= l.ts AND r.ts < l.ts + INTERVAL 6 HOUR
WHERE l.event_type = 'view' AND r.event_type = 'purchase'
"""
BANDS = [("small", 1, 10), ("middle", 8, 30), ("large", 31, 50)]


def join_band(spark, d):
    return band_join(table(spark, d, "part").select("p_partkey", "p_size"), "p_size", BANDS).groupBy("band").agg(F.count("*").alias("n"), F.sum("p_size").alias("total"))


JOIN_BAND_SQL = "SELECT band, count(*) AS n, CAST(sum(p_size) AS BIGINT) AS total FROM part JOIN (VALUES ('small', 1, 10), ('middle', 8, 30), ('large', 31, 50)) AS b(band, lo, hi) ON p_size BETWEEN lo AND hi GROUP BY band"


def join_semi_anti(spark, d):
    docs, known = table(spark, d, "documents"), table(spark, d, "labels")
    count = lambda df, kind: df.agg(F.lit(kind).alias("kind"), F.count("*").alias("n"), F.sum("n_chars").alias("chars"))
    return count(semi(docs, known, "doc_id"), "labelled").union(count(anti(docs, known, "doc_id"), "unlabelled"))


JOIN_SEMI_SQL = """
SELECT 'labelled' AS kind, count(*) AS n, CAST(sum(n_chars) AS BIGINT) AS chars FROM documents WHERE doc_id IN (SELECT doc_id FROM labels)
UNION ALL SELECT 'unlabelled', count(*), CAST(sum(n_chars) AS BIGINT) FROM documents WHERE doc_id NOT IN (SELECT doc_id FROM labels)
"""


def set_operations(spark, d):
    o = table(spark, d, "orders")
    a, b = (o.where(f"o_orderpriority like '{p}%'").select("o_custkey") for p in "12")
    count = lambda df, kind: df.agg(F.lit(kind).alias("kind"), F.count("*").alias("n"))
    return count(a.union(b), "union all").union(count(a.union(b).distinct(), "union")).union(count(a.intersect(b), "intersect")).union(count(a.exceptAll(b), "except all")).union(count(a.subtract(b), "except"))


SET_SQL = """
WITH a AS (SELECT o_custkey FROM orders WHERE o_orderpriority LIKE '1%'), b AS (SELECT o_custkey FROM orders WHERE o_orderpriority LIKE '2%')
SELECT 'union all' AS kind, count(*) AS n FROM (SELECT * FROM a UNION ALL SELECT * FROM b) UNION ALL SELECT 'union', count(*) FROM (SELECT * FROM a UNION SELECT * FROM b)
UNION ALL SELECT 'intersect', count(*) FROM (SELECT * FROM a INTERSECT SELECT * FROM b) UNION ALL SELECT 'except all', count(*) FROM (SELECT * FROM a EXCEPT ALL SELECT * FROM b)
UNION ALL SELECT 'except', count(*) FROM (SELECT * FROM a EXCEPT SELECT * FROM b)
"""


def top_parts(spark, d):
    p = table(spark, d, "part").select("p_partkey", "p_brand", "p_retailprice")
    return top_k(p, 3, [F.desc("p_retailprice"), F.col("p_partkey")], ["p_brand"])


TOP_SQL = "SELECT * FROM (SELECT p_partkey, p_brand, p_retailprice, CAST(row_number() OVER (PARTITION BY p_brand ORDER BY p_retailprice DESC, p_partkey) AS INTEGER) AS rank FROM part) WHERE rank <= 3"


def aggregates(spark, d):
    """The built-in aggregates that a summary is checked against."""
    q, p = F.col("l_quantity"), F.col("l_extendedprice")
    return table(spark, d, "lineitem").groupBy("l_returnflag").agg(
        F.count("*").alias("n"), F.countDistinct("l_suppkey").alias("suppliers"), F.min(q).alias("low"), F.max(q).alias("high"),
        F.round(F.avg(q), 8).alias("mean"), F.round(F.stddev_pop(q), 8).alias("sd"), F.round(F.var_samp(q), 7).alias("var"), F.round(F.corr(q, p), 9).alias("rho"),
        F.round(F.covar_pop(q, p), 3).alias("cov"), F.round(F.regr_slope(p, q), 6).alias("slope"),
    )


AGG_SQL = """
SELECT l_returnflag, count(*) AS n, count(DISTINCT l_suppkey) AS suppliers, min(l_quantity) AS low, max(l_quantity) AS high, round(avg(l_quantity), 8) AS mean, round(stddev_pop(l_quantity), 8) AS sd,
round(var_samp(l_quantity), 7) AS var, round(corr(l_quantity, l_extendedprice), 9) AS rho, round(covar_pop(l_quantity, l_extendedprice), 3) AS cov, round(regr_slope(l_extendedprice, l_quantity), 6) AS slope
FROM lineitem GROUP BY l_returnflag
"""


def aggregates_salted(spark, d):
    return salted_sum(table(spark, d, "lineitem"), ["l_returnflag"], {"quantity": F.col("l_quantity").cast("decimal(18,0)"), "n": F.lit(1)}).select("l_returnflag", F.col("quantity").cast("double").alias("quantity"), "n")


def pivot_flags(spark, d):
    return table(spark, d, "lineitem").groupBy("l_linenumber").pivot("l_returnflag", ["A", "N", "R"]).count()


PIVOT_SQL = "SELECT l_linenumber, count(*) FILTER (l_returnflag = 'A') AS \"A\", count(*) FILTER (l_returnflag = 'N') AS \"N\", count(*) FILTER (l_returnflag = 'R') AS \"R\" FROM lineitem GROUP BY 1"


def _catalog():
    """name: (query, SQL or None)."""
    gj = lambda source, xs, y, where="": solve_sql(source, [(c[0], c[2]) for c in xs], y, where=where)
    docs, some = "documents JOIN labels USING (doc_id)", "WHERE n_chars > 0"
    doc_x, plant_x = [c[2] for c in DOC], [c[2] for c in PLANT_X]
    scores = S.posterior(docs, doc_x, "quality", some)
    ks = [f"SELECT {float(c)!r}::DOUBLE AS c, round(expected_k, 4) AS expected_k FROM ({S.posterior(docs, doc_x, 'quality', some, c)} SELECT sum(k * probability) AS expected_k FROM scores)" for c in C_SWEEP]
    library = (
        f"SELECT 'correlation' AS check, x || ',' || y AS item, v FROM ({_pairs_sql('lineitem', [c[0] for c in LI], [c[2] for c in LI], 'corr', 9)}) "
        f"UNION ALL SELECT 'share', CAST(component AS VARCHAR), share FROM ({S.spectrum(docs, doc_x, some, 3)} SELECT component, round(eigenvalue / {len(DOC)}, 6) AS share FROM spectrum) "
        f"UNION ALL SELECT 'regression', variable, beta FROM ({gj('lineitem', PLANT_X, PLANTED[2])})"
    )
    fold = lambda k: S.judged("lineitem", plant_x, PLANTED[2], f"l_orderkey % 5 <> {k}", f"l_orderkey % 5 = {k}", f"CAST({k} AS INTEGER) AS fold, CAST(n AS DOUBLE) AS n, round(mse, 4) AS mse")
    return {
        "moments_lineitem_exact": (moments_lineitem_exact, cells_sql("lineitem", [c[2] for c in CENTS], exact_sql, kind="HUGEINT")),
        "moments_lineitem_native": (_summary("native"), LI_SQL),
        "moments_lineitem_arrow": (_summary("arrow"), LI_SQL),
        "moments_lineitem_arrow_shifted": (_summary("arrow", shift="pilot"), LI_SQL),
        "moments_lineitem_arrow_outer": (_summary("arrow", form="outer"), LI_SQL),
        "moments_lineitem_arrow_square": (_summary("arrow", form="outer", triangular=False), LI_SQL),
        "moments_lineitem_tree": (_summary("tree"), LI_SQL),
        "moments_lineitem_tiled": (_long(tiled_long, None, 3), LI_SQL),
        "moments_lineitem_sparse_rows": (_summary("sparse"), LI_SQL),
        "moments_sql_vertical": (_long(B.sql_vertical_long, POINT), LI_SQL),
        "moments_sql_vertical_hash": (_long(B.sql_vertical_long, POINT, "shuffle_hash"), LI_SQL),
        "moments_array_join": (_long(B.array_join_long, POINT), LI_SQL),
        "moments_sparse": (_long(B.sparse_product_long, POINT), LI_SQL),
        "moments_transpose": (moments_transpose, LI_SQL),
        "moments_block_crossprod": (_moments(B.block_crossprod), LI_SQL),
        "moments_row_gramian": (_moments(B.row_gramian), LI_SQL),
        "moments_in_memory": (_moments(B.in_memory_product), LI_SQL),
        "moments_grouped_agg_udf": (_moments(B.grouped_agg_udf), LI_SQL),
        "moments_embeddings": (moments_embeddings, emb_cells(1)),
        "moments_replicated_rows": (moments_replicated_rows, emb_cells(8)),
        "moments_replicated_cols": (moments_replicated_cols, moments_replicated_cols_sql()),
        "moments_sampled_n": (moments_sampled_n, moments_sampled_n_sql()),
        "moments_by_flag": (moments_by_flag, flag_sql("l_returnflag, l_linestatus")),
        "moments_rollup": (_rolled(False), flag_sql("ROLLUP (l_returnflag, l_linestatus)")),
        "moments_cube": (_rolled(True), flag_sql("CUBE (l_returnflag, l_linestatus)")),
        "moments_incremental": (moments_incremental, cells_sql("orders", ORD_CELLS)),
        "moments_minus": (moments_minus, cells_sql("orders WHERE year(o_orderdate) > (SELECT min(year(o_orderdate)) FROM orders)", ORD_CELLS)),
        "moments_weighted": (moments_weighted, WEIGHTED_SQL),
        "moments_progressive": (moments_progressive, LI_SQL),
        "moments_sample": (moments_sample, None),
        "moments_rolling": (moments_rolling, ROLLING_SQL),
        "moments_udtf": (moments_udtf, cells_sql("part", ["p_size", "p_retailprice"])),
        "correlation_lineitem": (correlation_lineitem, _pairs_sql("lineitem", [c[0] for c in LI], [c[2] for c in LI], "corr", 9)),
        "correlation_embeddings": (correlation_embeddings, CORR_EMB_SQL),
        "covariance_orders": (covariance_orders, covariance_orders_sql()),
        "pca_two_vars": (pca_two_vars, PCA_TWO_SQL),
        "pca_scores": (pca_scores, PCA_SCORES_SQL),
        "pca_embeddings": (pca_embeddings, None),
        "pca_documents": (pca_documents, S.spectrum(docs, doc_x, some) + f"SELECT component, round(eigenvalue, 6) AS eigenvalue, round(eigenvalue / {len(DOC)}, 6) AS share FROM spectrum"),
        "pca_invariants": (pca_invariants, "SELECT 64.0::DOUBLE AS trace, true AS orthonormal, true AS rebuilt, 0.0::DOUBLE AS residual"),
        "pca_solvers": (pca_solvers, S.spectrum(docs, doc_x, some, 3) + "SELECT solver, component, round(eigenvalue, 6) AS eigenvalue FROM spectrum, (VALUES ('eigh'), ('svd'), ('power'), ('subspace')) AS s(solver)"),
        "profile_lineitem": (profile_lineitem, PROFILE_SQL),
        "pcr_documents": (pcr_documents, None),
        "linreg_single": (linreg_single, LINREG_SINGLE_SQL),
        "linreg_exact_fit": (linreg_exact_fit, LINREG_EXACT_SQL),
        "linreg_planted": (linreg_planted, gj("lineitem", PLANT_X, PLANTED[2])),
        "linreg_documents": (linreg_documents, gj(docs, DOC, "quality", "WHERE n_chars > 0")),
        "linreg_wide": (linreg_wide, gj(WIDE_SQL, WIDE[:-1], "o_totalprice")),
        "linreg_events": (linreg_events, gj("events", EV, "value")),
        "linreg_onehot": (linreg_onehot, solve_sql("lineitem", [("l_quantity", "l_quantity"), ("l_returnflag=N", "CAST(l_returnflag = 'N' AS INTEGER)"), ("l_returnflag=R", "CAST(l_returnflag = 'R' AS INTEGER)")], "l_extendedprice")),
        "linreg_solvers": (linreg_solvers, linreg_solvers_sql()),
        "linreg_singular": (linreg_singular, gj("lineitem", PLANT_X, PLANTED[2])),
        "linreg_residuals": (linreg_residuals, LINREG_RESIDUALS_SQL),
        "linreg_predict": (linreg_predict, "SELECT p_partkey, round(900 + (p_partkey % 1000) / 10.0, 5) AS prediction FROM part"),
        "linreg_inference": (linreg_inference, S.inference("lineitem", [c[0] for c in PLANT_X], plant_x, PLANTED[2])),
        "linreg_variants": (linreg_variants, linreg_variants_sql()),
        "library_checks": (library_checks, library),
        "linreg_cv": (linreg_cv, " UNION ALL ".join(f"SELECT * FROM ({fold(k)})" for k in range(5))),
        "linreg_holdout": (linreg_holdout, S.judged("lineitem", plant_x, PLANTED[2], "l_orderkey % 10 <> 0", "l_orderkey % 10 = 0", "CAST(n AS DOUBLE) AS n, round(mse, 5) AS mse, round(r2, 7) AS r2")),
        "linreg_ridge": (linreg_ridge, S.ridged("lineitem", [c[0] for c in PLANT_X], plant_x, PLANTED[2], [0.0, 1e3, 1e6])),
        "linreg_collinearity": (linreg_collinearity, S.inflation(docs, DOC_NAMES, doc_x, some)),
        "scale_n": (scale_n, None),
        "scale_cores": (scale_cores, None),
        "phase_split": (phase_split, None),
        "linreg_in_memory": (linreg_in_memory, gj("lineitem", PLANT_X, PLANTED[2])),
        "pca_two_vars_in_memory": (pca_two_vars_in_memory, PCA_TWO_SQL),
        "varsel_rescan": (varsel_rescan, S.included(S.posterior("lineitem", plant_x, PLANTED[2]), [c[0] for c in PLANT_X])),
        "correlation_two_pass": (correlation_two_pass, _pairs_sql("lineitem", [c[0] for c in LI], [c[2] for c in LI], "corr", 9)),
        "varsel_exhaustive_documents": (varsel_exhaustive_documents, scores + "SELECT mask, k, round(probability, 5) AS probability FROM scores"),
        "varsel_top_model": (varsel_top_model, scores + f"SELECT mask, {S.chosen(DOC_NAMES)} AS variables FROM scores ORDER BY probability DESC LIMIT 1"),
        "varsel_inclusion": (varsel_inclusion, S.included(scores, DOC_NAMES)),
        "varsel_models": (varsel_models, None),
        "varsel_sizes": (varsel_sizes, None),
        "varsel_rank1": (varsel_rank1, S.included(scores, DOC_NAMES)),
        "varsel_random_scan": (varsel_random_scan, S.included(scores, DOC_NAMES)),
        "varsel_convergence": (varsel_convergence, None),
        "varsel_average_beta": (varsel_average_beta, None),
        "varsel_c_sweep": (varsel_c_sweep, " UNION ALL ".join(ks)),
        "varsel_planted": (varsel_planted, S.included(S.posterior(PLANT_VS_SQL, [c[2] for c in PLANT_VS], PLANTED[2]), [c[0] for c in PLANT_VS])),
        "varsel_wide100": (varsel_wide100, S.included(S.posterior(PLANT_VS_SQL, [c[2] for c in PLANT_VS], PLANTED[2]), [c[0] for c in PLANT_VS])),
        "stepwise_documents": (stepwise_documents, S.stepwise(scores, DOC_NAMES)),
        "classify_embeddings": (classify_embeddings, None),
        "join_as_of": (join_as_of, JOIN_AS_OF_SQL),
        "join_interval": (join_interval, JOIN_INTERVAL_SQL),
        "join_band": (join_band, JOIN_BAND_SQL),
        "join_semi_anti": (join_semi_anti, JOIN_SEMI_SQL),
        "set_operations": (set_operations, SET_SQL),
        "top_parts": (top_parts, TOP_SQL),
        "aggregates": (aggregates, AGG_SQL),
        "aggregates_salted": (aggregates_salted, "SELECT l_returnflag, CAST(sum(l_quantity) AS DOUBLE) AS quantity, count(*) AS n FROM lineitem GROUP BY 1"),
        "pivot_flags": (pivot_flags, PIVOT_SQL),
        "stream_window_tumbling": (_stream("tumbling", "1 day"), window_sql()),
        "stream_window_sliding": (_stream("sliding", "2 days", "1 day"), window_sql(2)),
        "stream_window_session": (_stream("session", "30 minutes", keys=("user_id",)), SESSION_SQL),
        "stream_micro_batches": (stream_micro_batches, f"SELECT * FROM ({window_sql()}) WHERE start < (SELECT strftime(date_trunc('day', max(ts) - INTERVAL 10 MINUTE), '%Y-%m-%d %H:%M:%S') FROM events)"),
    }


def queries():
    return {name: q for name, (q, _) in _catalog().items()}


def oracle_sql() -> dict[str, str]:
    return {name: sql for name, (_, sql) in _catalog().items() if sql}
