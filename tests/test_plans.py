"""Plans: one scan, nothing moved before the fold, only the columns that are used."""

from onepass.design import ArrayColumn, DesignSpec
from onepass.operators.summarize import partials
from onepass.plans.costs import angle, data_bytes, errors, flops, linearity, measure, measure_layout, phase2_flops, plan_facts, ratios, speedup, summary_bytes, sweeps_per_second
from onepass.sources.tables import read, table, write


def test_fold_reads_once_and_moves_nothing(spark, sf):
    facts = plan_facts(partials(table(spark, sf, "lineitem"), DesignSpec(("l_quantity", "l_tax"), "l_discount")))
    assert (facts["scans"], facts["exchanges"], facts["python"], facts["nested_loops"]) == (1, 0, 1, 0)
    assert facts["read_schema"] == ["struct<l_quantity:double,l_discount:double,l_tax:double>"]
    facts = plan_facts(partials(table(spark, sf, "embeddings"), DesignSpec(ArrayColumn("embedding", 64))))
    assert facts["scans"] == 1 and facts["exchanges"] == 0


def test_filters_are_pushed(spark, sf):
    df = table(spark, sf, "lineitem").where("l_quantity > 10")
    assert "GreaterThan(l_quantity" in plan_facts(partials(df, DesignSpec("l_tax")))["pushed"][0]


def test_measures(spark, sf, tmp_path):
    assert flops(10, 2) == 100 and flops(10, 2, False) == 160 and summary_bytes(2) == 80 and data_bytes(10, 2) == 160
    assert measure(lambda: None, 3)["runs"] == 3

    def broken():
        raise MemoryError

    assert measure(broken)["outcome"] == "fail"
    assert speedup({1: 4.0, 2: 2.0}) == {1: 1.0, 2: 2.0} and ratios({"a": 2.0, "b": 4.0}, "a")["b"] == 2
    assert abs(linearity({10: 1.0, 100: 10.0, 1000: 100.0}) - 1) < 1e-9 and sweeps_per_second(100, 2.0) == 50
    assert phase2_flops("pca", 10) > 0
    spec = DesignSpec(("p_size", "p_retailprice"))
    assert set(measure_layout(table(spark, sf, "part"), spec, ["p_partkey"], str(tmp_path / "l"))) == {"load", "vertical", "pack"}
    import numpy as np

    from onepass.operators.summarize import summarize

    a, b = (summarize(table(spark, sf, "part"), spec, s) for s in ("native", "arrow"))
    assert errors(a, b)["max_rel"] < 1e-12
    assert angle(np.eye(3)[:, :2], np.eye(3)[:, :2]) < 1e-8


def test_formats(spark, sf, tmp_path):
    df = table(spark, sf, "region")
    for kind in ("parquet", "orc", "csv", "json"):
        write(df, str(tmp_path / kind), kind)
        assert read(spark, str(tmp_path / kind), kind, "r_regionkey int, r_name string").count() == 5


def test_a_pilot_costs_no_scan(spark, sf):
    """shift='pilot' submits one job over one scan: rows are read once."""
    df = table(spark, sf, "lineitem")
    seen = spark.sparkContext.accumulator(0)
    from pyspark.sql import functions as F

    count = F.udf(lambda x: (seen.add(1), x)[1], "double")
    from onepass.operators.summarize import summarize

    m = summarize(df.withColumn("q", count("l_quantity")), DesignSpec(("q", "l_tax")), shift="pilot")
    assert m.n == 6000 and seen.value == 6000


def test_each_expression_is_computed_once(spark, sf):
    from onepass.operators.summarize import cross_moments, values
    from onepass.workloads import DOC, labelled, spec

    z = values(labelled(spark, sf), spec(DOC))
    plan = z.agg(*[c.alias(f"m{a}_{b}") for (a, b), c in cross_moments([f"v{i}" for i in range(6)], None, None, "one")])._jdf.queryExecution().optimizedPlan().toString()
    assert plan.count("translate(") == 3
