"""What must hold of any summary: symmetry, additivity, equal strategies, exactness, shifts, missing values."""

import numpy as np
import pytest
from pyspark.sql import functions as F

from onepass.design import ArrayColumn, DesignSpec, OneHot, Term
from onepass.errors import EmptyMoments, IncompatibleMoments, PrecisionError, SpecError, TooWide
from onepass.moments import CentralMoments, Moments, entries, pack, unpack
from onepass.operators import baselines as B
from onepass.operators.grouped import append_rows, delete_rows, moments_of, rollup, summarize_by, summarize_by_grouped_map, to_long
from onepass.operators.layout import from_vertical, pivot_vertical, replicate_columns, replicate_rows, to_packed, to_vertical
from onepass.operators.summarize import choose, exact_long, summarize, summarize_progressive, summarize_sample, tiled_long

HAND = [(1.0, 2.0), (2.0, 4.0), (3.0, 7.0)]


@pytest.fixture(scope="module")
def points(spark):
    rng = np.random.default_rng(0)
    x = rng.standard_normal((400, 3)) * [1, 5, 0.1] + [0, 100, -3]
    y = x @ [1, 2, 3] + rng.standard_normal(400)
    rows = [(i, int(i % 3), *map(float, r), float(v)) for i, (r, v) in enumerate(zip(x, y))]
    return spark.createDataFrame(rows, "id long, g int, a double, b double, c double, y double").repartition(5)


SPEC = DesignSpec(("a", "b", "c"), "y")


def z_of(df, spec=SPEC):
    x = df.select(*spec.names, spec.y).toPandas().to_numpy()
    return np.column_stack([np.ones(len(x)), x])


def test_hand_example(spark):
    m = summarize(spark.createDataFrame(HAND, "x double, y double"), DesignSpec("x", "y"))
    assert m.full().tolist() == [[3, 6, 13], [6, 14, 31], [13, 31, 69]]
    assert (m.n, m.L.tolist(), m.Q.tolist(), m.xy.tolist(), m.yy, m.ysum) == (3, [6], [[14]], [31], 69, 13)


@pytest.mark.parametrize("strategy", ["native", "arrow", "tiled", "sparse", "tree"])
def test_strategies_agree(points, strategy):
    z = z_of(points)
    got = summarize(points, SPEC, strategy, tile=2)
    assert np.allclose(got.full(), z.T @ z, rtol=1e-10)
    assert np.array_equal(got.mat, got.mat.T)


@pytest.mark.parametrize("form,triangular", [("block", True), ("outer", True), ("outer", False)])
def test_forms_agree(points, form, triangular):
    z = z_of(points)
    assert np.allclose(summarize(points, SPEC, "arrow", form=form, triangular=triangular).full(), z.T @ z)


def test_baselines_agree(points, tmp_path):
    want, ids = summarize(points, SPEC).full(), ["id"]
    for got in (
        B.sql_vertical(points, SPEC, ids),
        B.sql_vertical(points, SPEC, ids, "shuffle_hash"),
        B.sql_vertical(points, SPEC, ids, "bucketed"),
        B.array_join(points, SPEC, ids),
        B.sparse_product(points, SPEC, ids),
        B.transpose_dense(points, SPEC, ids, str(tmp_path / "t")),
        B.row_gramian(points, SPEC),
        B.in_memory_product(points, SPEC),
        B.export_then_product(points, SPEC, str(tmp_path / "x")),
    ):
        assert np.allclose(got.full(), want, rtol=1e-9)
    with pytest.warns(UserWarning):
        assert np.allclose(B.grouped_agg_udf(points, SPEC).full(), want)
    with pytest.raises(B.RamLimit):
        B.in_memory_product(points, SPEC, ram_limit=100)
    assert np.allclose(B.standardized_product(points, SPEC), summarize(points, SPEC).correlation())


def test_additivity_and_increments(points):
    whole = summarize(points, SPEC)
    left, right = points.where("g = 0"), points.where("g <> 0")
    assert np.allclose(append_rows(summarize(left, SPEC), right, SPEC).full(), whole.full())
    assert np.allclose(delete_rows(whole, right, SPEC).full(), summarize(left, SPEC).full(), atol=1e-6)
    a, b = summarize(left, SPEC, shift=[1, 2, 3, 4]), summarize(right, SPEC)
    assert np.allclose((a + b).full(), whole.full())
    merged = CentralMoments.of(a).merge(CentralMoments.of(b)).moments(SPEC.names, "y")
    assert np.allclose(merged.full(), whole.full())
    with pytest.raises(IncompatibleMoments):
        whole + summarize(points, DesignSpec(("a", "b"), "y"))


def test_replication(points):
    m = summarize(points, SPEC)
    assert np.allclose(summarize(replicate_rows(points, 4), SPEC).full(), 4 * m.full())
    wide = summarize(points, replicate_columns(SPEC, 9))
    assert wide.d == 9 and np.linalg.matrix_rank(wide.correlation()) == 3


def test_affine_select_target(points):
    m, z = summarize(points, SPEC, shift="pilot"), z_of(points)
    t = np.array([[1, 0, 0, 0, 0], [5, 2, 0, 0, 0], [0, 1, 1, 0, 0], [0, 0, 0, 0, 1.0]])
    moved = m.affine(t, ["p", "q"], "y")
    assert np.allclose(moved.full(), (z @ t.T).T @ (z @ t.T))
    assert m.select(["c", "a"]).names == ("c", "a") and m.select([True, False, True]).names == ("a", "c")
    s = m.standardize()
    assert np.allclose(s.mean(), 0, atol=1e-9) and np.allclose(s.std(0), 1)
    assert m.with_target("a").variables == ["b", "c", "y", "a"]


def test_large_offset_keeps_digits(spark, points):
    far = points.select((F.col("a") + 1e8).alias("a"), (F.col("b") + 1e8).alias("b"), "y")
    spec = DesignSpec(("a", "b"), "y")
    want = summarize(points, DesignSpec(("a", "b"), "y")).correlation()
    shifted = summarize(far, spec, shift="pilot").correlation()
    assert np.abs(shifted - want).max() < 1e-6
    raw = summarize(far, spec).correlation()
    assert np.isnan(raw).any() or np.abs(raw - want).max() > np.abs(shifted - want).max()


def test_missing_and_edges(spark):
    rows = [(1.0, 1.0), (None, 2.0), (float("nan"), 3.0), (float("inf"), 4.0), (5.0, None)]
    df = spark.createDataFrame(rows, "x double, y double")
    for strategy in ("native", "arrow"):
        assert summarize(df, DesignSpec("x", "y"), strategy).n == 1
        assert summarize(df, DesignSpec("x", "y", missing="zero"), strategy).n == 5
        assert summarize(df, DesignSpec("x", "y", missing="mean"), strategy).mean()[0] == pytest.approx(3.0)
    assert summarize(df, DesignSpec("x", "y"), "arrow").dropped == 4
    with pytest.raises(Exception, match="missing|null"):
        summarize(df, DesignSpec("x", "y", missing="error"), "arrow")
    empty = summarize(df.where("false"), DesignSpec("x", "y"), "arrow")
    assert empty.n == 0 and not empty.mat.any()
    with pytest.raises(EmptyMoments):
        empty.mean()
    with pytest.raises(SpecError):
        summarize(df, DesignSpec("nothing", "y"))
    with pytest.raises(SpecError):
        summarize(df.withColumn("t", F.lit("a")), DesignSpec("t", "y"))


def test_types_and_levels(spark):
    df = spark.sql("select true as f, cast(1.5 as decimal(5,2)) as d, date'1970-01-03' as t, timestamp_ntz'1970-01-02 12:00:00' as s, 'b' as k union all select false, 2.5, date'1970-01-04', timestamp_ntz'1970-01-03 00:00:00', 'a'")
    spec = DesignSpec(("f", "d", "t", "s", OneHot("k"), Term("e", "d * 2"))).with_levels(df)
    assert spec.names == ["f", "d", "t", "s", "k=b", "e"]
    assert summarize(df, spec).L.tolist() == [1, 4, 5, 3.5, 1, 8]


def test_array_column(spark):
    df = spark.createDataFrame([([1.0, 2.0],), ([3.0, 4.0],), ([5.0],), (None,), ([1.0, None],)], "v array<float>")
    m = summarize(df, DesignSpec(ArrayColumn("v", 2)))
    assert m.n == 2 and m.L.tolist() == [4, 6] and m.dropped == 3


def test_weighted_and_exact(spark, points):
    w = points.withColumn("w", F.col("g") + 1.0)
    spec = DesignSpec(("a", "b"), "y", weight="w")
    local = w.toPandas()
    z, k = np.column_stack([np.ones(len(local)), local[["a", "b", "y"]]]), local["w"].to_numpy()
    for strategy in ("native", "arrow"):
        assert np.allclose(summarize(w, spec, strategy).full(), (z * k[:, None]).T @ z)
    ints = spark.range(1000).select(F.col("id"), (F.col("id") * 7).alias("j"))
    exact = summarize(ints, DesignSpec(("id", "j")), exact=True)
    assert exact.full()[1, 2] == 7 * sum(i * i for i in range(1000))
    with pytest.raises(PrecisionError):
        exact_long(ints, ["id"], 20)


def test_grouped_and_rollup(points):
    for strategy in ("native", "arrow"):
        groups = {r.g: moments_of(r, SPEC) for r in summarize_by(points, SPEC, ["g"], strategy).collect()}
        for g, m in groups.items():
            z = z_of(points.where(f"g = {g}"))
            assert np.allclose(m.full(), z.T @ z)
    assert {r.g: np.allclose(r.packed, pack(groups[r.g].full())) for r in summarize_by_grouped_map(points, SPEC, ["g"]).collect()} == {0: True, 1: True, 2: True}
    by = summarize_by(points, SPEC, ["g"])
    rolled = rollup(by, ["g"], 5)
    assert rolled.where("g is null and a = 0 and b = 0").first().v == 400
    assert to_long(by, ["g"], 5).count() == 45


def test_layouts(points):
    v = to_vertical(points, SPEC, ["id"])
    assert v.count() == 2000
    assert from_vertical(v, 5).count() == pivot_vertical(v, 5).count() == to_packed(points, SPEC).count() == 400


def test_progressive_and_sample(points):
    steps = list(summarize_progressive(points, SPEC, [0.2, 0.6, 1.0], "id"))
    assert steps[0].n < steps[1].n < steps[2].n == 400
    assert np.allclose(steps[2].full(), summarize(points, SPEC).full())
    m, errors = summarize_sample(points, SPEC, 0.5, 1, scale_up=True)
    assert len(errors) == 4 and 200 < m.n < 600


def test_save_load(spark, points, tmp_path):
    from onepass.sources.tables import load_partitions, save_partition

    m = summarize(points, SPEC, shift="pilot")
    m.save(spark, str(tmp_path / "m"))
    assert np.allclose(Moments.load(spark, str(tmp_path / "m")).full(), m.full())
    for day in ("2024-01-01", "2024-01-02", "2024-01-02"):
        save_partition(spark, m, str(tmp_path / "s"), day)
    assert load_partitions(spark, str(tmp_path / "s")).n == 800
    assert load_partitions(spark, str(tmp_path / "s"), first="2024-01-02").n == 400
    back = Moments.from_long(m.to_long(spark), m.names, m.y)
    assert np.allclose(back.full(), m.full())


def test_packing_and_choice():
    a = np.arange(9.0).reshape(3, 3)
    a = a + a.T
    assert np.array_equal(unpack(pack(a), 3), a) and entries(100) == 102 * 103 // 2
    assert choose(DesignSpec(("a", "b"))).strategy == "native"
    assert choose(DesignSpec(tuple(f"c{i}" for i in range(50)))).strategy == "arrow"
    wide = DesignSpec(ArrayColumn("v", 20_000))
    assert choose(wide).strategy == "tiled"


def test_too_wide(spark):
    with pytest.raises(TooWide):
        summarize(spark.createDataFrame([([0.0],)], "v array<double>"), DesignSpec(ArrayColumn("v", 20_000)), "arrow")


def test_rows_left_out_are_counted_by_every_strategy(spark):
    df = spark.createDataFrame([(1.0, 2.0), (None, 1.0), (3.0, float("nan")), (4.0, float("inf")), (5.0, 6.0)], "a double, b double").repartition(3)
    for strategy in ("native", "arrow", "tree", "sparse", "tiled", "auto"):
        m = summarize(df, DesignSpec(("a", "b")), strategy)
        assert (m.n, m.dropped) == (2, 3), strategy
        assert np.allclose(m.full(), [[2, 6, 8], [6, 26, 32], [8, 32, 40]])
    m = summarize(df, DesignSpec(("a", "b")), shift="pilot")
    assert (m.n, m.dropped) == (2, 3) and np.allclose(m.full()[1:, 1:], [[26, 32], [32, 40]])


@pytest.mark.parametrize("strategy", ["native", "arrow"])
def test_missing_policies_of_groups(spark, strategy):
    from onepass.operators.grouped import moments_of, summarize_by, summarize_by_grouped_map

    df = spark.createDataFrame([("k", 2.0), ("k", None), ("k", 10.0), ("l", float("nan"))], "g string, a double")
    mean = DesignSpec("a", missing="mean")
    whole = summarize(df, mean)
    got = {r.g: moments_of(r, mean) for r in summarize_by(df, mean, ["g"], strategy).collect()}
    assert got["k"].full()[0, 1] == 18.0 and np.allclose((got["k"] + got["l"]).full(), whole.full())
    assert {r.g: list(r.packed) for r in summarize_by_grouped_map(df, mean, ["g"]).collect()} == {g: m.mat[np.triu_indices(2)].tolist() for g, m in got.items()}
    assert [r.g for r in summarize_by(df, DesignSpec("a"), ["g"], strategy).collect()] == ["k"]
    with pytest.raises(Exception, match="missing"):
        summarize_by(df, DesignSpec("a", missing="error"), ["g"], strategy).collect()


def test_tiles_equal_one_product(spark):
    rng = np.random.default_rng(3)
    x = rng.standard_normal((300, 70))
    df = spark.createDataFrame([(r.tolist(),) for r in x], "x array<double>").repartition(4)
    s = DesignSpec(ArrayColumn("x", 70))
    z = np.column_stack([np.ones(300), x])
    for tile, room in ((16, 1), (32, 20_000), (100, 1 << 30)):
        got = np.zeros((71, 71))
        for r in tiled_long(df, s, tile=tile, task_bytes=room).collect():
            got[r.a, r.b] = got[r.b, r.a] = r.v
        assert np.allclose(got, z.T @ z)


def test_sparse_rows_in_pieces(spark, monkeypatch):
    from onepass.operators import folds
    from onepass.operators.summarize import sparse_long

    rng = np.random.default_rng(4)
    rows, want = [], {}
    for _ in range(200):
        at = rng.permutation(50)[: rng.integers(0, 6)] + 1
        v = rng.standard_normal(len(at))
        rows.append((at.tolist(), v.tolist()))
        full = {0: 1.0, **dict(zip(at.tolist(), v.tolist()))}
        for a in full:
            for b in full:
                if a <= b:
                    want[a, b] = want.get((a, b), 0.0) + full[a] * full[b]
    monkeypatch.setattr(folds, "SPARSE_PAIRS", 64)
    got = {(r.a, r.b): r.v for r in sparse_long(spark.createDataFrame(rows, "i array<int>, v array<double>"), "i", "v").collect()}
    assert got.keys() == want.keys() and all(abs(got[k] - want[k]) < 1e-9 for k in want)


def test_two_levels_of_parts(spark, monkeypatch):
    from onepass.operators import summarize as module

    monkeypatch.setattr(module, "COLLECT_PARTS", 4)
    df = spark.range(1000).selectExpr("id + 1e6 as a", "id % 7 as b").repartition(9)
    for shift in ("none", "pilot"):
        m = summarize(df, DesignSpec(("a", "b")), "arrow", shift=shift)
        assert m.n == 1000 and np.allclose(m.central(), 999 * np.cov(np.array([[i + 1e6, i % 7] for i in range(1000)]).T), rtol=1e-6)


@pytest.mark.parametrize("block", [4, 5, 1024])
def test_block_crossprod_packs_points_where_they_lie(points, monkeypatch, block):
    """No point is turned into an object of its own, and blocks may be part full or cut the columns, too."""
    from pyspark.mllib.linalg import distributed

    monkeypatch.setattr(distributed, "IndexedRow", lambda *a: pytest.fail("one object a point"))
    for parts in (1, 3):
        assert np.allclose(B.block_crossprod(points.repartition(parts), SPEC, block).full(), summarize(points, SPEC).full(), rtol=1e-10)
    assert not B.block_crossprod(points.where("id < 0"), SPEC, block).full().any()
