"""Models against brute force on the points."""

import numpy as np
import pytest
from pyspark.sql import functions as F

from onepass.design import DesignSpec
from onepass.errors import SingularMoments, SpecError
from onepass.models.classify import classify, fit_classifier
from onepass.models.linreg import cross_validate, diagnose, evaluate, fit_linear, predict, residuals
from onepass.models.pca import fit_pca, fit_pcr, pca_inverse, pca_residual, pca_transform
from onepass.models.varsel import GPrior, Scorer, Swept, average_beta, diagnose_chain, enumerate_masks, inclusion, log_posterior, sample_masks, size_distribution, stepwise, sweep_c, top_models
from onepass.moments import Moments
from onepass.operators import baselines as B
from onepass.operators.summarize import summarize


def moments(x, y=None):
    z = np.column_stack([np.ones(len(x)), x, *([y] if y is not None else [])])
    return Moments([f"x{i}" for i in range(x.shape[1])], z.T @ z, None if y is None else "y")


@pytest.fixture(scope="module")
def data():
    rng = np.random.default_rng(3)
    x = rng.standard_normal((60, 4)) @ rng.standard_normal((4, 4)) + [1, -2, 3, 10]
    return x, x @ [1.5, 0, -2, 0] + 4 + rng.standard_normal(60)


@pytest.fixture(scope="module")
def frame(spark, data):
    x, y = data
    return spark.createDataFrame([(i, *map(float, r), float(v)) for i, (r, v) in enumerate(zip(x, y))], "id long, x0 double, x1 double, x2 double, x3 double, y double")


SPEC = DesignSpec(("x0", "x1", "x2", "x3"), "y")


def test_pca(data, frame):
    x, _ = data
    m = moments(x)
    s = (x - x.mean(axis=0)) / x.std(axis=0)
    _, sv, vt = np.linalg.svd(s, full_matrices=False)
    for solver in ("eigh", "svd", "power", "subspace"):
        p = fit_pca(m, solver=solver)
        assert np.allclose(p.eigenvalues, sv**2 / len(x), atol=1e-6)
        assert np.allclose(np.abs((p.loadings * vt.T).sum(axis=0)), 1, atol=1e-4)
    assert p.eigenvalues.sum() == pytest.approx(4)
    assert np.allclose(fit_pca(m, "covariance", ddof=1).eigenvalues, np.sort(np.linalg.eigvalsh(np.cov(x.T)))[::-1])
    assert fit_pca(m, min_share=0.5).k < 4
    p = fit_pca(m)
    for mechanism in ("native", "arrow"):
        scores = pca_transform(frame, SPEC, p, 4, ["id"], mechanism).orderBy("id").toPandas().to_numpy()[:, 1:]
        assert np.allclose(scores, s @ p.loadings)
    rebuilt = pca_inverse(pca_transform(frame, SPEC, p, 4), p).orderBy("id").select("x2", "x2_rebuilt").toPandas()
    assert np.allclose(rebuilt.x2, rebuilt.x2_rebuilt)
    assert pca_residual(p, 2) == pytest.approx(p.eigenvalues[2:].sum())
    values, _ = B.pca_in_memory(frame, SPEC)
    assert np.allclose(values, p.eigenvalues)


def test_pca_constant(data):
    x = np.column_stack([data[0], np.full(60, 7.0)])
    with pytest.raises(SingularMoments):
        fit_pca(moments(x))
    assert fit_pca(moments(x), constant="drop").k == 4
    assert fit_pca(moments(x), constant="zero").eigenvalues[-1] == 0


def test_regression(data, frame):
    x, y = data
    z = np.column_stack([np.ones(60), x])
    want = np.linalg.lstsq(z, y, rcond=None)[0]
    m = summarize(frame, SPEC, shift="pilot")
    for solver in ("cholesky", "lu", "inverse", "eig"):
        f = fit_linear(m, solver=solver)
        assert np.allclose(f.beta, want)
    r = y - z @ want
    s = f.summary()
    assert s["sse"] == pytest.approx(r @ r) and s["r2"] == pytest.approx(1 - r @ r / ((y - y.mean()) ** 2).sum())
    cov = np.linalg.inv(z.T @ z) * (r @ r) / 55
    assert np.allclose(f.std_err, np.sqrt(np.diag(cov)))
    assert np.allclose(fit_linear(m, intercept=False).beta, np.linalg.lstsq(x, y, rcond=None)[0])
    assert np.allclose(B.lm_in_memory(frame, SPEC), want)
    got = residuals(predict(frame, SPEC, f), SPEC, f).orderBy("id").toPandas()
    assert np.allclose(got.prediction, z @ want) and np.allclose(got.residual, r)
    assert evaluate(f, m)["sse"] == pytest.approx(r @ r)
    assert fit_linear(m, "x0").target == "x0"
    assert np.linalg.norm(fit_linear(m, ridge=1e3).beta[1:]) < np.linalg.norm(want[1:])


def test_hand_regression():
    f = fit_linear(moments(np.array([[1.0], [2], [3]]), np.array([2.0, 4, 7])))
    assert f.beta == pytest.approx([-2 / 3, 5 / 2]) and f.sse == pytest.approx(1 / 6)


def test_singular(data):
    x, y = data
    both = moments(np.column_stack([x, x[:, 1], x[:, 0] + x[:, 2]]), y)
    with pytest.raises(SingularMoments) as e:
        fit_linear(both)
    assert e.value.aliased == ["x4", "x5"]
    f = fit_linear(both, on_singular="pivot")
    assert np.isnan(f.beta[5:]).all() and np.allclose(f.beta[:5], fit_linear(moments(x, y)).beta)
    assert fit_linear(both, on_singular="pinv").sse == pytest.approx(f.sse)
    assert diagnose(moments(x, y))["condition"] > 1


def test_cross_validation(frame):
    got = cross_validate(frame, SPEC, 3, F.col("id"))
    assert sum(r["n"] for r in got) == 60 and all(r["mse"] > 0 for r in got)
    fold = frame.withColumn("f", F.pmod(F.xxhash64("id"), F.lit(3)))
    k = got[0]["fold"]
    train, test = fold.where(f"f <> {k}"), fold.where(f"f = {k}")
    assert got[0]["mse"] == pytest.approx(evaluate(fit_linear(summarize(train, SPEC)), summarize(test, SPEC))["mse"])


def test_pcr(data):
    x, y = data
    _, full = fit_pcr(moments(x, y), 4)
    assert full.sse == pytest.approx(fit_linear(moments(x, y)).sse)


def marginal(x, y, mask, c, mean):
    """Log density of y, sigma^2 integrated under 1/sigma^2, coefficients under the g-prior: directly from the points."""
    on = [0, *(j + 1 for j in range(x.shape[1]) if mask >> j & 1)]
    z = np.column_stack([np.ones(len(x)), x])[:, on]
    cov = np.eye(len(y)) + c * z @ np.linalg.inv(z.T @ z) @ z.T
    r = y - z @ np.asarray(mean)[on]
    return -0.5 * np.linalg.slogdet(cov)[1] - len(y) / 2 * np.log(r @ np.linalg.solve(cov, r))


@pytest.mark.parametrize("mean", [None, (1.0, 0.5, -1.0, 2.0, 0.0)])
def test_posterior_is_the_marginal_likelihood(data, mean):
    x, y = data
    m, c = moments(x, y), 25.0
    prior = GPrior(c, mean)
    got = np.array([log_posterior(m, k, prior) for k in range(16)])
    want = np.array([marginal(x, y, k, c, mean or np.zeros(5)) for k in range(16)])
    assert np.allclose(got - got[0], want - want[0], atol=1e-7)


def test_printed_form_differs_with_a_prior_mean(data):
    m = moments(*data)
    a, b = (log_posterior(m, 5, GPrior(25.0, (0.1, 0.05, -0.1, 0.02, 0.0), form=f)) for f in ("exact", "printed"))
    assert abs(a - b) > 1e-3
    with pytest.raises(SpecError):
        log_posterior(m, 5, GPrior(25.0, (10.0, 5.0, -10.0, 20.0, 0.0), form="printed"))
    assert log_posterior(m, 5, GPrior(25.0)) == pytest.approx(log_posterior(m, 5, GPrior(25.0, form="printed")))


def test_rank_one_equals_refactoring(data):
    scorer = Scorer.of(moments(*data), GPrior(25.0), cache=False)
    state = Swept(scorer, 0)
    for j in (0, 2, 3, 0, 1, 2):
        assert state.flipped(j) == pytest.approx(scorer(state.mask ^ (1 << j)))
        state.flip(j)
        assert state.value() == pytest.approx(scorer(state.mask))


def test_masks_do_not_depend_on_units(data):
    x, y = data
    a, b = (np.array([log_posterior(moments(x * s, y), k) for k in range(16)]) for s in (1.0, np.array([1e-6, 1, 1e9, 5])))
    assert np.allclose(a - a[0], b - b[0], atol=1e-5)


def test_sampler_follows_the_posterior(spark, data):
    m = moments(*data)
    exact = {r.mask: r.probability for r in enumerate_masks(spark, m).collect()}
    assert sum(exact.values()) == pytest.approx(1)
    for more in ({}, {"update": "rank1"}, {"scan": "random", "init": "full"}):
        chain = sample_masks(spark, m, iters=3000, seed=2, chains=2, **more).cache()
        freq = {r.mask: r["count"] / chain.count() for r in chain.groupBy("mask").count().collect()}
        assert sum(abs(exact[k] - freq.get(k, 0)) for k in exact) / 2 < 0.05
        assert top_models(chain, m.names, 1).first().mask == max(exact, key=exact.get)
    assert diagnose_chain(chain).first().r_hat < 1.05
    p = {r.variable: r.probability for r in inclusion(chain, m.names).collect()}
    assert p["x0"] > 0.9 and p["x2"] > 0.9
    assert sum(r.frequency for r in size_distribution(chain).collect()) == pytest.approx(1)
    assert len(average_beta(m, chain)) == 5
    again = sample_masks(spark, m, iters=50, seed=9).collect()
    assert again == sample_masks(spark, m, iters=50, seed=9, cache=False).collect()


def test_larger_c_prefers_fewer(spark, data):
    k = [r.expected_k for r in sweep_c(spark, moments(*data), [10, 100, 1000]).orderBy("c").collect()]
    assert k[0] > k[1] > k[2]


def test_stepwise(data):
    m = moments(*data)
    for direction in ("forward", "backward", "both"):
        assert {"x0", "x2"} <= set(stepwise(m, direction, "bic")["variables"])
    assert stepwise(m, "forward", "f")["variables"]


def test_rescanning_sampler(frame):
    assert len(B.gibbs_rescan(frame.limit(40), DesignSpec(("x0", "x1"), "y"), 1)) == 1


def test_singular_masks_are_left_alone(data):
    x, y = data
    m = moments(np.column_stack([x[:, 0], x[:, 0]]), y)
    assert log_posterior(m, 3) == -np.inf


def test_classifier(spark):
    rng = np.random.default_rng(0)
    rows = [(int(k), *map(float, rng.standard_normal(2) + 4 * k)) for k in (0, 1) for _ in range(50)]
    df = spark.createDataFrame(rows, "k long, a double, b double")
    for kind in ("naive", "shared", "full"):
        out = classify(df, DesignSpec(("a", "b")), fit_classifier(df, DesignSpec(("a", "b")), "k", kind))
        assert out.where("k = predicted").count() > 95


def test_convergence_of_chains_that_stand_still(spark):
    """A large n leaves one subset: the log posterior has no deviation then, which no division by zero may stop."""
    def diagnosed(values):
        rows = [(c, i, float(v)) for c, at in enumerate(values) for i, v in enumerate(at)]
        return tuple(diagnose_chain(spark.createDataFrame(rows, "chain int, iter int, log_post double")).first())

    assert diagnosed([[5] * 20, [5] * 20]) == (1.0, 40.0)
    assert diagnosed([[5] * 20, [6] * 20]) == (np.inf, 40.0)
    assert diagnosed([[5, 6] * 10])[1] > 1e6
    mixed = np.random.default_rng(1).standard_normal(20)
    r_hat, ess = diagnosed([[5] * 20, list(mixed)])
    halves = [mixed[:10], mixed[10:]]
    rho = np.mean([np.corrcoef(h[1:], h[:-1])[0, 1] for h in halves])
    b, w = np.var([5, 5, *(h.mean() for h in halves)], ddof=1), np.mean([0, 0, *(h.var(ddof=1) for h in halves)])
    assert r_hat == pytest.approx(np.sqrt(0.9 + b / w)) and ess == pytest.approx(40 * (1 - rho) / (1 + rho))


@pytest.fixture
def small_batches(spark, monkeypatch):
    """Batches of seven points, and no way for all points to the driver."""
    from pyspark.sql.classic.dataframe import DataFrame

    monkeypatch.setattr(DataFrame, "toPandas", lambda self: pytest.fail("all points went to the driver"))
    size = spark.conf.get("spark.sql.execution.arrow.maxRecordsPerBatch")
    spark.conf.set("spark.sql.execution.arrow.maxRecordsPerBatch", "7")
    yield
    spark.conf.set("spark.sql.execution.arrow.maxRecordsPerBatch", size)


def test_regression_in_one_process_by_blocks(data, frame, small_batches):
    x, y = data
    want = np.linalg.lstsq(np.column_stack([np.ones(60), x]), y, rcond=None)[0]
    assert np.allclose(B.lm_in_memory(frame, SPEC), want)


def test_pca_in_one_process_by_blocks(data, frame, small_batches):
    x = data[0][:, :3]
    far = frame.withColumn("x1", F.col("x1") + 1e6).withColumn("x4", F.lit(7.0))
    values, loadings = B.pca_in_memory(far, DesignSpec(("x0", "x1", "x2", "x4")))
    s = (x - x.mean(axis=0)) / x.std(axis=0)
    assert np.allclose(values, np.append(np.linalg.svd(s)[1] ** 2 / 60, 0), atol=1e-7)
    assert np.allclose((s @ loadings[:3, :3]).var(axis=0), values[:3], atol=1e-7)


def test_product_in_one_process_by_blocks(frame, small_batches):
    assert np.allclose(B.in_memory_product(frame, SPEC).full(), summarize(frame, SPEC).full())
