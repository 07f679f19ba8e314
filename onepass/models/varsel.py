"""Bayesian variable selection from the summary: posterior of subsets under a g-prior, Gibbs sampling, and its rivals."""

from __future__ import annotations

from dataclasses import dataclass

import numpy as np
from pyspark.sql import DataFrame, SparkSession, Window
from pyspark.sql import functions as F

from onepass.errors import SpecError
from onepass.moments import Moments

WORD = 62  # variables in one long; masks of more variables are arrays of longs, the first variables first


def chain_schema(d: int) -> str:
    return f"chain int, iter int, mask {'long' if d <= WORD else 'array<long>'}, k int, log_post double"


def mask_value(mask: int, d: int):
    """A mask as a column holds it."""
    return mask if d <= WORD else [mask >> at & ((1 << WORD) - 1) for at in range(0, d, WORD)]


def mask_number(value) -> int:
    return value if isinstance(value, int) else sum(w << (WORD * i) for i, w in enumerate(value))


def has(chain: DataFrame, j: int):
    """Whether `mask` holds variable j, as 0 or 1."""
    wide = chain.schema["mask"].dataType.typeName() == "array"
    return F.shiftright(F.get("mask", F.lit(j // WORD)) if wide else F.col("mask"), j % WORD if wide else j).bitwiseAND(1)


@dataclass(frozen=True)
class GPrior:
    """c: large values favour few variables; default n. prior_mean: of the coefficients with the intercept first, None
    for zero. mask_prior: 'uniform' or a probability for each variable. form: how a non-zero prior mean enters,
    'exact' (the marginal likelihood) or 'printed' (without its cross term and with the other sign)."""

    c: float | None = None
    prior_mean: tuple | None = None
    mask_prior: str | float = "uniform"
    form: str = "exact"


class Scorer:
    """Log posterior of masks, up to a constant, from the (d+2) x (d+2) numbers alone; remembers what it has seen."""

    def __init__(self, q1: np.ndarray, xy1: np.ndarray, yy: float, n: float, prior: GPrior, cache: bool = True):
        self.d, self.n, self.prior = len(q1) - 1, n, prior
        self.c = float(n if prior.c is None else prior.c)
        s = np.sqrt(np.where(np.diag(q1) > 0, np.diag(q1), 1.0))  # unit diagonal: masks do not depend on units
        self.q, self.b, self.yy, self.s = q1 / np.outer(s, s), xy1 / s, yy, s
        self.mean = None if prior.prior_mean is None else np.asarray(prior.prior_mean, float) * s
        self.seen: dict[int, float] | None = {} if cache else None
        self.evaluations = self.invalid = 0

    @staticmethod
    def of(m: Moments, prior: GPrior, cache: bool = True) -> Scorer:
        # About the mean: with an intercept in every subset this is a change of basis, and it keeps digits.
        if prior.prior_mean is None and prior.form == "exact":
            c, n = m.central(), m.n
            q1 = np.zeros((m.d + 1, m.d + 1))
            q1[0, 0], q1[1:, 1:] = n, c[: m.d, : m.d]
            ybar = m._mean_all()[-1]
            return Scorer(q1, np.append(n * ybar, c[: m.d, -1]), float(c[-1, -1] + n * ybar**2), n, prior, cache)
        f = m.full()
        return Scorer(f[: m.d + 1, : m.d + 1], f[: m.d + 1, -1], float(f[-1, -1]), m.n, prior, cache)

    def log_prior(self, k: int) -> float:
        p = self.prior.mask_prior
        return -self.d * np.log(2.0) if p == "uniform" else k * np.log(p) + (self.d - k) * np.log1p(-p)

    def __call__(self, mask: int) -> float:
        if self.seen is not None and mask in self.seen:
            return self.seen[mask]
        self.evaluations += 1
        on = [0, *(j + 1 for j in range(self.d) if mask >> j & 1)]
        q, b, c = self.q[np.ix_(on, on)], self.b[on], self.c
        try:
            low = np.linalg.cholesky(q)
            if np.diag(low).min() < 1e-7:
                raise np.linalg.LinAlgError
            half = np.linalg.solve(low, b)
            bracket = self.yy - c / (c + 1) * float(half @ half)
            if self.mean is not None:
                t = self.mean[on]
                quad = float(t @ q @ t)
                bracket += (quad - 2 * float(t @ b)) / (c + 1) if self.prior.form == "exact" else -quad / (c + 1)
            if bracket <= 0:
                if self.prior.form == "printed":
                    raise SpecError("the printed form has no posterior here: its bracket is not positive")
                bracket = max(bracket, 1e-12 * self.yy, 1e-300)  # a fit without error, up to rounding
            k = len(on) - 1
            out = -(k + 1) / 2 * np.log(c + 1) - self.n / 2 * np.log(bracket) + self.log_prior(k)
        except np.linalg.LinAlgError:
            self.invalid += 1
            out = -np.inf
        if self.seen is not None:
            self.seen[mask] = out
        return out


def log_posterior(m: Moments, mask: int, prior: GPrior = GPrior()) -> float:
    return Scorer.of(m, prior, cache=False)(mask)


class Swept:
    """The current subset as a swept matrix: turning a variable on or off is one rank-one step of O(d^2)."""

    def __init__(self, scorer: Scorer, mask: int):
        self.scorer, self.mask = scorer, 0
        p = scorer.d + 2
        a = np.zeros((p, p))
        a[:-1, :-1], a[:-1, -1], a[-1, :-1], a[-1, -1] = scorer.q, scorer.b, scorer.b, scorer.yy
        self.a, self.steps = a, 0
        self._sweep(0)
        for j in range(scorer.d):
            if mask >> j & 1:
                self.flip(j)

    def _sweep(self, k: int, back: bool = False) -> None:
        a, sign = self.a, -1.0 if back else 1.0
        pivot = a[k, k]
        row = a[k].copy()
        a -= np.outer(row, row) / pivot
        a[k] = a[:, k] = sign * row / pivot
        a[k, k] = -1.0 / pivot
        self.steps += 1

    def flip(self, j: int) -> None:
        on = self.mask >> j & 1
        self._sweep(j + 1, bool(on))
        self.mask ^= 1 << j
        if self.steps % 2000 == 0:  # rounding gathers slowly; start anew now and then
            self.__init__(self.scorer, self.mask)

    def flipped(self, j: int) -> float:
        """Log posterior with variable j the other way, from one column."""
        s, a = self.scorer, self.a
        on, pivot = self.mask >> j & 1, a[j + 1, j + 1]
        k = self.mask.bit_count() + (-1 if on else 1)
        if not on and pivot < 1e-14:
            s.invalid += 1
            return -np.inf
        rss = a[-1, -1] - a[-1, j + 1] ** 2 / pivot
        return self._value(rss, k)

    def value(self) -> float:
        return self._value(self.a[-1, -1], self.mask.bit_count())

    def _value(self, rss: float, k: int) -> float:
        s = self.scorer
        s.evaluations += 1
        c = s.c
        bracket = max((s.yy + c * rss) / (c + 1), 1e-12 * s.yy, 1e-300)
        return -(k + 1) / 2 * np.log(c + 1) - s.n / 2 * np.log(bracket) + s.log_prior(k)


def _chain(scorer: Scorer, iters: int, init: str | int, seed: int, chain: int, scan: str, update: str):
    """(iter, mask, k, log_post) of one chain; one sweep visits every variable."""
    rng = np.random.Generator(np.random.Philox(key=[seed, chain]))
    d = scorer.d
    mask = {"empty": 0, "full": (1 << d) - 1}.get(init, init if isinstance(init, int) else 0)
    if init == "random":
        mask = sum(1 << j for j in range(d) if rng.random() < 0.5)
    state = Swept(scorer, mask) if update == "rank1" else None
    now = state.value() if state else scorer(mask)
    for it in range(iters):
        order = range(d) if scan == "systematic" else rng.integers(0, d, d)
        for j in order:
            j = int(j)
            other = state.flipped(j) if state else scorer(mask ^ (1 << j))
            # Chance of the other value against the present one, in logs.
            if np.isneginf(now) or rng.random() < 1.0 / (1.0 + np.exp(np.clip(now - other, -700, 700))):
                if not np.isneginf(other) or np.isneginf(now):
                    if state:
                        state.flip(j)
                    mask ^= 1 << j
                    now = other
        yield it + 1, mask, mask.bit_count(), float(now)


def sample_masks(spark: SparkSession, m: Moments, prior: GPrior = GPrior(), iters: int = 1000, burn_in: int | None = None, init="empty", seed: int = 0, chains: int = 1, scan: str = "systematic", update: str = "refactor", cache: bool = True) -> DataFrame:
    """(chain, iter, mask, k, log_post) after burn-in (default a tenth). Chains run side by side, one task each; the
    summary travels with the task and no chain ever touches the data. One bit a variable; beyond 62 variables `mask` is
    an array of longs.

    update: 'refactor' factorizes each subset and remembers it; 'rank1' sweeps one variable at a time (zero prior mean).
    """
    import pyarrow as pa

    if update == "rank1" and prior.prior_mean is not None:
        raise SpecError("update='rank1' needs a zero prior mean")
    burn_in = iters // 10 if burn_in is None else burn_in
    base, d = Scorer.of(m, prior, cache), m.d

    def run(batches):
        for batch in batches:
            for chain in batch.column(0).to_pylist():
                rows = [(chain, *r) for r in _chain(base, iters, init, seed, chain, scan, update) if r[0] > burn_in]
                cols = [list(c) for c in zip(*rows)] or [[], [], [], [], []]
                cols[2] = [mask_value(x, d) for x in cols[2]]
                kinds = (pa.int32(), pa.int32(), pa.int64() if d <= WORD else pa.list_(pa.int64()), pa.int32(), pa.float64())
                yield pa.RecordBatch.from_arrays([pa.array(c, t) for c, t in zip(cols, kinds)], ["chain", "iter", "mask", "k", "log_post"])

    return spark.range(0, chains, 1, chains).mapInArrow(run, chain_schema(d))


def inclusion(chain: DataFrame, names) -> DataFrame:
    """(variable, probability): share of the sampled masks that hold each variable."""
    flags = [F.avg(has(chain, j).cast("double")).alias(f"p{j}") for j in range(len(names))]
    stacked = ", ".join(f"'{n}', p{j}" for j, n in enumerate(names))
    return chain.agg(*flags).select(F.expr(f"stack({len(names)}, {stacked}) as (variable, probability)"))


def top_models(chain: DataFrame, names, k: int = 10) -> DataFrame:
    """The masks seen most often: mask, variables, frequency, log_post."""
    each = chain.groupBy("mask").agg(F.count("*").alias("n"), F.max("log_post").alias("log_post"))
    best = each.withColumn("frequency", F.col("n") / F.sum("n").over(Window.partitionBy(F.lit(0)))).orderBy(F.desc("n"), F.desc("log_post"), "mask").limit(k)  # distinct masks: no more than draws
    listed = F.array_compact(F.array(*[F.when(has(chain, j) == 1, F.lit(n)) for j, n in enumerate(names)]))
    return best.select("mask", listed.alias("variables"), "frequency", "log_post")


def size_distribution(chain: DataFrame) -> DataFrame:
    each = chain.groupBy("k").agg(F.count("*").alias("n"))
    return each.select("k", (F.col("n") / F.sum("n").over(Window.partitionBy(F.lit(0)))).alias("frequency"))


def diagnose_chain(chain: DataFrame) -> DataFrame:
    """(r_hat, ess) of the log posterior: split chains' potential scale reduction, and draws over autocorrelation time
    (lag-one approximation). Chains that stay where they are: r_hat is 1 if all are at the same value, else infinite."""
    half = F.col("chain") * 2 + F.ntile(2).over(Window.partitionBy("chain").orderBy("iter")) - 1
    parts = chain.withColumn("part", half)
    lagged = parts.withColumn("before", F.lag("log_post").over(Window.partitionBy("part").orderBy("iter")))
    # A chain that stays on one subset has no deviation, and no correlation: null, where the built-in one divides by zero.
    later = F.when(F.col("before").isNotNull(), F.col("log_post"))
    rho = F.try_divide(F.covar_pop("log_post", "before"), F.stddev_pop(later) * F.stddev_pop("before"))
    each = lagged.groupBy("part").agg(F.count("*").alias("n"), F.avg("log_post").alias("mean"), F.var_samp("log_post").alias("var"), rho.alias("rho"))
    over = each.agg(F.avg("n").alias("n"), F.sum("n").alias("all"), F.var_samp("mean").alias("b"), F.avg("var").alias("w"), F.avg("rho").alias("rho"))
    b, w, infinite = F.coalesce("b", F.lit(0.0)), F.col("w"), F.lit(float("inf"))
    r_hat = F.when(w > 0, F.sqrt((F.col("n") - 1) / F.col("n") + b / w)).when(b > 0, infinite).otherwise(1.0)
    rho = F.coalesce("rho", F.lit(0.0))
    return over.select(r_hat.alias("r_hat"), F.coalesce(F.try_divide(F.col("all") * (1 - rho), 1 + rho), infinite).alias("ess"))


def enumerate_masks(spark: SparkSession, m: Moments, prior: GPrior = GPrior(), slices: int | None = None) -> DataFrame:
    """(mask, k, log_post, probability) of every subset, d <= 20; probabilities use the exact normalizer."""
    import pyarrow as pa

    if m.d > 20:
        raise SpecError("2^d subsets: at most 20 variables")
    base = Scorer.of(m, prior, cache=False)

    def run(batches):
        for batch in batches:
            masks = batch.column(0).to_pylist()
            yield pa.RecordBatch.from_arrays([batch.column(0), pa.array([x.bit_count() for x in masks], pa.int32()), pa.array([float(base(x)) for x in masks])], ["mask", "k", "log_post"])

    n = 1 << m.d
    each = spark.range(0, n, 1, slices or min(64, max(1, n // 256))).mapInArrow(run, "mask long, k int, log_post double")
    # At most 2^20 rows meet in one task, so each subset is scored once.
    everything = Window.partitionBy(F.lit(0))
    shifted = each.withColumn("e", F.exp(F.col("log_post") - F.max("log_post").over(everything)))
    return shifted.select("mask", "k", "log_post", (F.col("e") / F.sum("e").over(everything)).alias("probability"))


def stepwise(m: Moments, direction: str = "both", criterion: str = "bic", prior: GPrior = GPrior(), f_enter: float = 4.0) -> dict:
    """Greedy search: adds and removes the variable that helps most until none does. criterion: aic, bic, f, posterior."""
    c = m.central()
    n, syy = m.n, float(c[-1, -1])
    post = Scorer.of(m, prior)

    def sse(mask: int) -> float:
        on = [j for j in range(m.d) if mask >> j & 1]
        if not on:
            return syy
        try:
            g = np.linalg.solve(c[np.ix_(on, on)], c[on, -1])
        except np.linalg.LinAlgError:
            return np.inf
        return max(float(syy - g @ c[on, -1]), 1e-300)

    def score(mask: int) -> float:  # smaller is better
        k, e = mask.bit_count(), None
        if criterion == "posterior":
            return -post(mask)
        e = sse(mask)
        return n * np.log(e / n) + (2 if criterion == "aic" else np.log(n)) * (k + 1)

    mask = (1 << m.d) - 1 if direction == "backward" else 0
    path, seen = [], {mask}
    while True:
        moves = [mask ^ (1 << j) for j in range(m.d) if direction == "both" or bool(mask >> j & 1) == (direction == "backward")]
        best = None
        for new in moves:
            if criterion == "f":
                big, small = max(mask, new, key=lambda x: x.bit_count()), min(mask, new, key=lambda x: x.bit_count())
                free = n - big.bit_count() - 1
                f = (sse(small) - sse(big)) / (sse(big) / free)
                gain = f - f_enter if new == big else f_enter - f
            else:
                gain = score(mask) - score(new)
            if gain > 1e-12 and (best is None or gain > best[0]) and new not in seen:
                best = (gain, new)
        if best is None:
            return {"mask": mask, "variables": [v for j, v in enumerate(m.names) if mask >> j & 1], "path": path, "score": score(mask) if criterion != "f" else sse(mask)}
        mask = best[1]
        seen.add(mask)
        path.append(mask)


def posterior_beta(m: Moments, mask: int, prior: GPrior = GPrior()) -> np.ndarray:
    """Posterior mean of the coefficients (intercept first) given a subset; zero for variables outside it."""
    from onepass.models.linreg import fit_linear

    c = float(m.n if prior.c is None else prior.c)
    out = np.zeros(m.d + 1)
    on = [j for j in range(m.d) if mask >> j & 1]
    fit = fit_linear(m.select([m.names[j] for j in on]), on_singular="pinv")
    rows = [0, *(j + 1 for j in on)]
    out[rows] = c / (c + 1) * fit.beta
    if prior.prior_mean is not None:
        out[rows] += np.asarray(prior.prior_mean)[rows] / (c + 1)
    return out


def average_beta(m: Moments, chain: DataFrame, prior: GPrior = GPrior(), top: int = 50) -> np.ndarray:
    """Coefficients averaged over the `top` most frequent masks by their frequency."""
    rows = chain.groupBy("mask").count().orderBy(F.desc("count"), "mask").limit(top).collect()
    total = sum(r["count"] for r in rows)
    return sum((r["count"] / total * posterior_beta(m, mask_number(r.mask), prior) for r in rows), np.zeros(m.d + 1))


def sweep_c(spark: SparkSession, m: Moments, cs) -> DataFrame:
    """(c, expected_k): expected model size over all subsets for each c. Larger c, fewer variables."""
    out = None
    for c in cs:
        one = enumerate_masks(spark, m, GPrior(float(c))).agg(F.sum(F.col("k") * F.col("probability")).alias("expected_k")).select(F.lit(float(c)).alias("c"), "expected_k")
        out = one if out is None else out.union(one)
    return out
