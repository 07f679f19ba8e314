"""Small linear models on sparse binary features, fitted in one task on a bounded sample; scoring runs wherever the rows are."""

from __future__ import annotations

import numpy as np


def sigmoid(x):
    return 0.5 * (1 + np.tanh(0.5 * np.asarray(x, np.float64)))


def fit_logistic(flat: np.ndarray, starts: np.ndarray, y: np.ndarray, scale: np.ndarray, weight: np.ndarray | None = None, ridge: float = 1.0, steps: int = 60) -> tuple[np.ndarray, float]:
    """(weights, intercept) of a logistic model by L-BFGS. Row i has the features flat[starts[i]:starts[i+1]], each worth scale[f]."""
    d, n = len(scale), len(y)
    weight = np.ones(n) if weight is None else weight
    sizes = np.diff(starts)
    # Blocks of rows with a bounded number of features, so that nothing but `flat` itself grows with the sample.
    cuts = np.unique(np.append(np.searchsorted(starts, np.arange(0, starts[-1] + 1, 2_000_000)), [0, n]))

    def both(theta):
        w, b = theta[:-1] * scale, theta[-1]
        margin, total, grad = np.full(n, b), 0.5 * ridge * theta[:-1] @ theta[:-1], np.zeros(d)
        slope = np.empty(n)
        for lo, hi in zip(cuts[:-1], cuts[1:]):
            at, part = starts[lo:hi], flat[starts[lo] : starts[hi]]
            has = np.flatnonzero(sizes[lo:hi])
            if len(has):
                margin[lo + has] += np.add.reduceat(w[part], at[has] - starts[lo])
            m, t = margin[lo:hi], weight[lo:hi]
            slope[lo:hi] = g = t * (sigmoid(m) - y[lo:hi])
            total += np.sum(t * (np.logaddexp(0, m) - y[lo:hi] * m))
            grad += np.bincount(part, np.repeat(g, sizes[lo:hi]), d)
        return total, np.append(grad * scale + ridge * theta[:-1], slope.sum())

    theta = np.zeros(d + 1)
    loss, grad = both(theta)
    pairs: list[tuple[np.ndarray, np.ndarray]] = []
    for _ in range(steps):
        q, alphas = grad.copy(), []
        for s, t in reversed(pairs):
            a = s @ q / (s @ t)
            alphas.append(a)
            q -= a * t
        if pairs:
            s, t = pairs[-1]
            q *= (s @ t) / (t @ t)
        else:
            q /= max(1.0, np.linalg.norm(grad))
        for (s, t), a in zip(pairs, reversed(alphas)):
            q += s * (a - t @ q / (s @ t))
        step, slope = 1.0, -(grad @ q)
        while step > 1e-8:
            new = theta - step * q
            new_loss, new_grad = both(new)
            if new_loss <= loss + 1e-4 * step * slope:
                break
            step *= 0.5
        else:
            break
        s, t = new - theta, new_grad - grad
        if s @ t > 1e-12:
            pairs = [*pairs[-7:], (s, t)]
        theta, stop, loss, grad = new, loss - new_loss < 1e-7 * max(1.0, abs(loss)), new_loss, new_grad
        if stop:
            break
    return theta[:-1] * scale, float(theta[-1])


def fit_line(x: np.ndarray, y: np.ndarray, ridge: float = 1e-2) -> np.ndarray:
    """Logistic fit of y on a few columns by Newton steps: slopes, then intercept."""
    z = np.column_stack([np.clip(x, -30, 30), np.ones(len(x))])
    t = np.zeros(z.shape[1])
    pull = np.append(np.full(x.shape[1], ridge), 1e-6)
    for _ in range(50):
        p = sigmoid(z @ t)
        h = (z * (p * (1 - p))[:, None]).T @ z + np.diag(pull + 1e-9)
        d = np.linalg.solve(h, z.T @ (p - y) + pull * t)
        t = t - np.clip(d, -2, 2)
        if np.abs(d).max() < 1e-9:
            break
    return t
