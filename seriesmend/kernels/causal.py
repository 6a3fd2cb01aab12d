"""Lagged-causal tests and fits from second moments only (driver-side small algebra)."""

from __future__ import annotations

from math import exp, lgamma, log, sqrt

import numpy as np


def incomplete_beta(a: float, b: float, x: float) -> float:
    """Regularised incomplete beta function by its continued fraction."""
    if x <= 0 or x >= 1:
        return 0.0 if x <= 0 else 1.0
    if x > (a + 1) / (a + b + 2):
        return 1 - incomplete_beta(b, a, 1 - x)
    front = exp(lgamma(a + b) - lgamma(a) - lgamma(b) + a * log(x) + b * log(1 - x)) / a
    tiny, f, c, d = 1e-300, 1.0, 1.0, 0.0
    for i in range(500):
        m = i // 2
        if i == 0:
            num = 1.0
        elif i % 2 == 0:
            num = m * (b - m) * x / ((a + 2 * m - 1) * (a + 2 * m))
        else:
            num = -(a + m) * (a + b + m) * x / ((a + 2 * m) * (a + 2 * m + 1))
        d = 1 / max(abs(1 + num * d), tiny) * (1 if 1 + num * d >= 0 else -1)
        c = 1 + num / (c if abs(c) > tiny else tiny)
        f *= c * d
        if abs(1 - c * d) < 1e-15:
            break
    return front * (f - 1)


def p_value(rho: float, dof: float) -> float:
    """Two-sided p-value of a (partial) correlation under independence."""
    if dof <= 0:
        return 1.0
    r2 = min(rho * rho, 1 - 1e-15)
    t2 = r2 * dof / (1 - r2)
    return incomplete_beta(dof / 2, 0.5, dof / (dof + t2))


def partial_correlation(cov: np.ndarray, i: int, j: int, given: list[int]) -> float:
    """Correlation of i and j after regression on `given`, from the covariance matrix."""
    idx = [i, j, *given]
    sub = cov[np.ix_(idx, idx)]
    scale = np.sqrt(np.maximum(np.diag(sub), 1e-300))
    sub = sub / np.outer(scale, scale)
    inv = np.linalg.pinv(sub + 1e-9 * np.eye(len(idx)))
    return float(-inv[0, 1] / sqrt(max(inv[0, 0] * inv[1, 1], 1e-300)))


def select_parents(cov: np.ndarray, n: int, d: int, lags: int, level: float = 0.2, max_cond: int = 3) -> list[list[tuple[int, int]]]:
    """Phase one: lagged candidates (source, lag >= 1) of every target that stay dependent
    given their strongest rivals, with growing condition sets.

    Column of variable v at lag k is k * d + v."""
    out = []
    for target in range(d):
        live = [(v, k) for k in range(1, lags + 1) for v in range(d)]
        strength = dict.fromkeys(live, np.inf)
        for size in range(max_cond + 1):
            if len(live) <= size:
                break
            drop = []
            for v, k in live:
                rivals = [q for q in live if q != (v, k)][:size]
                rho = partial_correlation(cov, k * d + v, target, [b * d + a for a, b in rivals])
                strength[(v, k)] = min(strength[(v, k)], abs(rho))
                if p_value(rho, n - 2 - len(rivals)) > level:
                    drop.append((v, k))
            live = sorted((q for q in live if q not in drop), key=lambda q: -strength[q])
        out.append(live)
    return out


def conditional_tests(cov: np.ndarray, n: int, d: int, lags: int, parents: list[list[tuple[int, int]]], max_lag: int) -> list[tuple[int, int, int, float, float]]:
    """Phase two: (source, target, lag, rho, p) for every link, conditioned on the target's
    parents and the source's parents shifted by the lag (as far as lags were recorded)."""
    out = []
    for target in range(d):
        for source in range(d):
            for lag in range(max_lag + 1):
                if source == target and lag == 0:
                    continue
                given = {(v, k) for v, k in parents[target]} | {(v, k + lag) for v, k in parents[source][:3] if k + lag <= lags}
                given -= {(source, lag), (target, 0)}
                rho = partial_correlation(cov, lag * d + source, target, sorted(b * d + a for a, b in given))
                out.append((source, target, lag, rho, p_value(rho, n - 2 - len(given))))
    return out


def bh(p: np.ndarray) -> np.ndarray:
    """Step-up q-values, monotone from the tail, at most 1."""
    m = len(p)
    order = np.argsort(p, kind="stable")
    q = np.minimum.accumulate((p[order] * m / np.arange(1, m + 1))[::-1])[::-1]
    out = np.empty(m)
    out[order] = np.minimum(q, 1)
    return out


def ols(cov: np.ndarray, mean: np.ndarray, d: int, parents: list[list[int]]) -> tuple[np.ndarray, np.ndarray]:
    """Coefficients (target x source) and bias on lag-one parents; rows without parents are NaN."""
    theta, bias = np.zeros((d, d)), np.full(d, np.nan)
    for target, src in enumerate(parents):
        if src:
            idx = [d + v for v in src]
            w = np.linalg.lstsq(cov[np.ix_(idx, idx)] + 1e-9 * np.diag(np.diag(cov)[idx]), cov[idx, target], rcond=None)[0]
            theta[target, src], bias[target] = w, mean[target] - w @ mean[idx]
    return theta, bias
