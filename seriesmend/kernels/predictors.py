"""Predictors of a row from the row before, fitted on a bounded training slice (driver side).

Every predictor has `forecast(before)`: a matrix of rows in, a matrix of forecasts out; columns
without a model are NaN and do not count in the causal score."""

from __future__ import annotations

import numpy as np


class Linear:
    """theta x + bias."""

    def __init__(self, theta: np.ndarray, bias: np.ndarray):
        self.theta, self.bias = theta, bias

    def forecast(self, before: np.ndarray) -> np.ndarray:
        return np.nan_to_num(before) @ self.theta.T + self.bias


class PerTarget:
    """A model of its own for every target, on the target's parents."""

    def __init__(self, models: list):
        self.models = models  # (parents, function of a matrix) or None

    def forecast(self, before: np.ndarray) -> np.ndarray:
        before, out = np.nan_to_num(before), np.full((len(before), len(self.models)), np.nan)
        for k, m in enumerate(self.models):
            if m is not None:
                out[:, k] = m[1](before[:, m[0]])
        return out


def _scaled(f):
    mu, sd = f.mean(axis=0), np.maximum(f.std(axis=0), 1e-12)
    return mu, sd, (f - mu) / sd


def _grow(f, y, depth, rng, least=4):
    """A regression tree on random thresholds: ('leaf', value) or (column, cut, left, right)."""
    if depth == 0 or len(y) < 2 * least or np.ptp(y) == 0:
        return float(y.mean())
    best = None
    for _ in range(4 * f.shape[1]):
        c = int(rng.integers(f.shape[1]))
        cut = f[int(rng.integers(len(f))), c]
        left = f[:, c] <= cut
        n = left.sum()
        if least <= n <= len(y) - least:
            loss = y[left].var() * n + y[~left].var() * (len(y) - n)
            if best is None or loss < best[0]:
                best = (loss, c, cut, left)
    if best is None:
        return float(y.mean())
    _, c, cut, left = best
    return c, float(cut), _grow(f[left], y[left], depth - 1, rng, least), _grow(f[~left], y[~left], depth - 1, rng, least)


def _walk(tree, f):
    if not isinstance(tree, tuple):
        return np.full(len(f), tree)
    c, cut, low, high = tree
    left, out = f[:, c] <= cut, np.empty(len(f))
    out[left], out[~left] = _walk(low, f[left]), _walk(high, f[~left])
    return out


def forest(f, y, trees: int = 20, depth: int = 5, seed: int = 0):
    """Random forest: bootstrap rows, random cuts."""
    rng, grown = np.random.default_rng(seed), []
    for _ in range(trees):
        rows = rng.integers(0, len(f), len(f))
        grown.append(_grow(f[rows], y[rows], depth, rng))
    return lambda g: np.mean([_walk(t, g) for t in grown], axis=0)


def rbf(f, y, features: int = 64, ridge: float = 1e-3, seed: int = 0):
    """Radial basis kernel by random Fourier features and ridge regression."""
    mu, sd, z = _scaled(f)
    rng = np.random.default_rng(seed)
    w, b = rng.normal(size=(f.shape[1], features)) * 0.5, rng.uniform(0, 2 * np.pi, features)
    lift = lambda u: np.column_stack([np.cos(u @ w + b) * np.sqrt(2 / features), u, np.ones(len(u))])
    a = lift(z)
    coef = np.linalg.solve(a.T @ a + ridge * len(a) * np.eye(a.shape[1]), a.T @ y)
    return lambda g: lift((g - mu) / sd) @ coef


def mlp(f, y, hidden: int = 16, steps: int = 400, seed: int = 0):
    """One hidden layer of tanh units, full-batch Adam."""
    mu, sd, z = _scaled(f)
    my, sy = y.mean(), max(y.std(), 1e-12)
    rng, goal = np.random.default_rng(seed), (y - my) / sy
    par = [rng.normal(size=(f.shape[1], hidden)) / np.sqrt(f.shape[1]), np.zeros(hidden), rng.normal(size=hidden) / np.sqrt(hidden), np.zeros(1)]
    m, v = [np.zeros_like(q) for q in par], [np.zeros_like(q) for q in par]
    for step in range(1, steps + 1):
        h = np.tanh(z @ par[0] + par[1])
        e = (h @ par[2] + par[3] - goal) / len(z)
        dh = np.outer(e, par[2]) * (1 - h**2)
        for i, g in enumerate((z.T @ dh, dh.sum(axis=0), h.T @ e, np.array([e.sum()]))):
            m[i], v[i] = 0.9 * m[i] + 0.1 * g, 0.999 * v[i] + 0.001 * g * g
            par[i] = par[i] - 0.02 * (m[i] / (1 - 0.9**step)) / (np.sqrt(v[i] / (1 - 0.999**step)) + 1e-9)
    return lambda g: (np.tanh((g - mu) / sd @ par[0] + par[1]) @ par[2] + par[3]) * sy + my


KINDS = {"forest": forest, "rbf": rbf, "mlp": mlp}


def fit(kind: str, f: np.ndarray, y: np.ndarray, parents: list[list[int]]) -> PerTarget:
    """f: rows, y: the rows after them; one model for every target with parents."""
    return PerTarget([(src, KINDS[kind](f[:, src], y[:, k])) if src else None for k, src in enumerate(parents)])
