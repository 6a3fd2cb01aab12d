"""Baseline cleaners.  One-dimensional ones take series with one dimension; wrap them with
`per_dimension` for more.  The two detectors are declared stand-ins (no deep-learning library)."""

from __future__ import annotations

import numpy as np
import pyarrow as pa
from pyspark.sql import DataFrame, Window
from pyspark.sql import functions as F

from ..kernels import paths
from ..model import SpeedBounds
from .batch import arrays, cleaned_table, limited, own_bounds, per_series


def _run(df: DataFrame, b: SpeedBounds, fn) -> DataFrame:
    def clean_one(table: pa.Table) -> pa.Table:
        table, t_us, x = arrays(table)
        bounds = own_bounds(table, b, x.shape[1])
        out = fn(x.copy(), paths.steps(t_us, bounds), bounds)
        return cleaned_table(table, x, out, ((out != x) & ~(np.isnan(out) & np.isnan(x))).any(axis=1))

    return per_series(df, clean_one)


FREE = SpeedBounds()


def identity(df: DataFrame) -> DataFrame:
    return df.select("series_id", "t", "x", F.col("x").alias("x_clean"), F.lit(False).alias("is_dirty"), *[F.lit(None).cast(k).alias(n) for n, k in (("score", "double"), ("dp", "double"), ("prev", "int"))])


def ewma(df: DataFrame, a: float = 0.3) -> DataFrame:
    """Recursive weighted mean."""

    def fn(x, t, b):
        for i in range(1, len(x)):
            x[i] = a * x[i] + (1 - a) * x[i - 1]
        return x

    return _run(df, FREE, fn)


def moving_average(df: DataFrame, w: int = 10, centred: bool = False) -> DataFrame:
    frame = Window.partitionBy("series_id").orderBy("t").rowsBetween(-(w // 2) if centred else -w + 1, w // 2 if centred else 0)
    return df.withColumn("x_clean", F.array(F.avg(F.col("x")[0]).over(frame))).withColumn("is_dirty", F.col("x_clean")[0] != F.col("x")[0])


def kalman(df: DataFrame, q: float = 0.05, r: float = 1.0) -> DataFrame:
    """Local-level filter; q and r relative to the variance of the differences."""

    def fn(x, t, b):
        v = np.maximum(np.var(np.diff(x, axis=0), axis=0), 1e-12) if len(x) > 1 else np.ones(x.shape[1])
        level, p = x[0].copy(), np.ones(x.shape[1]) * v
        for i in range(1, len(x)):
            p = p + q * v
            g = p / (p + r * v)
            level = level + g * (x[i] - level)
            p = (1 - g) * p
            x[i] = level
        return x

    return _run(df, FREE, fn)


def arima(df: DataFrame, p: int = 2, d: int = 1, q: int = 1, c: float = 3.0, mode: str = "outliers") -> DataFrame:
    """Autoregression of order p on d-fold differences with q moving-average terms, fitted by
    least squares in two stages (residuals of a long autoregression stand for the shocks).

    mode `outliers`: rows whose one-step residual exceeds c deviations take the forecast; `all`:
    every row does."""
    if mode not in ("outliers", "all"):
        raise ValueError("mode must be outliers or all")

    def fn(x, t, b):
        for k in range(x.shape[1]):
            y = np.diff(x[:, k], n=d)
            if len(y) < 4 * (p + q) + 8 or not np.isfinite(y).all():
                continue
            lag = lambda z, j: np.concatenate([np.zeros(j), z[: len(z) - j]])
            long = np.column_stack([lag(y, j) for j in range(1, 2 * (p + q) + 1)])
            e = y - long @ np.linalg.lstsq(long, y, rcond=None)[0]
            f = np.column_stack([lag(y, j) for j in range(1, p + 1)] + [lag(e, j) for j in range(1, q + 1)])
            miss = y - f @ np.linalg.lstsq(f, y, rcond=None)[0]
            bad = np.abs(miss) > (c * max(np.std(miss), 1e-12) if mode == "outliers" else -1.0)
            # The forecast of a row differs from it by the residual of its difference.
            x[d:, k] = np.where(bad, x[d:, k] - miss, x[d:, k])
        return x

    return _run(df, FREE, fn)


def autoregress(df: DataFrame, p: int = 1, c: float = 3.0) -> DataFrame:
    """AR(p) forecasts replace rows with large residuals."""

    def fn(x, t, b):
        y = x[:, 0]
        if len(y) > 2 * p + 4:
            a = np.column_stack([y[p - k : len(y) - k] for k in range(1, p + 1)] + [np.ones(len(y) - p)])
            fit = a @ np.linalg.lstsq(a, y[p:], rcond=None)[0]
            bad = np.abs(y[p:] - fit) > c * max(np.std(y[p:] - fit), 1e-12)
            x[p:, 0] = np.where(bad, fit, y[p:])
        return x

    return _run(df, FREE, fn)


def speed_window(df: DataFrame, bounds: SpeedBounds, w: int = 10) -> DataFrame:
    """One pass: the median of look-ahead candidates, clamped to the last repaired row's cone."""

    def fn(x, t, b):
        lo, hi = (-b.hi if b.mode == "norm" else b.lo), b.hi
        for i in range(1, len(x)):
            dt = t[i] - t[i - 1]
            low, high = x[i - 1] + lo * dt, x[i - 1] + hi * dt
            j = slice(i + 1, min(len(x), i + w))
            gap = (t[j] - t[i])[:, None]
            mid = np.median(np.concatenate([x[i : i + 1], x[j] - lo * gap, x[j] - hi * gap]), axis=0)
            x[i] = np.clip(np.where((x[i] >= low) & (x[i] <= high), x[i], mid), low, high)
        return x

    return _run(df, bounds, fn)


def speed_accel(df: DataFrame, bounds: SpeedBounds, accel: float | None = None, w: int = 10) -> DataFrame:
    """Speed and acceleration bounds by dynamic programming in two stages, window by window.

    Stage one gives every row a few candidate values: its own, the ends of its neighbours' speed
    cones and the window's median.  Stage two chooses one a row, so that the total change is
    least and no step breaks the speed bound, no two steps the acceleration bound (broken bounds
    cost far more than any change, so a window without a feasible choice still gets one)."""

    def fn(x, t, b):
        top = b.hi if np.isfinite(b.hi) else 1e300
        low = -top if b.mode == "norm" or not np.isfinite(b.lo) else b.lo
        acc = accel if accel is not None else top - low
        for k in range(x.shape[1]):
            y = x[:, k]
            fixed: list[tuple[float, float]] = []  # the last two repaired rows
            for at in range(0, len(y), w):
                rows = range(at, min(len(y), at + w))
                mid = float(np.nanmedian(y[at : at + w])) if np.isfinite(y[at : at + w]).any() else 0.0
                cand = []
                for i in rows:
                    c = [y[i]] if np.isfinite(y[i]) else []
                    for j in (i - 1, i + 1):
                        if 0 <= j < len(y) and np.isfinite(y[j]) and t[j] != t[i]:
                            dt = t[i] - t[j]
                            c += [y[j] + low * dt, y[j] + top * dt] if top < 1e300 else [y[j]]
                    cand.append(np.array([*c, mid]))
                chosen = _least_change(cand, [y[i] for i in rows], t[at : at + w], fixed, low, top, acc)
                x[at : at + w, k] = chosen
                fixed = (fixed + list(zip(t[at : at + w].tolist(), chosen, strict=True)))[-2:]
        return x

    return _run(df, bounds, fn)


def _least_change(cand, own, t, fixed, low, top, acc) -> list[float]:
    """The choice of one candidate a row of least total change under speed and acceleration."""
    heavy = 1e6

    def over(v, lo, hi):
        return np.maximum(0, lo - v) + np.maximum(0, v - hi)

    points = [(a, np.array([v])) for a, v in fixed] + list(zip(t, cand, strict=True))
    change = [np.zeros(1)] * len(fixed) + [np.abs(c - o) if np.isfinite(o) else np.zeros(len(c)) for c, o in zip(cand, own, strict=True)]
    if len(points) == 1:
        return [float(points[0][1][change[0].argmin()])]
    # State: the candidates of the last two rows.
    step = lambda i: (points[i][1][None, :] - points[i - 1][1][:, None]) / max(points[i][0] - points[i - 1][0], 1e-12)
    v = step(1)
    cost = change[0][:, None] + change[1][None, :] + heavy * over(v, low, top)
    back = []
    for i in range(2, len(points)):
        nxt = step(i)
        a = (nxt[None, :, :] - v[:, :, None]) / max(points[i][0] - points[i - 1][0], 1e-12)
        total = cost[:, :, None] + heavy * over(a, -acc, acc)
        back.append(total.argmin(axis=0))
        cost = total.min(axis=0) + change[i][None, :] + heavy * over(nxt, low, top)
        v = nxt
    j, k = np.unravel_index(cost.argmin(), cost.shape)
    picks = [int(k), int(j)]
    for best in reversed(back):
        picks.append(int(best[picks[-1], picks[-2]]))
    picks.reverse()
    return [float(c[q]) for (_, c), q in zip(points, picks, strict=True)][len(fixed) :]


def lsq_change(df: DataFrame, tol: float = 1.5, variant: str = "segments", budget: float = 0.2) -> DataFrame:
    """Two published readings of one cleaner.

    `segments`: a straight line grows while the root mean square of its residuals stays small
    (running sums, so a step costs the same however long the line is); rows far off it move onto
    it.  `speed_change`: a histogram of speed changes gives every row a probability; the least
    probable rows, as many as the budget (a share of rows) allows, move to the place between their
    neighbours, and the histogram is built anew from the result."""
    if variant not in ("segments", "speed_change"):
        raise ValueError("variant must be segments or speed_change")

    def segments(y, t):
        out, i = y.copy(), 0
        noise = max(1.4826 * np.median(np.abs(np.diff(y))) if len(y) > 1 else 0, 1e-12)
        while i < len(y):
            n = sx = sy = sxx = sxy = syy = 0.0
            j, line = i, (0.0, y[i])
            while j < len(y):
                a, v = t[j] - t[i], y[j] - y[i]
                m, ux, uy, uxx, uxy, uyy = n + 1, sx + a, sy + v, sxx + a * a, sxy + a * v, syy + v * v
                den = m * uxx - ux * ux
                slope = (m * uxy - ux * uy) / den if den > 1e-12 else 0.0
                base = (uy - slope * ux) / m
                rest = max(0.0, uyy - base * uy - slope * uxy) / m
                if m > 3 and rest > (tol * noise) ** 2:
                    # One row off the line does not end it, if the next one is on it again.
                    if n >= 3 and j + 1 < len(y) and abs(y[j + 1] - (line[0] * (t[j + 1] - t[i]) + line[1])) <= 3 * noise:
                        j += 1
                        continue
                    break
                n, sx, sy, sxx, sxy, syy, line = m, ux, uy, uxx, uxy, uyy, (slope, base + y[i])
                j += 1
            fit = line[0] * (t[i:j] - t[i]) + line[1]
            out[i:j] = np.where(np.abs(y[i:j] - fit) > 3 * noise, fit, y[i:j])
            i = j
        return out

    def speed_change(y, t):
        out = y.copy()
        for _ in range(3):
            if len(out) < 8:
                break
            u = np.diff(np.diff(out) / np.maximum(np.diff(t), 1e-12))
            edges = np.unique(np.quantile(u, np.linspace(0, 1, 33)))
            wide = np.linspace(edges[0], edges[-1], 65) if edges[-1] > edges[0] else np.array([edges[0] - 1, edges[0] + 1])
            count, _ = np.histogram(u, wide)
            chance = (count + 0.5) / (count.sum() + 0.5 * len(count))
            score = np.log(chance[np.clip(np.searchsorted(wide, u, side="right") - 1, 0, len(count) - 1)])
            worst = np.argsort(score, kind="stable")[: int(budget / 3 * len(out))]
            for i in sorted((worst + 1).tolist()):
                share = (t[i] - t[i - 1]) / max(t[i + 1] - t[i - 1], 1e-12)
                out[i] = out[i - 1] + share * (out[i + 1] - out[i - 1])
        return out

    def fn(x, t, b):
        for k in range(x.shape[1]):
            if np.isfinite(x[:, k]).all():
                x[:, k] = (segments if variant == "segments" else speed_change)(x[:, k], t)
        return x

    return _run(df, FREE, fn)


def prob_dp(df: DataFrame, grid: int = 7, weight: float = 1.0) -> DataFrame:
    """Likeliest repair by dynamic programming: every row has its own value and `grid` local
    quantiles as candidates; a repair costs its size, a step the square of its size, each in units
    of the series' own spread."""

    def fn(x, t, b):
        for k in range(x.shape[1]):
            y = x[:, k]
            if len(y) < 3 or not np.isfinite(y).all():
                continue
            step = max(1.4826 * np.median(np.abs(np.diff(y))), 1e-12)
            cand = np.column_stack([y, *[np.quantile(np.stack([y[np.clip(np.arange(len(y)) + o, 0, len(y) - 1)] for o in range(-4, 5)]), q, axis=0) for q in np.linspace(0.2, 0.8, grid)]])
            own = np.minimum(np.abs(cand - y[:, None]) / step, 6.0) * weight
            cost, back = own[0], []
            for i in range(1, len(y)):
                total = cost[:, None] + np.minimum(((cand[i][None, :] - cand[i - 1][:, None]) / step) ** 2 / 2, 50.0)
                back.append(total.argmin(axis=0))
                cost = total.min(axis=0) + own[i]
            pick = [int(cost.argmin())]
            for best in reversed(back):
                pick.append(int(best[pick[-1]]))
            x[:, k] = cand[np.arange(len(y)), pick[::-1]]
        return x

    return _run(df, FREE, fn)


def symbol_markov(df: DataFrame, m: int = 12, limit: float = 6.0) -> DataFrame:
    """Quantile symbols, transition probabilities; surprising rows take the likeliest symbol's centre."""

    def fn(x, t, b):
        for d in range(x.shape[1]):
            y = x[:, d].copy()
            cut = np.unique(np.quantile(y, np.linspace(0, 1, m + 1)[1:-1]))
            s = np.searchsorted(cut, y, side="right")
            k = len(cut) + 1
            p = np.ones((k, k)) * 0.1
            np.add.at(p, (s[:-1], s[1:]), 1)
            p /= p.sum(axis=1, keepdims=True)
            centre = np.array([np.median(y[s == q]) if (s == q).any() else 0 for q in range(k)])
            for i in range(1, len(y)):
                nxt = p[:, s[i + 1]] if i + 1 < len(y) else np.ones(k)
                if -np.log2(p[s[i - 1], s[i]] * nxt[s[i]]) > limit:
                    s[i] = int(np.argmax(p[s[i - 1]] * nxt))
                    x[i, d] = centre[s[i]]
        return x

    return _run(df, FREE, fn)


def cluster_speed(df: DataFrame, bounds: SpeedBounds, w: int = 10, eps: float | None = None) -> DataFrame:
    """Windowed clustering with speed bounds: the rows of the look-ahead window are clustered by
    single linkage (distance below eps, by default what the bounds allow in one step); a row that
    cannot follow the last repaired one moves onto the line to the centre of the largest cluster
    that can, or stays at the last repaired value if none can."""

    def fn(x, t, b):
        near = eps if eps is not None else (b.hi if np.isfinite(b.hi) else np.inf)
        for i in range(1, len(x)):
            if np.isfinite(x[i]).all() and paths.feasible(x[i], t[i], x[i - 1 : i], t[i - 1 : i], b)[0]:
                continue
            rows = [j for j in range(i, min(len(x), i + w)) if np.isfinite(x[j]).all()]
            best: tuple[int, np.ndarray, float] | None = None
            while rows:
                cluster, todo = [], [rows[0]]
                rows = rows[1:]
                while todo:
                    j = todo.pop()
                    cluster.append(j)
                    close = [q for q in rows if np.sqrt(((x[q] - x[j]) ** 2).sum()) <= near]
                    rows = [q for q in rows if q not in close]
                    todo += close
                centre, when = x[cluster].mean(axis=0), float(t[cluster].mean())
                if when > t[i - 1] and paths.feasible(centre, when, x[i - 1 : i], t[i - 1 : i], b)[0] and (best is None or len(cluster) > best[0]):
                    best = (len(cluster), centre, when)
            x[i] = x[i - 1] + (t[i] - t[i - 1]) / (best[2] - t[i - 1]) * (best[1] - x[i - 1]) if best else x[i - 1]
        return x

    return _run(df, bounds, fn)


def correlations(df: DataFrame) -> DataFrame:
    """series_id, i, j, r: correlation of every pair of dimensions, one aggregate over pairs."""
    pairs = df.select("series_id", F.posexplode("x").alias("i", "u"), "x").select("series_id", "i", "u", F.posexplode("x").alias("j", "v")).where("i <> j")
    return pairs.groupBy("series_id", "i", "j").agg(F.corr("u", "v").alias("r"))


def pearson_pairs(df: DataFrame, min_r: float = 0.3, c: float = 3.0) -> DataFrame:
    """Cells far from the correlation-weighted estimate of their co-moving dimensions take it.

    Moments and correlations are aggregates (a row per series and pair); the estimate is made on
    cells, so nothing leaves the JVM.  Dimensions without a partner above min_r stay as they are."""
    from .batch import global_moments

    m = global_moments(df)
    cell = df.select("series_id", "t", F.posexplode("x").alias("dim", "v")).join(m, "series_id")
    cell = cell.select("series_id", "t", "dim", "v", F.col("mu")[F.col("dim")].alias("mu"), F.col("sd")[F.col("dim")].alias("sd"))
    z = cell.withColumn("z", F.when(F.col("sd") > 0, (F.col("v") - F.col("mu")) / F.col("sd")).otherwise(0.0))
    r = correlations(df).where(F.abs("r") >= min_r)
    others = z.select("series_id", "t", F.col("dim").alias("j"), F.col("z").alias("zj"))
    est = others.join(r, ["series_id", "j"]).groupBy("series_id", "t", F.col("i").alias("dim")).agg((F.sum(F.abs("r") * F.signum("r") * F.col("zj")) / F.sum(F.abs("r"))).alias("e"))
    both = z.join(est, ["series_id", "t", "dim"], "left").withColumn("miss", F.col("z") - F.col("e"))
    spread = both.groupBy("series_id", "dim").agg(F.stddev_pop("miss").alias("s"))
    done = both.join(spread, ["series_id", "dim"]).withColumn("far", F.coalesce(F.abs("miss") > c * F.col("s"), F.lit(False)))
    fixed = done.withColumn("clean", F.when(F.col("far"), F.col("mu") + F.col("sd") * F.col("e")).otherwise(F.col("v")))
    rows = fixed.groupBy("series_id", "t").agg(F.sort_array(F.collect_list(F.struct("dim", "v", "clean"))).alias("c"), F.bool_or("far").alias("is_dirty"))
    return rows.select("series_id", "t", F.col("c.v").alias("x"), F.col("c.clean").alias("x_clean"), "is_dirty", *[F.lit(None).cast(k).alias(n) for n, k in (("score", "double"), ("dp", "double"), ("prev", "int"))])


def row_residuals(df: DataFrame, target: int, source: int) -> DataFrame:
    """series_id, t, residual of one dimension on another (the two-variable row relation)."""
    y, x = F.col("x")[target], F.col("x")[source]
    fit = df.groupBy("series_id").agg(F.regr_slope(y, x).alias("a"), F.regr_intercept(y, x).alias("b"))
    return df.join(fit, "series_id").select("series_id", "t", (y - F.col("a") * x - F.col("b")).alias("residual"))


def speed_change_histogram(df: DataFrame, lo: float, hi: float, bins: int, unit_s: float) -> DataFrame:
    """bucket, n: histogram of the changes of speed between adjacent steps."""
    w = Window.partitionBy("series_id").orderBy("t")
    v = (F.col("x")[0] - F.lag(F.col("x")[0]).over(w)) / F.nullif((F.unix_micros("t") - F.unix_micros(F.lag("t").over(w))) / (1e6 * unit_s), F.lit(0.0))
    u = df.withColumn("v", v).withColumn("u", F.col("v") - F.lag("v").over(w)).where("u IS NOT NULL")
    return u.groupBy(F.width_bucket("u", F.lit(lo), F.lit(hi), F.lit(bins)).alias("bucket")).agg(F.count("*").alias("n"))


def accel_violations(df: DataFrame, bound: float, unit_s: float) -> DataFrame:
    """series_id, violations: adjacent steps whose speed changes by more than `bound` a unit."""
    w = Window.partitionBy("series_id").orderBy("t")
    dt = F.nullif((F.unix_micros("t") - F.unix_micros(F.lag("t").over(w))) / (1e6 * unit_s), F.lit(0.0))
    d = df.withColumn("dt", dt).withColumn("v", (F.col("x")[0] - F.lag(F.col("x")[0]).over(w)) / F.col("dt"))
    a = (F.col("v") - F.lag("v").over(w)) / F.col("dt")
    return d.withColumn("a", a).groupBy("series_id").agg(F.count_if(F.abs("a") > bound).alias("violations"))


def row_constraint(df: DataFrame, bounds: SpeedBounds, tol: float = 3.0) -> DataFrame:
    """Linear relations among dimensions plus speed bounds: learn, detect, pick cells, solve."""

    def fn(x, t, b):
        n, d = x.shape
        if d < 3 or n < 3 * d:
            return x
        mu = np.median(x, axis=0)
        z = x - mu
        for k in range(d):
            others = [q for q in range(d) if q != k]
            w = np.linalg.lstsq(z[:, others], z[:, k], rcond=None)[0]
            fit = z[:, others] @ w
            r = z[:, k] - fit
            scale = max(1.4826 * np.median(np.abs(r - np.median(r))), 1e-12)
            fast = np.concatenate([[False], np.abs(np.diff(x[:, k])) > b.hi * np.diff(t)])
            bad = (np.abs(r) > tol * scale) & fast
            x[bad, k] = fit[bad] + mu[k]
        return x

    return _run(df, bounds, fn)


def recon_detect(df: DataFrame, w: int = 8, rank: int = 3, q: float = 0.9) -> DataFrame:
    """Stand-in reconstruction detector: low-rank windows; the rows of largest error are replaced."""

    def fn(x, t, b):
        n, d = x.shape
        if n < 2 * w:
            return x
        sd = np.maximum(x.std(axis=0), 1e-12)
        z = (x - x.mean(axis=0)) / sd
        win = np.stack([z[i : i + w].ravel() for i in range(n - w + 1)])
        mean = win.mean(axis=0)
        basis = np.linalg.eigh((win - mean).T @ (win - mean))[1][:, -rank:]
        rec = ((win - mean) @ basis @ basis.T + mean).reshape(-1, w, d)
        total, count = np.zeros((n, d)), np.zeros((n, 1))
        for k in range(w):
            total[k : n - w + 1 + k] += rec[:, k]
            count[k : n - w + 1 + k] += 1
        fit = total / count
        err = np.abs(z - fit).max(axis=1)
        bad = err > np.quantile(err, q)
        x[bad] = (fit * sd + x.mean(axis=0))[bad]
        return x

    return _run(df, FREE, fn)


def impute_detect(df: DataFrame, steps: int = 5, q: float = 0.9) -> DataFrame:
    """Stand-in imputation detector: every dimension regressed on the others with annealed noise."""

    def fn(x, t, b):
        n, d = x.shape
        if d < 3:
            return x
        sd = np.maximum(x.std(axis=0), 1e-12)
        z, rng = (x - x.mean(axis=0)) / sd, np.random.default_rng(0)
        fit = z.copy()
        for step in range(steps):
            noisy = z + rng.normal(size=z.shape) * 0.5 * (1 - (step + 1) / steps)
            for k in range(d):
                o = [c for c in range(d) if c != k]
                fit[:, k] = noisy[:, o] @ np.linalg.lstsq(noisy[:, o], z[:, k], rcond=None)[0]
        err = np.abs(z - fit).max(axis=1)
        bad = err > np.quantile(err, q)
        x[bad] = (fit * sd + x.mean(axis=0))[bad]
        return x

    return _run(df, FREE, fn)


def transition_matrix(df: DataFrame, m: int = 8) -> DataFrame:
    """a, b, n, p: transitions between quantile symbols."""
    w = Window.partitionBy("series_id").orderBy("t")
    s = df.select("series_id", "t", F.ntile(m).over(Window.partitionBy("series_id").orderBy(F.col("x")[0], "t")).alias("s")).withColumn("b", F.lead("s").over(w)).where("b IS NOT NULL")
    return s.groupBy(F.col("s").alias("a"), "b").agg(F.count("*").alias("n")).withColumn("p", F.col("n") / F.sum("n").over(Window.partitionBy("a")))


def by_dimension(method, limits_of=None):
    """A one-dimensional method run on every dimension, with bounds of each dimension's own."""
    from .online import per_dimension

    def run(df: DataFrame, bounds: SpeedBounds) -> DataFrame:
        one = SpeedBounds(-bounds.hi, bounds.hi, "signed", bounds.unit)
        return per_dimension(df, lambda cell: method(cell if limits_of is None else limited(cell, limits_of(cell)), one))

    return run


#: Methods for one dimension (df with bounds, as columns lo and hi or given).
ONE_DIM = {
    "ewma": lambda d, b: ewma(d), "arima": lambda d, b: arima(d), "speed_window": speed_window, "speed_accel": speed_accel, "lsq_change": lambda d, b: lsq_change(d),
    "symbol_markov": lambda d, b: symbol_markov(d), "kalman": lambda d, b: kalman(d), "autoregress": lambda d, b: autoregress(d), "cluster_speed": cluster_speed, "prob_dp": lambda d, b: prob_dp(d),
}
#: Methods for many dimensions at once.
MULTI = {"cluster_speed": cluster_speed, "row_constraint": row_constraint, "recon_detect": lambda d, b: recon_detect(d), "impute_detect": lambda d, b: impute_detect(d), "pearson_pairs": lambda d, b: pearson_pairs(d)}
