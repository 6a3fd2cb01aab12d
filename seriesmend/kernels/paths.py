"""Maximum-weight path kernels: pruned dynamic program, exact solver, tree search, egress step."""

from __future__ import annotations

import bisect
from itertools import combinations
from math import exp

import numpy as np

from ..model import EDGE, TIE, Params, SpeedBounds


def steps(t_us: np.ndarray, bounds: SpeedBounds) -> np.ndarray:
    """Times in the unit of the bounds: seconds / unit, or median sampling steps."""
    t = (t_us - t_us[0]) / 1e6 if len(t_us) else t_us.astype(float)
    if bounds.unit is not None:
        return t / bounds.unit
    gaps = np.diff(t)
    step = float(np.median(gaps[gaps > 0])) if (gaps > 0).any() else 1.0
    return t / step


def moments(x: np.ndarray) -> tuple[np.ndarray, np.ndarray]:
    """Mean and population standard deviation per dimension, missing values left out."""
    ok = np.isfinite(x)
    n = np.maximum(ok.sum(axis=0), 1)
    mu = np.where(ok, x, 0).sum(axis=0) / n
    return mu, np.sqrt(np.where(ok, (x - mu) ** 2, 0).sum(axis=0) / n)


def scores(x: np.ndarray, mu: np.ndarray, sd: np.ndarray, alpha: float, kind: str = "abs") -> np.ndarray:
    """Soft scores; a constant dimension contributes nothing; rounded so engines agree."""
    z = np.where(sd > 0, (x - mu) / np.where(sd > 0, sd, 1), 0.0)
    return np.round(np.exp(-alpha * (z[:, 0] if kind == "signed_z" else np.sqrt((z**2).sum(axis=1)))), 12)


def feasible(xi: np.ndarray, ti: float, xj: np.ndarray, tj: np.ndarray, b: SpeedBounds) -> np.ndarray:
    """Whether row i may follow each of the earlier rows j."""
    dt = ti - tj
    later = dt > 0
    dt = np.where(later, dt, 1.0)
    d = xi - xj
    if b.mode == "per_dim":
        v = d / dt[:, None]
        return later & ((v >= b.lo - EDGE) & (v <= b.hi + EDGE)).all(axis=1)
    v = (d[:, 0] if b.mode == "signed" else np.sqrt((d**2).sum(axis=1))) / dt
    return later & (v >= b.lo - EDGE) & (v <= b.hi + EDGE)


def predecessors(x: np.ndarray, t: np.ndarray, b: SpeedBounds, k: int | None, lookback: int | None = None, stats: dict | None = None):
    """For every row the (at most k) most recent feasible earlier rows, nearest first."""
    n = len(t)
    flat = x[:, 0].tolist() if x.shape[1] == 1 and b.mode == "signed" else None
    tt = t.tolist()
    good = np.isfinite(x).all(axis=1)
    for i in range(n):
        found: list[int] = []
        if good[i]:
            low = 0 if lookback is None else max(0, i - lookback)
            if flat is not None:
                xi, ti, lo, hi = flat[i], tt[i], b.lo - EDGE, b.hi + EDGE
                for j in range(i - 1, low - 1, -1):
                    dt = ti - tt[j]
                    if dt > 0 and lo <= (xi - flat[j]) / dt <= hi:
                        found.append(j)
                        if k is not None and len(found) == k:
                            break
                tested = i - (j if i > low else i)
            else:
                end, size, tested = i, 16, 0
                while end > low and (k is None or len(found) < k):
                    begin = max(low, end - size)
                    part = np.flatnonzero(feasible(x[i], tt[i], x[begin:end], t[begin:end], b) & good[begin:end])[::-1] + begin
                    found += part.tolist()
                    tested += end - begin
                    end, size = begin, size * 2
                found = found if k is None else found[:k]
            if stats is not None:
                stats["tested"] = stats.get("tested", 0) + tested
                stats["edges"] = stats.get("edges", 0) + len(found)
        yield found


def path_dp(x: np.ndarray, t: np.ndarray, s: np.ndarray, b: SpeedBounds, p: Params, stats: dict | None = None):
    """dp, prev (itself at a root), keep of the maximum-weight path.

    Rows with a missing value are never nodes (dp -inf)."""
    n = len(t)
    pos = np.arange(n, dtype=float) if p.gap == "index" else t
    dp, prev = np.full(n, -np.inf), np.arange(n)
    good = np.isfinite(x).all(axis=1)
    beta = p.beta if p.soft else 0.0
    own = s if p.soft else np.ones(n)
    for i, found in enumerate(predecessors(x, t, b, p.k, p.max_lookback, stats)):
        if not good[i]:
            continue
        best, at, si, ti = float(own[i]), i, float(own[i]), float(pos[i])
        for j in found:
            c = dp[j] + si * exp(-beta * (ti - pos[j]))
            if c > best + TIE:
                best, at = c, j
        dp[i], prev[i] = best, at
    return dp, prev, trace(dp, prev, p)


def trace(dp: np.ndarray, prev: np.ndarray, p: Params) -> np.ndarray:
    """Rows on the best path (policy `segments`: on the best path of every unbridged stretch)."""
    keep = np.zeros(len(dp), bool)
    stop = len(dp)
    while stop > 0 and np.isfinite(dp[:stop]).any():
        top = dp[:stop].max()
        # Not `>`: beside a large weight the tolerance vanishes, and the top itself must pass.
        end = int(np.flatnonzero(dp[:stop] >= top - TIE)[0])
        while True:
            keep[end] = True
            if prev[end] == end:
                break
            end = int(prev[end])
        if p.on_break == "single_root":
            break
        stop = end
    return keep


def path_accel(x: np.ndarray, t: np.ndarray, s: np.ndarray, b: SpeedBounds, p: Params) -> np.ndarray:
    """keep of the best path whose speed changes also stay in p.accel; the state is an edge."""
    lo, hi = p.accel
    weight: dict[tuple[int, int], tuple[float, tuple | None]] = {}
    into: list[list[int]] = list(predecessors(x, t, b, p.k, p.max_lookback))
    best, last = -1.0, None
    for i in range(len(t)):
        for j in into[i]:
            gain = s[i] * exp(-p.beta * (t[i] - t[j]))
            w, back = s[j] + gain, None
            v = (x[i] - x[j]) / (t[i] - t[j])
            for h in into[j]:
                a = (v - (x[j] - x[h]) / (t[j] - t[h])) / (t[i] - t[j])
                if (a >= lo - EDGE).all() and (a <= hi + EDGE).all() and weight[(h, j)][0] + gain > w + TIE:
                    w, back = weight[(h, j)][0] + gain, (h, j)
            weight[(j, i)] = (w, back)
            if w > best + TIE:
                best, last = w, (j, i)
    keep = np.zeros(len(t), bool)
    if last is None and len(t):
        keep[int(np.argmax(s))] = True
    while last is not None:
        keep[list(last)] = True
        last = weight[last][1]
    return keep


def exact_path(x, t, s, b: SpeedBounds, beta: float, solver: str = "bnb", limit: int = 24) -> np.ndarray:
    """The integer program solved exactly: choose nodes, one root, edges between neighbours.

    `enumerate` tries all node sets; `bnb` branches on taking or leaving each row and bounds
    by the sum of the remaining scores."""
    n = len(t)
    if n > limit:
        raise ValueError(f"exact solver takes at most {limit} rows, got {n}; use the dynamic program")
    ok = [[False] * n for _ in range(n)]
    for i in range(n):
        if i:
            for j, f in enumerate(feasible(x[i], t[i], x[:i], t[:i], b)):
                ok[j][i] = bool(f)
    best, chosen = -1.0, ()
    if solver == "enumerate":
        for r in range(1, n + 1):
            for nodes in combinations(range(n), r):
                if all(ok[a][c] for a, c in zip(nodes, nodes[1:], strict=False)):
                    w = s[nodes[0]] + sum(s[c] * exp(-beta * (t[c] - t[a])) for a, c in zip(nodes, nodes[1:], strict=False))
                    if w > best + TIE:
                        best, chosen = w, nodes
    else:
        rest = np.concatenate([np.cumsum(s[::-1])[::-1], [0.0]])
        todo = [(0, (), 0.0)]
        while todo:
            i, nodes, w = todo.pop()
            if w > best + TIE:
                best, chosen = w, nodes
            if i == n or w + rest[i] <= best + TIE:
                continue
            todo.append((i + 1, nodes, w))
            if not nodes:
                todo.append((i + 1, (i,), float(s[i])))
            elif ok[nodes[-1]][i]:
                todo.append((i + 1, (*nodes, i), w + s[i] * exp(-beta * (t[i] - t[nodes[-1]]))))
    keep = np.zeros(n, bool)
    keep[list(chosen)] = True
    return keep


class PrefixMax:
    """Largest value (and its row) over a prefix of positions; updates and queries in log time."""

    def __init__(self, n: int):
        self.n, self.best, self.touched = n, [(-np.inf, -1)] * (n + 1), []

    def update(self, at: int, value: float, row: int) -> None:
        at += 1
        while at <= self.n:
            if value > self.best[at][0]:
                self.best[at] = (value, row)
                self.touched.append(at)
            at += at & -at

    def query(self, upto: int) -> tuple[float, int]:
        out, at = (-np.inf, -1), upto + 1
        while at > 0:
            out = max(out, self.best[at])
            at -= at & -at
        return out

    def clear(self) -> None:
        for at in self.touched:
            self.best[at] = (-np.inf, -1)
        self.touched = []


def surrogates(x: np.ndarray, t: np.ndarray, b: SpeedBounds, which: str = "repaired") -> tuple[np.ndarray, np.ndarray]:
    """Two projections with: j may precede i only if A_j <= A_i and B_j >= B_i.

    Signed one-dimensional bounds make the test exact.  For norms, the largest and the least
    component move at most as fast as the norm, which gives a filter that drops nothing; the
    printed variant is kept for study."""
    lo, hi = np.clip(b.lo, -1e12, 1e12), np.clip(b.hi, -1e12, 1e12)
    if b.mode == "norm" and which == "repaired":
        return x.max(axis=1) + hi * t, x.min(axis=1) - hi * t
    return (x - lo * t[:, None]).max(axis=1), (x - hi * t[:, None]).min(axis=1)


class Envelope:
    """Upper envelope of lines (offset, slope, row) over known query places, as a Li Chao tree."""

    def __init__(self, places: list[float]):
        self.z, self.best = places, [None] * (4 * max(len(places), 1))

    def insert(self, line: tuple[float, float, int]) -> None:
        node, lo, hi = 1, 0, len(self.z) - 1
        while True:
            own = self.best[node]
            if own is None:
                self.best[node] = line
                return
            mid = (lo + hi) // 2
            if line[0] + line[1] * self.z[mid] > own[0] + own[1] * self.z[mid]:
                self.best[node], line, own = line, own, line
            if lo == hi:
                return
            # The loser can only win on the side where its slope leads.
            if line[1] < own[1] and mid > lo:
                node, hi = 2 * node, mid - 1
            elif line[1] > own[1] and mid < hi:
                node, lo = 2 * node + 1, mid + 1
            else:
                return

    def query(self, at: int) -> tuple[float, int]:
        node, lo, hi, top = 1, 0, len(self.z) - 1, (-np.inf, -1)
        while node < len(self.best) and self.best[node] is not None:
            line = self.best[node]
            top = max(top, (line[0] + line[1] * self.z[at], line[2]))
            mid = (lo + hi) // 2
            if at < mid:
                node, hi = 2 * node, mid - 1
            elif at > mid:
                node, lo = 2 * node + 1, mid + 1
            else:
                break
        return top


def envelope_path(x, t, s, b: SpeedBounds, p: Params, a, place, ranks: int, stats: dict | None = None):
    """dp and prev of the exact additive recurrence by divide and conquer over time.

    With times counted from the window's start, the weight of predecessor j for row i is the
    line dp_j + z e^(beta t_j) at z = s_i e^(-beta t_i); a prefix tree over the second
    projection keeps an envelope of lines a node.  Proposals are verified; where the projections
    admit a pair that the constraint forbids, the row is searched directly."""
    n = len(t)
    up = np.exp(p.beta * (t - t[0])) if n else t
    z = s / up if n else s
    dp, prev = s.astype(float).copy(), np.arange(n)

    def offer(i: int, j: int) -> None:
        c = dp[j] + s[i] * exp(-p.beta * (t[i] - t[j]))
        if c > dp[i] + TIE:
            dp[i], prev[i] = c, j

    def solve(lo: int, hi: int) -> None:
        if hi - lo < 2:
            return
        mid = (lo + hi) // 2
        solve(lo, mid)
        rows = sorted(range(mid, hi), key=lambda q: z[q])
        at, zs = {q: k for k, q in enumerate(rows)}, [float(z[q]) for q in rows]
        tree: dict[int, Envelope] = {}
        lefts = sorted(range(lo, mid), key=lambda q: (a[q], q))
        used = 0
        for i in sorted(range(mid, hi), key=lambda q: (a[q], q)):
            while used < len(lefts) and a[lefts[used]] <= a[i] + EDGE:
                q, node = lefts[used], place[lefts[used]] + 1
                while node <= ranks:
                    tree.setdefault(node, Envelope(zs)).insert((float(dp[q]), float(up[q]), q))
                    node += node & -node
                    if stats is not None:
                        stats["updates"] = stats.get("updates", 0) + 1
                used += 1
            top, node = (-np.inf, -1), place[i] + 1
            while node > 0:
                if node in tree:
                    top = max(top, tree[node].query(at[i]))
                node -= node & -node
            j = top[1]
            if j < 0:
                continue
            if feasible(x[i], t[i], x[j : j + 1], t[j : j + 1], b)[0]:
                offer(i, j)
            else:
                for q in np.flatnonzero(feasible(x[i], t[i], x[lo:mid], t[lo:mid], b))[::-1] + lo:
                    offer(i, int(q))
        solve(mid, hi)

    solve(0, n)
    return dp, prev


def tree_path(x, t, s, b: SpeedBounds, p: Params, which: str = "repaired", stats: dict | None = None):
    """dp and prev by divide and conquer over time with a prefix-maximum tree.

    The tree proposes the dominated row of largest dp; it is verified with the true constraint
    and, on failure, the next best dominated row is tried.  The additive recurrence is then
    applied to the proposal (search `tree`); `literal` decays the accumulated weight by the
    row's own offset instead; `envelope` finds the exact best predecessor."""
    n = len(t)
    a, bb = surrogates(x, t, b, which)
    rank = {v: r for r, v in enumerate(sorted({*bb.tolist()}, reverse=True))}
    place = [rank[v] for v in bb.tolist()]
    dp, prev = s.astype(float).copy(), np.arange(n)
    if p.search == "envelope":
        return envelope_path(x, t, s, b, p, a, place, len(rank), stats)
    tree = PrefixMax(len(rank))

    def offer(i: int, lefts: list[int], used: int) -> None:
        value, j = tree.query(place[i])
        if j < 0:
            return
        if not feasible(x[i], t[i], x[j : j + 1], t[j : j + 1], b)[0]:
            options = sorted((q for q in lefts[:used] if place[q] <= place[i] and q != j), key=lambda q: -dp[q])
            j = next((q for q in options if feasible(x[i], t[i], x[q : q + 1], t[q : q + 1], b)[0]), -1)
            if j < 0:
                return
        if p.search == "literal":
            c = dp[j] * exp(-p.beta * (t[i] - t[0])) + s[i] * exp(-p.beta * (t[i] - t[0]))
        else:
            c = dp[j] + s[i] * exp(-p.beta * (t[i] - t[j]))
        if c > dp[i] + TIE:
            dp[i], prev[i] = c, j

    def solve(lo: int, hi: int) -> None:
        if hi - lo < 2:
            return
        mid = (lo + hi) // 2
        solve(lo, mid)
        lefts = sorted(range(lo, mid), key=lambda q: (a[q], q))
        keys = [a[q] for q in lefts]
        used = 0
        for i in sorted(range(mid, hi), key=lambda q: (a[q], q)):
            upto = bisect.bisect_right(keys, a[i] + EDGE)
            for q in lefts[used:upto]:
                tree.update(place[q], dp[q], q)
                if stats is not None:
                    stats["updates"] = stats.get("updates", 0) + 1
            used = max(used, upto)
            offer(i, lefts, used)
        tree.clear()
        solve(mid, hi)

    solve(0, n)
    return dp, prev


def best_anchor(x, t, s, b: SpeedBounds, p: Params, last: np.ndarray | None = None) -> int | None:
    """Index in the window of the row that vouches for the leaving row 0 (None if there is none).

    successor: first row of the best path over the later rows; terminal: last row of the best
    path over the whole window."""
    first = 1 if p.anchor == "successor" else 0
    good = np.flatnonzero(np.isfinite(x).all(axis=1))
    good = good[good >= first]
    if len(good) == 0:
        return None
    if p.search == "direct":
        dp, prev, keep = path_dp(x[good], t[good], s[good], b, p)
    else:
        dp, prev = tree_path(x[good], t[good], s[good], b, p)
        keep = trace(dp, prev, p)
    on = good[keep]
    if p.anchor == "successor":
        return int(on[0])
    return int(on[-1]) if on[-1] > 0 else None


def window_anchors(x: np.ndarray, t: np.ndarray, b: SpeedBounds, p: Params, extra: np.ndarray | None = None, w_stats: float = 1.0, block: int = 8192) -> tuple[np.ndarray, np.ndarray]:
    """For every row the anchor's row number (-1: none) and its own score, by direct search.

    The windows of a block of rows are searched side by side: a step of the dynamic program is
    one array operation over all of them.  Equals `best_anchor` on each window."""
    n, w = len(t), p.window
    anchor, own_score = np.full(n, -1, np.int64), np.zeros(n)
    first, beta = (1 if p.anchor == "successor" else 0), (p.beta if p.soft else 0.0)
    for lo in range(0, n, block):
        og = np.arange(lo, min(n, lo + block))
        at = og[:, None] + np.arange(w)
        inside = at < n
        at = np.minimum(at, n - 1)
        xs, ts = x[at], (at.astype(float) if p.gap == "index" else t[at])
        real = t[at]
        ok = np.isfinite(xs) & inside[:, :, None]
        count = np.maximum(ok.sum(axis=1), 1)
        mu = np.where(ok, xs, 0).sum(axis=1) / count
        sd = np.sqrt(np.where(ok, (xs - mu[:, None, :]) ** 2, 0).sum(axis=1) / count)
        z = np.where(sd[:, None, :] > 0, (np.nan_to_num(xs) - mu[:, None, :]) / np.where(sd > 0, sd, 1)[:, None, :], 0.0)
        s = np.round(np.exp(-p.alpha * (z[:, :, 0] if p.kind == "signed_z" else np.sqrt((z**2).sum(axis=2)))), 12)
        if extra is not None:
            s = w_stats * s + (1 - w_stats) * extra[at]
        own_score[og] = s[:, 0]
        good, own = ok.all(axis=2), s if p.soft else np.ones_like(s)
        dp, root = np.full(s.shape, -np.inf), np.tile(np.arange(w), (len(og), 1))
        for k in range(first, w):
            best, start, left = own[:, k].copy(), np.full(len(og), k), np.full(len(og), p.k or w)
            for j in range(k - 1, first - 1, -1):
                dt = real[:, k] - real[:, j]
                later, d = dt > 0, xs[:, k] - xs[:, j]
                dt = np.where(later, dt, 1.0)
                with np.errstate(invalid="ignore"):
                    if b.mode == "per_dim":
                        v = d / dt[:, None]
                        fits = ((v >= b.lo - EDGE) & (v <= b.hi + EDGE)).all(axis=1)
                    else:
                        v = (d[:, 0] if b.mode == "signed" else np.sqrt((d**2).sum(axis=1))) / dt
                        fits = (v >= b.lo - EDGE) & (v <= b.hi + EDGE)
                can = later & fits & good[:, j] & good[:, k] & (left > 0)
                c = dp[:, j] + own[:, k] * np.exp(-beta * (ts[:, k] - ts[:, j]))
                better = can & (c > best + TIE)
                best, start, left = np.where(better, c, best), np.where(better, root[:, j], start), left - can
            dp[:, k], root[:, k] = np.where(good[:, k], best, -np.inf), start
        top = dp.max(axis=1)
        end = (dp >= top[:, None] - TIE).argmax(axis=1)
        found = root[np.arange(len(og)), end] if p.anchor == "successor" else end
        none = ~np.isfinite(top) | (found == 0 if p.anchor == "terminal" else False)
        anchor[og] = np.where(none, -1, og + found)
    return anchor, own_score


#: Two choices nearer than this are left to the search window by window, which breaks ties by its order of work.
CLOSE = 1e-13


def _left_parts(i: int, lo: int, hi: int) -> list[tuple[int, int]]:
    """The row ranges that divide and conquer over lo to hi offers to row i, in its order."""
    parts = []
    while hi - lo > 1:
        mid = (lo + hi) // 2
        if i < mid:
            hi = mid
        else:
            parts.append((lo, mid))
            lo = mid
    return parts


def window_anchors_tree(x: np.ndarray, t: np.ndarray, b: SpeedBounds, p: Params, extra: np.ndarray | None = None, w_stats: float = 1.0, block: int = 8192) -> tuple[np.ndarray, np.ndarray, np.ndarray]:
    """For every row the anchor's row number (-1: none), its own score and whether both hold, by tree search.

    The windows of a block of rows are searched side by side, as in `window_anchors`.  They equal
    `best_anchor` with search `tree` or `literal` where the flag is set; it is not for shortened
    windows, windows with missing values and windows in which two choices are closer than CLOSE."""
    n, w = len(t), p.window
    anchor, own_score, sure = np.full(n, -1, np.int64), np.zeros(n), np.zeros(n, bool)
    first = 1 if p.anchor == "successor" else 0
    parts = {i: _left_parts(i, first, w) for i in range(first, w)}
    for lo in range(0, n - w + 1, block):
        og = np.arange(lo, min(n - w + 1, lo + block))
        at = og[:, None] + np.arange(w)
        xs, ts = x[at], t[at]
        certain, rows = np.isfinite(xs).all(axis=(1, 2)), np.arange(len(og))
        xs = np.where(certain[:, None, None], xs, 0.0)
        mu = xs.sum(axis=1) / w
        sd = np.sqrt(((xs - mu[:, None, :]) ** 2).sum(axis=1) / w)
        z = np.where(sd[:, None, :] > 0, (xs - mu[:, None, :]) / np.where(sd > 0, sd, 1)[:, None, :], 0.0)
        s = np.round(np.exp(-p.alpha * (z[:, :, 0] if p.kind == "signed_z" else np.sqrt((z**2).sum(axis=2)))), 12)
        if extra is not None:
            s = w_stats * s + (1 - w_stats) * extra[at]
        a, bb = surrogates(xs.reshape(-1, x.shape[1]), ts.ravel(), b)
        a, bb = a.reshape(ts.shape), bb.reshape(ts.shape)
        dp, root = s.astype(float), np.tile(np.arange(w), (len(og), 1))
        for i in range(first, w):
            for left, mid in parts[i]:
                q = slice(left, mid)
                dt = ts[:, i, None] - ts[:, q]
                fits = dt > 0
                d, gap = xs[:, i, None, :] - xs[:, q], np.where(fits, dt, 1.0)
                if b.mode == "per_dim":
                    v = d / gap[:, :, None]
                    fits &= ((v >= b.lo - EDGE) & (v <= b.hi + EDGE)).all(axis=2)
                else:
                    v = (d[:, :, 0] if b.mode == "signed" else np.sqrt((d**2).sum(axis=2))) / gap
                    fits &= (v >= b.lo - EDGE) & (v <= b.hi + EDGE)
                fits &= (a[:, q] <= a[:, i, None] + EDGE) & (bb[:, q] >= bb[:, i, None])
                value = np.where(fits, dp[:, q], -np.inf)
                j = value.argmax(axis=1)
                top = value[rows, j]
                some = np.isfinite(top)
                certain &= ~some | ((value >= top[:, None] - CLOSE).sum(axis=1) == 1)
                j = j + left
                if p.search == "literal":
                    fade = np.exp(-p.beta * (ts[:, i] - ts[:, first]))
                    c = top * fade + s[:, i] * fade
                else:
                    c = top + s[:, i] * np.exp(-p.beta * (ts[:, i] - ts[rows, j]))
                certain &= ~some | (np.abs(np.where(some, c, 0.0) - dp[:, i] - TIE) > CLOSE)
                better = some & (c > dp[:, i] + TIE)
                dp[:, i], root[:, i] = np.where(better, c, dp[:, i]), np.where(better, root[rows, j], root[:, i])
        dp[:, :first] = -np.inf
        top = dp.max(axis=1)
        certain &= (np.abs(dp - (top[:, None] - TIE)) > CLOSE).all(axis=1)
        end = (dp >= top[:, None] - TIE).argmax(axis=1)
        found = root[rows, end] if p.anchor == "successor" else end
        anchor[og], own_score[og], sure[og] = np.where(found == 0, -1, og + found), s[:, 0], certain
    return anchor, own_score, sure


def egress_chain(x: np.ndarray, t: np.ndarray, anchor: np.ndarray, b: SpeedBounds) -> tuple[np.ndarray, np.ndarray]:
    """Cleaned rows and change flags, given every row's anchor: one pass from the first row on."""
    n, out, changed = len(t), x.copy(), np.zeros(len(t), bool)
    if x.shape[1] == 1 and b.mode == "signed" and np.isfinite(x).all():
        v, tt, aa, lo, hi = x[:, 0].tolist(), t.tolist(), anchor.tolist(), b.lo, b.hi
        clean = [0.0] * n
        for i in range(n):
            a, low, high = aa[i], -np.inf, np.inf
            if i:
                dt = tt[i] - tt[i - 1]
                low, high = clean[i - 1] + lo * dt if dt else clean[i - 1], clean[i - 1] + hi * dt if dt else clean[i - 1]
            if a >= 0:
                dn = tt[a] - tt[i]
                low, high = max(low, v[a] - hi * dn if dn else v[a]), min(high, v[a] - lo * dn if dn else v[a])
            if low - EDGE <= v[i] <= high + EDGE:
                clean[i] = v[i]
            elif i == 0 or a < 0:
                clean[i], changed[i] = min(max(v[i], low), high), True
            else:
                clean[i], changed[i] = clean[i - 1] + ((tt[i] - tt[i - 1]) / (tt[a] - tt[i - 1]) if tt[a] > tt[i - 1] else 0.0) * (v[a] - clean[i - 1]), True
        return np.array(clean)[:, None] if n else out, changed
    for i in range(n):
        a = int(anchor[i])
        out[i], changed[i] = egress(out[i - 1] if i else None, t[i - 1] if i else None, x[i], t[i], x[a] if a >= 0 else None, t[a] if a >= 0 else None, b)
    return out, changed


def box(prev_x, dt_prev, next_x, dt_next, b: SpeedBounds):
    """Component-wise interval for a row from its neighbours' speed cones (None: no neighbour)."""
    d = len(prev_x if prev_x is not None else next_x)
    lo, hi = np.full(d, -np.inf), np.full(d, np.inf)
    v_lo = -b.hi if b.mode == "norm" else b.lo
    reach = lambda v, dt: v * dt if dt else 0.0  # noqa: E731  no way in no time, even without a bound
    if prev_x is not None:
        lo, hi = np.maximum(lo, prev_x + reach(v_lo, dt_prev)), np.minimum(hi, prev_x + reach(b.hi, dt_prev))
    if next_x is not None:
        lo, hi = np.maximum(lo, next_x - reach(b.hi, dt_next)), np.minimum(hi, next_x - reach(v_lo, dt_next))
    return lo, hi


def egress(prev_x, prev_t, row_x, row_t, anchor_x, anchor_t, b: SpeedBounds):
    """Value of the row that leaves the window, and whether it was changed."""
    if prev_x is None and anchor_x is None:
        return row_x, bool(~np.isfinite(row_x).all())
    lo, hi = box(prev_x, row_t - prev_t if prev_x is not None else 0, anchor_x, anchor_t - row_t if anchor_x is not None else 0, b)
    if np.isfinite(row_x).all() and (row_x >= lo - EDGE).all() and (row_x <= hi + EDGE).all():
        return row_x, False
    if prev_x is None:
        return (np.clip(row_x, lo, hi) if np.isfinite(row_x).all() else anchor_x), True
    if anchor_x is None:
        return (np.clip(row_x, lo, hi) if np.isfinite(row_x).all() else prev_x), True
    return prev_x + ((row_t - prev_t) / (anchor_t - prev_t) if anchor_t > prev_t else 0.0) * (anchor_x - prev_x), True


def interpolate(x: np.ndarray, t: np.ndarray, keep: np.ndarray, edge_policy: str = "hold") -> np.ndarray:
    """Rows off the path lie on the line between their kept neighbours in time."""
    out = x.copy()
    at = np.flatnonzero(keep)
    if len(at):
        for d in range(x.shape[1]):
            out[~keep, d] = np.interp(t[~keep], t[at], x[at, d])
        if edge_policy == "keep":
            out[: at[0]], out[at[-1] + 1 :] = x[: at[0]], x[at[-1] + 1 :]
    return out


def dtw(a: np.ndarray, b: np.ndarray, band: int | None = None) -> float:
    """Dynamic time warping distance with absolute costs, optionally inside a band."""
    n, m = len(a), len(b)
    w = max(band if band is not None else max(n, m), abs(n - m))
    before = np.full(m + 1, np.inf)
    before[0] = 0
    for i in range(1, n + 1):
        row = np.full(m + 1, np.inf)
        lo, hi = max(1, i - w), min(m, i + w)
        for j in range(lo, hi + 1):
            row[j] = abs(a[i - 1] - b[j - 1]) + min(before[j], before[j - 1], row[j - 1])
        before = row
    return float(before[m])
