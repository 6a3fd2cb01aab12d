"""Column expressions (JVM only): scores, decay, speed tests, projections, noise numbers."""

from __future__ import annotations

from math import inf

from pyspark.sql import Column
from pyspark.sql import functions as F

from ..model import EDGE, SpeedBounds


def soft_score(x: Column, mu: Column, sd: Column, alpha: float, kind: str = "abs") -> Column:
    """exp(-alpha * |z|) over all dimensions; constant dimensions contribute nothing."""
    dev = F.zip_with(x, F.arrays_zip(mu.alias("mu"), sd.alias("sd")), lambda v, m: F.when(m["sd"] > 0, (v - m["mu"]) / m["sd"]).otherwise(0.0))
    if kind == "signed_z":
        return F.round(F.exp(-alpha * dev[0]), 12)
    return F.round(F.exp(-alpha * F.sqrt(F.aggregate(dev, F.lit(0.0), lambda a, z: a + z * z))), 12)


def decay(gap: Column, beta: float) -> Column:
    return F.exp(-beta * gap)


def gap(ti: Column, tj: Column, unit_s: float) -> Column:
    """Time from tj to ti in units."""
    return (F.unix_micros(ti) - F.unix_micros(tj)) / (1e6 * unit_s)


def distance(xi: Column, xj: Column) -> Column:
    """Euclidean distance of two rows."""
    return F.sqrt(F.aggregate(F.zip_with(xi, xj, lambda a, b: (a - b) * (a - b)), F.lit(0.0), lambda s, v: s + v))


def speed(xi: Column, ti: Column, xj: Column, tj: Column, unit_s: float, mode: str = "signed") -> Column:
    """Speed from row j to row i; null for rows at the same time."""
    dt = F.nullif(gap(ti, tj, unit_s), F.lit(0.0))
    return (xi[0] - xj[0]) / dt if mode == "signed" else distance(xi, xj) / dt


def in_bounds(v: Column, b: SpeedBounds, lo: Column | None = None, hi: Column | None = None) -> Column:
    """Whether a speed keeps the bounds (given as columns where they differ by series)."""
    ok = v.isNotNull()
    if lo is not None or b.lo != -inf:
        ok = ok & (v >= (F.lit(b.lo) if lo is None else lo) - EDGE)
    if hi is not None or b.hi != inf:
        ok = ok & (v <= (F.lit(b.hi) if hi is None else hi) + EDGE)
    return F.coalesce(ok, F.lit(False))


def feasible(xi: Column, ti: Column, xj: Column, tj: Column, b: SpeedBounds, lo: Column | None = None, hi: Column | None = None) -> Column:
    """Whether row i may follow row j; rows at the same time never follow each other."""
    unit = b.unit or 1.0
    if b.mode == "per_dim":
        dt = F.nullif(gap(ti, tj, unit), F.lit(0.0))
        low, high = (F.lit(b.lo) if lo is None else lo) - EDGE, (F.lit(b.hi) if hi is None else hi) + EDGE
        return F.coalesce(F.forall(F.zip_with(xi, xj, lambda p, q: (p - q) / dt), lambda v: (v >= low) & (v <= high)), F.lit(False))
    return in_bounds(speed(xi, ti, xj, tj, unit, b.mode), b, lo, hi)


def box_low(prev: Column, dt_prev: Column, nxt: Column, dt_next: Column, b: SpeedBounds) -> Column:
    return F.greatest(prev + b.lo * dt_prev, nxt - b.hi * dt_next)


def box_high(prev: Column, dt_prev: Column, nxt: Column, dt_next: Column, b: SpeedBounds) -> Column:
    return F.least(prev + b.hi * dt_prev, nxt - b.lo * dt_next)


def causal_score(x: Column, forecast: Column, scale: Column) -> Column:
    """exp(-|residual|^2), residuals in units of scale; dimensions without a forecast (null) do not count."""
    r = F.zip_with(x, F.arrays_zip(forecast.alias("f"), scale.alias("s")), lambda v, m: F.coalesce((v - m["f"]) / F.nullif(m["s"], F.lit(0.0)), F.lit(0.0)))
    return F.exp(-F.aggregate(r, F.lit(0.0), lambda a, z: a + z * z))


def fused_score(stats: Column, causal: Column, w_stats: float = 0.5, w_causal: float | None = None) -> Column:
    w_causal = 1 - w_stats if w_causal is None else w_causal
    if abs(w_stats + w_causal - 1) > 1e-9:
        raise ValueError("weights must sum to 1")
    return w_stats * stats + w_causal * causal


def uniform(*parts: Column) -> Column:
    """A number in (0, 1) from the first eight hex digits of the MD5 of the parts."""
    return (F.conv(F.substring(F.md5(F.concat_ws("|", *[p.cast("string") for p in parts])), 1, 8), 16, 10).cast("double") + 0.5) / 4294967296.0


def gaussian(*parts: Column) -> Column:
    """A standard normal number from two such numbers (Box and Muller)."""
    return F.sqrt(-2.0 * F.log(uniform(*parts, F.lit("a")))) * F.cos(2.0 * 3.141592653589793 * uniform(*parts, F.lit("b")))
