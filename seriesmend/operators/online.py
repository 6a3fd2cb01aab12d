"""Online cleaning replayed on a table: an anchor per row, then one chain over rows."""

from __future__ import annotations

import numpy as np
import pyarrow as pa
from pyspark.sql import DataFrame, Window
from pyspark.sql import functions as F

from ..functions import expressions as E
from ..kernels import paths
from ..model import Params, SpeedBounds
from .batch import arrays, clean_batch, cleaned_table, limited, own_bounds, per_series


def replay(x: np.ndarray, t: np.ndarray, b: SpeedBounds, p: Params, extra: np.ndarray | None = None, w_stats: float = 1.0):
    """x_clean, changed of the egress method; windows shrink at the end of the series.

    extra: a causal score per row, mixed into the window's statistical score."""
    anchor, total = find_anchors(x, t, b, p, extra, w_stats)
    out, changed = paths.egress_chain(x, t, anchor, b)
    return out, changed, total


def find_anchors(x: np.ndarray, t: np.ndarray, b: SpeedBounds, p: Params, extra: np.ndarray | None = None, w_stats: float = 1.0) -> tuple[np.ndarray, np.ndarray]:
    """Every row's anchor (row number, -1: none) and own score: all windows at once by the direct
    and the tree search (but for windows with close choices), window by window by the others."""
    complete = np.isfinite(x).all()
    if p.search == "direct" and p.on_break == "single_root" and (p.max_lookback is None or p.max_lookback >= p.window) and (p.gap == "time" or complete):
        return paths.window_anchors(x, t, b, p, extra, w_stats)
    n = len(t)
    anchor, total, sure = np.full(n, -1, np.int64), np.zeros(n), np.zeros(n, bool)
    if p.search in ("tree", "literal") and p.on_break == "single_root":
        anchor, total, sure = paths.window_anchors_tree(x, t, b, p, extra, w_stats)
    for og in np.flatnonzero(~sure).tolist():
        hi = min(n, og + p.window)
        xs = x[og:hi]
        s = paths.scores(np.nan_to_num(xs), *paths.moments(xs), p.alpha, p.kind)
        if extra is not None:
            s = w_stats * s + (1 - w_stats) * extra[og:hi]
        total[og] = s[0]
        a = paths.best_anchor(xs, t[og:hi], s, b, p)
        anchor[og] = -1 if a is None else og + a
    return anchor, total


def clean_stream_batch(df: DataFrame, b: SpeedBounds, p: Params = Params(), limits: DataFrame | None = None) -> DataFrame:
    """The online method over whole series (search `direct`, `tree`, `literal` or `envelope`).

    limits: bounds per series (series_id, lo, hi), which replace those of b."""

    def clean_one(table: pa.Table) -> pa.Table:
        table, t_us, x = arrays(table)
        bounds = own_bounds(table, b, x.shape[1])
        out, changed, s = replay(x, paths.steps(t_us, bounds), bounds, p)
        return cleaned_table(table, x, out, changed, s)

    return per_series(limited(df, limits), clean_one)


def per_dimension(df: DataFrame, method) -> DataFrame:
    """Run a one-dimensional method on every dimension and merge the results."""
    name = F.concat(F.col("series_id"), F.format_string("#%06d", "dim")).alias("series_id")
    cell = df.select("series_id", "t", F.posexplode("x").alias("dim", "v")).select(name, "t", F.array("v").alias("x"))
    done = method(cell).select(F.regexp_replace("series_id", "#[0-9]{6}$", "").alias("series_id"), "t", F.right("series_id", F.lit(6)).cast("int").alias("dim"), F.col("x")[0].alias("v"), F.col("x_clean")[0].alias("c"), "is_dirty")
    rows = done.groupBy("series_id", "t").agg(F.sort_array(F.collect_list(F.struct("dim", "v", "c"))).alias("r"), F.bool_or("is_dirty").alias("is_dirty"))
    return rows.select("series_id", "t", F.col("r.v").alias("x"), F.col("r.c").alias("x_clean"), "is_dirty", *[F.lit(None).cast(k).alias(n) for n, k in (("score", "double"), ("dp", "double"), ("prev", "int"))])


def anchors(df: DataFrame, b: SpeedBounds, p: Params = Params(), limits: DataFrame | None = None) -> DataFrame:
    """series_id, t, anchor_t: for every row, the row of its window that vouches for it (null: none)."""

    def find(table: pa.Table) -> pa.Table:
        table, t_us, x = arrays(table)
        bounds = own_bounds(table, b, x.shape[1])
        at, _ = find_anchors(x, paths.steps(t_us, bounds), bounds, p)
        out = [int(t_us[a]) if a >= 0 else None for a in at]
        return pa.table({"series_id": table.column("series_id"), "t": table.column("t"), "anchor_t": pa.array(out, pa.timestamp("us", "UTC"))})

    return per_series(limited(df, limits), find, "series_id string, t timestamp, anchor_t timestamp")


def surrogate_keys(df: DataFrame, b: SpeedBounds, block: int = 64, unit_s: float = 86400.0, alpha: float = 0.01, beta: float = 0.1, which: str = "repaired") -> DataFrame:
    """block, i, a, b, b_rank, c of every row: the two projections, the rank of the second, and
    the block's soft score decayed by the time from the block's first row.

    which: `repaired` (norm bounds lose no feasible pair) or `printed`."""
    w = Window.partitionBy("series_id").orderBy("t")
    d = df.withColumn("i", F.row_number().over(w) - 1).withColumn("block", F.floor(F.col("i") / block))
    own = Window.partitionBy("series_id", "block")
    u = F.unix_micros("t") / (1e6 * unit_s)
    if which == "repaired":
        d = d.withColumn("a", F.array_max("x") + b.hi * u).withColumn("b", F.array_min("x") - b.hi * u)
    else:
        d = d.withColumn("a", F.array_max("x") - b.lo * u).withColumn("b", F.array_min("x") - b.hi * u)
    dims = F.transform("x", lambda v, i: F.struct(i.alias("dim"), v.alias("v")))
    m = d.select("series_id", "block", F.explode(dims).alias("c")).groupBy("series_id", "block", "c.dim").agg(F.avg("c.v").alias("mu"), F.stddev_pop("c.v").alias("sd"))
    m = m.groupBy("series_id", "block").agg(F.sort_array(F.collect_list(F.struct("dim", "mu", "sd"))).alias("m")).select("series_id", "block", F.col("m.mu").alias("mu"), F.col("m.sd").alias("sd"))
    gap = u - F.min(u).over(own)
    d = d.withColumn("gap", gap).join(m, ["series_id", "block"])
    c = E.soft_score(F.col("x"), F.col("mu"), F.col("sd"), alpha) * E.decay(F.col("gap"), beta)
    return d.select("series_id", "block", "i", "a", "b", F.dense_rank().over(own.orderBy(F.desc("b"))).alias("b_rank"), c.alias("c"))


def clean_auto(df: DataFrame, b: SpeedBounds, p: Params = Params(), online: bool = True, dims: int | None = None, limits: DataFrame | None = None) -> DataFrame:
    """Batch offline; online the plain method for one dimension and the causal one for more.

    dims: the number of dimensions, where known; otherwise one row is read."""
    if not online:
        return clean_batch(df, b, p, limits)
    if dims is None:
        first = df.select(F.size("x")).first()
        dims = first[0] if first else 1
    if dims < 2:
        return clean_stream_batch(df, b, p, limits)
    from .causal import clean_causal, train

    return clean_causal(df, b, train(df), p, limits=limits)
