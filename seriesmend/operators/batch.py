"""Offline cleaning: moments, scores, predecessor lists, path search and repair."""

from __future__ import annotations

from math import inf

import numpy as np
import pyarrow as pa
from pyspark.sql import Column, DataFrame, Window
from pyspark.sql import functions as F

from ..functions import expressions as E
from ..kernels import paths
from ..model import CLEANED, Params, SpeedBounds


def global_moments(df: DataFrame) -> DataFrame:
    """series_id, mu, sd, n: per-dimension mean and population deviation.

    Partial sums per series and dimension are combined before the shuffle."""
    cell = df.select("series_id", F.posexplode("x").alias("dim", "v")).where("v IS NOT NULL AND NOT isnan(v)")
    per = cell.groupBy("series_id", "dim").agg(F.avg("v").alias("mu"), F.stddev_pop("v").alias("sd"), F.count("*").alias("n"))
    rows = per.groupBy("series_id").agg(F.sort_array(F.collect_list(F.struct("dim", "mu", "sd", "n"))).alias("m"))
    return rows.select("series_id", F.col("m.mu").alias("mu"), F.col("m.sd").alias("sd"), F.array_max("m.n").alias("n"))


def local_moments(df: DataFrame, window: int = 10, dim: int = 0) -> DataFrame:
    """Rows with mean and deviation of the window that starts at them."""
    w = Window.partitionBy("series_id").orderBy("t").rowsBetween(0, window - 1)
    v = F.col("x")[dim]
    return df.select("series_id", "t", "x", F.avg(v).over(w).alias("mu"), F.stddev_pop(v).over(w).alias("sd"))


def with_score(df: DataFrame, alpha: float = 0.01, kind: str = "abs") -> DataFrame:
    """Rows with their soft score by global moments (joined by series; Spark broadcasts them
    when it finds them small)."""
    return df.join(global_moments(df), "series_id").withColumn("score", E.soft_score(F.col("x"), F.col("mu"), F.col("sd"), alpha, kind)).drop("mu", "sd", "n")


def steps_taken(df: DataFrame, unit_s: float, mode: str) -> DataFrame:
    """series_id, v: speed of every step between adjacent rows (rows at the same time left out)."""
    w = Window.partitionBy("series_id").orderBy("t")
    v = df.withColumn("px", F.lag("x").over(w)).withColumn("pt", F.lag("t").over(w)).where("px IS NOT NULL AND t > pt")
    return v.select("series_id", E.speed(F.col("x"), F.col("t"), F.col("px"), F.col("pt"), unit_s, mode).alias("v"))


def estimate_bounds(df: DataFrame, lo: float = 0.0, hi: float = 0.95, unit_s: float = 1.0, mode: str = "signed", exact: bool = True) -> DataFrame:
    """series_id, vmin, vmax: quantiles of adjacent speeds, exact or by sketch."""
    q = (lambda p: F.percentile("v", F.lit(p))) if exact else (lambda p: F.percentile_approx("v", p, 10000))
    return steps_taken(df, unit_s, mode).groupBy("series_id").agg(q(lo).alias("vmin"), q(hi).alias("vmax"))


def robust_bounds(df: DataFrame, unit_s: float, mode: str = "signed", c: float = 3.0, exact: bool = False) -> DataFrame:
    """series_id, lo, hi per series from the rows as they are, dirty ones included: c times the
    median size of a step.  As long as most steps join two clean rows, the median is one of
    theirs.  A row per series; no driver action."""
    v = steps_taken(df, unit_s, mode).select("series_id", F.abs("v").alias("v"))
    mid = F.percentile("v", F.lit(0.5)) if exact else F.percentile_approx("v", 0.5, 10000)
    top = (F.lit(c) * mid).alias("hi")
    return v.groupBy("series_id").agg(top).select("series_id", (F.lit(0.0) if mode == "norm" else -F.col("hi")).alias("lo"), "hi")


def limited(df: DataFrame, limits: DataFrame | None) -> DataFrame:
    """Rows with the bounds of their series (columns lo, hi), as the cleaners take them."""
    return df if limits is None else df.join(limits.select("series_id", "lo", "hi"), "series_id", "left")


def bounds_of(df: DataFrame, hi: float = 0.95, mode: str | None = None) -> SpeedBounds:
    """One pair of bounds for all series, from approximate quantiles of adjacent speeds in
    steps (one driver action; `robust_bounds` needs none)."""
    w = Window.partitionBy("series_id").orderBy("t")
    d = df.withColumn("px", F.lag("x").over(w)).where("px IS NOT NULL")
    v = F.when(F.size("x") > 1, E.distance(F.col("x"), F.col("px"))).otherwise(F.abs(F.col("x")[0] - F.col("px")[0])) if mode is None else E.distance(F.col("x"), F.col("px")) if mode == "norm" else F.abs(F.col("x")[0] - F.col("px")[0])
    top, d_max = d.agg(F.percentile_approx(v, hi, 10000), F.max(F.size("x"))).first()
    mode = mode or ("norm" if (d_max or 1) > 1 else "signed")
    top = float(top) if top is not None and np.isfinite(top) else inf
    return SpeedBounds(0.0 if mode == "norm" else -top, top, mode)


def adjacent_speeds(df: DataFrame, b: SpeedBounds) -> DataFrame:
    w = Window.partitionBy("series_id").orderBy("t")
    d = df.withColumn("px", F.lag("x").over(w)).withColumn("pt", F.lag("t").over(w)).where("px IS NOT NULL AND t > pt")
    v = E.speed(F.col("x"), F.col("t"), F.col("px"), F.col("pt"), b.unit or 1.0, b.mode)
    return d.select("series_id", "t", v.alias("speed"), E.in_bounds(v, b).alias("ok"))


def dag_edges(df: DataFrame, b: SpeedBounds, alpha: float = 0.01, beta: float = 0.1, max_gap: float | None = None) -> DataFrame:
    """series_id, j, i, gap, weight of every feasible pair (small series; with max_gap, in
    units, the pairs come from an equi-join on time buckets)."""
    unit = b.unit or 1.0
    w = Window.partitionBy("series_id").orderBy("t")
    rows = with_score(df, alpha).withColumn("i", F.row_number().over(w))
    left = rows.select("series_id", F.col("i").alias("j"), F.col("t").alias("tj"), F.col("x").alias("xj"))
    if max_gap is None:
        pairs = rows.join(left, "series_id").where("j < i")
    else:
        bucket = lambda c: F.floor(F.unix_micros(c) / (1e6 * unit * max_gap))
        left = left.withColumn("bucket", F.explode(F.array(bucket(F.col("tj")), bucket(F.col("tj")) + 1)))
        pairs = rows.withColumn("bucket", bucket(F.col("t"))).join(left, ["series_id", "bucket"]).where("j < i")
    gap = (F.unix_micros("t") - F.unix_micros("tj")) / (1e6 * unit)
    pairs = pairs.withColumn("gap", gap).where(E.feasible(F.col("x"), F.col("t"), F.col("xj"), F.col("tj"), b))
    if max_gap is not None:
        pairs = pairs.where(F.col("gap") <= max_gap)
    return pairs.select("series_id", "j", "i", "gap", (F.col("score") * E.decay(F.col("gap"), beta)).alias("weight"))


def pruned_predecessors(df: DataFrame, b: SpeedBounds, k: int = 5, lookback: int = 64, limits: DataFrame | None = None) -> DataFrame:
    """series_id, t, i, preds: row numbers of the k nearest feasible earlier rows within the
    look-back, nearest first; array expressions over a row frame, no Python."""
    w = Window.partitionBy("series_id").orderBy("t")
    rows = limited(df, limits).withColumn("i", F.row_number().over(w)).withColumn("past", F.collect_list(F.struct("i", "t", "x")).over(w.rowsBetween(-lookback, -1)))
    own = (None, None) if limits is None else (F.col("lo"), F.col("hi"))
    ok = F.filter(F.reverse("past"), lambda p: E.feasible(F.col("x"), F.col("t"), p["x"], p["t"], b, *own))
    return rows.select("series_id", "t", "i", F.slice(F.transform(ok, lambda p: p["i"]), 1, k).alias("preds"))


# ---- grouped kernels ----


def matrix(column: pa.ChunkedArray) -> np.ndarray:
    """A list column as a matrix; missing rows and values are NaN."""
    rows = column.combine_chunks() if isinstance(column, pa.ChunkedArray) else column
    if len(rows) == 0:
        return np.zeros((0, 1))
    sizes = rows.value_lengths().fill_null(0).to_numpy()
    d = int(sizes.max()) or 1
    if (sizes == d).all():
        return rows.flatten().cast(pa.float64()).to_numpy(zero_copy_only=False).reshape(len(rows), d).astype(float)
    return np.array([[np.nan if v is None else v for v in r] if r is not None and len(r) == d else [np.nan] * d for r in rows.to_pylist()], float).reshape(len(rows), d)


def as_lists(m: np.ndarray) -> pa.Array:
    """A matrix as a list column."""
    return pa.ListArray.from_arrays(pa.array(np.arange(len(m) + 1) * m.shape[1], pa.int32()), pa.array(np.ascontiguousarray(m, float).ravel()))


def arrays(table: pa.Table):
    """A group's rows in time order: sorted table, t in microseconds, x as a matrix with NaN."""
    t = table.column("t").cast(pa.timestamp("us", "UTC")).cast(pa.int64()).to_numpy()
    table = table.take(pa.array(np.argsort(t, kind="stable")))
    return table, np.sort(t, kind="stable"), matrix(table.column("x"))


def own_bounds(table: pa.Table, b: SpeedBounds, d: int) -> SpeedBounds:
    """The bounds of the group's series: its columns lo, hi, or else the ones given."""
    if "lo" in table.column_names:
        lo, hi = table.column("lo")[0].as_py(), table.column("hi")[0].as_py()
        b = b.with_limits(-inf if lo is None else lo, inf if hi is None else hi)
    return b.for_dims(d)


def cleaned_table(table: pa.Table, x: np.ndarray, clean: np.ndarray, dirty: np.ndarray, s=None, dp=None, prev=None) -> pa.Table:
    n = len(x)
    nan = np.full(n, np.nan)
    return pa.table({
        "series_id": table.column("series_id"), "t": table.column("t"), "x": table.column("x").cast(pa.list_(pa.float64())), "x_clean": as_lists(clean), "is_dirty": pa.array(dirty.astype(bool)),
        "score": pa.array(nan if s is None else s), "dp": pa.array(nan if dp is None else dp), "prev": pa.array(np.arange(n) if prev is None else prev, pa.int32()),
    })


def _groups(batches):
    """Whole series, as Arrow tables, from batches that are sorted by series."""
    held: list[pa.RecordBatch] = []
    for batch in batches:
        if batch.num_rows == 0:
            continue
        ids = batch.column(0).dictionary_encode("encode").indices.to_numpy()
        cuts = [0, *(np.flatnonzero(np.diff(ids)) + 1).tolist(), batch.num_rows]
        for lo, hi in zip(cuts, cuts[1:], strict=False):
            part = batch.slice(lo, hi - lo)
            if held and held[-1].column(0)[0].as_py() != part.column(0)[0].as_py():
                yield pa.Table.from_batches(held)
                held = []
            held.append(part)
    if held:
        yield pa.Table.from_batches(held)


def per_series(df: DataFrame, clean_one, schema: str = CLEANED, *extra: str, rows_out: int = 20_000) -> DataFrame:
    """One shuffle by series; clean_one sees one series at a time as an Arrow table.

    Rows are sorted by series and time before they reach Python, so a task goes through many
    short series in one stream and results leave in batches, without a round trip a series.  Ids,
    times and values are cast to the types of SERIES, so that neither names of other types nor
    arrays declared without nulls reach the kernels."""
    cols = [F.col("series_id").cast("string").alias("series_id"), F.col("t").cast("timestamp").alias("t"), F.col("x").cast("array<double>").alias("x")]
    cols += [F.col(c).cast("double").alias(c) for c in ("lo", "hi") if c in df.columns] + [F.col(c) for c in extra]

    def run(batches):
        done, size = [], 0
        for table in _groups(batches):
            out = clean_one(table)
            done.append(out)
            size += out.num_rows
            if size >= rows_out:
                yield from pa.concat_tables(done).combine_chunks().to_batches(max_chunksize=rows_out)
                done, size = [], 0
        if done:
            yield from pa.concat_tables(done).combine_chunks().to_batches(max_chunksize=rows_out)

    return df.select(*cols).repartition("series_id").sortWithinPartitions("series_id", "t").mapInArrow(run, schema)


def batch_kernel(b: SpeedBounds, p: Params):
    def clean_one(table: pa.Table) -> pa.Table:
        table, t_us, x = arrays(table)
        bounds = own_bounds(table, b, x.shape[1])
        t = paths.steps(t_us, bounds)
        s = paths.scores(x, *paths.moments(x), p.alpha, p.kind)
        if p.accel is not None:
            keep, dp, prev = paths.path_accel(x, t, s, bounds, p), None, None
        else:
            dp, prev, keep = paths.path_dp(x, t, s, bounds, p)
        return cleaned_table(table, x, paths.interpolate(x, t, keep, p.edge_policy), ~keep, s, dp, prev)

    return clean_one


def clean_batch(df: DataFrame, b: SpeedBounds, p: Params = Params(), limits: DataFrame | None = None) -> DataFrame:
    """Every series cleaned by the K-pruned maximum-weight path (one task per series; see
    `chunked.clean_chunked` for series too long for one task).

    limits: bounds per series (series_id, lo, hi), which replace those of b."""
    return per_series(limited(df, limits), batch_kernel(b, p))


def path_exact(df: DataFrame, b: SpeedBounds, p: Params = Params(), solver: str = "bnb", limit: int = 24) -> DataFrame:
    """The integer program solved exactly; refuses series above the limit."""

    def clean_one(table: pa.Table) -> pa.Table:
        table, t_us, x = arrays(table)
        bounds = own_bounds(table, b, x.shape[1])
        t = paths.steps(t_us, bounds)
        s = paths.scores(x, *paths.moments(x), p.alpha, p.kind)
        keep = paths.exact_path(x, t, s, bounds, p.beta, solver, limit)
        return cleaned_table(table, x, paths.interpolate(x, t, keep, p.edge_policy), ~keep, s)

    return per_series(df, clean_one)


def ilp_model(edges: DataFrame, rows: DataFrame) -> DataFrame:
    """The integer program as a table: name, kind, objective of node, root and edge binaries.

    rows: series_id, i, score; edges as from dag_edges."""
    var = lambda kind, name, c: F.struct(F.lit(kind).alias("kind"), name.alias("name"), c.alias("objective"))
    nodes = rows.select("series_id", F.explode(F.array(var("node", F.concat(F.lit("b"), "i"), F.lit(0.0)), var("root", F.concat(F.lit("r"), "i"), F.col("score")))).alias("v"))
    links = edges.select("series_id", var("edge", F.concat_ws("_", F.lit("e"), "j", "i"), F.col("weight")).alias("v"))
    return nodes.unionByName(links).select("series_id", "v.*")


def ilp_constraints(edges: DataFrame, rows: DataFrame) -> DataFrame:
    """The conditions of the integer program, a row per condition and variable: series_id,
    condition, row (the node it speaks of, null for the whole), name, coefficient, sense, rhs.

    `root`: one root in all; `inflow`: a chosen node is the root or is entered once; `outflow`: a
    chosen node is left at most once."""
    node = lambda i: F.concat(F.lit("b"), i)
    term = lambda d, c, at, name, k, sense, rhs: d.select("series_id", F.lit(c).alias("condition"), at.cast("int").alias("row"), name.alias("name"), F.lit(k).alias("coefficient"), F.lit(sense).alias("sense"), F.lit(rhs).alias("rhs"))
    edge = F.concat_ws("_", F.lit("e"), "j", "i")
    i, j = F.col("i"), F.col("j")
    parts = [
        term(rows, "root", F.lit(None), F.concat(F.lit("r"), i), 1.0, "=", 1.0),
        term(rows, "inflow", i, F.concat(F.lit("r"), i), 1.0, "=", 0.0), term(rows, "inflow", i, node(i), -1.0, "=", 0.0), term(edges, "inflow", i, edge, 1.0, "=", 0.0),
        term(rows, "outflow", i, node(i), -1.0, "<=", 0.0), term(edges, "outflow", j, edge, 1.0, "<=", 0.0),
    ]
    out = parts[0]
    for q in parts[1:]:
        out = out.unionByName(q)
    return out


# ---- repair ----


def interpolate(df: DataFrame, keep: Column) -> DataFrame:
    """df with x_clean: rows off the path on the line between kept neighbours (window functions only)."""
    w = Window.partitionBy("series_id").orderBy("t")
    node = F.when(keep, F.struct("t", "x"))
    d = df.withColumn("_k", keep).withColumn("_p", F.last(node, ignorenulls=True).over(w.rowsBetween(Window.unboundedPreceding, 0))).withColumn("_n", F.first(node, ignorenulls=True).over(w.rowsBetween(0, Window.unboundedFollowing)))
    share = (F.unix_micros("t") - F.unix_micros("_p.t")) / F.nullif(F.unix_micros("_n.t") - F.unix_micros("_p.t"), F.lit(0))
    line = F.zip_with(F.col("_p.x"), F.col("_n.x"), lambda a, b: a + F.coalesce(share, F.lit(0.0)) * (b - a))
    clean = F.when(F.col("_k"), F.col("x")).when(F.col("_p").isNull(), F.col("_n.x")).when(F.col("_n").isNull(), F.col("_p.x")).otherwise(line)
    return d.withColumn("x_clean", clean).withColumn("is_dirty", ~F.col("_k")).drop("_k", "_p", "_n")
