"""Registered queries of the repair engine; their SQL counterparts are in `sql`."""

from __future__ import annotations

from functools import reduce

from pyspark.sql import DataFrame, Window
from pyspark.sql import functions as F

from . import sqlapi
from .functions import expressions as E
from .model import Params, SpeedBounds
from .operators import baselines as B
from .operators import batch, causal, chunked, layout, metrics, noise, online
from .plans import planner
from .sources import datasets as D
from .sources.scratch import stash
from .sources.tables import read_table
from .sql.blocks import OFF_TIES
from .sql.counterparts import ORACLE

DAY, HOUR = 86400.0, 3600.0
#: Given bounds, for operators that are tested by themselves.
DAILY = SpeedBounds(-20000.0, 20000.0, "signed", DAY)
MONTHLY = SpeedBounds(-5000000.0, 5000000.0, "signed", 30 * DAY)
#: Bounds whose limits come from the data.
BY_DAY, BY_HOUR, BY_SECOND = (SpeedBounds(unit=u) for u in (DAY, HOUR, 1.0))
NORM_BY_DAY = SpeedBounds(0.0, float("inf"), "norm", DAY)
TABLES = ["region", "nation", "customer", "supplier", "part", "orders", "lineitem", "events", "documents", "embeddings", "pages", "benchmark", "labels", "conversations"]


def _us(c="t"):
    return F.unix_micros(c).alias("t_us")


def _r(c, n=6):
    """Rounded as the SQL counterparts round."""
    return F.round(c + F.lit(OFF_TIES) if n <= 5 else c, n) + F.lit(0.0)


def _union(frames) -> DataFrame:
    return reduce(DataFrame.unionByName, frames)


def _rows_of(noisy: DataFrame) -> DataFrame:
    return noisy.select("series_id", "t", "x")


def _limits(rows: DataFrame, b: SpeedBounds) -> DataFrame:
    """Bounds estimated from the rows as they are, dirty ones included."""
    return batch.robust_bounds(rows, b.unit, b.mode, exact=True)


def _noisy(spark, sf, rate=0.2):
    return noise.inject_points(D.s1m(spark, sf), rate)


def _daily(spark, sf, p=Params(), rate=0.2):
    """Noisy daily rows, and the result of the offline method on them."""
    n = _noisy(spark, sf, rate)
    rows = _rows_of(n)
    return n, batch.clean_batch(rows, BY_DAY, p, _limits(rows, BY_DAY))


def _live(spark, sf, p=Params()):
    n = _noisy(spark, sf)
    rows = _rows_of(n)
    return n, online.clean_stream_batch(rows, BY_DAY, p, _limits(rows, BY_DAY))


def _rows(cleaned: DataFrame, digits: int = 2) -> DataFrame:
    return cleaned.select("series_id", _us(), _r(F.col("x")[0], 4).alias("x"), _r(F.col("x_clean")[0], digits).alias("x_clean"), "is_dirty")


def _dims(cleaned: DataFrame) -> DataFrame:
    return cleaned.select("series_id", _us(), "is_dirty", F.posexplode("x_clean").alias("dim", "v")).select("series_id", "t_us", "dim", _r(F.col("v"), 3).alias("x_clean"), "is_dirty")


# ---- expression operators ----


def scan_counts(spark, sf):
    return _union(read_table(spark, sf, n).agg(F.count("*").alias("n")).select(F.lit(n).alias("name"), "n") for n in TABLES)


def moments_global(spark, sf):
    d = batch.global_moments(D.s6(spark, sf)).select("n", F.posexplode(F.arrays_zip("mu", "sd")).alias("dim", "m"))
    return d.select("dim", _r(F.col("m.mu"), 4).alias("mu"), _r(F.col("m.sd"), 4).alias("sd"), "n")


def moments_local(spark, sf):
    return batch.local_moments(D.s1m(spark, sf)).select(_us(), _r(F.col("mu"), 6).alias("mu"), _r(F.col("sd"), 3).alias("sd"))


def soft_score(spark, sf):
    return batch.with_score(D.s1m(spark, sf)).select(_us(), _r(F.col("score"), 8).alias("score"))


def soft_score_signed(spark, sf):
    return batch.with_score(D.s1m(spark, sf), 1.0, "signed_z").select(_us(), _r(F.col("score"), 8).alias("score"))


def decay_weight(spark, sf):
    w = Window.partitionBy("series_id").orderBy("t")
    d = D.s1(spark, sf).withColumn("gap", E.gap(F.col("t"), F.lag("t").over(w), DAY)).where("gap IS NOT NULL")
    return d.select(_us(), _r(E.decay(F.col("gap"), 0.1), 10).alias("w"))


def speed_adjacent(spark, sf):
    return batch.adjacent_speeds(D.s1m(spark, sf), DAILY).select(_us(), _r(F.col("speed"), 6).alias("speed"), "ok")


def hard_violations(spark, sf):
    d = batch.adjacent_speeds(D.s4(spark, sf), SpeedBounds(-0.01, 0.01, "signed", 1.0))
    return d.groupBy("series_id").agg(F.count_if(~F.col("ok")).alias("violations"))


def dag_edges(spark, sf):
    return batch.dag_edges(D.s2(spark, sf), MONTHLY).select("j", "i", _r(F.col("gap")).alias("gap"), _r(F.col("weight"), 8).alias("weight"))


def preds_k(spark, sf):
    d = batch.pruned_predecessors(D.s1m(spark, sf), DAILY, k=3, lookback=40)
    return d.select("i", F.posexplode("preds").alias("nth", "j")).select("i", (F.col("nth") + 1).alias("nth"), "j")


def bounds_estimate(spark, sf):
    return batch.estimate_bounds(D.s4(spark, sf), 0.05, 0.95).select("series_id", _r(F.col("vmin"), 8).alias("vmin"), _r(F.col("vmax"), 8).alias("vmax"))


def bounds_robust(spark, sf):
    d = batch.robust_bounds(_rows_of(noise.inject_points(D.s4(spark, sf))), HOUR, exact=True)
    return d.select("series_id", _r(F.col("lo"), 6).alias("lo"), _r(F.col("hi"), 6).alias("hi"))


def box_bounds(spark, sf):
    w = Window.partitionBy("series_id").orderBy("t")
    v = F.col("x")[0]
    d = D.s1m(spark, sf).select("t", F.lag(v).over(w).alias("p"), F.lead(v).over(w).alias("n"), F.lag("t").over(w).alias("pt"), F.lead("t").over(w).alias("nt")).where("p IS NOT NULL AND n IS NOT NULL")
    a, b = E.gap(F.col("t"), F.col("pt"), DAY), E.gap(F.col("nt"), F.col("t"), DAY)
    return d.select(_us(), _r(E.box_low(F.col("p"), a, F.col("n"), b, DAILY), 3).alias("lo"), _r(E.box_high(F.col("p"), a, F.col("n"), b, DAILY), 3).alias("hi"))


def surrogate_keys(spark, sf):
    d = online.surrogate_keys(D.s6m(spark, sf), SpeedBounds(0.0, 1000.0, "norm", DAY))
    return d.select("block", "i", _r(F.col("a"), 2).alias("a"), _r(F.col("b"), 2).alias("b"), "b_rank", _r(F.col("c"), 5).alias("c"))


def interpolate_repair(spark, sf):
    keep = E.uniform(F.lit(7), F.unix_micros("t")) >= 0.3
    return batch.interpolate(D.s1m(spark, sf), keep).select(_us(), _r(F.col("x_clean")[0], 0).alias("x_clean"))


def noise_point(spark, sf):
    return _noisy(spark, sf).select(_us(), F.col("x_true")[0].alias("x_true"), _r(F.col("x")[0], 4).alias("x"), "injected")


def noise_segment(spark, sf):
    return noise.inject_segments(D.s1m(spark, sf)).select(_us(), "injected", _r(F.col("x")[0], 3).alias("x"))


def noise_dims(spark, sf):
    d = noise.inject_dims(D.s6m(spark, sf))
    return d.select(_us(), "injected", F.posexplode("x").alias("dim", "v")).select("t_us", "injected", "dim", _r(F.col("v"), 3).alias("x"))


def noise_rates(spark, sf):
    return _union(_noisy(spark, sf, r).agg(F.count_if("injected").alias("n")).withColumn("rate", F.lit(r)) for r in (0.05, 0.1, 0.2, 0.3))


def noise_spikes(spark, sf):
    """Large spikes and small jumps of the hourly series."""
    big, small = (noise.inject_spikes(D.s3(spark, sf), size, 0.05, seed) for size, seed in ((6.0, 42), (1.0, 43)))
    both = _union([big.withColumn("size", F.lit(6.0)), small.withColumn("size", F.lit(1.0))])
    return both.select("size", _us(), "injected", _r(F.col("x")[0], 5).alias("x"))


# ---- path methods ----


def path_dp_trace(spark, sf):
    d = batch.clean_batch(D.s2(spark, sf), MONTHLY)
    i = F.row_number().over(Window.partitionBy("series_id").orderBy("t")).alias("i")
    return d.select(i, _r(F.col("score"), 8).alias("score"), _r(F.col("dp"), 6).alias("dp"), (F.col("prev") + 1).alias("prev"))


def clean_batch_daily(spark, sf):
    return _rows(_daily(spark, sf)[1])


def clean_batch_monthly(spark, sf):
    return _rows(batch.clean_batch(D.s2(spark, sf), MONTHLY), 0)


def clean_hard_monthly(spark, sf):
    return _rows(batch.clean_batch(D.s2(spark, sf), MONTHLY, Params(soft=False)), 0)


def clean_batch_unpruned(spark, sf):
    return _rows(batch.clean_batch(D.s2(spark, sf), MONTHLY, Params(k=None)), 0)


def clean_batch_users(spark, sf):
    rows = _rows_of(noise.inject_points(D.s4(spark, sf)))
    return _rows(batch.clean_batch(rows, BY_HOUR, limits=_limits(rows, BY_HOUR)))


def clean_batch_md(spark, sf):
    rows = _rows_of(noise.inject_points(D.s6m(spark, sf)))
    return _dims(batch.clean_batch(rows, NORM_BY_DAY, limits=_limits(rows, NORM_BY_DAY)))


def clean_hard_only(spark, sf):
    return _rows(_daily(spark, sf, Params(soft=False))[1])


def clean_monotone(spark, sf):
    n = noise.inject_points(D.s11(spark, sf), 0.05)
    return _rows(batch.clean_batch(_rows_of(n), SpeedBounds(0.0, float("inf"), "signed", HOUR)))


def monotone_rra(spark, sf):
    """Accuracy of the monotone cleaner per cumulative series."""
    n = noise.inject_points(D.s11(spark, sf), 0.05)
    d = metrics.with_truth(batch.clean_batch(_rows_of(n), SpeedBounds(0.0, float("inf"), "signed", HOUR)), n)
    return metrics.score_table(d, ["series_id"]).select("series_id", _r(F.col("rra"), 5).alias("rra"), _r(F.col("rmse"), 3).alias("rmse"))


def clean_accel(spark, sf):
    n = _noisy(spark, sf)
    rows = _rows_of(n)
    return _rows(batch.clean_batch(rows, BY_DAY, Params(accel=(-40000.0, 40000.0)), _limits(rows, BY_DAY)))


def clean_chunked(spark, sf):
    """All event values as one series, cleaned in chunks."""
    rows = D.s16(spark, sf)
    return _rows(chunked.clean_chunked(rows, BY_HOUR, Params(max_lookback=64), 6, _limits(rows, BY_HOUR)))


def clean_chunked_grouped(spark, sf):
    """The same in one task: the result that chunks must give."""
    rows = D.s16(spark, sf)
    return _rows(batch.clean_batch(rows, BY_HOUR, Params(max_lookback=64), _limits(rows, BY_HOUR)))


def clean_planned(spark, sf):
    rows = _rows_of(_noisy(spark, sf))
    return _rows(planner.clean(rows, BY_DAY, limits=_limits(rows, BY_DAY)))


def path_exact_tiny(spark, sf):
    return _rows(batch.path_exact(D.s14(spark, sf), SpeedBounds(-300.0, 300.0, "signed", 1.0)))


def ilp_model(spark, sf):
    rows = batch.with_score(D.s2(spark, sf)).withColumn("i", F.row_number().over(Window.partitionBy("series_id").orderBy("t")))
    m = batch.ilp_model(batch.dag_edges(D.s2(spark, sf), MONTHLY), rows)
    return m.groupBy("kind").agg(F.count("*").alias("variables"), _r(F.sum("objective"), 4).alias("objective"))


def ilp_constraints(spark, sf):
    rows = batch.with_score(D.s2(spark, sf)).withColumn("i", F.row_number().over(Window.partitionBy("series_id").orderBy("t")))
    c = batch.ilp_constraints(batch.dag_edges(D.s2(spark, sf), MONTHLY), rows)
    return c.groupBy("condition", "row", "sense", "rhs").agg(F.count("*").alias("terms"), F.sum("coefficient").alias("total"))


def stream_anchor(spark, sf):
    rows = _rows_of(_noisy(spark, sf))
    return online.anchors(rows, BY_DAY, limits=_limits(rows, BY_DAY)).select(_us(), _us("anchor_t").alias("anchor_us"))


def clean_stream_replay(spark, sf):
    return _rows(_live(spark, sf)[1])


def clean_stream_users(spark, sf):
    rows = _rows_of(noise.inject_points(D.s4(spark, sf)))
    return _rows(online.clean_stream_batch(rows, BY_HOUR, limits=_limits(rows, BY_HOUR)))


def clean_stream_tree(spark, sf):
    return _rows(_live(spark, sf, Params(search="tree"))[1])


def clean_stream_envelope(spark, sf):
    return _rows(_live(spark, sf, Params(search="envelope"))[1])


def clean_stream_literal(spark, sf):
    return _rows(_live(spark, sf, Params(search="literal"))[1])


def clean_tree_uni(spark, sf):
    rows = _rows_of(noise.inject_points(D.s6m(spark, sf)))
    return _dims(online.per_dimension(rows, lambda c: online.clean_stream_batch(c, BY_DAY, Params(search="tree"), _limits(c, BY_DAY))))


def _linked(spark, sf):
    rows = _rows_of(noise.inject_points(D.s5m(spark, sf)))
    return rows, _limits(rows, NORM_BY_DAY)


def clean_causal(spark, sf):
    rows, limits = _linked(spark, sf)
    return _dims(causal.clean_causal(rows, NORM_BY_DAY, causal.train(rows, dims=5), limits=limits))


def clean_causal_stats_only(spark, sf):
    """Causal weight 0: the plain online method."""
    rows, limits = _linked(spark, sf)
    return _dims(causal.clean_causal(rows, NORM_BY_DAY, causal.train(rows, dims=5), w_stats=1.0, limits=limits))


def clean_auto(spark, sf):
    rows = _rows_of(noise.inject_points(D.s6m(spark, sf)))
    return _dims(online.clean_auto(rows, NORM_BY_DAY, dims=4, limits=_limits(rows, NORM_BY_DAY)))


# ---- causal parts ----


def train_slice(spark, sf):
    return causal.training_slice(D.s6m(spark, sf), 0.01, 50).select(_us())


def lag_matrix(spark, sf):
    d = causal.lag_matrix(D.s6m(spark, sf), 2).select(_us(), F.posexplode("f").alias("k", "v"))
    return d.select("t_us", "k", _r(F.col("v"), 6).alias("v"))


def lag_covariance(spark, sf):
    z = layout.scaled(D.s6m(spark, sf), ["x"])
    return causal.lag_covariance(z, 4, 2).select("a", "b", _r(F.col("cov"), 4).alias("cov"))


def causal_links(spark, sf):
    links = causal.links_of(D.s5m(spark, sf), 5, frac=0.2)[3]
    return spark.createDataFrame([(a, b, k, float(r), float(p), float(q)) for a, b, k, r, p, q in links], "source int, target int, lag int, rho double, p double, q double")


def _p_table(spark, sf):
    """A table of tests with hashed p-values."""
    n = read_table(spark, sf, "nation")
    return n.select((F.col("n_nationkey") % 5).alias("source"), F.floor(F.col("n_nationkey") / 5).cast("int").alias("target"), _r(F.pow(E.uniform(F.lit("p"), F.col("n_nationkey")), 4), 8).alias("p"))


def bh_qvalues(spark, sf):
    return causal.bh_adjust(_p_table(spark, sf)).select("source", "target", "p", _r(F.col("q"), 6).alias("q"))


def parent_sets(spark, sf):
    d = causal.parent_sets(causal.bh_adjust(_p_table(spark, sf)), 0.2)
    return d.select("target", F.concat_ws(",", F.transform("parents", lambda v: v.cast("string"))).alias("parents"))


def _own_lag(spark, sf):
    """The linear predictor of the shipped series, each dimension on its own last value."""
    return causal.fit_ols(D.s6m(spark, sf), [[0], [1], [2], [3]])


def ols_lag1(spark, sf):
    theta, bias = _own_lag(spark, sf)
    return spark.createDataFrame([(k, round(float(theta[k, k]), 4), round(float(bias[k]) + OFF_TIES, 0) + 0.0) for k in range(4)], "target int, coef double, bias double")


def causal_forecast(spark, sf):
    d = causal.with_forecast(D.s6m(spark, sf), *_own_lag(spark, sf)).where("forecast IS NOT NULL")
    return d.select(_us(), F.posexplode("forecast").alias("dim", "v")).select("t_us", "dim", _r(F.col("v"), 1).alias("v"))


def _scored_rows(spark, sf):
    """Shipped series in units of their spread, with forecast, causal score and statistical score."""
    z = layout.scaled(D.s6m(spark, sf), ["x"])
    theta, bias = causal.fit_ols(z, [[0], [1], [2], [3]])
    d = causal.with_forecast(batch.with_score(z), theta, bias).where("forecast IS NOT NULL")
    return d.withColumn("causal", E.causal_score(F.col("x"), F.col("forecast"), F.array_repeat(F.lit(1.0), 4)))


def causal_score(spark, sf):
    return _scored_rows(spark, sf).select(_us(), _r(F.col("causal"), 4).alias("score"))


def fused_score(spark, sf):
    return _scored_rows(spark, sf).select(_us(), _r(E.fused_score(F.col("score"), F.col("causal"), 0.25), 4).alias("score"))


def transfer_entropy(spark, sf):
    return causal.transfer_entropy(D.s6m(spark, sf), 4).select("source", "target", _r(F.col("te"), 6).alias("te"))


def _predictor(kind):
    def run(spark, sf):
        rows, limits = _linked(spark, sf)
        return _dims(causal.clean_causal(rows, NORM_BY_DAY, causal.train(rows, predictor=kind, dims=5), limits=limits))

    return run


# ---- measures ----


def _scored(spark, sf, p=Params(), rate=0.2):
    n, done = _daily(spark, sf, p, rate)
    return metrics.with_truth(done, n)


def _measured(d, *keys):
    return d.select(*keys, *[_r(F.col(c), 2).alias(c) for c in ("rmse", "mae")], _r(F.col("rra"), 5).alias("rra"), _r(F.col("repair_l2"), 1).alias("repair_l2"), _r(F.col("repair_l1"), 0).alias("repair_l1"), "changed", "cells")


def metrics_point(spark, sf):
    return _measured(metrics.score_table(_scored(spark, sf)))


def metrics_detect(spark, sf):
    d = metrics.detection(_scored(spark, sf))
    return d.select("tp", "fp", "fn", *[_r(F.col(c), 6).alias(c) for c in ("precision", "recall", "f1")])


def metrics_rollup(spark, sf):
    n = noise.inject_points(D.s4(spark, sf))
    rows = _rows_of(n)
    return _measured(metrics.rollup(metrics.with_truth(batch.clean_batch(rows, BY_HOUR, limits=_limits(rows, BY_HOUR)), n)), "series_id", "dim")


def metrics_cube(spark, sf):
    n = noise.inject_points(D.s6m(spark, sf))
    rows = _rows_of(n)
    return metrics.cube(metrics.with_truth(batch.clean_batch(rows, NORM_BY_DAY, limits=_limits(rows, NORM_BY_DAY)), n)).select("series_id", "dim", _r(F.col("rra"), 5).alias("rra"), "changed", "cells")


def violations_after(spark, sf):
    """Adjacent steps outside the bounds before and after cleaning."""
    n, done = _daily(spark, sf)
    limits = _limits(_rows_of(n), BY_DAY)

    def over(d, name):
        v = batch.steps_taken(d, DAY, "signed").join(limits, "series_id")
        return v.groupBy("series_id").agg(F.count_if((F.col("v") < F.col("lo") - 1e-6) | (F.col("v") > F.col("hi") + 1e-6)).alias(name))

    return over(_rows_of(n), "dirty").join(over(done.select("series_id", "t", F.col("x_clean").alias("x")), "clean"), "series_id")


def path_weight(spark, sf):
    d = metrics.path_weight(_daily(spark, sf)[1], 0.01, 0.1, DAY)
    return d.select("series_id", "n", "kept", _r(F.col("weight"), 5).alias("weight"))


def regret(spark, sf):
    n = _rows_of(_noisy(spark, sf))
    limits = _limits(n, BY_DAY)
    d = metrics.regret(batch.clean_batch(n, BY_DAY, limits=limits), online.clean_stream_batch(n, BY_DAY, limits=limits), 0.01, 0.1, 10, DAY)
    return d.select("series_id", "n", *[_r(F.col(c), 4).alias(c) for c in ("off", "on", "regret", "bound")])


def _results(spark, sf):
    """A table of results: 5 workloads by 5 methods, errors from hashes."""
    n = read_table(spark, sf, "nation").select((F.col("n_nationkey") % 5).alias("w"), F.floor(F.col("n_nationkey") / 5).cast("int").alias("m"))
    return n.select(F.concat(F.lit("w"), "w").alias("workload"), F.concat(F.lit("m"), "m").alias("method"), _r(1 + E.uniform(F.lit("rmse"), F.col("w"), F.col("m")), 6).alias("rmse"))


def gain_second(spark, sf):
    return metrics.gain_over_second(_results(spark, sf), "m0").select("workload", "ours", "second", _r(F.col("gain"), 6).alias("gain"))


def sweep_spread(spark, sf):
    return metrics.spread(_results(spark, sf)).select("method", _r(F.col("spread"), 6).alias("spread"))


def dtw_tiny(spark, sf):
    n = noise.inject_points(D.s2(spark, sf))
    d = metrics.dtw(metrics.with_truth(batch.clean_batch(_rows_of(n), MONTHLY), n))
    return d.select("series_id", "dim", _r(F.col("raw"), 2).alias("raw"))


def downstream_dtw(spark, sf):
    return metrics.dtw(_scored(spark, sf), band=20)


def _linked_scored(spark, sf):
    n = noise.inject_points(D.s5m(spark, sf))
    rows = _rows_of(n)
    done = causal.clean_causal(rows, NORM_BY_DAY, causal.train(rows, dims=5), limits=_limits(rows, NORM_BY_DAY))
    return metrics.with_truth(done, n)


def downstream_dtw_multi(spark, sf):
    return metrics.dtw(_linked_scored(spark, sf), band=20)


def pca_view(spark, sf):
    return metrics.pca_view(_linked_scored(spark, sf))


def tsne_view(spark, sf):
    return metrics.tsne_view(_linked_scored(spark, sf))


def neighbour_overlap(spark, sf):
    return metrics.neighbour_overlap(_linked_scored(spark, sf))


def work_counters(spark, sf):
    """Pairs tested and edges kept with and without pruning, and tree updates."""
    rows = _rows_of(_noisy(spark, sf))
    limits = _limits(rows, BY_DAY)
    runs = {"k5": Params(), "none": Params(k=None), "tree": Params(search="tree", window=64)}
    return _union(metrics.work(rows, BY_DAY, p, limits).withColumn("search", F.lit(n)) for n, p in runs.items())


def timings(spark, sf):
    """Seconds of the offline method, the online ones and two baselines on the daily series."""
    rows = _rows_of(_noisy(spark, sf))
    limits = _limits(rows, BY_DAY)
    return metrics.timed(spark, {
        "path_batch": lambda: batch.clean_batch(rows, BY_DAY, limits=limits), "path_stream": lambda: online.clean_stream_batch(rows, BY_DAY, limits=limits),
        "path_stream_tree": lambda: online.clean_stream_batch(rows, BY_DAY, Params(search="tree"), limits), "b_ewma": lambda: B.ewma(rows), "b_speed_window": lambda: B.speed_window(batch.limited(rows, limits), BY_DAY),
    })


# ---- baselines ----


def b_ewma(spark, sf):
    return _rows(B.ewma(D.s3(spark, sf)), 4)


def moving_average(spark, sf):
    return B.moving_average(D.s1m(spark, sf)).select(_us(), _r(F.col("x_clean")[0], 6).alias("x_clean"))


def transition_matrix(spark, sf):
    return B.transition_matrix(D.s1m(spark, sf)).select("a", "b", "n", _r(F.col("p"), 8).alias("p"))


def row_residual(spark, sf):
    return B.row_residuals(D.s6m(spark, sf), 1, 0).select(_us(), _r(F.col("residual"), 2).alias("residual"))


def speed_change_hist(spark, sf):
    return B.speed_change_histogram(_rows_of(_noisy(spark, sf)), -500000.0, 500000.0, 20, DAY)


def accel_violations(spark, sf):
    return B.accel_violations(_rows_of(_noisy(spark, sf)), 30000.0, DAY)


def correlations(spark, sf):
    return B.correlations(D.s6m(spark, sf)).select("i", "j", _r(F.col("r"), 5).alias("r"))


def pearson_pairs(spark, sf):
    rows = _rows_of(noise.inject_dims(layout.scaled(D.s6m(spark, sf), ["x"])))
    return _dims(B.pearson_pairs(rows))


def _baseline(name):
    def run(spark, sf):
        rows = _rows_of(_noisy(spark, sf))
        return _rows(B.ONE_DIM[name](batch.limited(rows, _limits(rows, BY_DAY)), BY_DAY))

    return run


def b_lsq_speed_change(spark, sf):
    return _rows(B.lsq_change(_rows_of(_noisy(spark, sf)), variant="speed_change"))


def b_arima_all(spark, sf):
    return _rows(B.arima(_rows_of(_noisy(spark, sf)), mode="all"))


def _multi_baseline(name):
    def run(spark, sf):
        rows = _rows_of(noise.inject_points(layout.scaled(D.s6m(spark, sf), ["x"])))
        if name in B.MULTI:
            return _dims(B.MULTI[name](batch.limited(rows, _limits(rows, NORM_BY_DAY)), NORM_BY_DAY))
        return _dims(B.by_dimension(B.ONE_DIM[name], lambda c: _limits(c, BY_DAY))(rows, NORM_BY_DAY))

    return run


# ---- workloads ----

_MEASURES = ("rmse", "mae", "rra", "repair_l2", "repair_l1", "changed")


def _methods(multi: bool, b: SpeedBounds, limits: DataFrame, dims: int):
    """name -> function of the rows; one-dimensional baselines run on every dimension."""
    own = {
        "path_batch": lambda d: batch.clean_batch(d, b, limits=limits), "path_stream": lambda d: online.clean_stream_batch(d, b, limits=limits),
        "path_stream_tree": lambda d: online.clean_stream_batch(d, b, Params(search="tree"), limits), "identity": B.identity,
    }
    one = SpeedBounds(unit=b.unit)
    if not multi:
        return own | {f"b_{k}": (lambda d, f=f: f(batch.limited(d, limits), b)) for k, f in B.ONE_DIM.items()}
    own["path_causal"] = lambda d: causal.clean_causal(d, b, causal.train(d, dims=dims), limits=limits)
    own["path_stream_tree_uni"] = lambda d: online.per_dimension(d, lambda c: online.clean_stream_batch(c, one, Params(search="tree"), _limits(c, one)))
    own |= {f"b_{k}": (lambda d, f=f: B.by_dimension(f, lambda c: _limits(c, one))(d, b)) for k, f in B.ONE_DIM.items() if k not in B.MULTI}
    return own | {f"b_{k}": (lambda d, f=f: f(batch.limited(d, limits), b)) for k, f in B.MULTI.items() if dims > 2 or k == "cluster_speed"}


def compare(noisy: DataFrame, b: SpeedBounds, workload: str, dims: int = 1, only=None) -> DataFrame:
    """workload, method and measures of every method on one noisy frame; bounds come from the noisy rows.

    The frame is built once, before the methods read it."""
    noisy = stash(noisy, "compared")
    rows = _rows_of(noisy)
    out = []
    for name, run in _methods(dims > 1, b, _limits(rows, b), dims).items():
        if only is None or name in only:
            done = run(rows).select("series_id", "t", "x", "x_clean", "is_dirty")
            out.append(metrics.score_table(metrics.with_truth(done, noisy)).select(F.lit(workload).alias("workload"), F.lit(name).alias("method"), *_MEASURES))
    return _union(out)


def _scaled_noisy(df: DataFrame, inject=noise.inject_points) -> DataFrame:
    """df with noise, scaled.  Moments are taken before and after the noise: both forms are kept, not built again."""
    return layout.scaled(stash(inject(stash(df, "series")), "noisy"), ["x", "x_true"])


#: Univariate and multivariate data sets of the comparison: builder, bounds, dimensions.
UNI = {"S1m": (D.s1m, BY_DAY), "S2": (D.s2, SpeedBounds(unit=30 * DAY)), "S3": (D.s3, BY_HOUR), "S4": (D.s4, BY_HOUR)}
MULTI_SETS = {"S5m": (D.s5m, NORM_BY_DAY, 5), "S6m": (D.s6m, NORM_BY_DAY, 4), "S7": (D.s7m, NORM_BY_DAY, 25), "S8": (D.s8, NORM_BY_DAY, 24), "S9": (lambda s, f: D.s9(s, f, 16), SpeedBounds(0.0, float("inf"), "norm", 1.0), 16), "S10": (D.s10m, SpeedBounds(0.0, float("inf"), "norm", HOUR), 2)}


def _uni(name):
    def run(spark, sf):
        make, b = UNI[name]
        return compare(noise.inject_points(make(spark, sf)), b, name)

    return run


#: Methods of the registered comparison on series of more than eight dimensions; `compare` takes all.
WIDE = {"path_batch", "path_stream", "path_causal", "identity", "b_ewma", "b_speed_window", "b_cluster_speed", "b_row_constraint", "b_recon_detect", "b_impute_detect"}


def _multi(name):
    def run(spark, sf):
        make, b, dims = MULTI_SETS[name]
        return compare(_scaled_noisy(make(spark, sf)), b, name, dims, WIDE if dims > 8 else None)

    return run


def bench_overall_uni(spark, sf):
    return _union(_uni(n)(spark, sf) for n in ("S1m", "S3"))


def bench_overall_multi(spark, sf):
    return _multi("S5m")(spark, sf)


def _sweep(key, values, make):
    def run(spark, sf):
        out = []
        for v in values:
            p, rate = make(v)
            out.append(metrics.score_table(_scored(spark, sf, p, rate)).select(F.lit(str(v)).alias(key), _r(F.col("rmse"), 2).alias("rmse"), _r(F.col("mae"), 2).alias("mae"), _r(F.col("rra"), 5).alias("rra")))
        return _union(out)

    return run


sweep_rate = _sweep("rate", (0.05, 0.1, 0.2, 0.3, 0.5, 0.8), lambda v: (Params(), v))
sweep_alpha_beta = _sweep("alpha_beta", tuple((a, b) for a in (0.001, 0.01, 0.1, 1.0) for b in (0.01, 0.1, 0.5, 1.0)), lambda v: (Params(alpha=v[0], beta=v[1]), 0.2))
sweep_k = _sweep("k", (1, 2, 3, 5, 10, None), lambda v: (Params(k=v), 0.2))
ablation = _sweep("soft", (True, False), lambda v: (Params(soft=v), 0.2))


def sweep_k_exact(spark, sf):
    """Pruning against the exact solver on short series: path weight by K."""
    rows, b = D.s14(spark, sf), SpeedBounds(-300.0, 300.0, "signed", 1.0)
    weigh = lambda d, k: metrics.path_weight(d, 0.01, 0.1, 1.0).agg(_r(F.sum("weight"), 5).alias("weight"), F.sum("kept").alias("kept")).withColumn("k", F.lit(k))
    runs = [weigh(batch.clean_batch(rows, b, Params(k=k)), str(k)) for k in (1, 2, 3, 5, None)]
    return _union([*runs, weigh(batch.path_exact(rows, b), "exact")])


def sweep_rate_multi(spark, sf):
    only = {"path_batch", "path_stream", "path_causal", "b_ewma", "b_speed_window", "identity"}
    frames = [compare(_scaled_noisy(D.s5m(spark, sf), lambda d, r=r: noise.inject_points(d, r)), NORM_BY_DAY, "S5m", 5, only).withColumn("rate", F.lit(r)) for r in (0.1, 0.3)]
    return _union(frames)


def high_rate(spark, sf):
    """80 % dirty rows, all univariate methods."""
    return compare(noise.inject_points(D.s1m(spark, sf), 0.8), BY_DAY, "S1m 80 %")


def sweep_size(spark, sf):
    """The first 10, 50 and 100 % of the wide series."""
    d = D.s8(spark, sf)
    w = Window.partitionBy("series_id").orderBy("t")
    ranked = d.withColumn("i", F.row_number().over(w)).withColumn("n", F.count("*").over(Window.partitionBy("series_id")))
    only = {"path_batch", "path_stream", "b_ewma", "identity"}
    return _union(compare(_scaled_noisy(ranked.where(F.col("i") <= F.ceil(F.col("n") * s)).drop("i", "n")), NORM_BY_DAY, "S8", 24, only).withColumn("size", F.lit(s)) for s in (0.1, 0.5, 1.0))


def sweep_scheme(spark, sf):
    """Point-wise, contiguous and partial noise."""
    only = {"path_batch", "path_stream", "b_ewma", "b_speed_window", "b_symbol_markov", "identity"}
    uni = [compare(f(D.s1m(spark, sf)), BY_DAY, f"S1m {n}", only=only) for n, f in (("point", noise.inject_points), ("segment", noise.inject_segments))]
    multi = [compare(_scaled_noisy(D.s6m(spark, sf), f), NORM_BY_DAY, f"S6m {n}", 4, {"path_batch", "path_causal", "identity"}) for n, f in (("dims", noise.inject_dims), ("segment", noise.inject_segments))]
    return _union([*uni, *multi])


def sweep_causal(spark, sf):
    """Maximum lag by weight of the statistical score."""
    n = _scaled_noisy(D.s5m(spark, sf))
    rows = _rows_of(n)
    limits, out = _limits(rows, NORM_BY_DAY), []
    for lag in (1, 2, 3):
        model = causal.train(rows, max_lag=lag, dims=5)
        for w in (0.0, 0.5, 1.0):
            d = metrics.score_table(metrics.with_truth(causal.clean_causal(rows, NORM_BY_DAY, model, w_stats=w, limits=limits), n))
            out.append(d.select(F.lit(lag).alias("max_lag"), F.lit(w).alias("w_stats"), "rmse", "mae", "rra"))
    return _union(out)


def ablation_causal(spark, sf):
    """The causal method with and without its causal part, and the plain online method."""
    n = _scaled_noisy(D.s5m(spark, sf))
    rows = _rows_of(n)
    limits, model = _limits(rows, NORM_BY_DAY), causal.train(rows, dims=5)
    runs = {"both": causal.clean_causal(rows, NORM_BY_DAY, model, limits=limits), "stats": causal.clean_causal(rows, NORM_BY_DAY, model, w_stats=1.0, limits=limits), "online": online.clean_stream_batch(rows, NORM_BY_DAY, limits=limits)}
    return _union(metrics.score_table(metrics.with_truth(d, n)).select(F.lit(k).alias("score"), "rmse", "mae", "rra") for k, d in runs.items())


def predictor_compare(spark, sf):
    """Linear and nonlinear predictors in the causal method."""
    n = _scaled_noisy(D.s5m(spark, sf))
    rows = _rows_of(n)
    limits, out = _limits(rows, NORM_BY_DAY), []
    for kind in ("ols", "forest", "rbf", "mlp", "transfer_entropy"):
        d = causal.clean_causal(rows, NORM_BY_DAY, causal.train(rows, predictor=kind, dims=5), limits=limits)
        out.append(metrics.score_table(metrics.with_truth(d, n)).select(F.lit(kind).alias("predictor"), "rmse", "mae", "rra"))
    return _union(out)


def sweep_w(spark, sf):
    """Window sizes of the online method and two rivals."""
    n = _noisy(spark, sf)
    rows = _rows_of(n)
    limits = _limits(rows, BY_DAY)
    own = batch.limited(rows, limits)
    runs = {"path_stream": lambda w: online.clean_stream_batch(rows, BY_DAY, Params(window=w), limits), "b_speed_accel": lambda w: B.speed_accel(own, BY_DAY, w=w), "b_cluster_speed": lambda w: B.cluster_speed(own, BY_DAY, w)}
    score = lambda d: metrics.score_table(metrics.with_truth(d, n))
    return _union(score(f(w)).select(F.lit(k).alias("method"), F.lit(w).alias("w"), "rmse", "mae", "rra") for k, f in runs.items() for w in (5, 10, 20, 50))


def efficiency(spark, sf):
    """Seconds by method and number of dimensions on the wide series (each run is written out)."""
    out = []
    for dims in (4, 24):
        d = D.s8(spark, sf).select("series_id", "t", F.slice("x", 1, dims).alias("x"))
        rows = layout.scaled(_rows_of(noise.inject_points(d)), ["x"])
        limits = _limits(rows, NORM_BY_DAY)
        one = SpeedBounds(unit=DAY)
        runs = {"path_batch": lambda: batch.clean_batch(rows, NORM_BY_DAY, limits=limits), "path_stream": lambda: online.clean_stream_batch(rows, NORM_BY_DAY, limits=limits), "path_stream_tree_uni": lambda: online.per_dimension(rows, lambda c: online.clean_stream_batch(c, one, Params(search="tree"), _limits(c, one))), "b_ewma": lambda: B.by_dimension(B.ONE_DIM["ewma"])(rows, NORM_BY_DAY)}
        out.append(metrics.timed(spark, runs).withColumn("dims", F.lit(dims)))
    return _union(out)


def natural_noise(spark, sf):
    d = D.s13(spark, sf)
    out = batch.clean_batch(d, BY_SECOND, limits=_limits(d, BY_SECOND))
    return out.groupBy("series_id").agg(F.count("*").alias("n"), F.count_if("is_dirty").alias("changed"))


def illustration(spark, sf):
    """One large spike and one small jump scheme on the hourly series, four methods."""
    only = {"path_batch", "path_stream", "b_speed_window", "b_ewma", "identity"}
    return _union(compare(noise.inject_spikes(D.s3(spark, sf), s, 0.05), BY_HOUR, f"size {s}", only=only) for s in (6.0, 1.0))


# ---- operators around the methods ----


def event_xy(spark, sf):
    return D.s10(spark, sf).select(_us(), F.col("x")[0].alias("value"), F.col("x")[1].alias("k"))


def hourly_tumbling(spark, sf):
    g = layout.tumbling(read_table(spark, sf, "events"), "ts", "1 hour", ["event_type"], [F.count("*").alias("n"), _r(F.avg("value")).alias("v")])
    return g.select(_us("start"), "event_type", "n", "v")


def hourly_sliding(spark, sf):
    g = layout.tumbling(read_table(spark, sf, "events"), "ts", "2 hours", ["event_type"], [F.count("*").alias("n"), F.max("value").alias("top")], slide="1 hour")
    return g.select(_us("start"), "event_type", "n", "top")


def daily_users(spark, sf):
    return read_table(spark, sf, "events").groupBy(F.date_format("ts", "yyyy-MM-dd").alias("d")).agg(F.countDistinct("user_id").alias("users"))


def session_split(spark, sf):
    e = read_table(spark, sf, "events").select("user_id", F.col("user_id").cast("string").alias("series_id"), F.col("ts").alias("t"), "event_id")
    return layout.split_sessions(e, "12 hours", ["event_id"]).groupBy("user_id", "session").agg(F.count("*").alias("n"))


def regularize_daily(spark, sf):
    d = D.s1(spark, sf)
    zero, hold, line = (layout.regularize(d, "1 day", f).select("series_id", "t", F.col("x")[0].alias(f)) for f in ("zero", "hold", "line"))
    return zero.join(hold, ["series_id", "t"]).join(line, ["series_id", "t"]).select(_us(), "zero", "hold", _r(F.col("line"), 2).alias("line"))


def dedup_time(spark, sf):
    """Events of one type cut to minutes: several rows share a time."""
    e = read_table(spark, sf, "events").select(F.col("event_type").alias("series_id"), F.date_trunc("day", "ts").alias("t"), F.array("value").alias("x"), "event_id")
    avg, last = layout.dedup_time(e), layout.dedup_time(e, "latest", "event_id").withColumnRenamed("x", "latest")
    return avg.join(last, ["series_id", "t"]).select("series_id", _us(), _r(F.col("x")[0], 6).alias("mean"), F.col("latest")[0].alias("latest"))


def filter_range(spark, sf):
    d = layout.between(D.s4(spark, sf), "2024-01-05", "2024-01-06", ["user-1", "user-2", "user-3"])
    return d.select("series_id", _us(), F.col("x")[0].alias("x"))


def asof_prev(spark, sf):
    """The last event at or before each hour mark, per event type."""
    e = read_table(spark, sf, "events").select("event_type", "ts", "event_id")
    marks = e.select("event_type", (F.date_trunc("hour", "ts") + F.expr("INTERVAL 30 MINUTES")).alias("mark")).distinct()
    return layout.asof_join(marks, e, "mark", "ts", ["event_id"], ["event_type"], block="2 days").select("event_type", _us("mark"), "event_id")


def asof_next(spark, sf):
    e = read_table(spark, sf, "events").select("event_type", "ts", "event_id")
    marks = e.select("event_type", (F.date_trunc("hour", "ts") + F.expr("INTERVAL 30 MINUTES")).alias("mark")).distinct()
    return layout.asof_join(marks, e, "mark", "ts", ["event_id"], ["event_type"], "forward", block="2 days").select("event_type", _us("mark"), "event_id")


def interval_pairs(spark, sf):
    e = read_table(spark, sf, "events").where("event_type = 'click' OR event_type = 'purchase'").select("event_id", "user_id", "event_type", "ts")
    p = layout.interval_pairs(e.where("event_type = 'purchase'"), e.where("event_type = 'click'"), "ts", "ts", 3 * HOUR, ["user_id"])
    return p.select(F.col("l.event_id").alias("a"), F.col("r.event_id").alias("b"))


def region_daily(spark, sf):
    return layout.to_wide(D.s5(spark, sf), [f"r{k}" for k in range(5)]).select(_us(), *[f"r{k}" for k in range(5)])


def layout_cells(spark, sf):
    return layout.to_cells(D.s6(spark, sf)).select(_us(), "dim", F.col("value").alias("v"))


def layout_round_trip(spark, sf):
    return layout.from_cells(layout.to_cells(D.s6(spark, sf))).select(_us(), F.col("x")[0].alias("q"), F.col("x")[3].alias("tax"))


def sensor_map(spark, sf):
    e = read_table(spark, sf, "events").withColumn("h", F.date_trunc("hour", "ts")).groupBy("h", "event_type").agg(_r(F.avg("value"), 6).alias("v"))
    m = layout.sensor_map(e, ["h"], "event_type", F.col("v"))
    d = layout.from_map(m, F.lit("types"), "h", F.col("sensors"), ["click", "purchase", "view"])
    return d.select(_us(), *[F.col("x")[i].alias(n) for i, n in enumerate(("click", "purchase", "view"))])


def array_norms(spark, sf):
    e = read_table(spark, sf, "embeddings").where("embedding IS NOT NULL")
    x = F.transform("embedding", lambda v: v.cast("double"))
    return e.select("vec_id", _r(F.sqrt(F.aggregate(x, F.lit(0.0), lambda a, v: a + v * v)), 6).alias("norm"), F.array_max("embedding").cast("double").alias("top"), F.size("embedding").alias("n"))


def moving_range(spark, sf):
    """Mean of the last day per user, by a frame of time."""
    w = Window.partitionBy("user_id").orderBy(F.unix_seconds("ts")).rangeBetween(-86399, 0)
    return read_table(spark, sf, "events").select("event_id", F.count("*").over(w).alias("n"), _r(F.avg("value").over(w), 6).alias("mean"))


def unlabelled_docs(spark, sf):
    return read_table(spark, sf, "documents").join(read_table(spark, sf, "labels"), "doc_id", "left_anti").select("doc_id")


def short_series(spark, sf):
    """Conversations with too few turns for a window (semi join)."""
    few = D.s14(spark, sf).groupBy("series_id").count().where("count < 4")
    return D.s14(spark, sf).join(few, "series_id", "left_semi").groupBy("series_id").agg(F.count("*").alias("n"))


def join_order_lines(spark, sf):
    j = read_table(spark, sf, "lineitem").join(read_table(spark, sf, "orders"), F.col("l_orderkey") == F.col("o_orderkey"))
    return j.groupBy("o_orderpriority").agg(F.count("*").alias("n"), _r(F.sum("l_quantity"), 2).alias("q"))


def topk_changes(spark, sf):
    d = _noisy(spark, sf).select(_us(), _r(F.abs(F.col("x")[0] - F.col("x_true")[0]), 3).alias("change"))
    return d.orderBy(F.desc("change"), "t_us").limit(20)


def series_profile(spark, sf):
    p = layout.profile(D.s4(spark, sf))
    return p.select("series_id", "n", "lo", "hi", _r(F.col("mean")).alias("mean"), _r(F.col("sd")).alias("sd"), _r(F.col("q")[1], 6).alias("median"))


def grid_cross(spark, sf):
    grid = spark.createDataFrame([(a, b) for a in (0.01, 0.1) for b in (0.1, 0.5)], "alpha double, beta double")  # 4 rows
    return D.s14(spark, sf).select("series_id").distinct().crossJoin(F.broadcast(grid)).groupBy("alpha", "beta").agg(F.count("*").alias("n"))


def _flagged(spark, sf):
    rows = _rows_of(_noisy(spark, sf))
    limits = _limits(rows, BY_DAY)
    flag = lambda d: d.where("is_dirty").select(_us())
    return flag(batch.clean_batch(rows, BY_DAY, limits=limits)), flag(online.clean_stream_batch(rows, BY_DAY, limits=limits))


def agree_union(spark, sf):
    a, b = _flagged(spark, sf)
    return a.union(b).distinct()


def agree_intersect(spark, sf):
    a, b = _flagged(spark, sf)
    return a.intersect(b)


def agree_except(spark, sf):
    a, b = _flagged(spark, sf)
    return a.exceptAll(b)


def sql_clean(spark, sf):
    """Cleaning from SQL: a table function over a view."""
    sqlapi.register(spark)
    D.s4(spark, sf).createOrReplaceTempView("series_in")
    done = spark.sql("SELECT * FROM clean_series(TABLE(series_in) PARTITION BY series_id ORDER BY (t), 3600.0D, -60.0D, 60.0D)")
    return _rows(done)


def sql_functions(spark, sf):
    """Registered scalar and aggregate functions from SQL."""
    sqlapi.register(spark)
    _scored(spark, sf).select("series_id", "t", F.col("x_true")[0].alias("truth"), F.col("x")[0].alias("dirty"), F.col("x_clean")[0].alias("clean")).createOrReplaceTempView("scored_in")
    return spark.sql("SELECT round(a.rra + 1.7e-7D, 5) AS rra, round(soft_score(2.0D, 0.5D), 6) AS score, round(pvalue(0.5D, 10.0D), 6) AS p FROM (SELECT rra(truth, dirty, clean) AS rra FROM scored_in) a")


def sql_recursive(spark, sf):
    """The dynamic program as recursive SQL in Spark itself, on the literal series 1, 2, 4, 1."""
    return spark.sql("""
WITH RECURSIVE s(i, v, w) AS (SELECT * FROM VALUES (1, 1.0D, 0.4420D), (2, 2.0D, 1.0D), (3, 4.0D, 0.1953D), (4, 1.0D, 0.4420D)),
d(i, dps) AS (SELECT 0, CAST(array() AS array<double>) UNION ALL
  SELECT s.i, array_append(d.dps, greatest(s.w, coalesce(array_max(filter(transform(sequence(1, 4), j -> CASE WHEN j < s.i AND abs(s.v - element_at(array(1.0D, 2.0D, 4.0D, 1.0D), j)) <= 2 * (s.i - j)
    THEN get(d.dps, j - 1) + s.w * exp(-0.1D * (s.i - j)) END), z -> z IS NOT NULL)), 0D)))
  FROM d JOIN s ON s.i = d.i + 1)
SELECT i, round(dps[i - 1], 4) AS dp FROM d WHERE i > 0""")


_NAMES = """scan_counts moments_global moments_local soft_score soft_score_signed decay_weight speed_adjacent hard_violations dag_edges preds_k bounds_estimate bounds_robust box_bounds surrogate_keys
interpolate_repair noise_point noise_segment noise_dims noise_rates noise_spikes path_dp_trace clean_batch_daily clean_batch_monthly clean_hard_monthly clean_batch_users clean_batch_md
clean_batch_unpruned clean_hard_only clean_monotone monotone_rra clean_accel clean_chunked clean_chunked_grouped clean_planned path_exact_tiny ilp_model ilp_constraints stream_anchor clean_stream_replay clean_stream_users
clean_stream_tree clean_stream_envelope clean_stream_literal clean_tree_uni clean_causal clean_causal_stats_only clean_auto train_slice lag_matrix lag_covariance causal_links bh_qvalues parent_sets
ols_lag1 causal_forecast causal_score fused_score transfer_entropy metrics_point metrics_detect metrics_rollup metrics_cube violations_after path_weight regret gain_second sweep_spread dtw_tiny
downstream_dtw downstream_dtw_multi pca_view tsne_view neighbour_overlap work_counters timings b_ewma moving_average transition_matrix row_residual speed_change_hist accel_violations correlations
pearson_pairs b_lsq_speed_change b_arima_all bench_overall_uni bench_overall_multi sweep_rate sweep_alpha_beta sweep_k sweep_k_exact ablation ablation_causal sweep_rate_multi high_rate sweep_size sweep_scheme
sweep_causal predictor_compare sweep_w efficiency natural_noise illustration event_xy hourly_tumbling hourly_sliding daily_users session_split regularize_daily dedup_time filter_range asof_prev
asof_next interval_pairs region_daily layout_cells layout_round_trip sensor_map array_norms moving_range unlabelled_docs short_series join_order_lines topk_changes series_profile grid_cross
agree_union agree_intersect agree_except sql_clean sql_functions sql_recursive""".split()
QUERIES = {n: globals()[n] for n in _NAMES}
QUERIES |= {f"b_{n}": _baseline(n) for n in B.ONE_DIM if n != "ewma"}
QUERIES |= {f"bm_{n}": _multi_baseline(n) for n in ("ewma", "speed_window", "speed_accel", "symbol_markov", *B.MULTI) if n != "pearson_pairs"}
QUERIES |= {f"overall_{n.lower()}": _uni(n) for n in UNI} | {f"overall_{n.lower()}": _multi(n) for n in MULTI_SETS}
QUERIES |= {f"pred_{n}": _predictor(n) for n in ("forest", "rbf", "mlp")}
__all__ = ["ORACLE", "QUERIES", "compare"]
