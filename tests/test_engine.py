"""Engine queries against DuckDB, and invariants over Spark."""

import os

import duckdb
import numpy as np
import pytest
from pyspark.sql import functions as F

from seriesmend import queries as Q
from seriesmend import sqlapi
from seriesmend.kernels.paths import path_dp
from seriesmend.model import Params, SpeedBounds
from seriesmend.operators import baselines, batch, causal, chunked, layout, metrics, noise, online
from seriesmend.plans import planner
from seriesmend.sources import datasets as D
from seriesmend.sources.tables import stream_table
from seriesmend.streaming.live import clean_stream, flush_rows

USERS = SpeedBounds(-60.0, 60.0, "signed", 3600.0)


@pytest.mark.parametrize("name", sorted(Q.ORACLE))
def test_against_sql(spark, sf, name):
    df = Q.QUERIES[name](spark, sf)
    con = duckdb.connect()
    for f in os.listdir(sf):
        con.execute(f"CREATE VIEW {f.split('.')[0]} AS SELECT * FROM '{sf}/{f}'")
    got = con.execute(Q.ORACLE[name])
    cols = sorted(d[0] for d in got.description)
    names = [d[0] for d in got.description]
    want = sorted(tuple(repr(dict(zip(names, r, strict=True))[c]) for c in cols) for r in got.fetchall())
    assert sorted(df.columns) == cols
    assert sorted(tuple(repr(r[c]) for c in cols) for r in df.collect()) == want


def _clean(df):
    return sorted((r["series_id"], r["t"], tuple(r["x_clean"])) for r in df.collect())


def test_expression_repair_equals_kernel(spark, sf):
    n = noise.inject_points(D.s1m(spark, sf)).select("series_id", "t", "x")
    done = batch.clean_batch(n, Q.DAILY, Params(max_lookback=60))
    again = batch.interpolate(done.select("series_id", "t", "x", "is_dirty"), ~F.col("is_dirty"))
    a, b = ({r["t"]: r["x_clean"][0] for r in d.collect()} for d in (done, again))
    assert all(abs(a[t] - b[t]) < 1e-6 for t in a)


def test_partitioning_and_order_do_not_matter(spark, sf):
    s = D.s4(spark, sf)
    b = SpeedBounds(-60.0, 60.0)
    assert _clean(batch.clean_batch(s, b)) == _clean(batch.clean_batch(s.orderBy(F.rand(1)).repartition(7), b))


def test_cleaning_helps_and_causal_weight_one_is_plain(spark, sf):
    n = noise.inject_points(D.s5m(spark, sf))
    rows = {r["method"]: r for r in Q.compare(n, Q.NORM_BY_DAY, "S5m", 5, {"path_batch", "identity"}).collect()}
    assert rows["path_batch"]["rmse"] < rows["identity"]["rmse"]
    raw = n.select("series_id", "t", "x")
    limits = Q._limits(raw, Q.NORM_BY_DAY)
    one = causal.clean_causal(raw, Q.NORM_BY_DAY, causal.train(raw), w_stats=1.0, limits=limits).orderBy("t").collect()
    plain = online.clean_stream_batch(raw, Q.NORM_BY_DAY, limits=limits).orderBy("t").collect()
    assert np.allclose([r["x_clean"] for r in one], [r["x_clean"] for r in plain])
    with pytest.raises(ValueError):
        causal.train(D.s1m(spark, sf))


def test_soft_constraint_helps(spark, sf):
    rows = {r["soft"]: r for r in Q.ablation(spark, sf).collect()}
    assert rows["True"]["rmse"] <= rows["False"]["rmse"]


def test_registered_path_queries_scan_all_earlier_rows():
    """A stretch of 250 rows out of reach must not cut the path."""
    x = np.where((np.arange(600) >= 100) & (np.arange(600) < 350), 1e9, 0.0)[:, None]
    _, _, keep = path_dp(x, np.arange(600.0), np.ones(600), Q.DAILY, Q._scored.__defaults__[0])
    assert keep[:100].all() and keep[350:].all() and not keep[100:350].any()


# ---- edge cases ----


def test_arrays_declared_without_nulls_and_other_types(spark):
    d = spark.range(20).select(F.lit(7).alias("series_id"), F.timestamp_seconds("id").alias("t"), F.array(F.col("id").cast("double"), F.lit(1.0)).alias("x"))
    assert batch.clean_batch(d, SpeedBounds(0.0, 5.0, "norm", 1.0)).count() == 20
    assert online.clean_stream_batch(d, SpeedBounds(0.0, 5.0, "norm", 1.0)).count() == 20
    assert baselines.ewma(d).count() == 20


def test_equal_times(spark):
    d = spark.createDataFrame([("a", 0, [1.0]), ("a", 0, [3.0]), ("a", 1, [2.0]), ("a", 2, [2.5])], "series_id string, s long, x array<double>").select("series_id", F.timestamp_seconds("s").alias("t"), "x")
    b = SpeedBounds(-5.0, 5.0, "signed", 1.0)
    assert all(r["i"] != 2 or r["j"] != 1 for r in batch.dag_edges(d, b).collect())
    assert {r["i"]: r["preds"] for r in batch.pruned_predecessors(d, b).collect()}[2] == []
    assert batch.clean_batch(d, b).count() == 4 and batch.adjacent_speeds(d, b).count() == 2
    assert sorted(r["x"][0] for r in layout.dedup_time(d).collect()) == [2.0, 2.0, 2.5]


def test_missing_rows_values_and_empty_tables(spark):
    rows = [("a", 0, [1.0]), ("a", 1, None), ("a", 2, [None]), ("a", 3, [float("nan")]), ("a", 4, [1.4]), ("b", 0, None), ("c", 0, [5.0])]
    d = spark.createDataFrame(rows, "series_id string, s long, x array<double>").select("series_id", F.timestamp_seconds("s").alias("t"), "x")
    b = SpeedBounds(-5.0, 5.0, "signed", 1.0)
    got = {(r["series_id"], r["t"].second): (r["x_clean"][0], r["is_dirty"]) for r in batch.clean_batch(d, b).collect()}
    assert [round(got["a", k][0], 6) for k in range(5)] == [1.0, 1.1, 1.2, 1.3, 1.4] and not got["a", 0][1] and got["a", 2][1] and got["c", 0] == (5.0, False)
    for f in (lambda x: batch.clean_batch(x, b), lambda x: online.clean_stream_batch(x, b), lambda x: chunked.clean_chunked(x, b, Params(max_lookback=4), 2), layout.dedup_time, layout.regularize):
        assert f(d.limit(0)).count() == 0
    assert online.clean_stream_batch(d, b).count() == 7 and layout.complete(d).count() == 3


# ---- chunks ----


@pytest.mark.parametrize("chunks", [3, 8])
def test_chunks_equal_one_task(spark, sf, chunks):
    p = Params(max_lookback=40)
    rows = D.s16(spark, sf).unionByName(D.s1m(spark, sf).limit(300))
    limits = Q._limits(rows, Q.BY_HOUR)
    want = _clean(batch.clean_batch(rows, Q.BY_HOUR, p, limits))
    got = _clean(chunked.clean_chunked(rows, Q.BY_HOUR, p, chunks, limits))
    assert len(got) == len(want)
    for a, b in zip(got, want, strict=True):
        assert a[:2] == b[:2] and a[2][0] == pytest.approx(b[2][0], abs=1e-9)


def test_chunks_of_a_heavy_path(spark):
    """Beyond a weight of 8,192 the tie tolerance is below the spacing of floats."""
    rows = spark.range(20_000).select(F.lit("a").alias("series_id"), F.timestamp_seconds("id").alias("t"), F.array(F.when(F.col("id") % 1000 == 7, 500.0).otherwise(F.col("id") % 2)).alias("x"))
    b, p = SpeedBounds(-2.0, 2.0, "signed", 1.0), Params(soft=False, max_lookback=4)
    want, got = (sorted((r["t"], r["x_clean"][0], r["is_dirty"]) for r in d.collect()) for d in (batch.clean_batch(rows, b, p), chunked.clean_chunked(rows, b, p, 3)))
    assert got == want and sum(r[2] for r in got) == 20


def test_planner_uses_chunks(spark, sf):
    rows = D.s16(spark, sf)
    assert planner.choose(rows, max_group_rows=200)["strategy"] == "chunked" and planner.choose(rows)["strategy"] == "grouped"
    got = _clean(planner.clean(rows, USERS, max_group_rows=400))
    want = _clean(batch.clean_batch(rows, USERS, Params(max_lookback=planner.CHUNK_LOOKBACK)))
    assert [a[:2] for a in got] == [b[:2] for b in want] and np.allclose([a[2] for a in got], [b[2] for b in want], atol=1e-9)


# ---- layout ----


def test_asof_and_interval_joins_against_brute_force(spark):
    rng = np.random.default_rng(3)
    left = [(int(i), "ab"[int(k)], int(t)) for i, k, t in zip(range(60), rng.integers(0, 2, 60), rng.integers(0, 400, 60), strict=True)]
    right = [(int(i), "ab"[int(k)], int(t)) for i, k, t in zip(range(40), rng.integers(0, 2, 40), rng.choice(400, 40, replace=False), strict=True)]
    frame = lambda rows, v: spark.createDataFrame(rows, f"{v} long, k string, s long").withColumn("t", F.timestamp_seconds("s"))
    ls, rs = frame(left, "l"), frame(right, "r")
    for direction in ("backward", "forward", "nearest"):
        got = {r["l"]: r["r"] for r in layout.asof_join(ls.select("l", "k", "t"), rs.select("r", "k", F.col("t").alias("rt")), "t", "rt", ["r"], ["k"], direction, block="50 seconds").collect()}
        for i, k, t in left:
            ok = {"backward": lambda u, t=t: u <= t, "forward": lambda u, t=t: u >= t, "nearest": lambda u: True}[direction]
            near = sorted((abs(u - t), u, j) for j, kk, u in right if kk == k and ok(u))
            assert got[i] == (near[0][2] if near else None), (direction, i)
    late = {r["l"]: r["r"] for r in layout.asof_join(ls.select("l", "k", "t"), rs.select("r", "k", F.col("t").alias("rt")), "t", "rt", ["r"], ["k"], tolerance="5 seconds").collect()}
    assert all(v is None or any(j == v and 0 <= t - u <= 5 for j, _, u in right) for (i, _, t), v in ((x, late[x[0]]) for x in left))
    pairs = {(r["l"]["l"], r["r"]["r"]) for r in layout.interval_pairs(ls, rs, "t", "t", 7, ["k"]).collect()}
    assert pairs == {(i, j) for i, k, t in left for j, kk, u in right if k == kk and abs(t - u) <= 7}


def test_calendar_and_sessions(spark):
    d = spark.createDataFrame([("a", 0, [1.0]), ("a", 3, [4.0])], "series_id string, s long, x array<double>").select("series_id", F.expr("timestamp'2024-01-01 00:00:00' + make_interval(0, 0, 0, CAST(s AS INT))").alias("t"), "x")
    fill = lambda f: [r["x"][0] if r["x"] else None for r in layout.regularize(d, "1 day", f).orderBy("t").collect()]
    assert fill("hold") == [1, 1, 1, 4] and fill("zero") == [1, 0, 0, 4] and fill("null") == [1, None, None, 4] and fill("line") == [1, 2, 3, 4]
    assert {r["series_id"] for r in layout.as_sessions(d, "1 day").collect()} == {"a/1", "a/2"}
    with pytest.raises(ValueError):
        layout.regularize(d, "1 day", "guess")


# ---- baselines and predictors ----


def test_two_stage_program_keeps_its_bounds():
    t = np.arange(12.0)
    x = np.array([0, 1, 2, 3, 40, 5, 6, 7, -30, 9, 10, 11.0])
    cand = [np.array([x[i], *(x[j] + d for j in (i - 1, i + 1) if 0 <= j < 12 for d in (-2, 2)), np.median(x)]) for i in range(12)]
    out = np.array(baselines._least_change(cand, x, t, [], -2.0, 2.0, 3.0))
    assert np.abs(np.diff(out)).max() <= 2 + 1e-9 and np.abs(np.diff(out, 2)).max() <= 3 + 1e-9 and (out[[0, 1, 2]] == x[[0, 1, 2]]).all()


def test_baselines_run_on_every_row(spark, sf):
    n = noise.inject_points(D.s2(spark, sf))
    rows = n.select("series_id", "t", "x")
    b = SpeedBounds(-5e6, 5e6, "signed", 30 * 86400.0)
    for name, f in baselines.ONE_DIM.items():
        assert f(rows, b).count() == rows.count(), name
    spiky = spark.range(60).select(F.lit("s").alias("series_id"), F.timestamp_seconds("id").alias("t"), F.array(F.when(F.col("id") == 30, 500.0).otherwise(F.col("id") * 0.1)).alias("x"))
    one = SpeedBounds(-1.0, 1.0, "signed", 1.0)
    for name in ("speed_window", "speed_accel", "cluster_speed", "lsq_change", "prob_dp", "arima"):
        got = {r["t"].second: r["x_clean"][0] for r in baselines.ONE_DIM[name](spiky, one).collect()}
        assert abs(got[30] - 3.0) < 100, name


def test_predictors_follow_a_lagged_link(spark):
    rng = np.random.default_rng(1)
    x = np.zeros((400, 3))
    for i in range(1, 400):
        x[i, 0], x[i, 1] = 0.7 * x[i - 1, 0] + rng.normal(), 0.9 * x[i - 1, 0] + 0.1 * rng.normal()
        x[i, 2] = rng.normal()
    d = spark.createDataFrame([("s", i, x[i].tolist()) for i in range(400)], "series_id string, s long, x array<double>").select("series_id", F.timestamp_seconds("s").alias("t"), "x")
    for kind in ("ols", "forest", "rbf", "mlp", "transfer_entropy"):
        m = causal.train(d, frac=1.0, predictor=kind)
        miss = x[1:, 1] - m.forecast(x[:-1])[:, 1]
        assert np.nanstd(miss) < 0.6 * x[:, 1].std(), kind
    assert any(s == 0 and t == 1 and q < 0.05 for s, t, _, _, _, q in causal.train(d, frac=1.0).links)


def test_views_and_regret(spark, sf):
    n = noise.inject_points(D.s5m(spark, sf))
    same = metrics.with_truth(baselines.identity(n.select("series_id", "t", F.col("x_true").alias("x"))), n)
    near = metrics.neighbour_overlap(same).first()
    assert near["clean"] == 1.0 and near["raw"] <= 1.0
    assert metrics.pca_view(same).count() == n.count() and metrics.tsne_view(same, 40).count() == 80
    r = Q.regret(spark, sf).first()
    assert r["off"] > 0 and r["on"] > 0 and r["regret"] == pytest.approx(r["off"] - r["on"], abs=2e-4)


# ---- live queries ----


def _feed(tmp_path, spark, frames):
    for k, f in enumerate(frames):
        f.coalesce(1).write.mode("append").parquet(str(tmp_path / "in"))


def _run(spark, tmp_path, name, **options):
    src = stream_table(spark, str(tmp_path / "in"), "series_id string, t timestamp, x array<double>")
    q = clean_stream(src, USERS, **options).writeStream.format("memory").queryName(name).option("checkpointLocation", str(tmp_path / "cp")).outputMode("append").trigger(availableNow=True).start()
    q.awaitTermination(240)
    return {(r["series_id"], r["t"]): r["x_clean"] for r in spark.table(name).collect() if not r["series_id"].startswith("~")}


def _same(live, want):
    assert live.keys() == want.keys()
    assert all(np.allclose(live[k], v) for k, v in want.items())


def test_live_stream_equals_replay(spark, sf, tmp_path):
    """Several batches, rows out of order inside them, a series that falls silent, and a flush."""
    hours = spark.range(40).select(F.expr("timestamp'2024-01-01 00:00:00' + make_interval(0, 0, 0, 0, CAST(id AS INT))").alias("t"), "id")
    value = F.array(F.when(F.col("id") % 7 == 3, 900.0).otherwise(F.col("id") * 1.0))
    busy = hours.select(F.lit("busy").alias("series_id"), "t", value.alias("x"), "id")
    quiet = hours.where("id < 10").select(F.lit("quiet").alias("series_id"), "t", value.alias("x"), "id")
    both = busy.unionByName(quiet)
    _feed(tmp_path, spark, [both.where(f"id >= {k} AND id < {k + 8}").orderBy(F.rand(k)).drop("id") for k in range(0, 40, 8)] + [flush_rows(spark, "2024-02-01"), flush_rows(spark, "2124-03-01")])
    live = _run(spark, tmp_path, "live", idle_s=30 * 86400.0)
    want = {(r["series_id"], r["t"]): r["x_clean"] for r in online.clean_stream_batch(both.drop("id"), USERS).collect()}
    _same(live, want)


def test_live_stream_pauses_and_late_rows(spark, tmp_path):
    """A pause longer than the idle time ends a series; rows behind the watermark are dropped."""
    at = lambda h: F.expr(f"timestamp'2024-01-01 00:00:00' + make_interval(0, 0, 0, 0, {h})")
    rows = [spark.range(1).select(F.lit("a").alias("series_id"), at(h).alias("t"), F.array(F.lit(v)).alias("x")) for h, v in ((0, 1.0), (1, 2.0), (2, 500.0), (3, 3.0), (200, 50.0), (201, 51.0))]
    clock = spark.range(1).select(F.lit("~clock").alias("series_id"), at(120).alias("t"), F.array(F.lit(0.0)).alias("x"))
    late = spark.range(1).select(F.lit("a").alias("series_id"), at(10).alias("t"), F.array(F.lit(7.0)).alias("x"))
    _feed(tmp_path, spark, [rows[0].unionByName(rows[1]), rows[2].unionByName(rows[3]), clock, late, rows[4].unionByName(rows[5]), flush_rows(spark, "2024-02-01"), flush_rows(spark, "2124-03-01")])
    live = _run(spark, tmp_path, "pauses", idle_s=24 * 3600.0)
    stretches = layout.as_sessions(rows[0].unionByName(rows[1]).unionByName(rows[2]).unionByName(rows[3]).unionByName(rows[4]).unionByName(rows[5]), "100 hours")
    want = {("a", r["t"]): r["x_clean"] for r in online.clean_stream_batch(stretches, USERS).collect()}
    _same(live, want)


def test_live_causal_equals_replay(spark, sf, tmp_path):
    d = D.s5m(spark, sf).limit(60).select("series_id", "t", F.transform("x", lambda v: v / 1000).alias("x"))
    model = causal.train(d, frac=1.0)
    b = SpeedBounds(0.0, 2.0, "norm", 3600.0)
    _feed(tmp_path, spark, [d.orderBy("t"), flush_rows(spark, "2030-01-01"), flush_rows(spark, "2130-03-01")])
    src = stream_table(spark, str(tmp_path / "in"), "series_id string, t timestamp, x array<double>")
    q = clean_stream(src, b, model=model, idle_s=3650 * 86400.0).writeStream.format("memory").queryName("causal").option("checkpointLocation", str(tmp_path / "cp")).outputMode("append").trigger(availableNow=True).start()
    q.awaitTermination(240)
    live = {r["t"]: r["x_clean"] for r in spark.table("causal").collect() if not r["series_id"].startswith("~")}
    want = {r["t"]: r["x_clean"] for r in causal.clean_causal(d, b, model).collect()}
    _same(live, want)


# ---- SQL surface ----


def test_sql_surface(spark, sf):
    sqlapi.register(spark)
    s = D.s4(spark, sf)
    s.createOrReplaceTempView("users_in")
    got = spark.sql("SELECT * FROM clean_series(TABLE(users_in) PARTITION BY series_id ORDER BY (t), 3600.0D, -60.0D, 60.0D)")
    assert _clean(got) == _clean(batch.clean_batch(s, USERS))
    n = {r["series_id"]: r["count"] for r in s.groupBy("series_id").count().collect()}
    for r in spark.sql("SELECT series_id, series_quality(t, x[0], 0.01D) AS q FROM users_in GROUP BY series_id").collect():
        assert f'"rows": {n[r["series_id"]]}' in r["q"]
    assert spark.sql("SELECT dtw_distance(array(1D, 2D, 3D), array(1D, 2D, 2D, 3D), -1) AS d").first()["d"] == 0.0


def test_compared_frame_is_built_once(spark, sf):
    n = noise.inject_points(D.s1m(spark, sf))
    assert "md5" in n._jdf.queryExecution().optimizedPlan().toString()
    d = Q.compare(n, Q.BY_DAY, "S1m", only={"identity", "b_ewma"})
    assert "md5" not in d._jdf.queryExecution().optimizedPlan().toString() and d.count() == 2
