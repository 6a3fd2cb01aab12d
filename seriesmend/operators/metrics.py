"""Accuracy and cost measures over rows with x_true, x and x_clean."""

from __future__ import annotations

from pyspark.sql import DataFrame, Window
from pyspark.sql import functions as F

from ..kernels.paths import dtw as _dtw


def with_truth(cleaned: DataFrame, noisy: DataFrame) -> DataFrame:
    """cleaned joined to the truth by series and time."""
    return cleaned.join(noisy.select("series_id", "t", "x_true", "injected"), ["series_id", "t"])


def cells(df: DataFrame) -> DataFrame:
    d = df.select("series_id", "t", "is_dirty", F.posexplode(F.arrays_zip("x_true", "x", "x_clean")).alias("dim", "c"))
    return d.select("series_id", "t", "dim", "is_dirty", F.col("c.x_true").alias("truth"), F.col("c.x").alias("dirty"), F.col("c.x_clean").alias("clean"))


def measures():
    """RMSE, MAE, RRA, repair size (root of squares and sum), changed cells, all in one aggregate."""
    err, moved, harm = F.col("clean") - F.col("truth"), F.col("clean") - F.col("dirty"), F.col("dirty") - F.col("truth")
    return [
        F.sqrt(F.avg(err * err)).alias("rmse"), F.avg(F.abs(err)).alias("mae"), (1 - F.sum(F.abs(err)) / F.nullif(F.sum(F.abs(moved)) + F.sum(F.abs(harm)), F.lit(0.0))).alias("rra"),
        F.sqrt(F.sum(moved * moved)).alias("repair_l2"), F.sum(F.abs(moved)).alias("repair_l1"), F.count_if(moved != 0).alias("changed"), F.count("*").alias("cells"),
    ]


def score_table(df: DataFrame, by: list[str] | None = None) -> DataFrame:
    c = cells(df)
    return c.groupBy(*by).agg(*measures()) if by else c.agg(*measures())


def rollup(df: DataFrame) -> DataFrame:
    """Measures by series and dimension, by series, and in total."""
    return cells(df).rollup("series_id", "dim").agg(*measures())


def cube(df: DataFrame) -> DataFrame:
    return cells(df).cube("series_id", "dim").agg(*measures())


def detection(df: DataFrame) -> DataFrame:
    """Precision, recall and F1 of the dirty flag against the injected flag."""
    tp, fp, fn = F.count_if(F.expr("is_dirty AND injected")), F.count_if(F.expr("is_dirty AND NOT injected")), F.count_if(F.expr("NOT is_dirty AND injected"))
    d = df.agg(tp.alias("tp"), fp.alias("fp"), fn.alias("fn"))
    return d.select("tp", "fp", "fn", F.expr("tp / nullif(tp + fp, 0)").alias("precision"), F.expr("tp / nullif(tp + fn, 0)").alias("recall"), F.expr("2 * tp / nullif(2 * tp + fp + fn, 0)").alias("f1"))


def path_weight(cleaned: DataFrame, alpha: float, beta: float, unit_s: float) -> DataFrame:
    """series_id, n, kept, weight of the path of unchanged rows: the soft score of each by the
    series' global moments, decayed by the time since the one kept before; the first counts whole.

    Offline and online results get the same scores, so their weights compare."""
    from ..functions import expressions as E
    from .batch import with_score

    rows = with_score(cleaned.select("series_id", "t", "x", "is_dirty"), alpha)
    n = rows.groupBy("series_id").agg(F.count("*").alias("n"))
    gap = (F.unix_micros("t") - F.unix_micros(F.lag("t").over(Window.partitionBy("series_id").orderBy("t")))) / (1e6 * unit_s)
    kept = rows.where("NOT is_dirty").withColumn("gap", F.coalesce(gap, F.lit(0.0)))
    w = kept.groupBy("series_id").agg(F.count("*").alias("kept"), F.sum(F.col("score") * E.decay(F.col("gap"), beta)).alias("weight"))
    return n.join(w, "series_id", "left").select("series_id", "n", F.coalesce("kept", F.lit(0)).alias("kept"), F.coalesce("weight", F.lit(0.0)).alias("weight"))


def regret(offline: DataFrame, online: DataFrame, alpha: float, beta: float, window: int, unit_s: float) -> DataFrame:
    """series_id, n, off, on, regret, bound: path weights of both results and their difference,
    beside the bound n * exp(-beta * (window + 1))."""
    off = path_weight(offline, alpha, beta, unit_s).select("series_id", "n", F.col("weight").alias("off"))
    on = path_weight(online, alpha, beta, unit_s).select("series_id", F.col("weight").alias("on"))
    return off.join(on, "series_id").select("series_id", "n", "off", "on", (F.col("off") - F.col("on")).alias("regret"), (F.col("n") * F.exp(F.lit(-beta * (window + 1)))).alias("bound"))


def timed(spark, runs: dict) -> DataFrame:
    """method, seconds: each frame written to the noop sink, one after the other."""
    import time

    out = []
    for name, make in runs.items():
        began = time.perf_counter()
        make().write.format("noop").mode("overwrite").save()
        out.append((name, time.perf_counter() - began))
    return spark.createDataFrame(out, "method string, seconds double")


def work(df: DataFrame, b, p, limits: DataFrame | None = None) -> DataFrame:
    """series_id, rows, tested, edges: pairs that the pruned search tests and the edges it keeps."""
    import pyarrow as pa

    from ..kernels import paths
    from .batch import arrays, limited, own_bounds, per_series

    def count(table: pa.Table) -> pa.Table:
        table, t_us, x = arrays(table)
        bounds = own_bounds(table, b, x.shape[1])
        t, stats = paths.steps(t_us, bounds), {}
        if p.search == "direct":
            paths.path_dp(x, t, paths.scores(x, *paths.moments(x), p.alpha, p.kind), bounds, p, stats)
        else:
            for og in range(0, len(t), p.window):
                part = slice(og, og + p.window)
                paths.tree_path(x[part], t[part], paths.scores(x[part], *paths.moments(x[part]), p.alpha, p.kind), bounds, p, stats=stats)
        return pa.table({"series_id": table.column("series_id")[:1], "rows": pa.array([len(t)], pa.int64()), **{k: pa.array([int(stats.get(k, 0))], pa.int64()) for k in ("tested", "edges", "updates")}})

    return per_series(limited(df, limits), count, "series_id string, rows long, tested long, edges long, updates long")


def neighbour_overlap(df: DataFrame, sample: int = 400, k: int = 10, seed: int = 5) -> DataFrame:
    """share of the k nearest rows (among a hash-chosen sample, in the truth's units) that stay the
    same after cleaning: a number for what a two-dimensional view shows."""
    import numpy as np

    rows = df.orderBy(F.xxhash64("series_id", "t", F.lit(seed)), "t").limit(sample).select("x_true", "x_clean", "x").toPandas()
    spark = df.sparkSession
    if len(rows) <= k + 1:
        return spark.createDataFrame([], "clean double, raw double")
    truth = np.stack(rows["x_true"])
    sd = np.maximum(truth.std(axis=0), 1e-12)

    def near(m):
        m = np.nan_to_num(np.stack(m) / sd)
        d = ((m[:, None, :] - m[None, :, :]) ** 2).sum(axis=2)
        np.fill_diagonal(d, np.inf)
        return np.argsort(d, axis=1, kind="stable")[:, :k]

    want = near(rows["x_true"])
    share = lambda got: float(np.mean([len(set(a) & set(b)) / k for a, b in zip(want, got, strict=True)]))
    return spark.createDataFrame([(share(near(rows["x_clean"])), share(near(rows["x"])))], "clean double, raw double")


def pca_view(df: DataFrame, column: str = "x_clean") -> DataFrame:
    """series_id, t, p, q: rows projected on the first two principal axes of the truth.

    Second moments are one aggregate; the axes (D x 2 numbers) are found on the driver."""
    import numpy as np

    d = df.select(F.size("x_true")).first()
    if d is None:
        return df.select("series_id", "t", F.lit(0.0).alias("p"), F.lit(0.0).alias("q"))
    d = d[0]
    at = [(i, j) for i in range(d) for j in range(i, d)]
    got = df.agg(*[F.avg(F.col("x_true")[i]).alias(f"m{i}") for i in range(d)], *[F.stddev_pop(F.col("x_true")[i]).alias(f"s{i}") for i in range(d)], *[F.covar_pop(F.col("x_true")[i], F.col("x_true")[j]).alias(f"c{i}_{j}") for i, j in at]).first()
    sd = np.array([got[f"s{i}"] or 1.0 for i in range(d)])
    cov = np.zeros((d, d))
    for i, j in at:
        cov[i, j] = cov[j, i] = got[f"c{i}_{j}"] / (sd[i] * sd[j])
    axes = np.linalg.eigh(cov)[1][:, ::-1][:, :2]
    axes = axes * np.where(axes.sum(axis=0) < 0, -1, 1)
    out = [sum((F.lit(float(axes[i, k] / sd[i])) * (F.col(column)[i] - F.lit(float(got[f"m{i}"]))) for i in range(d)), F.lit(0.0)) for k in range(axes.shape[1])]
    return df.select("series_id", "t", out[0].alias("p"), (out[1] if len(out) > 1 else F.lit(0.0)).alias("q"))


def tsne(points, steps: int = 250, perplexity: float = 20.0, seed: int = 0):
    """Exact t-SNE of a small matrix (driver): n x 2 coordinates."""
    import numpy as np

    rng, n = np.random.default_rng(seed), len(points)
    d = ((points[:, None, :] - points[None, :, :]) ** 2).sum(axis=2)
    p = np.zeros((n, n))
    for i in range(n):
        lo, hi, beta = 0.0, np.inf, 1.0 / max(np.median(d[i]), 1e-12)
        for _ in range(50):
            e = np.exp(-(d[i] - np.delete(d[i], i).min()) * beta)
            e[i] = 0
            q = e / e.sum()
            h = -np.sum(q[q > 0] * np.log2(q[q > 0]))
            if abs(h - np.log2(perplexity)) < 1e-4:
                break
            lo, hi = (beta, hi) if h > np.log2(perplexity) else (lo, beta)
            beta = beta * 2 if hi == np.inf else (lo + hi) / 2
        p[i] = q
    p = np.maximum((p + p.T) / (2 * n), 1e-12)
    y, v = rng.normal(size=(n, 2)) * 1e-2, np.zeros((n, 2))
    for step in range(steps):
        num = 1 / (1 + ((y[:, None, :] - y[None, :, :]) ** 2).sum(axis=2))
        np.fill_diagonal(num, 0)
        w = (p * (4 if step < 60 else 1) - num / num.sum()) * num
        grad = 4 * (np.diag(w.sum(axis=1)) - w) @ y
        v = (0.5 if step < 60 else 0.8) * v - 100.0 * grad
        y = y + v
    return y


def tsne_view(df: DataFrame, sample: int = 150, seed: int = 5) -> DataFrame:
    """kind, n, p, q: a joint t-SNE of a hash-chosen sample of truth and cleaned rows (a bounded
    sample, documented; `pca_view` covers all rows)."""
    import numpy as np

    rows = df.orderBy(F.xxhash64("series_id", "t", F.lit(seed)), "t").limit(sample).select("x_true", "x_clean").toPandas()
    if len(rows) < 3:
        return df.sparkSession.createDataFrame([], "kind string, n int, p double, q double")
    truth, clean = np.stack(rows["x_true"]).astype(float), np.nan_to_num(np.stack(rows["x_clean"]).astype(float))
    sd = np.maximum(truth.std(axis=0), 1e-12)
    y = tsne(np.concatenate([truth, clean]) / sd, perplexity=min(20.0, len(rows) / 4))
    out = [("truth" if i < len(rows) else "clean", i % len(rows), float(a), float(b)) for i, (a, b) in enumerate(y)]
    return df.sparkSession.createDataFrame(out, "kind string, n int, p double, q double")


def gain_over_second(results: DataFrame, ours: str) -> DataFrame:
    """workload, measure value of ours, best other, relative gain (lower is better)."""
    w = Window.partitionBy("workload")
    other = F.min(F.when(F.col("method") != ours, F.col("rmse"))).over(w)
    return results.withColumn("second", other).where(F.col("method") == ours).select("workload", F.col("rmse").alias("ours"), "second", (1 - F.col("rmse") / F.col("second")).alias("gain"))


def spread(sweep: DataFrame) -> DataFrame:
    return sweep.groupBy("method").agg(((F.max("rmse") - F.min("rmse")) / F.min("rmse")).alias("spread"))


def dtw(df: DataFrame, band: int | None = None) -> DataFrame:
    """DTW distance of clean and of raw values to the truth per series and dimension."""
    kind = "series_id string, dim int, clean double, raw double"

    def one(pdf):
        import pandas as pd

        pdf = pdf.sort_values("t")
        truth = pdf["truth"].to_numpy()
        return pd.DataFrame({"series_id": pdf["series_id"][:1], "dim": pdf["dim"][:1], "clean": [_dtw(pdf["clean"].to_numpy(), truth, band)], "raw": [_dtw(pdf["dirty"].to_numpy(), truth, band)]})

    return cells(df).groupBy("series_id", "dim").applyInPandas(one, kind)
