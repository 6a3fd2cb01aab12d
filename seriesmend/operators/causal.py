"""Causal part: training slice, lagged moments, link tests, linear model, fused score."""

from __future__ import annotations

from dataclasses import dataclass

import numpy as np
import pyarrow as pa
from pyspark.sql import DataFrame, Window
from pyspark.sql import functions as F

from ..kernels import causal as K
from ..kernels import paths, predictors
from ..model import Params, SpeedBounds
from .batch import arrays, cleaned_table, limited, matrix, own_bounds, per_series
from .online import replay


@dataclass
class CausalModel:
    """A predictor of a row from the one before, the scale of its residuals, and the links found.

    theta and bias are those of the linear form (NaN bias: no forecast for that dimension)."""

    theta: np.ndarray
    bias: np.ndarray
    scale: np.ndarray
    links: list[tuple[int, int, int, float, float, float]]
    predictor: object = None

    def forecast(self, before: np.ndarray) -> np.ndarray:
        return (self.predictor or predictors.Linear(self.theta, self.bias)).forecast(before)


#: Rows of the training slice that reach the driver for nonlinear predictors and entropy tests.
MOST_TRAINING_ROWS = 20_000


def training_slice(df: DataFrame, frac: float = 0.01, min_rows: int = 50) -> DataFrame:
    """The first rows of every series by time."""
    w = Window.partitionBy("series_id")
    d = df.withColumn("_i", F.row_number().over(w.orderBy("t"))).withColumn("_n", F.count("*").over(w))
    return d.where(F.col("_i") <= F.greatest(F.ceil(frac * F.col("_n")), F.lit(min_rows))).drop("_i", "_n")


def lag_matrix(df: DataFrame, max_lag: int = 2) -> DataFrame:
    """Rows with all dimensions at lags 0 to max_lag in one array f."""
    w = Window.partitionBy("series_id").orderBy("t")
    d = df.select("series_id", "t", "x", *[F.lag("x", k).over(w).alias(f"l{k}") for k in range(1, max_lag + 1)])
    return d.where(F.col(f"l{max_lag}").isNotNull() if max_lag else F.lit(True)).select("series_id", "t", F.concat("x", *[f"l{k}" for k in range(1, max_lag + 1)]).alias("f"))


def moment_sums(lagged: DataFrame, width: int) -> DataFrame:
    """k, v: the count, sums and cross sums of f, partial per partition and summed by Spark."""

    def run(batches):
        n, s, q = 0, np.zeros(width), np.zeros((width, width))
        for batch in batches:
            f = matrix(batch.column(0)).reshape(-1, width)
            f = f[np.isfinite(f).all(axis=1)]
            n, s, q = n + len(f), s + f.sum(axis=0), q + f.T @ f
        yield pa.RecordBatch.from_arrays([pa.array(range(width * width + width + 1), pa.int32()), pa.array([float(n), *s, *q.ravel()])], names=["k", "v"])

    return lagged.select(F.col("f").cast("array<double>").alias("f")).mapInArrow(run, "k int, v double").groupBy("k").agg(F.sum("v").alias("v"))


def lagged_moments(lagged: DataFrame, width: int) -> tuple[int, np.ndarray, np.ndarray]:
    """n, mean and covariance of f; the driver gets width * width numbers."""
    rows = dict(map(tuple, moment_sums(lagged, width).collect()))
    v = np.array([rows[k] for k in sorted(rows)]) if rows else np.zeros(width * width + width + 1)
    n, mean = int(v[0]), v[1 : width + 1] / max(v[0], 1)
    return n, mean, v[width + 1 :].reshape(width, width) / max(n, 1) - np.outer(mean, mean)


def lag_covariance(df: DataFrame, dims: int, max_lag: int = 2) -> DataFrame:
    """a, b, cov: covariance of every two lagged columns (column of dimension v at lag k: k * dims + v)."""
    width = dims * (max_lag + 1)
    sums = moment_sums(lag_matrix(df, max_lag), width)
    n = sums.where("k = 0").select(F.col("v").alias("n"))
    one = sums.where(f"k BETWEEN 1 AND {width}")
    a, b = (one.select((F.col("k") - 1).alias(c), F.col("v").alias(f"s{c}")) for c in "ab")
    cross = sums.where(f"k > {width}").select(F.floor((F.col("k") - width - 1) / width).cast("int").alias("a"), F.pmod(F.col("k") - width - 1, F.lit(width)).alias("b"), F.col("v").alias("q"))
    return cross.join(F.broadcast(a), "a").join(F.broadcast(b), "b").crossJoin(F.broadcast(n)).select("a", "b", (F.col("q") / F.col("n") - F.col("sa") / F.col("n") * F.col("sb") / F.col("n")).alias("cov"))  # width numbers


def links_of(df: DataFrame, dims: int, frac: float = 0.01, max_lag: int = 2, min_rows: int | None = None):
    """n, mean, covariance and tested links (source, target, lag, rho, p, q) of the training slice."""
    rows = training_slice(df, frac, min_rows or max(50, 10 * dims * (max_lag + 1)))
    n, mean, cov = lagged_moments(lag_matrix(rows, max_lag), dims * (max_lag + 1))
    parents = K.select_parents(cov, n, dims, max_lag)
    tests = K.conditional_tests(cov, n, dims, max_lag, parents, max_lag)
    q = K.bh(np.array([t[4] for t in tests]))
    return n, mean, cov, [(*t, float(v)) for t, v in zip(tests, q, strict=True)]


def parents_by(links: list[tuple], dims: int, fdr: float = 0.05) -> list[list[int]]:
    """The sources of every target over all lags whose q-value is below fdr."""
    return [sorted({s for s, target, _, _, _, q in links if target == j and q < fdr}) for j in range(dims)]


def fit_ols(df: DataFrame, parents: list[list[int]]) -> tuple[np.ndarray, np.ndarray]:
    """theta and bias of the linear predictor on given lag-one parents, from one pass over df."""
    dims = len(parents)
    _, mean, cov = lagged_moments(lag_matrix(df, 1), 2 * dims)
    return K.ols(cov, mean, dims, parents)


def training_rows(df: DataFrame, frac: float, min_rows: int) -> tuple[np.ndarray, np.ndarray]:
    """Rows and the rows after them of the training slice, at most MOST_TRAINING_ROWS by time."""
    w = Window.partitionBy("series_id").orderBy("t")
    pairs = training_slice(df, frac, min_rows).withColumn("before", F.lag("x").over(w)).where("before IS NOT NULL").orderBy("t", "series_id").limit(MOST_TRAINING_ROWS)
    got = pairs.select(F.col("before").cast("array<double>").alias("before"), F.col("x").cast("array<double>").alias("x")).toArrow()
    f, y = matrix(got.column("before")), matrix(got.column("x"))
    ok = np.isfinite(f).all(axis=1) & np.isfinite(y).all(axis=1)
    return f[ok], y[ok]


def train(df: DataFrame, frac: float = 0.01, max_lag: int = 2, fdr: float = 0.05, min_rows: int | None = None, predictor: str = "ols", dims: int | None = None) -> CausalModel:
    """One pass over the training slice; every test and linear fit reads its covariance matrix.

    predictor: `ols`, `forest`, `rbf`, `mlp` (these fit on the slice's rows, bounded, on the
    driver), or `transfer_entropy` (parents by entropy instead of correlation, linear fit)."""
    if dims is None:
        first = df.select(F.size("x")).first()
        dims = first[0] if first else 0
    if dims < 2:
        raise ValueError("causal cleaning needs at least two dimensions")
    least = min_rows or max(50, 10 * dims * (max_lag + 1))
    n, mean, cov, links = links_of(df, dims, frac, max_lag, least)
    parents = parents_by(links, dims, fdr)
    if predictor == "transfer_entropy":
        found = transfer_entropy(training_slice(df, frac, least), dims).where("te > 0").collect()  # dims * dims rows
        top = {}
        for r in sorted(found, key=lambda r: -r["te"]):
            top.setdefault(r["target"], []).append(r["source"])
        parents = [sorted({j, *top.get(j, [])[:2]}) for j in range(dims)]
    theta, bias = K.ols(cov, mean, dims, parents)
    scale = np.sqrt(np.maximum(np.diag(cov)[:dims], 0))
    own = None
    if predictor in predictors.KINDS:
        f, y = training_rows(df, frac, least)
        own = predictors.fit(predictor, f, y, parents)
    elif predictor not in ("ols", "transfer_entropy"):
        raise ValueError(f"predictor must be ols, transfer_entropy or one of {sorted(predictors.KINDS)}")
    return CausalModel(theta, bias, scale, links, own)


def transfer_entropy(df: DataFrame, dims: int, bins: int = 4) -> DataFrame:
    """source, target, te (bits): how much the source's bin tells of the target's next bin beyond
    the target's own bin.  Quantile bins per dimension; joint counts are aggregates."""
    cell = df.select("series_id", "t", F.posexplode("x").alias("dim", "v")).where(F.col("dim") < dims)
    q = Window.partitionBy("series_id", "dim").orderBy("v", "t")
    coded = cell.withColumn("b", F.ntile(bins).over(q)).drop("v")
    nxt = F.lead("b").over(Window.partitionBy("series_id", "dim").orderBy("t"))
    target = coded.withColumn("nxt", nxt).where("nxt IS NOT NULL").select("series_id", "t", F.col("dim").alias("target"), F.col("b").alias("own"), "nxt")
    source = coded.select("series_id", "t", F.col("dim").alias("source"), F.col("b").alias("src"))
    joint = target.join(source, ["series_id", "t"]).where("source <> target").groupBy("source", "target", "nxt", "own", "src").agg(F.count("*").alias("n"))
    over = lambda *c: F.sum("n").over(Window.partitionBy("source", "target", *c))
    d = joint.select("source", "target", "n", over().alias("all"), over("own", "src").alias("os"), over("nxt", "own").alias("no"), over("own").alias("o"))
    term = F.col("n") / F.col("all") * F.log2(F.col("n") * F.col("o") / (F.col("os") * F.col("no")))
    return d.groupBy("source", "target").agg(F.sum(term).alias("te"))


def bh_adjust(df: DataFrame, p: str = "p") -> DataFrame:
    """Step-up q-values over all rows.  Rows are tests, as many as pairs of dimensions and lags,
    so the single window is small by nature, whatever the length of the series."""
    m = F.count("*").over(Window.partitionBy(F.lit(1)))
    d = df.withColumn("_r", F.row_number().over(Window.orderBy(p, *[c for c in df.columns if c != p]))).withColumn("_v", F.col(p) * m / F.col("_r"))
    return d.withColumn("q", F.least(F.min("_v").over(Window.orderBy(F.desc("_r"))), F.lit(1.0))).drop("_r", "_v")


def parent_sets(q: DataFrame, fdr: float = 0.05) -> DataFrame:
    """target, parents: the sources with a q-value below fdr at any lag."""
    return q.where(F.col("q") < fdr).groupBy("target").agg(F.sort_array(F.collect_set("source")).alias("parents"))


def with_forecast(df: DataFrame, theta: np.ndarray, bias: np.ndarray) -> DataFrame:
    """df with forecast (array, NULL where a dimension has no model) from the raw row before."""
    before = F.lag("x").over(Window.partitionBy("series_id").orderBy("t"))
    d = df.withColumn("_before", before)
    row = [sum((F.lit(float(w)) * F.col("_before")[j] for j, w in enumerate(r) if w), F.lit(float(c))) if np.isfinite(c) else F.lit(None).cast("double") for r, c in zip(theta, bias, strict=True)]
    return d.withColumn("forecast", F.when(F.col("_before").isNotNull(), F.array(*row))).drop("_before")


def causal_scores(x: np.ndarray, model: CausalModel, standardize: bool = True) -> np.ndarray:
    """exp(-|x_t - forecast|^2) per row, from the raw row before; 1 without any forecast."""
    out = np.ones(len(x))
    if len(x) > 1:
        r = x[1:] - model.forecast(x[:-1])
        if standardize:
            r = r / np.maximum(model.scale, 1e-12)
        out[1:] = np.exp(-np.minimum((np.nan_to_num(r) ** 2).sum(axis=1), 700))
    return out


def clean_causal(df: DataFrame, b: SpeedBounds, model: CausalModel, p: Params = Params(), w_stats: float = 0.5, standardize: bool = True, limits: DataFrame | None = None) -> DataFrame:
    """The online method with the fused statistical and causal score."""
    if not 0 <= w_stats <= 1:
        raise ValueError("w_stats must lie in [0, 1]")

    def clean_one(table: pa.Table) -> pa.Table:
        table, t_us, x = arrays(table)
        bounds = own_bounds(table, b, x.shape[1])
        out, changed, s = replay(x, paths.steps(t_us, bounds), bounds, p, causal_scores(x, model, standardize), w_stats)
        return cleaned_table(table, x, out, changed, s)

    return per_series(limited(df, limits), clean_one)
