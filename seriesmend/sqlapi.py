"""Cleaning from SQL: scalar and aggregate functions and a table function.

After `register(spark)`, views in series form can be cleaned by

    SELECT * FROM clean_series(TABLE(s) PARTITION BY series_id ORDER BY (t), 3600.0, -60.0, 60.0)

with the time unit in seconds and the two speed bounds."""

from __future__ import annotations

import numpy as np
import pandas as pd
from pyspark.sql import SparkSession
from pyspark.sql import functions as F
from pyspark.sql.functions import AnalyzeArgument, AnalyzeResult, pandas_udf
from pyspark.sql.types import ArrayType, BooleanType, DoubleType, StringType, StructType, TimestampType

from .kernels import paths
from .kernels.causal import p_value
from .model import Params, SpeedBounds


@pandas_udf(DoubleType())
def pvalue(rho: pd.Series, dof: pd.Series) -> pd.Series:
    """Two-sided p-value of a partial correlation."""
    return pd.Series([None if pd.isna(r) or pd.isna(d) else p_value(float(r), float(d)) for r, d in zip(rho, dof, strict=True)], dtype="float64")


@pandas_udf(DoubleType())
def dtw_distance(a: pd.Series, b: pd.Series, band: pd.Series) -> pd.Series:
    """Dynamic time warping distance of two arrays; a negative band means none."""
    return pd.Series([None if x is None or y is None else paths.dtw(np.asarray(x, float), np.asarray(y, float), None if w is None or w < 0 else int(w)) for x, y, w in zip(a, b, band, strict=True)], dtype="float64")


@pandas_udf(DoubleType())
def soft_score(z: pd.Series, alpha: pd.Series) -> pd.Series:
    """exp(-alpha |z|) of a standardised distance."""
    return np.exp(-alpha * z.abs())


@pandas_udf(DoubleType())
def rra(truth: pd.Series, dirty: pd.Series, clean: pd.Series) -> float:
    """Relative repair accuracy of a group's cells (an aggregate)."""
    whole = (dirty - clean).abs().sum() + (dirty - truth).abs().sum()
    return float(1 - (clean - truth).abs().sum() / whole) if whole > 0 else float("nan")


@pandas_udf(StringType())
def series_quality(t: pd.Series, x: pd.Series, bound: pd.Series) -> str:
    """rows, steps faster than the bound (per second) and mean soft score of a series, as JSON (an
    aggregate over t, the first dimension and the bound)."""
    order = np.argsort(t.to_numpy(), kind="stable")
    v, when = x.to_numpy(float)[order], pd.to_datetime(t).astype("int64").to_numpy()[order] / 1e9
    dt = np.diff(when)
    with np.errstate(divide="ignore", invalid="ignore"):
        over = int((np.abs(np.diff(v)) / dt > float(bound.iloc[0]))[dt > 0].sum()) if len(v) > 1 else 0
    s = paths.scores(v[:, None], *paths.moments(v[:, None]), Params().alpha)
    return f'{{"rows": {len(v)}, "steps_over": {over}, "mean_score": {float(s.mean()):.6f}}}'


class CleanSeries:
    """Table function: one partition is one series; rows come in the order asked for."""

    @staticmethod
    def analyze(rows: AnalyzeArgument, unit: AnalyzeArgument, lo: AnalyzeArgument, hi: AnalyzeArgument) -> AnalyzeResult:
        if not rows.isTable:
            raise ValueError("the first argument must be a table")
        kind = StructType().add("series_id", StringType()).add("t", TimestampType()).add("x", ArrayType(DoubleType())).add("x_clean", ArrayType(DoubleType())).add("is_dirty", BooleanType())
        return AnalyzeResult(schema=kind)

    def __init__(self):
        self.rows, self.bounds = [], None

    def eval(self, row, unit: float, lo: float, hi: float):
        self.rows.append((row["series_id"], row["t"], row["x"]))
        self.bounds = SpeedBounds(float(lo), float(hi), "signed", float(unit))

    def terminate(self):
        if not self.rows:
            return
        d = max((len(x) for _, _, x in self.rows if x is not None), default=1)
        x = np.array([[np.nan if v is None else v for v in x] if x is not None and len(x) == d else [np.nan] * d for _, _, x in self.rows], float)
        t = paths.steps(np.array([int(pd.Timestamp(t).value // 1000) for _, t, _ in self.rows]), self.bounds)
        b, p = self.bounds.for_dims(d), Params()
        _, _, keep = paths.path_dp(x, t, paths.scores(x, *paths.moments(x), p.alpha, p.kind), b, p)
        clean = paths.interpolate(x, t, keep, p.edge_policy)
        for (sid, when, raw), c, k in zip(self.rows, clean, keep, strict=True):
            yield str(sid), when, raw, c.tolist(), not bool(k)


def register(spark: SparkSession) -> None:
    """Make the functions known to a session."""
    for name, f in (("pvalue", pvalue), ("dtw_distance", dtw_distance), ("soft_score", soft_score), ("rra", rra), ("series_quality", series_quality)):
        spark.udf.register(name, f)
    spark.udtf.register("clean_series", F.udtf(CleanSeries))
