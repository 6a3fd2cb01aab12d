"""Reproducible noise: every number is a hash of seed, series, time and dimension."""

from __future__ import annotations

from pyspark.sql import Column, DataFrame, Window
from pyspark.sql import functions as F

from ..functions.expressions import gaussian, uniform
from .batch import global_moments


def _inject(df: DataFrame, chosen: Column, scale: float, seed: int, digits: int = 4, dim_frac: float = 1.0) -> DataFrame:
    """series_id, t, x_true, x, injected: chosen rows get Gaussian noise of scale * |mean|."""
    at = F.unix_micros("t")
    d = df.join(F.broadcast(global_moments(df).select("series_id", "mu")), "series_id").withColumn("injected", chosen)
    hit = lambda i: F.col("injected") & (uniform(F.lit(seed), F.col("series_id"), at, i, F.lit("dim")) < dim_frac) if dim_frac < 1 else F.col("injected")
    noisy = F.transform("x", lambda v, i: F.when(hit(i), F.round(v + scale * F.abs(F.col("mu")[i]) * gaussian(F.lit(seed), F.col("series_id"), at, i), digits)).otherwise(v))
    return d.select("series_id", "t", F.col("x").alias("x_true"), noisy.alias("x"), "injected")


def inject_points(df: DataFrame, rate: float = 0.2, scale: float = 0.3, seed: int = 42) -> DataFrame:
    """Point-wise noise; the rows chosen at a lower rate are among those of a higher one."""
    return _inject(df, uniform(F.lit(seed), F.col("series_id"), F.unix_micros("t"), F.lit("row")) < rate, scale, seed)


def inject_segments(df: DataFrame, rate: float = 0.2, seg_len: int = 10, scale: float = 0.3, seed: int = 42) -> DataFrame:
    """Whole blocks of seg_len consecutive rows."""
    block = F.floor((F.row_number().over(Window.partitionBy("series_id").orderBy("t")) - 1) / seg_len)
    d = df.withColumn("_b", block)
    return _inject(d, uniform(F.lit(seed), F.col("series_id"), F.col("_b"), F.lit("block")) < rate, scale, seed)


def inject_dims(df: DataFrame, rate: float = 0.2, dim_frac: float = 0.5, scale: float = 0.3, seed: int = 42) -> DataFrame:
    """Point-wise, but each dimension of a chosen row is hit with probability dim_frac."""
    return _inject(df, uniform(F.lit(seed), F.col("series_id"), F.unix_micros("t"), F.lit("row")) < rate, scale, seed, dim_frac=dim_frac)


def inject_spikes(df: DataFrame, size: float, rate: float = 0.05, seed: int = 42) -> DataFrame:
    """Jumps of size times the deviation, up or down: spikes when large, small jumps when small."""
    at = F.unix_micros("t")
    d = df.join(F.broadcast(global_moments(df).select("series_id", "sd")), "series_id")
    d = d.withColumn("injected", uniform(F.lit(seed), F.col("series_id"), at, F.lit("row")) < rate)
    sign = F.when(uniform(F.lit(seed), F.col("series_id"), at, F.lit("sign")) < 0.5, -1.0).otherwise(1.0)
    noisy = F.transform("x", lambda v, i: F.when(F.col("injected"), v + sign * size * F.col("sd")[i]).otherwise(v))
    return d.select("series_id", "t", F.col("x").alias("x_true"), noisy.alias("x"), "injected")
