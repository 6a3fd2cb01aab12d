"""From tables to series and back: forms, duplicates, calendars, sessions, as-of and interval joins."""

from __future__ import annotations

from pyspark.sql import Column, DataFrame, Window
from pyspark.sql import functions as F


def to_series(df: DataFrame, series: Column, t: str, values: list[Column]) -> DataFrame:
    """Series form of a wide table: one column per dimension."""
    return df.select(series.cast("string").alias("series_id"), F.col(t).cast("timestamp").alias("t"), F.array(*[v.cast("double") for v in values]).alias("x"))


def to_cells(df: DataFrame) -> DataFrame:
    """Cell form: series_id, t, dim, value."""
    return df.select("series_id", "t", F.posexplode("x").alias("dim", "value"))


def from_cells(cells: DataFrame) -> DataFrame:
    """Series form of cells; a row's dimensions stand in the order of dim."""
    rows = cells.groupBy("series_id", "t").agg(F.sort_array(F.collect_list(F.struct("dim", "value"))).alias("c"))
    return rows.select("series_id", "t", F.col("c.value").alias("x"))


def to_wide(df: DataFrame, names: list[str]) -> DataFrame:
    return df.select("series_id", "t", *[F.col("x")[i].alias(n) for i, n in enumerate(names)])


def from_map(df: DataFrame, series: Column, t: str, sensors: Column, names: list[str]) -> DataFrame:
    """Series form of a map of sensor to value; sensors without a value are NULL."""
    return to_series(df.withColumn("__m", sensors), series, t, [F.col("__m")[n] for n in names])


def sensor_map(df: DataFrame, keys: list[str], sensor: str, value: Column) -> DataFrame:
    """One map of sensor to value for each combination of keys."""
    return df.groupBy(*keys).agg(F.map_from_entries(F.sort_array(F.collect_list(F.struct(sensor, value)))).alias("sensors"))


def complete(df: DataFrame) -> DataFrame:
    """Rows without NULL or NaN values (the cleaners accept them and repair such rows)."""
    return df.where(F.col("x").isNotNull() & F.forall("x", lambda v: v.isNotNull() & ~F.isnan(v)))


def between(df: DataFrame, start: str, end: str, series: list[str] | None = None) -> DataFrame:
    """Rows of a time range (end exclusive) and of some series; both filters reach the scan."""
    d = df.where((F.col("t") >= F.lit(start).cast("timestamp")) & (F.col("t") < F.lit(end).cast("timestamp")))
    return d if series is None else d.where(F.col("series_id").isin(series))


def dedup_time(df: DataFrame, how: str = "avg", order: str | None = None) -> DataFrame:
    """One row per series and time: the average of each dimension, or the latest by `order`.

    Averages count only values that are there; a dimension without any is NULL."""
    if how == "latest":
        top = F.max_by("x", order) if order else F.max("x")
        return df.groupBy("series_id", "t").agg(top.alias("x"))
    if how != "avg":
        raise ValueError("how must be avg or latest")
    mean = to_cells(df).groupBy("series_id", "t", "dim").agg(F.avg(F.nanvl("value", F.lit(None))).alias("value"))
    return from_cells(mean)


def regularize(df: DataFrame, every: str = "1 day", fill: str = "hold") -> DataFrame:
    """Every series on its calendar from first to last row; gaps are `zero`, `hold`, `line` or `null`.

    The calendar of a series is made by one explode; filling needs one window by series."""
    if fill not in ("zero", "hold", "line", "null"):
        raise ValueError("fill must be zero, hold, line or null")
    span = df.groupBy("series_id").agg(F.min("t").alias("a"), F.max("t").alias("b"), F.max(F.size("x")).alias("d"))
    days = span.select("series_id", "d", F.explode(F.sequence("a", "b", F.expr(f"interval {every}"))).alias("t"))
    full = days.join(df.select("series_id", "t", "x"), ["series_id", "t"], "left")
    if fill == "zero":
        return full.select("series_id", "t", F.coalesce("x", F.array_repeat(F.lit(0.0), F.col("d"))).alias("x"))
    if fill == "null":
        return full.select("series_id", "t", "x")
    if fill == "line":
        from .batch import interpolate

        return interpolate(full, F.col("x").isNotNull()).select("series_id", "t", F.col("x_clean").alias("x"))
    held = F.last("x", ignorenulls=True).over(Window.partitionBy("series_id").orderBy("t"))
    return full.select("series_id", "t", held.alias("x"))


def split_sessions(df: DataFrame, gap: str, ties: list[str] | None = None) -> DataFrame:
    """df with session: rows of a series that follow a gap longer than `gap` begin a new one.
    Sessions become series of their own by joining both names, so no edge spans an outage."""
    w = Window.partitionBy("series_id").orderBy("t", *(ties or []))
    new = F.coalesce((F.col("t") > F.lag("t").over(w) + F.expr(f"interval {gap}")).cast("int"), F.lit(1))
    return df.withColumn("__new", new).withColumn("session", F.sum("__new").over(w)).drop("__new")


def as_sessions(df: DataFrame, gap: str) -> DataFrame:
    """Series form whose series are the sessions of df's."""
    return split_sessions(df, gap).select(F.concat_ws("/", "series_id", "session").alias("series_id"), "t", "x")


def tumbling(df: DataFrame, t: str, width: str, keys: list[str], aggregates: list[Column], slide: str | None = None) -> DataFrame:
    """start, keys and aggregates of tumbling (or, with slide, overlapping) windows."""
    win = F.window(t, width, slide) if slide else F.window(t, width)
    return df.groupBy(win.alias("__w"), *keys).agg(*aggregates).withColumn("start", F.col("__w.start")).drop("__w")


def asof_join(left: DataFrame, right: DataFrame, left_t: str, right_t: str, values: list[str], by: list[str] | None = None, direction: str = "backward", tolerance: str | None = None, block: str = "30 days") -> DataFrame:
    """left with `values` of the right row nearest in time: the last at or before it (backward),
    the first at or after it (forward), or the nearer of both (nearest; ties to the earlier).

    Both sides are merged by time and the right row is carried along a window.  Windows are
    cut into blocks of time, so neither a key nor the whole of time must fit in one task; what
    a block takes from its neighbours is one row per key and block."""
    by = by or []
    if direction == "nearest":
        back = asof_join(left.withColumn("__id", F.monotonically_increasing_id()), right.withColumn("__rt", F.col(right_t)), left_t, right_t, [*values, "__rt"], by, "backward", tolerance, block)
        both = asof_join(back.withColumnsRenamed({v: f"__b_{v}" for v in [*values, "__rt"]}), right.withColumn("__rt", F.col(right_t)), left_t, right_t, [*values, "__rt"], by, "forward", tolerance, block)
        behind = F.unix_micros(left_t) - F.unix_micros("__b___rt")
        ahead = F.unix_micros("__rt") - F.unix_micros(left_t)
        use_back = F.col("__b___rt").isNotNull() & (F.col("__rt").isNull() | (behind <= ahead))
        return both.select(*left.columns, *[F.when(use_back, F.col(f"__b_{v}")).otherwise(F.col(v)).alias(v) for v in values])
    back = direction == "backward"
    step = F.expr(f"timestampdiff(MICROSECOND, timestamp'1970-01-01 00:00:00', timestamp'1970-01-01 00:00:00' + interval {block})")
    side = lambda t: F.floor(F.unix_micros(t) / step)
    keys = [F.col(c) for c in by]
    lefts = left.select(F.struct(*left.columns).alias("__l"), *keys, F.col(left_t).alias("__t"), side(left_t).alias("__block"))
    rights = right.select(F.struct(F.col(right_t).alias("__at"), *values).alias("__r"), *keys, F.col(right_t).alias("__t"), side(right_t).alias("__block"))
    # The last (first) right row of each earlier (later) block: a row per key and block.
    edge = rights.groupBy(*by, "__block").agg((F.max("__r") if back else F.min("__r")).alias("__e"))
    w = Window.partitionBy(*by).orderBy("__block")
    blocks = lefts.select(*by, "__block").distinct().join(edge, [*by, "__block"], "full")
    beside = (F.last("__e", ignorenulls=True).over(w.rowsBetween(Window.unboundedPreceding, -1)) if back else F.first("__e", ignorenulls=True).over(w.rowsBetween(1, Window.unboundedFollowing))).alias("__e")
    carried = blocks.select(*by, "__block", beside)
    merged = lefts.unionByName(rights, allowMissingColumns=True)
    inside = Window.partitionBy(*by, "__block").orderBy(F.asc("__t") if back else F.desc("__t"), F.col("__l").isNotNull(), "__r" if back else F.desc("__r")).rowsBetween(Window.unboundedPreceding, 0)
    found = merged.withColumn("__f", F.last("__r", ignorenulls=True).over(inside)).where("__l IS NOT NULL")
    found = found.alias("f").join(carried.alias("c"), [F.col(f"f.{k}").eqNullSafe(F.col(f"c.{k}")) for k in [*by, "__block"]], "left").select("f.__l", "f.__t", F.coalesce("f.__f", "c.__e").alias("__f"))
    near = F.col("__f")
    if tolerance is not None:
        late = F.expr(f"interval {tolerance}")
        near = F.when((F.col("__f.__at") + late >= F.col("__t")) if back else (F.col("__f.__at") <= F.col("__t") + late), near)
        found = found.withColumn("__f", near)
    return found.select("__l.*", *[F.col("__f")[v].alias(v) for v in values])


def interval_pairs(left: DataFrame, right: DataFrame, left_t: str, right_t: str, within_s: float, by: list[str] | None = None) -> DataFrame:
    """Pairs (l, r) of rows at most within_s seconds apart, by an equi-join on buckets of that
    width; each left row meets three buckets."""
    by = by or []
    bucket = lambda t: F.floor(F.unix_micros(t) / (1e6 * within_s))
    ls = left.select(F.struct("*").alias("l"), *by, F.unix_micros(left_t).alias("__lt"), F.explode(F.array(*[bucket(left_t) + k for k in (-1, 0, 1)])).alias("__b"))
    rs = right.select(F.struct("*").alias("r"), *by, F.unix_micros(right_t).alias("__rt"), bucket(right_t).alias("__b"))
    return ls.join(rs, [*by, "__b"]).where(F.abs(F.col("__lt") - F.col("__rt")) <= int(1e6 * within_s)).select("l", "r")


def profile(df: DataFrame, dim: int = 0) -> DataFrame:
    """Count, range, moments and quartiles of one dimension per series."""
    v = F.col("x")[dim]
    q = F.percentile(v, F.array(F.lit(0.25), F.lit(0.5), F.lit(0.75)))
    return df.groupBy("series_id").agg(F.count("*").alias("n"), F.min(v).alias("lo"), F.max(v).alias("hi"), F.avg(v).alias("mean"), F.stddev_pop(v).alias("sd"), F.skewness(v).alias("skew"), F.kurtosis(v).alias("kurt"), q.alias("q"))


def scaled(df: DataFrame, columns: list[str], by: str = "x") -> DataFrame:
    """df with array columns in units of each dimension's deviation in `by` (constant dimensions
    keep their unit), so that distances do not add up different units."""
    from .batch import global_moments

    m = global_moments(df.select("series_id", "t", F.col(by).alias("x"))).select("series_id", F.col("sd").alias("__sd"))
    unit = lambda c: F.zip_with(F.col(c), F.col("__sd"), lambda v, s: F.when(s > 0, v / s).otherwise(v))
    return df.join(m, "series_id").withColumns({c: unit(c) for c in columns}).select(*df.columns)
