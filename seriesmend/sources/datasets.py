"""Series built from the given tables, in series form (series_id, t, x)."""

from __future__ import annotations

from pyspark.sql import DataFrame, SparkSession, Window
from pyspark.sql import functions as F

from .tables import read_table


def _form(df: DataFrame, series, t: str, values: list) -> DataFrame:
    return df.select(series.cast("string").alias("series_id"), F.col(t).cast("timestamp").alias("t"), F.array(*[v.cast("double") for v in values]).alias("x"))


def s1(spark: SparkSession, sf: str) -> DataFrame:
    """Daily order value."""
    day = read_table(spark, sf, "orders").groupBy("o_orderdate").agg(F.round(F.sum("o_totalprice"), 2).alias("v"))
    return _form(day, F.lit("orders"), "o_orderdate", [F.col("v")])


def trailing_mean(df: DataFrame, rows: int = 28, digits: int = 4) -> DataFrame:
    """Every dimension's mean over the last rows: the smooth twin of a series."""
    w = Window.partitionBy("series_id").orderBy("t").rowsBetween(-rows + 1, 0)
    d = df.withColumn("xs", F.collect_list("x").over(w))
    mean = F.transform(F.col("x"), lambda _, i: F.round(F.aggregate(F.transform("xs", lambda r: r[i]), F.lit(0.0), lambda a, v: a + v) / F.size("xs"), digits))
    return d.select("series_id", "t", mean.alias("x"))


def s1m(spark: SparkSession, sf: str) -> DataFrame:
    w = Window.partitionBy("series_id").orderBy("t").rowsBetween(-27, 0)
    return s1(spark, sf).select("series_id", "t", F.array(F.round(F.avg(F.col("x")[0]).over(w), 4)).alias("x"))


def s2(spark: SparkSession, sf: str) -> DataFrame:
    """Monthly order value."""
    month = read_table(spark, sf, "orders").groupBy(F.date_trunc("month", "o_orderdate").alias("m")).agg(F.round(F.sum("o_totalprice"), 2).alias("v"))
    return _form(month, F.lit("monthly"), "m", [F.col("v")])


def s3(spark: SparkSession, sf: str) -> DataFrame:
    """Hourly mean event value."""
    hour = read_table(spark, sf, "events").groupBy(F.date_trunc("hour", "ts").alias("h")).agg(F.round(F.avg("value"), 6).alias("v"))
    return _form(hour, F.lit("hourly"), "h", [F.col("v")])


def s4(spark: SparkSession, sf: str) -> DataFrame:
    """One irregular series per user: event values."""
    return _form(read_table(spark, sf, "events"), F.concat(F.lit("user-"), F.col("user_id")), "ts", [F.col("value")])


def s5(spark: SparkSession, sf: str) -> DataFrame:
    """Daily order value by region, missing days as zero."""
    r = read_table
    dims = r(spark, sf, "nation").join(F.broadcast(r(spark, sf, "region")), F.col("n_regionkey") == F.col("r_regionkey")).select("n_nationkey", "r_regionkey")
    d = r(spark, sf, "orders").join(r(spark, sf, "customer"), F.col("o_custkey") == F.col("c_custkey")).join(F.broadcast(dims), F.col("c_nationkey") == F.col("n_nationkey"))
    wide = d.groupBy("o_orderdate").pivot("r_regionkey", [0, 1, 2, 3, 4]).agg(F.round(F.sum("o_totalprice"), 2)).na.fill(0.0)
    return _form(wide, F.lit("regions"), "o_orderdate", [F.col(str(k)) for k in range(5)])


def s5m(spark: SparkSession, sf: str) -> DataFrame:
    """Smooth twin with a lagged link: region r takes 0.4 of region r - 1 one row earlier."""
    w = Window.partitionBy("series_id").orderBy("t")
    d = trailing_mean(s5(spark, sf)).withColumn("before", F.lag("x").over(w))
    mixed = [F.col("x")[0], *[F.round(0.6 * F.col("x")[k] + 0.4 * F.coalesce(F.col("before")[k - 1], F.col("x")[k - 1]), 4) for k in range(1, 5)]]
    return d.select("series_id", "t", F.array(*mixed).alias("x"))


def s6(spark: SparkSession, sf: str) -> DataFrame:
    """Daily shipped quantity, price, discount, tax."""
    g = read_table(spark, sf, "lineitem").groupBy("l_shipdate").agg(F.round(F.sum("l_quantity"), 4).alias("q"), F.round(F.sum("l_extendedprice"), 2).alias("p"), F.round(F.avg("l_discount"), 8).alias("d"), F.round(F.avg("l_tax"), 8).alias("tx"))
    return _form(g, F.lit("shipped"), "l_shipdate", [F.col(c) for c in ("q", "p", "d", "tx")])


def s6m(spark: SparkSession, sf: str) -> DataFrame:
    return trailing_mean(s6(spark, sf), digits=8)


def s7(spark: SparkSession, sf: str) -> DataFrame:
    """Daily order value by nation, missing days as zero: 25 dimensions."""
    r = read_table
    d = r(spark, sf, "orders").join(r(spark, sf, "customer"), F.col("o_custkey") == F.col("c_custkey"))
    wide = d.groupBy("o_orderdate").pivot("c_nationkey", list(range(25))).agg(F.round(F.sum("o_totalprice"), 2)).na.fill(0.0)
    return _form(wide, F.lit("nations"), "o_orderdate", [F.col(str(k)) for k in range(25)])


def s7m(spark: SparkSession, sf: str) -> DataFrame:
    return trailing_mean(s7(spark, sf))


def s8(spark: SparkSession, sf: str) -> DataFrame:
    """Six flag-status pairs by four measures, gaps held, trailing mean: 24 dimensions."""
    pairs = ["A-F", "A-O", "N-F", "N-O", "R-F", "R-O"]
    d = read_table(spark, sf, "lineitem").withColumn("pair", F.concat_ws("-", "l_returnflag", "l_linestatus"))
    wide = d.groupBy("l_shipdate").pivot("pair", pairs).agg(F.sum("l_quantity").alias("q"), F.sum("l_extendedprice").alias("p"), F.avg("l_discount").alias("d"), F.avg("l_tax").alias("t"))
    w = Window.orderBy("l_shipdate").rowsBetween(Window.unboundedPreceding, 0)  # one row per calendar day
    cols = [f"{p}_{m}" for p in pairs for m in "qpdt"]
    held = wide.select("l_shipdate", *[F.coalesce(F.last(f"`{c}`", ignorenulls=True).over(w), F.lit(0.0)).alias(c) for c in cols])
    return trailing_mean(_form(held, F.lit("flags"), "l_shipdate", [F.col(f"`{c}`") for c in cols]), digits=8)


def s9(spark: SparkSession, sf: str, dims: int = 64) -> DataFrame:
    """Embeddings in id order as a wide series."""
    e = read_table(spark, sf, "embeddings").where("embedding IS NOT NULL")
    return e.select(F.lit("vectors").alias("series_id"), F.timestamp_seconds("vec_id").alias("t"), F.slice("embedding", 1, dims).cast("array<double>").alias("x"))


def s10(spark: SparkSession, sf: str) -> DataFrame:
    """Event value and the number in the event's JSON."""
    e = read_table(spark, sf, "events").withColumn("k", F.from_json("props", "k INT")["k"])
    return _form(e, F.lit("xy"), "ts", [F.col("value"), F.col("k")])


def s10m(spark: SparkSession, sf: str) -> DataFrame:
    return trailing_mean(s10(spark, sf), digits=8)


def s11(spark: SparkSession, sf: str) -> DataFrame:
    """Cumulative events, value and new users per event type, hourly."""
    e = read_table(spark, sf, "events").withColumn("h", F.date_trunc("hour", "ts"))
    first = F.row_number().over(Window.partitionBy("event_type", "user_id").orderBy("ts", "event_id")) == 1
    g = e.withColumn("new", first.cast("int")).groupBy("event_type", "h").agg(F.count("*").alias("events"), F.sum("value").alias("value"), F.sum("new").alias("users"))
    w = Window.partitionBy("event_type").orderBy("h")
    cum = g.select("event_type", "h", *[F.round(F.sum(c).over(w), 6).alias(c) for c in ("events", "value", "users")])
    return cum.select(F.explode(F.array(*[F.struct(F.concat_ws("-", "event_type", F.lit(c)).alias("series_id"), F.col("h").cast("timestamp").alias("t"), F.array(F.col(c).cast("double")).alias("x")) for c in ("events", "value", "users")])).alias("r")).select("r.*")


def s12(spark: SparkSession, sf: str) -> DataFrame:
    """Daily mean price per supplier."""
    g = read_table(spark, sf, "lineitem").groupBy("l_suppkey", "l_shipdate").agg(F.round(F.avg("l_extendedprice"), 4).alias("v"))
    return _form(g, F.concat(F.lit("supplier-"), F.col("l_suppkey")), "l_shipdate", [F.col("v")])


def s13(spark: SparkSession, sf: str) -> DataFrame:
    """Document lengths in id order per source: natural outliers, no truth."""
    return read_table(spark, sf, "documents").select(F.col("source").alias("series_id"), F.timestamp_seconds("doc_id").alias("t"), F.array(F.col("n_chars").cast("double")).alias("x"))


def s14(spark: SparkSession, sf: str) -> DataFrame:
    """Turn lengths per conversation: very short series."""
    return read_table(spark, sf, "conversations").select(F.concat(F.lit("c"), F.col("conv_id")).alias("series_id"), F.timestamp_seconds("turn").alias("t"), F.array(F.length("text").cast("double")).alias("x"))


def s15(spark: SparkSession, sf: str) -> DataFrame:
    """Length of a page's source in id order."""
    return read_table(spark, sf, "pages").select(F.lit("pages").alias("series_id"), F.timestamp_seconds("page_id").alias("t"), F.array(F.length("html").cast("double")).alias("x"))


def s16(spark: SparkSession, sf: str) -> DataFrame:
    """All event values as one long series."""
    return _form(read_table(spark, sf, "events"), F.lit("all"), "ts", [F.col("value")])
