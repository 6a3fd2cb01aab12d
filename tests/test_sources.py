"""Readers, sinks and stream outputs."""

from pyspark.sql import functions as F

from seriesmend.model import SpeedBounds
from seriesmend.operators import batch
from seriesmend.sources import datasets as D
from seriesmend.sources.tables import read_series, stream_table, upsert_sink, write_series
from seriesmend.streaming.live import running_quality

FLAT = "series_id string, t timestamp, v double"


def _flat(spark, sf):
    return D.s4(spark, sf).select("series_id", "t", F.col("x")[0].alias("v"))


def test_formats_round_trip(spark, sf, tmp_path):
    want = sorted(map(tuple, _flat(spark, sf).collect()))
    for fmt in ("csv", "json", "orc", "parquet"):
        path = str(tmp_path / fmt)
        _flat(spark, sf).write.format(fmt).options(timestampFormat="yyyy-MM-dd HH:mm:ss.SSSSSS").save(path)
        got = read_series(spark, path, fmt, FLAT, **({"timestampFormat": "yyyy-MM-dd HH:mm:ss.SSSSSS"} if fmt in ("csv", "json") else {}))
        assert sorted(map(tuple, got.collect())) == want, fmt


def test_bucketed_sink_prunes(spark, sf, tmp_path):
    write_series(D.s4(spark, sf), str(tmp_path / "s"), 4)
    back = spark.read.parquet(str(tmp_path / "s"))
    assert back.count() == D.s4(spark, sf).count()
    one = back.where("bucket = 1 AND series_id = 'user-1'")
    plan = one._jdf.queryExecution().executedPlan().toString()
    assert "PartitionFilters: [isnotnull(bucket" in plan and "PushedFilters: [IsNotNull(series_id), EqualTo(series_id,user-1)" in plan


def test_batches_are_written_once_however_often_they_come(spark, tmp_path):
    sink = upsert_sink(str(tmp_path / "out"))
    for n in (5, 7, 7):
        sink(spark.range(n), 3)
    sink(spark.range(2), 4)
    assert spark.read.parquet(str(tmp_path / "out")).where("batch = 3").count() == 7


def test_running_quality_in_update_mode(spark, sf, tmp_path):
    s = batch.clean_batch(D.s4(spark, sf), SpeedBounds(-60.0, 60.0, "signed", 3600.0)).select("series_id", "t", "x", "x_clean", "is_dirty")
    s.coalesce(1).write.parquet(str(tmp_path / "in"))
    src = stream_table(spark, str(tmp_path / "in"), "series_id string, t timestamp, x array<double>, x_clean array<double>, is_dirty boolean")
    q = running_quality(src, width="1 day").writeStream.format("memory").queryName("quality").option("checkpointLocation", str(tmp_path / "cp")).outputMode("update").trigger(availableNow=True).start()
    q.awaitTermination(120)
    got = {(r["series_id"], r["start"]): (r["rows"], r["changed"]) for r in spark.table("quality").collect()}
    want = s.groupBy("series_id", F.date_trunc("day", "t").alias("start")).agg(F.count("*").alias("rows"), F.count_if("is_dirty").alias("changed")).collect()
    assert got == {(r["series_id"], r["start"]): (r["rows"], r["changed"]) for r in want}
