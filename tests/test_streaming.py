"""Streams over copies of small tables."""

from __future__ import annotations

from pyspark.sql import functions as F

from fdscope.discover import hybrid
from fdscope.operators import ops
from fdscope.plans.relation import encode
from fdscope.sources import tables
from fdscope.streaming.monitor import IncrementalCover, conflicts, distinct_rows, file_stream, windowed_violations

SF = "/root/testdata/sf0.001"


def test_incremental_cover_equals_discovery(spark, tmp_path):
    rows = spark.read.parquet(f"{SF}/orders.parquet").select("o_orderkey", "o_custkey", "o_orderstatus", "o_orderpriority")
    rows.repartition(3).write.parquet(str(tmp_path / "in"))
    cover = IncrementalCover(spark, rows.columns, str(tmp_path / "history"))
    query = cover.start(file_stream(spark, str(tmp_path / "in"), rows.schema), str(tmp_path / "cp"))
    query.awaitTermination(120)
    assert cover.batches == 3 and cover.result().fds == hybrid.dynamic(encode(rows)).fds


def test_windowed_violations(spark, tmp_path):
    events = spark.read.parquet(f"{SF}/events.parquet").withColumn("even", F.col("event_id") % 2)
    events.repartition(2).write.parquet(str(tmp_path / "in"))
    stream = windowed_violations(file_stream(spark, str(tmp_path / "in"), events.schema, 2), "ts", ["event_type"], "user_id", "1 hour", None, "10000 days")
    query = stream.writeStream.format("memory").queryName("bad").outputMode("update").trigger(availableNow=True).start()
    query.awaitTermination(120)
    per = events.groupBy(F.window("ts", "1 hour"), "event_type").agg(F.count_distinct("user_id").alias("n")).where("n > 1").count()
    assert spark.table("bad").select("start", "event_type").distinct().count() == per


def test_conflicts_and_distinct(spark, tmp_path):
    rows = spark.createDataFrame([(1, "a", 1), (1, "b", 2), (2, "c", 3), (2, "c", 3)], "k int, v string, t int").withColumn("ts", F.timestamp_seconds("t"))
    rows.coalesce(1).write.parquet(str(tmp_path / "in"))
    for name, stream in (("conflict", conflicts(file_stream(spark, str(tmp_path / "in"), rows.schema), "k", "v")), ("once", distinct_rows(file_stream(spark, str(tmp_path / "in"), rows.schema), "ts", ["k", "v"]))):
        stream.writeStream.format("memory").queryName(name).outputMode("append").trigger(availableNow=True).start().awaitTermination(120)
    assert [r.k for r in spark.table("conflict").collect()] == [1] and spark.table("once").count() == 3


def test_sources_and_sinks(spark, tmp_path):
    nation = spark.read.parquet(f"{SF}/nation.parquet")
    for fmt in ("parquet", "csv", "json", "orc"):
        tables.save(nation, str(tmp_path / fmt), fmt)
        assert tables.load(spark, str(tmp_path / fmt), fmt, nation.schema).exceptAll(nation).isEmpty()
    found = spark.createDataFrame([("a", "b", 1)], "lhs string, rhs string, lhs_size bigint")
    for name in ("x", "y"):
        tables.save_catalog(found, str(tmp_path / "catalog"), name)
    assert spark.read.parquet(str(tmp_path / "catalog")).where("relation = 'y'").count() == 1
    assert ops.majority(tables.in_memory(spark, [(1, "p"), (1, "p"), (1, "q")], "k int, v string"), ["k"], "v").first()[:] == (1, "p", 2)
