"""Streams against their batch twins."""

import datetime as dt

from pyspark.sql import functions as F

from viewmend import queries, spaces
from viewmend.streaming import changes as streams
from viewmend.views import elements_frame

SMALL = "/root/testdata/sf0.001"


def test_change_log_is_repaired_once(spark, tmp_path):
    at = lambda h: dt.datetime(2024, 1, 1, h)
    rows = [("c1", at(1), "crm", "drop_relation", "customer", None, None, None), ("c1", at(1), "crm", "drop_relation", "customer", None, None, None), ("c2", at(2), "crm", "add_column", "orders", "x", None, None), ("c3", at(0), "crm", "drop_column", "orders", "o_custkey", None, None)]
    spark.createDataFrame(rows, streams.CHANGE).write.parquet(str(tmp_path / "in"))
    elements = elements_frame(spark, [spaces.customer_bookings()])
    for _ in range(2):  # a restart adds nothing
        source = spark.readStream.schema(streams.CHANGE).parquet(str(tmp_path / "in"))
        streams.repair_stream(source, elements, str(tmp_path / "log"), str(tmp_path / "cp")).awaitTermination()
    log = spark.read.parquet(str(tmp_path / "log" / "batch=*"))
    assert log.select("change_id", "element").distinct().count() == log.count()
    assert {r.change_id for r in log.select("change_id").distinct().collect()} == {"c1", "c3"}


def test_windows_of_a_stream_are_those_of_the_table(spark, tmp_path):
    events = spark.read.parquet(f"{SMALL}/events.parquet")
    events.write.parquet(str(tmp_path / "ev"))
    stream = spark.readStream.schema(events.schema).parquet(str(tmp_path / "ev"))
    q = streams.tumbling(stream, late="1 hour").writeStream.format("memory").queryName("tumbled").outputMode("complete").trigger(availableNow=True).start()
    q.awaitTermination()
    found = {tuple(r) for r in spark.table("tumbled").withColumn("window_start", F.date_format("window_start", "yyyy-MM-dd HH:mm:ss")).collect()}
    assert found == {tuple(r) for r in queries.delta_tumbling(spark, SMALL).collect()}


def test_live_versions(spark):
    rows = [("a", dt.datetime(2024, 1, 1)), ("a", dt.datetime(2024, 1, 3)), ("b", dt.datetime(2024, 1, 2))]
    found = {r.relation: r.version for r in streams.live_versions(spark.createDataFrame(rows, "relation string, ts timestamp")).collect()}
    assert found == {"a": 2, "b": 1}


def test_live_schemas_keep_state_between_triggers(spark, tmp_path):
    at = lambda h: dt.datetime(2024, 1, 1, h)
    change = lambda i, h, kind, relation, column=None, new=None: (f"c{i}", at(h), "crm", kind, relation, column, new, None)
    parts = [
        [change(1, 3, "rename_column", "orders", "note", "remark"), change(2, 1, "add_column", "orders", "note"), change(3, 2, "drop_column", "customer", "c_name")],
        [change(4, 4, "drop_relation", "customer"), change(5, 5, "drop_column", "orders", "o_custkey"), change(6, 5, "add_relation", "loyalty")],
    ]
    seen = {}
    for i, rows in enumerate(parts):
        spark.createDataFrame(rows, streams.CHANGE).coalesce(1).write.parquet(str(tmp_path / "in" / f"p{i}"))
        source = spark.readStream.schema(streams.CHANGE).option("recursiveFileLookup", "true").parquet(str(tmp_path / "in"))
        live = streams.live_schemas(source, {"orders": ["o_orderkey", "o_custkey"], "customer": ["c_custkey", "c_name"]})
        keep = lambda batch, _: seen.update({r.relation: (r.version, list(r.columns), r.alive) for r in batch.collect()})
        live.writeStream.outputMode("update").foreachBatch(keep).option("checkpointLocation", str(tmp_path / "cp")).trigger(availableNow=True).start().awaitTermination()
    assert seen == {"orders": (3, ["o_orderkey", "remark"], True), "customer": (2, ["c_custkey"], False), "loyalty": (1, [], True)}
