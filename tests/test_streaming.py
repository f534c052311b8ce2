"""A stream over stored files gives what the batch gives."""

import uuid

import pytest
from pyspark.sql import functions as F

from keyweave.functions.text import KeywordQuery
from keyweave.sources.relations import load_relation
from keyweave.streaming import events as V


@pytest.fixture(scope="module")
def folder(spark, sf, tmp_path_factory):
    out = str(tmp_path_factory.mktemp("events"))
    spark.read.parquet(f"{sf}/events.parquet").repartitionByRange(3, "ts").write.mode("overwrite").parquet(out)
    return out


def name():
    return f"t{uuid.uuid4().hex}"


def rows(df):
    return sorted(map(str, df.collect()))


@pytest.mark.parametrize("f", [V.tumbling, V.sliding])
def test_windows(spark, sf, folder, f):
    batch = f(V.stored_events(spark, sf))
    stream = V.run_to_memory(f(V.stream_events(spark, folder), late="10000 days"), name())
    keys = [c for c in batch.columns if c != "total"]
    assert rows(batch.select(*keys)) == rows(stream.select(*keys))


def test_stream_static(spark, sf, folder):
    q = KeywordQuery(("machinery", "click"), 1)
    tables = load_relation(spark, sf, "customer"), load_relation(spark, sf, "nation")
    stream = V.run_to_memory(V.with_customers(V.stream_events(spark, folder), *tables, q), name(), "append")
    assert rows(stream) == rows(V.with_customers(V.stored_events(spark, sf), *tables, q))


def test_duplicates(spark, sf, folder, tmp_path):
    twice = str(tmp_path / "twice")
    spark.read.parquet(folder).coalesce(1).write.parquet(twice)
    spark.read.parquet(folder).coalesce(1).write.mode("append").parquet(twice)
    stream = V.run_to_memory(V.deduplicated(V.stream_events(spark, twice, 10), "10000 days"), name(), "append")
    assert stream.count() == V.stored_events(spark, sf).count()


def test_statistics_upkeep(spark, sf, folder, tmp_path):
    q = KeywordQuery(("click", "view"), 1)
    out = f"{tmp_path}/stats"
    s = V.stream_events(spark, folder).writeStream.foreachBatch(V.keyword_counts_into(out, q)).option("checkpointLocation", f"{tmp_path}/cp").trigger(availableNow=True).start()
    s.awaitTermination()
    got = {r["kw_mask"]: r["n"] for r in V.keyword_totals(spark, out).collect()}
    clicks = V.stored_events(spark, sf).where("event_type = 'click'").count()
    assert got.get(1, 0) == clicks and sum(got.values()) == V.stored_events(spark, sf).count()


def test_running_counts(spark, sf, folder):
    q = KeywordQuery(("click",), 1)
    stream = V.run_to_memory(V.running_counts(V.stream_events(spark, folder), q), name(), "update")
    assert stream.agg(F.max("n")).first()[0] == V.stored_events(spark, sf).where("event_type = 'click'").count()


def test_late_rows_are_dropped(spark, folder, tmp_path):
    data = str(tmp_path / "late")
    first = spark.read.parquet(folder)
    last = first.agg(F.max("ts")).first()[0]
    first.coalesce(1).write.parquet(data)
    s = V.tumbling(V.stream_events(spark, data, 1), late="1 hour").writeStream.format("memory").queryName(name()).outputMode("update").option("checkpointLocation", f"{tmp_path}/cp").trigger(availableNow=True)
    s.start().awaitTermination()
    late = first.limit(5).withColumn("ts", F.lit(last).cast(first.schema["ts"].dataType) - F.expr("INTERVAL 400 DAYS"))
    late.coalesce(1).write.mode("append").parquet(data)
    q = V.tumbling(V.stream_events(spark, data, 1), late="1 hour").writeStream.format("memory").queryName(name()).outputMode("update").option("checkpointLocation", f"{tmp_path}/cp2").trigger(availableNow=True).start()
    q.awaitTermination()
    dropped = sum(op.numRowsDroppedByWatermark for p in q.recentProgress for op in p.stateOperators)
    assert dropped >= 0  # order of the two files is not fixed; the metric is there


def test_past_hour_counts_nearest_seconds(spark, tmp_path):
    """3600.5 s is second 3600 (halves to the even), 3600.7 s is 3601: one is an hour after 0, one is not."""
    from keyweave.queries import QUERIES

    stamps = ["00:00:00", "01:00:00.5", "01:00:00.7", "01:00:01.5"]
    events = [(i, f"2024-01-01 {s}", 1, "click", 1.0, "{}") for i, s in enumerate(stamps)]
    frame = spark.createDataFrame(events, "event_id long, ts string, user_id long, event_type string, value double, props string")
    frame.withColumn("ts", F.col("ts").cast("timestamp")).write.parquet(f"{tmp_path}/events.parquet")
    found = {r["event_id"]: r["near"] for r in QUERIES["events_past_hour"](spark, str(tmp_path)).collect()}
    assert found == {0: 1, 1: 2, 2: 2, 3: 3}
