"""The event stream: the same windowed aggregates on a stream and on a stored table, late data, and fresh statistics."""

from __future__ import annotations

from collections.abc import Iterator

from pyspark.sql import Column, DataFrame, SparkSession
from pyspark.sql import functions as F

from keyweave.functions.text import KeywordQuery, keyword_mask


def stream_events(spark: SparkSession, path: str, files_per_trigger: int = 1) -> DataFrame:
    """``events`` as a file stream; ``path`` is a folder of Parquet files of its schema."""
    schema = spark.read.parquet(path).schema
    rows = spark.readStream.schema(schema).option("maxFilesPerTrigger", files_per_trigger).parquet(path)
    return rows.withColumn("ts", F.col("ts").cast("timestamp"))


def stored_events(spark: SparkSession, sf_dir: str) -> DataFrame:
    return spark.read.parquet(f"{sf_dir}/events.parquet").withColumn("ts", F.col("ts").cast("timestamp"))


def nearest_second(ts: str) -> Column:
    """Seconds since 1970 to the nearest whole one, halves to the even: casting a timestamp cuts its fraction off instead."""
    return F.rint(F.col(ts).cast("timestamp").cast("double")).cast("long")


def tumbling(events: DataFrame, late: str = "1 hour", width: str = "1 day") -> DataFrame:
    rows = events.withWatermark("ts", late) if events.isStreaming else events
    return rows.groupBy(F.window("ts", width), "event_type").agg(F.count("*").alias("n"), F.sum("value").alias("total")).select(F.col("window.start").alias("start"), "event_type", "n", "total")


def sliding(events: DataFrame, late: str = "1 hour", width: str = "1 day", step: str = "6 hours") -> DataFrame:
    rows = events.withWatermark("ts", late) if events.isStreaming else events
    return rows.groupBy(F.window("ts", width, step)).agg(F.count("*").alias("n")).select(F.col("window.start").alias("start"), "n")


def sessions(events: DataFrame, late: str = "1 hour", gap: str = "12 hours") -> DataFrame:
    rows = events.withWatermark("ts", late) if events.isStreaming else events
    return rows.groupBy(F.session_window("ts", gap).alias("s"), "user_id").agg(F.count("*").alias("n")).select("user_id", F.col("s.start").alias("start"), F.col("s.end").alias("end"), "n")


def with_customers(events: DataFrame, customer: DataFrame, nation: DataFrame, query: KeywordQuery) -> DataFrame:
    """Stream-static join: events of customers and their nations, each with its keyword mask."""
    people = customer.join(nation, customer["c_nationkey"] == nation["n_nationkey"]).select("c_custkey", "n_name", keyword_mask(("c_mktsegment",), query).alias("customer_mask"))
    return events.select("event_id", "user_id", "event_type", keyword_mask(("event_type",), query).alias("event_mask")).join(people, F.col("user_id") == F.col("c_custkey"))


def deduplicated(events: DataFrame, late: str = "1 hour") -> DataFrame:
    return events.withWatermark("ts", late).dropDuplicatesWithinWatermark(["event_id"]) if events.isStreaming else events.dropDuplicates(["event_id"])


def keyword_counts_into(path: str, query: KeywordQuery):
    """A foreachBatch function that adds each batch's keyword counts to a Parquet table, one folder a batch, so a repeated batch replaces itself."""

    def add(batch: DataFrame, batch_id: int) -> None:
        masked = batch.select(keyword_mask(("event_type",), query).alias("kw_mask"))
        masked.groupBy("kw_mask").agg(F.count("*").alias("n")).write.mode("overwrite").parquet(f"{path}/batch={batch_id}")

    return add


def keyword_totals(spark: SparkSession, path: str) -> DataFrame:
    return spark.read.parquet(path).groupBy("kw_mask").agg(F.sum("n").alias("n"))


def running_counts(events: DataFrame, query: KeywordQuery) -> DataFrame:
    """Running count for each keyword, kept in state (arbitrary stateful processing)."""
    import pandas as pd

    def count(key, batches: Iterator[pd.DataFrame], state) -> Iterator[pd.DataFrame]:
        n = (state.get[0] if state.exists else 0) + sum(len(b) for b in batches)
        state.update((n,))
        yield pd.DataFrame({"keyword": [key[0]], "n": [n]})

    words = F.explode(F.array(*[F.when(F.lower("event_type") == w, F.lit(w)) for w in query.words])).alias("keyword")
    hits = events.select(words).where("keyword is not null")
    return hits.groupBy("keyword").applyInPandasWithState(count, "keyword string, n long", "n long", "update", "NoTimeout")


def run_to_memory(frame: DataFrame, name: str, mode: str = "complete") -> DataFrame:
    """Run a stream over what is there and give the sink's table."""
    q = frame.writeStream.format("memory").queryName(name).outputMode(mode).trigger(availableNow=True).start()
    q.awaitTermination()
    return frame.sparkSession.table(name)
