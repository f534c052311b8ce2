"""Joins for special cases: hot keys, runtime filters, last row before."""

from __future__ import annotations

from contextlib import contextmanager

from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import Window as W
from pyspark.sql import functions as F


def salted_join(big: DataFrame, small: DataFrame, big_key: str, small_key: str, salts: int = 16) -> DataFrame:
    """Inner equi-join in which a hot key of ``big`` is dealt over ``salts`` tasks; rows of ``small`` are repeated for each salt.

    For hubs where adaptive skew handling cannot help: outer sides, cached inputs, or joins below an aggregate of the same key.
    """
    left = big.withColumn("_salt", F.pmod(F.monotonically_increasing_id(), F.lit(salts)))
    right = small.withColumn("_salt_of", F.explode(F.sequence(F.lit(0), F.lit(salts - 1)).cast("array<long>")))
    return left.join(right, (F.col(big_key) == F.col(small_key)) & (F.col("_salt") == F.col("_salt_of"))).drop("_salt", "_salt_of")


@contextmanager
def runtime_filters(spark: SparkSession, smallest_scan: str = "0"):
    """Inside, Spark filters a large side of a join by a Bloom filter of the small side's keys where it can; the session's values come back after."""
    names = {"spark.sql.optimizer.runtime.bloomFilter.enabled": "true", "spark.sql.optimizer.runtime.bloomFilter.applicationSideScanSizeThreshold": smallest_scan}
    before = {k: spark.conf.get(k) for k in names}
    for k, v in names.items():
        spark.conf.set(k, v)
    try:
        yield
    finally:
        for k, v in before.items():
            spark.conf.set(k, v)


def last_before(rows: DataFrame, events: DataFrame, key: str, at: str, value: str) -> DataFrame:
    """``rows`` with the ``value`` of their key's last event at or before their time: one union and one window, no range join.

    Both sides have ``key`` and ``at``; of events at one time the largest value counts. Rows without one are left out.
    """
    kind = events.schema[value].dataType
    left = rows.withColumn("_value", F.lit(None).cast(kind)).withColumn("_side", F.lit(1))
    right = events.select(key, at, F.col(value).alias("_value")).withColumn("_side", F.lit(0))
    line = W.partitionBy(key).orderBy(at, "_side", "_value").rowsBetween(W.unboundedPreceding, 0)
    both = left.unionByName(right, allowMissingColumns=True).withColumn(value, F.last("_value", ignorenulls=True).over(line))
    return both.where((F.col("_side") == 1) & F.col(value).isNotNull()).drop("_side", "_value")


def lane_grid(spark: SparkSession, phases: int, lanes: int) -> DataFrame:
    """(phase, lane): every lane of every phase, a small product of two ranges."""
    return spark.range(1, phases + 1).select(F.col("id").cast("int").alias("phase")).crossJoin(spark.range(lanes).select(F.col("id").cast("int").alias("lane")))
