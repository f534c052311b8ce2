"""Connected components of an edge table, and bit tables of bounded size for membership."""

from __future__ import annotations

from collections.abc import Iterator

import numpy as np
import pyarrow as pa
from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from keyweave.llm import _vector as V
from keyweave.llm._shared import discard, map_arrow, written

#: Bits of a membership table at most (32 MB).
TABLE_BITS = 1 << 28


def components(edges: DataFrame) -> DataFrame:
    """(node, component) of all nodes of edges(a, b): the least node reachable.

    Alternating large-star and small-star rounds until the edges stay as they are; each round
    is written, so lineage stays short, and the one before deleted. Hubs cost one pre-aggregated minimum and one join.
    """
    e = edges.select(F.greatest("a", "b").alias("u"), F.least("a", "b").alias("v")).where("u <> v").distinct()
    mark = before = None
    while True:
        both = e.select("u", "v").unionByName(e.select(F.col("v").alias("u"), F.col("u").alias("v")))
        least = both.groupBy("u").agg(F.least(F.min("v"), F.col("u")).alias("m"))
        large = both.where("v > u").join(least, "u").select(F.col("v").alias("u"), F.col("m").alias("v")).where("u <> v").distinct()
        small_least = large.groupBy("u").agg(F.min("v").alias("m"))
        small = large.join(small_least, "u").select(F.when(F.col("v") == F.col("m"), F.col("u")).otherwise(F.col("v")).alias("u"), F.col("m").alias("v"))
        e = written(small.where("u <> v").distinct(), "star-edges")
        if before is not None:
            discard(before)
        before = e
        now = e.agg(F.count("*"), F.sum(F.xxhash64("u", "v").cast("decimal(38,0)"))).first()
        if now == mark or now[0] == 0:
            break
        mark = now
    return e.groupBy(F.col("u").alias("node")).agg(F.min("v").alias("component")).unionByName(e.select(F.col("v").alias("node"), F.col("v").alias("component")).distinct())


def slots(values: np.ndarray, bits: int) -> np.ndarray:
    """Two places in a bit table for each value."""
    a = V.mix(values ^ np.uint64(0x9E3779B97F4A7C15))
    return np.concatenate([a & np.uint64(bits - 1), (a >> np.uint64(32)) & np.uint64(bits - 1)]).astype(np.int64)


def bit_table(values: DataFrame, most: int = TABLE_BITS) -> np.ndarray:
    """Words of a bit table of all longs in the first column: 16 places for each up to ``most`` bits, beyond which it only grows denser."""
    column = values.columns[0]
    n = values.count()
    bits = 1 << 16
    while bits < min(most, 16 * n):
        bits *= 2

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        for b in batches:
            slot = np.unique(slots(b.column(0).to_numpy().view(np.uint64), bits))
            word, first = np.unique(slot >> 5, return_index=True)
            mask = np.bitwise_or.reduceat(np.left_shift(np.int64(1), slot & 31), first) if len(slot) else np.zeros(0, np.int64)
            yield pa.RecordBatch.from_arrays([pa.array(word.astype(np.int32)), pa.array(mask)], names=["word", "mask"])

    cells = map_arrow(values.select(column), run, "word int, mask long").groupBy("word").agg(F.bit_or("mask").alias("mask"))
    table = np.zeros(bits >> 5, np.uint32)
    found = cells.toArrow()
    table[found["word"].to_numpy()] = found["mask"].to_numpy().astype(np.uint32)
    return table


def known(table: np.ndarray, values: np.ndarray) -> np.ndarray:
    s = slots(values, len(table) << 5)
    ok = (table[s >> 5] >> (s & 31).astype(np.uint32)) & np.uint32(1) > 0
    return ok[: len(values)] & ok[len(values) :]
