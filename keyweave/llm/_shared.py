"""Places and inputs that the operators of this subpackage share."""

from __future__ import annotations

import ctypes
import gc
import os
import tempfile
import uuid
import weakref
import zipfile
from contextlib import contextmanager

import pyarrow as pa
from pyspark.sql import Column, DataFrame, SparkSession
from pyspark.sql import functions as F

#: The white space of every word contract here: blank, tab, line feed, vertical tab, form feed, carriage return.
SPACE = r"[\x20\x09-\x0D]+"


def shared_dir(spark: SparkSession, name: str) -> str:
    """A fresh folder under ``spark.checkpoint.dir``, which driver and executors share.

    Where the session names none, a local session (tests on one machine) uses a temporary folder; a cluster must name one.
    """
    base = spark.conf.get("spark.checkpoint.dir", None)
    if not base:
        current = spark.sparkContext._jsc.sc().getCheckpointDir()
        if not current.isDefined() and not spark.sparkContext.master.startswith("local"):
            raise ValueError("set spark.checkpoint.dir to a folder that driver and executors share")
        base = current.get() if current.isDefined() else "file://" + tempfile.mkdtemp(prefix="keyweave-")
    if not spark.sparkContext._jsc.sc().getCheckpointDir().isDefined():
        spark.sparkContext.setCheckpointDir(base)
    return f"{base.rstrip('/')}/{name}-{uuid.uuid4().hex}"


_places: weakref.WeakKeyDictionary[DataFrame, str] = weakref.WeakKeyDictionary()


def written(df: DataFrame, name: str) -> DataFrame:
    """``df`` as a Parquet table in the shared folder: lineage ends there and survives lost executors."""
    spark = df.sparkSession
    path = shared_dir(spark, name)
    df.write.parquet(path)
    out = spark.read.schema(df.schema).parquet(path)
    _places[out] = path
    return out


def discard(*tables: DataFrame) -> None:
    """Delete tables that ``written`` made, once nothing that is still to run reads them."""
    for t in tables:
        path = t.sparkSession._jvm.org.apache.hadoop.fs.Path(_places.pop(t))
        path.getFileSystem(t.sparkSession._jsc.hadoopConfiguration()).delete(path, True)


@contextmanager
def small_batches(spark: SparkSession, rows: int = 200):
    """Fewer rows to an Arrow batch for the jobs run inside, where single rows are large; the session's value comes back after."""
    name = "spark.sql.execution.arrow.maxRecordsPerBatch"
    before = spark.conf.get(name)
    spark.conf.set(name, str(rows))
    try:
        yield
    finally:
        spark.conf.set(name, before)


def release(spark: SparkSession) -> None:
    """Let go of shuffle files whose frames are gone: Spark drops them when the driver collects its garbage, which may come late."""
    gc.collect()
    spark._jvm.System.gc()


def table(spark: SparkSession, sf_dir: str, name: str) -> DataFrame:
    return spark.read.parquet(f"{sf_dir}/{name}.parquet")


def text_of(name: str = "text") -> Column:
    return F.coalesce(F.col(name), F.lit(""))


def words_of(text: Column) -> Column:
    """Words between white space, as an array; no word gives an empty array."""
    return F.array_remove(F.split(text, SPACE), "")


#: What a worker process keeps from one task to the next, by the name of what keeps it.
kept: dict[str, object] = {}


def drop_kept(keeps: str | None) -> None:
    """Drop all that earlier tasks left in this worker, but for what this one uses."""
    others = [name for name in kept if name != keeps]
    for name in others:
        del kept[name]
    if others:
        gc.collect()


def trim() -> None:
    """Give back freed memory: a worker that waits for its next task counts as its executor's, and the allocators hold on to what a task let go."""
    pa.default_memory_pool().release_unused()
    if hasattr(libc := ctypes.CDLL(None), "malloc_trim"):
        libc.malloc_trim(0)


_shipped: set[str] = set()


def map_arrow(df: DataFrame, function, schema: str, keeps: str | None = None) -> DataFrame:
    """``df.mapInArrow`` with this subpackage's modules sent to the executors first (once for each application).

    ``keeps`` names what the function leaves in ``kept`` for the worker's next task; tasks of other functions drop it.
    """
    context = df.sparkSession.sparkContext
    if context.applicationId not in _shipped:
        here = os.path.dirname(os.path.abspath(__file__))
        path = os.path.join(tempfile.mkdtemp(prefix="keyweave-"), "keyweave_llm.zip")
        with zipfile.ZipFile(path, "w") as z:
            z.writestr("keyweave/__init__.py", "")
            for name in sorted(os.listdir(here)):
                if name.endswith(".py"):
                    z.write(os.path.join(here, name), f"keyweave/llm/{name}")
        context.addPyFile(path)
        _shipped.add(context.applicationId)

    def run(batches):
        drop_kept(keeps)
        try:
            yield from function(batches)
        finally:
            trim()

    return df.mapInArrow(run, schema)
