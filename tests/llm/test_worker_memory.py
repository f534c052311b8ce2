"""A reused worker does not carry one operator's tables into the next one's tasks."""

import os

import pyarrow as pa
import pytest

from keyweave.llm import bpe_automaton
from keyweave.llm._shared import map_arrow


def anonymous_mb(spark) -> float:
    """The largest worker's own memory, seen by a task of another kind."""

    def seen(batches):
        for b in batches:
            with open("/proc/self/status") as f:
                kb = next(int(x.split()[1]) for x in f if x.startswith("RssAnon"))
            yield pa.RecordBatch.from_arrays([pa.array([kb] * b.num_rows, pa.int64())], names=["kb"])

    return map_arrow(spark.range(64).repartition(8), seen, "kb long").agg({"kb": "max"}).first()[0] / 1024


@pytest.mark.skipif(not os.path.exists("/proc/self/status"), reason="memory can't be read here")
def test_a_codec_goes_when_other_tasks_come(spark):
    from keyweave import _tokenizer_assets

    plain = anonymous_mb(spark)
    docs = spark.range(4_000).selectExpr("id as doc_id", "concat_ws(' ', transform(sequence(1, 50), i -> substr(sha1(cast(id * 100 + i as string)), 1, 9))) as text").repartition(8)
    assert bpe_automaton.digest(docs, _tokenizer_assets.path("word_bpe_49k.json")).count() == 4_000
    anonymous_mb(spark)  # every waiting worker has had a task since
    assert anonymous_mb(spark) < plain + 50
