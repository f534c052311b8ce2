"""Answers come straight from their last joins, which are made when they are read, evenly over all partitions."""

import pytest
from pyspark.sql import functions as F

from keyweave.operators import evaluate as E
from keyweave.operators import oprows as P


def tuples_of(answers):
    return sorted((r["network_id"], r["size"], r["answer"], tuple(sorted((x["rel"], x["mask"], x["tid"]) for x in r["nodes"]))) for r in answers.collect())


@pytest.mark.parametrize("method", ["phased", "by_sharing", "sequential", "adaptive", "adaptive_eager", "full_split"])
def test_no_search_stores_its_answers(spark, sf, method, monkeypatch):
    """No job makes an operator that only readers of the answers want; what they read is the same, tuple by tuple."""
    ran, run = [], E._Store.run
    monkeypatch.setattr(E._Store, "run", lambda self, steps, folder: (ran.extend(not self.dag.fathers[s.node.id] for s in steps), run(self, steps, folder))[1])
    for graph, words, t in (("documents", ("erre", "eran", "erth"), 5), ("commerce", ("medium", "red"), 3)):
        got = E.search(spark, sf, graph, words, t, method)
        assert tuples_of(got) == tuples_of(E.search(spark, sf, graph, words, t))
    assert ran and not any(ran)


def test_nothing_to_join(spark, sf):
    """One word: every answer is one tuple. No such word: no answer."""
    for method in ("phased", "by_sharing", "sequential"):
        assert tuples_of(E.search(spark, sf, "documents", ("erre",), 3, method)) == tuples_of(E.search(spark, sf, "documents", ("erre",), 3))
        assert E.search(spark, sf, "documents", ("nosuchword", "erre"), 3, method).count() == 0


def test_rows_of_last_joins_are_counted_where_asked(spark, sf):
    ctx = E.prepare(spark, sf, "documents", ("erre", "eran", "erth"), 5)
    for more in ({}, {"split_rule": "two_mean"}):
        r = E.run_phased(ctx, 3, count_last=True, **more)
        want = {x["network_id"]: x["count"] for x in r.answers.groupBy("network_id").count().collect()}
        assert {n: r.rows[root] for n, root in r.dag.roots.items()} == {n: float(want.get(n, 0)) for n in r.dag.roots}
    ctx.close()


def test_a_hot_key_is_dealt_evenly(spark, monkeypatch):
    """All pairs of one key, from so few bytes that Spark would read them in one task."""
    monkeypatch.setattr(P, "instruction", lambda *_: (1, 2, 3, -1, 0, -1, 0, 1, 0, 0, 4, 1, [0, 1], [], []))
    threshold = spark.conf.get("spark.sql.autoBroadcastJoinThreshold")
    tuples = P.local_table(spark, [(v, [v * 1000 + i], [7]) for v, n in ((2, 400), (3, 20)) for i in range(n)], P.TUPLES)
    rows = P.joined(spark, None, None, [P.Step(1, None, 2, 3, shares=4, copied=1)], tuples)
    spark.conf.set("spark.sql.autoBroadcastJoinThreshold", "-1")
    try:
        parts = [r["count"] for r in rows.groupBy(F.spark_partition_id().alias("p")).count().collect()]
    finally:
        spark.conf.set("spark.sql.autoBroadcastJoinThreshold", threshold)
    assert sum(parts) == 400 * 20 == rows.distinct().count()
    assert len(parts) == 4 and max(parts) < 1.5 * min(parts)
