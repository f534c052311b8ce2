"""Answers without their text: every one is made, and marked by its network and the keys of its tuples by position."""

import math

from pyspark.sql import functions as F

from keyweave import workloads as W
from keyweave.operators import answers as A
from keyweave.operators import evaluate as E
from keyweave.plans.dag import order_parts
from keyweave.plans.networks import Network

MARKED = {
    "sequential": lambda ctx: E.run_sequential(ctx, marked=True),
    "by_sharing": lambda ctx: E.run_in_lanes(ctx, 3, marked=True).answers,
    "adaptive": lambda ctx: E.run_adaptive(ctx, 3, marked=True).answers,
    "folded": lambda ctx: E.run_folded(ctx, marked=True),
}


def pairs(marked):
    return sorted(tuple(r) for r in marked.select("network_id", "mark").collect())


def test_marks_are_those_of_the_answers(spark, sf):
    """One mark an answer, no two alike, the same from every evaluator, whether or not its text is made."""
    ctx = E.prepare(spark, sf, "documents", ("erre", "eran"), 5)
    answers = E.run_isolated(ctx)
    want = pairs(A.marks(answers, 5))
    assert len({m for _, m in want}) == len(want) == answers.select("answer").distinct().count() > 0
    for name, run in MARKED.items():
        assert pairs(run(ctx)) == want, name
    with E.one_core_lanes(spark):
        assert A.count_and_sum(MARKED["by_sharing"](ctx)) == (len(want), sum(m for _, m in want))
    ctx.close()


def test_marks_without_joins(spark, sf):
    """One word: every answer is one tuple. No such word: no answer."""
    for words in (("erre",), ("nosuchword", "erre")):
        ctx = E.prepare(spark, sf, "documents", words, 2)
        want = pairs(A.marks(E.run_sequential(ctx), 2))
        assert pairs(MARKED["sequential"](ctx)) == pairs(MARKED["folded"](ctx)) == want
        assert A.count_and_sum(MARKED["sequential"](ctx)) == (len(want), sum(m for _, m in want))
        ctx.close()


def test_sums_of_large_marks_are_exact(spark):
    marks = [-(2**63), 2**63 - 1, 2**63 - 2, -1, 0, 1, 2**44 - 1, -(2**22)]
    assert A.count_and_sum(spark.createDataFrame([(0, m) for m in marks], A.MARK_SCHEMA)) == (len(marks), sum(marks))


def test_wall_clock_makes_no_text(spark, sf, monkeypatch):
    """The time of a run goes into joins: no answer's text is put together, and all evaluators agree."""
    plans, count = [], A.count_and_sum
    monkeypatch.setattr(A, "count_and_sum", lambda f: (plans.append(f._jdf.queryExecution().optimizedPlan().toString()), count(f))[1])
    rows = W.wall_clock(spark, sf, 2, 3).collect()
    assert [r["method"] for r in rows] == ["sequential", "by_sharing", "phased", "adaptive", "folded"]
    assert len({(r["answers"], r["answer_sum"]) for r in rows}) == 1 and len(plans) == len(rows)
    assert rows[0]["answers"] == E.search(spark, sf, "documents", W.DOCUMENT_WORDS[:2], 3).agg(F.count("*")).first()[0]
    assert not any("array_join" in p or "sort_array" in p for p in plans)


def test_folded_joins_meet_filtered_sides():
    """Documents of one source: each is joined with its link first, and only then the two sides meet."""
    net = Network((("documents", 0), ("writes", 0), ("source", 0), ("writes", 0), ("documents", 0)), ((1, 0, "doc_id"), (1, 2, "src_id"), (3, 2, "src_id"), (3, 4, "doc_id")))
    rows, edge = {"documents": 100, "writes": 1000, "source": 20}, {"doc_id": 1 / 1000, "src_id": 1 / 20}

    def size_at(positions):
        part = net.part(positions)
        return math.prod(rows[r] for r, _ in part.nodes) * math.prod(edge[f] for _, _, f in part.edges)

    x, y = order_parts(net, size_at)[-1]
    assert {x, y} in ({0b00011, 0b11100}, {0b00111, 0b11000})
