"""Plans that are run keep clear of products in hubs, and a hot key is no single task's work."""

from dataclasses import replace

from keyweave.functions.text import KeywordQuery
from keyweave.operators import evaluate as E
from keyweave.operators import oprows as P
from keyweave.plans.cost import Statistics, expression_size
from keyweave.plans.networks import generate_networks
from keyweave.plans.schema_graph import GRAPHS


def test_no_product_before_the_answers():
    """Many documents, few sources: all pairs of a source's documents, shared by many networks, are nobody's operator."""
    g, m, n = GRAPHS["documents"](), 4, 50_000
    sets = {("writes", 0): n, ("doclink", 0): n, ("source", 0): 20, ("documents", 0): 20_000} | {("documents", k): 2_000 for k in range(1, 16)}
    edge = {("writes", "src_id"): 1 / 20, ("writes", "doc_id"): 1 / n, ("doclink", "prev_doc"): 1 / n, ("doclink", "next_doc"): 1 / n}
    stats = Statistics({"documents": n, "writes": n, "doclink": n, "source": 20}, {}, edge, sets)
    networks = generate_networks(g, m, 5, "complete", {r.name: {k for x, k in sets if x == r.name} for r in g.relations})
    ctx = E.Context(None, "", g, KeywordQuery(("a", "b", "c", "d"), 5), {}, stats, networks, "")
    dag, size = ctx.plan(), expression_size(stats, g, m)
    inner = set(dag.nodes) - set(dag.roots.values())
    assert max(size(dag.nodes[i].expression) for i in inner) <= n
    assert {n: dag.nodes[r].expression.key for n, r in dag.roots.items()} == {i: x.key for i, x in enumerate(networks)}


def test_shares_make_the_same_tuples(spark, sf):
    """Joins dealt over shares, whichever input is copied and also of a split operator, make each tuple once."""
    ctx = E.prepare(spark, sf, "documents", ("erre", "eran"), 5)
    dag = ctx.plan()
    _, store, copies = E._bottom_up(ctx, dag, "shares")
    joins = [n for n in dag.nodes.values() if n.is_join]
    steps = [P.Step(copies[n.id], n, copies[n.left], copies[n.right]) for n in joins]
    tuples = store.tuples({c for s in steps for c in (s.left, s.right)})

    def rows(some):
        return sorted(map(str, P.joined(spark, dag, ctx.graph, some, tuples).collect()))

    want = rows(steps)
    assert len(want) > 10
    for copied in (0, 1):
        assert rows([replace(s, shares=3 + i % 3, copied=copied) for i, s in enumerate(steps)]) == want
    halves = [rows([replace(s, parts=2, part=p, side=s.op % 2, shares=4, copied=1) for s in steps]) for p in (0, 1)]
    assert sorted(halves[0] + halves[1]) == want
    ctx.close()


def test_joins_that_grow_are_dealt(spark, sf):
    ctx = E.prepare(spark, sf, "documents", ("erre", "eran"), 5)
    dag = ctx.plan()
    store, size = E._Store(ctx, dag, "dealt"), expression_size(ctx.stats, ctx.graph, 2)
    grown = max((n for n in dag.nodes.values() if n.is_join), key=lambda n: size(n.expression))
    few = min(size(dag.nodes[c].expression) for c in grown.children)
    for factor in (1, 100):
        store.size = lambda e, factor=factor: size(e) * (factor if e == grown.expression else 1)
        step = store.dealt(P.Step(1, grown, 2, 3))
        assert step.shares <= max(1, min(factor * size(grown.expression) / (4 * few), E.SHARES * store.tasks))
    assert step.shares > 1
    ctx.close()


def test_rows_are_counted_without_making_what_nothing_reads(spark, sf, monkeypatch):
    """Same rows as a run that makes every tuple, also where tuples must differ."""
    ran, run = [], E._Store.run
    monkeypatch.setattr(E._Store, "run", lambda self, steps, folder: (ran.extend(s.node.id for s in steps), run(self, steps, folder))[1])
    differ = set()
    for graph, words, t in (("documents", ("erre", "eran", "erth"), 5), ("commerce-slim", ("red", "machinery"), 5), ("documents", ("erre",), 1)):
        ctx = E.prepare(spark, sf, graph, words, t)
        dag = ctx.plan()
        ran.clear()
        rows = E.node_rows(ctx, dag)
        assert sorted(ran) == sorted(i for i, n in dag.nodes.items() if n.is_join and dag.fathers[i])
        _, store, copies = E._bottom_up(ctx, dag, "all")
        made = {r["v"]: r["count"] for f in P.stored(spark, sorted({p for ps in store.path.values() for p in ps})) for r in f.groupBy("v").count().collect()}
        joins = {i: n for i, n in dag.nodes.items() if n.is_join}
        assert {i: rows[i] for i in joins} == {i: float(made.get(copies[i], 0)) for i in joins}
        differ |= {len(P.instruction(P.Step(1, n, 2, 3), dag, ctx.graph)[-1]) for i, n in joins.items() if rows[i]}
        ctx.close()
    assert max(differ) == 1


def test_counted_pairs_that_fail_twice_count_once(spark):
    """Two pairs must differ: sides (1, 2) with themselves and each other under one key, and a null that differs from all."""
    table = [(1, 2, 3, -1, 0, -1, 0, 1, 0, 0, 1, 0, [], [], [(0, 0), (1, 1)])]
    sides = [(v, t, [7]) for v in (2, 3) for t in ([1, 2], [1, 3], [4, 2], [5, 6], [None, 2])] + [(2, [9, 9], [None])]
    tuples = P.local_table(spark, sides, P.TUPLES)
    want = sum(all(x is None or y is None or x != y for x, y in zip(a, b, strict=True)) for v, a, f in sides for w, b, g in sides if v == 2 and w == 3 and f == g)
    step, kept = P.Step(1, None, 2, 3), P.instruction
    try:
        P.instruction = lambda *_: table[0]
        assert [tuple(r) for r in P.made(spark, None, None, [step], tuples).collect()] == [(1, want)]
    finally:
        P.instruction = kept
