"""Search on the small tables: every evaluator against the definition and against each other."""

from itertools import combinations

import pytest

from keyweave.functions.text import KeywordQuery, keyword_mask
from keyweave.functions.udf import tokenize_with
from keyweave.operators import answers as A
from keyweave.operators import evaluate as E
from keyweave.operators import joins as J
from keyweave.operators import statistics as T
from keyweave.plans.schema_graph import GRAPHS
from keyweave.sources import relations as R


def brute_force(spark, sf, graph, words, t_max):
    """All minimal total trees of tuples, grown tuple by tuple from the definition; no networks involved."""
    g, q = GRAPHS[graph](), KeywordQuery(words, t_max)
    mask, near = {}, {}
    rows = {r: df.collect() for r, df in R.masked_relations(spark, sf, g, q).items()}
    for r, found in rows.items():
        for x in found:
            mask[(r, x["tid"])] = x["kw_mask"]
    for e in g.edges:
        for x in rows[e.child]:
            c, p = (e.child, x["tid"]), (e.parent, x[e.child_col])
            if p in mask:
                near.setdefault(c, []).append((p, (c, p, e.child_col)))
                near.setdefault(p, []).append((c, (c, p, e.child_col)))
    level = {(frozenset([t]), frozenset()) for t, k in mask.items() if k & 1}
    out = set()
    for size in range(1, t_max + 1):
        grown = set()
        for nodes, edges in level:
            union = 0
            for t in nodes:
                union |= mask[t]
            if union == q.full:
                ends = {t: sum(t in e[:2] for e in edges) for t in nodes}
                if all(len(nodes) == 1 or ends[t] > 1 or any(mask[t] >> b & 1 and not any(mask[o] >> b & 1 for o in nodes if o != t) for b in range(q.m)) for t in nodes):
                    out.add((nodes, edges))
                continue
            if size < t_max:
                idle = [t for t in nodes if sum(t in e[:2] for e in edges) <= 1 and not mask[t]]
                for t in nodes if len(idle) <= 1 else idle:
                    for other, edge in near.get(t, ()):
                        if other not in nodes and (size + 1 < t_max or mask[other]):
                            grown.add((nodes | {other}, edges | {edge}))
        level = grown
    return {
        ",".join(sorted(f"{r}:{t}" for r, t in nodes)) + "|" + ",".join(sorted(f"{c[0]}:{c[1]}.{f}>{p[0]}:{p[1]}" for c, p, f in edges)) for nodes, edges in out
    }


CASES = [("commerce", ("medium", "red"), 3, 151), ("commerce", ("red", "medium", "urgent"), 3, 21), ("commerce", ("red", "medium", "3"), 3, 175), ("documents", ("erre", "eran"), 5, 42), ("documents", ("src3", "erre"), 5, 5)]


@pytest.mark.parametrize("graph,words,t_max,n", CASES)
def test_folded_is_the_definition(spark, sf, graph, words, t_max, n):
    got = [r["answer"] for r in E.search(spark, sf, graph, words, t_max).collect()]
    assert len(got) == len(set(got)) == n
    assert set(got) == brute_force(spark, sf, graph, words, t_max)


@pytest.mark.parametrize("method", [m for m in E.EVALUATORS if m != "folded"])
def test_evaluators_agree(spark, sf, method):
    ctx = E.prepare(spark, sf, "documents", ("erre", "eran"), 5)
    want, got = E.run_folded(ctx).select("network_id", "answer"), E.EVALUATORS[method](ctx).select("network_id", "answer")
    assert sorted(r["answer"] for r in want.collect()) == sorted(r["answer"] for r in got.collect())


def test_many_networks(spark, sf):
    ctx = E.prepare(spark, sf, "documents", ("erre", "eran", "erth"), 5)
    assert len(ctx.networks) == 91
    got = E.run_folded(ctx)
    assert got.count() == 41
    assert A.not_minimal(got, ctx.networks).count() == 0
    assert {r["mask"] for r in A.totality(got).collect()} == {7}
    r = E.run_adaptive(ctx, 3)
    assert {x["answer"] for x in r.answers.collect()} == {x["answer"] for x in got.collect()}
    assert len(r.schedules) == r.dag.depth and max(r.splits) <= 2


def test_disjoint_labels_lose_answers(spark, sf):
    complete = E.search(spark, sf, "commerce", ("red", "medium", "3"), 3).count()
    disjoint = E.search(spark, sf, "commerce", ("red", "medium", "3"), 3, label_mode="disjoint").count()
    assert (complete, disjoint) == (175, 146)


def test_edge_queries(spark, sf):
    assert E.search(spark, sf, "commerce", ("nosuchword", "red"), 3).count() == 0
    one = E.search(spark, sf, "commerce", ("red",), 4)
    assert {r["size"] for r in one.collect()} == {1}
    assert KeywordQuery(["Red", "red ", "", "MEDIUM"], 2).words == ("red", "medium")
    with pytest.raises(ValueError):
        KeywordQuery(["", " "], 2)
    assert KeywordQuery(["the", "red"], 2).without_stop_words().words == ("red",)
    lanes = E.run_in_lanes(E.prepare(spark, sf, "commerce", ("medium", "red"), 3), 8)
    assert lanes.answers.count() == 151


def test_mask_modes_and_nulls(spark):
    rows = spark.createDataFrame([(1, "Red tea", None), (2, "redder", "x"), (3, None, None), (4, "", "Ünï red"), (5, "a", "ünï")], "id int, a string, b string")
    q = KeywordQuery(["red", "ünï"], 1)
    get = lambda mode: [r[0] for r in rows.orderBy("id").select(keyword_mask(("a", "b"), q, mode)).collect()]
    assert get("token") == [1, 0, 0, 3, 2]
    assert get("substring") == [1, 1, 0, 3, 2]
    assert get("exact_value") == [0, 0, 0, 0, 2]
    with pytest.raises(ValueError):
        keyword_mask(("a",), q, "other")
    assert rows.select(tokenize_with(str.split)("a").alias("w")).collect()[0]["w"] == ["Red", "tea"]


def test_catalog_bucket_and_formats(spark, sf, tmp_path):
    ctx = E.prepare(spark, sf, "documents", ("erre", "eran"), 5)
    R.save_catalog(spark, ctx.networks, f"{tmp_path}/catalog")
    assert R.load_catalog(spark, f"{tmp_path}/catalog") == ctx.networks
    part = R.load_relation(spark, sf, "part")
    for fmt in ("csv", "json", "orc"):
        part.write.format(fmt).save(f"{tmp_path}/{fmt}/part")
        back = R.load_relation(spark, f"{tmp_path}/{fmt}", "part", fmt)
        assert sorted(map(tuple, back.collect())) == sorted(map(tuple, part.collect()))
    R.save_answers(E.run_folded(ctx), f"{tmp_path}/answers")
    assert spark.read.parquet(f"{tmp_path}/answers").count() == 42
    R.register_views(spark, sf)
    assert spark.sql("SELECT count(*) FROM part").first()[0] == part.count()


def test_edges_are_found_by_inclusion(spark, sf):
    found = {(r["child"], r["column"], r["parent"]) for r in T.infer_edges(spark, sf, GRAPHS["documents"]()).where("covered = 1").collect()}
    assert {("doclink", "prev_doc", "documents"), ("doclink", "next_doc", "documents"), ("writes", "doc_id", "documents"), ("writes", "src_id", "source")} <= found


def test_masks_are_pruned_partitions(spark, sf):
    """A tuple set reads its own partition only, and scans read no text column again."""
    ctx = E.prepare(spark, sf, "commerce", ("medium", "red"), 3)
    plan = ctx.masked["part"].where("kw_mask = 2")._jdf.queryExecution().toString()
    assert "PartitionFilters: [isnotnull(kw_mask" in plan and "p_name" not in plan


def test_pairs_of_answers_differ_by_edges(spark, sf):
    got = [r["answer"] for r in E.search(spark, sf, "documents", ("erre", "eran"), 3).collect()]
    assert all(a != b for a, b in combinations(got, 2))


def test_stored_index_and_catalog(spark, sf, tmp_path):
    """Masks from the inverted list and networks from the catalog give the answers that scans and enumeration give."""
    g = GRAPHS["documents"]()
    T.build_token_index(spark, sf, g, f"{tmp_path}/index")
    assert R.store_catalog(spark, f"{tmp_path}/catalog", g, 2, 5) == 16
    want = E.search(spark, sf, "documents", ("erre", "eran"), 5)
    ctx = E.prepare(spark, sf, "documents", ("erre", "eran"), 5, index=f"{tmp_path}/index", catalog=f"{tmp_path}/catalog")
    assert [n.key for n in ctx.networks] == [n.key for n in E.prepare(spark, sf, "documents", ("erre", "eran"), 5).networks]
    assert sorted(r[0] for r in E.run_sequential(ctx).select("answer").collect()) == sorted(r[0] for r in want.select("answer").collect())
    plan = T.token_lists(spark.read.parquet(f"{tmp_path}/index"), ("erre",))._jdf.queryExecution().toString()
    assert "PartitionFilters: [bucket" in plan.replace("isnotnull(bucket", "bucket")
    ctx.close()
    assert T.token_lists(spark.read.parquet(f"{tmp_path}/index"), ("nosuchword",)).count() == 0


def test_keys_of_rows_without_keys(spark):
    """Every line gets its number, also without an order; documents without an id are no documents."""
    lines = spark.createDataFrame([(None, 1, 1), (5, None, 2), (None, None, None), (9000, 2, 1), (9000, 1, 1)], "l_orderkey long, l_partkey long, l_linenumber int")
    for c, kind in (("l_suppkey", "long"), ("l_quantity", "double"), ("l_extendedprice", "double"), ("l_discount", "double"), ("l_tax", "double"), ("l_returnflag", "string"), ("l_linestatus", "string"), ("l_shipdate", "timestamp")):
        lines = lines.selectExpr("*", f"cast(null as {kind}) as {c}")
    got = sorted((r["l_lineid"], r["l_orderkey"], r["l_partkey"]) for r in R.lineitem_keyed(lines).collect())
    assert got == [(1, 5, None), (2, 9000, 1), (3, 9000, 2), (4, None, 1), (5, None, None)]
    docs = spark.createDataFrame([(1, "a"), (2, "b"), (5000, "a"), (20_000, "a"), (4, None), (9_999, None), (None, "a")], "doc_id long, source string")
    assert sorted(map(tuple, R.doclink_table(docs).collect())) == [(1, 1, 5000), (4, 4, 9_999), (5000, 5000, 20_000)]


def test_lanes_of_one_core_give_settings_back(spark, sf):
    before = spark.conf.get("spark.sql.shuffle.partitions")
    ctx = E.prepare(spark, sf, "documents", ("erre", "eran"), 5)
    with E.one_core_lanes(spark):
        assert E.run_phased(ctx, 2, split_rule="kway").answers.count() == 42
    assert spark.conf.get("spark.sql.shuffle.partitions") == before


def test_runtime_filter_and_salt(spark, sf):
    line, part = R.load_relation(spark, sf, "lineitem"), R.load_relation(spark, sf, "part").where("p_name like 'red%'")
    want = sorted(map(tuple, line.join(part, line["l_partkey"] == part["p_partkey"]).select("l_orderkey", "l_linenumber").collect()))
    got = J.salted_join(line, part, "l_partkey", "p_partkey", 5).select("l_orderkey", "l_linenumber")
    assert sorted(map(tuple, got.collect())) == want


def test_plans_do_not_grow_with_networks(spark, sf):
    """One join of tuples a phase, whatever the number of operators; only few files of masked relations."""
    from keyweave.operators import oprows as P

    ctx = E.prepare(spark, sf, "documents", ("erre", "eran", "erth"), 5)
    dag = ctx.plan()
    store, copies = E._Store(ctx, dag, "plan"), {}
    steps = []
    for i in sorted(dag.nodes):
        n = dag.nodes[i]
        copies[i] = store.copy()
        if not n.is_join:
            store.picks[copies[i]] = P.Pick(copies[i], *n.expression.nodes[0])
        elif dag.level[i] == 2:
            steps.append(P.Step(copies[i], n, copies[n.left], copies[n.right]))
    assert len(steps) > 10
    plan = P.joined(spark, dag, ctx.graph, steps, store.tuples({c for s in steps for c in (s.left, s.right)}))._jdf.queryExecution().optimizedPlan().toString()
    assert plan.count("Join Inner, ((op#") <= 2
