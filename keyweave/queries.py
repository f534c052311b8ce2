"""Registered queries of the search engine, each with the SQL that must give the same rows."""

from __future__ import annotations

from collections.abc import Callable

from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import Window as W
from pyspark.sql import functions as F

from keyweave import oracle as O
from keyweave import workloads
from keyweave.functions.text import STOP_WORDS, KeywordQuery, at_least, free_set, keyword_mask, tokens, tuple_set, with_mask
from keyweave.operators import answers as A
from keyweave.operators import evaluate as E
from keyweave.operators import joins as J
from keyweave.operators import statistics as T
from keyweave.plans.networks import generate_networks
from keyweave.plans.schema_graph import GRAPHS
from keyweave.sources import relations as R
from keyweave.streaming import events as V

Query = Callable[[SparkSession, str], DataFrame]
QUERIES: dict[str, Query] = {}
SQL: dict[str, str] = {}

TWO, THREE, DOCS = ("medium", "red"), ("red", "medium", "3"), ("erre", "eran")


def query(name: str, sql: str | None = None):
    def add(f: Query) -> Query:
        QUERIES[name] = f
        if sql:
            SQL[name] = sql
        return f

    return add


def t(spark: SparkSession, d: str, name: str) -> DataFrame:
    return R.load_relation(spark, d, name)


# -- masks, tuple sets, statistics ------------------------------------------------------------------


def _mask_query(name: str, graph: str, relation: str, words: tuple[str, ...]) -> None:
    def run(spark: SparkSession, d: str) -> DataFrame:
        g = GRAPHS[graph]()
        r = g.relation(relation)
        return with_mask(R.load_graph_relation(spark, d, g, relation), r.key, (), r.text, KeywordQuery(words, 1)).select("tid", "kw_mask")

    query(name, f"SELECT tid, kw_mask FROM ({O.masked_sql(graph, relation, words)})")(run)


_mask_query("mask_part", "commerce", "part", TWO)
_mask_query("mask_customer", "commerce", "customer", ("machinery", "000000007"))
_mask_query("mask_documents", "documents", "documents", ("erre", "eran", "erth"))


def _sizes_sql(graph: str, words) -> str:
    parts = [f"SELECT '{r.name}' AS relation, kw_mask, count(*) AS n FROM ({O.masked_sql(graph, r.name, words)}) GROUP BY kw_mask" for r in GRAPHS[graph]().relations]
    return " UNION ALL ".join(parts)


for _name, _graph, _words in (("commerce", "commerce", TWO), ("documents", "documents", DOCS)):
    query(f"tuple_set_sizes_{_name}", _sizes_sql(_graph, _words))(
        lambda spark, d, g=_graph, w=_words: T.tuple_set_sizes(R.masked_relations(spark, d, GRAPHS[g](), KeywordQuery(w, 1)))
    )
    query(
        f"keyword_selectivity_{_name}",
        " UNION ALL ".join(
            f"SELECT '{r}' AS relation, '{w}' AS keyword, count(*) FILTER (WHERE kw_mask & {1 << i} > 0) AS n, count(*) AS total, count(*) FILTER (WHERE kw_mask & {1 << i} > 0) / count(*)::DOUBLE AS sel FROM ({O.masked_sql(_graph, r, _words)})"
            for r in GRAPHS[_graph]().text_relations() for i, w in enumerate(_words)
        ),
    )(lambda spark, d, g=_graph, w=_words: T.keyword_selectivity(R.masked_relations(spark, d, GRAPHS[g](), KeywordQuery(w, 1)), GRAPHS[g](), KeywordQuery(w, 1)).select("relation", "keyword", "n", "total", "sel"))


def _part_masked(spark: SparkSession, d: str) -> DataFrame:
    return with_mask(t(spark, d, "part"), "p_partkey", (), ("p_name", "p_brand", "p_type"), KeywordQuery(TWO, 1))


_PART = f"({O.masked_sql('commerce', 'part', TWO)})"
query("free_set_part", f"SELECT tid FROM {_PART} WHERE kw_mask = 0")(lambda s, d: free_set(_part_masked(s, d)).select("tid"))
query("exact_subset_part", f"SELECT tid FROM {_PART} WHERE kw_mask = 2")(lambda s, d: tuple_set(_part_masked(s, d), 2).select("tid"))
query("at_least_part", f"SELECT tid, kw_mask FROM {_PART} WHERE kw_mask & 2 = 2")(lambda s, d: at_least(_part_masked(s, d), 2).select("tid", "kw_mask"))

_TOKENS = "SELECT doc_id, unnest(list_distinct(regexp_extract_all(lower(text), '[\\p{L}\\p{N}]+'))) AS token FROM documents"
_STOP = ", ".join(f"'{w}'" for w in STOP_WORDS)


@query(
    "selectivity_classes",
    f"""WITH df AS MATERIALIZED (SELECT token, count(*) AS df FROM ({_TOKENS}) GROUP BY token),
    w AS MATERIALIZED (SELECT token, df FROM df ANTI JOIN (SELECT unnest([{_STOP}]) AS token) USING (token) WHERE regexp_full_match(token, '\\p{{L}}{{3,}}')),
    top AS (SELECT max(df) AS top FROM w), n AS (SELECT count(*) AS n FROM documents)
    SELECT token, df, df / n::DOUBLE AS sel, greatest(1, least(5, ceil(df * 5 / top::DOUBLE)))::INTEGER AS class FROM w, top, n""",
)
def selectivity_classes(spark: SparkSession, d: str) -> DataFrame:
    g = GRAPHS["documents"]()
    return T.selectivity_classes(T.stored_frequencies(spark, d, g, "documents"), t(spark, d, "documents").count())


def _index(spark: SparkSession, d: str) -> str:
    out = f"{E.scratch_dir(spark)}/tokens"
    T.build_token_index(spark, d, GRAPHS["documents"](), out)
    return out


@query("token_index_stored", f"SELECT 'documents' AS relation, token, doc_id AS tid FROM ({_TOKENS}) WHERE token IN ('erre', 'eran') UNION ALL SELECT 'source', regexp_extract(lower(source), '[\\p{{L}}\\p{{N}}]+'), src_id FROM {O.BASE['source']} WHERE lower(source) IN ('erre', 'eran')")
def token_index_stored(spark: SparkSession, d: str) -> DataFrame:
    """Lists of two words, read from the stored index by partition."""
    return T.token_lists(spark.read.parquet(_index(spark, d)), ("erre", "eran"))


def _edges_sql() -> str:
    g, parts = GRAPHS["commerce"](), []
    for e in g.edges:
        key = g.relation(e.parent).key
        child, parent = O.BASE.get(e.child, e.child), O.BASE.get(e.parent, e.parent)
        parts.append(
            f"SELECT '{e.child}' AS child, '{e.child_col}' AS \"column\", '{e.parent}' AS parent, (SELECT count(*) FROM {child} c JOIN {parent} p ON c.{e.child_col} = p.{key}) AS join_rows, (SELECT count(*) FROM {parent}) AS parent_rows, (SELECT count(*) FROM {child}) AS child_rows"
        )
    return f"SELECT child, \"column\", parent, join_rows, parent_rows::BIGINT AS parent_rows, child_rows::BIGINT AS child_rows, join_rows::DOUBLE / parent_rows / child_rows AS sel FROM ({' UNION ALL '.join(parts)})"


query("edge_selectivity", _edges_sql())(lambda s, d: T.edge_selectivity(s, d, GRAPHS["commerce"]()))


def _validation_sql() -> str:
    g, parts = GRAPHS["commerce"](), []
    for e in g.edges:
        key = g.relation(e.parent).key
        parts.append(
            f"SELECT '{e.child}' AS child, '{e.child_col}' AS \"column\", (SELECT count(*) FROM {e.child} c WHERE c.{e.child_col} IS NOT NULL AND NOT EXISTS (SELECT 1 FROM {e.parent} p WHERE p.{key} = c.{e.child_col})) AS orphans, (SELECT count(*) FROM {e.child} WHERE {e.child_col} IS NULL) AS null_refs, (SELECT count(*) FROM (SELECT {key} FROM {e.parent} GROUP BY {key} HAVING count(*) > 1)) AS duplicate_keys"
        )
    return " UNION ALL ".join(parts)


query("fk_validation", _validation_sql())(lambda s, d: T.validate_graph(s, d, GRAPHS["commerce"]()))
query("surrogate_lineitem", f"SELECT l_lineid, l_orderkey, l_partkey, l_linenumber FROM {O.BASE['lineitem']}")(
    lambda s, d: R.lineitem_keyed(t(s, d, "lineitem")).select("l_lineid", "l_orderkey", "l_partkey", "l_linenumber")
)
query("doclink", f"SELECT * FROM {O.BASE['doclink']}")(lambda s, d: R.doclink_table(t(s, d, "documents")))
query("writes", f"SELECT * FROM {O.BASE['writes']}")(lambda s, d: R.writes_table(t(s, d, "documents")))
query("token_index_top", f"SELECT token, count(*) AS df FROM ({_TOKENS}) GROUP BY token ORDER BY df DESC, token LIMIT 50")(
    lambda s, d: T.document_frequencies(T.token_index(s, d, GRAPHS["documents"](), ["documents"])).select("token", "df").orderBy(F.desc("df"), "token").limit(50)
)
query("token_index_lookup", f"SELECT doc_id AS tid FROM ({_TOKENS}) WHERE token = 'erre'")(
    lambda s, d: T.token_index(s, d, GRAPHS["documents"](), ["documents"]).where("token = 'erre'").select("tid")
)


@query("mask_sql_function", "SELECT p_partkey, " + O.mask_sql("p_name", TWO) + "::INTEGER AS kw_mask FROM part")
def mask_sql_function(spark: SparkSession, d: str) -> DataFrame:
    from keyweave.functions.text import register_mask_function

    register_mask_function(spark)
    return t(spark, d, "part").selectExpr("p_partkey", f"kw_mask(p_name, array({', '.join(repr(w) for w in TWO)})) AS kw_mask")


# -- single networks --------------------------------------------------------------------------------


def _network(name: str, graph: str, words: tuple[str, ...], nodes, edges) -> None:
    """One network: its tuples as columns t0..tn."""
    from keyweave.plans.dag import build_plan
    from keyweave.plans.networks import Network

    net = Network(tuple(nodes), tuple(edges)).canonical()

    def run(spark: SparkSession, d: str) -> DataFrame:
        g, q = GRAPHS[graph](), KeywordQuery(words, len(nodes))
        masked = R.masked_relations(spark, d, g, q)
        dag = build_plan([net])
        frames: dict[int, DataFrame] = {}
        for i in sorted(dag.nodes):
            n = dag.nodes[i]
            frames[i] = A.join_frames(n, frames[n.left], frames[n.right]) if n.is_join else A.select_frame(masked[n.expression.nodes[0][0]], g, *n.expression.nodes[0])
        return A.normalise(frames[dag.roots[0]], dag.nodes[dag.roots[0]].expression, 0).select("size", "answer")

    used = sorted({r for r, _ in nodes})
    ctes = ", ".join(f"m_{r} AS MATERIALIZED ({O.masked_sql(graph, r, words)})" for r in used)
    query(name, f"WITH {ctes} {O.tree_sql(list(nodes), list(edges))}")(run)


def _red_lines(spark: SparkSession, d: str, kind: str) -> DataFrame:
    """part{red} and its lines through one operator of a plan, its join done as ``kind`` says."""
    from keyweave.plans.dag import build_plan
    from keyweave.plans.networks import Network

    g, q = GRAPHS["commerce-slim"](), KeywordQuery(("red",), 2)
    masked = R.masked_relations(spark, d, g, q)
    dag = build_plan([Network((("part", 1), ("lineitem", 0)), ((1, 0, "l_partkey"),)).canonical()])
    top = dag.nodes[dag.roots[0]]
    sides = [A.select_frame(masked[dag.nodes[c].expression.nodes[0][0]], g, *dag.nodes[c].expression.nodes[0]) for c in top.children]
    return A.normalise(A.join_frames(top, *sides, hint=kind), top.expression, 0).select("size", "answer")


for _kind in ("broadcast", "shuffle_hash", "merge"):
    _NODES, _EDGES = [("part", 1), ("lineitem", 0)], [(1, 0, "l_partkey")]
    query(f"join_{_kind}", "WITH " + ", ".join(f"m_{r} AS MATERIALIZED ({O.masked_sql('commerce-slim', r, ('red',))})" for r, _ in _NODES) + " " + O.tree_sql(_NODES, _EDGES))(lambda s, d, k=_kind: _red_lines(s, d, k))

_network("net_single_node", "commerce", ("red", "brand"), [("part", 3)], [])
_network("net_part_line_order_customer", "commerce-slim", ("red", "machinery"), [("part", 1), ("lineitem", 0), ("orders", 0), ("customer", 2)], [(1, 0, "l_partkey"), (1, 2, "l_orderkey"), (2, 3, "o_custkey")])
_network("net_part_line_supplier_nation", "commerce-slim", ("red", "7"), [("part", 1), ("lineitem", 0), ("supplier", 0), ("nation", 2)], [(1, 0, "l_partkey"), (1, 2, "l_suppkey"), (2, 3, "s_nationkey")])
_network("net_two_parallel_fks", "documents", DOCS, [("documents", 1), ("doclink", 0), ("documents", 2)], [(1, 0, "prev_doc"), (1, 2, "next_doc")])
_network(
    "net_self_relation_distinct", "commerce-slim", ("red", "promo"), [("part", 1), ("lineitem", 0), ("orders", 0), ("lineitem", 0), ("part", 2)],
    [(1, 0, "l_partkey"), (1, 2, "l_orderkey"), (3, 2, "l_orderkey"), (3, 4, "l_partkey")],
)

# -- evaluators -------------------------------------------------------------------------------------

for _method in E.EVALUATORS:
    query(f"answers_{_method}_m2_t3", O.answers_sql("commerce", TWO, 3))(lambda s, d, m=_method: E.search(s, d, "commerce", TWO, 3, m).select("size", "answer"))
for _method in ("sequential", "adaptive", "folded"):
    query(f"answers_{_method}_m2_t4", O.answers_sql("commerce-slim", ("red", "machinery"), 4))(lambda s, d, m=_method: E.search(s, d, "commerce-slim", ("red", "machinery"), 4, m).select("size", "answer"))
    query(f"answers_{_method}_m3_t3", O.answers_sql("commerce", THREE, 3))(lambda s, d, m=_method: E.search(s, d, "commerce", THREE, 3, m).select("size", "answer"))
for _method in ("sequential", "phased", "adaptive", "folded"):
    query(f"answers_{_method}_documents_m2_t5", O.answers_sql("documents", DOCS, 5))(lambda s, d, m=_method: E.search(s, d, "documents", DOCS, 5, m).select("size", "answer"))

# hundreds and thousands of networks; the SQL knows none of them
for _m in (3, 4, 5):
    _ws = workloads.DOCUMENT_WORDS[:_m]
    _sql = O.definition_cte("documents", _ws, 5) + " SELECT size, answer FROM answers"
    for _method in ("sequential", "by_sharing", "phased", "adaptive", "folded") if _m < 5 else ("sequential", "adaptive", "folded"):
        query(f"answers_{_method}_documents_m{_m}_t5", _sql)(lambda s, d, m=_method, w=_ws: E.search(s, d, "documents", w, 5, m).select("size", "answer"))


@query("answers_indexed_documents_m3_t5", O.definition_cte("documents", workloads.DOCUMENT_WORDS[:3], 5) + " SELECT size, answer FROM answers")
def answers_indexed(spark: SparkSession, d: str) -> DataFrame:
    """Masks from the stored inverted list, networks from the stored catalog: no text is read and nothing enumerated."""
    catalog = f"{E.scratch_dir(spark)}/catalog"
    R.store_catalog(spark, catalog, GRAPHS["documents"](), 3, 5)
    return E.search(spark, d, "documents", workloads.DOCUMENT_WORDS[:3], 5, "sequential", index=_index(spark, d), catalog=catalog).select("size", "answer")


_ANSWERS = O.answers_cte("documents", DOCS, 5)


def _found(spark: SparkSession, d: str) -> DataFrame:
    return E.search(spark, d, "documents", DOCS, 5)


query("answers_by_size_rollup", _ANSWERS + " SELECT size, count(*) AS n FROM answers GROUP BY ROLLUP (size)")(lambda s, d: A.by_size(_found(s, d)))
query("answers_topk", _ANSWERS + " SELECT size, answer FROM answers ORDER BY size, answer LIMIT 20")(lambda s, d: A.top_k(_found(s, d), 20).select("size", "answer"))
query("totality_check", _ANSWERS + " SELECT answer, 3::INTEGER AS mask FROM answers")(lambda s, d: A.totality(_found(s, d)).select("answer", "mask"))


@query("minimality_check", _ANSWERS + " SELECT answer FROM answers WHERE false")
def minimality_check(spark: SparkSession, d: str) -> DataFrame:
    ctx = E.prepare(spark, d, "documents", DOCS, 5)
    return A.not_minimal(E.run_folded(ctx), ctx.networks).select("answer")


@query(
    "answers_payload",
    O.answers_cte("commerce", TWO, 3) + ", tuples AS (SELECT answer, unnest(string_split(split_part(answer, '|', 1), ',')) AS tuple FROM answers)"
    " SELECT answer, tuple, concat_ws(' ', p_name, p_brand, p_type) AS body FROM tuples JOIN part ON tuple = 'part:' || p_partkey",
)
def answers_payload(spark: SparkSession, d: str) -> DataFrame:
    rows = A.with_payload(spark, d, GRAPHS["commerce"](), E.search(spark, d, "commerce", TWO, 3))
    return rows.where("rel = 'part'").select("answer", F.concat(F.lit("part:"), F.col("tid").cast("string")).alias("tuple"), "body")


# -- estimates against truth ------------------------------------------------------------------------


@query(
    "eq1_vs_actual",
    "WITH " + ", ".join(f"m_{r} AS MATERIALIZED ({O.masked_sql('commerce', r, TWO)})" for r in GRAPHS["commerce"]().text_relations()) + " "
    + " UNION ALL ".join(
        f"SELECT '{r}' AS relation, k::INTEGER AS kw_mask, (SELECT count(*) FROM m_{r} WHERE kw_mask = k) AS actual, round((SELECT count(*)::DOUBLE FROM m_{r})"
        + "".join(f" * CASE WHEN k & {1 << i} > 0 THEN (SELECT count(*) FILTER (WHERE kw_mask & {1 << i} > 0)::DOUBLE / count(*) FROM m_{r}) ELSE 1 END" for i in range(2))
        + ", 6) AS estimate FROM range(4) t(k)"
        for r in GRAPHS["commerce"]().text_relations()
    ),
)
def eq1_vs_actual(spark: SparkSession, d: str) -> DataFrame:
    from keyweave.plans.cost import cost_select

    g, q = GRAPHS["commerce"](), KeywordQuery(TWO, 1)
    stats = T.measured(spark, d, g, q, R.masked_relations(spark, d, g, q))
    rows = [(r, k, stats.sets.get((r, k), 0), float(cost_select(stats, r, k, q.m))) for r in g.text_relations() for k in range(4)]
    return spark.createDataFrame(rows, "relation string, kw_mask int, actual long, estimate double").withColumn("estimate", F.round("estimate", 6))


@query(
    "eq2_vs_actual",
    f"""WITH p AS ({O.masked_sql('commerce', 'part', TWO)}), o AS ({O.masked_sql('commerce', 'orders', TWO)}), l AS (SELECT l_partkey, l_orderkey FROM lineitem),
    a AS (SELECT 'l_partkey' AS "column", kw_mask, count(*) AS actual FROM l JOIN p ON l_partkey = tid GROUP BY kw_mask
          UNION ALL SELECT 'l_orderkey', kw_mask, count(*) FROM l JOIN o ON l_orderkey = tid GROUP BY kw_mask),
    e AS (SELECT 'l_partkey' AS "column", kw_mask, round(count(*) * (SELECT count(*) FROM l)::DOUBLE * (1 / (SELECT count(*) FROM p)::DOUBLE), 6) AS estimate FROM p GROUP BY kw_mask
          UNION ALL SELECT 'l_orderkey', kw_mask, round(count(*) * (SELECT count(*) FROM l)::DOUBLE * (1 / (SELECT count(*) FROM o)::DOUBLE), 6) FROM o GROUP BY kw_mask)
    SELECT "column", kw_mask, coalesce(actual, 0) AS actual, estimate FROM e LEFT JOIN a USING ("column", kw_mask)""",
)
def eq2_vs_actual(spark: SparkSession, d: str) -> DataFrame:
    """Joins of lineitem with every tuple set of part and orders: estimated and real rows."""
    from keyweave.plans.cost import cost_join

    g, q = GRAPHS["commerce"](), KeywordQuery(TWO, 1)
    masked = R.masked_relations(spark, d, g, q)
    stats = T.measured(spark, d, g, q, masked)
    out = None
    for parent, column in (("part", "l_partkey"), ("orders", "l_orderkey")):
        joined = masked["lineitem"].select(F.col(column).alias("k")).join(masked[parent].select("tid", "kw_mask"), F.col("k") == F.col("tid")).groupBy("kw_mask").agg(F.count("*").alias("actual"))
        estimates = [(column, k, round(cost_join(float(n), float(stats.rows["lineitem"]), stats.edge[("lineitem", column)]), 6)) for (r, k), n in stats.sets.items() if r == parent]
        one = spark.createDataFrame(estimates, "column string, kw_mask int, estimate double").join(joined, "kw_mask", "left")
        one = one.select("column", "kw_mask", F.coalesce("actual", F.lit(0)).cast("long").alias("actual"), "estimate")
        out = one if out is None else out.unionByName(one)
    return out


# -- planning and schedules -------------------------------------------------------------------------

def _values(columns: str, rows: list[tuple]) -> str:
    """SQL of a table of constants; columns are 'name TYPE, ...'."""
    named = [c.strip().split(" ") for c in columns.split(",")]
    body = ", ".join("(" + ", ".join(f"'{v}'" if isinstance(v, str) else str(v) for v in r) + ")" for r in rows)
    return f"SELECT {', '.join(f'{n}::{k} AS {n}' for n, k in named)} FROM (VALUES {body}) t({', '.join(n for n, _ in named)})"


def _counts_sql() -> str:
    rows = []
    for graph, m, t_max in workloads.COUNTED:
        found = O.trees(graph, m, t_max)
        for mode in ("disjoint", "complete"):
            some = [n for n, _ in found if mode == "complete" or all(a & b == 0 for i, (_, a) in enumerate(n) for _, b in n[:i])]
            rows.append((graph, m, t_max, mode, len(some), sum(len(n) - 1 for n in some)))
    return _values("graph VARCHAR, m INTEGER, t_max INTEGER, label_mode VARCHAR, networks INTEGER, joins_without INTEGER", rows)


#: The example's phases are the same with and without splits, since nothing dominates.
_PHASES = [
    (1, 0, 120, "P2"), (1, 1, 110, "P1"), (1, 2, 150, "A1 A2"), (2, 0, 200, "WA2"), (2, 1, 85, "A1W P1c dP2"), (2, 2, 65, "P1d cP2"),
    (3, 0, 70, "L1"), (3, 1, 60, "L3"), (3, 2, 50, "L2"), (4, 0, 67, "c3 c4 c9"), (4, 1, 66, "c2 c5 c8"), (4, 2, 65, "c1 c6 c7"),
]
_LANE_COLUMNS = "phase INTEGER, lane INTEGER, load DOUBLE, items VARCHAR"
_NINE_EDGES = ", ".join(f"('{v}', '{x}')" for v, below in workloads.NINE_BELOW.items() for x in below)
_NINE_COSTS = ", ".join(f"('{v}', {c})" for v, c in workloads.NINE_COST.items())
#: Lanes of whole networks in the hand-checked example, by remaining cost and sharing.
_NINE_LANES = ", ".join(f"('c{n}', {lane})" for lane, nets in enumerate(((4, 7), (1, 2, 3), (5, 6, 8, 9))) for n in nets)


def _error_sql() -> str:
    """Costs below a changed selection change by its factor; phases are placed largest first, which SQL leaves to a table of their lengths."""
    phased = ", ".join(f"('{n}', {c})" for n, c in (("A1", 446.1), ("P1", 457.8), ("A2", 403.4), ("P2", 468.8)))
    return f"""WITH RECURSIVE e(v, x) AS (VALUES {_NINE_EDGES}), c(v, cost) AS (VALUES {_NINE_COSTS}), lanes(net, lane) AS (VALUES {_NINE_LANES}),
    reach(v, x) AS (SELECT v, v FROM c UNION SELECT reach.v, e.x FROM reach JOIN e ON e.v = reach.x),
    source(node) AS (VALUES ('A1'), ('P1'), ('A2'), ('P2')),
    real AS (SELECT node, c.v, cost * CASE WHEN EXISTS (SELECT 1 FROM reach r WHERE r.v = c.v AND r.x = node) THEN 0.7 ELSE 1 END AS cost, cost AS before FROM source, c),
    whole AS (SELECT node, (sum(before) - sum(cost)) / (max(CASE WHEN v = node THEN before - cost END)) AS amplification, sum(cost) / 3 AS lower_bound FROM real GROUP BY node),
    lane_of AS (SELECT DISTINCT lane, x AS v FROM lanes JOIN reach ON reach.v = net),
    lane_cost AS (SELECT node, lane, sum(cost) AS load FROM lane_of JOIN real USING (v) GROUP BY node, lane),
    p(node, phased_cost) AS (VALUES {phased})
    SELECT node, round(amplification, 6)::DOUBLE AS amplification, max(load)::DOUBLE AS by_sharing_cost, phased_cost::DOUBLE AS phased_cost, round(lower_bound, 6)::DOUBLE AS lower_bound
    FROM whole JOIN lane_cost USING (node) JOIN p USING (node) GROUP BY ALL"""


_PLANNED = {
    "network_counts": _counts_sql(),
    "schedule_cost_only": _values(_LANE_COLUMNS, [(0, 0, 976, "c2 c6 c7"), (0, 1, 976, "c1 c5 c9"), (0, 2, 976, "c3 c4 c8")]),
    "schedule_sharing": _values(_LANE_COLUMNS, [(0, 0, 592, "c4 c7"), (0, 1, 666, "c1 c2 c3"), (0, 2, 560, "c5 c6 c8 c9")]),
    "schedule_phased": _values(_LANE_COLUMNS, _PHASES),
    "schedule_adaptive": _values(_LANE_COLUMNS, _PHASES),
    "nine_networks": _values(
        "measure VARCHAR, value DOUBLE",
        [
            ("sequential", 1108), ("by_cost", 976), ("by_sharing", 666), ("by_sharing_redundant", 710), ("by_sharing_intra", 1800), ("phased", 487), ("adaptive", 487), ("adaptive_splits", 0),
            ("joins_unshared", 36), ("joins_shared", 18), ("lower_bound", 369.3333),
        ],
    ),
    "split_example": _values("phase INTEGER, loads VARCHAR, splits INTEGER, copies INTEGER", [(1, "110 120 150", 0, 0), (2, "250 251 251", 1, 1), (3, "50 60 70", 0, 0), (4, "64.5 65 68.5", 0, 3)]),
    "error_amplification": _error_sql(),
    "skew_variance": _values("split BOOLEAN, closed_form DOUBLE, sampled DOUBLE", [("false", 6, 6), ("true", 2, 2)]),
}
for _key, _f in workloads.TABLES.items():
    query(_key, _PLANNED.get(_key))(_f)

# -- events -----------------------------------------------------------------------------------------

_FMT = "%Y-%m-%d %H:%M:%S"


def _stamp(c: str):
    return F.date_format(c, "yyyy-MM-dd HH:mm:ss")


query("events_tumbling", f"SELECT strftime(date_trunc('day', ts), '{_FMT}') AS start, event_type, count(*) AS n, round(sum(value), 4) AS total FROM events GROUP BY ALL")(
    lambda s, d: V.tumbling(V.stored_events(s, d)).select(_stamp("start").alias("start"), "event_type", "n", F.round("total", 4).alias("total"))
)
query(
    "events_sliding",
    f"SELECT strftime(w, '{_FMT}') AS start, count(*) AS n FROM (SELECT unnest([time_bucket(INTERVAL '6 hours', ts) - k * INTERVAL '6 hours' FOR k IN range(4)]) AS w FROM events) GROUP BY ALL",
)(lambda s, d: V.sliding(V.stored_events(s, d)).select(_stamp("start").alias("start"), "n"))
query(
    "events_session",
    f"""WITH g AS (SELECT user_id, ts, CASE WHEN ts < lag(ts) OVER w + INTERVAL '12 hours' THEN 0 ELSE 1 END AS fresh FROM events WINDOW w AS (PARTITION BY user_id ORDER BY ts)),
    s AS (SELECT *, sum(fresh) OVER (PARTITION BY user_id ORDER BY ts ROWS UNBOUNDED PRECEDING) AS k FROM g)
    SELECT user_id, strftime(min(ts), '{_FMT}') AS start, count(*) AS n FROM s GROUP BY user_id, k""",
)(lambda s, d: V.sessions(V.stored_events(s, d)).select("user_id", _stamp("start").alias("start"), "n"))
_EVQ = KeywordQuery(("machinery", "click"), 1)
query(
    "events_stream_static",
    f"""SELECT event_id, n_name, {O.mask_sql('event_type', _EVQ.words)}::INTEGER AS event_mask, {O.mask_sql('c_mktsegment', _EVQ.words)}::INTEGER AS customer_mask
    FROM events JOIN customer ON user_id = c_custkey JOIN nation ON c_nationkey = n_nationkey""",
)(lambda s, d: V.with_customers(V.stored_events(s, d), t(s, d, "customer"), t(s, d, "nation"), _EVQ).select("event_id", "n_name", "event_mask", "customer_mask"))

# -- what surrounds a search: filters, joins, aggregates, windows, sets -----------------------------


def plain(name: str, sql: str):
    return query(name, sql)


@plain("scope_filter", "SELECT o_orderkey, o_orderstatus FROM orders WHERE o_orderdate >= TIMESTAMP '1995-01-01' AND o_orderstatus IN ('O', 'F') AND o_totalprice BETWEEN 1000 AND 200000 AND o_orderpriority IS NOT NULL")
def scope_filter(spark: SparkSession, d: str) -> DataFrame:
    o = t(spark, d, "orders")
    return o.where((F.col("o_orderdate") >= F.lit("1995-01-01").cast(o.schema["o_orderdate"].dataType)) & F.col("o_orderstatus").isin("O", "F") & F.col("o_totalprice").between(1000, 200000) & F.col("o_orderpriority").isNotNull()).select("o_orderkey", "o_orderstatus")


plain("pattern_predicates", "SELECT p_partkey FROM part WHERE p_name LIKE 'red %' OR p_name ILIKE '%WIDGET' OR regexp_matches(p_type, '^PROMO')")(
    lambda s, d: t(s, d, "part").where(F.col("p_name").like("red %") | F.col("p_name").ilike("%WIDGET") | F.col("p_type").rlike("^PROMO")).select("p_partkey")
)
plain("substring_mode", "SELECT p_partkey, CASE WHEN contains(lower(concat_ws(' ', p_name, p_brand, p_type)), 'ed') THEN 1 ELSE 0 END::INTEGER AS kw_mask FROM part")(
    lambda s, d: t(s, d, "part").select("p_partkey", keyword_mask(("p_name", "p_brand", "p_type"), KeywordQuery(["ed"], 1), "substring").alias("kw_mask"))
)
_RED = "SELECT p_partkey FROM part WHERE list_contains(regexp_extract_all(lower(p_name), '[\\p{L}\\p{N}]+'), 'red')"


def _red(s: SparkSession, d: str) -> DataFrame:
    return t(s, d, "part").where(F.array_contains(tokens(F.col("p_name")), "red")).select("p_partkey")


plain("join_semi", f"SELECT o_orderkey FROM orders WHERE o_orderkey IN (SELECT l_orderkey FROM lineitem WHERE l_partkey IN ({_RED}))")(
    lambda s, d: t(s, d, "orders").join(t(s, d, "lineitem").join(_red(s, d), F.col("l_partkey") == F.col("p_partkey"), "left_semi"), F.col("o_orderkey") == F.col("l_orderkey"), "left_semi").select("o_orderkey")
)
plain("join_anti", f"SELECT o_orderkey FROM orders WHERE o_orderkey NOT IN (SELECT l_orderkey FROM lineitem WHERE l_partkey IN ({_RED}))")(
    lambda s, d: t(s, d, "orders").join(t(s, d, "lineitem").join(_red(s, d), F.col("l_partkey") == F.col("p_partkey"), "left_semi"), F.col("o_orderkey") == F.col("l_orderkey"), "left_anti").select("o_orderkey")
)
plain("join_full_outer", "SELECT n_nationkey, count(c_custkey) AS customers FROM nation FULL JOIN customer ON n_nationkey = c_nationkey GROUP BY n_nationkey")(
    lambda s, d: t(s, d, "nation").join(t(s, d, "customer"), F.col("n_nationkey") == F.col("c_nationkey"), "full_outer").groupBy("n_nationkey").agg(F.count("c_custkey").alias("customers"))
)
plain("join_two_parents", f"SELECT link_id, a.lang AS prev_lang, b.lang AS next_lang FROM {O.BASE['doclink']} JOIN documents a ON a.doc_id = prev_doc JOIN documents b ON b.doc_id = next_doc")(
    lambda s, d: R.doclink_table(t(s, d, "documents"))
    .join(t(s, d, "documents").select(F.col("doc_id").alias("prev_doc"), F.col("lang").alias("prev_lang")), "prev_doc")
    .join(t(s, d, "documents").select(F.col("doc_id").alias("next_doc"), F.col("lang").alias("next_lang")), "next_doc").select("link_id", "prev_lang", "next_lang")
)


@plain("join_as_of", "SELECT event_id, o_orderkey FROM (SELECT event_id, user_id, ts FROM events) e ASOF JOIN (SELECT o_custkey, max(o_orderkey) AS o_orderkey, o_orderdate FROM orders GROUP BY o_custkey, o_orderdate) o ON user_id = o_custkey AND ts >= o_orderdate")
def join_as_of(spark: SparkSession, d: str) -> DataFrame:
    """Each event with its customer's latest order before it."""
    e = t(spark, d, "events").select(F.col("user_id").alias("k"), F.col("ts").cast("timestamp").alias("at"), "event_id")
    o = t(spark, d, "orders").select(F.col("o_custkey").alias("k"), F.col("o_orderdate").cast("timestamp").alias("at"), "o_orderkey")
    return J.last_before(e, o, "k", "at", "o_orderkey").select("event_id", "o_orderkey")


plain("join_salted", "SELECT c_custkey, n_name FROM customer JOIN nation ON c_nationkey = n_nationkey")(
    lambda s, d: J.salted_join(t(s, d, "customer"), t(s, d, "nation"), "c_nationkey", "n_nationkey", 8).select("c_custkey", "n_name")
)


@plain("join_runtime_filter", f"SELECT l_orderkey, l_linenumber FROM lineitem WHERE l_partkey IN ({_RED})")
def join_runtime_filter(spark: SparkSession, d: str) -> DataFrame:
    with J.runtime_filters(spark):
        return t(spark, d, "lineitem").join(_red(spark, d).hint("merge"), F.col("l_partkey") == F.col("p_partkey")).select("l_orderkey", "l_linenumber")


@plain("lane_grid", _values("phase INTEGER, lane INTEGER, load DOUBLE", [(k, lane, load) for k, lane, load, _ in _PHASES]))
def lane_grid(spark: SparkSession, d: str) -> DataFrame:
    """Every lane of every phase of the example, with its load."""
    return J.lane_grid(spark, 4, 3).join(F.broadcast(workloads.nine_schedule(spark, d, "phased")), ["phase", "lane"], "left").select("phase", "lane", F.coalesce("load", F.lit(0.0)).alias("load"))


# -- aggregates and windows over tuple sets and answers ---------------------------------------------


def _all_masked(spark: SparkSession, d: str) -> DataFrame:
    parts = [df.select(F.lit(name).alias("relation"), "tid", "kw_mask") for name, df in sorted(R.masked_relations(spark, d, GRAPHS["commerce"](), KeywordQuery(TWO, 1)).items())]
    return A.union(spark, parts)


_ALL_MASKED = " UNION ALL ".join(f"SELECT '{r.name}' AS relation, tid, kw_mask FROM ({O.masked_sql('commerce', r.name, TWO)})" for r in GRAPHS["commerce"]().relations)
for _kind in ("rollup", "cube"):
    plain(f"tuple_sets_{_kind}", f"SELECT relation, kw_mask, count(*) AS n FROM ({_ALL_MASKED}) GROUP BY {_kind.upper()} (relation, kw_mask)")(
        lambda s, d, k=_kind: getattr(_all_masked(s, d), k)("relation", "kw_mask").agg(F.count("*").alias("n"))
    )


@plain("tuple_sets_grouping", f"SELECT relation, kw_mask, count(*) AS n FROM ({_ALL_MASKED}) GROUP BY GROUPING SETS ((relation), (kw_mask), ())")
def tuple_sets_grouping(spark: SparkSession, d: str) -> DataFrame:
    return spark.sql("SELECT relation, kw_mask, count(*) AS n FROM {m} GROUP BY GROUPING SETS ((relation), (kw_mask), ())", m=_all_masked(spark, d))


@plain("tuple_set_map", f"WITH s AS (SELECT relation, kw_mask, count(*) AS n FROM ({_ALL_MASKED}) GROUP BY ALL) SELECT relation, count(*)::INTEGER AS sets, sum(CASE WHEN kw_mask = 0 THEN n END)::BIGINT AS free, sum(CASE WHEN kw_mask = 2 THEN n END)::BIGINT AS second FROM s GROUP BY relation")
def tuple_set_map(spark: SparkSession, d: str) -> DataFrame:
    """Each relation's tuple-set sizes as a map from mask to rows."""
    sizes = T.tuple_set_sizes(R.masked_relations(spark, d, GRAPHS["commerce"](), KeywordQuery(TWO, 1)))
    maps = sizes.groupBy("relation").agg(F.map_from_entries(F.collect_list(F.struct("kw_mask", "n"))).alias("m"))
    return maps.select("relation", F.size(F.map_keys("m")).alias("sets"), F.try_element_at("m", F.lit(0)).alias("free"), F.try_element_at("m", F.lit(2)).alias("second"))


_SELECTIVITY = SQL["keyword_selectivity_commerce"]
plain("selectivity_matrix", f"SELECT relation, max(CASE WHEN keyword = 'medium' THEN sel END) AS medium, max(CASE WHEN keyword = 'red' THEN sel END) AS red FROM ({_SELECTIVITY}) GROUP BY relation")(
    lambda s, d: QUERIES["keyword_selectivity_commerce"](s, d).groupBy("relation").pivot("keyword", list(TWO)).agg(F.max("sel")).select("relation", *TWO)
)
_DF = SQL["token_index_top"].split(" ORDER BY")[0]


def _df(spark: SparkSession, d: str) -> DataFrame:
    return T.document_frequencies(T.token_index(spark, d, GRAPHS["documents"](), ["documents"])).select("token", "df")


plain("frequency_percentiles", f"SELECT count(*) AS tokens, quantile_disc(df, 0.5)::BIGINT AS median, quantile_disc(df, 0.9)::BIGINT AS p90, quantile_disc(df, 0.99)::BIGINT AS p99, round(stddev_samp(df), 6) AS spread FROM ({_DF})")(
    lambda s, d: _df(s, d).agg(F.count("*").alias("tokens"), *[F.percentile_approx("df", p, 1_000_000).alias(n) for p, n in ((0.5, "median"), (0.9, "p90"), (0.99, "p99"))], F.round(F.stddev_samp("df"), 6).alias("spread"))
)
plain("frequency_ranks", f"SELECT token, df, rank() OVER (ORDER BY df DESC) AS rank, dense_rank() OVER (ORDER BY df DESC) AS dense, ntile(5) OVER (ORDER BY df DESC, token) AS fifth FROM ({SQL['token_index_top']})")(
    lambda s, d: QUERIES["token_index_top"](s, d).select("token", "df", F.rank().over(W.orderBy(F.desc("df"))).cast("long").alias("rank"), F.dense_rank().over(W.orderBy(F.desc("df"))).cast("long").alias("dense"), F.ntile(5).over(W.orderBy(F.desc("df"), "token")).cast("long").alias("fifth"))
)
plain("answers_neighbours", _ANSWERS + " SELECT answer, lag(answer) OVER w AS before, lead(answer) OVER w AS after, count(*) OVER (PARTITION BY size ORDER BY answer ROWS UNBOUNDED PRECEDING) AS so_far FROM answers WINDOW w AS (PARTITION BY size ORDER BY answer)")(
    lambda s, d: _found(s, d).select("answer", F.lag("answer").over(_by_size()).alias("before"), F.lead("answer").over(_by_size()).alias("after"), F.count("*").over(_by_size().rowsBetween(W.unboundedPreceding, 0)).alias("so_far"))
)
def _by_size():
    return W.partitionBy("size").orderBy("answer")

plain("answers_first_of_size", _ANSWERS + " SELECT size, answer FROM answers QUALIFY row_number() OVER (PARTITION BY size ORDER BY answer) <= 3")(
    lambda s, d: A.top_k_per_network(_found(s, d).withColumn("network_id", F.col("size")), 3).select("size", "answer")
)
plain("answers_measures", _ANSWERS + ", parts AS (SELECT size, answer, unnest(string_split(split_part(answer, '|', 1), ',')) AS x FROM answers) SELECT size, count(DISTINCT answer) AS n, count(*) AS tuples, count(DISTINCT x) AS different, min(length(x)) AS low, max(length(x)) AS high FROM parts GROUP BY size")(
    lambda s, d: A.node_rows(_found(s, d)).withColumn("x", F.concat_ws(":", "rel", "tid")).groupBy("size").agg(F.countDistinct("answer").alias("n"), F.count("*").alias("tuples"), F.countDistinct("x").alias("different"), F.min(F.length("x")).cast("long").alias("low"), F.max(F.length("x")).cast("long").alias("high"))
)
plain("answers_json", _ANSWERS + " SELECT answer, len(string_split(split_part(answer, '|', 1), ','))::INTEGER AS tuples FROM answers")(lambda s, d: A.from_json(A.as_json(_found(s, d))).select("answer", F.size("nodes").alias("tuples")))
plain("answers_smaller_limit", O.answers_cte("documents", DOCS, 3) + " SELECT size, answer FROM answers")(
    lambda s, d: _found(s, d).select("size", "answer").intersect(E.search(s, d, "documents", DOCS, 3, "sequential").select("size", "answer")).exceptAll(_found(s, d).where("size > 3").select("size", "answer"))
)


def _pairs_sql() -> str:
    rows = ", ".join(f"({i}, '{rel}:{mask}')" for i, (nodes, _) in enumerate(O.trees("documents", 3, 5)) for rel, mask in sorted(set(nodes)))
    return f"WITH l(n, label) AS (VALUES {rows}) SELECT shared, count(*) AS pairs FROM (SELECT a.n AS x, b.n AS y, count(*) AS shared FROM l a JOIN l b ON a.label = b.label AND a.n < b.n GROUP BY ALL) GROUP BY shared"


@plain("network_pairs", _pairs_sql())
def network_pairs(spark: SparkSession, d: str) -> DataFrame:
    """Pairs of networks x < y of the catalog by the number of tuple sets that both read."""
    catalog = f"{E.scratch_dir(spark)}/catalog"
    R.save_catalog(spark, generate_networks(GRAPHS["documents"](), 3, 5), catalog)
    labels = spark.read.parquet(catalog).select("network_id", F.explode(F.array_distinct("labels")).alias("label"))
    x, y = labels.withColumnRenamed("network_id", "x"), labels.withColumnRenamed("network_id", "y")
    return x.join(y, "label").where("x < y").groupBy("x", "y").agg(F.count("*").alias("shared")).groupBy("shared").agg(F.count("*").alias("pairs"))


plain("event_pages", "SELECT event_id, event_type, json_extract_string(props, '$.page') AS page FROM events")(
    lambda s, d: V.stored_events(s, d).select("event_id", "event_type", F.get_json_object("props", "$.page").alias("page"))
)
plain("events_past_hour", "SELECT event_id, count(*) OVER (PARTITION BY user_id ORDER BY epoch(ts)::BIGINT RANGE BETWEEN 3600 PRECEDING AND CURRENT ROW) AS near FROM events")(
    lambda s, d: V.stored_events(s, d).select("event_id", F.count("*").over(W.partitionBy("user_id").orderBy(V.nearest_second("ts")).rangeBetween(-3600, 0)).alias("near"))
)
