"""SQL for the same answers, from a second enumeration of networks that shares no code with the first.

Trees are grown in every order, told apart by the least string over all renumberings, and
filtered by the definition at the end; each becomes one join over keyword-masked relations.
"""

from __future__ import annotations

from itertools import permutations

KEYS = {
    "region": "r_regionkey", "nation": "n_nationkey", "customer": "c_custkey", "supplier": "s_suppkey", "part": "p_partkey", "orders": "o_orderkey",
    "lineitem": "l_lineid", "events": "event_id", "source": "src_id", "writes": "w_id", "documents": "doc_id", "doclink": "link_id",
}
TEXTS = {
    "commerce": {"region": "r_name", "nation": "n_name", "customer": "c_name, c_mktsegment", "supplier": "s_name", "part": "p_name, p_brand, p_type", "orders": "o_orderpriority", "events": "event_type"},
    "commerce-slim": {"nation": "n_name", "customer": "c_name, c_mktsegment", "supplier": "s_name", "part": "p_name, p_brand, p_type"},
    "documents": {"source": "source", "documents": "text"},
}
REFERENCES = {
    "commerce": [("nation", "n_regionkey", "region"), ("customer", "c_nationkey", "nation"), ("supplier", "s_nationkey", "nation"), ("orders", "o_custkey", "customer"), ("lineitem", "l_orderkey", "orders"), ("lineitem", "l_partkey", "part"), ("lineitem", "l_suppkey", "supplier"), ("events", "user_id", "customer")],
    "documents": [("writes", "src_id", "source"), ("writes", "doc_id", "documents"), ("doclink", "prev_doc", "documents"), ("doclink", "next_doc", "documents")],
}
REFERENCES["commerce-slim"] = REFERENCES["commerce"]
LINEITEM = "l_orderkey, l_partkey, l_suppkey, l_linenumber, l_quantity, l_extendedprice, l_discount, l_tax, l_returnflag, l_linestatus, l_shipdate"
BASE = {
    "lineitem": f"(SELECT row_number() OVER (ORDER BY {LINEITEM}) AS l_lineid, * FROM lineitem)",
    "source": "(SELECT dense_rank() OVER (ORDER BY source) AS src_id, source FROM (SELECT DISTINCT source FROM documents))",
    "writes": "(SELECT d.doc_id AS w_id, s.src_id, d.doc_id FROM documents d JOIN (SELECT dense_rank() OVER (ORDER BY source) AS src_id, source FROM (SELECT DISTINCT source FROM documents)) s USING (source))",
    "doclink": "(SELECT * FROM (SELECT doc_id AS link_id, doc_id AS prev_doc, lead(doc_id) OVER (PARTITION BY source ORDER BY doc_id) AS next_doc FROM documents) WHERE next_doc IS NOT NULL)",
}


def mask_sql(columns: str, words) -> str:
    if not columns:
        return "0"
    tokens = f"regexp_extract_all(lower(concat_ws(' ', {columns})), '[\\p{{L}}\\p{{N}}]+')"
    return "(" + " + ".join(f"CASE WHEN list_contains({tokens}, '{w}') THEN {1 << i} ELSE 0 END" for i, w in enumerate(words)) + ")"


def masked_sql(graph: str, relation: str, words) -> str:
    fks = "".join(f", {c}::BIGINT AS {c}" for r, c, _ in REFERENCES[graph] if r == relation)
    mask = mask_sql(TEXTS[graph].get(relation, ""), words)
    return f"SELECT {KEYS[relation]}::BIGINT AS tid{fks}, {mask}::INTEGER AS kw_mask FROM {BASE.get(relation, relation)}"


def trees(graph: str, m: int, t_max: int) -> list[tuple[list[tuple[str, int]], list[tuple[int, int, str]]]]:
    full = (1 << m) - 1
    relations = sorted({r for r, _, p in REFERENCES[graph]} | {p for _, _, p in REFERENCES[graph]})

    def labels(r):
        return range(full + 1) if r in TEXTS[graph] else [0]

    def name(nodes, edges):
        return min(str(([nodes[p] for p in order], sorted((order.index(c), order.index(q), f) for c, q, f in edges))) for order in permutations(range(len(nodes))))

    def union(nodes):
        out = 0
        for _, k in nodes:
            out |= k
        return out

    level = {name([(r, k)], []): ([(r, k)], []) for r in relations for k in labels(r)}
    found = []
    for size in range(1, t_max + 1):
        for nodes, edges in level.values():
            if union(nodes) != full:
                continue
            ends = [sum(i in e[:2] for e in edges) for i in range(len(nodes))]
            if all(union(nodes[:i] + nodes[i + 1 :]) != full for i in range(len(nodes)) if ends[i] == 1):
                found.append((nodes, edges))
        grown = {}
        if size < t_max:
            for nodes, edges in level.values():
                if union(nodes) == full:
                    continue
                for at, (rel, _) in enumerate(nodes):
                    for child, column, parent in REFERENCES[graph]:
                        for here, there, is_child in ((child, parent, True), (parent, child, False)):
                            if here != rel or is_child and any(c == at and f == column for c, _, f in edges):
                                continue
                            for k in labels(there):
                                n = nodes + [(there, k)]
                                # keyword-free ends need a further node each
                                e = edges + [(at, len(nodes), column) if is_child else (len(nodes), at, column)]
                                idle = sum(1 for i, (_, mask) in enumerate(n) if not mask and sum(i in x[:2] for x in e) == 1)
                                if idle <= t_max - len(n):
                                    grown.setdefault(name(n, e), (n, e))
        level = grown
    return found


def tree_sql(nodes, edges) -> str:
    ids = [f"'{r}:' || n{i}.tid" for i, (r, _) in enumerate(nodes)]
    links = [f"{ids[c]} || '.{f}>' || {ids[p]}" for c, p, f in edges]
    key = f"array_to_string(list_sort([{', '.join(ids)}]), ',') || '|' || " + (f"array_to_string(list_sort([{', '.join(links)}]), ',')" if links else "''")
    where = [f"n{i}.kw_mask = {k}" for i, (_, k) in enumerate(nodes)] + [f"n{c}.{f} = n{p}.tid" for c, p, f in edges]
    where += [f"n{i}.tid <> n{j}.tid" for i in range(len(nodes)) for j in range(i) if nodes[i] == nodes[j]]
    return f"SELECT {len(nodes)}::INTEGER AS size, {key} AS answer FROM {', '.join(f'm_{r} n{i}' for i, (r, _) in enumerate(nodes))} WHERE {' AND '.join(where)}"


def answers_cte(graph: str, words, t_max: int) -> str:
    """``WITH ... answers AS (...)``; append a SELECT from ``answers``."""
    found = trees(graph, len(words), t_max)
    used = sorted({r for nodes, _ in found for r, _ in nodes})
    ctes = [f"m_{r} AS MATERIALIZED ({masked_sql(graph, r, words)})" for r in used]
    ctes.append("answers AS (" + "\nUNION ALL ".join(tree_sql(*t) for t in found) + ")")
    return "WITH " + ",\n".join(ctes)


def answers_sql(graph: str, words, t_max: int) -> str:
    return answers_cte(graph, words, t_max) + "\nSELECT size, answer FROM answers"


def unlabelled(graph: str, t_max: int, leaves: int) -> list[tuple[list[str], list[tuple[int, int, str]]]]:
    """Trees of relations alone, at most ``leaves`` ends, every end with text: (relations, edges)."""

    def name(nodes, edges):
        return min(str(([nodes[p] for p in order], sorted((order.index(c), order.index(q), f) for c, q, f in edges))) for order in permutations(range(len(nodes))))

    def ends(nodes, edges):
        return [i for i in range(len(nodes)) if sum(i in e[:2] for e in edges) <= 1]

    relations = sorted({r for r, _, _ in REFERENCES[graph]} | {p for _, _, p in REFERENCES[graph]})
    level, found = {r: ([r], []) for r in relations}, []
    for size in range(1, t_max + 1):
        found += [x for x in level.values() if all(x[0][i] in TEXTS[graph] for i in ends(*x)) and len(ends(*x)) <= max(leaves, 1 if size == 1 else 2)]
        grown = {}
        for nodes, edges in level.values() if size < t_max else ():
            for at, rel in enumerate(nodes):
                for child, column, parent in REFERENCES[graph]:
                    for here, there, is_child in ((child, parent, True), (parent, child, False)):
                        if here != rel or is_child and any(c == at and f == column for c, _, f in edges):
                            continue
                        n, e = [*nodes, there], edges + [(at, len(nodes), column) if is_child else (len(nodes), at, column)]
                        if len(ends(n, e)) <= leaves and sum(n[i] not in TEXTS[graph] for i in ends(n, e)) <= t_max - len(n):
                            grown.setdefault(name(n, e), (n, e))
        level = grown
    return found


def definition_cte(graph: str, words, t_max: int) -> str:
    """``WITH ... answers AS (...)`` straight from the definition: every tree of tuples that holds all words, each end with a
    word of its own. No networks; one join for each tree of relations, whatever the number of words."""
    full = (1 << len(words)) - 1
    parts, used = [], set()
    for rels, edges in unlabelled(graph, t_max, len(words)):
        used |= set(rels)
        ids = [f"'{r}:' || n{i}.tid" for i, r in enumerate(rels)]
        links = [f"{ids[c]} || '.{f}>' || {ids[p]}" for c, p, f in edges]
        key = f"array_to_string(list_sort([{', '.join(ids)}]), ',') || '|' || " + (f"array_to_string(list_sort([{', '.join(links)}]), ',')" if links else "''")
        masks = [f"n{i}.kw_mask" for i, r in enumerate(rels) if r in TEXTS[graph]]
        where = [f"({' | '.join(masks)}) = {full}"] + [f"n{c}.{f} = n{p}.tid" for c, p, f in edges]
        where += [f"n{i}.tid <> n{j}.tid" for i in range(len(rels)) for j in range(i) if rels[i] == rels[j]]
        for i in range(len(rels)):
            if len(rels) > 1 and sum(i in e[:2] for e in edges) == 1:
                others = " | ".join(m for m in masks if m != f"n{i}.kw_mask") or "0"
                where += [f"n{i}.kw_mask > 0", f"(n{i}.kw_mask & ~({others})) <> 0"]
        parts.append(f"SELECT DISTINCT {len(rels)}::INTEGER AS size, {key} AS answer FROM {', '.join(f'm_{r} n{i}' for i, r in enumerate(rels))} WHERE {' AND '.join(where)}")
    ctes = [f"m_{r} AS MATERIALIZED ({masked_sql(graph, r, words)})" for r in sorted(used)]
    return "WITH " + ",\n".join([*ctes, "answers AS (" + "\nUNION ALL ".join(parts) + ")"])
