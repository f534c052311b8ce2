"""Frames of partial results, and answers in one normal form.

A frame of an expression with positions 0..s-1 has a column ``t<i>`` with each position's key
and ``f<i>_<column>`` for foreign keys that no edge of the expression uses yet. Columns go by
position, never by relation, so parallel foreign keys and repeated relations do not clash.
"""

from __future__ import annotations

from functools import reduce

from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F

from keyweave.plans.dag import DagNode
from keyweave.plans.networks import Network
from keyweave.plans.schema_graph import SchemaGraph

ANSWER_SCHEMA = "network_id int, size int, answer string, nodes array<struct<pos:int,rel:string,mask:int,tid:bigint>>"
#: Answers without text: the network, and a hash of the answer's tuples by the network's positions.
MARK_SCHEMA = "network_id int, mark long"


def select_frame(masked: DataFrame, graph: SchemaGraph, relation: str, mask: int) -> DataFrame:
    return masked.where(F.col("kw_mask") == mask).select(F.col("tid").alias("t0"), *[F.col(f).alias(f"f0_{f}") for f in graph.relation(relation).fks])


def _moved(frame: DataFrame, places: tuple[int, ...]) -> DataFrame:
    out = []
    for c in frame.columns:
        at, _, rest = c[1:].partition("_")
        out.append(F.col(c).alias(f"{c[0]}{places[int(at)]}" + (f"_{rest}" if rest else "")))
    return frame.select(*out)


def join_frames(node: DagNode, left: DataFrame, right: DataFrame, hint: str | None = None) -> DataFrame:
    """The foreign-key join of two frames; positions of one relation and mask hold different tuples."""
    left, right = _moved(left, node.places[0]), _moved(right, node.places[1])
    child, parent, column = node.edge
    on = F.col(f"f{child}_{column}") == F.col(f"t{parent}")
    labels = node.expression.nodes
    for i in node.places[0]:
        for j in node.places[1]:
            if labels[i] == labels[j]:
                on = on & (F.col(f"t{i}") != F.col(f"t{j}"))
    out = left.join(right.hint(hint) if hint else right, on, "inner")
    used = {f"f{c}_{f}" for c, _, f in node.expression.edges}
    return out.select(*sorted(c for c in out.columns if c not in used))


def answer_key(network: Network):
    """Sorted tuples, then sorted edges between them: one string for one tree of tuples."""
    node = [F.concat(F.lit(f"{rel}:"), F.col(f"t{i}").cast("string")) for i, (rel, _) in enumerate(network.nodes)]
    edge = [F.concat(node[c], F.lit(f".{f}>"), node[p]) for c, p, f in network.edges]
    edges = F.array_join(F.sort_array(F.array(*edge)), ",") if edge else F.lit("")
    return F.concat(F.array_join(F.sort_array(F.array(*node)), ","), F.lit("|"), edges)


def normalise(frame: DataFrame, network: Network, network_id: int) -> DataFrame:
    nodes = F.array(*[F.struct(F.lit(i).alias("pos"), F.lit(rel).alias("rel"), F.lit(mask).alias("mask"), F.col(f"t{i}").alias("tid")) for i, (rel, mask) in enumerate(network.nodes)])
    return frame.select(F.lit(network_id).alias("network_id"), F.lit(network.size).alias("size"), answer_key(network).alias("answer"), nodes.alias("nodes"))


def union(spark: SparkSession, parts: list[DataFrame], schema: str = ANSWER_SCHEMA) -> DataFrame:
    """All rows, as a balanced tree of unions: thousands of parts make a plan a dozen unions deep."""
    if not parts:
        return spark.createDataFrame([], schema)
    while len(parts) > 1:
        parts = [parts[i].unionByName(parts[i + 1]) if i + 1 < len(parts) else parts[i] for i in range(0, len(parts), 2)]
    return parts[0]


def mark_of(network, at, tid):
    """What one tuple at position ``at`` of a network gives to its answer's mark; those of an answer are united by exclusive or, in any order."""
    return F.xxhash64(network, at, tid)


def marks(answers: DataFrame, most: int) -> DataFrame:
    """Marks of answers of at most ``most`` tuples that are in their normal form, their nodes by the network's positions."""
    one = [F.get("nodes", F.lit(i)) for i in range(most)]
    parts = [F.when(F.col("size") > i, mark_of(F.col("network_id"), x["pos"], x["tid"])).otherwise(0) for i, x in enumerate(one)]
    return answers.select("network_id", F.xxhash64(reduce(lambda a, b: a.bitwiseXOR(b), parts)).alias("mark"))


def count_and_sum(marked: DataFrame) -> tuple[int, int]:
    """How many answers, and the exact sum of their marks: in three pieces of bits, none of which overflows below 2^41 answers."""
    pieces = [F.col("mark").bitwiseAND((1 << 22) - 1), F.shiftright("mark", 22).bitwiseAND((1 << 22) - 1), F.shiftright("mark", 44)]
    n, *sums = marked.agg(F.count("*"), *[F.coalesce(F.sum(x), F.lit(0)) for x in pieces]).first()
    return n, sum(x << 22 * i for i, x in enumerate(sums))


def by_size(answers: DataFrame) -> DataFrame:
    """Answers by size, and in total (size null)."""
    return answers.rollup("size").agg(F.count("*").alias("n"))


def top_k(answers: DataFrame, k: int) -> DataFrame:
    """The k smallest answers, ties by key."""
    return answers.orderBy("size", "answer").limit(k)


def top_k_per_network(answers: DataFrame, k: int) -> DataFrame:
    from pyspark.sql import Window as W

    return answers.withColumn("rank", F.row_number().over(W.partitionBy("network_id").orderBy("answer"))).where(F.col("rank") <= k)


def node_rows(answers: DataFrame) -> DataFrame:
    """One row for each tuple of each answer."""
    return answers.select("network_id", "size", "answer", F.inline("nodes"))


def totality(answers: DataFrame) -> DataFrame:
    """(answer, mask): the keywords each answer holds."""
    return node_rows(answers).groupBy("network_id", "answer").agg(F.bit_or("mask").alias("mask"))


def not_minimal(answers: DataFrame, networks: list[Network]) -> DataFrame:
    """Answers with a leaf that owns no keyword of its own; empty for correct results."""
    leaves = {i: [p for p, a in enumerate(n.adjacent) if len(a) <= 1] for i, n in enumerate(networks) if n.size > 1}
    rows = node_rows(answers)
    leaf = F.lit(False)
    for i, positions in leaves.items():
        leaf = leaf | ((F.col("network_id") == i) & F.col("pos").isin(positions))
    # a keyword belongs to a leaf alone if no other position of the answer has its bit
    bits = rows.select("network_id", "answer", "pos", leaf.alias("leaf"), "mask", F.explode(F.sequence(F.lit(0), F.lit(30))).alias("bit")).where(F.col("mask").bitwiseAND(F.expr("shiftleft(1, bit)")) > 0)
    owners = bits.groupBy("network_id", "answer", "bit").agg(F.count("*").alias("holders"), F.min("pos").alias("pos")).where("holders = 1").select("network_id", "answer", "pos")
    return rows.where(leaf).join(owners, ["network_id", "answer", "pos"], "left_anti")


def with_payload(spark: SparkSession, path: str, graph: SchemaGraph, answers: DataFrame) -> DataFrame:
    """Answer tuples with their text joined back by key: payload is read only for tuples that are in answers."""
    from keyweave.functions.text import joined_text
    from keyweave.sources.relations import load_graph_relation

    rows = node_rows(answers)
    texts = [
        load_graph_relation(spark, path, graph, r).select(F.lit(r).alias("rel"), F.col(graph.relation(r).key).cast("long").alias("tid"), joined_text(graph.relation(r).text).alias("body"))
        for r in graph.text_relations()
    ]
    return rows.join(reduce(DataFrame.unionByName, texts), ["rel", "tid"], "left")


def as_json(answers: DataFrame) -> DataFrame:
    """(size, answer, body): the answer's tuples as one JSON string, read back by ``from_json``."""
    return answers.select("size", "answer", F.to_json("nodes").alias("body"))


def from_json(rows: DataFrame) -> DataFrame:
    return rows.withColumn("nodes", F.from_json("body", "array<struct<pos:int,rel:string,mask:int,tid:bigint>>")).drop("body")
