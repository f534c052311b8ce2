"""Execution of many operators as few jobs: operators are rows of a table, joined with the tuples they work on.

A stored tuple is (v, t, f): the operator copy that made it, the keys of its positions in the
canonical order of the operator's expression, and the foreign keys that no edge has used yet. What
an operator does - which inputs, which key meets which, where positions go, which must differ - is
a row of an instruction table. One equi-join on (operator, key) then evaluates any number of
operators of any shape, so a phase of a lane is one Spark job and the plan's size does not depend
on the number of networks. All expressions are built-in.
"""

from __future__ import annotations

from collections.abc import Iterable, Mapping, Sequence
from dataclasses import dataclass
from functools import reduce

import pyarrow as pa
from pyspark.sql import Column, DataFrame, SparkSession
from pyspark.sql import functions as F
from pyspark.sql.pandas.types import to_arrow_type
from pyspark.sql.types import ArrayType, StructType

from keyweave.operators import answers as A
from keyweave.plans.dag import DagNode, PlanDag
from keyweave.plans.networks import Network
from keyweave.plans.schema_graph import SchemaGraph

TUPLES = "v int, t array<long>, f array<long>"
INSTRUCTIONS = "op int, lv int, rv int, lt int, lf int, rt int, rf int, parts int, part int, side int, shares int, copied int, t_at array<int>, f_at array<int>, differ array<struct<i:int,j:int>>"
#: Answers as stored: the network and its tuples by position. All else follows from the network.
FOUND = "network_id int, t array<long>"
#: Rows of an instruction table that may be broadcast (some 200 bytes each); longer ones are joined as any other table.
BROADCAST_ROWS = 200_000


@dataclass(frozen=True)
class Step:
    """One join to run: operator copy ``op`` of ``node`` from the input copies ``left`` and ``right``; with parts > 1
    only the rows of input ``side`` (0 left, 1 right) whose key hash is ``part``. With shares > 1 the rows of one key are dealt
    over so many tasks: one input by a hash, the ``copied`` one to all of them."""

    op: int
    node: DagNode
    left: int
    right: int
    parts: int = 1
    part: int = 0
    side: int = 0
    shares: int = 1
    copied: int = 0


@dataclass(frozen=True)
class Pick:
    """One selection to read: operator copy ``op`` is the tuple set (relation, mask), or one part of it."""

    op: int
    relation: str
    mask: int
    parts: int = 1
    part: int = 0


def layout(expression: Network, graph: SchemaGraph) -> list[tuple[int, str]]:
    """Places of ``f``: (position, foreign key) that no edge of the expression uses."""
    used = {(c, f) for c, _, f in expression.edges}
    return [(p, f) for p, (rel, _) in enumerate(expression.nodes) for f in graph.relation(rel).fks if (p, f) not in used]


def instruction(step: Step, dag: PlanDag, graph: SchemaGraph) -> tuple:
    n = step.node
    places = n.places
    position = {p: i for i, p in enumerate(places[0] + places[1])}
    sides = [layout(dag.nodes[c].expression, graph) for c in (n.left, n.right)]
    moved = [(places[k][p], f) for k in (0, 1) for p, f in sides[k]]
    t_at = [position[i] for i in range(n.expression.size)]
    f_at = [moved.index(x) for x in layout(n.expression, graph)]
    child, parent, column = n.edge
    at = [-1, -1, -1, -1]  # left key in t, in f, right key in t, in f
    for k in (0, 1):
        if child in places[k]:
            at[2 * k + 1] = sides[k].index((places[k].index(child), column))
        else:
            at[2 * k] = places[k].index(parent)
    labels = n.expression.nodes
    differ = [(i, j) for i, p in enumerate(places[0]) for j, q in enumerate(places[1]) if labels[p] == labels[q]]  # in left t, in right t
    return (step.op, step.left, step.right, at[0], at[1], at[2], at[3], step.parts, step.part, step.side, step.shares, step.copied, t_at, f_at, differ)


def local_table(spark: SparkSession, rows: Sequence[tuple], schema: str) -> DataFrame:
    """A table of the driver's: a local relation, whose size the planner knows and which needs no job to be read."""
    fields = StructType.fromDDL(schema)
    columns = zip(*rows, strict=True) if rows else [() for _ in fields]
    arrays = [pa.array([[dict(zip(f.dataType.elementType.names, x, strict=True)) for x in v] for v in c] if _structs(f.dataType) else list(c), to_arrow_type(f.dataType)) for f, c in zip(fields, columns, strict=True)]
    return spark.createDataFrame(pa.Table.from_arrays(arrays, names=fields.names), fields)


def _structs(kind) -> bool:
    return isinstance(kind, ArrayType) and isinstance(kind.elementType, StructType)


def _small(frame: DataFrame, rows: int) -> DataFrame:
    return F.broadcast(frame) if rows <= BROADCAST_ROWS else frame


def _share(parts: Column, part: Column, keys: Column) -> Column:
    """One of ``parts`` disjoint shares by a hash of the keys; halving nests, since part p of n is parts p and p + n of 2n."""
    return (parts == 1) | (F.pmod(F.xxhash64(keys), parts) == part)


def picked(masked: dict[str, DataFrame], graph: SchemaGraph, picks: Iterable[Pick]) -> list[DataFrame]:
    """The tuples of selections, one frame for each relation: tuple sets are read where they are stored, by their masks."""
    by_relation: dict[str, list[Pick]] = {}
    for p in picks:
        by_relation.setdefault(p.relation, []).append(p)
    out = []
    for relation, some in sorted(by_relation.items()):
        rows = masked[relation]
        which = local_table(rows.sparkSession, [(p.op, p.mask, p.parts, p.part) for p in some], "v int, kw_mask int, parts int, part int")
        fks = [F.col(f) for f in graph.relation(relation).fks]
        tuples = rows.where(F.col("kw_mask").isin(sorted({p.mask for p in some}))).select("kw_mask", F.array("tid").alias("t"), (F.array(*fks) if fks else F.array().cast("array<long>")).alias("f"))
        out.append(tuples.join(_small(which, len(some)), "kw_mask").where(_share(F.col("parts"), F.col("part"), F.col("t"))).select("v", "t", "f"))
    return out


def stored(spark: SparkSession, paths: Sequence[str]) -> list[DataFrame]:
    return [spark.read.schema(TUPLES).parquet(*paths)] if paths else []


def _gather(values: str, at: str, most: int) -> Column:
    """The array of ``values`` at the places of ``at``, of which there are ``most`` or fewer. Without a lambda, which Spark would interpret row by row."""
    if not most:
        return F.array().cast("array<long>")
    return F.slice(F.array(*[F.get(values, F.get(at, F.lit(i))) for i in range(most)]), 1, F.size(at))


def _side(table: DataFrame, n: int, tuples: DataFrame, k: int, dealt: bool, more: Sequence[str] = ()) -> DataFrame:
    """(op, key, t<k>, f<k>, and share where steps are dealt): the tuples that go into side ``k`` of the ``n`` operators of an instruction table.
    more: columns of the table or the tuples that go along."""
    v, t, f = (("lv", "lt", "lf"), ("rv", "rt", "rf"))[k]
    told = [c for c in more if c in table.columns]
    todo = _small(table.select("op", F.col(v).alias("v"), F.col(t).alias("in_t"), F.col(f).alias("in_f"), "parts", "part", "side", "shares", "copied", *told), n)
    rows = tuples.join(todo, "v").where((F.col("side") != k) | _share(F.col("parts"), F.col("part"), F.col("t")))
    key = F.when(F.col("in_f") >= 0, F.get("f", F.col("in_f"))).otherwise(F.get("t", F.col("in_t")))
    # parts go by the same keys: shares by another hash
    one = F.array(F.pmod(F.xxhash64("t", F.lit(1)), F.col("shares")).cast("int"))
    share = [F.explode(F.when(F.col("copied") == k, F.sequence(F.lit(0), F.col("shares") - 1)).otherwise(one)).alias("share")] if dealt else []
    return rows.select("op", key.alias("key"), F.col("t").alias(f"t{k}"), F.col("f").alias(f"f{k}"), "shares", "copied", "t", *more).where("key is not null").select("op", "key", f"t{k}", f"f{k}", *more, *share)


def _met(left: DataFrame, right: DataFrame, dealt: bool) -> DataFrame:
    """Both sides by operator and key. Where steps are dealt, the shares of a key go to one shuffle partition after another:
    a hash might put some of them together, and Spark would put partitions together by bytes read, which say nothing of the rows made."""
    by = ["op", "key"]
    if dealt:
        n = int(left.sparkSession.conf.get("spark.sql.shuffle.partitions"))
        bin = F.pmod(F.xxhash64("op", "key") + F.col("share"), F.lit(n)).cast("int")
        left, right = (side.withColumn("bin", bin).repartitionById(n, F.col("bin")) for side in (left, right))
        by += ["share", "bin"]
    return left.join(right, by)


def _apart(d: int, of: str = "t") -> Column:
    """Do the two sides differ where the ``d``-th pair of ``differ`` says (or is there no such pair)?"""
    pair = F.get("differ", F.lit(d))
    return F.coalesce(F.get(f"{of}0", pair["i"]) != F.get(f"{of}1", pair["j"]), F.lit(True))


def made(spark: SparkSession, dag: PlanDag, graph: SchemaGraph, steps: Sequence[Step], tuples: DataFrame) -> DataFrame:
    """(op, rows): how many tuples the steps make, exactly, without making them.

    Of each key, the pairs of both sides less those that hold one tuple where two must differ; a
    pair that does so at several places counts at the first. Those are met by the tuple as well as
    the key, so no key costs more than its own rows.
    """
    todo = [instruction(s, dag, graph) for s in steps]
    table = local_table(spark, todo, INSTRUCTIONS)
    left, right = (_side(table, len(steps), tuples, k, False) for k in (0, 1))
    sizes = [side.groupBy("op", "key").agg(F.count("*").alias(n)) for side, n in ((left, "n0"), (right, "n1"))]
    parts = [sizes[0].join(sizes[1], ["op", "key"]).select("op", (F.col("n0") * F.col("n1")).alias("rows"))]
    differ = _small(table.select("op", "differ"), len(steps))
    for d in range(max((len(r[-1]) for r in todo), default=0)):
        pair = F.get("differ", F.lit(d))
        same = left.join(differ, "op").withColumn("x", F.get("t0", pair["i"])).join(right.join(differ, "op").withColumn("x", F.get("t1", pair["j"])).drop("differ"), ["op", "key", "x"])
        for e in range(d):
            same = same.where(_apart(e))
        parts.append(same.groupBy("op").agg((-F.count("*")).alias("rows")))
    out = parts[0]
    for p in parts[1:]:
        out = out.unionByName(p)
    return out.groupBy("op").agg(F.sum("rows").alias("rows"))


def joined(spark: SparkSession, dag: PlanDag, graph: SchemaGraph, steps: Sequence[Step], tuples: DataFrame) -> DataFrame:
    """The tuples that the steps make from the tuples of their inputs."""
    todo = [instruction(s, dag, graph) for s in steps]
    table = local_table(spark, todo, INSTRUCTIONS)
    dealt = any(s.shares > 1 for s in steps)
    most_t, most_f, most_differ = (max((len(r[k]) for r in todo), default=0) for k in (-3, -2, -1))

    left, right = (_side(table, len(steps), tuples, k, dealt) for k in (0, 1))
    both = _met(left, right, dealt)
    both = both.join(_small(table.select("op", "t_at", "f_at", "differ"), len(steps)), "op")
    for d in range(most_differ):
        both = both.where(_apart(d))
    both = both.select("op", "t_at", "f_at", F.concat("t0", "t1").alias("t01"), F.concat("f0", "f1").alias("f01"))
    return both.select(F.col("op").alias("v"), _gather("t01", "t_at", most_t).alias("t"), _gather("f01", "f_at", most_f).alias("f"))


def answered(spark: SparkSession, dag: PlanDag, graph: SchemaGraph, steps: Sequence[tuple[Step, int]], tuples: DataFrame) -> DataFrame:
    """Answers in their normal form straight from their last joins: steps are (join of a root, network id), each with an ``op`` of its own.

    Answers may be many times the tuples that are joined. So the text of nodes and edges is made
    for each tuple before the join, and an answer only puts it in order.
    """
    todo, words = [], {}
    for step, network in steps:
        n, row = step.node, instruction(step, dag, graph)
        child, parent, column = n.edge
        at = [next(p.index(x) for x in (child, parent) if x in p) for p in n.places]
        nodes = n.expression.nodes
        todo.append((*row[:-2], row[-1], network, n.expression.size, *at, f".{column}>", child in n.places[0], [r for r, _ in nodes], [k for _, k in nodes]))
        for v, c in ((step.left, n.left), (step.right, n.right)):
            e = dag.nodes[c].expression
            words[v] = (v, [r for r, _ in e.nodes], [(c, p, f) for c, p, f in e.edges])
    kept = INSTRUCTIONS.replace("f_at array<int>, ", "")
    table = local_table(spark, todo, f"{kept}, network_id int, size int, end0 int, end1 int, via string, up boolean, rels array<string>, masks array<int>")
    dealt = any(s.shares > 1 for s, _ in steps)
    most = max((len(w[1]) for w in words.values()), default=1)
    named = tuples.join(_small(local_table(spark, list(words.values()), "v int, names array<string>, edges array<struct<c:int,p:int,f:string>>"), len(words)), "v")
    node = [F.concat(F.get("names", F.lit(i)), F.lit(":"), F.get("t", F.lit(i)).cast("string")) for i in range(most)]
    named = named.withColumn("n", F.slice(F.array(*node), 1, F.size("names")))
    ends = [F.get("edges", F.lit(i)) for i in range(most - 1)]
    edge = [F.concat(F.get("n", e["c"]), F.lit("."), e["f"], F.lit(">"), F.get("n", e["p"])) for e in ends]
    named = named.select("v", "t", "f", "n", (F.slice(F.array(*edge), 1, F.size("edges")) if edge else F.array().cast("array<string>")).alias("e"))

    sides = []
    for k, more in ((0, ("network_id", "size", "up", "differ", "t_at", "rels", "masks")), (1, ("up",))):
        side = _side(table, len(steps), named, k, dealt, ("n", "e", f"end{k}", "via", *more))
        end = F.get("n", F.col(f"end{k}"))
        # the end of the last edge: the child's with the edge's name
        text = F.when(F.col("up") == F.lit(k == 0), F.concat(end, "via")).otherwise(end)
        sides.append(side.select("op", "key", *["share"] * dealt, f"t{k}", F.col("n").alias(f"n{k}"), F.col("e").alias(f"e{k}"), text.alias(f"x{k}"), *(more if k == 0 else ())))
    both = _met(*sides, dealt)
    for d in range(max((len(r[13]) for r in todo), default=0)):
        both = both.where(_apart(d, "n"))
    last = F.when(F.col("up"), F.concat("x0", "x1")).otherwise(F.concat("x1", "x0"))
    answer = F.concat(F.array_join(F.sort_array(F.concat("n0", "n1")), ","), F.lit("|"), F.array_join(F.sort_array(F.concat("e0", "e1", F.array(last))), ","))
    whole = max((s.node.expression.size for s, _ in steps), default=1)
    tid = _gather("t01", "t_at", whole)
    one = [F.struct(F.lit(i).alias("pos"), F.get("rels", F.lit(i)).alias("rel"), F.get("masks", F.lit(i)).alias("mask"), F.get(tid, F.lit(i)).alias("tid")) for i in range(whole)]
    both = both.select("network_id", "size", answer.alias("answer"), F.concat("t0", "t1").alias("t01"), "t_at", "rels", "masks")
    return both.select("network_id", "size", "answer", F.slice(F.array(*one), 1, F.col("size")).alias("nodes"))


def marked(spark: SparkSession, dag: PlanDag, graph: SchemaGraph, steps: Sequence[tuple[Step, int]], tuples: DataFrame) -> DataFrame:
    """Marks of the answers (``MARK_SCHEMA``) straight from their last joins; steps as for ``answered``.

    Every answer is joined and checked. All that an answer takes from one input is made for that
    input's tuples before the join, so the join has plain numbers to work on.
    """
    todo = []
    for step, network in steps:
        row = instruction(step, dag, graph)
        todo.append((*row[:-3], row[-1], network, *map(list, step.node.places)))
    kept = INSTRUCTIONS.replace("t_at array<int>, f_at array<int>, ", "")
    table = local_table(spark, todo, f"{kept}, network_id int, at0 array<int>, at1 array<int>")
    dealt = any(s.shares > 1 for s, _ in steps)
    most_differ = max((len(r[12]) for r in todo), default=0)
    sides = []
    for k in (0, 1):
        side = _side(table, len(steps), tuples, k, dealt, ("network_id", "differ", f"at{k}"))
        most = max((len(s.node.places[k]) for s, _ in steps), default=1)
        one = [F.when(F.size(f"at{k}") > i, A.mark_of(F.col("network_id"), F.get(f"at{k}", F.lit(i)), F.get(f"t{k}", F.lit(i)))).otherwise(0) for i in range(most)]
        apart = [F.get(f"t{k}", F.get("differ", F.lit(d))["ij"[k]]).alias(f"d{k}_{d}") for d in range(most_differ)]
        sides.append(side.select("op", "key", *["share"] * dealt, reduce(lambda a, b: a.bitwiseXOR(b), one).alias(f"h{k}"), *apart, *["network_id"] * (k == 0)))
    both = _met(*sides, dealt)
    for d in range(most_differ):
        both = both.where(F.coalesce(F.col(f"d0_{d}") != F.col(f"d1_{d}"), F.lit(True)))
    return both.select("network_id", F.xxhash64(F.col("h0").bitwiseXOR(F.col("h1"))).alias("mark"))


def found(spark: SparkSession, tuples: DataFrame, roots: Sequence[tuple[int, int, Network]]) -> DataFrame:
    """Answers as stored (``FOUND``) from the tuples of root copies: roots are (operator copy, network id, network)."""
    names = local_table(spark, [(v, n) for v, n, _ in roots], "v int, network_id int")
    return tuples.select("v", "t").join(_small(names, len(roots)), "v").select("network_id", "t")


def answers(spark: SparkSession, stored: DataFrame, networks: Mapping[int, Network]) -> DataFrame:
    """Answers in their normal form from answers as stored."""
    rows = [(n, net.size, [r for r, _ in net.nodes], [k for _, k in net.nodes], [(c, p, f) for c, p, f in net.edges]) for n, net in sorted(networks.items())]
    names = local_table(spark, rows, "network_id int, size int, rels array<string>, masks array<int>, edges array<struct<c:int,p:int,f:string>>")
    most = max((net.size for net in networks.values()), default=1)
    # places that a smaller network lacks are null, which array_join leaves out
    node = F.array(*[F.concat(F.get("rels", F.lit(i)), F.lit(":"), F.get("t", F.lit(i)).cast("string")) for i in range(most)])
    rows = stored.join(_small(names, len(rows)), "network_id").select("network_id", "size", "rels", "masks", "edges", "t", node.alias("node"))
    ends = [F.get("edges", F.lit(i)) for i in range(most - 1)]
    edge = F.array(*[F.concat(F.get("node", e["c"]), F.lit("."), e["f"], F.lit(">"), F.get("node", e["p"])) for e in ends])
    edges = F.array_join(F.sort_array(edge), ",") if ends else F.lit("")
    answer = F.concat(F.array_join(F.sort_array("node"), ","), F.lit("|"), edges)
    one = [F.struct(F.lit(i).alias("pos"), F.get("rels", F.lit(i)).alias("rel"), F.get("masks", F.lit(i)).alias("mask"), F.get("t", F.lit(i)).alias("tid")) for i in range(most)]
    return rows.select("network_id", "size", answer.alias("answer"), F.slice(F.array(*one), 1, F.col("size")).alias("nodes"))
