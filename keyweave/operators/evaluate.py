"""Evaluators of a set of candidate networks. All give the same answers; they differ in what is shared and who runs it.

Evaluators over the shared execution graph run operators as rows (``oprows``): a phase of a lane is
one Spark job, however many operators it has. ``isolated`` is one Catalyst union of join queries,
``folded`` one tree of joins for each unlabelled shape.
"""

from __future__ import annotations

import time
import uuid
from collections.abc import Callable, Collection, Iterable
from concurrent.futures import ThreadPoolExecutor
from contextlib import contextmanager
from dataclasses import dataclass, field, replace
from functools import reduce

from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F

from keyweave.functions.text import KeywordQuery
from keyweave.operators import answers as A
from keyweave.operators import oprows as P
from keyweave.operators.statistics import measured, token_masks
from keyweave.plans import schedule as S
from keyweave.plans.cost import Estimator, Statistics, cost_join, expression_size
from keyweave.plans.dag import PlanDag, build_plan, order_parts
from keyweave.plans.networks import Network, generate_networks, prune_empty
from keyweave.plans.phases import PhasePlanner
from keyweave.plans.schema_graph import GRAPHS, SchemaGraph
from keyweave.sources.relations import catalog_networks, masked_relations, scratch_dir


@dataclass
class Context:
    """A query made ready: masked relations, statistics, and its networks with tuples."""

    spark: SparkSession
    path: str
    graph: SchemaGraph
    query: KeywordQuery
    masked: dict[str, DataFrame]
    stats: Statistics
    networks: list[Network]
    scratch: str

    def plan(self, share: bool = True, a: float = 1.0, b: float = 1.0) -> PlanDag:
        return build_plan(self.networks, expression_size(self.stats, self.graph, self.query.m), a, b, share, grow_last=True)

    def answers(self, found: DataFrame, marked: bool = False) -> DataFrame:
        """Stored answers in their normal form, or their marks."""
        answers = P.answers(self.spark, found, dict(enumerate(self.networks)))
        return A.marks(answers, self.query.t_max) if marked else answers

    def close(self) -> None:
        """Delete all that the query stored; frames that read it are void."""
        _delete(self.spark, [self.scratch])


def _delete(spark: SparkSession, paths: Iterable[str]) -> None:
    for path in paths:
        p = spark._jvm.org.apache.hadoop.fs.Path(path)
        p.getFileSystem(spark._jsc.hadoopConfiguration()).delete(p, True)


def prepare(
    spark: SparkSession,
    path: str,
    graph: SchemaGraph | str,
    words: Iterable[str],
    t_max: int,
    label_mode: str = "complete",
    store_masks: bool = True,
    index: str | None = None,
    catalog: str | None = None,
) -> Context:
    """Mask every relation once, count its tuple sets, and find the networks that have tuples everywhere.

    store_masks: keep the masked relations as Parquet partitioned by mask, so each tuple set is read by partition pruning.
    index: a folder with a stored inverted list (``build_token_index``); masks then come from the lists of the query's words, and no text is read.
    catalog: a folder of enumerated networks (``save_catalog``); without it they are enumerated here.
    """
    graph = GRAPHS[graph]() if isinstance(graph, str) else graph
    query = KeywordQuery(words, t_max)
    scratch = scratch_dir(spark)
    lists = token_masks(spark.read.parquet(index), query) if index else None
    masked = masked_relations(spark, path, graph, query, lists=lists)
    if store_masks:

        def store(name: str) -> tuple[str, DataFrame]:
            df = masked[name]
            # rows of one mask come together in partitions of even size: few files, and no large one in a single task
            df.hint("rebalance", "kw_mask").write.partitionBy("kw_mask").parquet(f"{scratch}/masked/{name}")
            return name, spark.read.schema(df.schema).parquet(f"{scratch}/masked/{name}")

        # independent small jobs: submitted together, they fill the cluster
        with ThreadPoolExecutor(max_workers=len(masked)) as pool:
            masked = dict(pool.map(store, list(masked)))
    stats = measured(spark, path, graph, query, masked)
    present: dict[str, set[int]] = {}
    for (rel, mask), n in stats.sets.items():
        if n:
            present.setdefault(rel, set()).add(mask)
    if catalog:
        networks = prune_empty(catalog_networks(spark, catalog, graph.name, query.m, query.t_max, label_mode, present), present)
    else:
        networks = generate_networks(graph, query.m, query.t_max, label_mode, present)
    return Context(spark, path, graph, query, masked, stats, networks, scratch)


# -- one Catalyst query -----------------------------------------------------------------------------


def run_isolated(ctx: Context) -> DataFrame:
    """Every network as its own join query, in its own best order; one union for Catalyst."""
    dag = ctx.plan(share=False)
    frames: dict[int, DataFrame] = {}
    for i in sorted(dag.nodes):
        n = dag.nodes[i]
        frames[i] = A.join_frames(n, frames[n.left], frames[n.right]) if n.is_join else A.select_frame(ctx.masked[n.expression.nodes[0][0]], ctx.graph, *n.expression.nodes[0])
    return A.union(ctx.spark, [A.normalise(frames[root], dag.nodes[root].expression, n) for n, root in sorted(dag.roots.items())])


# -- operators as rows ------------------------------------------------------------------------------


@dataclass
class Report:
    """What a run did: answers, schedule, node sizes and times. The answers' last joins are made when they are read."""

    answers: DataFrame
    dag: PlanDag
    schedules: list[S.Schedule] = field(default_factory=list)
    rows: dict[int, float] = field(default_factory=dict)
    splits: list[int] = field(default_factory=list)
    copies: int = 0
    schedule_s: float = 0.0
    run_s: float = 0.0


def _in_lanes(ctx: Context, work: list[Callable[[], None]]) -> None:
    """Run each lane's work in a thread of its own, in a scheduler pool of its own (pools share fairly where the session says FAIR)."""
    sc = ctx.spark.sparkContext

    def start(k: int, todo: Callable[[], None]) -> None:
        sc.setLocalProperty("spark.scheduler.pool", f"lane{k}")
        try:
            todo()
        finally:
            sc.setLocalProperty("spark.scheduler.pool", None)

    with ThreadPoolExecutor(max_workers=max(1, len(work))) as pool:
        for done in [pool.submit(start, k, w) for k, w in enumerate(work)]:
            done.result()


@contextmanager
def one_core_lanes(spark: SparkSession):
    """Inside, a lane of an evaluator has one task at a time, as a lane of the cost model has; the session's values come back after."""
    names = {"spark.sql.shuffle.partitions": "1", "spark.sql.files.minPartitionNum": "1", "spark.sql.adaptive.coalescePartitions.parallelismFirst": "false", "spark.sql.leafNodeDefaultParallelism": "1"}
    before = {k: spark.conf.get(k, None) for k in names}
    for k, v in names.items():
        spark.conf.set(k, v)
    try:
        yield
    finally:
        for k, v in before.items():
            spark.conf.unset(k) if v is None else spark.conf.set(k, v)


#: Shares of one join for each shuffle partition, at most: they go to one partition after another, so one is enough for a key that has all rows.
SHARES = 1


class _Store:
    """Where the tuples of operator copies lie: selections in the masked relations, joins in files of the phases that made them."""

    def __init__(self, ctx: Context, dag: PlanDag, name: str, first: int = 0):
        self.ctx, self.dag, self.root = ctx, dag, f"{ctx.scratch}/{name}-{uuid.uuid4().hex[:8]}"
        self.size = expression_size(ctx.stats, ctx.graph, ctx.query.m)
        self.tasks = int(ctx.spark.conf.get("spark.sql.shuffle.partitions"))
        self.picks: dict[int, P.Pick] = {}
        self.path: dict[int, list[str]] = {}
        self._next = first

    def copy(self) -> int:
        self._next += 1
        return self._next

    def tuples(self, copies: set[int]) -> DataFrame:
        """Tuples that hold all of ``copies`` (and of joins perhaps more: the reader joins them with the copies it wants)."""
        frames = P.picked(self.ctx.masked, self.ctx.graph, [self.picks[c] for c in sorted(copies) if c in self.picks])
        frames += P.stored(self.ctx.spark, sorted({p for c in copies for p in self.path.get(c, ())}))
        return A.union(self.ctx.spark, frames, P.TUPLES)

    def dealt(self, step: P.Step) -> P.Step:
        """A join that makes far more rows than it reads meets them in few keys: its smaller input is copied, to a quarter of the rows made at most, so that no task has a key alone."""
        left, right = (self.size(self.dag.nodes[c].expression) / (step.parts if step.side == k else 1) for k, c in enumerate(step.node.children))
        shares = int(min(self.size(step.node.expression) / step.parts / (4 * max(left if left < right else right, 1.0)), SHARES * self.tasks))
        return replace(step, shares=shares, copied=0 if left < right else 1) if shares > 1 and self.tasks > 1 else step

    def run(self, steps: list[P.Step], folder: str) -> None:
        """One job: the steps' tuples, written."""
        steps = [self.dealt(s) for s in steps]
        frame = P.joined(self.ctx.spark, self.dag, self.ctx.graph, steps, self.tuples({c for s in steps for c in (s.left, s.right)}))
        frame.write.parquet(f"{self.root}/{folder}")

    def found(self, roots: list[tuple[int, int, Network]]) -> DataFrame:
        if not roots:
            return A.union(self.ctx.spark, [], P.FOUND)
        return P.found(self.ctx.spark, self.tuples({v for v, _, _ in roots}), roots)

    def answers(self, roots: list[tuple[int, int, Network]], lanes: list[list[tuple[P.Step, int]]], marked: bool = False) -> DataFrame:
        """Answers (or their marks) of stored roots, and of last joins (with their network's id) that are made when they are read: one join for all lanes, or one for each where a lane is one core. Files that neither reads are deleted."""
        lanes = [[s for steps in lanes for s in steps]] if self.tasks > 1 else lanes
        read = {v for v, _, _ in roots} | {c for steps in lanes for s, _ in steps for c in (s.left, s.right)}
        kept = {p for c in read for p in self.path.get(c, ())}
        _delete(self.ctx.spark, sorted({p for ps in self.path.values() for p in ps} - kept))
        parts = [self.ctx.answers(self.found(roots), marked)] if roots else []
        for steps in lanes:
            if steps:
                steps = [(replace(self.dealt(s), op=i), n) for i, (s, n) in enumerate(steps)]
                parts.append((P.marked if marked else P.answered)(self.ctx.spark, self.dag, self.ctx.graph, steps, self.tuples({c for s, _ in steps for c in (s.left, s.right)})))
        return A.union(self.ctx.spark, parts, A.MARK_SCHEMA if marked else A.ANSWER_SCHEMA)


def _last(dag: PlanDag) -> dict[int, int]:
    """Roots that are joins and that no operator reads, with their network: most answers come of them."""
    return {root: n for n, root in dag.roots.items() if dag.nodes[root].is_join and not dag.fathers[root]}


def _levels(ctx: Context, dag: PlanDag, name: str, unread: Collection[int] = (), first: int = 0) -> tuple[_Store, dict[int, int], list[P.Step]]:
    """All operators of a plan in one lane, a level at a time: (store, copies, steps that were not run, those of ``unread``). Selections with one label are one copy, shared plan or not."""
    store, copy_of, of_label, left = _Store(ctx, dag, name, first), {}, {}, []
    for level, nodes in enumerate(dag.levels(), 1):
        steps = []
        for i in nodes:
            n = dag.nodes[i]
            if n.is_join:
                copy_of[i] = store.copy()
                (left if i in unread else steps).append(P.Step(copy_of[i], n, copy_of[n.left], copy_of[n.right]))
                continue
            label = n.expression.nodes[0]
            if label not in of_label:
                of_label[label] = store.copy()
                store.picks[of_label[label]] = P.Pick(of_label[label], *label)
            copy_of[i] = of_label[label]
        if steps:
            store.run(steps, str(level))
            for s in steps:
                store.path[s.op] = [f"{store.root}/{level}"]
    return store, copy_of, left


def _bottom_up(ctx: Context, dag: PlanDag, name: str) -> tuple[DataFrame, _Store, dict[int, int]]:
    """All operators of a plan in one lane: (answers as stored, store, copies)."""
    store, copy_of, _ = _levels(ctx, dag, name)
    # a single-tuple network may share its selection with others: one row of names for each
    return store.found([(copy_of[root], n, dag.nodes[root].expression) for n, root in sorted(dag.roots.items())]), store, copy_of


#: What a lane leaves: its store, its stored roots (copy, network id, network), and its last joins with their networks.
_Left = tuple[_Store, list[tuple[int, int, Network]], list[tuple[P.Step, int]]]


def _to_last(ctx: Context, dag: PlanDag, name: str, first: int = 0) -> _Left:
    """All operators of a plan in one lane but last joins, so that nothing is stored that grows as the answers do."""
    last = _last(dag)
    store, copy_of, steps = _levels(ctx, dag, name, last, first)
    roots = [(copy_of[root], n, dag.nodes[root].expression) for n, root in sorted(dag.roots.items()) if root not in last]
    return store, roots, [(s, last[s.node.id]) for s in steps]


def run_sequential(ctx: Context, dag: PlanDag | None = None, name: str = "sequential", marked: bool = False) -> DataFrame:
    """The shared plan bottom-up in one lane: each level is one job over all its operators. marked: the answers' marks instead of their text and nodes."""
    store, roots, steps = _to_last(ctx, dag or ctx.plan(), name)
    return store.answers(roots, [steps], marked)


def node_rows(ctx: Context, dag: PlanDag) -> dict[int, float]:
    """Real rows of every operator of a plan, by running it in one lane. What no operator reads - most answers - is counted key by key and not made."""
    store, copy_of, unread = _levels(ctx, dag, "rows", {i for i in dag.nodes if not dag.fathers[i]})
    paths = sorted({p for ps in store.path.values() for p in ps})
    counted = {r["v"]: r["count"] for f in P.stored(ctx.spark, paths) for r in f.groupBy("v").count().collect()}
    if unread:
        counted |= {r["op"]: r["rows"] for r in P.made(ctx.spark, dag, ctx.graph, unread, store.tuples({c for s in unread for c in (s.left, s.right)})).collect()}
    rows = {i: float(counted.get(c, 0)) for i, c in copy_of.items()}
    for i, n in dag.nodes.items():
        if not n.is_join:
            rows[i] = float(ctx.stats.sets.get(n.expression.nodes[0], 0))
    _delete(ctx.spark, [store.root])
    return rows


def run_in_lanes(ctx: Context, lanes: int, method: str = "sharing", slack: float = 0.1, marked: bool = False) -> Report:
    """Whole networks in lanes, by cost ("cost") or by remaining cost and sharing ("sharing"), or unshared ("isolated").

    A lane shares operators inside itself only: its results lie in its own files, so no cache of another lane is hit.
    marked: the report has the answers' marks instead of their text and nodes.
    """
    began = time.perf_counter()
    dag = ctx.plan(share=method != "isolated")
    closures = S.Closures(dag.closures(), Estimator(dag, ctx.stats, ctx.query.m).costs())
    plan = S.networks_by_sharing(closures, lanes, slack) if method == "sharing" else S.networks_by_cost(closures, lanes)
    scheduled = time.perf_counter() - began
    left: dict[int, _Left] = {}

    def lane(k: int) -> None:
        # copies of all lanes have numbers of their own
        left[k] = _to_last(ctx, dag.restrict(plan.lanes[k]), f"{method}-lane{k}", k * len(dag.nodes))

    began = time.perf_counter()
    _in_lanes(ctx, [lambda k=k: lane(k) for k in range(lanes) if plan.lanes[k]])
    whole = _Store(ctx, dag, method)
    for store, _, _ in left.values():
        whole.picks |= store.picks
        whole.path |= store.path
    answers = whole.answers([r for k in sorted(left) for r in left[k][1]], [left[k][2] for k in sorted(left)], marked)
    return Report(answers, dag, [plan], schedule_s=scheduled, run_s=time.perf_counter() - began)


def run_phased(
    ctx: Context, lanes: int, split_rule: str | None = None, merge: str = "final", reestimate: bool = True, balance: str = "phase", release: bool = True, always_split: bool = False, count_last: bool = False, marked: bool = False
) -> Report:
    """Operators in phases by level; each phase is estimated from what the phase before really made.

    split_rule: None keeps operators whole; "two_mean", "kway" or "eps" split the dominant ones by
    a hash of their larger input, and every operator above is copied for each part. merge "final"
    unites the parts of a network at the end, "eager" after each phase. reestimate False freezes
    the estimates before the first phase. always_split cuts every operator into ``lanes`` parts and
    merges at once. release drops files that no later phase reads.

    Last joins, which no phase waits for, are scheduled and split in their phase and made when the answers are read,
    each lane's by itself. count_last: count their rows too (exactly, without making them); no phase needs that.
    marked: the report has the answers' marks instead of their text and nodes.

    Selections are the stored tuple sets: their phase is scheduled and split like any other, and read where they lie.
    """
    began = time.perf_counter()
    dag = ctx.plan()
    static = Estimator(dag, ctx.stats, ctx.query.m, "static")
    planner = PhasePlanner({i: n.children for i, n in dag.nodes.items()}, lanes, split_rule, merge, balance, always_split)
    report = Report(None, dag, planner.schedules, splits=planner.splits)
    store = _Store(ctx, dag, "phased")
    ops: dict[int, list[int]] = {}  # node -> operator copies, in the planner's order
    waiting: dict[str, int] = {}
    readers: dict[int, set[str]] = {}
    last = _last(dag)
    unread: list[list[tuple[P.Step, int]]] = [[] for _ in range(lanes)]

    def cost(i: int, left: float, right: float, share: float) -> float:
        n = dag.nodes[i]
        if not n.is_join:
            return static.cost(i)
        if not reestimate:
            return static.cost(i) * share
        child, _, column = n.edge
        return cost_join(left, right, ctx.stats.edge[(n.expression.nodes[child][0], column)])

    for level, nodes in enumerate(dag.levels(), 1):
        plan, pieces = planner.plan(nodes, cost)
        todo: list[list[P.Step]] = []
        op_of: dict[S.Piece, int] = {}
        at_once = always_split or merge == "eager"
        whole = {i: store.copy() for i in nodes} if at_once else {}
        for k, lane in enumerate(plan.lanes):
            steps = []
            for piece in lane:
                i, x, y = piece.item
                n = dag.nodes[i]
                op_of[piece] = op = whole[i] if at_once and i not in last else store.copy()
                if not n.is_join:
                    # a tuple set united at once is simply the whole one
                    store.picks[op] = P.Pick(op, *n.expression.nodes[0]) if at_once else P.Pick(op, *n.expression.nodes[0], piece.parts, piece.part)
                    continue
                larger = 0 if planner.copies[n.left][x].rows >= planner.copies[n.right][y].rows else 1
                step = P.Step(op, n, ops[n.left][x], ops[n.right][y], piece.parts, piece.part, larger)
                if i in last:
                    unread[k].append((step, last[i]))
                else:
                    steps.append(step)
            todo.append(steps)
        report.schedule_s += time.perf_counter() - began

        began = time.perf_counter()
        folders = {k: f"{level}/lane={k}" for k, steps in enumerate(todo) if steps}
        _in_lanes(ctx, [lambda k=k: store.run(todo[k], folders[k]) for k in folders])
        counted: dict[tuple[int, int], float] = {}
        if folders:
            found = ctx.spark.read.schema(P.TUPLES + ", lane int").parquet(f"{store.root}/{level}").groupBy("lane", "v").count()
            counted = {(r["lane"], r["v"]): float(r["count"]) for r in found.collect()}
        rows: dict[S.Piece, float] = {}
        for k, lane in enumerate(plan.lanes):
            here: dict[int, int] = {}
            for piece in lane:
                here[op_of[piece]] = here.get(op_of[piece], 0) + 1
            for piece in lane:
                n = dag.nodes[piece.item[0]]
                op = op_of[piece]
                # pieces united at once share a copy, and a selection's rows are known
                rows[piece] = counted.get((k, op), 0.0) / here[op] if n.is_join else ctx.stats.sets.get(n.expression.nodes[0], 0) / piece.parts
                if n.is_join and piece.item[0] not in last and f"{store.root}/{folders[k]}" not in store.path.setdefault(op, []):
                    store.path[op].append(f"{store.root}/{folders[k]}")
        planner.made(nodes, rows)
        ops |= {i: [whole[i]] if at_once else [] for i in nodes}
        if not at_once:
            for piece in sorted(op_of):
                ops[piece.item[0]].append(op_of[piece])
        for i in nodes:
            report.rows[i] = sum(c.rows for c in planner.copies[i])
            readers[i] = {p for op in ops[i] for p in store.path.get(op, ())}
            keep = len(dag.fathers[i]) + sum(r == i for r in dag.roots.values())
            for p in readers[i]:
                waiting[p] = waiting.get(p, 0) + keep
        if release:
            for i in sorted(set(nodes) - set(last)):
                for c in set(dag.nodes[i].children):
                    for p in readers[c]:
                        waiting[p] -= 1
                        if waiting[p] == 0:
                            _delete(ctx.spark, [p])
        report.run_s += time.perf_counter() - began
        began = time.perf_counter()
    report.copies = sum(planner.added)
    for i in last:
        report.rows.pop(i)
    steps = [s for lane in unread for s, _ in lane]
    if count_last and steps:
        made = {r["op"]: r["rows"] for r in P.made(ctx.spark, dag, ctx.graph, steps, store.tuples({c for s in steps for c in (s.left, s.right)})).collect()}
        for s in steps:
            report.rows[s.node.id] = report.rows.get(s.node.id, 0.0) + made.get(s.op, 0)
    report.answers = store.answers([(op, n, dag.nodes[root].expression) for n, root in sorted(dag.roots.items()) if root not in last for op in ops[root]], unread, marked)
    return report


def run_adaptive(ctx: Context, lanes: int, split_rule: str = "two_mean", merge: str = "final", balance: str = "phase", marked: bool = False) -> Report:
    return run_phased(ctx, lanes, split_rule=split_rule, merge=merge, balance=balance, marked=marked)


def run_full_split(ctx: Context, lanes: int) -> Report:
    return run_phased(ctx, lanes, always_split=True)


# -- folded -----------------------------------------------------------------------------------------

#: Label vectors that may be broadcast; beyond it the label table is joined as any other.
BROADCAST_LABELS = 200_000


def _bare(network: Network) -> Network:
    return Network(tuple((rel, 0) for rel, _ in network.nodes), network.edges)


def shapes(networks: list[Network]) -> dict[str, tuple[Network, list[tuple[int, tuple[int, ...]]]]]:
    """Networks by unlabelled shape: {key: (shape in canonical order, [(network id, mask at each shape position)])}."""
    out: dict[str, tuple[Network, list[tuple[int, tuple[int, ...]]]]] = {}
    for i, n in enumerate(networks):
        bare = _bare(n)
        key, order = bare.form
        out.setdefault(key, (bare.part(order), []))[1].append((i, tuple(n.nodes[p][1] for p in order)))
    return out


def run_folded(ctx: Context, marked: bool = False) -> DataFrame:
    """One tree of joins for each shape, in its cheapest order over all its networks, masks travelling as columns.

    Only valid label vectors of the joined positions stay, and the last join's name the network: a join that makes more
    than it reads meets them by key and masks, so what is not valid is not made; after others they are looked up.
    The number of joins does not depend on the number of keywords. marked: the answers' marks instead of their text and nodes.
    """
    size = expression_size(ctx.stats, ctx.graph, ctx.query.m)
    parts = []
    for _, (shape, labels) in sorted(shapes(ctx.networks).items()):
        whole, sizes, frames = range(shape.size), {}, {}

        def rows_at(positions: list[int], shape=shape, labels=labels, sizes=sizes) -> float:
            at = tuple(positions)
            if at not in sizes:
                bare = shape.part(at)
                sizes[at] = sum(size(Network(tuple((rel, mask) for (rel, _), mask in zip(bare.nodes, v, strict=True)), bare.edges)) for v in {tuple(v[p] for p in at) for _, v in labels})
            return sizes[at]

        # positions of an answer go by the network, not by the shape
        places = {i: _bare(ctx.networks[i]).form[1] if marked else () for i, _ in labels}
        names = _label_table(ctx, {(*v, i, *places[i]) for i, v in labels}, [*[f"m{p}" for p in whole], "network_id", *([f"p{p}" for p in whole] if marked else [])])
        for p, (rel, _) in enumerate(shape.nodes):
            rows = ctx.masked[rel].where(F.col("kw_mask").isin(sorted({v[p] for _, v in labels})))
            fks = [f for c, _, f in shape.edges if c == p]
            frames[1 << p] = rows.select(F.col("tid").alias(f"t{p}"), F.col("kw_mask").alias(f"m{p}"), *[F.col(f).alias(f"f{p}_{f}") for f in fks])
        if shape.size == 1:
            frames[1] = frames[1].join(names, "m0")
        for x, y in order_parts(shape, rows_at):
            of = {s: [p for p in whole if s >> p & 1] for s in (x, y)}
            seen = sorted(of[x] + of[y])
            few, many = (x, y) if rows_at(of[x]) <= rows_at(of[y]) else (y, x)
            child, parent, column = next(e for e in shape.edges if (x >> e[0] & 1 and y >> e[1] & 1) or (y >> e[0] & 1 and x >> e[1] & 1))
            last = len(seen) == shape.size
            vectors = {tuple(v[p] for p in seen) for _, v in labels}
            table = names if last else _label_table(ctx, vectors, [f"m{p}" for p in seen])
            masks = {s: [f"m{p}" for p in of[s]] for s in (x, y)}
            sides = {s: frames[s].withColumn("key", F.col(f"f{child}_{column}" if s >> child & 1 else f"t{parent}")).drop(f"f{child}_{column}") for s in (x, y)}
            if rows_at(seen) > rows_at(of[many]):
                # the valid vectors go along with the smaller side
                frame = sides[few].join(table, masks[few]).join(sides[many], ["key", *masks[many]])
            else:
                frame = sides[few].join(sides[many], "key")
                if last:
                    frame = frame.join(table, [f"m{p}" for p in seen])
                elif len(vectors) > 1:
                    frame = frame.join(table, [f"m{p}" for p in seen], "left_semi")
            for p in of[x]:
                for q in of[y]:
                    if shape.nodes[p] == shape.nodes[q]:
                        frame = frame.where(F.col(f"t{p}") != F.col(f"t{q}"))
            frames[x | y] = frame.drop("key")
        frame = frames[(1 << shape.size) - 1]
        if marked:
            one = [A.mark_of(F.col("network_id"), F.col(f"p{p}"), F.col(f"t{p}")) for p in whole]
            parts.append(frame.select("network_id", F.xxhash64(reduce(lambda a, b: a.bitwiseXOR(b), one)).alias("mark")))
            continue
        nodes = F.array(*[F.struct(F.lit(p).alias("pos"), F.lit(shape.nodes[p][0]).alias("rel"), F.col(f"m{p}").alias("mask"), F.col(f"t{p}").alias("tid")) for p in whole])
        parts.append(frame.select("network_id", F.lit(shape.size).alias("size"), A.answer_key(shape).alias("answer"), nodes.alias("nodes")))
    return A.union(ctx.spark, parts, A.MARK_SCHEMA if marked else A.ANSWER_SCHEMA)


def _label_table(ctx: Context, rows: set[tuple[int, ...]], columns: list[str]) -> DataFrame:
    table = P.local_table(ctx.spark, sorted(rows), ", ".join(f"{c} int" for c in columns))
    return F.broadcast(table) if len(rows) <= BROADCAST_LABELS else table


EVALUATORS: dict[str, Callable[..., DataFrame]] = {
    "isolated": run_isolated,
    "sequential": run_sequential,
    "by_cost": lambda ctx, lanes=3: run_in_lanes(ctx, lanes, "cost").answers,
    "by_sharing": lambda ctx, lanes=3: run_in_lanes(ctx, lanes, "sharing").answers,
    "isolated_lanes": lambda ctx, lanes=3: run_in_lanes(ctx, lanes, "isolated").answers,
    "phased": lambda ctx, lanes=3: run_phased(ctx, lanes).answers,
    "phased_static": lambda ctx, lanes=3: run_phased(ctx, lanes, reestimate=False).answers,
    "phased_cumulative": lambda ctx, lanes=3: run_phased(ctx, lanes, balance="cumulative").answers,
    "adaptive": lambda ctx, lanes=3: run_adaptive(ctx, lanes).answers,
    "adaptive_eager": lambda ctx, lanes=3: run_adaptive(ctx, lanes, merge="eager").answers,
    "adaptive_kway": lambda ctx, lanes=3: run_adaptive(ctx, lanes, "kway").answers,
    "adaptive_eps": lambda ctx, lanes=3: run_adaptive(ctx, lanes, "eps").answers,
    "full_split": lambda ctx, lanes=3: run_full_split(ctx, lanes).answers,
    "folded": run_folded,
}
#: Those that store the answers of a search: one Catalyst query each. The others, operators as rows, leave the inputs of
#: their last joins, which grow as the input does and not as the answers.
STORED = ("isolated", "folded")


def search(
    spark: SparkSession, path: str, graph: SchemaGraph | str, words: Iterable[str], t_max: int, evaluator: str = "folded", label_mode: str = "complete", index: str | None = None, catalog: str | None = None
) -> DataFrame:
    """All minimal joined trees of at most ``t_max`` tuples that together contain ``words``: (network_id, size, answer, nodes).

    Below ``spark.checkpoint.dir`` stay the answers (``STORED``), or the tuples that the last joins read when the answers are read.
    """
    ctx = prepare(spark, path, graph, words, t_max, label_mode, index=index, catalog=catalog)
    answers = EVALUATORS[evaluator](ctx)
    if evaluator not in STORED:
        return answers
    out = f"{scratch_dir(spark)}/answers"
    answers.write.parquet(out)
    ctx.close()
    return spark.read.schema(A.ANSWER_SCHEMA).parquet(out)
