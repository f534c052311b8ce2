"""The experiments: networks, sharing, schedules, errors and real runs as tables.

Planning tables take relation sizes and selectivities from the given tables and cost every network, empty ones too, as
the source does. Runs (``wall_clock``, ``estimates_against_runs``) take the networks that have tuples and evaluate them.
"""

from __future__ import annotations

import time
from collections.abc import Callable, Iterable

from pyspark.sql import DataFrame, SparkSession

from keyweave.functions.text import KeywordQuery
from keyweave.operators import answers as A
from keyweave.operators import evaluate as E
from keyweave.operators import statistics as T
from keyweave.plans import cost as C
from keyweave.plans import schedule as S
from keyweave.plans.dag import PlanDag, build_plan
from keyweave.plans.networks import generate_networks
from keyweave.plans.phases import PhasePlanner, simulate
from keyweave.plans.schema_graph import GRAPHS
from keyweave.sources.relations import load_graph_relation, masked_relations

LANES = (2, 4, 8, 16)
#: Default words of the runs on the document graph, as many as a setting asks for; the commerce graph's words.
DOCUMENT_WORDS = ("erre", "eran", "erth", "ered", "thon")
COMMERCE_WORDS = ("red", "machinery", "widget", "small", "promo", "medium")


def plan_only(graph: str, m: int, t_max: int, label_mode: str = "disjoint", rows: float = 10_000.0, sel: float = 0.2, stats: C.Statistics | None = None) -> tuple[PlanDag, C.Estimator]:
    """A shared plan without running it: over given statistics, or over relations of one size and keywords of one selectivity."""
    g = GRAPHS[graph]()
    stats = stats or C.Statistics({r.name: int(rows) for r in g.relations}, {(r, k): sel for r in g.text_relations() for k in range(m)}, {(e.child, e.child_col): 1 / rows for e in g.edges})
    networks = generate_networks(g, m, t_max, label_mode)
    dag = build_plan(networks, C.expression_size(stats, g, m))
    return dag, C.Estimator(dag, stats, m)


def measured_statistics(spark: SparkSession, sf_dir: str, graph: str, words: Iterable[str]) -> C.Statistics:
    """Sizes and selectivities of the given tables, without the measured tuple sets: those are what estimates are for."""
    g, q = GRAPHS[graph](), KeywordQuery(words, 1)
    s = T.measured(spark, sf_dir, g, q, masked_relations(spark, sf_dir, g, q))
    return C.Statistics(s.rows, s.keyword, s.edge)


def _first_words(stats: C.Statistics, m: int) -> C.Statistics:
    return C.Statistics(stats.rows, {(r, k): v for (r, k), v in stats.keyword.items() if k < m}, stats.edge)


def simulate_phases(dag: PlanDag, cost: dict[int, float], lanes: int, split_rule: str | None = None, balance: str = "phase", **more) -> PhasePlanner:
    """A phased run of a plan in the cost model alone; splits copy every operator above."""
    return simulate(dag.levels(), {i: n.children for i, n in dag.nodes.items()}, cost, lanes, split_rule=split_rule, balance=balance, **more)


METHODS = ("sequential", "ideal", "isolated", "by_cost", "by_sharing", "phased", "phased_static", "adaptive", "adaptive_eps", "full_split")


def compare(
    dag: PlanDag, cost: dict[int, float], lanes: int, slack: float = 0.1, actual: dict[int, float] | None = None, reestimate: Callable[[int], float] | None = None, methods: Iterable[str] = METHODS
) -> list[dict]:
    """Every scheduler's cost on one plan. ``cost`` is what is believed when networks are placed, ``actual`` what operators
    really cost, ``reestimate`` what is believed of an operator when its phase comes.

    Columns: final cost, share of sequential, speedup, distance to linear, skew (largest lane over mean), work done in
    several lanes, work saved inside lanes, splits, copies added, and the ratio to the even division.
    """
    true = cost if actual is None else actual
    total, closures, real = sum(true.values()), S.Closures(dag.closures(), cost), None
    out = []

    def add(name: str, n: int, final: float, loads: list[float], redundant: float = 0.0, intra: float = 0.0, splits: int = 0, copies: int = 0) -> None:
        out.append(
            dict(
                method=name, lanes=n, cost=final, ratio=C.cost_ratio(final, total), speedup=C.speedup(total, final), to_linear=C.distance_to_linear(total, final, n), skew=C.skew(loads)["max_over_mean"],
                redundant=redundant, intra=intra, splits=splits, copies=copies, approx=C.approx_ratio(final, total, n),
            )
        )

    for name in methods:
        if name == "sequential":
            add(name, 1, total, [total])
        elif name == "ideal":
            add(name, lanes, S.linear_time(total, lanes), [total / lanes] * lanes)
        elif name in ("isolated", "by_cost", "by_sharing"):
            plan = S.networks_by_sharing(closures, lanes, slack) if name == "by_sharing" else S.networks_by_cost(closures, lanes)
            real = real or S.Closures(closures.of, true)
            loads = [sum(real.total(real.of[n]) for n in lane) for lane in plan.lanes] if name == "isolated" else real.lane_costs(plan)
            saved = 0.0 if name == "isolated" else sum(C.intra_sharing(real, plan))
            add(name, lanes, max(loads), loads, C.redundant_cost(loads, total), saved)
        else:
            rule = {"adaptive": "two_mean", "adaptive_eps": "eps", "adaptive_kway": "kway"}.get(name)
            p = simulate_phases(dag, cost, lanes, rule, actual=actual, reestimate=None if name == "phased_static" else reestimate, always_split=name == "full_split")
            add(name, lanes, p.makespan(), p.totals(), splits=sum(p.splits), copies=sum(p.added))
    return out


_MEASURES = ("cost", "ratio", "speedup", "to_linear", "skew", "redundant", "intra", "splits", "copies", "approx")
_COMPARE = "workload string, parameter int, networks int, method string, lanes int, " + ", ".join(f"{c} {'int' if c in ('splits', 'copies') else 'double'}" for c in _MEASURES)


def _compare_table(spark: SparkSession, runs: Iterable[tuple], lanes=LANES, methods=METHODS) -> DataFrame:
    """Rows of ``compare`` for runs of (workload, parameter, dag, cost) or (..., actual, reestimate)."""
    rows = []
    for workload, parameter, dag, cost, *more in runs:
        for n in lanes:
            for r in compare(dag, cost, n, actual=more[0] if more else None, reestimate=more[1] if more else None, methods=methods):
                if r["method"] == "sequential" and n != lanes[0]:
                    continue
                rows.append((workload, parameter, len(dag.networks), r["method"], r["lanes"], *(r[k] for k in _MEASURES)))
    return spark.createDataFrame(rows, _COMPARE)


#: The methods that the experiments compare, besides their ideal curve.
COMPARED = ("sequential", "ideal", "by_cost", "by_sharing", "phased", "adaptive")


def vary_size(spark: SparkSession, sf_dir: str, sizes=(4, 5, 6, 7), m: int = 4, graph: str = "commerce-slim") -> DataFrame:
    """Schedulers against the size limit, four keywords, statistics of the given tables."""
    stats = measured_statistics(spark, sf_dir, graph, COMMERCE_WORDS[:m])
    plans = ((t, *plan_only(graph, m, t, stats=stats)) for t in sizes)
    return _compare_table(spark, (("t_max", t, dag, est.costs()) for t, dag, est in plans), methods=COMPARED)


def vary_keywords(spark: SparkSession, sf_dir: str, numbers=(2, 3, 4, 5), t_max: int = 5, graph: str = "commerce-slim") -> DataFrame:
    """Schedulers against the number of keywords, statistics of the given tables. (Six keywords: 28,730 networks, on request.)"""
    stats = measured_statistics(spark, sf_dir, graph, COMMERCE_WORDS[: max(numbers)])
    plans = ((m, *plan_only(graph, m, t_max, stats=_first_words(stats, m))) for m in numbers)
    return _compare_table(spark, (("m", m, dag, est.costs()) for m, dag, est in plans), methods=COMPARED)


def classes_of_words(spark: SparkSession, sf_dir: str, per_class: int = 4) -> dict[int, list[str]]:
    """Words of every selectivity class of the documents at hand."""
    g = GRAPHS["documents"]()
    total = load_graph_relation(spark, sf_dir, g, "documents").count()
    return T.class_words(T.selectivity_classes(T.stored_frequencies(spark, sf_dir, g, "documents"), total), per_class)


def vary_selectivity(spark: SparkSession, sf_dir: str, m: int = 4, t_max: int = 5) -> DataFrame:
    """Schedulers against the words' selectivity class: words chosen from the given documents, statistics of the given tables, every network."""
    g = GRAPHS["documents"]()
    runs = []
    for cls, words in sorted(classes_of_words(spark, sf_dir, m).items()):
        k = len(words)
        dag, est = plan_only("documents", k, t_max, stats=measured_statistics(spark, sf_dir, g.name, words))
        runs.append(("class", cls, dag, est.costs()))
    return _compare_table(spark, runs, methods=COMPARED)


def second_graph(spark: SparkSession, sf_dir: str) -> DataFrame:
    """The size and keyword sweeps again on the document graph: sizes 3 to 7 with three words, two to five words at size 5."""
    stats, runs = measured_statistics(spark, sf_dir, "documents", DOCUMENT_WORDS), []
    for name, m, t in [("t_max", 3, t) for t in (3, 5, 7)] + [("m", m, 5) for m in (2, 3, 4, 5)]:
        dag, est = plan_only("documents", m, t, stats=_first_words(stats, m))
        runs.append((name, t if name == "t_max" else m, dag, est.costs()))
    return _compare_table(spark, runs, methods=COMPARED)


def network_counts(spark: SparkSession, sf_dir: str) -> DataFrame:
    """Networks by graph, keywords, size limit and label mode, and the joins they need without sharing."""
    rows = []
    for graph, m, t_max in COUNTED:
        for mode in ("disjoint", "complete"):
            nets = generate_networks(GRAPHS[graph](), m, t_max, mode)
            rows.append((graph, m, t_max, mode, len(nets), sum(n.size - 1 for n in nets)))
    return spark.createDataFrame(rows, "graph string, m int, t_max int, label_mode string, networks int, joins_without int")


COUNTED = (("documents", 2, 5), ("documents", 3, 5), ("commerce", 2, 3), ("commerce", 2, 4), ("commerce", 3, 3), ("commerce-slim", 2, 5), ("commerce-slim", 3, 4))
SHARED = (("documents", 3, 7), ("documents", 4, 7), ("documents", 4, 9), ("commerce", 4, 5), ("commerce-slim", 4, 7))


def sharing(spark: SparkSession, sf_dir: str) -> DataFrame:
    """Joins with and without sharing, the largest number of fathers, and how much pairs of networks share."""
    rows = []
    for graph, m, t_max in SHARED:
        dag, _ = plan_only(graph, m, t_max)
        c, p = C.join_counts(dag.networks, dag), C.pair_sharing(dag, 50_000)
        rows.append((graph, m, t_max, len(dag.networks), c["without_sharing"], c["with_sharing"], C.max_fanout(dag), p["pairs"], float(p["probability"]), float(p["expected"])))
    return spark.createDataFrame(rows, "graph string, m int, t_max int, networks int, joins_without int, joins_with int, max_fathers int, pairs long, probability double, expected double")


def score_exponents(spark: SparkSession, sf_dir: str) -> DataFrame:
    """Joins in the shared plan for several exponents of the sharing score, statistics of the given tables."""
    g, stats = GRAPHS["documents"](), measured_statistics(spark, sf_dir, "documents", DOCUMENT_WORDS[:3])
    networks = generate_networks(g, 3, 7, "disjoint")
    size = C.expression_size(stats, g, 3)
    rows = [(a, b, len(networks), sum(n.size - 1 for n in networks), build_plan(networks, size, a, b).joins()) for a, b in ((1.0, 1.0), (2.0, 1.0), (1.0, 2.0))]
    return spark.createDataFrame(rows, "a double, b double, networks int, joins_without int, joins_with int")


# -- the nine-network example -----------------------------------------------------------------------

#: The hand-checked graph: three left by three right networks on four levels, with its own costs.
NINE_LEVELS = (("A1", "P1", "A2", "P2"), ("A1W", "P1c", "P1d", "WA2", "cP2", "dP2"), ("L1", "L2", "L3"), tuple(f"c{i}" for i in range(1, 10)))
NINE_BELOW = {"A1W": ("A1",), "P1c": ("P1",), "P1d": ("P1",), "WA2": ("A2",), "cP2": ("P2",), "dP2": ("P2",), "L1": ("A1W",), "L2": ("P1c",), "L3": ("P1d",)}
NINE_BELOW |= {f"c{3 * i + j + 1}": (f"L{i + 1}", right) for i in range(3) for j, right in enumerate(("WA2", "cP2", "dP2"))}
NINE_COST = dict(A1=90.0, P1=110.0, A2=60.0, P2=120.0, A1W=40.0, P1c=25.0, P1d=35.0, WA2=200.0, cP2=30.0, dP2=20.0, L1=70.0, L2=50.0, L3=60.0)
NINE_COST |= {f"c{3 * i + j + 1}": float(10 * (i + 1) + j + 1) for i in range(3) for j in range(3)}


def nine_below(v: str) -> frozenset:
    return frozenset().union(*({x} | nine_below(x) for x in NINE_BELOW.get(v, ())))


def nine_networks(cost: dict[str, float] = NINE_COST) -> S.Closures:
    return S.Closures({v: nine_below(v) | {v} for v in NINE_LEVELS[-1]}, cost)


def _nine(method: str, cost: dict[str, float] = NINE_COST, lanes: int = 3):
    closures = nine_networks(cost)
    if method == "by_cost":
        return S.networks_by_cost(closures, lanes)
    if method == "by_sharing":
        return S.networks_by_sharing(closures, lanes)
    return simulate(NINE_LEVELS, NINE_BELOW, cost, lanes, split_rule="two_mean" if method == "adaptive" else None, balance="cumulative" if method == "phased_cumulative" else "phase")


def nine_schedule(spark: SparkSession, sf_dir: str, method: str) -> DataFrame:
    """(phase, lane, load, items) of one scheduler on the nine-network example with three lanes."""
    plan, rows = _nine(method), []
    if isinstance(plan, S.Schedule):
        loads = nine_networks().lane_costs(plan)
        rows = [(0, lane, float(load), " ".join(sorted(items))) for lane, (items, load) in enumerate(zip(plan.lanes, loads, strict=True))]
    else:
        rows = [(k, lane, float(p.loads[lane]), " ".join(sorted(x.item[0] for x in p.lanes[lane]))) for k, p in enumerate(plan.schedules, 1) for lane in range(3)]
    return spark.createDataFrame(rows, "phase int, lane int, load double, items string")


def nine_summary(spark: SparkSession, sf_dir: str) -> DataFrame:
    """(measure, value) of the example: what each method costs on three lanes, and the best any placement of networks could."""
    closures, total = nine_networks(), sum(NINE_COST.values())
    cost, shared = S.networks_by_cost(closures, 3), S.networks_by_sharing(closures, 3)
    phased, adaptive = _nine("phased"), _nine("adaptive")
    loads = closures.lane_costs(shared)
    rows = [
        ("sequential", total), ("by_cost", max(closures.lane_costs(cost))), ("by_sharing", max(loads)), ("by_sharing_redundant", C.redundant_cost(loads, total)),
        ("by_sharing_intra", sum(C.intra_sharing(closures, shared))), ("phased", phased.makespan()), ("adaptive", adaptive.makespan()), ("adaptive_splits", float(sum(adaptive.splits))),
        ("joins_unshared", float(sum(len([v for v in closures.of[n] if v not in NINE_LEVELS[0]]) for n in closures.of))), ("joins_shared", float(len([v for v in NINE_COST if v not in NINE_LEVELS[0]]))),
        ("lower_bound", round(C.lower_bound(total, 3), 4)),
    ]
    return spark.createDataFrame([(k, float(v)) for k, v in rows], "measure string, value double")


#: The example with a dominant operator in phase 2: its selection is cheap enough, its join is as costly as the other ten together.
SKEWED_COST = NINE_COST | {"WA2": 502.0, "A1W": 50.0, "P1c": 50.0, "P1d": 50.0, "cP2": 50.0, "dP2": 50.0}


def split_example(spark: SparkSession, sf_dir: str) -> DataFrame:
    """(phase, lanes as sorted loads, splits, copies added) of the adaptive schedule where one operator dominates phase 2."""
    plan = _nine("adaptive", SKEWED_COST)
    rows = [(k, " ".join(f"{x:.4g}" for x in sorted(p.loads)), n, c) for k, (p, n, c) in enumerate(zip(plan.schedules, plan.splits, plan.added, strict=True), 1)]
    return spark.createDataFrame(rows, "phase int, loads string, splits int, copies int")


def error_amplification(spark: SparkSession, sf_dir: str) -> DataFrame:
    """What a 30 % error in one selection of the example does to the whole: its growth, and the cost of networks placed by the
    wrong costs against phases that see the real ones."""
    rows = []
    for node in NINE_LEVELS[0]:
        reach = {v for v in NINE_COST if v == node or node in nine_below(v)}
        true = {v: c * (0.7 if v in reach else 1.0) for v, c in NINE_COST.items()}
        plan = S.networks_by_sharing(nine_networks(), 3)
        phased = simulate(NINE_LEVELS, NINE_BELOW, NINE_COST, 3, actual=true, reestimate=true.__getitem__)
        rows.append((node, round(C.error_amplification(NINE_COST, true, node), 6), float(max(nine_networks(true).lane_costs(plan))), phased.makespan(), round(C.lower_bound(sum(true.values()), 3), 6)))
    return spark.createDataFrame(rows, "node string, amplification double, by_sharing_cost double, phased_cost double, lower_bound double")


def skew_variance(spark: SparkSession, sf_dir: str) -> DataFrame:
    """Variance of two lanes' difference with and without splitting: the closed form, and by simulation to the nearest whole."""
    rows = [(split, C.skew_variance(1.0, split), float(round(C.skew_variance_sampled(1.0, split)))) for split in (False, True)]
    return spark.createDataFrame(rows, "split boolean, closed_form double, sampled double")


# -- real runs --------------------------------------------------------------------------------------


def _one_level(dag: PlanDag, stats: C.Statistics, m: int, actual: dict[int, float]) -> C.Estimator:
    one = C.Estimator(dag, stats, m, "one_level")
    one.actual = actual
    return one


def estimates_against_runs(spark: SparkSession, sf_dir: str, m: int = 4, t_max: int = 5) -> DataFrame:
    """Schedulers that believe estimates, charged with the rows that a run of the plan really made (document graph).

    Networks are placed by estimates chained through the whole plan, phases by estimates over the level below's real rows.
    """
    ctx = E.prepare(spark, sf_dir, "documents", DOCUMENT_WORDS[:m], t_max)
    stats = C.Statistics(ctx.stats.rows, ctx.stats.keyword, ctx.stats.edge)
    dag = ctx.plan()
    actual = E.node_rows(ctx, dag)
    ctx.close()
    one = _one_level(dag, stats, ctx.query.m, actual)
    return _compare_table(spark, [("estimates", m, dag, C.Estimator(dag, stats, ctx.query.m).costs(), actual, one.cost)], methods=(*COMPARED, "phased_static", "adaptive_eps", "full_split", "isolated"))


def intermediate_vs_final(spark: SparkSession, sf_dir: str, m: int = 3, t_max: int = 5) -> DataFrame:
    """Rows of all operators against answers, peak live rows with and without release, and q-errors, from a real phased run with three words."""
    ctx = E.prepare(spark, sf_dir, "documents", DOCUMENT_WORDS[:m], t_max)
    r = E.run_phased(ctx, 3, count_last=True)
    ctx.close()
    est = C.Estimator(r.dag, ctx.stats, ctx.query.m)
    one = _one_level(r.dag, ctx.stats, ctx.query.m, dict(r.rows))
    roots = set(r.dag.roots.values())
    inner = sum(n for i, n in r.rows.items() if i not in roots)
    joins = [i for i in r.dag.nodes if r.dag.nodes[i].is_join]
    rows = [
        ("networks", float(len(ctx.networks))), ("intermediate_rows", float(inner)), ("answers", float(sum(r.rows[i] for i in r.dag.roots.values()))),
        ("peak_live_kept", C.peak_live(r.dag, r.rows, False)), ("peak_live_released", C.peak_live(r.dag, r.rows, True)),
        ("worst_q_error_static", max(C.q_error(est.estimate(i), r.rows[i]) for i in joins)), ("worst_q_error_one_level", max(C.q_error(one.estimate(i), r.rows[i]) for i in joins)),
    ]
    return spark.createDataFrame(rows, "measure string, value double")


RUNS: dict[str, Callable] = {
    "by_cost": lambda ctx, n: E.run_in_lanes(ctx, n, "cost", marked=True),
    "by_sharing": lambda ctx, n: E.run_in_lanes(ctx, n, "sharing", marked=True),
    "phased": lambda ctx, n: E.run_phased(ctx, n, marked=True),
    "adaptive": lambda ctx, n: E.run_adaptive(ctx, n, marked=True),
}


def wall_clock(spark: SparkSession, sf_dir: str, m: int = 4, t_max: int = 5, lanes=(4,), methods=("sequential", "by_sharing", "phased", "adaptive", "folded"), graph: str = "documents", words=DOCUMENT_WORDS) -> DataFrame:
    """Scheduling and processing seconds of the evaluators, a lane being one core (``sequential`` one lane; ``sequential_all`` and ``folded`` all cores).

    Every answer is made, as its network and the keys of its tuples; only the text that names it is not.
    answers and answer_sum (the sum of hashes of network and keys by position) are the same in every row.
    """
    ctx = E.prepare(spark, sf_dir, graph, words[:m], t_max)
    rows = []

    def note(name: str, n: int, scheduled: float, ran: float, answers: DataFrame, splits: int = 0, copies: int = 0) -> None:
        began = time.perf_counter()
        k, s = A.count_and_sum(answers)
        rows.append((m, t_max, len(ctx.networks), name, n, scheduled, ran + time.perf_counter() - began, splits, copies, k, str(s)))

    for name in methods:
        if name in RUNS:
            for n in lanes:
                with E.one_core_lanes(spark):
                    r = RUNS[name](ctx, n)
                    note(name, n, r.schedule_s, r.run_s, r.answers, sum(r.splits), r.copies)
        elif name == "sequential":
            with E.one_core_lanes(spark):
                began = time.perf_counter()
                dag = ctx.plan()
                planned = time.perf_counter() - began
                note(name, 1, planned, 0.0, E.run_sequential(ctx, dag, marked=True))
                rows[-1] = (*rows[-1][:6], time.perf_counter() - began - planned, *rows[-1][7:])
        else:
            began = time.perf_counter()
            if name in ("sequential_all", "folded"):
                found = (E.run_folded if name == "folded" else E.run_sequential)(ctx, marked=True)
            else:
                found = A.marks(E.EVALUATORS[name](ctx), t_max)
            note(name, 0, 0.0, time.perf_counter() - began, found)
    ctx.close()
    return spark.createDataFrame(rows, "m int, t_max int, networks int, method string, lanes int, schedule_s double, run_s double, splits int, copies int, answers long, answer_sum string")


TABLES: dict[str, Callable[[SparkSession, str], DataFrame]] = {
    "network_counts": network_counts,
    "sharing_counts": sharing,
    "score_exponents": score_exponents,
    "schedule_cost_only": lambda s, d: nine_schedule(s, d, "by_cost"),
    "schedule_sharing": lambda s, d: nine_schedule(s, d, "by_sharing"),
    "schedule_phased": lambda s, d: nine_schedule(s, d, "phased"),
    "schedule_adaptive": lambda s, d: nine_schedule(s, d, "adaptive"),
    "nine_networks": nine_summary,
    "split_example": split_example,
    "error_amplification": error_amplification,
    "skew_variance": skew_variance,
    "intermediate_vs_final": intermediate_vs_final,
    "estimates_against_runs": estimates_against_runs,
    "workload_vary_size": vary_size,
    "workload_vary_keywords": vary_keywords,
    "workload_vary_selectivity": vary_selectivity,
    "workload_second_graph": second_graph,
    "wall_clock_m3": lambda s, d: wall_clock(s, d, 3),
    "wall_clock_m4": lambda s, d: wall_clock(s, d, 4),
    "wall_clock_m5": lambda s, d: wall_clock(s, d, 5, methods=("sequential", "by_sharing", "adaptive", "folded")),
}
