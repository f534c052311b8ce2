"""Estimated and perturbed operator costs, and the measures over schedules."""

from __future__ import annotations

import math
import random
from collections.abc import Iterable, Mapping
from dataclasses import dataclass, field
from itertools import combinations

from keyweave.plans.dag import PlanDag
from keyweave.plans.networks import Network
from keyweave.plans.schedule import Closures, Schedule
from keyweave.plans.schema_graph import SchemaGraph


@dataclass
class Statistics:
    """Relation sizes, keyword selectivities by (relation, keyword index), edge selectivities by (child, column)."""

    rows: Mapping[str, int]
    keyword: Mapping[tuple[str, int], float]
    edge: Mapping[tuple[str, str], float]
    sets: Mapping[tuple[str, int], int] = field(default_factory=dict)  # measured tuple sets, where known


def cost_select(stats: Statistics, relation: str, mask: int, m: int, estimator: str = "product") -> float:
    """Rows of a tuple set under independent keywords; "exact_subset" also discounts the keywords that must be missing."""
    size = float(stats.rows[relation])
    for k in range(m):
        sel = stats.keyword.get((relation, k), 0.0)
        if mask >> k & 1:
            size *= sel
        elif estimator == "exact_subset":
            size *= 1 - sel
    return size


def cost_join(left: float, right: float, edge_selectivity: float) -> float:
    return left * right * edge_selectivity


class Estimator:
    """Costs of plan nodes.

    mode "static" chains estimates through the whole plan; "one_level" uses the children's measured
    sizes where ``actual`` has them. ``factor`` multiplies the true size of chosen nodes.
    """

    def __init__(self, dag: PlanDag, stats: Statistics, m: int, mode: str = "static", estimator: str = "product", shuffle_weight: float = 0.0):
        self.dag, self.stats, self.m, self.mode, self.estimator, self.shuffle_weight = dag, stats, m, mode, estimator, shuffle_weight
        self.actual: dict[int, float] = {}
        self._static: dict[int, float] = {}

    def size(self, node: int) -> float:
        if self.mode == "one_level" and node in self.actual:
            return self.actual[node]
        return self.estimate(node)

    def estimate(self, node: int) -> float:
        n = self.dag.nodes[node]
        if not n.is_join:
            rel, mask = n.expression.nodes[0]
            return cost_select(self.stats, rel, mask, self.m, self.estimator)
        if self.mode == "static" and node in self._static:
            return self._static[node]
        child, parent, column = n.edge
        sel = self.stats.edge[(n.expression.nodes[child][0], column)]
        out = cost_join(self.size(n.left), self.size(n.right), sel)
        if self.mode == "static":
            self._static[node] = out
        return out

    def cost(self, node: int) -> float:
        """Estimated output rows, plus the weighed input rows a shuffle would move."""
        n = self.dag.nodes[node]
        moved = self.shuffle_weight * sum(self.size(c) for c in n.children)
        return self.estimate(node) + moved

    def costs(self, nodes: Iterable[int] | None = None) -> dict[int, float]:
        return {i: self.cost(i) for i in (self.dag.nodes if nodes is None else nodes)}


def expression_size(stats: Statistics, graph: SchemaGraph, m: int, estimator: str = "product"):
    """A size function over expressions for the plan builder."""

    def size(e: Network) -> float:
        out = 1.0
        for rel, mask in e.nodes:
            out *= stats.sets.get((rel, mask), cost_select(stats, rel, mask, m, estimator))
        for child, _, column in e.edges:
            out *= stats.edge[(e.nodes[child][0], column)]
        return out

    return size


def perturb(costs: Mapping[int, float], dag: PlanDag, factor: Mapping[int, float]) -> dict[int, float]:
    """True costs when some nodes' sizes differ from the estimate by a factor: it multiplies on to every join above (once for each operand)."""
    gain: dict[int, float] = {}
    for i in sorted(dag.nodes):
        gain[i] = factor.get(i, 1.0) * math.prod(gain[c] for c in dag.nodes[i].children)
    return {i: costs[i] * gain[i] for i in dag.nodes}


# -- measures ---------------------------------------------------------------------------------------


def lower_bound(total: float, lanes: int) -> float:
    return total / lanes


def cost_ratio(makespan: float, total: float) -> float:
    return makespan / total if total else 0.0


def speedup(sequential: float, parallel: float) -> float:
    return sequential / parallel if parallel else math.inf


def distance_to_linear(sequential: float, parallel: float, lanes: int) -> float:
    return parallel / (sequential / lanes) if sequential else 1.0


def skew(loads: list[float]) -> dict[str, float]:
    mean = sum(loads) / len(loads) if loads else 0.0
    return {"range": max(loads, default=0.0) - min(loads, default=0.0), "max_over_mean": max(loads, default=0.0) / mean if mean else 1.0}


def redundant_cost(lane_costs: list[float], total: float) -> float:
    """Work done in more than one lane."""
    return sum(lane_costs) - total


def intra_sharing(closures: Closures, schedule: Schedule) -> list[float]:
    """Per lane: what its networks would cost alone less what they cost together."""
    alone = closures.standalone()
    return [sum(alone[n] for n in lane) - c for lane, c in zip(schedule.lanes, closures.lane_costs(schedule), strict=True)]


def makespan(phases: list[Schedule], kind: str = "phase_sum") -> float:
    """Phased schedules: the sum of each phase's longest lane (barriers), or the largest lane total."""
    if kind == "phase_sum":
        return sum(p.makespan for p in phases)
    lanes = len(phases[0].lanes) if phases else 0
    return max((sum(p.loads[i] for p in phases) for i in range(lanes)), default=0.0)


def join_counts(networks: list[Network], dag: PlanDag) -> dict[str, int]:
    return {"without_sharing": sum(n.size - 1 for n in networks), "with_sharing": dag.joins()}


def pair_sharing(dag: PlanDag, sample: int | None = None, seed: int = 7) -> dict[str, float]:
    """Probability that two networks share a join, and expected shared joins of a pair.

    The expectation is exact from how many networks need each join; the probability is exact up
    to ``sample`` pairs and sampled beyond.
    """
    q = len(dag.roots)
    pairs = q * (q - 1) // 2
    if not pairs:
        return {"pairs": 0, "probability": 0.0, "expected": 0.0}
    joins = {n: frozenset(i for i in dag.closure(n) if dag.nodes[i].is_join) for n in dag.roots}
    users: dict[int, int] = {}
    for s in joins.values():
        for i in s:
            users[i] = users.get(i, 0) + 1
    expected = sum(f * (f - 1) / 2 for f in users.values()) / pairs
    if sample is None or pairs <= sample:
        shared = sum(bool(joins[x] & joins[y]) for x, y in combinations(sorted(joins), 2))
        return {"pairs": pairs, "probability": shared / pairs, "expected": expected}
    rng, ids = random.Random(seed), sorted(joins)
    shared = sum(bool(joins[x] & joins[y]) for x, y in (rng.sample(ids, 2) for _ in range(sample)))
    return {"pairs": pairs, "probability": shared / sample, "expected": expected}


def max_fanout(dag: PlanDag) -> int:
    return max(map(len, dag.fathers.values()), default=0)


def error_amplification(before: Mapping[int, float], after: Mapping[int, float], node: int) -> float:
    """Change of the whole over the change of one node."""
    change = after[node] - before[node]
    return (sum(after.values()) - sum(before.values())) / change if change else 0.0


def skew_variance(sigma: float, split: bool) -> float:
    """Variance of the difference of two lanes' errors: whole operators stand in one lane each; split halves in both (their errors are one and the same)."""
    return (2 if split else 6) * sigma**2


def skew_variance_sampled(sigma: float, split: bool, draws: int = 200_000, seed: int = 3) -> float:
    """The same by simulation: lane one has an operator of twice the size (two fully dependent errors), lane two two independent ones."""
    rng = random.Random(seed)
    total = squares = 0.0
    for _ in range(draws):
        big, x, y = (rng.gauss(0, sigma) for _ in range(3))
        d = (big + x) - (big + y) if split else 2 * big - (x + y)
        total += d
        squares += d * d
    return squares / draws - (total / draws) ** 2


def q_error(estimate: float, actual: float) -> float:
    e, a = max(estimate, 1.0), max(actual, 1.0)
    return max(e / a, a / e)


def approx_ratio(makespan: float, total: float, lanes: int) -> float:
    return makespan / (total / lanes) if total else 1.0


def peak_live(dag: PlanDag, rows: Mapping[int, float], release: bool) -> float:
    """Most rows held at once when levels run in order, with or without dropping results that no later level reads."""
    last = {i: max((dag.level[f] for f in dag.fathers[i]), default=dag.level[i]) for i in dag.nodes}
    peak = 0.0
    for level in range(1, dag.depth + 1):
        live = sum(rows[i] for i in dag.nodes if dag.level[i] <= level and (not release or last[i] >= level))
        peak = max(peak, live)
    return peak


def selectivity_class(sel: float, tau: float) -> int:
    """1..5 by fifths of the largest selectivity."""
    return min(5, max(1, math.ceil(5 * sel / tau))) if tau > 0 and sel > 0 else 1
