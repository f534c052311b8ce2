"""Operators in phases, whole or in parts: which copies a phase makes, in which lane, and what they cost.

A phase is a level of the execution graph. A split operator leaves several copies of its result,
each from a share of one input; every operator above is copied for each of them, and the copies of
a network are united at the end. The planner is told real rows by a run, or takes the estimates
for them in a simulation.
"""

from __future__ import annotations

from collections import Counter
from collections.abc import Callable, Hashable, Mapping, Sequence
from dataclasses import dataclass, field

from keyweave.plans import schedule as S

#: One operator of one phase: (node, which copy of the left input, which copy of the right one).
Operator = tuple[Hashable, int, int]


@dataclass
class Copy:
    """One copy of a node's result: the part of the operator that made it, and its rows."""

    piece: S.Piece | None
    rows: float


@dataclass
class PhasePlanner:
    """Phase by phase: ``plan`` schedules a level, ``made`` says what came of it.

    split_rule: None keeps operators whole, else a name of ``SPLIT_RULES``; always_split cuts every
    operator into a part for each lane. merge "final" keeps the copies to the end, "eager" unites
    them after their phase (and counts their rows as rows merged). balance "phase" starts every
    phase with empty lanes, "cumulative" with the loads so far. overhead: what a split adds to a cost.
    """

    children: Mapping[Hashable, Sequence[Hashable]]
    lanes: int
    split_rule: str | None = None
    merge: str = "final"
    balance: str = "phase"
    always_split: bool = False
    overhead: float = 0.0
    copies: dict[Hashable, list[Copy]] = field(default_factory=dict)
    schedules: list[S.Schedule] = field(default_factory=list)
    splits: list[int] = field(default_factory=list)
    added: list[int] = field(default_factory=list)  # copies beyond the first, by phase
    rows_merged: float = 0.0

    def __post_init__(self):
        if self.merge not in ("final", "eager") or self.balance not in ("phase", "cumulative"):
            raise ValueError("merge is 'final' or 'eager', balance 'phase' or 'cumulative'")

    def inputs(self, node: Hashable) -> list[tuple[int, int, float, float]]:
        """(left copy, right copy, their rows) for every operator of a node; a node without an input has one operator."""
        below = self.children.get(node, ())
        if not below:
            return [(0, 0, 0.0, 0.0)]
        left = self.copies[below[0]]
        right = self.copies[below[1]] if len(below) > 1 else [Copy(None, 1.0)]
        return [(x, y, a.rows, b.rows) for x, a in enumerate(left) for y, b in enumerate(right)]

    def plan(self, nodes: Sequence[Hashable], cost: Callable[[Hashable, float, float, float], float]) -> tuple[S.Schedule, dict[S.Piece, float]]:
        """Lanes of pieces for one level. ``cost`` has the node, its inputs' rows, and the share of the whole node that they are."""
        costs: dict[Operator, float] = {}
        for i in nodes:
            inputs = self.inputs(i)
            whole = sum(a * b for _, _, a, b in inputs)
            for x, y, a, b in inputs:
                costs[(i, x, y)] = cost(i, a, b, a * b / whole if whole else 1.0 / len(inputs))
        if self.always_split:
            pieces = {S.Piece(k, p, self.lanes): c / self.lanes for k, c in costs.items() for p in range(self.lanes)}
            n = len(costs) * (self.lanes - 1)
        elif self.split_rule:
            pieces, n = S.SPLIT_RULES[self.split_rule](costs, self.lanes, overhead=self.overhead)
        else:
            pieces, n = {S.Piece(k): c for k, c in costs.items()}, 0
        start = self.schedules[-1].loads if self.balance == "cumulative" and self.schedules else None
        out = S.phase(pieces, self.lanes, start)
        self.schedules.append(out)
        self.splits.append(n)
        return out, pieces

    def made(self, nodes: Sequence[Hashable], rows: Mapping[S.Piece, float]) -> None:
        """The rows of each piece of the level just planned."""
        for i in nodes:
            self.copies[i] = []
        for piece in sorted(rows):
            self.copies[piece.item[0]].append(Copy(piece, rows[piece]))
        added = 0
        for i in nodes:
            if len(self.copies[i]) > 1 and (self.merge == "eager" or self.always_split):
                total = sum(c.rows for c in self.copies[i])
                self.rows_merged += total
                self.copies[i] = [Copy(None, total)]
            added += len(self.copies[i]) - 1
        self.added.append(added)

    def makespan(self, kind: str = "phase_sum") -> float:
        """The sum of each phase's longest lane (phases wait for each other), or the largest total of a lane."""
        if self.balance == "cumulative":
            return self.schedules[-1].makespan if self.schedules else 0.0
        if kind == "phase_sum":
            return sum(p.makespan for p in self.schedules)
        return max(self.totals(), default=0.0)

    def totals(self) -> list[float]:
        if self.balance == "cumulative":
            return list(self.schedules[-1].loads) if self.schedules else [0.0] * self.lanes
        return [sum(p.loads[i] for p in self.schedules) for i in range(self.lanes)]


def simulate(
    levels: Sequence[Sequence[Hashable]],
    children: Mapping[Hashable, Sequence[Hashable]],
    cost: Mapping[Hashable, float],
    lanes: int,
    actual: Mapping[Hashable, float] | None = None,
    reestimate: Callable[[Hashable], float] | None = None,
    **options,
) -> PhasePlanner:
    """A phased run in the cost model alone.

    cost: what the scheduler believes. actual: what the operators really cost, where that differs;
    lanes are then loaded with it. reestimate: what the scheduler believes of a node when its phase
    comes (nodes below are known by then).
    """
    actual = cost if actual is None else actual
    planner = PhasePlanner(children, lanes, **options)
    for nodes in levels:
        believed = {i: (reestimate(i) if reestimate else cost[i]) for i in nodes}
        plan, pieces = planner.plan(nodes, lambda i, a, b, share: believed[i] * share)  # noqa: B023
        many = Counter(p.item[0] for p in pieces)
        true = {p: c * actual[p.item[0]] / believed[p.item[0]] if believed[p.item[0]] else actual[p.item[0]] / many[p.item[0]] for p, c in pieces.items()}
        if actual is not cost or reestimate:
            before = planner.schedules[-2].loads if planner.balance == "cumulative" and len(planner.schedules) > 1 else [0.0] * lanes
            plan.loads = [b + sum(true[p] for p in lane) for b, lane in zip(before, plan.lanes, strict=True)]
        planner.made(nodes, true)
    return planner
