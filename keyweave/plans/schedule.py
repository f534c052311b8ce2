"""Schedulers of work onto lanes: whole networks, operators in phases, and split operators.

Pure functions over costs. Ties are broken by cost descending, then id, then lane, so every
schedule is reproducible. A lane is a scheduling slot: one operator in it is one distributed job.
"""

from __future__ import annotations

import heapq
from collections import defaultdict
from collections.abc import Callable, Hashable, Mapping
from dataclasses import dataclass, field


@dataclass
class Schedule:
    """Lanes of item ids and their estimated loads."""

    lanes: list[list] = field(default_factory=list)
    loads: list[float] = field(default_factory=list)

    @property
    def makespan(self) -> float:
        return max(self.loads, default=0.0)


def largest_first(costs: Mapping[Hashable, float], lanes: int, start: list[float] | None = None) -> Schedule:
    """Items by falling cost, each to the least loaded lane."""
    heap = [(load, i) for i, load in enumerate(start or [0.0] * lanes)]
    heapq.heapify(heap)
    out = Schedule([[] for _ in range(lanes)], list(start or [0.0] * lanes))
    for item in sorted(costs, key=lambda k: (-costs[k], k)):
        load, lane = heapq.heappop(heap)
        out.lanes[lane].append(item)
        out.loads[lane] = load + costs[item]
        heapq.heappush(heap, (out.loads[lane], lane))
    return out


class Closures:
    """For each network the operators it needs, with their costs; and for each operator the networks that need it."""

    def __init__(self, closure: Mapping[Hashable, frozenset], cost: Mapping[Hashable, float]):
        self.of, self.cost = dict(closure), cost
        self.users: dict = defaultdict(list)
        for net in sorted(self.of):
            for node in self.of[net]:
                self.users[node].append(net)

    def total(self, nodes) -> float:
        return sum(self.cost[n] for n in nodes)

    def standalone(self) -> dict:
        return {net: self.total(nodes) for net, nodes in self.of.items()}

    def lane_costs(self, schedule: Schedule) -> list[float]:
        """Cost of each lane when its networks share operators inside the lane only."""
        return [self.total(set().union(*(self.of[n] for n in lane)) if lane else ()) for lane in schedule.lanes]


def networks_by_cost(closures: Closures, lanes: int) -> Schedule:
    """Whole networks by standalone cost; sharing plays no part in the choice."""
    return largest_first(closures.standalone(), lanes)


def networks_by_sharing(closures: Closures, lanes: int, slack: float = 0.1) -> Schedule:
    """Whole networks, the one with most operators not placed anywhere first, to the admissible lane that shares most with it.

    A lane is admissible if its load afterwards stays within (1 + slack) of the larger of the mean
    load afterwards and the largest load now; if none is, the least loaded lane takes it. While
    as many networks are left as lanes are empty, only empty lanes are open.
    """
    remaining = closures.standalone()
    heap = [(-c, net) for net, c in remaining.items()]
    heapq.heapify(heap)
    placed: set = set()
    inside: list[set] = [set() for _ in range(lanes)]
    out = Schedule([[] for _ in range(lanes)], [0.0] * lanes)
    done: set = set()
    left, empty = len(remaining), lanes
    while heap:
        c, net = heapq.heappop(heap)
        if net in done or -c != remaining[net]:
            continue  # an older entry of the queue
        done.add(net)
        nodes = closures.of[net]
        extra = [closures.total(nodes - inside[lane]) for lane in range(lanes)]
        whole, total, top = closures.total(nodes), sum(out.loads), max(out.loads)
        open_lanes = [i for i in range(lanes) if not out.lanes[i]] if empty and left <= empty else range(lanes)
        fits = [i for i in open_lanes if out.loads[i] + extra[i] <= (1 + slack) * max((total + extra[i]) / lanes, top)]
        if fits:
            lane = min(fits, key=lambda i: (extra[i] - whole, out.loads[i], i))
        else:
            lane = min(open_lanes, key=lambda i: (out.loads[i], i))
        empty -= not out.lanes[lane]
        out.lanes[lane].append(net)
        out.loads[lane] += extra[lane]
        left -= 1
        new = nodes - placed
        inside[lane] |= nodes
        placed |= new
        touched: dict = defaultdict(float)
        for node in new:
            for user in closures.users[node]:
                if user not in done:
                    touched[user] += closures.cost[node]
        for user, drop in touched.items():
            remaining[user] -= drop
            heapq.heappush(heap, (-remaining[user], user))
    return out


def phase(costs: Mapping[Hashable, float], lanes: int, carried: list[float] | None = None) -> Schedule:
    """Operators of one level onto lanes; ``carried`` loads make the balance cumulative over phases."""
    return largest_first(costs, lanes, carried)


@dataclass(frozen=True)
class Piece:
    """A part of an operator: ``part`` of ``parts`` equal shares of one input."""

    item: Hashable
    part: int = 0
    parts: int = 1

    def __lt__(self, other: "Piece") -> bool:
        return (self.item, self.parts, self.part) < (other.item, other.parts, other.part)


def split_two_mean(costs: Mapping[Hashable, float], lanes: int, overhead: float = 0.0) -> tuple[dict[Piece, float], int]:
    """Halve the costliest piece while it exceeds twice the mean load. At most lanes - 1 splits; gives (costs of pieces, splits)."""
    return _split(costs, lanes, overhead, lambda top, mean: top > 2 * mean)


def split_until(costs: Mapping[Hashable, float], lanes: int, overhead: float = 0.0, eps: float = 0.1) -> tuple[dict[Piece, float], int]:
    """Halve the costliest piece while the largest-first makespan exceeds (1 + eps) times the mean; at most lanes - 1 splits."""
    pieces, n = {Piece(k): c for k, c in costs.items()}, 0
    while pieces and n < lanes - 1:
        mean = sum(pieces.values()) / lanes
        if largest_first(pieces, lanes).makespan <= (1 + eps) * mean:
            break
        _halve(pieces, overhead)
        n += 1
    return pieces, n


def split_k_way(costs: Mapping[Hashable, float], lanes: int, overhead: float = 0.0) -> tuple[dict[Piece, float], int]:
    """Cut every item above the mean load into as many equal parts as it holds means, rounded up."""
    mean = sum(costs.values()) / lanes if costs else 0.0
    out, n = {}, 0
    for k, c in costs.items():
        parts = max(1, -int(-c // mean)) if mean > 0 else 1
        for p in range(parts):
            out[Piece(k, p, parts)] = c / parts + (overhead / parts if parts > 1 else 0.0)
        n += parts - 1
    return out, n


def _halve(pieces: dict[Piece, float], overhead: float) -> None:
    top = min(pieces, key=lambda p: (-pieces[p], p))
    cost = pieces.pop(top)
    for half in (0, 1):
        pieces[Piece(top.item, top.part + half * top.parts, top.parts * 2)] = (cost + overhead) / 2


def _split(costs, lanes: int, overhead: float, needed: Callable[[float, float], bool]) -> tuple[dict[Piece, float], int]:
    pieces, n = {Piece(k): c for k, c in costs.items()}, 0
    while pieces and n < lanes - 1:
        if not needed(max(pieces.values()), sum(pieces.values()) / lanes):
            break
        _halve(pieces, overhead)
        n += 1
    return pieces, n


SPLIT_RULES = {"two_mean": split_two_mean, "kway": split_k_way, "eps": split_until}


def linear_time(sequential: float, lanes: int) -> float:
    """The ideal curve."""
    return sequential / lanes
