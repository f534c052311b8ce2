"""One execution graph for many networks: shared subexpressions are single nodes.

Selections are level 1. The builder keeps every network as a tree of pieces and repeatedly
merges the adjacent pair of pieces whose joined expression scores best over all networks,
freq**a / log(size)**b, until each network is one piece. With ``grow_last``, as for plans that are
run, expressions that outgrow their own tuple sets come after all that do not, by powers of ten:
the logarithm alone would let a product of all tuples that meet in one hub (131 million pairs of
51,282 rows) go first for being shared.
"""

from __future__ import annotations

import heapq
import math
from collections import defaultdict
from collections.abc import Callable, Iterable
from dataclasses import dataclass, field
from functools import cached_property

from keyweave.plans.networks import Network


@dataclass(frozen=True)
class DagNode:
    """A selection (no children) or a foreign-key join of two nodes.

    ``expression`` is the canonical network it computes; for a join, ``places`` says where the
    positions of left and right stand in it, and ``edge`` is the joining edge in it.
    """

    id: int
    expression: Network
    left: int | None = None
    right: int | None = None
    places: tuple[tuple[int, ...], tuple[int, ...]] = ((), ())
    edge: tuple[int, int, str] | None = None

    @property
    def is_join(self) -> bool:
        return self.left is not None

    @property
    def children(self) -> tuple[int, ...]:
        return (self.left, self.right) if self.is_join else ()


@dataclass
class PlanDag:
    nodes: dict[int, DagNode] = field(default_factory=dict)
    roots: dict[int, int] = field(default_factory=dict)  # network id -> node id
    networks: list[Network] = field(default_factory=list)

    @cached_property
    def fathers(self) -> dict[int, list[int]]:
        out: dict[int, list[int]] = {i: [] for i in self.nodes}
        for n in self.nodes.values():
            for c in set(n.children):
                out[c].append(n.id)
        return out

    @cached_property
    def level(self) -> dict[int, int]:
        """Selections 1, joins one more than their higher child. Ids are in topological order."""
        out: dict[int, int] = {}
        for i in sorted(self.nodes):
            out[i] = 1 + max((out[c] for c in self.nodes[i].children), default=0)
        return out

    @property
    def depth(self) -> int:
        return max(self.level.values(), default=0)

    def levels(self) -> list[list[int]]:
        out: list[list[int]] = [[] for _ in range(self.depth)]
        for i, l in sorted(self.level.items()):
            out[l - 1].append(i)
        return out

    @cached_property
    def _closure(self) -> dict[int, frozenset[int]]:
        out: dict[int, frozenset[int]] = {}
        for i in sorted(self.nodes):
            out[i] = frozenset({i}).union(*(out[c] for c in self.nodes[i].children))
        return out

    def closure(self, network: int) -> frozenset[int]:
        """All operators one network needs."""
        return self._closure[self.roots[network]]

    def closures(self) -> dict[int, frozenset[int]]:
        return {n: self.closure(n) for n in self.roots}

    def restrict(self, networks: Iterable[int]) -> "PlanDag":
        """The plan of some networks alone, node ids kept."""
        networks = sorted(networks)
        keep = frozenset().union(*(self.closure(n) for n in networks))
        return PlanDag({i: self.nodes[i] for i in sorted(keep)}, {n: self.roots[n] for n in networks}, self.networks)

    def joins(self) -> int:
        return sum(n.is_join for n in self.nodes.values())


def share_score(freq: int, size: float, a: float = 1.0, b: float = 1.0) -> float:
    """Grows with the number of networks that share an expression, falls with its size."""
    return freq**a / math.log(max(size, 2.0)) ** b


class _Builder:
    def __init__(self):
        self.dag = PlanDag()
        self.by_key: dict[str, int] = {}

    def select(self, label) -> int:
        e = Network((label,), ())
        return self._add(e.key, lambda i: DagNode(i, e))

    def join(self, net: Network, left: tuple[int, ...], right: tuple[int, ...], left_id: int, right_id: int) -> int:
        """The node for the union of two pieces (positions in the piece nodes' canonical order)."""
        union = net.part(left + right)
        key, order = union.form
        place = {p: i for i, p in enumerate(order)}
        whole = union.part(order)

        def make(i: int) -> DagNode:
            places = tuple(place[k] for k in range(len(left))), tuple(place[len(left) + k] for k in range(len(right)))
            inside = set(places[0])
            edge = next(e for e in whole.edges if (e[0] in inside) != (e[1] in inside))
            return DagNode(i, whole, left_id, right_id, places, edge)

        return self._add(key, make)

    def _add(self, key: str, make: Callable[[int], DagNode]) -> int:
        if key not in self.by_key:
            i = len(self.dag.nodes)
            self.dag.nodes[i] = make(i)
            self.by_key[key] = i
        return self.by_key[key]


def growth(size: float, largest: float) -> int:
    """Powers of ten, begun ones included, by which an expression outgrows the largest of its tuple sets."""
    return max(0, math.ceil(math.log10(max(size, 1.0) / max(largest, 1.0))))


def build_plan(networks: list[Network], size_of: Callable[[Network], float] | None = None, a: float = 1.0, b: float = 1.0, share: bool = True, grow_last: bool = False) -> PlanDag:
    """Plan for all networks. ``size_of`` estimates an expression's rows (none: its number of nodes, squared)."""
    size_of = size_of or (lambda e: float(e.size**2 + 1))
    if not share:
        return _unshared(networks, size_of)
    builder = _Builder()
    builder.dag.networks = list(networks)
    # per network: a piece at every position, (its positions in the canonical order of its node, node id), and its edges not merged yet
    pieces = [{p: ((p,), builder.select(label)) for p, label in enumerate(net.nodes)} for net in networks]
    owner = [list(range(net.size)) for net in networks]
    apart = [set(range(len(net.edges))) for net in networks]
    users: dict[str, dict[int, set[int]]] = defaultdict(dict)  # expression key -> network -> edges whose merge makes it
    sizes: dict[str, float] = {}
    grown: dict[str, int] = {}
    alone: dict[tuple[str, int], float] = {}
    # what two nodes joined by an edge make: (key, canonical order of the child's and then the parent's positions); the same in every network
    unions: dict[tuple, tuple[str, tuple[int, ...]]] = {}
    heap: list[tuple[int, float, str, int]] = []

    def largest(e: Network) -> float:
        for label in e.nodes:
            if label not in alone:
                alone[label] = size_of(Network((label,), ()))
        return max(alone[label] for label in e.nodes)

    def ends(n: int, e: int) -> tuple[int, int, tuple]:
        child, parent, column = networks[n].edges[e]
        x, y = owner[n][child], owner[n][parent]
        (px, ix), (py, iy) = pieces[n][x], pieces[n][y]
        return x, y, (ix, iy, px.index(child), py.index(parent), column)

    def key_of(n: int, e: int) -> str:
        x, y, short = ends(n, e)
        got = unions.get(short)
        if got is None:
            union = networks[n].part(pieces[n][x][0] + pieces[n][y][0])
            got = unions[short] = union.form
            if got[0] not in sizes:
                sizes[got[0]] = size_of(union.part(got[1]))
                grown[got[0]] = growth(sizes[got[0]], largest(union)) if grow_last else 0
        return got[0]

    def push(k: str) -> None:
        if users[k]:
            heapq.heappush(heap, (grown[k], -share_score(len(users[k]), sizes[k], a, b), k, len(users[k])))

    touched = set()
    for n in range(len(networks)):
        for e in apart[n]:
            k = key_of(n, e)
            users[k].setdefault(n, set()).add(e)
            touched.add(k)
    for k in sorted(touched):
        push(k)
    while heap:
        _, _, key, freq = heapq.heappop(heap)
        if freq != len(users[key]):
            continue
        touched = {key}
        for n, edges in sorted(users.pop(key).items()):
            net = networks[n]
            for e in sorted(edges):
                if e not in apart[n] or key_of(n, e) != key:
                    continue  # overlapped with a merge just made
                x, y, short = ends(n, e)
                around = [f for f in apart[n] if f != e and {owner[n][net.edges[f][0]], owner[n][net.edges[f][1]]} & {x, y}]
                for f in around:
                    old = key_of(n, f)
                    mine = users[old].get(n)
                    if mine is not None:
                        mine.discard(f)
                        if not mine:
                            del users[old][n]
                    touched.add(old)
                apart[n].discard(e)
                (px, ix), (py, iy) = pieces[n].pop(x), pieces[n].pop(y)
                node = builder.by_key[key] if key in builder.by_key else builder.join(net, px, py, ix, iy)
                pieces[n][x] = (tuple((px + py)[i] for i in unions[short][1]), node)
                for p in py:
                    owner[n][p] = x
                for f in around:
                    k = key_of(n, f)
                    users[k].setdefault(n, set()).add(f)
                    touched.add(k)
        for k in sorted(touched):
            push(k)
    for n in range(len(networks)):
        ((_, node),) = pieces[n].values()
        builder.dag.roots[n] = node
    return builder.dag


def order_single(net: Network, size_of: Callable[[Network], float]) -> list[tuple[int, int]]:
    """Cheapest order of one network's joins alone: pairs of position bit sets."""
    return order_parts(net, lambda positions: size_of(net.part(positions).canonical()))


def order_parts(net: Network, size_at: Callable[[list[int]], float]) -> list[tuple[int, int]]:
    """Cheapest order of a tree's joins by the sizes of its parts: dynamic programming over its connected parts; pairs of position bit sets."""
    full = (1 << net.size) - 1
    near = [sum(1 << j for j, _, _ in net.adjacent[i]) for i in range(net.size)]
    best: dict[int, tuple[float, list[tuple[int, int]]]] = {1 << i: (0.0, []) for i in range(net.size)}
    cost: dict[int, float] = {}
    parts = [p for p in range(1, full + 1) if _connected(p, near)]
    for p in sorted(parts, key=lambda p: (p.bit_count(), p)):
        if p.bit_count() == 1:
            continue
        cost[p] = size_at([i for i in range(net.size) if p >> i & 1])
        for child, parent, _ in net.edges:  # cutting one edge of a connected part gives two connected parts
            if p >> child & 1 and p >> parent & 1:
                x = _reach(child, p & ~(1 << parent), near)
                y = p & ~x
                total = best[x][0] + best[y][0] + cost[p]
                if p not in best or total < best[p][0]:
                    best[p] = (total, best[x][1] + best[y][1] + [(x, y)])
    return best[full][1]


def _reach(start: int, within: int, near: list[int]) -> int:
    seen, new = 1 << start, 1 << start
    while new:
        i = (new & -new).bit_length() - 1
        new &= new - 1
        more = near[i] & within & ~seen
        seen |= more
        new |= more
    return seen


def _connected(p: int, near: list[int]) -> bool:
    return _reach((p & -p).bit_length() - 1, p, near) == p


def _unshared(networks: list[Network], size_of: Callable[[Network], float]) -> PlanDag:
    """Every network with its own operators, in its own best order."""
    dag = PlanDag(networks=list(networks))
    for n, net in enumerate(networks):
        ids: dict[int, tuple[tuple[int, ...], int]] = {}
        for p in range(net.size):
            i = len(dag.nodes)
            dag.nodes[i] = DagNode(i, Network((net.nodes[p],), ()))
            ids[1 << p] = ((p,), i)
        last = ids[1][1]
        for x, y in order_single(net, size_of):
            single = _Builder()
            (px, ix), (py, iy) = ids[x], ids[y]
            made = single.dag.nodes[single.join(net, px, py, ix, iy)]
            last = len(dag.nodes)
            dag.nodes[last] = DagNode(last, made.expression, ix, iy, made.places, made.edge)
            order = net.part(px + py).form[1]
            ids[x | y] = (tuple((px + py)[i] for i in order), last)
        dag.roots[n] = last
    return dag
