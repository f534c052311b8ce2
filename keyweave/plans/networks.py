"""Candidate networks: all labelled join trees that can yield minimal answers, one for each isomorphism class.

A tree is put together at its centre, a node or an edge, from branches of less than (or just) half
its nodes, so each tree is made once and none is looked up. A tree that holds all keywords takes no
further branch; every leaf holds a keyword that no other node has, so branches that would take a
leaf's last one are not tried; and a child uses each of its foreign keys once, since a tuple refers
to one parent.
"""

from __future__ import annotations

import json
from collections import Counter
from collections.abc import Iterable
from dataclasses import dataclass
from functools import cached_property

from keyweave.plans.schema_graph import SchemaGraph

Node = tuple[str, int]  # (relation, keyword mask)
Edge = tuple[int, int, str]  # (child position, parent position, child's foreign-key column)


@dataclass(frozen=True)
class Network:
    """A join tree over keyword-restricted relations. Positions are in canonical order once ``canonical`` was applied."""

    nodes: tuple[Node, ...]
    edges: tuple[Edge, ...]

    @property
    def size(self) -> int:
        return len(self.nodes)

    @cached_property
    def adjacent(self) -> list[list[tuple[int, str, bool]]]:
        """For each position: (other position, column, is this position the child)."""
        out: list[list[tuple[int, str, bool]]] = [[] for _ in self.nodes]
        for child, parent, column in self.edges:
            out[child].append((parent, column, True))
            out[parent].append((child, column, False))
        return out

    @cached_property
    def form(self) -> tuple[str, tuple[int, ...]]:
        """(canonical key, positions in canonical order): the least encoding over the tree's centres."""
        n = len(self.nodes)
        degree = [len(a) for a in self.adjacent]
        layer = [i for i in range(n) if degree[i] <= 1]
        left = n
        while left > 2:
            left -= len(layer)
            following = []
            for i in layer:
                for j, _, _ in self.adjacent[i]:
                    degree[j] -= 1
                    if degree[j] == 1:
                        following.append(j)
                degree[i] = 0
            layer = following
        return min(self._encode(c, -1, "") for c in layer)

    def _encode(self, at: int, above: int, via: str) -> tuple[str, tuple[int, ...]]:
        below = sorted(self._encode(j, at, f"{'^' if child else 'v'}{column}") for j, column, child in self.adjacent[at] if j != above)
        rel, mask = self.nodes[at]
        return f"({via}{rel}{{{mask}}}" + "".join(b[0] for b in below) + ")", (at, *(x for b in below for x in b[1]))

    @property
    def key(self) -> str:
        return self.form[0]

    def canonical(self) -> "Network":
        return self.part(self.form[1])

    def part(self, positions: Iterable[int]) -> "Network":
        """The tree over some positions, renumbered in the given order."""
        positions = tuple(positions)
        new = {p: i for i, p in enumerate(positions)}
        return Network(tuple(self.nodes[p] for p in positions), tuple(sorted((new[c], new[p], f) for c, p, f in self.edges if c in new and p in new)))

    def union_mask(self) -> int:
        out = 0
        for _, mask in self.nodes:
            out |= mask
        return out

    def is_minimal(self, m: int) -> bool:
        """All keywords, and each leaf holds one that no other node has."""
        if self.union_mask() != (1 << m) - 1:
            return False
        return self.size == 1 or all(len(a) > 1 or _private(self.nodes, i) for i, a in enumerate(self.adjacent))

    def to_json(self) -> str:
        return json.dumps([self.nodes, self.edges])

    @classmethod
    def from_json(cls, text: str) -> "Network":
        nodes, edges = json.loads(text)
        return cls(tuple((r, int(k)) for r, k in nodes), tuple((int(c), int(p), f) for c, p, f in edges))


def _private(nodes: tuple[Node, ...], at: int) -> int:
    others = 0
    for i, (_, mask) in enumerate(nodes):
        if i != at:
            others |= mask
    return nodes[at][1] & ~others


@dataclass(frozen=True, slots=True)
class _Rooted:
    """A tree hanging from its node 0: what it holds, and which of its root's foreign keys it uses."""

    nodes: tuple[Node, ...]
    edges: tuple[Edge, ...]
    union: int
    twice: int  # keywords on two nodes or more
    leaves: tuple[int, ...]  # masks of the leaves but for the root
    used: frozenset[str]


def generate_networks(
    graph: SchemaGraph, m: int, t_max: int, label_mode: str = "complete", present: dict[str, set[int]] | None = None, max_networks: int | None = None
) -> list[Network]:
    """Networks of at most ``t_max`` nodes for ``m`` keywords, by size and key.

    label_mode "complete" lets nodes share keywords, "disjoint" places each keyword on one node.
    present: masks with tuples, by relation; other labels are left out (their networks are empty).
    """
    if m < 1 or m > 31 or t_max < 1 or label_mode not in ("complete", "disjoint"):
        raise ValueError("1..31 keywords, t_max of 1 or more, label_mode 'complete' or 'disjoint'")
    full, disjoint = (1 << m) - 1, label_mode == "disjoint"
    masks = {r.name: [k for k in (range(full + 1) if r.text else (0,)) if present is None or k in present.get(r.name, ())] for r in graph.relations}
    rooted: dict[tuple[str, int], list[_Rooted]] = {}
    found: list[Network] = []

    def keep(t: _Rooted) -> None:
        found.append(Network(t.nodes, t.edges).canonical())
        if max_networks and len(found) > max_networks:
            raise OverflowError(f"more than {max_networks} networks")

    def merged(t: _Rooted, branch: tuple[str, bool, _Rooted]) -> _Rooted:
        column, from_child, b = branch
        shift = len(t.nodes)
        link = (0, shift, column) if from_child else (shift, 0, column)
        edges = (*t.edges, link, *((c + shift, p + shift, f) for c, p, f in b.edges))
        leaves = t.leaves + (b.leaves or (b.nodes[0][1],))
        return _Rooted(t.nodes + b.nodes, edges, t.union | b.union, t.twice | b.twice | t.union & b.union, leaves, t.used | {column} if from_child else t.used)

    def grow(relation: str, most: int, largest: int, done) -> None:
        """Call ``done`` for every tree of at most ``most`` nodes rooted at ``relation`` whose branches have at most ``largest``.

        Branches with the same sizes, masks and foreign key are interchangeable, and two of them never
        meet in one tree, so it is such kinds that are combined; kinds come by the keywords they hold.
        """
        kinds: dict[tuple, list[tuple[str, bool, _Rooted]]] = {}
        for edge, other, from_child in graph.neighbours(relation):
            for size in range(1, min(largest, most - 1) + 1):
                for b in rooted[(other, size)]:
                    if (from_child or edge.child_col not in b.used) and (b.leaves or b.nodes[0][1]):
                        kind = (size, b.union, b.twice, tuple(sorted(b.leaves or (b.nodes[0][1],))), edge.child_col if from_child else "")
                        kinds.setdefault(kind, []).append((edge.child_col, from_child, b))
        order = sorted(kinds)
        by_union: dict[int, list[int]] = {}
        for i, k in enumerate(order):
            by_union.setdefault(k[1], []).append(i)

        def extend(chosen: list[int], size: int, union: int, twice: int, leaves: tuple[int, ...], used: tuple[str, ...], start: tuple[str, int]) -> None:
            done(start, [kinds[order[i]] for i in chosen], [order[i][0] for i in chosen], union)
            if union == full or size == most:
                return
            after = chosen[-1] if chosen else -1
            # a new branch must bring a keyword; disjoint labels: nothing but new ones
            fresh = full & ~union
            pools = _submasks(fresh) if disjoint else by_union
            for u in pools:
                if not u & fresh or u not in by_union:
                    continue
                for i in by_union[u]:
                    if i <= after:
                        continue
                    s, _, t, l, f = order[i]
                    if size + s > most or f and f in used:
                        continue
                    both = twice | t | union & u
                    if all(x & ~both for x in leaves) and all(x & ~both for x in l):
                        extend([*chosen, i], size + s, union | u, both, leaves + l, (*used, f) if f else used, start)

        for mask in masks[relation]:
            extend([], 1, mask, 0, (), (), (relation, mask))

    def expand(start: Node, groups: list[list[tuple[str, bool, _Rooted]]]) -> Iterable[_Rooted]:
        trees = [_Rooted((start,), (), start[1], 0, (), frozenset())]
        for g in groups:
            trees = [merged(t, b) for t in trees for b in g]
        return trees

    half = t_max // 2
    for size in range(1, half + 1):
        for r in graph.relations:
            here = rooted.setdefault((r.name, size), [])

            def part(start, groups, sizes, union, here=here, size=size) -> None:
                if 1 + sum(sizes) == size and union != full:
                    here.extend(expand(start, groups))

            grow(r.name, size, size - 1, part)
    for r in graph.relations:
        # trees around one centre: every branch has less than half of the nodes

        def whole(start, groups, sizes, union) -> None:
            n = 1 + sum(sizes)
            if union == full and (n == 1 or len(sizes) > 1 and 2 * max(sizes) < n):
                for t in expand(start, groups):
                    keep(t)

        grow(r.name, t_max, (t_max - 1) // 2, whole)
    for e in graph.edges:
        # trees around a middle edge: two halves
        for size in range(1, half + 1):
            children: dict[int, list[_Rooted]] = {}
            for c in rooted[(e.child, size)]:
                if e.child_col not in c.used:
                    children.setdefault(c.union, []).append(c)
            for p in rooted[(e.parent, size)]:
                for u in _submasks(full & ~p.union, p.union if not disjoint else 0):
                    if u | p.union != full:
                        continue
                    for c in children.get(u, ()):
                        both = p.twice | c.twice | p.union & u
                        ends = (p.leaves if size > 1 else (p.nodes[0][1],)) + (c.leaves if size > 1 else (c.nodes[0][1],))
                        # a root with one branch is no leaf here: the middle edge is its second
                        if all(x & ~both for x in ends):
                            keep(merged(p, (e.child_col, False, c)))
    return sorted(found, key=lambda n: (n.size, n.key))


def _submasks(must: int, may: int = 0) -> Iterable[int]:
    """``may`` = 0: every non-empty part of ``must``; else all of ``must`` with every part of ``may``."""
    if not may:
        part = must
        while part:
            yield part
            part = (part - 1) & must
        return
    part = may
    while True:
        yield must | part
        if not part:
            return
        part = (part - 1) & may


def prune_empty(networks: list[Network], present: dict[str, set[int]]) -> list[Network]:
    """Networks all of whose tuple sets have tuples."""
    return [n for n in networks if all(mask in present.get(rel, ()) for rel, mask in n.nodes)]


def count_by_size(networks: list[Network]) -> dict[int, int]:
    return dict(sorted(Counter(n.size for n in networks).items()))
