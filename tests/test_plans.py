"""Planning without Spark: networks, shared plans, schedules and measures against stated numbers."""

import random

import pytest
from hypothesis import given, settings
from hypothesis import strategies as st

from keyweave import oracle
from keyweave.plans import cost as C
from keyweave.plans import schedule as S
from keyweave.plans.dag import build_plan, order_single, share_score
from keyweave.plans.networks import Network, count_by_size, generate_networks, prune_empty
from keyweave.plans.schema_graph import GRAPHS, FkEdge, Relation, SchemaGraph
from keyweave.plans.phases import simulate
from keyweave.workloads import NINE_BELOW, NINE_COST, NINE_LEVELS, SKEWED_COST, compare, plan_only, simulate_phases

COUNTS = [
    ("documents", 2, 5, "complete", 16), ("documents", 2, 5, "disjoint", 16), ("documents", 2, 7, "disjoint", 40), ("documents", 3, 5, "disjoint", 74), ("documents", 3, 5, "complete", 206),
    ("commerce", 2, 3, "complete", 40), ("commerce", 2, 4, "complete", 64), ("commerce", 2, 5, "complete", 114), ("commerce", 3, 3, "disjoint", 157), ("commerce", 3, 3, "complete", 409),
    ("commerce", 3, 4, "disjoint", 396), ("commerce", 3, 4, "complete", 1272), ("commerce-slim", 2, 5, "complete", 45), ("commerce-slim", 3, 4, "complete", 259), ("commerce-slim", 3, 4, "disjoint", 106),
]


@pytest.mark.parametrize("graph,m,t_max,mode,n", COUNTS)
def test_network_counts(graph, m, t_max, mode, n):
    nets = generate_networks(GRAPHS[graph](), m, t_max, mode)
    assert len(nets) == n and len({x.key for x in nets}) == n
    assert all(x.is_minimal(m) and x.size <= t_max for x in nets)


@pytest.mark.parametrize("graph,m,t_max", [("documents", 2, 5), ("documents", 3, 5), ("commerce", 2, 4), ("commerce", 3, 3)])
def test_second_generator_agrees(graph, m, t_max):
    mine = {n.key for n in generate_networks(GRAPHS[graph](), m, t_max)}
    other = {Network(tuple(nodes), tuple(edges)).key for nodes, edges in oracle.trees(graph, m, t_max)}
    assert mine == other


def test_sizes_and_pruning():
    nets = generate_networks(GRAPHS["documents"](), 2, 5)
    assert count_by_size(nets) == {1: 2, 3: 4, 5: 10}
    assert prune_empty(nets, {"documents": {3}}) == [n for n in nets if n.size == 1 and n.nodes[0] == ("documents", 3)]
    assert generate_networks(GRAPHS["documents"](), 1, 1) and all(n.size == 1 for n in generate_networks(GRAPHS["documents"](), 1, 5))


def test_bad_arguments():
    g = GRAPHS["documents"]()
    for bad in ((0, 3), (32, 3), (2, 0)):
        with pytest.raises(ValueError):
            generate_networks(g, *bad)
    with pytest.raises(ValueError):
        generate_networks(g, 2, 2, "other")
    with pytest.raises(ValueError):
        SchemaGraph("x", (Relation("a", "id"),), (FkEdge("a", "b", "c"),))
    with pytest.raises(OverflowError):
        generate_networks(GRAPHS["commerce"](), 3, 4, max_networks=10)


def test_canonical_form_ignores_order():
    net = Network((("documents", 1), ("doclink", 0), ("documents", 2)), ((1, 0, "prev_doc"), (1, 2, "next_doc")))
    turned = Network((("doclink", 0), ("documents", 2), ("documents", 1)), ((0, 2, "prev_doc"), (0, 1, "next_doc")))
    swapped = Network((("documents", 1), ("doclink", 0), ("documents", 2)), ((1, 2, "prev_doc"), (1, 0, "next_doc")))
    assert net.key == turned.key != swapped.key
    assert Network.from_json(net.to_json()) == net


def test_shared_plan():
    nets = generate_networks(GRAPHS["documents"](), 3, 5)
    dag, plain = build_plan(nets), build_plan(nets, share=False)
    assert plain.joins() == sum(n.size - 1 for n in nets) > dag.joins()
    for plan in (dag, plain):
        assert all(plan.nodes[plan.roots[i]].expression.key == n.key for i, n in enumerate(nets))
        for n in plan.nodes.values():
            assert plan.level[n.id] == 1 + max((plan.level[c] for c in n.children), default=0)
            assert sorted(n.places[0] + n.places[1]) == (list(range(n.expression.size)) if n.is_join else [])
    assert set(dag.restrict([0, 3]).nodes) == dag.closure(0) | dag.closure(3)
    assert share_score(4, 100) < share_score(8, 100) and share_score(4, 100) > share_score(4, 10_000) and share_score(3, 0) > 0
    order = order_single(nets[-1], lambda e: float(e.size))
    assert len(order) == nets[-1].size - 1


# -- the hand-checked graph: three left by three right networks -------------------------------------

COST = {"A1": 90, "P1": 110, "A2": 60, "P2": 120, "A1W": 40, "P1c": 25, "P1d": 35, "WA2": 200, "cP2": 30, "dP2": 20, "L1": 70, "L2": 50, "L3": 60}
BELOW = {"A1W": ["A1"], "P1c": ["P1"], "P1d": ["P1"], "WA2": ["A2"], "cP2": ["P2"], "dP2": ["P2"], "L1": ["A1W"], "L2": ["P1c"], "L3": ["P1d"]}
for _i in (1, 2, 3):
    for _j, _r in ((1, "WA2"), (2, "cP2"), (3, "dP2")):
        COST[f"c{3 * (_i - 1) + _j}"] = 10 * _i + _j
        BELOW[f"c{3 * (_i - 1) + _j}"] = [f"L{_i}", _r]


def below(v):
    return frozenset({v}).union(*(below(x) for x in BELOW.get(v, [])))


@pytest.fixture
def nine():
    return S.Closures({f"c{i}": below(f"c{i}") for i in range(1, 10)}, COST)


def test_nine_networks(nine):
    assert sum(COST.values()) == 1108
    assert list(nine.standalone().values()) == [471, 362, 353, 466, 357, 348, 496, 387, 378]
    by_cost = S.networks_by_cost(nine, 3)
    assert by_cost.lanes == [["c7", "c2", "c6"], ["c1", "c9", "c5"], ["c4", "c8", "c3"]] and by_cost.loads == [1206] * 3
    assert nine.lane_costs(by_cost) == [976] * 3
    shared = S.networks_by_sharing(nine, 3)
    assert nine.lane_costs(shared) == shared.loads == [592, 666, 560]
    assert C.redundant_cost(shared.loads, 1108) == 710
    assert all(S.networks_by_sharing(nine, 3, slack).lanes[k] for slack in (0.25, 0.5, 2.0) for k in range(3)), "no lane may stay empty"
    assert C.intra_sharing(nine, shared) == [sum(nine.standalone()[n] for n in lane) - c for lane, c in zip(shared.lanes, shared.loads)]


def test_nine_networks_best_is_reached(nine):
    """The sharing schedule equals the best of all assignments of nine networks to three lanes."""
    from itertools import product

    names = sorted(nine.of)
    best = min(max(nine.total(set().union(*(nine.of[n] for n, l in zip(names, lanes) if l == k)) if k in lanes else ()) for k in range(3)) for lanes in product(range(3), repeat=9) if lanes[0] == 0)
    assert best == 666


def test_nine_networks_phases():
    levels = [["A1", "P1", "A2", "P2"], ["A1W", "P1c", "P1d", "WA2", "cP2", "dP2"], ["L1", "L2", "L3"], [f"c{i}" for i in range(1, 10)]]
    phases = [S.phase({k: COST[k] for k in l}, 3) for l in levels]
    assert [sorted(p.loads) for p in phases] == [[110, 120, 150], [65, 85, 200], [50, 60, 70], [65, 66, 67]]
    assert C.makespan(phases) == 487
    assert sum(sum(p.loads) for p in phases) == 1108
    for l in levels:
        assert S.split_two_mean({k: COST[k] for k in l}, 3)[1] == 0
    carried = [0.0] * 3
    for l in levels:
        carried = S.phase({k: COST[k] for k in l}, 3, carried).loads
    assert max(carried) - min(carried) < 30


def test_dominant_operator_is_halved():
    costs = {"big": 502} | {f"s{i}": 50 for i in range(5)}
    assert S.largest_first(costs, 3).makespan == 502
    pieces, n = S.split_two_mean(costs, 3)
    assert n == 1 and sorted(S.largest_first(pieces, 3).loads) == [250, 251, 251]
    assert sorted(S.largest_first(S.split_two_mean(costs, 3, 8)[0], 3).loads) == [250, 255, 255]


@settings(max_examples=300, deadline=None)
@given(st.lists(st.floats(0.01, 1e6), min_size=1, max_size=40), st.integers(1, 16))
def test_split_bounds(costs, lanes):
    costs = dict(enumerate(costs))
    pieces, n = S.split_two_mean(costs, lanes)
    mean = sum(costs.values()) / lanes
    assert n <= lanes - 1
    assert sum(pieces.values()) == pytest.approx(sum(costs.values()))
    assert S.largest_first(pieces, lanes).makespan <= 2 * mean * (1 + 1e-9)
    assert S.split_until(costs, lanes)[1] <= lanes - 1
    k_way, _ = S.split_k_way(costs, lanes)
    assert max(k_way.values()) <= mean * (1 + 1e-9)


def test_edges_of_schedules():
    assert S.largest_first({}, 3).makespan == 0
    assert S.largest_first({"a": 0.0, "b": 0.0}, 5).loads == [0.0] * 5
    assert S.split_two_mean({"a": 10.0}, 1)[1] == 0
    one = S.Closures({"n": frozenset({"x"})}, {"x": 1.0})
    assert S.networks_by_sharing(one, 4).makespan == 1


def test_worked_example_identities():
    assert 725 + 737 + 737 == 2199 and 643 + 685 + 685 == 2199 - 186 and 945 + 957 + 957 - 2199 == 660
    assert C.lower_bound(2199, 3) == 733 and round(C.cost_ratio(957, 2199), 3) == 0.435
    assert C.skew_variance(2.0, False) == 24 and C.skew_variance(2.0, True) == 8
    assert C.skew_variance_sampled(1.0, False, 60_000) == pytest.approx(6, rel=0.05)
    assert C.skew_variance_sampled(1.0, True, 60_000) == pytest.approx(2, rel=0.05)


def test_error_growth():
    dag, est = plan_only("documents", 2, 5)
    cost = est.costs()
    node = max(dag.levels()[0], key=lambda i: len(dag.fathers[i]))
    assert C.error_amplification(cost, C.perturb(cost, dag, {node: 0.7}), node) > 1


def test_shape_of_the_comparison():
    """Splitting never loses to whole operators, which do not lose to whole networks; more lanes never cost more."""
    for m, t_max in ((2, 4), (2, 5), (3, 3), (3, 4)):
        dag, est = plan_only("commerce", m, t_max)
        cost = est.costs()
        for lanes in (2, 4, 8, 16):
            by = {r["method"]: r["cost"] for r in compare(dag, cost, lanes)}
            assert by["ideal"] <= by["adaptive"] + 1e-6 and by["adaptive"] <= by["phased"] + 1e-6
            assert by["adaptive"] <= 2 * by["ideal"] * dag.depth
        assert simulate_phases(dag, cost, 1).makespan() == pytest.approx(sum(cost.values()))
        assert sum(simulate_phases(dag, cost, 8, "two_mean").totals()) == pytest.approx(sum(cost.values()))


def test_sharing_scheduler_scales_below_square():
    """Queue operations grow about linearly: many synthetic networks are placed quickly."""
    import time

    rng = random.Random(5)
    q = 20_000
    cost = {i: rng.random() for i in range(q // 4)}
    closure = {n: frozenset(rng.sample(range(q // 4), 5)) for n in range(q)}
    began = time.perf_counter()
    plan = S.networks_by_sharing(S.Closures(closure, cost), 8)
    assert sum(map(len, plan.lanes)) == q and time.perf_counter() - began < 20


def test_selectivity_classes():
    assert [C.selectivity_class(s, 0.5) for s in (0.0, 0.05, 0.1, 0.11, 0.45, 0.5)] == [1, 1, 1, 2, 5, 5]
    assert C.q_error(10, 100) == C.q_error(100, 10) == 10 and C.q_error(0, 0) == 1


def test_forty_thousand_networks_are_planned_quickly():
    """Enumeration, shared plan and placement, all below quadratic: a doubling of networks takes far less than four times as long."""
    import time

    seconds = []
    for m, t_max, n in ((4, 5, 6609), (4, 6, 17717)):
        began = time.perf_counter()
        dag, est = plan_only("commerce", m, t_max)
        plan = S.networks_by_sharing(S.Closures(dag.closures(), est.costs()), 8)
        seconds.append(time.perf_counter() - began)
        assert len(dag.networks) == sum(map(len, plan.lanes)) == n
    assert seconds[1] < 60 and seconds[1] / seconds[0] < (17717 / 6609) ** 1.6


def test_split_copies_every_operator_above():
    """The dominant join is split once; of the nine networks the three above it get a copy each."""
    p = simulate(NINE_LEVELS, NINE_BELOW, SKEWED_COST, 3, split_rule="two_mean")
    assert p.splits == [0, 1, 0, 0] and p.added == [0, 1, 0, 3]
    assert sorted(p.schedules[1].loads) == [250, 251, 251]
    assert {i for i in NINE_LEVELS[3] if len(p.copies[i]) == 2} == {"c1", "c4", "c7"}
    assert sum(p.totals()) == sum(SKEWED_COST.values())
    costly = simulate(NINE_LEVELS, NINE_BELOW, SKEWED_COST, 3, split_rule="two_mean", overhead=8.0)
    assert sorted(costly.schedules[1].loads) == [250, 255, 255]
    eager = simulate(NINE_LEVELS, NINE_BELOW, SKEWED_COST, 3, split_rule="two_mean", merge="eager")
    assert sum(eager.added) == 0 and eager.rows_merged > 0
    whole = simulate(NINE_LEVELS, NINE_BELOW, SKEWED_COST, 3, always_split=True)
    assert whole.makespan() == pytest.approx(sum(SKEWED_COST.values()) / 3)
    with pytest.raises(ValueError):
        simulate(NINE_LEVELS, NINE_BELOW, SKEWED_COST, 3, merge="other")


def test_phases_see_real_costs_and_networks_do_not():
    true = {v: c * (5.0 if v in ("A1", "A1W", "L1", "c1", "c2", "c3") else 1.0) for v, c in NINE_COST.items()}
    blind = simulate(NINE_LEVELS, NINE_BELOW, NINE_COST, 3, actual=true)
    seeing = simulate(NINE_LEVELS, NINE_BELOW, NINE_COST, 3, actual=true, reestimate=true.__getitem__)
    assert sum(blind.totals()) == pytest.approx(sum(true.values())) == pytest.approx(sum(seeing.totals()))
    assert seeing.makespan() <= blind.makespan()


def test_measures_of_the_comparison():
    dag, est = plan_only("documents", 3, 5)
    rows = {r["method"]: r for r in compare(dag, est.costs(), 4)}
    assert rows["by_sharing"]["intra"] > 0 and rows["by_cost"]["redundant"] > 0 and rows["isolated"]["cost"] >= rows["by_cost"]["cost"]
    assert rows["adaptive"]["approx"] <= 2 * dag.depth and rows["ideal"]["approx"] == pytest.approx(1.0)
    assert rows["full_split"]["splits"] > 0 and rows["full_split"]["copies"] == 0
