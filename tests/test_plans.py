"""Patterns and plans: driver-side objects."""

import pytest

from motifspark.plans.pattern import CATALOGUE, QueryGraph, parse_pattern
from motifspark.plans.planner import Plan, bfs_tree, choose_root, make_plan


def test_pattern_checks():
    with pytest.raises(ValueError):
        QueryGraph((0, 1, 2), ((0, 1),))
    with pytest.raises(ValueError):
        QueryGraph((0, 1), ((0, 1), (1, 0)))
    with pytest.raises(ValueError):
        QueryGraph((0,), ((0, 0),))
    assert QueryGraph((5,), ()).size == 1


def test_parse():
    q = parse_pattern("(a:0)-(b:1), (b)-(c:2), (a)-(c)")
    assert q.labels == (0, 1, 2) and q.edges == ((0, 1), (1, 2), (0, 2)) and not q.directed
    d = parse_pattern("(x:1)->(y:2),(y)-[7]->(z:3)")
    assert d.directed and d.edge_labels == (None, 7)
    with pytest.raises(ValueError):
        parse_pattern("(a)-(b:1)")


def test_parts_and_symmetries():
    q = CATALOGUE["bowtie_tail"]
    assert q.parts == {"core": (0, 1, 2), "forest": (), "leaves": (3, 4)}
    assert q.twins == ((3, 4),) and len(q.automorphisms) == 2
    assert len(CATALOGUE["same3"].automorphisms) == 6
    assert CATALOGUE["clique4"].cores == (3, 3, 3, 3) and CATALOGUE["path5"].cores == (1,) * 5


@pytest.mark.parametrize("name", sorted(CATALOGUE))
@pytest.mark.parametrize("order", ["core_first", "bfs", "connected", "rarest_first"])
def test_orders_are_legal(name, order):
    q = CATALOGUE[name]
    for root in range(q.size):
        plan = make_plan(q, {u: 10 - u for u in range(q.size)}, root=root, order=order)
        assert plan.order[0] == root and sorted(plan.order) == list(range(q.size))


def test_order_core_first_and_root():
    q = CATALOGUE["bowtie_tail"]
    plan = make_plan(q, {0: 5, 1: 3, 2: 9, 3: 1, 4: 1})
    assert set(plan.order[:3]) == {0, 1, 2} and plan.tree.root == 1
    assert choose_root(CATALOGUE["path5"], {0: 1, 1: 10, 2: 10, 3: 10, 4: 10}) == 0
    with pytest.raises(ValueError):
        Plan(q, bfs_tree(q, 0), (0, 3, 1, 2, 4))
    assert bfs_tree(q, 0).other_edges(q) == [(1, 2)]
