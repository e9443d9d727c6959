"""Methods against brute force on random small graphs, worked examples, invariants and edge cases."""

import random

import numpy as np
import pytest
from pyspark.sql import functions as F

from motifspark.operators import baselines, enumeration, filters, loads, measures, resident, search, splitting
from motifspark.operators import matcher as M
from motifspark.operators.assignment import assign_workers, balance, lpt, numbered, worker_loads
from motifspark.operators.batch import contains, match_batch, match_shapes, random_walks, walk_paths, walk_queries
from motifspark.operators.enumeration import enumerate_prefixes
from motifspark.operators.graph import LabelledGraph
from motifspark.operators.index import build_index
from motifspark.plans.pattern import CATALOGUE, QueryGraph
from motifspark.plans.planner import bfs_tree, fewest_rows, make_plan
from motifspark.queries.core import DEMO, TREE8, demo, fixed, tree_demo
from tests import reference as R


def made(spark, n=40, m=140, labels=4, seed=1):
    rng = random.Random(seed)
    lab = {v: rng.randrange(labels) for v in range(n)}
    edges = {tuple(sorted(rng.sample(range(n), 2))) for _ in range(m)}
    v, e = spark.createDataFrame(list(lab.items()), "vid long, label int"), spark.createDataFrame(list(edges), "src long, dst long")
    return lab, edges, LabelledGraph.of(v, e).stored()


@pytest.fixture(scope="module")
def small(spark):
    return made(spark)


def rows(df):
    return sorted(tuple(r) for r in df.collect())


@pytest.mark.parametrize("name", ["triangle", "diamond", "house", "bowtie_tail", "path5"])
def test_decomposed(small, name):
    lab, edges, g = small
    q = CATALOGUE[name]
    q = QueryGraph(tuple(x % 4 for x in q.labels), q.edges)
    want = sorted(R.embeddings(lab, edges, q))
    assert rows(M.match(g, q, workers=5)) == want
    assert rows(M.match(g, q, workers=3, place="tables", assign="snake")) == want
    assert rows(M.match(g, q, mode="join")) == want
    found = M.match(g, q, workers=4, load_model="sampled", with_worker=True)
    assert rows(found.drop("worker")) == want and found.filter("worker not between 0 and 3").count() == 0
    assert M.count_matches(g, q, method="edge_join").first()[0] == len(want)


@pytest.mark.parametrize("method", ["serial", "naive", "backtrack", *baselines.METHODS])
def test_methods_agree(small, method):
    lab, edges, g = small
    for q in (QueryGraph((0, 1, 2, 3, 0), CATALOGUE["house"].edges), QueryGraph((0, 1, 1, 2), CATALOGUE["diamond"].edges)):
        want = sorted(R.embeddings(lab, edges, q))
        assert rows(M.match(g, q, method=method)) == want
        if method in M.WORKED:
            assert rows(M.match(g, q, method=method, place="tables")) == want


@pytest.mark.parametrize("names", [("label",), ("label", "degree", "nlf", "mnd"), ("label", "core"), ("label", "khop"), ("label", "bijection")])
def test_filters_are_sound(small, names):
    lab, edges, g = small
    q = QueryGraph((0, 1, 2, 3, 3), CATALOGUE["bowtie_tail"].edges)
    have = {(r.u, r.v) for r in filters.candidates(g, q, names).collect()}
    for m in R.embeddings(lab, edges, q):
        assert all((u, v) in have for u, v in enumerate(m))
    assert all(lab[v] == q.labels[u] for u, v in have)


def test_core_numbers(small):
    lab, edges, g = small
    left = {v: {a if b == v else b for a, b in edges if v in (a, b)} for v in lab}
    core, k = {}, 0
    while left:
        low = [v for v, ns in left.items() if len(ns) <= k]
        if not low:
            k += 1
            continue
        for v in low:
            core[v] = k
            for w in left.pop(v):
                if w in left:
                    left[w].discard(v)
    assert {r.vid: r.core for r in filters.core_numbers(g).collect()} == core


@pytest.mark.parametrize(("name", "refine"), [("diamond", "none"), ("diamond", "top_down"), ("house", "bottom_up"), ("diamond", "fixpoint"), ("binary_tree7", "none")])
def test_loads_and_splits_match_the_heap(small, name, refine):
    lab, edges, g = small
    q = QueryGraph(tuple(x % 4 for x in CATALOGUE[name].labels), CATALOGUE[name].edges)
    plan = fixed(q)
    index = build_index(g, plan, ("label", "degree"), refine)
    sets = {u: {r.v for r in index.of(u).collect()} for u in range(q.size)}
    twin = R.Small(lab, edges, plan, sets)
    b = loads.branch_loads(index)
    got = {(r.u, r.v): r.load for r in b.branch_load.collect()}
    assert got == {k: x for k, x in twin.load.items() if x}
    want = R.embeddings(lab, edges, q)
    assert b.total() >= len(want)
    for workers in (3, 30):
        found = splitting.split_prefixes(g, b, workers)
        mine = {(tuple((u, v) for u, v in enumerate(r.m) if v is not None), r.load) for r in found.rows().collect()}
        assert mine == twin.split_by_heap(max(1, b.total() // workers))
        assert rows(enumerate_prefixes(found.by_depth, g, b)) == sorted(want)
    for mode in ("decimal", "double") if refine == "none" else ():
        other = {(r.u, r.v): int(r.load) for r in loads.branch_loads(index, mode).branch_load.collect()}
        assert other == got


def test_extension_loads_add_up(small):
    """Before filtering, the loads of a prefix's extensions sum to its own."""
    _, _, g = small
    q = QueryGraph((0, 1, 2, 3, 0), CATALOGUE["path5"].edges)
    plan = fixed(q)
    b = loads.branch_loads(build_index(g, plan, ("label",), "none"))
    one = splitting.roots(b)
    two = splitting.extend(one, 1, g, b)
    assert rows(two.groupBy("m0").agg(F.sum("load"))) == rows(one.select("m0", "load"))
    again = loads.prefix_load(two.drop("load"), 2, b).select(two.columns)
    assert rows(again) == rows(two)


def test_examples(spark):
    assert rows(M.match(demo(spark), DEMO, workers=3)) == [(0, 1, 2, 4), (0, 3, 2, 4)]
    plan = make_plan(DEMO, given=(0, 2, 1, 3))
    index = build_index(demo(spark), plan)
    assert {r.child_v for r in index.neighbours(0, 1, 0).collect()} == {1, 3}
    b = loads.branch_loads(index)
    start = spark.createDataFrame([(0, 2)], "m0 long, m2 long")
    assert rows(enumerate_prefixes({2: start}, demo(spark), b)) == [(0, 1, 2, 4), (0, 3, 2, 4)]
    plan = make_plan(TREE8, given=(0, 2, 1, 3, 4, 5, 6, 7))
    g = tree_demo(spark)
    b = loads.branch_loads(build_index(g, plan, ("label",), "none"))
    assert b.total() == 9
    m = spark.createDataFrame([(0, 2)], "m0 long, m1 long")
    by_first = make_plan(TREE8, given=(0, 1, 2, 3, 4, 5, 6, 7))
    b1 = loads.branch_loads(build_index(g, by_first, ("label",), "none"))
    assert loads.prefix_load(m, 2, b1).first()["load"] == 6
    naive = splitting.split_prefixes(g, b, 3, split_depth=1)
    assert balance(assign_workers(numbered(naive.rows()), 3, "naive"), 3).first()["idle"] == 1
    assert splitting.split_prefixes(g, b, 3).limit == 3
    assert M.match(g, TREE8).count() == 9


def test_edge_cases(spark, small):
    lab, edges, g = small
    none = QueryGraph((0, 99), ((0, 1),))
    assert M.match(g, none).count() == 0 and not M.exists_match(g, none)
    assert M.match(g, QueryGraph((1,), ())).count() == sum(x == 1 for x in lab.values())
    hub = LabelledGraph.of(spark.createDataFrame([(0, 0), (1, 1)], "vid long, label int"), spark.createDataFrame([(0, 1), (1, 0), (0, 0), (0, 1)], "src long, dst long"))
    assert hub.edges.count() == 1
    assert M.match(hub, QueryGraph((0, 1, 1), ((0, 1), (0, 2))), filters=("label",)).count() == 0
    three = LabelledGraph.of(spark.createDataFrame([(i, 0) for i in range(3)], "vid long, label int"), spark.createDataFrame([(0, 1), (1, 2), (0, 2)], "src long, dst long"))
    assert M.match(three, CATALOGUE["same3"]).count() == 6
    assert M.match(three, CATALOGUE["same3"], distinct_subgraphs=True).count() == 1
    q = QueryGraph((0, 1, 2, 3), CATALOGUE["diamond"].edges)
    want = sorted(R.embeddings(lab, edges, q))
    for delta in (0.2, 1, 7, float("inf")):
        assert rows(M.match(g, q, delta=delta, workers=4)) == want
    p = M.prepare(g, q)
    assert splitting.split_prefixes(g, p.loads, 1).rounds == 1
    for k in (1, 2, 3, 4):
        assert rows(M.match(g, q, split_depth=k)) == want
    with pytest.raises(ValueError):
        make_plan(q, given=(0, 3, 1, 2)) and make_plan(CATALOGUE["path5"], given=(0, 2, 1, 3, 4))
    empty = LabelledGraph.of(g.vertices.limit(0), g.edges.limit(0))
    assert M.match(empty, q).count() == 0


def test_induced_twins_validate(small):
    lab, edges, g = small
    q = QueryGraph((0, 1, 2, 3), CATALOGUE["square"].edges)
    have = R.embeddings(lab, edges, q)
    linked = lambda a, b: (min(a, b), max(a, b)) in edges
    assert rows(M.match(g, q, induced=True)) == sorted(m for m in have if not linked(m[0], m[2]) and not linked(m[1], m[3]))
    star = QueryGraph((0, 1, 1, 1), ((0, 1), (0, 2), (0, 3)))
    assert rows(M.match(g, star, merge_twins=True)) == sorted(R.embeddings(lab, edges, star))
    good = M.match(g, star)
    assert {r.n for r in M.faults(good, g, star).collect()} == {0}
    bad = good.withColumn("m2", F.col("m1"))
    assert {r.kind: r.n > 0 for r in M.faults(bad, g, star).collect()}["injectivity"]


def test_assignment(small):
    _, _, g = small
    p = M.prepare(g, QueryGraph((0, 1, 2, 3, 0), CATALOGUE["path5"].edges))
    found = splitting.split_prefixes(g, p.loads, 4)
    base = numbered(found.rows())
    total, n = base.agg(F.sum("load"), F.count("*")).first()
    for how in ("lpt", "snake", "prefix_sum", "naive", "hybrid"):
        a = assign_workers(base, 4, how, head=7 if how == "hybrid" else 1000)
        r = balance(a, 4).first()
        assert (r.total_load, r.subtasks, r.workers) == (total, n, 4)
        assert a.select("prefix_id").distinct().count() == n
        if how == "lpt":
            assert r.most - r.least <= max(found.limit, 1)
    assert lpt([(1, 5), (2, 4), (3, 3), (4, 3)], 2) == {1: 0, 2: 1, 3: 1, 4: 0}
    placed = enumeration.finish_workers(assign_workers(base, 4, "lpt"), g, p.loads, 4)
    assert placed.filter(F.spark_partition_id() != F.col("worker")).count() == 0
    in_units = enumeration.finish_workers(assign_workers(base, 4, "lpt"), g, p.loads, 4, most=40)
    assert rows(in_units) == rows(placed)
    w = M.worker_matches(g, p, assign_workers(base, 4, "lpt"), 4)
    assert w.agg(F.sum("matches")).first()[0] == M.match(g, p.plan.query, method="edge_join").count()
    assert worker_loads(assign_workers(base, 400, "lpt"), 400).count() == 400
    acc = measures.load_accuracy(g, p, found)
    assert acc.filter("load < matches or q_error < 1").count() == 0


def test_batches_and_walks(spark, small):
    lab, edges, g = small
    qs = {i: QueryGraph((i, (i + 1) % 4, 2), ((0, 1), (1, 2), (0, 2))) for i in range(4)} | {8: QueryGraph((0, 1), ((0, 1),))}
    got = {}
    for r in match_batch(g, qs).collect():
        got.setdefault(r.query_id, set()).add(tuple(map(int, r.m.split("-"))))
    for i, q in qs.items():
        assert got.get(i, set()) == R.embeddings(lab, edges, q)
    for rows_ in (match_batch(g, qs, workers=3, place="tables"), match_shapes(g, qs)):
        again = {}
        for r in rows_.collect():
            again.setdefault(r.query_id, set()).add(tuple(map(int, r.m.split("-"))))
        assert again == got
    paths = {}
    for r in sorted(random_walks(g, 5, 25).collect()):
        paths.setdefault(r.walk_id, []).append(r.vid)
    assert walk_paths(g, 5, 25) == walk_paths(g, 5, 25, most=0) == paths
    dense = made(spark, n=30, m=1200, labels=3)
    for (la, ed, graph), size, sparse in (((lab, edges, g), 4, True), (dense, 6, True), (dense, 6, False)):
        found = walk_queries(graph, size, sparse, 5)
        assert found
        for w in found.values():
            degree = 2 * len(w.query.edges) / size
            assert (degree <= 3) == sparse and contains(graph, w)
            assert w.vertices in R.embeddings(la, ed, w.query)


def test_directed_and_edge_labels(spark):
    v = spark.createDataFrame([(i, i % 2) for i in range(6)], "vid long, label int")
    e = spark.createDataFrame([(0, 1, 5), (1, 2, 6), (2, 3, 5), (3, 0, 6), (1, 0, 6)], "src long, dst long, kind int")
    d = LabelledGraph.of(v, e, directed=True)
    for method in ("decomposed", "edge_join", "vertex_extend", "backtrack"):
        assert rows(M.match(d, QueryGraph((0, 1), ((0, 1),), directed=True), method=method)) == [(0, 1), (2, 3)]
        assert rows(M.match(d, QueryGraph((0, 1, 0), ((0, 1), (1, 2)), directed=True), method=method)) == [(0, 1, 2), (2, 3, 0)]
    x = LabelledGraph.of(v, e, edge_label="kind")
    assert rows(M.match(x, QueryGraph((0, 1), ((0, 1),), edge_labels=(5,)), method="edge_join")) == [(0, 1), (2, 3)]
    assert rows(M.match(x, QueryGraph((0, 1), ((0, 1),), edge_labels=(6,)), method="decomposed", filters=("label",))) == [(0, 1), (0, 3), (2, 1)]


def test_plans_avoid_products_and_read_pairs(small):
    _, _, g = small
    q = QueryGraph((0, 1, 2, 3, 0), CATALOGUE["house"].edges)
    for method in ("vertex_extend", "clique_join", "hypercube"):
        text = M.match(g, q, method=method)._jdf.queryExecution().executedPlan().toString()
        assert "CartesianProduct" not in text and "BroadcastNestedLoopJoin" not in text
        assert "EqualTo(src_label" in text
    spark = g.vertices.sparkSession
    before = spark.conf.get("spark.sql.autoBroadcastJoinThreshold")
    spark.conf.set("spark.sql.autoBroadcastJoinThreshold", "-1")
    try:
        for found in (M.work(g, q, place="tables", workers=4).rows(), M.work(g, QueryGraph((0, 1, 2), ((0, 1), (1, 2))), place="memory", workers=4).rows()):
            text = found._jdf.queryExecution().executedPlan().toString().lower()
            last = text[: text.index("passthrough")]  # the plan is printed from its end
            assert last.count("exchange") == 1 and "mapinarrow" in last and "join" not in last
        text = M.match(g, q, method="hypercube")._jdf.queryExecution().executedPlan().toString().lower()
        assert text.count("exchange") == 1
    finally:
        spark.conf.set("spark.sql.autoBroadcastJoinThreshold", before)
    wedge = QueryGraph((0, 1, 2), ((0, 1), (1, 2)))
    assert M.work(g, wedge, "serial").rows().rdd.getNumPartitions() == 1 == M.work(g, wedge, "serial", place="tables").rows().rdd.getNumPartitions()


def test_shapes_of_the_reported_behaviour(small, spark):
    """More labels leave fewer candidates, more vertices more; more workers lower the largest load; splitting balances."""
    q = CATALOGUE["diamond"]
    n = [sum(filters.candidate_counts(filters.candidates(made(spark, labels=x)[2], q)).values()) for x in (4, 8)]
    assert n[0] > n[1]
    m = [sum(filters.candidate_counts(filters.candidates(made(spark, n=k, m=4 * k)[2], q)).values()) for k in (30, 120)]
    assert m[0] < m[1]
    _, _, g = made(spark, n=120, m=900)
    plan = fixed(q)
    b = loads.branch_loads(build_index(g, plan))
    most = [balance(assign_workers(numbered(splitting.split_prefixes(g, b, w).rows()), w), w).first().most for w in (1, 3, 6, 12)]
    assert most == sorted(most, reverse=True) and most[-1] < most[0]
    naive = balance(assign_workers(numbered(splitting.split_prefixes(g, b, 6, split_depth=1).rows()), 6, "naive"), 6).first()
    ours = balance(assign_workers(numbered(splitting.split_prefixes(g, b, 6).rows()), 6), 6).first()
    assert ours.most - ours.least < naive.most - naive.least
    assert bfs_tree(q, 0).root == 0


@pytest.mark.parametrize(("name", "refine"), [("diamond", "none"), ("house", "bottom_up"), ("house", "top_down"), ("diamond", "fixpoint"), ("binary_tree7", "none")])
def test_arrays_and_tables_agree(small, name, refine):
    """Index, loads, splits and assignments are the same in memory and by joins."""
    _, _, g = small
    q = QueryGraph(tuple(x % 4 for x in CATALOGUE[name].labels), CATALOGUE[name].edges)
    for names in (("label", "degree", "nlf"), ("label", "degree")):
        plan = fixed(q)
        index = build_index(g, plan, names, refine)
        b = loads.branch_loads(index)
        r = resident.prepared(g, q, names, refine, given=plan.order, load_mode="bigint")
        assert {u: [x.v for x in index.of(u).orderBy("v").collect()] for u in range(q.size)} == {u: s.tolist() for u, s in r.sets.items()}
        assert rows(index.edges.select("child_u", "parent_v", "child_v")) == sorted((u, *x) for u, ab in r.edges.items() for x in zip(*(y.tolist() for y in ab), strict=True))
        assert rows(b.branch_load) == sorted((u, *x) for u, vl in r.loads.items() for x in zip(*(y.tolist() for y in vl), strict=True))
        assert b.total() == r.total()
    for how in ("lpt", "snake", "prefix_sum", "naive", "hybrid"):
        s = resident.split(r.built(), r, 6)
        images = [tuple(None if v == search.NONE else v for v in m) for m in s.m.tolist()]
        mine = dict(zip(images, zip(s.load.tolist(), resident.assign(s, 6, how, 5).tolist(), strict=True), strict=True))
        other = assign_workers(numbered(splitting.split_prefixes(g, b, 6).rows()), 6, how, head=5 if how == "hybrid" else 1000)
        assert mine == {tuple(x.m): (x.load, x.worker) for x in other.collect()}


def test_small_rooms_cut_blocks(small, monkeypatch):
    lab, edges, g = small
    q = QueryGraph((0, 1, 2, 3, 0), CATALOGUE["house"].edges)
    r = resident.prepared(g, q)
    root = r.plan.tree.root
    want = sorted(R.embeddings(lab, edges, q))
    for room in (1, 5, 1 << 18):
        monkeypatch.setattr(search, "ROOM", room)
        found = [tuple(x) for m in r.built().finish({root: r.sets[root]}, 1) for x in zip(*(m[u].tolist() for u in range(q.size)), strict=True)]
        assert sorted(found) == want


def test_times_and_limits(small):
    lab, edges, g = small
    q = QueryGraph((0, 1, 2, 3, 0), CATALOGUE["house"].edges)
    n = len(R.embeddings(lab, edges, q))
    a, b = measures.timed(g, q, workers=3, repeats=2), measures.timed(g, q, "serial", repeats=1)
    assert a.matches == b.matches == n and a.finite and a.total_ms >= a.enum_ms > 0 and a.worker_max >= a.worker_min >= 0 and a.cpu_ms > 0 and a.speedup(b) > 0
    assert not measures.timed(g, q, "edge_join", repeats=1, limit_s=0.001).finite
    both = measures.over_set(g, {0: q, 1: CATALOGUE["wedge"]}, repeats=1)
    assert both.runs == 2 and both.matches >= n


def test_sparse_large_loads_are_exact(small):
    """Loads beyond 64 bits, in memory."""
    _, _, g = small
    q = QueryGraph((0,) + (1, 2, 3) * 30, tuple((0, i) for i in range(1, 91)))
    r = resident.build(q, make_plan(q, root=0), resident.arcs_of(g, q), resident.start_sets(g, q, resident.arcs_of(g, q), ("label",)), "none")
    assert isinstance(int(r.total()), int) and int(r.total()) > 2**63
    with pytest.raises(OverflowError):
        resident.build(q, make_plan(q, root=0), resident.arcs_of(g, q), resident.start_sets(g, q, resident.arcs_of(g, q), ("label",)), "none", "bigint")


def test_wide_queries_take_images_from_the_fewest(spark, small, monkeypatch):
    """beyond WIDE arcs, joins finish the prefixes, in the order that makes the fewest rows."""
    lab, edges, g = small
    monkeypatch.setattr(resident, "prepared", lambda *a, **b: None)  # too many for arrays
    monkeypatch.setattr(M, "WIDE", 0)
    q = QueryGraph((0, 1, 2, 3), CATALOGUE["square"].edges)
    found = M.match(g, q, workers=3)
    assert "MapInArrow" not in found._jdf.queryExecution().optimizedPlan().toString()  # no worker's search
    assert rows(found) == sorted(R.embeddings(lab, edges, q))


def test_fewest_rows_takes_orders_before_suppliers():
    """customers and suppliers of a nation aren't paired; an order's suppliers are few."""
    plan = fewest_rows(CATALOGUE["local_supply"], {0: 15_000, 1: 25, 2: 1_000, 3: 150_000}, {(0, 1): 15_000, (1, 2): 1_000, (2, 3): 600_000, (0, 3): 150_000})
    assert plan.order == (1, 0, 3, 2) and plan.via[2] == 3


def test_search_takes_images_from_the_fewest():
    """one hub leads to 400 and 400 vertices, each of which has one link to the other side."""
    q = CATALOGUE["triangle"]
    plan = make_plan(q, root=0)
    a, b = np.arange(1, 401), np.arange(401, 801)
    hub = np.zeros(400, np.int64)
    index = search.Index(search.Steps.of(plan), {1: (hub, a), 2: (hub, b)}, {(1, 2): (a, b)})
    row, image = index._step({0: np.zeros(400, int), 1: a}, 2)
    assert sorted(zip(row.tolist(), image.tolist(), strict=True)) == [(k, 401 + k) for k in range(400)]
    search_room, search.ROOM = search.ROOM, 1_000  # 160,000 pairs would be cut, 400 aren't
    try:
        assert not isinstance(index._step({0: np.zeros(400, int), 1: a}, 2), list)
    finally:
        search.ROOM = search_room


def test_trade_of_some_kinds(spark):
    from motifspark.sources import derived

    whole = derived.trade(spark, "/root/testdata/sf0.001")
    part = derived.trade(spark, "/root/testdata/sf0.001", only=((3, 5), (3, 6), (5, 6))).stored()
    for what in ("arcs", "edges"):
        columns = ("src", "dst")
        inside = lambda g: rows(getattr(g, what).select(*columns).filter("src >= 3e12 and dst >= 3e12 and not (src between 4e12 and 4.9e12) and not (dst between 4e12 and 4.9e12)"))  # noqa: E731, B023
        assert inside(whole) == inside(part) == rows(getattr(part, what).select(*columns))
    assert rows(part.vertices) == rows(whole.vertices.filter("label in (3, 5, 6)"))


def test_arcs_of_many_label_pairs(spark):
    """F4 to F7: thousands of label pairs are read without code for each of them, and parts of a set that fit are read together."""
    n = 30
    g = LabelledGraph.of(spark.range(n).selectExpr("id as vid", "cast(id as int) as label"), spark.range(n).selectExpr("id as src").join(spark.range(n).selectExpr("id as dst"), F.expr("src < dst"))).stored()
    star = lambda c: QueryGraph((c, *(x for x in range(n) if x != c)), tuple((0, k) for k in range(1, n)))
    every = tuple(star(c) for c in range(n))
    calls = []
    plain, type(g.arcs).toArrow = type(g.arcs).toArrow, lambda self: calls.append(1) or plain(self)
    try:
        for k, q in enumerate(every):
            found = resident.arcs_of(g, q, most=200, more=every[k:])
            assert {e: (a.tolist(), b.tolist()) for e, (a, b) in found.items()} == {(0, u): ([q.labels[0]], [q.labels[u]]) for u in range(1, n)}
    finally:
        type(g.arcs).toArrow = plain
    assert len(calls) < n / 2


def test_wide_queries_of_few_rows_need_no_index(spark, small, monkeypatch):
    """where joins make fewer rows than an index reads, there is none; otherwise, and with options, there is."""
    lab, edges, g = small
    made = []
    monkeypatch.setattr(resident, "prepared", lambda *a, **b: None)
    monkeypatch.setattr(M, "WIDE", 0)
    monkeypatch.setattr(M, "prepare", lambda *a, real=M.prepare, **b: made.append(a) or real(*a, **b))
    for name in ("square", "triangle", "local_supply"):
        q = QueryGraph(tuple(range(CATALOGUE[name].size)), CATALOGUE[name].edges)
        want = sorted(R.embeddings(lab, edges, q))
        for rows_made, options, indexed in ((0.0, {}, 0), (float("inf"), {}, 1), (0.0, {"refine": "none"}, 1)):
            monkeypatch.setattr(M, "_plain", lambda g, q, real=M.fewest_and_rows, n=rows_made: (real(q, g.label_counts(), M.query_arcs(g, q))[0], n))
            made.clear()
            assert rows(M.match(g, q, workers=3, **options)) == want
            assert len(made) == indexed


def test_estimate_of_local_supply():
    """at 60 times sf0.1, the joins make about as many rows as the query has arcs."""
    from motifspark.plans.planner import fewest_and_rows

    q = CATALOGUE["local_supply"]
    arcs = {(0, 1): 900_000, (1, 2): 60_000, (2, 3): 36_000_000, (0, 3): 9_000_000}
    plan, made = fewest_and_rows(q, {0: 900_000, 1: 25, 2: 60_000, 3: 9_000_000}, arcs)
    assert made <= 2 * sum(arcs.values()) and plan.order[0] == 1


@pytest.mark.parametrize("name", ["qset_100n_hprd", "qset_100n_yeast", "qset_100s_hprd", "qset_100s_yeast"])
def test_whole_sets_at_every_size(spark, small, monkeypatch, name):
    """F4 to F7: a set has 100 patterns out of 300 walks wherever the tables lie, and its SQL has as many."""
    from motifspark.queries import core

    asked = []
    monkeypatch.setattr(core, "graph", lambda *_, **__: small[2])
    monkeypatch.setattr(core, "walk_queries", lambda g, size, sparse, count: asked.append((size, sparse, count)) or {})
    for d in ("/tables/sf0.001", "/tables/sf0.01", "/tables/sf0.1/", "/tables/other"):
        core.QUERIES[name](spark, d)
    assert asked == [(100, "100s" in name, 100)] * 4
    assert "limit 100)" in core.SQL[name] and "from range(300))" in core.SQL[name]


def test_walks_end_with_their_pattern(small):
    """a walk goes no further than its pattern's last vertex, by arrays and by lookups, and settings are put back."""
    g = small[2]
    spark = g.vertices.sparkSession
    key = "spark.sql.parquet.pushdown.inFilterThreshold"
    before, whole = spark.conf.get(key), walk_paths(g, 12, 40)
    for most in (None, 0):
        for w, p in walk_paths(g, 12, 40, most=most, until=6).items():
            assert p == whole[w][: len(p)] and len(set(p[:-1])) < 6
            assert len(set(p)) == 6 or len(p) == 40
    assert spark.conf.get(key) == before


def test_patterns_of_many_arcs_need_no_jobs(small, monkeypatch):
    """the graph of a walk's own vertices is known from the walk, so none is made for each pattern."""
    g = small[2]
    found = walk_queries(g, 6, True, 4)
    assert found
    for w in found.values():
        own = resident.arcs_of(g.induced(g.vertices.filter(F.col("vid").isin(*w.vertices)).select("vid")), w.query)
        assert {e: sorted(zip(*map(list, p))) for e, p in own.items()} == {e: sorted(zip(*map(list, p))) for e, p in w.arcs().items()}
    monkeypatch.setattr(resident, "arcs_of", lambda *_, **__: None)
    monkeypatch.setattr(LabelledGraph, "induced", lambda *_: pytest.fail("a graph is made for a pattern"))
    assert all(contains(g, w) for w in found.values())


@pytest.mark.parametrize("labels", ["mid", "fine"])
def test_labelled_trade_is_dealt_once(spark, labels):
    """edges are written once, each end looked up among its own kind; arcs are those of the graph made the plain way."""
    from motifspark.sources import derived

    d = "/root/testdata/sf0.001"
    g = derived.trade(spark, d, labels=labels)
    assert g._laid and g.edges.count() * 2 == g.arcs.count()
    plain = LabelledGraph(g.vertices, derived.trade(spark, d).edges).arcs
    columns = ["src", "dst", "src_label", "dst_label", "along"]
    assert rows(g.arcs.select(*columns)) == rows(plain.select(*columns))
