"""Join-based matchers: the families that the decomposed matcher is compared with.

All are natural joins over columns m<u>. Two images of one label are kept apart as soon as both are there. They differ
in the base relation (an edge, a star, a star of two edges, a clique or star), or extend by a vertex each round, or list
the core and keep other vertices' images as sets, or deal the whole search space out in one round.
"""

from __future__ import annotations

import itertools
import math

from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from motifspark.plans.pattern import QueryGraph
from motifspark.plans.planner import make_plan

from .graph import LabelledGraph
from .search import Steps, edge_kinds, with_cells


def _columns(df: DataFrame) -> list[int]:
    return [int(c[1:]) for c in df.columns if c[0] == "m"]


def _distinct_images(df: DataFrame, q: QueryGraph, new: set[int]) -> DataFrame:
    for a, b in itertools.combinations(_columns(df), 2):
        if q.labels[a] == q.labels[b] and (a in new or b in new):
            df = df.filter(F.col(f"m{a}") != F.col(f"m{b}"))
    return df


def join(left: DataFrame | None, right: DataFrame, q: QueryGraph) -> DataFrame:
    """The natural join, with images kept apart."""
    if left is None:
        return _distinct_images(right, q, set(_columns(right)))
    shared = sorted(set(left.columns) & set(right.columns))
    if not shared:
        raise ValueError("the units share no vertex: their order would need a Cartesian product")
    old = set(_columns(left))
    return _distinct_images(left.join(right, shared), q, set(_columns(right)) - old)


def relation(g: LabelledGraph, q: QueryGraph, a: int, b: int) -> DataFrame:
    return g.relation(q, a, b, f"m{a}", f"m{b}")


def _result(df: DataFrame, q: QueryGraph) -> DataFrame:
    return df.select(*(f"m{u}" for u in range(q.size)))


def single(g: LabelledGraph, q: QueryGraph) -> DataFrame:
    return g.vertices.filter(F.col("label") == q.labels[0]).select(F.col("vid").alias("m0"))


def connected_edges(q: QueryGraph) -> list[tuple[int, int]]:
    """The edges, each (after the first) touching one before."""
    left, out, seen = list(q.edges), [], set()
    while left:
        e = next(e for e in left if not seen or set(e) & seen)
        left.remove(e)
        out.append(e)
        seen |= set(e)
    return out


def edge_join(g: LabelledGraph, q: QueryGraph) -> DataFrame:
    """One edge relation joined each round."""
    rows = None
    for a, b in dict.fromkeys((min(e), max(e)) for e in connected_edges(q)):
        rows = join(rows, relation(g, q, a, b), q)
    return _result(rows, q)


def stars(q: QueryGraph, most: int | None = None) -> list[tuple[int, list[int]]]:
    """(centre, ends) of stars that cover every edge once: the vertex with most uncovered edges first; at most most ends."""
    left = {(min(e), max(e)) for e in q.edges}
    out: list[tuple[int, list[int]]] = []
    seen: set[int] = set()
    while left:
        touching = {u for e in left for u in e if not seen or set(e) & seen}
        ends_of = {u: sorted(w for e in left if u in e for w in e if w != u) for u in touching}
        centre = max(ends_of, key=lambda u: (u in seen or not seen, len(ends_of[u]), -u))
        ends = ends_of[centre][:most]
        out.append((centre, ends))
        left -= {(min(centre, w), max(centre, w)) for w in ends}
        seen |= {centre, *ends}
    return out


def _star(g: LabelledGraph, q: QueryGraph, centre: int, ends: list[int]) -> DataFrame:
    rows = None
    for w in ends:
        rows = join(rows, relation(g, q, centre, w), q)
    return rows


def star_join(g: LabelledGraph, q: QueryGraph, most: int | None = None) -> DataFrame:
    """Star relations joined; most=2 gives stars of two edges at most."""
    rows = None
    for centre, ends in stars(q, most):
        rows = join(rows, _star(g, q, centre, ends), q)
    return _result(rows, q)


def twin_twig(g: LabelledGraph, q: QueryGraph) -> DataFrame:
    return star_join(g, q, 2)


def clique_units(q: QueryGraph) -> list[tuple[str, list[int]]]:
    """("clique", vertices) of three or more, greedily the largest with uncovered edges, then ("star", [centre, *ends])."""
    left = {(min(e), max(e)) for e in q.edges}
    every = set(left)
    units: list[tuple[str, list[int]]] = []
    while True:
        best: tuple[int, ...] = ()
        for k in range(min(q.size, 6), 2, -1):
            for c in itertools.combinations(range(q.size), k):
                pairs = set(itertools.combinations(c, 2))
                if pairs <= every and len(pairs & left) == len(pairs):
                    best = c
                    break
            if best:
                break
        if not best:
            break
        units.append(("clique", list(best)))
        left -= set(itertools.combinations(best, 2))
    while left:
        ends_of = {u: sorted(w for e in left if u in e for w in e if w != u) for u in {u for e in left for u in e}}
        centre = max(ends_of, key=lambda u: (len(ends_of[u]), -u))
        units.append(("star", [centre, *ends_of[centre]]))
        left -= {(min(centre, w), max(centre, w)) for w in ends_of[centre]}
    ordered, seen = [], set()
    while units:  # each shares a vertex with those before
        u = next(u for u in units if not seen or set(u[1]) & seen)
        units.remove(u)
        ordered.append(u)
        seen |= set(u[1])
    return ordered


def clique_join(g: LabelledGraph, q: QueryGraph) -> DataFrame:
    """Clique relations and stars for what they leave, joined."""
    rows = None
    for kind, us in clique_units(q):
        if kind == "star":
            unit = _star(g, q, us[0], us[1:])
        else:
            unit = None
            for a, b in itertools.combinations(us, 2):
                unit = join(unit, relation(g, q, a, b), q)
        rows = join(rows, unit, q)
    return _result(rows, q)


def vertex_order(q: QueryGraph) -> list[int]:
    order = [max(range(q.size), key=lambda u: (q.degree(u), -u))]
    while len(order) < q.size:
        order.append(max((u for u in range(q.size) if u not in order), key=lambda u: (sum(w in order for w in q.neighbours[u]), q.degree(u), -u)))
    return order


def vertex_extend(g: LabelledGraph, q: QueryGraph) -> DataFrame:
    """One vertex each round: each row takes its images from the shortest of the lists that its mapped neighbours have, and
    keeps those that the other lists have, too."""
    order = vertex_order(q)
    rows = g.vertices.filter(F.col("label") == q.labels[order[0]]).select(F.col("vid").alias(f"m{order[0]}"))
    for i, u in enumerate(order[1:], 1):
        before = [w for w in order[:i] if w in q.neighbours[u]]
        if len(before) == 1:
            rows = join(rows, relation(g, q, before[0], u), q)
            continue
        for w in before:  # how long each list is; a row without one of them ends here
            rows = rows.join(relation(g, q, w, u).groupBy(f"m{w}").agg(F.count("*").alias(f"n{w}")), f"m{w}")
        least = F.least(*(F.col(f"n{w}") for w in before))
        chosen, tested = None, F.lit(False)
        for w in before:
            mine = rows.filter((F.col(f"n{w}") == least) & ~tested).drop(*(f"n{x}" for x in before))
            part = join(mine, relation(g, q, w, u), q)
            for x in before:
                if x != w:
                    part = part.join(relation(g, q, x, u), [f"m{x}", f"m{u}"], "left_semi")
            chosen = part if chosen is None else chosen.unionByName(part)
            tested |= F.col(f"n{w}") == least
        rows = chosen
    return _result(rows, q)


def cover(q: QueryGraph) -> list[int]:
    """A connected set of vertices that touches every edge: the smallest, lowest first (patterns of up to ten vertices)."""
    for k in range(1, q.size + 1):
        for c in itertools.combinations(range(q.size), k):
            s = set(c)
            if all(a in s or b in s for a, b in q.edges):
                reached, todo = {c[0]}, [c[0]]
                while todo:
                    for w in q.neighbours[todo.pop()]:
                        if w in s and w not in reached:
                            reached.add(w)
                            todo.append(w)
                if reached == s:
                    return list(c)
    return list(range(q.size))


def factorised(g: LabelledGraph, q: QueryGraph, expand: bool = True) -> DataFrame:
    """The cover's vertices listed, the others as sets of images c<u> (intersections of neighbour sets); expand lists all."""
    core = cover(q)
    rest = [u for u in range(q.size) if u not in core]
    rows = None
    for a, b in connected_edges(q):
        if a in core and b in core:
            rows = join(rows, relation(g, q, min(a, b), max(a, b)), q)
    if rows is None:
        rows = g.vertices.filter(F.col("label") == q.labels[core[0]]).select(F.col("vid").alias(f"m{core[0]}"))
    elif len(core) > 2 and set(_columns(rows)) != set(core):
        raise ValueError("the cover isn't connected")
    for u in rest:
        for i, w in enumerate(q.neighbours[u]):
            near = relation(g, q, w, u).groupBy(f"m{w}").agg(F.collect_set(f"m{u}").alias("_near"))
            rows = rows.join(near, f"m{w}")
            rows = rows.withColumn(f"c{u}", F.array_intersect(f"c{u}", "_near") if i else F.col("_near")).drop("_near")
        rows = rows.filter(F.size(f"c{u}") > 0)
    if not expand:
        return rows
    for u in rest:
        rows = rows.withColumn(f"m{u}", F.explode(f"c{u}")).drop(f"c{u}")
        rows = _distinct_images(rows, q, {u})
    return _result(rows, q)


def hypercube(g: LabelledGraph, q: QueryGraph, shares: tuple[int, ...] | None = None) -> DataFrame:
    """One round: every vertex has a share of cells along its axis; an edge's rows go to all cells that agree with their two
    hashes, once, and each cell is searched by itself. An embedding has one cell, so nothing is found twice. A cell's rows
    must fit a task: the more there are, the larger the shares have to be."""
    shares = shares or tuple(2 if q.degree(u) > 1 else 1 for u in range(q.size))
    plan = make_plan(q, root=0, order="connected")
    rows, cells = None, math.prod(shares)
    for kind, a, b in edge_kinds(plan):
        part = g.relation(q, a, b, "a", "b")
        cell = F.lit(0)
        for u in range(q.size):
            if u in (a, b):
                x = F.pmod(F.xxhash64("a" if u == a else "b"), F.lit(shares[u])).cast("int")
            else:
                part = part.withColumn(f"x{u}", F.explode(F.sequence(F.lit(0), F.lit(shares[u] - 1))))
                x = F.col(f"x{u}")
            cell = cell * shares[u] + x
        part = part.select(cell.alias("worker"), F.lit(kind).alias("kind"), "a", "b")
        rows = part if rows is None else rows.unionByName(part)
    run, schema = with_cells(Steps.of(plan))
    found = rows.repartitionById(cells, "worker").sortWithinPartitions("worker", "kind").mapInArrow(run, schema)
    return _result(found, q)


METHODS = {"edge_join": edge_join, "star_join": star_join, "twin_twig": twin_twig, "clique_join": clique_join, "vertex_extend": vertex_extend, "factorised": factorised, "hypercube": hypercube}
