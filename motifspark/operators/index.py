"""The candidate index: for each query vertex its candidates, for each tree edge the data edges between candidates.

The passes are semi-joins, one for each query edge, on arcs of one pair of labels. Going down the tree, a candidate must
have a neighbour among the candidates of every query neighbour treated before; going up, among those treated after.
"fixpoint" repeats both until nothing changes. Every pass writes what it keeps, so plans stay small, and only row counts
come to the driver.
"""

from __future__ import annotations

from dataclasses import dataclass

from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from motifspark.common import written
from motifspark.plans.planner import Plan

from .filters import DEFAULT, candidate_counts, candidates
from .graph import LabelledGraph


@dataclass
class CandidateIndex:
    """candidates: u, v. edges: parent_u, child_u, parent_v, child_v."""

    plan: Plan
    candidates: DataFrame
    edges: DataFrame

    def of(self, u: int) -> DataFrame:
        return self.candidates.filter(F.col("u") == u).select("v")

    def between(self, parent: int, child: int) -> DataFrame:
        return self.edges.filter((F.col("parent_u") == parent) & (F.col("child_u") == child)).select("parent_v", "child_v")

    def neighbours(self, u: int, child: int, v: int) -> DataFrame:
        """v's images for child, v being u's image."""
        return self.between(u, child).filter(F.col("parent_v") == v).select("child_v")


def _prune(g: LabelledGraph, plan: Plan, sets: dict[int, DataFrame], u: int, others: list[int], few: set[int]) -> DataFrame:
    rows = sets[u]
    for w in others:
        if u in few and w in few:  # both sets go to the arcs, and no arc is shuffled
            link = g.relation(plan.query, u, w, "v", "w").join(F.broadcast(sets[w].withColumnRenamed("v", "w")), "w", "left_semi")
            rows = link.join(F.broadcast(rows), "v", "left_semi").select("v").distinct()
            continue
        link = g.relation(plan.query, u, w, "v", "w").join(sets[w].withColumnRenamed("v", "w"), "w", "left_semi")
        rows = rows.join(link, "v", "left_semi")
    return rows


#: Candidate sets of up to so many ids (16 MB) are broadcast.
FEW = 1_000_000
#: Patterns up to so many vertices have their passes written as a whole, larger ones vertex by vertex.
SMALL = 6


def _all(sets: dict[int, DataFrame]) -> DataFrame:
    found = None
    for u, rows in sorted(sets.items()):
        rows = rows.select(F.lit(u).alias("u"), "v")
        found = rows if found is None else found.unionByName(rows)
    return found


def build_index(g: LabelledGraph, plan: Plan, filters: tuple[str, ...] = DEFAULT, refine: str = "bottom_up", start: DataFrame | None = None, counts: dict[int, int] | None = None) -> CandidateIndex:
    """The index of a plan. refine: "none" (filters only), "top_down", "bottom_up" (both passes) or "fixpoint"."""
    if refine not in ("none", "top_down", "bottom_up", "fixpoint"):
        raise ValueError(f"unknown refinement {refine}")
    q, seq = plan.query, plan.tree.sequence
    start = written(candidates(g, q, filters) if start is None else start, "candidates")
    sets = {u: start.filter(F.col("u") == u).select("v") for u in range(q.size)}
    # sets only shrink from here, so their first sizes bound what may be broadcast
    counts = candidate_counts(start) if counts is None else counts
    few = {u for u in range(q.size) if counts.get(u, 0) <= FEW}

    def one_pass(down: bool) -> None:
        for i, u in enumerate(seq) if down else reversed(list(enumerate(seq))):
            others = [w for w in (seq[:i] if down else seq[i + 1 :]) if w in q.neighbours[u]]
            if others:
                sets[u] = _prune(g, plan, sets, u, others, few)
                if q.size > SMALL:
                    sets[u] = written(sets[u], f"candidates-{u}")
        if q.size <= SMALL:  # one write for the pass: what a set is made of is computed again for each that it is used in
            rows = written(_all(sets), "candidates-pass")
            sets.update({u: rows.filter(F.col("u") == u).select("v") for u in sets})

    if refine != "none":
        one_pass(True)
    if refine in ("bottom_up", "fixpoint"):
        one_pass(False)
    if refine == "fixpoint":
        size = None
        while True:
            now = [sets[u].count() for u in range(q.size)]
            if now == size:
                break
            size = now
            one_pass(True)
            one_pass(False)
    found = _all(sets)
    edges = None
    for w in seq[1:]:
        p = plan.tree.parent[w]
        side = lambda x, c: F.broadcast(sets[x].withColumnRenamed("v", c)) if x in few else sets[x].withColumnRenamed("v", c)
        rows = g.relation(q, p, w, "parent_v", "child_v").join(side(p, "parent_v"), "parent_v", "left_semi").join(side(w, "child_v"), "child_v", "left_semi")
        rows = rows.select(F.lit(p).alias("parent_u"), F.lit(w).alias("child_u"), "parent_v", "child_v")
        edges = rows if edges is None else edges.unionByName(rows)
    if edges is None:
        edges = found.limit(0).select(F.col("u").alias("parent_u"), F.col("u").alias("child_u"), F.col("v").alias("parent_v"), F.col("v").alias("child_v"))
    return CandidateIndex(plan, found if q.size <= SMALL else written(found, "index-candidates"), written(edges, "index-edges"))


def index_stats(g: LabelledGraph, index: CandidateIndex) -> DataFrame:
    """candidates, index_edges, and the bound of edges times query vertices (a row; edges counted from both ends)."""
    n = index.candidates.agg(F.count("*").alias("candidates"))
    m = index.edges.agg(F.count("*").alias("index_edges"))
    b = g.arcs.agg((F.count("*") * index.plan.query.size).alias("bound"))
    return n.join(m).join(b)  # one row each
