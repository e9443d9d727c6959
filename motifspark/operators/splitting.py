"""Splitting the search into prefixes of bounded load.

A prefix is split, by mapping one more vertex, as long as its load is over the limit (and it isn't complete). Whether it
is depends on the prefix alone, so all prefixes of one depth are split at once: light ones are put out, heavy ones are
joined to the index. There are at most as many rounds as vertices. A child's load follows from its parent's: divided by
the sum over the mapped vertex's candidates, times the load of the one taken; that division leaves no rest. Decimal loads
may be saturated, so there a child's load is made anew from the definition.
"""

from __future__ import annotations

from dataclasses import dataclass

from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from motifspark.common import written
from motifspark.plans.planner import Plan

from .graph import LabelledGraph
from .loads import TYPES, BranchLoads, prefix_load, times


@dataclass
class Prefixes:
    """by_depth: depth -> m<u> of the vertices mapped, load. limit: the largest load of a prefix that isn't split."""

    plan: Plan
    by_depth: dict[int, DataFrame]
    limit: int
    total: int
    rounds: int
    expanded: dict[int, int]

    def rows(self) -> DataFrame:
        """depth, m (images in vertex order, null where not mapped), load."""
        out = None
        for k, df in self.by_depth.items():
            mapped = self.plan.order[:k]
            m = F.array(*(F.col(f"m{u}") if u in mapped else F.lit(None).cast("long") for u in range(self.plan.query.size)))
            part = df.select(F.lit(k).alias("depth"), m.alias("m"), "load")
            out = part if out is None else out.unionByName(part)
        return out


def extend(prefixes: DataFrame, depth: int, g: LabelledGraph, loads: BranchLoads, hint: str | None = None) -> DataFrame:
    """Prefixes of the given depth with the next vertex mapped: along its tree edge, checked against the other query edges
    to mapped vertices and against images with the same label."""
    plan = loads.plan
    u = plan.order[depth]
    p = plan.tree.parent[u]
    edges = loads.edges[u].select(F.col("parent_v").alias(f"m{p}"), F.col("child_v").alias(f"m{u}"), F.col("load").alias("_below"), "s")
    first = plan.source(u)
    if first == p:
        rows = prefixes.join(edges.hint(hint) if hint else edges, f"m{p}")
    else:  # another query edge leads to fewer images; the tree edge is a test then
        rows = prefixes.join(g.relation(plan.query, first, u, f"m{first}", f"m{u}"), f"m{first}").join(edges, [f"m{p}", f"m{u}"])
    for w in plan.clashes(u):
        rows = rows.filter(F.col(f"m{w}") != F.col(f"m{u}"))
    for w in plan.back(u):
        if w == first:
            continue
        rows = rows.join(g.relation(plan.query, w, u, f"m{w}", f"m{u}"), [f"m{w}", f"m{u}"], "left_semi")
    mapped = [f"m{x}" for x in plan.order[: depth + 1]]
    if "load" in prefixes.columns and loads.mode == "decimal":
        return prefix_load(rows.select(*mapped), depth + 1, loads)
    if "load" in prefixes.columns:
        kind = TYPES[loads.mode]
        share = F.expr("load div s").cast(kind) if loads.mode == "bigint" else (F.col("load") / F.col("s")).cast(kind)
        rows = rows.withColumn("load", times(share, F.col("_below"), loads.mode).cast(kind))
    return rows.select(*mapped, *(["load"] if "load" in prefixes.columns else []))


def split_limit(total, workers: int, delta: float | None = None, delta_factor: float = 1.0) -> int:
    """The largest whole load that isn't split: delta (default: total over workers, times the factor), at least 1."""
    if delta is not None:
        return max(1, int(delta)) if delta != float("inf") else 1 << 62
    if delta_factor == 1.0:
        return max(1, int(total) // workers)
    return max(1, int(int(total) * delta_factor / workers))


def roots(loads: BranchLoads) -> DataFrame:
    r = loads.plan.tree.root
    return loads.of(r).select(F.col("v").alias(f"m{r}"), "load")


def split_prefixes(g: LabelledGraph, loads: BranchLoads, workers: int = 30, delta: float | None = None, delta_factor: float = 1.0, split_depth: int | None = None) -> Prefixes:
    """Prefixes whose load is at most the limit or that are complete; with split_depth, all of that depth."""
    plan = loads.plan
    total = loads.total()
    limit = split_limit(total, workers, delta, delta_factor)
    frontier, out, expanded, depth = roots(loads), {}, {}, 1
    while True:
        if depth == plan.query.size or split_depth == depth:
            out[depth] = frontier
            break
        if split_depth is None:
            out[depth] = frontier.filter(F.col("load") <= limit)
            frontier = frontier.filter(F.col("load") > limit)
            heavy = frontier.count()  # one number for each round
            if not heavy:
                break
            expanded[depth] = heavy
        frontier = written(extend(frontier, depth, g, loads), f"prefixes-{depth + 1}")
        depth += 1
    return Prefixes(plan, out, limit, total, depth, expanded)


def split_stats(prefixes: Prefixes, workers: int) -> DataFrame:
    """subtasks, deepest, limit, total load, largest load: one row."""
    rows = prefixes.rows()
    return rows.agg(F.count("*").alias("subtasks"), F.coalesce(F.max("depth"), F.lit(0)).alias("deepest"), F.coalesce(F.max("load"), F.lit(0)).cast("long").alias("largest")).select(
        F.lit(workers).alias("workers"), "subtasks", "deepest", F.lit(int(prefixes.limit)).cast("long").alias("split_limit"), F.lit(int(prefixes.total)).cast("long").alias("total_load"), "largest"
    )
