"""Load estimates from the candidate index.

The load of a candidate is the number of ways to map the query tree below it: 1 at a tree's leaf, else the product, over
the children, of the summed loads of its index neighbours. The load of a prefix (images of the first vertices of the
order) is the product, over its vertices and their children not mapped yet, of the same sums. Query edges outside the
tree and repeated vertices are not looked at, so a load is at least the number of embeddings.

One aggregation and one join for each tree edge, deepest first. A candidate that lacks a child has load 0 and is left
out. Modes: bigint (exact; overflow is an error under ANSI mode), decimal (38 digits, saturating) and double.
"""

from __future__ import annotations

from dataclasses import dataclass

from pyspark.sql import Column, DataFrame
from pyspark.sql import functions as F

from motifspark.common import written
from motifspark.plans.planner import Plan

from .index import SMALL, CandidateIndex

TYPES = {"bigint": "bigint", "decimal": "decimal(38,0)", "double": "double"}
_MOST = "9" * 38


def times(a: Column, b: Column, mode: str) -> Column:
    if mode == "decimal":
        return F.coalesce(F.try_multiply(a, b).cast(TYPES[mode]), F.lit(_MOST).cast(TYPES[mode]))
    return a * b


def total_of(column: str, mode: str) -> Column:
    if mode == "decimal":
        return F.coalesce(F.try_sum(column).cast(TYPES[mode]), F.lit(_MOST).cast(TYPES[mode]))
    return F.sum(column).cast(TYPES[mode])


@dataclass
class BranchLoads:
    """branch_load: u, v, load. child_sum: child_u, parent_v, s. edges: by child, (parent_v, child_v, load, s)."""

    plan: Plan
    mode: str
    branch_load: DataFrame
    child_sum: DataFrame
    edges: dict[int, DataFrame]

    def of(self, u: int) -> DataFrame:
        return self.branch_load.filter(F.col("u") == u).select("v", "load")

    def total(self):
        """The sum of the root's loads: a number on the driver."""
        return self.of(self.plan.tree.root).agg(total_of("load", self.mode).alias("t")).first()["t"] or 0


def branch_loads(index: CandidateIndex, mode: str = "bigint") -> BranchLoads:
    plan, kind = index.plan, TYPES[mode]
    lazily = plan.query.size <= SMALL  # small patterns: two writes in all, what lies below computed where it is used
    keep = (lambda df, label: df) if lazily else written
    loads: dict[int, DataFrame] = {}
    sums: dict[int, DataFrame] = {}
    for u in reversed(plan.tree.sequence):
        rows = index.of(u).withColumn("load", F.lit(1).cast(kind))
        for w in plan.tree.children(u):
            below = index.between(u, w).join(loads[w].withColumnRenamed("v", "child_v"), "child_v")
            sums[w] = keep(below.groupBy("parent_v").agg(total_of("load", mode).alias("s")), f"sums-{w}")
            rows = rows.join(sums[w].withColumnRenamed("parent_v", "v"), "v").select("v", times(F.col("load"), F.col("s"), mode).cast(kind).alias("load"))
        loads[u] = keep(rows, f"loads-{u}")
    all_loads = all_sums = None
    for u in plan.tree.sequence:
        part = loads[u].select(F.lit(u).alias("u"), "v", "load")
        all_loads = part if all_loads is None else all_loads.unionByName(part)
        if u in sums:
            part = sums[u].select(F.lit(u).alias("child_u"), "parent_v", "s")
            all_sums = part if all_sums is None else all_sums.unionByName(part)
    if all_sums is None:
        all_sums = all_loads.limit(0).select(F.col("u").alias("child_u"), F.col("v").alias("parent_v"), F.col("load").alias("s"))
    if lazily:
        all_loads, all_sums = written(all_loads, "branch-loads"), written(all_sums, "child-sums")
    edges = {}
    for u in plan.tree.sequence[1:]:
        mine = all_loads.filter(F.col("u") == u).select(F.col("v").alias("child_v"), "load")
        total = all_sums.filter(F.col("child_u") == u).select("parent_v", "s")
        edges[u] = index.between(plan.tree.parent[u], u).join(mine, "child_v").join(total, "parent_v")
    return BranchLoads(plan, mode, all_loads, all_sums, edges)


def prefix_load(prefixes: DataFrame, depth: int, loads: BranchLoads) -> DataFrame:
    """prefixes (columns m<u> of the first depth vertices) with their load, from the definition."""
    plan = loads.plan
    mapped = plan.order[:depth]
    rows = prefixes.withColumn("load", F.lit(1).cast(TYPES[loads.mode]))
    for u in mapped:
        for w in plan.tree.children(u):
            if w not in mapped:
                s = loads.child_sum.filter(F.col("child_u") == w).select(F.col("parent_v").alias(f"m{u}"), "s")
                rows = rows.join(s, f"m{u}", "left").withColumn("load", times(F.col("load"), F.coalesce("s", F.lit(0)), loads.mode).cast(TYPES[loads.mode])).drop("s")
    return rows


def tree_count(loads: BranchLoads) -> DataFrame:
    """n: the number of maps of the tree, which for a tree pattern with all labels different is that of its embeddings."""
    return loads.of(loads.plan.tree.root).agg(F.coalesce(F.sum("load"), F.lit(0)).cast("long").alias("n"))
