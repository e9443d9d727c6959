"""Finishing prefixes: mapping the vertices that are left.

Workers: every worker gets its prefixes and the slice of the index that lies below them, in one partition, and finishes
them there; nothing is exchanged afterwards. A slice follows the prefixes down the tree by semi-joins that keep the
worker's number. Workers whose slice would be too large for a task take it in units, one after the other.

Joins: one join for each vertex, for all workers together; prefixes of each depth come in where their depth is reached.
"""

from __future__ import annotations

import functools

from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from motifspark.common import written
from motifspark.plans.planner import Plan

from .graph import LabelledGraph
from .loads import BranchLoads
from .search import Steps, with_own_index
from .splitting import extend

#: Rows of a unit's slice that a task holds at once (16 bytes each, and as much again while they are sorted).
SLICE = 8_000_000
#: Units that a worker's slice may be cut into.
UNITS = 4096


def images(plan: Plan) -> list[str]:
    return [f"m{u}" for u in range(plan.query.size)]


def enumerate_prefixes(by_depth: dict[int, DataFrame], g: LabelledGraph, loads: BranchLoads, steps: int | None = None) -> DataFrame:
    """Embeddings (m0, m1, ...) of the prefixes, {depth: m<u> of the vertices mapped}, by joins. With steps, each prefix is
    only extended by so many vertices (prefixes must then have one depth, and only mapped vertices are returned)."""
    plan = loads.plan
    n = plan.query.size
    first = min(by_depth)
    last = n if steps is None else min(n, first + steps)
    rows = None
    for k in range(first, last + 1):
        here = by_depth.get(k)
        mapped = [f"m{u}" for u in plan.order[:k]]
        if here is not None:
            here = here.select(*mapped)
            rows = here if rows is None else rows.unionByName(here)
        if k < last:
            rows = extend(rows, k, g, loads)
    return rows.select(*[c for c in images(plan) if c in rows.columns])


def slices(assigned: DataFrame, g: LabelledGraph, loads: BranchLoads, units: int = 1) -> tuple[DataFrame, int]:
    """(worker, unit, kind, a, b, depth, m: index rows and prefixes as search.with_own_index() reads them; the most index
    rows of a unit). assigned: depth, m, worker."""
    plan = loads.plan
    q, order, key = plan.query, plan.order, ["worker", "unit"]
    unit = F.pmod(F.xxhash64(F.transform("m", lambda x: F.coalesce(x, F.lit(-1)))), F.lit(units)).cast("int") if units > 1 else F.lit(0)
    prefixes = assigned.select("worker", unit.alias("unit"), "depth", "m")
    there: dict[int, DataFrame] = {}
    parts, most = [], 0

    def keep(rows: DataFrame, kind: int) -> DataFrame:
        rows = written(rows.select(*key, F.lit(kind).alias("kind"), "a", "b"), "slice")
        parts.append(rows)
        return rows

    for k, u in enumerate(order):
        own = prefixes.filter(F.col("depth") > k).select(*key, F.get("m", F.lit(u)).alias("v"))
        if not k:
            there[u] = own.distinct()
            continue
        edges = loads.edges[u].select(F.col("parent_v").alias("v"), F.col("child_v").alias("b"))
        rows = keep(there[plan.tree.parent[u]].join(edges, "v").withColumnRenamed("v", "a"), u)  # kinds: search.edge_kinds()
        there[u] = rows.select(*key, F.col("b").alias("v")).unionByName(own).distinct()
        for w in plan.back(u):
            pairs = there[w].join(g.relation(q, w, u, "v", "b"), "v").join(there[u].withColumnRenamed("v", "b"), [*key, "b"], "left_semi")
            keep(pairs.withColumnRenamed("v", "a"), q.size * (1 + w) + u)
    rows = prefixes.select(*key, F.lit(q.size * (q.size + 1)).alias("kind"), F.lit(None).cast("long").alias("a"), F.lit(None).cast("long").alias("b"), "depth", "m")
    if parts:
        every = functools.reduce(DataFrame.unionByName, parts)
        most = every.groupBy(*key).agg(F.count("*").alias("n")).agg(F.max("n")).first()[0] or 0
        rows = rows.unionByName(every.withColumns({"depth": F.lit(None).cast("int"), "m": F.lit(None).cast("array<long>")}))
    return rows, most


def finish_workers(assigned: DataFrame, g: LabelledGraph, loads: BranchLoads, workers: int, spent: bool = False, most: int = SLICE) -> DataFrame:
    """worker, m0, m1, ... of all embeddings; or, with spent, what each worker did (search.SPENT).

    The slices are dealt by worker once, sorted inside the partition, and searched there. A worker's slice beyond most rows
    is cut into units by prefix; if that doesn't help (one prefix leads to more), the joins finish what is left to do.
    """
    plan, units = loads.plan, 1
    rows, found = slices(assigned, g, loads)
    while found > most and units < UNITS:
        units = min(UNITS, max(2 * units, -(-found * units // most)))
        rows, found = slices(assigned, g, loads, units)
    if found > most and not spent:
        by_depth = {k: assigned.filter(F.col("depth") == k).select(*(F.get("m", F.lit(u)).alias(f"m{u}") for u in plan.order[:k])) for k in range(1, plan.query.size + 1)}
        return enumerate_prefixes(by_depth, g, loads).select(F.lit(None).cast("int").alias("worker"), *images(plan))
    run, schema = with_own_index(Steps.of(plan), spent)
    placed = rows.repartitionById(workers, "worker").sortWithinPartitions("worker", "unit", "kind")
    return placed.select("worker", "unit", "kind", "a", "b", "depth", "m").mapInArrow(run, schema)
