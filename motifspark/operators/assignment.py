"""Assigning prefixes to workers.

lpt: largest first, each to the least loaded worker. snake: by descending load, workers forwards then backwards.
prefix_sum: by descending load, cut where the running sum passes a worker's share. naive: in turn, loads not looked at.
hybrid: lpt for the heaviest, snake for the rest.

Exact lpt needs one place to decide: the driver sees (id, load) of the heaviest prefixes, at most head of them, and gives
back as many worker ids. If there are more prefixes, the lighter rest is dealt by snake. The others number the prefixes by
sorted ranges, so no task orders them all.
"""

from __future__ import annotations

import heapq

from pyspark.sql import DataFrame, Window
from pyspark.sql import functions as F

from motifspark.common import in_ranges, ranked, written

HEAD = 1_000_000


def numbered(prefixes: DataFrame) -> DataFrame:
    """prefixes with a prefix_id that stays with the row: written once, then read."""
    return written(prefixes.withColumn("prefix_id", F.monotonically_increasing_id()), "numbered")


def lpt(loads: list[tuple[int, int]], workers: int) -> dict[int, int]:
    """{id: worker} of (id, load) pairs, heaviest first; ties by id, workers by number."""
    heap = [(0, w) for w in range(workers)]
    out = {}
    for i, load in sorted(loads, key=lambda x: (-x[1], x[0])):
        total, w = heapq.heappop(heap)
        out[i] = w
        heapq.heappush(heap, (total + load, w))
    return out


def _snake(rows: DataFrame, workers: int, order) -> DataFrame:
    rows = ranked(rows, "_k", *order)
    turn, at = F.floor(F.col("_k") / workers), F.col("_k") % workers
    return rows.withColumn("worker", F.when(turn % 2 == 0, at).otherwise(workers - 1 - at).cast("int")).drop("_k")


def assign_workers(prefixes: DataFrame, workers: int = 30, how: str = "lpt", head: int = HEAD) -> DataFrame:
    """numbered() prefixes with a worker. Order among equal loads is by m. head: how many are dealt by exact lpt."""
    rows = prefixes if "prefix_id" in prefixes.columns else numbered(prefixes)
    order = [F.desc("load"), F.asc("m")]
    if how == "snake":
        return _snake(rows, workers, order)
    if how == "naive":
        return ranked(rows, "_k", F.asc("m")).withColumn("worker", (F.col("_k") % workers).cast("int")).drop("_k")
    if how == "prefix_sum":
        rows = in_ranges(rows, *order).withColumn("_p", F.shiftright("_i", 33))
        sums = rows.groupBy("_p").agg(F.sum("load").alias("_sum"))  # a row for each range
        every = Window.orderBy("_p")
        sums = sums.select("_p", F.coalesce(F.sum("_sum").over(every.rowsBetween(Window.unboundedPreceding, -1)), F.lit(0)).alias("_first"), F.sum("_sum").over(every.rowsBetween(Window.unboundedPreceding, Window.unboundedFollowing)).alias("_total"))
        before = F.coalesce(F.sum("load").over(Window.partitionBy("_p").orderBy("_i").rowsBetween(Window.unboundedPreceding, -1)), F.lit(0))
        rows = rows.withColumn("_here", before).join(F.broadcast(sums), "_p")
        ahead = F.col("_first") + F.col("_here")
        return rows.withColumn("worker", F.least(F.floor(ahead * workers / F.greatest("_total", F.lit(1))), F.lit(workers - 1)).cast("int")).drop("_p", "_i", "_here", "_first", "_total")
    if how not in ("lpt", "hybrid"):
        raise ValueError(f"unknown assignment {how}")
    top = rows.orderBy(*order, "prefix_id").limit(head).select("prefix_id", F.col("load").cast("decimal(38,0)").alias("load")).toArrow()
    ids, sizes = (top.column(c).to_pylist() for c in ("prefix_id", "load"))  # at most head rows of two numbers
    # ids follow the order of (load, m), so that ties don't depend on how rows lie
    place = lpt([(k, int(x)) for k, x in enumerate(sizes)], workers)
    chosen = F.broadcast(rows.sparkSession.createDataFrame([(i, place[k]) for k, i in enumerate(ids)], "prefix_id long, worker int"))
    if len(ids) < head:
        return rows.join(chosen, "prefix_id")
    return rows.join(chosen, "prefix_id").unionByName(_snake(rows.join(chosen, "prefix_id", "left_anti"), workers, order))


def worker_loads(assigned: DataFrame, workers: int) -> DataFrame:
    """worker, load, subtasks for every worker, idle ones too."""
    sums = assigned.groupBy("worker").agg(F.sum("load").cast("long").alias("load"), F.count("*").alias("subtasks"))
    every = assigned.sparkSession.range(workers).select(F.col("id").cast("int").alias("worker"))
    return every.join(sums, "worker", "left").select("worker", F.coalesce("load", F.lit(0)).cast("long").alias("load"), F.coalesce("subtasks", F.lit(0)).cast("long").alias("subtasks"))


def balance(assigned: DataFrame, workers: int) -> DataFrame:
    """workers, subtasks, total_load, most, least, idle: one row."""
    return worker_loads(assigned, workers).agg(
        F.count("*").alias("workers"), F.sum("subtasks").alias("subtasks"), F.sum("load").alias("total_load"), F.max("load").alias("most"), F.min("load").alias("least"), F.count(F.when(F.col("subtasks") == 0, 1)).alias("idle")
    )
