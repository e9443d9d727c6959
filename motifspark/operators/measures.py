"""Cost and accuracy measures.

timed() gives a query's total and enumeration time, CPU time and the workers' times; over_set() those of a query set. A
run that passes its time limit is cancelled and counts as infinite.
"""

from __future__ import annotations

import threading
import time
import uuid
from dataclasses import dataclass
from statistics import mean

from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from motifspark.common import written

from .graph import LabelledGraph
from .matcher import WORKED, Prepared, match, work
from .splitting import Prefixes

#: A query set that takes longer counts as infinite.
LIMIT_S = 3 * 3600.0
INF = float("inf")


@dataclass
class Timing:
    """Means over the runs, in milliseconds. cpu_ms: the driver's until the prefixes are dealt, and the workers'. worker_max
    and worker_min: of the workers' time for their prefixes (0 for an idle worker). matches: embeddings."""

    total_ms: float
    enum_ms: float
    cpu_ms: float = 0.0
    worker_max: float = 0.0
    worker_min: float = 0.0
    subtasks: int = 0
    matches: int = 0
    runs: int = 0

    @property
    def finite(self) -> bool:
        return self.total_ms != INF

    def speedup(self, other: Timing) -> float:
        """How many times faster than other, by total time."""
        return other.total_ms / self.total_ms


def consume(df: DataFrame) -> None:
    df.write.format("noop").mode("overwrite").save()


class Deadline:
    """Cancels the jobs of a block that is still running after so many seconds; passed says whether that was so."""

    def __init__(self, spark, limit_s: float):
        self.context, self.tag, self.passed = spark.sparkContext, f"limit-{uuid.uuid4().hex}", False
        self.timer = threading.Timer(min(limit_s, 1e6), self._cancel)
        self.timer.daemon = True

    def _cancel(self) -> None:
        self.passed = True
        self.context.cancelJobsWithTag(self.tag)

    def __enter__(self) -> Deadline:
        self.context.addJobTag(self.tag)
        self.timer.start()
        return self

    def __exit__(self, kind, error, trace) -> bool:
        self.timer.cancel()
        self.context.removeJobTag(self.tag)
        return self.passed and kind is not None  # what a cancelled job raises ends here


def _once(g: LabelledGraph, q, method: str, workers: int, options: dict) -> Timing:
    cpu, began = time.process_time(), time.perf_counter()
    if method not in WORKED:
        n = match(g, q, method, **options).count()
        took = 1000 * (time.perf_counter() - began)
        return Timing(took, took, matches=n, runs=1)
    w = work(g, q, method, workers, **options)
    cpu = 1000 * (time.process_time() - cpu)
    spent = w.spent().groupBy("worker").agg(*(F.sum(c).alias(c) for c in ("subtasks", "matches", "cpu_ms", "wall_ms"))).collect()  # a row for each worker
    done = time.perf_counter()
    walls = [r["wall_ms"] for r in spent] + [0.0] * (w.workers - len(spent))
    return Timing(1000 * (done - began), 1000 * (done - w.times["ready"]), cpu + sum(r["cpu_ms"] for r in spent), max(walls), min(walls), sum(r["subtasks"] for r in spent), sum(r["matches"] for r in spent), 1)


def timed(g: LabelledGraph, q, method: str = "decomposed", repeats: int = 3, limit_s: float = LIMIT_S, workers: int = 30, **options) -> Timing:
    """Mean times of a query over the repeats; infinite if a run passes the limit, which cancels it. Matches are counted in
    the workers."""
    runs = []
    for _ in range(repeats):
        with Deadline(g.vertices.sparkSession, limit_s) as limit:
            runs.append(_once(g, q, method, workers, options))
        if limit.passed:
            return Timing(INF, INF, runs=len(runs))
    first = runs[0]
    middle = {c: mean(getattr(r, c) for r in runs) for c in ("total_ms", "enum_ms", "cpu_ms", "worker_max", "worker_min")}
    return Timing(**middle, subtasks=first.subtasks, matches=first.matches, runs=repeats)


def over_set(g: LabelledGraph, queries: dict, method: str = "decomposed", repeats: int = 3, limit_s: float = LIMIT_S, workers: int = 30, **options) -> Timing:
    """Mean times of a query of the set; infinite if all together pass the limit."""
    found, left = [], limit_s
    for q in queries.values():
        began = time.perf_counter()
        found.append(timed(g, q, method, repeats, left, workers, **options))
        left -= time.perf_counter() - began
        if not found[-1].finite or left <= 0:
            return Timing(INF, INF, runs=len(found))
    middle = {c: mean(getattr(r, c) for r in found) for c in ("total_ms", "enum_ms", "cpu_ms", "worker_max", "worker_min")}
    return Timing(**middle, subtasks=sum(r.subtasks for r in found), matches=sum(r.matches for r in found), runs=len(found))


def load_accuracy(g: LabelledGraph, p: Prepared, prefixes: Prefixes) -> DataFrame:
    """depth, m, load, matches, q_error of every prefix: its estimate and the embeddings that it leads to (at least 1 each)."""
    rows = prefixes.rows().withColumn("id", F.monotonically_increasing_id())
    rows = written(rows, "accuracy")
    order, plan = p.plan.order, p.plan
    grown = None
    for k in range(1, plan.query.size + 1):
        here = rows.filter(F.col("depth") == k).select("id", *(F.get("m", F.lit(u)).alias(f"m{u}") for u in order[:k]))
        grown = here if grown is None else grown.unionByName(here)
        if k < plan.query.size:
            u, par = order[k], plan.tree.parent[order[k]]
            grown = grown.join(p.loads.edges[u].select(F.col("parent_v").alias(f"m{par}"), F.col("child_v").alias(f"m{u}")), f"m{par}")
            for w in plan.clashes(u):
                grown = grown.filter(F.col(f"m{w}") != F.col(f"m{u}"))
            for w in plan.back(u):
                grown = grown.join(g.relation(plan.query, w, u, f"m{w}", f"m{u}"), [f"m{w}", f"m{u}"], "left_semi")
    n = grown.groupBy("id").agg(F.count("*").alias("matches"))
    out = rows.join(n, "id", "left").select("depth", "m", F.col("load").cast("long").alias("load"), F.coalesce("matches", F.lit(0)).alias("matches"))
    a, b = F.greatest("load", F.lit(1)), F.greatest("matches", F.lit(1))
    return out.withColumn("q_error", F.greatest(a / b, b / a))


def sampled_scale(g: LabelledGraph, p: Prepared, prefixes: Prefixes, one_in: int = 10) -> DataFrame:
    """depth, scale: embeddings over load of a fixed tenth (by the sum of the images) of each depth's prefixes."""
    images = F.aggregate("m", F.lit(0).cast("long"), lambda a, x: a + F.coalesce(x, F.lit(0)))
    acc = load_accuracy(g, p, prefixes).filter(images % one_in == 0)
    return acc.groupBy("depth").agg((F.sum("matches") / F.greatest(F.sum("load"), F.lit(1))).alias("scale"))
