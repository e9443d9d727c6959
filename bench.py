"""Headline timings, as one line of JSON: matching methods on the largest part graph, workers from 1 to 30, query sets by size.

"queries" has seconds, "detail" the measures of the worked runs; a run that passes its time limit is cancelled and is INF
there, as in the paper's plots, and not among the seconds.

BENCH_SF_DIR and BENCH_CPUS choose the tables and the number of cores. Times are the mean of the runs after a first one.
"""

from __future__ import annotations

import json
import os
import sys
import tempfile
import time

from pyspark.sql import SparkSession

WORKERS = (1, 3, 6, 12, 18, 24, 30)
#: Labels of the graph on which numbers of workers are compared.
HARD = 5
#: A query or query set that takes longer is cancelled.
LIMIT_S = 30.0
PATTERNS = 3
SETS = (("human", "part_dense", {"labels": "size"}, (10, 15, 20)), ("hprd", "trade", {"labels": "fine"}, (25, 50, 100)))


def main() -> None:
    sf_dir, cpus = os.environ.get("BENCH_SF_DIR", "/root/testdata/sf0.1"), os.environ.get("BENCH_CPUS", "8")
    spark = (
        SparkSession.builder.master(f"local[{cpus}]")
        .config("spark.sql.shuffle.partitions", cpus)
        .config("spark.driver.memory", "12g")
        .config("spark.ui.enabled", "false")
        .config("spark.ui.showConsoleProgress", "false")
        .config("spark.sql.session.timeZone", "UTC")
        .config("spark.checkpoint.dir", "file://" + tempfile.mkdtemp(prefix="bench-"))
        .getOrCreate()
    )
    spark.sparkContext.setLogLevel("ERROR")
    from motifspark.operators import measures
    from motifspark.operators.batch import walk_queries
    from motifspark.operators.matcher import count_matches, match, work
    from motifspark.plans.pattern import CATALOGUE
    from motifspark.sources.derived import stored

    repeats = int(os.environ.get("BENCH_REPEATS", "1"))
    took: dict[str, float] = {}

    def run(name: str, f) -> None:
        f()
        began = time.perf_counter()
        for _ in range(repeats):
            f()
        took[name] = round((time.perf_counter() - began) / repeats, 3)
        print(name, took[name], file=sys.stderr, flush=True)

    began = time.perf_counter()
    dense = stored(spark, sf_dir, "part_dense")
    took["graph_part_dense"] = round(time.perf_counter() - began, 3)
    thin = stored(spark, sf_dir, "part_thin")
    house, diamond = CATALOGUE["house"], CATALOGUE["diamond"]
    for p, q in (("diamond", diamond), ("house", house)):
        for m in ("decomposed", "serial", "naive"):
            run(f"{m}_{p}", lambda q=q, m=m: measures.consume(match(dense, q, method=m)))
    for m in ("edge_join", "star_join", "twin_twig", "clique_join", "vertex_extend", "factorised", "hypercube"):
        run(f"{m}_house", lambda m=m: measures.consume(match(dense, house, method=m)))
    run("index_and_loads_house", lambda: work(dense, house))
    run("count_star3", lambda: count_matches(dense, CATALOGUE["star3"], method="vertex_extend").collect())
    run("count_bowtie", lambda: count_matches(dense, CATALOGUE["bowtie_tail"], method="vertex_extend").collect())
    run("thin_house", lambda: measures.consume(match(thin, house)))

    # workers: few labels, so that enumeration and not the index takes the time
    few = stored(spark, sf_dir, "part_dense", labels=HARD)
    detail: dict[str, dict] = {}

    def measured(name: str, t) -> None:
        if t.finite:
            took[name] = round(t.total_ms / 1000, 3)
        detail[name] = {c: round(getattr(t, c), 1) if t.finite else "INF" for c in ("total_ms", "enum_ms", "cpu_ms", "worker_max", "worker_min", "subtasks", "matches")}
        print(name, detail[name], file=sys.stderr, flush=True)

    for p, q in (("q4s", diamond), ("q5s", house)):
        measures.timed(few, q, repeats=1, limit_s=LIMIT_S)
        serial = measures.timed(few, q, "serial", repeats, LIMIT_S)
        measured(f"workers_{p}_serial", serial)
        for w in WORKERS:
            t = measures.timed(few, q, "decomposed", repeats, LIMIT_S, w)
            measured(f"workers_{p}_w{w}", t)
            if t.finite and serial.finite:
                detail[f"workers_{p}_w{w}"]["speedup"] = round(t.speedup(serial), 2)

    # query sets by size: the paper's sizes, a few patterns of each
    for name, on, options, sizes in SETS:
        g = stored(spark, sf_dir, on, **options)
        for size in sizes:
            found = {i: w.query for i, w in walk_queries(g, size, True, PATTERNS).items()}
            for m in ("decomposed", "serial"):
                measured(f"set_{name}_{size}s_{m}", measures.over_set(g, found, m, 1, LIMIT_S))
    print(json.dumps({"metric": "total of the headline queries", "value": round(sum(took.values()), 3), "unit": "sec", "queries": took, "sf": os.path.basename(sf_dir), "detail": detail}))
    spark.stop()


if __name__ == "__main__":
    main()
