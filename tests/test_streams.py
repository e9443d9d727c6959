"""Streams against their batch twins; delta matching against a full recomputation."""

import random
from datetime import datetime

from pyspark.sql import functions as F

from motifspark.plans.pattern import QueryGraph
from motifspark.streaming import windows as W
from tests import reference as R

D = "/root/testdata/sf0.001"


def finished(df, name, mode="complete"):
    q = df.writeStream.format("memory").queryName(name).outputMode(mode).trigger(availableNow=True).start()
    q.awaitTermination(120)
    return df.sparkSession.table(name)


def test_tumbling_and_pairs(spark, tmp_path):
    events = spark.read.parquet(f"{D}/events.parquet")
    events.repartition(3).write.parquet(str(tmp_path / "in"))
    stream = W.event_stream(spark, str(tmp_path / "in"), events.schema)
    got = finished(W.tumbling(stream), "tumbling")
    assert sorted(map(tuple, got.collect())) == sorted(map(tuple, W.tumbling(events).collect()))
    got = finished(W.interval_pairs(stream, W.event_stream(spark, str(tmp_path / "in"), events.schema), 300), "pairs", "append")
    assert sorted(map(tuple, got.collect())) == sorted(map(tuple, W.interval_pairs(events, events, 300).collect()))
    assert W.sliding(events).agg(F.sum("n")).first()[0] == 4 * events.count()


def test_delta_matching(spark, tmp_path):
    labels = {i: i % 3 for i in range(12)}
    edges = [(i, j) for i in range(12) for j in range(i) if (i * j + i) % 3]
    v = spark.createDataFrame(list(labels.items()), "vid long, label int")
    q = QueryGraph((0, 1, 2), ((0, 1), (1, 2), (0, 2)))
    by_batch = {}
    out = lambda df, n: by_batch.update({n: [r.m for r in df.collect()]})
    for k in range(0, len(edges), 20):
        batch = spark.createDataFrame(edges[max(0, k - 3) : k + 20], "src long, dst long")
        W.DeltaMatcher(v, {0: q}, f"file://{tmp_path}/edges", out)(batch, k)
        if k == 20:
            W.DeltaMatcher(v, {0: q}, f"file://{tmp_path}/edges", out)(batch, k)  # sent again, after a restart
    found = [m for ms in by_batch.values() for m in ms]
    want = {"-".join(map(str, e)) for e in R.embeddings(labels, {tuple(sorted(e)) for e in edges}, q)}
    assert len(found) == len(set(found)) and set(found) == want


def test_triangles_are_closed(spark, tmp_path):
    rng = random.Random(3)
    pairs = [tuple(rng.sample(range(14), 2)) for _ in range(70)]
    edges = spark.createDataFrame(pairs + pairs[:5], "src long, dst long")
    edges.repartition(3).write.parquet(str(tmp_path / "e"))
    stream = spark.readStream.schema(edges.schema).option("maxFilesPerTrigger", 1).parquet(str(tmp_path / "e"))
    got = finished(W.close_triangles(stream), "triangles", "update").groupBy("cell").agg(F.max("triangles").alias("n"))
    have = {tuple(sorted(p)) for p in pairs}
    want = sum((a, b) in have and (b, c) in have and (a, c) in have for a in range(14) for b in range(a, 14) for c in range(b, 14))
    assert want > 5 and got.agg(F.sum("n")).first()[0] == want


def test_late_rows_are_counted(spark, tmp_path):
    times = ["2024-01-01 10:00", "2024-01-02 10:00", "2024-01-02 10:01", "2024-01-01 11:00", "2024-01-03 00:00"]
    for k, t in enumerate(times):
        spark.createDataFrame([(k, datetime.fromisoformat(t), "x")], "event_id long, ts timestamp, event_type string").coalesce(1).write.mode("append").parquet(str(tmp_path / "b"))
    stream = spark.readStream.schema("event_id long, ts timestamp, event_type string").option("maxFilesPerTrigger", 1).parquet(str(tmp_path / "b"))
    q = W.tumbling(stream, late="1 hour").writeStream.format("memory").queryName("late").outputMode("append").trigger(availableNow=True).start()
    q.awaitTermination(120)
    assert W.late_rows(q) == 1
