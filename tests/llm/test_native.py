"""Sharding, fingerprints, mixing: against brute force, and on nulls, repeats, empty tables and extra columns."""

import hashlib
import re
import zlib
from collections import Counter

import pytest
from pyspark.sql import functions as F

from motifspark.llm import fingerprints as fp
from motifspark.llm.mixing import doc_tokens, find_mix, mix_plan, mixed_documents
from motifspark.llm.sharding import fill, ring, shard_documents

SCHEMA = "doc_id long, text string, lang string, source string, n_chars long, place string, rank int"
ROWS = [(1, "a b c d e f g", "en", "s0", 13, "x", 1), (2, None, None, None, None, None, None), (3, "", "en", "s0", 0, "x", 1), (None, "null id é", "en", "s1", 9, "x", 1), (5, "a b c d e f g", "en", "s0", 13, "x", 1), (5, "a b c d e f g", "en", "s0", 13, "x", 1), (7, "word " * 3000, "en", "s1", 15000, "x", 1), (8, "é　ü x", "de", "s2", 5, "y", 2)]


@pytest.fixture(scope="module")
def docs(spark):
    return spark.createDataFrame(ROWS, SCHEMA)


@pytest.mark.parametrize("law", ["rows", "bounded", "key"])
def test_shards(spark, docs, law):
    many = docs.unionByName(spark.range(100, 600).select(F.col("id").alias("doc_id"), F.concat(F.lit("t"), F.col("id")).alias("text")), allowMissingColumns=True)
    rows = shard_documents(many, law=law).collect()
    assert len(rows) == 508
    sizes = Counter(r.shard for r in rows)
    for s in sizes:
        assert sorted(r.slot for r in rows if r.shard == s) == list(range(sizes[s]))
    if law == "rows":
        assert max(sizes.values()) - min(sizes.values()) <= 1 and len(sizes) == 8
    if law == "bounded":
        assert max(sizes.values()) <= -(-508 * 1.25 // 8) + 1
    if law == "key":
        assert all(r.grown_shard in (r.shard, 8) for r in rows) and any(r.grown_shard == 8 for r in rows)
    one = next(r for r in rows if r.doc_id == 8)
    assert (one.size, one.text_crc32) == (len("é　ü x".encode()) + 1, zlib.crc32("é　ü x".encode()))
    assert next(r for r in rows if r.doc_id == 2).size == 1


def test_bounded_ring_moves_little():
    """A further shard moves about its own share, with bounds as without."""
    counts = {p: 10 for p in range(4096)}

    def owner(shards):
        cap = [-(-40960 * 5 // (4 * shards))] * shards
        out = {}
        for place, lo, hi, s, _ in fill(counts, ring(shards), cap):
            out |= {(place, k): s for k in range(lo, hi)}
        return out

    a, b = owner(8), owner(9)
    assert len(a) == 40960 and sum(a[k] != b[k] for k in a) < 0.3 * len(a)


def test_empty_tables(docs):
    none = docs.limit(0)
    assert shard_documents(none).count() == 0
    assert fp.fingerprints(none).count() == 0
    assert mix_plan(none).count() == 0 and mixed_documents(none).count() == 0


def shingles(text):
    w = re.findall(r"[^\x20\x09-\x0D]+", text or "")
    return {tuple(w[i : i + 5]) for i in range(len(w) - 4)} if len(w) >= 5 else {tuple(w)} if w else set()


def test_fingerprints(spark, docs):
    rows = fp.fingerprints(docs).collect()
    assert len(rows) == len(ROWS)
    order = sorted(ROWS, key=lambda r: (r[0] is not None, r[0] or 0, r[1] or ""))
    texts = [r[1] or "" for r in order]
    by = {}
    for k, r in enumerate(order):
        n = len(texts[k])
        edited = texts[k][: n - n // 2] + texts[(k + 1) % len(texts)][: n // 2]
        by.setdefault(r[0], set()).add((n, hashlib.sha256(edited.encode()).hexdigest()))
    for r in rows:
        assert (r.n_chars, r.edited_sha256) in by[r.doc_id]
        assert 0 <= r.near_edited <= 1 and 0 <= r.near_next <= 1
        assert r.fingerprint == "" or re.fullmatch("[0-9a-f]{256}", r.fingerprint)
    assert len({r.fingerprint for r in rows if r.n_chars == 13}) == 1


def test_fingerprints_estimate(spark):
    base = [f"w{i}" for i in range(400)]
    rows = [(k, " ".join(base[:k] + [f"x{k}_{i}" for i in range(400 - k)])) for k in range(0, 400, 20)]
    df = spark.createDataFrame(rows, "doc_id long, text string").select("doc_id", fp.fingerprint(F.col("text")).alias("f"))
    whole = spark.createDataFrame([(" ".join(base),)], "t string").select(fp.fingerprint(F.col("t")).alias("g"))
    for r in df.crossJoin(whole).select("doc_id", fp.likeness(F.col("f"), F.col("g")).alias("l")).collect():
        a, b = shingles(rows[r.doc_id // 20][1]), shingles(" ".join(base))
        assert abs(r.l - len(a & b) / len(a | b)) < 0.13


def test_mixing(spark, docs):
    many = docs.unionByName(spark.range(1000).select(F.col("id").alias("doc_id"), F.lit("one two three").alias("text"), F.when(F.col("id") < 700, "s0").when(F.col("id") < 950, "s1").otherwise("s2").alias("source")), allowMissingColumns=True)
    tokens = doc_tokens(many)
    total = {r.source: r.t for r in tokens.groupBy("source").agg(F.sum("tokens").alias("t")).collect()}
    assert total["<null>"] == 1
    mix = find_mix(tokens, max_passes=3.0)
    got = {r.source: r for r in mix.sources.collect()}
    assert abs(sum(r.weight for r in got.values()) - 1) < 1e-9
    assert max(r.quota / r.tokens for r in got.values()) <= 3 + 1e-6 and min(r.quota / r.tokens for r in got.values()) > 1 - 1e-6
    plan = mix_plan(many, max_passes=3.0)
    read = {r.source: r.t for r in plan.groupBy("source").agg(F.sum("tokens").alias("t")).collect()}
    for s, r in got.items():
        longest = 3001 if s == "s1" else 10
        assert r.quota - 1 <= read[s] + 1e-6 and read[s] <= r.quota + longest
    again = {r.source: r.n for r in mixed_documents(many, max_passes=3.0).groupBy("source").agg(F.count("*").alias("n")).collect()}
    assert {k or "<null>": v for k, v in again.items()} == {r.source: r.n for r in plan.groupBy("source").agg(F.count("*").alias("n")).collect()}
    even = find_mix(tokens, entropy=0.95)
    assert even.exponent < 1 and even.entropy >= 0.95 * __import__("math").log(4) - 1e-6


@pytest.mark.parametrize("doc_id", [None, 7])
def test_mixed_documents_follow_the_plan_on_ties(spark, doc_id):
    """Rows without an id, and repeated rows: the documents are the plan's, row for row."""
    rows = [(doc_id, f"t{i % 40} x y", "a") for i in range(300)] + [(i, "one two three " * (i % 7 + 1), "b") for i in range(30)] + [(doc_id, "same", "c")] * 50
    docs = spark.createDataFrame(rows, "doc_id long, text string, source string")
    for target in ({"max_passes": 1.5}, {"max_passes": 2.0}, {"entropy": 0.97, "budget": 700.0}):
        plan = Counter((r.doc_id, r.source, r.tokens) for r in mix_plan(docs, **target).collect())
        read = Counter((r.doc_id, r.source, len(r.text.split()) + 1) for r in mixed_documents(docs, **target).collect())
        assert plan == read


def test_schedule_by_brute_force(spark):
    """Blocks and order from the definition: passes in hash order, the last one up to the quota, laid over equal blocks."""
    rows = [(i, " ".join(["w"] * (i % 13)), f"s{i % 3 if i % 5 else 0}") for i in range(400)] + [(None, "n", "s1")] * 9
    docs = spark.createDataFrame(rows, "doc_id long, text string, source string")
    tokens = doc_tokens(docs)
    mix = find_mix(tokens, max_passes=1.7)
    got = Counter((r.doc_id, r.copy, r.block) for r in mix_plan(docs, max_passes=1.7, block_tokens=100).collect())
    from motifspark.llm.mixing import order_hash

    hashed = tokens.withColumn("copy", F.explode(F.array(F.lit(1), F.lit(2), F.lit(3)))).withColumn("h", order_hash(F.col("doc_id"), F.col("k"), F.col("copy"))).collect()
    want, blocks = Counter(), max(1, round(mix.budget / 100))
    for s in mix.sources.collect():
        for copy in range(1, int(s.passes) + 1 + (s.rest > 0)):
            at = 0
            for r in sorted((r for r in hashed if r.source == s.source and r["copy"] == copy), key=lambda r: (r.h, r.doc_id is not None, r.doc_id or 0, r.k)):
                if copy <= s.passes or at < s.rest:
                    want[r.doc_id, copy, min(blocks - 1, int(((copy - 1) * s.tokens + at) / s.quota * blocks))] += 1
                at += r.tokens
    assert got == want
