"""Mixing sources to target weights by temperature, in DataFrame operations.

A source's share of all tokens, raised to an exponent and normalised, is its weight: 1 keeps the natural mix, 0 makes
all sources equal. The exponent is found by bisection, as the largest that reaches a target entropy, or the smallest
that keeps every source's number of passes within a limit. The weights are then realised under a token budget: a source
is read in passes, each in a new pseudo-random order, until its part of the budget is reached, and the passes are laid
over equal blocks so that each block has every source in proportion to its weight.

Tokens are words plus one for a document's end, so no document counts nothing. The bisection looks at 64 exponents per
job, so the driver sees 64 sums each time, however many sources there are. Running token sums inside a source are taken
in two levels (sums of hash ranges, then inside a range), so a source that holds most rows is spread over many tasks.
"""

from __future__ import annotations

import math
from dataclasses import dataclass

from pyspark.sql import Column, DataFrame, Window
from pyspark.sql import functions as F

from .common import LOWEST, WORD, unused, written

#: Exponents tried in one job of the bisection, and jobs.
FAN, ROUNDS = 64, 4
MASK = (1 << 62) - 1


@dataclass(frozen=True)
class Mix:
    """sources: source, tokens, share, weight, quota (tokens), passes (whole), rest (tokens of the last, partial pass)."""

    exponent: float
    budget: float
    entropy: float
    sources: DataFrame


def text_hash(text) -> Column:
    return F.xxhash64(F.coalesce(text, F.lit("")))


def doc_tokens(docs: DataFrame) -> DataFrame:
    """doc_id, source (null becomes "<null>"), tokens and k (a hash of the text) of each row."""
    words = F.regexp_count(F.coalesce(F.col("text"), F.lit("")), F.lit(WORD))
    return docs.select(F.col("doc_id").cast("long").alias("doc_id"), F.coalesce(F.col("source"), F.lit("<null>")).alias("source"), (words + 1).cast("long").alias("tokens"), text_hash(F.col("text")).alias("k"))


def measures(shares: DataFrame, lo: float, hi: float) -> list[tuple[float, float, float, float, float]]:
    """(exponent, sum of powers, entropy in nats, largest and smallest weight over share) for FAN exponents in lo..hi."""
    step = (hi - lo) / (FAN - 1)
    p = F.pow("share", F.col("a"))
    rows = (
        shares.select("share", F.explode(F.transform(F.sequence(F.lit(0), F.lit(FAN - 1)), lambda i: F.lit(lo) + i * F.lit(step))).alias("a"))
        .groupBy("a")
        .agg(F.sum(p).alias("z"), F.sum(p * F.log("share")).alias("zl"), F.max(p / F.col("share")).alias("most"), F.min(p / F.col("share")).alias("least"))
        .select("a", "z", (F.log("z") - F.col("a") * F.col("zl") / F.col("z")).alias("h"), (F.col("most") / F.col("z")).alias("most"), (F.col("least") / F.col("z")).alias("least"))
        .orderBy("a")
        .collect()
    )
    return [tuple(r) for r in rows]


def find_mix(tokens: DataFrame, entropy: float | None = None, max_passes: float | None = 2.0, budget: float | None = None) -> Mix | None:
    """Weights for the sources of doc_tokens(); None for an empty table.

    entropy: the share (0..1) of the largest possible entropy to reach; max_passes: how often a source may be read. One
    of them is used, entropy first. budget in tokens; None: the least budget that leaves no document out.
    """
    sums = written(tokens.groupBy("source").agg(F.sum("tokens").alias("tokens"), F.count("*").alias("docs")), "mix-sources")
    total, n, largest = sums.agg(F.sum("tokens"), F.count("*"), F.max("docs")).first()
    if not n:
        return None
    shares = sums.withColumn("share", F.col("tokens") / F.lit(float(total)))

    def spent(m) -> float:
        return float(budget) if budget is not None else total / m[4]

    def fits(m) -> bool:  # holds for small exponents if entropy is asked for, for large ones if passes are limited
        if entropy is not None:
            return m[2] >= entropy * math.log(n) - 1e-12
        return m[3] * spent(m) / total <= max_passes + 1e-9

    lo, hi, best = 0.0, 1.0, None
    for _ in range(ROUNDS):
        grid = measures(shares, lo, hi)
        good = [i for i, m in enumerate(grid) if fits(m)]
        if not good:
            best = grid[0] if entropy is not None else grid[-1]  # out of reach: the nearest there is
            break
        i = max(good) if entropy is not None else min(good)
        best, other = grid[i], grid[min(len(grid) - 1, i + 1) if entropy is not None else max(0, i - 1)]
        if best == other:
            break
        lo, hi = sorted((best[0], other[0]))
    a, z, h, _, _ = best
    b = spent(best)
    passes = F.col("quota") / F.col("tokens")
    sources = (
        shares.withColumn("weight", F.pow("share", F.lit(a)) / F.lit(z))
        .withColumn("quota", F.col("weight") * F.lit(b))
        .withColumn("passes", F.floor(passes + 1e-9))
        .withColumn("rest", F.greatest(F.col("quota") - F.col("passes") * F.col("tokens"), F.lit(0.0)))
        .withColumn("rest", F.when(F.col("rest") < 1e-6 * F.col("tokens"), 0.0).otherwise(F.col("rest")))
    )
    return Mix(a, b, h, written(sources.withColumn("ranges", F.lit(int(largest) // 2_000 + 64)), "mix-weights"))


def order_hash(doc_id, k, copy):
    return F.xxhash64(F.coalesce(doc_id, F.lit(LOWEST)), k, copy.cast("long")).bitwiseAND(F.lit(MASK))


def schedule(tokens: DataFrame, mix: Mix, block_tokens: int = 1 << 20) -> DataFrame:
    """One row for each time that a document is read: doc_id, source, tokens, copy (from 1), block, h (order in a block), and
    k (the hash of its text).

    The last pass of a source ends with the document that reaches its quota. Ties of the order hash go by doc_id, then k.
    Rows equal in these are counted before they are ordered, and follow each other, each a document of its own.
    """
    blocks = max(1, round(mix.budget / block_tokens))
    s = mix.sources.select("source", "quota", "passes", "rest", "ranges", F.col("tokens").alias("of_source"))
    rows = tokens.groupBy("source", "doc_id", "k", "tokens").agg(F.count("*").alias("n")).join(s, "source")
    rows = rows.withColumn("copy", F.explode(F.sequence(F.lit(1), (F.col("passes") + F.when(F.col("rest") > 0, 1).otherwise(0)).cast("int"))))
    rows = rows.filter(F.col("copy") > 0)  # a source without quota: sequence(1, 0) counts down
    rows = rows.withColumn("h", order_hash(F.col("doc_id"), F.col("k"), F.col("copy")))
    rows = rows.withColumn("range", F.floor(F.col("h") / F.lit(float(1 << 62)) * F.col("ranges")).cast("int"))
    key = ["source", "copy", "range"]
    sums = rows.groupBy(key).agg(F.sum(F.col("tokens") * F.col("n")).alias("of_range"))
    ahead = Window.partitionBy("source", "copy").orderBy("range").rowsBetween(Window.unboundedPreceding, -1)
    sums = sums.withColumn("ahead", F.coalesce(F.sum("of_range").over(ahead), F.lit(0))).drop("of_range")
    inside = Window.partitionBy(key).orderBy("h", "doc_id", "k").rowsBetween(Window.unboundedPreceding, -1)
    rows = rows.join(sums, key).withColumn("at", F.col("ahead") + F.coalesce(F.sum(F.col("tokens") * F.col("n")).over(inside), F.lit(0)))
    rows = rows.withColumn("i", F.explode(F.sequence(F.lit(0), (F.col("n") - 1).cast("int")))).withColumn("at", F.col("at") + F.col("i") * F.col("tokens"))
    kept = rows.filter((F.col("copy") <= F.col("passes")) | (F.col("at") < F.col("rest")))
    place = ((F.col("copy") - 1) * F.col("of_source") + F.col("at")) / F.col("quota")
    return kept.select("doc_id", "source", "tokens", F.col("copy").cast("int").alias("copy"), F.least(F.floor(place * blocks), F.lit(blocks - 1)).cast("long").alias("block"), "h", "k")


def mix_plan(docs: DataFrame, block_tokens: int = 1 << 20, **target) -> DataFrame:
    """schedule() of all rows under find_mix(**target). Null texts have no words; an empty table gives no rows."""
    tokens = written(doc_tokens(docs), "mix-tokens")
    mix = find_mix(tokens, **target)
    if mix is None:
        return tokens.select("doc_id", "source", "tokens", F.lit(1).alias("copy"), F.lit(0).cast("long").alias("block"), F.lit(0).cast("long").alias("h"))
    return schedule(tokens, mix, block_tokens).drop("k")


def mixed_documents(docs: DataFrame, **target) -> DataFrame:
    """The rows of docs, each as often as the plan reads it, in docs' own columns.

    The texts aren't shuffled: a source's partial pass is the documents up to its last one, by (order hash, doc_id, text
    hash), so a table of one such key per source decides for each row by itself. Rows equal to that key (one, but for
    repeated rows) are numbered, and as many as the plan reads are taken.
    """
    tokens = written(doc_tokens(docs), "mix-tokens")
    mix = find_mix(tokens, **target)
    if mix is None:
        return docs
    plan = schedule(tokens, mix)
    last = mix.sources.select("source", "passes", (F.col("passes") + 1).alias("copy"))
    key = lambda h, i, k: F.struct(h.alias("h"), F.coalesce(i, F.lit(LOWEST)).alias("i"), k.alias("k"))
    part = plan.join(last, ["source", "copy"]).groupBy("source", key(F.col("h"), F.col("doc_id"), F.col("k")).alias("key")).agg(F.count("*").alias("n"))
    cut = part.groupBy("source").agg(F.max("key").alias("key"), F.max_by("n", "key").alias("n"))
    of, passes, upto, ties, own, times = (unused(docs, n) for n in ("_source", "_passes", "_cut", "_ties", "_own", "_times"))
    rule = written(mix.sources.select("source", "passes").join(cut, "source", "left"), "mix-rule").select(F.col("source").alias(of), F.col("passes").alias(passes), F.col("key").alias(upto), F.col("n").alias(ties))
    named = docs.withColumn(of, F.coalesce("source", F.lit("<null>"))).join(rule, of)
    k, i = text_hash(F.col("text")), F.col("doc_id").cast("long")
    named = named.withColumn(own, F.when(F.col(upto).isNotNull(), key(order_hash(i, k, F.col(passes) + 1), i, k)))
    sure = named.withColumn(times, (F.col(passes) + F.when(F.col(own) < F.col(upto), 1).otherwise(0)).cast("int")).filter(F.col(times) > 0)
    sure = sure.withColumn(times, F.explode(F.sequence(F.lit(1), F.col(times)))).select(*docs.columns)
    # rows at the cut: numbered within each written partition, then over all of a source
    at = unused(docs, "_at")
    tied = written(named.filter(F.col(own) == F.col(upto)).select(*docs.columns, of, ties, F.monotonically_increasing_id().alias(at)), "mix-ties")
    slot = F.shiftright(at, 33)
    counts = tied.groupBy(of, slot.alias(own)).agg(F.count("*").alias(upto))
    counts = counts.withColumn(upto, F.coalesce(F.sum(upto).over(Window.partitionBy(of).orderBy(own).rowsBetween(Window.unboundedPreceding, -1)), F.lit(0)))
    tied = tied.withColumn(own, slot).join(counts, [of, own])
    number = F.col(upto) + F.row_number().over(Window.partitionBy(of, own).orderBy(at))
    taken = tied.withColumn(times, number).filter(F.col(times) <= F.col(ties)).select(*docs.columns)
    return sure.unionByName(taken)
