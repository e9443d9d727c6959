"""Document fingerprints by one-permutation MinHash, in DataFrame operations.

Each shingle of five words is hashed once. The hash's top bits name one of 256 bins, and a bin keeps its smallest hash.
An empty bin takes the value of the first filled bin in its own fixed, random order of all bins (optimal densification),
so that any two texts borrow alike. Four low-order bits of each bin are stored, as one hexadecimal digit. Two unlike
bins agree in four bits by chance once in sixteen; the estimate of the likeness is corrected for that.

All of this is one expression over a row's text: no shuffle, no Python. The next document in order of doc_id is found
without a global sort in one task: the ids are cut into ranges by a sketch of all ids, the first document of each range
is also sent to the range before it, and each range is ordered by itself.
"""

from __future__ import annotations

import json
import random

from pyspark.sql import Column, DataFrame, Window
from pyspark.sql import functions as F

from .common import LOWEST, WORD, let, partitions, quantile_bounds, range_of

BIN_BITS, LOW_BITS, SHINGLE = 8, 4, 5
BINS = 1 << BIN_BITS
#: Bins of the random order that are looked at one by one before all the rest.
FIRST_PROBES = 6


def probe_orders(seed: int = 1) -> list[list[int]]:
    """For each bin, all other bins in a random order."""
    out = []
    for j in range(BINS):
        order = [x for x in range(BINS) if x != j]
        random.Random(f"{seed}/{j}").shuffle(order)
        out.append(order)
    return out


def literal(value, kind: str) -> Column:
    return F.from_json(F.lit(value if isinstance(value, str) else json.dumps(value)), kind)  # folds to one literal


def shingle_hashes(text: Column) -> Column:
    """One 64-bit hash for each run of five words; a text of one to four words is one shingle; none has none."""
    words = F.transform(F.regexp_extract_all(text, F.lit(f"({WORD})"), F.lit(0)), lambda w: F.xxhash64(w))

    def of(h: Column) -> Column:
        five = F.transform(F.sequence(F.lit(0), F.size(h) - SHINGLE), lambda i: F.xxhash64(*[F.get(h, i + k) for k in range(SHINGLE)]))
        few = F.transform(F.filter(F.array(F.xxhash64(h)), lambda _: F.size(h) > 0), lambda x: x)
        return F.when(F.size(h) >= SHINGLE, five).otherwise(few)

    return let(words, of)


def fingerprint(text: Column) -> Column:
    """The packed fingerprint as 256 hexadecimal digits; "" for a text without words, null counting as such."""
    orders = probe_orders()
    first = [literal([o[t] for o in orders], "array<int>") for t in range(FIRST_PROBES)]
    rest = literal([o[FIRST_PROBES:] for o in orders], "array<array<int>>")
    bin_of = lambda x: F.shiftrightunsigned(x, 64 - BIN_BITS).cast("int")

    def least(s: Column) -> Column:  # of the sorted hashes, the first of each bin
        return F.filter(s, lambda x, i: (i == 0) | (bin_of(x) != bin_of(F.get(s, F.greatest(i - 1, F.lit(0))))))

    def by_bin(m: Column) -> Column:
        low = F.map_from_arrays(F.transform(m, bin_of), F.transform(m, lambda x: x.bitwiseAND(F.lit((1 << LOW_BITS) - 1))))
        return let(low, lambda d: F.transform(F.sequence(F.lit(0), F.lit(BINS - 1)), lambda j: F.try_element_at(d, j)))

    def filled(d: Column) -> Column:
        def value(v: Column, j: Column) -> Column:
            others = F.get(F.filter(F.get(rest, j), lambda p: F.get(d, p).isNotNull()), F.lit(0))
            return F.coalesce(v, *[F.get(d, F.get(p, j)) for p in first], F.get(d, others))

        return F.transform(d, value)

    digits = literal(list("0123456789abcdef"), "array<string>")
    text = F.coalesce(text, F.lit(""))
    return let(
        shingle_hashes(text),
        lambda h: F.when(F.size(h) == 0, F.lit("")).otherwise(
            F.array_join(F.transform(let(let(let(F.sort_array(h), least), by_bin), filled), lambda v: F.get(digits, v.cast("int"))), "")
        ),
    )


def likeness(a: Column, b: Column) -> Column:
    """The estimated Jaccard similarity of two fingerprints' shingle sets, 0..1. Two empty ones are alike."""
    chance = 1.0 / (1 << LOW_BITS)
    same = F.size(F.filter(F.zip_with(F.split(a, ""), F.split(b, ""), lambda x, y: x == y), lambda x: x))
    share = (same / F.lit(float(BINS)) - chance) / (1 - chance)
    return F.when((a == "") & (b == ""), 1.0).when((a == "") | (b == ""), 0.0).when(a == b, 1.0).otherwise(F.greatest(share, F.lit(0.0)))


def with_next(docs: DataFrame, carried: list[str], ranges: int | None = None) -> DataFrame:
    """docs (doc_id and the carried columns) with next_<column> for each of these: those of the next row by doc_id.

    The last row's next is the first. Equal ids are ordered by the carried columns; null ids stand first.
    """
    ranges = ranges or partitions(docs.sparkSession)
    docs = docs.withColumn("_id", F.coalesce("doc_id", F.lit(LOWEST)))
    bounds = quantile_bounds(docs, "doc_id", ranges)
    rows = docs.withColumn("_range", range_of(F.col("_id"), bounds))
    heads = sorted((r["_range"], r["_id"]) for r in docs.select("_id", range_of(F.col("_id"), bounds).alias("_range")).groupBy("_range").agg(F.min("_id").alias("_id")).collect())
    if not heads:
        return docs.select("doc_id", *carried, *[F.col(c).alias(f"next_{c}") for c in carried])
    # the first row of each range stands at the end of the range before, too, as a guard
    first, before = [None] * (len(bounds) + 1), [0] * (len(bounds) + 1)
    for k, (r, i) in enumerate(heads):
        first[r], before[r] = i, heads[k - 1][0]
    is_head = F.get(literal(json.dumps(first), "array<bigint>"), F.col("_range")) == F.col("_id")
    own = F.struct(F.col("_range").alias("range"), F.lit(False).alias("guard"))
    extra = F.struct(F.get(literal(before, "array<int>"), F.col("_range")).alias("range"), F.lit(True).alias("guard"))
    rows = rows.withColumn("_at", F.explode(F.when(is_head, F.array(own, extra)).otherwise(F.array(own))))
    order = Window.partitionBy("_at.range").orderBy("_at.guard", "_id", *carried)
    rows = rows.select("*", *[F.lead(c).over(order).alias(f"next_{c}") for c in carried])
    return rows.filter(~F.col("_at.guard")).select("doc_id", *carried, *[f"next_{c}" for c in carried])


def fingerprints(docs: DataFrame) -> DataFrame:
    """Fingerprints of every text and of its edited text, with the likenesses of the text's to that and to the next's.

    The edited text has its last floor(n_chars / 2) code points replaced by the first as many (or all) of the next
    document's. Null texts count as empty; repeated rows are documents of their own; with a single row, it is its own
    next; an empty table gives no rows; other columns are ignored.
    """
    rows = docs.select(F.col("doc_id").cast("long").alias("doc_id"), F.coalesce("text", F.lit("")).alias("text"))
    rows = with_next(rows.withColumn("fingerprint", fingerprint(F.col("text"))), ["text", "fingerprint"])
    rows = rows.withColumn("n_chars", F.length("text").cast("long")).withColumn("_half", F.floor(F.col("n_chars") / 2).cast("int"))
    rows = rows.withColumn("_edited", F.concat(F.substring("text", F.lit(1), F.col("n_chars").cast("int") - F.col("_half")), F.substring("next_text", F.lit(1), F.col("_half"))))
    rows = rows.select("doc_id", "n_chars", F.sha2("_edited", 256).alias("edited_sha256"), "fingerprint", fingerprint(F.col("_edited")).alias("edited_fingerprint"), "next_fingerprint")
    return rows.select(
        "doc_id", "n_chars", "edited_sha256", "fingerprint", "edited_fingerprint", likeness(F.col("fingerprint"), F.col("edited_fingerprint")).alias("near_edited"), likeness(F.col("fingerprint"), F.col("next_fingerprint")).alias("near_next")
    )
