"""Sharding by a consistent-hash ring with virtual nodes and bounded loads, in DataFrame operations.

The ring has a fixed number of places. Every shard owns several of them (its virtual nodes); a document's hash names
its place, and it belongs to the first virtual node from there on, clockwise. Shards may have a bound: documents that
find their shard full go on clockwise to the next virtual node.

Nothing row-wise leaves the executors. One shuffle of (id, size, checksum) counts and numbers the documents of each
place; the driver gets the counts only (as many as the ring has places, whatever the data), fills the shards round by
round in ring order, and gives back a table of rank ranges, which is joined to the numbered rows. Its size is bounded by
places + rounds * shards rows.
"""

from __future__ import annotations

import bisect
import hashlib

from pyspark.sql import Column, DataFrame, Window
from pyspark.sql import functions as F

from .common import LOWEST, written

PLACE_BITS = 12


def ring(shards: int, vnodes: int = 64, bits: int = PLACE_BITS) -> list[tuple[int, int]]:
    """(place, shard) of each virtual node, by place. A shard added later moves none of the earlier ones' places."""
    size = 1 << bits
    if shards * vnodes > size // 2:
        raise ValueError("more than half of the ring's places would be taken: raise bits")
    taken: dict[int, int] = {}
    for shard in range(shards):
        for v in range(vnodes):
            place = int.from_bytes(hashlib.sha256(f"{shard}/{v}".encode()).digest()[:8], "big") % size
            while place in taken:
                place = (place + 1) % size
            taken[place] = shard
    return sorted(taken.items())


def owners(nodes: list[tuple[int, int]], bits: int = PLACE_BITS) -> list[int]:
    """For each place, the index of the first virtual node at it or after it, clockwise."""
    places = [p for p, _ in nodes]
    return [bisect.bisect_left(places, x) % len(nodes) for x in range(1 << bits)]


def fill(counts: dict[int, int], nodes: list[tuple[int, int]], capacity: list[int], bits: int = PLACE_BITS) -> list[tuple[int, int, int, int, int]]:
    """(place, first rank, end rank, shard, first slot): who takes which documents when shards are bounded.

    In each round the documents still waiting ask, in ring order, the virtual node they stand at; what its shard can't
    take stands at the next virtual node in the round after. Ends as the bounds sum to the documents at least.
    """
    if sum(capacity) < sum(counts.values()):
        raise ValueError("the shards' bounds hold fewer documents than there are")
    first = owners(nodes, bits)
    used = [0] * len(capacity)
    waiting = [(place, 0, counts[place], first[place]) for place in sorted(counts) if counts[place]]
    out = []
    while waiting:
        later = []
        for place, lo, hi, at in waiting:
            shard = nodes[at][1]
            take = min(hi - lo, capacity[shard] - used[shard])
            if take:
                out.append((place, lo, lo + take, shard, used[shard]))
                used[shard] += take
            if lo + take < hi:
                later.append((place, lo + take, hi, (at + 1) % len(nodes)))
        waiting = later
    return out


def bounds_for(law: str, rows: int, shards: int, factor: float) -> list[int]:
    if law == "rows":  # counts at most one apart
        return [rows // shards + (s < rows % shards) for s in range(shards)]
    if law == "bounded":
        return [max(1, -int(-factor * rows // shards))] * shards
    if law == "key":  # no bound: the hash and the number of shards decide alone
        return [rows] * shards
    raise ValueError(f"unknown law {law}")


def key_hash(doc_id: Column) -> Column:
    return F.xxhash64(F.coalesce(doc_id, F.lit(LOWEST)))


def shard_documents(docs: DataFrame, shards: int = 8, vnodes: int = 64, law: str = "rows", factor: float = 1.25, bits: int = PLACE_BITS) -> DataFrame:
    """doc_id, size, text_crc32, law, shard, slot, grown_shard for every row of docs.

    law: "rows" (bounds that make counts differ by one at most), "bounded" (each shard holds at most factor times the
    mean, rounded up), "key" (plain consistent hashing; grown_shard is the shard there would be with one more, which
    takes rows only into itself). slot numbers a shard's rows from 0 without gaps.
    Null texts count as empty; a null doc_id is a key of its own; repeated rows each get a slot; an empty table gives
    an empty result; other columns are ignored.
    """
    rows = docs.select(
        F.col("doc_id").cast("long").alias("doc_id"),
        (F.coalesce(F.octet_length("text"), F.lit(0)) + 1).cast("long").alias("size"),
        F.crc32(F.coalesce(F.col("text"), F.lit("")).cast("binary")).alias("text_crc32"),
    ).withColumn("h", key_hash(F.col("doc_id")))
    rows = rows.withColumn("place", F.shiftrightunsigned("h", 64 - bits).cast("int"))
    order = Window.partitionBy("place").orderBy("h", "doc_id", "text_crc32", "size")
    ranked = written(rows.withColumn("rank", F.row_number().over(order).cast("long") - 1).drop("h"), "ring")

    counts = {r["place"]: r["n"] for r in ranked.groupBy("place").agg(F.count("*").alias("n")).collect()}
    nodes = ring(shards, vnodes, bits)
    taken = fill(counts, nodes, bounds_for(law, sum(counts.values()), shards, factor), bits)
    ranges = docs.sparkSession.createDataFrame(taken, "place int, lo long, hi long, shard int, base long")
    grown = F.lit(None).cast("int")
    if law == "key":
        more = ring(shards + 1, vnodes, bits)
        grown = F.element_at(F.from_json(F.lit(str([more[i][1] for i in owners(more, bits)])), "array<int>"), F.col("r.place") + 1)
    return (
        ranked.alias("r")
        .join(F.broadcast(ranges.alias("s")), (F.col("r.place") == F.col("s.place")) & (F.col("rank") >= F.col("lo")) & (F.col("rank") < F.col("hi")))
        .select("doc_id", "size", "text_crc32", F.lit(law).alias("law"), "shard", (F.col("base") + F.col("rank") - F.col("lo")).alias("slot"), grown.alias("grown_shard"))
    )
