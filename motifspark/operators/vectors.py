"""Pairs of vectors with a cosine of some limit or more, all compared.

A vector's block follows from its id. Each pair of blocks is a unit, which gets the two blocks' vectors once and compares
them by matrix products. What rounding could decide is summed again in the vectors' order, so the result doesn't depend on
blocks or on how a product is summed.
"""

from __future__ import annotations

import itertools
from collections.abc import Iterator

import numpy as np
import pyarrow as pa
from pyspark.sql import DataFrame
from pyspark.sql import functions as F

#: Vectors of a block, about; and products that a task holds at once.
BLOCK, TILE = 2048, 1 << 20
#: Partitions that units are dealt to at most.
PARTS = 4096
#: Products nearer to the limit than this share of the norms are summed again.
DOUBT = 1e-9


def cosine_pairs(vectors: DataFrame, least: float, blocks: int | None = None) -> DataFrame:
    """src < dst, once each, of vectors (vec_id, embedding) of one length. Vectors that are or hold a null have no cosine."""
    blocks = blocks or max(4, -(-vectors.count() // BLOCK))
    units = blocks * (blocks + 1) // 2
    whole = vectors.filter(F.col("vec_id").isNotNull() & F.forall("embedding", lambda v: v.isNotNull()))
    rows = whole.select(F.col("vec_id").cast("long").alias("vec_id"), "embedding", F.pmod(F.xxhash64("vec_id"), F.lit(blocks)).alias("b"))
    rows = rows.withColumn("c", F.explode(F.sequence(F.lit(0), F.lit(blocks - 1)))).withColumns({"low": F.least("b", "c"), "high": F.greatest("b", "c")})
    unit = (F.expr(f"low * {blocks} - low * (low - 1) div 2") + F.col("high") - F.col("low")).cast("int")
    rows = rows.select(unit.alias("unit"), F.signum(F.col("b") - F.col("c")).cast("int").alias("side"), "vec_id", "embedding")
    placed = rows.repartitionById(min(units, PARTS), F.pmod("unit", F.lit(min(units, PARTS)))).sortWithinPartitions("unit")

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        for t in _units(batches):
            yield from _unit_pairs(t, least)

    return placed.mapInArrow(run, "src long, dst long")


def _units(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.Table]:
    """The rows of each unit; batches are sorted by it."""
    held: list[pa.RecordBatch] = []
    for batch in batches:
        unit = batch.column("unit").to_numpy()
        cuts = [0, *(np.flatnonzero(np.diff(unit)) + 1).tolist(), len(unit)]
        for lo, hi in itertools.pairwise(cuts):
            if lo == hi:
                continue
            if held and held[0].column("unit")[0].as_py() != unit[lo]:
                yield pa.Table.from_batches(held)
                held = []
            held.append(batch.slice(lo, hi - lo))
    if held:
        yield pa.Table.from_batches(held)


def _unit_pairs(t: pa.Table, least: float) -> Iterator[pa.RecordBatch]:
    side, ids = t.column("side").to_numpy(), t.column("vec_id").to_numpy()
    x = t.column("embedding").combine_chunks()
    length = x.value_lengths().to_numpy()
    found = []
    repeated = len(np.unique(ids)) < len(ids)  # rows of one id are all here, so pairs found twice are
    for k in np.unique(length):
        here = length == k
        m = x.filter(pa.array(here)).flatten().to_numpy().astype(np.float64).reshape(int(here.sum()), int(k))
        sides = [(ids[here][s], m[s], _folded(m[s], m[s], np.sqrt)) for s in (side[here] <= 0, side[here] > 0)]
        a, b = sides if side[0] else (sides[0], sides[0])  # 0: a block with itself
        for src, dst in _near(a, b, least):
            if repeated:
                found.append((src, dst))
            else:
                yield _batch(src, dst)
    if found:
        src, dst = np.unique(np.stack([np.concatenate(c) for c in zip(*found, strict=True)]), axis=1)
        for i in range(0, len(src), TILE):
            yield _batch(src[i : i + TILE], dst[i : i + TILE])


def _batch(src: np.ndarray, dst: np.ndarray) -> pa.RecordBatch:
    return pa.RecordBatch.from_arrays([pa.array(src), pa.array(dst)], ["src", "dst"])


def _folded(x: np.ndarray, y: np.ndarray, last=lambda s: s) -> np.ndarray:
    """Products of rows, summed one after the other."""
    s = np.zeros(len(x))
    for k in range(x.shape[1]):
        s += x[:, k] * y[:, k]
    return last(s)


def _near(a: tuple, b: tuple, least: float) -> Iterator[tuple[np.ndarray, np.ndarray]]:
    """The pairs between two sides (ids, vectors, norms), or inside one, a tile at a time."""
    (ids, x, n), (to, y, m) = a, b
    step = max(1, TILE // max(1, len(to)))
    for at in range(0, len(ids), step):
        with np.errstate(invalid="ignore", over="ignore"):
            dot, norms = x[at : at + step] @ y.T, n[at : at + step, None] * m
            i, j = np.nonzero(~(dot < (least - DOUBT) * norms))  # what isn't a number counts as most, as in SQL
            sure = dot[i, j] > (least + DOUBT) * norms[i, j]
        i += at
        if ids is to:
            once = ids[i] < to[j]
            i, j, sure = i[once], j[once], sure[once]
        turned = ids[i] > to[j]
        src, dst = np.where(turned, to[j], ids[i]), np.where(turned, ids[i], to[j])
        for c in np.array_split(np.flatnonzero(~sure), max(1, -(-int((~sure).sum()) * max(1, x.shape[1]) // TILE))):
            with np.errstate(invalid="ignore", over="ignore"):
                first, other = np.where(turned[c], m[j[c]], n[i[c]]), np.where(turned[c], n[i[c]], m[j[c]])
                value, limit = _folded(x[i[c]], y[j[c]]), least * first * other
                sure[c] = (value >= limit) | np.isnan(value)
        if sure.any():
            yield src[sure], dst[sure]
