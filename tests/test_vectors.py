"""Pairs of vectors against all comparisons one by one."""

import math
import random

import pytest

from motifspark.operators import vectors
from motifspark.sources import derived


def cosine_pairs(data, least):
    def folded(x, y):
        s = 0.0
        for a, b in zip(x, y, strict=True):
            s += a * b
        return s

    whole = [(k, x) for k, x in data if k is not None and x is not None and None not in x]
    found = set()
    for k, x in whole:
        for j, y in whole:
            if k < j and len(x) == len(y):
                dot = folded(x, y)
                if math.isnan(dot) or dot >= least * math.sqrt(folded(x, x)) * math.sqrt(folded(y, y)):
                    found.add((k, j))
    return sorted(found)


@pytest.mark.parametrize("blocks", [1, 3, 60])
def test_cosine_pairs(spark, monkeypatch, blocks):
    """whatever the blocks, also empty ones; copies, limits met exactly, repeated ids, odd vectors."""
    monkeypatch.setattr(vectors, "TILE", 50)
    monkeypatch.setattr(vectors, "PARTS", 8)
    draw = random.Random(blocks)
    data = [(k, [draw.choice((-1.0, 0.0, 0.5, 1.0)) for _ in range(4)]) for k in draw.sample(range(-50, 50), 40)]
    data += [(100, [1.0, 0.0, 0.0, 0.0]), (101, [1.0, 1.0, 1.0, 1.0]), (102, [1.0, 1.0, 1.0, 1.0]), (103, [0.0] * 4), (104, [0.25, math.sqrt(0.9375), 0.0, 0.0])]
    data += [(101, [-1.0, 2.0, 0.0, 0.0]), (105, [math.nan, 1.0, 0.0, 0.0]), (106, [1.0, None, 0.0, 0.0]), (107, None), (None, [1.0] * 4), (108, [1.0, 2.0]), (109, [2.0, 1.0]), (110, [])]
    df = spark.createDataFrame(data, "vec_id long, embedding array<double>")
    found = [tuple(r) for r in vectors.cosine_pairs(df, 0.25, blocks).collect()]
    assert len(found) == len(set(found))
    assert sorted(found) == cosine_pairs(data, 0.25)


def test_vectors_go_to_pairs_of_blocks(spark):
    """vectors aren't joined row by row, and what is found isn't dealt again."""
    edges = derived.similar_vectors(spark, "/root/testdata/sf0.001").edges
    plan = edges._jdf.queryExecution().optimizedPlan().toString()
    assert "Join" not in plan and "Aggregate" not in plan and "MapInArrow" in plan
