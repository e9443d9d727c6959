"""Connected components, to check that a graph is connected."""

from __future__ import annotations

from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from motifspark.common import written

from .graph import LabelledGraph


def connected_components(g: LabelledGraph) -> DataFrame:
    """vid, component: the lowest vertex that is connected. Labels spread along edges and are shortened by following
    them, so the rounds grow with the logarithm of the longest way; only a count comes to the driver."""
    state = written(g.vertices.select("vid", F.col("vid").alias("component")), "components")
    arcs = written(g.arcs.select("src", "dst").distinct(), "component-arcs")
    while True:
        near = arcs.join(state.withColumnRenamed("vid", "dst"), "dst").groupBy(F.col("src").alias("vid")).agg(F.min("component").alias("near"))
        spread = written(state.join(near, "vid", "left").select("vid", "component", F.least("component", F.coalesce("near", "component")).alias("lower")), "components")
        jump = spread.select(F.col("vid").alias("lower"), F.col("lower").alias("lowest"))
        nxt = written(spread.join(jump, "lower").select("vid", "component", F.least("lower", "lowest").alias("new")), "components")
        changed = nxt.filter("new <> component").count()
        state = nxt.select("vid", F.col("new").alias("component"))
        if not changed:
            return state
