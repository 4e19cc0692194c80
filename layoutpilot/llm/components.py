"""Connected components over an edge table, without collecting it anywhere.

Two star steps alternate until the edge set rests: each node hangs its larger neighbours on its smallest one, then its
smaller neighbours and itself. Each round ends in a written table. Hot nodes are fine: the minimum is combined map-side
and the join back is one that adaptive execution can split.
"""

from __future__ import annotations

from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from layoutpilot.llm.common import discard, written


def _hang(edges: DataFrame, larger: bool) -> DataFrame:
    both = edges.select("u", "v").union(edges.select(F.col("v").alias("u"), F.col("u").alias("v")))
    side = both if larger else both.where("v < u")
    least = side.groupBy("u").agg(F.min("v").alias("m")).withColumn("m", F.least("u", "m"))
    moved = (both.where("v > u") if larger else side).join(least, "u")
    out = moved.where("v <> m").select(F.col("v").alias("u"), F.col("m").alias("v"))
    if not larger:
        out = out.union(least.where("u <> m").select("u", F.col("m").alias("v")))
    return out.distinct()


def connected_components(edges: DataFrame, label: str = "components") -> DataFrame:
    """(node, component) for every node of the edges (u, v); component is the smallest node reachable."""
    spread = lambda df: df.agg(F.count("*"), F.sum(F.xxhash64("u", "v").cast("decimal(38,0)"))).first()
    now = written(edges.where("u <> v").select(F.greatest("u", "v").alias("u"), F.least("u", "v").alias("v")).distinct(), label)
    state = tuple(spread(now))
    while state[0]:
        later = written(_hang(_hang(now, True), False), label)
        discard(now)
        now = later
        before, state = state, tuple(spread(now))
        if state == before:
            break
    roots = now.select("v").distinct().select(F.col("v").alias("node"), F.col("v").alias("component"))
    return now.select(F.col("u").alias("node"), F.col("v").alias("component")).union(roots)
