"""Connected components of a distributed edge table by alternating star steps.

Each step hangs nodes on the smallest neighbour they know of; the edges end as
stars around the smallest node of each component. Every round is written to the
shared folder, so nothing of a round is computed twice or lost with an executor.
"""

from __future__ import annotations

from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from coupled_spark.llm.common import materialise


def _hang(directed: DataFrame) -> DataFrame:
    """Each node's neighbours with the smallest of them and the node itself."""
    least = directed.groupBy("u").agg(F.min("v").alias("m")).select(F.col("u").alias("w"), F.least("u", "m").alias("m"))
    return directed.join(least, F.col("u") == F.col("w")).select("u", "v", "m")


def connected_components(edges: DataFrame, left: str, right: str) -> DataFrame:
    """``node, component`` of every node with an edge; the component is its smallest node."""
    now = materialise(edges.select(F.greatest(left, right).alias("u"), F.least(left, right).alias("v")).filter("u <> v").distinct(), "edges")
    seen = None
    while True:
        state = now.agg(F.count("*"), F.coalesce(F.sum(F.xxhash64("u", "v") % 1_000_003), F.lit(0)), F.coalesce(F.sum(F.xxhash64("v", "u") % 998_244_353), F.lit(0))).first()
        if state == seen or not state[0]:
            break
        seen = state
        both = now.unionByName(now.select(F.col("v").alias("u"), F.col("u").alias("v")))
        large = _hang(both).filter("v > u").select(F.col("v").alias("u"), F.col("m").alias("v")).filter("u <> v").distinct()
        hung = _hang(large)
        small = hung.select(F.col("v").alias("u"), F.col("m").alias("v")).unionByName(hung.select("u", F.col("m").alias("v")))
        now = materialise(small.filter("u <> v").distinct(), "edges")
    roots = now.select(F.col("v").alias("node")).distinct().select("node", F.col("node").alias("component"))
    return now.select(F.col("u").alias("node"), F.col("v").alias("component")).unionByName(roots)
