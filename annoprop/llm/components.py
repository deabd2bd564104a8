"""Connected components by alternating stars.

Each round joins every neighbour above a node to the least node next to it,
then the nodes below to their least; edges end as stars around the least node
of each component. Only a node's minimum is gathered, never its neighbours.
"""

from __future__ import annotations

from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from annoprop.llm import scratch


def _sum(edges: DataFrame) -> tuple:
    return tuple(edges.agg(F.count(F.lit(1)), F.sum(F.xxhash64("u", "v") % (1 << 40))).first())


def components(edges: DataFrame) -> DataFrame:
    """(node, root) for each node of ``edges`` (u, v); roots are their components' least nodes.

    Null ends, loops and repeated edges are left out; no edges give no rows.
    """
    now = scratch.cut(edges.select(F.greatest("u", "v").alias("u"), F.least("u", "v").alias("v")).filter("u > v").distinct(), "stars", edges.count())
    before = _sum(now)
    while before[0]:
        both = now.unionByName(now.select(F.col("v").alias("u"), F.col("u").alias("v")))
        # written first: a join of two plain shuffles can deal out a node with very many neighbours
        least = scratch.cut(both.groupBy("u").agg(F.least(F.min("v"), F.first("u")).alias("m")), "least", 2 * before[0])
        large = both.filter("v > u").join(least, "u").select(F.col("v").alias("u"), F.col("m").alias("v")).distinct()
        under = large.groupBy("u").agg(F.min("v").alias("m"))
        small = large.join(under, "u").select(F.when(F.col("v") == F.col("m"), F.col("u")).otherwise(F.col("v")).alias("u"), F.col("m").alias("v"))
        # the node itself keeps its edge to the minimum through the row whose neighbour is the minimum
        now = scratch.cut(small.distinct(), "stars", 2 * before[0])
        after = _sum(now)
        if after == before:
            break
        before = after
    roots = now.select(F.col("v").alias("node"), F.col("v").alias("root")).distinct()
    return now.select(F.col("u").alias("node"), F.col("v").alias("root")).unionByName(roots)
