"""Connected components of a table of links, by alternating star contractions; nothing is gathered on the driver."""

from __future__ import annotations

from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from .common import cut

ROUNDS = 60


def _least(edges: DataFrame) -> DataFrame:
    """For each node the least of itself and its neighbours; sums up before rows move."""
    return edges.groupBy("u").agg(F.min("v").alias("m")).select("u", F.least("u", "m").alias("m"))


def components(links: DataFrame) -> DataFrame:
    """(node, component) for every node of ``links`` (x, y); the component is its smallest node.

    Each round hangs all larger neighbours of a node on the node's least neighbour, then a node's smaller neighbours on
    their least; both keep components and end when every node hangs on its component's least node. Null ends and loops are
    left out; an empty table gives an empty result.
    """
    e = links.where(F.col("x") != F.col("y")).select(F.greatest("x", "y").alias("u"), F.least("x", "y").alias("v")).distinct()
    e = cut(e)
    state = None
    for _ in range(ROUNDS):
        both = e.union(e.select(F.col("v").alias("u"), F.col("u").alias("v")))
        large = both.join(_least(both), "u").where(F.col("v") > F.col("u")).select(F.col("v").alias("u"), F.col("m").alias("v"))
        large = cut(large.distinct())
        small = large.join(large.groupBy("u").agg(F.min("v").alias("m")), "u")
        small = small.select(F.col("v").alias("u"), F.col("m").alias("v")).where(F.col("u") != F.col("v"))
        e = cut(small.union(large.groupBy("u").agg(F.min("v").alias("v"))).distinct())
        now = tuple(e.agg(F.count("*"), F.sum(F.hash("u", "v").cast("decimal(38,0)"))).first())
        if now == state:
            return e.select(F.col("u").alias("node"), F.col("v").alias("component")).union(e.select(F.col("v").alias("node"), F.col("v").alias("component")).distinct())
        state = now
    raise RuntimeError("components did not settle")
