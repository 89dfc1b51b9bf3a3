"""Connected components by alternating star contraction, entirely on DataFrames."""

from __future__ import annotations

from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from sampleforge.llm.common import Scratch


def _large(edges: DataFrame) -> DataFrame:
    """Every neighbour above a node is tied to the least node of its neighbourhood."""
    both = edges.select("u", "v").unionByName(edges.select(F.col("v").alias("u"), F.col("u").alias("v")))
    least = both.groupBy("u").agg(F.least(F.first("u"), F.min("v")).alias("m"))
    return both.where("v > u").join(least, "u").select(F.col("v").alias("u"), F.col("m").alias("v"))


def _small(edges: DataFrame) -> DataFrame:
    """Every neighbour below a node, and the node, are tied to the least of them."""
    down = edges.select(F.greatest("u", "v").alias("u"), F.least("u", "v").alias("v")).where("u > v").distinct()
    least = down.groupBy("u").agg(F.min("v").alias("m"))
    moved = down.join(least, "u").where("v > m").select(F.col("v").alias("u"), F.col("m").alias("v"))
    return moved.unionByName(least.select("u", F.col("m").alias("v"))).distinct()


def components(links: DataFrame, scratch: Scratch) -> DataFrame:
    """(node, comp) for every node of links(u, v) that is not the least of its component.

    Self links are dropped; without links the result is empty.  Each round is one written table, so lineage stays short.
    """
    current, mark = scratch.write(links.where("u <> v").select(F.greatest("u", "v").alias("u"), F.least("u", "v").alias("v")).distinct(), "links"), None
    while True:
        stat = current.agg(F.count("*"), F.sum(F.xxhash64("u", "v").cast("decimal(38,0)"))).first()
        if stat[0] == 0 or tuple(stat) == mark:
            return current.select(F.col("u").alias("node"), F.col("v").alias("comp"))
        mark = tuple(stat)
        following = scratch.write(_small(_large(current)), "stars")
        scratch.drop(current)
        current = following
