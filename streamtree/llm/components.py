"""Connected components of links, by rounds of large-star and small-star over tables."""

from __future__ import annotations

from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from ..plans.store import Scratch


def components(links: DataFrame, scratch: Scratch) -> DataFrame:
    """(node, root): for each node of ``links`` (a long, b long) the smallest node that it reaches.

    In a large-star round every node hands its larger neighbours to the smallest node around it; in a small-star round
    it does so with its smaller neighbours and itself. Both keep components whole and end in stars around the
    smallest nodes. Minima come from partially aggregated groups, and the neighbours of a node never meet in one
    row, so a node with very many links costs no more than they do; the joins' sides are plain exchanges, whose large
    partitions adaptive execution splits.
    """
    edges = scratch.cut(links.select(F.greatest("a", "b").alias("u"), F.least("a", "b").alias("v")).where("u <> v").distinct())
    before = None
    while True:
        both = edges.select("u", "v").unionByName(edges.select(F.col("v").alias("u"), F.col("u").alias("v")))
        least = scratch.cut(both.groupBy("u").agg(F.min("v").alias("m")).select("u", F.least("u", "m").alias("m")))
        large = scratch.cut(both.join(least, "u").where("v > u").select(F.col("v").alias("u"), F.col("m").alias("v")).where("u <> v").distinct())
        scratch.drop(least)
        least = scratch.cut(large.groupBy("u").agg(F.min("v").alias("m")))
        joined = large.join(least, "u")
        small = joined.select(F.explode(F.array(F.struct(F.col("u").alias("u"), F.col("m").alias("v")), F.struct(F.col("v").alias("u"), F.col("m").alias("v")))).alias("e")).select("e.*").where("u <> v").distinct()
        after = scratch.cut(small)
        now = after.agg(F.count("*").alias("n"), F.bit_xor(F.xxhash64("u", "v")).alias("x"), F.sum(F.col("v").cast("decimal(38,0)")).alias("s")).first()
        for old in (edges, large, least):
            scratch.drop(old)
        edges = after
        if now == before:
            break
        before = now
    members = edges.select(F.col("u").alias("node"), F.col("v").alias("root"))
    return members.unionByName(edges.select(F.col("v").alias("node"), F.col("v").alias("root")).distinct())
