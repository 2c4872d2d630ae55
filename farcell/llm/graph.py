"""Connected components of a link table, without collecting links anywhere."""

from __future__ import annotations

from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from farcell.llm.common import written


def components(links: DataFrame, a: str = "a", b: str = "b", label: str = "links") -> DataFrame:
    """(node, root) for every node with a link to another: root is the smallest node that links reach.

    Alternating star contraction: each round first hooks larger neighbours, then smaller ones, to the least node
    around, until the table is a set of stars. Every aggregation combines before its shuffle and the per-node minimum
    is joined back, so a node with very many links is no group in memory. Each round is written to the shared folder.
    """
    edges = written(
        links.select(F.greatest(a, b).alias("u"), F.least(a, b).alias("v")).where("u <> v").distinct(), f"{label}-0"
    )

    def stars(df: DataFrame) -> bool:
        """Whether every node has one link upwards or some from below, and none both: further rounds change nothing."""
        ends = df.select(F.col("u").alias("node"), F.lit(1).alias("up"), F.lit(0).alias("down")).union(df.select("v", F.lit(0), F.lit(1)))
        seen = ends.groupBy("node").agg(F.sum("up").alias("up"), F.max("down").alias("down"))
        return seen.where("up > 1 or up + down > 1").isEmpty()

    step = 0
    while not stars(edges):
        step += 1
        both = edges.union(edges.select(F.col("v").alias("u"), F.col("u").alias("v")))
        least = both.groupBy("u").agg(F.min("v").alias("m")).select("u", F.least("u", "m").alias("m"))
        large = both.where("v > u").join(least, "u").select(F.col("v").alias("u"), F.col("m").alias("v"))
        large = written(large.where("u <> v").distinct(), f"{label}-{step}l")
        least = large.groupBy("u").agg(F.min("v").alias("m"))
        small = large.join(least, "u")
        small = small.select(F.col("v").alias("u"), F.col("m").alias("v")).union(small.select("u", F.col("m").alias("v")))
        edges = written(small.where("u <> v").distinct(), f"{label}-{step}s")
    return edges.select(F.col("u").alias("node"), F.col("v").alias("root")).union(edges.select(F.col("v").alias("node"), F.col("v").alias("root")).distinct())
