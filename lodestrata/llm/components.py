"""Connected components of link tables by alternating star steps; no link reaches the driver."""

from __future__ import annotations

from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from .common import keep

MAX_ROUNDS = 60


def components(links: DataFrame) -> DataFrame:
    """links (a, b) -> (member, root): every vertex that has a link, with the least vertex it can reach.

    Each round first hangs the larger neighbours of a vertex on the least of them, then the smaller ones.
    Least neighbours are aggregated before the shuffle, so a vertex with very many links is no burden.
    The links are written after each round; once they are stars, they are the components.
    """
    edges = keep(links.select(F.greatest("a", "b").alias("u"), F.least("a", "b").alias("v")).where("u <> v").distinct(), "links")
    for _ in range(MAX_ROUNDS):
        if _are_stars(edges):
            break
        both = edges.unionByName(edges.select(F.col("v").alias("u"), F.col("u").alias("v")))
        least = both.groupBy("u").agg(F.min("v").alias("m")).select("u", F.least("u", "m").alias("m"))
        large = both.join(least, "u").where("v > u").select(F.col("v").alias("u"), F.col("m").alias("v"))
        root = large.groupBy("u").agg(F.min("v").alias("m"))
        small = large.join(root, "u").where("v <> m").select(F.col("v").alias("u"), F.col("m").alias("v")).unionByName(root.select("u", F.col("m").alias("v"))).distinct()
        edges = keep(small, "stars")
    else:
        raise RuntimeError("components did not settle")
    return edges.select(F.col("u").alias("member"), F.col("v").alias("root")).unionByName(edges.select(F.col("v").alias("member"), F.col("v").alias("root")).distinct())


def _are_stars(edges: DataFrame) -> bool:
    """Does every vertex hang on one other at most, and on none if others hang on it?"""
    ends = edges.select(F.explode(F.array(F.struct(F.col("u").alias("x"), F.lit(1).alias("hangs"), F.lit(0).alias("holds")), F.struct(F.col("v").alias("x"), F.lit(0).alias("hangs"), F.lit(1).alias("holds")))).alias("e")).select("e.*")
    return ends.groupBy("x").agg(F.sum("hangs").alias("hangs"), F.max("holds").alias("holds")).where("hangs + holds > 1").isEmpty()
