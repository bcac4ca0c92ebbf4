"""Connected components by alternating large-star and small-star, with aggregates and joins only.

A node's neighbours are never gathered: its smallest one is an aggregate with map-side combining, joined back on the node,
so a node with very many links is split like any other skewed join key.  Each round is written to the scratch folder.
"""

from __future__ import annotations

from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from .common import discard, materialise


def stars(edges: DataFrame, large: bool) -> DataFrame:
    """One half-round.  edges(u, v) in one direction each, u != v; the result too."""
    if large:
        both = edges.select("u", "v").union(edges.select(F.col("v").alias("u"), F.col("u").alias("v")))
    else:
        both = edges.select(F.greatest("u", "v").alias("u"), F.least("u", "v").alias("v"))
    least = both.groupBy("u").agg(F.least(F.min("v"), F.first("u")).alias("m"))
    linked = both.join(least, "u")
    if large:
        out = linked.where("v > u").select(F.col("v").alias("u"), F.col("m").alias("v"))
    else:
        out = linked.select(F.explode(F.array(F.struct(F.col("v").alias("u"), F.col("m").alias("v")), F.struct("u", F.col("m").alias("v")))).alias("e")).select("e.*")
    return out.where("u <> v").distinct()


def connected_components(edges: DataFrame, rounds: int = 60) -> DataFrame:
    """(node, component): the smallest node reachable.  Only nodes with a link to another appear."""
    edges = materialise(edges.where("u <> v").distinct(), "edges")
    mark = None
    for _ in range(rounds):
        before, edges = edges, materialise(stars(stars(edges, True), False), "stars")
        discard(before)
        now = edges.agg(F.count(F.lit(1)), F.sum(F.xxhash64("u", "v").cast("decimal(38,0)"))).first()
        if now == mark:
            break
        mark = now
    else:
        raise RuntimeError(f"links do not settle within {rounds} rounds")
    return edges.groupBy(F.col("u").alias("node")).agg(F.min("v").alias("component")).union(edges.select(F.col("v").alias("node"), F.col("v").alias("component")).distinct())
