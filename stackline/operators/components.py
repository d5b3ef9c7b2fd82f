"""Weakly connected components by alternating star joins, with one written table per round.

Every round rewires edges towards the least neighbour: first the larger neighbours of each
vertex (large star), then the smaller ones (small star). The edge set ends as one star per
component, centred on its least vertex. A hub's list is never gathered: its least neighbour
comes from a partially combined aggregate and goes back by a join that Spark can split.
"""

from __future__ import annotations

from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from stackline.runtime import materialize


def _star(edges: DataFrame, large: bool) -> DataFrame:
    """One star operation; edges are undirected pairs (a, b) with a > b."""
    if large:
        both = edges.select(F.col("a").alias("u"), F.col("b").alias("v")).unionByName(
            edges.select(F.col("b").alias("u"), F.col("a").alias("v"))
        )
        least = both.groupBy("u").agg(F.least(F.min("v"), F.col("u")).alias("m"))
        out = both.filter("v > u").join(least, "u").select(F.col("v").alias("a"), F.col("m").alias("b"))
    else:
        down = edges.select(F.col("a").alias("u"), F.col("b").alias("v"))
        least = down.groupBy("u").agg(F.min("v").alias("m"))
        moved = down.join(least, "u").select(F.col("v").alias("a"), F.col("m").alias("b"))
        out = moved.unionByName(least.select(F.col("u").alias("a"), F.col("m").alias("b")))
    return out.filter("a <> b").distinct()


def star_components(edges: DataFrame, src: str = "src", dst: str = "dst", max_rounds: int = 60) -> DataFrame:
    """``(vid, comp)`` for every vertex that has an edge to another one; comp is the least vid.

    Null ends and self loops are ignored; direction and repetition of edges do not matter.
    """
    pairs = (
        edges.filter(F.col(src).isNotNull() & F.col(dst).isNotNull() & (F.col(src) != F.col(dst)))
        .select(F.greatest(src, dst).alias("a"), F.least(src, dst).alias("b"))
        .distinct()
    )
    now = materialize(pairs, "stars")
    mark = None
    for _ in range(max_rounds):
        # A changed edge set has another count or another sum of hashes.
        seen = now.agg(F.count(F.lit(1)), F.sum(F.xxhash64("a", "b").cast("decimal(38,0)"))).first()
        if seen == mark or not seen[0]:
            break
        mark = seen
        now = materialize(_star(_star(now, True), False), "stars")
    else:
        raise RuntimeError(f"components did not settle in {max_rounds} rounds")
    return now.select(F.col("a").alias("vid"), F.col("b").alias("comp")).unionByName(
        now.select(F.col("b").alias("vid"), F.col("b").alias("comp")).distinct()
    )


def wcc(vertices: DataFrame, edges: DataFrame) -> DataFrame:
    """``(vid, comp)`` for every vertex, isolated ones included."""
    found = star_components(edges)
    return (
        vertices.select("vid").distinct().join(found, "vid", "left")
        .select("vid", F.coalesce("comp", "vid").alias("comp"))
    )
