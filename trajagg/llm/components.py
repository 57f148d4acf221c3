"""Connected components of a distributed edge list by alternating large and small stars.

Each half step replaces a node's edges by edges to its smallest neighbour (a partial-and-final minimum and one join back, so a
node with very many neighbours is aggregated map-side and its join is one that Spark can split).  The number of steps grows with the logarithm of the
largest component.  Edges and labels stay in tables in the shared folder; the driver sees one number a step.
"""

from __future__ import annotations

from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from .common import discard, stored


def _star(edges: DataFrame, large: bool) -> DataFrame:
    """edges: a > b.  Large: neighbours above a node move to its minimum; small: neighbours below it, and itself, do."""
    if large:
        both = edges.select(F.col("a").alias("u"), F.col("b").alias("v")).unionByName(edges.select(F.col("b").alias("u"), F.col("a").alias("v")))
        least = both.groupBy("u").agg(F.least(F.min("v"), F.col("u")).alias("m"))
        moved = both.filter("v > u").join(least, "u").select(F.col("v").alias("a"), F.col("m").alias("b"))
    else:
        least = edges.groupBy("a").agg(F.min("b").alias("m"))
        moved = edges.join(least, "a").select(F.col("b").alias("a"), F.col("m").alias("b")).unionByName(least.select("a", F.col("m").alias("b")))
    return moved.filter("a <> b").select(F.greatest("a", "b").alias("a"), F.least("a", "b").alias("b")).distinct()


def components(links: DataFrame) -> DataFrame:
    """``node, label`` for each node of ``links`` (a, b); the label is the smallest node of its component.  A table in the shared folder."""
    now = stored(links.filter("a <> b").select(F.greatest("a", "b").alias("a"), F.least("a", "b").alias("b")).distinct(), "star")
    seen = None
    while True:
        state = tuple(now.agg(F.count("*"), F.sum(F.xxhash64("a", "b").cast("decimal(38,0)"))).first())
        if state == seen:
            break
        seen = state
        large = stored(_star(now, True), "star")
        discard(now)
        now = stored(_star(large, False), "star")
        discard(large)
    nodes = now.select(F.col("a").alias("node"), F.col("b").alias("label")).unionByName(now.select(F.col("b").alias("node"), F.col("b").alias("label")))
    out = stored(nodes.groupBy("node").agg(F.min("label").alias("label")), "labels")
    discard(now)
    return out
