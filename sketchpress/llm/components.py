"""Connected components by alternating star contractions, each round one written table."""

from __future__ import annotations

from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from sketchpress.llm.store import dropped, kept


def connected_components(edges: DataFrame) -> DataFrame:
    """(node, root) for every node of an edge list (a, b), root being the least node that it is connected with.

    Loops, repeated edges and edges with a null end count as nothing; no edges give no rows. A round moves every
    node's larger neighbours, then its smaller ones, to its least neighbour, so rounds grow with the logarithm of
    the longest path.
    """
    links = edges.where("a <> b").select(F.greatest("a", "b").alias("u"), F.least("a", "b").alias("v"))
    links, before = kept(links.distinct()), None
    while True:
        state = links.agg(F.count("*"), F.expr("bit_xor(xxhash64(u, v))")).first()
        if state == before or not state[0]:
            return links.select(F.col("u").alias("node"), F.col("v").alias("root")).union(links.select("v", "v").distinct())
        before, last = state, links
        links = kept(_smaller_to_least(_larger_to_least(links)))
        dropped(last)


def _larger_to_least(links: DataFrame) -> DataFrame:
    both = links.union(links.select("v", "u"))
    least = both.groupBy("u").agg(F.least(F.min("v"), F.first("u")).alias("m"))
    return both.where("v > u").join(least, "u").select(F.col("v").alias("u"), F.col("m").alias("v")).distinct()


def _smaller_to_least(links: DataFrame) -> DataFrame:
    least = links.groupBy("u").agg(F.min("v").alias("m"))
    moved = links.join(least, "u").where("v <> m").select(F.col("v").alias("u"), F.col("m").alias("v"))
    return moved.union(least).distinct()
