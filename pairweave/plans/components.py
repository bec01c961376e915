"""Connected components of an edge table, by alternating star contractions."""

from __future__ import annotations

from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from .inputs import stored


def _toward_least(edges: DataFrame) -> DataFrame:
    """Link every neighbour above a node to the least node around it."""
    both = edges.unionByName(edges.select(F.col("v").alias("u"), F.col("u").alias("v")))
    least = both.groupBy("u").agg(F.min("v").alias("m")).select("u", F.least("u", "m").alias("m"))
    return both.filter("v > u").join(least, "u").select(F.col("m").alias("u"), "v").filter("u < v").distinct()


def _among_lower(edges: DataFrame) -> DataFrame:
    """Link a node and the neighbours below it to the least of them. Edges have u < v."""
    least = edges.groupBy("v").agg(F.min("u").alias("m"))
    low = edges.join(least, "v").filter("u > m").select(F.col("m").alias("u"), F.col("u").alias("v"))
    return low.unionByName(least.select(F.col("m").alias("u"), "v")).distinct()


def components(edges: DataFrame, max_rounds: int = 60, rows: int | None = None) -> DataFrame:
    """(node, root) for every node of ``edges(u, v)``; root is the least node that it reaches.

    Self loops, repeated edges and either direction are allowed; null ends are ignored. Nodes in no edge are not
    returned. Each round is written to the shared checkpoint folder; rounds grow with the logarithm of the diameter.
    ``rows`` is about how many edges there are at most, if that is known.
    """
    e = edges.select(F.least("u", "v").alias("u"), F.greatest("u", "v").alias("v")).filter("u < v").distinct()
    e = stored(e, rows)
    size = lambda t: t.agg(F.count("*"), F.sum(F.xxhash64("u", "v").cast("decimal(38,0)"))).first()
    before = size(e)
    if not before[0]:
        return e.select(F.col("v").alias("node"), F.col("u").alias("root"))
    for _ in range(max_rounds):
        e = stored(_among_lower(_toward_least(e)), before[0])
        now = size(e)
        if now == before:
            break
        before = now
    else:
        raise RuntimeError("components did not settle")
    return e.select(F.col("v").alias("node"), F.col("u").alias("root")).unionByName(e.select(F.col("u").alias("node"), F.col("u").alias("root")).distinct())
