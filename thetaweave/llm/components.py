"""Connected components of an edge table, by alternating star contractions.

Every step replaces edges by edges to a smaller neighbour, pre-aggregated by vertex, and is
written down; no vertex's neighbours are ever gathered in one place.
"""

from __future__ import annotations

from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from thetaweave.llm.store import forget, materialize


def _star(edges: DataFrame, large: bool) -> DataFrame:
    """Rewire the neighbours of each u to the least vertex around it: those above u if large, else those below."""
    both = edges.select(F.col("a").alias("u"), F.col("b").alias("v")).unionByName(edges.select(F.col("b").alias("u"), F.col("a").alias("v")))
    if large:
        least = both.groupBy("u").agg(F.min("v").alias("m")).select("u", F.least("u", "m").alias("m"))
        out = both.where("v > u").join(least, "u").select(F.col("v").alias("x"), "m")
    else:
        low = both.where("v < u")
        least = low.groupBy("u").agg(F.min("v").alias("m"))
        out = low.join(least, "u").select(F.col("v").alias("x"), "m").unionByName(least.select(F.col("u").alias("x"), "m"))
    return out.where("x != m").select(F.least("x", "m").alias("a"), F.greatest("x", "m").alias("b")).distinct()


def components(edges: DataFrame) -> DataFrame:
    """(vertex, comp) for every vertex on some edge (a, b) of longs; comp is the least vertex reached."""
    mark = lambda df: df.agg(F.count("*"), F.sum(F.xxhash64("a", "b") % 1000003)).first()
    edges = materialize(edges.where("a != b").select(F.least("a", "b").alias("a"), F.greatest("a", "b").alias("b")).distinct(), "edges")
    seen = mark(edges)
    while seen[0]:
        last, edges = edges, materialize(_star(_star(edges, True), False), "edges")
        now = mark(edges)
        forget(last)
        if now == seen:
            break
        seen = now
    leaves = edges.groupBy("b").agg(F.min("a").alias("comp")).select(F.col("b").alias("vertex"), "comp")
    out = materialize(leaves.unionByName(edges.select(F.col("a").alias("vertex"), F.col("a").alias("comp")).distinct()), "components")
    forget(edges)
    return out
