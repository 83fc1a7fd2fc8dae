"""Connected components by contraction; only tables, nothing gathered on the driver."""

from __future__ import annotations

from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from .common import materialise


def components(edges: DataFrame) -> DataFrame:
    """``edges(a, b)`` -> ``(node, comp)`` for every node that has an edge.

    Each round every node moves to its smallest neighbour and edges are redrawn
    between the places reached; equal and closed edges vanish.  A star of any
    size vanishes in one round.
    """
    edges = materialise(edges.select(F.least("a", "b").alias("a"), F.greatest("a", "b").alias("b")).filter("a < b").distinct(), "edges")
    found: DataFrame | None = None
    while not edges.isEmpty():
        ends = edges.unionByName(edges.select(F.col("b").alias("a"), F.col("a").alias("b")))
        moved = materialise(ends.groupBy("a").agg(F.min("b").alias("b")).select(F.col("a").alias("node"), F.least("a", "b").alias("comp")), "moved")
        if found is None:
            found = moved
        else:
            step = moved.select(F.col("node").alias("comp"), F.col("comp").alias("next"))
            found = materialise(found.join(step, "comp", "left").select("node", F.coalesce("next", "comp").alias("comp")), "found")
        left = moved.select(F.col("node").alias("a"), F.col("comp").alias("to_a"))
        right = moved.select(F.col("node").alias("b"), F.col("comp").alias("to_b"))
        drawn = edges.join(left, "a").join(right, "b").select(F.least("to_a", "to_b").alias("a"), F.greatest("to_a", "to_b").alias("b"))
        edges = materialise(drawn.filter("a < b").distinct(), "edges")
    return found if found is not None else edges.select(F.col("a").alias("node"), F.col("b").alias("comp"))
