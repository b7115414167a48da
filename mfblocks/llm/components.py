"""Connected components of an edge table, by rounds of joins; nothing of it comes to the driver but counts."""

from __future__ import annotations

from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from .shared import discard, keep


def connected_components(edges: DataFrame, rounds: int = 200) -> DataFrame:
    """(node, root) for every node of the edges (a, b) of longs; the root is the least node that it reaches.

    Each round hangs every node's larger neighbours, then its smaller ones and itself, on the
    least node in sight. Every step reads a table that is kept in the shared folder; the one before is
    deleted. Self-loops and repeated edges change nothing.
    """
    edges = keep(edges.where("a <> b").select(F.greatest("a", "b").alias("a"), F.least("a", "b").alias("b")).distinct(), "cc-edges")
    for _ in range(rounds):
        both = edges.unionAll(edges.select(F.col("b").alias("a"), F.col("a").alias("b")))
        least = both.groupBy("a").agg(F.min("b").alias("m")).select("a", F.least("a", "m").alias("m"))
        large = both.join(least, "a").where("b > a").select(F.col("b").alias("a"), F.col("m").alias("b")).distinct()
        least = large.groupBy("a").agg(F.min("b").alias("m"))
        small = large.join(least, "a").select(F.explode(F.array(F.struct(F.col("b").alias("a"), F.col("m").alias("b")), F.struct(F.col("a").alias("a"), F.col("m").alias("b")))).alias("e"))
        new = keep(small.select("e.a", "e.b").where("a <> b").distinct(), "cc-edges")
        # a forest of stars: no root hangs on anything, no node on two
        state = new.agg(F.count("*"), F.countDistinct("a")).first()
        discard(edges)
        edges = new
        if state[0] == state[1] and new.join(new.select(F.col("b").alias("a")).distinct(), "a", "left_semi").isEmpty():
            break
    else:
        raise RuntimeError(f"no components after {rounds} rounds")
    roots = edges.select(F.col("b").alias("node")).distinct()
    return edges.select(F.col("a").alias("node"), F.col("b").alias("root")).unionAll(roots.select("node", F.col("node").alias("root")))
