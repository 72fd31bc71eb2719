"""Connected components of an edge list by alternating star contractions.

Each round rewires every node to the smallest node it can see, first over its larger neighbours and then over its
smaller ones, so the depth of every tree shrinks by a constant factor.  A round is two group-by/join pairs; the edge
list never grows, nothing is collected but one checksum row, and each round's edges are a table in the shared folder.
"""

from __future__ import annotations

from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from .scratch import materialise


def _both_ways(edges: DataFrame) -> DataFrame:
    return edges.select(F.explode(F.array(F.struct("a", "b"), F.struct(F.col("b").alias("a"), F.col("a").alias("b")))).alias("e")).select("e.a", "e.b")


def _large_star(edges: DataFrame) -> DataFrame:
    both = _both_ways(edges)
    least = both.groupBy("a").agg(F.min("b").alias("m")).withColumn("m", F.least("a", "m"))
    return both.where("b > a").join(least, "a").where("b <> m").select(F.col("b").alias("a"), F.col("m").alias("b")).distinct()


def _small_star(edges: DataFrame) -> DataFrame:
    """``edges`` point from the larger node ``a`` to the smaller node ``b``."""
    least = edges.groupBy("a").agg(F.min("b").alias("m"))
    rewired = edges.join(least, "a")
    towards = rewired.where("b <> m").select(F.col("b").alias("a"), F.col("m").alias("b"))
    return towards.unionByName(least.select("a", F.col("m").alias("b"))).distinct()


def connected_components(edges: DataFrame, a: str, b: str, max_rounds: int = 60) -> DataFrame:
    """``(node, root)`` for every node that is not the smallest of its component; ``root`` is that smallest node.

    Edges with a null end and self-loops are ignored.  An empty edge list gives an empty result.
    """
    now = edges.select(F.greatest(a, b).alias("a"), F.least(a, b).alias("b")).where(F.col(a).isNotNull() & F.col(b).isNotNull() & (F.col(a) != F.col(b))).distinct()
    now = materialise(now, "edges")
    seen = None
    for _ in range(max_rounds):
        nxt = materialise(_small_star(_large_star(now)), "edges")
        mark = nxt.agg(F.count("*").alias("n"), F.sum(F.xxhash64("a", "b").cast("decimal(38,0)")).alias("h")).first()
        now = nxt
        if (mark.n, mark.h) == seen or mark.n == 0:
            break
        seen = (mark.n, mark.h)
    else:
        raise RuntimeError("components did not settle")
    return now.select(F.col("a").alias("node"), F.col("b").alias("root"))
