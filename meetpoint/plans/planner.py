"""Which method to use for a group, from sizes that are known before any search."""

from __future__ import annotations

from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from ..operators.network import RoadNetwork

#: Groups of at most so many points get the two-phase window; larger ones, whose windows hold most of the network, a descent.
SMALL_GROUP = 32


def choose(points: DataFrame, net: RoadNetwork, guarantee: bool = False, tight_latency: bool = False) -> DataFrame:
    """``query_id, method, vertex_terms``: the method for each group and the distance terms of a full scan.

    A guarantee asks for the exact scan inside a ball; tight latency for the descent.
    """
    n = F.count("*")
    small = F.when(n <= SMALL_GROUP, "hull_window2").otherwise("greedy_descent")
    method = F.lit("ball_scan") if guarantee else F.lit("greedy_descent") if tight_latency else small
    return points.groupBy("query_id").agg(method.alias("method"), (n * net.vertices.count()).alias("vertex_terms"))
