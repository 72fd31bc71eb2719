"""Older baselines: a scan over split points, a window of off-line partitions, and sampling."""

from __future__ import annotations

import numpy as np
from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from ..functions.columns import morton
from ..plans.scratch import materialise
from . import cost, exact
from .index import Packed
from .network import RoadNetwork
from .search import Live, Window


def split_scan(points: DataFrame, net: RoadNetwork, index: DataFrame | Packed, within: DataFrame | None = None) -> DataFrame:
    """``query_id, sd, n_split_points, n_distinct``: the least total distance over split points and the group's points.

    A split point of an edge and a point is where both ways round are equally long; edges are cut at the group's points
    first.  Every candidate is integral in stored units because positions are whole percents.  ``within(query_id, v)``
    leaves a group the edges that have both ends among its vertices.
    """
    legs = exact.end_distances(points, net, index)
    if within is not None:
        kept = materialise(within.select("query_id", "v").distinct(), "within")
        both = net.edges.join(kept.withColumnRenamed("v", "u"), "u").join(kept, ["query_id", "v"]).select("query_id", "e")
        legs = legs.join(both, ["query_id", "e"], "left_semi")
    legs = materialise(legs, "legs")
    key = ["query_id", "e", "lo", "hi"]
    size = F.col("hi") - F.col("lo")
    raw = legs.select(*key, ((size + F.col("db") - F.col("da")) / 2).cast("long").alias("t"))
    spots = raw.distinct()
    way = F.least(F.col("da") + F.col("t"), F.col("db") + size - F.col("t"))
    sums = spots.join(legs, key).groupBy(*key, "t").agg(F.sum(F.col("w") * way).alias("sd"))
    best = sums.groupBy("query_id").agg(F.min("sd").alias("sd"), F.count("*").alias("n_distinct"))
    own = cost.point_sums(points, index).groupBy("query_id").agg(F.min("sd").alias("own"))
    counted = raw.groupBy("query_id").agg(F.count("*").alias("n_split_points"))
    return best.join(own, "query_id").join(counted, "query_id").select("query_id", F.least("sd", "own").alias("sd"), "n_split_points", "n_distinct")


def cells(net: RoadNetwork, levels: int = 4) -> DataFrame:
    """``v, code``: the Morton code of each vertex's cell in a square grid of two to the ``levels`` cells a side."""
    box = net.vertices.agg(F.min("x").alias("x0"), F.min("y").alias("y0"), (F.greatest(F.max("x") - F.min("x"), F.max("y") - F.min("y")) + 1).alias("side"))
    at = net.vertices.crossJoin(F.broadcast(box))  # one row
    cell = lambda a, o: F.floor((F.col(a) - F.col(o)) * (1 << levels) / F.col("side")).cast("long")
    return at.select("v", morton(cell("x", "x0"), cell("y", "y0"), levels).alias("code"))


def partition_cells(points: DataFrame, code: DataFrame, levels: int) -> DataFrame:
    """``query_id, up, cell``: the smallest partition that holds all ends of a group's edges, ``up`` levels over the cells."""
    ends = points.select("query_id", F.explode(F.array("u", "v")).alias("v")).join(code, "v").groupBy("query_id").agg(F.min("code").alias("lo"), F.max("code").alias("hi"))
    common = F.coalesce(*[F.when(F.shiftright("lo", 2 * k) == F.shiftright("hi", 2 * k), F.lit(k)) for k in range(levels + 1)])
    return ends.select("query_id", common.alias("up")).join(ends, "query_id").select("query_id", "up", F.expr("shiftright(lo, cast(2 * up as int))").alias("cell"))


def partition_vertices(points: DataFrame, net: RoadNetwork, levels: int = 4) -> DataFrame:
    """``query_id, v``: the vertices of the smallest partition that holds all ends of a group's edges."""
    code = materialise(cells(net, levels), "cells")
    windows = partition_cells(points, code, levels)
    stacked = code.select("v", F.explode(F.sequence(F.lit(0), F.lit(levels))).alias("up"), "code").select("v", "up", F.expr("shiftright(code, cast(2 * up as int))").alias("cell"))
    return windows.join(stacked, ["up", "cell"]).select("query_id", "v")


def _in_cells(points: DataFrame, net: RoadNetwork, index: Live, levels: int) -> Window:
    """The vertices of ``partition_vertices``, found where they are priced; as many as the graph that tasks hold already."""
    code = materialise(cells(net, levels), "cells")
    held = code.where("code IS NOT NULL").join(index.known(), "v", "left_semi").toPandas()
    shared = code.sparkSession.sparkContext.broadcast((np.searchsorted(index.graph.ids, held["v"]), held["code"].to_numpy(np.int64)))

    def mask(_, row):
        at, codes = shared.value
        return at[codes >> 2 * row["up"] == row["cell"]]

    return Window(partition_cells(points, code, levels).where("up IS NOT NULL"), mask)


def partition_window(points: DataFrame, net: RoadNetwork, index: DataFrame | Packed, levels: int = 4, scan: str = "vertex") -> DataFrame:
    """The best place of the smallest partition that holds all ends of a group's edges, the group's points included.

    ``scan='vertex'`` looks at the partition's vertices and answers as ``vertex_scan``; ``scan='split'`` looks at the
    split points of the edges inside it and answers as ``split_scan``.  Both miss the optimum where roads cross without a
    vertex and a better place lies beyond the partition's border.
    """
    if scan == "vertex" and isinstance(index, Live):
        return exact.vertex_scan(points, index, candidates=_in_cells(points, net, index, levels))
    inside = partition_vertices(points, net, levels)
    if scan == "split":
        return split_scan(points, net, index, inside)
    return exact.vertex_scan(points, index, candidates=inside)


def sampled(points: DataFrame, net: RoadNetwork, index: DataFrame | Packed, k: int = 3) -> DataFrame:
    """``query_id, e, lo, t, sd`` at ``k`` evenly spaced interior places of every sub-edge (rounded down)."""
    legs = exact.end_distances(points, net, index)
    size = F.col("hi") - F.col("lo")
    at = legs.withColumn("i", F.explode(F.sequence(F.lit(1), F.lit(k)))).withColumn("t", F.floor(size * F.col("i") / (k + 1)))
    way = F.least(F.col("da") + F.col("t"), F.col("db") + size - F.col("t"))
    return at.groupBy("query_id", "e", "lo", "t", "i").agg(F.sum(F.col("w") * way).alias("sd")).drop("i").distinct()
