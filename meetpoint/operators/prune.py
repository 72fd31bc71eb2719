"""Windows that shrink the search space: convex hulls in one or two phases, and exact metric balls."""

from __future__ import annotations

import numpy as np
import pandas as pd
from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from ..functions import columns as C
from . import exact, kdtree
from . import index as ix
from .index import Packed
from .network import GRAIN, RoadNetwork
from .search import Live, Window

#: Vertices whose positions are sent to every task at most (24 bytes each).
BROADCAST_VERTICES = 4_000_000


def hull(spots: DataFrame) -> DataFrame:
    """``query_id, corners, xmin, xmax, ymin, ymax`` of ``(query_id, x, y, v)``; of equal positions the smallest v counts."""
    one = spots.groupBy("query_id", "x", "y").agg(F.min("v").alias("v"))
    return C.with_hull(one.groupBy("query_id").agg(F.collect_list(F.struct("x", "y", "v")).alias("pts")), "pts", "corners")


def end_hull(points: DataFrame, net: RoadNetwork) -> DataFrame:
    """First phase: the hull of both ends of every edge that holds a point, which contains the points themselves."""
    ends = points.select("query_id", F.explode(F.array("u", "v")).alias("v")).distinct()
    return hull(ends.join(net.vertices, "v"))


def corner_pairs(hulls: DataFrame) -> DataFrame:
    """``query_id, seg, a, b`` of cyclically neighbouring corners; two corners give one pair, one gives itself."""
    n = F.size("corners")
    each = hulls.select("query_id", F.posexplode("corners").alias("seg", "c"), "corners", n.alias("n")).where((F.col("n") != 2) | (F.col("seg") == 0))
    nxt = F.when(F.col("seg") + 1 < F.col("n"), F.col("seg") + 2).otherwise(1)
    return each.select("query_id", "seg", F.col("c.v").alias("a"), F.element_at("corners", nxt).getField("v").alias("b"))


def path_hull(points: DataFrame, net: RoadNetwork, index: DataFrame | Packed) -> DataFrame:
    """Second phase: the hull of all vertices on shortest paths between neighbouring corners of the first."""
    way = ix.path(corner_pairs(end_hull(points, net)), index)
    return hull(way.select("query_id", "v").distinct().join(net.vertices, "v"))


def inside(hulls: DataFrame, tree: DataFrame) -> DataFrame:
    """``query_id, v`` of the vertices inside or on each hull: bounding box first, then every edge of the hull.

    Vertices that are few enough are sent to the tasks, which test a hull's edges on all of its box's vertices at once.
    """
    spots = tree.where("x IS NOT NULL AND y IS NOT NULL").select("v", "x", "y")
    if spots.count() > BROADCAST_VERTICES:
        return kdtree.range_query(tree, hulls).where(C.in_hull("x", "y", "corners")).select("query_id", "v")
    held = spots.orderBy("x").toPandas()  # bounded by the check above
    shared = hulls.sparkSession.sparkContext.broadcast(tuple(held[c].to_numpy(np.int64) for c in ("v", "x", "y")))

    def run(batches):
        vs, xs, ys = shared.value
        for b in batches:
            for q, cx, cy, xmin, xmax, ymin, ymax in b.itertuples(index=False):
                box = slice(np.searchsorted(xs, xmin), np.searchsorted(xs, xmax, side="right"))
                some = np.flatnonzero((ys[box] >= ymin) & (ys[box] <= ymax)) + box.start
                for x1, y1, x2, y2 in zip(cx, cy, np.roll(cx, -1), np.roll(cy, -1)):
                    some = some[(x2 - x1) * (ys[some] - y1) - (xs[some] - x1) * (y2 - y1) >= 0]
                yield pd.DataFrame({"query_id": np.full(some.size, q), "v": vs[some]})

    asked = hulls.where("query_id IS NOT NULL").select("query_id", F.col("corners.x").alias("cx"), F.col("corners.y").alias("cy"), "xmin", "xmax", "ymin", "ymax")
    partitions = max(1, int(hulls.sparkSession.conf.get("spark.sql.shuffle.partitions")))
    return asked.repartition(partitions, "query_id").mapInPandas(run, "query_id long, v long")


def _inside_in_tasks(hulls: DataFrame, net: RoadNetwork, index: Live) -> Window:
    """The vertices of ``inside``, found where they are priced; the caller bounds their number."""
    held = net.vertices.where("x IS NOT NULL AND y IS NOT NULL").toPandas()
    at = np.searchsorted(index.graph.ids, held["v"])
    known = np.append(index.graph.ids, np.iinfo(np.int64).max)[at] == held["v"]
    rows = (at[known], held["x"].to_numpy(np.int64)[known], held["y"].to_numpy(np.int64)[known])
    shared = hulls.sparkSession.sparkContext.broadcast(rows)

    def mask(_, row):
        at, xs, ys = shared.value
        some = np.flatnonzero((xs >= row["xmin"]) & (xs <= row["xmax"]) & (ys >= row["ymin"]) & (ys <= row["ymax"]))
        for x1, y1, x2, y2 in zip(row["cx"], row["cy"], np.roll(row["cx"], -1), np.roll(row["cy"], -1)):
            some = some[(x2 - x1) * (ys[some] - y1) - (xs[some] - x1) * (y2 - y1) >= 0]
        return at[some]

    return Window(hulls.select("query_id", F.col("corners.x").alias("cx"), F.col("corners.y").alias("cy"), "xmin", "xmax", "ymin", "ymax"), mask)


def hull_window(points: DataFrame, net: RoadNetwork, index: DataFrame | Packed, phases: int = 2, seed: DataFrame | None = None, depth: int = 4) -> DataFrame:
    """The best of the group's points and of the vertices within its hull.  A heuristic: the optimum may lie outside."""
    hulls = end_hull(points, net) if phases == 1 else path_hull(points, net, index)
    if isinstance(index, Live) and net.vertices.count() <= BROADCAST_VERTICES:
        return exact.vertex_scan(points, index, candidates=_inside_in_tasks(hulls, net, index), seed=seed)
    return exact.vertex_scan(points, index, candidates=inside(hulls, kdtree.build(net.vertices, depth)), seed=seed)


def ball(points: DataFrame, net: RoadNetwork, centre: DataFrame, index: DataFrame | Packed | Live | None = None) -> DataFrame:
    """``query_id, v``: all vertices that can beat ``centre(query_id, v, sd)``.

    By the triangle inequality a vertex farther than 2 C / W from a place of cost C, with W the total weight, costs more
    than C.  This window loses no optimum on any network.
    """
    weight = points.groupBy("query_id").agg(F.sum("w").alias("total"))
    reach = centre.join(weight, "query_id").where("total > 0").select("query_id", F.col("v").alias("src"), F.floor(2 * F.col("sd") / F.col("total")).alias("r"))
    if isinstance(index, Live):
        return index.within(reach)
    widest = reach.agg(F.max("r")).first()[0]
    if widest is None:
        return centre.select("query_id", "v")
    near = ix.build(net, "slice", reach, radius=int(widest) // GRAIN)
    return reach.join(near, "src").where(GRAIN * F.col("dist") <= F.col("r")).select("query_id", F.col("dst").alias("v"))


def euclid_bound(points: DataFrame, net: RoadNetwork, bound: DataFrame) -> DataFrame:
    """``query_id, v`` whose straight-line total does not exceed ``bound(query_id, bound)``.

    Only where no edge is shorter than the straight line between its ends; raises otherwise.
    """
    xy = net.vertices
    short = net.edges.join(xy.select(F.col("v").alias("u"), F.col("x").alias("xu"), F.col("y").alias("yu")), "u").join(xy.select("v", F.col("x").alias("xv"), F.col("y").alias("yv")), "v").where("len * len < (xu - xv) * (xu - xv) + (yu - yv) * (yu - yv)")
    if not short.isEmpty():
        raise ValueError("some edges are shorter than straight lines: Euclidean bounds do not hold")
    line = F.sqrt(F.pow(F.col("x") * 100 - F.col("px"), 2) + F.pow(F.col("y") * 100 - F.col("py"), 2)) * (GRAIN / 100)
    spots = points.select("query_id", "px", "py", "w")
    sums = spots.crossJoin(xy.select("v", "x", "y")).groupBy("query_id", "v").agg(F.sum(F.col("w") * line).alias("low"))
    return sums.join(bound, "query_id").where("low <= bound").select("query_id", "v")


def ball_scan(points: DataFrame, net: RoadNetwork, index: DataFrame | Packed, centre: DataFrame) -> DataFrame:
    """The exact answer, from the vertices of the ball around ``centre`` and the group's points."""
    near = exact.around(points, centre) if isinstance(index, Live) else ball(points, net, centre, index)
    return exact.vertex_scan(points, index, candidates=near)


def window_terms(points: DataFrame, net: RoadNetwork, index: DataFrame | Packed, depth: int = 4) -> DataFrame:
    """``query_id, ends, corners1, longest, corners2, inside1, inside2``: the sizes that the windows' cost depends on."""
    one, two = end_hull(points, net), path_hull(points, net, index)
    tree = kdtree.build(net.vertices, depth)
    ends = points.select("query_id", F.explode(F.array("u", "v")).alias("v")).groupBy("query_id").agg(F.count_distinct("v").alias("ends"))
    way = ix.path(corner_pairs(one), index).groupBy("query_id", "seg").count().groupBy("query_id").agg(F.max("count").alias("longest"))
    size = lambda h, a: h.select("query_id", F.size("corners").alias(a))
    count = lambda h, a: inside(h, tree).groupBy("query_id").agg(F.count("*").alias(a))
    out = ends.join(size(one, "corners1"), "query_id").join(way, "query_id").join(size(two, "corners2"), "query_id")
    return out.join(count(one, "inside1"), "query_id", "left").join(count(two, "inside2"), "query_id", "left").na.fill(0, ["inside1", "inside2"])

