"""Exact meeting points: a scan of vertices and query points, its variants, and the min-max contrast."""

from __future__ import annotations

import numpy as np
from pyspark.sql import DataFrame
from pyspark.sql import functions as F
from pyspark.sql.window import Window as Over

from ..plans.scratch import materialise
from . import cost
from .index import Packed, live
from .network import GRAIN, RoadNetwork
from .search import Live, Window


def _rank(kind: str = "kind"):
    return F.when(F.col(kind) == "Q", 0).when(F.col(kind) == "V", 1).otherwise(2)


def choose(costs: DataFrame, ties: str = "first") -> DataFrame:
    """The cheapest candidate of each group: points before vertices, then the smaller id; or, ``ties='all'``, every one."""
    costs = costs.withColumn("r", _rank())
    if ties == "all":
        best = costs.groupBy("query_id").agg(F.min("sd").alias("least"))
        return costs.join(best, "query_id").where("sd = least").select("query_id", "kind", "cand_id", "sd")
    best = costs.groupBy("query_id").agg(F.min_by(F.struct("kind", "cand_id", "sd"), F.struct("sd", "r", "cand_id")).alias("b"), F.count_if(F.col("kind") != "S").alias("n_candidates"))
    return best.select("query_id", F.when(F.col("b.kind") == "S", "V").otherwise(F.col("b.kind")).alias("kind"), "b.cand_id", "b.sd", "n_candidates")


def vertex_scan(points: DataFrame, index: DataFrame | Packed, candidates: DataFrame | None = None, seed: DataFrame | None = None, ties: str = "first", blocks: int = 2) -> DataFrame:
    """``query_id, kind, cand_id, sd, n_candidates``: the place of least total distance among vertices and points.

    ``candidates(query_id, v)`` limits the vertices.  ``seed(query_id, v, sd)`` bounds partial sums and joins the
    candidates in the last rank, so an equal earlier candidate still wins.
    """
    if isinstance(index, Live) and ties == "first":
        return _live_scan(points, index, candidates, seed)
    if seed is None:
        return choose(cost.candidate_costs(points, index, candidates), ties)
    if isinstance(index, Packed | Live):
        close = within_reach(points, index, seed)
        candidates = close if candidates is None else candidates.join(close, ["query_id", "v"], "left_semi")
    bound = seed.select("query_id", F.col("sd").alias("bound"))
    costs = cost.candidate_costs(points, index, candidates, bound=bound, blocks=blocks)
    return choose(costs.unionByName(seed.select("query_id", F.lit("S").alias("kind"), F.col("v").alias("cand_id"), "sd")), ties)


def _live_scan(points: DataFrame, index: Live, candidates: DataFrame | Window | None, seed: DataFrame | None) -> DataFrame:
    """``vertex_scan`` that leaves the candidates in the tasks, where most are proved too dear without being priced."""
    windows = [] if candidates is None else [candidates if isinstance(candidates, Window) else listed(candidates)]
    if seed is not None:
        windows.append(around(points, seed))
    return cost.in_parts(points, lambda some: index.best(some, windows, seed))


def listed(candidates: DataFrame) -> Window:
    """The vertices of ``candidates(query_id, v)``."""
    return Window(candidates.groupBy("query_id").agg(F.collect_set("v").alias("vs")), lambda g, row: np.flatnonzero(np.isin(g.ids, row["vs"])))


def around(points: DataFrame, centre: DataFrame) -> Window:
    """The vertices that can cost as little as ``centre(query_id, v, sd)``: those of ``within_reach``."""

    def ball(g, row):
        at = int(np.searchsorted(g.ids, row["src"]))
        if at == g.ids.size or g.ids[at] != row["src"]:  # a vertex without roads
            return np.empty(0, np.int64)
        d = g.rows(np.array([at]))[0]
        return np.flatnonzero((d >= 0) & (d <= row["r"] // GRAIN))

    return Window(reach(points, centre), ball)


def reach(points: DataFrame, centre: DataFrame) -> DataFrame:
    """``query_id, src, r``: how far from ``centre(query_id, v, sd)`` a place may lie that costs as little."""
    weight = points.groupBy("query_id").agg(F.sum("w").alias("total"))
    return centre.join(weight, "query_id").where("total > 0").select("query_id", F.col("v").alias("src"), F.floor(2 * F.col("sd") / F.col("total")).alias("r"))


def within_reach(points: DataFrame, index: Packed, seed: DataFrame) -> DataFrame:
    """``query_id, v``: the vertices that can cost as little as ``seed(query_id, v, sd)``, from one index row a group.

    A vertex farther than 2 C / W from a place of cost C, with W the total weight, costs more than C.
    """
    if isinstance(index, Live):
        return index.within(reach(points, seed))
    each = reach(points, seed).join(index.rows.select("src", "reach"), "src").select("query_id", "r", F.posexplode("reach").alias("i", "d"))
    return each.where((F.col("d") >= 0) & (GRAIN * F.col("d") <= F.col("r"))).join(index.places, "i").select("query_id", "v")


def surface(points: DataFrame, index: DataFrame | Packed) -> DataFrame:
    """``query_id, v, sd``: the group's total distance at every vertex."""
    return cost.sum_distance(points, index).select("query_id", "v", "sd")


def top_k(points: DataFrame, index: DataFrame | Packed, k: int = 5) -> DataFrame:
    costs = cost.candidate_costs(points, index).withColumn("r", _rank())
    order = Over.partitionBy("query_id").orderBy("sd", "r", "cand_id")
    return costs.withColumn("rank", F.row_number().over(order)).where(F.col("rank") <= k).select("query_id", "rank", "kind", "cand_id", "sd")


def flow_scan(points: DataFrame, net: RoadNetwork) -> DataFrame:
    """``vertex_scan`` for a large flow of groups: no distance is stored, shuffled or joined.

    The network is undirected, so a search from a candidate gives its distance to every point.  Each task searches from
    its share of the vertices and sums over all groups at once.  A group's own points are candidates whose distances
    follow from searches at its edges' ends, shared by all groups on those edges.  The adjacency and the points are
    broadcast behind checks of their sizes.
    """
    return vertex_scan(points, live(net))


def sub_edges(points: DataFrame, net: RoadNetwork) -> DataFrame:
    """The edges of the network as one group sees them, cut at its points: ``query_id, e, lo, hi, ea, eb, full``.

    ``lo`` and ``hi`` are offsets from the edge's first end in stored units, ``full`` is the whole edge's length in them.
    """
    whole = F.col("len") * GRAIN
    groups = points.select("query_id").distinct()
    marks = points.select("query_id", "e", F.col("off_u").alias("at")).distinct()
    busy = marks.join(net.edges, "e").select("query_id", "e", "u", "v", whole.alias("full"), "at")
    stops = busy.select("query_id", "e", "u", "v", "full", F.explode(F.array(F.lit(0).cast("long"), F.col("at"), F.col("full"))).alias("at")).distinct()
    nxt = Over.partitionBy("query_id", "e").orderBy("at")
    cut = stops.withColumn("hi", F.lead("at").over(nxt)).where("hi IS NOT NULL").withColumnRenamed("at", "lo")
    idle = groups.crossJoin(net.edges.select("e", "u", "v", whole.alias("full"))).join(marks.select("query_id", "e").distinct(), ["query_id", "e"], "left_anti").select("query_id", "e", "u", "v", "full", F.lit(0).cast("long").alias("lo"), F.col("full").alias("hi"))
    return cut.select(idle.columns).unionByName(idle)


def end_distances(points: DataFrame, net: RoadNetwork, index: DataFrame | Packed) -> DataFrame:
    """``query_id, e, lo, hi, q_seq, w, da, db``: each point's distance to both ends of each sub-edge of its group.

    Groups across components have no rows.
    """
    points = materialise(cost.connected(points, index), "connected")
    pieces = sub_edges(points, net)
    d = cost.pairwise(points, index)
    to_u, to_v = d.select("query_id", F.col("v").alias("u"), "q_seq", "w", F.col("d").alias("du")), d.select("query_id", "v", "q_seq", F.col("d").alias("dv"))
    joined = pieces.join(to_u, ["query_id", "u"]).join(to_v, ["query_id", "v", "q_seq"])
    own = points.select("query_id", "e", "q_seq", F.col("off_u").alias("at"))
    joined = joined.join(own, ["query_id", "e", "q_seq"], "left")
    to = lambda x: F.least(F.col("du") + x, F.col("dv") + F.col("full") - x, F.abs(F.col("at") - x))
    return joined.select("query_id", "e", "lo", "hi", "q_seq", "w", to(F.col("lo")).alias("da"), to(F.col("hi")).alias("db"))


def minmax(points: DataFrame, net: RoadNetwork, index: DataFrame | Packed) -> DataFrame:
    """``query_id, e, at, radius``: the place whose largest distance to the (unweighted) points is least.

    On a sub-edge every distance rises and then falls, so the largest one is least at an end or where a rising distance
    meets a falling one; all such crossings are evaluated.  ``at`` is twice the offset from the edge's first end.
    """
    d = end_distances(points, net, index)
    legs = materialise(d, "legs")
    key = ["query_id", "e", "lo", "hi"]
    a, b = legs.select(*key, "da").distinct(), legs.select(*key, "db").distinct()
    size = F.col("hi") - F.col("lo")
    crossing = a.join(b, key).select(*key, (F.col("db") + size - F.col("da")).alias("t2")).where((F.col("t2") >= 0) & (F.col("t2") <= 2 * size))
    ends = legs.select(*key).distinct().select(*key, F.explode(F.array(F.lit(0).cast("long"), 2 * size)).alias("t2"))
    spots = crossing.unionByName(ends).distinct()
    way = F.least(2 * F.col("da") + F.col("t2"), 2 * F.col("db") + 2 * size - F.col("t2"))
    reach = spots.join(legs, key).groupBy(*key, "t2").agg(F.max(way).alias("r2"))
    best = reach.groupBy("query_id").agg(F.min_by(F.struct("e", (2 * F.col("lo") + F.col("t2")).alias("at"), "r2"), F.struct("r2", "e", (2 * F.col("lo") + F.col("t2")).alias("at"))).alias("b"))
    return best.select("query_id", "b.e", "b.at", (F.col("b.r2") / 2).alias("radius"))
