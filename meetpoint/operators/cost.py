"""Distances between points and vertices, and their weighted sums over a group."""

from __future__ import annotations

from functools import reduce

from pyspark.sql import DataFrame
from pyspark.sql import functions as F
from pyspark.sql.window import Window

from ..plans.scratch import materialise
from . import points as P
from .index import Packed
from .network import GRAIN
from .search import Live

#: Points that are sent to every task at most (48 bytes each).
BROADCAST_POINTS = 2_000_000


def vertex_vertex(pairs: DataFrame, index: DataFrame) -> DataFrame:
    """``a, b, d`` for pairs of vertices: one index row each."""
    if isinstance(index, Live):
        return index.between(pairs)
    return pairs.join(index.select(F.col("src").alias("a"), F.col("dst").alias("b"), (GRAIN * F.col("dist")).alias("d")), ["a", "b"]).select("a", "b", "d")


def pairwise(points: DataFrame, index: DataFrame | Packed, candidates: DataFrame | None = None) -> DataFrame:
    """``query_id, q_seq, w, v, d``: the way from each point to each vertex its ends reach, over the better end.

    ``candidates(query_id, v)`` restricts the vertices: only their rows of the index are looked up.
    """
    if isinstance(index, Live):
        return in_parts(points, lambda some: index.pairs(some, candidates))
    if isinstance(index, Packed):
        if points.count() > BROADCAST_POINTS:
            return pairwise(points, index.unpacked(), candidates)
        return _packed_pairwise(points, index, candidates)
    ends = P.ends(points)
    if candidates is None:
        ways = ends.join(index.select("src", F.col("dst").alias("v"), "dist"), "src")
    else:
        asked = ends.join(candidates.select("query_id", "v").distinct(), "query_id")
        ways = asked.join(index.select("src", F.col("dst").alias("v"), "dist"), ["src", "v"])
    return ways.groupBy("query_id", "v", "q_seq").agg(F.first("w").alias("w"), F.min(F.col("off") + GRAIN * F.col("dist")).alias("d")).select("query_id", "q_seq", "w", "v", "d")


def in_parts(points: DataFrame, f) -> DataFrame:
    """``f`` of all points or, where they are more than are sent to tasks, of each part of the groups."""
    parts = -(-points.count() // BROADCAST_POINTS)
    if parts <= 1:
        return f(points)
    cut = materialise(points, "points")
    return union_all([f(cut.where(F.pmod(F.xxhash64("query_id"), F.lit(parts)) == k)) for k in range(parts)])


def spread(points: DataFrame, index: DataFrame | Packed | Live) -> DataFrame:
    """``query_id, q_seq, total, nearest, farthest`` of each point's distances to all vertices that it reaches."""
    if isinstance(index, Live):
        return in_parts(points, index.spread)
    return pairwise(points, index).groupBy("query_id", "q_seq").agg(F.sum("d").alias("total"), F.min("d").alias("nearest"), F.max("d").alias("farthest"))


def placed(points: DataFrame, index: Packed) -> DataFrame:
    """The points with the places of their edges' ends in the index."""
    place = lambda end, i: index.places.select(F.col("v").alias(end), F.col("i").alias(i))
    return points.join(place("u", "iu"), "u").join(place("v", "iv"), "v").select("query_id", "q_seq", "w", "off_u", "off_v", "iu", "iv")


def _packed_pairwise(points: DataFrame, index: Packed, candidates: DataFrame | None) -> DataFrame:
    """A candidate's row of the packed index holds its distances to all points' ends, so each term is two look-ups.

    The caller has bounded the number of points, and with them that of groups in a candidate's list.
    """
    rows, at = index.rows.select(F.col("src").alias("v"), "reach"), F.broadcast(placed(points, index))
    if candidates is None:
        each = rows.crossJoin(at)  # the whole search space
    else:
        lists = candidates.groupBy("v").agg(F.collect_set("query_id").alias("groups"))
        each = rows.join(lists, "v").select("v", "reach", F.explode("groups").alias("query_id")).join(at, "query_id")
    over = lambda i, off: F.when(F.get("reach", F.col(i)) >= 0, F.col(off) + GRAIN * F.get("reach", F.col(i)))
    return each.select("query_id", "q_seq", "w", "v", F.least(over("iu", "off_u"), over("iv", "off_v")).alias("d")).where("d IS NOT NULL")


def point_point(points: DataFrame, index: DataFrame | Packed) -> DataFrame:
    """``query_id, i, j, w, d`` for every ordered pair of a group's points: over an end of i's edge, or along the edge."""
    if isinstance(index, Live):
        return in_parts(points, lambda some: index.own(some, each=True))
    ends = P.ends(points)
    to_ends = pairwise(points, index, ends.select("query_id", F.col("src").alias("v"))).select("query_id", "v", F.col("q_seq").alias("j"), "w", "d")
    over = ends.select("query_id", F.col("q_seq").alias("i"), F.col("src").alias("v"), "off").join(to_ends, ["query_id", "v"]).select("query_id", "i", "j", "w", (F.col("off") + F.col("d")).alias("d"))
    p, q = points.select("query_id", F.col("q_seq").alias("i"), "e", F.col("off_u").alias("a")), points.select("query_id", F.col("q_seq").alias("j"), "w", "e", F.col("off_u").alias("b"))
    along = p.join(q, ["query_id", "e"]).select("query_id", "i", "j", "w", F.abs(F.col("a") - F.col("b")).alias("d"))
    return over.unionByName(along).groupBy("query_id", "i", "j").agg(F.first("w").alias("w"), F.min("d").alias("d"))


def group_sizes(points: DataFrame) -> DataFrame:
    return points.groupBy("query_id").agg(F.count("*").alias("n"))


def connected(points: DataFrame, index: DataFrame | Packed) -> DataFrame:
    """The points of the groups that lie in one component: an end of the first point's edge reaches them all."""
    first = points.groupBy("query_id").agg(F.min_by("u", "q_seq").alias("v"))
    whole = pairwise(points, index, first).groupBy("query_id").agg(F.count("*").alias("n")).join(group_sizes(points), ["query_id", "n"])
    return points.join(whole, "query_id", "left_semi")


def _sums(points: DataFrame, index: DataFrame | Packed, candidates: DataFrame | None) -> DataFrame:
    each = pairwise(points, index, candidates)
    return each.groupBy("query_id", "v").agg(F.sum(F.col("w") * F.col("d")).alias("sd"), F.count("*").alias("n_terms"))


def sum_distance(points: DataFrame, index: DataFrame | Packed, candidates: DataFrame | None = None, bound: DataFrame | None = None, blocks: int = 1) -> DataFrame:
    """``query_id, v, sd, n_terms``: weighted sums for candidate vertices that all points of the group reach.

    With ``bound(query_id, bound)``, points are summed in ``blocks``; a candidate whose partial sum exceeds the bound is
    no candidate of the next block, so its other terms are never looked up.  Equal costs survive for the tie rule.
    """
    if isinstance(index, Live):
        sums = in_parts(points, lambda some: index.sums(some, candidates))
        return sums if bound is None else sums.join(bound, "query_id").where("sd <= bound").drop("bound")
    sizes = group_sizes(points)
    if bound is None:
        sums = _sums(points, index, candidates)
    else:
        nth = F.row_number().over(Window.partitionBy("query_id").orderBy("q_seq"))  # numbers may have gaps
        numbered = materialise(points.withColumn("nth", nth % blocks), "numbered")
        sums = None
        for b in range(blocks):
            part = _sums(numbered.where(F.col("nth") == b), index, candidates)
            if sums is not None:
                more = part.select("query_id", "v", F.col("sd").alias("s"), F.col("n_terms").alias("t"))
                part = sums.join(more, ["query_id", "v"], "left").select("query_id", "v", (F.col("sd") + F.coalesce("s", F.lit(0))).alias("sd"), (F.col("n_terms") + F.coalesce("t", F.lit(0))).alias("n_terms"))
            elif b + 1 < blocks:  # groups without a point in this block go on unpriced
                none = points.select("query_id").distinct().join(numbered.where(F.col("nth") == b).select("query_id").distinct(), "query_id", "left_anti")
                part = part.unionByName(_unpriced(none, index, candidates))
            sums = materialise(part.join(bound, "query_id").where("sd <= bound").drop("bound"), "survivors")
            candidates = sums
    return sums.join(sizes, "query_id").where("n_terms = n").select("query_id", "v", "sd", "n_terms")


def _unpriced(groups: DataFrame, index: DataFrame | Packed, candidates: DataFrame | None) -> DataFrame:
    if candidates is None:
        every = index.places.select("v") if isinstance(index, Packed) else index.select(F.col("dst").alias("v")).distinct()
        candidates = groups.crossJoin(every)
    zero = F.lit(0).cast("long")
    return candidates.join(groups, "query_id", "left_semi").select("query_id", "v", zero.alias("sd"), zero.alias("n_terms")).distinct()


def point_sums(points: DataFrame, index: DataFrame | Packed) -> DataFrame:
    """``query_id, q_seq, sd`` of the group's own points as candidates, where they reach all points of the group."""
    if isinstance(index, Live):
        return in_parts(points, index.own)
    sums = point_point(points, index).groupBy("query_id", F.col("i").alias("q_seq")).agg(F.sum(F.col("w") * F.col("d")).alias("sd"), F.count("*").alias("n_terms"))
    return sums.join(group_sizes(points), "query_id").where("n_terms = n").select("query_id", "q_seq", "sd")


def candidate_costs(points: DataFrame, index: DataFrame | Packed, candidates: DataFrame | None = None, **options) -> DataFrame:
    """``query_id, kind, cand_id, sd`` of the points (kind Q, first) and the vertices (kind V)."""
    own = point_sums(points, index).select("query_id", F.lit("Q").alias("kind"), F.col("q_seq").cast("long").alias("cand_id"), "sd")
    vertices = sum_distance(points, index, candidates, **options).select("query_id", F.lit("V").alias("kind"), F.col("v").alias("cand_id"), "sd")
    return own.unionByName(vertices)


def abandon_trace(points: DataFrame, index: DataFrame | Packed, seed: DataFrame | None = None) -> DataFrame:
    """``query_id, n_candidates, full_terms, evaluated_terms`` of a sequential scan that abandons partial sums.

    Candidates come points first, then vertices by id; terms by ``q_seq``.  A term is evaluated while the sum before it
    is at most the least full sum of earlier candidates (and of the ``seed(query_id, bound)``).
    """
    pp = point_point(points, index).select("query_id", F.lit(0).alias("k"), F.col("i").cast("long").alias("c"), F.col("j").alias("q"), (F.col("w") * F.col("d")).alias("t"))
    pv = pairwise(points, index).select("query_id", F.lit(1).alias("k"), F.col("v").alias("c"), F.col("q_seq").alias("q"), (F.col("w") * F.col("d")).alias("t"))
    terms = pp.unionByName(pv)
    before = Window.partitionBy("query_id", "k", "c").orderBy("q").rowsBetween(Window.unboundedPreceding, -1)
    terms = terms.withColumn("prior", F.coalesce(F.sum("t").over(before), F.lit(0)))
    full = terms.groupBy("query_id", "k", "c").agg(F.sum("t").alias("sd"))
    earlier = Window.partitionBy("query_id").orderBy("k", "c").rowsBetween(Window.unboundedPreceding, -1)
    bounds = full.withColumn("bound", F.min("sd").over(earlier))
    if seed is not None:
        bounds = bounds.join(seed.withColumnRenamed("bound", "seed"), "query_id", "left").withColumn("bound", F.least("bound", "seed")).drop("seed")
    traced = terms.join(bounds, ["query_id", "k", "c"])
    return traced.groupBy("query_id").agg(F.count_distinct("k", "c").alias("n_candidates"), F.count("*").alias("full_terms"), F.count_if(F.col("bound").isNull() | (F.col("prior") <= F.col("bound"))).alias("evaluated_terms"))


def io_cost(points: DataFrame, n_vertices: DataFrame) -> DataFrame:
    """Index reads of a full scan with ``n_vertices(query_id, n_vertices)``: two for each vertex term, four for each point term."""
    return group_sizes(points).join(n_vertices, "query_id").select("query_id", (2 * F.col("n") * F.col("n_vertices") + 4 * F.col("n") * F.col("n")).alias("reads"))


def union_all(frames: list[DataFrame]) -> DataFrame:
    return reduce(DataFrame.unionByName, frames)
