"""Greedy descent: from the vertex nearest to the centre of gravity, move to the best neighbour while that is better.

All groups advance together, one move a round; the rounds of a batch are those of its longest walk.
"""

from __future__ import annotations

import numpy as np
import pandas as pd
from pyspark.sql import DataFrame, Observation
from pyspark.sql import functions as F

from ..plans.scratch import materialise
from . import cost, exact, kdtree
from .index import BROADCAST_ARCS, Adjacency, Packed, adjacency
from .network import GRAIN, RoadNetwork
from .search import Live, batches_of

#: Vertices up to which the distance table (8 bytes a pair) is sent to tasks, and points of a group that one task walks.
MATRIX_SIDE, LARGEST_GROUP = 4096, 1_000_000


def centroid(points: DataFrame) -> DataFrame:
    """``query_id, sx, sy, scale``: the weighted mean position is ``(sx, sy) / scale``, kept as whole numbers."""
    return points.groupBy("query_id").agg(F.sum(F.col("w") * F.col("px")).alias("sx"), F.sum(F.col("w") * F.col("py")).alias("sy"), (F.sum("w") * 100).alias("scale")).where("scale > 0")


def start(points: DataFrame, net: RoadNetwork, depth: int = 4) -> DataFrame:
    return kdtree.nearest(kdtree.build(net.vertices, depth), centroid(points))


def descend(points: DataFrame, net: RoadNetwork, index: DataFrame | Packed, max_steps: int | None = None, start_from: DataFrame | None = None) -> tuple[DataFrame, DataFrame]:
    """The answers ``query_id, v, sd, n_steps, n_moves, start_v`` and the trace ``query_id, step, v, sd``.

    A step looks at all neighbours; the last one finds none strictly better.  Neighbours' costs are summed for the
    current vertices only.  Ties go to the smaller vertex.
    """
    arcs = materialise(net.arcs().withColumnRenamed("dst", "near"), "arcs")
    points = materialise(points, "points")
    sizes = materialise(cost.group_sizes(points), "sizes")
    begin = materialise(start(points, net) if start_from is None else start_from, "start")
    if isinstance(index, Live | Packed) and (isinstance(index, Live) or index.places.count() <= MATRIX_SIDE) and not sizes.where(F.col("n") > LARGEST_GROUP).count():
        return _descend_in_tasks(points, arcs, index, begin, max_steps)
    first = cost.sum_distance(points, index, begin)
    active = materialise(first.select("query_id", "v", "sd", F.col("v").alias("start_v"), F.lit(0).alias("n_moves")), "active")
    done, trace, step, live = [], [active.select("query_id", F.lit(0).alias("step"), "v", "sd")], 0, active.count()
    while live:
        step += 1
        near = active.join(arcs, active["v"] == arcs["src"]).select("query_id", F.col("near").alias("v"))  # distinct
        best = cost.sum_distance(points.join(active.select("query_id"), "query_id", "left_semi"), index, near).groupBy("query_id").agg(F.min_by(F.struct("v", "sd"), F.struct("sd", "v")).alias("b"))
        moved = active.join(best, "query_id", "left").withColumn("go", F.coalesce(F.col("b.sd") < F.col("sd"), F.lit(False)))
        moved = moved.select("query_id", F.when(F.col("go"), F.col("b.v")).otherwise(F.col("v")).alias("v"), F.when(F.col("go"), F.col("b.sd")).otherwise(F.col("sd")).alias("sd"), "start_v", (F.col("n_moves") + F.col("go").cast("int")).alias("n_moves"), "go")
        seen = Observation()
        moved = materialise(moved.observe(seen, F.count_if("go").alias("live")), "active")
        live = seen.get["live"]
        last = max_steps is not None and step >= max_steps
        done.append((moved if last else moved.where("NOT go")).select("query_id", "v", "sd", F.lit(step).alias("n_steps"), "n_moves", "start_v"))
        active = moved.where("go").drop("go")
        trace.append(active.select("query_id", F.lit(step).alias("step"), "v", "sd"))
        if last:
            break
    if not done:
        done = [active.select("query_id", "v", "sd", F.lit(0).alias("n_steps"), "n_moves", "start_v")]
    return cost.union_all(done), cost.union_all(trace)


class Walk:
    """A group's descent on the way."""

    def __init__(self, group: pd.DataFrame, ids: np.ndarray):
        self.query, self.first = int(group["query_id"].iat[0]), int(group["start_v"].iat[0])
        self.u, self.v = np.searchsorted(ids, group["u"]), np.searchsorted(ids, group["v"])
        self.w, self.off_u, self.off_v = (group[c].to_numpy(np.int64) for c in ("w", "off_u", "off_v"))
        at = int(np.searchsorted(ids, self.first))
        self.now = at if at < ids.size and ids[at] == self.first else None  # none: a vertex without roads
        self.known: dict[int, int | None] = {}
        self.sd, self.step, self.out, self.around = 0, 0, [], []

    def price(self, at: int, row: np.ndarray) -> None:
        du, dv = row[self.u], row[self.v]
        self.known[at] = None if (du < 0).any() else int((self.w * np.minimum(self.off_u + GRAIN * du, self.off_v + GRAIN * dv)).sum())

    def move(self, ids: np.ndarray) -> bool:
        """To the best of the vertices around, all of them priced, if that is better: is there more to look at?"""
        best = min(((self.known[x], x) for x in self.around if self.known[x] is not None), default=None)
        if not self.out:  # the start itself
            if best is None:
                return False
        else:
            self.step += 1
            if best is None or best[0] >= self.sd:
                return False
        self.sd, self.now = best
        self.out.append([self.query, self.step, int(ids[self.now]), self.sd, 0, 0, self.first, False])
        return True

    def ended(self) -> list[list]:
        if self.out:
            self.out[-1][4:] = [self.step, len(self.out) - 1, self.first, True]
        return self.out


def _descend_in_tasks(points: DataFrame, arcs: DataFrame, index: Packed | Live, begin: DataFrame, max_steps: int | None) -> tuple[DataFrame, DataFrame]:
    """``descend`` in tasks: each walks its share of the groups, with the distance table or with searches from where it looks.

    The table's side and the largest group are bounded by the caller.
    """
    spark = points.sparkSession
    shared = spark.sparkContext.broadcast(index.graph if isinstance(index, Live) else _table(arcs, index))

    def walk(groups: list[pd.DataFrame]) -> list[tuple]:
        """All walks a move a round, so that a search serves every group that looks at its vertex."""
        held = shared.value
        searched = not isinstance(held, tuple)
        ids, near = (held.ids, held.neighbours) if searched else (held[0], held[2].__getitem__)
        walks = [w for w in (Walk(g, ids) for g in groups) if w.now is not None]
        live = walks
        while live:
            asked: dict[int, list[Walk]] = {}
            for w in live:
                w.around = [int(x) for x in near(w.now)] if w.out else [w.now]
                for x in w.around:
                    if x not in w.known:
                        asked.setdefault(x, []).append(w)
            for some in batches_of(np.array(sorted(asked), np.int64)):
                for at, row in zip(some.tolist(), held.rows(some) if searched else held[1][some]):
                    for w in asked[at]:
                        w.price(at, row)
            live = [w for w in live if w.move(ids) and (max_steps is None or w.step < max_steps)]
        return [row for w in walks for row in w.ended()]

    def run(batches):
        rest, waiting, held = None, [], 0
        for b in batches:
            b = b if rest is None else pd.concat([rest, b])
            cuts = np.flatnonzero(np.diff(b["query_id"].to_numpy())) + 1
            parts = [b.iloc[x:y] for x, y in zip([0, *cuts], [*cuts, len(b)])]
            rest = parts[-1]  # it may go on in the next batch
            waiting, held = waiting + parts[:-1], held + len(b) - len(rest)
            if held > LARGEST_GROUP:
                yield frame(walk(waiting))
                waiting, held = [], 0
        if rest is not None and len(rest):
            yield frame(walk([*waiting, rest]))

    def frame(rows):
        return pd.DataFrame(rows, columns=["query_id", "step", "v", "sd", "n_steps", "n_moves", "start_v", "last"])

    dealt = points.join(begin.select("query_id", F.col("v").alias("start_v")), "query_id").select("query_id", "q_seq", "u", "v", "w", "off_u", "off_v", "start_v")
    tasks = index.fewer(points) if isinstance(index, Live) else max(1, int(spark.conf.get("spark.sql.shuffle.partitions")))
    walks = dealt.repartition(tasks, "query_id").sortWithinPartitions("query_id", "q_seq").mapInPandas(run, "query_id long, step int, v long, sd long, n_steps int, n_moves int, start_v long, last boolean")
    walks = materialise(walks, "walks")
    return walks.where("last").select("query_id", "v", "sd", "n_steps", "n_moves", "start_v"), walks.select("query_id", "step", "v", "sd")


def _table(arcs: DataFrame, index: Packed) -> tuple[np.ndarray, np.ndarray, list[list[int]]]:
    """The vertices, their distance table, and the places of each one's neighbours."""
    places = index.places.toPandas().sort_values("i")
    ids = places["v"].to_numpy(np.int64)
    held = index.rows.select("src", "reach").toPandas()
    table = np.full((ids.size, ids.size), -1, np.int64)
    if len(held):
        table[np.searchsorted(ids, held["src"])] = np.stack(held["reach"].to_numpy())
    near: list[list[int]] = [[] for _ in ids]
    for a, b in zip(*(np.searchsorted(ids, c) for c in arcs.select("src", "near").orderBy("src", "near").toPandas().to_numpy(np.int64).T)):
        near[a].append(int(b))
    return ids, table, near


def forest(surface: DataFrame, net: RoadNetwork) -> DataFrame:
    """``query_id, v, root``: where a descent from each vertex ends, by pointer jumping over the whole surface.

    A group's surface has a row for each vertex, so it fits into a task where the network's arcs do.
    """
    arcs = net.arcs()
    if arcs.count() <= BROADCAST_ARCS:
        return _forest_in_tasks(surface, adjacency(net))
    near = surface.join(net.arcs(), F.col("v") == F.col("src")).select("query_id", F.col("v").alias("at"), F.col("sd").alias("own"), "dst")
    priced = near.join(surface.select("query_id", F.col("v").alias("dst"), F.col("sd").alias("their")), ["query_id", "dst"])
    best = priced.where("their < own").groupBy("query_id", "at").agg(F.min_by("dst", F.struct("their", "dst")).alias("root"))
    links = materialise(surface.select("query_id", "v").join(best.withColumnRenamed("at", "v"), ["query_id", "v"], "left").withColumn("root", F.coalesce("root", "v")), "links")
    while True:
        jump = links.select("query_id", F.col("v").alias("root"), F.col("root").alias("further"))
        nxt = materialise(links.join(jump, ["query_id", "root"]).select("query_id", "v", F.col("further").alias("root"), (F.col("further") != F.col("root")).alias("changed")), "links")
        links = nxt.drop("changed")
        if nxt.where("changed").isEmpty():
            return links


def _forest_in_tasks(surface: DataFrame, graph: Adjacency) -> DataFrame:
    shared = surface.sparkSession.sparkContext.broadcast((graph.ids, graph.a.astype(np.int32), graph.b.astype(np.int32)))

    def run(rows: pd.DataFrame) -> pd.DataFrame:
        ids, a, b = shared.value
        v, sd = rows["v"].to_numpy(np.int64), rows["sd"].to_numpy(np.int64)
        at = np.searchsorted(ids, v)
        cost = np.full(ids.size, -1)
        cost[at] = sd
        better = (cost[a] >= 0) & (cost[b] >= 0) & (cost[b] < cost[a])
        a, b = a[better], b[better]
        by = np.lexsort((b, cost[b], a))
        a, b = a[by], b[by]
        first = np.flatnonzero(np.r_[True, a[1:] != a[:-1]]) if a.size else by
        root = np.arange(ids.size)
        root[a[first]] = b[first]
        while (further := root[root]).tobytes() != root.tobytes():
            root = further
        return pd.DataFrame({"query_id": rows["query_id"], "v": v, "root": ids[root[at]]})

    return surface.groupBy("query_id").applyInPandas(run, "query_id long, v long, root long")


def with_points(answer: DataFrame, points: DataFrame, index: DataFrame | Packed) -> DataFrame:
    """A descent's answer improved by the group's own points, which it never visits."""
    if isinstance(index, Live):
        return cost.in_parts(points, lambda some: index.best(some, seed=answer.join(some.select("query_id").distinct(), "query_id", "left_semi"), vertices=False))
    own = cost.point_sums(points, index).select("query_id", F.lit("Q").alias("kind"), F.col("q_seq").cast("long").alias("cand_id"), "sd")
    return exact.choose(own.unionByName(answer.select("query_id", F.lit("V").alias("kind"), F.col("v").alias("cand_id"), "sd")))


def within_budget(points: DataFrame, net: RoadNetwork, index: DataFrame | Packed, budget: DataFrame) -> DataFrame:
    """``query_id, feasible, by``: is there a place of total at most ``budget(query_id, budget)``?

    A descent answers most groups; only those whose descent exceeds the budget are scanned exactly.
    """
    quick, _ = descend(points, net, index)
    asked = budget.join(quick.select("query_id", F.col("sd").alias("quick")), "query_id")
    rest = materialise(asked.where("quick > budget"), "rest")
    exact_ = exact.vertex_scan(points.join(rest, "query_id", "left_semi"), index)
    sure = asked.where("quick <= budget").select("query_id", F.lit(True).alias("feasible"), F.lit("greedy").alias("by"))
    return sure.unionByName(rest.join(exact_, "query_id").select("query_id", (F.col("sd") <= F.col("budget")).alias("feasible"), F.lit("exact").alias("by")))
