"""Table functions for SQL users: the meeting point of a group, and a shortest path.

``register(net)`` makes them known to the network's session:

    SELECT * FROM meeting_point(TABLE(SELECT * FROM points) PARTITION BY query_id)
    SELECT p.* FROM pairs, LATERAL road_path(a, b) p

Both search a broadcast adjacency, so its bound on arcs applies.  A partition holds one group; its points are kept in the
task (eight numbers each), and distances of one source at a time.  Larger groups go through the DataFrame methods.
"""

from __future__ import annotations

import functools

import numpy as np
from pyspark.sql.functions import udtf

from ..operators.index import adjacency
from ..operators.network import GRAIN, RoadNetwork

#: Sources whose distances a task keeps at once.
HELD = 64
COLUMNS = ("query_id", "q_seq", "e", "u", "v", "off_u", "off_v", "w")


def best_place(graph, rows: list[tuple]) -> tuple[str, int, int] | None:
    """``kind, cand_id, sd`` for one group's rows of ``COLUMNS``; None where its points do not reach one another."""
    _, seq, e, u, v, off_u, off_v, w = (np.array(c, np.int64) for c in zip(*rows))
    iu, iv = np.searchsorted(graph.ids, u), np.searchsorted(graph.ids, v)
    ways = functools.lru_cache(HELD)(lambda i: graph.distances(int(graph.ids[i])))
    if (ways(int(iu[0]))[iu] < 0).any():
        return None
    total, reached = np.zeros(graph.ids.size, np.int64), np.ones(graph.ids.size, bool)
    own = []
    for k in np.lexsort((iv, iu)):  # points on one edge follow each other
        du, dv = ways(int(iu[k])), ways(int(iv[k]))
        total += w[k] * np.minimum(off_u[k] + GRAIN * du, off_v[k] + GRAIN * dv)
        reached &= du >= 0
        over = lambda d, off: off + np.minimum(off_u + GRAIN * d[iu], off_v + GRAIN * d[iv])
        way = np.minimum(over(du, off_u[k]), over(dv, off_v[k]))
        way = np.where(e == e[k], np.minimum(way, np.abs(off_u - off_u[k])), way)
        own.append((int((w * way).sum()), 0, int(seq[k])))
    sums = np.where(reached, total, np.iinfo(np.int64).max)
    at = int(np.argmin(sums))
    sd, rank, place = min(min(own), (int(sums[at]), 1, int(graph.ids[at])))
    return "QV"[rank], place, sd


def way_between(graph, a: int, b: int) -> list[tuple[int, int, int]]:
    """``pos, v, dist_from_start`` along the shortest path that goes back over the smallest neighbours; none if there is none."""
    dist = graph.distances(a)
    at = int(np.searchsorted(graph.ids, b))
    if at == graph.ids.size or graph.ids[at] != b or dist[at] < 0:
        return []
    pred, way = graph.predecessors(dist), [b]
    while way[-1] != a:
        way.append(int(pred[np.searchsorted(graph.ids, way[-1])]))
    return [(k, v, int(dist[np.searchsorted(graph.ids, v)])) for k, v in enumerate(reversed(way))]


def register(net: RoadNetwork) -> None:
    """Register ``meeting_point`` and ``road_path`` on ``net``; a second call replaces them."""
    spark = net.vertices.sparkSession
    shared = spark.sparkContext.broadcast(adjacency(net))

    class MeetingPoint:
        def __init__(self):
            self.rows = []

        def eval(self, row):
            self.rows.append(tuple(row[c] for c in COLUMNS))

        def terminate(self):
            if self.rows and (best := best_place(shared.value, self.rows)):
                yield self.rows[0][0], *best

    class RoadPath:
        def eval(self, a: int, b: int):
            if a is not None and b is not None:
                yield from way_between(shared.value, a, b)

    spark.udtf.register("meeting_point", udtf(MeetingPoint, returnType="query_id long, kind string, cand_id long, sd long"))
    spark.udtf.register("road_path", udtf(RoadPath, returnType="pos int, v long, dist_from_start long"))
