"""Many shortest-path searches at once, and sums over groups of points that need no stored index.

The driver takes the vertices out of the network one by one, those of fewest neighbours first, and joins the neighbours
of each by the way over it.  What a vertex was joined to when it went are its upper neighbours.  All distances from a
batch of sources then take two passes over arrays: up from the sources, and down over all vertices by levels.  Networks
that grow dense on the way keep a core that is not taken out; between the passes, rounds over its arcs settle the core.
"""

from __future__ import annotations

import heapq
from array import array
from collections.abc import Callable, Iterator
from dataclasses import dataclass

import numpy as np
import pandas as pd
from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from ..plans.scratch import materialise
from .network import GRAIN, RoadNetwork

#: Sources of a batch, points of a block, and pairs of neighbours that are joined at most; denser networks keep a core.
BATCH, BLOCK, MOST_JOINS = 64, 4096, 40_000_000
#: As a core is chosen: how often a search goes over its arcs, and how many arcs a vertex costs besides its own.
ROUNDS, ROW = 8, 4
#: Sources of a batch where all vertices are searched from.
WIDE = 128
#: Ends of a group's edges that are searched from at most; for groups with more, candidates are.
FEW = 256
#: Groups times vertices whose least costs a task holds at once, and the columns of a point that a search needs.
ROOM, POINT = 8_000_000, ("e", "u", "v", "off_u", "off_v", "w")


class Contracted:
    """An adjacency prepared for batches of searches.  Vertices are known by their positions in ``ids``."""

    def __init__(self, graph, most_joins: int = MOST_JOINS):
        self.ids, n = graph.ids, graph.ids.size
        by = np.lexsort((graph.b, graph.a))
        self.near, self.len, self.at = graph.b[by], graph.len[by], np.searchsorted(graph.a[by], np.arange(n + 1))
        self.part = _components(n, graph.a, graph.b)
        most = min(int(graph.len.sum()), 2 * _farthest(self.part, self.near, self.len, self.at))  # no two vertices are farther apart
        self.dtype = np.int32 if most < 2**29 else np.int64
        self.inf = 2**30 if most < 2**29 else 2**60
        taken, core = _taken_out(graph, most_joins)
        self.graph = graph if core is not None else None
        self._levels(taken, np.empty((3, 0), np.int64) if core is None else core, most)

    def _levels(self, up: tuple, core: np.ndarray, most: int) -> None:
        order, to, over, ends = (np.array(x, np.int64) for x in up)
        n = self.ids.size
        level, degree, first = np.zeros(n, np.int64), np.zeros(n, np.int64), np.zeros(n, np.int64)
        rank = np.full(n, n)  # those of the core go last
        rank[order] = np.arange(order.size)
        degree[order], first[order] = np.diff(ends), ends[:-1]
        self.parent = np.full(n, -1)
        for v in order[::-1].tolist():
            if degree[v]:
                above = to[first[v] : first[v] + degree[v]]
                level[v] = 1 + level[above].max()
                self.parent[v] = above[rank[above].argmin()]
        within = np.bincount(core[0], minlength=n)
        by = np.lexsort((-within, -degree, level))  # the core has the first places
        self.place = np.empty(n, np.int64)
        self.place[by] = np.arange(n)
        self.parent = np.where(self.parent[by] >= 0, self.place[self.parent[by]], -1)
        self.tour = by[_preorder(self.parent)]
        self.ptr = np.concatenate([[0], np.cumsum(degree[by])]).astype(np.int64)
        arcs = np.repeat(first[by] - self.ptr[:-1], degree[by]) + np.arange(self.ptr[-1])
        # a longer arc is on no shortest path, and sums of two such numbers do not overflow
        self.to, self.over = self.place[to[arcs]], np.minimum(over[arcs], most).astype(self.dtype)
        cuts = np.searchsorted(level[by], np.arange(1, level.max() + 2)) if n else np.zeros(1, np.int64)
        self.core = int(np.count_nonzero(within))
        arcs = np.argsort(self.place[core[0]], kind="stable")
        self.core_ptr = np.append(0, np.cumsum(within[by][: self.core]))
        self.core_to, self.core_over = self.place[core[1][arcs]], np.minimum(core[2][arcs], most).astype(self.dtype)
        self.turns, self.down_to, self.down_over = _turns(self.ptr, self.to, self.over, cuts)
        self.rounds, self.round_to, self.round_over = _turns(self.core_ptr, self.core_to, self.core_over, np.array([0, self.core]))
        self.widest = max([1, *(hi - lo for lo, hi, _ in self.turns + self.rounds), *degree.tolist(), *within.tolist()])

    def distances(self, sources: np.ndarray, of: np.ndarray | None = None) -> np.ndarray:
        """Distances by vertex (of ``of``, else all) and source; ``inf`` where a source does not reach."""
        d = np.full((self.ids.size, sources.size), self.inf, self.dtype)
        self.ascend(d, self.place[sources])
        room = np.empty((self.widest, sources.size), self.dtype)
        if self.core:
            before = None
            while before is None or (before != d[: self.core]).any():
                before = d[: self.core].copy()
                self._take(d, self.rounds, (self.core_ptr, self.core_to, self.core_over), (self.round_to, self.round_over), room)
        self._take(d, self.turns, (self.ptr, self.to, self.over), (self.down_to, self.down_over), room)
        return d[self.place if of is None else self.place[of]]

    def ascend(self, d: np.ndarray, sources: np.ndarray) -> list[int]:
        """Put into ``d``, by place, the ways from the places ``sources`` that only go up; the places above them, the lower vertices first."""
        d[sources, np.arange(sources.size)] = 0
        seen = set()
        for s in sources.tolist():
            while s >= 0 and s not in seen:
                seen.add(s)
                s = int(self.parent[s])
        above = sorted(seen, reverse=True)  # upper neighbours have smaller places
        for x in above:
            a = slice(self.ptr[x], self.ptr[x + 1])
            to = self.to[a]
            d[to] = np.minimum(d[to], d[x] + self.over[a, None])
        return above

    @staticmethod
    def _take(d: np.ndarray, turns: list, each: tuple, listed: tuple, room: np.ndarray) -> None:
        """Shorten the ways in ``d`` by ``_turns``."""
        ptr, to, over = each
        for lo, hi, arcs in turns:
            one = arcs < 0
            a = slice(ptr[lo], ptr[hi]) if one else slice(arcs, arcs + hi - lo)
            ways = room[: a.stop - a.start]
            np.take(d, (to if one else listed[0])[a], axis=0, out=ways, mode="clip")
            ways += (over if one else listed[1])[a, None]
            here = d[lo:hi]
            np.minimum(here, np.minimum.reduce(ways, axis=0) if one else ways, out=here)

    def rows(self, sources: np.ndarray) -> np.ndarray:
        """Distances by source and vertex; -1 where a source does not reach."""
        d = np.ascontiguousarray(self.distances(sources).T).astype(np.int64)
        d[d >= self.inf] = -1
        return d

    def neighbours(self, v: int) -> np.ndarray:
        return self.near[self.at[v] : self.at[v + 1]]

    def nearby(self, source: int, targets: set[int]) -> dict[int, int]:
        """Distances of the vertices that a search reaches before it has all ``targets``."""
        best, heap, left = {}, [(0, source)], set(targets)
        while heap and left:
            d, v = heapq.heappop(heap)
            if v in best:
                continue
            best[v] = d
            left.discard(v)
            a = slice(self.at[v], self.at[v + 1])
            for w, n in zip(self.near[a].tolist(), self.len[a].tolist()):
                if w not in best:
                    heapq.heappush(heap, (d + n, w))
        return best

    def way(self, reach: np.ndarray, to: int) -> list[int]:
        """Positions from a source with distances ``reach`` to ``to``, back over the smallest neighbour on a shortest path."""
        out = [to]
        while reach[out[-1]] > 0:
            v = out[-1]
            a = slice(self.at[v], self.at[v + 1])
            out.append(int(self.near[a][reach[self.near[a]] + self.len[a] == reach[v]][0]))
        return out[::-1]


def _components(n: int, a: np.ndarray, b: np.ndarray) -> np.ndarray:
    label = np.arange(n)
    while True:
        new = label.copy()
        np.minimum.at(new, a, label[b])
        new = new[new]
        if (new == label).all():
            return label
        label = new


def _farthest(part: np.ndarray, near: np.ndarray, length: np.ndarray, at: np.ndarray) -> int:
    """The longest of the shortest ways from the least vertices of the components."""
    done, most = [False] * part.size, 0
    heap = [(0, v) for v in np.flatnonzero(part == np.arange(part.size)).tolist()]
    near, length, at = near.tolist(), length.tolist(), at.tolist()
    while heap:
        d, v = heapq.heappop(heap)
        if not done[v]:
            done[v], most = True, d
            for k in range(at[v], at[v + 1]):
                if not done[near[k]]:
                    heapq.heappush(heap, (d + length[k], near[k]))
    return most


def _turns(ptr: np.ndarray, to: np.ndarray, over: np.ndarray, cuts: np.ndarray) -> tuple[list, np.ndarray, np.ndarray]:
    """The steps ``(first, last, arcs)`` of a pass over places whose arcs begin at ``ptr``, and the two columns from ``arcs`` on.

    A level's vertices of most arcs take theirs at once (``arcs`` below 0), the others all their first
    ones, then all the second ones, and so on; so divided that the turns are fewest.
    """
    degree, turns, arcs, done = np.diff(ptr), [], [], 0
    for lo, hi in zip(cuts.tolist(), cuts[1:].tolist()):
        most = int((np.arange(hi - lo + 1) + np.append(degree[lo:hi], 0)).argmin())
        turns += [(x, x + 1, -1) for x in range(lo, lo + most)]
        lo += most
        for j in range(int(degree[lo]) if lo < hi else 0):
            k = int(np.searchsorted(-degree[lo:hi], -j))  # those with more than j
            arcs.append(ptr[lo : lo + k] + j)
            turns.append((lo, lo + k, done))
            done += k
    arcs = np.concatenate(arcs) if arcs else np.empty(0, np.int64)
    return turns, to[arcs], over[arcs]


def _preorder(parent: np.ndarray) -> np.ndarray:
    """The nodes of a forest so that those of each subtree follow upon each other; a node's ``parent`` is less, -1 for none."""
    up, size = parent.tolist(), [1] * parent.size
    for x in range(parent.size - 1, -1, -1):
        if up[x] >= 0:
            size[up[x]] += size[x]
    free, at, roots = [0] * parent.size, [0] * parent.size, 0
    for x, p in enumerate(up):
        if p < 0:
            at[x], roots = roots, roots + size[x]
        else:
            at[x] = free[p]
            free[p] += size[x]
        free[x] = at[x] + 1
    return np.argsort(np.array(at, np.int64))


def _taken_out(graph, most: int) -> tuple[tuple, np.ndarray | None]:
    """Vertices in the order in which they go, with their upper neighbours, and the arcs between those that stay.

    All go, and there is None for arcs, unless more than ``most`` pairs would be joined.  Then so many go that a search
    has least to do.
    """
    taken, core, best = _take_out(graph, most, graph.ids.size)
    if core is not None:
        taken, core, _ = _take_out(graph, None, best)
    return taken, core


def _take_out(graph, most: int | None, upto: int) -> tuple[tuple, np.ndarray | None, int]:
    """The first ``upto`` vertices in the order in which they go: these, their upper neighbours, the ways to them, where each one's begin.

    Then the arcs (from, to, length) between the others, None where no others are left, and after how many the arcs to
    go over were fewest.  It ends early where it joined, or cannot but join, more than ``most`` pairs.
    """
    near: list[dict[int, int]] = [dict() for _ in graph.ids]
    for a, b, n in zip(graph.a.tolist(), graph.b.tolist(), graph.len.tolist()):
        near[a][b] = min(n, near[a].get(b, n))
    heap = [(len(x), v) for v, x in enumerate(near)]
    heapq.heapify(heap)
    order, to, over, ends, gone = array("q"), array("q"), array("q"), array("q", [0]), [False] * len(near)
    inner = sum(map(len, near))
    wide = max(2 * inner, 1_000_000)  # what the driver may hold
    least, best = ROUNDS * (inner + ROW * len(near)), 0
    while heap and len(order) < upto:
        n, v = heapq.heappop(heap)
        if gone[v] or n != len(near[v]):
            continue
        if most is not None:
            most -= n * n // 2
            if most < 0 or inner > wide or (len(near) - len(order) - n) * (n * n // 2) > most:  # the least degree seldom falls before the end
                break
        gone[v] = True
        order.append(v)
        mine, near[v] = list(near[v].items()), {}
        to.extend([a for a, _ in mine])
        over.extend([x for _, x in mine])
        ends.append(len(to))
        inner -= 2 * n
        for a, _ in mine:
            del near[a][v]
        for i, (a, x) in enumerate(mine):
            of = near[a]
            for b, y in mine[i + 1 :]:
                if b not in of:
                    inner += 2
                    of[b] = near[b][a] = x + y
                elif x + y < of[b]:
                    of[b] = near[b][a] = x + y
        for a, _ in mine:
            heapq.heappush(heap, (len(near[a]), a))
        cost = len(to) + ROUNDS * (inner + ROW * (len(near) - len(order)))
        if cost < least:
            least, best = cost, len(order)
    core = None
    if len(order) < len(near):
        core = np.array([(a, b, x) for a, of in enumerate(near) for b, x in of.items()], np.int64).reshape(-1, 3).T
    return (order, to, over, ends), core, best


def batches_of(items: np.ndarray, size: int = BATCH) -> Iterator[np.ndarray]:
    for k in range(0, len(items), size):
        yield items[k : k + size]


@dataclass
class Window:
    """Vertices that each group may choose: ``mask(graph, row)`` gives their positions from the group's row of ``frame``.

    ``frame`` has a row for each ``query_id``; a group without one may choose no vertex.
    """

    frame: DataFrame
    mask: Callable


class Hunt:
    """The search for one group's cheapest place.

    From a vertex of cost C no place within (C - B) / W is as cheap as B, with W the group's weight, as each point is at
    most that much nearer.  So every priced vertex raises the least possible costs (``low``) of those around it, and all
    that must exceed the cheapest place known are dropped.  Only strictly dearer places are, or equal ones that the tie
    rule puts last: the answer is that of a full scan.
    """

    def __init__(self, g: Contracted, row: dict, masks: list, seed: tuple[int, int] | None, vertices: bool):
        self.query, self.seed, self.seq = int(row["query_id"]), seed, np.asarray(row["q_seq"], np.int64)
        self.c = c = {k: np.asarray(row[k], np.int64) for k in POINT}
        c["u"], c["v"] = np.searchsorted(g.ids, c["u"]), np.searchsorted(g.ids, c["v"])
        self.part, self.weight = int(g.part[c["u"][0]]), int(c["w"].sum())
        self.whole = bool((g.part[c["u"]] == self.part).all())
        self.own: tuple[int, int] | None = None
        self.where, self.least, self.scanned = -1, None, False
        self.bound = seed[1] if seed is not None else np.iinfo(np.int64).max
        self.alive = np.flatnonzero(g.part == self.part) if self.whole else np.empty(0, np.int64)
        for mask, asked in masks:
            if self.alive.size:
                self.alive = np.intersect1d(self.alive, mask(g, asked)) if asked is not None else self.alive[:0]
        self.vertices = vertices  # else they are priced only to prove points too dear
        if not vertices and seed is None:
            self.alive = self.alive[:0]
        self.n = (self.alive.size if vertices else int(seed is not None)) + (self.seq.size if self.whole else 0)
        self.low, self.own_low = np.zeros(g.ids.size, np.int64), np.zeros(self.seq.size, np.int64)

    def scan(self, g: Contracted) -> None:
        """Price every candidate of a group of few points: by searches from the ends of its edges."""
        c, cost = self.c, np.zeros(g.ids.size, np.int64)
        for j in batches_of(np.arange(self.seq.size), BATCH // 2):
            ends, at = np.unique(np.concatenate([c["u"][j], c["v"][j]]), return_inverse=True)
            reach = g.rows(ends)
            for k, iu, iv in zip(j.tolist(), at[: j.size], at[j.size :]):
                cost += c["w"][k] * np.minimum(c["off_u"][k] + GRAIN * reach[iu], c["off_v"][k] + GRAIN * reach[iv])
                self.price_own(k, reach[iu], reach[iv])
        if self.vertices and self.alive.size:
            self.where = int(self.alive[cost[self.alive].argmin()])  # the first of equal ones is the smallest
            self.least = int(cost[self.where])
        self.alive, self.scanned = self.alive[:0], True

    def wanted(self, share: int, draw: np.random.Generator) -> np.ndarray:
        """Vertices to price next: those that may be cheapest, and some from all over what is left."""
        if self.alive.size <= share:
            return self.alive
        half = share // 2
        hopeful = self.alive[np.argpartition(self.low[self.alive], half)[:half]]
        return np.union1d(hopeful, draw.choice(self.alive, share - half, replace=False))

    def price(self, g: Contracted, s: np.ndarray, d: np.ndarray) -> None:
        """Take in the distances ``d`` (vertex by source) from the vertices ``s``."""
        if not self.alive.size:
            return
        near = g.part[s] == self.part
        if not near.any():
            return
        if not near.all():
            s, d = s[near], d[:, near]
        cost = np.zeros(s.size, np.int64)
        blocks = [slice(k, k + BLOCK // 8) for k in range(0, self.seq.size, BLOCK // 8)]
        each = [ways(self.c, j, d) for j in blocks] if self.seq.size <= BLOCK else None
        for i, j in enumerate(blocks):
            cost += self.c["w"][j] @ (ways(self.c, j, d) if each is None else each[i])
        for i, j in enumerate(blocks):
            way = ways(self.c, j, d) if each is None else each[i]
            self.own_low[j] = np.maximum(self.own_low[j], (cost - self.weight * way).max(axis=1))
        on = np.isin(s, self.alive, assume_unique=True)
        self.low[s] = cost
        if self.vertices and on.any():
            k = np.flatnonzero(on)
            k = k[np.lexsort((s[k], cost[k]))[0]]
            if self.least is None or (cost[k], s[k]) < (self.least, self.where):
                self.least, self.where = int(cost[k]), int(s[k])
                self.bound = min(self.bound, self.least)
        left = self.alive[~np.isin(self.alive, s, assume_unique=True)]
        self.low[left] = np.maximum(self.low[left], (cost - self.weight * GRAIN * d[left].astype(np.int64)).max(axis=1))
        low = self.low[left]
        tie = low == self.bound if self.least != self.bound else (low == self.bound) & (left < self.where)
        self.alive = left[(low < self.bound) | tie]

    def own_left(self) -> np.ndarray:
        """The group's points that may be cheapest, once no vertex is left.

        Along an edge, the ways from points elsewhere are nowhere shorter than the straight line between those at its ends.
        """
        if not self.whole or self.scanned:
            return np.empty(0, np.int64)
        if self.weight == 0:
            return np.zeros(1, np.int64)
        some = np.flatnonzero(self.own_low <= self.bound)
        c, full = self.c, self.c["off_u"] + self.c["off_v"]
        pct = 100 * c["off_u"] // np.maximum(full, 1)
        out = []
        for k in some.tolist():
            on = c["e"] == c["e"][k]
            line = (100 - pct[k]) * int(self.low[c["u"][k]]) + pct[k] * int(self.low[c["v"][k]])
            line -= int((c["w"][on] * ((100 - pct[k]) * c["off_u"][on] + pct[k] * c["off_v"][on])).sum())
            if line <= 100 * self.bound:
                out.append(k)
        return np.array(out, np.int64)

    def price_own(self, k: int, reach_u: np.ndarray, reach_v: np.ndarray) -> None:
        sd = int((self.c["w"] * from_point(self.c, slice(None), k, reach_u, reach_v)).sum())
        self.own = min(x for x in (self.own, (sd, int(self.seq[k]))) if x is not None)

    def answer(self, ids: np.ndarray) -> tuple | None:
        found = []
        if self.own is not None:
            found.append((self.own[0], 0, self.own[1], "Q"))
        if self.least is not None:
            found.append((self.least, 1, int(ids[self.where]), "V"))
        if self.seed is not None:
            found.append((self.seed[1], 2, self.seed[0], "V"))
        if not found:
            return None
        sd, _, at, kind = min(found)
        return self.query, kind, at, sd, self.n


def hunt_all(g: Contracted, hunts: list[Hunt]) -> None:
    """Advance all hunts together: each batch of searches serves every group that still has vertices to price."""
    for h in hunts:
        if h.whole and np.union1d(h.c["u"], h.c["v"]).size <= FEW:
            h.scan(g)
    draw, share = np.random.default_rng(1), 2
    while live := [h for h in hunts if h.alive.size]:
        s = np.unique(np.concatenate([h.wanted(max(share, BATCH // len(live)) if share > 2 else share, draw) for h in live]))
        share = BATCH
        for some in batches_of(s):
            d = g.distances(some)
            for h in live:
                h.price(g, some, d)
    asked = [(h, int(k)) for h in hunts for k in h.own_left()]
    asked.sort(key=lambda x: int(x[0].c["u"][x[1]]))
    for k in range(0, len(asked), BATCH // 2):
        some = asked[k : k + BATCH // 2]
        ends, at = np.unique([h.c[end][i] for end in ("u", "v") for h, i in some], return_inverse=True)
        reach = g.rows(ends)
        for (h, i), iu, iv in zip(some, at[: len(some)], at[len(some) :]):
            h.price_own(i, reach[iu], reach[iv])


@dataclass
class Live:
    """An index of which nothing is stored: distances are searched in the tasks that use them."""

    net: RoadNetwork
    graph: Contracted

    def __post_init__(self):
        self.spark = self.net.vertices.sparkSession
        self.shared = self.spark.sparkContext.broadcast(self.graph)
        self.tasks = max(self.spark.sparkContext.defaultParallelism, int(self.spark.conf.get("spark.sql.shuffle.partitions")))

    def _points(self, points: DataFrame, whole: bool):
        """The points by group, for tasks; with ``whole`` only groups that lie in one component.  The caller bounds them."""
        rows = points.select("query_id", "q_seq", "e", "u", "v", "off_u", "off_v", "w").orderBy("query_id", "q_seq").toPandas()
        c = {k: rows.pop(k).to_numpy(np.int64) for k in list(rows)}  # a copy at a time
        c["u"], c["v"] = np.searchsorted(self.graph.ids, c["u"]), np.searchsorted(self.graph.ids, c["v"])
        part = self.graph.part[c["u"]]
        if whole and part.size:
            _, first, group = np.unique(c["query_id"], return_index=True, return_inverse=True)
            keep = (np.maximum.reduceat(part, first) == np.minimum.reduceat(part, first))[group]
            c, part = {k: x[keep] for k, x in c.items()}, part[keep]
        query, first = np.unique(c["query_id"], return_index=True)
        return c, query, np.append(first, part.size), part

    def sums(self, points: DataFrame, candidates: DataFrame | None = None) -> DataFrame:
        """``query_id, v, sd, n_terms`` for the vertices that a group's points all reach."""
        c, query, first, part = self._points(points, True)
        held = self.spark.sparkContext.broadcast((c, query, first, part[first[:-1]]))
        shared, listed = self.shared, candidates is not None

        def run(batches):
            g, (c, query, first, part) = shared.value, held.value
            size = BATCH if listed else WIDE
            for b in batches:
                for some in (b.iloc[k : k + size] for k in range(0, len(b), size)):
                    s = np.searchsorted(g.ids, some["v"].to_numpy()) if listed else g.tour[some["n"].to_numpy()]
                    ask = part[:, None] == g.part[s][None, :]
                    if listed:
                        on = np.zeros_like(ask)
                        for k, groups in enumerate(some["groups"]):
                            at = np.searchsorted(query, groups)
                            at[at == query.size] = 0
                            on[at[query[at] == groups] if query.size else [], k] = True
                        ask &= on
                    live = np.flatnonzero(ask.any(axis=1))
                    if not live.size:
                        continue
                    sd = totals(c, first, live, g.distances(s), g.inf)
                    q, k = np.nonzero(ask[live])
                    yield pd.DataFrame({"query_id": query[live[q]], "v": g.ids[s[k]], "sd": sd[q, k], "n_terms": (first[live + 1] - first[live])[q]})

        if listed:
            sources = candidates.groupBy("v").agg(F.collect_set("query_id").alias("groups")).join(self.known(), "v", "left_semi").repartition(self.tasks, "v")
        else:
            sources = self.toured()
        return sources.mapInPandas(run, "query_id long, v long, sd long, n_terms long")

    def best(self, points: DataFrame, windows: list[Window] = (), seed: DataFrame | None = None, vertices: bool = True) -> DataFrame:
        """``query_id, kind, cand_id, sd, n_candidates``: each group's cheapest place among its points and its vertices.

        The vertices are those that lie in all ``windows``; without ``vertices`` the seed's is the only one.  A task takes some of the groups and prices places until the
        others are proved dearer (see ``Hunt``), so few vertices are searched from, and no candidate leaves a task.  Where a
        core was kept, ways are short and hardly any place is proved dearer: all are priced then, once for all groups.
        """
        if self.graph.graph is not None and vertices and not windows and seed is None:
            large = points.groupBy("query_id").count().where(F.col("count") > FEW // 2).select("query_id")
            small = points.join(large, "query_id", "left_anti")
            return self._hunted(small, windows, seed, vertices).unionByName(self.everywhere(points.join(large, "query_id", "left_semi")))
        return self._hunted(points, windows, seed, vertices)

    def everywhere(self, points: DataFrame) -> DataFrame:
        """``best`` by the costs of all vertices.

        Along an edge, the ways from points elsewhere are nowhere shorter than the straight line between those at its
        ends.  So of the groups' points, only those are priced for which that line is not above the cheapest vertex.
        """
        points = materialise(points, "large")
        sums = materialise(self.sums(points), "sums")
        least = sums.groupBy("query_id").agg(F.min(F.struct("sd", "v")).alias("b"), F.count("*").alias("n")).select("query_id", "b.sd", "b.v", "n")
        on = points.groupBy("query_id", "e").agg(F.sum(F.col("w") * F.col("off_u")).alias("on_u"), F.sum(F.col("w") * F.col("off_v")).alias("on_v"))
        at = lambda end: sums.select("query_id", F.col("v").alias(end), F.col("sd").alias(f"sd_{end}"))
        share = lambda off: F.col(off).cast("double") / F.greatest(F.col("off_u") + F.col("off_v"), F.lit(1))
        line = share("off_v") * (F.col("sd_u") - F.col("on_u")) + share("off_u") * (F.col("sd_v") - F.col("on_v"))
        each = points.join(on, ["query_id", "e"]).join(at("u"), ["query_id", "u"]).join(at("v"), ["query_id", "v"]).join(F.broadcast(least.select("query_id", "sd")), "query_id")
        some = each.where(line <= F.col("sd") * (1 + 1e-9) + 1).select("query_id", "q_seq").toPandas()  # doubles, so a little more
        own = self.own(points, some=some).groupBy("query_id").agg(F.min(F.struct("sd", "q_seq")).alias("q"))
        sizes = points.groupBy("query_id").agg(F.count("*").alias("size"))
        found = least.join(own, "query_id", "left").join(sizes, "query_id")
        own_first = F.coalesce(F.col("q.sd") <= F.col("sd"), F.lit(False))
        return found.select("query_id", F.when(own_first, "Q").otherwise("V").alias("kind"), F.when(own_first, F.col("q.q_seq").cast("long")).otherwise(F.col("v")).alias("cand_id"), F.when(own_first, F.col("q.sd")).otherwise(F.col("sd")).alias("sd"), (F.col("n") + F.col("size")).alias("n_candidates"))

    def _hunted(self, points: DataFrame, windows: list[Window], seed: DataFrame | None, vertices: bool) -> DataFrame:
        members = F.array_sort(F.collect_list(F.struct("q_seq", *POINT)))
        asked = points.groupBy("query_id").agg(members.alias("p")).select("query_id", F.col("p.q_seq").alias("q_seq"), *[F.col(f"p.{c}").alias(c) for c in POINT])
        for i, x in enumerate(windows):
            asked = asked.join(x.frame.withColumn(f"window{i}", F.struct(*[c for c in x.frame.columns if c != "query_id"])).select("query_id", f"window{i}"), "query_id", "left")
        bound = seed is not None
        if bound:
            asked = asked.join(seed.select("query_id", F.col("v").alias("seed_v"), F.col("sd").alias("seed_sd")), "query_id", "left")
        shared, masks = self.shared, [x.mask for x in windows]

        def run(batches):
            g = shared.value
            size = max(1, min(BATCH, ROOM // max(1, g.ids.size)))
            for b in batches:
                for some in (b.iloc[k : k + size] for k in range(0, len(b), size)):
                    hunts = []
                    for row in some.to_dict("records"):
                        seeded = bound and not pd.isna(row["seed_sd"])
                        hunts.append(Hunt(g, row, [(m, row[f"window{i}"]) for i, m in enumerate(masks)], (int(row["seed_v"]), int(row["seed_sd"])) if seeded else None, vertices))
                    hunt_all(g, hunts)
                    found = [x for x in (h.answer(g.ids) for h in hunts) if x is not None]
                    yield pd.DataFrame(found, columns=["query_id", "kind", "cand_id", "sd", "n_candidates"])

        return asked.repartition(self.fewer(points)).mapInPandas(run, "query_id long, kind string, cand_id long, sd long, n_candidates long")

    def fewer(self, points: DataFrame) -> int:
        """Tasks for work that groups share: as many as run at once, more only where each has many groups."""
        groups = points.select("query_id").distinct().count()
        return max(self.spark.sparkContext.defaultParallelism, min(self.tasks, groups // BATCH))

    def known(self) -> DataFrame:
        """The vertices that have roads."""
        return self.spark.createDataFrame(pd.DataFrame({"v": self.graph.ids}), "v long")

    def spread(self, points: DataFrame) -> DataFrame:
        """``query_id, q_seq, total, nearest, farthest`` of each point's distances to the vertices that it reaches."""
        c, _, _, part = self._points(points, False)
        rank = np.empty_like(self.graph.tour)
        rank[self.graph.tour] = np.arange(rank.size)
        c["u"], c["v"] = rank[c["u"]], rank[c["v"]]
        by = np.argsort(c["u"])  # a component's vertices follow upon each other, and so do its points
        c, part = {k: c.pop(k)[by] for k in ("query_id", "q_seq", "u", "v", "off_u", "off_v")}, part[by]
        held, shared = self.spark.sparkContext.broadcast((c, part)), self.shared

        def run(batches):
            g, (c, part) = shared.value, held.value
            n = c["u"].size
            total, high = np.zeros(n, np.int64), np.full(n, -1)
            for b in batches:
                for s in batches_of(g.tour[b["n"].to_numpy()], WIDE):
                    d = g.distances(s, g.tour)
                    for p in np.unique(g.part[s]):
                        some = np.flatnonzero(part == p)
                        if some.size:
                            on = slice(some[0], some[-1] + 1)
                            reached = d[:, g.part[s] == p]
                            for j, way in short_ways(c, reached, on):
                                total[j] += way.sum(axis=1, dtype=np.int64 if int(way.max()) * way.shape[1] >= 2**31 else way.dtype)
                                high[j] = np.maximum(high[j], way.max(axis=1))
            hit = np.flatnonzero(high >= 0)
            near = np.minimum(c["off_u"], c["off_v"])  # no vertex is nearer than an end of the point's own edge
            yield pd.DataFrame({"query_id": c["query_id"][hit], "q_seq": c["q_seq"][hit], "total": total[hit], "nearest": near[hit], "farthest": high[hit]})

        each = self.toured().mapInPandas(run, "query_id long, q_seq int, total long, nearest long, farthest long")
        return each.groupBy("query_id", "q_seq").agg(F.sum("total").alias("total"), F.min("nearest").alias("nearest"), F.max("farthest").alias("farthest"))

    def toured(self) -> DataFrame:
        """``n``: numbers of the vertices in ``tour``, dealt out so that a task has neighbours, whose searches share most of their ways up."""
        return self.spark.range(0, self.graph.ids.size, 1, max(1, min(2 * self.spark.sparkContext.defaultParallelism, self.graph.ids.size // BATCH))).withColumnRenamed("id", "n")

    def pairs(self, points: DataFrame, candidates: DataFrame | None = None) -> DataFrame:
        """``query_id, q_seq, w, v, d`` for each point and each vertex (of ``candidates(query_id, v)``) that it reaches."""
        sources = self.known() if candidates is None else candidates.select("v").distinct().join(self.known(), "v", "left_semi")
        asked = None if candidates is None else candidates.select("query_id", "v").distinct()
        c, *_ = self._points(points, False)
        held, shared = self.spark.sparkContext.broadcast(c), self.shared

        def run(batches):
            g, c = shared.value, held.value
            for b in batches:
                for s in batches_of(np.searchsorted(g.ids, b["v"].to_numpy())):
                    d = g.distances(s)
                    for k in range(0, c["u"].size, BLOCK):
                        j = slice(k, k + BLOCK)
                        i, x = np.nonzero(d[c["u"][j]] < g.inf)
                        yield pd.DataFrame({"query_id": c["query_id"][j][i], "q_seq": c["q_seq"][j][i], "w": c["w"][j][i], "v": g.ids[s[x]], "d": ways(c, j, d)[i, x]})

        out = sources.repartition(self.tasks, "v").mapInPandas(run, "query_id long, q_seq int, w long, v long, d long")
        return out if asked is None else out.join(asked, ["query_id", "v"], "left_semi").select("query_id", "q_seq", "w", "v", "d")

    def own(self, points: DataFrame, each: bool = False, some: pd.DataFrame | None = None) -> DataFrame:
        """``query_id, q_seq, sd`` of the groups' own points (only ``some`` of them); or, with ``each``, ``query_id, i, j, w, d`` for every pair."""
        if some is not None:
            points = points.where(F.col("query_id").isin(some["query_id"].unique().tolist()))
        c, query, first, part = self._points(points, not each)
        group = np.repeat(np.arange(query.size), np.diff(first))
        held, shared = self.spark.sparkContext.broadcast((c, first, group)), self.shared
        order = np.lexsort((c["v"], c["u"]))
        if some is not None:
            order = order[pd.MultiIndex.from_arrays([c["query_id"], c["q_seq"]]).isin(pd.MultiIndex.from_frame(some[["query_id", "q_seq"]]))[order]]

        def run(batches):
            g, (c, first, group) = shared.value, held.value
            for b in batches:
                for ks in batches_of(b["k"].to_numpy(), BATCH // 2):
                    ends, at = np.unique(np.concatenate([c["u"][ks], c["v"][ks]]), return_inverse=True)
                    reach = np.concatenate([g.rows(x) for x in batches_of(ends)])
                    out = []
                    for k, iu, iv in zip(ks.tolist(), at[: ks.size], at[ks.size :]):
                        j = slice(first[group[k]], first[group[k] + 1])
                        d = from_point(c, j, k, reach[iu], reach[iv])
                        if each:
                            hit = np.flatnonzero(reach[iu][c["u"][j]] >= 0)
                            yield pd.DataFrame({"query_id": c["query_id"][k], "i": c["q_seq"][k], "j": c["q_seq"][j][hit], "w": c["w"][j][hit], "d": d[hit]})
                        else:
                            out.append((c["query_id"][k], c["q_seq"][k], int((c["w"][j] * d).sum())))
                    if out:
                        yield pd.DataFrame(out, columns=["query_id", "q_seq", "sd"])

        rows = self.spark.createDataFrame(pd.DataFrame({"n": np.arange(order.size), "k": order}), "n long, k long").repartitionByRange(self.tasks, "n") if order.size else self.spark.createDataFrame([], "n long, k long")
        return rows.mapInPandas(run, "query_id long, i int, j int, w long, d long" if each else "query_id long, q_seq int, sd long")

    def within(self, centres: DataFrame) -> DataFrame:
        """``query_id, v``: the vertices at most ``r`` stored units from ``centres(query_id, src, r)``."""
        shared = self.shared

        def run(batches):
            g = shared.value
            for b in batches:
                for some in (b.iloc[k : k + BATCH] for k in range(0, len(b), BATCH)):
                    d = g.rows(np.searchsorted(g.ids, some["src"].to_numpy()))
                    for q, r, row in zip(some["query_id"], some["r"], d):  # a ball may hold all vertices: one frame each
                        v = np.flatnonzero((row >= 0) & (row <= r // GRAIN))
                        yield pd.DataFrame({"query_id": np.full(v.size, q), "v": g.ids[v]})

        return centres.select("query_id", "src", "r").repartition(self.tasks, "query_id").mapInPandas(run, "query_id long, v long")

    def between(self, pairs: DataFrame) -> DataFrame:
        """``a, b, d`` for pairs of vertices: each ``a`` is searched from only until its farthest ``b`` is reached."""
        shared = self.shared

        def run(batches):
            g = shared.value
            for b in batches:
                out = []
                for source, targets in zip(b["a"], b["bs"]):
                    at = np.searchsorted(g.ids, [source, *targets]).tolist()
                    reached = g.nearby(at[0], set(at[1:]))
                    out += [(source, t, GRAIN * reached[x]) for t, x in zip(targets, at[1:]) if x in reached]
                yield pd.DataFrame(out, columns=["a", "b", "d"], dtype="int64")

        known = self.known()
        asked = pairs.select("a", "b").join(known.withColumnRenamed("v", "a"), "a", "left_semi").join(known.withColumnRenamed("v", "b"), "b", "left_semi")
        return asked.groupBy("a").agg(F.collect_list("b").alias("bs")).repartition(self.tasks, "a").mapInPandas(run, "a long, b long, d long")

    def path(self, pairs: DataFrame) -> DataFrame:
        shared = self.shared

        def run(batches):
            g = shared.value
            for b in batches:
                for some in (b.iloc[k : k + BATCH] for k in range(0, len(b), BATCH)):
                    reach, out = g.rows(np.searchsorted(g.ids, some["a"].to_numpy())), []
                    for d, q, seg, to in zip(reach, some["query_id"], some["seg"], np.searchsorted(g.ids, some["b"].to_numpy())):
                        if d[to] >= 0:
                            out += [(q, seg, k, g.ids[v], d[v]) for k, v in enumerate(g.way(d, int(to)))]
                    yield pd.DataFrame(out, columns=["query_id", "seg", "pos", "v", "dist_from_start"], dtype="int64")

        asked = pairs.select("query_id", "seg", "a", "b").repartition(self.tasks, "query_id", "seg")
        return asked.mapInPandas(run, "query_id long, seg int, pos int, v long, dist_from_start long")


def ways(c: dict, j, d: np.ndarray) -> np.ndarray:
    """By point of ``j`` and source: the way over the better end of the point's edge."""
    return np.minimum(c["off_u"][j][:, None] + GRAIN * d[c["u"][j]].astype(np.int64), c["off_v"][j][:, None] + GRAIN * d[c["v"][j]].astype(np.int64))


def from_point(c: dict, j, k: int, reach_u: np.ndarray, reach_v: np.ndarray) -> np.ndarray:
    """The ways from point ``k`` to those of ``j``, by the distances from its edge's ends, or along the edge."""
    a, b = c["off_u"][j], c["off_v"][j]
    by = [c[off][k] + np.minimum(a + GRAIN * reach[c["u"][j]], b + GRAIN * reach[c["v"][j]]) for off, reach in (("off_u", reach_u), ("off_v", reach_v))]
    d = np.minimum(*by)
    return np.where(c["e"][j] == c["e"][k], np.minimum(d, np.abs(a - c["off_u"][k])), d)


def short_ways(c: dict, d: np.ndarray, on: slice | np.ndarray, block: int = 512):
    """Blocks of the points ``on`` with their ``ways``, all of which are finite; a block's array is used again for the next.

    The numbers are as short as the longest way allows.
    """
    rows = np.arange(on.start, on.stop) if isinstance(on, slice) else on
    if not rows.size or not d.size:
        return
    most = GRAIN * int(d.max()) + int(max(c["off_u"][rows].max(), c["off_v"][rows].max()))
    kind = np.int32 if most < 2**31 else np.int64
    d = np.ascontiguousarray(d, kind) * kind(GRAIN)
    a, b = np.empty((block, d.shape[1]), kind), np.empty((block, d.shape[1]), kind)
    for k in range(0, rows.size, block):
        j = rows[k : k + block]
        x, y = a[: j.size], b[: j.size]
        for way, end, off in ((x, "u", "off_u"), (y, "v", "off_v")):
            np.take(d, c[end][j], axis=0, out=way, mode="clip")
            way += c[off][j].astype(kind)[:, None]
        yield (slice(j[0], j[-1] + 1) if isinstance(on, slice) else j), np.minimum(x, y, out=x)


def totals(c: dict, first: np.ndarray, live: np.ndarray, d: np.ndarray, inf: int) -> np.ndarray:
    """Weighted sums by group of ``live`` and source; points are gone through in blocks.  Those that a source does not reach are left to the caller."""
    rows = np.concatenate([np.arange(first[q], first[q + 1]) for q in live])
    starts = np.concatenate([[0], np.cumsum(first[live + 1] - first[live])])
    out = np.zeros((live.size, d.shape[1]), np.int64)
    d = np.where(d >= inf, 0, d) if int(d.max()) >= inf else d
    k = 0
    for j, way in short_ways(c, d, rows):
        lo, hi = int(np.searchsorted(starts, k, side="right")) - 1, int(np.searchsorted(starts, k + j.size))
        w, cuts = c["w"][j], np.maximum(starts[lo:hi] - k, 0)
        if hi - lo <= 32 and int(way.max()) * int(w.sum()) < 2**53:  # sums of floats are exact below that
            each = np.zeros((hi - lo, j.size))
            each[np.searchsorted(cuts, np.arange(j.size), side="right") - 1, np.arange(j.size)] = w
            out[lo:hi] += (each @ way.astype(np.float64)).astype(np.int64)
        else:
            out[lo:hi] += np.add.reduceat(w[:, None] * way.astype(np.int64), cuts, axis=0)
        k += j.size
    return out
