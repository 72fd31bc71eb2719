"""The shortest-path index: distances and predecessors from chosen sources.

``pred`` is the smallest neighbour through which a shortest path from ``src`` reaches ``dst``; this definition does not
depend on the algorithm.  Searches run inside Arrow tasks, many sources each, against an adjacency that is broadcast
after a check of its size.  Networks beyond that bound use ``mode='relax'``: rounds of joins, nothing broadcast.
"""

from __future__ import annotations

import functools
import heapq
import pickle
from dataclasses import dataclass

import numpy as np
import pandas as pd
import pyarrow as pa
from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from ..plans.scratch import materialise
from .network import RoadNetwork
from .search import BATCH, Contracted, Live, batches_of

#: Arcs whose adjacency is broadcast at most (24 bytes each).
BROADCAST_ARCS = 8_000_000
#: Labels that are sent to every task at most (8 or 12 bytes each), and pairs that a task looks up at once.
BROADCAST_LABELS, PAIRS = 30_000_000, 1_000_000
SCHEMA = "src long, dst long, dist long, pred long"


class Adjacency:
    """Arcs by source, for searches in a task."""

    def __init__(self, src, dst, length):
        self.ids = np.unique(np.concatenate([src, dst]))
        self.a, self.b, self.len = np.searchsorted(self.ids, src), np.searchsorted(self.ids, dst), length

    @functools.cached_property
    def out(self) -> list[list[tuple[int, int]]]:
        """Neighbours and lengths by position, for single searches."""
        out: list[list[tuple[int, int]]] = [[] for _ in self.ids]
        for a, b, n in zip(self.a.tolist(), self.b.tolist(), self.len.tolist()):
            out[a].append((b, n))
        return out

    def distances(self, source: int, radius: int | None = None) -> np.ndarray:
        """Distances from a vertex id by position in ``ids``; -1 where it does not reach (or not within ``radius``)."""
        best = [-1] * len(self.ids)
        at = int(np.searchsorted(self.ids, source))
        if at == len(self.ids) or self.ids[at] != source:
            return np.array(best)
        heap = [(0, at)]
        while heap:
            d, v = heapq.heappop(heap)
            if best[v] >= 0:
                continue
            if radius is not None and d > radius:
                break
            best[v] = d
            for w, n in self.out[v]:
                if best[w] < 0:
                    heapq.heappush(heap, (d + n, w))
        return np.array(best, np.int64)

    def predecessors(self, dist: np.ndarray) -> np.ndarray:
        """For each vertex the smallest neighbour id on a shortest path, -1 at the source and where nothing reaches."""
        tight = (dist[self.a] >= 0) & (dist[self.b] >= 0) & (dist[self.a] + self.len == dist[self.b])
        pred = np.full(len(self.ids), np.iinfo(np.int64).max)
        np.minimum.at(pred, self.b[tight], self.ids[self.a[tight]])
        return np.where(pred == np.iinfo(np.int64).max, -1, pred)


def adjacency(net: RoadNetwork) -> Adjacency:
    arcs = net.arcs()
    n = arcs.count()
    if n > BROADCAST_ARCS:
        raise ValueError("network too large to send to every task: build the index with mode='relax'")
    rows = arcs.toPandas()  # bounded by the check above
    return Adjacency(rows["src"].to_numpy(np.int64), rows["dst"].to_numpy(np.int64), rows["len"].to_numpy(np.int64))


def _rows(graphs: tuple[Adjacency, Contracted], sources: np.ndarray, radius: int | None):
    """Each source with its distances by position; -1 where it does not reach (or not within ``radius``)."""
    plain, quick = graphs
    at = np.searchsorted(plain.ids, sources)
    known = np.append(plain.ids, np.iinfo(np.int64).max)[at] == sources
    for s in sources[~known]:  # a vertex without roads
        yield int(s), np.full(plain.ids.size, -1)
    for some in batches_of(at[known]):
        for s, dist in zip(plain.ids[some], quick.rows(some)):
            yield int(s), dist if radius is None else np.where(dist <= radius, dist, -1)


def build(net: RoadNetwork, mode: str = "full", sources: DataFrame | None = None, radius: int | None = None) -> DataFrame:
    """``src, dst, dist, pred`` for all vertices (``full``) or for the distinct ``src`` of ``sources`` (``slice``).

    ``radius`` keeps only what lies within that length.  ``relax`` gives the same rows by joins alone.
    """
    wanted = net.vertices.select(F.col("v").alias("src")) if sources is None else sources.select("src").distinct()
    if mode == "relax":
        return relax(net, wanted, radius)
    plain = adjacency(net)
    shared = net.vertices.sparkSession.sparkContext.broadcast((plain, Contracted(plain)))

    def search(batches):
        graph = shared.value[0]
        for b in batches:
            for s, dist in _rows(shared.value, b["src"].to_numpy(), radius):
                hit = np.flatnonzero(dist >= 0)
                if hit.size:
                    pred = graph.predecessors(dist)[hit]
                    yield pd.DataFrame({"src": np.full(hit.size, s), "dst": graph.ids[hit], "dist": dist[hit], "pred": pd.array(np.where(pred < 0, 0, pred), dtype="Int64").copy()}).assign(pred=lambda f, p=pred: pd.Series(p).astype("Int64").mask(pd.Series(p < 0)))

    partitions = max(1, int(wanted.sparkSession.conf.get("spark.sql.shuffle.partitions")))
    return wanted.repartition(partitions, "src").mapInPandas(search, SCHEMA)


@dataclass
class Packed:
    """An index with one row for each source: ``rows(src, reach, pred)`` and ``places(v, i)``.

    ``reach[i]`` is the distance to the vertex at place ``i`` and ``pred[i]`` the place of its predecessor, -1 where there
    is none.  A distance is one element of one row, so candidates are looked up without a join for each of them.
    """

    rows: DataFrame
    places: DataFrame

    def unpacked(self) -> DataFrame:
        """The same index as ``src, dst, dist, pred``."""
        each = self.rows.select("src", F.posexplode(F.arrays_zip("reach", "pred")).alias("i", "x")).where("x.reach >= 0")
        before = self.places.select(F.col("v").alias("pred"), F.col("i").alias("p"))
        out = each.join(self.places, "i").select("src", F.col("v").alias("dst"), F.col("x.reach").alias("dist"), F.col("x.pred").alias("p"))
        return out.join(before, "p", "left").select("src", "dst", "dist", "pred")


def pack(net: RoadNetwork, sources: DataFrame | None = None, radius: int | None = None) -> Packed:
    """The index of ``build`` in packed form, for networks whose adjacency is broadcast."""
    spark = net.vertices.sparkSession
    graph = adjacency(net)
    shared = spark.sparkContext.broadcast((graph, Contracted(graph)))

    def search(batches):
        g = shared.value[0]
        for b in batches:
            for s, dist in _rows(shared.value, b["src"].to_numpy(), radius):
                pred = g.predecessors(dist)
                yield pd.DataFrame({"src": [int(s)], "reach": [dist], "pred": [np.where(pred < 0, -1, np.searchsorted(g.ids, pred))]})

    wanted = net.vertices.select(F.col("v").alias("src")) if sources is None else sources.select("src").distinct()
    partitions = max(1, int(spark.conf.get("spark.sql.shuffle.partitions")))
    rows = wanted.repartition(partitions, "src").mapInPandas(search, "src long, reach array<long>, pred array<long>")
    places = spark.createDataFrame(pd.DataFrame({"v": graph.ids, "i": np.arange(graph.ids.size, dtype=np.int32)}), "v long, i int")
    return Packed(rows, places)


def relax(net: RoadNetwork, sources: DataFrame, radius: int | None = None) -> DataFrame:
    """The index by rounds of joins: every round lengthens paths by an arc and keeps what improved."""
    arcs = materialise(net.arcs(), "arcs")
    known = materialise(sources.select("src", F.col("src").alias("dst"), F.lit(0).cast("long").alias("dist")), "dist")
    front = known
    while True:
        step = front.alias("f").join(arcs.alias("a"), F.col("f.dst") == F.col("a.src")).select(F.col("f.src").alias("src"), F.col("a.dst").alias("dst"), (F.col("f.dist") + F.col("a.len")).alias("dist"))
        if radius is not None:
            step = step.where(F.col("dist") <= radius)
        step = step.groupBy("src", "dst").agg(F.min("dist").alias("dist"))
        front = materialise(step.join(known.withColumnRenamed("dist", "old"), ["src", "dst"], "left").where("old IS NULL OR dist < old").select("src", "dst", "dist"), "front")
        if front.isEmpty():
            break
        known = materialise(known.unionByName(front).groupBy("src", "dst").agg(F.min("dist").alias("dist")), "dist")
    tight = known.alias("k").join(arcs.alias("a"), F.col("k.dst") == F.col("a.src")).select(F.col("k.src").alias("src"), F.col("a.dst").alias("dst"), (F.col("k.dist") + F.col("a.len")).alias("dist"), F.col("k.dst").alias("pred"))
    pred = tight.groupBy("src", "dst", "dist").agg(F.min("pred").alias("pred"))
    return known.join(pred, ["src", "dst", "dist"], "left").select("src", "dst", "dist", F.when(F.col("dist") > 0, F.col("pred")).alias("pred"))


def hub_labels(net: RoadNetwork) -> DataFrame:
    """``v, hub, dist``: every pair's distance is the least ``dist + dist`` over the hubs that both list.

    A vertex's hubs are those above it in the order in which the network is contracted, as far as the way that only goes
    up is a shortest one.  On a shortest path, the vertex that went last is a hub of both ends.  Tasks label a batch of
    vertices each; networks that keep a core are labelled in one task, see ``_hub_labels_by_degree``.
    """
    graph = contracted(net)
    if graph.graph is not None:
        return _hub_labels_by_degree(net)
    index = Live(net, graph)
    shared = index.shared

    def label(batches):
        g = shared.value
        ids = g.ids[np.argsort(g.place)]  # by place
        for b in batches:
            for some in batches_of(g.tour[b["n"].to_numpy()]):
                d = np.full((ids.size, some.size), g.inf, g.dtype)
                above = g.ascend(d, g.place[some])
                up = d[above]
                for x in above[::-1]:
                    a = slice(g.ptr[x], g.ptr[x + 1])
                    if a.start < a.stop:
                        d[x] = np.minimum(d[x], (d[g.to[a]] + g.over[a, None]).min(axis=0))
                k, i = np.nonzero(((up == d[above]) & (up < g.inf)).T)
                yield pd.DataFrame({"v": g.ids[some[k]], "hub": ids[np.array(above)[i]], "dist": up[i, k].astype(np.int64)})

    return index.toured().mapInPandas(label, "v long, hub long, dist long")


def _hub_labels_by_degree(net: RoadNetwork) -> DataFrame:
    """``hub_labels`` for networks that grow dense when contracted.

    Vertices become hubs by falling degree; a search from a hub stops where earlier hubs already give the distance.
    The order is inherently sequential, so one task does it; the adjacency bound applies.
    """
    spark = net.vertices.sparkSession
    shared = spark.sparkContext.broadcast(adjacency(net))

    def label(batches):
        for b in batches:
            if not len(b):
                continue
            g = shared.value
            labels: list[dict[int, int]] = [{} for _ in g.ids]
            order = sorted(range(len(g.ids)), key=lambda v: (-len(g.out[v]), v))
            for hub in order:
                mine, seen, heap = labels[hub], set(), [(0, hub)]
                while heap:
                    d, v = heapq.heappop(heap)
                    if v in seen:
                        continue
                    seen.add(v)
                    if any(x + mine[h] <= d for h, x in labels[v].items() if h in mine):
                        continue
                    labels[v][hub] = d
                    for w, n in g.out[v]:
                        if w not in seen:
                            heapq.heappush(heap, (d + n, w))
            rows = [(int(g.ids[v]), int(g.ids[h]), d) for v, ls in enumerate(labels) for h, d in ls.items()]
            yield pd.DataFrame(rows, columns=["v", "hub", "dist"], dtype="int64")

    return spark.range(1, numPartitions=1).mapInPandas(label, "v long, hub long, dist long")


class Labels:
    """Hub labels by vertex for look-ups in a task.  Vertices and hubs are known by their positions in ``ids``."""

    def __init__(self, v: np.ndarray, hub: np.ndarray, dist: np.ndarray):
        self.ids = np.unique(np.concatenate([v, hub]))
        v, hub = (np.searchsorted(self.ids, x).astype(np.int32) for x in (v, hub))
        by = np.lexsort((hub, v))
        short = not dist.size or int(dist.max()) < 2**29
        self.hub, self.dist, self.inf = hub[by], dist[by].astype(np.int32 if short else np.int64), 2**30 if short else 2**60
        self.at = np.searchsorted(v[by], np.arange(self.ids.size + 1))

    def distances(self, a: np.ndarray, b: np.ndarray) -> np.ndarray:
        """The distance of each pair of positions, ``inf`` or more where they have no hub in common."""
        (ua, ia), (ub, ib) = np.unique(a, return_inverse=True), np.unique(b, return_inverse=True)
        if ua.size * ub.size <= 8 * a.size:
            return self.table(ua, ub)[ib, ia]
        size = self.at[b + 1] - self.at[b]
        out, upto = np.full(a.size, self.inf, self.dist.dtype), np.cumsum(size)
        keys = np.repeat(np.arange(self.ids.size), np.diff(self.at)) * self.ids.size + self.hub
        for lo in (cuts := np.unique(np.searchsorted(upto, np.arange(0, upto[-1] + 1, 4 * PAIRS)))).tolist():
            j = slice(lo, cuts[cuts > lo][0] if (cuts > lo).any() else a.size)
            pair = np.repeat(np.arange(j.start, j.stop), size[j])
            mine = np.arange(pair.size) - np.repeat(np.cumsum(size[j]) - size[j], size[j]) + self.at[b[pair]]
            key = a[pair] * self.ids.size + self.hub[mine]
            found = np.minimum(np.searchsorted(keys, key), keys.size - 1)
            hit = keys[found] == key
            np.minimum.at(out, pair[hit], self.dist[found[hit]] + self.dist[mine[hit]])
        return out

    def table(self, a: np.ndarray, b: np.ndarray) -> np.ndarray:
        """The distances of all ``b`` (rows) from all ``a``: for each batch of these, over the hubs that it lists."""
        out = np.full((b.size, a.size), self.inf, self.dist.dtype)
        size = self.at[b + 1] - self.at[b]
        mine = np.arange(size.sum()) + np.repeat(self.at[b] - np.cumsum(size) + size, size)
        hub, dist, row = self.hub[mine], self.dist[mine], np.repeat(np.arange(b.size), size)
        room = np.empty((512, BATCH), self.dist.dtype)
        for k in range(0, a.size, BATCH):
            some = a[k : k + BATCH]
            listed = [slice(self.at[x], self.at[x + 1]) for x in some.tolist()]
            hubs = np.unique(np.concatenate([self.hub[x] for x in listed]))
            number = np.full(self.ids.size, -1, np.int32)
            number[hubs] = np.arange(hubs.size)
            from_hub = np.full((hubs.size, some.size), self.inf, self.dist.dtype)
            for i, x in enumerate(listed):
                from_hub[number[self.hub[x]], i] = self.dist[x]
            at = number[hub]
            shared = np.flatnonzero(at >= 0)
            at, over = at[shared], dist[shared]
            n = np.bincount(row[shared], minlength=b.size)
            first = np.cumsum(n) - n
            by = np.argsort(-n, kind="stable")
            for rows in batches_of(by, room.shape[0]):
                best = np.full((rows.size, some.size), self.inf, self.dist.dtype)
                for j in range(int(n[rows[0]])):
                    m = int(np.searchsorted(-n[rows], -j))  # those with more than j shared hubs
                    i, ways = first[rows[:m]] + j, room[:m, : some.size]
                    np.add(from_hub[at[i]], over[i, None], out=ways)
                    np.minimum(best[:m], ways, out=best[:m])
                out[rows, k : k + some.size] = best
        return out


def hub_distance(pairs: DataFrame, labels: DataFrame) -> DataFrame:
    """``a, b, dist`` for distinct pairs of vertices, over the hubs that both list.

    Tasks look labels up that are broadcast after a check of their number; beyond that they are joined on shared hubs.
    """
    if labels.count() > BROADCAST_LABELS:
        a, b = labels.select(F.col("v").alias("a"), "hub", F.col("dist").alias("da")), labels.select(F.col("v").alias("b"), "hub", F.col("dist").alias("db"))
        return pairs.join(a, "a").join(b, ["b", "hub"]).groupBy("a", "b").agg(F.min(F.col("da") + F.col("db")).alias("dist"))
    held = [pickle.loads(r.held) for r in labels.select("v", "hub", "dist").mapInPandas(_short, "held binary").toLocalIterator()]
    columns = [np.concatenate([np.empty(0, np.int64), *[x[i] for x in held]]).astype(np.int64) for i in range(3)]
    shared = pairs.sparkSession.sparkContext.broadcast(Labels(*columns))

    def meet(tables: list):
        g = shared.value
        table = pa.Table.from_batches(tables)
        a, b = (table.column(c).to_numpy() for c in ("a", "b"))
        i, j = (np.minimum(np.searchsorted(g.ids, x), max(0, g.ids.size - 1)) for x in (a, b))
        known = np.flatnonzero((g.ids[i] == a) & (g.ids[j] == b)) if g.ids.size else i[:0]
        if known.size:
            d = g.distances(i[known], j[known])
            hit = d < g.inf
            on = known[hit]
            yield pa.record_batch({"a": a[on], "b": b[on], "dist": d[hit].astype(np.int64)})

    def run(batches):
        tables, n = [], 0
        for b in batches:
            tables.append(b)
            n += b.num_rows
            if n >= PAIRS:
                yield from meet(tables)
                tables, n = [], 0
        if n:
            yield from meet(tables)

    return pairs.select("a", "b").mapInArrow(run, "a long, b long, dist long")


def _short(batches):
    """Rows of numbers as columns of the shortest types."""
    for b in batches:
        if len(b):
            columns = [b[c].to_numpy() for c in b]
            yield pd.DataFrame({"held": [pickle.dumps([x.astype(np.min_scalar_type(int(x.max()))) if x.min() >= 0 else x for x in columns])]})


def live(net: RoadNetwork) -> Live:
    """The index of ``pack`` without any stored row, for networks whose distances are too many to keep."""
    return Live(net, contracted(net))


def contracted(net: RoadNetwork) -> Contracted:
    """The network's adjacency, contracted in a task: what that needs on the way would fill the driver."""
    context = net.vertices.sparkSession.sparkContext
    shared = context.broadcast(adjacency(net))
    return pickle.loads(context.parallelize([0], 1).map(lambda _: pickle.dumps(Contracted(shared.value))).first())


def path(pairs: DataFrame, index: DataFrame | Packed | Live) -> DataFrame:
    """Vertices of the shortest path of each ``(query_id, seg, a, b)``: ``query_id, seg, pos, v, dist_from_start``.

    The index must hold the rows of source ``a``; the walk goes back from ``b`` inside them.
    """

    if isinstance(index, Live):
        return index.path(pairs)
    if isinstance(index, Packed):
        return _packed_path(pairs, index)

    def walk(asked: pd.DataFrame, rows: pd.DataFrame) -> pd.DataFrame:
        pred, dist = dict(zip(rows["dst"], rows["pred"])), dict(zip(rows["dst"], rows["dist"]))
        out = []
        for q, seg, a, b in asked[["query_id", "seg", "a", "b"]].itertuples(index=False):
            if b in dist:
                way = [b]
                while way[-1] != a:
                    way.append(int(pred[way[-1]]))
                out += [(q, seg, k, v, dist[v]) for k, v in enumerate(reversed(way))]
        return pd.DataFrame(out, columns=["query_id", "seg", "pos", "v", "dist_from_start"], dtype="int64")

    need = index.join(pairs.select(F.col("a").alias("src")).distinct(), "src", "left_semi")
    return pairs.groupBy("a").cogroup(need.groupBy("src")).applyInPandas(walk, "query_id long, seg int, pos int, v long, dist_from_start long")


def _packed_path(pairs: DataFrame, index: Packed) -> DataFrame:
    def walk(batches):
        for b in batches:
            out = []
            for q, seg, to, reach, pred in zip(b["query_id"], b["seg"], b["to"], b["reach"], b["pred"]):
                if reach[to] >= 0:
                    way = [to]
                    while pred[way[-1]] >= 0:
                        way.append(int(pred[way[-1]]))
                    out += [(q, seg, k, v, reach[v]) for k, v in enumerate(reversed(way))]
            yield pd.DataFrame(out, columns=["query_id", "seg", "pos", "i", "dist_from_start"], dtype="int64")

    asked = pairs.join(index.places.select(F.col("v").alias("b"), F.col("i").alias("to")), "b").select("query_id", "seg", F.col("a").alias("src"), "to")
    ways = asked.join(index.rows, "src").select("query_id", "seg", "to", "reach", "pred").mapInPandas(walk, "query_id long, seg int, pos int, i int, dist_from_start long")
    return ways.join(index.places, "i").select("query_id", "seg", "pos", "v", "dist_from_start")


def write(index: DataFrame, path: str) -> None:
    """Store an index clustered by source, the order in which every method reads it."""
    index.repartitionByRange("src").sortWithinPartitions("src", "dst").write.parquet(path)
