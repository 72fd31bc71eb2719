"""Networks built from the given tables, from files, and small literal ones."""

from __future__ import annotations

import math
import pickle

import numpy as np
import pandas as pd
import pyarrow as pa
from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F
from pyspark.sql.window import Window

from ..functions.columns import lcg
from ..operators.network import RoadNetwork

#: Vertices whose positions a nearest-neighbour build sends to every task at most (24 bytes each).
BROADCAST_VERTICES = 4_000_000
#: Order lines of a task on average at most, and pairs of suppliers that it holds before it counts them.
LINES, PAIRS = 2_000_000, 8_000_000


def read(spark: SparkSession, sf_dir: str, name: str) -> DataFrame:
    return spark.read.parquet(f"{sf_dir}/{name}.parquet")


def _parts(spark, sf_dir) -> tuple[DataFrame, int, int]:
    part = read(spark, sf_dir, "part").select(F.col("p_partkey").alias("k"), F.col("p_size").cast("long").alias("size"))
    n = part.count()
    return part, n, math.ceil(math.sqrt(n))


def town(spark: SparkSession, sf_dir: str) -> RoadNetwork:
    """A jittered grid with missing roads, rivers with few bridges, and express roads that cross others without a vertex."""
    part, n, side = _parts(spark, sf_dir)
    at = lambda k: ((k % side) * 1000 + (k * 7919) % 601 - 300, F.floor(k / side) * 1000 + (k * 104729) % 601 - 300)
    k, col, row = F.col("k"), F.col("k") % side, F.floor(F.col("k") / side)
    vertices = part.select(k.alias("v"), at(k)[0].alias("x"), at(k)[1].alias("y"))
    right = part.where((col < side - 1) & (k + 1 < n) & (lcg(k, 1) % 100 < 75)).select(k.alias("u"), (k + 1).alias("v"), F.col("size").alias("detour"))
    below = part.where((k + side < n) & F.when(row % 6 == 3, col % 22 == 11).otherwise(lcg(k, 2) % 100 < 75)).select(k.alias("u"), (k + side).alias("v"))
    below = below.join(part.select(F.col("k").alias("v"), F.col("size").alias("detour")), "v").select("u", "v", "detour")
    express = part.where((k % 97 == 0) & (col < side - 6) & (k + 5 * side + 5 < n)).select(k.alias("u"), (k + 5 * side + 5).alias("v"), F.lit(0).cast("long").alias("detour"))
    pairs = right.unionByName(below).unionByName(express)
    (xu, yu), (xv, yv) = at(F.col("u")), at(F.col("v"))
    length = F.floor((F.floor(F.sqrt(((xu - xv) * (xu - xv) + (yu - yv) * (yu - yv)).cast("double"))) + 1) * (100 + F.col("detour")) / 100)
    return RoadNetwork(vertices, _numbered(pairs.select("u", "v", length.cast("long").alias("len"))), "town")


def _numbered(pairs: DataFrame) -> DataFrame:
    """Edges numbered by their ends.  Positions come from a range-partitioned sort: counts of the partitions, then ranks."""
    order = pairs.repartitionByRange("u", "v", "len").sortWithinPartitions("u", "v", "len").withColumn("p", F.spark_partition_id())
    ranked = order.withColumn("r", F.row_number().over(Window.partitionBy("p").orderBy("u", "v", "len")) - 1)
    from ..plans.scratch import materialise

    ranked = materialise(ranked, "edges")
    before = ranked.groupBy("p").agg(F.count("*").alias("n"))  # one row for each partition
    offsets = before.alias("a").join(before.alias("b"), F.col("b.p") < F.col("a.p"), "left").groupBy(F.col("a.p").alias("p")).agg(F.coalesce(F.sum("b.n"), F.lit(0)).alias("before"))
    return ranked.join(F.broadcast(offsets), "p").select((F.col("before") + F.col("r")).cast("long").alias("e"), "u", "v", "len")


def lattice(spark: SparkSession, sf_dir: str) -> RoadNetwork:
    """Full rows of a grid with all right and upward roads of length 1000: distances are Manhattan."""
    part, n, side = _parts(spark, sf_dir)
    last = (n // side) * side
    k = F.col("k")
    vertices = part.where(k < last).select(k.alias("v"), ((k % side) * 1000).alias("x"), (F.floor(k / side) * 1000).alias("y"))
    right = part.where((k < last) & (k % side < side - 1)).select(k.alias("u"), (k + 1).alias("v"))
    up = part.where(k + side < last).select(k.alias("u"), (k + side).alias("v"))
    return RoadNetwork(vertices, _numbered(right.unionByName(up).withColumn("len", F.lit(1000).cast("long"))), "lattice")


class _Cells:
    """Positions by square cells of the plane, for exact searches of nearest neighbours."""

    def __init__(self, v: np.ndarray, x: np.ndarray, y: np.ndarray):
        self.x0, self.y0 = (int(c.min()) if c.size else 0 for c in (x, y))
        wide, high = (int(c.max()) - low + 1 if c.size else 1 for c, low in ((x, self.x0), (y, self.y0)))
        self.side = max(1, math.isqrt(wide * high * 4 // max(1, v.size)), max(wide, high) // 4096)  # 4 to a cell on average
        self.columns, self.rows = -(-wide // self.side), -(-high // self.side)
        cell = (x - self.x0) // self.side * self.rows + (y - self.y0) // self.side
        by = np.lexsort((v, cell))
        self.v, self.x, self.y = v[by], x[by], y[by]
        self.at = np.searchsorted(cell[by], np.arange(self.columns * self.rows + 1))

    def nearest(self, v: int, x: int, y: int, k: int) -> list[tuple[int, int]]:
        """``(vertex, squared distance)`` of the ``k`` nearest but ``v`` itself; ties to the smaller vertex.

        Cells around the place are looked at, more and more, until the k-th found is nearer than all that lies outside.
        """
        cx, cy, r = (x - self.x0) // self.side, (y - self.y0) // self.side, 1
        while True:
            left, right, low, high = max(0, cx - r), min(self.columns - 1, cx + r), max(0, cy - r), min(self.rows - 1, cy + r)
            strips = [np.arange(self.at[c * self.rows + low], self.at[c * self.rows + high + 1]) for c in range(left, right + 1)]
            some = np.concatenate(strips)
            some = some[self.v[some] != v]
            d2 = (self.x[some] - x) ** 2 + (self.y[some] - y) ** 2
            some = some[(by := np.lexsort((self.v[some], d2))[:k])]
            d2 = d2[by]
            x_out, y_out = min(x - (self.x0 + (cx - r) * self.side), self.x0 + (cx + r + 1) * self.side - 1 - x) + 1, min(y - (self.y0 + (cy - r) * self.side), self.y0 + (cy + r + 1) * self.side - 1 - y) + 1
            everything = left == low == 0 and right == self.columns - 1 and high == self.rows - 1
            if everything or some.size == k and (k == 0 or d2[-1] < min(x_out, y_out) ** 2):
                return list(zip(self.v[some].tolist(), d2.tolist()))
            r *= 2


def knn(spark: SparkSession, sf_dir: str, k: int = 4) -> RoadNetwork:
    """Embeddings as points of the plane (their first two dimensions), joined to their ``k`` nearest."""
    e = F.col("embedding")
    vertices = read(spark, sf_dir, "embeddings").select(F.col("vec_id").cast("long").alias("v"), F.floor(e[0].cast("double") * 100000).cast("long").alias("x"), F.floor(e[1].cast("double") * 100000).cast("long").alias("y"))
    n = vertices.count()
    if n > BROADCAST_VERTICES:
        raise ValueError("too many vertices to send to every task; cut the plane into regions first")
    all_ = vertices.orderBy("v").toPandas()  # bounded by the check above
    shared = spark.sparkContext.broadcast(_Cells(*all_.to_numpy(np.int64).T))

    def near(batches):
        for b in batches:
            out = []
            for v, x, y in b.itertuples(index=False):
                out += [(min(v, w), max(v, w), d2) for w, d2 in shared.value.nearest(v, x, y, k)]
            yield pd.DataFrame(out, columns=["u", "v", "d2"], dtype="int64")

    partitions = max(1, int(spark.conf.get("spark.sql.shuffle.partitions")))
    pairs = vertices.repartition(partitions, "v").mapInPandas(near, "u long, v long, d2 long").distinct()
    return RoadNetwork(vertices, _numbered(pairs.select("u", "v", F.greatest(F.lit(1), F.ceil(F.sqrt(F.col("d2").cast("double")))).cast("long").alias("len"))), "knn")


def cosupply(spark: SparkSession, sf_dir: str, partners: int = 3) -> RoadNetwork:
    """Suppliers joined to the partners they share most orders with: an arbitrary graph, not a planar one."""
    lines = read(spark, sf_dir, "lineitem").select(F.col("l_orderkey").alias("o"), F.col("l_suppkey").cast("long").alias("s")).dropna()
    parts = max(1, int(spark.conf.get("spark.sql.shuffle.partitions")), lines.count() // LINES)
    held = lines.repartition(parts, "o").mapInArrow(lambda batches: _met(batches, parts), "p int, held binary")
    best = held.groupBy("p").applyInPandas(lambda rows: _closest(rows, partners), "u long, v long, n long")
    pairs = best.select(F.least("u", "v").alias("u"), F.greatest("u", "v").alias("v"), "n").distinct()
    supplier = read(spark, sf_dir, "supplier")
    vertices = supplier.select(F.col("s_suppkey").cast("long").alias("v"), (F.col("s_nationkey") * 1000).cast("long").alias("x"), F.floor("s_acctbal").cast("long").alias("y"))
    return RoadNetwork(vertices, _numbered(pairs.select("u", "v", F.floor(F.lit(1000000) / F.col("n")).cast("long").alias("len"))), "cosupply")


def _small(x: np.ndarray) -> np.ndarray:
    return x.astype(np.min_scalar_type(int(x.max()))) if x.size and x.min() >= 0 else x


def _met(batches, parts: int):
    """Who shares an order with whom: ``p, held`` with the pairs ``(u, v)`` of each part of the ``u``, and how often each occurs.

    A task has all lines of its orders.  Pairs are counted whenever ``PAIRS`` have come together, so a task's memory does
    not grow with the number of an order's suppliers squared.
    """
    tables = [pa.Table.from_batches([b]) for b in batches]
    if not tables:
        return
    lines = pa.concat_tables(tables)
    o, s = (lines.column(c).to_numpy() for c in ("o", "s"))
    ids = np.unique(s)
    part = (ids.astype(np.uint64) * np.uint64(0x9E3779B97F4A7C15) >> np.uint64(33)).astype(np.int64) % parts
    by = np.lexsort((ids, part))  # so numbered, the pairs of a part follow upon each other
    ids, part, number = ids[by], part[by], np.argsort(by)[np.searchsorted(ids, s)]
    by = np.lexsort((number, o))
    o, number = o[by], number[by]
    new = np.append(True, (o[1:] != o[:-1]) | (number[1:] != number[:-1]))
    o, number = o[new], number[new]

    def counted(keys: list[np.ndarray]) -> pa.RecordBatch:
        key = np.concatenate(keys)
        key.sort()
        first = np.flatnonzero(np.append(True, key[1:] != key[:-1]))
        n, key = np.diff(np.append(first, key.size)), key[first]
        u, v = key // ids.size, key % ids.size
        cuts = np.flatnonzero(np.append(True, part[u[1:]] != part[u[:-1]]))
        held = []
        for i, j in zip(cuts, np.append(cuts[1:], u.size)):
            runs = np.flatnonzero(np.append(True, u[i + 1 : j] != u[i : j - 1]))
            held.append(pickle.dumps((_small(ids[u[i:j][runs]]), _small(np.diff(np.append(runs, j - i))), _small(ids[v[i:j]]), _small(n[i:j]))))
        return pa.record_batch({"p": pa.array(part[u[cuts]], pa.int32()), "held": pa.array(held, pa.binary())})

    keys, size, at, apart = [], 0, np.arange(o.size), 0
    while at.size:
        apart += 1
        at = at[at + apart < o.size]
        at = at[o[at] == o[at + apart]]
        for some in (at[k : k + PAIRS // 2] for k in range(0, at.size, PAIRS // 2)):
            u, v = number[some], number[some + apart]
            keys += [u * ids.size + v, v * ids.size + u]
            size += 2 * some.size
            if size >= PAIRS:
                yield counted(keys)
                keys, size = [], 0
    if keys:
        yield counted(keys)


def _closest(rows: pd.DataFrame, partners: int) -> pd.DataFrame:
    """``u, v, n``: the ``partners`` that each ``u`` of a part shares most orders with; ties to the smaller one."""
    held = [pickle.loads(x) for x in rows["held"]]
    us, u = np.unique(np.concatenate([np.repeat(u.astype(np.int64), times) for u, times, _, _ in held]), return_inverse=True)
    vs, v = np.unique(np.concatenate([v.astype(np.int64) for _, _, v, _ in held]), return_inverse=True)
    key, n = u * vs.size + v, np.concatenate([n.astype(np.int64) for _, _, _, n in held])
    by = np.argsort(key, kind="stable")
    key = key[by]
    first = np.flatnonzero(np.append(True, key[1:] != key[:-1]))
    n, u, v = np.add.reduceat(n[by], first), key[first] // vs.size, key[first] % vs.size
    starts = np.flatnonzero(np.append(True, u[1:] != u[:-1]))
    size, left, out = np.diff(np.append(starts, u.size)), n.copy(), []
    for _ in range(partners):  # pairs come by u and v, so the first of a u's most frequent ones is the smallest
        most = np.maximum.reduceat(left, starts)
        hit = np.flatnonzero((left == np.repeat(most, size)) & (left > 0))
        hit = hit[np.append(True, u[hit[1:]] != u[hit[:-1]])] if hit.size else hit
        left[hit] = 0
        out.append(hit)
    hit = np.concatenate(out) if out else np.empty(0, np.int64)
    return pd.DataFrame({"u": us[u[hit]], "v": vs[v[hit]], "n": n[hit]})


def from_rows(spark: SparkSession, vertices: list[tuple], edges: list[tuple], name: str = "literal") -> RoadNetwork:
    """``vertices`` of ``(v, x, y)`` and ``edges`` of ``(u, v, len)``, numbered in the given order."""
    return RoadNetwork(spark.createDataFrame(vertices, "v long, x long, y long"), spark.createDataFrame([(i, *e) for i, e in enumerate(edges)], "e long, u long, v long, len long"), name)


def viaduct(spark: SparkSession) -> RoadNetwork:
    """Three towns whose fast roads cross a border road without a vertex and meet beyond it.

    Vertices 0, 1, 2 are the towns and 3 their slow local hub, all left of the border road 5-6; roads 3, 4, 5 lead over
    it to vertex 4.  Vertices 7 and 8 span the grid of partitions, whose middle line lies between 5-6 and 4.
    """
    xy = [(7000, 7000), (7000, 1000), (7500, 4000), (1000, 4000), (8500, 4000), (7900, 0), (7900, 8000), (0, 0), (16000, 16000)]
    pairs = [(0, 3), (1, 3), (2, 3), (0, 4), (1, 4), (2, 4), (5, 6), (3, 7), (5, 7), (6, 8)]
    length = lambda a, b: math.isqrt((xy[a][0] - xy[b][0]) ** 2 + (xy[a][1] - xy[b][1]) ** 2 - 1) + 1
    return from_rows(spark, [(v, *at) for v, at in enumerate(xy)], [(a, b, length(a, b)) for a, b in pairs], "viaduct")


def from_files(spark: SparkSession, vertices: str, edges: str, fmt: str = "csv", **options) -> RoadNetwork:
    """A network from CSV (with or without header), JSON or Parquet files with the declared schemas."""
    load = lambda path, schema: spark.read.format(fmt).schema(schema).options(**options).load(path)
    return RoadNetwork(load(vertices, "v long, x long, y long"), load(edges, "e long, u long, v long, len long"), "files")


def write(net: RoadNetwork, path: str) -> None:
    """Write a network clustered by position (vertices) and end (edges), so that later scans skip row groups."""
    net.vertices.repartitionByRange("x", "y").sortWithinPartitions("x", "y").write.parquet(f"{path}/vertices")
    net.edges.repartitionByRange("u").sortWithinPartitions("u", "v").write.parquet(f"{path}/edges")
