"""Query groups: from the given tables, and generated in random windows."""

from __future__ import annotations

import numpy as np
import pandas as pd
from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F
from pyspark.sql.window import Window

from ..functions.columns import lcg
from ..operators import points as P
from ..operators.network import RoadNetwork
from .networks import read

#: Window corners that are tried for a query before it is given up.
RETRIES = 8
#: Edges whose ends' positions are sent to every task at most (48 bytes each).
BROADCAST_EDGES = 4_000_000


def segments(spark: SparkSession, sf_dir: str, net: RoadNetwork) -> DataFrame:
    """Customers of each nation and market segment as groups; every customer lives on an edge by a random sequence."""
    c = read(spark, sf_dir, "customer")
    n = net.edges.count()
    gid = F.col("c_nationkey") * 26 + F.ascii("c_mktsegment") - 65
    rows = c.select(gid.cast("long").alias("query_id"), "c_custkey", (lcg("c_custkey", 5) % n).alias("e"), (F.col("c_custkey") % 101).alias("pct"), (F.col("c_custkey") % 5 + 1).alias("w"))
    seq = F.row_number().over(Window.partitionBy("query_id").orderBy("c_custkey"))
    return P.locate(rows.select("query_id", seq.alias("q_seq"), "e", "pct", "w"), net)


def order_groups(spark: SparkSession, sf_dir: str, net: RoadNetwork) -> DataFrame:
    """Every order as a group: its parts are vertices, each line lies on one of the vertex's roads."""
    arcs = net.edges.select(F.explode(F.array(F.struct(F.col("u").alias("at"), "e"), F.struct(F.col("v").alias("at"), "e"))).alias("a")).select("a.at", "a.e")
    roads = arcs.withColumn("k", F.row_number().over(Window.partitionBy("at").orderBy("e")) - 1).withColumn("degree", F.count("*").over(Window.partitionBy("at")))
    line = read(spark, sf_dir, "lineitem").select("l_orderkey", "l_partkey", "l_suppkey", "l_linenumber", "l_extendedprice", F.round(F.col("l_discount") * 1000).cast("long").alias("pct"), F.col("l_quantity").cast("long").alias("w"))
    seq = Window.partitionBy("l_orderkey").orderBy("l_linenumber", "l_partkey", "l_suppkey", "l_extendedprice")
    on = line.join(roads, F.col("l_partkey") == F.col("at")).where("k = l_linenumber % degree")
    return P.locate(on.select(F.col("l_orderkey").alias("query_id"), F.row_number().over(seq).alias("q_seq"), "e", "pct", "w"), net)


def at_vertices(spark: SparkSession, sf_dir: str, net: RoadNetwork) -> DataFrame:
    """The customer groups of ``segments`` placed on vertices: each at one end of its edge."""
    c = read(spark, sf_dir, "customer")
    n = net.vertices.count()
    low = net.edges.groupBy("u").agg(F.min("e").alias("e")).select(F.col("u").alias("at"), "e", F.lit(0).alias("pct"))
    high = net.edges.groupBy("v").agg(F.min("e").alias("e")).select(F.col("v").alias("at"), "e", F.lit(100).alias("pct"))
    door = low.unionByName(high).groupBy("at").agg(F.min(F.struct("pct", "e")).alias("d")).select("at", "d.e", "d.pct")
    gid = F.col("c_nationkey") * 26 + F.ascii("c_mktsegment") - 65
    rows = c.select(gid.cast("long").alias("query_id"), "c_custkey", (lcg("c_custkey", 5) % n).alias("at"), (F.col("c_custkey") % 5 + 1).alias("w"))
    seq = F.row_number().over(Window.partitionBy("query_id").orderBy("c_custkey"))
    return P.locate(rows.withColumn("q_seq", seq).join(door, "at").select("query_id", "q_seq", "e", "pct", "w"), net)


def configurations(spark: SparkSession, sweep: str, sets: int = 100) -> DataFrame:
    """``config_id, alpha_pct, np, nw, query_id``: the sweeps over window size, group size and two separate groups."""
    grid = {"alpha": [(a, 20, 1) for a in (10, 20, 30, 40, 50)], "np": [(40, 2**i, 1) for i in range(1, 8)], "groups": [(a, 10, 2) for a in (10, 20, 30, 40, 50)]}[sweep]
    rows = spark.createDataFrame([(i, *g) for i, g in enumerate(grid)], "config_id int, alpha_pct int, np int, nw int")
    return rows.crossJoin(spark.range(sets).withColumnRenamed("id", "s")).select("config_id", "alpha_pct", "np", "nw", (F.col("config_id") * 1000 + F.col("s")).alias("query_id"))


def windows(net: RoadNetwork, configs: DataFrame, seed: int = 1) -> DataFrame:
    """``query_id, part, try, xlo, xhi, ylo, yhi``: window corners of each of a query's ``nw`` groups, several tries each."""
    box = net.vertices.agg(F.min("x").alias("x0"), F.max("x").alias("x1"), F.min("y").alias("y0"), F.max("y").alias("y1"))
    each = configs.crossJoin(F.broadcast(box)).withColumn("part", F.explode(F.sequence(F.lit(0), F.col("nw") - 1))).withColumn("try", F.explode(F.sequence(F.lit(0), F.lit(RETRIES - 1))))
    key = (F.col("query_id") * 64 + F.col("part") * 16 + F.col("try")).cast("long")
    wide, high = F.floor((F.col("x1") - F.col("x0")) * F.col("alpha_pct") / 100), F.floor((F.col("y1") - F.col("y0")) * F.col("alpha_pct") / 100)
    xlo = F.col("x0") + lcg(key, 10 + seed) % (F.col("x1") - F.col("x0") - wide + 1)
    ylo = F.col("y0") + lcg(key, 20 + seed) % (F.col("y1") - F.col("y0") - high + 1)
    return each.select("query_id", "np", "part", "try", xlo.alias("xlo"), (xlo + wide).alias("xhi"), ylo.alias("ylo"), (ylo + high).alias("yhi"))


def _asked(net: RoadNetwork, configs: DataFrame, seed: int, draws: dict[str, int]) -> DataFrame:
    """A row for each window's group: its tries in order, and its points' random numbers of each stream in ``draws``."""
    one = F.array_sort(F.collect_list(F.struct("try", "xlo", "xhi", "ylo", "yhi")))
    asked = windows(net, configs, seed).where("xlo IS NOT NULL AND ylo IS NOT NULL").groupBy("query_id", "part", "np").agg(one.alias("tries"))
    key = lambda i: (F.col("query_id") * 4096 + F.col("part") * 512 + i).cast("long")
    each = lambda stream: F.transform(F.sequence(F.lit(0), F.col("np") - 1), lambda i: lcg(key(i), stream + seed))
    numbers = [each(stream).alias(name) for name, stream in draws.items()]
    box = [F.col(f"tries.{c}").alias(c) for c in ("xlo", "xhi", "ylo", "yhi")]
    partitions = max(1, int(asked.sparkSession.conf.get("spark.sql.shuffle.partitions")))
    return asked.select("query_id", "part", *box, *numbers).repartition(partitions, "query_id", "part")


def _placed_edges(net: RoadNetwork) -> dict[str, np.ndarray]:
    """The edges by id with the positions of their ends, for tasks; bounded by the check."""
    if net.edges.count() > BROADCAST_EDGES:
        raise ValueError("too many edges to send to every task; cut the plane into regions first")
    xy = net.vertices
    at = net.edges.join(xy.select(F.col("v").alias("u"), F.col("x").alias("xu"), F.col("y").alias("yu")), "u").join(xy.select("v", F.col("x").alias("xv"), F.col("y").alias("yv")), "v")
    rows = at.select("e", "len", "xu", "yu", "xv", "yv").orderBy("e").toPandas()
    return {c: rows[c].to_numpy(np.int64) for c in rows}


_DRAWN = "query_id long, part int, i int, e long, pct long"


def _draw(asked: DataFrame, edges: dict[str, np.ndarray], drawn, net: RoadNetwork) -> DataFrame:
    """Located points of ``drawn(edges, box, row)``, which gives edges and percents or, where the box holds no road, None."""
    shared = asked.sparkSession.sparkContext.broadcast(edges)

    def run(batches):
        held = shared.value
        for b in batches:
            out = []
            for row in b.itertuples(index=False):
                for box in zip(row.xlo, row.xhi, row.ylo, row.yhi):
                    found = drawn(held, box, row)
                    if found is not None:
                        e, pct = found
                        out.append(pd.DataFrame({"query_id": row.query_id, "part": row.part, "i": np.arange(e.size, dtype=np.int32), "e": e, "pct": pct}))
                        break
            if out:
                yield pd.concat(out)

    rows = asked.mapInPandas(run, _DRAWN)
    seq = Window.partitionBy("query_id").orderBy("part", "i")
    return P.locate(rows.select("query_id", F.row_number().over(seq).alias("q_seq"), "e", "pct", F.lit(1).alias("w")), net)


def generate(net: RoadNetwork, configs: DataFrame, seed: int = 1) -> DataFrame:
    """Located points: each window's ``np`` points lie on edges with both ends in the window.

    The first try whose window holds an edge is used.  Edges of a window are numbered by id, and a point takes the one
    that its random number leaves as remainder; its position is a whole percent.
    """

    def drawn(g, box, row):
        xlo, xhi, ylo, yhi = box
        held = np.flatnonzero((g["xl"] >= xlo) & (g["xh"] <= xhi) & (g["yl"] >= ylo) & (g["yh"] <= yhi))
        return (g["e"][held[np.asarray(row.pick) % held.size]], np.asarray(row.spot) % 101) if held.size else None

    at = _placed_edges(net)
    low, high = (lambda c: np.minimum(at[f"{c}u"], at[f"{c}v"])), (lambda c: np.maximum(at[f"{c}u"], at[f"{c}v"]))
    mids = {"e": at["e"], "xl": low("x"), "xh": high("x"), "yl": low("y"), "yh": high("y")}
    return _draw(_asked(net, configs, seed, {"pick": 30, "spot": 40}), mids, drawn, net)


def _percents(a: np.ndarray, b: np.ndarray, lo: int, hi: int) -> tuple[np.ndarray, np.ndarray]:
    """The first and last percent of 0 .. 99 at which ``100 a + (b - a) pct`` lies in ``100 lo .. 100 hi``."""
    step = b - a
    rise = np.where(step == 0, 1, np.abs(step))
    near, far = np.where(step >= 0, 100 * (lo - a), 100 * (a - hi)), np.where(step >= 0, 100 * (hi - a), 100 * (a - lo))
    first, last = np.maximum(-(-near // rise), 0), np.minimum(far // rise, 99)
    level = step == 0
    first[level], last[level] = 0, np.where((a >= lo) & (a <= hi), 99, -1)[level]
    return first, last


def generate_clipped(net: RoadNetwork, configs: DataFrame, seed: int = 1) -> DataFrame:
    """As ``generate``, but uniform by length over the roads' parts inside the window (straight edges, whole percents).

    The first try whose window holds a road is used.  Edges that cross the border contribute the percents whose positions
    lie inside; as a window is convex, these are a run of percents, and only its ends are computed.
    """

    def drawn(g, box, row):
        xlo, xhi, ylo, yhi = box
        (fx, lx), (fy, ly) = _percents(g["xu"], g["xv"], xlo, xhi), _percents(g["yu"], g["yv"], ylo, yhi)
        first, last = np.maximum(fx, fy), np.minimum(lx, ly)
        held = np.flatnonzero(last >= first)
        if not held.size:
            return None
        upto = np.cumsum((last - first + 1)[held] * g["len"][held])
        z = np.asarray(row.draw) % upto[-1]
        k = np.searchsorted(upto, z, side="right")
        hit = held[k]
        rest = z - np.where(k > 0, upto[k - 1], 0)
        return g["e"][hit], first[hit] + rest // g["len"][hit]

    return _draw(_asked(net, configs, seed, {"draw": 50}), _placed_edges(net), drawn, net)
