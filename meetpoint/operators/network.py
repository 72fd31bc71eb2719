"""Road networks: undirected graphs with lengths and, if there are any, planar positions."""

from __future__ import annotations

from dataclasses import dataclass

from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from ..plans.components import connected_components

#: Stored distances are lengths times this, so that points at whole percents and split points are integers.
GRAIN = 200


@dataclass
class RoadNetwork:
    """``vertices(v, x, y)`` and ``edges(e, u, v, len)`` with u < v; parallel edges are legal."""

    vertices: DataFrame
    edges: DataFrame
    name: str = "network"

    def arcs(self) -> DataFrame:
        """Both directions of every edge that no parallel edge undercuts: ``src, dst, len``."""
        both = self.edges.select(F.explode(F.array(F.struct(F.col("u").alias("src"), F.col("v").alias("dst"), "len"), F.struct(F.col("v").alias("src"), F.col("u").alias("dst"), "len"))).alias("a")).select("a.*")
        return both.groupBy("src", "dst").agg(F.min("len").alias("len"))


def components(net: RoadNetwork) -> DataFrame:
    """``v, label``: the smallest vertex of each vertex's component."""
    roots = connected_components(net.edges, "u", "v").withColumnRenamed("node", "v").withColumnRenamed("root", "label")
    return net.vertices.select("v").join(roots, "v", "left").select("v", F.coalesce("label", "v").alias("label"))


def largest_component(net: RoadNetwork) -> RoadNetwork:
    """The component of most vertices (ties: smallest label), with its edges."""
    labels = components(net)
    biggest = labels.groupBy("label").agg(F.count("*").alias("n")).agg(F.max_by("label", F.struct("n", (-F.col("label")).alias("m"))).alias("label"))
    keep = labels.join(F.broadcast(biggest), "label", "left_semi").select("v")  # one row
    return RoadNetwork(net.vertices.join(keep, "v", "left_semi"), net.edges.join(keep.withColumnRenamed("v", "u"), "u", "left_semi"), net.name)


def validate(net: RoadNetwork) -> DataFrame:
    """``problem, n`` for each kind of fault that occurs: an empty result is a sound network."""
    e, v = net.edges, net.vertices
    known = v.select(F.col("v").alias("k"))
    lost = e.select(F.explode(F.array("u", "v")).alias("k")).join(known, "k", "left_anti")
    faults = {"null id": e.where("e IS NULL OR u IS NULL OR v IS NULL"), "length not positive": e.where("NOT len > 0 OR len IS NULL"), "unknown end": lost, "repeated edge id": e.groupBy("e").count().where("count > 1"), "far coordinate": v.where("abs(x) > 1000000000 OR abs(y) > 1000000000"), "unconnected": components(net).select("label").distinct().where("true").groupBy().count().where("count > 1")}
    out = None
    for name, rows in faults.items():
        one = rows.agg(F.lit(name).alias("problem"), F.count("*").alias("n")).where("n > 0")
        out = one if out is None else out.unionByName(one)
    return out
