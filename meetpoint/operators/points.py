"""Points on a network: an edge and a position along it in whole percents."""

from __future__ import annotations

from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from .network import RoadNetwork

COLUMNS = ["query_id", "q_seq", "e", "u", "v", "len", "pct", "w", "off_u", "off_v", "px", "py"]


def locate(points: DataFrame, net: RoadNetwork, weights: bool = True) -> DataFrame:
    """Resolve ``(query_id, q_seq, e, pct[, w])`` against the network.

    ``off_u``/``off_v`` are the ways to both ends, in stored distance units (length x 200); ``px, py`` is the position
    times 100, straight along the edge.  Points on unknown edges, outside 0 .. 100 percent or of negative weight are not
    located: see ``rejects``.  Without ``weights`` every point weighs one.
    """
    w = F.col("w") if weights and "w" in points.columns else F.lit(1)
    ends = net.edges.alias("g")
    at = points.withColumn("w", w.cast("long")).where("pct BETWEEN 0 AND 100 AND w >= 0").join(ends, "e")
    xy = net.vertices
    at = at.join(xy.select(F.col("v").alias("u"), F.col("x").alias("xu"), F.col("y").alias("yu")), "u").join(xy.select("v", F.col("x").alias("xv"), F.col("y").alias("yv")), "v")
    pct = F.col("pct").cast("long")
    return at.select("query_id", "q_seq", "e", "u", "v", "len", pct.alias("pct"), "w", (2 * pct * F.col("len")).alias("off_u"), (2 * (100 - pct) * F.col("len")).alias("off_v"), (F.col("xu") * (100 - pct) + F.col("xv") * pct).alias("px"), (F.col("yu") * (100 - pct) + F.col("yv") * pct).alias("py"))


def rejects(points: DataFrame, net: RoadNetwork) -> DataFrame:
    """The points that ``locate`` leaves out, with the ``reason``."""
    w = F.col("w") if "w" in points.columns else F.lit(1)
    unknown = points.join(net.edges.select("e"), "e", "left_anti").withColumn("reason", F.lit("unknown edge"))
    bad = points.where(~F.col("pct").between(0, 100) | F.col("pct").isNull()).withColumn("reason", F.lit("position outside the edge"))
    negative = points.where(w < 0).withColumn("reason", F.lit("negative weight"))
    return unknown.unionByName(bad).unionByName(negative)


def flip(points: DataFrame) -> DataFrame:
    """The same points described from the other end of their edges."""
    return points.select("query_id", "q_seq", "e", F.col("v").alias("u"), F.col("u").alias("v"), "len", (100 - F.col("pct")).alias("pct"), "w", F.col("off_v").alias("off_u"), F.col("off_u").alias("off_v"), "px", "py")


def ends(points: DataFrame) -> DataFrame:
    """Both ways out of each point's edge as rows ``(query_id, q_seq, w, src, off)``."""
    return points.select("query_id", "q_seq", "w", F.explode(F.array(F.struct(F.col("u").alias("src"), F.col("off_u").alias("off")), F.struct(F.col("v").alias("src"), F.col("off_v").alias("off")))).alias("o")).select("query_id", "q_seq", "w", "o.src", "o.off")
