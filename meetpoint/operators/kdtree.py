"""A kd-tree over vertices as a table of leaves: range and nearest queries are joins with leaf boxes."""

from __future__ import annotations

from pyspark.sql import DataFrame
from pyspark.sql import functions as F
from pyspark.sql.window import Window


def build(vertices: DataFrame, depth: int = 4) -> DataFrame:
    """``v, x, y, leaf``: the vertices halved ``depth`` times by rank, alternately along x and y.

    Each level ranks within the nodes of the one above, so only its first split orders all vertices together.
    """
    tree = vertices.select("v", "x", "y", F.lit(0).cast("long").alias("leaf"))
    for level in range(depth):
        order = ["x", "v"] if level % 2 == 0 else ["y", "v"]
        half = F.ntile(2).over(Window.partitionBy("leaf").orderBy(*order)) - 1
        tree = tree.withColumn("leaf", F.col("leaf") * 2 + half)
    return tree


def leaves(tree: DataFrame) -> DataFrame:
    """``leaf, xmin, xmax, ymin, ymax, n``: at most two to the depth rows, whatever the number of vertices."""
    return tree.groupBy("leaf").agg(F.min("x").alias("xmin"), F.max("x").alias("xmax"), F.min("y").alias("ymin"), F.max("y").alias("ymax"), F.count("*").alias("n"))


def range_query(tree: DataFrame, boxes: DataFrame) -> DataFrame:
    """``boxes`` (with ``xmin, xmax, ymin, ymax``) joined to the vertices inside: by leaves that overlap, then exactly."""
    lv = F.broadcast(leaves(tree)).alias("l")
    b = boxes.alias("b")
    reach = b.join(lv, (F.col("l.xmin") <= F.col("b.xmax")) & (F.col("l.xmax") >= F.col("b.xmin")) & (F.col("l.ymin") <= F.col("b.ymax")) & (F.col("l.ymax") >= F.col("b.ymin"))).select("b.*", "l.leaf")
    return reach.join(tree, "leaf").where("x BETWEEN xmin AND xmax AND y BETWEEN ymin AND ymax").drop("leaf")


def nearest(tree: DataFrame, spots: DataFrame) -> DataFrame:
    """``query_id, v``: the vertex nearest to each ``(query_id, sx, sy, scale)``, ties to the smaller id.

    A spot is ``(sx / scale, sy / scale)``; distances are compared exactly in scaled integers.  The leaf nearest to a
    spot gives a radius, and only leaves within it are searched.
    """
    gap = lambda s, lo, hi: F.greatest(F.col(lo) * F.col("scale") - F.col(s), F.col(s) - F.col(hi) * F.col("scale"), F.lit(0))
    dx, dy = (F.col("x") * F.col("scale") - F.col("sx")).cast("decimal(18,0)"), (F.col("y") * F.col("scale") - F.col("sy")).cast("decimal(18,0)")
    d2 = dx * dx + dy * dy
    gx, gy = gap("sx", "xmin", "xmax").cast("decimal(18,0)"), gap("sy", "ymin", "ymax").cast("decimal(18,0)")
    far = spots.crossJoin(F.broadcast(leaves(tree))).withColumn("g2", gx * gx + gy * gy)  # spots x a fixed number of boxes
    home = far.groupBy("query_id").agg(F.min_by("leaf", F.struct("g2", "leaf")).alias("leaf"))
    radius = home.join(spots, "query_id").join(tree, "leaf").groupBy("query_id").agg(F.min(d2).alias("r2"))
    close = far.join(radius, "query_id").where("g2 <= r2").select("query_id", "sx", "sy", "scale", "leaf")
    return close.join(tree, "leaf").groupBy("query_id").agg(F.min_by("v", F.struct(d2.alias("d2"), "v")).alias("v"))
