"""Accuracy and cost measures of answers against the exact scan."""

from __future__ import annotations

import time

from pyspark.sql import DataFrame, Observation
from pyspark.sql import functions as F

from .network import RoadNetwork


def compare(answers: dict[str, DataFrame], exact: DataFrame) -> DataFrame:
    """``query_id, method, sd, best, ratio``: each answer's cost against the exact one; a ratio of 0 is an optimum."""
    best = exact.select("query_id", F.col("sd").alias("best"))
    out = None
    for name, a in answers.items():
        one = a.select("query_id", "sd").join(best, "query_id").select("query_id", F.lit(name).alias("method"), "sd", "best", (F.when(F.col("best") == 0, F.when(F.col("sd") == 0, 0.0)).otherwise(F.col("sd") / F.col("best") - 1)).alias("ratio"))
        out = one if out is None else out.unionByName(one)
    return out


def summary(compared: DataFrame, keys: list[str]) -> DataFrame:
    """Mean and largest ratio, exact hits, and their number, for each method and ``keys``."""
    return compared.groupBy("method", *keys).agg(F.count("*").alias("n_queries"), F.count_if(F.col("sd") == F.col("best")).alias("hits"), F.round(F.avg("ratio"), 6).alias("avg_ratio"), F.round(F.max("ratio"), 6).alias("max_ratio"))


def failures(compared: DataFrame) -> DataFrame:
    """For each method, how many answers are not optimal, and the worst of them."""
    return compared.groupBy("method").agg(F.count("*").alias("n_queries"), F.count_if(F.col("sd") > F.col("best")).alias("n_failures"), F.round(F.max("ratio"), 6).alias("worst"))


def counters(answers: DataFrame, **expressions) -> tuple[DataFrame, Observation]:
    """``answers`` with an observation of aggregates that any action on it fills, without a pass of its own.

    By default the answers and the candidates that were priced for them are counted.
    """
    seen = Observation()
    wanted = expressions or {"n_answers": F.count("*"), "n_candidates": F.sum("n_candidates")}
    return answers.observe(seen, *[e.alias(name) for name, e in wanted.items()]), seen


def totals(compared: DataFrame, keys: list[str]) -> DataFrame:
    """For each method and ``keys``: queries, answers that are not optimal, their share's complement, and the worst."""
    failed = F.count_if(F.col("sd") > F.col("best"))
    return compared.groupBy("method", *keys).agg(F.count("*").alias("n_queries"), failed.alias("n_failures"), F.round(1 - failed / F.count("*"), 6).alias("share_optimal"), F.round(F.avg("ratio"), 6).alias("avg_ratio"), F.round(F.max("ratio"), 6).alias("worst"))


def steps(walks: DataFrame) -> DataFrame:
    return walks.agg(F.count("*").alias("n_queries"), F.round(F.avg("n_steps"), 6).alias("avg_steps"), F.max("n_steps").alias("max_steps"), F.round(F.avg("n_moves"), 6).alias("avg_moves"))


def search_space(points: DataFrame, net: RoadNetwork) -> DataFrame:
    """``query_id, split_points, vertices_and_points``: the sizes of the two exact search spaces."""
    v, e = net.vertices.count(), net.edges.count()
    return points.groupBy("query_id").agg((F.count("*") * e).alias("split_points"), (F.count("*") + v).alias("vertices_and_points"))


def local_minima(surface: DataFrame, net: RoadNetwork) -> DataFrame:
    """``query_id, strict, weak``: vertices below all their neighbours, and below or equal."""
    near = surface.join(net.arcs(), F.col("v") == F.col("src")).select("query_id", "v", "sd", "dst")
    priced = near.join(surface.select("query_id", F.col("v").alias("dst"), F.col("sd").alias("other")), ["query_id", "dst"])
    per = priced.groupBy("query_id", "v").agg(F.min(F.col("other") - F.col("sd")).alias("gap"))
    return per.groupBy("query_id").agg(F.count_if(F.col("gap") > 0).alias("strict"), F.count_if(F.col("gap") >= 0).alias("weak"))


def timed(frame: DataFrame) -> float:
    """Seconds that a full evaluation takes, without keeping rows."""
    began = time.perf_counter()
    frame.write.format("noop").mode("overwrite").save()
    return time.perf_counter() - began


def speedup(seconds: dict[str, float], base: str) -> dict[str, float]:
    return {name: round(seconds[base] / s, 2) for name, s in seconds.items() if s > 0}


def index_cost(path: str, spark) -> dict[str, int]:
    """Files and bytes of a stored index, by the file system of its path."""
    jvm = spark.sparkContext._jvm
    p = jvm.org.apache.hadoop.fs.Path(path)
    summary_ = p.getFileSystem(spark.sparkContext._jsc.hadoopConfiguration()).getContentSummary(p)
    return {"files": summary_.getFileCount(), "bytes": summary_.getLength()}
