"""Table functions, counters, partitions by split points, and roads that cross without a vertex."""

import pytest
from pyspark.sql import functions as F
from test_meeting import POINTS, case  # noqa: F401

from meetpoint import registry
from meetpoint.functions import tables
from meetpoint.operators import baseline, exact, metrics
from meetpoint.operators import index as ix
from meetpoint.operators import points as P
from meetpoint.sources.networks import from_rows


def test_table_functions_answer_as_the_methods(spark, case):  # noqa: F811
    net, *_, points, index = case
    tables.register(net)
    got = spark.sql("SELECT * FROM meeting_point(TABLE({p}) PARTITION BY query_id)", p=points.select(*tables.COLUMNS)).collect()
    best = exact.vertex_scan(points, index).collect()
    assert sorted(tuple(r) for r in got) == sorted((r.query_id, r.kind, r.cand_id, r.sd) for r in best)
    pairs = index.where("dst < 5").select(F.col("src").alias("a"), F.col("dst").alias("b"))
    ways = spark.sql("SELECT t.a, t.b, p.* FROM {t} t, LATERAL road_path(t.a, t.b) p", t=pairs)
    asked = pairs.select(F.lit(0).cast("long").alias("query_id"), F.col("b").cast("int").alias("seg"), "a", "b")
    want = {}
    for a in [r.a for r in pairs.select("a").distinct().collect()]:
        for r in ix.path(asked.where(F.col("a") == a), index).collect():
            want[a, r.seg, r.pos] = (r.v, r.dist_from_start)
    assert {(r.a, r.b, r.pos): (r.v, r.dist_from_start) for r in ways.collect()} == want
    assert spark.sql("SELECT * FROM road_path(0, 999)").count() == 0 and spark.sql("SELECT * FROM road_path(0, NULL)").count() == 0


def test_groups_across_components_and_empty_input(spark):
    net = from_rows(spark, [(0, 0, 0), (1, 1, 0), (2, 5, 5), (3, 6, 5)], [(0, 1, 1), (2, 3, 1)])
    tables.register(net)
    across = P.locate(spark.createDataFrame([(0, 1, 0, 0, 1), (0, 2, 1, 0, 1), (1, 1, 1, 50, 2)], POINTS), net).select(*tables.COLUMNS)
    ask = lambda p: spark.sql("SELECT * FROM meeting_point(TABLE({p}) PARTITION BY query_id)", p=p).collect()
    assert [tuple(r) for r in ask(across)] == [(1, "Q", 1, 0)] and ask(across.where("false")) == []


def test_parallel_roads_of_one_length_are_two_roads(spark):
    net = from_rows(spark, [(0, 0, 0), (1, 10, 0)], [(0, 1, 10), (0, 1, 10)])
    points = P.locate(spark.createDataFrame([(0, 1, 0, 50, 1), (0, 2, 1, 50, 1)], POINTS), net)
    assert exact.flow_scan(points, net).first().sd == exact.vertex_scan(points, ix.build(net)).first().sd == 2000


def test_roads_that_cross_without_a_vertex_defeat_partitions(spark):
    rows = {r.method: r.sd for r in registry.QUERIES["viaduct_failure"](spark, "").collect()}
    assert rows == {"vertex_scan": 1542000, "hull_window2": 1542000, "hull_window1": 1742000, "partition_window": 1742000, "partition_split": 1742000}


@pytest.mark.parametrize("levels", [1, 4])
def test_split_points_of_a_partition(spark, case, levels):  # noqa: F811
    net, *_, points, index = case
    best = {r.query_id: r.sd for r in exact.vertex_scan(points, index).collect()}
    split = {r.query_id: r.sd for r in baseline.partition_window(points, net, index, levels, scan="split").collect()}
    whole = {r.query_id: r.sd for r in baseline.partition_window(points, net, index, levels).collect()}
    assert split.keys() == best.keys() and all(best[q] <= whole[q] <= sd for q, sd in split.items())


def test_counters(case):  # noqa: F811
    net, *_, points, index = case
    answers, seen = metrics.counters(exact.vertex_scan(points, index))
    rows = answers.collect()
    assert seen.get == {"n_answers": len(rows), "n_candidates": sum(r.n_candidates for r in rows)}
