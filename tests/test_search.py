"""Batches of searches and the index that stores nothing, against the stored index."""

import random

import numpy as np
import pytest
from pyspark.sql import functions as F

from meetpoint.operators import cost, exact, greedy, index, kdtree, prune, search
from meetpoint.operators import points as P
from meetpoint.operators.search import Contracted
from meetpoint.sources import networks as N


@pytest.fixture(scope="module")
def town(spark):
    """Two separate halves, with groups in either and one across."""
    rng = random.Random(11)
    xy = [(v, rng.randrange(500), rng.randrange(500)) for v in range(60)]
    pairs = {(v - 1, v) for v in range(1, 60) if v != 40} | {tuple(sorted(rng.sample(range(40), 2))) for _ in range(40)}
    net = N.from_rows(spark, xy, [(a, b, rng.randrange(1, 40)) for a, b in sorted(pairs)])
    ends = [a for a, _ in sorted(pairs)]
    near, far = [e for e, a in enumerate(ends) if a < 40], [e for e, a in enumerate(ends) if a >= 40]
    groups = {q: rng.choices(near, k=6) for q in range(5)} | {8: rng.choices(far, k=4), 9: [near[0], far[0]]}
    rows = [(q, i + 1, e, rng.randrange(101), rng.randrange(1, 6)) for q, es in groups.items() for i, e in enumerate(es)]
    points = P.locate(spark.createDataFrame(rows, "query_id long, q_seq int, e long, pct int, w int"), net)
    return net, points.cache(), index.pack(net), index.live(net)


def rows(frame):
    return sorted(tuple(r[c] for c in sorted(frame.columns)) for r in frame.collect())


@pytest.mark.parametrize("most", [10**9, 0])
def test_batches_are_the_single_searches(town, most):
    graph = index.adjacency(town[0])
    quick = Contracted(graph, most)
    assert (quick.graph is None) == (most > 0)
    want = np.stack([graph.distances(int(v)) for v in graph.ids])
    assert (quick.rows(np.arange(graph.ids.size)) == want).all() and (want < 0).any()


def test_live_and_stored_index_agree(town):
    net, points, held, live = town
    for f in (exact.vertex_scan, exact.surface, exact.top_k, cost.spread, cost.point_point, cost.pairwise):
        assert rows(f(points, held)) == rows(f(points, live)), f
    assert rows(exact.vertex_scan(points, held)) == rows(exact.flow_scan(points, net))
    assert {r.query_id for r in exact.vertex_scan(points, live).collect()} == {0, 1, 2, 3, 4, 8}
    for a, b in zip(greedy.descend(points, net, held), greedy.descend(points, net, live)):
        assert rows(a) == rows(b)
    seed = greedy.descend(points, net, held)[0].select("query_id", "v", "sd").cache()
    answer = ["query_id", "kind", "cand_id", "sd"]
    for f in (lambda i: exact.vertex_scan(points, i, seed=seed), lambda i: prune.ball_scan(points, net, i, seed), lambda i: prune.hull_window(points, net, i, 2, seed=seed)):
        assert rows(f(held).select(answer)) == rows(f(live).select(answer))
    assert rows(prune.hull_window(points, net, held, 1)) == rows(prune.hull_window(points, net, live, 1))
    ends = net.edges.selectExpr("u AS a", "v AS b")
    assert rows(cost.vertex_vertex(ends, held.unpacked())) == rows(cost.vertex_vertex(ends, live))
    pairs = prune.corner_pairs(prune.end_hull(points, net))
    assert rows(index.path(pairs, held)) == rows(index.path(pairs, live))


def test_networks_of_many_vertices_store_no_pairs(spark, monkeypatch):
    from meetpoint import registry

    ground = registry.Ground(spark, "/root/testdata/sf0.001")
    monkeypatch.setattr(greedy, "MATRIX_SIDE", 100)
    assert isinstance(ground.packed, index.Live)


def test_hulls_are_tested_in_tasks(spark, monkeypatch):
    """The vertices in each hull, flat and single-cornered ones too, by tasks and by the column function."""
    rng = random.Random(4)
    tree = kdtree.build(spark.createDataFrame([(v, rng.randrange(30), rng.randrange(30)) for v in range(400)], "v long, x long, y long"), 2)
    spots = [(q, rng.randrange(30), rng.randrange(30), k) for q in range(12) for k in range(1 + q)] + [(20, k, k, k) for k in range(25)]
    hulls = prune.hull(spark.createDataFrame(spots, "query_id long, x long, y long, v long")).cache()
    quick = prune.inside(hulls, tree)
    assert "MapInPandas" in quick._jdf.queryExecution().toString()  # no expression for each vertex and hull
    monkeypatch.setattr(prune, "BROADCAST_VERTICES", 10)
    assert rows(quick) == rows(prune.inside(hulls, tree)) and quick.count() > 100
    assert prune.inside(hulls.where("query_id < 0"), tree).count() == 0


def test_balls_leave_a_task_one_by_one(town):
    """A frame that leaves a task holds one centre's vertices, and these are the ones within its radius."""
    net, _, held, live = town
    centres = net.vertices.sparkSession.createDataFrame([(q, q, 200 * r) for q, r in ((0, 0), (5, 30), (41, 10**6))], "query_id long, src long, r long")
    want = sorted((r.src, v) for r in held.unpacked().collect() for v in [r.dst] if r.src in (0, 5, 41) and r.dist <= {0: 0, 5: 30, 41: 10**6}[r.src])
    assert rows(live.within(centres)) == want


def test_places_are_proved_too_dear_and_not_priced(town, monkeypatch):
    """The scan in tasks gives the full scan's answers, with windows for some groups only, and prices few places."""
    from meetpoint.operators import search

    net, points, held, live = town
    spark = net.vertices.sparkSession
    some = spark.createDataFrame([(q, v) for q in (0, 3, 8, 77) for v in range(q, 60, 3)], "query_id long, v long").cache()
    assert rows(exact.vertex_scan(points, held, some)) == rows(exact.vertex_scan(points, live, some))
    near = points.where("query_id < 8").withColumn("w", (points.w * (points.query_id % 2)).cast("long")).cache()  # groups of no weight too
    assert rows(exact.vertex_scan(near, held)) == rows(exact.vertex_scan(near, live))
    for scan in ("partition_window",):
        from meetpoint.operators import baseline

        assert rows(getattr(baseline, scan)(points, net, held)) == rows(getattr(baseline, scan)(points, net, live))
    walked = greedy.descend(points, net, held)[0].cache()
    assert rows(greedy.with_points(walked, points, held)) == rows(greedy.with_points(walked, points, live))

    graph, searched = live.graph, []
    monkeypatch.setattr(search, "BATCH", 4)
    monkeypatch.setattr(Contracted, "distances", lambda self, s, f=Contracted.distances: searched.extend(s.tolist()) or f(self, s))
    row = {k: [r[k] for r in points.where("query_id = 0").orderBy("q_seq").collect()] for k in ("q_seq", *search.POINT)} | {"query_id": 0}
    want = exact.vertex_scan(points.where("query_id = 0"), held).first()
    few = search.Hunt(graph, row, [], None, True)
    search.hunt_all(graph, [few])
    assert few.answer(graph.ids) == (0, want.kind, want.cand_id, want.sd, want.n_candidates) and len(set(searched)) <= 12  # the ends alone
    monkeypatch.setattr(search, "FEW", 0)
    searched.clear()
    hunt = search.Hunt(graph, row, [], None, True)
    search.hunt_all(graph, [hunt])
    assert hunt.answer(graph.ids) == (0, want.kind, want.cand_id, want.sd, want.n_candidates) and len(set(searched)) < 30


def test_points_are_spread_over_all_vertices_in_few_rows(town, monkeypatch):
    """Totals and extremes of each point, with batches of any width; a task gives a row for a point, and there are few tasks."""
    from meetpoint.operators import search

    net, points, held, live = town
    want = rows(cost.spread(points, held))
    for wide in (1, 7, 128):
        monkeypatch.setattr(search, "WIDE", wide)
        assert rows(cost.spread(points, live)) == want
    assert live.toured().rdd.getNumPartitions() <= 2 * net.vertices.sparkSession.sparkContext.defaultParallelism
    assert sorted(r.n for r in live.toured().collect()) == list(range(live.graph.ids.size))


def test_sums_in_floats_and_in_integers_agree():
    """Weights and ways beyond the exact range of floats, and beyond 32 bits, and more groups than one product takes."""
    from meetpoint.operators import search

    draw = np.random.default_rng(3)
    for scale, groups in ((1, 5), (10**6, 5), (10**11, 5), (1, 200)):
        n = 1200
        c = {k: draw.integers(0, 50, n) for k in ("u", "v")} | {k: draw.integers(0, 1000, n) * scale for k in ("off_u", "off_v")} | {"w": draw.integers(0, 6, n) * 1000}
        first = np.sort(np.r_[0, draw.choice(np.arange(1, n), groups - 1, replace=False), n])
        d, live = draw.integers(0, 1000, (50, 9)) * scale, np.arange(0, groups, 2)
        every = c["w"][:, None] * search.ways(c, slice(0, n), d)
        assert (search.totals(c, first, live, d, 2**60) == np.stack([every[first[q] : first[q + 1]].sum(axis=0) for q in live])).all()


def test_levels_are_gone_down_in_few_turns(town):
    graph = town[3].graph
    vertices = sum(1 for lo, hi, arcs in graph.turns for _ in range(lo, hi) if arcs < 0)
    assert vertices + sum(hi - lo for lo, hi, arcs in graph.turns if arcs >= 0) >= graph.ids.size - len(set(graph.part.tolist()))
    assert sorted(graph.tour.tolist()) == list(range(graph.ids.size))
    assert (np.diff(graph.part[graph.tour]) != 0).sum() == len(set(graph.part.tolist())) - 1


def test_forests_are_followed_in_tasks(town, monkeypatch):
    net, points, held, _ = town
    surface = exact.surface(points, held).cache()
    quick = greedy.forest(surface, net)
    assert "FlatMapGroupsInPandas" in quick._jdf.queryExecution().toString()  # a group's surface at once, no rounds of joins
    want = rows(quick)
    monkeypatch.setattr(greedy, "BROADCAST_ARCS", 0)
    assert rows(greedy.forest(surface, net)) == want


@pytest.mark.parametrize("most", [0, 60])
def test_networks_that_keep_a_core_price_all_places_once(town, monkeypatch, most):
    net, points, held, _ = town
    graph = Contracted(index.adjacency(net), most)
    assert graph.graph is not None and graph.core and graph.dtype == np.int32
    monkeypatch.setattr(search, "FEW", 8)  # groups of more than 4 points are priced everywhere, that of 4 is hunted
    live = search.Live(net, graph)
    some = points.where("query_id < 8")
    assert rows(exact.vertex_scan(some, live)) == rows(exact.vertex_scan(some, held))
    assert rows(live.everywhere(some)) == rows(exact.vertex_scan(some, held))
    idle = some.withColumn("w", F.lit(0).cast("long"))
    assert rows(exact.vertex_scan(idle, live)) == rows(exact.vertex_scan(idle, held))
    assert rows(exact.vertex_scan(points, live)) == rows(exact.vertex_scan(points, held))


def test_hub_labels_are_looked_up_in_tasks(town, monkeypatch):
    """All pairs and few of them, by labels from a contraction and by those of a network that keeps a core."""
    net, _, _, live = town
    ids = live.graph.ids
    d = live.graph.rows(np.arange(ids.size))
    want = [(a, b, d[i, j]) for i, a in enumerate(ids) for j, b in enumerate(ids) if d[i, j] >= 0]
    v = net.vertices.select("v").unionAll(net.vertices.selectExpr("v + 1000").limit(1))  # one is unknown
    pairs = v.selectExpr("v AS a").crossJoin(v.selectExpr("v AS b"))
    labels = index.hub_labels(net).cache()
    far = index.hub_distance(pairs, labels)
    assert "Join" not in far.select("a")._jdf.queryExecution().optimizedPlan().toString().split("MapInArrow")[0]
    assert rows(far) == want
    held = index.Labels(*labels.toPandas()[["v", "hub", "dist"]].to_numpy(np.int64).T)
    some = np.arange(ids.size)
    monkeypatch.setattr(index, "PAIRS", 5)  # few pairs at a time, which are looked up one by one
    for step in (1, 7, 30):
        got = held.distances(some, np.roll(some, step))
        assert np.where(got >= held.inf, -1, got).tolist() == d[some, np.roll(some, step)].tolist()
    plain = index._hub_labels_by_degree(net)
    assert rows(index.hub_distance(pairs, plain)) == want
