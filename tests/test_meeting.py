"""Worked examples on literal networks, and invariants against plain Python."""

import heapq
import random

import pytest
from pyspark.sql import functions as F

from meetpoint.functions import columns as C
from meetpoint.operators import baseline, cost, exact, greedy, prune
from meetpoint.operators import index as ix
from meetpoint.operators import network as NW
from meetpoint.operators import points as P
from meetpoint.plans.components import connected_components
from meetpoint.sources.networks import from_rows

POINTS = "query_id long, q_seq int, e long, pct int, w long"


def ways(edges, n):
    out = [[] for _ in range(n)]
    for u, v, length in edges:
        out[u].append((v, length))
        out[v].append((u, length))
    table = []
    for s in range(n):
        best, heap = {}, [(0, s)]
        while heap:
            d, v = heapq.heappop(heap)
            if v not in best:
                best[v] = d
                for w, length in out[v]:
                    heapq.heappush(heap, (d + length, w))
        table.append(best)
    return table


def brute(edges, n, group):
    """Cost of every candidate, points first, in stored units."""
    d = ways(edges, n)

    def to_vertex(e, pct, x):
        u, v, length = edges[e]
        return min(2 * pct * length + 200 * d[u][x], 2 * (100 - pct) * length + 200 * d[v][x])

    def to_point(e1, p1, e2, p2):
        u, v, length = edges[e2]
        over = min(to_vertex(e1, p1, u) + 2 * p2 * length, to_vertex(e1, p1, v) + 2 * (100 - p2) * length)
        return min(over, 2 * abs(p1 - p2) * length) if e1 == e2 else over

    q = {("Q", i + 1): sum(w * to_point(e, p, e2, p2) for e2, p2, w in group) for i, (e, p, _) in enumerate(group)}
    return q | {("V", x): sum(w * to_vertex(e, p, x) for e, p, w in group) for x in range(n)}


@pytest.fixture(scope="module")
def case(spark):
    """A random network with parallel and detour roads, and groups on it."""
    rng = random.Random(4)
    n = 14
    xy = [(i, rng.randrange(1000), rng.randrange(1000)) for i in range(n)]
    edges = [(i, i + 1, rng.randint(1, 50)) for i in range(n - 1)]
    edges += [(a, b, rng.randint(1, 90)) for a, b in (sorted(rng.sample(range(n), 2)) for _ in range(10))] + [(2, 3, 70)]
    groups = {q: [(rng.randrange(len(edges)), rng.choice((0, 100, rng.randint(1, 99))), rng.randint(1, 4)) for _ in range(size)] for q, size in enumerate((1, 2, 3, 5, 8))}
    groups[9] = [(4, 20, 1), (4, 50, 1), (4, 90, 1)]
    net = from_rows(spark, xy, edges)
    rows = [(q, i + 1, *p) for q, g in groups.items() for i, p in enumerate(g)]
    points = P.locate(spark.createDataFrame(rows, POINTS), net)
    return net, edges, n, groups, points, ix.build(net, "full").cache()


def test_scan_is_the_brute_optimum(case):
    net, edges, n, groups, points, index = case
    want = {}
    for q, g in groups.items():
        costs = brute(edges, n, g)
        want[q] = min((sd, k != "Q", c) for (k, c), sd in costs.items())
    for rows in (exact.vertex_scan(points, index), exact.flow_scan(points, net)):
        assert {r.query_id: (r.sd, r.kind != "Q", r.cand_id) for r in rows.collect()} == want
    assert want[9][1] is False  # the middle point of three on one road


def test_split_points_and_samples_never_beat_the_scan(case):
    net, *_, points, index = case
    best = {r.query_id: r.sd for r in exact.vertex_scan(points, index).collect()}
    assert {r.query_id: r.sd for r in baseline.split_scan(points, net, index).collect()} == best
    inside = baseline.sampled(points, net, index, 2).groupBy("query_id").agg(F.min("sd").alias("sd")).collect()
    assert all(r.sd >= best[r.query_id] for r in inside) and len(inside) == len(best)


def test_flipped_points_and_copies_change_nothing(case):
    net, edges, n, groups, points, index = case
    best = {r.query_id: r.sd for r in exact.vertex_scan(points, index).collect()}
    assert {r.query_id: r.sd for r in exact.vertex_scan(P.flip(points), index).collect()} == best
    copies = points.withColumn("k", F.explode(F.sequence(F.lit(1), F.col("w").cast("int")))).withColumn("q_seq", (F.col("q_seq") * 100 + F.col("k")).cast("int")).withColumn("w", F.lit(1).cast("long")).drop("k")
    assert {r.query_id: r.sd for r in exact.vertex_scan(copies, index).collect()} == best


def test_windows_descent_and_seeds_keep_their_order(case):
    net, *_, points, index = case
    best = {r.query_id: r.sd for r in exact.vertex_scan(points, index).collect()}
    walk, trace = greedy.descend(points, net, index)
    walk = {r.query_id: r for r in walk.collect()}
    seed = points.sparkSession.createDataFrame([(q, r.v, r.sd) for q, r in walk.items()], "query_id long, v long, sd long")
    one, two = ({r.query_id: r.sd for r in prune.hull_window(points, net, index, k, depth=2).collect()} for k in (1, 2))
    for q, sd in best.items():
        assert sd <= two[q] <= one[q] and sd <= walk[q].sd and walk[q].n_steps == walk[q].n_moves + 1
    assert {r.query_id: r.sd for r in exact.vertex_scan(points, index, seed=seed).collect()} == best
    assert {r.query_id: r.sd for r in prune.ball_scan(points, net, index, seed).collect()} == best


def test_relaxed_index_and_hub_labels_agree(case):
    net, edges, n, *_, index = case
    full = {(r.src, r.dst): (r.dist, r.pred) for r in index.collect()}
    assert full == {(r.src, r.dst): (r.dist, r.pred) for r in ix.build(net, "relax").collect()}
    d = ways(edges, n)
    assert all(d[s][t] == v for (s, t), (v, _) in full.items()) and len(full) == n * n
    pairs = net.vertices.sparkSession.createDataFrame([(a, b) for a in range(n) for b in range(n)], "a long, b long")
    assert {(r.a, r.b): r.dist for r in ix.hub_distance(pairs, ix.hub_labels(net)).collect()} == {k: v for k, (v, _) in full.items()}


def test_bulge_costs_more_in_the_middle(spark):
    net = from_rows(spark, [(0, 0, 0), (1, 2, 0), (2, 1, 1)], [(0, 1, 2), (0, 2, 1), (1, 2, 1)])
    points = P.locate(spark.createDataFrame([(0, 1, 1, 100, 1)], POINTS), net)
    middle = [r.sd for r in baseline.sampled(points, net, ix.build(net), 1).where("e = 0").collect()]
    ends = {r.v: r.sd for r in exact.surface(points, ix.build(net)).collect()}
    assert middle == [400] and ends[0] == ends[1] == 200


def test_minmax_differs_from_minsum(spark):
    # five people near one end of a road of 12, one at the other
    net = from_rows(spark, [(0, 0, 0), (1, 12, 0)], [(0, 1, 12)])
    points = P.locate(spark.createDataFrame([(0, i, 0, 0 if i < 6 else 100, 1) for i in range(1, 7)], POINTS), net)
    index = ix.build(net)
    assert exact.minmax(points, net, index).first().radius == 6 * 200
    assert exact.vertex_scan(points, index).first().sd == 12 * 200


def test_two_phases_find_the_bridge_that_one_misses(spark):
    xy = [(0, 0, 0), (1, 10, 0), (2, 0, 10), (3, 10, 10), (4, 20, 5)]
    edges = [(0, 1, 10), (2, 3, 10), (1, 4, 10), (3, 4, 10), (0, 2, 100)]
    net = from_rows(spark, xy, edges)
    points = P.locate(spark.createDataFrame([(0, 1, 0, 100, 3), (0, 2, 1, 100, 3), (0, 3, 0, 100, 1)], POINTS), net)
    index = ix.build(net)
    first = {r.v for r in prune.inside(prune.end_hull(points, net), __import__("meetpoint.operators.kdtree", fromlist=["build"]).build(net.vertices, 1)).collect()}
    second = {r.v for r in prune.inside(prune.path_hull(points, net, index), __import__("meetpoint.operators.kdtree", fromlist=["build"]).build(net.vertices, 1)).collect()}
    assert 4 not in first and 4 in second


def test_descent_stops_on_a_plateau(spark):
    net = from_rows(spark, [(0, 0, 0), (1, 10, 0), (2, 10, 10), (3, 0, 10)], [(0, 1, 10), (1, 2, 10), (2, 3, 10), (0, 3, 10)])
    points = P.locate(spark.createDataFrame([(0, i + 1, e, 0, 1) for i, e in enumerate((0, 1, 2))] + [(0, 4, 2, 100, 1)], POINTS), net)
    walk = greedy.descend(points, net, ix.build(net))[0].first()
    assert walk.n_steps == 1 and walk.n_moves == 0


def test_rejects_and_islands(spark):
    net = from_rows(spark, [(0, 0, 0), (1, 1, 0), (2, 5, 5), (3, 6, 5), (4, 7, 5)], [(0, 1, 1), (2, 3, 1), (3, 4, 1)])
    rows = spark.createDataFrame([(0, 1, 0, 50, 1), (0, 2, 7, 50, 1), (0, 3, 0, 101, 1), (0, 4, 0, 5, -1)], POINTS)
    assert P.locate(rows, net).count() == 1 and {r.reason for r in P.rejects(rows, net).collect()} == {"unknown edge", "position outside the edge", "negative weight"}
    assert {r.v for r in NW.largest_component(net).vertices.collect()} == {2, 3, 4}
    assert {r.problem for r in NW.validate(net).collect()} == {"unconnected"}
    across = P.locate(spark.createDataFrame([(0, 1, 0, 0, 1), (0, 2, 1, 0, 1)], POINTS), net)
    assert exact.surface(across, ix.build(net)).count() == 0


def test_hull_by_counting_turns(spark):
    rng = random.Random(2)
    sets = [[(rng.randrange(8), rng.randrange(8)) for _ in range(rng.randint(1, 12))] for _ in range(60)]
    rows = [(q, x, y, 100 * x + y) for q, s in enumerate(sets) for x, y in s]
    got = {r.query_id: [(c.x, c.y) for c in r.corners] for r in prune.hull(spark.createDataFrame(rows, "query_id long, x long, y long, v long")).collect()}
    for q, s in enumerate(sets):
        p = sorted(set(s))

        def half(points):
            out = []
            for c in points:
                while len(out) > 1 and (out[-1][0] - out[-2][0]) * (c[1] - out[-2][1]) - (c[0] - out[-2][0]) * (out[-1][1] - out[-2][1]) <= 0:
                    out.pop()
                out.append(c)
            return out[:-1]

        assert got[q] == (p if len(p) == 1 else half(p) + half(p[::-1]))
    box = spark.createDataFrame([(1, 1), (9, 9)], "x long, y long").withColumn("corners", F.expr("array(named_struct('x', 0L, 'y', 0L), named_struct('x', 4L, 'y', 0L), named_struct('x', 0L, 'y', 4L))"))
    assert [r[0] for r in box.orderBy("x").select(C.in_hull("x", "y", "corners")).collect()] == [True, False]


def test_components(spark):
    rng = random.Random(8)
    edges = [(rng.randrange(300), rng.randrange(300)) for _ in range(200)] + [(i, i + 1) for i in range(400, 470)] + [(5, 5)]
    root = list(range(500))

    def find(x):
        while root[x] != x:
            x = root[x]
        return x

    for a, b in edges:
        a, b = find(a), find(b)
        root[max(a, b)] = min(a, b)
    got = {r.node: r.root for r in connected_components(spark.createDataFrame(edges, "a long, b long"), "a", "b").collect()}
    assert got == {v: find(v) for v in range(500) if find(v) != v}
    assert connected_components(spark.createDataFrame([], "a long, b long"), "a", "b").count() == 0


def test_abandoning_counts_a_sequential_scan(case):
    net, edges, n, groups, points, index = case
    got = {r.query_id: r for r in cost.abandon_trace(points, index).collect()}
    for r in got.values():
        assert r.evaluated_terms <= r.full_terms and r.n_candidates == n + len(groups[r.query_id])


def test_packed_index_gives_the_same_answers(case):
    net, edges, n, groups, points, index = case
    packed = ix.pack(net)
    rows = lambda f: sorted(map(tuple, f.collect()), key=str)
    columns = ["src", "dst", "dist", "pred"]
    assert rows(packed.unpacked().select(columns)) == rows(index.select(columns))
    for method in (exact.vertex_scan, lambda p, i: prune.hull_window(p, net, i, 2, depth=2), lambda p, i: greedy.descend(p, net, i)[1], cost.abandon_trace, cost.point_point, lambda p, i: cost.pairwise(p, i).orderBy("query_id")):
        one, two = method(points, packed), method(points, index)
        assert rows(one.select(two.columns)) == rows(two)
    pairs = prune.corner_pairs(prune.end_hull(points, net))
    assert rows(ix.path(pairs, packed)) == rows(ix.path(pairs, index))


def test_groups_across_components_have_no_answer(spark):
    net = from_rows(spark, [(0, 0, 0), (1, 4, 0), (2, 9, 9), (3, 12, 9)], [(0, 1, 4), (2, 3, 3)])
    rows = [(0, 1, 0, 0, 1), (0, 2, 1, 0, 1), (5, 1, 0, 50, 1), (5, 2, 0, 100, 1)]
    points = P.locate(spark.createDataFrame(rows, POINTS), net)
    for index in (ix.build(net), ix.pack(net)):
        for frame in (exact.vertex_scan(points, index), prune.hull_window(points, net, index, 1, depth=1), prune.hull_window(points, net, index, 2, depth=1), greedy.descend(points, net, index)[0], baseline.split_scan(points, net, index), exact.minmax(points, net, index)):
            assert {r.query_id for r in frame.collect()} == {5}
    assert {(r.query_id, r.sd) for r in exact.flow_scan(points, net).collect()} == {(5, 400)}


def test_seeded_scan_with_gaps_in_the_numbering(spark):
    # a star of three roads with a person at each tip
    net = from_rows(spark, [(0, 0, 0), (1, 10, 0), (2, -10, 3), (3, 0, 9)], [(0, 1, 10), (0, 2, 10), (0, 3, 10)])
    points = P.locate(spark.createDataFrame([(0, 2 * i, i - 1, 100, 1) for i in (1, 2, 3)], POINTS), net)
    seed = spark.createDataFrame([(0, 1, 8000)], "query_id long, v long, sd long")
    for index in (ix.build(net), ix.pack(net)):
        for blocks in (2, 3, 4):
            best = exact.vertex_scan(points, index, seed=seed, blocks=blocks).first()
            assert (best.kind, best.cand_id, best.sd) == ("V", 0, 6000)


def test_candidates_are_joined_before_the_index(case):
    net, *_, points, index = case
    near = points.select("query_id", "u").withColumnRenamed("u", "v")
    plan = cost.pairwise(points, index, near)._jdf.queryExecution().optimizedPlan().toString()
    joins = [line for line in plan.split("\n") if "Join" in line]
    assert "src" in joins[0] and "v" in joins[0] and "query_id" in joins[1]
