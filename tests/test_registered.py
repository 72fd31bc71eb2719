"""Registered queries take all of their input."""

from types import SimpleNamespace

from meetpoint import registry
from meetpoint.operators import points as P
from meetpoint.sources import networks as N
from meetpoint.sources import workloads as L


def test_index_relax_takes_the_ends_of_all_points(spark, monkeypatch):
    points = spark.createDataFrame([(1, 1, 1, 10, 11, 4, 6), (1, 2, 1, 12, 13, 5, 5)], "query_id long, q_seq int, w long, u long, v long, off_u long, off_v long")
    got = {}
    monkeypatch.setattr(registry.ix, "build", lambda net, mode, sources=None, radius=None: got.update(mode=mode, sources=sources, radius=radius))
    registry._simple["index_relax"](SimpleNamespace(net=None, points=points))
    assert got["mode"] == "relax" and got["radius"] is None
    assert {r.src for r in got["sources"].collect()} == {10, 11, 12, 13}


def test_generated_clipped_takes_all_sets_and_the_first_try_with_a_road(spark, monkeypatch):
    net = SimpleNamespace(vertices=spark.createDataFrame([(1, 0, 0), (2, 100, 0)], "v long, x long, y long"), edges=spark.createDataFrame([(0, 1, 2, 100)], "e long, u long, v long, len long"))
    tries = [(5, 3, 0, 0, 500, 600, 500, 600), (5, 3, 0, 1, 20, 40, -10, 10), (5, 3, 0, 2, 60, 90, -10, 10)]
    monkeypatch.setattr(L, "windows", lambda net, configs, seed: spark.createDataFrame(tries, "query_id long, np int, part int, try int, xlo long, xhi long, ylo long, yhi long"))
    rows = L.generate_clipped(net, None).collect()
    assert len(rows) == 3 and all(20 <= r.pct <= 40 for r in rows)
    monkeypatch.setattr(L, "generate_clipped", lambda net, configs: configs)
    assert registry._generated_clipped(SimpleNamespace(spark=spark, net=None)).count() == 500


def test_generators_agree_with_percent_by_percent(spark):
    xy = {1: (0, 0), 2: (100, 0), 3: (100, 90), 4: (3, 95), 5: (50, 50)}
    roads = [(0, 1, 2, 100), (1, 2, 3, 91), (2, 1, 4, 96), (3, 4, 5, 66), (4, 3, 5, 65)]
    net = SimpleNamespace(vertices=spark.createDataFrame([(v, *at) for v, at in xy.items()], "v long, x long, y long"), edges=spark.createDataFrame(roads, "e long, u long, v long, len long"))
    configs = spark.createDataFrame([(a * 10 + s, 12, 2, a) for a in (20, 60) for s in range(6)], "query_id long, np int, nw int, alpha_pct int")
    boxes = {}
    for r in sorted(L.windows(net, configs).collect(), key=lambda r: r["try"]):
        boxes.setdefault((r.query_id, r.part), []).append((r.xlo, r.xhi, r.ylo, r.yhi))
    lcg = lambda k, stream: (((k + 1) * 48271 % 2147483647) * (2 * stream + 16807) % 2147483647) * 69621 % 2147483647
    inside = lambda b, x, y, g=1: b[0] * g <= x <= b[1] * g and b[2] * g <= y <= b[3] * g
    clipped, whole = {}, {}
    for (q, part), tries in boxes.items():
        for marks in ([(e, p, n) for e, u, v, n in roads for p in range(100) if inside(b, xy[u][0] * (100 - p) + xy[v][0] * p, xy[u][1] * (100 - p) + xy[v][1] * p, 100)] for b in tries):
            if marks:
                upto = [sum(n for *_, n in marks[: i + 1]) for i in range(len(marks))]
                clipped[q, part] = [next(m[:2] for m, x in zip(marks, upto) if z < x) for z in (lcg(q * 4096 + part * 512 + i, 51) % upto[-1] for i in range(12))]
                break
        held = next((h for h in ([e for e, u, v, _ in roads if inside(b, *xy[u]) and inside(b, *xy[v])] for b in tries) if h), None)
        if held:
            whole[q, part] = [(held[lcg(q * 4096 + part * 512 + i, 31) % len(held)], lcg(q * 4096 + part * 512 + i, 41) % 101) for i in range(12)]
    for make, want in ((L.generate_clipped, clipped), (L.generate, whole)):
        got = {}
        for r in sorted(make(net, configs).collect(), key=lambda r: (r.query_id, r.q_seq)):
            got.setdefault(r.query_id, []).append((r.e, r.pct))
        assert want and got == {q: [x for part in (0, 1) for x in want.get((q, part), [])] for q in {q for q, _ in want}}
        plan = make(net, configs)._jdf.queryExecution().optimizedPlan().toString()
        assert not [x for x in plan.splitlines() if "Join" in x and "xlo#" in x]  # windows meet edges inside tasks, unjoined


def test_scan_counters_count_groups_across_components(spark):
    net = N.from_rows(spark, [(v, v, 0) for v in range(4)], [(0, 1, 10), (2, 3, 10)])
    points = P.locate(spark.createDataFrame([(1, 1, 0, 50), (2, 1, 0, 50), (2, 2, 1, 50)], "query_id long, q_seq int, e long, pct int"), net)
    row = registry._scan_counters(SimpleNamespace(spark=spark, net=net, points=points, packed=registry.ix.pack(net))).first()
    assert (row.n_answers, row.n_candidates) == (2, 3 + 2 * 4)  # as the SQL: points, and every vertex for every group
