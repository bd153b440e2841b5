import heapq
import random

import pytest
from pyspark.sql import functions as F

from fuzzyplace.operators import network
from fuzzyplace.operators.filter_index import build_filter_index
from fuzzyplace.operators.selectivity import edits
from fuzzyplace.sources.storage import stored


@pytest.fixture(scope="module")
def world(spark):
    rng = random.Random(9)
    links = {(i, i + 1): rng.randint(5, 40) for i in range(24) if i != 17} | {(i, i + 6): rng.randint(5, 40) for i in range(0, 18, 2)}
    edges = [(a, b, w, k) for k, ((a, b), w) in enumerate(sorted(links.items()))]
    words = ["main st", "main rd", "mane st", "oak", "oaks", "elm"]
    points = [(i, a, b, w, rng.randint(0, w), rng.choice(words)) for i in range(80) for a, b, w, _ in [rng.choice(edges)]]
    queries = [(i, a, b, w, rng.randint(0, w), r, rng.choice(words), 1 + i % 2) for i, r in enumerate([0, 10, 30, 60, 200, 3, 75, 40]) for a, b, w, _ in [rng.choice(edges)]]
    net = network.Network.from_tables(spark.range(25), spark.createDataFrame(edges, "n1 long, n2 long, len long, edge_no long"))
    pts = stored(spark.createDataFrame(points, "pid long, n1 long, n2 long, len long, off long, txt string"), "points")
    qs = stored(spark.createDataFrame(queries, "qid long, n1 long, n2 long, len long, off long, radius long, pattern string, tau int"), "queries")
    graph: dict[int, list] = {}
    for a, b, w, _ in edges:
        graph.setdefault(a, []).append((b, w))
        graph.setdefault(b, []).append((a, w))

    def reach(n1, n2, w, off):
        best, heap = {}, [(off, n1), (w - off, n2)]
        heapq.heapify(heap)
        while heap:
            d, n = heapq.heappop(heap)
            if n not in best:
                best[n] = d
                for m, far in graph.get(n, []):
                    heapq.heappush(heap, (d + far, m))
        return best

    truth, dist = set(), {}
    for q, a, b, w, off, radius, pattern, tau in queries:
        best = reach(a, b, w, off)
        for pid, pa, pb, pw, poff, txt in points:
            options = [best[n] + g for n, g in ((pa, poff), (pb, pw - poff)) if n in best] + ([abs(off - poff)] if (a, b) == (pa, pb) else [])
            d = min(options, default=None)
            dist[q, pid] = d
            if d is not None and d <= radius and edits(txt, pattern, 9) <= tau:
                truth.add((q, pid, d))
    return net, pts, qs, truth, dist


def test_baselines_and_engines(world):
    net, pts, qs, truth, _ = world
    for engine in ("broadcast", "frontier"):
        assert {(r["qid"], r["pid"], r["dist"]) for r in network.road_spatial_first(net, pts, qs, engine).answer.collect()} == truth
    assert {(r["qid"], r["pid"], r["dist"]) for r in network.road_string_first(build_filter_index(pts), net, pts, qs).answer.collect()} == truth


def test_five_stages_are_exact_in_every_form(world):
    net, pts, qs, truth, _ = world
    road = network.build_road_index(net, pts, m=5, landmarks=3)
    want = {(q, p) for q, p, _ in truth}
    for stages, verify in (({1, 2, 3, 4, 5}, "reuse"), ({1, 2, 3, 4, 5}, "multi_target"), ({1, 2, 3, 4, 5}, "per_target"), ({1, 4, 5}, "reuse"), ({1, 2, 4, 5}, "reuse")):
        got = network.road_filtered(road, qs, frozenset(stages), verify).answer
        assert {(r["qid"], r["pid"]) for r in got.collect()} == want, (stages, verify)
    assert road.cells.count() == net.n_edges and network.road_space(road).first()["ratio"] > 1


def test_cells_of_both_engines(world):
    net, pts, *_ = world
    a, b = (sorted(map(tuple, network.partition_cells(net, pts, 4, engine=e).collect())) for e in ("broadcast", "frontier"))
    assert a == b


def test_bounds_bracket_distances(world):
    net, pts, qs, _, dist = world
    rdist = network.landmark_distances(net, network.pick_landmarks(net, 3))
    placed = network.place_landmarks(pts, rdist).select("pid", "lm")
    asked = network.place_landmarks(qs, rdist, "qlm").select("qid", "qlm")
    low, high = network.distance_bounds(F.col("lm"), F.col("qlm"))
    for r in placed.crossJoin(asked).select("qid", "pid", low.alias("lo"), high.alias("hi")).collect():
        d = dist[r["qid"], r["pid"]]
        assert (d is None and (r["hi"] is None or r["lo"] >= 2**61)) or (d is not None and r["lo"] <= d and (r["hi"] is None or d <= r["hi"]))


def test_nearest_along_roads(world):
    net, pts, qs, _, dist = world
    got = {r["qid"]: (r["dist"], r["pid"]) for r in network.road_nearest(net, pts, qs.drop("radius", "pattern", "tau"), widths=(20,)).collect()}
    for q in got:
        assert got[q] == min((d, p) for (k, p), d in dist.items() if k == q and d is not None)


def test_landmark_strategies(spark, world):
    net, *_ = world
    places = spark.createDataFrame([(i, float(i % 6), float(i // 6)) for i in range(25)], "id long, x double, y double")
    plain, better = network.planar_landmarks(net, places, 4), network.planar_landmarks(net, places, 4, optimise=True)
    assert len(set(plain)) == len(set(better)) == 4
    assert len(set(network.pick_landmarks(net, 4, "random"))) == 4 and len(set(network.pick_landmarks(net, 4))) == 4


def test_cell_engine_and_ground_truth(world):
    net, pts, qs, truth, _ = world
    cells = network.partition_cells(net, pts, 5)
    for radius in ("radius", None):
        want = sorted(map(tuple, network.distances_within(net, qs, radius, engine="broadcast").collect()))
        for engine in ("cells", "frontier"):
            assert sorted(map(tuple, network.distances_within(net, qs, radius, engine=engine, cells=cells).collect())) == want
    assert {(r["qid"], r["pid"], r["dist"]) for r in network.road_exact(net, pts, qs).collect()} == truth
    assert {(r["qid"], r["pid"], r["dist"]) for r in network.road_spatial_first(net, pts, qs, verify="post").answer.collect()} == truth
    with pytest.raises(ValueError):
        network.distances_within(net, qs, engine="cells")


def test_hulls_keep_every_cell_in_range(world, monkeypatch):
    net, pts, qs, truth, _ = world
    road = network.build_road_index(net, pts, m=6, landmarks=3)
    reach = network.distances_within(net, qs)
    search = {(r["qid"], r["cell"]) for r in network.cells_in_range(road, qs, reach).collect()}
    hull = {(r["qid"], r["cell"]) for r in network.cells_in_range(road, qs).collect()}
    assert search <= hull and len(hull) < 8 * 6
    want = {(q, p) for q, p, _ in truth}
    for mode, verify in (("search", "reuse"), ("search", "multi_target"), ("hull", "reuse")):
        assert {(r["qid"], r["pid"]) for r in network.road_filtered(road, qs, verify=verify, mode=mode).answer.collect()} == want
    monkeypatch.setattr(network, "BROADCAST_EDGES", 0)  # no copy of the network anywhere
    assert {(r["qid"], r["pid"]) for r in network.road_filtered(road, qs, mode="search").answer.collect()} == want


def test_pursuit_is_exact_and_expands_less(world):
    net, pts, qs, _, dist = world
    road = network.build_road_index(net, pts, m=5, landmarks=4)
    targets = road.points.crossJoin(qs.select("qid")).where("pid % 7 = 1").select("qid", "pid", "n1", "n2", "len", "off", "lm")
    radius = {r["qid"]: r["radius"] for r in qs.collect()}
    want = {(q, p): d if d is not None and d <= radius[q] else None for (q, p), d in dist.items() if p % 7 == 1}
    expanded = []
    for pursued in (1, 3, 1000):
        got = network.pursue_targets(road, qs, targets, pursued).collect()
        assert {(r["qid"], r["pid"]): r["dist"] for r in got} == want
        expanded.append({q: max(r["expanded"] for r in got if r["qid"] == q) for q in radius})
    whole = {q: 0 for q in radius} | {r["qid"]: r["count"] for r in network.distances_within(net, qs).groupBy("qid").count().collect()}
    assert all(expanded[2][q] <= whole[q] for q in radius) and sum(expanded[0].values()) < sum(whole.values())


def test_points_are_attached_by_rank(spark, world):
    net, *_ = world
    a, b, w = net.edges.orderBy("edge_no").select("n1", "n2", "len").first()
    raw = spark.createDataFrame([(7, a, b, 3, "x"), (8, b, a, w - 1, "y"), (9, a, b, w + 5, "far"), (10, 900, 901, 0, "none"), (6, a, b, 3, "z")], "oid long, n1 long, n2 long, off long, txt string")
    placed = network.attach_points(net, raw)
    assert [(r["pid"], r["off"], r["oid"]) for r in placed.orderBy("pid").collect()] == [(0, 1, 8), (1, 3, 6), (2, 3, 7)]
    group = network.point_groups(placed).first()
    assert [(m["off"], m["pid"]) for m in group["members"]] == [(1, 0), (3, 1), (3, 2)] and group["len"] == w


def test_planar_strategies_serve_the_plan(spark, world):
    net, pts, qs, truth, _ = world
    places = spark.createDataFrame([(i, float(i % 6), float(i // 6)) for i in range(25)], "id long, x double, y double")
    for strategy in ("planar", "planar_opt"):
        road = network.build_road_index(net, pts, m=5, strategy=strategy, places=places)
        assert len(road.marks) == 4 and {(r["qid"], r["pid"]) for r in network.road_filtered(road, qs).answer.collect()} == {(q, p) for q, p, _ in truth}
