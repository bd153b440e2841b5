import random

import pytest
from pyspark.sql import functions as F

from fuzzyplace.functions.minwise import HashFamily
from fuzzyplace.operators import planar
from fuzzyplace.operators.filter_index import build_filter_index
from fuzzyplace.operators.selectivity import edits
from fuzzyplace.operators.tree import apply_updates, build_tree, capacity, nearest_leaf
from fuzzyplace.plans import measures
from fuzzyplace.sources.storage import stored

QUERIES = "qid int, x_lo double, x_hi double, y_lo double, y_hi double, pattern string, tau int"


@pytest.fixture(scope="module")
def points(spark):
    rng = random.Random(5)
    words = ["main street", "main stret", "maine street", "oak avenue", "oak avenu", "elm", "el", "a", "", "theatre", "theater"]
    rows = [(i, rng.uniform(0, 100), rng.uniform(0, 100), rng.choice(words)) for i in range(300)] + [(300, 5.0, 5.0, None), (301, 5.0, 5.0, "elm"), (302, 5.0, 5.0, "elm")]
    return stored(spark.createDataFrame(rows, "pid long, x double, y double, txt string"), "points")


@pytest.fixture(scope="module")
def queries(spark):
    whole = (0.0, 100.0, 0.0, 100.0)
    rows = [(0, 10.0, 60.0, 10.0, 60.0, "main street", 2), (1, *whole, "theatre", 2), (2, *whole, "", 1), (3, *whole, "a", 1), (4, *whole, "elm", 3), (5, 5.0, 5.0, 5.0, 5.0, "elm", 0), (6, 200.0, 300.0, 0.0, 1.0, "elm", 1), (7, *whole, "zzzzzzzzzz", 2), (8, *whole, "oak avenue", 0)]
    return spark.createDataFrame(rows, QUERIES)


@pytest.fixture(scope="module")
def truth(points, queries):
    found = set()
    for q in queries.collect():
        for p in points.collect():
            if p.txt is not None and q.x_lo <= p.x <= q.x_hi and q.y_lo <= p.y <= q.y_hi and edits(p.txt, q.pattern, 99) <= q.tau:
                found.add((q.qid, p.pid, p.txt, edits(p.txt, q.pattern, 99)))
    return found


def rows(df):
    return {tuple(r) for r in df.select(planar.ANSWER).collect()}


def test_all_plans_agree(points, queries, truth):
    tree = build_tree(points, 7, family=HashFamily(30), gram_sets=True)
    index = build_filter_index(points)
    assert rows(planar.box_exact(points, queries)) == truth
    assert rows(planar.box_spatial_first(tree, queries).answer) == truth
    assert rows(planar.box_gramset(tree, queries).answer) == truth
    for mode in ("count", "prefix", "none"):
        assert rows(planar.box_string_first(index, points, queries, mode=mode).answer) == truth
    run = planar.box_sketch(tree, queries)
    assert rows(run.answer) <= truth and measures.precision(run.answer, planar.box_exact(points, queries)) == 1.0
    lossy = rows(planar.box_sketch(tree, queries, undefined="prune").answer)
    assert lossy <= rows(run.answer)
    reads = {r["qid"]: r["reads"] for r in measures.node_reads(run, queries).collect()}
    plain = {r["qid"]: r["reads"] for r in measures.node_reads(planar.box_spatial_first(tree, queries), queries).collect()}
    assert all(reads[q] <= plain[q] for q in plain) and reads[6] == 0


def test_tree_holds_every_point_once(points):
    for packing in ("str", "zorder"):
        tree = build_tree(points, 7, packing=packing)
        assert tree.points.count() == 303 and tree.points.groupBy("leaf_id").count().agg(F.max("count")).first()[0] <= 7
        top = tree.level(tree.height - 1).collect()
        assert len(top) == 1 and top[0]["n"] == 303


def test_updates_keep_answers_exact(spark, points, queries, truth):
    tree = build_tree(points, 7, family=HashFamily(30))
    more = spark.createDataFrame([(900, 30.0, 30.0, "main streets"), (901, 150.0, 3.0, "elm")], "pid long, x double, y double, txt string")
    gone = points.where("pid < 50").select("pid")
    now = apply_updates(tree, more, gone)
    assert rows(planar.box_spatial_first(now, queries).answer) == rows(planar.box_exact(now.points, queries))
    assert {r[1] for r in rows(planar.box_sketch(now, queries).answer)} & {900}


def test_nearest_is_exact(spark, points):
    centers = spark.createDataFrame([(0, 50.0, 50.0), (1, 5.0, 5.0), (2, 9000.0, 9000.0)], "qid int, cx double, cy double")
    got = {r["qid"]: r["pid"] for r in planar.nearest(points, centers, widths=(2.0, 10.0)).collect()}
    for c in centers.collect():
        best = min(points.collect(), key=lambda p: ((p.x - c.cx) ** 2 + (p.y - c.cy) ** 2, p.pid))
        assert got[c.qid] == best.pid


def test_page_capacities():
    assert (capacity(2), capacity(2, 50)) == (71, 11)


def test_substring_windows_run_once_a_string(spark, monkeypatch):
    """Parts of strings by brute force; the windows are tried once for each string of a query, not for each point."""
    texts = ["main street", "man street", "mien stret", "oak", "xmainx", "maxn", "", "a", "märz main", "aaaa", None] * 3
    data = [(i, float(i % 7), float(i % 5), t) for i, t in enumerate(texts)]
    asked = [(q, 0.0, 5.0, 0.0, 4.0, p, tau) for q, (p, tau) in enumerate([("main", 1), ("street", 2), ("", 0), ("oak", 0), ("ab", 2), ("märz", 1), ("aa", 1), ("zzzz", 1)])]
    want = {(q, i, t) for q, x0, x1, y0, y1, p, tau in asked for i, x, y, t in data if t is not None and x0 <= x <= x1 and y0 <= y <= y1 and any(edits(t[a:b], p, 99) <= tau for a in range(len(t) + 1) for b in range(a, len(t) + 1))}
    kept = {}
    monkeypatch.setattr(planar, "stored", lambda df, kind="table", by=None: kept.setdefault(kind, stored(df, kind, by)))
    got = planar.box_substring(spark.createDataFrame(data, "pid long, x double, y double, txt string"), spark.createDataFrame(asked, QUERIES))
    found = [tuple(r) for r in got.collect()]
    assert set(found) == want and len(found) == len(want)
    assert kept["tried"].count() == kept["tried"].select("qid", "txt").distinct().count() < kept["met"].where("not whole").count()


def test_sure_sketch_loses_nothing(spark):
    """Signatures so short that their estimates lose answers: what they prove loses none, and longer ones still prune."""
    rng = random.Random(7)
    words = ["".join(rng.choice("abcdefghijklmnop") for _ in range(12)) for _ in range(60)]
    data = stored(spark.createDataFrame([(i, float(i % 8), float(i // 8), w) for i, w in enumerate(words)], "pid long, x double, y double, txt string"), "points")
    asked = spark.createDataFrame([(i, 0.0, 9.0, 0.0, 9.0, "z" + w[1:5] + "z" + w[6:], 2) for i, w in enumerate(words[:30])], QUERIES)
    truth = rows(planar.box_exact(data, asked))
    short, longer = (build_tree(data, 7, family=HashFamily(ell)) for ell in (4, 50))
    assert rows(planar.box_sketch(short, asked).answer) < truth
    assert rows(planar.box_sketch(short, asked, sure=True).answer) == truth
    run = planar.box_sketch(longer, asked, sure=True)
    assert rows(run.answer) == truth and run.reads.count() < planar.box_spatial_first(longer, asked).reads.count()


def test_inserts_go_to_the_leaf_that_grows_least(spark, points):
    """By brute force over all leaves; equal rows stay apart, and points outside the tree or without text are placed."""
    tree = build_tree(points, 7, family=HashFamily(8))
    rng = random.Random(3)
    data = [(1000 + i, round(rng.uniform(-20, 120), 1), round(rng.uniform(-20, 120), 1), "elm") for i in range(200)] + [(2000, 500.0, 500.0, None), (2001, 5.0, 5.0, "elm"), (2001, 5.0, 5.0, "elm")]
    fresh = spark.createDataFrame(data, "pid long, x double, y double, txt string")
    leaves = tree.level(0).collect()
    way = lambda n, x, y: max(0.0, n.x_lo - x) + max(0.0, x - n.x_hi) + max(0.0, n.y_lo - y) + max(0.0, y - n.y_hi)
    placed = nearest_leaf(tree, fresh).collect()
    box = {n.node_id: n for n in leaves}
    assert sorted(r.pid for r in placed) == sorted(r[0] for r in data)
    for r in placed:
        assert abs(way(box[r.leaf_id], r.x, r.y) - min(way(n, r.x, r.y) for n in leaves)) < 1e-9
    now = apply_updates(tree, fresh, points.where("pid < 0").select("pid"))
    assert now.points.count() == 303 + len(data)
    far = spark.createDataFrame([(0, 499.0, 501.0, 499.0, 501.0, "elm", 0)], QUERIES)
    assert [r.pid for r in planar.box_range(now, far).collect()] == [2000]
