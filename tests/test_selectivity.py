import random

from pyspark.sql import functions as F

from fuzzyplace.functions import minwise
from fuzzyplace.operators import selectivity as S
from fuzzyplace.operators.tree import build_tree
from fuzzyplace.sources.storage import stored
from tests.test_box import QUERIES
from tests.test_text import grams


def _points(spark, n=120):
    rng = random.Random(2)
    words = ["main street", "main stret", "oak avenue", "oak avenu", "elm road", "elm roads"]
    return stored(spark.createDataFrame([(i, rng.uniform(0, 100), rng.uniform(0, 100), rng.choice(words)) for i in range(n)], "pid long, x double, y double, txt string"), "points")


def test_counting_equals_enumeration_and_estimates_come_near(spark):
    points = S.bucket_grid(_points(spark), 1)
    batch = spark.createDataFrame([(0, 0.0, 100.0, 0.0, 100.0, "main street", 2), (1, 0.0, 50.0, 0.0, 100.0, "oak avenue", 1), (2, 0.0, 1.0, 0.0, 1.0, "e", 3)], QUERIES)
    lists: dict[str, set[int]] = {}
    for p in points.collect():
        for g in grams(p.txt):
            lists.setdefault(g, set()).add(p.pid)
    got = {r["qid"]: r["rho"] for r in S.lm_exact(points, batch).collect()}
    for q in batch.collect():
        need = len(q.pattern) - 1 - (q.tau - 1) * 2
        want = S.lm_enumerate(lists, sorted(grams(q.pattern)), need) if need > 0 else 120
        assert got[q.qid] == want
    sketch = S.build_gram_sketch(points, minwise.HashFamily(200))
    est = {r["qid"]: r["rho"] for r in S.lm_estimate(sketch, batch, S.bucket_table(points).select("bucket", "n")).collect()}
    assert all(abs(est[q] - got[q]) <= 0.35 * got[q] for q in got)


def test_buckets_partition_the_points_and_beat_no_optimum(spark):
    points = _points(spark, 200)
    tree = build_tree(points, 5)
    for k in (3, 8):
        held = S.bucket_nodes(tree, k)
        assert held.count() == 200 and held.select("bucket").distinct().count() == k
    greedy = S.bucket_points_greedy(points.limit(40), 4)
    assert greedy.count() == 40 and greedy.select("bucket").distinct().count() <= 4


def test_zero_area_boxes_count_whole_or_not(spark):
    buckets = spark.createDataFrame([(0, 10, 5.0, 5.0, 0.0, 10.0)], "bucket long, n long, b_x_lo double, b_x_hi double, b_y_lo double, b_y_hi double")
    batch = spark.createDataFrame([(0, 0.0, 9.0, 0.0, 5.0, "a", 1), (1, 6.0, 9.0, 0.0, 5.0, "a", 1)], QUERIES)
    assert {r["qid"]: r["fraction"] for r in S.spatial_estimate(buckets, batch).collect()} == {0: 0.5}


def test_quality_and_clusters(spark):
    assert S.pivot_centers(["elm", "elms", "oak", "elm"]) == ["elm", "oak"]
    r = spark.range(1).select(S.bucket_quality(F.lit(2), F.lit(3), F.lit(1.5), F.lit(0.5)).alias("v")).first()
    assert r["v"] == 12.0


def test_neighbourhoods_by_variants_equal_all_pairs():
    rng = random.Random(8)
    words = {"".join(rng.choices("abc", k=rng.randint(0, 6))) for _ in range(300)}
    for tau_prime in (1, 2, 3):
        centers = []
        for s in sorted(words):
            if not any(S.edits(s, c, tau_prime - 1) < tau_prime for c in centers):
                centers.append(s)
        assert S.pivot_centers(words, tau_prime) == centers
    half = sorted(words)[::2]
    a, b = S.pivot_centers(half), S.pivot_centers(sorted(words)[1::2])
    assert S.merge_centers(a, b) == a + [c for c in b if all(S.edits(c, x, 2) >= 2 for x in a)]


def test_string_selectivity_and_union_sizes(spark):
    points = _points(spark)
    batch = spark.createDataFrame([(0, 0.0, 100.0, 0.0, 100.0, "main street", 1), (1, 0.0, 50.0, 0.0, 100.0, "zzzzzzzzzz", 1)], QUERIES)
    share = points.where("levenshtein(txt, 'main street') <= 1").count() / points.count()
    for union in ("longest", "kmin"):
        got = {r["qid"]: r["selectivity"] for r in S.text_selectivity(points, batch, minwise.HashFamily(200), union=union).collect()}
        assert abs(got[0] - share) < 0.15 and got[1] == 0.0


def test_objective_of_bucketers(spark):
    points = _points(spark, 200)
    tree = build_tree(points, 5)
    leaves = S.bucket_level(tree)
    whole = S.partition_quality(leaves.withColumn("bucket", F.lit(0))).first()
    fine = S.partition_quality(leaves).first()
    rows = points.collect()
    side = sum(max(p[a] for p in rows) - min(p[a] for p in rows) for a in ("x", "y"))
    assert whole["buckets"] == 1 and abs(whole["objective"] - 200 * side * len(S.pivot_centers({p.txt for p in rows}))) < 1e-6
    assert fine["buckets"] == tree.level(0).count() and fine["objective"] < whole["objective"]
    assert S.partition_quality(S.bucket_nodes(tree, 6)).first()["objective"] < whole["objective"]
    spread = S.bucket_points_greedy(points, 4, grown=40)
    assert spread.count() == 200 and spread.select("pid").distinct().count() == 200 and S.partition_quality(spread).first()["buckets"] <= 4
