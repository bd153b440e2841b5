from hypothesis import given, settings
from hypothesis import strategies as st
from pyspark.sql import functions as F

from fuzzyplace.functions import minwise, sql, text
from fuzzyplace.operators.selectivity import edits, lm_enumerate


def grams(s: str, q: int = 2) -> set[str]:
    full = text.FRONT * (q - 1) + s + text.BACK * (q - 1)
    seen: dict[str, int] = {}
    out = set()
    for i in range(len(full) - q + 1):
        g = full[i : i + q]
        seen[g] = seen.get(g, 0) + 1
        out.add(f"{g}:{seen[g]}")
    return out


def plain_edits(a: str, b: str) -> int:
    return edits(a, b, 99)


def test_worked_examples(spark):
    rows = spark.createDataFrame([("theatre", "theater"), ("aabaa", "aabaa"), ("", "a")], "a string, b string")
    got = rows.select(text.edit_distance(F.col("a"), F.col("b")).alias("d"), text.qgrams(F.col("a")).alias("ga"), text.shared_grams(text.qgrams(F.col("a")), text.qgrams(F.col("b"))).alias("s")).collect()
    assert [r["d"] for r in got] == [2, 0, 1]
    assert len(got[0]["ga"]) == 8 and got[0]["s"] == 5
    assert set(got[1]["ga"]) == grams("aabaa") == {"#a:1", "aa:1", "ab:1", "ba:1", "aa:2", "a$:1"}
    assert set(got[2]["ga"]) == grams("")


@settings(max_examples=300, deadline=None)
@given(st.text("ab", max_size=9), st.text("ab", max_size=9), st.integers(2, 3))
def test_gram_bound_holds(a, b, q):
    d = plain_edits(a, b)
    assert len(grams(a, q) & grams(b, q)) >= max(len(a), len(b)) - 1 - (d - 1) * q


def test_within_edits_with_constant_and_column(spark):
    rows = spark.createDataFrame([("purchse", "purchase", 1), ("clik", "click", 0), ("abc", None, 2), ("é", "e", 1)], "a string, b string, t int")
    got = rows.select(text.within_edits(F.col("a"), F.col("b"), F.col("t")).alias("x"), text.within_edits(F.col("a"), F.col("b"), 1).alias("y"), text.within_edits(F.col("a"), F.col("b"), 0).alias("z")).collect()
    assert [tuple(r) for r in got] == [(True, True, False), (False, True, False), (None, None, None), (True, True, False)]


def test_signature_of_a_union_is_the_slotwise_minimum(spark):
    family = minwise.HashFamily(12, degree=2)
    rows = spark.createDataFrame([(["a:1", "b:1"], ["b:1", "c:2", "d:1"])], "a array<string>, b array<string>")
    sign = lambda c: minwise.minwise(F.transform(c, minwise.gram_hash), family)
    r = rows.select(minwise.sig_union(sign(F.col("a")), sign(F.col("b"))).alias("u"), sign(F.array_union("a", "b")).alias("v"), minwise.est_resemblance_k(sign(F.col("a")), sign(F.col("a"))).alias("k")).first()
    assert r["u"] == r["v"] and r["k"] == 1.0


def test_resemblance_is_unbiased():
    a, b = {f"x{i}" for i in range(40)}, {f"x{i}" for i in range(20, 60)}
    value = lambda s: minwise.seeded(s) % minwise.PRIME
    means = []
    for salt in range(60):
        family = minwise.HashFamily(10, salt=f"s{salt}:")
        means += [min(family.value(value(x), i) for x in a) == min(family.value(value(x), i) for x in b) for i in range(10)]
    share, truth = sum(means) / len(means), 20 / 60
    assert abs(share - truth) < 4 * (truth * (1 - truth) / len(means)) ** 0.5


def test_undefined_estimate_keeps_or_prunes(spark):
    rows = spark.createDataFrame([([1, 1], [5, 5]), ([5, 5], [5, 5])], "u array<long>, q array<long>")
    e = minwise.est_intersection(F.lit(4), F.col("u"), F.col("q"))
    got = rows.select(e.alias("e"), minwise.may_match(e, F.lit(2)).alias("k"), minwise.may_match(e, F.lit(2), "prune").alias("p"), minwise.may_match(e, F.lit(0), "prune").alias("free")).collect()
    assert [tuple(r) for r in got] == [(None, True, False, True), (4.0, True, True, True)]


def test_sql_functions(spark):
    assert "within_edits" in sql.register(spark)
    r = spark.sql("select within_edits('clik', 'click', 1) a, min_shared_grams(7, 7, 2, 2) b, est_intersection(4, array(5L, 1L), array(5L, 2L)) c").first()
    assert (r["a"], r["b"], r["c"]) == (True, 4, 4.0)


def test_enumeration_of_lists():
    lists = {"a": {1, 2}, "b": {2, 3}, "c": {2, 3, 4}}
    assert lm_enumerate(lists, ["a", "b", "c"], 2) == 2 and lm_enumerate(lists, ["a", "b", "c"], 3) == 1 and lm_enumerate(lists, ["a"], 2) == 0
