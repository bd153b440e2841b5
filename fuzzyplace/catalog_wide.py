"""More registered queries: variants, measures, and the relational surface around the methods."""

from __future__ import annotations

from pyspark.sql import functions as F

from fuzzyplace.catalog import (
    _BRAND_GRAMS, _GRID_SQL, _LM, _MARKS, _NAME_GRAMS, _RHO_EST, _TOWNS_Q, _TOWNS_SQL, ELL, FANOUT, GRID, ORACLES, QUERIES, SMALL, TOWNS, _brand_pairs_sql, _brands, _counted, _exact, _exact_of, _grams, _levels, _listed, _network, _nodes_sql,
    _packed, _points, _road, _road_sql, _setting, _signed, _sized, query,
)
from fuzzyplace.functions import minwise, tabular, text
from fuzzyplace.functions.minwise import HashFamily
from fuzzyplace.operators import network, planar, selectivity
from fuzzyplace.operators.filter_index import build_filter_index, matching_strings
from fuzzyplace.operators.tree import apply_updates, build_tree
from fuzzyplace.plans import measures, relational
from fuzzyplace.sources import fixtures
from fuzzyplace.sources.fixtures import DUCK, SPARK, build
from fuzzyplace.sources.storage import stored

# ---------------------------------------------------------------- text and signatures

_PLAIN = "list_transform(range(1, length(s)), lambda i: substr(s, i, 2))"


@query(f"SELECT s, 'plain' AS kind, unnest(list_distinct({_PLAIN})) AS gram FROM (SELECT DISTINCT p_name AS s FROM part) UNION ALL SELECT s, 'counted', unnest({_counted('g')}) FROM (SELECT s, {_PLAIN} AS g FROM (SELECT DISTINCT p_name AS s FROM part))")
def gram_variants(spark, sf):
    """Grams of part names without padding: distinct texts, and counted ones."""
    s = build(spark, sf, "select distinct p_name as s from part")
    kinds = [(k, text.qgrams(F.col("s"), 2, pad=False, counted=c)) for k, c in (("plain", False), ("counted", True))]
    out = [s.select("s", F.lit(k).alias("kind"), F.explode(g).alias("gram")) for k, g in kinds]
    return out[0].unionByName(out[1])


@query(f"SELECT s, unnest({_counted('g')}) AS gram FROM (SELECT s, {_grams('s', 3)} AS g FROM (SELECT DISTINCT p_name AS s FROM part))")
def gram_table(spark, sf):
    """The counted 3-grams of part names by the table function."""
    build(spark, sf, "select distinct p_name as s from part").createOrReplaceTempView("names_for_grams")
    tabular.register_gram_table(spark)
    return spark.sql("select s, gram from names_for_grams, lateral gram_table(s, 3)")


@query(f"SELECT s, {_listed('sig')} AS sig FROM ({_signed('s', _NAME_GRAMS)})")
def signature_arrow(spark, sf):
    """The signature of every part name by the Arrow function."""
    s = build(spark, sf, "select distinct p_name as s from part")
    return s.select("s", F.array_join(tabular.arrow_signature(SMALL)(F.col("s")).cast("array<string>"), ",").alias("sig"))


_CUBIC = HashFamily(4, degree=3)
_CUBIC_ROWS = ", ".join(f"({i}, {', '.join(map(str, r))})" for i, r in enumerate(_CUBIC.rows))


@query(f"""SELECT s, string_agg(v, ',' ORDER BY slot) AS sig FROM (SELECT s, slot, min((((c3 * x + c2) % {minwise.PRIME} * x + c1) % {minwise.PRIME} * x + c0) % {minwise.PRIME})::BIGINT AS v
    FROM (SELECT s, {DUCK.hx('gram')} % {minwise.PRIME} AS x FROM ({_NAME_GRAMS})) CROSS JOIN (VALUES {_CUBIC_ROWS}) f(slot, c3, c2, c1, c0) GROUP BY s, slot) GROUP BY s""")
def signature_cubic(spark, sf):
    """The signature of every part name under polynomials of degree 3."""
    s = build(spark, sf, "select distinct p_name as s from part")
    return s.select("s", F.array_join(minwise.minwise(F.transform(text.qgrams(F.col("s")), minwise.gram_hash), _CUBIC).cast("array<string>"), ",").alias("sig"))


_AGREE3 = f"len(list_filter(range(1, {SMALL.ell + 1}), lambda i: x.sig[i] = y.sig[i] AND y.sig[i] = z.sig[i]))"


@query(f"""WITH s AS MATERIALIZED ({_signed('b', _BRAND_GRAMS)}) SELECT x.b AS a, y.b AS b, z.b AS c, round({_AGREE3} / {SMALL.ell}.0, 6)::DOUBLE AS estimated
    FROM s x JOIN s y ON x.b < y.b JOIN s z ON y.b < z.b""")
def est_resemblance_three(spark, sf):
    """Estimated resemblance of three brands' gram sets at once."""
    s = build(spark, sf, "select distinct p_brand as b, p_name as s from part").select("b", F.explode(text.qgrams(F.col("s"))).alias("gram")).distinct()
    signed = stored(s.groupBy("b").agg(*minwise.slot_minima(minwise.gram_hash(F.col("gram")), SMALL)).select("b", minwise.as_signature(SMALL.ell)), "brands")
    x, y, z = (signed.selectExpr(f"b as {n}", f"sig as s{n}") for n in "abc")
    met = x.join(y, F.col("a") < F.col("b")).join(z, F.col("b") < F.col("c"))
    return met.select("a", "b", "c", F.round(minwise.est_resemblance_k(F.col("sa"), F.col("sb"), F.col("sc")), 6).alias("estimated"))


_WON = f"len(list_filter(range(1, {SMALL.ell + 1}), lambda i: y.sig[i] <= x.sig[i]))"


@query(_brand_pairs_sql(f"round(CASE WHEN {_WON} > 0 THEN len(gy.g) * {SMALL.ell}.0 / {_WON} END, 6)::DOUBLE AS estimated, len(list_distinct(gx.g || gy.g))::INTEGER AS exact"))
def est_union(spark, sf):
    """Estimated and exact size of the union of two brands' gram sets."""
    return _brands(spark, sf).select("a", "b", F.round(minwise.est_union(F.size("gb"), F.col("sa"), F.col("sb")), 6).alias("estimated"), F.size(F.array_union("ga", "gb")).alias("exact"))


# ---------------------------------------------------------------- box plans

@query(TOWNS)
def box_hilbert(spark, sf):
    """The spatial-first plan over a tree packed along the Hilbert curve."""
    points, batch = _setting(spark, sf)
    return planar.box_spatial_first(build_tree(points, FANOUT, packing="hilbert"), batch).answer


@query(TOWNS)
def box_spatial_first_post(spark, sf):
    """The spatial-first plan with the edit test on the stored answer of the range."""
    points, batch = _setting(spark, sf)
    return planar.box_spatial_first(build_tree(points, FANOUT), batch, verify="post").answer


@query(TOWNS)
def box_grid(spark, sf):
    """The batch as a range join by grid cells."""
    points, batch = _setting(spark, sf)
    return relational.box_by_grid(points, batch)


@query(TOWNS)
def box_intersection(spark, sf):
    """The answer as it is defined: what the range has, intersected with what the text test has."""
    points, batch = _setting(spark, sf)
    by_range = planar.box_range(build_tree(points, FANOUT), batch)
    strings = matching_strings(build_filter_index(points), batch)
    by_text = strings.join(points, "txt").select("qid", "pid")
    both = by_range.intersect(by_text)
    return both.join(points.select("pid", "txt"), "pid").join(strings.select("qid", "txt", "edits"), ["qid", "txt"]).select("qid", "pid", "txt", "edits")


@query(f"WITH p AS MATERIALIZED ({_TOWNS_SQL}), q AS MATERIALIZED ({_TOWNS_Q}) SELECT qid, pid FROM p JOIN q ON x BETWEEN x_lo AND x_hi AND y BETWEEN y_lo AND y_hi AND levenshtein(txt, pattern) > tau")
def box_range_except(spark, sf):
    """The points in range that are no answers: a difference of two answers."""
    points, batch = _setting(spark, sf)
    return planar.box_range(build_tree(points, FANOUT), batch).exceptAll(planar.box_exact(points, batch).select("qid", "pid"))


_HALF = "substr(pattern, 3, 6)"


@query(f"""WITH p AS MATERIALIZED ({_TOWNS_SQL}), q AS MATERIALIZED (SELECT * REPLACE ({_HALF} AS pattern, 1 AS tau) FROM ({_TOWNS_Q}))
    SELECT DISTINCT qid, pid, txt FROM p JOIN q ON x BETWEEN x_lo AND x_hi AND y BETWEEN y_lo AND y_hi
    WHERE len(list_filter(flatten(list_transform(range(1, length(txt) + 1), lambda i: list_transform([5, 6, 7], lambda w: substr(txt, i, w)))), lambda s: levenshtein(s, pattern) <= 1)) > 0""")
def box_substring(spark, sf):
    """Points in the box with a part within one edit of the middle of the pattern."""
    points, batch = _setting(spark, sf)
    return planar.box_substring(points, batch.withColumns({"pattern": F.expr(_HALF), "tau": F.lit(1)}))


_SHIFTED = f"SELECT pid + 1000000 AS pid, x, y, txt FROM ({fixtures.box_regional(DUCK)})"
_CHANGED = f"SELECT * FROM ({_TOWNS_SQL}) WHERE length(txt) = 14 UNION ALL ({_SHIFTED})"


@query(_exact(_CHANGED, _TOWNS_Q))
def box_after_updates(spark, sf):
    """The sketch tree after deleting all misspelt towns and inserting the regional points."""
    points, batch = _setting(spark, sf)
    tree = build_tree(points, FANOUT, family=HashFamily(50))
    fresh = _points(spark, sf, "box_regional").withColumn("pid", F.col("pid") + 1_000_000)
    return planar.box_sketch(apply_updates(tree, fresh, points.where("length(txt) <> 14")), batch, sure=True).answer


for _dims in (3, 4, 5, 6):

    def _clustered(spark, sf, dims=_dims):
        axes = [f"c{j}" for j in range(1, dims + 1)]
        raw = stored(build(spark, sf, fixtures.box_clustered(SPARK, dims)).select("pid", *(F.col("coords")[j].alias(a) for j, a in enumerate(axes)), "txt"), "points")
        half = 10_000 * 0.03 ** (1 / dims) / 2
        batch = raw.where("pid < 100").select(F.col("pid").cast("int").alias("qid"), *((F.col(a) + s * half).alias(f"{a}_{n}") for a in axes for n, s in (("lo", -1), ("hi", 1))), F.col("txt").alias("pattern"), F.lit(2).alias("tau"))
        return planar.box_gramset(build_tree(raw, FANOUT, tuple(axes), gram_sets=True), batch).answer

    _half = repr(10_000 * 0.03 ** (1 / _dims) / 2)
    _inside = " AND ".join(f"p.coords[{j}] BETWEEN q.coords[{j}] - {_half}::DOUBLE AND q.coords[{j}] + {_half}::DOUBLE" for j in range(1, _dims + 1))
    QUERIES[f"box_clustered_{_dims}d"] = _clustered
    ORACLES[f"box_clustered_{_dims}d"] = f"""WITH p AS MATERIALIZED ({fixtures.box_clustered(DUCK, _dims)}) SELECT q.pid::INTEGER AS qid, p.pid, p.txt, levenshtein(p.txt, q.txt)::INTEGER AS edits
        FROM p JOIN p q ON q.pid < 100 AND levenshtein(p.txt, q.txt) <= 2 AND {_inside}"""

# ------------------------------------------- the sketch tree, built again in SQL

_FAMILY = HashFamily(50)
_FAMILY_ROWS = ", ".join(f"({i}, {a}, {b})" for i, (a, b) in enumerate(_FAMILY.rows))
#: The node of a leaf at each level, for as many levels as the tree has.
_UP = f"CASE level WHEN 0 THEN leaf WHEN 1 THEN leaf // {FANOUT} WHEN 2 THEN leaf // {FANOUT**2} ELSE leaf // {FANOUT**3} END"
_TREE = f"""WITH RECURSIVE l AS MATERIALIZED ({_packed(_TOWNS_SQL, FANOUT)}),
    levels AS (SELECT unnest([0, 1, 2, 3])::INTEGER AS level), most AS (SELECT max(leaf) AS m FROM l),
    up AS MATERIALIZED (SELECT DISTINCT leaf, level, {_UP} AS node FROM (SELECT DISTINCT leaf FROM l) CROSS JOIN levels, most WHERE level = 0 OR m >= CASE level WHEN 1 THEN 1 WHEN 2 THEN {FANOUT} ELSE {FANOUT**2} END),
    boxes AS MATERIALIZED (SELECT level, node, min(x) AS x_lo, max(x) AS x_hi, min(y) AS y_lo, max(y) AS y_hi FROM l JOIN up USING (leaf) GROUP BY level, node),
    grams AS MATERIALIZED (SELECT DISTINCT leaf, unnest({_counted('g')}) AS gram FROM (SELECT leaf, {_grams('txt')} AS g FROM (SELECT DISTINCT leaf, txt FROM l))),
    hashed AS MATERIALIZED (SELECT gram, slot, (fa * x + fb) % {minwise.PRIME} AS h FROM (SELECT DISTINCT gram, {DUCK.hx('gram')} % {minwise.PRIME} AS x FROM grams) CROSS JOIN (VALUES {_FAMILY_ROWS}) f(slot, fa, fb)),
    sigs AS MATERIALIZED (SELECT level, node, slot, min(h) AS v FROM (SELECT DISTINCT level, node, gram FROM grams JOIN up USING (leaf)) JOIN hashed USING (gram) GROUP BY level, node, slot),
    q AS MATERIALIZED ({_TOWNS_Q}),
    qg AS MATERIALIZED (SELECT qid, unnest({_counted('g')}) AS gram FROM (SELECT qid, {_grams('pattern')} AS g FROM q)),
    qsig AS MATERIALIZED (SELECT qid, slot, min((fa * x + fb) % {minwise.PRIME}) AS v FROM (SELECT qid, {DUCK.hx('gram')} % {minwise.PRIME} AS x FROM qg) CROSS JOIN (VALUES {_FAMILY_ROWS}) f(slot, fa, fb) GROUP BY qid, slot),
    above AS MATERIALIZED (SELECT DISTINCT u.level, u.node, v.level AS up_level, v.node AS up_node FROM up u JOIN up v ON v.leaf = u.leaf AND v.level > u.level),
    counts AS MATERIALIZED (SELECT qid, count(*) AS nq FROM qg GROUP BY qid),
    met AS MATERIALIZED (SELECT q.qid, level, node, length(pattern) - 1 - (tau - 1) * 2 AS bound, nq
        FROM q JOIN counts USING (qid) JOIN boxes b ON b.x_lo <= q.x_hi AND b.x_hi >= q.x_lo AND b.y_lo <= q.y_hi AND b.y_hi >= q.y_lo),
    est AS MATERIALIZED (SELECT qid, level, node, any_value(bound) AS bound, any_value(nq) * count(*) FILTER (s.v = g.v) * 1.0 / nullif(count(*) FILTER (g.v <= s.v), 0) AS estimate
        FROM met JOIN sigs s USING (level, node) JOIN qsig g USING (qid, slot) GROUP BY qid, level, node)"""


def _passing(undefined: str) -> str:
    """Nodes that pass with all their ancestors, as a query's descent meets them."""
    keep = "TRUE" if undefined == "keep" else "FALSE"
    return f"""ok_{undefined} AS MATERIALIZED (SELECT qid, level, node FROM est WHERE bound <= 0 OR coalesce(estimate >= bound, {keep})),
        missing_{undefined} AS MATERIALIZED (SELECT DISTINCT o.qid, o.level, o.node FROM ok_{undefined} o JOIN above a ON a.level = o.level AND a.node = o.node
            LEFT JOIN ok_{undefined} p ON p.qid = o.qid AND p.level = a.up_level AND p.node = a.up_node WHERE p.qid IS NULL),
        chain_{undefined} AS MATERIALIZED (SELECT o.* FROM ok_{undefined} o ANTI JOIN missing_{undefined} m ON m.qid = o.qid AND m.level = o.level AND m.node = o.node),
        found_{undefined} AS MATERIALIZED (SELECT DISTINCT q.qid, pid, txt, levenshtein(txt, pattern)::INTEGER AS edits FROM chain_{undefined} c JOIN q USING (qid) JOIN l ON c.level = 0 AND l.leaf = c.node
            WHERE x BETWEEN x_lo AND x_hi AND y BETWEEN y_lo AND y_hi AND levenshtein(txt, pattern) <= tau)"""


ORACLES["box_sketch_prune"] = f"{_TREE}, {_passing('prune')} SELECT * FROM found_prune"
ORACLES["recall_by_reading"] = f"""{_TREE}, {_passing('keep')}, {_passing('prune')},
    truth AS MATERIALIZED (SELECT DISTINCT qid, pid FROM l JOIN q ON x BETWEEN x_lo AND x_hi AND y BETWEEN y_lo AND y_hi AND levenshtein(txt, pattern) <= tau)
    """ + " UNION ALL ".join(
    f"""SELECT '{u}' AS undefined, round((SELECT avg(r) FROM (SELECT count(f.pid) / count(*) AS r FROM truth t LEFT JOIN found_{u} f USING (qid, pid) GROUP BY t.qid)), 6)::DOUBLE AS recall,
        ((SELECT count(*) FROM chain_{u}) / (SELECT count(*) FROM q))::DOUBLE AS reads"""
    for u in ("keep", "prune")
)


@query(f"{_TREE}, {_passing('keep')} SELECT qid, level, count(*) AS reads FROM chain_keep GROUP BY qid, level")
def sketch_node_reads(spark, sf):
    """Nodes that each query reads in the sketch tree, by level."""
    points, batch = _setting(spark, sf)
    run = planar.box_sketch(build_tree(points, FANOUT, family=_FAMILY), batch)
    return run.reads.groupBy("qid", "level").agg(F.count(F.lit(1)).alias("reads"))


@query(f"""{_TREE}, shared AS (SELECT qid, node, count(*) AS exact FROM qg JOIN (SELECT leaf AS node, gram FROM grams) USING (gram) GROUP BY qid, node)
    SELECT round(avg(estimate - coalesce(exact, 0)), 6)::DOUBLE AS signed_error, round(avg((coalesce(estimate < bound, FALSE) AND coalesce(exact, 0) >= bound)::INTEGER), 6)::DOUBLE AS wrong_prunes,
        round(avg((coalesce(exact, 0) < bound AND NOT coalesce(estimate < bound, FALSE))::INTEGER), 6)::DOUBLE AS missed_prunes, round(avg((estimate IS NULL)::INTEGER), 6)::DOUBLE AS undefined
    FROM est LEFT JOIN shared USING (qid, node) WHERE level = 0""")
def sketch_error(spark, sf):
    """The error of the shared-gram estimate over all leaves that meet a query's box."""
    points, batch = _setting(spark, sf)
    tree = build_tree(points, FANOUT, family=_FAMILY, gram_sets=True)
    asked = planar.prepare_queries(batch, tree, sketch=True)
    nodes = tree.level(0).select(F.col("sig").alias("n_sig"), F.col("grams").alias("n_grams"), *(F.col(f"{a}_{s}").alias(f"n_{a}_{s}") for a in "xy" for s in ("lo", "hi")))
    met = asked.join(nodes).where(planar.meets_box(["x", "y"]))
    rows = met.select(minwise.est_intersection(F.col("nq"), F.col("n_sig"), F.col("qsig")).alias("estimated"), text.shared_grams(F.col("n_grams"), F.col("grams")).alias("exact"), "bound")
    got = measures.sketch_error(rows)
    return got.select(*[F.round(c, 6).alias(c) for c in got.columns])


@query()
def box_sketch_points(spark, sf):
    """Points filtered by their own signatures too, of 100 values: a lossy test, so no SQL equals it."""
    points, batch = _setting(spark, sf)
    return planar.box_sketch(build_tree(points, FANOUT, family=HashFamily(100), point_sigs=True), batch, leaf_filter="sketch").answer


@query(f"WITH p AS MATERIALIZED ({_TOWNS_SQL}), q AS MATERIALIZED ({_TOWNS_Q}) SELECT count(*) AS calls FROM p JOIN q ON x BETWEEN x_lo AND x_hi AND y BETWEEN y_lo AND y_hi")
def edit_calls(spark, sf):
    """Rows on which the spatial-first plan runs the edit test."""
    points, batch = _setting(spark, sf)
    return planar.box_spatial_first(build_tree(points, FANOUT), batch).stages["edit_calls"].agg(F.count(F.lit(1)).alias("calls"))


@query(f"SELECT count(*) AS nodes, (count(*) * 4096)::BIGINT AS page_bytes, (count(*) * 80)::BIGINT AS signature_bytes, 1.0::DOUBLE AS ratio FROM ({_nodes_sql(_TOWNS_SQL, FANOUT)})")
def index_size(spark, sf):
    """Nodes and bytes of the sketch tree by the page model, against the plain tree of equal fan-out."""
    points = stored(_points(spark, sf), "points")
    return measures.index_size(build_tree(points, FANOUT, family=ELL), ELL.ell, build_tree(points, FANOUT)).drop("file_bytes")


# ---------------------------------------------------------------- answer sizes


def _clusters(rows: str) -> str:
    """(g, centers): neighbourhood centers of the strings of each group, one string after another in order."""
    return f"""t AS MATERIALIZED (SELECT g, txt, row_number() OVER (PARTITION BY g ORDER BY txt) AS i FROM (SELECT DISTINCT g, txt FROM ({rows}))),
        r AS (SELECT g, i, [txt] AS centers FROM t WHERE i = 1
            UNION ALL SELECT r.g, t.i, CASE WHEN len(list_filter(r.centers, lambda c: levenshtein(c, t.txt) < 2)) = 0 THEN list_append(r.centers, t.txt) ELSE r.centers END FROM r JOIN t ON t.g = r.g AND t.i = r.i + 1),
        c AS MATERIALIZED (SELECT g, arg_max(centers, i) AS centers FROM r GROUP BY g)"""


ORACLES["neighbourhoods"] = f"WITH RECURSIVE {_clusters(f'SELECT leaf AS g, txt FROM ({_packed(_TOWNS_SQL, FANOUT)})')} SELECT g AS leaf_id, len(centers)::BIGINT AS eta FROM c"


@query(f"""WITH RECURSIVE {_clusters(f'SELECT bucket AS g, txt FROM ({_GRID_SQL.format(_TOWNS_SQL)})')}
    SELECT count(*) AS buckets, round(sum(len(centers) * n * (sx + sy)), 2)::DOUBLE AS objective FROM c JOIN (
        SELECT bucket AS g, count(*) AS n, max(x) - min(x) AS sx, max(y) - min(y) AS sy FROM ({_GRID_SQL.format(_TOWNS_SQL)}) GROUP BY bucket) USING (g)""")
def partition_quality(spark, sf):
    """The objective of the grid's buckets, with clustered neighbourhoods."""
    held = selectivity.bucket_grid(_points(spark, sf), GRID)
    return selectivity.partition_quality(stored(held, "points")).select("buckets", F.round("objective", 2).alias("objective"))


@query(f"SELECT leaf AS bucket, count(*) AS n, min(x) AS b_x_lo, max(x) AS b_x_hi, min(y) AS b_y_lo, max(y) AS b_y_hi FROM ({_packed(_TOWNS_SQL, FANOUT)}) GROUP BY leaf")
def bucket_level(spark, sf):
    """Each leaf of the tree a bucket."""
    return selectivity.bucket_table(selectivity.bucket_level(build_tree(_points(spark, sf), FANOUT)))


@query(f"""WITH {_LM.replace(_GRID_SQL.format(_TOWNS_SQL), f'SELECT *, 0::BIGINT AS bucket FROM ({_TOWNS_SQL})')}, {_RHO_EST}
    SELECT qid, round(coalesce(least(rho / (SELECT count(*) FROM p), 1), 0), 6)::DOUBLE AS selectivity FROM q LEFT JOIN rho USING (qid)""")
def text_selectivity(spark, sf):
    """The estimated share of all points whose string matches, places aside."""
    points, batch = _setting(spark, sf)
    return selectivity.text_selectivity(points, batch, ELL).select("qid", F.round("selectivity", 6).alias("selectivity"))


_KMIN = _RHO_EST.replace("coalesce(avg((holders >= need)::INTEGER) * max(len) / nullif(avg(own), 0), 0)::DOUBLE AS rho", f"coalesce(avg((holders >= need)::INTEGER) * greatest((count(*) - 1) * {minwise.PRIME}.0::DOUBLE / nullif(sum(low), 0), max(len)::DOUBLE), 0)::DOUBLE AS rho").replace("max(top.n) AS len FROM met", "max(top.n) AS len, any_value(low) AS low FROM met")


@query(f"WITH {_LM}, {_KMIN} SELECT qid, bucket, round(rho, 4) AS rho FROM rho")
def text_lm_estimate_kmin(spark, sf):
    """The text estimate with the union's size from the mean of the least values."""
    points, batch = _sized(spark, sf)
    got = selectivity.lm_estimate(selectivity.build_gram_sketch(points, ELL), batch, selectivity.bucket_table(points).select("bucket", "n"), union="kmin")
    return got.select("qid", "bucket", F.round("rho", 4).alias("rho"))


@query(f"WITH {_LM}, g AS (SELECT DISTINCT bucket, gram FROM lists) SELECT count(*) AS grams, sum(strlen(gram) + {4 * ELL.ell})::BIGINT AS bytes FROM g")
def estimator_size(spark, sf):
    """Grams and bytes of the grid's estimator."""
    points, _ = _sized(spark, sf)
    return measures.estimator_size(selectivity.build_gram_sketch(points, ELL), ELL.ell)


@query()
def point_greedy(spark, sf):
    """Buckets grown point by point: counts and boxes."""
    return selectivity.bucket_table(selectivity.bucket_points_greedy(_points(spark, sf), 20, grown=400))


@query()
def plan_choice(spark, sf):
    """The plan that the estimates would choose for each query."""
    points, batch = _sized(spark, sf)
    buckets = stored(selectivity.bucket_table(points), "buckets")
    rho = stored(selectivity.lm_estimate(selectivity.build_gram_sketch(points, ELL), batch, buckets.select("bucket", "n")), "rho")
    return selectivity.choose_plan(selectivity.estimate(buckets, rho, batch), rho, selectivity.spatial_estimate(buckets, batch), points.count())


# ---------------------------------------------------------------- roads

ORACLES["road_spatial_first_post"] = ORACLES["road_exact"] = _road_sql(32, 500)


def _road_exact(spark, sf):
    """Ground truth by rounds of joins and whole edit distances."""
    return network.road_exact(*_road(spark, sf))


def _road_post(spark, sf):
    """The expansion first, the edit test on its stored answer."""
    return network.road_spatial_first(*_road(spark, sf), verify="post").answer


QUERIES["road_exact"], QUERIES["road_spatial_first_post"] = _road_exact, _road_post

_ADJ = f"e AS MATERIALIZED ({fixtures.edges(DUCK)}), adj AS MATERIALIZED (SELECT n1 AS a, n2 AS b, len FROM e UNION ALL SELECT n2, n1, len FROM e)"


@query(f"""WITH RECURSIVE {_ADJ}, s AS MATERIALIZED ({fixtures.road_seeds(DUCK)}),
    near(node, best) USING KEY (node) AS (
        SELECT node, min({{'d': d, 's': seed}}) FROM (SELECT n1 AS node, off AS d, seed FROM s UNION ALL SELECT n2, len - off, seed FROM s) GROUP BY node
        UNION SELECT n.node, min(n.cand) FROM (SELECT b AS node, {{'d': f.best.d + len, 's': f.best.s}} AS cand FROM near f JOIN adj ON a = f.node) n
            LEFT JOIN recurring.near r ON r.node = n.node WHERE r.node IS NULL OR n.cand < r.best GROUP BY n.node)
    SELECT n1, n2, least(x.best, y.best).s AS cell FROM e JOIN near x ON x.node = n1 JOIN near y ON y.node = n2""")
def road_cells(spark, sf):
    """The cell of every edge: the seed nearest to one of its ends."""
    seeds = build(spark, sf, fixtures.road_seeds(SPARK))
    return network.partition_cells(_network(spark, sf), None, seeds=seeds)


_FAR = ORACLES["landmark_distances"].rpartition("SELECT mark, node, dist FROM far")[0]


@query(f"""{_FAR}, pts AS MATERIALIZED ({fixtures.road_points(DUCK)}), places AS MATERIALIZED ({fixtures.road_places(DUCK)}),
    pl AS MATERIALIZED (SELECT pid, f1.mark, least(pts.off + f1.dist, pts.len - pts.off + f2.dist) AS d FROM pts JOIN far f1 ON f1.node = n1 JOIN far f2 ON f2.node = n2 AND f2.mark = f1.mark),
    ql AS MATERIALIZED (SELECT qid, f1.mark, least(places.off + f1.dist, places.len - places.off + f2.dist) AS d FROM places JOIN far f1 ON f1.node = n1 JOIN far f2 ON f2.node = n2 AND f2.mark = f1.mark),
    b AS (SELECT qid, pid, max(abs(pl.d - ql.d)) AS lo, min(pl.d + ql.d) AS hi FROM pl JOIN ql USING (mark) GROUP BY qid, pid)
    SELECT qid::BIGINT AS qid, count(*) AS points, sum(lo)::BIGINT AS lower_sum, sum(hi)::BIGINT AS upper_sum, count(*) FILTER (hi <= 500) AS sure, count(*) FILTER (hi > 500 AND lo > 500) AS far FROM b GROUP BY qid""")
def road_bounds(spark, sf):
    """The landmark bounds of all points from each query place, summed up."""
    net = _network(spark, sf)
    rdist = stored(network.landmark_distances(net, list(_MARKS)), "landmarks")
    placed = network.place_landmarks(build(spark, sf, fixtures.road_points(SPARK)), rdist).select("lm")
    asked = network.place_landmarks(build(spark, sf, fixtures.road_places(SPARK)), rdist, "qlm").select(F.col("qid").cast("long").alias("qid"), "qlm")
    low, high = network.distance_bounds(F.col("lm"), F.col("qlm"))
    met = placed.join(F.broadcast(asked)).select("qid", low.alias("lo"), high.alias("hi"))
    return met.groupBy("qid").agg(F.count(F.lit(1)).alias("points"), F.sum("lo").alias("lower_sum"), F.sum("hi").alias("upper_sum"), F.count(F.when(F.col("hi") <= 500, 1)).alias("sure"), F.count(F.when((F.col("hi") > 500) & (F.col("lo") > 500), 1)).alias("far"))


@query(f"SELECT row_number() OVER (ORDER BY n1, n2, off, o) - 1 AS pid, n1, n2, len, off, o AS oid FROM (SELECT pid * 7 + 1 AS o, n1, n2, len, off FROM ({fixtures.road_points(DUCK)}))")
def attached_points(spark, sf):
    """Points given with the ends of their edges turned round, put in order along the edges."""
    raw = build(spark, sf, fixtures.road_points(SPARK)).select((F.col("pid") * 7 + 1).alias("oid"), F.col("n2").alias("n1"), F.col("n1").alias("n2"), (F.col("len") - F.col("off")).alias("off"), "txt")
    return network.attach_points(_network(spark, sf), raw).drop("txt")


@query()
def road_bound_gap(spark, sf):
    """The width of the landmark bounds of the five-stage plan's candidates, and the share that they decide."""
    net, points, batch = _road(spark, sf)
    return measures.bound_gap(network.road_filtered(network.build_road_index(net, points), batch).stages["verdicts"])


@query()
def road_space(spark, sf):
    """What the five-stage plan keeps against the plain expansion."""
    net, points, _ = _road(spark, sf)
    return network.road_space(network.build_road_index(net, points))


@query()
def road_estimate(spark, sf):
    """Text estimates summed over the cells that may be in range."""
    net, points, batch = _road(spark, sf)
    road = network.build_road_index(net, points)
    held = road.points.withColumn("bucket", F.col("cell"))
    sizes = held.groupBy("bucket").agg(F.count(F.lit(1)).alias("n"))
    return network.road_estimate(road, selectivity.build_gram_sketch(held, ELL), sizes, batch)


# ---------------------------------------------------------------- around the methods

_PLACED = f"m AS ({TOWNS}), o AS (SELECT r_name, n_name, edits FROM m JOIN orders ON o_orderkey = pid JOIN customer ON c_custkey = o_custkey JOIN nation ON n_nationkey = c_nationkey JOIN region ON r_regionkey = n_regionkey)"


def _placed(spark, sf):
    found = stored(planar.box_exact(*_setting(spark, sf)), "matches")
    place = build(spark, sf, "select o_orderkey as pid, r_name, n_name from orders join customer on c_custkey = o_custkey join nation on n_nationkey = c_nationkey join region on r_regionkey = n_regionkey")
    return found.join(place, "pid")


@query(f"WITH {_PLACED} SELECT r_name, edits, count(*) AS matches FROM o GROUP BY CUBE (r_name, edits)")
def matches_cube(spark, sf):
    """Matches by region and edits, with all totals."""
    return _placed(spark, sf).cube("r_name", "edits").agg(F.count(F.lit(1)).alias("matches"))


@query(f"WITH {_PLACED} SELECT r_name, n_name, edits, count(*) AS matches, grouping_id(r_name, n_name, edits)::BIGINT AS grouped FROM o GROUP BY GROUPING SETS ((r_name), (n_name, edits), ())")
def matches_grouping_sets(spark, sf):
    """Matches by region, by nation and edits, and in all."""
    return relational.totals(_placed(spark, sf), ["r_name", "n_name", "edits"], [["r_name"], ["n_name", "edits"], []], F.count(F.lit(1)).alias("matches"))


@query(f"WITH {_PLACED} SELECT r_name, count(*) FILTER (edits = 0) AS e0, count(*) FILTER (edits = 1) AS e1, count(*) FILTER (edits = 2) AS e2 FROM o GROUP BY r_name")
def matches_pivot(spark, sf):
    """Matches by region, a column for each number of edits."""
    wide = _placed(spark, sf).groupBy("r_name").pivot("edits", [0, 1, 2]).count().na.fill(0)
    return wide.select("r_name", *[F.col(str(k)).alias(f"e{k}") for k in (0, 1, 2)])


@query("""WITH p AS (SELECT * FROM events WHERE event_type = 'purchase'), c AS (SELECT * FROM events WHERE event_type = 'click')
    SELECT p.event_id, arg_max(c.event_id, {'t': c.ts, 'e': c.event_id}) AS click FROM p LEFT JOIN c ON c.user_id = p.user_id AND c.ts <= p.ts GROUP BY p.event_id""")
def last_click(spark, sf):
    """For each purchase the user's last click before it: an as-of join."""
    events = build_events(spark, sf)
    left = events.where("event_type = 'purchase'").select("event_id", "user_id", "ts")
    right = events.where("event_type = 'click'").select("event_id", "user_id", "ts")
    return relational.asof_join(left, right, "user_id", "ts", "event_id").select("event_id", F.col("last.event_id").alias("click"))


_PERIODS = [(0, 0, 30_000), (1, 20_000, 90_000), (2, 86_400, 200_000), (3, 500, 500)]
_BASE = "(SELECT min(ts) FROM events)"


@query(f"""SELECT period, event_id FROM events JOIN (VALUES {', '.join(map(str, _PERIODS))}) v(period, a, b)
    ON ts >= date_trunc('day', {_BASE}) + to_seconds(a) AND ts < date_trunc('day', {_BASE}) + to_seconds(b)""")
def events_in_periods(spark, sf):
    """Events with the validity periods that they fall in: an interval join by time bins."""
    events = build_events(spark, sf)
    base = events.agg(F.date_trunc("day", F.min("ts")).cast("timestamp_ntz").alias("base"))
    periods = spark.createDataFrame(_PERIODS, "period int, a int, b int").join(base)
    start, end = (F.expr(f"base + make_dt_interval(0, 0, 0, {c})") for c in ("a", "b"))
    found = relational.interval_join(events.select("event_id", "ts"), periods.select("period", start.alias("start"), end.alias("end")), "ts", "start", "end")
    return found.select("period", "event_id")


def build_events(spark, sf):
    from fuzzyplace.sources.tables import load

    return load(spark, sf, "events")
