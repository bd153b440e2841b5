"""The experiment workloads: sweeps over one parameter, as long rows (workload, plan, param, value, metric, result).

Each function takes a session and a table directory. ``write_all`` saves every sweep as CSV.
"""

from __future__ import annotations

import time
from collections.abc import Callable, Iterable

from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F

from fuzzyplace.functions.minwise import HashFamily
from fuzzyplace.operators import network, planar, selectivity
from fuzzyplace.operators.filter_index import build_filter_index
from fuzzyplace.operators.tree import PAGE, Tree, build_tree, capacity
from fuzzyplace.plans import measures
from fuzzyplace.sources import fixtures
from fuzzyplace.sources.fixtures import SPARK, build
from fuzzyplace.sources.storage import file_bytes, stored

SCHEMA = "workload string, plan string, param string, value double, metric string, result double"
DEFAULTS = {"theta": 0.03, "tau": 2, "q": 2, "ell": 50, "k": 100, "radius": 500, "m": 100, "landmarks": 4}


def box_points(spark: SparkSession, sf: str, name: str = "box_towns") -> DataFrame:
    return stored(build(spark, sf, fixtures.BOX_SETS[name](SPARK)), "points")


def box_batch(spark: SparkSession, sf: str, points: DataFrame, theta: float = 0.03, tau: int = 2, count: int = 100) -> DataFrame:
    """Random boxes with the nearest point's string as pattern."""
    places, half = build(spark, sf, fixtures.centers(SPARK, count)), 10_000 * theta**0.5 / 2
    near = planar.nearest(points, places).select("qid", F.col("txt").alias("pattern"))
    sides = [F.expr(f"c{a} {s} {half!r}D").alias(f"{a}_{n}") for a in ("x", "y") for n, s in (("lo", "-"), ("hi", "+"))]
    return stored(places.select("qid", *sides).join(near, "qid").withColumn("tau", F.lit(tau)), "queries")


def road_setting(spark: SparkSession, sf: str, every: int = 32, radius: int = 500, tau: int = 2):
    net = network.Network.from_tables(build(spark, sf, fixtures.nodes(SPARK)), build(spark, sf, fixtures.edges(SPARK, every)))
    points = stored(build(spark, sf, fixtures.road_points(SPARK, every)), "road_points")
    places = stored(build(spark, sf, fixtures.road_places(SPARK, every)), "places")
    near = network.road_nearest(net, points, places).select("qid", F.col("txt").alias("pattern"))
    return net, points, stored(places.join(near, "qid").withColumns({"radius": F.lit(radius).cast("long"), "tau": F.lit(tau)}), "road_queries")


def _mean(frame: DataFrame, column: str) -> float:
    return float(frame.agg(F.avg(column)).first()[0] or 0.0)


def _box_row(tree: Tree, batch: DataFrame, truth: DataFrame, plan: str) -> Iterable[tuple[str, str, float]]:
    runs = {"spatial_first": planar.box_spatial_first, "sketch_keep": planar.box_sketch, "sketch_prune": lambda t, b: planar.box_sketch(t, b, undefined="prune"), "gram_set": planar.box_gramset}
    start = time.perf_counter()
    run = runs[plan](tree, batch)
    answer = stored(run.answer, "answer")
    yield plan, "seconds", time.perf_counter() - start
    yield plan, "node_reads", _mean(measures.node_reads(run, batch), "reads")
    yield plan, "recall", _mean(measures.recall(answer, truth), "recall")
    yield plan, "edit_calls", run.stages["edit_calls"].count() / max(1, batch.count())


BOX_PLANS = ("spatial_first", "sketch_keep", "sketch_prune")


def _box_sweep(spark: SparkSession, sf: str, workload: str, param: str, values: Iterable, name: str = "box_towns", fanout: int = 71, count: int = 100) -> DataFrame:
    points, rows, tree, batch, truth = box_points(spark, sf, name), [], None, None, None
    for v in values:
        now = DEFAULTS | {param: v}
        if tree is None or param == "ell":
            start = time.perf_counter()
            tree = build_tree(points, fanout, family=HashFamily(now["ell"]))
            nodes = tree.nodes.count()
            rows += [(workload, "sketch", param, float(v), "build_seconds", time.perf_counter() - start), (workload, "sketch", param, float(v), "index_bytes", float(nodes * PAGE * capacity(2) / capacity(2, now["ell"])))]
        if batch is None or param in ("theta", "tau"):
            batch = box_batch(spark, sf, points, now["theta"], now["tau"], count)
            truth = stored(planar.box_exact(points, batch), "truth")
        rows += [(workload, plan, param, float(v), metric, float(x)) for p in BOX_PLANS for plan, metric, x in _box_row(tree, batch, truth, p)]
    return spark.createDataFrame(rows, SCHEMA)


def signature_length(spark: SparkSession, sf: str, values=(10, 20, 50, 100, 200), name: str = "box_towns") -> DataFrame:
    """Size, build time, recall and reads against the signature length."""
    return _box_sweep(spark, sf, "signature_length", "ell", values, name)


def box_area(spark: SparkSession, sf: str, values=(0.01, 0.03, 0.1, 0.2), name: str = "box_towns") -> DataFrame:
    return _box_sweep(spark, sf, "box_area", "theta", values, name)


def box_threshold(spark: SparkSession, sf: str, values=(0, 1, 2, 3), name: str = "box_towns") -> DataFrame:
    return _box_sweep(spark, sf, "box_threshold", "tau", values, name)


def thinned(points: DataFrame, share: float) -> DataFrame:
    """A share of the points by the hashes of their ids, for sweeps over their number."""
    return points if share >= 1 else points.where(F.pmod(F.xxhash64("pid"), F.lit(1000)) < int(share * 1000))


def box_number(spark: SparkSession, sf: str, shares=(0.25, 0.5, 1.0), name: str = "box_towns", fanout: int = 71) -> DataFrame:
    """Reads, recall and time against the number of points; size and build time of the sketch tree over the plain tree's."""
    every, rows = box_points(spark, sf, name), []
    for share in shares:
        points = stored(thinned(every, share), "points")
        n, batch = float(points.count()), box_batch(spark, sf, points)
        truth = stored(planar.box_exact(points, batch), "truth")
        rows += _build_ratio("box_number", "n", n, points, fanout)
        tree = build_tree(points, fanout, family=HashFamily(DEFAULTS["ell"]))
        rows += [("box_number", plan, "n", n, metric, float(x)) for p in BOX_PLANS for plan, metric, x in _box_row(tree, batch, truth, p)]
    return spark.createDataFrame(rows, SCHEMA)


def _build_ratio(workload: str, param: str, value: float, points: DataFrame, fanout: int, axes: tuple[str, ...] = ("x", "y")) -> list[tuple]:
    start = time.perf_counter()
    plain = build_tree(points, fanout, axes)
    middle = time.perf_counter()
    sketch = build_tree(points, fanout, axes, family=HashFamily(DEFAULTS["ell"]))
    end = time.perf_counter()
    pages = capacity(len(axes)) / capacity(len(axes), DEFAULTS["ell"])
    out = [("build_ratio", (end - middle) / (middle - start)), ("page_ratio", pages), ("file_ratio", file_bytes(sketch.nodes) / file_bytes(plain.nodes))]
    return [(workload, "sketch_over_plain", param, value, m, float(x)) for m, x in out]


def _spread(spark: SparkSession, sf: str, kind: str, d: int) -> tuple[DataFrame, tuple[str, ...], DataFrame]:
    """Points in d dimensions, their axes, and boxes around the first hundred points."""
    axes = tuple(f"c{j}" for j in range(1, d + 1))
    raw = build(spark, sf, getattr(fixtures, f"box_{kind}")(SPARK, d))
    points = stored(raw.select("pid", *(F.col("coords")[j].alias(a) for j, a in enumerate(axes)), "txt"), "points")
    half = 10_000 * DEFAULTS["theta"] ** (1 / d) / 2
    batch = stored(points.where("pid < 100").select(F.col("pid").cast("int").alias("qid"), *((F.col(a) + s * half).alias(f"{a}_{n}") for a in axes for n, s in (("lo", -1), ("hi", 1))), F.col("txt").alias("pattern"), F.lit(2).alias("tau")), "queries")
    return points, axes, batch


def box_dimensions(spark: SparkSession, sf: str, values=(3, 4, 5, 6), kind: str = "uniform") -> DataFrame:
    """Reads and recall against the number of dimensions, uniform or clustered points; size and build ratios."""
    rows = []
    for d in values:
        points, axes, batch = _spread(spark, sf, kind, d)
        truth = stored(planar.box_exact(points, batch, axes), "truth")
        tree = build_tree(points, 11, axes, family=HashFamily(50))
        rows += _build_ratio(f"dimensions_{kind}", "d", float(d), points, 11, axes)
        rows += [(f"dimensions_{kind}", plan, "d", float(d), metric, float(x)) for p in BOX_PLANS for plan, metric, x in _box_row(tree, batch, truth, p)]
    return spark.createDataFrame(rows, SCHEMA)


def _estimated(held: DataFrame, batch: DataFrame, truth: DataFrame, axes: tuple[str, ...] = ("x", "y")) -> tuple[float, float]:
    """Mean relative error and bytes of the estimator over some buckets."""
    sketch, buckets = stored(selectivity.build_gram_sketch(held, HashFamily(50)), "sketch"), stored(selectivity.bucket_table(held, axes=axes), "buckets")
    rho = selectivity.lm_estimate(sketch, batch, buckets.select("bucket", "n"))
    error = _mean(measures.relative_error(selectivity.estimate(buckets, rho, batch, axes), truth), "error")
    return error, float(measures.estimator_size(sketch, 50).first()["bytes"] or 0)


def estimator_buckets(spark: SparkSession, sf: str, values=(10, 25, 50, 100), name: str = "box_towns", fanout: int = 71, sketch_fanout: int = 11) -> DataFrame:
    """Relative error, estimator size and build time against the number of buckets: nodes of a plain and of a sketch tree grouped, and a grid.

    The sketch tree's fan-out is that of its pages, so its nodes are smaller.
    """
    points, rows = box_points(spark, sf, name), []
    batch = box_batch(spark, sf, points)
    truth = stored(planar.box_count(points, batch), "truth")
    trees = {"nodes_plain": build_tree(points, fanout), "nodes_sketch": build_tree(points, sketch_fanout, family=HashFamily(50))}
    for k in values:
        for plan in (*trees, "grid"):
            start = time.perf_counter()
            held = stored(selectivity.bucket_grid(points, k) if plan == "grid" else selectivity.bucket_nodes(trees[plan], k), "held")
            error, size = _estimated(held, batch, truth)
            rows += [("estimator_buckets", plan, "k", float(k), m, float(x)) for m, x in (("relative_error", error), ("estimator_bytes", size), ("seconds", time.perf_counter() - start))]
    return spark.createDataFrame(rows, SCHEMA)


def estimator_settings(spark: SparkSession, sf: str, name: str = "box_towns", k: int = 100, fanout: int = 11, thetas=(0.01, 0.03, 0.1, 0.2), taus=(1, 2, 3), shares=(0.25, 0.5, 1.0), dims=(3, 4, 5, 6)) -> DataFrame:
    """Relative error against the area, the threshold, the number of points and the dimensions."""
    points, rows = box_points(spark, sf, name), []
    held = stored(selectivity.bucket_nodes(build_tree(points, fanout), k), "held")
    for param, values in (("theta", thetas), ("tau", taus)):
        for v in values:
            now = DEFAULTS | {param: v}
            batch = box_batch(spark, sf, points, now["theta"], now["tau"])
            rows.append(("estimator_settings", "nodes", param, float(v), "relative_error", _estimated(held, batch, stored(planar.box_count(points, batch), "truth"))[0]))
    for share in shares:
        some = stored(thinned(points, share), "points")
        batch = box_batch(spark, sf, some)
        grouped = stored(selectivity.bucket_nodes(build_tree(some, fanout), k), "held")
        rows.append(("estimator_settings", "nodes", "n", float(some.count()), "relative_error", _estimated(grouped, batch, stored(planar.box_count(some, batch), "truth"))[0]))
    for d in dims:
        some, axes, batch = _spread(spark, sf, "uniform", d)
        tree = build_tree(some, fanout, axes)
        leaves = stored(selectivity.bucket_level(tree), "held")
        rows.append(("estimator_settings", "leaves", "d", float(d), "relative_error", _estimated(leaves, batch, stored(planar.box_count(some, batch, axes), "truth"), axes)[0]))
    return spark.createDataFrame(rows, SCHEMA)


def bucketers(spark: SparkSession, sf: str, name: str = "box_towns", k: int = 20, fanout: int = 11, grown: int = 1000) -> DataFrame:
    """Point-by-point growth against grouped nodes: objective, relative error, build time."""
    points, rows = box_points(spark, sf, name), []
    batch = box_batch(spark, sf, points)
    truth, tree = stored(planar.box_count(points, batch), "truth"), build_tree(points, fanout)
    for plan, make in (("points", lambda: selectivity.bucket_points_greedy(points, k, grown=grown)), ("nodes", lambda: selectivity.bucket_nodes(tree, k)), ("grid", lambda: selectivity.bucket_grid(points, k))):
        start = time.perf_counter()
        held = stored(make(), "held")
        built = time.perf_counter() - start
        objective = selectivity.partition_quality(held).first()["objective"]
        rows += [("bucketers", plan, "k", float(k), m, float(x)) for m, x in (("seconds", built), ("objective", objective), ("relative_error", _estimated(held, batch, truth)[0]))]
    return spark.createDataFrame(rows, SCHEMA)


def _road_rows(workload: str, param: str, value: float, net, points, batch, road, five: str = "five_stages") -> list[tuple]:
    """Time, answers and rows of the expansion and of the five-stage plan."""
    rows = []
    plans: dict[str, Callable[[], planar.PlanRun]] = {"spatial_first": lambda: network.road_spatial_first(net, points, batch), five: lambda: network.road_filtered(road, batch)}
    for plan, make in plans.items():
        start = time.perf_counter()
        run = make()
        answers = run.answer.count()
        rows += [(workload, plan, param, value, "seconds", time.perf_counter() - start), (workload, plan, param, value, "answers", float(answers))]
        if plan == five:
            rows += [(workload, plan, param, value, f"rows_{r['stage']}", float(r["rows"])) for r in measures.candidate_counts(run).collect()]
            spent = run.stages["expanded"].groupBy("qid").agg(F.max("expanded").alias("e"))
            rows.append((workload, plan, param, value, "nodes_expanded", float(spent.agg(F.sum("e")).first()[0] or 0)))
        else:
            rows.append((workload, plan, param, value, "rows_in_range", float(run.stages["in_range"].count())))
            rows.append((workload, plan, param, value, "nodes_expanded", float(network.distances_within(net, batch).count())))
    return rows


def _road_sweep(spark: SparkSession, sf: str, workload: str, param: str, values: Iterable, every: int = 32) -> DataFrame:
    rows, road, setting = [], None, None
    for v in values:
        now = DEFAULTS | {param: v}
        if setting is None or param in ("radius", "tau"):
            setting = road_setting(spark, sf, every, now["radius"], now["tau"])
        net, points, batch = setting
        if road is None or param in ("m", "landmarks"):
            road = network.build_road_index(net, points, now["m"], now["landmarks"])
        rows += _road_rows(workload, param, float(v), net, points, batch, road)
    return spark.createDataFrame(rows, SCHEMA)


def road_radius(spark: SparkSession, sf: str, values=(125, 250, 500, 1000, 2000), every: int = 32) -> DataFrame:
    return _road_sweep(spark, sf, "road_radius", "radius", values, every)


def road_threshold(spark: SparkSession, sf: str, values=(1, 2, 3), every: int = 32) -> DataFrame:
    return _road_sweep(spark, sf, "road_threshold", "tau", values, every)


def road_cells(spark: SparkSession, sf: str, values=(4, 16, 64, 100, 256), every: int = 32) -> DataFrame:
    return _road_sweep(spark, sf, "road_cells", "m", values, every)


def road_landmarks(spark: SparkSession, sf: str, values=(1, 2, 4, 8, 16), every: int = 32) -> DataFrame:
    return _road_sweep(spark, sf, "road_landmarks", "landmarks", values, every)


def road_strategies(spark: SparkSession, sf: str, every: int = 32, names=("random", "farthest", "planar", "planar_opt")) -> DataFrame:
    """The five-stage plan with each way to choose landmarks, and the width of its bounds."""
    net, points, batch = road_setting(spark, sf, every)
    places = stored(build(spark, sf, fixtures.nodes(SPARK)).selectExpr("id", "cast(col as double) as x", "cast(row as double) as y"), "places")
    rows = []
    for k, name in enumerate(names):
        road = network.build_road_index(net, points, strategy=name, places=places)
        rows += [r for r in _road_rows("road_strategies", "strategy", float(k), net, points, batch, road, name) if r[1] == name]
        gap = measures.bound_gap(network.road_filtered(road, batch).stages["verdicts"]).first()
        rows += [("road_strategies", name, "strategy", float(k), m, float(gap[m] or 0)) for m in ("gap", "decided")]
    return spark.createDataFrame(rows, SCHEMA)


def road_number(spark: SparkSession, sf: str, shares=(0.25, 0.5, 1.0), every: int = 32) -> DataFrame:
    """Time and space against the number of points."""
    net, every_point, batch = road_setting(spark, sf, every)
    rows = []
    for share in shares:
        points = stored(thinned(every_point, share), "road_points")
        n, road = float(points.count()), network.build_road_index(net, points)
        rows += _road_rows("road_number", "n", n, net, points, batch, road)
        rows.append(("road_number", "five_stages", "n", n, "space_ratio", float(network.road_space(road).first()["ratio"])))
    return spark.createDataFrame(rows, SCHEMA)


def road_networks(spark: SparkSession, sf: str) -> DataFrame:
    """Both networks side by side at the defaults."""
    rows = []
    for every in (32, 1):
        net, points, batch = road_setting(spark, sf, every)
        rows += _road_rows("road_networks", "down_edges_every", float(every), net, points, batch, network.build_road_index(net, points))
    return spark.createDataFrame(rows, SCHEMA)


def road_ablation(spark: SparkSession, sf: str, every: int = 32) -> DataFrame:
    """Rows that stages 2 and 3 keep, and the time, with either left out."""
    net, points, batch = road_setting(spark, sf, every)
    road, rows = network.build_road_index(net, points), []
    for label, stages in (("all", {1, 2, 3, 4, 5}), ("without_2", {1, 3, 4, 5}), ("without_3", {1, 2, 4, 5}), ("without_2_3", {1, 4, 5})):
        start = time.perf_counter()
        run = network.road_filtered(road, batch, frozenset(stages))
        answers = run.answer.count()
        rows += [("road_ablation", label, "stages", float(len(stages)), "seconds", time.perf_counter() - start), ("road_ablation", label, "stages", float(len(stages)), "answers", float(answers))]
        rows += [("road_ablation", label, "stages", float(len(stages)), f"rows_{r['stage']}", float(r["rows"])) for r in measures.candidate_counts(run).collect()]
    space = network.road_space(road).first()
    rows.append(("road_space", "five_stages", "m", 100.0, "ratio", float(space["ratio"])))
    return spark.createDataFrame(rows, SCHEMA)


def string_first(spark: SparkSession, sf: str, name: str = "box_towns") -> DataFrame:
    """The string-first baseline's rows and time, by lookup mode."""
    points, rows = box_points(spark, sf, name), []
    batch, index = box_batch(spark, sf, points), build_filter_index(points)
    for mode in ("count", "prefix", "none"):
        start = time.perf_counter()
        run = planar.box_string_first(index, points, batch, mode=mode)
        answers = run.answer.count()
        rows += [("string_first", mode, "tau", 2.0, "seconds", time.perf_counter() - start), ("string_first", mode, "tau", 2.0, "answers", float(answers))]
    return spark.createDataFrame(rows, SCHEMA)


WORKLOADS: dict[str, Callable[[SparkSession, str], DataFrame]] = {
    f.__name__: f
    for f in (
        signature_length, box_area, box_threshold, box_number, box_dimensions, estimator_buckets, estimator_settings, bucketers, road_radius, road_threshold,
        road_cells, road_landmarks, road_strategies, road_number, road_networks, road_ablation, string_first,
    )
} | {
    "box_dimensions_clustered": lambda spark, sf: box_dimensions(spark, sf, kind="clustered"),
    "road_radius_dense": lambda spark, sf: road_radius(spark, sf, every=1),
    "estimator_buckets_docs": lambda spark, sf: estimator_buckets(spark, sf, (2, 5, 10, 25), "box_docs", 11),
}
#: The other point sets repeat the sweeps over area, threshold and number.
for _name in ("box_docs", "box_regional", "box_orders"):
    WORKLOADS |= {f"{f.__name__}_{_name[4:]}": lambda spark, sf, f=f, name=_name: f(spark, sf, name=name) for f in (signature_length, box_area, box_threshold, box_number)}


def write_all(spark: SparkSession, sf: str, folder: str, names: Iterable[str] | None = None) -> None:
    """Every sweep as CSV below a folder."""
    for name in names or WORKLOADS:
        WORKLOADS[name](spark, sf).coalesce(1).write.mode("overwrite").option("header", True).csv(f"{folder}/{name}")
