"""Box queries: points in an axis-parallel box whose string is within tau edits of a pattern.

A query batch has (qid, <axis>_lo, <axis>_hi, pattern, tau); one pass serves the whole batch. Every
plan answers with (qid, pid, txt, edits), so any two can be compared row by row. A run keeps the
frames of its stages, from which the measures count.
"""

from __future__ import annotations

from dataclasses import dataclass, field

from pyspark.sql import Column, DataFrame
from pyspark.sql import functions as F

from fuzzyplace.functions import minwise, text
from fuzzyplace.operators.filter_index import FilterIndex, matching_strings
from fuzzyplace.operators.tree import Tree, strings_of
from fuzzyplace.sources.storage import small, spread, stored

ANSWER = ["qid", "pid", "txt", "edits"]


@dataclass
class PlanRun:
    """An answer and the frames that led to it; ``reads`` has (qid, level, node_id) of nodes read."""

    answer: DataFrame
    stages: dict[str, DataFrame] = field(default_factory=dict)
    reads: DataFrame | None = None


def in_box(axes: list[str]) -> Column:
    """The point lies in the query's box; plain comparisons, so they reach the scan."""
    out = F.lit(True)
    for a in axes:
        out = out & (F.col(a) >= F.col(f"{a}_lo")) & (F.col(a) <= F.col(f"{a}_hi"))
    return out


def meets_box(axes: list[str]) -> Column:
    """The node's box (n_ columns) meets the query's."""
    out = F.lit(True)
    for a in axes:
        out = out & (F.col(f"n_{a}_lo") <= F.col(f"{a}_hi")) & (F.col(f"n_{a}_hi") >= F.col(f"{a}_lo"))
    return out


def _verified(found: DataFrame) -> DataFrame:
    """The edit test, which also gives the distance: it is computed once a row, inside its band."""
    near = F.abs(F.length("txt") - F.length("pattern")) <= F.col("tau")
    tested = found.where(near).withColumn("edits", text.banded_edits(F.col("txt"), F.col("pattern"), F.col("tau")))
    return tested.where("edits >= 0").select(ANSWER).distinct()


def box_exact(points: DataFrame, queries: DataFrame, axes: tuple[str, ...] = ("x", "y")) -> DataFrame:
    """Ground truth by scanning all points against the broadcast batch."""
    return _verified(strings_of(points).join(small(queries), in_box(list(axes))))


def box_count(points: DataFrame, queries: DataFrame, axes: tuple[str, ...] = ("x", "y")) -> DataFrame:
    """(qid, answers): the exact answer size, zeros kept."""
    found = box_exact(points, queries, axes).groupBy("qid").agg(F.countDistinct("pid").alias("answers"))
    return queries.select("qid").join(found, "qid", "left").select("qid", F.coalesce("answers", F.lit(0)).alias("answers"))


def prepare_queries(queries: DataFrame, tree: Tree, sketch: bool = False, gram_sets: bool = False, sure: bool = False) -> DataFrame:
    """Add the pattern's grams, signature, number of grams and shared-gram bound; with ``sure`` the grams' values in all slots."""
    out = queries
    if sketch or gram_sets:
        out = out.withColumn("grams", text.qgrams(F.col("pattern"), tree.q))
        out = out.withColumn("nq", F.size("grams")).withColumn("bound", F.length("pattern") - 1 - (F.col("tau") - 1) * tree.q)
    if sketch:
        out = out.withColumn("qsig", minwise.minwise(F.transform("grams", minwise.gram_hash), tree.family))
    if sure:
        out = out.withColumn("hashes", minwise.slot_values(F.transform("grams", minwise.gram_hash), tree.family))
    # Written once, so that no join computes grams or signatures again.
    return stored(out, "asked") if sketch or gram_sets else out


def _descend(tree: Tree, queries: DataFrame, test: Column | None) -> tuple[DataFrame, DataFrame]:
    """Level by level from the root: the leaves that pass (stored), and all nodes read.

    The height is known, so the loop unrolls into one plan; the leaves of a batch are written, so that their count
    can be checked and the points be read by them.
    """
    frontier, reads = small(queries), None
    carried = [c for c in ("sig", "grams") if c in tree.nodes.columns]
    for k in range(tree.height - 1, -1, -1):
        nodes = tree.level(k).select("node_id", "parent_id", *(F.col(f"{a}_{s}").alias(f"n_{a}_{s}") for a in tree.axes for s in ("lo", "hi")), *(F.col(c).alias(f"n_{c}") for c in carried))
        if k == 0 and tree.height > 1:
            frontier = spread(frontier, "qid", "at")
        met = frontier.join(nodes) if k == tree.height - 1 else frontier.join(nodes, F.col("at") == F.col("parent_id"))
        passed = met.where(meets_box(tree.axes) if test is None else meets_box(tree.axes) & test)
        frontier = passed.select(*queries.columns, F.col("node_id").alias("at"))
        if k == 0:
            # The grams' values have served.
            frontier = stored(frontier.drop("hashes"), "leaves")
        seen = frontier.select("qid", F.lit(k).alias("level"), F.col("at").alias("node_id"))
        reads = seen if reads is None else reads.unionByName(seen)
    return frontier, reads


def _leaf_test(tree: Tree, leaf_filter: str) -> Column | None:
    """The test of points before the edit test: shared grams counted exactly, or estimated from signatures."""
    if leaf_filter == "exact":
        return text.passes_gram_filter(text.qgrams(F.col("txt"), tree.q), F.col("grams"), F.length("txt"), F.length("pattern"), F.col("tau"), tree.q)
    if leaf_filter == "sketch":
        return minwise.may_match(minwise.est_intersection(F.col("nq"), F.col("psig"), F.col("qsig")), F.col("bound"))
    return None


def _finish(tree: Tree, leaves: DataFrame, reads: DataFrame, leaf_filter: str = "none", verify: str = "inline") -> PlanRun:
    rows = strings_of(tree.points_of(leaves))
    inside = rows.where(in_box(tree.axes))
    if verify == "post":
        # The range's answer stands by itself before any string is looked at.
        inside = stored(inside, "in_box")
    test = _leaf_test(tree, leaf_filter)
    checked = inside if test is None else inside.where(test)
    return PlanRun(_verified(checked), {"leaves": leaves, "points": rows, "in_box": inside, "edit_calls": checked}, reads)


def box_spatial_first(tree: Tree, queries: DataFrame, verify: str = "inline") -> PlanRun:
    """Baseline: the tree by boxes alone, the edit test on what it finds.

    The test runs as points are met (``inline``), or on the stored answer of the range (``post``).
    """
    leaves, reads = _descend(tree, queries, None)
    return _finish(tree, leaves, reads, verify=verify)


def box_range(tree: Tree, queries: DataFrame) -> DataFrame:
    """(qid, pid): the plain spatial range, no text."""
    leaves, _ = _descend(tree, queries, None)
    return tree.points_of(leaves).where(in_box(tree.axes)).select("qid", "pid").distinct()


def box_same_string(points: DataFrame, queries: DataFrame, axes: tuple[str, ...] = ("x", "y")) -> DataFrame:
    """The points in the box whose string is the pattern: with no edits allowed the text test is a key."""
    met = strings_of(points).join(small(queries), (F.col("txt") == F.col("pattern")) & in_box(list(axes)))
    return met.select("qid", "pid", "txt", F.lit(0).alias("edits")).distinct()


def box_substring(points: DataFrame, queries: DataFrame, axes: tuple[str, ...] = ("x", "y")) -> DataFrame:
    """(qid, pid, txt): the points in the box with a part of their string within tau edits of the pattern.

    An addition of ours. Parts shorter or longer than the pattern by more than tau cannot match.
    """
    size, tau = F.length("pattern"), F.col("tau")
    # tau edits leave one of tau + 1 pieces of the pattern as it is: a string without any of them has no such part.
    cut = lambda i: F.floor(i * size / (tau + 1)).cast("int")
    asked = queries.withColumn("pieces", F.transform(F.sequence(F.lit(0), tau), lambda i: F.substr("pattern", cut(i) + 1, cut(i + 1) - cut(i))))
    # The box is the join's only condition, and pieces become rows after it, so that both run in generated code.
    met = strings_of(points).join(small(asked), in_box(list(axes))).select("qid", "pid", "txt", "pattern", "tau", F.posexplode("pieces").alias("at", "piece"))
    whole = F.contains("txt", F.col("pattern"))
    met = met.where(F.contains("txt", F.col("piece")) & (~whole | (F.col("at") == 0)))
    met = stored(met.select("qid", "pid", "txt", "pattern", "tau", whole.alias("whole")), "met")
    widths = F.sequence(F.greatest(size - tau, F.lit(0)), size + tau)
    starts = F.sequence(F.lit(1), F.greatest(F.length("txt"), F.lit(1)))
    near = F.exists(starts, lambda i: F.exists(widths, lambda w: text.banded_edits(F.substr("txt", i, w), F.col("pattern"), tau) >= 0))
    # Strings that hold the pattern itself are found; each other string of a query goes through the windows once (written
    # before, or the test would be moved ahead of the distinct).
    unsure = met.where(~F.col("whole"))
    tried = stored(unsure.select("qid", "txt", "pattern", "tau").distinct(), "tried")
    hits = small(stored(tried.where(near).select("qid", "txt"), "hits"))
    found = met.where("whole").select("qid", "pid", "txt").unionByName(unsure.join(hits, ["qid", "txt"], "left_semi").select("qid", "pid", "txt"))
    return found.distinct()


def box_string_first(index: FilterIndex, points: DataFrame, queries: DataFrame, axes: tuple[str, ...] = ("x", "y"), mode: str = "count") -> PlanRun:
    """Baseline: strings near the pattern from the index, the box on their points."""
    strings = matching_strings(index, queries, mode=mode)
    rows = strings.join(strings_of(points), "txt").join(queries.drop("pattern", "tau"), "qid")
    return PlanRun(rows.where(in_box(list(axes))).select(ANSWER).distinct(), {"strings": strings, "points": rows})


def box_sketch(tree: Tree, queries: DataFrame, undefined: str = "keep", leaf_filter: str = "none", sure: bool = False) -> PlanRun:
    """The sketch tree: boxes and estimated shared grams prune nodes together.

    ``undefined`` says what happens where a node's signature gives no estimate; ``leaf_filter``
    tests the points' grams ('exact'), or their signatures ('sketch', for trees with ``point_sigs``: lossy, for long
    strings), before the edit test; on short strings the edit test in its band is the cheaper one by itself ('none').
    An estimate may be too low, and answers be lost. With ``sure`` a node whose estimate misses the bound is pruned only if
    the same signatures prove that it lacks too many of the pattern's grams: then no answer is lost (with 'keep').
    """
    estimate = minwise.est_intersection(F.col("nq"), F.col("n_sig"), F.col("qsig"))
    test = minwise.may_match(estimate, F.col("bound"), undefined)
    if sure:
        held = F.col("nq") - minwise.surely_absent(F.col("hashes"), F.col("n_sig"))
        test = F.when(test, True).otherwise(F.coalesce(estimate.isNotNull() & (held >= F.col("bound")), F.lit(False)))
    leaves, reads = _descend(tree, prepare_queries(queries, tree, sketch=True, sure=sure), test)
    return _finish(tree, leaves, reads, leaf_filter)


def box_gramset(tree: Tree, queries: DataFrame, leaf_filter: str = "none") -> PlanRun:
    """The same tree with whole gram sets: no estimate, no miss."""
    shared = text.shared_grams(F.col("n_grams"), F.col("grams"))
    leaves, reads = _descend(tree, prepare_queries(queries, tree, gram_sets=True), (F.col("bound") <= 0) | (shared >= F.col("bound")))
    return _finish(tree, leaves, reads, leaf_filter)


def nearest(points: DataFrame, centers: DataFrame, k: int = 1, widths: tuple[float, ...] = (250.0, 1000.0, 4000.0)) -> DataFrame:
    """(qid, pid, txt, dist2, rank): the k nearest points of each center (qid, cx, cy), ties to the smaller id.

    Centers look at the 3x3 cells around them on ever coarser grids; what is nearer than the cell
    width is final. The few left over at the end scan all points.
    """
    from pyspark.sql import Window

    d2 = (F.col("x") - F.col("cx")) * (F.col("x") - F.col("cx")) + (F.col("y") - F.col("cy")) * (F.col("y") - F.col("cy"))
    order = Window.partitionBy("qid").orderBy("dist2", "pid")
    left, found = centers.select("qid", "cx", "cy"), None
    for w in (*widths, None):
        if w is None:
            met = points.join(small(left))
        else:
            around = left
            for axis in ("cx", "cy"):
                around = around.withColumn(f"cell_{axis}", F.explode(F.array(*[F.floor(F.col(axis) / w) + i for i in (-1, 0, 1)])))
            cells = points.withColumns({"cell_cx": F.floor(F.col("x") / w), "cell_cy": F.floor(F.col("y") / w)})
            met = cells.join(small(around), ["cell_cx", "cell_cy"])
        best = met.withColumn("dist2", d2).withColumn("rank", F.row_number().over(order)).where(F.col("rank") <= k).select("qid", "pid", "txt", "dist2", "rank")
        # Written once: what is sure, what is found and which centers are left all come from it.
        best = stored(best, "nearest")
        if w is None:
            done = best
        else:
            sure = best.groupBy("qid").agg(F.count(F.lit(1)).alias("c"), F.max("dist2").alias("far")).where((F.col("c") == k) & (F.col("far") <= w * w)).select("qid")
            done = best.join(sure, "qid", "left_semi")
        found = done if found is None else found.unionByName(done)
        if w is not None:
            left = left.join(sure, "qid", "left_anti")
            if left.isEmpty():
                break
    return found
