"""Answer-size estimation for box queries: gram-list sketches, spatial buckets, and how to form them."""

from __future__ import annotations

import math
from itertools import combinations

import numpy as np
import pandas as pd
from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from fuzzyplace.functions import minwise, text
from fuzzyplace.operators.tree import Tree, strings_of
from fuzzyplace.sources.storage import small, stored

#: Points among which the point-by-point bucketer grows its buckets; all others join the bucket that they widen least.
GROWN_POINTS = 20_000


def gram_lists(points: DataFrame, bucket: str = "bucket", q: int = 2) -> DataFrame:
    """(bucket, gram, sid): the inverted lists."""
    return points.select(bucket, F.col("pid").alias("sid"), F.explode(text.qgrams(F.col("txt"), q)).alias("gram"))


def build_gram_sketch(points: DataFrame, family: minwise.HashFamily, bucket: str = "bucket", q: int = 2) -> DataFrame:
    """(bucket, gram, list_len, sig): each list by its length and the signature of its string ids."""
    lists = gram_lists(points, bucket, q)
    x = F.pmod(F.col("sid"), F.lit(minwise.PRIME))
    return lists.groupBy(bucket, "gram").agg(F.count(F.lit(1)).alias("list_len"), *minwise.slot_minima(x, family)).select(F.col(bucket).alias("bucket"), "gram", "list_len", minwise.as_signature(family.ell))


def list_count(q: int = 2):
    """How many of a pattern's grams a match must share, from the pattern's length alone."""
    return F.length("pattern") - 1 - (F.col("tau") - 1) * q


def _query_grams(queries: DataFrame, q: int) -> DataFrame:
    return queries.select("qid", list_count(q).alias("need"), F.explode(text.qgrams(F.col("pattern"), q)).alias("gram"))


def _free(queries: DataFrame, sizes: DataFrame, q: int) -> DataFrame:
    """Queries without a restriction: every string of a bucket counts."""
    return small(queries.where(list_count(q) <= 0).select("qid")).join(sizes).select("qid", "bucket", F.col("n").cast("double").alias("rho"))


def lm_exact(points: DataFrame, queries: DataFrame, bucket: str = "bucket", q: int = 2) -> DataFrame:
    """(qid, bucket, rho): ids that stand in at least L of the M lists met, counted without enumerating combinations."""
    lists = gram_lists(points, bucket, q).withColumnRenamed(bucket, "bucket")
    hits = lists.join(small(_query_grams(queries, q).where("need > 0")), "gram").groupBy("qid", "bucket", "sid", "need").agg(F.count(F.lit(1)).alias("c")).where("c >= need")
    sizes = points.groupBy(F.col(bucket).alias("bucket")).agg(F.count(F.lit(1)).alias("n"))
    return hits.groupBy("qid", "bucket").agg(F.count(F.lit(1)).cast("double").alias("rho")).unionByName(_free(queries, sizes, q))


def lm_enumerate(lists: dict[str, set[int]], grams: list[str], need: int) -> int:
    """The definition, for tiny inputs: the union over all choices of L lists of the ids in all of them."""
    met = [lists[g] for g in grams if g in lists]
    return len(set().union(*(set.intersection(*c) for c in combinations(met, need)))) if 0 < need <= len(met) else 0


def lm_estimate(sketch: DataFrame, queries: DataFrame, sizes: DataFrame, q: int = 2, union: str = "longest") -> DataFrame:
    """(qid, bucket, rho): the same from signatures.

    In a slot the least value over the M lists belongs to one id of their union; as many lists show it as
    hold that id. The share of slots shown by L lists or more, times the size of the union, is the
    estimate; the union's size is the longest list's over the share of slots where it shows the least value, or
    (``union='kmin'``) what the mean of the least values over the slots tells of it: the more ids, the smaller.
    """
    met = sketch.join(small(_query_grams(queries, q).where("need > 0")), "gram")
    slots = met.select("qid", "bucket", "need", "list_len", "gram", F.posexplode("sig").alias("slot", "v"))
    least = slots.groupBy("qid", "bucket", "need", "slot").agg(F.min("v").alias("low"), F.collect_list("v").alias("vs"))
    holders = F.size(F.filter("vs", lambda v: v == F.col("low")))
    longest = met.groupBy("qid", "bucket").agg(F.max(F.struct(F.col("list_len"), F.col("gram"), F.col("sig"))).alias("top"))
    flags = least.select("qid", "bucket", "slot", F.col("low").alias("v"), (holders >= F.col("need")).cast("int").alias("ok")).join(longest, ["qid", "bucket"])
    flags = flags.withColumn("own", (F.element_at("top.sig", F.col("slot") + 1) == F.col("v")).cast("int"))
    rho = flags.groupBy("qid", "bucket").agg(F.avg("ok").alias("share"), F.avg("own").alias("won"), F.max("top.list_len").alias("len"), F.count(F.lit(1)).alias("slots"), F.sum("v").alias("low"))
    by_mean = F.try_divide((F.col("slots") - 1) * F.lit(float(minwise.PRIME)), F.col("low"))
    size = F.greatest(by_mean, F.col("len").cast("double")) if union == "kmin" else F.try_divide(F.col("len"), F.col("won"))
    rho = rho.select("qid", "bucket", F.coalesce(F.col("share") * size, F.lit(0.0)).alias("rho"))
    return rho.unionByName(_free(queries, sizes, q))


def text_selectivity(points: DataFrame, queries: DataFrame, family: minwise.HashFamily, q: int = 2, union: str = "longest") -> DataFrame:
    """(qid, selectivity): the estimated share of all points whose string is within tau edits, places aside."""
    held = points.withColumn("bucket", F.lit(0).cast("long"))
    sizes = stored(held.groupBy("bucket").agg(F.count(F.lit(1)).alias("n")), "sizes")
    rho = lm_estimate(build_gram_sketch(held, family, q=q), queries, sizes, q, union).join(F.broadcast(sizes), "bucket")
    found = rho.select("qid", F.least(F.col("rho") / F.col("n"), F.lit(1.0)).alias("selectivity"))
    return queries.select("qid").join(found, "qid", "left").na.fill(0.0, ["selectivity"])


def bucket_table(points: DataFrame, bucket: str = "bucket", axes: tuple[str, ...] = ("x", "y")) -> DataFrame:
    """(bucket, n, b_<axis>_lo, ...): the count and MBR of each bucket's points."""
    box = [f(a).alias(f"b_{a}_{s}") for a in axes for f, s in ((F.min, "lo"), (F.max, "hi"))]
    return points.groupBy(F.col(bucket).alias("bucket")).agg(F.count(F.lit(1)).alias("n"), *box)


def overlap_fraction(axes: tuple[str, ...] = ("x", "y")):
    """Share of a bucket's box inside the query's; a side of no length counts as all or nothing."""
    out = F.lit(1.0)
    for a in axes:
        low, high = F.col(f"b_{a}_lo"), F.col(f"b_{a}_hi")
        met = F.least(high, F.col(f"{a}_hi")) - F.greatest(low, F.col(f"{a}_lo"))
        out = out * F.when(met < 0, 0.0).when(high == low, 1.0).otherwise(met / (high - low))
    return out


def spatial_estimate(buckets: DataFrame, queries: DataFrame, axes: tuple[str, ...] = ("x", "y")) -> DataFrame:
    """(qid, bucket, fraction, points): the overlap of each query with each bucket that it meets."""
    return buckets.join(small(queries)).withColumn("fraction", overlap_fraction(axes)).where("fraction > 0").select("qid", "bucket", "fraction", (F.col("n") * F.col("fraction")).alias("points"))


def estimate(buckets: DataFrame, rho: DataFrame, queries: DataFrame, axes: tuple[str, ...] = ("x", "y")) -> DataFrame:
    """(qid, estimate): the overlap fraction times the text estimate, summed over buckets; zeros kept."""
    parts = spatial_estimate(buckets, queries, axes).join(rho, ["qid", "bucket"]).groupBy("qid").agg(F.sum(F.col("fraction") * F.col("rho")).alias("estimate"))
    return queries.select("qid").join(parts, "qid", "left").select("qid", F.coalesce("estimate", F.lit(0.0)).alias("estimate"))


def bucket_grid(points: DataFrame, k: int, side: float = 10_000) -> DataFrame:
    """Points with a bucket from an even grid of at most k cells."""
    g = max(1, math.isqrt(k))
    cell = lambda a: F.least(F.greatest(F.floor(F.col(a) * g / side), F.lit(0)), F.lit(g - 1))
    return points.withColumn("bucket", cell("x") * g + cell("y"))


def edits(a: str, b: str, most: int) -> int:
    """Edit distance, or most + 1 beyond."""
    if abs(len(a) - len(b)) > most:
        return most + 1
    row = list(range(len(b) + 1))
    for i, x in enumerate(a, 1):
        diagonal, row[0] = row[0], i
        for j, y in enumerate(b, 1):
            diagonal, row[j] = row[j], min(row[j] + 1, row[j - 1] + 1, diagonal + (x != y))
        if min(row) > most:
            return most + 1
    return row[-1]


def pivot_centers(strings, tau_prime: int = 2) -> list[str]:
    """Cluster centers: in order, a string within less than tau' edits of no earlier center becomes one."""
    centers: list[str] = []
    near = Near(tau_prime - 1)
    for s in sorted(set(strings)):
        if not near.of(s):
            centers.append(s)
            near.add(s)
    return centers


def variants(s: str, most: int) -> set[str]:
    """A string and what is left of it without up to ``most`` characters: strings within ``most`` edits have one in common."""
    found = edge = {s}
    for _ in range(most):
        edge = {v[:i] + v[i + 1 :] for v in edge for i in range(len(v))}
        found = found | edge
    return found


class Near:
    """Looks up the strings added so far that are within ``most`` edits of another."""

    def __init__(self, most: int) -> None:
        self.most, self.held = most, {}

    def add(self, s: str) -> None:
        for v in variants(s, self.most):
            self.held.setdefault(v, set()).add(s)

    def of(self, s: str) -> set[str]:
        met = set().union(*(self.held.get(v, ()) for v in variants(s, self.most)))
        return {t for t in met if edits(s, t, self.most) <= self.most}


def merge_centers(a: list[str], b: list[str], tau_prime: int = 2) -> list[str]:
    """Re-clustering of a union from the centers of its parts: those of the second that no center of the first covers join it."""
    near = Near(tau_prime - 1)
    for c in a:
        near.add(c)
    return [*a, *(c for c in b if not near.of(c))]


def count_neighbourhoods(points: DataFrame, group: str, tau_prime: int = 2) -> DataFrame:
    """(group, eta, centers): the neighbourhoods of each group's distinct strings (groups are tree nodes: bounded)."""
    distinct = points.where("txt is not null").select(F.col(group).alias("g"), "txt").distinct()

    def run(frame: pd.DataFrame) -> pd.DataFrame:
        centers = pivot_centers(frame["txt"], tau_prime)
        return pd.DataFrame({"g": [frame["g"].iloc[0]], "eta": [len(centers)], "centers": [centers]})

    return distinct.groupBy("g").applyInPandas(run, "g long, eta long, centers array<string>").withColumnRenamed("g", group)


def bucket_quality(eta, n, *sides):
    """Neighbourhoods times points times the sum of the side lengths."""
    total = F.lit(0.0)
    for s in sides:
        total = total + s
    return eta * n * total


def partition_quality(points: DataFrame, bucket: str = "bucket", tau_prime: int = 2, axes: tuple[str, ...] = ("x", "y")) -> DataFrame:
    """(buckets, objective): the sum of all buckets' qualities, which a bucketer wants small."""
    eta = count_neighbourhoods(points, bucket, tau_prime).select(bucket, "eta")
    sides = [(F.max(a) - F.min(a)).alias(f"side_{a}") for a in axes]
    held = points.groupBy(bucket).agg(F.countDistinct("pid").alias("n"), *sides).join(eta, bucket, "left").na.fill(0, ["eta"])
    return held.agg(F.count(F.lit(1)).alias("buckets"), F.sum(bucket_quality(F.col("eta"), F.col("n"), *[F.col(f"side_{a}") for a in axes])).alias("objective"))


def bucket_level(tree: Tree, level: int = 0) -> DataFrame:
    """Points with a bucket for each node of a level."""
    return strings_of(tree.points).withColumn("bucket", F.floor(F.col("leaf_id") / tree.fanout**level)).drop("part")


def pick_level(tree: Tree, k: int) -> int:
    """The highest level with more than k nodes, or the leaves."""
    counts = {r["level"]: r["count"] for r in tree.nodes.groupBy("level").count().collect()}
    return next((level for level in sorted(counts, reverse=True) if counts[level] > k), 0)


def config_score(eta: float, n: float, sides: np.ndarray, rest_eta: float, rest_n: float, rest_sides: np.ndarray, left: int, extent: str = "side_sum") -> float:
    """Uncertainty of a bucket under construction and of the remaining nodes in ``left`` even buckets.

    All but ``left`` may be arrays, a row for each choice.
    ``side_sum`` measures a box by the sum of its sides, ``perimeter`` by twice that in the plane.
    """
    own = eta * n * sides.sum(axis=-1) * (2 if extent == "perimeter" else 1)
    if left == 0:
        return own
    d = sides.shape[-1]
    return own + np.where(np.equal(rest_n, 0), 0.0, rest_eta / left * rest_n * (np.prod(rest_sides, axis=-1) / left) ** (1 / d) * d)


def extremes_without(values: np.ndarray) -> np.ndarray:
    """For each row the greatest of each column among all other rows (two rows at least)."""
    top = values.argmax(axis=0)
    columns = np.arange(values.shape[1])
    out = np.broadcast_to(values[top, columns], values.shape).copy()
    others = values.copy()
    others[top, columns] = -np.inf
    out[top, columns] = others.max(axis=0)
    return out


def group_nodes(nodes: pd.DataFrame, k: int, tau_prime: int = 2, extent: str = "side_sum", rng: np.random.Generator | None = None) -> np.ndarray:
    """A bucket number for each node (columns n, eta, centers, x_lo, x_hi, y_lo, y_hi).

    Each round seeds a bucket with the leftmost remaining node (a random one with ``rng``) and adds the node that lowers the
    score most, all remaining nodes being scored in each step, until none does; the last bucket takes
    the rest. Each trial counts the neighbourhoods of the union re-clustered: the bucket's centers, and those of the node
    that none of them covers.
    """
    low, high = nodes[["x_lo", "y_lo"]].to_numpy(float), nodes[["x_hi", "y_hi"]].to_numpy(float)
    n, eta = nodes["n"].to_numpy(float), nodes["eta"].to_numpy(float)
    held = [set(c) for c in nodes["centers"]]
    code = {c: i for i, c in enumerate(sorted(set().union(*held)))}
    near = Near(tau_prime - 1)
    for c in code:
        near.add(c)
    covers = {c: [code[x] for x in near.of(c)] for c in code}  # each center covers itself too
    rows = np.repeat(np.arange(len(held)), [len(c) for c in held])
    codes = np.array([code[c] for cs in held for c in cs], np.int64)
    bucket = np.full(len(nodes), -1)
    for b in range(k - 1):
        left = k - 1 - b
        free = np.flatnonzero(bucket < 0)
        if len(free) <= left:
            break
        seed = rng.choice(free) if rng else free[np.lexsort((free, low[free, 1], low[free, 0]))[0]]
        centers = list(nodes["centers"].iloc[seed])
        box_lo, box_hi, count = low[seed].copy(), high[seed].copy(), n[seed]
        bucket[seed] = b
        covered = np.zeros(len(code), bool)
        for c in centers:
            covered[covers[c]] = True
        while True:
            free = np.flatnonzero(bucket < 0)
            if len(free) <= left:  # every later bucket needs a node
                break
            lo, hi = low[free], high[free]
            now = config_score(float(len(centers)), count, box_hi - box_lo, eta[free].sum(), n[free].sum(), hi.max(axis=0) - lo.min(axis=0), left, extent)
            met = len(centers) + np.bincount(rows, ~covered[codes], len(nodes))[free]
            sides = np.maximum(box_hi, hi) - np.minimum(box_lo, lo)
            rest_sides = extremes_without(hi) + extremes_without(-lo)
            scores = config_score(met, count + n[free], sides, eta[free].sum() - eta[free], n[free].sum() - n[free], rest_sides, left, extent)
            at = int(np.argmin(scores))
            if scores[at] >= now:
                break
            i = int(free[at])
            bucket[i] = b
            for c in nodes["centers"].iloc[i]:
                if not covered[code[c]]:
                    centers.append(c)
                    covered[covers[c]] = True
            box_lo, box_hi, count = np.minimum(box_lo, low[i]), np.maximum(box_hi, high[i]), count + n[i]
    bucket[bucket < 0] = min(k - 1, bucket.max() + 1)
    return bucket


def bucket_nodes(tree: Tree, k: int, tau_prime: int = 2, extent: str = "side_sum") -> DataFrame:
    """Points of a tree with the buckets that grouping the nodes of one level gives.

    The level's node summaries, at most k times the fan-out whatever the number of points, meet in one task.
    """
    level = pick_level(tree, k)
    node = F.floor(F.col("leaf_id") / tree.fanout**level).alias("node")
    placed = strings_of(tree.points).drop("part").withColumn("node", node)
    eta = count_neighbourhoods(placed, "node", tau_prime)
    summary = tree.level(level).join(eta, F.col("node") == F.col("node_id")).select("node", "n", "eta", "centers", "x_lo", "x_hi", "y_lo", "y_hi")

    def run(frame: pd.DataFrame) -> pd.DataFrame:
        frame = frame.sort_values("node").reset_index(drop=True)
        return pd.DataFrame({"node": frame["node"], "bucket": group_nodes(frame, k, tau_prime, extent)})

    mapping = stored(summary.groupBy(F.lit(0).alias("_one")).applyInPandas(lambda f: run(f.drop(columns="_one", errors="ignore")), "node long, bucket long"), "buckets")
    return placed.join(F.broadcast(mapping), "node").select(*[c for c in placed.columns if c != "node"], "bucket")


def bucket_points_greedy(points: DataFrame, k: int, seed: int = 7, tau_prime: int = 2, grown: int = GROWN_POINTS) -> DataFrame:
    """Points with buckets grown point by point from random seeds.

    Buckets grow among ``grown`` points, drawn by the hashes of their ids if there are more; every other point
    joins the bucket whose box it widens least.
    """
    points = points.select("pid", "x", "y", "txt")
    drawn = stored(points.orderBy(F.xxhash64("pid", F.lit(seed)), "pid").limit(grown), "drawn")

    def run(frame: pd.DataFrame) -> pd.DataFrame:
        frame = frame.sort_values(["pid", "txt"]).reset_index(drop=True)
        nodes = pd.DataFrame({"n": 1, "eta": 1, "centers": [[t] for t in frame["txt"]], "x_lo": frame["x"], "x_hi": frame["x"], "y_lo": frame["y"], "y_hi": frame["y"]})
        return frame.assign(bucket=group_nodes(nodes, k, tau_prime, rng=np.random.default_rng(seed)))[["pid", "x", "y", "txt", "bucket"]]

    held = stored(drawn.groupBy(F.lit(0).alias("_one")).applyInPandas(lambda f: run(f.drop(columns="_one", errors="ignore")), "pid long, x double, y double, txt string, bucket long"), "grown")
    rest = points.join(F.broadcast(drawn.select("pid")), "pid", "left_anti")
    boxes = bucket_table(held).collect()  # k rows
    if not boxes:
        return held
    grow = lambda b: F.greatest(F.lit(b["b_x_hi"]), F.col("x")) - F.least(F.lit(b["b_x_lo"]), F.col("x")) - F.lit(b["b_x_hi"] - b["b_x_lo"]) + F.greatest(F.lit(b["b_y_hi"]), F.col("y")) - F.least(F.lit(b["b_y_lo"]), F.col("y")) - F.lit(b["b_y_hi"] - b["b_y_lo"])
    best = F.array_min(F.array(*[F.struct(grow(b).alias("g"), F.lit(b["bucket"]).cast("long").alias("bucket")) for b in boxes]))
    return held.unionByName(rest.withColumn("bucket", best["bucket"]))


def choose_plan(estimates: DataFrame, texts: DataFrame, spaces: DataFrame, points: int) -> DataFrame:
    """(qid, plan): string-first, spatial-first or sketch, by the estimated rows that each would touch.

    ``estimates`` (qid, estimate), ``texts`` (qid, rho), ``spaces`` (qid, points).
    """
    met = estimates.join(texts.groupBy("qid").agg(F.sum("rho").alias("rho")), "qid", "left").join(spaces.groupBy("qid").agg(F.sum("points").alias("inside")), "qid", "left").na.fill(0.0)
    best = F.least("rho", "inside")
    plan = F.when(best <= 4 * F.col("estimate") + 16, F.when(F.col("rho") <= F.col("inside"), "string_first").otherwise("spatial_first")).otherwise("sketch")
    return met.select("qid", plan.alias("plan"), (F.col("estimate") / points).alias("selectivity"))
