"""Packed spatial trees as tables of nodes, plain, with gram signatures, or with whole gram sets."""

from __future__ import annotations

from dataclasses import dataclass
from math import floor

from pyspark.sql import Column, DataFrame
from pyspark.sql import functions as F

from fuzzyplace.functions import minwise, text
from fuzzyplace.operators.packing import PACKINGS
from fuzzyplace.sources.storage import small, spread, stored

PAGE, FILL = 4096, 0.7
DEFAULT = minwise.HashFamily()


def capacity(dims: int = 2, ell: int = 0, page: int = PAGE, fill: float = FILL) -> int:
    """Entries of a page: two numbers of 8 bytes per dimension, an 8-byte pointer, 4 bytes per signature value."""
    return floor(page * fill / (16 * dims + 8 + 4 * ell))


#: Points that a folder of a tree's points holds at least, and folders at most.
PART_POINTS, POINT_PARTS = 16_384, 16_384


@dataclass
class Tree:
    """``nodes`` (level, node_id, parent_id, <axis>_lo, <axis>_hi, n [, sig] [, grams]); ``points`` with leaf_id.

    Level 0 holds the leaves; the root is the only node of level ``height - 1``. Points lie in folders by
    ``part``, each of ``leaves_per_part`` neighbouring leaves, sorted by leaf; ``psig`` is their own
    signature if they were built with it.
    """

    nodes: DataFrame
    points: DataFrame
    axes: list[str]
    height: int
    fanout: int
    q: int
    family: minwise.HashFamily | None = None
    leaves_per_part: int = 1

    def level(self, k: int) -> DataFrame:
        return self.nodes.where(F.col("level") == k)

    def points_of(self, leaves: DataFrame) -> DataFrame:
        """The frame (at, ...) joined to the points of its leaves: only the folders of these leaves are read.

        ``leaves`` is a stored answer to a descent: a batch's leaves, broadcast if they are few.
        """
        met = small(leaves.where("at >= 0").withColumn("part", part_of(F.col("at"), self.leaves_per_part)))
        return met.join(self.points, (met["part"] == self.points["part"]) & (met["at"] == self.points["leaf_id"])).drop(met["part"])


def part_of(leaf: Column, leaves_per_part: int) -> Column:
    return F.floor(leaf / leaves_per_part).cast("int")


def strings_of(points: DataFrame) -> DataFrame:
    """Points with one string each: several strings of a point (``txts``) become rows."""
    return points.withColumn("txt", F.explode("txts")).drop("txts") if "txts" in points.columns else points


def place_points(points: DataFrame, leaves_per_part: int) -> DataFrame:
    """Points written by leaf: folders by part, files sorted by leaf, so that scans of some leaves read little."""
    parted = points.withColumn("part", part_of(F.col("leaf_id"), leaves_per_part))
    return stored(parted.repartitionByRange("leaf_id").sortWithinPartitions("part", "leaf_id"), "points", by="part")


def leaf_grams(points: DataFrame, q: int) -> DataFrame:
    """(node_id, gram): the distinct grams of each leaf's strings, written."""
    strings = spread(strings_of(points).where("txt is not null").select("leaf_id", "txt"), "leaf_id", "txt").distinct()
    return stored(strings.select(F.col("leaf_id").alias("node_id"), F.explode(text.qgrams(F.col("txt"), q)).alias("gram")).distinct(), "grams")


def slots_of(grams: DataFrame, family: minwise.HashFamily) -> DataFrame:
    """The slots' minima of each node's grams; each distinct gram is hashed once."""
    known = small(stored(grams.select("gram").distinct().withColumn("x", minwise.gram_hash(F.col("gram"))), "hashes"))
    return grams.join(known, "gram").groupBy("node_id").agg(*minwise.slot_minima(F.col("x"), family))


def build_tree(
    points: DataFrame, fanout: int = 71, axes: tuple[str, ...] = ("x", "y"), packing: str = "str", q: int = 2, family: minwise.HashFamily | None = None, gram_sets: bool = False, point_sigs: bool = False
) -> Tree:
    """Pack points into leaves and group nodes upward to one root.

    With a hash family every node carries the signature of the grams beneath it, with ``point_sigs`` the points
    theirs too; with ``gram_sets`` nodes carry these grams themselves. Node ids follow the
    packing, so a node's ancestor k levels up is its id over the fan-out to the k: all levels are aggregates
    of the leaves, written in one pass.
    """
    axes = list(axes)
    whole = points.where(" and ".join(f"{a} is not null" for a in axes))
    packed, total = PACKINGS[packing](whole, axes, fanout)
    if point_sigs and "txt" in packed.columns:
        # Strings repeat: each is signed once.
        strings = packed.where("txt is not null").select("txt").distinct()
        signed = stored(strings.withColumn("psig", minwise.minwise(F.transform(text.qgrams(F.col("txt"), q), minwise.gram_hash), family)), "signed")
        packed = packed.join(signed, "txt", "left")
    elif point_sigs:
        own = F.array_distinct(F.flatten(F.transform("txts", lambda t: text.qgrams(t, q))))
        packed = packed.withColumn("psig", minwise.minwise(F.transform(own, minwise.gram_hash), family))
    # Ids run along the packing order with few gaps: slabs are of whole leaves but the last of each axis.
    per_part = max(-(-PART_POINTS // fanout), -(-2 * total // fanout // POINT_PARTS))
    packed = place_points(packed, per_part)
    boxes = [f(F.col(c)).alias(f"{a}_{side}") for a in axes for f, side, c in ((F.min, "lo", a), (F.max, "hi", a))]
    leaves = packed.groupBy("leaf_id").agg(*boxes, F.count(F.lit(1)).alias("n")).withColumnRenamed("leaf_id", "node_id")
    carried: list[str] = []
    grams = None
    if family or gram_sets:
        grams = leaf_grams(packed, q)
    if family:
        signed = slots_of(grams, family)
        leaves = leaves.join(signed.select("node_id", minwise.as_signature(family.ell)), "node_id", "left")
        carried.append("sig")
    leaves = stored(leaves, "leaves")
    top, height = leaves.agg(F.max("node_id")).first()[0] or 0, 1
    while top >= fanout ** (height - 1) and top > 0:
        height += 1
    levels = F.explode(F.sequence(F.lit(0), F.lit(height - 1)))
    above = lambda frame: frame.withColumn("level", levels).withColumn("node_id", F.floor(F.col("node_id") / F.pow(F.lit(fanout), F.col("level"))))
    up = [F.min(f"{a}_lo").alias(f"{a}_lo") for a in axes] + [F.max(f"{a}_hi").alias(f"{a}_hi") for a in axes] + [F.sum("n").alias("n")]
    nodes = above(leaves).groupBy("level", "node_id").agg(*up, *(minwise.merged_minima(F.col("sig"), family.ell) if family else []))
    if family:
        # A node without strings has no minimum in any slot.
        nodes = nodes.withColumn("sig", F.when(F.col("s0").isNotNull(), minwise.as_signature(family.ell)))
    if gram_sets:
        sets = above(grams).select("level", "node_id", "gram").distinct().groupBy("level", "node_id").agg(F.sort_array(F.collect_list("gram")).alias("grams"))
        nodes = nodes.join(sets, ["level", "node_id"], "left")
        carried.append("grams")
    columns = ["level", "node_id", "parent_id", *(f"{a}_{s}" for a in axes for s in ("lo", "hi")), "n", *carried]
    nodes = nodes.withColumn("parent_id", F.floor(F.col("node_id") / fanout)).select(columns)
    return Tree(stored(nodes, "nodes", by="level"), packed, axes, height, fanout, q, family, per_part)


def nearest_leaf(tree: Tree, points: DataFrame) -> DataFrame:
    """Points with ``leaf_id``, the leaf whose box is the fewest units away (summed over the axes), ties to the smaller id.

    A first descent follows one child a level, the nearest by far, to some leaf; how far that is bounds the second descent,
    which keeps all nodes that are no farther. So points meet the children of few nodes, not all leaves.
    Places are moved into the root's box before, which takes the same from their way to every leaf.
    """
    root = tree.level(tree.height - 1).first()
    if root is None:
        raise ValueError("a tree without leaves takes no points")
    keep = points.columns
    span = sum(root[f"{a}_hi"] - root[f"{a}_lo"] for a in tree.axes) or 1.0
    way = F.lit(0.0)
    for a in tree.axes:
        way = way + F.greatest(F.lit(0.0), F.col(f"n_{a}_lo") - F.col(f"at_{a}")) + F.greatest(F.lit(0.0), F.col(f"at_{a}") - F.col(f"n_{a}_hi"))
    moved = {f"at_{a}": F.least(F.greatest(F.col(a).cast("double"), F.lit(root[f"{a}_lo"])), F.lit(root[f"{a}_hi"])) for a in tree.axes}
    # Points have numbers of their own while they are placed; equal points stay apart.
    named = stored(points.withColumns(moved).withColumn("_no", F.monotonically_increasing_id()), "inserts")
    places = [f"at_{a}" for a in tree.axes]
    boxes = lambda k: small(tree.level(k).select(F.col("node_id").alias("n_id"), "parent_id", *(F.col(f"{a}_{s}").alias(f"n_{a}_{s}") for a in tree.axes for s in ("lo", "hi"))))
    at = named.select("_no", *places, F.lit(root["node_id"]).alias("at"))
    for k in range(tree.height - 2, -1, -1):
        met = at.join(boxes(k), F.col("at") == F.col("parent_id"))
        # The way in 2**-40 parts of the root's and the child's place in one number, whose minimum is a plain aggregate.
        rank = F.floor(way / span * 2.0**40) * tree.fanout + (F.col("n_id") - F.col("parent_id") * tree.fanout)
        best = met.groupBy("_no", *places, "at").agg(F.min(rank).alias("rank"))
        at = best.select("_no", *places, (F.col("at") * tree.fanout + F.col("rank") % tree.fanout).alias("at"))
    near = stored(at.join(boxes(0), F.col("at") == F.col("n_id")).select("_no", *places, way.alias("most")), "near")
    at = near.withColumns({"at": F.lit(root["node_id"]), "way": F.lit(0.0)})
    for k in range(tree.height - 2, -1, -1):
        met = at.drop("way").join(boxes(k), F.col("at") == F.col("parent_id")).where(way <= F.col("most"))
        at = met.select("_no", *places, "most", F.col("n_id").alias("at"), way.alias("way"))
    leaf = at.groupBy("_no").agg(F.min(F.struct("way", "at"))["at"].alias("leaf_id"))
    return stored(named.join(leaf, "_no").select(*keep, "leaf_id"), "placed")


def apply_updates(tree: Tree, inserts: DataFrame, deletes: DataFrame) -> Tree:
    """Insert points into the leaf that grows least, and delete points by id.

    Boxes and signatures only widen, so they stay valid supersets after deletions; rebuild when
    many points have gone.
    """
    placed = nearest_leaf(tree, inserts)
    fresh = placed
    if "psig" in tree.points.columns:
        fresh = fresh.withColumn("psig", minwise.minwise(F.transform(text.qgrams(F.col("txt"), tree.q), minwise.gram_hash), tree.family))
    kept = tree.points.join(deletes.select("pid"), "pid", "left_anti").drop("part")
    points = place_points(kept.unionByName(fresh.select(kept.columns)), tree.leaves_per_part)
    added = strings_of(placed)
    grown = added.groupBy(F.col("leaf_id").alias("node_id")).agg(*[f(a).alias(f"g_{a}_{s}") for a in tree.axes for f, s in ((F.min, "lo"), (F.max, "hi"))])
    if tree.family:
        signed = slots_of(leaf_grams(placed, tree.q), tree.family).select("node_id", minwise.as_signature(tree.family.ell).alias("g_sig"))
        grown = grown.join(signed, "node_id", "left")
    # Written, as each level starts from the one below.
    grown = stored(grown, "grown")
    levels = []
    for k in range(tree.height):
        now = tree.level(k).join(grown, "node_id", "left")
        for a in tree.axes:
            now = now.withColumn(f"{a}_lo", F.least(f"{a}_lo", f"g_{a}_lo")).withColumn(f"{a}_hi", F.greatest(f"{a}_hi", f"g_{a}_hi"))
        if tree.family:
            now = now.withColumn("sig", F.when(F.col("g_sig").isNull(), F.col("sig")).when(F.col("sig").isNull(), F.col("g_sig")).otherwise(minwise.sig_union(F.col("sig"), F.col("g_sig"))))
        levels.append(now.select(tree.nodes.columns))
        up = [f(f"g_{a}_{s}").alias(f"g_{a}_{s}") for a in tree.axes for f, s in ((F.min, "lo"), (F.max, "hi"))]
        parents = grown.groupBy(F.floor(F.col("node_id") / tree.fanout).alias("node_id"))
        above = parents.agg(*up)
        if tree.family:
            merged = parents.agg(*minwise.merged_minima(F.col("g_sig"), tree.family.ell))
            above = above.join(merged.select("node_id", F.when(F.col("s0").isNotNull(), minwise.as_signature(tree.family.ell)).alias("g_sig")), "node_id")
        grown = above
    nodes = levels[0]
    for other in levels[1:]:
        nodes = nodes.unionByName(other)
    return Tree(stored(nodes, "nodes", by="level"), points, tree.axes, tree.height, tree.fanout, tree.q, tree.family, tree.leaves_per_part)
