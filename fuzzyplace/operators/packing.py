"""Bulk packing of points into leaves by sorted tiles, without a single-task sort."""

from __future__ import annotations

from math import ceil

from pyspark.sql import Column, DataFrame, Window
from pyspark.sql import functions as F

from fuzzyplace.sources.storage import stored


def global_rank(df: DataFrame, order: list[str], name: str = "rank") -> tuple[DataFrame, int]:
    """Number all rows from 0 in an order; also gives how many they are.

    Rows are range-partitioned, sorted and written; the counts of the parts (one number each) give
    every part its offset.
    """
    placed = stored(df.repartitionByRange(*order).sortWithinPartitions(*order).withColumn("_m", F.monotonically_increasing_id()), "ranked")
    part, row = F.shiftright("_m", 33), F.col("_m") % (1 << 33)
    counts = sorted((r["p"], r["n"]) for r in placed.groupBy(part.alias("p")).agg(F.count(F.lit(1)).alias("n")).collect())
    offsets, total = [], 0
    for p, n in counts:
        offsets.append((p, total))
        total += n
    table = df.sparkSession.createDataFrame(offsets, "_p long, _o long")
    return placed.withColumn("_p", part).join(F.broadcast(table), "_p").withColumn(name, row + F.col("_o")).drop("_m", "_p", "_o"), total


def tile(points: DataFrame, axes: list[str], capacity: int, key: str = "pid") -> tuple[DataFrame, int]:
    """Add ``leaf_id``: slabs along the first axis, slabs of those along the next, runs of ``capacity`` along the last.

    Also gives the number of points.
    """
    ranked, total = global_rank(points, [axes[0], key])
    leaves = max(1, ceil(total / capacity))
    out, path = ranked, F.lit(0).cast("long")
    for k, axis in enumerate(axes):
        last = k == len(axes) - 1
        parts = leaves if last else ceil(round(leaves ** (1 / (len(axes) - k)), 9))
        leaves = 1 if last else ceil(leaves / parts)
        if k:
            out = out.withColumn("rank", F.row_number().over(Window.partitionBy("leaf_id").orderBy(axis, key)) - 1)
        inner = F.floor(F.col("rank") / (leaves * capacity))
        out = out.withColumn("leaf_id", path * parts + inner)
        path = F.col("leaf_id")
    return out.drop("rank"), total


def curve(points: DataFrame, axes: list[str], capacity: int, key: str = "pid", side: float = 10_000, bits: int = 16) -> tuple[DataFrame, int]:
    """The same with runs of ``capacity`` along the bit-interleaving (Z-order) curve."""
    code = F.lit(0).cast("long")
    for b in range(bits):
        for i, a in enumerate(axes):
            code = code.bitwiseOR(F.shiftleft(F.shiftright(_cell(a, side, bits), b).bitwiseAND(1), b * len(axes) + i))
    return _runs(points, code, capacity, key)


def hilbert(points: DataFrame, axes: list[str], capacity: int, key: str = "pid", side: float = 10_000, bits: int = 16) -> tuple[DataFrame, int]:
    """The same along the Hilbert curve, in the plane."""
    if len(axes) != 2:
        raise ValueError("the Hilbert order is for two axes; take str or zorder")
    start = F.struct(*(_cell(a, side, bits).cast("long").alias(n) for a, n in zip(axes, "xy", strict=True)), F.lit(0).cast("long").alias("d"))

    def step(at: Column, s: Column) -> Column:
        """One bit of both coordinates: the quadrant's number, then the turn that makes it the first one."""
        right, up = at["x"].bitwiseAND(s) > 0, at["y"].bitwiseAND(s) > 0
        quadrant = F.when(right, F.when(up, 2).otherwise(3)).otherwise(F.when(up, 1).otherwise(0))
        top = F.lit((1 << bits) - 1)
        flip = lambda c: F.when(right, top - c).otherwise(c)
        x, y = F.when(up, at["x"]).otherwise(flip(at["y"])), F.when(up, at["y"]).otherwise(flip(at["x"]))
        return F.struct(x.alias("x"), y.alias("y"), (at["d"] * 4 + quadrant).cast("long").alias("d"))

    masks = F.array(*[F.lit(1 << b).cast("long") for b in range(bits - 1, -1, -1)])
    return _runs(points, F.aggregate(masks, start, step)["d"], capacity, key)


def _cell(axis: str, side: float, bits: int) -> Column:
    return F.least(F.greatest(F.floor(F.col(axis) * ((1 << bits) / side)), F.lit(0)), F.lit((1 << bits) - 1))


def _runs(points: DataFrame, code: Column, capacity: int, key: str) -> tuple[DataFrame, int]:
    ranked, total = global_rank(points.withColumn("_z", code), ["_z", key])
    return ranked.withColumn("leaf_id", F.floor(F.col("rank") / capacity)).drop("rank", "_z"), total


PACKINGS = {"str": tile, "zorder": curve, "hilbert": hilbert}
