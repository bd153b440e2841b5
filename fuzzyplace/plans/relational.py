"""Joins in time and by grid cells around the search plans: as-of, interval and bucketised range joins."""

from __future__ import annotations

from pyspark.sql import Column, DataFrame, Window
from pyspark.sql import functions as F

from fuzzyplace.operators.planar import in_box
from fuzzyplace.operators.tree import strings_of
from fuzzyplace.functions import text


def asof_join(left: DataFrame, right: DataFrame, by: str, at: str, order: str) -> DataFrame:
    """Each left row with the last right row of its key at or before its time, as a struct ``last``; NULL if there is none.

    Both sides are sorted together once per key, so a key's rows are never paired. ``order`` breaks ties of the right
    side's times.
    """
    payload = F.struct(*[F.col(c) for c in right.columns])
    both = left.select(*[F.col(c).alias(f"l_{c}") for c in left.columns], F.col(by).alias("_by"), F.col(at).alias("_at"), F.lit(1).alias("_side"), F.lit(None).cast(right.schema[order].dataType).alias("_order"), F.lit(None).cast(right.select(payload.alias("p")).schema["p"].dataType).alias("_last"))
    other = right.select(F.col(by).alias("_by"), F.col(at).alias("_at"), F.lit(0).alias("_side"), F.col(order).alias("_order"), payload.alias("_last"))
    merged = both.unionByName(other, allowMissingColumns=True)
    window = Window.partitionBy("_by").orderBy("_at", "_side", "_order").rowsBetween(Window.unboundedPreceding, Window.currentRow)
    found = merged.withColumn("last", F.last("_last", ignorenulls=True).over(window)).where("_side = 1")
    return found.select(*[F.col(f"l_{c}").alias(c) for c in left.columns], "last")


def interval_join(points: DataFrame, periods: DataFrame, at: str, start: str, end: str, bin_seconds: int = 3600) -> DataFrame:
    """Points with the periods [start, end) that they fall in: periods go to all bins of time that they touch, and meet points by bin."""
    number = lambda c: F.floor(F.unix_timestamp(c.cast("timestamp")) / bin_seconds)
    spread = periods.where(F.col(start) < F.col(end)).withColumn("_bin", F.explode(F.sequence(number(F.col(start)), number(F.col(end)))))
    return points.withColumn("_bin", number(F.col(at))).join(spread, "_bin").where((F.col(at) >= F.col(start)) & (F.col(at) < F.col(end))).drop("_bin")


def box_by_grid(points: DataFrame, queries: DataFrame, cell: float = 250.0) -> DataFrame:
    """(qid, pid, txt, edits): box queries as a bucketised range join, for batches too large to be sent whole.

    Boxes go to all grid cells that they touch and meet the points of each cell by its number.
    """
    number = lambda c: F.floor(c / cell)
    spread = queries.where("x_lo <= x_hi and y_lo <= y_hi")
    for a in ("x", "y"):
        spread = spread.withColumn(f"_{a}", F.explode(F.sequence(number(F.col(f"{a}_lo")), number(F.col(f"{a}_hi")))))
    placed = strings_of(points).withColumns({"_x": number(F.col("x")), "_y": number(F.col("y"))})
    met = placed.join(spread, ["_x", "_y"]).where(in_box(["x", "y"])).withColumn("edits", text.banded_edits(F.col("txt"), F.col("pattern"), F.col("tau")))
    return met.where("edits >= 0").select("qid", "pid", "txt", "edits").distinct()


def totals(frame: DataFrame, keys: list[str], sets: list[list[str]], value: Column) -> DataFrame:
    """Aggregates over chosen sets of keys; keys outside a set are NULL, ``grouped`` numbers the set as the engine does."""
    return frame.groupingSets([[F.col(k) for k in some] for some in sets], *[F.col(k) for k in keys]).agg(value, F.grouping_id().alias("grouped"))
