"""String filter index: per cell, strings by length, and the inverted lists of their grams."""

from __future__ import annotations

from dataclasses import dataclass

from pyspark.sql import DataFrame, Window
from pyspark.sql import functions as F

from fuzzyplace.functions import text
from fuzzyplace.sources.storage import stored


@dataclass
class FilterIndex:
    """``strings`` (cell, txt, len): each distinct string of a cell; ``lists`` (cell, len, gram, txt, rarity)."""

    strings: DataFrame
    lists: DataFrame
    q: int


def build_filter_index(points: DataFrame, cell: str | None = None, q: int = 2) -> FilterIndex:
    """Index the distinct strings of each cell (one cell for all without a cell column)."""
    where = F.col(cell).cast("long") if cell else F.lit(0).cast("long")
    strings = stored(points.where("txt is not null").select(where.alias("cell"), "txt").distinct().withColumn("len", F.length("txt")), "strings")
    lists = strings.select("cell", "len", F.explode(text.qgrams(F.col("txt"), q)).alias("gram"), "txt")
    # Rarity of a gram is counted over all cells; hot grams are pre-aggregated where they are read.
    rarity = lists.groupBy("gram").agg(F.count(F.lit(1)).alias("rarity"))
    return FilterIndex(strings, stored(lists.join(rarity, "gram"), "lists"), q)


def filter_candidates(index: FilterIndex, queries: DataFrame, cells: DataFrame | None = None, mode: str = "count") -> DataFrame:
    """(qid, cell, txt, pattern, tau): a superset of the strings within tau edits of each pattern.

    ``count`` merges the inverted lists and asks for the gram bound; ``prefix`` looks up only the
    rarest grams of a pattern, one of which every match must have; ``none`` takes all strings. Where
    the bound is 0 or less only the length filter applies. ``cells`` (qid, cell) restricts the
    cells that a query looks at.
    """
    q = index.q
    asked = queries.select("qid", "pattern", "tau", F.length("pattern").alias("plen"))

    def within(frame: DataFrame) -> DataFrame:
        return frame if cells is None else frame.join(cells.select("qid", "cell"), ["qid", "cell"], "left_semi")

    out = ["qid", "cell", "txt", "pattern", "tau"]
    every = within(index.strings.join(F.broadcast(asked), F.col("len").between(F.col("plen") - F.col("tau"), F.col("plen") + F.col("tau"))))
    if mode == "none":
        return within(index.strings.join(F.broadcast(asked))).select(out)
    # The bound grows with the longer of the two lengths; the pattern's own is its least value.
    free = F.col("plen") - 1 - (F.col("tau") - 1) * q <= 0
    grams = asked.where(~free).select("qid", "pattern", "tau", "plen", F.explode(text.qgrams(F.col("pattern"), q)).alias("gram"))
    if mode == "prefix":
        known = index.lists.select("gram", "rarity").distinct()
        ranked = grams.join(known, "gram", "left").withColumn("place", F.row_number().over(Window.partitionBy("qid").orderBy(F.coalesce("rarity", F.lit(0)), "gram")))
        need = F.col("plen") - 1 - (F.col("tau") - 1) * q
        grams = ranked.where(F.col("place") <= F.col("plen") + q - 1 - need + 1).select("qid", "pattern", "tau", "plen", "gram")
    hits = within(index.lists.join(grams, "gram").where(text.passes_length_filter(F.col("len"), F.col("plen"), F.col("tau"))))
    merged = hits.groupBy("qid", "cell", "txt", "len", "pattern", "tau", "plen").agg(F.count(F.lit(1)).alias("shared"))
    if mode == "count":
        merged = merged.where(F.col("shared") >= text.min_shared_grams(F.col("len"), F.col("plen"), F.col("tau"), q))
    return merged.select(out).unionByName(every.where(free).select(out))


def matching_strings(index: FilterIndex, queries: DataFrame, cells: DataFrame | None = None, mode: str = "count") -> DataFrame:
    """(qid, cell, txt, edits): the candidates that are within tau edits."""
    found = filter_candidates(index, queries, cells, mode)
    near = text.within_edits(F.col("txt"), F.col("pattern"), F.col("tau"))
    return found.where(near).select("qid", "cell", "txt", F.levenshtein("txt", "pattern").alias("edits"))
