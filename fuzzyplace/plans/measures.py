"""Cost and accuracy measures over plan runs, answers and index tables."""

from __future__ import annotations

import time
from collections.abc import Callable

from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from fuzzyplace.operators.planar import PlanRun
from fuzzyplace.operators.tree import PAGE, Tree
from fuzzyplace.sources.storage import file_bytes

KEY = ["qid", "pid"]


def node_reads(run: PlanRun, queries: DataFrame, pages: int = 1) -> DataFrame:
    """(qid, reads): nodes read times their pages; queries that read nothing beyond the root have zero."""
    counts = run.reads.groupBy("qid").agg((F.count(F.lit(1)) * pages).alias("reads"))
    return queries.select("qid").join(counts, "qid", "left").na.fill(0, ["reads"])


def candidate_counts(run: PlanRun) -> DataFrame:
    """(stage, rows) of every stage of a run, the answer last."""
    out = None
    for name, frame in [*run.stages.items(), ("answer", run.answer)]:
        row = frame.agg(F.lit(name).alias("stage"), F.count(F.lit(1)).alias("rows"))
        out = row if out is None else out.unionByName(row)
    return out


def recall(got: DataFrame, truth: DataFrame) -> DataFrame:
    """(qid, recall) for the queries that have answers."""
    hit = truth.select(KEY).distinct().join(got.select(KEY).distinct().withColumn("hit", F.lit(1)), KEY, "left")
    return hit.groupBy("qid").agg((F.count("hit") / F.count(F.lit(1))).alias("recall"))


def precision(got: DataFrame, truth: DataFrame) -> float:
    """Share of the answers that are right; 1 if there are none."""
    total = got.select(KEY).distinct().count()
    wrong = got.select(KEY).distinct().join(truth.select(KEY), KEY, "left_anti").count()
    return 1 - wrong / total if total else 1.0


def index_size(tree: Tree, ell: int = 0, plain: Tree | None = None) -> DataFrame:
    """(nodes, page_bytes, signature_bytes, file_bytes, ratio): nodes, their bytes under the page model and in files.

    ``ratio`` is that of the page model to ``plain``, the tree without signatures, NULL if none is given.
    """
    spark = tree.nodes.sparkSession
    nodes = tree.nodes.count()
    base = plain.nodes.count() if plain else None
    row = (nodes, nodes * PAGE, nodes * 4 * ell, file_bytes(tree.nodes), nodes / base if base else None)
    return spark.createDataFrame([row], "nodes long, page_bytes long, signature_bytes long, file_bytes long, ratio double")


def edit_calls(run: PlanRun) -> int:
    """Rows on which the edit distance is computed."""
    return run.stages["edit_calls"].count()


def relative_error(estimates: DataFrame, truth: DataFrame) -> DataFrame:
    """(qid, error): |estimate - truth| / truth, NULL where the true answer is empty."""
    return estimates.join(truth, "qid").select("qid", F.try_divide(F.abs(F.col("estimate") - F.col("answers")), F.col("answers")).alias("error"))


def estimator_size(sketch: DataFrame, ell: int) -> DataFrame:
    """(grams, bytes): distinct grams per bucket, each with its text and 4 bytes per signature value."""
    return sketch.agg(F.count(F.lit(1)).alias("grams"), F.sum(F.octet_length("gram") + 4 * ell).alias("bytes"))


def bound_gap(bounded: DataFrame) -> DataFrame:
    """(gap, decided): mean width of the distance bounds, and the share that they decide alone.

    Of a road plan's ``verdicts``, which still has the rows that the lower bound puts out.
    """
    return bounded.agg(F.avg(F.col("d_hi") - F.col("d_lo")).alias("gap"), F.avg((F.col("verdict") != "unsure").cast("int")).alias("decided"))


def sketch_error(nodes: DataFrame) -> DataFrame:
    """Error of the intersection estimate over (estimated, exact, bound) rows: signed mean, wrong prunes, missed prunes, undefined."""
    pruned, should = F.col("estimated") < F.col("bound"), F.col("exact") < F.col("bound")
    share = lambda c: F.avg(F.coalesce(c, F.lit(False)).cast("int"))
    return nodes.agg(F.avg(F.col("estimated") - F.col("exact")).alias("signed_error"), share(pruned & ~should).alias("wrong_prunes"), share(should & ~pruned).alias("missed_prunes"), F.avg(F.col("estimated").isNull().cast("int")).alias("undefined"))


def timed(fn: Callable[[], DataFrame]) -> float:
    """Seconds to run a frame to its end, into no sink."""
    start = time.perf_counter()
    fn().write.format("noop").mode("overwrite").save()
    return time.perf_counter() - start
