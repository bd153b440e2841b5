"""Exact top-k inner-product search with MaxScore over sharded postings.

A shard turns its rows into postings: for every dimension the rows that have a weight there, in
order, with their signed weights. A query's term is a dimension; its score bound is the most that the
dimension adds to any row of the shard, 0 at least. Terms are ordered by bound. The longest tail whose bounds
together stay below the threshold (the k-th best score so far) is non-essential: a row that stands in
non-essential lists alone cannot enter. Essential postings are traversed and summed up by row; the rows
they touch are looked up in the other lists, list by list, as long as their sum and the bound of the lists
to come are competitive.

Rows are packed into shards, queries into blocks. A task takes a group of shards one after another
and carries each query's best rows, and so its threshold, from shard to shard; the first rows of
the first shard are searched whole to begin with. Query blocks of a checked size are broadcast, so shards do
not move once for each block; beyond it a block and a group of shards meet by a join on both. The tasks' k best
per query are merged.

Cases: vectors null, empty, or with null or non-finite components take no part; vectors of
different lengths never meet; fewer than k candidates give all; ties go to the smaller id, so rows that may
tie with the threshold stay competitive; all rows of the query's id are its own and no candidates; rows
that repeat an id are else candidates each, and each a query of its own with ranks of its own; null
ids take no part; extra columns are not read. Ids are whole numbers.
"""

from __future__ import annotations

from collections.abc import Iterator
from dataclasses import dataclass

import numpy as np
import pyarrow as pa
from pyspark.sql import DataFrame, Window
from pyspark.sql import functions as F

from fuzzyplace.llm.common import bounded_batches, freed, stored

#: Queries in a block, rows in a shard, and shards in a group.
QUERY_BLOCK = 512
SHARD_ROWS = 4096
GROUP_SHARDS = 16
#: Rows searched whole for a first threshold.
SEED_ROWS = 512
#: Bytes of query vectors that are broadcast.
BROADCAST_BYTES = 32_000_000
SCALE = 256


def _clean(vectors: DataFrame, id_col: str, vec_col: str, scale: int) -> DataFrame:
    """(vec_id, v array<double>) of the rows that take part, components floored after scaling."""
    v = F.col("_v")
    whole = v.isNotNull() & F.forall(v, lambda x: x.isNotNull() & ~F.isnan(x) & (F.abs(x) < F.lit(float("inf"))))
    return (
        vectors.select(F.col(id_col).cast("long").alias("vec_id"), F.col(vec_col).cast("array<double>").alias("_v"))
        .where(whole & F.col("vec_id").isNotNull() & (F.size("_v") > 0))
        .select("vec_id", F.transform("_v", lambda x: F.floor(x * F.lit(float(scale))).cast("double")).alias("v"))
    )


def _pack(rows: DataFrame, size: int) -> DataFrame:
    """Rows in blocks of at most ``size``: (part, ids binary, mat binary, dims)."""
    schema = "ids binary, mat binary, dims int"
    arrow = pa.schema([("ids", pa.binary()), ("mat", pa.binary()), ("dims", pa.int32())])

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        for batch in batches:
            for start in range(0, batch.num_rows, size):
                part = batch.slice(start, size)
                ids = part.column(0).to_numpy(zero_copy_only=False)
                column = part.column(1)
                lengths = np.diff(column.offsets.to_numpy())
                flat = column.flatten().to_numpy(zero_copy_only=False)
                at = np.r_[0, np.cumsum(lengths)]
                for dims in np.unique(lengths):
                    rows = np.flatnonzero(lengths == dims)
                    mat = np.stack([flat[at[r] : at[r + 1]] for r in rows]) if len(np.unique(lengths)) > 1 else flat.reshape(len(rows), -1)
                    yield pa.RecordBatch.from_arrays([pa.array([ids[rows].astype("<i8").tobytes()]), pa.array([mat.astype("<f8").tobytes()]), pa.array([int(dims)], pa.int32())], schema=arrow)

    return rows.mapInArrow(run, schema)


@dataclass
class Postings:
    """The lists of a shard: list d is ``rows[at[d]:at[d + 1]]`` with the weights at the same places."""

    ids: np.ndarray
    at: np.ndarray
    rows: np.ndarray
    weights: np.ndarray
    high: np.ndarray
    low: np.ndarray

    @classmethod
    def of(cls, ids: np.ndarray, mat: np.ndarray) -> Postings:
        by_term = np.ascontiguousarray(mat.T)
        term, rows = np.nonzero(by_term)
        at = np.searchsorted(term, np.arange(len(by_term) + 1))
        return cls(ids, at, rows, by_term[term, rows], np.maximum(by_term.max(axis=1), 0), np.minimum(by_term.min(axis=1), 0))

    def weights_of(self, term: int, wanted: np.ndarray) -> np.ndarray:
        """The weights of some rows in one list, 0 where they are not in it."""
        a, b = self.at[term], self.at[term + 1]
        if b - a == len(self.ids):
            return self.weights[a + wanted]
        place = np.searchsorted(self.rows[a:b], wanted)
        held = np.minimum(place, max(b - a - 1, 0))
        found = (self.rows[a + held] == wanted) if b > a else np.zeros(len(wanted), bool)
        return np.where(found, self.weights[a + held] if b > a else 0.0, 0.0)


def maxscore(shard: Postings, q: np.ndarray, own: int, k: int, theta: float = -np.inf) -> tuple[np.ndarray, np.ndarray, int]:
    """Ids and scores of the k best rows of a shard that reach the threshold, and the postings traversed or looked up."""
    bound = np.maximum(q * shard.high, q * shard.low)
    order = np.argsort(-bound, kind="stable")
    tail = np.r_[np.cumsum(bound[order][::-1])[::-1], 0.0]  # what the terms from here on can add
    # Terms from `cut` on are non-essential: together they stay below the threshold.
    cut = int(np.searchsorted(-tail, -theta, side="right"))
    essential = order[:cut] if cut < len(order) else order
    spans = [slice(shard.at[t], shard.at[t + 1]) for t in essential]
    rows = np.concatenate([shard.rows[s] for s in spans]) if spans else np.zeros(0, np.int64)
    parts = np.concatenate([shard.weights[s] * q[t] for s, t in zip(spans, essential, strict=True)]) if spans else np.zeros(0)
    score = np.bincount(rows, parts, len(shard.ids))
    touched, at = len(rows), len(essential)
    if at == len(order):
        alive = np.flatnonzero((shard.ids != own) & (score >= theta))
    else:
        seen = np.zeros(len(shard.ids), bool)
        seen[rows] = True
        alive = np.flatnonzero(seen & (shard.ids != own) & (score + tail[at] >= theta))
    score = score[alive]
    for place in range(at, len(order)):
        if not len(alive):
            break
        term = order[place]
        score = score + shard.weights_of(term, alive) * q[term]
        touched += len(alive)
        keep = score + tail[place + 1] >= theta
        if not keep.all():
            alive, score = alive[keep], score[keep]
    if len(alive) > k:
        least = np.partition(score, len(score) - k)[len(score) - k]
        keep = score >= least
        alive, score = alive[keep], score[keep]
    best = np.lexsort((shard.ids[alive], -score))[:k]
    return shard.ids[alive][best], score[best], touched


class Search:
    """The best rows so far of the queries of a block, over the shards that it has met."""

    def __init__(self, slot: int, ids: np.ndarray, mat: np.ndarray, k: int) -> None:
        self.slot, self.ids, self.mat, self.k = slot, ids, mat, k
        self.found: list[tuple[np.ndarray, np.ndarray]] = [(np.zeros(0, np.int64), np.zeros(0))] * len(ids)

    def meet(self, shard: Postings) -> None:
        for i, (own, q) in enumerate(zip(self.ids, self.mat, strict=True)):
            ids, scores = self.found[i]
            got, fresh, _ = maxscore(shard, q, own, self.k, scores[-1] if len(scores) == self.k else -np.inf)
            if len(got):
                ids, scores = np.concatenate([ids, got]), np.concatenate([scores, fresh])
                best = np.lexsort((ids, -scores))[: self.k]
                self.found[i] = ids[best], scores[best]

    def result(self) -> pa.RecordBatch:
        counts = [len(ids) for ids, _ in self.found]
        columns = [np.repeat(self.slot * QUERY_BLOCK + np.arange(len(self.ids)), counts), np.repeat(self.ids, counts), np.concatenate([f[0] for f in self.found]), np.concatenate([f[1] for f in self.found])]
        return pa.RecordBatch.from_arrays([pa.array(c.astype(np.int64)) for c in columns], names=["query_row", "query_id", "vec_id", "score"])


FOUND = "query_row long, query_id long, vec_id long, score long"


def _matrix(ids: bytes, mat: bytes) -> tuple[np.ndarray, np.ndarray]:
    held = np.frombuffer(ids, "<i8")
    return held, np.frombuffer(mat, "<f8").reshape(len(held), -1)


def _shards(ids: np.ndarray, mat: np.ndarray, first: bool) -> Iterator[Postings]:
    cuts = [0, SEED_ROWS, len(ids)] if first and len(ids) > 2 * SEED_ROWS else [0, len(ids)]
    for a, b in zip(cuts, cuts[1:]):
        yield Postings.of(ids[a:b], mat[a:b])


def _with_blocks(blocks, k: int):
    """Search of all query blocks (slot, dims, ids, mat) in the shards of a partition."""

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        searches: dict[int, list[Search]] = {}
        for batch in batches:
            for dims, ids, mat in zip(*(batch.column(c).to_pylist() for c in ("dims", "ids", "mat")), strict=True):
                first = dims not in searches
                if first:
                    searches[dims] = [Search(b["slot"], *_matrix(b["q_ids"], b["q_mat"]), k) for b in blocks.value if b["q_dims"] == dims]
                for shard in _shards(*_matrix(ids, mat), first):
                    for search in searches[dims]:
                        search.meet(shard)
        for search in (s for held in searches.values() for s in held):
            yield search.result()
        freed()

    return run


def _joined(k: int):
    """The same where every row brings a shard and a block."""

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        searches: dict[int, Search] = {}
        for batch in batches:
            for row in batch.to_pylist():
                first = row["slot"] not in searches
                if first:
                    searches[row["slot"]] = Search(row["slot"], *_matrix(row["q_ids"], row["q_mat"]), k)
                for shard in _shards(*_matrix(row["ids"], row["mat"]), first):
                    searches[row["slot"]].meet(shard)
        for search in searches.values():
            yield search.result()
        freed()

    return run


def top_k(vectors: DataFrame, queries: DataFrame, k: int = 5, id_col: str = "vec_id", vec_col: str = "embedding", scale: int = SCALE, shard_rows: int = SHARD_ROWS) -> DataFrame:
    """The k highest integer inner products of each query: (query_id, rank, vec_id, score).

    ``queries`` has the columns of ``vectors``.
    """
    spark = vectors.sparkSession
    bounded_batches(spark)
    wanted = _clean(queries, id_col, vec_col, scale)
    asked = wanted.agg(F.count(F.lit(1)).alias("n"), F.sum(F.size("v") * 8).alias("bytes")).first()
    blocks = _pack(wanted.repartition(max(1, -(-asked["n"] // QUERY_BLOCK))), QUERY_BLOCK)
    # A written table keeps the number of each block.
    blocks = stored(blocks.select(F.monotonically_increasing_id().alias("slot"), F.col("ids").alias("q_ids"), F.col("mat").alias("q_mat"), F.col("dims").alias("q_dims")), "queries")
    rows = _clean(vectors, id_col, vec_col, scale)
    shards = -(-vectors.count() // shard_rows)
    groups = max(1, -(-shards // GROUP_SHARDS), min(shards, 2 * spark.sparkContext.defaultParallelism))
    # Shards are cut from evenly dealt rows, so that as many are full as can be.
    packed = _pack(rows.repartition(groups), shard_rows)
    if (asked["bytes"] or 0) <= BROADCAST_BYTES:
        found = packed.mapInArrow(_with_blocks(spark.sparkContext.broadcast(blocks.collect()), k), FOUND)
    else:
        grouped = packed.withColumn("group", F.spark_partition_id()).join(F.broadcast(blocks.select("slot", F.col("q_dims").alias("dims"))), "dims")
        held = blocks.withColumn("group", F.explode(F.sequence(F.lit(0), F.lit(groups - 1)))).withColumnRenamed("q_dims", "dims")
        found = grouped.join(held, ["slot", "group", "dims"]).select("slot", "q_ids", "q_mat", "ids", "mat").mapInArrow(_joined(k), FOUND)
    # Merge: k rows a query and task, pre-ranked where they were made.
    order = Window.partitionBy("query_row", "query_id").orderBy(F.desc("score"), "vec_id")
    return found.withColumn("rank", F.row_number().over(order)).where(F.col("rank") <= k).select("query_id", "rank", "vec_id", "score")
