"""Optimal length buckets and token-budget batches.

The global histogram of aligned lengths (at most budget / align entries, whatever the number of
documents) goes to the driver, where dynamic programming picks the bucket boundaries with the
least padding. With prefix counts C and sums S the cost of a bucket (i, j] is
len_j * (C_j - C_i) - (S_j - S_i); for a fixed number of buckets the best i for each j minimises a
line in len_j, so a lower hull of lines gives each layer in linear time. The result is exact.

Batches form inside each bucket: budget // boundary documents each. Documents are ranked in
their bucket without a global sort: hash shards are counted, counts are summed up to offsets, and
rows are numbered inside their shard only. So every batch of a bucket is full but its last.

Lengths are UTF-8 bytes plus one end mark (byte-level tokens) unless a length column is named.
Documents beyond the budget are batches of their own, at their own aligned length.

Cases: null and empty texts have length 1; repeated rows take a slot each; an empty table gives no
rows; null ids take part like any other id.
"""

from __future__ import annotations

from collections import deque

from pyspark.sql import Column, DataFrame, Window
from pyspark.sql import functions as F

from fuzzyplace.llm.common import stored

BUDGET = 65_536
BUCKETS = 16
ALIGN = 8
#: Rows aimed at in a ranking shard, and the most shards (which bounds the offset table).
SHARD_ROWS = 1024
MOST_SHARDS = 65_536


def optimal_boundaries(lengths: list[int], counts: list[int], buckets: int) -> list[int]:
    """Upper bounds, ascending, of at most ``buckets`` buckets that minimise the total padding.

    ``lengths`` are distinct and ascending; the last bound is the largest length.
    """
    n = len(lengths)
    if n <= buckets:
        return list(lengths)
    below, total = [0], [0]
    for length, count in zip(lengths, counts, strict=True):
        below.append(below[-1] + count)
        total.append(total[-1] + length * count)
    # Whole numbers of any size, so the costs stay exact; None is out of reach.
    best: list[int | None] = [0] + [None] * n
    choices = []
    for _ in range(buckets):
        # lines: value at x is icpt - below_i * x, with below_i ascending, asked at ascending x
        hull: deque[tuple[int, int, int]] = deque()
        layer, chosen = [None] * (n + 1), [0] * (n + 1)
        for j in range(1, n + 1):
            i = j - 1
            if best[i] is not None:
                slope, icpt = -below[i], best[i] + total[i]
                while len(hull) > 1:
                    (s1, c1, _), (s2, c2, _) = hull[-2], hull[-1]
                    if (icpt - c1) * (s1 - s2) <= (c2 - c1) * (s1 - slope):
                        hull.pop()
                    else:
                        break
                hull.append((slope, icpt, i))
            x = lengths[j - 1]
            while len(hull) > 1 and hull[0][0] * x + hull[0][1] >= hull[1][0] * x + hull[1][1]:
                hull.popleft()
            if hull:
                slope, icpt, i = hull[0]
                layer[j], chosen[j] = slope * x + icpt + x * below[j] - total[j], i
        best = layer
        choices.append(chosen)
    bounds, j = [], n
    for chosen in reversed(choices):
        if j:
            bounds.append(lengths[j - 1])
            j = chosen[j]
    return bounds[::-1]


def byte_length(text: Column) -> Column:
    """Byte-level tokens of a text: its UTF-8 bytes and an end mark."""
    return (F.octet_length(F.coalesce(text, F.lit(""))) + 1).cast("long")


def pack(docs: DataFrame, id_col: str = "doc_id", text_col: str = "text", length_col: str | None = None, budget: int = BUDGET, buckets: int = BUCKETS, align: int = ALIGN) -> DataFrame:
    """(id, n_tokens, bucket, bucket_len, batch, slot) for every document.

    ``bucket`` counts from 0 by length, -1 for documents beyond the budget; a batch is named by
    bucket and ``batch``; ``slot`` is the place in it.
    """
    length = byte_length(F.col(text_col)) if length_col is None else F.greatest(F.coalesce(F.col(length_col).cast("long"), F.lit(1)), F.lit(1))
    # The table keeps a number for each row, by which rows are dealt and equal ones told apart.
    sized = stored(docs.select(F.monotonically_increasing_id().alias("row"), F.col(id_col).alias("id"), length.alias("n_tokens")), "lengths")
    aligned = (F.ceil(F.col("n_tokens") / align) * align).cast("long")
    sized = sized.withColumn("aligned", aligned)
    histogram = sized.groupBy(F.least("aligned", F.lit(budget - budget % align + align)).alias("aligned")).count().orderBy("aligned").collect()
    inside = [r for r in histogram if r["aligned"] <= budget]
    bounds = optimal_boundaries([r["aligned"] for r in inside], [r["count"] for r in inside], buckets)
    rows = sum(r["count"] for r in histogram)
    shards = min(MOST_SHARDS, max(1, -(-rows // SHARD_ROWS)))

    above = sum(((F.col("aligned") > b).cast("int") for b in bounds), F.lit(0))
    solo = F.col("aligned") > budget
    # Outside the buckets each document is as wide as it is; the bounds are a literal of at most `buckets` values.
    bound = F.element_at(F.array(*[F.lit(b).cast("long") for b in bounds] or [F.lit(0).cast("long")]), F.least(F.col("bucket") + 1, F.lit(max(1, len(bounds)))))
    dealt = sized.select("row", "id", "n_tokens", "aligned", F.when(solo, -1).otherwise(above).alias("bucket"), F.pmod(F.xxhash64("row"), F.lit(shards)).alias("shard"))
    counts = dealt.groupBy("bucket", "shard").agg(F.count(F.lit(1)).alias("held"))
    before = Window.partitionBy("bucket").orderBy("shard").rowsBetween(Window.unboundedPreceding, -1)
    offsets = counts.select("bucket", "shard", F.coalesce(F.sum("held").over(before), F.lit(0)).alias("offset"))
    ranked = dealt.withColumn("rank", F.row_number().over(Window.partitionBy("bucket", "shard").orderBy("id", "n_tokens", "row")) - 1)
    placed = ranked.join(offsets, ["bucket", "shard"]).withColumn("rank", F.col("rank") + F.col("offset"))
    placed = placed.withColumn("bucket_len", F.when(F.col("bucket") < 0, F.col("aligned")).otherwise(bound))
    room = F.greatest(F.floor(F.lit(budget) / F.col("bucket_len")), F.lit(1)).cast("long")
    return placed.select(F.col("id").alias(id_col), "n_tokens", "bucket", "bucket_len", F.floor(F.col("rank") / room).alias("batch"), F.pmod(F.col("rank"), room).cast("int").alias("slot"))


def padding(packed: DataFrame) -> DataFrame:
    """Per bucket: documents, batches, tokens, padded tokens."""
    return packed.groupBy("bucket").agg(
        F.count(F.lit(1)).alias("documents"), F.countDistinct("batch").alias("batches"), F.sum("n_tokens").alias("tokens"), F.sum(F.col("bucket_len") - F.col("n_tokens")).alias("padding")
    )
