"""The scalar primitives as SQL functions, without Python behind them."""

from __future__ import annotations

from pyspark.sql import SparkSession

#: Name and definition of each function.
DEFINITIONS = {
    "within_edits": "(a STRING, b STRING, tau INT) RETURNS BOOLEAN RETURN abs(length(a) - length(b)) <= tau AND levenshtein(a, b) <= tau",
    "min_shared_grams": "(len_a INT, len_b INT, tau INT, q INT) RETURNS INT RETURN greatest(len_a, len_b) - 1 - (tau - 1) * q",
    "passes_length_filter": "(len_a INT, len_b INT, tau INT) RETURNS BOOLEAN RETURN abs(len_a - len_b) <= tau",
    "gram_hash": "(gram STRING) RETURNS BIGINT RETURN CAST(conv(substring(md5(gram), 1, 8), 16, 10) AS BIGINT) % 2147483647",
    "est_intersection": """(nq INT, s_u ARRAY<BIGINT>, s_q ARRAY<BIGINT>) RETURNS DOUBLE RETURN try_divide(
        CAST(nq * size(filter(zip_with(s_u, s_q, (u, q) -> u = q), f -> f)) AS DOUBLE), size(filter(zip_with(s_u, s_q, (u, q) -> q <= u), f -> f)))""",
    "boxes_meet": "(a_lo DOUBLE, a_hi DOUBLE, b_lo DOUBLE, b_hi DOUBLE) RETURNS BOOLEAN RETURN a_lo <= b_hi AND b_lo <= a_hi",
}


def register(spark: SparkSession) -> list[str]:
    """Create the functions in a session; their names."""
    for name, rest in DEFINITIONS.items():
        spark.sql(f"CREATE OR REPLACE TEMPORARY FUNCTION {name}{rest}")
    return list(DEFINITIONS)
