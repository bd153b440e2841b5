"""Python forms of the gram functions, for where a table function or an Arrow function is wanted."""

from __future__ import annotations

from collections.abc import Iterator

import numpy as np
import pyarrow as pa
from pyspark.sql import SparkSession
from pyspark.sql import functions as F

from fuzzyplace.functions.minwise import PRIME, HashFamily, seeded
from fuzzyplace.functions.text import BACK, FRONT


def counted_grams(s: str, q: int = 2) -> list[str]:
    """The counted grams of a string, in order."""
    full, seen, out = FRONT * (q - 1) + s + BACK * (q - 1), {}, []
    for i in range(len(full) - q + 1):
        gram = full[i : i + q]
        seen[gram] = seen.get(gram, 0) + 1
        out.append(f"{gram}:{seen[gram]}")
    return out


class GramTable:
    """Rows (place, gram) of a string; no rows for NULL."""

    def eval(self, s: str, q: int) -> Iterator[tuple[int, str]]:
        if s is not None:
            yield from enumerate(counted_grams(s, q))


def register_gram_table(spark: SparkSession, name: str = "gram_table") -> str:
    """The table function ``gram_table(string, q)`` in a session."""
    spark.udtf.register(name, F.udtf(GramTable, returnType="place int, gram string"))
    return name


def arrow_signature(family: HashFamily, q: int = 2):
    """An Arrow function from strings to signatures, with the values of the built-in form; for strings too long for its plans."""
    rows = np.array([(r + (0,) * (2 - len(r)))[:2] for r in family.rows], np.int64) if family.degree == 1 else None
    if rows is None:
        raise ValueError("the Arrow form has hash families of degree 1")

    @F.arrow_udf("array<bigint>")
    def signature(strings: pa.Array) -> pa.Array:
        out = []
        for s in strings.to_pylist():
            x = np.array([seeded(g) % PRIME for g in counted_grams(s, q)], np.int64) if s is not None else np.zeros(0, np.int64)
            out.append(((rows[:, :1] * x + rows[:, 1:]) % PRIME).min(axis=1).tolist() if len(x) else None)
        return pa.array(out, pa.list_(pa.int64()))

    return signature
