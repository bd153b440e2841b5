"""Min-wise signatures of gram sets, and the estimates drawn from them.

Values are below 2**31 - 1, so products in the hash polynomials stay below 2**62. The family is
seeded by MD5, which other engines can repeat.
"""

from __future__ import annotations

import hashlib
from dataclasses import dataclass, field

from pyspark.sql import Column
from pyspark.sql import functions as F

PRIME = 2**31 - 1


def seeded(s: str) -> int:
    """The integer value of the first 8 hexadecimal digits of a string's MD5."""
    return int(hashlib.md5(s.encode()).hexdigest()[:8], 16)


def md5_number(s: Column) -> Column:
    """The same value for a column."""
    return F.conv(F.substring(F.md5(s), 1, 8), 16, 10).cast("long")


def gram_hash(gram: Column) -> Column:
    """A gram's fingerprint below the prime."""
    return md5_number(gram) % PRIME


@dataclass(frozen=True)
class HashFamily:
    """``ell`` polynomials modulo a prime; degree 1 gives a*x + b."""

    ell: int = 50
    degree: int = 1
    salt: str = ""
    rows: tuple[tuple[int, ...], ...] = field(init=False, default=())

    def __post_init__(self) -> None:
        rows = []
        for i in range(self.ell):
            higher = [1 + seeded(f"a{self.salt}{i}" if k == 1 else f"a{k}:{self.salt}{i}") % (PRIME - 1) for k in range(self.degree, 0, -1)]
            rows.append((*higher, seeded(f"b{self.salt}{i}") % PRIME))
        object.__setattr__(self, "rows", tuple(rows))

    def apply(self, x: Column, i: int) -> Column:
        """The i-th function at x."""
        first, *rest = self.rows[i]
        value = F.lit(first).cast("long")
        for c in rest:
            value = (value * x + F.lit(c).cast("long")) % PRIME
        return value

    def value(self, x: int, i: int) -> int:
        first, *rest = self.rows[i]
        out = first
        for c in rest:
            out = (out * x + c) % PRIME
        return out


def minwise(hashes: Column, family: HashFamily) -> Column:
    """The signature of an array of fingerprints, NULL of none (for single rows; nodes aggregate instead).

    One pass over the fingerprints keeps the least values of all slots, so each is computed once.
    """
    rows = F.array(*[F.array(*[F.lit(c).cast("long") for c in row]) for row in family.rows])
    value = lambda r, x: F.aggregate(F.slice(r, 2, family.degree), r[0], lambda v, c: (v * x + c) % PRIME)
    start = F.array_repeat(F.lit(PRIME).cast("long"), family.ell)
    return F.when(F.size(hashes) > 0, F.aggregate(hashes, start, lambda least, x: F.zip_with(least, rows, lambda m, r: F.least(m, value(r, x)))))


def slot_values(hashes: Column, family: HashFamily) -> Column:
    """Each fingerprint's values in all slots."""
    return F.transform(hashes, lambda x: F.array(*[family.apply(x, k) for k in range(family.ell)]))


def slot_minima(x: Column, family: HashFamily) -> list[Column]:
    """One minimum aggregate per slot, to sign the set of a group's fingerprints."""
    return [F.min(family.apply(x, k)).alias(f"s{k}") for k in range(family.ell)]


def merged_minima(sig: Column, ell: int) -> list[Column]:
    """One minimum aggregate per slot, to sign the union of signed sets."""
    return [F.min(sig[k]).alias(f"s{k}") for k in range(ell)]


def as_signature(ell: int) -> Column:
    return F.array(*[F.col(f"s{k}") for k in range(ell)]).alias("sig")


def sig_union(a: Column, b: Column) -> Column:
    """Signature of the union of two sets: the smaller value in each slot."""
    return F.zip_with(a, b, lambda x, y: F.least(x, y))


def _count(flags: Column) -> Column:
    return F.aggregate(flags, F.lit(0), lambda n, f: n + f.cast("int"))


def resemblance(a: Column, b: Column) -> Column:
    """Exact resemblance of two sets."""
    return F.try_divide(F.size(F.array_intersect(a, b)).cast("double"), F.size(F.array_union(a, b)))


def est_resemblance(sa: Column, sb: Column) -> Column:
    """Share of slots in which two signatures agree."""
    return F.try_divide(_count(F.zip_with(sa, sb, lambda x, y: x == y)).cast("double"), F.size(sa))


def est_resemblance_k(*sigs: Column) -> Column:
    """Share of slots in which all signatures agree."""
    zipped = F.arrays_zip(*[s.alias(f"z{i}") for i, s in enumerate(sigs)])
    equal = F.transform(zipped, lambda z: F.array_min(F.array(*[z[f"z{i}"] for i in range(len(sigs))])) == F.array_max(F.array(*[z[f"z{i}"] for i in range(len(sigs))])))
    return F.try_divide(_count(equal).cast("double"), F.size(sigs[0]))


def est_union(nq: Column, s_u: Column, s_q: Column) -> Column:
    """Size of the union of a set and the query's, from the query's size: NULL if it holds no minimum."""
    won = _count(F.zip_with(s_u, s_q, lambda u, q: q <= u))
    return F.try_divide((nq * F.size(s_q)).cast("double"), won)


def est_intersection(nq: Column, s_u: Column, s_q: Column) -> Column:
    """Size of the intersection: the query's size by agreeing slots over slots that the query wins.

    NULL if the query wins no slot: then there is no evidence either way.
    """
    won = _count(F.zip_with(s_u, s_q, lambda u, q: q <= u))
    same = _count(F.zip_with(s_u, s_q, lambda u, q: q == u))
    return F.try_divide((nq * same).cast("double"), won)


def may_match(estimate: Column, bound: Column, undefined: str = "keep") -> Column:
    """Whether a node may hold a match: the estimate reaches the bound, or there is no bound.

    Without an estimate the node is kept, or pruned if ``undefined`` says so.
    """
    return (bound <= 0) | F.coalesce(estimate >= bound, F.lit(undefined == "keep"))


def surely_absent(hashes: Column, s_u: Column) -> Column:
    """How many of a query's grams a node cannot hold: those below its minimum in some slot.

    ``hashes`` has each gram's values in all slots. A gram that a node holds is no smaller than the node's minimum in
    any slot, so the count errs on the low side only. NULL without a signature.
    """
    slots = F.sequence(F.lit(0), F.size(s_u) - 1)
    return F.when(F.size(s_u) > 0, F.size(F.filter(hashes, lambda h: F.exists(slots, lambda i: h[i] < s_u[i]))))
