"""Jaccard self-join on word n-gram sets under several global token orders, and its components.

A document's set holds the 64-bit hashes of its distinct 5-word shingles. Equal sets are one class
from the start. A pair of classes is a candidate if it shares prefix tokens under each of several orders:

1. hash order: of each set the tokens with the smallest hashes, the filter's prefix and a slack
   share of the set more; two sets that link share not one but a known number of tokens there;
2. rarity order, inside that prefix: tokens by the number of classes that have them there (counted
   over all classes), rarest first; what two linking sets share makes them meet in the rarest
   tokens, so passages that many documents share come last and make no candidates;
3. two more hash orders over the whole sets, beside the filter's own prefix in the first one.

Postings of the second order bring classes together; the other orders' prefixes are compared for every pair that
comes together, and the filters intersected before anything is verified, by exact intersection of whole sets.

Every class first meets the class that it shares
most rare tokens with (its home). Where that links them, tokens all of whose classes hang on one
home need no further look. All other pairs meet in blocks: the classes of a family (homes
of homes) and a size band are dealt to blocks of bounded weight, two blocks meet if they share a rare token and their
bands can link, and a pair of blocks is filtered, then counted, by matrix products. A hot group of near copies is thus
never one task, nor a row per pair, and no partner is left out.

Components need only links that connect, so ``join_components`` skips pairs that are connected already.
``link_counts`` and ``all_links`` skip none: they count every hit of the block products.

Cases: null texts and texts without words have an empty set and link with nothing; fewer than five
words are one shingle of the whole sequence; ties, repeated rows and very long texts are ordinary; rows
that repeat an id with other texts are nodes of one id and so share its component.
"""

from __future__ import annotations

import hashlib
from collections.abc import Iterator

import numpy as np
import pyarrow as pa
from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from fuzzyplace.llm.common import map_batches, stored
from fuzzyplace.llm.components import components

WORDS = 5
#: The threshold in percent: 100 * shared >= PERCENT * united.
PERCENT = 80
#: Percent of a set by which the hash-order prefix is longer than it must be.
SLACK = 10
#: Tokens, with so many added for each set, that a block of sets may hold.
BLOCK_WEIGHT, SET_WEIGHT = 128_000, 600
#: Parts that a key of many classes is dealt to.
SALTS = 32
#: Doublings of the way from a class to the home under which it is dealt to blocks.
HOME_JUMPS = 3
#: Ids that may be broadcast (8 bytes each).
BROADCAST_IDS = 1_000_000
#: Bytes of text hashed in one vector step.
CHUNK = 1 << 20

_LOWER = bytes(range(65)) + bytes(range(97, 123)) + bytes(range(91, 256))
_SPACE = np.zeros(256, bool)
_SPACE[[9, 10, 11, 12, 13, 32]] = True
_BASE = 0x9E3779B97F4A7C15
_VALUES = np.random.default_rng(20_240_101).integers(0, 2**63, 256, dtype=np.uint64) * np.uint64(2) + np.uint64(1)
_POWERS: list[np.ndarray] = []


def _mix(x: np.ndarray) -> np.ndarray:
    """A bijective scrambling of 64-bit values."""
    x = (x ^ (x >> np.uint64(30))) * np.uint64(0xBF58476D1CE4E5B9)
    x = (x ^ (x >> np.uint64(27))) * np.uint64(0x94D049BB133111EB)
    return x ^ (x >> np.uint64(31))


def _powers(n: int) -> tuple[np.ndarray, np.ndarray]:
    """Powers of the hash base, and of its inverse, up to n at least."""
    if not _POWERS or len(_POWERS[0]) <= n:
        size = max(n + 1, 1 << 17)
        ones = np.ones(1, np.uint64)
        _POWERS[:] = [np.cumprod(np.concatenate([ones, np.full(size, b, np.uint64)])) for b in (_BASE, pow(_BASE, -1, 1 << 64))]
    return _POWERS[0], _POWERS[1]


def _word_hashes(data: bytes) -> np.ndarray:
    raw = np.frombuffer(data, np.uint8)
    space = np.concatenate([[True], _SPACE[raw], [True]])
    edges = np.flatnonzero(space[1:] != space[:-1])
    starts, ends = edges[0::2], edges[1::2]
    if not len(starts):
        return np.zeros(0, np.uint64)
    up, down = _powers(len(raw))
    sums = np.zeros(len(raw) + 1, np.uint64)
    np.cumsum(_VALUES[raw] * up[: len(raw)], out=sums[1:])
    return _mix((sums[ends] - sums[starts]) * down[starts])


def shingles(text: str | None, words: int = WORDS) -> np.ndarray:
    """The ascending distinct shingle hashes of a text."""
    data = (text or "").encode().translate(_LOWER)
    parts, at = [], 0
    while at < len(data):
        end = at + CHUNK
        while end < len(data) and not _SPACE[data[end]]:
            end += 1
        parts.append(_word_hashes(data[at:end]))
        at = end
    seq = np.concatenate(parts) if parts else np.zeros(0, np.uint64)
    if not len(seq):
        return seq
    width = min(words, len(seq))
    out = np.full(len(seq) - width + 1, width, np.uint64)
    for i in range(width):
        out = _mix(out + seq[i : len(seq) - width + 1 + i])
    return np.unique(out)


def least_overlap(n, percent: int = PERCENT):
    """Fewest tokens that a set of size n shares with any set it links to."""
    return (percent * n + 99) // 100


def prefix_length(n: int, percent: int = PERCENT, slack: int = SLACK) -> int:
    """Length of the hash-order prefix: linking sets share at least ``sure_shared`` of its tokens."""
    return min(n, n - least_overlap(n, percent) + slack * n // 100 + 1)


def sure_shared(n, percent: int = PERCENT, slack: int = SLACK):
    """Tokens that a set of size n surely shares, inside the prefixes, with a set that it links to."""
    return slack * least_overlap(n, percent) // 100 + 1


#: Odd factors that turn token hashes into the other global orders.
ORDERS = (0xD6E8FEB86659FD93, 0xA5A3564A5A3564B9)


def order_prefixes(tokens: np.ndarray, percent: int = PERCENT) -> list[np.ndarray]:
    """A set's filter prefix under each global order: linking sets share a token in every one of them."""
    n = len(tokens) - least_overlap(len(tokens), percent) + 1
    return [tokens[:n], *(np.partition(tokens * np.uint64(f), n - 1)[:n] for f in ORDERS)]


def linked(a: np.ndarray, b: np.ndarray, percent: int = PERCENT) -> bool:
    """Whether two sets link; the prefixes of all orders are compared first."""
    if 100 * min(len(a), len(b)) < percent * max(len(a), len(b)):
        return False
    if not all(len(np.intersect1d(x, y, assume_unique=True)) for x, y in zip(order_prefixes(a, percent), order_prefixes(b, percent), strict=True)):
        return False
    both = len(np.intersect1d(a, b, assume_unique=True))
    return 100 * both >= percent * (len(a) + len(b) - both)


def _tokens(raw: bytes) -> np.ndarray:
    return np.frombuffer(raw, "<u8")


def shared_counts(left: list[np.ndarray], right: list[np.ndarray] | None) -> np.ndarray:
    """How many tokens each left set shares with each right one (or with each left one)."""
    sets = left if right is None else left + right
    rows = np.repeat(np.arange(len(sets)), [len(x) for x in sets])
    _, column, seen = np.unique(np.concatenate(sets), return_inverse=True, return_counts=True)
    # Only tokens in two sets or more can be shared.
    number, kept = np.cumsum(seen > 1) - 1, seen[column] > 1
    rows, column = rows[kept], number[column[kept]]
    order = np.argsort(column, kind="stable")
    rows, column = rows[order], column[order]
    shared = np.zeros((len(left), len(left if right is None else right)), np.float32)
    step = 4096
    for start in range(0, int(column[-1]) + 1 if len(column) else 0, step):
        low, high = np.searchsorted(column, (start, start + step))
        one = np.zeros((len(sets), min(step, int(column[-1]) + 1 - start)), np.float32)
        one[rows[low:high], column[low:high] - start] = 1
        shared += one @ one.T if right is None else one[: len(left)] @ one[len(left) :].T
    return shared


def block_hits(sides: np.ndarray, sets: list[np.ndarray], percent: int = PERCENT) -> tuple[np.ndarray, np.ndarray, np.ndarray]:
    """(left, right, hit): the sets of two blocks, or twice those of the only one, and which of them link.

    A pair is a candidate if its sizes allow a link and its prefixes share a token under every order: the filters
    are intersected one after another, each over the sets that still have a candidate. Only sets
    with candidates are counted whole.
    """
    sizes = np.array([len(s) for s in sets])
    left, right = np.flatnonzero(sides == 0), np.flatnonzero(sides == 1)
    alone = not len(right)
    if alone:
        right = left
    a, b = sizes[left][:, None], sizes[right][None, :]
    hit = 100 * np.minimum(a, b) >= percent * np.maximum(a, b)
    prefixes = [order_prefixes(s, percent) for s in sets]
    for tokens in [[p[k] for p in prefixes] for k in range(1 + len(ORDERS))] + [sets]:
        if alone:
            np.fill_diagonal(hit, False)
        rows, columns = np.flatnonzero(hit.any(axis=1)), np.flatnonzero(hit.any(axis=0))
        if not len(rows):
            break
        # A block by itself is symmetric, so the same sets have candidates on both sides.
        shared = shared_counts([tokens[left[i]] for i in rows], None if alone else [tokens[right[i]] for i in columns])
        place = np.ix_(rows, columns)
        hit[place] &= 100 * shared >= percent * (a[rows] + b[:, columns] - shared) if tokens is sets else shared > 0
    return left, right, hit


def block_counts(docs: np.ndarray, weights: np.ndarray, sides: np.ndarray, sets: list[np.ndarray], percent: int = PERCENT) -> list[tuple[int, int]]:
    """(doc, links): for each set that links, the weight of all that it links to across two blocks, or inside the only one."""
    left, right, hit = block_hits(sides, sets, percent)
    found = [(docs[left], hit @ weights[right])] + ([] if left is right else [(docs[right], weights[left] @ hit)])
    return [(int(d), int(n)) for ids, sums in found for d, n in zip(ids, sums, strict=True) if n]


def block_pairs(docs: np.ndarray, weights: np.ndarray, sides: np.ndarray, sets: list[np.ndarray], percent: int = PERCENT) -> list[tuple[int, int]]:
    """(a, b), a < b: every pair that links across two blocks, or inside the only one."""
    left, right, hit = block_hits(sides, sets, percent)
    if left is right:
        hit = np.triu(hit, 1)
    pairs = ((int(docs[left[i]]), int(docs[right[j]])) for i, j in zip(*np.nonzero(hit), strict=True))
    return [(min(p), max(p)) for p in pairs]


def block_links(docs: np.ndarray, labels: np.ndarray, sides: np.ndarray, sets: list[np.ndarray], percent: int = PERCENT) -> list[tuple[int, int]]:
    """Links that join sets of different labels across two blocks, or inside the only one: a spanning forest."""
    left, right, hit = block_hits(sides, sets, percent)
    hit &= labels[left][:, None] != labels[right][None, :]
    parent: dict[int, int] = {}

    def root(x: int) -> int:
        while parent.get(x, x) != x:
            parent[x] = parent.get(parent[x], parent[x])
            x = parent[x]
        return x

    out = []
    for i, j in zip(*np.nonzero(hit), strict=True):
        a, b = int(labels[left[i]]), int(labels[right[j]])
        if (ra := root(a)) != (rb := root(b)):
            parent[max(ra, rb)] = min(ra, rb)
            out.append((int(docs[left[i]]), int(docs[right[j]])))
    return out


def pack_block(table: pa.Table) -> pa.Table:
    """One row for the members of a block: ids, labels, set sizes, and the sets one after another."""
    sets = [_tokens(x) for x in table.column("toks").to_pylist()]
    values = [table.column("block")[0].as_py(), table.column("doc").to_numpy().astype("<i8").tobytes(), table.column("label").to_numpy().astype("<i8").tobytes()]
    values += [np.array([len(x) for x in sets], "<i8").tobytes(), np.concatenate(sets).tobytes()]
    names = ("block", "docs", "labels", "sizes", "toks")
    return pa.table({n: pa.array([v], pa.int64() if n == "block" else pa.binary()) for n, v in zip(names, values, strict=True)})


def shingle_table(docs: DataFrame, id_col: str = "doc_id", text_col: str = "text", words: int = WORDS) -> DataFrame:
    """(id, n_shingles, sig): set size and 128-bit digest of the set (null if it is empty)."""

    def run(cols):
        sets = [shingles(text, words) for text in cols["text"]]
        return {"id": cols["id"], "n_shingles": list(map(len, sets)), "sig": [hashlib.blake2b(s.tobytes(), digest_size=16).digest() if len(s) else None for s in sets]}

    return map_batches(docs.select(F.col(id_col).alias("id"), F.col(text_col).alias("text")), run, "id long, n_shingles long, sig binary")


def prefix_table(docs: DataFrame, id_col: str = "doc_id", text_col: str = "text", words: int = WORDS) -> DataFrame:
    """(id, sig, prefix array<long>): digest and hash-order prefix of each set that is not empty."""

    def run(cols):
        found = [(i, s) for i, text in zip(cols["id"], cols["text"], strict=True) if len(s := shingles(text, words))]
        return {"id": [i for i, _ in found], "sig": [hashlib.blake2b(s.tobytes(), digest_size=16).digest() for _, s in found], "prefix": [s[: prefix_length(len(s))].view(np.int64) for _, s in found]}

    return map_batches(docs.select(F.col(id_col).alias("id"), F.col(text_col).alias("text")), run, "id long, sig binary, prefix array<long>")


def rare_postings(classes: DataFrame, prefixes: DataFrame) -> DataFrame:
    """(token, doc, n) of the rarest prefix tokens of each class, without tokens that only one class has.

    ``classes`` has (doc, n), ``prefixes`` (doc, prefix). Postings travel as bare (token, doc) pairs.
    """
    postings = prefixes.select("doc", F.explode("prefix").alias("token"))
    common = postings.groupBy("token").agg(F.count(F.lit(1)).alias("df")).where("df > 1")
    shared = postings.join(common, "token")
    least = (F.floor(F.lit(SLACK) * F.floor((F.lit(PERCENT) * F.col("n") + 99) / 100) / 100) + 1).cast("int")
    # A class that surely shares k tokens of its prefix meets each partner before its last k - 1 tokens.
    held = shared.groupBy("doc").agg(F.sort_array(F.collect_list(F.struct("df", "token"))).alias("held")).join(classes, "doc").where(F.size("held") >= least)
    return held.select("doc", "n", F.explode(F.slice("held", F.lit(1), F.size("held") - least + 1)).alias("t")).select(F.col("t.token").alias("token"), "doc", "n")


def _whole_sets(docs: DataFrame, wanted: DataFrame, id_col: str, text_col: str) -> DataFrame:
    """(doc, toks binary) of the wanted ids, hashed again from their texts."""
    ids = wanted.select(F.col("doc").alias("id")).distinct()
    if ids.count() <= BROADCAST_IDS:
        ids = F.broadcast(ids)
    rows = docs.select(F.col(id_col).alias("id"), F.col(text_col).alias("text")).join(ids, "id", "left_semi")
    return map_batches(rows, lambda c: {"doc": c["id"], "toks": [shingles(t).tobytes() for t in c["text"]]}, "doc long, toks binary")


def _homes(rare: DataFrame) -> DataFrame:
    """(doc, n, home): of each class, the one that it shares most rare tokens with, or itself."""
    pivots = rare.groupBy("token").agg(F.min("doc").alias("pivot"), F.count(F.lit(1)).alias("df")).where("df > 1").select("token", "pivot")
    # As a table the pivots are a side of their own, so that a token of many classes can be split in the join.
    pivots = stored(pivots, "pivots")
    votes = rare.join(pivots, "token").groupBy("doc", "n", "pivot").agg(F.count(F.lit(1)).alias("votes"))
    best = F.max(F.when(F.col("pivot") != F.col("doc"), F.struct("votes", (-F.col("pivot")).alias("pivot"))))
    homes = votes.groupBy("doc", "n").agg(best.alias("best"))
    return stored(homes.select("doc", "n", F.coalesce(-F.col("best.pivot"), F.col("doc")).alias("home")), "homes")


def _families(first: DataFrame) -> DataFrame:
    """(doc, n, label, home) with the homes of homes as home.

    A home is a smaller id than its classes; the homes of homes bring one family under one name.
    """
    for _ in range(HOME_JUMPS):
        above = first.select(F.col("doc").alias("home"), F.col("home").alias("root")).distinct()
        first = stored(first.join(above, "home").select("doc", "n", "label", F.col("root").alias("home")), "families")
    return first


def _in_blocks(labels: DataFrame, active: DataFrame, sets: DataFrame, count, schema: str) -> DataFrame:
    """What ``count`` (docs, labels, sides, sets) finds in every pair of blocks that can hold a link.

    ``labels`` has (doc, n, label, home), ``active`` the (token, doc) on which classes meet.
    """
    # Sets of sizes a factor of 1 / 0.8 apart at most link, so only neighbouring bands meet.
    band = F.floor(F.log(F.col("n").cast("double")) / F.log(F.lit(100 / PERCENT)) + F.lit(1e-9)).cast("int")
    dealt = labels.join(active.select("doc").distinct(), "doc").select("doc", "n", "label", "home", band.alias("band"))
    parts = dealt.groupBy("home", "band").agg(F.ceil(F.sum(F.col("n") + SET_WEIGHT) / BLOCK_WEIGHT).alias("parts")).where("parts > 1")
    # Only groups of several blocks need a look-up; their classes are many, so the key is salted.
    parts = parts.withColumn("salt", F.explode(F.sequence(F.lit(0), F.lit(SALTS - 1))))
    dealt = dealt.withColumn("salt", F.pmod(F.xxhash64("doc"), F.lit(SALTS)).cast("int")).join(parts, ["home", "band", "salt"], "left")
    part = F.pmod(F.xxhash64("doc", F.lit(1)), F.coalesce("parts", F.lit(1)))
    dealt = dealt.select("doc", "label", "band", F.xxhash64("home", "band", part).alias("block"))
    dealt = stored(dealt, "blocks")
    stand = active.join(dealt.select("doc", "block", "band"), "doc").select("token", "block", "band").distinct()
    other = stand.select("token", F.col("block").alias("block2"), F.col("band").alias("band2"))
    blocks = stand.join(other, "token").where((F.col("block") <= F.col("block2")) & (F.abs(F.col("band") - F.col("band2")) <= 1)).select("block", "block2").distinct()
    sides = F.when(F.col("block") == F.col("block2"), F.array(F.struct(F.col("block").alias("block"), F.lit(0).alias("side")))).otherwise(
        F.array(F.struct(F.col("block").alias("block"), F.lit(0).alias("side")), F.struct(F.col("block2").alias("block"), F.lit(1).alias("side")))
    )
    tasks = blocks.select(F.xxhash64("block", "block2").alias("pair"), F.explode(sides).alias("s")).select("pair", "s.block", "s.side")
    # A block travels as one row with all its sets, so the rows are the blocks that meet, not their members.
    packed = stored(dealt.select("block", "doc", "label").join(sets, "doc").groupBy("block").applyInArrow(pack_block, "block long, docs binary, labels binary, sizes binary, toks binary"), "packed")
    names = [c.split()[0] for c in schema.split(", ")]

    def verify(table: pa.Table) -> pa.Table:
        rows = sorted(table.to_pylist(), key=lambda r: r["side"])
        docs_, labels_, sizes = (np.concatenate([np.frombuffer(r[c], "<i8") for r in rows]) for c in ("docs", "labels", "sizes"))
        side = np.repeat([r["side"] for r in rows], [len(r["docs"]) // 8 for r in rows])
        every = np.concatenate([_tokens(r["toks"]) for r in rows])
        found = count(docs_, labels_, side, np.split(every, np.cumsum(sizes)[:-1]))
        return pa.table({c: pa.array([f[i] for f in found], pa.int64()) for i, c in enumerate(names)})

    return tasks.join(packed, "block").groupBy("pair").applyInArrow(verify, schema)


def class_links(docs: DataFrame, classes: DataFrame, prefixes: DataFrame, id_col: str, text_col: str) -> DataFrame:
    """(a, b): links between classes, enough to connect all that links connect."""
    rare = stored(rare_postings(classes, prefixes), "postings")
    homes = _homes(rare)
    sets = stored(_whole_sets(docs, homes, id_col, text_col), "sets")

    def check(cols):
        ok = [(a, b) for a, b, x, y in zip(*(cols[c] for c in ("a", "b", "x", "y")), strict=True) if linked(_tokens(x), _tokens(y))]
        return {"a": [p[0] for p in ok], "b": [p[1] for p in ok]}

    pairs = homes.where("doc <> home").select(F.col("doc").alias("a"), F.col("home").alias("b"))
    met = pairs.join(sets.select(F.col("doc").alias("a"), F.col("toks").alias("x")), "a").join(sets.select(F.col("doc").alias("b"), F.col("toks").alias("y")), "b")
    stars = stored(map_batches(met.select("a", "b", "x", "y"), check, "a long, b long").distinct(), "links")

    first = homes.join(stars.select(F.col("a").alias("doc"), F.col("b").alias("label")), "doc", "left").select("doc", "n", "home", F.coalesce("label", "doc").alias("label"))
    jump = stars.select(F.col("a").alias("label"), F.col("b").alias("further"))
    first = first.join(jump, "label", "left").select("doc", "n", "home", F.coalesce("further", "label").alias("label"))
    labels = _families(first)

    named = rare.join(labels.select("doc", "label"), "doc")
    open_tokens = named.groupBy("token").agg(F.min("label").alias("low"), F.max("label").alias("high")).where("low < high").select("token")
    active = stored(named.join(open_tokens, "token").select("token", "doc"), "active")
    rest = _in_blocks(labels, active, sets, block_links, "a long, b long")
    return stars.unionByName(rest)


def _classes(docs: DataFrame, id_col: str, text_col: str) -> tuple[DataFrame, ...]:
    """The documents as (doc_id, text), their shingle table, (sig, rep, size) of each class, (doc, n) and (doc, prefix) of its first document."""
    docs = docs.select(F.col(id_col).cast("long").alias("doc_id"), F.col(text_col).cast("string").alias("text"))
    table = stored(shingle_table(docs), "shingles")
    some = table.where("sig is not null")
    firsts = some.groupBy("sig").agg(F.min("id").alias("rep"), F.count(F.lit(1)).alias("size"))
    firsts = stored(firsts, "classes")
    own = firsts.select(F.col("rep").alias("id"), F.col("sig").alias("own"))
    classes = some.join(own, "id").where("sig = own").select(F.col("id").alias("doc"), F.col("n_shingles").alias("n")).distinct()
    # Hashing the texts again costs less than keeping all prefixes on disk until the classes are known.
    prefixes = prefix_table(docs).join(own, "id").where("sig = own").select(F.col("id").alias("doc"), "prefix")
    return docs, table, firsts, classes, prefixes


def _all_links(docs: DataFrame, firsts: DataFrame, classes: DataFrame, prefixes: DataFrame, count, schema: str) -> DataFrame:
    """What ``count`` finds among all pairs of classes that meet: no class is left out for being connected already."""
    rare = stored(rare_postings(classes, prefixes), "postings")
    homes = _homes(rare)
    sets = stored(_whole_sets(docs, homes, "doc_id", "text"), "sets")
    sizes = firsts.select(F.col("rep").alias("doc"), F.col("size").alias("label"))
    labels = _families(homes.join(sizes, "doc").select("doc", "n", "label", "home"))
    meeting = rare.groupBy("token").agg(F.count(F.lit(1)).alias("df")).where("df > 1").select("token")
    return _in_blocks(labels, stored(rare.join(meeting, "token").select("token", "doc"), "active"), sets, count, schema)


def _named_once(table: DataFrame) -> None:
    if not table.groupBy("id").agg(F.count(F.lit(1)).alias("c")).where("c > 1 or id is null").isEmpty():
        raise ValueError("links are between ids: each document needs an id of its own")


def link_counts(docs: DataFrame, id_col: str = "doc_id", text_col: str = "text") -> DataFrame:
    """(id, n_shingles, n_links) of every document: how many others it links with, equal sets and all near copies counted.

    Blocks give sums for each class, so a hot group of k members costs its comparisons but no row per pair.
    """
    docs, table, firsts, classes, prefixes = _classes(docs, id_col, text_col)
    _named_once(table)
    found = _all_links(docs, firsts, classes, prefixes, block_counts, "doc long, links long")
    sums = found.groupBy(F.col("doc").alias("rep")).agg(F.sum("links").alias("links"))
    member = table.select("id", "n_shingles", "sig").join(firsts, "sig", "left").join(sums, "rep", "left")
    links = F.coalesce(F.col("size") - 1, F.lit(0)) + F.coalesce("links", F.lit(0))
    return member.select(F.col("id").alias(id_col), "n_shingles", links.alias("n_links"))


def all_links(docs: DataFrame, id_col: str = "doc_id", text_col: str = "text") -> tuple[DataFrame, DataFrame]:
    """Every link, as pairs (a, b), a < b, of classes, and the members (id, class) of the classes.

    Two documents link if they are of one class or of two classes that make a pair.
    """
    docs, table, firsts, classes, prefixes = _classes(docs, id_col, text_col)
    _named_once(table)
    pairs = _all_links(docs, firsts, classes, prefixes, block_pairs, "a long, b long")
    return pairs, table.join(firsts, "sig").select(F.col("id").alias(id_col), F.col("rep").alias("class"))


def join_components(docs: DataFrame, id_col: str = "doc_id", text_col: str = "text") -> DataFrame:
    """(id, n_shingles, component_id) of every document; links are looked for only as far as they connect."""
    docs, table, firsts, classes, prefixes = _classes(docs, id_col, text_col)
    links = class_links(docs, classes, prefixes, "doc_id", "text")
    found = components(links)
    member = table.select("id", "n_shingles", "sig").join(firsts.select("sig", "rep"), "sig", "left")
    named = member.join(found.select(F.col("node").alias("rep"), "component"), "rep", "left")
    return named.select(F.col("id").alias(id_col), "n_shingles", F.coalesce("component", "rep", "id").alias("component_id"))


def keep_one(docs: DataFrame, id_col: str = "doc_id", text_col: str = "text") -> DataFrame:
    """The documents that stay if one of each component does (that with its least id); columns unchanged.

    The ids that go are the smaller side: below the checked count they are broadcast, so the texts are
    not shuffled; beyond it the join is by shuffle. Of rows that repeat an id that stays, the one with the least text
    (null first, then by the other columns) stays. Rows without an id stay, since no id can name them. An empty
    table gives an empty one.
    """
    named = join_components(docs, id_col, text_col)
    first = F.coalesce(F.col(id_col) == F.col("component_id"), F.lit(True))
    ids = stored(named.groupBy(id_col).agg(F.max(first).alias("stays"), F.count(F.lit(1)).alias("rows")).where(F.col(id_col).isNotNull() & (~F.col("stays") | (F.col("rows") > 1))), "ids")
    gone, many = ids.where("not stays").select(id_col), ids.where("stays").select(id_col)
    if gone.count() <= BROADCAST_IDS:
        gone = F.broadcast(gone)
    kept = docs.join(gone, id_col, "left_anti").select(docs.columns)
    if many.isEmpty():
        return kept
    least = F.min(F.struct(text_col, *[c for c in docs.columns if c != text_col])).alias("row")
    once = kept.join(many, id_col, "left_semi").groupBy(id_col).agg(least).select("row.*").select(docs.columns)
    return kept.join(many, id_col, "left_anti").select(docs.columns).unionByName(once)
