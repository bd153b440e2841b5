"""Secret scans over an incremental ledger of blobs, in DataFrame functions only.

Every historical version of every path is content-addressed (SHA-256). The ledger holds, for each
pair of blob and rule-set version, what was found; a run scans one representative of each blob
that the ledger lacks for its rules, adds the findings, and joins them back to all paths and
versions. Copies and unchanged versions are never scanned again, nor is anything on a second run.

Spans come from one anchored pattern per kind, ``\\G(.*?)(rule)``: it splits a text in gaps and
matches from left to right without overlap and without a second pass after the last match, and
running sums of their lengths give the positions (code points, end exclusive).

Cases: null and empty texts have no findings; equal rows are one blob; a repeated path and version
is reported for each of its rows; very long texts are one blob like any other.
"""

from __future__ import annotations

from dataclasses import dataclass

from pyspark.sql import Column, DataFrame
from pyspark.sql import functions as F

from fuzzyplace.llm.common import stored


@dataclass(frozen=True)
class Rule:
    """A kind of secret: its pattern, the group whose length counts (0: the whole match), the least length."""

    kind: str
    pattern: str
    group: int = 0
    least: int = 1


#: The base rules, in the order in which spans name them.
BASE_RULES = (
    Rule("assign", r"""((?i:password|passwd|secret|token|api_?key))["']?\x20*[:=]\x20*["']?([A-Za-z0-9+/_.=-]+)""", 2, 8),
    # A run that is too short holds no match of its own, so the least length can stand in the pattern.
    Rule("access", r"AKIA[A-Z0-9]{12,}"),
    Rule("hex", r"[0-9a-f]{32,}"),
)
EXTRA_RULES = (
    Rule("private_key", r"-----BEGIN [A-Z ]*PRIVATE KEY-----"),
    Rule("forge", r"gh[pousr]_[A-Za-z0-9]{36,}"),
    Rule("chat", r"xox[abpr]-[A-Za-z0-9-]{10,}"),
    Rule("web_token", r"eyJ[A-Za-z0-9_-]{10,}\.[A-Za-z0-9_-]{10,}\.[A-Za-z0-9_-]{5,}"),
)
RULES = BASE_RULES + EXTRA_RULES
#: Goes up whenever a rule changes; blobs are scanned again for a new version.
RULE_VERSION = "1"
SPAN = "array<struct<start:int,place:int,kind:string,end:int>>"


def spans_of(text: Column, place: int, rule: Rule) -> Column:
    """The spans of one rule in a text, as an array of (start, place of the rule, kind, end)."""
    whole = F.lit(rf"(?s)\G(.*?)({rule.pattern})")
    gaps, hits = F.regexp_extract_all(text, whole, F.lit(1)), F.regexp_extract_all(text, whole, F.lit(2))
    counted = F.regexp_extract_all(text, whole, F.lit(2 + rule.group)) if rule.group else hits
    pieces = F.arrays_zip(gaps.alias("gap"), hits.alias("hit"), counted.alias("counted"))
    none = F.array().cast(SPAN)
    start = F.struct(F.lit(0).alias("at"), none.alias("spans"))

    def step(acc: Column, piece: Column) -> Column:
        begin = acc["at"] + F.length(piece["gap"])
        end = begin + F.length(piece["hit"])
        span = F.struct(begin.alias("start"), F.lit(place).alias("place"), F.lit(rule.kind).alias("kind"), end.alias("end"))
        kept = F.when(F.length(piece["counted"]) >= rule.least, F.concat(acc["spans"], F.array(span))).otherwise(acc["spans"])
        return F.struct(end.alias("at"), kept.cast(SPAN).alias("spans"))

    found = F.aggregate(pieces, start, step, lambda acc: acc["spans"])
    return F.when(text.rlike(rule.pattern), found).otherwise(none)


def find_spans(text: Column, rules: tuple[Rule, ...] = RULES) -> Column:
    """All spans of a text by start, then by the rules' order."""
    return F.sort_array(F.concat(*[spans_of(text, i, r) for i, r in enumerate(rules)]))


def scan_incremental(versions: DataFrame, ledger: DataFrame | None = None, rules: tuple[Rule, ...] = RULES, rule_version: str = RULE_VERSION) -> tuple[DataFrame, DataFrame]:
    """Scan what the ledger lacks.

    ``versions`` has (path, version, content); ``ledger`` and the second result have (blob,
    rule_version, spans); the first result has (path, version, blob, spans) for every row.
    """
    rows = versions.select("path", "version", F.coalesce(F.col("content").cast("string"), F.lit("")).alias("content"))
    rows = rows.withColumn("blob", F.unhex(F.sha2("content", 256)))
    blobs = rows.select("path", "version", "blob")
    wanted = blobs.groupBy("blob").agg(F.min(F.struct("path", "version")).alias("at"))
    if ledger is not None:
        wanted = wanted.join(ledger.where(F.col("rule_version") == rule_version).select("blob"), "blob", "left_anti")
    # One row of each wanted blob; texts travel once, keyed by where they stand.
    wanted = wanted.select(F.col("at.path").alias("at_path"), F.col("at.version").alias("at_version"), F.col("blob").alias("at_blob"))
    here = F.col("path").eqNullSafe(F.col("at_path")) & F.col("version").eqNullSafe(F.col("at_version")) & (F.col("blob") == F.col("at_blob"))
    scanned = rows.join(wanted, here).select("blob", F.lit(rule_version).alias("rule_version"), find_spans(F.col("content"), rules).alias("spans"))
    added = stored(scanned, "ledger").dropDuplicates(["blob", "rule_version"])
    full = added if ledger is None else ledger.select(added.columns).unionByName(added)
    found = full.where((F.col("rule_version") == rule_version) & (F.size("spans") > 0)).select("blob", "spans")
    return blobs.join(found, "blob", "left").select("path", "version", "blob", F.coalesce("spans", F.array().cast(SPAN)).alias("spans")), full


def joined(spans: Column) -> Column:
    return F.array_join(F.transform(spans, lambda s: F.concat_ws(":", s["kind"], s["start"].cast("string"), s["end"].cast("string"))), ",")


def _at_place(place: int):
    return lambda s: s["place"] == place


def digest(docs: DataFrame) -> DataFrame:
    """Counts by base kind, the digest of the base spans, and all spans, of every document."""
    found, _ = scan_incremental(docs.select(F.col("doc_id").alias("path"), F.lit(0).alias("version"), F.col("text").alias("content")))
    base = F.filter("spans", lambda s: s["place"] < len(BASE_RULES))
    counts = [F.size(F.filter("spans", _at_place(i))).cast("long").alias(f"n_{r.kind}") for i, r in enumerate(BASE_RULES)]
    return found.select(F.col("path").alias("doc_id"), *counts, F.sha2(joined(base), 256).alias("base_sha256"), joined(F.col("spans")).alias("spans"))
