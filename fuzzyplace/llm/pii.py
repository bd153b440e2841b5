"""Personal data by anchor expansion.

One Aho-Corasick pass over a text finds the anchors: at-signs, plus signs, digits, URL schemes and
identifier cues. From each anchor a small deterministic parser expands to the left and right,
fixes the boundaries and validates the candidate (part ranges, Luhn, mod-97, digit counts).
Parsers of one kind run left to right and never re-enter a candidate, whether it validated or not.

Kinds, in this order: email, ip, card, phone, then those that only cues and schemes find: login
(user information inside a URL), iban, ssn, account. Spans are in code points, end exclusive.

Cases: null and empty texts have no spans; repeated rows are each reported; very long texts are
read in one pass; overlapping spans of different kinds are all reported, and redaction merges them.
"""

from __future__ import annotations

import hashlib
import re
from functools import lru_cache

import ahocorasick
import pyarrow as pa
from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from fuzzyplace.llm.common import bounded_batches, map_batches, type_of

BASE_KINDS = ("email", "ip", "card", "phone")
EXTRA_KINDS = ("login", "iban", "ssn", "account")
KINDS = BASE_KINDS + EXTRA_KINDS

#: Anchors by the parser that they start.
SCHEMES = ("http://", "https://", "ftp://", "ssh://")
IBAN_CUES = ("IBAN", "iban", "Iban")
SSN_CUES = ("SSN", "ssn", "social security", "Social Security")
ACCOUNT_CUES = ("account no", "account number", "Account No", "Account Number", "acct", "Acct")

_LOCAL = frozenset("ABCDEFGHIJKLMNOPQRSTUVWXYZabcdefghijklmnopqrstuvwxyz0123456789._%+-")
_DOMAIN = re.compile(r"[A-Za-z0-9-]+(?:\.[A-Za-z0-9-]+)+")
_QUAD = re.compile(r"[0-9]+(?:\.[0-9]+){3}")
_CHAIN = re.compile(r"[0-9](?:[ -]?[0-9])+")
_PHONE = re.compile(r"\+[0-9][ ().0-9-]+[0-9]")
_LOGIN = re.compile(r"[^\s/@:]+:[^\s/@]+@")
_IBAN = re.compile(r"[\s:#]*([A-Z]{2}[0-9]{2}(?: ?[A-Z0-9]{4}){2,7}(?: ?[A-Z0-9]{1,3})?)(?![A-Za-z0-9])")
_SSN = re.compile(r"[\s:#]*([0-9]{3}-[0-9]{2}-[0-9]{4})(?![0-9])")
_ACCOUNT = re.compile(r"[\s.:#]*([0-9]{6,17})(?![0-9])")


@lru_cache(maxsize=1)
def _automaton() -> ahocorasick.Automaton:
    found = ahocorasick.Automaton()
    for digit in "0123456789":
        found.add_word(digit, ("digit", 1))
    found.add_word("@", ("at", 1))
    found.add_word("+", ("plus", 1))
    for kind, words in (("scheme", SCHEMES), ("iban", IBAN_CUES), ("ssn", SSN_CUES), ("account", ACCOUNT_CUES)):
        for word in words:
            found.add_word(word, (kind, len(word)))
    found.make_automaton()
    return found


def luhn(digits: str) -> bool:
    """Whether a string of digits passes the Luhn check."""
    total = 0
    for i, c in enumerate(reversed(digits)):
        d = ord(c) - 48
        if i & 1:
            d = d * 2 - 9 * (d > 4)
        total += d
    return total % 10 == 0


def _iban_ok(value: str) -> bool:
    turned = value[4:] + value[:4]
    return 15 <= len(value) <= 34 and int("".join(str(int(c, 36)) for c in turned)) % 97 == 1


def _digits(s: str) -> str:
    return "".join(c for c in s if "0" <= c <= "9")


def find(text: str | None) -> list[tuple[str, int, int]]:
    """All spans of a text as (kind, start, end), by kind as listed, then start."""
    spans: dict[str, list[tuple[int, int]]] = {k: [] for k in KINDS}
    if not text:
        return []
    mail_end = quad_end = chain_end = phone_end = 0
    last_digit = -2
    for end, (what, width) in _automaton().iter(text):
        if what == "digit":
            fresh, last_digit = end != last_digit + 1, end
            if fresh or end == quad_end:
                if end >= quad_end and (m := _QUAD.match(text, end)):
                    quad_end = m.end()
                    if all(len(p.lstrip("0")) <= 3 and int(p) <= 255 for p in m[0].split(".")):
                        spans["ip"].append(m.span())
            if end >= chain_end and (m := _CHAIN.match(text, end)):
                chain_end = m.end()
                digits = _digits(m[0])
                if 16 <= len(digits) <= 19 and luhn(digits):
                    spans["card"].append(m.span())
        elif what == "at":
            start = end
            while start > mail_end and text[start - 1] in _LOCAL:
                start -= 1
            if start < end and (m := _DOMAIN.match(text, end + 1)):
                mail_end = m.end()
                spans["email"].append((start, mail_end))
        elif what == "plus":
            if end >= phone_end and (m := _PHONE.match(text, end)):
                phone_end = m.end()
                if 8 <= len(_digits(m[0])) <= 15:
                    spans["phone"].append(m.span())
        elif what == "scheme":
            if m := _LOGIN.match(text, end + 1):
                spans["login"].append((m.start(), m.end() - 1))
        elif what == "iban":
            if (m := _IBAN.match(text, end + 1)) and _iban_ok(m[1].replace(" ", "")):
                spans["iban"].append(m.span(1))
        elif what == "ssn":
            if m := _SSN.match(text, end + 1):
                spans["ssn"].append(m.span(1))
        elif m := _ACCOUNT.match(text, end + 1):
            spans["account"].append(m.span(1))
    return [(k, a, b) for k in KINDS for a, b in sorted(set(spans[k]))]


def redact(text: str | None, spans: list[tuple[str, int, int]]) -> str | None:
    """The text with each span replaced by its kind in angle brackets; overlapping spans become one."""
    if not text or not spans:
        return text
    out, at = [], 0
    merged: list[list] = []
    for kind, a, b in sorted(spans, key=lambda s: (s[1], -s[2])):
        if merged and a < merged[-1][2]:
            merged[-1][2] = max(merged[-1][2], b)
        else:
            merged.append([kind, a, b])
    for kind, a, b in merged:
        out += [text[at:a], f"<{kind.upper()}>"]
        at = b
    return "".join([*out, text[at:]])


def joined(spans: list[tuple[str, int, int]]) -> str:
    return ",".join(f"{k}:{a}:{b}" for k, a, b in spans)


def scan(docs: DataFrame, id_col: str = "doc_id", text_col: str = "text") -> DataFrame:
    """(id, spans array<struct<kind,start,end,value>>) of every document."""

    def run(cols):
        found = [[{"kind": k, "start": a, "end": b, "value": t[a:b]} for k, a, b in find(t)] for t in cols["text"]]
        return {"id": cols["id"], "spans": found}

    out = map_batches(docs.select(F.col(id_col).alias("id"), F.col(text_col).alias("text")), run, f"id {type_of(docs, id_col)}, spans array<struct<kind string, start int, end int, value string>>")
    return out.withColumnRenamed("id", id_col)


def digest(docs: DataFrame, id_col: str = "doc_id", text_col: str = "text") -> DataFrame:
    """Counts by base kind, the digest of the base spans, and all spans, of every document."""

    def run(cols):
        out = {"id": cols["id"], **{f"n_{k}": [] for k in BASE_KINDS}, "base_sha256": [], "spans": []}
        for text in cols["text"]:
            spans = find(text)
            base = [s for s in spans if s[0] in BASE_KINDS]
            for kind in BASE_KINDS:
                out[f"n_{kind}"].append(sum(s[0] == kind for s in base))
            out["base_sha256"].append(hashlib.sha256(joined(base).encode()).hexdigest())
            out["spans"].append(joined(spans))
        return out

    schema = f"id {type_of(docs, id_col)}, n_email long, n_ip long, n_card long, n_phone long, base_sha256 string, spans string"
    out = map_batches(docs.select(F.col(id_col).alias("id"), F.col(text_col).alias("text")), run, schema)
    return out.withColumnRenamed("id", id_col)


def redact_documents(docs: DataFrame, text_col: str = "text", length_col: str | None = "n_chars") -> DataFrame:
    """The same rows and columns, with personal data in the text replaced; the length column follows."""

    bounded_batches(docs.sparkSession)

    @F.arrow_udf("string")
    def clean(texts: pa.Array) -> pa.Array:
        return pa.array([redact(t, find(t)) if t else t for t in texts.to_pylist()], pa.string())

    out = docs.withColumn(text_col, clean(F.col(text_col)))
    return out.withColumn(length_col, F.length(text_col).cast("long")) if length_col in docs.columns else out
