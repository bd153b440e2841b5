"""Byte-level BPE encoding and decoding as a monoid tree reduction.

A text is halved recursively down to leaves. Each leaf is encoded by itself, which is only
provisional at its two edges; joining two neighbours re-encodes a window around their seam and
keeps what lies outside. The window grows until both of its ends are *stable*: positions where
the pre-token pattern must start a new match whatever stands before. A position between a
non-space and a white-space character is stable, for a match that holds the first of these can
hold white space only as its first character, and what follows depends on the rest of the text
alone. Joining is associative, so any tree over the same text gives the same ids, and these are
those of the whole text encoded at once. Decoding maps ids to bytes at the leaves and
concatenates up the same kind of tree.

Cases: null and empty texts give no ids; lone surrogates cannot occur in Spark strings; a text
without any stable position is re-encoded whole (the window grows to the entire text).
"""

from __future__ import annotations

import base64
import hashlib
from dataclasses import dataclass
from functools import lru_cache

import numpy as np
import tiktoken
from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from fuzzyplace.llm.common import map_batches, type_of

#: Characters in a leaf of the encoding tree; ids in a leaf of the decoding tree.
LEAF_CHARS = 16_384
LEAF_IDS = 8_192
#: First width, in characters, of the window on either side of a seam.
FIRST_WINDOW = 64


@lru_cache(maxsize=4)
def load_encoding(path: str | None = None, pattern: str | None = None) -> tiktoken.Encoding:
    """An encoding from a rank file (base64 token, rank); by default the public 50k vocabulary."""
    from fuzzyplace import _tokenizer_assets

    path = path or _tokenizer_assets.path("byte_bpe_50k.tiktoken")
    with open(path, "rb") as lines:
        ranks = {base64.b64decode(a): int(b) for a, b in (line.split() for line in lines if line.strip())}
    return tiktoken.Encoding("ranks", pat_str=pattern or _tokenizer_assets.PATTERN, mergeable_ranks=ranks, special_tokens={})


@dataclass
class Encoded:
    """A span of the text with the ids of that span encoded on its own."""

    start: int
    end: int
    ids: np.ndarray


def _ids(encoding: tiktoken.Encoding, text: str) -> np.ndarray:
    return np.array(encoding.encode_ordinary(text), np.uint32)


def _stable(text: str, i: int) -> bool:
    return text[i].isspace() and not text[i - 1].isspace()


def _stable_before(text: str, low: int, high: int, width: int) -> int:
    """The last stable position in (low, high), looking at growing windows; ``low`` if there is none."""
    reach = high
    while reach > low:
        floor = max(low, high - width)
        for i in range(reach - 1, floor, -1):
            if _stable(text, i):
                return i
        reach, width = floor + (floor > low), width * 2
        if floor == low:
            break
    return low


def _stable_after(text: str, low: int, high: int, width: int) -> int:
    """The first stable position in (low, high), looking at growing windows; ``high`` if there is none."""
    reach = low + 1
    while reach < high:
        ceiling = min(high, low + width)
        for i in range(reach, ceiling):
            if _stable(text, i):
                return i
        reach, width = ceiling, width * 2
    return high


def join(encoding: tiktoken.Encoding, text: str, left: Encoded, right: Encoded, window: int = FIRST_WINDOW) -> Encoded:
    """The monoid's product: two neighbouring spans become one."""
    if left.start == left.end:
        return right
    if right.start == right.end:
        return left
    seam = left.end
    a = _stable_before(text, left.start, seam, window)
    b = _stable_after(text, right.start, right.end, window)
    # The dropped ids are those of [a, seam) and [seam, b): both start and end at stable places
    # of their own span, so encoding these pieces again tells how many ids they took.
    off_left = len(_ids(encoding, text[a:seam]))
    off_right = len(_ids(encoding, text[seam:b]))
    middle = _ids(encoding, text[a:b])
    return Encoded(left.start, right.end, np.concatenate([left.ids[: len(left.ids) - off_left], middle, right.ids[off_right:]]))


def encode(encoding: tiktoken.Encoding, text: str, leaf_chars: int = LEAF_CHARS, window: int = FIRST_WINDOW) -> np.ndarray:
    """Ids of a whole text, as unsigned 32-bit integers."""

    def reduce(low: int, high: int) -> Encoded:
        if high - low <= leaf_chars:
            return Encoded(low, high, _ids(encoding, text[low:high]))
        middle = (low + high) // 2
        return join(encoding, text, reduce(low, middle), reduce(middle, high), window)

    return reduce(0, len(text)).ids


def decode(encoding: tiktoken.Encoding, ids: np.ndarray, leaf_ids: int = LEAF_IDS) -> bytes:
    """Bytes of a list of ids, concatenated up a tree."""
    if len(ids) <= leaf_ids:
        return encoding.decode_bytes(ids.tolist())
    middle = len(ids) // 2
    return decode(encoding, ids[:middle], leaf_ids) + decode(encoding, ids[middle:], leaf_ids)


def encode_documents(docs: DataFrame, id_col: str = "doc_id", text_col: str = "text", ranks_path: str | None = None) -> DataFrame:
    """(id, token_ids array<long>) of every document; no document is cut."""

    def run(cols):
        enc = load_encoding(ranks_path)
        return {"id": cols["id"], "token_ids": [encode(enc, t or "").astype(np.int64) for t in cols["text"]]}

    out = map_batches(docs.select(F.col(id_col).alias("id"), F.col(text_col).alias("text")), run, f"id {type_of(docs, id_col)}, token_ids array<long>")
    return out.withColumnRenamed("id", id_col)


def decode_documents(tokens: DataFrame, id_col: str = "doc_id", ids_col: str = "token_ids", ranks_path: str | None = None) -> DataFrame:
    """(id, data binary) of every list of ids; a null list gives no bytes."""

    def run(cols):
        enc = load_encoding(ranks_path)
        return {"id": cols["id"], "data": [decode(enc, np.array(t or [], np.uint32)) for t in cols["ids"]]}

    out = map_batches(tokens.select(F.col(id_col).alias("id"), F.col(ids_col).alias("ids")), run, f"id {type_of(tokens, id_col)}, data binary")
    return out.withColumnRenamed("id", id_col)


def round_trip(docs: DataFrame, id_col: str = "doc_id", text_col: str = "text", ranks_path: str | None = None) -> DataFrame:
    """Digest of encoding and decoding every document: id, n_tokens, ids_sha256, decoded_sha256."""

    def run(cols):
        enc = load_encoding(ranks_path)
        out = {"id": cols["id"], "n_tokens": [], "ids_sha256": [], "decoded_sha256": []}
        for text in cols["text"]:
            ids = encode(enc, text or "")
            out["n_tokens"].append(len(ids))
            out["ids_sha256"].append(hashlib.sha256(ids.astype("<u4").tobytes()).hexdigest())
            out["decoded_sha256"].append(hashlib.sha256(decode(enc, ids)).hexdigest())
        return out

    schema = f"id {type_of(docs, id_col)}, n_tokens long, ids_sha256 string, decoded_sha256 string"
    out = map_batches(docs.select(F.col(id_col).alias("id"), F.col(text_col).alias("text")), run, schema)
    return out.withColumnRenamed("id", id_col)
