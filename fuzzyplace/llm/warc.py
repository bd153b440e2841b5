"""WARC archives: writing records with segmentation and deduplication, and reassembling them.

Writing: each payload becomes an HTTP response record. Of records with equal payloads the one
with the largest id is the response and the rest are revisits, which hold the HTTP header alone.
Bodies are framed with chunked transfer coding; an HTTP block longer than the segment size is split
in a first segment and continuation records, numbered from 1, the last one carrying the total
length. Every row gets a record name of its own, from its id and its number. Files are real WARC files,
made by Spark's own text writer (a record ends in a line feed, which serves as the line separator), so they
can live in any store that Spark reaches. A file holds a bounded number of records of bounded size.

Payloads travel to the writer once, without a shuffle where the duplicates' look-up table is of a checked
size; revisits send none. Only digests and row numbers meet by key.

Reading: files come in through Spark's binary reader, are unpacked piece by piece and parsed by content
lengths, with a search for the next record mark where a record is damaged, so a task holds one
compressed file and one record. Unsegmented records are finished where they are read. Records meet by the
name of their origin, in order of their segment numbers, and pass through one after another: numbers
must run from 1 without gaps and the lengths must add up to the stated total. Then the chunked framing is
decoded and the payload digest verified.

Cases: a null payload is an empty one; null ids and ids held by many rows give a record for each row; of
rows that repeat the largest id and its payload one is the response; incomplete or damaged
segment sets come out with ``complete`` false and a null payload; what follows damage in a compressed
file is lost, the records before it are not; files without records give no rows. Ids are whole numbers.
"""

from __future__ import annotations

import base64
import hashlib
import zlib
from collections.abc import Iterable, Iterator

import pyarrow as pa
from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F

from fuzzyplace.llm.common import bounded_batches, freed, made, release, shared_path, stored

VERSION = b"WARC/1.1"
#: Bytes of HTTP block in a segment, bytes in a transfer chunk, records in a file.
SEGMENT_BYTES = 32_768
CHUNK_BYTES = 8_192
FILE_RECORDS = 1_000
#: Bytes of packed and of unpacked data that the reader takes at a time, of a record's headers at most, and
#: of rows that are sent on at a time.
PIECE, HEADER_BYTES, SENT_BYTES = 1 << 18, 1 << 16, 2_000_000
#: Look-up rows (40 bytes each) that may be broadcast; beyond, they meet by shuffle.
BROADCAST_ROWS = 500_000
#: The WARC date of generated records and the revisit profile.
DATE = "2024-01-01T00:00:00Z"
PROFILE = "http://netpreserve.org/warc/1.1/revisit/identical-payload-digest"


def sha1_base32(data: bytes) -> str:
    return base64.b32encode(hashlib.sha1(data).digest()).decode()


def record_uri(i: int | None, row: int, part: int = 1) -> str:
    """The name of a record: its id, the number of its row, and the segment beyond the first."""
    return f"urn:record:{'' if i is None else i}:{row}" + (f":{part}" if part > 1 else "")


def chunked(data: bytes, size: int = CHUNK_BYTES) -> bytes:
    """Chunked transfer coding of a body."""
    parts = [b"%x\r\n%b\r\n" % (len(c), c) for c in (data[i : i + size] for i in range(0, len(data), size))]
    return b"".join([*parts, b"0\r\n\r\n"])


def dechunk(data: bytes) -> bytes | None:
    """The body behind chunked transfer coding; None if the framing is broken."""
    out, at = [], 0
    while True:
        line = data.find(b"\r\n", at)
        if line < 0:
            return None
        try:
            size = int(data[at:line].split(b";")[0].strip(), 16)
        except ValueError:
            return None
        at = line + 2
        if size == 0:
            return b"".join(out)
        if data[at + size : at + size + 2] != b"\r\n":
            return None
        out.append(data[at : at + size])
        at += size + 2


def record(headers: list[tuple[str, object]], block: bytes) -> bytes:
    """One WARC record, with the two line ends that close it."""
    head = b"\r\n".join([VERSION, *(f"{k}: {v}".encode() for k, v in headers), b"Content-Length: %d" % len(block)])
    return b"%b\r\n\r\n%b\r\n\r\n" % (head, block)


def records_of(i: int | None, row: int, uri: str | None, payload: bytes, digest: bytes, segment_bytes: int = SEGMENT_BYTES) -> Iterator[bytes]:
    """The records of one payload: a response, whole or in segments."""
    block = b"HTTP/1.1 200 OK\r\nContent-Type: text/html; charset=utf-8\r\nTransfer-Encoding: chunked\r\n\r\n" + chunked(payload)
    common, kind = _common(i, uri, digest), ("Content-Type", "application/http; msgtype=response")
    parts = max(1, -(-len(block) // segment_bytes))
    for n in range(1, parts + 1):
        own = [("WARC-Type", "response" if n == 1 else "continuation"), ("WARC-Record-ID", f"<{record_uri(i, row, n)}>")]
        own += common if n == 1 else common[:2]
        if parts > 1:
            own.append(("WARC-Segment-Number", n))
            own += [("WARC-Segment-Origin-ID", f"<{record_uri(i, row)}>")] * (n > 1)
            own += [("WARC-Segment-Total-Length", len(block))] * (n == parts)
        yield record([*own, kind] if n == 1 else own, block[(n - 1) * segment_bytes : n * segment_bytes])


def revisit_of(i: int | None, row: int, uri: str | None, length: int, digest: bytes, other: int | None, other_row: int) -> bytes:
    """The record of a payload that another record holds."""
    block = b"HTTP/1.1 200 OK\r\nContent-Type: text/html; charset=utf-8\r\nContent-Length: %d\r\n\r\n" % length
    own = [("WARC-Type", "revisit"), ("WARC-Record-ID", f"<{record_uri(i, row)}>"), *_common(i, uri, digest)]
    return record([*own, ("WARC-Refers-To", f"<{record_uri(other, other_row)}>"), ("WARC-Profile", PROFILE), ("Content-Type", "application/http; msgtype=response")], block)


def _common(i: int | None, uri: str | None, digest: bytes) -> list[tuple[str, object]]:
    target = (uri or f"urn:page:{i}").replace("\r", "%0D").replace("\n", "%0A")
    return [("WARC-Target-URI", target), ("WARC-Date", DATE), ("WARC-Payload-Digest", f"sha1:{base64.b32encode(digest).decode()}")]


def unpacked(content: bytes) -> Iterator[bytes]:
    """The bytes of a file of gzip members, in pieces; up to the damage if there is any."""
    member = zlib.decompressobj(31)
    for at in range(0, len(content), PIECE):
        piece = content[at : at + PIECE]
        while piece:
            try:
                yield member.decompress(piece, PIECE)
            except zlib.error:
                return
            piece = member.unconsumed_tail
            if member.eof:
                piece, member = member.unused_data, zlib.decompressobj(31)


def parse_records(pieces: Iterable[bytes]) -> Iterator[tuple[dict[str, str], bytes]]:
    """(headers in lower case, block) of each whole record of a stream; a record at a time is held."""
    source, held, at = iter(pieces), bytearray(), 0

    def reach(end: int) -> bool:
        """Take in the stream up to a place of what is held."""
        while len(held) < end:
            if (piece := next(source, None)) is None:
                return False
            held.extend(piece)
        return True

    while True:
        if at > PIECE:
            del held[:at]
            at = 0
        if (mark := held.find(b"WARC/1.", at)) < 0:
            at = max(at, len(held) - 6)
            if not reach(len(held) + 1):
                return
            continue
        at = mark
        while (end := held.find(b"\r\n\r\n", at, at + HEADER_BYTES)) < 0 and len(held) < at + HEADER_BYTES and reach(len(held) + 1):
            pass
        if end < 0:
            at += 7  # no headers: look for the next record mark
            continue
        headers = {}
        for line in bytes(held[at:end]).split(b"\r\n")[1:]:
            name, _, value = line.partition(b":")
            headers[name.strip().lower().decode("latin-1")] = value.strip().decode("utf-8", "replace")
        length, start = headers.get("content-length", ""), end + 4
        stop = start + int(length) if length.isdigit() else -1
        if stop < 0 or not reach(stop + 4) or held[stop : stop + 4] != b"\r\n\r\n":
            at += 7  # damaged
            continue
        yield headers, bytes(held[start:stop])
        at = stop + 4


def _http(block: bytes) -> tuple[dict[str, str], bytes]:
    head, _, body = block.partition(b"\r\n\r\n")
    pairs = (line.partition(b":") for line in head.split(b"\r\n")[1:])
    return {k.strip().lower().decode("latin-1"): v.strip().decode("latin-1") for k, _, v in pairs}, body


def finish(block: bytes, digest: str) -> tuple[bytes | None, bool]:
    """The payload behind a whole HTTP block, and whether its digest is the stated one."""
    http, body = _http(block)
    payload = dechunk(body) if http.get("transfer-encoding", "").lower() == "chunked" else body
    return payload, payload is not None and (not digest or digest == f"sha1:{sha1_base32(payload)}")


def _name(uri: str) -> str:
    """What names a record, whoever wrote it."""
    return uri.strip().removeprefix("<").removesuffix(">").removeprefix("urn:record:")


def _number(uri: str) -> int | None:
    found = _name(uri).split(":")[0]
    return int(found) if found.lstrip("-").isdigit() else None


def _sent(schema: pa.Schema, rows: Iterable[tuple[int, tuple]]) -> Iterator[pa.RecordBatch]:
    """Batches of bounded size from (bytes, row)."""
    held, size = [], 0
    for weight, row in rows:
        held.append(row)
        size += weight + 100
        if size > SENT_BYTES:
            yield pa.RecordBatch.from_arrays([pa.array(c, f.type) for c, f in zip(zip(*held, strict=True), schema, strict=True)], schema=schema)
            held, size = [], 0
    if held:
        yield pa.RecordBatch.from_arrays([pa.array(c, f.type) for c, f in zip(zip(*held, strict=True), schema, strict=True)], schema=schema)


def write_archives(pages: DataFrame, path: str, id_col: str = "page_id", uri_col: str = "url", payload_col: str = "html", segment_bytes: int = SEGMENT_BYTES, file_records: int = FILE_RECORDS) -> None:
    """Write one record set per row as gzip-compressed WARC files below ``path``."""
    spark, since = pages.sparkSession, made()
    bounded_batches(spark)
    rows = pages.select(F.col(id_col).cast("long").alias("id"), F.col(uri_col).cast("string").alias("uri"), F.coalesce(F.encode(F.col(payload_col), "UTF-8"), F.lit(b"")).alias("payload"))
    # The table gives every row a number that stays, whatever is read again.
    rows = stored(rows.select(F.monotonically_increasing_id().alias("row"), "id", "uri", F.unhex(F.sha1("payload")).alias("digest"), "payload"), "pages")
    # Only digests that occur more than once need a look-up: rows in, one row a digest out.
    owners = rows.groupBy("digest").agg(F.max(F.struct("id", "row")).alias("owner"), F.count(F.lit(1)).alias("copies")).where("copies > 1")
    owners = stored(owners.select("digest", F.col("owner.id").alias("owner"), F.col("owner.row").alias("owner_row")), "owners")
    if owners.count() <= BROADCAST_ROWS:
        marked = rows.join(F.broadcast(owners), "digest", "left")
    else:
        # Digests and row numbers meet first, so copies of one payload never gather with their bytes.
        copies = rows.select("row", "digest").join(owners, "digest").where("row <> owner_row").select("row", "owner", "owner_row")
        marked = rows.join(copies, "row", "left")
    again = F.col("owner_row").isNotNull() & (F.col("owner_row") != F.col("row"))
    marked = marked.select("row", "id", "uri", "digest", F.length("payload").alias("length"), F.when(~F.coalesce(again, F.lit(False)), F.col("payload")).alias("payload"), "owner", "owner_row")
    schema = pa.schema([("record", pa.binary())])

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        def lines() -> Iterator[tuple[int, tuple]]:
            for batch in batches:
                for row, i, uri, digest, length, payload, owner, owner_row in zip(*(c.to_pylist() for c in batch.columns), strict=True):
                    for one in (revisit_of(i, row, uri, length, digest, owner, owner_row),) if payload is None else records_of(i, row, uri, payload, digest, segment_bytes):
                        yield len(one), (one[:-1],)

        yield from _sent(schema, lines())
        freed()

    lines = marked.mapInArrow(run, "record binary").select(F.col("record").cast("string").alias("value"))
    lines.write.option("lineSep", "\n").option("compression", "gzip").option("maxRecordsPerFile", file_records).text(path)
    release(spark, since)


def read_records(spark: SparkSession, path: str, payloads: bool = True) -> DataFrame:
    """One row per record of all archives below a path.

    Unsegmented responses and revisits are finished (payload decoded and verified, and kept if
    ``payloads`` says so); segments keep their block for reassembly. ``record`` names the record, or the
    origin of a segment.
    """
    bounded_batches(spark)
    files = spark.read.format("binaryFile").option("pathGlobFilter", "*.gz").load(path).select("content")
    fields = [("record", pa.string()), ("id", pa.int64()), ("type", pa.string()), ("refers_to", pa.int64()), ("digest", pa.string()), ("length", pa.int64()), ("origin", pa.int64()), ("segment", pa.int32()), ("total", pa.int64()), ("complete", pa.bool_()), ("payload", pa.binary())]
    schema = pa.schema(fields)

    def row(h: dict[str, str], block: bytes) -> tuple:
        uri, kind, digest = h.get("warc-record-id", ""), h.get("warc-type"), h.get("warc-payload-digest", "")
        i, bare = _number(uri), digest.removeprefix("sha1:") or None
        if h.get("warc-segment-number", "").isdigit():
            origin = h.get("warc-segment-origin-id", "") if kind == "continuation" else uri
            total = h.get("warc-segment-total-length", "")
            return _name(origin), i, kind, None, bare, None, _number(origin), int(h["warc-segment-number"]), int(total) if total.isdigit() else None, False, block
        if kind == "revisit":
            length = _http(block)[0].get("content-length", "")
            return _name(uri), i, kind, _number(h.get("warc-refers-to", "")), bare, int(length) if length.isdigit() else None, None, None, None, True, None
        payload, ok = finish(block, digest)
        return _name(uri), i, kind, None, sha1_base32(payload) if ok else bare, len(payload) if ok else None, None, None, None, ok, payload if ok and payloads else None

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        found = (row(h, block) for batch in batches for content in batch.column(0) for h, block in parse_records(unpacked(content.as_py())))
        yield from _sent(schema, ((len(r[-1] or b""), r) for r in found))
        freed()

    return files.mapInArrow(run, "record string, id long, type string, refers_to long, digest string, length long, origin long, segment int, total long, complete boolean, payload binary")


def reassemble(records: DataFrame, payloads: bool = True) -> DataFrame:
    """Segments joined to whole responses: (id, type, refers_to, digest, length, complete, payload).

    Records are dealt by their origin's name and pass in order of their segments; a task holds the segments of
    one payload, which is one value of the result anyway.
    """
    bounded_batches(records.sparkSession)
    schema = pa.schema([("id", pa.int64()), ("type", pa.string()), ("refers_to", pa.int64()), ("digest", pa.string()), ("length", pa.int64()), ("complete", pa.bool_()), ("payload", pa.binary())])

    def joined(segments: list[tuple]) -> tuple:
        """Of (origin, segment, total, digest, block), in order."""
        block = b"".join(s[4] for s in segments)
        digest = segments[0][3]
        whole = [s[1] for s in segments] == list(range(1, len(segments) + 1)) and segments[-1][2] == len(block)
        payload, ok = finish(block, f"sha1:{digest}" if digest else "") if whole else (None, False)
        return segments[0][0], "response", None, sha1_base32(payload) if ok else digest, len(payload) if ok else None, ok, payload if ok and payloads else None

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        def rows() -> Iterator[tuple]:
            current, segments = None, []
            for batch in batches:
                for record, i, kind, refers_to, digest, length, origin, segment, total, complete, payload in zip(*(batch.column(c) for c in range(batch.num_columns)), strict=True):
                    if segments and record.as_py() != current:
                        yield joined(segments)
                        segments = []
                    if segment.as_py() is None:
                        yield tuple(x.as_py() for x in (i, kind, refers_to, digest, length, complete, payload))
                    else:
                        current = record.as_py()
                        segments.append(tuple(x.as_py() for x in (origin, segment, total, digest, payload)))
            if segments:
                yield joined(segments)

        yield from _sent(schema, ((len(r[-1] or b""), r) for r in rows()))
        freed()

    columns = ["record", "id", "type", "refers_to", "digest", "length", "origin", "segment", "total", "complete", "payload"]
    dealt = records.select(columns).repartition("record").sortWithinPartitions("record", "segment")
    return dealt.mapInArrow(run, "id long, type string, refers_to long, digest string, length long, complete boolean, payload binary")


def digest(pages: DataFrame) -> DataFrame:
    """Write all pages as archives in the shared folder, read them back, and give each page's digest."""
    spark = pages.sparkSession
    path = shared_path(spark, "warc")
    write_archives(pages, path)
    got = reassemble(read_records(spark, path, payloads=False), payloads=False)
    return got.select(F.col("id").alias("page_id"), F.col("length").alias("payload_bytes"), F.col("digest").alias("payload_digest"), F.col("type").alias("record_type"), "refers_to", "complete")
