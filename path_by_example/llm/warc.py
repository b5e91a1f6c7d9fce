"""WARC archives: write page captures, read any archive back, assemble the records of a transaction.

A capture is three records: a request, a response (or, for a payload another page already has, a
revisit) and a metadata record; request and metadata name the main record in WARC-Concurrent-To.
``write_captures`` builds the records as strings and lets Spark's text writer put them down, on any
file system Spark can write: a record ends in CR LF CR LF, the last LF being the writer's line end.
``read_records`` takes archives through Spark's binary reader, plain or gzip (one member or one a
record), unpacks them piece by piece and walks them by Content-Length, so a payload may hold anything and
a task holds the packed file and one record. Files are bounded by records and, through them, by bytes:
captures with payloads over ``LARGE`` bytes go to files of fewer records. ``assemble`` groups the records of a capture by concurrent-to identifier
with partial aggregates only: no task gathers the records of a hot page or payload.

Defined results: a null html is an empty payload; a null url is written as ``urn:page:`` and the
page_id, and white space or control characters in a url are percent-encoded; a null page_id is
written as an empty field and comes back null. Rows that repeat page_id, url and html have one
record identifier and come back as often as they were put in; rows that share only the page_id are
captures of their own. Of equal payloads the largest (page_id, url) is the response, nulls last. Damage
in an archive ends no job: a record whose header is cut or states no length, or whose block or gzip member
is cut short, comes back with ``damage`` saying so and with what there is of it, reading goes on at the next
record, and ``assemble`` leaves damaged records out. Bytes between records are passed over. Other columns
of pages are not read.
"""

from __future__ import annotations

import base64
import hashlib
import re
import zlib
from collections.abc import Iterator

import pyarrow as pa
from pyspark.sql import Column, DataFrame, SparkSession
from pyspark.sql import functions as F

from path_by_example.llm.storage import new_path, table

DATE = "2024-01-01T00:00:00Z"
RECORDS_PER_FILE, LARGE, FILE_BYTES = 12_000, 1 << 17, 1 << 29
_PIECE = 1 << 20
CRLF = "\r\n"


def base32_sha1(hexadecimal: Column) -> Column:
    """The bare upper-case base-32 form of a SHA-1 given in hexadecimal: 10 digits are 8 characters."""
    groups = [
        F.lpad(F.conv(F.substring(hexadecimal, 1 + 10 * i, 10), 16, 32), 8, "0") for i in range(4)
    ]
    return F.translate(F.concat(*groups), "0123456789ABCDEFGHIJKLMNOPQRSTUV", "ABCDEFGHIJKLMNOPQRSTUVWXYZ234567")


def _uuid(kind: str, *parts: Column) -> Column:
    h = F.md5(F.concat_ws("|", F.lit(kind), *[F.coalesce(p.cast("string"), F.lit("-")) for p in parts]))
    cut = [F.substring(h, a, n) for a, n in ((1, 8), (9, 4), (13, 4), (17, 4), (21, 12))]
    return F.concat(F.lit("<urn:uuid:"), F.concat_ws("-", *cut), F.lit(">"))


def _record(kind: Column | str, ident: Column, headers: list[tuple[str, Column | str | None]], block: Column) -> Column:
    """One record; a header whose value is null is left out."""
    as_col = lambda x: F.lit(x) if isinstance(x, str) else x
    lines = [F.lit("WARC/1.1"), F.concat(F.lit("WARC-Type: "), as_col(kind)), F.concat(F.lit("WARC-Record-ID: "), ident)]
    lines += [F.concat(F.lit(f"{name}: "), as_col(value)) for name, value in [("WARC-Date", DATE), *headers]]
    lines += [F.concat(F.lit("Content-Length: "), F.octet_length(block).cast("string"))]
    return F.concat(F.concat_ws(CRLF, *lines), F.lit(CRLF * 2), block, F.lit(CRLF + "\r"))


def capture_records(pages: DataFrame, dedupe_from: int = 0) -> DataFrame:
    """One row a page with its three records. Payloads of ``dedupe_from`` bytes or more are written once."""
    html = F.coalesce(F.col("html").cast("string"), F.lit(""))
    base = pages.select(
        F.col("page_id").cast("long").alias("page_id"),
        F.regexp_replace(
            F.coalesce(F.col("url").cast("string"), F.concat(F.lit("urn:page:"), F.coalesce(F.col("page_id").cast("string"), F.lit("")))),
            r"[\s\x00-\x1F\x7F]", "%20").alias("url"),
        html.alias("html"),
        F.sha1(html.cast("binary")).alias("hex"),
        F.octet_length(html).cast("long").alias("bytes"),
    )
    first = (
        base.filter(F.col("bytes") >= dedupe_from)
        .groupBy("hex")
        .agg(F.max(F.struct(F.coalesce("page_id", F.lit(-(1 << 63))).alias("order"), "url", "page_id")).alias("origin"), F.count(F.lit(1)).alias("n"))
        .filter("n > 1")
        .select("hex", "origin")
    )
    with_origin = base.join(first, "hex", "left")
    main_id = _uuid("main", F.col("page_id"), F.col("url"), F.col("hex"))
    origin_id = _uuid("main", F.col("origin.page_id"), F.col("origin.url"), F.col("hex"))
    kind = F.when(F.col("origin").isNull() | (main_id == origin_id), "response").otherwise("revisit")
    row = with_origin.select("*", main_id.alias("main_id"), origin_id.alias("origin_id"), kind.alias("kind"))

    digest = F.concat(F.lit("sha1:"), base32_sha1(F.col("hex")))
    again = F.col("kind") == "revisit"
    http = F.concat(
        F.lit(f"HTTP/1.1 200 OK{CRLF}Content-Type: text/html; charset=utf-8{CRLF}Content-Length: "),
        F.col("bytes").cast("string"), F.lit(CRLF * 2),
    )
    main = _record(
        F.col("kind"),
        F.col("main_id"),
        [
            ("WARC-Target-URI", F.col("url")),
            ("WARC-Payload-Digest", digest),
            ("WARC-Profile", F.when(again, "http://netpreserve.org/warc/1.1/revisit/identical-payload-digest")),
            ("WARC-Refers-To", F.when(again, F.col("origin_id"))),
            ("WARC-Refers-To-Target-URI", F.when(again, F.col("origin.url"))),
            ("WARC-Refers-To-Date", F.when(again, DATE)),
            ("Content-Type", "application/http; msgtype=response"),
        ],
        F.when(again, http).otherwise(F.concat(http, F.col("html"))),
    )
    request = _record(
        "request",
        _uuid("request", F.col("page_id"), F.col("url"), F.col("hex")),
        [("WARC-Target-URI", F.col("url")), ("WARC-Concurrent-To", F.col("main_id")), ("Content-Type", "application/http; msgtype=request")],
        F.concat(F.lit("GET "), F.col("url"), F.lit(f" HTTP/1.1{CRLF}{CRLF}")),
    )
    text = lambda c: F.coalesce(c.cast("string"), F.lit(""))
    metadata = _record(
        "metadata",
        _uuid("metadata", F.col("page_id"), F.col("url"), F.col("hex")),
        [("WARC-Target-URI", F.col("url")), ("WARC-Concurrent-To", F.col("main_id")), ("Content-Type", "application/warc-fields")],
        F.concat(F.lit("pageId: "), text(F.col("page_id")), F.lit(f"{CRLF}refersToPageId: "),
                 F.when(again, text(F.col("origin.page_id"))).otherwise(""), F.lit(CRLF)),
    )
    return row.select(F.array(request, main, metadata).alias("records"), F.col("bytes").alias("payload_bytes"))


def write_captures(pages: DataFrame, path: str | None = None, dedupe_from: int = 0, compression: str = "gzip") -> str:
    """Write the archive and return its folder."""
    path = path or new_path(pages.sparkSession, "warc")
    rows = capture_records(pages, dedupe_from)
    longest = pages.agg(F.max(F.octet_length(F.col("html").cast("string")))).first()[0] or 0

    def put(some: DataFrame, n: int) -> None:
        values = some.select(F.explode("records").alias("value"))
        values.write.mode("append").option("maxRecordsPerFile", n).option("compression", compression).text(path)

    if longest <= LARGE:
        put(rows, RECORDS_PER_FILE)
    else:  # three records a capture, of which one holds a payload
        put(rows.filter(F.col("payload_bytes") <= LARGE), RECORDS_PER_FILE)
        put(rows.filter(F.col("payload_bytes") > LARGE), 3 * max(1, FILE_BYTES // longest))
    return path


FIELDS = (
    "record_type string, record_id string, concurrent_to string, refers_to string, target_uri string, date string, "
    "content_type string, header_digest string, http_length long, block_bytes long, payload_bytes long, "
    "payload_digest string, fields map<string,string>, payload binary, damage string"
)
_HEADER = re.compile(rb"^([^:\r\n]+):[ \t]*([^\r\n]*)", re.M)
#: A header block longer than this is damage.
HEADER_LIMIT = 1 << 20


def _unpacked(content: bytes) -> Iterator[bytes]:
    """The plain bytes of a file of gzip members, or of a plain file, in pieces; what a damaged member still gives comes first."""
    if content[:2] != b"\x1f\x8b":
        yield from (content[k : k + _PIECE] for k in range(0, len(content), _PIECE))
        return
    at = 0
    while at >= 0:
        member, taken = zlib.decompressobj(31), at
        try:
            while taken < len(content) and not member.eof:
                piece = content[taken : taken + _PIECE]
                taken += len(piece)
                while piece and not member.eof:
                    yield member.decompress(piece, _PIECE)
                    piece = member.unconsumed_tail
        except zlib.error:
            member = None
        # a sound member says where the next one starts; after a damaged one, the next that looks like one
        at = content.find(b"\x1f\x8b\x08", taken - len(member.unused_data) if member and member.eof else at + 3)


class _Pieces:
    """Bytes that come in pieces, read from the front."""

    def __init__(self, pieces: Iterator[bytes]):
        self.pieces, self.held, self.ended = pieces, bytearray(), False

    def more(self) -> bool:
        piece = next(self.pieces, None)
        self.ended = piece is None
        self.held += piece or b""
        return not self.ended

    def find(self, mark: bytes, limit: int | None = None) -> int:
        """The place of ``mark``; -1 if it doesn't come, or not within ``limit`` bytes."""
        searched = 0
        while (found := self.held.find(mark, searched)) < 0:
            searched = max(0, len(self.held) - len(mark) + 1)
            if (limit and len(self.held) > limit) or not self.more():
                return -1
        return found

    def skip_to(self, mark: bytes) -> bool:
        while (found := self.held.find(mark)) < 0:
            del self.held[: max(0, len(self.held) - len(mark) + 1)]
            if not self.more():
                return False
        del self.held[:found]
        return True

    def take(self, n: int) -> bytes:
        """n bytes, or what is left."""
        while len(self.held) < n and self.more():
            pass
        out = bytes(self.held[:n])
        del self.held[:n]
        return out


def _text(raw: bytes) -> str:
    return raw.decode("utf-8", "replace")


def parsed(content: bytes) -> Iterator[dict]:
    """The records of one archive."""
    data = _Pieces(_unpacked(content))
    while data.skip_to(b"WARC/"):
        end = data.find(b"\r\n\r\n", HEADER_LIMIT)
        if end < 0:  # no header ends here: the next mark may be that of a sound record
            top, size, damage = b"", 0, "cut header"
            data.take(5)
        else:
            top, damage = data.take(end + 4), None
        head = {_text(k).lower(): _text(v) for k, v in reversed(_HEADER.findall(top))}
        if damage is None:
            stated = head.get("content-length", "").strip()
            size, damage = (int(stated), None) if stated.isdecimal() else (0, "no length")
        block = data.take(size)
        if len(block) < size:
            damage = "short block"
        kind, media = head.get("warc-type"), head.get("content-type", "")
        payload, length, fields = block, None, None
        if media.startswith("application/http"):
            inside, _, payload = block.partition(b"\r\n\r\n")
            inner = {_text(k).lower(): _text(v) for k, v in _HEADER.findall(inside)}
            length = int(inner["content-length"]) if inner.get("content-length", "").isdecimal() else None
        elif media.startswith("application/warc-fields"):
            fields = list({_text(k): _text(v) for k, v in reversed(_HEADER.findall(block))}.items())
        yield {
            "record_type": kind, "record_id": head.get("warc-record-id"), "concurrent_to": head.get("warc-concurrent-to"),
            "refers_to": head.get("warc-refers-to"), "target_uri": head.get("warc-target-uri"), "date": head.get("warc-date"),
            "content_type": media, "header_digest": head.get("warc-payload-digest"), "http_length": length, "block_bytes": len(block),
            "payload_bytes": len(payload), "payload_digest": base64.b32encode(hashlib.sha1(payload).digest()).decode(),
            "fields": fields, "payload": payload, "damage": damage,
        }


def read_records(spark: SparkSession, path: str, payloads: bool = True) -> DataFrame:
    """All records under ``path``; without ``payloads`` they are measured and digested, not returned."""
    schema = pa.schema([
        *[(n, pa.string()) for n in ("record_type", "record_id", "concurrent_to", "refers_to", "target_uri", "date", "content_type", "header_digest")],
        ("http_length", pa.int64()), ("block_bytes", pa.int64()), ("payload_bytes", pa.int64()), ("payload_digest", pa.string()),
        ("fields", pa.map_(pa.string(), pa.string())), ("payload", pa.binary()), ("damage", pa.string()),
    ])

    def walk(batches):
        for batch in batches:
            for content in batch.column(0):
                rows = []
                held = 0
                for record in parsed(content.as_py()):
                    held += len(record["payload"])
                    rows.append(record if payloads else record | {"payload": None})
                    if len(rows) == 2000 or held > 1 << 24:
                        yield pa.RecordBatch.from_pylist(rows, schema)
                        rows, held = [], 0
                if rows:
                    yield pa.RecordBatch.from_pylist(rows, schema)

    files = spark.read.format("binaryFile").load(path).select("content")
    return files.mapInArrow(walk, FIELDS)


def assemble(records: DataFrame) -> DataFrame:
    """One nested row a capture: (capture_id, copies, main, request, metadata).

    A request, metadata or similar record belongs to the record it names as concurrent; a main record
    to itself. ``copies`` counts main records of the same identifier.
    """
    main = F.col("record_type").isin("response", "revisit", "resource")
    keyed = records.filter("damage is null").withColumn("capture_id", F.when(main, F.col("record_id")).otherwise(F.coalesce("concurrent_to", "record_id")))
    body = F.struct(*[c for c in records.columns if c not in ("fields", "payload", "damage")], *[c for c in ("payload",) if c in records.columns])
    field = lambda name: F.max(F.when(F.col("record_type") == "metadata", F.col("fields")[name]))
    return keyed.groupBy("capture_id").agg(
        F.count(F.when(main, 1)).alias("copies"),
        F.max(F.when(main, body)).alias("main"),
        F.max(F.when(F.col("record_type") == "request", body)).alias("request"),
        F.max(F.when(F.col("record_type") == "metadata", body)).alias("metadata"),
        field("pageId").alias("page_id"),
        field("refersToPageId").alias("refers_to_page_id"),
    )


def read_captures(spark: SparkSession, path: str, payloads: bool = True) -> DataFrame:
    records = read_records(spark, path, payloads)
    return assemble(records if payloads else records.drop("payload"))


def op3_warc(spark: SparkSession, sf_dir: str) -> DataFrame:
    archive = write_captures(table(spark, sf_dir, "pages").select("page_id", "url", "html"))
    captures = read_captures(spark, archive, payloads=False)
    again = F.col("main.record_type") == "revisit"
    number = lambda c: F.nullif(F.col(c), F.lit("")).cast("long")
    each = captures.withColumn("copy", F.explode(F.sequence(F.lit(1).cast("long"), F.col("copies"))))
    return each.select(
        number("page_id").alias("page_id"),
        F.when(again, F.col("main.http_length")).otherwise(F.col("main.payload_bytes")).alias("payload_bytes"),
        F.when(again, F.substring_index("main.header_digest", ":", -1)).otherwise(F.col("main.payload_digest")).alias("payload_digest"),
        F.col("main.record_type").alias("record_type"),
        number("refers_to_page_id").alias("refers_to"),
    )


_ALPHABET = "ABCDEFGHIJKLMNOPQRSTUVWXYZ234567"

SQL = {
    "op3_warc": f"""
WITH p AS (
  SELECT page_id, url, coalesce(html, '') AS h, sha1(coalesce(html, '')) AS x FROM pages),
d AS (
  SELECT page_id, octet_length(encode(h))::BIGINT AS payload_bytes, x,
         max(page_id) OVER (PARTITION BY x) AS origin,
         array_to_string(list_transform(range(32), lambda i:
           substr('{_ALPHABET}', 1 + ((('0x' || substr(x, 1 + 10 * (i // 8)::INTEGER, 10))::BIGINT >> (35 - 5 * (i % 8))::INTEGER) & 31)::INTEGER, 1)), '') AS payload_digest
  FROM p)
SELECT page_id, payload_bytes, payload_digest,
       CASE WHEN page_id = origin THEN 'response' ELSE 'revisit' END AS record_type,
       CASE WHEN page_id <> origin THEN origin END AS refers_to
FROM d"""
}
