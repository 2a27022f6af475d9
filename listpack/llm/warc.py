"""WARC archives: writing with revisit records, and reading by boundary-chain verification.

Writing is one DataFrame plan: records are UTF-8 text and the writer's line separator is the blank line that ends a record, so
archives land on any file system that Spark writes to. Reading trusts no magic: each place where a version line begins is a
candidate with a successor, header end + Content-Length + 4; pointer jumping from the start of the file marks what is
reachable in log(records) steps, and a version line inside a payload, which nothing reachable points to, is left out.
"""

from __future__ import annotations

import base64
import gzip
import hashlib
import re
import uuid
from collections.abc import Iterator

import numpy as np
from pyspark.sql import Column, DataFrame
from pyspark.sql import functions as F

from .common import shared_dir, stored, table

#: Pages in a file at most; a reading task holds one file.
RECORDS_PER_FILE = 2_000
CRLF = "\r\n"
#: Fixed values of the formats: digits of base 32 as Spark writes them and as RFC 4648 does, and WARC's profile for revisits.
DIGITS, ALPHABET = "0123456789ABCDEFGHIJKLMNOPQRSTUV", "ABCDEFGHIJKLMNOPQRSTUVWXYZ234567"
PROFILE = "http://netpreserve.org/warc/1.1/revisit/identical-payload-digest"
_MAGIC = re.compile(rb"WARC/1\.[01]\r\n")


def base32_sha1(payload: Column) -> Column:
    """SHA-1 in base 32: five bytes, ten hex digits, are eight digits."""
    digest = F.sha1(payload)
    parts = (F.lpad(F.conv(F.substring(digest, 1 + 10 * i, 10), 16, 32), 8, "0") for i in range(4))
    return F.translate(F.concat(*parts), DIGITS, ALPHABET)


def _urn(page_id: Column) -> Column:
    h = F.md5(F.coalesce(page_id.cast("string"), F.lit("null")).cast("binary"))
    cut = (F.substring(h, a, n) for a, n in ((1, 8), (9, 4), (13, 4), (17, 4), (21, 12)))
    return F.concat(F.lit("<urn:uuid:"), F.concat_ws("-", *cut), F.lit(">"))


def records(pages: DataFrame, least_bytes: int = 0, date: str = "2024-01-01T00:00:00Z") -> DataFrame:
    """One column, `value`: the records without the blank line that ends each.

    Of pages with equal payloads of least_bytes or more, the one with the smallest page_id is a response and the others revisit it. Rows alike in page_id and payload are all responses; a null page_id
    revisits any other and is a response if there is none. A null html is an empty payload; a null url has no target; other columns are not read.
    """
    html = F.coalesce(F.col("html"), F.lit(""))
    p = pages.select("page_id", "url", html.alias("html"))
    p = p.withColumns({"n": F.octet_length("html").cast("long"), "digest": base32_sha1(F.col("html").cast("binary"))})
    first = stored(p.groupBy("digest", "n").agg(F.min("page_id").alias("first")), "first")
    p = p.join(first, ["digest", "n"])
    own = (F.col("n") < least_bytes) | F.col("first").isNull() | F.col("page_id").eqNullSafe(F.col("first"))
    http = F.concat(F.lit(f"HTTP/1.1 200 OK{CRLF}Content-Type: text/html; charset=UTF-8{CRLF}Content-Length: "), F.col("n").cast("string"), F.lit(CRLF * 2))
    p = p.withColumns({"own": own, "http": http})
    line = lambda name, value: F.concat(F.lit(f"{name}: "), value.cast("string"))
    uri = F.regexp_replace(F.col("url"), "[\r\n]+", "%0D%0A")
    head = F.concat_ws(
        CRLF, F.lit("WARC/1.1"), line("WARC-Type", F.when(F.col("own"), "response").otherwise("revisit")), line("WARC-Record-ID", _urn(F.col("page_id"))), line("WARC-Date", F.lit(date)),
        line("WARC-Target-URI", uri), line("WARC-Payload-Digest", F.concat(F.lit("sha1:"), "digest")), line("X-Page-ID", F.col("page_id")),
        F.when(~F.col("own"), F.concat_ws(CRLF, line("WARC-Profile", F.lit(PROFILE)), line("WARC-Refers-To", _urn(F.col("first"))), line("X-Refers-To-Page", F.col("first")))),
        line("Content-Type", F.lit("application/http; msgtype=response")), line("Content-Length", F.octet_length("http") + F.when(F.col("own"), F.col("n")).otherwise(0)),
    )
    return p.select(F.concat(head, F.lit(CRLF * 2), F.col("http"), F.when(F.col("own"), F.col("html")).otherwise("")).alias("value"))


def write_warc(pages: DataFrame, path: str, least_bytes: int = 0, compression: str = "gzip") -> None:
    """Archives of RECORDS_PER_FILE records at most; compression "gzip" (one member a file) or "none"."""
    records(pages, least_bytes).write.option("lineSep", CRLF * 2).option("maxRecordsPerFile", RECORDS_PER_FILE).option("compression", compression).text(path)


def unpacked(data: bytes) -> bytes:
    """The archive's bytes: all gzip members, or data as it is."""
    return gzip.decompress(data) if data[:2] == b"\x1f\x8b" else data


def chain(data: bytes) -> list[tuple[int, int, int]]:
    """(start, end of header, end of block) of the records reachable from the start of an archive."""
    found = []
    for m in _MAGIC.finditer(data):
        end = data.find(b"\r\n\r\n", m.end() - 2)
        length = re.search(rb"\r\ncontent-length:[ \t]*(\d+)[ \t]*(?=\r\n|$)", data[m.end() - 2 : end], re.I) if end >= 0 else None
        if length and end + 4 + int(length[1]) <= len(data):
            found.append((m.start(), end + 4, end + 4 + int(length[1])))
    n = len(found)
    if not n or found[0][0]:
        return []
    at, after = np.array([x[0] for x in found]), np.array([x[2] + 4 for x in found])
    spot = np.searchsorted(at, after)
    jump = np.append(np.where((spot < n) & (np.append(at, -1)[np.minimum(spot, n)] == after), spot, n), n)  # n: nothing follows
    reached = np.zeros(n + 1, dtype=bool)
    reached[0] = True
    for _ in range(n.bit_length()):
        reached[jump[np.flatnonzero(reached)]] = True
        jump = jump[jump]
    return [x for x, r in zip(found, reached) if r]


def read_warc(spark, path: str) -> DataFrame:
    """page_id, url, record_type, refers_to, payload_bytes, payload_digest and payload (null for revisits) of an archive's records. The digest of a response is
    taken from its payload. Files are read whole, one by one; those that do not begin with a record give none."""

    def run(batches: Iterator) -> Iterator:
        import pyarrow as pa

        for batch in batches:
            for content in batch.column("content"):
                data, out = unpacked(content.as_py()), []
                for start, head, end in chain(data):
                    fields = {k.strip().lower(): v.strip() for k, _, v in (x.partition(":") for x in data[start:head].decode("utf-8", "replace").split(CRLF)[1:])}
                    split = data.find(b"\r\n\r\n", head, end)
                    body = data[split + 4 : end] if split >= 0 else b""
                    size = re.search(rb"(?i)\r\ncontent-length:[ \t]*(\d+)", data[head : split + 2 if split >= 0 else end])
                    own = fields.get("warc-type") != "revisit"
                    digest = base64.b32encode(hashlib.sha1(body).digest()).decode() if own else fields.get("warc-payload-digest", "").removeprefix("sha1:")
                    number = lambda x: int(x) if x is not None and re.fullmatch(r"-?\d+", x) else None
                    out.append((number(fields.get("x-page-id")), fields.get("warc-target-uri"), fields.get("warc-type"), number(fields.get("x-refers-to-page")), len(body) if own else int(size[1]) if size else None, digest, body if own else None))
                names, kinds = ["page_id", "url", "record_type", "refers_to", "payload_bytes", "payload_digest", "payload"], [pa.int64(), pa.string(), pa.string(), pa.int64(), pa.int64(), pa.string(), pa.binary()]
                for i in range(0, len(out), 500):
                    yield pa.RecordBatch.from_arrays([pa.array([r[c] for r in out[i : i + 500]], t) for c, t in enumerate(kinds)], names=names)

    files = spark.read.format("binaryFile").load(path).select("content")
    return files.mapInArrow(run, "page_id long, url string, record_type string, refers_to long, payload_bytes long, payload_digest string, payload binary")


def op6_warc(spark, sf_dir: str) -> DataFrame:
    path = f"{shared_dir(spark)}/listpack-warc-{uuid.uuid4().hex}"
    write_warc(table(spark, sf_dir, "pages"), path)
    return read_warc(spark, path).select("page_id", "payload_bytes", "payload_digest", "record_type", "refers_to")


OP6_SQL = """
WITH p AS (SELECT page_id, coalesce(html, '') AS html, sha1(coalesce(html, '')) AS h FROM pages),
f AS (SELECT h, strlen(html) AS n, min(page_id) AS refers FROM p GROUP BY h, strlen(html)),
parts AS (SELECT h, list_transform([0, 1, 2, 3], lambda i: ('0x' || substr(h, 1 + 10 * i, 10))::BIGINT) AS v FROM f)
SELECT page_id, CAST(strlen(html) AS BIGINT) AS payload_bytes,
  array_to_string(list_transform(range(32), lambda j: substr('ABCDEFGHIJKLMNOPQRSTUVWXYZ234567', CAST((v[j // 8 + 1] >> (35 - 5 * (j % 8))) & 31 AS BIGINT) + 1, 1)), '') AS payload_digest,
  CASE WHEN page_id = refers THEN 'response' ELSE 'revisit' END AS record_type,
  CASE WHEN page_id = refers THEN NULL ELSE refers END AS refers_to
FROM p JOIN f ON p.h = f.h AND strlen(p.html) = f.n JOIN parts ON parts.h = p.h
"""
