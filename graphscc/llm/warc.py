"""WARC archives: an index is written with the records, and reads are coalesced byte ranges.

Every task writes its records as one gzip member each to an archive file of its own in the
shared folder, and returns an index row per record: file, offset, length, URL and digest. The
index is a Parquet table, committed by Spark, so a retried task leaves an unused file and no
wrong row. A reader sorts the wanted index rows by file and offset and merges neighbours into
one read.
"""

from __future__ import annotations

import hashlib
import uuid
import zlib
from collections.abc import Iterator

import pyarrow as pa
from pyarrow import fs
from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from graphscc.llm.common import pinned, shared_dir, table

SHORTEST = 100  # smaller payloads are never revisits
GAP = 64 << 10  # bytes of unwanted records that one read may span
SPAN = 8 << 20  # most bytes in one read
INDEX = "file string, offset long, length long, page_id long, url string, digest string"
FIELDS = ["file", "offset", "length", "page_id", "url", "digest"]
NO_DATE = "1970-01-01T00:00:00Z"  # pages carry no crawl time


def opened(uri: str) -> tuple[fs.FileSystem, str]:
    return fs.FileSystem.from_uri(uri)


def one_line(value: str | None) -> str:
    """A header value without line breaks; other control characters are kept out as well."""
    return "".join(c if c >= " " and c != "\x7f" else "%%%02X" % ord(c) for c in value or "")


def record(page_id: int | None, url: str | None, digest: str, size: int, payload: bytes, original: int | None, revisit: bool) -> bytes:
    head = [
        "WARC/1.1",
        f"WARC-Type: {'revisit' if revisit else 'response'}",
        f"WARC-Record-ID: <urn:page:{'' if page_id is None else page_id}>",
        f"WARC-Date: {NO_DATE}",
        f"WARC-Target-URI: {one_line(url)}",
        f"WARC-Payload-Digest: sha256:{digest}",
        f"X-Payload-Length: {size}",
    ]
    if revisit:
        head += ["WARC-Profile: http://netpreserve.org/warc/1.1/revisit/identical-payload-digest", f"WARC-Refers-To: <urn:page:{original}>"]
    body = b"" if revisit else payload
    head += ["Content-Type: text/html; charset=utf-8", f"Content-Length: {len(body)}", "", ""]
    return "\r\n".join(head).encode("utf-8") + body + b"\r\n\r\n"


def parsed(raw: bytes) -> tuple[dict[str, str], bytes]:
    head, _, rest = raw.partition(b"\r\n\r\n")
    lines = head.decode("utf-8").split("\r\n")
    fields = dict(line.split(": ", 1) if ": " in line else (line.rstrip(":"), "") for line in lines[1:])
    size = int(fields["Content-Length"])
    if len(rest) != size + 4 or rest[size:] != b"\r\n\r\n":
        raise ValueError("a WARC record does not end where its length says")
    return fields, rest[:size]


def number(text: str | None) -> int | None:
    inner = (text or "")[len("<urn:page:") : -1]
    return int(inner) if inner else None


def write_archives(pages: DataFrame, folder: str, key: str = "page_id", url: str = "url", html: str = "html") -> DataFrame:
    """Write one record per row of `pages` below `folder`; return the index as a table.

    Of equal payloads of at least SHORTEST bytes the row with the least key is a response and
    the others revisit it; smaller ones, and rows that repeat the response's key, are responses.
    Null html is an empty payload; a null key never becomes the response of others unless alone.
    Other columns are not carried, and an empty table gives an empty index. Payloads are never
    dealt by digest: digests meet without them, and only rows that revisit are joined back, by
    key and digest, so a body that a third of all pages share lies on no single task.
    """
    payload = F.coalesce(F.col(html), F.lit("")).cast("binary")
    rows = pages.select(F.col(key).cast("long").alias("page_id"), F.col(url).cast("string").alias("url"), payload.alias("payload"))
    rows = rows.withColumn("digest", F.sha2("payload", 256))
    marks = pinned(rows.where(F.octet_length("payload") >= SHORTEST).groupBy("digest", "page_id").agg(F.count(F.lit(1)).alias("n")), "digests")
    firsts = marks.groupBy("digest").agg(F.min("page_id").alias("original"), F.count(F.lit(1)).alias("keys")).where("keys > 1").drop("keys")
    again = marks.join(firsts, "digest").where("page_id is null or page_id <> original")
    again = again.select(F.col("page_id").alias("_page"), F.col("digest").alias("_same"), "original")
    known = rows.join(again, F.col("page_id").eqNullSafe(F.col("_page")) & (F.col("digest") == F.col("_same")), "left")
    known = known.select("page_id", "url", "payload", "digest", "original")

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        store, root = opened(folder)
        store.create_dir(root, recursive=True)
        name, out, at = f"{root}/{uuid.uuid4().hex}.warc.gz", None, 0
        for batch in batches:
            index: list[tuple] = []
            for page_id, link, body, digest, original in zip(*(c.to_pylist() for c in batch.columns)):
                out = out or store.open_output_stream(name, compression=None)  # members are compressed one by one
                revisit = original is not None and original != page_id
                packer = zlib.compressobj(5, zlib.DEFLATED, 31)
                member = packer.compress(record(page_id, link, digest, len(body), body, original, revisit)) + packer.flush()
                out.write(member)
                index.append((name, at, len(member), page_id, link, digest))
                at += len(member)
            kinds = (pa.string(), pa.int64(), pa.int64(), pa.int64(), pa.string(), pa.string())
            columns = list(zip(*index)) or [()] * len(FIELDS)
            yield pa.RecordBatch.from_arrays([pa.array(c, k) for c, k in zip(columns, kinds)], FIELDS)
        if out:
            out.close()

    return pinned(known.mapInArrow(run, INDEX), "warc-index")


def ranges(rows: list[tuple[int, int]], gap: int = GAP, span: int = SPAN) -> list[tuple[int, int, list[tuple[int, int]]]]:
    """Reads (start, stop, records) that cover sorted (offset, length) rows, neighbours together."""
    reads: list[tuple[int, int, list[tuple[int, int]]]] = []
    for offset, length in sorted(rows):
        if reads and offset - reads[-1][1] <= gap and offset + length - reads[-1][0] <= span:
            start, stop, held = reads[-1]
            held.append((offset, length))
            reads[-1] = start, max(stop, offset + length), held
        else:
            reads.append((offset, offset + length, [(offset, length)]))
    return reads


def read_archives(index: DataFrame, folder: str) -> DataFrame:
    """The records that `index` selects: header fields and payload, read back from the files.

    Rows are dealt by file and stretch of the file and sorted by offset; each task then merges
    ranges that lie close together.
    """

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        store, _ = opened(folder)
        held: dict[str, pa.NativeFile] = {}
        for batch in batches:
            files: dict[str, list[tuple[int, int]]] = {}
            for name, offset, length in zip(*(batch.column(i).to_pylist() for i in range(3))):
                files.setdefault(name, []).append((offset, length))
            for name, rows in files.items():
                if name not in held:
                    for other in held.values():
                        other.close()
                    held = {name: store.open_input_file(name)}
                for start, stop, records in ranges(rows):
                    block = held[name].read_at(stop - start, start)
                    out: list[tuple] = []
                    for offset, length in records:
                        raw = zlib.decompress(block[offset - start : offset - start + length], 31)
                        fields, body = parsed(raw)
                        digest = fields["WARC-Payload-Digest"].removeprefix("sha256:")
                        if fields["WARC-Type"] == "response" and hashlib.sha256(body).hexdigest() != digest:
                            raise ValueError(f"payload of {fields['WARC-Record-ID']} does not match its digest")
                        out.append((
                            number(fields["WARC-Record-ID"]), fields["WARC-Target-URI"], fields["WARC-Type"], digest,
                            int(fields["X-Payload-Length"]), number(fields.get("WARC-Refers-To")), body,
                        ))
                    kinds = (pa.int64(), pa.string(), pa.string(), pa.string(), pa.int64(), pa.int64(), pa.binary())
                    names = ["page_id", "url", "record_type", "payload_digest", "payload_bytes", "refers_to", "payload"]
                    yield pa.RecordBatch.from_arrays([pa.array(c, k) for c, k in zip(zip(*out), kinds)], names)

    near = index.select("file", "offset", "length", F.floor(F.col("offset") / (64 << 20)).alias("_part"))
    dealt = near.repartition("file", "_part").sortWithinPartitions("file", "offset").select("file", "offset", "length")
    schema = "page_id long, url string, record_type string, payload_digest string, payload_bytes long, refers_to long, payload binary"
    return dealt.mapInArrow(run, schema)


def op6_warc(spark, sf_dir: str) -> DataFrame:
    """One row per page, read back from the archives; null html is an empty response, repeated rows repeat."""
    folder = f"{shared_dir(spark)}/warc-{uuid.uuid4().hex}"
    index = write_archives(table(spark, sf_dir, "pages"), folder)
    back = read_archives(index, folder)
    return back.select("page_id", "payload_bytes", "payload_digest", "record_type", "refers_to")


SQL = """
WITH p AS (
  SELECT page_id, octet_length(encode(coalesce(html, ''))) AS payload_bytes,
    sha256(coalesce(html, '')) AS payload_digest
  FROM pages),
f AS (SELECT *, min(page_id) OVER (PARTITION BY payload_digest) AS original FROM p)
SELECT page_id, payload_bytes, payload_digest,
  CASE WHEN payload_bytes >= 100 AND page_id <> original THEN 'revisit' ELSE 'response' END AS record_type,
  CASE WHEN payload_bytes >= 100 AND page_id <> original THEN original END AS refers_to
FROM f
"""
