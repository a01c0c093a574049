"""Legacy ARC archives to WARC: header lines of both versions, declared lengths, synthesised WARC fields.

An ARC file opens with a filedesc record naming its version; a version-1 record line has five fields (URL, address,
date, type, length), a version-2 line ten. The converter reads each record by its declared length and makes the WARC
fields anew: identifier, ISO timestamp, record type, payload and block digests. Archives are chunks of about
CHUNK_BYTES in a Parquet table of the shared folder, one gzip member a record.
"""

from __future__ import annotations

import base64
import hashlib
import re
import uuid
import zlib

from pyspark import TaskContext
from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from .common import scratch, tidied

CHUNK_BYTES = 8_000_000
ARC_BYTES = 2_000_000  # page bytes of a legacy archive
LEAST_REVISIT = 1000
SPACE = uuid.uuid5(uuid.NAMESPACE_URL, "arc-to-warc")
FIELDS = {1: b"URL IP-address Archive-date Content-type Archive-length", 2: b"URL IP-address Archive-date Content-type Result-code Checksum Location Offset Filename Archive-length"}
EPOCH = "20000101000000"


def arc_header(version: int, date: str = EPOCH) -> bytes:
    body = b"%d 0 converter\n" % version + FIELDS[version] + b"\n"
    line = b"filedesc://legacy.arc 0.0.0.0 " + date.encode() + b" text/plain " + (b"" if version == 1 else b"200 - - 0 legacy.arc ") + b"%d\n" % len(body)
    return line + body + b"\n"


def arc_record(version: int, url: str | None, body: bytes, kind: str = "text/html", date: str = EPOCH, address: str = "0.0.0.0", offset: int = 0) -> bytes:
    """One ARC record; white space inside the URL is percent-encoded, a missing URL is a dash."""
    clean = re.sub(rb"[\x00-\x20\x7f]", lambda m: b"%%%02X" % m[0][0], (url or "-").encode("utf-8", "surrogatepass")) or b"-"
    front = b" ".join([clean, address.encode(), date.encode(), kind.encode()])
    if version == 2:
        front += b" 200 %s - %d legacy.arc" % (hashlib.sha1(body).hexdigest()[:16].encode(), offset)
    return front + b" %d\n" % len(body) + body + b"\n"


def read_arc(raw: bytes):
    """(version, fields, body) of each record after the filedesc record; ValueError where a length or line is wrong."""
    at, version = 0, None
    while at < len(raw):
        if raw[at : at + 1] in b"\r\n":
            at += 1
            continue
        end = raw.index(b"\n", at)
        parts = raw[at:end].rstrip(b"\r").split(b" ")
        size = int(parts[-1])
        body = raw[end + 1 : end + 1 + size]
        if len(body) != size:
            raise ValueError("record shorter than its declared length")
        at = end + 1 + size
        if version is None:
            if not parts[0].startswith(b"filedesc:"):
                raise ValueError("no filedesc record")
            version = int(body.split(b" ", 1)[0])
            if version not in FIELDS:
                raise ValueError(f"ARC version {version}")
            continue
        n = len(FIELDS[version].split())
        if len(parts) < n:
            raise ValueError("header line with too few fields")
        names = FIELDS[version].decode().split()
        yield version, dict(zip(names, [b" ".join(parts[: len(parts) - n + 1]), *parts[len(parts) - n + 1 :]])), body


def record_id(source_id) -> str:
    return f"<urn:uuid:{uuid.uuid5(SPACE, str(source_id))}>"


def warc_date(date: bytes) -> str:
    d = date.decode().ljust(14, "0")
    return f"{d[:4]}-{d[4:6]}-{d[6:8]}T{d[8:10]}:{d[10:12]}:{d[12:14]}Z"


def to_warc(fields: dict, payload: bytes, source_id, refers_to=None) -> bytes:
    """WARC record of an ARC record: a response, or a revisit (headers alone) of the record of refers_to."""
    http = b"HTTP/1.1 200 OK\r\nContent-Type: %s\r\nContent-Length: %d\r\n\r\n" % (fields["Content-type"], len(payload))
    block = http if refers_to is not None else http + payload
    head = [
        ("WARC-Type", "response" if refers_to is None else "revisit"),
        ("WARC-Record-ID", record_id(source_id)),
        ("WARC-Date", warc_date(fields["Archive-date"])),
        ("WARC-Target-URI", fields["URL"].decode("utf-8", "replace")),
        ("WARC-IP-Address", fields["IP-address"].decode()),
        ("WARC-Payload-Digest", "sha1:" + base64.b32encode(hashlib.sha1(payload).digest()).decode()),
        ("WARC-Block-Digest", "sha1:" + base64.b32encode(hashlib.sha1(block).digest()).decode()),
        ("Source-Id", "-" if source_id is None else str(source_id)),
    ]
    if refers_to is not None:
        head += [("WARC-Profile", "http://netpreserve.org/warc/1.0/revisit/identical-payload-digest"), ("WARC-Refers-To", record_id(refers_to)), ("Refers-To-Source-Id", str(refers_to))]
    head += [("Content-Type", "application/http; msgtype=response"), ("Content-Length", str(len(block)))]
    return b"WARC/1.0\r\n" + "".join(f"{k}: {v}\r\n" for k, v in head).encode() + b"\r\n" + block + b"\r\n\r\n"


def read_warc(raw: bytes):
    """(fields, block) of each record of an archive of gzip members or of plain records."""
    while raw:
        if raw[:2] == b"\x1f\x8b":
            tool = zlib.decompressobj(31)
            text = tool.decompress(raw)
            raw = tool.unused_data
        else:
            text, raw = raw, b""
        at = 0
        while at < len(text):
            end = text.index(b"\r\n\r\n", at)
            lines = text[at:end].decode().split("\r\n")
            if not lines[0].startswith("WARC/"):
                raise ValueError("not a WARC record")
            fields = dict(x.split(": ", 1) for x in lines[1:])
            size = int(fields["Content-Length"])
            yield fields, text[end + 4 : end + 4 + size]
            at = end + 4 + size + 4


def members(raw: bytes):
    """As read_warc for many gzip members, without copying the rest for each."""
    at = 0
    view = memoryview(raw)
    while at < len(raw):
        tool = zlib.decompressobj(31)
        text = tool.decompress(view[at : at + 65536])
        took = at + 65536
        parts = [text]
        while not tool.eof and took < len(raw):
            parts.append(tool.decompress(view[took : took + 1_000_000]))
            took += 1_000_000
        at = min(took, len(raw)) - len(tool.unused_data)
        yield from read_warc(b"".join(parts))


def roles(pages: DataFrame, id_col: str = "page_id", body_col: str = "html", least: int = LEAST_REVISIT) -> DataFrame:
    """pages with digest and refers_to: the largest id among rows of equal payload of at least so many bytes is the response.

    The largest id of each digest is pre-aggregated; the join back carries one row per digest on its small side, which
    lets adaptive execution split a digest that very many pages share. A group whose ids are all null has no revisits.
    """
    raw = F.coalesce(F.col(body_col).cast("string"), F.lit("")).cast("binary")
    rows = pages.select(F.col(id_col).cast("long").alias("page_id"), F.col("url").cast("string").alias("url"), raw.alias("body")).withColumn("digest", F.sha1("body"))
    first = rows.where(F.length("body") >= least).groupBy("digest").agg(F.max("page_id").alias("kept"), F.count("*").alias("n")).where("n > 1 and kept is not null").drop("n")
    out = rows.join(first, "digest", "left")
    return out.select("page_id", "url", "body", F.when(F.col("page_id").eqNullSafe(F.col("kept")), None).otherwise(F.col("kept")).alias("refers_to"))


def legacy_archives(rows: list[tuple]) -> list[tuple[bytes, list[tuple]]]:
    """ARC files of rows (page_id, url, body, refers_to), versions taking turns record by record, each with the rows it holds."""
    out = []
    for version, mine in ((1, rows[0::2]), (2, rows[1::2])):
        if mine:
            parts = [arc_header(version)]
            size = len(parts[0])
            for _, url, body, _ in mine:
                parts.append(arc_record(version, url, body, offset=size))
                size += len(parts[-1])
            out.append((b"".join(parts), mine))
    return out


def convert(rows: DataFrame, out: str, level: int = 1) -> None:
    """Rows as legacy ARC files of many records, walked by their declared lengths and converted to WARC, written to the table at out."""

    def run(batches):
        import pyarrow as pa

        part, seq, chunk, size = TaskContext.get().partitionId(), 0, [], 0
        schema = pa.schema([("part", pa.int64()), ("seq", pa.int64()), ("n_records", pa.int64()), ("warc", pa.binary())])

        def flush():
            nonlocal seq
            row = pa.RecordBatch.from_pylist([{"part": part, "seq": seq, "n_records": len(chunk), "warc": b"".join(chunk)}], schema=schema)
            seq += 1
            chunk.clear()
            return row

        def converted(held):
            for legacy, mine in legacy_archives(held):
                n = 0
                for (_, fields, payload), (name, _, _, refers) in zip(read_arc(legacy), mine):
                    tool = zlib.compressobj(level, zlib.DEFLATED, 31)
                    yield tool.compress(to_warc(fields, payload, name, refers)) + tool.flush()
                    n += 1
                if n != len(mine):
                    raise ValueError("records were lost on the way through the archive")

        for batch in batches:
            held, taken = [], 0
            for k, row in enumerate(zip(*[batch.column(c) for c in range(4)]), 1):
                held.append(tuple(x.as_py() for x in row))
                taken += len(held[-1][2])
                if taken > ARC_BYTES or k == batch.num_rows:
                    for record in converted(held):
                        chunk.append(record)
                        size += len(record)
                        if size > CHUNK_BYTES:
                            yield flush()
                            size = 0
                    held, taken = [], 0
        if chunk:
            yield flush()

    rows.select("page_id", "url", "body", "refers_to").mapInArrow(tidied(run), "part long, seq long, n_records long, warc binary").write.mode("overwrite").parquet(out)


def read(spark, out: str) -> DataFrame:
    """page_id, url, payload_bytes, payload_digest (hex), record_type, refers_to, record_id, date of every record in the archives."""

    def run(batches):
        import pyarrow as pa

        names = ["page_id", "url", "payload_bytes", "payload_digest", "record_type", "refers_to", "record_id", "date"]
        kinds = [pa.int64(), pa.string(), pa.int64(), pa.string(), pa.string(), pa.int64(), pa.string(), pa.string()]
        number = lambda x: None if x in (None, "-") else int(x)
        for batch in batches:
            for raw in batch.column(0):
                rows = []
                for f, block in members(raw.as_py()):
                    http, _, payload = block.partition(b"\r\n\r\n")
                    said = base64.b32decode(f["WARC-Payload-Digest"][5:])
                    if f["WARC-Type"] == "response" and hashlib.sha1(payload).digest() != said:
                        raise ValueError("payload does not match its digest")
                    rows.append((number(f["Source-Id"]), f["WARC-Target-URI"], int(re.search(rb"Content-Length: (\d+)", http)[1]), said.hex(), f["WARC-Type"], number(f.get("Refers-To-Source-Id")), f["WARC-Record-ID"], f["WARC-Date"]))
                if rows:
                    yield pa.RecordBatch.from_arrays([pa.array(x, k) for x, k in zip(zip(*rows), kinds)], names=names)

    return spark.read.parquet(out).select("warc").mapInArrow(tidied(run), "page_id long, url string, payload_bytes long, payload_digest string, record_type string, refers_to long, record_id string, date string")


def through_archives(pages: DataFrame, id_col: str = "page_id", body_col: str = "html") -> DataFrame:
    """Convert all pages to archives in the shared folder and read them back.

    A null page body is an empty payload, a null url a dash; null ids are never the kept one; repeated rows are
    records of their own; other columns are ignored; an empty table gives no rows.
    """
    out = scratch(pages.sparkSession, "archives")
    convert(roles(pages, id_col, body_col), out)
    return read(pages.sparkSession, out)
