"""WARC archives with revisit resolution.

Headers (digest, length, page, place) are gathered by payload digest; of equal payloads of at least MIN_BYTES the one
with the smallest page_id is written as response, the others as revisit records that refer to it.  Only headers are
shuffled: which rows revisit what is told to the files they stand in, and each page is written by the task that reads it.

An archive has a warcinfo record and then a gzip member of its own for each record, so a record can be read from its
offset alone.  Spark's text writer makes the files, so any file system Spark knows can hold them: a member ends with the
high byte of its length, which is zero below 16 MB, and that byte is the writer's line separator (a larger record takes
several members).  Reading streams through each archive and joins revisits to the responses they refer to.

Defined cases: a null html is the empty payload; very long ones are written whole; a null url is named after the page;
line ends and blanks in urls are percent-encoded; rows with the smallest page_id of their payload are all responses if
it repeats; a null page_id is kept, refers like any other and is referred to only by nothing; an empty table gives an
empty archive; extra columns are not read.
"""

from __future__ import annotations

import hashlib
import re
import uuid
import zlib
from collections.abc import Iterator
from datetime import datetime, timezone

import pyarrow as pa
from pyspark.sql import DataFrame, SparkSession, functions as F

from .common import look_up, new_path, places, settled, stored, table, written

MIN_BYTES = 100
#: An archive is closed after about so many bytes of payload.
FILE_BYTES = 512 << 20
#: A gzip member holds less than this, so that its length's high byte is zero.
MEMBER_BYTES = (1 << 24) - 1
GZIP_LEVEL = 4
HTTP = b"HTTP/1.1 200 OK\r\nContent-Type: text/html; charset=utf-8\r\n\r\n"
PROFILE = "http://netpreserve.org/warc/1.1/revisit/identical-payload-digest"
SOFTWARE = b"software: pagesections\r\nformat: WARC File Format 1.1\r\n"


def headers(placed: DataFrame) -> DataFrame:
    """page_id, digest, payload_bytes, _file, _row: what resolution needs of each page."""
    html = F.coalesce("row.html", F.lit(""))
    return placed.select(F.col("row.page_id").alias("page_id"), F.sha2(F.encode(html, "UTF-8"), 256).alias("digest"), F.octet_length(html).cast("long").alias("payload_bytes"), "_file", "_row")


def originals(heads: DataFrame) -> DataFrame:
    """digest, original (its smallest page_id), _n: of payloads that more than one row has and that may be referred to."""
    return heads.where(F.col("payload_bytes") >= MIN_BYTES).groupBy("digest").agg(F.min("page_id").alias("original"), F.count("*").alias("_n")).where("_n > 1 and original is not null")


def revisits(heads: DataFrame) -> DataFrame:
    """_file, _row, original: the rows that revisit another's payload; ``heads`` is read twice, so pass a written table."""
    found = look_up(heads.where(F.col("payload_bytes") >= MIN_BYTES), written(originals(heads), "originals"), "digest", "_n", heads.count())
    return found.where(F.col("original").isNotNull() & ~F.col("page_id").eqNullSafe(F.col("original"))).select("_file", "_row", "original")


def record_id(page: int | None, digest: str) -> str:
    h = hashlib.sha256(f"{page}/{digest}".encode()).hexdigest()
    return f"<urn:uuid:{h[:8]}-{h[8:12]}-8{h[13:16]}-a{h[17:20]}-{h[20:32]}>"


def record(head: list[tuple[str, str]], block: bytes) -> bytes:
    """One record: version, header lines, block digest and length, block."""
    head = [*head, ("WARC-Block-Digest", "sha256:" + hashlib.sha256(block).hexdigest()), ("Content-Length", str(len(block)))]
    return b"WARC/1.1\r\n" + "".join(f"{k}: {v}\r\n" for k, v in head).encode() + b"\r\n" + block + b"\r\n\r\n"


def page_record(page: int | None, url: str | None, html: bytes, original: int | None, date: str) -> bytes:
    """The response record of a page, or its revisit record where ``original`` has its payload already."""
    digest = hashlib.sha256(html).hexdigest()
    url = re.sub(r"[\x00-\x20]", "%20", url if url is not None else f"urn:page:{'-' if page is None else page}")
    head = [("WARC-Type", "response" if original is None else "revisit"), ("WARC-Record-ID", record_id(page, digest)), ("WARC-Date", date), ("WARC-Target-URI", url), ("WARC-Payload-Digest", f"sha256:{digest}"), ("X-Page-ID", "-" if page is None else str(page))]
    if original is not None:
        head += [("WARC-Profile", PROFILE), ("WARC-Refers-To", record_id(original, digest))]
    return record([*head, ("Content-Type", "application/http; msgtype=response")], HTTP if original is not None else HTTP + html)


def members(data: bytes) -> bytes:
    """``data`` as gzip members that each end with a zero byte."""
    out = []
    for s in range(0, len(data), MEMBER_BYTES):
        z = zlib.compressobj(GZIP_LEVEL, zlib.DEFLATED, 31)
        out.append(z.compress(data[s : s + MEMBER_BYTES]) + z.flush())
    return b"".join(out)


def write_archives(pages: DataFrame, path: str | None = None, date: str | None = None, compression: str = "gzip") -> str:
    """Writes deduplicated archives, one or more a task, and returns their folder; compression is gzip or none."""
    if compression not in ("gzip", "none"):
        raise ValueError(compression)
    form, end = (members, "\0") if compression == "gzip" else (bytes, "\n")
    path = path or new_path(pages.sparkSession, "warc")
    date = date or datetime.now(timezone.utc).strftime("%Y-%m-%dT%H:%M:%SZ")
    pages = stored(pages)
    heads = written(headers(places(pages)), "heads")
    mean = heads.agg(F.avg("payload_bytes")).first()[0] or 0
    per_file = int(max(1, min(FILE_BYTES // (mean + 1000), 1_000_000)))

    def run(batches):
        made = 0
        for b in batches:
            out = []
            for page, url, html, original in zip(*(c.to_pylist() for c in b.columns)):
                if made % (per_file + 1) == 0:  # each file's first
                    name = record_id(None, uuid.uuid4().hex)
                    out.append(form(record([("WARC-Type", "warcinfo"), ("WARC-Record-ID", name), ("WARC-Date", date), ("Content-Type", "application/warc-fields")], SOFTWARE))[:-1])
                    made += 1
                out.append(form(page_record(page, url, html, original, date))[:-1])
                made += 1
            yield pa.RecordBatch.from_arrays([pa.array(out, pa.binary())], ["value"])

    rows = settled(places(pages), written(revisits(heads), "revisits"), "left")
    rows = rows.select(F.col("row.page_id").cast("long").alias("page_id"), F.col("row.url").alias("url"), F.encode(F.coalesce("row.html", F.lit("")), "UTF-8").alias("html"), F.col("original").cast("long").alias("original"))
    rows.mapInArrow(run, "value binary").select(F.col("value").cast("string")).write.option("lineSep", end).option("compression", "none").option("maxRecordsPerFile", per_file + 1).text(path)
    return path


def opened(data: bytes, step: int = 1 << 14) -> Iterator[tuple[int | None, bytes]]:
    """The archive's bytes, decompressed piece by piece; the first piece of each gzip member with its offset in the file."""
    if data[:2] != b"\x1f\x8b":
        yield from ((None, data[i : i + step]) for i in range(0, len(data), step))
        return
    at = 0
    while at < len(data):
        d, start, pos, rest = zlib.decompressobj(31), at, at, b""
        while not d.eof:
            if not rest:
                rest, pos = data[pos : pos + step], pos + step
                if not rest:
                    raise ValueError("archive ends within a gzip member")
            got = d.decompress(rest, 16 * step)
            rest = d.unconsumed_tail
            if got:
                yield start, got
                start = None
        at = min(pos, len(data)) - len(d.unused_data)


def parse(chunks) -> Iterator[tuple[dict, bytes, int | None]]:
    """(header, block, offset) of each record of an archive's pieces; at most one record is held.  The offset is null for
    a record that starts within a gzip member."""
    buf, offset = bytearray(), None
    chunks = iter(chunks)

    def more() -> bool:
        nonlocal offset
        for at, c in chunks:
            if not buf:
                offset = at
            buf.extend(c)
            return True
        return False

    while True:
        while (cut := buf.find(b"\r\n\r\n")) < 0:
            if not more():
                if bytes(buf).strip():
                    raise ValueError("archive ends within a header")
                return
        lines = bytes(buf[:cut]).decode("utf-8", "replace").split("\r\n")
        if not lines[0].startswith("WARC/"):
            raise ValueError("no WARC record")
        head = {k.lower(): v.strip() for k, _, v in (x.partition(":") for x in lines[1:])}
        n = int(head["content-length"])
        while len(buf) < cut + 4 + n + 4:
            if not more():
                raise ValueError("archive ends within a record")
        block = bytes(buf[cut + 4 : cut + 4 + n])
        yield head, block, offset
        del buf[: cut + 8 + n]
        offset = None


def record_at(data: bytes, offset: int) -> tuple[dict, bytes]:
    """The record whose gzip member starts at ``offset``."""
    return next(parse(opened(data[offset:])))[:2]


def read_archives(spark: SparkSession, path: str) -> DataFrame:
    """file, position, page_id, record_id, record_type, digest, payload_bytes (null for revisits), refers_to_id, intact
    (its digests hold) of every record of pages."""
    schema = "file string, position long, page_id long, record_id string, record_type string, digest string, payload_bytes long, refers_to_id string, intact boolean"
    kinds = [pa.string(), pa.int64(), pa.int64(), pa.string(), pa.string(), pa.string(), pa.int64(), pa.string(), pa.bool_()]
    names = [x.split()[0] for x in schema.split(", ")]

    def rows(name, data):
        for h, block, at in parse(opened(data)):
            if h["warc-type"] not in ("response", "revisit"):
                continue
            payload = block.partition(b"\r\n\r\n")[2]
            said, revisit, page = h["warc-payload-digest"].removeprefix("sha256:"), h["warc-type"] == "revisit", h["x-page-id"]
            whole = h.get("warc-block-digest", "") == "sha256:" + hashlib.sha256(block).hexdigest() and (revisit or hashlib.sha256(payload).hexdigest() == said)
            yield name, at, None if page == "-" else int(page), h["warc-record-id"], h["warc-type"], said, None if revisit else len(payload), h.get("warc-refers-to"), whole

    def run(batches):
        for b in batches:
            for name, content in zip(b.column(0), b.column(1)):
                held = []
                for r in rows(name.as_py(), content.as_py()):
                    held.append(r)
                    if len(held) == 5000:
                        yield pa.RecordBatch.from_arrays([pa.array(c, k) for c, k in zip(zip(*held), kinds)], names)
                        held = []
                if held:
                    yield pa.RecordBatch.from_arrays([pa.array(c, k) for c, k in zip(zip(*held), kinds)], names)

    files = spark.read.format("binaryFile").option("pathGlobFilter", "part-*").load(path).select("path", "content")
    return files.mapInArrow(run, schema)


def resolved(found: DataFrame) -> DataFrame:
    """Every record with its payload's length and, for revisits, the page of the response they refer to; from
    :func:`read_archives` rows, which are read more than once, so pass a written table."""
    again = found.where("record_type = 'revisit'")
    counts = again.groupBy(F.col("refers_to_id").alias("record_id")).agg(F.count("*").alias("_n"))
    responses = found.where("record_type = 'response' and intact").groupBy("record_id").agg(F.min("page_id").alias("_page"), F.max("payload_bytes").alias("_bytes"))
    keyed = responses.join(counts, "record_id").select(F.col("record_id").alias("refers_to_id"), "_page", "_bytes", "_n")
    out = look_up(again, keyed, "refers_to_id", "_n", max(1, again.count()))
    cols = ["page_id", "record_type", "digest"]
    a = found.where("record_type = 'response'").select(*cols, "payload_bytes", F.lit(None).cast("long").alias("refers_to"))
    return a.unionByName(out.select(*cols, F.col("_bytes").alias("payload_bytes"), F.col("_page").alias("refers_to")))


def op10_warc(spark: SparkSession, sf_dir: str) -> DataFrame:
    path = write_archives(table(spark, sf_dir, "pages"))
    out = resolved(written(read_archives(spark, path), "records"))
    return out.select("page_id", "payload_bytes", F.col("digest").alias("payload_digest"), "record_type", "refers_to")
