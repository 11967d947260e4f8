"""WARC archives: writing, and normalising files that were gzipped as one stream.

A WARC that was compressed as a whole can only be read from its start. The normaliser inflates such a file once, compresses
every record as a gzip member of its own and writes a sidecar index of the members' places, so that any record can be read
alone and an archive can be dealt out by ranges.
"""

from __future__ import annotations

import hashlib
import posixpath
import re
import uuid
import zlib
from collections.abc import Iterator
from typing import BinaryIO

import pyarrow as pa
from pyarrow import fs
from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F

from .common import fresh_path, join_by_groups, materialize, table

#: Fixed values of the WARC 1.1 format.
VERSION = b"WARC/1.1"
REVISIT_PROFILE = "http://netpreserve.org/warc/1.1/revisit/identical-payload-digest"
NO_DATE = "1970-01-01T00:00:00Z"
END = b"\r\n\r\n"
GZIP = 31  # zlib's window bits for gzip members
CHUNK = 1 << 20
#: Payloads below this many bytes are always stored in full.
LEAST_REVISIT = 1000


def record_bytes(page_id: int | None, url: str | None, payload: bytes, digest: str, refers_to: int | None = None) -> bytes:
    """One record: a response with its payload, or, with ``refers_to``, a revisit that keeps the HTTP headers alone."""
    http = b"HTTP/1.1 200 OK\r\nContent-Type: text/html; charset=utf-8\r\nContent-Length: %d\r\n\r\n" % len(payload)
    block = http if refers_to is not None else http + payload
    target = re.sub(r"[\x00-\x20\x7f]", lambda m: f"%{ord(m[0]):02X}", url or "about:blank")
    head = [
        ("WARC-Type", "response" if refers_to is None else "revisit"),
        ("WARC-Record-ID", f"<urn:page:{'none' if page_id is None else page_id}>"),
        ("WARC-Date", NO_DATE),
        ("WARC-Target-URI", target),
        ("WARC-Payload-Digest", f"sha1:{digest}"),
        ("Content-Type", "application/http; msgtype=response"),
        ("Content-Length", str(len(block))),
    ]
    if refers_to is not None:
        head += [("WARC-Profile", REVISIT_PROFILE), ("WARC-Refers-To", f"<urn:page:{refers_to}>")]
    return VERSION + b"\r\n" + "".join(f"{k}: {v}\r\n" for k, v in head).encode() + b"\r\n" + block + END


def parse_record(raw: bytes) -> tuple[dict[str, str], bytes]:
    """The WARC headers (names in lower case) and the block of one whole record."""
    head, _, rest = raw.partition(END)
    lines = head.decode("utf-8").split("\r\n")
    if not lines[0].startswith("WARC/"):
        raise ValueError(f"not a WARC record: {lines[0][:40]!r}")
    headers = {k.lower(): v.strip() for k, _, v in (x.partition(":") for x in lines[1:])}
    return headers, rest[: int(headers["content-length"])]


def inflated(source: BinaryIO) -> Iterator[bytes]:
    """The content of a gzip file of one or more members, in pieces of bounded size."""
    unzip = zlib.decompressobj(GZIP)
    while data := source.read(CHUNK):
        while data:
            if piece := unzip.decompress(data, CHUNK):
                yield piece
            data = unzip.unconsumed_tail
            if unzip.eof:
                data, unzip = unzip.unused_data, zlib.decompressobj(GZIP)
    if piece := unzip.flush():
        yield piece


class _Members:
    """Writes bytes as gzip members and knows where each began."""

    def __init__(self, sink: BinaryIO, level: int):
        self.sink, self.level, self.at, self.zip = sink, level, 0, None

    def feed(self, data: bytes) -> None:
        self.zip = self.zip or zlib.compressobj(self.level, zlib.DEFLATED, GZIP)
        self._put(self.zip.compress(data))

    def close_member(self) -> None:
        self._put(self.zip.flush())
        self.zip = None

    def _put(self, out: bytes) -> None:
        self.sink.write(out)
        self.at += len(out)


def normalise(source: BinaryIO, sink: BinaryIO, level: int = 2) -> Iterator[tuple[int, int, str, str]]:
    """Rewrite a WARC stream record by record; yields (offset, length, type, record id) for each member written.

    Only headers and one piece are held, so a record may be of any length. An empty file gives no record; a file that ends
    inside a record raises EOFError.
    """
    out, pieces, held = _Members(sink, level), inflated(source), b""

    def more() -> bool:
        nonlocal held
        piece = next(pieces, b"")
        held += piece
        return bool(piece)

    while True:
        while END not in held and more():
            pass
        if not held.strip(b"\r\n"):
            return
        if END not in held:
            raise EOFError("the file ends inside a record's headers")
        head, _, held = held.partition(END)
        headers = {k.strip().lower(): v.strip() for k, _, v in (x.partition(":") for x in head.lstrip(b"\r\n").decode("utf-8").split("\r\n")[1:])}
        left, began = int(headers["content-length"]) + len(END), out.at
        out.feed(head.lstrip(b"\r\n") + END)
        while left:
            if not held and not more():
                raise EOFError("the file ends inside a record's block")
            out.feed(held[:left])
            left, held = left - min(left, len(held)), held[left:]
        out.close_member()
        yield began, out.at - began, headers.get("warc-type", ""), headers.get("warc-record-id", "")


def _place(path: str) -> tuple[fs.FileSystem, str]:
    return fs.FileSystem.from_uri(path)


def write_archives(pages: DataFrame, path: str, level: int = 2, block: int = 256) -> DataFrame:
    """Write each partition of ``pages`` (page_id, url, html, payload_digest, refers_to) as a normalised archive below ``path``.

    A partition first becomes one whole-file gzip stream, as crawlers leave them, and is then normalised into
    ``<name>.warc.gz`` and its index ``<name>.idx`` (offset, length, type, record id; tab-separated). Returns a row for every
    ``block`` members: archive string, begin long, end long (byte range), records int. Names hold a fresh id for every attempt
    of a task, and only rows of committed attempts name their files, so a lost executor leaves no mixed archive; what it leaves
    is removed by ``remove_orphans``. ``path`` is a URI that pyarrow opens (file, hdfs, s3, gs). Null texts are empty payloads, a
    null page_id or url is written as such; an empty table writes nothing.
    """

    def write(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        store, folder = _place(path)
        first = next((b for b in batches if b.num_rows), None)
        if first is None:
            return
        store.create_dir(folder, recursive=True)
        name = posixpath.join(folder, uuid.uuid4().hex)
        whole = zlib.compressobj(level, zlib.DEFLATED, GZIP)

        def put(batch: pa.RecordBatch) -> None:
            columns = [batch.column(c) for c in ("page_id", "url", "html", "payload_digest", "refers_to")]
            for i in range(batch.num_rows):
                page_id, url, html, digest, refers_to = (c[i].as_py() for c in columns)
                stream.write(whole.compress(record_bytes(page_id, url, (html or "").encode(), digest, refers_to)))

        try:
            with store.open_output_stream(f"{name}.mono", compression=None) as stream:
                put(first)
                for batch in batches:
                    put(batch)
                stream.write(whole.flush())
            blocks, held = [], []
            with store.open_input_stream(f"{name}.mono", compression=None) as source, store.open_output_stream(f"{name}.warc.gz", compression=None) as sink, store.open_output_stream(f"{name}.idx", compression=None) as index:
                for entry in normalise(source, sink, level):
                    index.write(("%d\t%d\t%s\t%s\n" % entry).encode())
                    held.append(entry)
                    if len(held) == block:
                        blocks.append((held[0][0], entry[0] + entry[1], len(held)))
                        held = []
            if held:
                blocks.append((held[0][0], held[-1][0] + held[-1][1], len(held)))
        finally:
            if store.get_file_info(f"{name}.mono").type != fs.FileType.NotFound:
                store.delete_file(f"{name}.mono")
        begin, end, records = zip(*blocks, strict=True)
        yield pa.RecordBatch.from_arrays([pa.array([f"{path}/{posixpath.basename(name)}.warc.gz"] * len(blocks)), pa.array(begin, pa.int64()), pa.array(end, pa.int64()), pa.array(records, pa.int32())], names=["archive", "begin", "end", "records"])

    return pages.select("page_id", "url", "html", "payload_digest", "refers_to").mapInArrow(write, "archive string, begin long, end long, records int")


def remove_orphans(blocks: DataFrame, path: str) -> int:
    """Delete the files below ``path`` that attempts without a row in ``blocks`` left; returns their number.

    Names are one for each partition that was written.
    """
    store, folder = _place(path)
    kept = {posixpath.basename(r.archive).split(".")[0] for r in blocks.select("archive").distinct().toLocalIterator()}
    found = store.get_file_info(fs.FileSelector(folder, allow_not_found=True))
    lost = [f.path for f in found if f.base_name.split(".")[0] not in kept]
    for name in lost:
        store.delete_file(name)
    return len(lost)


RECORD_SCHEMA = "page_id long, payload_bytes long, payload_digest string, record_type string, refers_to long"


def read_archives(blocks: DataFrame) -> DataFrame:
    """Read the members in the byte ranges of ``blocks`` back, each alone; rows of ``RECORD_SCHEMA``.

    A response's length and digest come from its stored payload; a revisit's from its headers.
    """
    number = re.compile(r"<urn:page:(-?\d+)>")
    length = re.compile(rb"\r\nContent-Length: (\d+)\r\n")

    def read(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        for batch in batches:
            for row in batch.to_pylist():
                store, name = _place(row["archive"])
                out: list[tuple] = []
                with store.open_input_file(name) as file:
                    file.seek(row["begin"])
                    data = file.read(row["end"] - row["begin"])
                while data:
                    unzip = zlib.decompressobj(GZIP)
                    headers, body = parse_record(unzip.decompress(data))
                    data = unzip.unused_data
                    own, other = number.match(headers["warc-record-id"]), number.match(headers.get("warc-refers-to", ""))
                    http, _, payload = body.partition(END)
                    if headers["warc-type"] == "response":
                        size, digest = len(payload), hashlib.sha1(payload).hexdigest()
                    else:
                        size, digest = int(length.search(http + b"\r\n")[1]), headers["warc-payload-digest"].removeprefix("sha1:")
                    out.append((own and int(own[1]), size, digest, headers["warc-type"], other and int(other[1])))
                if len(out) != row["records"]:
                    raise ValueError(f"{row['archive']}: {len(out)} of {row['records']} records")
                yield pa.RecordBatch.from_arrays([pa.array(c, t) for c, t in zip(zip(*out, strict=True), (pa.int64(), pa.int64(), pa.string(), pa.string(), pa.int64()), strict=True)], names=["page_id", "payload_bytes", "payload_digest", "record_type", "refers_to"])

    return blocks.mapInArrow(read, RECORD_SCHEMA)


def mark_revisits(pages: DataFrame, least: int = LEAST_REVISIT) -> DataFrame:
    """``pages`` (page_id, url, html) with payload_digest and refers_to.

    Of pages with equal payloads of ``least`` bytes or more, those with the largest page_id are stored, others refer to it; a
    null html is an empty payload. Rows that repeat the largest page_id are all stored, as are groups without any page_id; an empty
    table gives none, other columns are not looked at, and texts may be of any length.
    """
    html = F.coalesce(F.col("html"), F.lit(""))
    pages = pages.select("page_id", "url", html.alias("html"), F.sha1(html.cast("binary")).alias("payload_digest"), F.octet_length(html).alias("__n"))
    # digests travel alone; a text is moved by its own page and payload, so that a popular payload is no hot key
    marks = pages.filter(F.col("__n") >= least).select("page_id", "payload_digest")
    groups = materialize(marks.groupBy("payload_digest").agg(F.max("page_id").alias("__stored"), F.count("*").alias("__many")).filter("__many > 1 AND __stored IS NOT NULL"), "payloads")
    known = join_by_groups(marks, groups, "payload_digest", "__many", groups.agg(F.coalesce(F.sum("__many"), F.lit(0))).first()[0])
    others = known.filter(~F.col("__stored").eqNullSafe(F.col("page_id"))).distinct().select(F.col("page_id").alias("__page"), F.col("payload_digest").alias("__digest"), F.col("__stored").alias("refers_to"))
    same = pages["page_id"].eqNullSafe(F.col("__page")) & (pages["payload_digest"] == F.col("__digest"))
    return pages.join(others, same, "left").select("page_id", "url", "html", "payload_digest", "refers_to")


def op10_warc(spark: SparkSession, sf_dir: str) -> DataFrame:
    """All ``pages`` written as whole-file gzip WARCs, normalised, and read back member by member."""
    path = fresh_path(spark, "warc")
    blocks = materialize(write_archives(mark_revisits(table(spark, sf_dir, "pages")), path), "warc-blocks")
    remove_orphans(blocks, path)
    return read_archives(blocks.repartition(spark.sparkContext.defaultParallelism * 4, "archive", "begin"))


OP10_SQL = f"""
WITH p AS (SELECT page_id, coalesce(html, '') AS html FROM pages),
d AS (SELECT page_id, CAST(strlen(html) AS BIGINT) AS payload_bytes, sha1(html) AS payload_digest FROM p),
g AS (SELECT *, CASE WHEN payload_bytes >= {LEAST_REVISIT} THEN max(page_id) OVER (PARTITION BY payload_digest, payload_bytes >= {LEAST_REVISIT}) END AS stored FROM d)
SELECT page_id, payload_bytes, payload_digest, CASE WHEN stored <> page_id THEN 'revisit' ELSE 'response' END AS record_type, CASE WHEN stored <> page_id THEN stored END AS refers_to FROM g
"""
