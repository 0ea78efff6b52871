"""WARC archives as a table of chunks.

An archive is a table (archive, record, chunk_no, last, data, digest): the ``data`` of a record's chunks, in order, is one complete WARC
record; an archive's records in order of their ids are a complete WARC file.  Payloads are cut as they are scanned, before anything else is done with them: they are
hashed and cut slice by slice out of the scanned batch, and only chunks of at most ``chunk`` payload bytes are dealt, sorted, joined and written.
``digest`` is the SHA-1 of the payload up to and including the chunk; reading streams the chunks of each record through
a parser that keeps headers and a running digest only, and checks that digest at every chunk, so that damage is found where it begins.

Of records with equal payloads (SHA-1 and length) of at least ``least`` bytes, that with the smallest page_id is a response and
the others revisit it.  Which is which is decided on a table without payloads.  Counting is pre-aggregated; payloads that a very large share of the records have
are matched by a broadcast table of bounded size, the rest by a join.

Defined results: null html counts as an empty payload; a null url is an empty target.  Of rows that repeat a page_id the first (by url and payload digest) is
the smaller one; its page_id is referred to.  Null page_ids stand after all others.  An empty table gives empty archives; other columns are ignored, whatever their names.
"""

from __future__ import annotations

import base64
import hashlib
import uuid
from collections.abc import Iterator

import pyarrow as pa
from pyspark.sql import DataFrame, Window
from pyspark.sql import functions as F

from .common import parts_for, staged

CHUNK = 1 << 18
VERSION = b"WARC/1.1"
#: A payload that more than one in so many records have is matched by broadcast; so there are at most as many of them.
HOT_SHARE = 1000
#: Payload bytes of an Arrow batch of chunks, about.
BATCH = 1 << 24


def base32(sha1: bytes) -> str:
    return base64.b32encode(sha1).decode()


def record_urn(page_id: int | None, copy: int) -> str:
    return f"urn:uuid:{uuid.uuid5(uuid.NAMESPACE_URL, f'page:{page_id}:{copy}')}"


def record_head(kind: str, page_id, copy: int, url: str, payload_bytes: int, payload_sha1: bytes, refers, date: str) -> bytes:
    """Everything before the payload: WARC headers, and the HTTP headers of a response."""
    http = b"HTTP/1.1 200 OK\r\nContent-Type: text/html; charset=utf-8\r\nContent-Length: %d\r\n\r\n" % payload_bytes
    size = len(http) + (payload_bytes if kind == "response" else 0)
    lines = [
        ("WARC-Type", kind),
        ("WARC-Record-ID", f"<{record_urn(page_id, copy)}>"),
        ("WARC-Date", date),
        ("WARC-Target-URI", url.replace("\r", "%0D").replace("\n", "%0A")),
        ("WARC-Payload-Digest", f"sha1:{base32(payload_sha1)}"),
        ("WARC-Payload-Length", str(payload_bytes)),
        ("X-Page-ID", "" if page_id is None else str(page_id)),
    ]
    if kind == "revisit":
        lines += [("WARC-Profile", "http://netpreserve.org/warc/1.1/revisit/identical-payload-digest"), ("WARC-Refers-To", f"<{record_urn(refers, 1)}>"), ("X-Refers-To-Page", "" if refers is None else str(refers))]
    lines += [("Content-Type", "application/http; msgtype=response"), ("Content-Length", str(size))]
    return VERSION + b"\r\n" + "".join(f"{k}: {v}\r\n" for k, v in lines).encode("utf-8", "surrogatepass") + b"\r\n" + http


TAIL = b"\r\n\r\n"


def _slices(view, step: int) -> Iterator[bytes]:
    """Parts of at most ``step`` bytes of a buffer, copied one at a time; of an empty buffer one empty part."""
    for at in range(0, max(1, len(view)), step):
        yield bytes(view[at : at + step])


def _buffer(column: pa.Array, i: int):
    """The bytes of a text as they lie in the batch."""
    x = column[i].as_buffer()
    return memoryview(b"" if x is None else x)


def _sha1(view) -> bytes:
    h = hashlib.sha1()
    for part in _slices(view, 1 << 20):
        h.update(part)
    return h.digest()


def _source(pages: DataFrame, id_col: str, url_col: str, html_col: str) -> DataFrame:
    return pages.select(F.col(id_col).cast("long").alias("page_id"), F.coalesce(F.col(url_col), F.lit("")).alias("url"), F.col(html_col).alias("html"))


def digests(pages: DataFrame, id_col: str = "page_id", url_col: str = "url", html_col: str = "html") -> DataFrame:
    """(page_id, url, sha1 binary, n): of each payload, read in slices."""

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        for batch in batches:
            html = batch.column(2)
            views = (_buffer(html, i) for i in range(len(html)))
            got = [(_sha1(v), len(v)) for v in views]
            yield pa.RecordBatch.from_arrays([batch.column(0), batch.column(1), pa.array([g[0] for g in got], pa.binary()), pa.array([g[1] for g in got], pa.int64())], names=["page_id", "url", "sha1", "n"])

    return _source(pages, id_col, url_col, html_col).mapInArrow(run, "page_id long, url string, sha1 binary, n long")


def decide(pages: DataFrame, least: int = 0, id_col: str = "page_id", url_col: str = "url", html_col: str = "html") -> DataFrame:
    """(k, void, url, sha1, n, copy, kind, refers): what each record will be; k and void stand for the page_id.  No payload travels."""
    # null ids as a key of their own
    src = digests(pages, id_col, url_col, html_col).withColumn("k", F.coalesce("page_id", F.lit(0))).withColumn("void", F.col("page_id").isNull()).drop("page_id")
    copy = F.row_number().over(Window.partitionBy("k", "void").orderBy("url", "sha1")).alias("copy")
    small = staged(src.select("k", "void", "url", "sha1", "n", copy), "warc-digests")
    first = staged(small.groupBy("sha1", "n").agg(F.count("*").alias("c"), F.min(F.struct("void", "k", "copy")).alias("first")), "warc-first")
    total = first.agg(F.sum("c")).first()[0] or 0
    shared = first.where((F.col("c") > 1) & (F.col("n") >= least)).select("sha1", "n", "c", "first")
    limit = max(1, total // HOT_SHARE)
    key = ["sha1", "n"]
    hot = F.broadcast(shared.where(F.col("c") > limit).drop("c").withColumnRenamed("first", "common"))  # at most HOT_SHARE rows
    rest = shared.where(F.col("c") <= limit).drop("c")
    marked = small.join(hot, key, "left")
    columns = ["k", "void", "url", "sha1", "n", "copy", "first"]
    found = marked.where("common is not null").withColumnRenamed("common", "first").select(*columns).unionAll(marked.where("common is null").join(rest, key, "left").select(*columns))
    again = F.col("first").isNotNull() & (F.struct("void", "k", "copy") != F.col("first"))
    return found.select("k", "void", "url", "sha1", "n", "copy", F.when(again, "revisit").otherwise("response").alias("kind"), F.when(again & ~F.col("first.void"), F.col("first.k")).alias("refers"))


def pieces(pages: DataFrame, chunk: int, id_col: str = "page_id", url_col: str = "url", html_col: str = "html") -> DataFrame:
    """(k, void, url, sha1, chunk_no, last, body, digest): every payload, cut out of the scanned batch."""
    names = ["k", "void", "url", "sha1", "chunk_no", "last", "body", "digest"]
    types = [pa.int64(), pa.bool_(), pa.string(), pa.binary(), pa.int32(), pa.bool_(), pa.binary(), pa.binary()]

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        for batch in batches:
            out: list[list] = [[] for _ in names]
            size = 0
            html = batch.column(2)
            for i in range(batch.num_rows):
                page_id, url, view = batch.column(0)[i].as_py(), batch.column(1)[i].as_py(), _buffer(html, i)
                whole, running, parts = _sha1(view), hashlib.sha1(), max(1, -(-len(view) // chunk))
                for no, body in enumerate(_slices(view, chunk)):
                    running.update(body)
                    for column, x in zip(out, (page_id or 0, page_id is None, url, whole, no, no == parts - 1, body, running.digest())):
                        column.append(x)
                    size += len(body)
                    if size >= BATCH:
                        yield pa.RecordBatch.from_arrays([pa.array(x, t) for x, t in zip(out, types)], names=names)
                        out, size = [[] for _ in names], 0
            yield pa.RecordBatch.from_arrays([pa.array(x, t) for x, t in zip(out, types)], names=names)

    return _source(pages, id_col, url_col, html_col).mapInArrow(run, "k long, void boolean, url string, sha1 binary, chunk_no int, last boolean, body binary, digest binary")


def write_archives(pages: DataFrame, least: int = 0, chunk: int = CHUNK, date: str = "2024-01-01T00:00:00Z", archives: int | None = None, id_col: str = "page_id", url_col: str = "url", html_col: str = "html") -> DataFrame:
    """Write the chunk table into the shared folder and return it: (archive, record, chunk_no, last, data, digest)."""
    archives = archives or parts_for(pages)
    plan = staged(decide(pages, least, id_col, url_col, html_col), "warc-plan")
    record = ["k", "void", "url", "sha1"]
    # rows that are equal in all stand for one payload, of which the plan says how often it is written; dealt once, by record
    cut = pieces(pages, chunk, id_col, url_col, html_col).repartition(*record)
    nth = F.row_number().over(Window.partitionBy(*record, "chunk_no").orderBy(F.lit(1)))
    single = cut.withColumn("nth", nth).where("nth = 1").drop("nth")
    columns = ["k", "void", "copy", "url", "sha1", "n", "kind", "refers", "chunk_no", "last", "body", "digest"]
    full = single.join(plan.where("kind = 'response'"), record).select(*columns)
    short = plan.where("kind = 'revisit'").select("*", F.lit(0).alias("chunk_no"), F.lit(True).alias("last"), F.lit(b"").alias("body"), F.col("sha1").alias("digest")).select(*columns)
    names = ["archive", "record", "chunk_no", "last", "data", "digest"]

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        for batch in batches:
            out: list[list] = [[] for _ in names[:2]]
            data = []
            for i, (k, void, copy, url, sha1, size, kind, refers, no, last) in enumerate(zip(*(c.to_pylist() for c in batch.columns[:10]))):
                page_id = None if void else k
                body = batch.column(10)[i].as_py()
                data.append((record_head(kind, page_id, copy, url, size, sha1, refers, date) if no == 0 else b"") + body + (TAIL if last else b""))
                urn = record_urn(page_id, copy)
                out[0].append(int(urn[-4:], 16) % archives)
                out[1].append(urn)
            yield pa.RecordBatch.from_arrays([pa.array(out[0], pa.int32()), pa.array(out[1], pa.string()), batch.column(8), batch.column(9), pa.array(data, pa.binary()), batch.column(11)], names=names)

    return staged(full.unionAll(short).mapInArrow(run, "archive int, record string, chunk_no int, last boolean, data binary, digest binary"), "warc")


class RecordParser:
    """Takes the chunks of one record, in order; keeps its headers and a running digest, never its payload."""

    def __init__(self):
        self.head, self.fields, self.left, self.sha1, self.payload, self.total = b"", None, 0, hashlib.sha1(), 0, 0

    def feed(self, data: bytes, digest: bytes) -> None:
        """Take a chunk; ``digest`` is that of the payload up to its end."""
        if self.fields is None:
            self.head += data
            end = self.head.find(b"\r\n\r\n")
            if end < 0:
                return
            http_end = self.head.find(b"\r\n\r\n", end + 4)
            if http_end < 0:
                return
            lines = self.head[:end].decode("utf-8", "surrogatepass").split("\r\n")
            if lines[0].encode() != VERSION:
                raise ValueError("not a WARC record")
            self.fields = dict(x.split(": ", 1) if ": " in x else (x.rstrip(":"), "") for x in lines[1:])
            self.left = int(self.fields["Content-Length"]) - (http_end - end)
            data, self.head = self.head[http_end + 4 :], b""
        body = data[: self.left]
        self.left -= len(body)
        self.payload += len(body)
        self.sha1.update(body)
        if self.fields["WARC-Type"] == "response" and self.sha1.digest() != digest:
            raise ValueError(f"a chunk of {self.fields['WARC-Record-ID']} does not match its digest")

    def close(self) -> dict:
        if self.fields is None or self.left:
            raise ValueError("a record is incomplete")
        f = self.fields
        digest = f["WARC-Payload-Digest"].removeprefix("sha1:")
        kind = f["WARC-Type"]
        if kind == "response" and (base32(self.sha1.digest()) != digest or self.payload != int(f["WARC-Payload-Length"])):
            raise ValueError(f"payload of {f['WARC-Record-ID']} does not match its digest")
        number = lambda k: int(f[k]) if f.get(k) else None
        return {"page_id": number("X-Page-ID"), "url": f["WARC-Target-URI"], "payload_bytes": int(f["WARC-Payload-Length"]), "payload_digest": digest, "record_type": kind, "refers_to": number("X-Refers-To-Page")}


def read_archives(chunks: DataFrame) -> DataFrame:
    """(page_id, url, payload_bytes, payload_digest, record_type, refers_to) of each record, verified while streaming."""
    fields = ["page_id", "url", "payload_bytes", "payload_digest", "record_type", "refers_to"]
    schema = pa.schema([("page_id", pa.int64()), ("url", pa.string()), ("payload_bytes", pa.int64()), ("payload_digest", pa.string()), ("record_type", pa.string()), ("refers_to", pa.int64())])

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        parser = RecordParser()
        for batch in batches:
            got = []
            for i in range(batch.num_rows):
                parser.feed(batch.column(1)[i].as_py(), batch.column(2)[i].as_py())
                if batch.column(0)[i].as_py():
                    got.append(parser.close())
                    parser = RecordParser()
            yield pa.RecordBatch.from_arrays([pa.array([g[k] for g in got], t) for k, t in zip(fields, schema.types)], schema=schema)

    n = parts_for(chunks)
    out = "page_id long, url string, payload_bytes long, payload_digest string, record_type string, refers_to long"
    # a record of one chunk is read where it lies; only those of several chunks are brought together
    single = chunks.where((F.col("chunk_no") == 0) & F.col("last")).select("last", "data", "digest")
    several = chunks.where(~((F.col("chunk_no") == 0) & F.col("last"))).repartition(n, "record").sortWithinPartitions("record", "chunk_no").select("last", "data", "digest")
    return single.mapInArrow(run, out).unionAll(several.mapInArrow(run, out))


def archive_bytes(chunks: DataFrame, archive: int) -> Iterator[bytes]:
    """The bytes of one archive as a WARC file, chunk by chunk."""
    for row in chunks.where(F.col("archive") == archive).orderBy("record", "chunk_no").select("data").toLocalIterator():
        yield bytes(row.data)


def _base32_sql(hexed: str) -> str:
    letters = "ABCDEFGHIJKLMNOPQRSTUVWXYZ234567"
    group = lambda g: f"('0x' || substr({hexed}, {5 * g + 1}, 5))::bigint"
    return " || ".join(f"substr('{letters}', (({group(g)} >> {s}) & 31)::int + 1, 1)" for g in range(8) for s in (15, 10, 5, 0))


ORACLE = f"""
with p as (select page_id, coalesce(html, '') html, sha1(coalesce(html, '')) h from pages),
f as (select *, min(page_id) over (partition by html) first from p)
select page_id, strlen(html)::bigint payload_bytes, {_base32_sql('h')} payload_digest,
    case when page_id = first then 'response' else 'revisit' end record_type, case when page_id <> first then first end refers_to from f"""
