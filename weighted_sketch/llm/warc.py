"""WARC archives: written with one gzip member for each record, and read sequentially.

Reading inflates one member after another from a stream of bytes, takes each record's block by its declared
length, and holds blocks and payloads against their SHA-1 digests; damage raises an error naming the record.

Records of equal payloads of at least `least` bytes are written once, under the largest page id; the others are
revisit records that refer to it. Finding them is one aggregation on the payload digest. Digests of more than one page in `HOT`
(which are fewer than `HOT`) are broadcast to the pages; the others meet them in a join, in which pages without such a digest have keys of
their own. So neither a payload that a third of all pages share nor the pages without one meet in one task.

Edge cases: a null html is an empty payload; empty payloads are responses; rows that repeat the largest page id
are responses, each; among rows without any page id, all are responses; an empty table gives no archive.
"""

from __future__ import annotations

import base64
import hashlib
import uuid
import zlib
from collections.abc import Iterable, Iterator
from urllib.parse import quote, unquote

import pyarrow as pa
from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from .tables import saved

LEAST_BYTES = 1000
#: Digests that more than this part of all pages share are broadcast; there are fewer than this.
HOT = 1024
#: Compressed bytes of one archive segment at most, but for a single record that is larger.
SEGMENT_BYTES = 16 << 20
DATE = "2024-01-01T00:00:00Z"
PROFILE = "http://netpreserve.org/warc/1.1/revisit/identical-payload-digest"
NAMESPACE = uuid.UUID("6ba7b811-9dad-11d1-80b4-00c04fd430c8")


def record_id(key: str) -> str:
    return f"<urn:uuid:{uuid.uuid5(NAMESPACE, key)}>"


def labelled(digest: bytes) -> str:
    return "sha1:" + base64.b32encode(digest).decode()


def member(fields: list[tuple[str, str]], block: bytes) -> bytes:
    """One record as a gzip member."""
    lines = ["WARC/1.1", *[f"{k}: {v}" for k, v in fields], f"Content-Length: {len(block)}", "", ""]
    pack = zlib.compressobj(6, zlib.DEFLATED, 31)
    return pack.compress("\r\n".join(lines).encode()) + pack.compress(block) + pack.compress(b"\r\n\r\n") + pack.flush()


def response(page_id, url: str, payload: bytes, refers_to=None) -> bytes:
    """A response record, or a revisit record without the payload."""
    digest = hashlib.sha1(payload).digest()
    head = b"HTTP/1.1 200 OK\r\nContent-Type: text/html; charset=utf-8\r\nContent-Length: %d\r\n\r\n" % len(payload)
    block = head if refers_to is not None else head + payload
    fields = [
        ("WARC-Type", "response" if refers_to is None else "revisit"),
        ("WARC-Record-ID", record_id(f"page {page_id}")),
        ("WARC-Date", DATE),
        ("WARC-Target-URI", "".join(c for c in url if c.isprintable())),
        ("Content-Type", "application/http; msgtype=response"),
        ("WARC-Payload-Digest", labelled(digest)),
        ("WARC-Block-Digest", labelled(hashlib.sha1(block).digest())),
    ]
    if page_id is not None:
        fields.append(("Page-ID", quote(str(page_id), safe="")))
    if refers_to is not None:
        fields += [("WARC-Profile", PROFILE), ("WARC-Refers-To", record_id(f"page {refers_to}")), ("Refers-To-Page-ID", quote(str(refers_to), safe=""))]
    return member(fields, block)


class Damaged(ValueError):
    """A record that is cut short, is framed wrongly or does not match its digest."""


def inflate(chunks: Iterable[bytes]) -> Iterator[Iterator[bytes]]:
    """For each gzip member of a byte stream, the stream of its inflated bytes, without holding a member whole."""
    source = iter(chunks)
    rest = b""
    while True:
        while not rest:
            rest = next(source, None)
            if rest is None:
                return
        unpack = zlib.decompressobj(31)
        state = {"rest": rest}

        def parts(unpack=unpack, state=state):
            while not unpack.eof:
                data = state["rest"] or next(source, b"")
                if not data:
                    raise Damaged("the archive ends inside a record")
                out = unpack.decompress(data, 1 << 20)
                while out or unpack.unconsumed_tail:
                    if out:
                        yield out
                    if not unpack.unconsumed_tail:
                        break
                    out = unpack.decompress(unpack.unconsumed_tail, 1 << 20)
                state["rest"] = b""
            state["rest"] = unpack.unused_data

        stream = parts()
        yield stream
        for _ in stream:  # what the caller has left of this member
            pass
        rest = state["rest"]


def records(chunks: Iterable[bytes]) -> Iterator[tuple[dict[str, str], bytes]]:
    """(header fields, block) of each record of an archive's byte stream."""
    for stream in inflate(chunks):
        data = bytearray()
        for part in stream:
            data += part
            if (end := data.find(b"\r\n\r\n")) >= 0:
                break
        else:
            raise Damaged("no header")
        version, *lines = bytes(data[:end]).decode().split("\r\n")
        if not version.startswith("WARC/"):
            raise Damaged(f"not a WARC record: {version[:40]!r}")
        fields = {k.strip().lower(): v.strip() for k, _, v in (x.partition(":") for x in lines)}
        try:
            length = int(fields["content-length"])
        except (KeyError, ValueError):
            raise Damaged(f"no length in {fields.get('warc-record-id')}") from None
        want = end + 4 + length + 4
        for part in stream:
            data += part
            if len(data) > want:
                break
        if len(data) != want or data[-4:] != b"\r\n\r\n":
            raise Damaged(f"wrong length in {fields.get('warc-record-id')}")
        block = bytes(data[end + 4 : -4])
        _verify(fields, "warc-block-digest", block)
        yield fields, block


def _verify(fields: dict[str, str], name: str, data: bytes) -> None:
    if name in fields and fields[name] != labelled(hashlib.sha1(data).digest()):
        raise Damaged(f"{name} does not match in {fields.get('warc-record-id')}")


def payload(fields: dict[str, str], block: bytes) -> bytes:
    """The entity of an HTTP response, verified; a revisit has none."""
    _, _, body = block.partition(b"\r\n\r\n")
    if fields.get("warc-type") == "response":
        _verify(fields, "warc-payload-digest", body)
    return body


def with_revisits(pages: DataFrame, *, id_col: str = "page_id", html_col: str = "html", url_col: str = "url", least: int = LEAST_BYTES) -> DataFrame:
    """page_id, url, html and refers_to: the page that holds an equal payload, null for responses."""
    html = F.coalesce(F.col(html_col), F.lit(""))
    rows = pages.select(F.col(id_col).alias("page_id"), F.coalesce(F.col(url_col), F.lit("")).alias("url"), html.alias("html"), F.when(F.octet_length(html) >= least, F.sha1(html.cast("binary"))).alias("digest"))
    holders = pages.select(F.col(id_col).alias("page_id"), F.when(F.octet_length(html) >= least, F.sha1(html.cast("binary"))).alias("digest")).where("digest is not null")
    holders = saved(holders.groupBy("digest").agg(F.max("page_id").alias("holder"), F.count("*").alias("n")).where("n > 1"), "holders")
    hot = holders.where(F.col("n") * HOT > (holders.agg(F.sum("n")).first()[0] or 0))  # fewer than HOT rows
    cold = holders.join(F.broadcast(hot.select("digest")), "digest", "left_anti").select(F.col("digest").alias("key"), F.col("holder").alias("cold"))
    rows = rows.join(F.broadcast(hot.select("digest", F.col("holder").alias("hot"))), "digest", "left")
    own = F.concat(F.lit("page "), F.xxhash64("page_id", "url", "html").cast("string"))
    key = F.when(F.col("hot").isNull() & F.col("digest").isNotNull(), F.col("digest")).otherwise(own)
    rows = rows.withColumn("key", key).join(cold, "key", "left")
    holder = F.coalesce("hot", "cold")
    refers = F.when(holder.isNotNull() & ~holder.eqNullSafe(F.col("page_id")), holder)
    return rows.select("page_id", "url", "html", refers.alias("refers_to"))


def archives(pages: DataFrame, *, segment_bytes: int = SEGMENT_BYTES, **columns) -> DataFrame:
    """Archive segments (archive, data) of all pages; the members of one segment follow one another in `data`."""
    rows = with_revisits(pages, **columns)

    def run(batches):
        name, data, size = uuid.uuid4().hex, [], 0
        for batch in batches:
            for k in range(batch.num_rows):
                page, url, html, refers = (batch.column(c)[k].as_py() for c in range(4))
                data.append(response(page, url, html.encode(), refers))
                size += len(data[-1])
                if size >= segment_bytes:
                    yield pa.RecordBatch.from_arrays([pa.array([name]), pa.array([b"".join(data)], pa.binary())], names=["archive", "data"])
                    name, data, size = uuid.uuid4().hex, [], 0
        if data:
            yield pa.RecordBatch.from_arrays([pa.array([name]), pa.array([b"".join(data)], pa.binary())], names=["archive", "data"])

    return rows.mapInArrow(run, "archive string, data binary")


def read_archives(segments: DataFrame, *, data_col: str = "data", with_blocks: bool = False, piece: int = 1 << 16) -> DataFrame:
    """One row for each record of the archives: its type, ids, digest, lengths and, if asked for, its payload.

    http_length is the length of the payload that a response holds; of a revisit, that of the payload it stands for.
    """
    schema = "record_id string, record_type string, target_uri string, page_id string, refers_to string, digest string, block_bytes long, http_length long, payload binary"
    names = [x.split()[0] for x in schema.split(", ")]
    kinds = [pa.string()] * 6 + [pa.int64()] * 2 + [pa.binary()]

    def run(batches):
        for batch in batches:
            for k in range(batch.num_rows):
                raw = memoryview(batch.column(0)[k].as_buffer()) if batch.column(0)[k].is_valid else b""
                rows = []
                for fields, block in records(bytes(raw[i : i + piece]) for i in range(0, len(raw), piece)):
                    body = payload(fields, block)
                    head = block[: block.find(b"\r\n\r\n")].decode("latin-1").lower()
                    length = len(body) if fields.get("warc-type") == "response" else next((int(x.split(":")[1]) for x in head.split("\r\n") if x.startswith("content-length:")), None)
                    page = lambda k, fields=fields: unquote(fields[k]) if k in fields else None
                    digest = fields.get("warc-payload-digest", "").removeprefix("sha1:")
                    rows.append((fields.get("warc-record-id"), fields.get("warc-type"), fields.get("warc-target-uri"), page("page-id"), page("refers-to-page-id"), base64.b32decode(digest).hex() if digest else None, len(block), length, body if with_blocks else None))
                    if len(rows) >= 1000:
                        yield pa.RecordBatch.from_arrays([pa.array(c, t) for c, t in zip(zip(*rows, strict=True), kinds, strict=True)], names=names)
                        rows = []
                if rows:
                    yield pa.RecordBatch.from_arrays([pa.array(c, t) for c, t in zip(zip(*rows, strict=True), kinds, strict=True)], names=names)

    return segments.select(F.col(data_col).alias("data")).mapInArrow(run, schema)


def read_warc_files(spark, path: str, **how) -> DataFrame:
    """Records of the .warc.gz files below a folder."""
    return read_archives(spark.read.format("binaryFile").load(path).select(F.col("content").alias("data")), **how)


def round_trip(pages: DataFrame) -> DataFrame:
    """Pages written as archives in the shared folder and read back: one row for each page."""
    kind = pages.schema["page_id"].dataType.simpleString()
    read = read_archives(saved(archives(pages), "warc"))
    return read.select(F.col("page_id").cast(kind).alias("page_id"), F.col("http_length").alias("payload_bytes"), F.col("digest").alias("payload_digest"), "record_type", F.col("refers_to").cast(kind).alias("refers_to"))
