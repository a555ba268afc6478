"""WARC writing with revisit records, and the normaliser of monolithic gzip archives (operator 4).

Three steps, each a table of bounded rows in shared storage, so that any Spark-readable store will do:
``write_archives`` packs records into archives that are ONE gzip stream each (the form to be normalised);
``normalise`` inflates each stream once, front to back, and rewrites every record as a gzip member of its own with a sidecar
index of (offset, length, record id); ``read_records`` opens single members by that index.

Definitions: null html is an empty payload; a null url becomes ``urn:page:<id>``; two rows with the same page id and payload are both
the response if that id is the smallest; a null page id is never the smallest of several; empty input gives an empty result.
"""

from __future__ import annotations

import hashlib
import uuid
import zlib

import pyarrow as pa
from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from .common import arrow_rows, pick, slices, stage, text_bytes

ARCHIVE_BYTES = 4 << 20
_EPOCH = "2020-01-01T00:00:00Z"
_REVISIT = "http://netpreserve.org/warc/1.1/revisit/identical-payload-digest"  # fixed value of the format


def record_id(page_id) -> str:
    return f"<urn:uuid:{uuid.uuid5(uuid.NAMESPACE_URL, f'page:{page_id}')}>"


def build_record(page_id, url: str | None, payload: bytes, refers_to=None, revisit: bool = False, digest: str | None = None) -> bytes:
    """One WARC/1.1 record. A revisit keeps the HTTP head (with the payload's length) and leaves the payload out."""
    digest = digest or hashlib.sha256(payload).hexdigest()
    uri = (url or f"urn:page:{page_id}").replace("\r", "%0D").replace("\n", "%0A")
    http = f"HTTP/1.1 200 OK\r\nContent-Type: text/html; charset=utf-8\r\nContent-Length: {len(payload)}\r\n\r\n".encode()
    block = http if revisit else http + payload
    head = [
        "WARC/1.1",
        f"WARC-Type: {'revisit' if revisit else 'response'}",
        f"WARC-Record-ID: {record_id(page_id)}",
        f"WARC-Date: {_EPOCH}",
        f"WARC-Target-URI: {uri}",
        f"WARC-Payload-Digest: sha256:{digest}",
        f"WARC-Identified-Page: {'' if page_id is None else page_id}",
        "Content-Type: application/http;msgtype=response",
        f"Content-Length: {len(block)}",
    ]
    if revisit:
        head += [f"WARC-Profile: {_REVISIT}", f"WARC-Refers-To: {record_id(refers_to)}", f"WARC-Refers-To-Page: {'' if refers_to is None else refers_to}"]
    return "\r\n".join(head).encode("utf-8", "surrogatepass") + b"\r\n\r\n" + block + b"\r\n\r\n"


def parse_head(head: bytes) -> dict[str, str]:
    lines = head.decode("utf-8", "surrogatepass").split("\r\n")
    if not lines[0].startswith("WARC/"):
        raise ValueError("not a WARC record")
    return {k.lower(): v.strip() for k, _, v in (x.partition(":") for x in lines[1:] if x)}


def split_stream(pieces):
    """Records of an inflated stream that arrives in pieces; holds one record at a time."""
    buffer = bytearray()
    need = None
    for piece in pieces:
        buffer += piece
        while True:
            if need is None:
                end = buffer.find(b"\r\n\r\n")
                if end < 0:
                    break
                need = end + 4 + int(parse_head(bytes(buffer[:end]))["content-length"]) + 4
            if len(buffer) < need:
                break
            yield bytes(buffer[:need])
            del buffer[:need]
            need = None
    if bytes(buffer).strip():
        raise ValueError("archive ends inside a record")


def inflate(data: bytes, step: int = 1 << 18):
    """The stream's content in pieces; a file of several members is accepted too."""
    view, at = memoryview(data), 0
    engine = zlib.decompressobj(31)
    while at < len(view) or engine.unconsumed_tail:
        feed = engine.unconsumed_tail or bytes(view[at : at + step])
        if not engine.unconsumed_tail:
            at += len(feed)
        yield engine.decompress(feed, 1 << 20)
        while engine.eof and (engine.unused_data or at < len(view)):
            rest = engine.unused_data
            engine = zlib.decompressobj(31)
            if not rest:
                break
            yield engine.decompress(rest)
    yield engine.flush()


def gzip_member(data: bytes, level: int = 1) -> bytes:
    engine = zlib.compressobj(level, zlib.DEFLATED, 31)
    return engine.compress(data) + engine.flush()


def normalise_archive(data: bytes, level: int = 1) -> tuple[bytes, list[tuple[int, int, str]]]:
    """(archive with one member per record, sidecar index of offset, length, record id)."""
    out, index = bytearray(), []
    for record in split_stream(inflate(data)):
        member = gzip_member(record, level)
        index.append((len(out), len(member), parse_head(record[: record.find(b"\r\n\r\n")])["warc-record-id"]))
        out += member
    return bytes(out), index


def read_member(archive: bytes, offset: int, length: int) -> tuple[dict[str, str], dict[str, str], bytes]:
    """(record head, HTTP head, payload) of the member at an index entry."""
    record = zlib.decompress(archive[offset : offset + length], 31)
    end = record.find(b"\r\n\r\n")
    head = parse_head(record[:end])
    block = record[end + 4 : end + 4 + int(head["content-length"])]
    cut = block.find(b"\r\n\r\n")
    http = {k.lower(): v.strip() for k, _, v in (x.partition(":") for x in block[:cut].decode("latin-1").split("\r\n")[1:])}
    return head, http, block[cut + 4 :]


_ARCHIVE = pa.schema([("data", pa.binary())])
_NORMAL = pa.schema([("data", pa.binary()), ("index", pa.list_(pa.struct([("offset", pa.int64()), ("length", pa.int64()), ("record_id", pa.string())])))])
_RECORD = pa.schema([("page_id", pa.int64()), ("payload_bytes", pa.int64()), ("payload_digest", pa.string()), ("record_type", pa.string()), ("refers_to", pa.int64()), ("url", pa.string()), ("member_offset", pa.int64()), ("member_length", pa.int64())])


def _write(it):
    put = arrow_rows(_ARCHIVE)
    engine, parts, raw = None, [], 0
    for batch in slices(it):
        rows = zip(*(batch.column(c).to_pylist() for c in ("page_id", "url", "html", "digest", "first_id")), strict=True)
        for page_id, url, html, digest, first in rows:
            revisit = first is not None and first != page_id
            record = build_record(page_id, url, text_bytes(html), first, revisit, digest)
            engine = engine or zlib.compressobj(1, zlib.DEFLATED, 31)
            parts.append(engine.compress(record))
            raw += len(record)
            if raw >= ARCHIVE_BYTES:
                data = b"".join([*parts, engine.flush()])
                yield from put((data,), len(data))
                engine, parts, raw = None, [], 0
    if engine:
        yield from put((b"".join([*parts, engine.flush()]),))
    yield from put(None)


def _normalise(it):
    put = arrow_rows(_NORMAL)
    for batch in slices(it, 8):
        for data in batch.column("data"):
            out, index = normalise_archive(data.as_py())
            yield from put((out, [{"offset": a, "length": b, "record_id": c} for a, b, c in index]), len(out))
    yield from put(None)


def _read(it):
    put = arrow_rows(_RECORD)
    number = lambda x: int(x) if x else None
    for batch in slices(it, 8):
        for data, index in zip(batch.column("data"), batch.column("index"), strict=True):
            archive = data.as_py()
            for entry in index.as_py():
                head, http, payload = read_member(archive, entry["offset"], entry["length"])
                digest = head["warc-payload-digest"].removeprefix("sha256:")
                kind = head["warc-type"]
                size = int(http["content-length"])
                if kind == "response" and (len(payload) != size or hashlib.sha256(payload).hexdigest() != digest):
                    raise ValueError(f"record {head['warc-record-id']} does not match its digest")
                yield from put((number(head["warc-identified-page"]), size, digest, kind, number(head.get("warc-refers-to-page")), head["warc-target-uri"], entry["offset"], entry["length"]))
    yield from put(None)


def _ddl(schema: pa.Schema):
    from pyspark.sql.pandas.types import from_arrow_schema

    return from_arrow_schema(schema)


def write_archives(pages: DataFrame, id_col: str = "page_id", url_col: str = "url", html_col: str = "html", least: int = 100) -> DataFrame:
    """Monolithic archives of all rows. Equal payloads of ``least`` bytes or more are found by digest: partial minima per digest,
    then a join that adaptive execution may split where one digest is very frequent."""
    rows = pick(pages, page_id=id_col, url=url_col, html=html_col).withColumn("digest", F.sha2(F.coalesce(F.col("html"), F.lit("")).cast("binary"), 256))
    long_enough = F.octet_length(F.coalesce(F.col("html"), F.lit(""))) >= least
    firsts = rows.where(long_enough).groupBy("digest").agg(F.min("page_id").alias("first_id"), F.count("*").alias("n")).where("n > 1").drop("n")
    return rows.join(firsts, "digest", "left").mapInArrow(_write, _ddl(_ARCHIVE))


def normalise(archives: DataFrame) -> DataFrame:
    """(data, index): every record its own gzip member, with the sidecar index."""
    return archives.select("data").mapInArrow(_normalise, _ddl(_NORMAL))


def read_records(normal: DataFrame) -> DataFrame:
    """One row per record, read through the index."""
    return normal.select("data", "index").mapInArrow(_read, _ddl(_RECORD))


def round_trip(pages: DataFrame, **columns: str) -> DataFrame:
    """Write, normalise, read back."""
    archives = stage(write_archives(pages, **columns), "warc", "uncompressed")
    return read_records(stage(normalise(archives), "warc-members", "uncompressed"))
