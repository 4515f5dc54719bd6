"""A deterministic sharded WARC writer and its reader."""

from __future__ import annotations

import base64
import hashlib
import json
import uuid
import zlib
from collections.abc import Iterator

import pyarrow as pa
from pyarrow import fs as pafs
from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F

from .common import checkpointed, quoted, shared_dir, table
from .sharding import HALF, part_of, splitters

SHARD_BYTES = 64 << 20  #: payload bytes that a shard holds, about
ROLL_BYTES = 16 << 20  #: compressed bytes at which a file is closed
BROADCAST_CLASSES = 100_000  #: up to so many repeated payloads (60 bytes each) are broadcast, else joined by shuffle
DATE = "1970-01-01T00:00:00Z"  #: the same on every run
SOFTWARE = "netreach"


def _b32(sha1: bytes) -> str:
    return base64.b32encode(sha1).decode()


def record_id(page_id: int | None, digest: str) -> str:
    return f"<urn:uuid:{uuid.uuid5(uuid.NAMESPACE_URL, f'{page_id}/{digest}')}>"


def _member(headers: list[tuple[str, str]], block: bytes) -> bytes:
    """One record as a gzip member without a time stamp."""
    lines = ["WARC/1.1", *(f"{k}: {v}" for k, v in headers), f"Content-Length: {len(block)}", "", ""]
    squeeze = zlib.compressobj(6, zlib.DEFLATED, 31)
    return squeeze.compress("\r\n".join(lines).encode() + block + b"\r\n\r\n") + squeeze.flush()


def page_record(page_id: int | None, url: str | None, payload: bytes, digest: str, refers_to: int | None, revisit: bool) -> bytes:
    target = "".join(c for c in (url or "") if c.isprintable() and c != " ") or "about:blank"
    headers = [("WARC-Type", "revisit" if revisit else "response"), ("WARC-Record-ID", record_id(page_id, digest)), ("WARC-Date", DATE), ("WARC-Target-URI", target), ("WARC-Payload-Digest", f"sha1:{digest}"), ("Content-Type", "application/http; msgtype=response"), ("X-Payload-Length", str(len(payload)))]
    if page_id is not None:
        headers.append(("X-Page-Id", str(page_id)))
    http = "HTTP/1.1 200 OK\r\nContent-Type: text/html; charset=utf-8\r\n"
    if revisit:
        headers += [("WARC-Profile", "http://netpreserve.org/warc/1.1/revisit/identical-payload-digest"), ("WARC-Refers-To", record_id(refers_to, digest)), ("X-Refers-To-Page", str(refers_to))]
        block = f"{http}\r\n".encode()
    else:
        block = f"{http}Content-Length: {len(payload)}\r\n\r\n".encode() + payload
    headers.append(("WARC-Block-Digest", f"sha1:{_b32(hashlib.sha1(block).digest())}"))
    return _member(headers, block)


def _writer(folder: str, roll_bytes: int):
    def write(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        store, root = pafs.FileSystem.from_uri(folder)
        out, done = None, []
        shard = number = records = size = 0
        temp, digest = "", hashlib.sha1()

        def close():
            nonlocal out
            if out:
                out.close()
                done.append((shard, number, temp, size, records, digest.hexdigest()))
                out = None

        for batch in batches:
            for row in batch.to_pylist():
                if out is None or row["shard"] != shard or size >= roll_bytes:
                    close()
                    number = number + 1 if done and row["shard"] == shard else 0
                    shard, records, size, digest = row["shard"], 0, 0, hashlib.sha1()
                    temp = f"_temporary/{shard:05d}-{number:05d}-{uuid.uuid4().hex}"
                    out = store.open_output_stream(f"{root}/{temp}", compression=None)
                    name = f"part-{shard:05d}-{number:05d}.warc.gz"
                    about = f"software: {SOFTWARE}\r\nformat: WARC File Format 1.1\r\n".encode()
                    piece = _member([("WARC-Type", "warcinfo"), ("WARC-Record-ID", f"<urn:uuid:{uuid.uuid5(uuid.NAMESPACE_URL, name)}>"), ("WARC-Date", DATE), ("WARC-Filename", name), ("Content-Type", "application/warc-fields")], about)
                    out.write(piece)
                    digest.update(piece)
                    size += len(piece)
                sha1 = _b32(bytes.fromhex(row["sha1"]))
                piece = page_record(row["page_id"], row["url"], row["payload"], sha1, row["first"], row["revisit"])
                out.write(piece)
                digest.update(piece)
                size, records = size + len(piece), records + 1
        close()
        yield pa.RecordBatch.from_pylist([dict(zip(MANIFEST.names, x)) for x in done], MANIFEST)

    return write


MANIFEST = pa.schema([("shard", pa.int64()), ("number", pa.int64()), ("temp", pa.string()), ("bytes", pa.int64()), ("records", pa.int64()), ("sha1", pa.string())])


def write_archive(pages: DataFrame, folder: str, id_col: str = "page_id", url_col: str = "url", html_col: str = "html", least_revisit: int = 0, shard_bytes: int = SHARD_BYTES, roll_bytes: int = ROLL_BYTES) -> list[dict]:
    """Write a record for every row of pages to folder (a URI that pyarrow.fs opens) and return the manifest's entries.

    Of records whose payloads are equal and have least_revisit bytes or more, that with the smallest id is the response and
    the others revisit it. The files depend on the rows alone, not on their order or partitions: shards are ranges of ids
    with nearly equal bytes, records are sorted in them, and a file is closed once it has roll_bytes compressed bytes.
    Tasks write under _temporary; the driver then gives the files of the attempts that counted their names, writes
    MANIFEST.json by rename and drops the rest, so a reader never sees half an archive.
    Null html: an empty payload. Null url: about:blank. Null ids: sorted first, never the target of a revisit while another
    id has the payload; if none has, all such rows are responses. Rows that repeat the smallest id of a payload are all
    responses. Empty table: an archive without files. Columns of pages other than the three are not read.
    """
    store, root = pafs.FileSystem.from_uri(folder)
    store.create_dir(f"{root}/_temporary", recursive=True)
    payload = F.coalesce(quoted(html_col), F.lit("")).cast("binary")
    rows = pages.select(quoted(id_col).cast("long").alias("page_id"), quoted(url_col).alias("url"), payload.alias("payload"))
    marks = checkpointed(rows.select("page_id", F.sha1("payload").alias("sha1"), F.octet_length("payload").cast("long").alias("size")))
    total, low, high = marks.agg(F.sum("size"), F.min("page_id"), F.max("page_id")).first()
    low, high = low or 0, high or 0
    shift = max(0, 2 * HALF - 1 - max(1, (high - low).bit_length()))
    down = max(0, (high - low).bit_length() - 2 * HALF + 1)
    def key(c):
        gap = F.coalesce(F.shiftright(c, down) - (low >> down), F.lit(-1)) if down else F.coalesce(c - low, F.lit(-1))
        return F.shiftleft(gap + 1, shift)

    shards = max(1, min(4096, -(-(total or 0) // shard_bytes)))
    bounds = splitters(marks.select(key(F.col("page_id")).alias("key"), (F.col("size") + 512).alias("size")), shards, 0.01)
    again = marks.filter(F.col("size") >= least_revisit).groupBy("sha1", "size").agg(F.min("page_id").alias("first"), F.count("*").alias("times")).filter("times > 1")
    again = checkpointed(again.select(F.col("sha1"), F.col("first")))
    side = F.broadcast(again) if again.count() <= BROADCAST_CLASSES else again
    rows = rows.withColumn("sha1", F.sha1("payload")).join(side, "sha1", "left")
    rows = rows.withColumn("revisit", F.coalesce(~F.col("page_id").eqNullSafe(F.col("first")) & F.col("first").isNotNull(), F.lit(False)))
    rows = rows.withColumn("shard", part_of(key(F.col("page_id")), bounds)).select("shard", "page_id", "url", "payload", "sha1", "first", "revisit")
    dealt = rows.repartitionById(shards, F.col("shard")).sortWithinPartitions("shard", "page_id", "sha1", "url")
    files = [r.asDict() for r in dealt.mapInArrow(_writer(folder, roll_bytes), "shard long, number long, temp string, bytes long, records long, sha1 string").collect()]
    for f in sorted(files, key=lambda f: (f["shard"], f["number"])):
        f["name"] = f"part-{f['shard']:05d}-{f['number']:05d}.warc.gz"
        store.move(f"{root}/{f.pop('temp')}", f"{root}/{f['name']}")
    files.sort(key=lambda f: f["name"])
    with store.open_output_stream(f"{root}/_temporary/manifest") as out:
        out.write(json.dumps({"files": files}, indent=1, sort_keys=True).encode())
    store.move(f"{root}/_temporary/manifest", f"{root}/MANIFEST.json")
    store.delete_dir(f"{root}/_temporary")
    return files


def _members(stream) -> Iterator[bytes]:
    """The decompressed gzip members of a stream, one after the other."""
    rest, squeeze, parts = b"", zlib.decompressobj(31), []
    while data := rest or stream.read(1 << 20):
        parts.append(squeeze.decompress(data))
        rest = squeeze.unused_data
        if squeeze.eof:
            yield b"".join(parts)
            squeeze, parts = zlib.decompressobj(31), []
    if any(parts):
        raise ValueError("the archive ends within a record")


RECORD = pa.schema([("page_id", pa.int64()), ("url", pa.string()), ("record_type", pa.string()), ("record_id", pa.string()), ("payload_bytes", pa.int64()), ("payload_digest", pa.string()), ("refers_to", pa.int64()), ("payload", pa.binary())])
RECORD_DDL = "page_id long, url string, record_type string, record_id string, payload_bytes long, payload_digest string, refers_to long, payload binary"


def parse(member: bytes) -> dict | None:
    """A page's record with its digests checked; None for other records."""
    head, _, rest = member.partition(b"\r\n\r\n")
    first, *lines = head.decode().split("\r\n")
    h = dict(x.split(": ", 1) for x in lines)
    block = rest[: int(h["Content-Length"])]
    if not first.startswith("WARC/") or len(block) != int(h["Content-Length"]) or rest[len(block) :] != b"\r\n\r\n":
        raise ValueError("not a whole WARC record")
    if h["WARC-Type"] not in ("response", "revisit"):
        return None
    payload, digest, size = None, h["WARC-Payload-Digest"].removeprefix("sha1:"), int(h["X-Payload-Length"])
    if h["WARC-Type"] == "response":
        payload = block.partition(b"\r\n\r\n")[2]
        if _b32(hashlib.sha1(payload).digest()) != digest or len(payload) != size:
            raise ValueError(f"damaged record {h['WARC-Record-ID']}")
    number = lambda k: int(h[k]) if k in h else None
    return {"page_id": number("X-Page-Id"), "url": h["WARC-Target-URI"], "record_type": h["WARC-Type"], "record_id": h["WARC-Record-ID"], "payload_bytes": size, "payload_digest": digest, "refers_to": number("X-Refers-To-Page"), "payload": payload}


def _reader(folder: str, names: list[str], with_payload: bool):
    def read(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        store, root = pafs.FileSystem.from_uri(folder)
        for batch in batches:
            for k in batch.column(0).to_pylist():
                rows, held = [], 0
                with store.open_input_stream(f"{root}/{names[k]}", compression=None) as stream:
                    for member in _members(stream):
                        if row := parse(member):
                            held += len(row["payload"] or b"")
                            if not with_payload:
                                row["payload"] = None
                            rows.append(row)
                        if held > 8 << 20 or len(rows) >= 4096:
                            yield pa.RecordBatch.from_pylist(rows, RECORD)
                            rows, held = [], 0
                yield pa.RecordBatch.from_pylist(rows, RECORD)

    return read


def read_archive(spark: SparkSession, folder: str, with_payload: bool = True) -> DataFrame:
    """The page records of a committed archive, read a file at a time and checked against their digests. payload is null for
    revisits, and for all without with_payload; payload_bytes and payload_digest are of the full payload for both kinds."""
    store, root = pafs.FileSystem.from_uri(folder)
    with store.open_input_stream(f"{root}/MANIFEST.json") as stream:
        names = [f["name"] for f in json.loads(stream.read())["files"]]
    return spark.range(0, len(names), 1, max(1, len(names))).mapInArrow(_reader(folder, names, with_payload), RECORD_DDL)


#: Base32 of a SHA-1: of each 5 hex digits, i.e. 20 bits, four symbols.
ORACLE = """
WITH payloads AS (SELECT page_id, encode(coalesce(html, '')) AS body, sha1(encode(coalesce(html, ''))) AS hex FROM pages),
firsts AS (SELECT hex, min(page_id) AS first FROM payloads GROUP BY hex),
bits AS (SELECT page_id, list_transform(range(0, 8), lambda g: CAST('0x' || substr(hex, 5 * g + 1, 5) AS BIGINT)) AS parts FROM payloads),
named AS (SELECT page_id, array_to_string(list_transform(range(0, 32), lambda i: substr('ABCDEFGHIJKLMNOPQRSTUVWXYZ234567', CAST((parts[i // 4 + 1] >> (15 - 5 * (i % 4))) & 31 AS INTEGER) + 1, 1)), '') AS digest FROM bits)
SELECT page_id, octet_length(body) AS payload_bytes, digest AS payload_digest,
  CASE WHEN page_id = first THEN 'response' ELSE 'revisit' END AS record_type, CASE WHEN page_id <> first THEN first END AS refers_to
FROM payloads JOIN firsts USING (hex) JOIN named USING (page_id)"""


def op6_warc(spark, sf_dir):
    folder = f"{shared_dir(spark)}/warc-{uuid.uuid4().hex}"
    write_archive(table(spark, sf_dir, "pages"), folder)
    back = checkpointed(read_archive(spark, folder, with_payload=False).select("page_id", "payload_bytes", "payload_digest", "record_type", "refers_to"))
    store, root = pafs.FileSystem.from_uri(folder)
    store.delete_dir(root)
    return back
