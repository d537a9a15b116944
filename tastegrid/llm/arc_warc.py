"""Legacy archive converter: ARC files of version 1 or 2 become WARC files, which are read back.

An ARC record is a line of fields, whose number depends on the version that the file's first record declares, and a block of
the declared length. The converter parses the line from its right end (a legacy URL may hold spaces), cuts the block at the
HTTP headers, and synthesises what WARC wants: a record id from the record's place in its file, a date from the 14-digit
stamp, a type, block and payload digests. Of records with equal payloads of at least REVISIT_FROM bytes, the one with the
largest page_id is the response, and the others are revisits that name it and carry headers only.

Both kinds of files are gzip members, a record each, in the shared folder, reached by pyarrow's file systems. A task writes
under a name of its own attempt and hands on an index of what it wrote, so files of lost attempts are never read. Decisions
need only the index (digests, not payloads) shuffled; each archive gets its records' decisions in one row, bounded by the
file's size.

Style: mapInArrow for files, DataFrames for decisions.

Defined cases. Null html: an empty payload. Null url: the field `-`. A null page_id is carried as null and ranks below others.
Repeated rows are records of their own; one is the response. An empty table gives no record. Extra columns are not stored.
"""

from __future__ import annotations

import base64
import gzip
import hashlib
import uuid
import zlib
from collections.abc import Iterator

import pyarrow as pa
import pyarrow.fs as pafs
from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from .shared import map_arrow, new_path, written

#: Payload bytes from which equal payloads become revisits; bytes written and records after which a task begins another file.
REVISIT_FROM = 1000
FILE_BYTES, FILE_RECORDS = 64_000_000, 50_000
#: Fixed: the fields of the two versions.
FIELDS = {
    1: "URL IP-address Archive-date Content-type Archive-length",
    2: "URL IP-address Archive-date Content-type Result-code Checksum Location Offset Filename Archive-length",
}
STAMP = "20260101000000"
REVISIT_PROFILE = "http://netpreserve.org/warc/1.1/revisit/identical-payload-digest"
_SPACE = uuid.UUID("9d3c6b3e-6c1c-4d57-9f0a-3f4d1b7f2a10")


def file_system(folder: str) -> tuple[pafs.FileSystem, str]:
    if "://" not in folder and folder.startswith("file:"):
        folder = folder.removeprefix("file:")
    return pafs.FileSystem.from_uri(folder) if "://" in folder else (pafs.LocalFileSystem(), folder)


def member(data: bytes) -> bytes:
    return gzip.compress(data, compresslevel=1, mtime=0)


def members(stream) -> Iterator[tuple[int, bytes]]:
    """(offset, content) of each gzip member of a file, read in blocks."""
    tail, at, start, parts = b"", 0, 0, []
    unpack = zlib.decompressobj(31)
    while True:
        block = tail or stream.read(1 << 20)
        tail = b""
        if not block:
            if parts or not unpack.eof and start != at:
                raise ValueError("an archive ends inside a record")
            return
        parts.append(unpack.decompress(block))
        at += len(block)
        if unpack.eof:
            tail = unpack.unused_data
            at -= len(tail)
            yield start, b"".join(parts)
            unpack, parts, start = zlib.decompressobj(31), [], at


# ARC


def arc_start(name: str, version: int) -> bytes:
    body = f"{version} 0 tastegrid\n{FIELDS[version]}\n".encode()
    rest = "" if version == 1 else " 200 - - 0 " + name
    return f"filedesc://{name} 0.0.0.0 {STAMP} text/plain{rest} {len(body)}\n".encode() + body + b"\n"


def arc_record(version: int, name: str, offset: int, url: str, stamp: str, block: bytes) -> bytes:
    rest = "" if version == 1 else f" 200 {hashlib.md5(block).hexdigest()} - {offset} {name}"
    return f"{url} 0.0.0.0 {stamp} text/html{rest} {len(block)}\n".encode() + block + b"\n"


def parse_arc_line(line: str, version: int) -> dict[str, str]:
    names = FIELDS[version].split(" ")
    values = line.rsplit(" ", len(names) - 1)
    if len(values) != len(names):
        raise ValueError(f"not a header line of version {version}: {line[:200]!r}")
    return dict(zip(names, values))


def read_arc(stream) -> Iterator[tuple[int, dict[str, str], bytes]]:
    """(offset, fields, block) of each record but the first, which declares the version."""
    version = 0
    for offset, data in members(stream):
        line, _, rest = data.partition(b"\n")
        if not version:
            version = int(rest.split(b" ", 1)[0])
            continue
        fields = parse_arc_line(line.decode("utf-8"), version)
        length = int(fields["Archive-length"])
        if len(rest) < length:
            raise ValueError(f"a record at {offset} is shorter than its declared {length} bytes")
        yield offset, fields, rest[:length]


def http_block(page_id: int | None, payload: bytes) -> bytes:
    own = "" if page_id is None else f"X-Page-Id: {page_id}\r\n"
    return f"HTTP/1.1 200 OK\r\nContent-Type: text/html; charset=utf-8\r\n{own}Content-Length: {len(payload)}\r\n\r\n".encode() + payload


def split_http(block: bytes) -> tuple[bytes, dict[str, str], bytes]:
    head, gap, payload = block.partition(b"\r\n\r\n")
    fields = dict(x.split(": ", 1) for x in head.decode("utf-8").split("\r\n")[1:])
    return head + gap, fields, payload


def _write_arcs(folder: str):
    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        fs, root = file_system(folder)
        out, name, version, at, records = None, "", 1, 0, 0
        for batch in batches:
            rows = []
            for page_id, url, html in zip(*(c.to_pylist() for c in batch.columns)):
                if out is None:
                    name = f"{uuid.uuid4().hex}.arc.gz"
                    version = 1 + int(name[0], 16) % 2
                    fs.create_dir(root, recursive=True)
                    out = fs.open_output_stream(f"{root}/{name}", compression=None)
                    first = member(arc_start(name, version))
                    out.write(first)
                    at = len(first)
                payload = (html or "").encode("utf-8")
                data = member(arc_record(version, name, at, " ".join((url or "-").splitlines()) or "-", STAMP, http_block(page_id, payload)))
                rows.append((name, at, page_id, len(payload), hashlib.sha1(payload).hexdigest()))
                out.write(data)
                at, records = at + len(data), records + 1
                if at >= FILE_BYTES or records >= FILE_RECORDS:
                    out.close()
                    out, records = None, 0
            kinds = (pa.string(), pa.int64(), pa.int64(), pa.int64(), pa.string())
            yield pa.RecordBatch.from_arrays([pa.array(c, k) for c, k in zip(zip(*rows) if rows else [[]] * 5, kinds)], names=["arc", "at", "page_id", "payload_bytes", "digest"])
        if out is not None:
            out.close()

    return run


def write_arcs(pages: DataFrame, folder: str, page_id: str = "page_id", url: str = "url", html: str = "html") -> DataFrame:
    """Writes pages as ARC files and returns their index: arc, at, page_id, payload_bytes, digest."""
    rows = pages.select(F.col(page_id).cast("long"), F.col(url).cast("string"), F.col(html).cast("string"))
    return written(map_arrow(rows, _write_arcs(folder), "arc string, at long, page_id long, payload_bytes long, digest string"), "arc-index")


# WARC


def record_id(arc: str, at: int) -> str:
    return f"<urn:uuid:{uuid.uuid5(_SPACE, f'{arc}:{at}')}>"


def sha1_32(data: bytes) -> str:
    return "sha1:" + base64.b32encode(hashlib.sha1(data).digest()).decode()


def warc_record(arc: str, at: int, fields: dict[str, str], block: bytes, refers: tuple[str, int] | None) -> bytes:
    head, _, payload = split_http(block)
    stamp = fields["Archive-date"]
    date = f"{stamp[:4]}-{stamp[4:6]}-{stamp[6:8]}T{stamp[8:10]}:{stamp[10:12]}:{stamp[12:14]}Z"
    body = block if refers is None else head
    lines = ["WARC/1.1", f"WARC-Type: {'response' if refers is None else 'revisit'}", f"WARC-Record-ID: {record_id(arc, at)}", f"WARC-Date: {date}", f"WARC-Target-URI: {fields['URL']}", f"WARC-IP-Address: {fields['IP-address']}", f"WARC-Block-Digest: {sha1_32(body)}", f"WARC-Payload-Digest: {sha1_32(payload)}"]
    if refers is not None:
        lines += [f"WARC-Refers-To: {record_id(*refers)}", f"WARC-Profile: {REVISIT_PROFILE}"]
    lines += ["Content-Type: application/http; msgtype=response", f"Content-Length: {len(body)}"]
    return ("\r\n".join(lines) + "\r\n\r\n").encode() + body + b"\r\n\r\n"


def read_warc(stream) -> Iterator[tuple[dict[str, str], bytes]]:
    """(fields, block) of each record; blocks are checked against their lengths and digests."""
    for offset, data in members(stream):
        head, _, rest = data.partition(b"\r\n\r\n")
        first, *lines = head.decode("utf-8").split("\r\n")
        fields = dict(x.split(": ", 1) for x in lines)
        block = rest[: int(fields["Content-Length"])]
        if not first.startswith("WARC/") or rest[len(block) :] != b"\r\n\r\n" or sha1_32(block) != fields["WARC-Block-Digest"]:
            raise ValueError(f"a WARC record at {offset} is damaged")
        yield fields, block


def _convert(arcs: str, warcs: str):
    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        fs, root = file_system(arcs)
        out_fs, out_root = file_system(warcs)
        out_fs.create_dir(out_root, recursive=True)
        for batch in batches:
            names = []
            for arc, decided in zip(*(c.to_pylist() for c in batch.columns)):
                refers = {d["at"]: (d["to_arc"], d["to_at"]) if d["to_arc"] is not None else None for d in decided}
                names.append(f"{arc.removesuffix('.arc.gz')}-{uuid.uuid4().hex[:8]}.warc.gz")
                with fs.open_input_stream(f"{root}/{arc}", compression=None) as source, out_fs.open_output_stream(f"{out_root}/{names[-1]}", compression=None) as out:
                    for at, fields, block in read_arc(source):
                        out.write(member(warc_record(arc, at, fields, block, refers[at])))
            yield pa.RecordBatch.from_arrays([pa.array(names, pa.string())], names=["warc"])

    return run


def _read_back(warcs: str):
    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        fs, root = file_system(warcs)
        kinds = {"record_id": pa.string(), "record_type": pa.string(), "page_id": pa.int64(), "payload_bytes": pa.int64(), "payload_digest": pa.string(), "refers_id": pa.string()}
        for batch in batches:
            for name in batch.column(0).to_pylist():
                rows = []
                with fs.open_input_stream(f"{root}/{name}", compression=None) as source:
                    for fields, block in read_warc(source):
                        _, http, payload = split_http(block)
                        kind, digest = fields["WARC-Type"], fields["WARC-Payload-Digest"]
                        if kind == "response" and (sha1_32(payload) != digest or len(payload) != int(http["Content-Length"])):
                            raise ValueError(f"a payload of {name} is damaged")
                        page = http.get("X-Page-Id")
                        rows.append((fields["WARC-Record-ID"], kind, None if page is None else int(page), int(http["Content-Length"]), base64.b32decode(digest.removeprefix("sha1:")).hex(), fields.get("WARC-Refers-To")))
                yield pa.RecordBatch.from_arrays([pa.array(c, k) for c, k in zip(zip(*rows) if rows else [[]] * 6, kinds.values())], names=list(kinds))

    return run


def decisions(index: DataFrame, least: int = REVISIT_FROM) -> DataFrame:
    """index with to_arc, to_at: the place of the response that a record revisits, or null."""
    large = index.filter(F.col("payload_bytes") >= least)
    best = large.groupBy("digest", "payload_bytes").agg(F.max(F.struct(F.coalesce("page_id", F.lit(-(1 << 63))).alias("page"), "arc", "at")).alias("to"), F.count("*").alias("n")).filter("n > 1")
    best = best.select(F.col("digest").alias("_d"), F.col("payload_bytes").alias("_b"), F.col("to.arc").alias("_arc"), F.col("to.at").alias("_at"))
    best = written(best, "archive-responses")  # so that Spark can split the rows of a hot payload
    both = index.join(best, (F.col("digest") == F.col("_d")) & (F.col("payload_bytes") == F.col("_b")), "left")
    own = (F.col("arc") == F.col("_arc")) & (F.col("at") == F.col("_at"))
    return both.select(*index.columns, F.when(~own, F.col("_arc")).alias("to_arc"), F.when(~own, F.col("_at")).alias("to_at"))


def convert(index: DataFrame, arcs: str, warcs: str) -> DataFrame:
    """Converts the ARC files of an index; returns the names of the WARC files."""
    lists = decisions(index).groupBy("arc").agg(F.collect_list(F.struct("at", "to_arc", "to_at")).alias("decided"))
    lists = lists.repartition(max(1, index.select("arc").distinct().count()))  # a task for each file, small as its row is
    return written(map_arrow(lists, _convert(arcs, warcs), "warc string"), "warc-names")


def read_warcs(names: DataFrame, warcs: str) -> DataFrame:
    """What the WARC files hold: record_id, record_type, page_id, payload_bytes, payload_digest, refers_id."""
    return map_arrow(names.repartition(max(1, names.count())), _read_back(warcs), "record_id string, record_type string, page_id long, payload_bytes long, payload_digest string, refers_id string")


def archived(pages: DataFrame, folder: str | None = None) -> DataFrame:
    """Pages to ARC, to WARC, and back: page_id, payload_bytes, payload_digest, record_type, refers_to."""
    folder = folder or new_path(pages.sparkSession, "archives")
    arcs, warcs = f"{folder}/arc", f"{folder}/warc"
    records = written(read_warcs(convert(write_arcs(pages, arcs), arcs, warcs), warcs), "warc-records")
    targets = records.filter("record_type = 'response'").select(F.col("record_id").alias("_id"), F.col("page_id").alias("refers_to"))
    revisits = records.filter("record_type = 'revisit'").join(targets, F.col("refers_id") == F.col("_id"), "left")
    out = ["page_id", "payload_bytes", "payload_digest", "record_type"]
    return records.filter("record_type = 'response'").select(*out, F.lit(None).cast("long").alias("refers_to")).unionByName(revisits.select(*out, "refers_to"))


#: The same in DuckDB.
SQL = """
WITH p AS (SELECT page_id, coalesce(html, '') AS h FROM pages),
d AS (SELECT page_id, octet_length(encode(h))::BIGINT AS payload_bytes, sha1(h) AS payload_digest FROM p),
m AS (SELECT *, max(page_id) OVER (PARTITION BY payload_digest) AS top FROM d)
SELECT page_id, payload_bytes, payload_digest, CASE WHEN payload_bytes >= 1000 AND page_id <> top THEN 'revisit' ELSE 'response' END AS record_type,
  CASE WHEN payload_bytes >= 1000 AND page_id <> top THEN top END AS refers_to FROM m
"""
