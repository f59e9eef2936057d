"""Web archives packaged in ZIP files: written, located and read by range.

A package is a ZIP file whose members are stored, not deflated: ``archive/data.warc.gz`` (records compressed one by
one), ``indexes/index.cdxj`` (a line with offset and length per record) and ``datapackage.json``.  The reader parses
the end record, its ZIP64 form and the central directory, finds the stored members, reads the index by range, and then
each record by range; nothing is extracted.  Directories and records are read in two steps, so that one large package
is spread over many tasks.

Of pages with one payload of at least ``min_bytes``, that with the largest page_id carries it and the others are
revisit records that name it.  Copies are matched by SHA-1 and length; only digests are aggregated.

Defined cases: a null html is an empty payload; a null url gives a record without target, control
characters in a url are written and read back percent-encoded; rows tied for the largest
page_id are all responses; a null page_id is smaller than any other and is read back as null; an empty table makes no
package; other columns are ignored.  Tasks write under names of their own and report them, so that files of failed
attempts are never read.
"""

from __future__ import annotations

import base64
import hashlib
import io
import json
import re
import struct
import zipfile
import zlib
from collections.abc import Iterator

import pyarrow as pa
import pyarrow.fs as pafs
from pyspark import TaskContext
from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F

from netquery.llm.common import partitions, scratch_path, settled

WARC, INDEX = "archive/data.warc.gz", "indexes/index.cdxj"
#: fixed values of the ZIP format: signatures of the local header, central entry, end record, ZIP64 end and locator
LOCAL, CENTRAL, END, END64, LOCATOR64 = b"PK\x03\x04", b"PK\x01\x02", b"PK\x05\x06", b"PK\x06\x06", b"PK\x06\x07"
FULL16, FULL32 = 0xFFFF, 0xFFFFFFFF


def filesystem(path: str) -> tuple[pafs.FileSystem, str]:
    if path.startswith("file:"):
        return pafs.LocalFileSystem(), "/" + path[5:].lstrip("/")
    return (pafs.LocalFileSystem(), path) if path.startswith("/") else pafs.FileSystem.from_uri(path)


def read_range(source, offset: int, length: int) -> bytes:
    source.seek(offset)
    found = source.read(length)
    if len(found) != length:
        raise ValueError(f"archive ends at {offset + len(found)}, wanted {offset + length}")
    return found


def zip_members(source, size: int) -> dict[str, tuple[int, int]]:
    """Name -> (data offset, length) of the stored members."""
    tail_at = max(0, size - 22 - FULL16)
    tail = read_range(source, tail_at, size - tail_at)
    at = tail.rfind(END)
    if at < 0:
        raise ValueError("not a ZIP file: no end record")
    count, length, offset = struct.unpack_from("<H2I", tail, at + 10)
    if FULL16 == count or FULL32 in (length, offset):
        locator = read_range(source, tail_at + at - 20, 20)
        if locator[:4] != LOCATOR64:
            raise ValueError("ZIP64 locator is missing")
        (end64,) = struct.unpack_from("<Q", locator, 8)
        record = read_range(source, end64, 56)
        if record[:4] != END64:
            raise ValueError("ZIP64 end record is missing")
        count, length, offset = struct.unpack_from("<3Q", record, 32)
    directory, at, found = read_range(source, offset, length), 0, {}
    for _ in range(count):
        if directory[at : at + 4] != CENTRAL:
            raise ValueError("central directory is damaged")
        method = struct.unpack_from("<H", directory, at + 10)[0]
        packed, plain, n_name, n_extra, n_comment = struct.unpack_from("<2I3H", directory, at + 20)
        start = struct.unpack_from("<I", directory, at + 42)[0]
        name = directory[at + 46 : at + 46 + n_name].decode()
        extra, x = directory[at + 46 + n_name : at + 46 + n_name + n_extra], 0
        while x + 4 <= len(extra):
            tag, n = struct.unpack_from("<2H", extra, x)
            if tag == 1:  # the 64-bit forms of the fields that are full, in this order
                wide = iter(struct.unpack_from(f"<{n // 8}Q", extra, x + 4))
                plain = next(wide) if plain == FULL32 else plain
                packed = next(wide) if packed == FULL32 else packed
                start = next(wide) if start == FULL32 else start
            x += 4 + n
        if method == 0:
            header = read_range(source, start, 30)
            if header[:4] != LOCAL:
                raise ValueError(f"{name}: local header is damaged")
            found[name] = (start + 30 + sum(struct.unpack_from("<2H", header, 26)), packed)
        at += 46 + n_name + n_extra + n_comment
    return found


def header_safe(url: str) -> str:
    """A url without control characters, which would end its header line: they are percent-encoded."""
    return re.sub(r"[\x00-\x1f\x7f]", lambda m: f"%{ord(m[0]):02X}", url)


def record_id(page_id: int | None) -> str:
    return f"<urn:page:{'' if page_id is None else page_id}>"


def warc_record(page_id, url, payload: bytes, length: int, digest: str, head) -> bytes:
    """A gzip member with one record; head: the page that carries the payload of that length, None for a response."""
    http = f"HTTP/1.1 200 OK\r\nContent-Type: text/html; charset=utf-8\r\nContent-Length: {length}\r\n\r\n".encode()
    block = http if head is not None else http + payload
    lines = ["WARC/1.1", f"WARC-Type: {'response' if head is None else 'revisit'}", f"WARC-Record-ID: {record_id(page_id)}"]
    lines += ["WARC-Date: 2024-01-01T00:00:00Z", "Content-Type: application/http; msgtype=response"]
    lines += [f"WARC-Target-URI: {header_safe(url)}"] if url is not None else []
    lines += [f"WARC-Payload-Digest: sha1:{base64.b32encode(bytes.fromhex(digest)).decode()}"]
    if head is not None:
        lines += ["WARC-Profile: http://netpreserve.org/warc/1.1/revisit/identical-payload-digest", f"WARC-Refers-To: {record_id(head)}"]
    raw = "\r\n".join([*lines, f"Content-Length: {len(block)}", "", ""]).encode() + block + b"\r\n\r\n"
    squeeze = zlib.compressobj(6, zlib.DEFLATED, 31)
    return squeeze.compress(raw) + squeeze.flush()


def parse_record(member: bytes) -> dict:
    """Headers, payload length and digest of one record; a response's payload is held against its digest."""
    raw = zlib.decompress(member, 31)
    head, _, rest = raw.partition(b"\r\n\r\n")
    fields = dict(line.split(": ", 1) for line in head.decode().split("\r\n")[1:])
    block = rest[: int(fields["Content-Length"])]
    http, _, payload = block.partition(b"\r\n\r\n")
    digest = base64.b32decode(fields["WARC-Payload-Digest"].removeprefix("sha1:")).hex()
    if fields["WARC-Type"] == "response":
        if hashlib.sha1(payload).hexdigest() != digest:
            raise ValueError(f"{fields['WARC-Record-ID']}: payload and digest differ")
        length = len(payload)
    else:
        length = next(int(x.partition(b":")[2]) for x in http.split(b"\r\n") if x.lower().startswith(b"content-length:"))
    number = lambda urn: int(urn[10:-1]) if urn and urn != "<urn:page:>" else None
    return {"page_id": number(fields["WARC-Record-ID"]), "url": fields.get("WARC-Target-URI"), "payload": payload, "payload_bytes": length,
            "payload_digest": digest, "record_type": fields["WARC-Type"], "refers_to": number(fields.get("WARC-Refers-To"))}


def mark_copies(pages: DataFrame, min_bytes: int) -> DataFrame:
    """page_id, url, payload, digest, head: head is the carrier's page_id for revisits."""
    own = pages.select(F.col("page_id").cast("long").alias("page_id"), F.col("url").cast("string").alias("url"), F.coalesce(F.col("html").cast("string"), F.lit("")).cast("binary").alias("payload"))
    own = own.withColumn("digest", F.sha1("payload"))
    heads = own.filter(F.octet_length("payload") >= min_bytes).groupBy("digest").agg(F.max("page_id").alias("carrier"), F.count("*").alias("n")).filter("n > 1 and carrier is not null").select(F.col("digest").alias("d"), "carrier")
    copy = F.col("carrier").isNotNull() & (F.coalesce("page_id", F.col("carrier") - 1) != F.col("carrier"))
    joined = own.join(heads.hint("merge"), own["digest"] == heads["d"], "left")
    return joined.select("page_id", "url", F.when(copy, F.lit(b"")).otherwise(F.col("payload")).alias("payload"), F.octet_length("payload").alias("n"), "digest", F.when(copy, F.col("carrier")).alias("head"))


def write_packages(pages: DataFrame, folder: str, min_bytes: int = 1000, package_bytes: int = 32 << 20) -> DataFrame:
    """Writes the packages into folder; returns path and records of each, already written."""

    def write(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        fs, root = filesystem(folder)
        fs.create_dir(root, recursive=True)
        task = TaskContext.get()
        stem, made = f"part-{task.partitionId():05d}-{task.taskAttemptId()}", []
        warc, index = io.BytesIO(), []

        def close() -> None:
            name = f"{stem}-{len(made):04d}.wacz"
            packed = io.BytesIO()
            with zipfile.ZipFile(packed, "w", zipfile.ZIP_STORED) as z:
                for member, data in ((WARC, warc.getvalue()), (INDEX, "".join(index).encode()), ("datapackage.json", json.dumps({"profile": "data-package", "resources": [{"path": WARC}, {"path": INDEX}]}).encode())):
                    with z.open(zipfile.ZipInfo(member), "w", force_zip64=True) as out:
                        out.write(data)
            with fs.open_output_stream(f"{root}/{name}") as out:
                out.write(packed.getbuffer())
            made.append((f"{folder}/{name}", len(index)))
            warc.seek(0)
            warc.truncate()
            index.clear()

        for batch in batches:
            for page_id, url, payload, n, digest, head in zip(*(c.to_pylist() for c in batch.columns), strict=True):
                member = warc_record(page_id, url, payload, n, digest, head)
                index.append(f"{record_id(page_id)} {json.dumps({'offset': warc.tell(), 'length': len(member)})}\n")
                warc.write(member)
                if warc.tell() >= package_bytes:
                    close()
        if index:
            close()
        columns = list(zip(*made, strict=True)) or [(), ()]
        yield pa.RecordBatch.from_arrays([pa.array(columns[0], pa.string()), pa.array(columns[1], pa.int64())], names=["path", "records"])

    return settled(mark_copies(pages, min_bytes).mapInArrow(write, "path string, records long"))


def locate_records(packages: DataFrame) -> DataFrame:
    """path, offset, length of every record, from the packages' directories and indexes."""

    def locate(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        for batch in batches:
            for path in batch.column(0).to_pylist():
                fs, name = filesystem(path)
                with fs.open_input_file(name) as source:
                    members = zip_members(source, source.size())
                    start, _ = members[WARC]
                    entries = [json.loads(line.partition(" ")[2]) for line in read_range(source, *members[INDEX]).decode().splitlines()]
                yield pa.RecordBatch.from_arrays(
                    [pa.array([path] * len(entries), pa.string()), *(pa.array(c, pa.int64()) for c in ([start + e["offset"] for e in entries], [e["length"] for e in entries]))],
                    names=["path", "offset", "length"],
                )

    return packages.select("path").mapInArrow(locate, "path string, offset long, length long")


def read_records(located: DataFrame, with_payload: bool = False) -> DataFrame:
    """page_id, url, payload_bytes, payload_digest, record_type, refers_to, and html with with_payload."""
    fields = {"page_id": pa.int64(), "url": pa.string(), "payload_bytes": pa.int64(), "payload_digest": pa.string(), "record_type": pa.string(), "refers_to": pa.int64()}
    fields |= {"payload": pa.binary()} if with_payload else {}

    def read(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        source, held = None, None
        for batch in batches:
            rows, size = [], 0
            for path, offset, length in zip(*(c.to_pylist() for c in batch.columns), strict=True):
                if path != held:
                    if source:
                        source.close()
                    fs, name = filesystem(path)
                    source, held = fs.open_input_file(name), path
                rows.append(parse_record(read_range(source, offset, length)))
                size += rows[-1]["payload_bytes"] if with_payload else 0
                if not with_payload:
                    rows[-1]["payload"] = None
                if size > 16 << 20:
                    yield pa.RecordBatch.from_pydict({k: pa.array([r[k] for r in rows], t) for k, t in fields.items()})
                    rows, size = [], 0
            yield pa.RecordBatch.from_pydict({k: pa.array([r[k] for r in rows], t) for k, t in fields.items()})
        if source:
            source.close()

    kinds = {"int64": "long", "string": "string", "binary": "binary"}
    return located.mapInArrow(read, ", ".join(f"{k} {kinds[str(t)]}" for k, t in fields.items()))


def list_packages(spark: SparkSession, folder: str) -> DataFrame:
    """The paths of all packages of a folder, found by Spark's own file reader."""
    return spark.read.format("binaryFile").option("pathGlobFilter", "*.wacz").load(folder).select("path")


def round_trip(pages: DataFrame, min_bytes: int = 1000, folder: str | None = None) -> DataFrame:
    """Writes all pages into packages and reads them back."""
    spark = pages.sparkSession
    made = write_packages(pages, folder or scratch_path(spark, "packages"), min_bytes)
    # records of a package stay in order, packages are spread in slices
    located = locate_records(made).repartitionByRange(partitions(spark), "path", "offset").sortWithinPartitions("path", "offset")
    return read_records(located)
