"""WARC archives: writing, normalising whole-file gzip streams, and reading by offset.

A crawl's archives often are one gzip stream each, so that no record can be reached without inflating all before it. The
normaliser inflates such a file once, as a stream, and writes every record as a gzip member of its own, with a sidecar
index of offsets. Records are then read one by one from their offsets.

Equal payloads of at least a given size are kept once: the record of the largest page_id is the response and the others
are revisits that name it.

Defined cases: null html is an empty payload; rows that repeat the largest page_id of a payload are all responses; a
null page_id is never named by a revisit unless all its copies have none; an empty table gives no files and no rows;
other columns are ignored. Files are written in the folder that executors share, each under a name of its own task
attempt; only those whose task ended well are read.
"""

from __future__ import annotations

import base64
import hashlib
import uuid
import zlib
from collections.abc import Iterable, Iterator

import pyarrow as pa
from pyarrow import fs
from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from ranklens.llm.common import staged

#: Bytes read of a file at a time; deflate widens them 1032-fold at most.
PIECE = 1 << 16
#: Compressed bytes that a reading task takes, and the tasks of which there are at most so many.
READ_BYTES, MOST_TASKS = 1 << 22, 100_000
#: Payload digests of copies up to this many are broadcast; beyond it the join shuffles.
BROADCAST_DIGESTS = 500_000


def open_folder(path: str) -> tuple[fs.FileSystem, str]:
    return fs.FileSystem.from_uri(path)


def base32_sha1(payload: bytes) -> str:
    return base64.b32encode(hashlib.sha1(payload).digest()).decode()


def record(page_id: int | None, url: str | None, payload: bytes, refers_to: int | None, revisit: bool) -> bytes:
    """The bytes of one WARC 1.1 record; a revisit has the headers of the response but not its payload."""
    http = b"HTTP/1.1 200 OK\r\nContent-Type: text/html; charset=utf-8\r\n\r\n"
    block = http if revisit else http + payload
    target = (url or f"urn:page:{page_id}").replace("\r", "%0D").replace("\n", "%0A")
    head = [
        "WARC/1.1",
        f"WARC-Type: {'revisit' if revisit else 'response'}",
        f"WARC-Record-ID: <urn:page:{page_id}>",
        f"WARC-Target-URI: {target}",
        f"WARC-Payload-Digest: sha1:{base32_sha1(payload)}",
        f"X-Payload-Length: {len(payload)}",
        "Content-Type: application/http; msgtype=response",
    ]
    if revisit:
        head += ["WARC-Profile: http://netpreserve.org/warc/1.1/revisit/identical-payload-digest", f"WARC-Refers-To: <urn:page:{refers_to}>"]
    head.append(f"Content-Length: {len(block)}")
    return "\r\n".join(head).encode() + b"\r\n\r\n" + block + b"\r\n\r\n"


def headers(head: bytes) -> dict[str, str]:
    return dict(line.split(": ", 1) for line in head.decode().split("\r\n")[1:] if ": " in line)


def page_of(value: str) -> int | None:
    number = value.removeprefix("<urn:page:").removesuffix(">")
    return None if number == "None" else int(number)


def inflate(stream, piece: int = PIECE) -> Iterator[bytes]:
    """The plain bytes of a gzip file of one or more members, piece by piece."""
    unpack = zlib.decompressobj(31)
    while data := stream.read(piece):
        while data:
            if plain := unpack.decompress(data):
                yield plain
            data = b""
            if unpack.eof:
                data, unpack = unpack.unused_data, zlib.decompressobj(31)
    if tail := unpack.flush():
        yield tail


def split_records(pieces: Iterable[bytes]) -> Iterator[bytes]:
    """Parts of records: the header block first, then the rest in pieces, then an empty part as the record's end."""
    pieces, held = iter(pieces), b""
    while True:
        while (at := held.find(b"\r\n\r\n")) < 0:
            more = next(pieces, None)
            if more is None:
                if held.strip():
                    raise ValueError("a record is cut off")
                return
            held += more
        head, held = held[: at + 4], held[at + 4 :]
        yield head
        left = int(headers(head)["Content-Length"]) + 4
        while left:
            if not held:
                held = next(pieces, b"")
                if not held:
                    raise ValueError("a record is cut off")
            part, held = held[:left], held[left:]
            left -= len(part)
            yield part
        yield b""


def write_monolithic(rows: DataFrame, folder: str) -> DataFrame:
    """rows(page_id, url, payload, revisit, refers_to) -> file: one gzip stream for each partition that has rows."""

    def write(batches: Iterable[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        name, out, pack = f"{uuid.uuid4().hex}.warc.gz", None, None
        for batch in batches:
            if out is None and batch.num_rows:
                system, base = open_folder(folder)
                system.create_dir(base, recursive=True)
                out, pack = system.open_output_stream(f"{base}/{name}", compression=None), zlib.compressobj(6, zlib.DEFLATED, 31)
            for row in zip(*(batch.column(c).to_pylist() for c in ("page_id", "url", "payload", "refers_to", "revisit")), strict=True):
                out.write(pack.compress(record(*row)))
        if out is not None:
            out.write(pack.flush())
            out.close()
            yield pa.RecordBatch.from_arrays([pa.array([name])], ["file"])

    return rows.select("page_id", "url", "payload", "refers_to", "revisit").mapInArrow(write, "file string")


def normalise(files: DataFrame, source: str, folder: str) -> DataFrame:
    """files(file in source) -> the index: file (in folder), offset, length, page_id, record_type."""

    def rewrite(batches: Iterable[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        system, base = open_folder(source)
        target, to = open_folder(folder)
        for batch in batches:
            for file in batch.column("file").to_pylist():
                target.create_dir(to, recursive=True)
                name, rows, at, head, pack = f"{uuid.uuid4().hex}.warc.gz", [], 0, None, None
                with system.open_input_stream(f"{base}/{file}", compression=None) as stream, target.open_output_stream(f"{to}/{name}", compression=None) as out:
                    for part in split_records(inflate(stream)):
                        if head is None:
                            head, pack, size = headers(part), zlib.compressobj(6, zlib.DEFLATED, 31), 0
                        member = pack.compress(part) if part else pack.flush()
                        out.write(member)
                        size += len(member)
                        if not part:
                            rows.append((name, at, size, page_of(head["WARC-Record-ID"]), head["WARC-Type"]))
                            at, head = at + size, None
                yield pa.RecordBatch.from_arrays([pa.array([r[i] for r in rows], t) for i, t in enumerate(KINDS)], NAMES)

    KINDS, NAMES = [pa.string(), pa.int64(), pa.int64(), pa.int64(), pa.string()], ["file", "offset", "length", "page_id", "record_type"]
    # A number of its own: adaptive execution would join these few short rows into one task.
    one_each = files.repartition(2 * max(1, files.count()), "file")
    return one_each.mapInArrow(rewrite, "file string, offset long, length long, page_id long, record_type string")


def read_records(index: DataFrame, folder: str) -> DataFrame:
    """index -> page_id, url, payload (null for revisits), payload_bytes, payload_digest, record_type, refers_to."""

    def read(batches: Iterable[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        system, base = open_folder(folder)
        open_name, stream = None, None
        for batch in batches:
            out = []
            for file, offset, length in zip(*(batch.column(c).to_pylist() for c in ("file", "offset", "length")), strict=True):
                if file != open_name:
                    open_name, stream = file, system.open_input_file(f"{base}/{file}")
                stream.seek(offset)
                plain = zlib.decompress(stream.read(length), 31)
                head, _, rest = plain.partition(b"\r\n\r\n")
                named = headers(head)
                payload = rest[: int(named["Content-Length"])].partition(b"\r\n\r\n")[2]
                digest, revisit = named["WARC-Payload-Digest"].removeprefix("sha1:"), named["WARC-Type"] == "revisit"
                if not revisit and base32_sha1(payload) != digest:
                    raise ValueError(f"{named['WARC-Record-ID']}: the payload doesn't have its digest")
                size = int(named["X-Payload-Length"]) if revisit else len(payload)
                out.append((page_of(named["WARC-Record-ID"]), named["WARC-Target-URI"], None if revisit else payload, size, digest, named["WARC-Type"], page_of(named["WARC-Refers-To"]) if revisit else None))
            yield pa.RecordBatch.from_arrays([pa.array([r[i] for r in out], t) for i, t in enumerate(KINDS)], NAMES)

    KINDS = [pa.int64(), pa.string(), pa.binary(), pa.int64(), pa.string(), pa.string(), pa.int64()]
    NAMES = ["page_id", "url", "payload", "payload_bytes", "payload_digest", "record_type", "refers_to"]
    whole = index.agg(F.coalesce(F.sum("length"), F.lit(0))).first()[0]
    tasks = max(1, -(-whole // max(READ_BYTES, whole // MOST_TASKS)))
    runs = index.select("file", "offset", "length").repartitionByRange(tasks, "file", "offset").sortWithinPartitions("file", "offset")
    return runs.mapInArrow(read, "page_id long, url string, payload binary, payload_bytes long, payload_digest string, record_type string, refers_to long")


def with_revisits(pages: DataFrame, least_bytes: int = 0) -> DataFrame:
    """pages(page_id, url, html) -> page_id, url, payload, revisit, refers_to."""
    rows = pages.select(F.col("page_id").cast("long"), F.col("url").cast("string"), F.coalesce(F.col("html").cast("string"), F.lit("")).cast("binary").alias("payload"))
    rows = rows.withColumn("digest", F.sha1("payload"))
    large = rows.where(F.length("payload") >= least_bytes)
    copies = staged(large.groupBy("digest").agg(F.count("*").alias("n"), F.max("page_id").alias("head")).where("n > 1").select("digest", "head"), "copies")
    if copies.count() <= BROADCAST_DIGESTS:
        copies = F.broadcast(copies)
    revisit = F.coalesce(F.col("head").isNotNull() & ~F.col("page_id").eqNullSafe(F.col("head")) & (F.length("payload") >= least_bytes), F.lit(False))
    met = rows.join(copies, "digest", "left").withColumn("revisit", revisit)
    return met.select("page_id", "url", "payload", "revisit", F.when(F.col("revisit"), F.col("head")).alias("refers_to"))


def archive(pages: DataFrame, folder: str, least_bytes: int = 0) -> DataFrame:
    """Writes pages as whole-file gzip archives, normalises them, and returns the index (stored)."""
    files = staged(write_monolithic(with_revisits(pages, least_bytes), f"{folder}/whole"), "files")
    return staged(normalise(files, f"{folder}/whole", f"{folder}/members"), "index")
