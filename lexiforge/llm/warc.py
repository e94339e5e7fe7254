"""Web archives (WARC 1.1) as seekable Zstandard bundles.

Records are grouped into frames that decompress on their own; each bundle ends with the seek table of
the public seekable format (a skippable frame of frame sizes), and an index maps record identifiers to
(bundle, frame, offset inside the frame). So one record costs one frame, and a bundle can be read by
many tasks. Payloads that occur again are written once: later ones become revisit records.

Files are written by the executors into the shared folder. A task names its files after its attempt and
only what the written index lists counts, so a lost or repeated task leaves no wrong record behind.

Nulls and ties: a null html is an empty payload, a null url is left out, a null page_id is never a
leader (its record has no page in its name, and it is a response if its group has only such). If rows
with the same smallest page_id share a payload, all of them are responses.
"""

from __future__ import annotations

import hashlib
import struct
import uuid
from collections.abc import Iterator

import pyarrow as pa
import pyarrow.fs as pafs
import zstandard
from pyspark import TaskContext
from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from . import common as C

# Fixed values of the seekable format: magic numbers and the skippable frame that holds the table.
SKIPPABLE_MAGIC = 0x184D2A5E
SEEKABLE_MAGIC = 0x8F92EAB1
FOOTER_BYTES = 9

PAGE_URN = "urn:x-page:"
INDEX = C.schema(page_id=C.LONG, bundle=C.STR, frame=C.INT, frame_at=C.LONG, frame_bytes=C.LONG, offset=C.LONG, record_bytes=C.LONG)
RECORDS = C.schema(page_id=C.LONG, payload_bytes=C.LONG, payload_digest=C.STR, record_type=C.STR, refers_to=C.LONG, target_uri=C.STR, bundle=C.STR, frame=C.INT)


def open_fs(uri: str) -> tuple[pafs.FileSystem, str]:
    return pafs.FileSystem.from_uri(uri)


def seek_table(sizes: list[tuple[int, int]]) -> bytes:
    """The skippable frame that closes a bundle: (compressed, plain) bytes of each frame."""
    body = b"".join(struct.pack("<II", *x) for x in sizes) + struct.pack("<IBI", len(sizes), 0, SEEKABLE_MAGIC)
    return struct.pack("<II", SKIPPABLE_MAGIC, len(body)) + body


def frames_of(file: pa.NativeFile, size: int) -> list[tuple[int, int]]:
    """(start, compressed bytes) of each frame, from the footer alone."""
    file.seek(size - FOOTER_BYTES)
    count, descriptor, magic = struct.unpack("<IBI", file.read(FOOTER_BYTES))
    if magic != SEEKABLE_MAGIC:
        raise ValueError("no seek table at the end of the bundle")
    entry = 12 if descriptor & 0x80 else 8
    file.seek(size - FOOTER_BYTES - entry * count)
    body, at, out = file.read(entry * count), 0, []
    for i in range(count):
        length = struct.unpack_from("<I", body, entry * i)[0]
        out.append((at, length))
        at += length
    return out


def record_of(page_id, url: str | None, payload: bytes, digest: str, leader, date: str) -> bytes:
    """A response, or a revisit that keeps only the HTTP head (with the full length) and the digest."""
    name = f"{PAGE_URN}{page_id}" if page_id is not None else f"{PAGE_URN}none:{uuid.uuid4()}"
    head = f"HTTP/1.1 200 OK\r\nContent-Type: text/html; charset=utf-8\r\nContent-Length: {len(payload)}\r\n\r\n".encode()
    block = head if leader is not None else head + payload
    lines = ["WARC/1.1", f"WARC-Type: {'response' if leader is None else 'revisit'}", f"WARC-Record-ID: <{name}>", f"WARC-Date: {date}"]
    if url is not None:
        lines.append("WARC-Target-URI: " + " ".join(url.split()))
    if leader is not None:
        lines += ["WARC-Profile: http://netpreserve.org/warc/1.1/revisit/identical-payload-digest", f"WARC-Refers-To: <{PAGE_URN}{leader}>"]
    lines += [f"WARC-Payload-Digest: sha256:{digest}", "Content-Type: application/http; msgtype=response", f"Content-Length: {len(block)}"]
    return "\r\n".join(lines).encode() + b"\r\n\r\n" + block + b"\r\n\r\n"


def records_in(frame: bytes) -> Iterator[tuple[int, int, dict[str, str], bytes]]:
    """(offset, bytes, header fields, block) of each record of a plain frame."""
    at = 0
    while at < len(frame):
        end = frame.index(b"\r\n\r\n", at)
        fields = dict(line.split(": ", 1) for line in frame[at:end].decode().split("\r\n")[1:])
        length = int(fields["Content-Length"])
        block = frame[end + 4 : end + 4 + length]
        yield at, end + 8 + length - at, fields, block
        at = end + 8 + length


def parsed(fields: dict[str, str], block: bytes) -> tuple:
    """Length, digest, type and reference of a record, checked against its payload where it has one."""
    page = fields["WARC-Record-ID"].strip("<>").removeprefix(PAGE_URN)
    head, _, payload = block.partition(b"\r\n\r\n")
    length = int(next(x for x in head.decode().split("\r\n") if x.lower().startswith("content-length:")).split(":")[1])
    digest = fields["WARC-Payload-Digest"].removeprefix("sha256:")
    if fields["WARC-Type"] == "response" and (len(payload) != length or hashlib.sha256(payload).hexdigest() != digest):
        raise ValueError(f"damaged payload in {fields['WARC-Record-ID']}")
    refers = fields.get("WARC-Refers-To", "").strip("<>").removeprefix(PAGE_URN)
    return int(page) if not page.startswith("none") else None, length, digest, fields["WARC-Type"], int(refers) if refers else None, fields.get("WARC-Target-URI")


def writer(root: str, date: str, frame_bytes: int, bundle_bytes: int, level: int):
    """Task function: writes bundles, returns index rows."""

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        task = TaskContext.get()
        fs, base = open_fs(root)
        fs.create_dir(base, recursive=True)
        packer = zstandard.ZstdCompressor(level=level)
        n = 0
        out, name, sizes, at = None, "", [], 0
        buffer, held, held_bytes = [], [], 0

        def flush() -> list[tuple]:
            nonlocal at, buffer, held, held_bytes
            plain = b"".join(buffer)
            packed = packer.compress(plain)
            out.write(packed)
            rows = [(page, name, len(sizes), at, len(packed), offset, length) for page, offset, length in held]
            sizes.append((len(packed), len(plain)))
            at += len(packed)
            buffer, held, held_bytes = [], [], 0
            return rows

        def close() -> None:
            nonlocal out, sizes, at
            out.write(seek_table(sizes))
            out.close()
            out, sizes, at = None, [], 0

        def index(rows: list[tuple]) -> pa.RecordBatch:
            cols = list(zip(*rows)) or [[]] * len(INDEX)
            return pa.RecordBatch.from_arrays([pa.array(c, t) for c, t in zip(cols, (pa.int64(), pa.string(), pa.int32(), pa.int64(), pa.int64(), pa.int64(), pa.int64()))], INDEX.names)

        for batch in C.slices(batches, "payload", 500):
            rows = []
            for page, url, payload, digest, leader in zip(*(batch.column(k).to_pylist() for k in ("page_id", "url", "payload", "digest", "leader"))):
                if out is None:
                    name = f"part-{task.partitionId():06d}-{task.taskAttemptId()}-{n}.warc.zst"
                    out, n = fs.open_output_stream(f"{base}/{name}", compression=None), n + 1
                record = record_of(page, url, payload, digest, leader, date)
                held.append((page, held_bytes, len(record)))
                buffer.append(record)
                held_bytes += len(record)
                if held_bytes >= frame_bytes:
                    rows += flush()
                    if at >= bundle_bytes:
                        close()
            if rows:
                yield index(rows)
        if out is not None:
            rows = flush() if held else []
            close()
            if rows:
                yield index(rows)

    return run


def reader(root: str):
    """Task function: reads whole bundles frame by frame; one frame is in memory at a time."""

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        fs, base = open_fs(root)
        unpacker = zstandard.ZstdDecompressor()
        for batch in batches:
            for name in batch.column("bundle").to_pylist():
                with fs.open_input_file(f"{base}/{name}") as file:
                    for k, (at, length) in enumerate(frames_of(file, file.size())):
                        file.seek(at)
                        rows = [(*parsed(fields, block), name, k) for _, _, fields, block in records_in(unpacker.decompress(file.read(length)))]
                        yield pa.RecordBatch.from_arrays([pa.array(c, t) for c, t in zip(zip(*rows), (pa.int64(), pa.int64(), pa.string(), pa.string(), pa.int64(), pa.string(), pa.string(), pa.int32()))], RECORDS.names)

    return run


def fetcher(root: str):
    """Task function for index rows: one seek, one frame and one slice per record."""

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        fs, base = open_fs(root)
        unpacker = zstandard.ZstdDecompressor()
        for batch in batches:
            pages, records = [], []
            for x in batch.to_pylist():
                with fs.open_input_file(f"{base}/{x['bundle']}") as file:
                    file.seek(x["frame_at"])
                    plain = unpacker.decompress(file.read(x["frame_bytes"]))
                pages.append(x["page_id"])
                records.append(plain[x["offset"] : x["offset"] + x["record_bytes"]])
            yield pa.RecordBatch.from_arrays([pa.array(pages, pa.int64()), pa.array(records, pa.binary())], ["page_id", "record"])

    return run


def write_archives(pages: DataFrame, root: str | None = None, *, id_col: str = "page_id", url_col: str = "url", html_col: str = "html", least_shared: int = 100, date: str = "1970-01-01T00:00:00Z", frame_bytes: int = 1 << 18, bundle_bytes: int = 1 << 26, level: int = 3) -> tuple[str, DataFrame]:
    """Writes a record for each page; returns the folder and the (written) index of records.

    Digests are compared, not payloads: one scan finds the smallest page of each digest that occurs twice
    or more, a second one writes. Digests of very many pages join by a bounded broadcast.
    """
    spark = pages.sparkSession
    root = root or C.scratch(spark, "warc")
    payload = F.coalesce(F.encode(F.col(html_col), "UTF-8"), F.lit(b""))
    p = pages.select(F.col(id_col).cast("long").alias("page_id"), F.col(url_col).alias("url"), payload.alias("payload"))
    p = p.withColumn("digest", F.sha2("payload", 256))
    shared = p.where(F.length("payload") >= least_shared).groupBy("digest").agg(F.min("page_id").alias("first"), F.count(F.lit(1)).alias("n"))
    shared = C.written(shared.where("n > 1"), "warc-shared")
    joined = C.attach(p, shared, "digest", "n")
    leader = F.when(F.col("first").isNotNull() & ~F.col("page_id").eqNullSafe(F.col("first")), F.col("first"))
    rows = joined.select("page_id", "url", "payload", "digest", leader.alias("leader"))
    return root, C.written(rows.mapInArrow(writer(root, date, frame_bytes, bundle_bytes, level), INDEX), "warc-index")


def read_archives(root: str, index: DataFrame) -> DataFrame:
    """Every record of the bundles that the index lists, with payloads verified."""
    bundles = index.groupBy("bundle").count().select("bundle").repartition("bundle")
    return bundles.mapInArrow(reader(root), RECORDS)


def fetch_records(root: str, index: DataFrame) -> DataFrame:
    """The raw records of some index rows, by random access."""
    return index.mapInArrow(fetcher(root), C.schema(page_id=C.LONG, record=C.BIN))
