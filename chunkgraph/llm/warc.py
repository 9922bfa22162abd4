"""WARC records in seekable Zstandard bundles.

A bundle is a run of independent Zstandard frames, each holding a few whole WARC records, followed by one skippable
frame with a seek table (compressed and decompressed size of every frame), so any Zstandard tool reads the bundle from
end to end and a reader of one record decompresses one frame. ``write_bundles`` returns the index: record identifier,
bundle, frame and the record's offset inside its decompressed frame.

Of pages with equal payloads of at least ``min_revisit`` bytes, that with the smallest ``page_id`` is stored as a
response, the others as revisit records that name it. Null html is an empty payload; repeated rows of the smallest
page are all responses, each with an identifier of its own; a null ``page_id`` is never referred to; a very long page
is one record and one frame; extra columns are ignored; an empty table gives no bundle and no rows.
"""

from __future__ import annotations

import hashlib
import struct
import uuid
from collections.abc import Iterator
from datetime import UTC, datetime

from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F

from chunkgraph.llm._common import input_partitions, rows, unaligned
from chunkgraph.storage import open_fs, scratch

# Fixed values of the seekable Zstandard format.
SKIPPABLE_MAGIC = 0x184D2A5E
SEEKABLE_MAGIC = 0x8F92EAB1

FRAME_BYTES = 256 << 10
BUNDLE_BYTES = 512 << 20
REVISIT_PROFILE = "http://netpreserve.org/warc/1.1/revisit/identical-payload-digest"

INDEX_SCHEMA = "page_id long, record_id string, bundle string, frame int, frame_offset long, length long"
READ_SCHEMA = (
    "page_id long, record_id string, record_type string, url string, payload_bytes long, payload_digest string, "
    "refers_to long, payload binary"
)


def encode_record(page_id: int | None, url: str | None, payload: bytes, n_bytes: int, digest: str, refers_to: int | None, identifier: str, date: str) -> bytes:
    """One WARC/1.1 record; a revisit keeps the HTTP header (with the payload's length) and drops the payload.

    The identifier is the record's own, so rows that repeat a page are told apart. The page's number, and that of the
    page which a revisit repeats, are extension fields: of the record that is revisited a writer in another task knows
    the digest and the page, not the identifier.
    """
    http = f"HTTP/1.1 200 OK\r\nContent-Type: text/html; charset=utf-8\r\nContent-Length: {n_bytes}\r\n\r\n".encode()
    block = http if refers_to is not None else http + payload
    head = ["WARC/1.1", f"WARC-Type: {'response' if refers_to is None else 'revisit'}", f"WARC-Record-ID: {identifier}", f"WARC-Date: {date}"]
    if url is not None:
        head.append("WARC-Target-URI: " + "".join(url.splitlines()))
    if page_id is not None:
        head.append(f"Page-ID: {page_id}")
    head.append(f"WARC-Payload-Digest: sha256:{digest}")
    if refers_to is not None:
        head += [f"Refers-To-Page-ID: {refers_to}", f"WARC-Profile: {REVISIT_PROFILE}"]
    head += ["Content-Type: application/http; msgtype=response", f"Content-Length: {len(block)}"]
    return "\r\n".join(head).encode() + b"\r\n\r\n" + block + b"\r\n\r\n"


def decode_records(data: bytes, start: int = 0) -> Iterator[tuple[dict[str, str], bytes, bytes]]:
    """(WARC fields, HTTP header, payload) of each record in decompressed bytes from ``start`` on."""
    while start < len(data):
        split = data.index(b"\r\n\r\n", start)
        lines = data[start:split].decode().split("\r\n")
        if not lines[0].startswith("WARC/"):
            raise ValueError("not a WARC record")
        fields = dict(x.split(": ", 1) for x in lines[1:])
        end = split + 4 + int(fields["Content-Length"])
        http_end = data.index(b"\r\n\r\n", split + 4) + 4
        yield fields, data[split + 4 : http_end], data[http_end:end]
        start = end + 4


class BundleWriter:
    """Frames of whole records, then the seek table."""

    def __init__(self, sink, level: int = 3, frame_bytes: int = FRAME_BYTES):
        import zstandard

        self.sink, self.frame_bytes, self.pack = sink, frame_bytes, zstandard.ZstdCompressor(level=level).compress
        self.held, self.held_bytes, self.sizes, self.written = [], 0, [], 0

    def add(self, record: bytes) -> tuple[int, int]:
        """(frame, offset in it) that the record gets."""
        if self.held and self.held_bytes + len(record) > self.frame_bytes:
            self.flush()
        place = len(self.sizes), self.held_bytes
        self.held.append(record)
        self.held_bytes += len(record)
        return place

    def flush(self) -> None:
        if self.held:
            frame = self.pack(b"".join(self.held))
            self.sink.write(frame)
            self.sizes.append((len(frame), self.held_bytes))
            self.written += len(frame)
            self.held, self.held_bytes = [], 0

    def close(self) -> None:
        self.flush()
        entries = b"".join(struct.pack("<II", *x) for x in self.sizes)
        table = entries + struct.pack("<IBI", len(self.sizes), 0, SEEKABLE_MAGIC)
        self.sink.write(struct.pack("<II", SKIPPABLE_MAGIC, len(table)) + table)
        self.sink.close()


class BundleReader:
    """Random access to the frames of a bundle through its seek table."""

    def __init__(self, uri: str):
        fs, path = open_fs(uri)
        self.file = fs.open_input_file(path)
        size = self.file.size()
        count, flags, magic = struct.unpack("<IBI", self.file.read_at(9, size - 9))
        if magic != SEEKABLE_MAGIC:
            raise ValueError(f"no seek table in {uri}")
        width = 12 if flags & 0x80 else 8
        table = self.file.read_at(count * width, size - 9 - count * width)
        self.frames, at = [], 0
        for i in range(count):
            packed, plain = struct.unpack_from("<II", table, i * width)
            self.frames.append((at, packed, plain))
            at += packed

    def frame(self, number: int) -> bytes:
        import zstandard

        at, packed, plain = self.frames[number]
        return zstandard.ZstdDecompressor().decompress(self.file.read_at(packed, at), max_output_size=plain)

    def record(self, frame: int, offset: int) -> tuple[dict[str, str], bytes, bytes]:
        return next(decode_records(self.frame(frame), offset))

    def __iter__(self) -> Iterator[tuple[dict[str, str], bytes, bytes]]:
        for i in range(len(self.frames)):
            yield from decode_records(self.frame(i))


def with_revisits(pages: DataFrame, min_revisit: int = 100) -> DataFrame:
    """page_id, url, payload, n_bytes, digest and refers_to (null for responses)."""
    full = pages.select(
        F.col("page_id").cast("long").alias("page_id"), F.col("url").cast("string").alias("url"), F.encode(F.coalesce("html", F.lit("")), "UTF-8").alias("payload")
    ).withColumns({"n_bytes": F.octet_length("payload").cast("long"), "digest": F.sha2("payload", 256)})
    firsts = (
        full.where(F.col("n_bytes") >= min_revisit)
        .groupBy("digest")
        .agg(F.min("page_id").alias("first_id"), F.count("*").alias("copies"))
        .where("copies > 1 and first_id is not null")
        .select(unaligned("digest").alias("of_digest"), "first_id")
    )
    return (
        full.join(firsts, F.col("digest") == F.col("of_digest"), "left")
        .withColumn("refers_to", F.when(~F.col("page_id").eqNullSafe(F.col("first_id")), F.col("first_id")))
        .select("page_id", "url", F.when(F.col("refers_to").isNull(), F.col("payload")).alias("payload"), "n_bytes", "digest", "refers_to")
    )


def write_bundles(records: DataFrame, root: str, level: int = 3, date: str | None = None) -> DataFrame:
    """Write the rows of ``with_revisits`` as bundles under ``root``; the index, stored there too.

    ``date`` is that of the records, now by default (UTC, as WARC has it).

    A task names its bundles after itself and a random part, so a task that runs twice leaves an orphan, never a
    damaged bundle: only what the committed index names is read.
    """

    date = date or datetime.now(UTC).strftime("%Y-%m-%dT%H:%M:%SZ")

    def write(batches):
        import pyarrow as pa
        from pyspark import TaskContext

        fs, folder = open_fs(root)
        fs.create_dir(folder, recursive=True)
        task, writer, name, out = TaskContext.get().partitionId(), None, "", []
        for batch in batches:
            out = []
            for page_id, url, payload, n_bytes, digest, refers_to in rows([batch], "page_id", "url", "payload", "n_bytes", "digest", "refers_to"):
                if writer is None:
                    name = f"bundle-{task:06d}-{uuid.uuid4().hex[:10]}.warc.zst"
                    writer = BundleWriter(fs.open_output_stream(f"{folder}/{name}", compression=None), level)
                identifier = f"<{uuid.uuid4().urn}>"
                record = encode_record(page_id, url, payload or b"", n_bytes, digest, refers_to, identifier, date)
                frame, offset = writer.add(record)
                out.append((page_id, identifier, name, frame, offset, len(record)))
                if writer.written > BUNDLE_BYTES:
                    writer.close()
                    writer = None
            yield pa.RecordBatch.from_arrays(
                [pa.array(list(c), t) for c, t in zip(zip(*out, strict=True), (pa.int64(), pa.string(), pa.string(), pa.int32(), pa.int64(), pa.int64()), strict=True)],
                ["page_id", "record_id", "bundle", "frame", "frame_offset", "length"],
            ) if out else pa.RecordBatch.from_pylist([], pa.schema([("page_id", pa.int64()), ("record_id", pa.string()), ("bundle", pa.string()), ("frame", pa.int32()), ("frame_offset", pa.int64()), ("length", pa.int64())]))
        if writer is not None:
            writer.close()

    records.mapInArrow(write, INDEX_SCHEMA).write.parquet(f"{root}/index")
    return records.sparkSession.read.schema(INDEX_SCHEMA).parquet(f"{root}/index")


def read_bundles(spark: SparkSession, root: str, with_payload: bool = True) -> DataFrame:
    """Every record of the bundles that the index under ``root`` names; digests are checked against the payloads."""
    names = spark.read.schema(INDEX_SCHEMA).parquet(f"{root}/index").groupBy("bundle").agg(F.sum("length").alias("bytes"))

    def read(batches):
        import pyarrow as pa

        schema = pa.schema([("page_id", pa.int64()), ("record_id", pa.string()), ("record_type", pa.string()), ("url", pa.string()), ("payload_bytes", pa.int64()), ("payload_digest", pa.string()), ("refers_to", pa.int64()), ("payload", pa.binary())])
        for (name,) in rows(batches, "bundle"):
            bundle = BundleReader(f"{root}/{name}")
            for i in range(len(bundle.frames)):
                found = []
                for fields, http, payload in decode_records(bundle.frame(i)):
                    kind, digest = fields["WARC-Type"], fields["WARC-Payload-Digest"].removeprefix("sha256:")
                    n_bytes = int(next(x for x in http.decode().split("\r\n") if x.startswith("Content-Length: "))[16:])
                    if kind == "response" and (len(payload) != n_bytes or hashlib.sha256(payload).hexdigest() != digest):
                        raise ValueError(f"damaged record {fields['WARC-Record-ID']} in {name}")
                    page, refers = (int(v) if (v := fields.get(field)) is not None else None for field in ("Page-ID", "Refers-To-Page-ID"))
                    found.append((page, fields["WARC-Record-ID"], kind, fields.get("WARC-Target-URI"), n_bytes, digest, refers, payload if with_payload and kind == "response" else None))
                yield pa.RecordBatch.from_arrays([pa.array(list(c), f.type) for c, f in zip(zip(*found, strict=True), schema, strict=True)], schema=schema)

    return names.repartition(input_partitions(names), "bundle").mapInArrow(read, READ_SCHEMA)


def warc_round_trip(pages: DataFrame, root: str | None = None) -> DataFrame:
    """Write ``pages`` as bundles and read what they hold."""
    root = root or scratch(pages.sparkSession, "warc")
    write_bundles(with_revisits(pages), root)
    return read_bundles(pages.sparkSession, root, with_payload=False)
