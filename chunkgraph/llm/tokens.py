"""Token ids in Arrow files of fixed-size lists.

Documents are tokenized in ascending ``doc_id`` order, one shard file per contiguous range of ids. A shard is one
stream of ids (each document followed by the end id) cut into sequences of ``length`` ids: a fixed-size-list column
``ids`` in the narrowest unsigned type that holds the vocabulary, and a fixed-size-list column ``mask`` of booleans
that is false only on the padding of a shard's last sequence. Buffers are uncompressed and every batch but the last
has ``BATCH_ROWS`` sequences, so sequence i is found by division; its ids and its mask are views of the file's memory
(a map of a local file, one read buffer of a batch elsewhere). A sidecar Arrow file gives each document's place; the
manifest (Parquet) names the shards that count.

Null text is the empty text (the end id alone). A very long text is encoded whole and may span many batches; a task's
memory is bounded by it and a batch. Repeated ids give a row each, in the order of their texts' hashes; null ids come
first. Extra columns are ignored. An empty table gives no shard and no rows.
"""

from __future__ import annotations

import uuid
import zlib
from collections.abc import Iterator

from pyspark.sql import DataFrame, SparkSession, Window
from pyspark.sql import functions as F

from chunkgraph.llm._common import input_partitions, rows, slices
from chunkgraph.llm._tokenizer import default_tokenizer, encoder
from chunkgraph.storage import open_fs, scratch

BATCH_ROWS = 256
MANIFEST_SCHEMA = "shard int, file string, n_docs long, n_tokens long, n_sequences long"
TOKENS_SCHEMA = "doc_id long, start long, n_tokens long, ids_crc32 long"


class ShardWriter:
    """Packs a stream of ids into sequences and writes them batch by batch."""

    def __init__(self, fs, path: str, dtype: str, length: int):
        import numpy as np
        import pyarrow as pa

        self.fs, self.path, self.length, self.size = fs, path, length, BATCH_ROWS * length
        self.dtype, self.kind = np.dtype(dtype), {2: pa.uint16(), 4: pa.uint32()}[np.dtype(dtype).itemsize]
        self.schema = pa.schema([("ids", pa.list_(self.kind, length)), ("mask", pa.list_(pa.bool_(), length))])
        self.sink = fs.open_output_stream(path)
        self.writer = pa.ipc.new_file(self.sink, self.schema)
        self.held, self.held_ids, self.tokens, self.sequences, self.docs = [], 0, 0, 0, []

    def add(self, doc_id: int | None, ids: bytes) -> None:
        n = len(ids) // self.dtype.itemsize
        self.docs.append((doc_id, self.tokens, n))
        self.tokens += n
        self.held.append(ids)
        self.held_ids += n
        if self.held_ids >= self.size:
            self._flush(False)

    def _flush(self, last: bool) -> None:
        import numpy as np
        import pyarrow as pa

        ids = np.frombuffer(b"".join(self.held), self.dtype)
        keep = 0 if last else len(ids) % self.size
        self.held, self.held_ids = ([ids[len(ids) - keep :].tobytes()] if keep else []), keep
        ids = ids[: len(ids) - keep]
        real, pad = len(ids), -len(ids) % self.length
        mask = np.arange(real + pad) < real
        ids = np.concatenate([ids, np.zeros(pad, self.dtype)])
        for k in range(0, len(ids), self.size):
            a, m = pa.array(ids[k : k + self.size], self.kind), pa.array(mask[k : k + self.size])
            batch = pa.RecordBatch.from_arrays([pa.FixedSizeListArray.from_arrays(a, self.length), pa.FixedSizeListArray.from_arrays(m, self.length)], schema=self.schema)
            self.writer.write_batch(batch)
            self.sequences += batch.num_rows

    def close(self) -> None:
        import pyarrow as pa

        self._flush(True)
        self.writer.close()
        self.sink.close()
        index = pa.table({"doc_id": pa.array([d[0] for d in self.docs], pa.int64()), "start": pa.array([d[1] for d in self.docs], pa.int64()), "n_tokens": pa.array([d[2] for d in self.docs], pa.int64())})
        with self.fs.open_output_stream(self.path + ".index") as sink, pa.ipc.new_file(sink, index.schema) as out:
            out.write_table(index)


class Shard:
    """Reads a shard: sequences by number, ids by position."""

    def __init__(self, uri: str):
        import pyarrow as pa
        from pyarrow import fs as pafs

        fs, path = open_fs(uri)
        opened = pa.memory_map if isinstance(fs, pafs.LocalFileSystem) else fs.open_input_file
        self.file = pa.ipc.open_file(opened(path))
        self.length = self.file.schema.field("ids").type.list_size
        self.docs = pa.ipc.open_file(opened(path + ".index")).read_all()

    def sequence(self, number: int):
        """(ids, mask) of one sequence, a NumPy and an Arrow array that are views of the file's memory."""
        batch = self.file.get_batch(number // BATCH_ROWS)
        first = number % BATCH_ROWS * self.length
        ids = batch.column("ids").flatten().to_numpy(zero_copy_only=True)[first : first + self.length]
        return ids, batch.column("mask").flatten().slice(first, self.length)

    def blocks(self) -> Iterator:
        """The ids in order, a batch at a time, without padding."""
        for i in range(self.file.num_record_batches):
            batch = self.file.get_batch(i)
            ids = batch.column("ids").flatten().to_numpy(zero_copy_only=True)
            yield ids if i + 1 < self.file.num_record_batches else ids[batch.column("mask").flatten().to_numpy(zero_copy_only=False)]


def write_tokens(docs: DataFrame, root: str, length: int = 2048, end_id: int = 2, tokenizer: str | None = None) -> DataFrame:
    """Tokenize ``docs`` into shards under ``root``; the manifest."""
    vocabulary = tokenizer or default_tokenizer()

    def write(batches):
        import numpy as np
        import pyarrow as pa
        from pyspark import TaskContext

        fs, folder = open_fs(root)
        fs.create_dir(folder, recursive=True)
        encode, task, shard, name = encoder(vocabulary), TaskContext.get().partitionId(), None, ""
        end = np.array([end_id], encode.dtype).tobytes()
        for batch in slices(batches, 1 << 14):
            for doc_id, ids in zip(batch.column("doc_id").to_pylist(), encode.encode(batch.column("text")), strict=True):
                if shard is None:
                    name = f"shard-{task:06d}-{uuid.uuid4().hex[:10]}.arrow"
                    shard = ShardWriter(fs, f"{folder}/{name}", encode.dtype, length)
                shard.add(doc_id, ids + end)
        if shard is not None:
            shard.close()
            yield pa.RecordBatch.from_pydict({"shard": pa.array([task], pa.int32()), "file": [name], "n_docs": [len(shard.docs)], "n_tokens": [shard.tokens], "n_sequences": [shard.sequences]})

    named = docs.select(F.col("doc_id").cast("long").alias("doc_id"), F.col("text").cast("string").alias("text"))
    ordered = named.repartitionByRange(input_partitions(docs, 32 << 20), "doc_id").sortWithinPartitions("doc_id", F.xxhash64("text"))
    ordered.mapInArrow(write, MANIFEST_SCHEMA).write.parquet(f"{root}/manifest")
    return read_manifest(docs.sparkSession, root)


def read_manifest(spark: SparkSession, root: str) -> DataFrame:
    """The shards, with the number of ids in all shards before each (one row per shard)."""
    before = F.sum("n_tokens").over(Window.orderBy("shard").rowsBetween(Window.unboundedPreceding, -1))
    return spark.read.schema(MANIFEST_SCHEMA).parquet(f"{root}/manifest").withColumn("first", F.coalesce(before, F.lit(0)).cast("long"))


def read_tokens(spark: SparkSession, root: str) -> DataFrame:
    """Per document, from the files: its place in the whole stream, its number of ids and their checksum."""
    manifest = read_manifest(spark, root)

    def read(batches):
        import numpy as np
        import pyarrow as pa

        for name, first in rows(batches, "file", "first"):
            shard = Shard(f"{root}/{name}")
            lengths, sums = shard.docs.column("n_tokens").to_pylist(), []
            doc, crc, left = 0, 0, lengths[0] if lengths else 0
            for block in shard.blocks():
                at = 0
                while at < len(block):
                    take = min(left, len(block) - at)
                    crc = zlib.crc32(block[at : at + take].astype("<u4"), crc)
                    at, left = at + take, left - take
                    if not left:
                        sums.append(crc)
                        doc, crc = doc + 1, 0
                        left = lengths[doc] if doc < len(lengths) else 0
            starts = shard.docs.column("start").to_numpy() + first
            yield pa.RecordBatch.from_arrays([shard.docs.column("doc_id").combine_chunks(), pa.array(starts), shard.docs.column("n_tokens").combine_chunks(), pa.array(np.array(sums, np.int64))], ["doc_id", "start", "n_tokens", "ids_crc32"])

    return manifest.repartition(input_partitions(manifest), "shard").mapInArrow(read, TOKENS_SCHEMA)


def tokens_round_trip(docs: DataFrame, root: str | None = None, **options) -> DataFrame:
    root = root or scratch(docs.sparkSession, "tokens")
    write_tokens(docs, root, **options)
    return read_tokens(docs.sparkSession, root)
