"""The chunk table: one row per chunk occurrence (file_id, ord, off, len, digest), made without a shuffle."""

from __future__ import annotations

from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F

from chunkgraph.config import ChunkSpec, HashSpec
from chunkgraph.functions.chunkers import cuts_of_all
from chunkgraph.storage import stored

#: Bytes of files that are cut at once.
TOGETHER = 1 << 21
CHUNK_SCHEMA = "file_id long, ord int, off long, len long, digest binary"


def digest_of(data: bytes, spec: HashSpec) -> bytes:
    import hashlib

    import xxhash

    whole = xxhash.xxh64_digest(data) if spec.algo == "xxhash64" else hashlib.new(spec.algo, data, usedforsecurity=False).digest()
    return whole[: spec.bits // 8]


def files_together(batch):
    """Ids of files that follow each other in a batch of file_id and content, their bytes, and where each file is in them."""
    import numpy as np
    import pyarrow as pa
    import pyarrow.compute as pc

    content = pc.fill_null(batch.column("content").cast(pa.binary()), b"")
    at = np.frombuffer(content.buffers()[1], np.int32)[content.offset : content.offset + len(content) + 1]
    x = 0
    while x < len(content):
        y = max(x + 1, int(np.searchsorted(at, at[x] + TOGETHER, "right")) - 1)
        places = (at[x : y + 1] - at[x]).tolist()
        raw = b"" if at[x] == at[y] else content.buffers()[2][int(at[x]) : int(at[y])].to_pybytes()
        yield batch.column("file_id")[x:y].to_pylist(), raw, list(zip(places, places[1:], strict=False))
        x = y


def chunk_files(files: DataFrame, spec: ChunkSpec | None = None, digests: HashSpec | None = None) -> DataFrame:
    """Cut every file and digest its chunks; content stays in the task. Null content is empty, and empty files have no chunk."""
    spec, digests = spec or ChunkSpec(), digests or HashSpec()

    def run(batches):
        import hashlib

        import numpy as np
        import pyarrow as pa

        md5 = digests == HashSpec()

        def flush(rows):
            return pa.RecordBatch.from_arrays([pa.array(c, t) for c, t in zip(rows, (pa.int64(), pa.int32(), pa.int64(), pa.int64(), pa.binary()), strict=True)], ["file_id", "ord", "off", "len", "digest"])

        for batch in batches:
            rows = [[], [], [], [], []]
            for ids, raw, bounds in files_together(batch):
                for file_id, (s, _), cut in zip(ids, bounds, cuts_of_all(np.frombuffer(raw, np.uint8), bounds, spec), strict=True):
                    starts = [s, *cut[:-1]] if cut else []
                    digest = [hashlib.md5(raw[x:y], usedforsecurity=False).digest() if md5 else digest_of(raw[x:y], digests) for x, y in zip(starts, cut, strict=True)]
                    for column, v in zip(rows, ([file_id] * len(cut), range(len(cut)), [x - s for x in starts], [y - x for x, y in zip(starts, cut, strict=True)], digest), strict=True):
                        column += v
                    if len(rows[0]) > 200_000:
                        yield flush(rows)
                        rows = [[], [], [], [], []]
            yield flush(rows)

    return files.select("file_id", "content").mapInArrow(run, CHUNK_SCHEMA)


def cut_files(files: DataFrame, spec: ChunkSpec | None = None, digests: HashSpec | None = None) -> DataFrame:
    """A row for each file: file_id, content_digest, n_chunks, n_bytes, and held, its different chunks (digest, len, mult).

    The task that cuts a file has all its chunks, so it folds repeated ones and digests their order; nothing is shuffled
    for either. Files without an id have no chunk, as in ``graph.content_digests``.
    """
    spec, digests = spec or ChunkSpec(), digests or HashSpec()

    def run(batches):
        import hashlib
        from collections import Counter
        from itertools import accumulate

        import numpy as np
        import pyarrow as pa

        md5 = digests == HashSpec()

        def flush(rows, ends, chunks):
            digest, size, mult = chunks
            whole = pa.Array.from_buffers(pa.binary(), len(digest), [None, pa.py_buffer(np.array([0, *accumulate(map(len, digest))], np.int32)), pa.py_buffer(b"".join(digest))])
            flat = pa.StructArray.from_arrays([whole, pa.array(size, pa.int64()), pa.array(mult, pa.int64())], ["digest", "len", "mult"])
            columns = [pa.array(c, t) for c, t in zip(rows, (pa.int64(), pa.string(), pa.int64(), pa.int64()), strict=True)]
            return pa.RecordBatch.from_arrays([*columns, pa.ListArray.from_arrays(pa.array(ends, pa.int32()), flat)], ["file_id", "content_digest", "n_chunks", "n_bytes", "held"])

        for batch in batches:
            rows, ends, chunks = [[], [], [], []], [0], [[], [], []]
            for ids, raw, places in files_together(batch):
                bounds = [(x, x if i is None else y) for i, (x, y) in zip(ids, places, strict=True)]
                for file_id, (s, end), cut in zip(ids, bounds, cuts_of_all(np.frombuffer(raw, np.uint8), bounds, spec), strict=True):
                    starts = [s, *cut[:-1]] if cut else []
                    if md5:
                        order = [hashlib.md5(raw[x:y], usedforsecurity=False).digest() for x, y in zip(starts, cut, strict=True)]
                    else:
                        order = [digest_of(raw[x:y], digests) for x, y in zip(starts, cut, strict=True)]
                    sizes = [y - x for x, y in zip(starts, cut, strict=True)]
                    if len(set(order)) == len(order):
                        held = order, sizes, [1] * len(order)
                    else:
                        # digests that are cut short may stand for chunks of several lengths
                        most, times = {}, Counter(order)
                        for d, size in zip(order, sizes, strict=True):
                            most[d] = max(most.get(d, 0), size)
                        held = list(most), list(most.values()), [times[d] for d in most]
                    for column, v in zip(chunks, held, strict=True):
                        column += v
                    for column, v in zip(rows, (file_id, hashlib.md5(b"".join(order).hex().encode(), usedforsecurity=False).hexdigest(), len(order), end - s), strict=True):
                        column.append(v)
                    ends.append(len(chunks[0]))
                    if ends[-1] > 200_000:
                        yield flush(rows, ends, chunks)
                        rows, ends, chunks = [[], [], [], []], [0], [[], [], []]
            if rows[0]:
                yield flush(rows, ends, chunks)

    return files.select("file_id", "content").mapInArrow(run, "file_id long, content_digest string, n_chunks long, n_bytes long, held array<struct<digest: binary, len: long, mult: long>>")


def repeated_ids(files: DataFrame) -> bool:
    """Whether an id stands for more than one of ``files``."""
    return files.where("file_id is not null").groupBy("file_id").agg(F.count("*").alias("n")).where("n > 1").limit(1).count() > 0


def chunk_edges(cut: DataFrame) -> DataFrame:
    """digest, file_id, len, mult of files with their chunks, where no id stands for several files."""
    return cut.select("file_id", F.explode("held").alias("x")).select("x.digest", "file_id", "x.len", "x.mult")


def edges_of_files(files: DataFrame, spec: ChunkSpec | None = None) -> DataFrame:
    """digest, file_id, len, mult of the files with an id. They are written as files with their chunks; edges are shuffled
    only where an id stands for several files."""
    cut = stored(cut_files(files, spec), "cut-files")
    edges = chunk_edges(cut)
    return edges.groupBy("digest", "file_id").agg(F.max("len").alias("len"), F.sum("mult").alias("mult")) if repeated_ids(cut) else edges


def fixed_chunks(files: DataFrame, size: int) -> DataFrame:
    """The fixed-size baseline in built-in functions alone."""
    each = files.where("n_bytes > 0").select("file_id", "content", "n_bytes", F.explode(F.sequence(F.lit(0), F.ceil(F.col("n_bytes") / size).cast("int") - 1)).alias("ord"))
    off = (F.col("ord").cast("long") * size).alias("off")
    part = F.substring("content", F.col("ord") * size + 1, F.lit(size))
    return each.select("file_id", "ord", off, F.octet_length(part).cast("long").alias("len"), F.unhex(F.md5(part)).alias("digest"))


def save(chunks: DataFrame, path: str, spec: ChunkSpec, buckets: int = 64) -> None:
    """Keep the metadata by digest range, with a manifest that names the parameters."""
    chunks.repartition(buckets, "digest").sortWithinPartitions("digest", "file_id", "ord").write.mode("overwrite").parquet(f"{path}/chunks")
    spark = chunks.sparkSession
    spark.createDataFrame([(spec.key(), repr(spec))], "spec_key string, spec string").write.mode("overwrite").parquet(f"{path}/manifest")


def load(spark: SparkSession, path: str, spec: ChunkSpec) -> DataFrame:
    """Metadata kept by ``save``; refuses one made with other parameters."""
    held = spark.read.parquet(f"{path}/manifest").first()["spec_key"]
    if held != spec.key():
        raise ValueError("the stored chunks were cut with other parameters")
    return spark.read.parquet(f"{path}/chunks")


def load_or_build(files: DataFrame, path: str, spec: ChunkSpec) -> DataFrame:
    """Content is chunked once; later runs read the metadata."""
    from pyspark.errors import AnalysisException

    try:
        return load(files.sparkSession, path, spec)
    except AnalysisException:
        save(chunk_files(files, spec), path, spec)
        return load(files.sparkSession, path, spec)
