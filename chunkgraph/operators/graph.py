"""The file-chunk graph: edges with multiplicity, degrees, heavy chunks, identical files."""

from __future__ import annotations

from pyspark.sql import Column, DataFrame
from pyspark.sql import functions as F

EMPTY_DIGEST = "d41d8cd98f00b204e9800998ecf8427e"


def file_chunk_edges(chunks: DataFrame) -> DataFrame:
    """digest, file_id, len, mult. Folded before the exchange, and dealt by both keys, so a chunk in all files is in no one task."""
    return chunks.groupBy("digest", "file_id").agg(F.max("len").alias("len"), F.count("*").alias("mult"))


def chunk_vertices(edges: DataFrame) -> DataFrame:
    """digest, len, degree (files), occurrences."""
    return edges.groupBy("digest").agg(F.max("len").alias("len"), F.count("*").alias("degree"), F.sum("mult").alias("occurrences"))


def file_vertices(edges: DataFrame) -> DataFrame:
    """file_id, n_bytes, n_chunks, distinct_chunks."""
    return edges.groupBy("file_id").agg(F.sum(F.col("len") * F.col("mult")).alias("n_bytes"), F.sum("mult").alias("n_chunks"), F.count("*").alias("distinct_chunks"))


def heavy_chunks(edges: DataFrame, cap: int) -> DataFrame:
    """digest, degree of the chunks in more than ``cap`` files."""
    return edges.groupBy("digest").agg(F.count("*").alias("degree")).where(F.col("degree") > cap)


def without(edges: DataFrame, stop: DataFrame, most_broadcast: int = 1_000_000) -> DataFrame:
    """Edges whose chunk is not in ``stop``; the list is broadcast only if it is short."""
    keys = stop.select("digest").distinct()
    return edges.join(F.broadcast(keys) if keys.limit(most_broadcast + 1).count() <= most_broadcast else keys, "digest", "left_anti")


def linkable(edges: DataFrame) -> DataFrame:
    """Edges of chunks that at least two files have; the others can link nothing."""
    shared = edges.groupBy("digest").agg(F.count("*").alias("n")).where("n > 1").select(F.col("digest").alias("of"))
    return edges.join(shared, F.col("digest") == F.col("of"), "left_semi")


def content_digests(chunks: DataFrame, files: DataFrame | None = None) -> DataFrame:
    """file_id, content_digest, n_chunks, n_bytes. The digest covers the chunk digests in order; with ``files`` empty ones are included."""
    ordered = F.transform(F.sort_array(F.collect_list(F.struct("ord", "digest"))), lambda x: F.lower(F.hex(x["digest"])))
    out = chunks.groupBy("file_id").agg(F.md5(F.array_join(ordered, "")).alias("content_digest"), F.count("*").alias("n_chunks"), F.sum("len").alias("n_bytes"))
    if files is None:
        return out
    joined = files.select("file_id").join(out, "file_id", "left")
    return joined.select("file_id", F.coalesce("content_digest", F.lit(EMPTY_DIGEST)).alias("content_digest"), F.coalesce("n_chunks", F.lit(0)).cast("long").alias("n_chunks"), F.coalesce("n_bytes", F.lit(0)).cast("long").alias("n_bytes"))


def representatives(digests: DataFrame, *more: str) -> DataFrame:
    """file_id, representative (the smallest id with the same content), and ``more`` columns of ``digests``."""
    least = digests.groupBy("content_digest").agg(F.min("file_id").alias("representative"))
    return digests.join(least, "content_digest").select("file_id", "representative", *more)


def identical_sets(digests: DataFrame) -> DataFrame:
    """set_id (smallest member), n_files, file_bytes, overhead_bytes."""
    sets = digests.groupBy("content_digest").agg(F.min("file_id").alias("set_id"), F.count("*").alias("n_files"), F.max("n_bytes").alias("file_bytes")).where("n_files > 1")
    return sets.select("set_id", "n_files", "file_bytes", ((F.col("n_files") - 1) * F.col("file_bytes")).alias("overhead_bytes"))


def identical_members(digests: DataFrame) -> DataFrame:
    """set_id, file_id, is_representative."""
    sets = digests.groupBy("content_digest").agg(F.min("file_id").alias("set_id"), F.count("*").alias("n")).where("n > 1")
    return digests.join(sets, "content_digest").select("set_id", "file_id", (F.col("file_id") == F.col("set_id")).alias("is_representative"))


def identical_totals(digests: DataFrame) -> DataFrame:
    s = identical_sets(digests)
    total = lambda c: F.coalesce(F.sum(c), F.lit(0)).cast("long")
    return s.agg(F.count("*").alias("n_sets"), total("n_files").alias("n_files"), total("overhead_bytes").alias("overhead_bytes"))


def forwarding_map(digests: DataFrame, order: Column | None = None) -> DataFrame:
    """file_id of each copy and the survivor that it forwards to (first by ``order``)."""
    from pyspark.sql import Window

    w = Window.partitionBy("content_digest").orderBy(*([order] if order is not None else []), "file_id")
    first = digests.withColumn("survivor", F.first("file_id").over(w))
    return first.where("file_id <> survivor").select("file_id", "survivor")


def not_in_master(incoming: DataFrame, master: DataFrame) -> DataFrame:
    """Files of ``incoming`` (content digests) whose content the master lacks."""
    return incoming.join(master.select("content_digest").distinct(), "content_digest", "left_anti")


def folder_twins(digests: DataFrame, files: DataFrame) -> DataFrame:
    """folder_a, folder_b, shared contents of folder pairs that hold identical files."""
    held = digests.join(files.select("file_id", "folder"), "file_id").select("content_digest", "folder").distinct()
    other = held.withColumnRenamed("folder", "folder_b")
    pairs = held.withColumnRenamed("folder", "folder_a").join(other, "content_digest").where("folder_a < folder_b")
    return pairs.groupBy("folder_a", "folder_b").agg(F.count("*").alias("shared_contents"))
