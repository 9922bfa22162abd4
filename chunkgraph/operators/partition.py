"""Splitting the file-chunk graph into independent sub-problems."""

from __future__ import annotations

from pyspark.sql import DataFrame, Window
from pyspark.sql import functions as F

from chunkgraph.config import PartitionSpec
from chunkgraph.operators.components import connected_components
from chunkgraph.operators.graph import without
from chunkgraph.storage import stored

MODES = ("sort", "bucket", "global")
#: Files of a chunk beyond which its chain is salted, and chains that it then has.
HOT_FILES, SALTS = 100_000, 256


def sort_by_digest(chunks: DataFrame, mode: str = "sort", partitions: int | None = None) -> DataFrame:
    """All rows of a chunk next to each other: by hash and local sort, by hash buckets alone, or in one global order."""
    if mode == "sort":
        dealt = chunks.repartition(partitions, "digest") if partitions else chunks.repartition("digest")
        return dealt.sortWithinPartitions("digest", "file_id")
    if mode == "bucket":
        return chunks.repartition(partitions, "digest") if partitions else chunks.repartition("digest")
    if mode == "global":
        return chunks.orderBy("digest", "file_id")
    raise ValueError(f"mode must be one of {MODES}")


def union_edges(edges: DataFrame, shape: str = "chain", hot: int = HOT_FILES, salts: int = SALTS) -> DataFrame:
    """a, b: per chunk, edges that connect all its files; chunk vertices never appear.

    ``chain`` links each file to the one before it (constant state), ``star`` to the smallest. A chunk in more than
    ``hot`` files has ``salts`` chains, and their first files a chain of their own, so no task orders all its files.
    """
    held = edges.select("digest", "file_id")
    least = edges.groupBy("digest").agg(F.min("file_id").alias("m"), F.count("*").alias("n"))
    if shape == "star":
        others = least.where("n > 1").select(F.col("digest").alias("of"), "m")
        return held.join(others, F.col("digest") == F.col("of")).where("file_id > m").select(F.col("m").alias("a"), F.col("file_id").alias("b")).distinct()
    # at most edges / hot rows
    heavy = stored(least.where(F.col("n") > hot).select("digest"), "hot-chunks")
    chained = lambda rows, *keys: rows.select(F.lag("file_id").over(Window.partitionBy(*keys).orderBy("file_id")).alias("a"), F.col("file_id").alias("b"))
    out = chained(without(held, heavy), "digest")
    if heavy.limit(1).count():
        salted = held.join(F.broadcast(heavy) if heavy.limit(1_000_001).count() <= 1_000_000 else heavy, "digest", "left_semi").withColumn("salt", F.pmod(F.xxhash64("file_id"), F.lit(salts)))
        heads = salted.groupBy("digest", "salt").agg(F.min("file_id").alias("file_id"))
        out = out.union(chained(salted, "digest", "salt")).union(chained(heads, "digest"))
    return out.where("a is not null and a < b")


def first_files(edges: DataFrame) -> DataFrame:
    """digest, a (its least file), d (its number of files), most (its greatest length, where edges have lengths)."""
    more = [F.max("len").alias("most")] if "len" in edges.columns else []
    return edges.groupBy("digest").agg(F.min("file_id").alias("a"), F.count("*").alias("d"), *more)


def connected_files(edges: DataFrame, n_files: int, spec: PartitionSpec | None = None, firsts: DataFrame | None = None) -> DataFrame:
    """file_id, component of the files that a chunk of at most the cap's files connects with another.

    One aggregate gives the least file and the number of files of each chunk, so chunks of one file and chunks beyond
    the cap leave at once; every other file of a chunk is linked to its least one, without any order in a chunk.
    """
    spec = spec or PartitionSpec()
    least = (first_files(edges) if firsts is None else firsts).where((F.col("d") > 1) & (F.col("d") <= spec.cap(n_files)))
    pairs = edges.select("digest", F.col("file_id").alias("b")).join(least.select(F.col("digest").alias("of"), "a"), F.col("digest") == F.col("of")).where("a < b")
    return connected_components(pairs.select("a", "b"), spec.engine).select(F.col("node").alias("file_id"), "component")


def file_components(edges: DataFrame, n_files: int, spec: PartitionSpec | None = None) -> DataFrame:
    """file_id, component of every file in ``edges``; chunks above the degree cap connect nothing."""
    found = connected_files(edges, n_files, spec)
    all_files = edges.select("file_id").distinct()
    return all_files.join(found, "file_id", "left").select("file_id", F.coalesce("component", "file_id").alias("component"))


def drop_singletons(components: DataFrame) -> DataFrame:
    """Only files whose component has another file."""
    sizes = components.groupBy("component").agg(F.count("*").alias("n")).where("n > 1")
    return components.join(sizes.select("component"), "component", "left_semi").select("file_id", "component")


def component_stats(components: DataFrame) -> DataFrame:
    """components, singletons, largest, files, files_kept."""
    sizes = components.groupBy("component").agg(F.count("*").alias("n"))
    total = lambda c: F.coalesce(F.sum(c), F.lit(0)).cast("long")
    return sizes.agg(F.count("*").alias("components"), total((F.col("n") == 1).cast("long")).alias("singletons"), F.coalesce(F.max("n"), F.lit(0)).cast("long").alias("largest"), total("n").alias("files"), total(F.when(F.col("n") > 1, F.col("n")).otherwise(0)).alias("files_kept"))


def component_sizes(components: DataFrame, edges: DataFrame) -> DataFrame:
    """component, n_files, weight (metadata rows, which is what a sub-problem must hold)."""
    rows = edges.groupBy("file_id").agg(F.sum("mult").alias("rows"))
    return components.join(rows, "file_id", "left").groupBy("component").agg(F.count("*").alias("n_files"), F.coalesce(F.sum("rows"), F.lit(0)).cast("long").alias("weight"))


def scatter(chunks: DataFrame, assignment: DataFrame, path: str) -> None:
    """Write the metadata of each bin to a folder of its own; files without a bin are left out."""
    chunks.join(assignment.select("file_id", "bin_id"), "file_id").repartition("bin_id").write.mode("overwrite").partitionBy("bin_id").parquet(path)


def assign_bins(components: DataFrame, edges: DataFrame, spec: PartitionSpec | None = None) -> DataFrame:
    """file_id, component, bin_id; without a packer each component is a bin."""
    from chunkgraph.operators.packing import pack_components

    spec = spec or PartitionSpec()
    kept = drop_singletons(components) if spec.drop_singletons else components
    if spec.packer is None:
        return kept.withColumn("bin_id", F.col("component"))
    bins = pack_components(component_sizes(kept, edges).select("component", "weight"), spec.bin_capacity, spec.packer)
    return kept.join(stored(bins, "bins"), "component").select("file_id", "component", "bin_id")
