"""Repositories as tables of files: file_id, repo, folder, name, content (bytes), n_bytes."""

from __future__ import annotations

from pyspark.sql import Column, DataFrame, SparkSession
from pyspark.sql import functions as F


def _files(df: DataFrame, repo: str, file_id: Column, folder: Column, name: Column, text: Column) -> DataFrame:
    content = F.encode(F.coalesce(text, F.lit("")), "UTF-8")
    return df.select(file_id.cast("long").alias("file_id"), F.lit(repo).alias("repo"), folder.alias("folder"), name.alias("name"), content.alias("content")).withColumn("n_bytes", F.octet_length("content").cast("long"))


def documents(spark: SparkSession, sf_dir: str) -> DataFrame:
    df = spark.read.parquet(f"{sf_dir}/documents.parquet")
    return _files(df, "documents", F.col("doc_id"), F.col("source"), F.col("doc_id").cast("string"), F.col("text"))


def host_of(url: Column) -> Column:
    return F.regexp_extract(url, r"^[a-z]+://([^/?#]+)", 1)


def visible_text(html: Column) -> Column:
    """Text without scripts, styles, comments and tags; white space made single."""
    plain = F.regexp_replace(html, r"(?s)<script.*?</script>|<style.*?</style>|<!--.*?-->|<[^>]*>", " ")
    return F.trim(F.regexp_replace(plain, r"\s+", " "))


def pages(spark: SparkSession, sf_dir: str, view: str = "raw") -> DataFrame:
    df = spark.read.parquet(f"{sf_dir}/pages.parquet")
    text = F.col("html") if view == "raw" else visible_text(F.col("html"))
    return _files(df, "pages", F.col("page_id"), host_of(F.col("url")), F.col("url"), text)


def conversations(spark: SparkSession, sf_dir: str) -> DataFrame:
    """One file per conversation: its turns in order, a line each."""
    df = spark.read.parquet(f"{sf_dir}/conversations.parquet")
    whole = df.groupBy("conv_id").agg(F.array_join(F.transform(F.sort_array(F.collect_list(F.struct("turn", "text"))), lambda x: x["text"]), "\n").alias("text"))
    return _files(whole, "conversations", F.col("conv_id"), F.lit("conversations"), F.col("conv_id").cast("string"), F.col("text"))


def benchmark(spark: SparkSession, sf_dir: str) -> DataFrame:
    df = spark.read.parquet(f"{sf_dir}/benchmark.parquet")
    return _files(df, "benchmark", F.col("item_id"), F.lit("benchmark"), F.col("item_id").cast("string"), F.col("text"))


def binary_tree(spark: SparkSession, path: str, repo: str = "tree") -> DataFrame:
    """All files below a folder. Ids are 64-bit path hashes; ``index_files`` gives dense ones and checks collisions."""
    df = spark.read.format("binaryFile").option("recursiveFileLookup", True).load(path)
    cut = F.regexp_extract(F.col("path"), r"^(.*)/([^/]*)$", 1)
    return df.select(F.xxhash64("path").alias("file_id"), F.lit(repo).alias("repo"), cut.alias("folder"), F.regexp_extract("path", r"([^/]*)$", 1).alias("name"), "content", F.col("length").alias("n_bytes"))


def write_tree(files: DataFrame, path: str) -> None:
    """Every file of a table (name, content) as a file below ``path``, in a folder for each task; a task that runs twice writes the same names."""

    def run(batches):
        import pyarrow as pa
        from pyspark import TaskContext

        from chunkgraph.storage import open_fs

        fs, folder = open_fs(path)
        folder = f"{folder}/{TaskContext.get().partitionId():06d}"
        fs.create_dir(folder, recursive=True)
        for batch in batches:
            for name, content in zip(batch.column("name").to_pylist(), batch.column("content"), strict=True):
                with fs.open_output_stream(f"{folder}/{name}") as out:
                    out.write(content.as_buffer() if content.is_valid else b"")
            yield pa.RecordBatch.from_pydict({"n": [batch.num_rows]})

    files.select("name", "content").mapInArrow(run, "n long").agg(F.sum("n")).collect()


def index_files(files: DataFrame) -> DataFrame:
    """Dense file numbers in order of folder, name and id, without a single-task sort: counts per range, then offsets."""
    from chunkgraph.storage import stored

    dealt = stored(files.drop("content").repartitionByRange("folder", "name", "file_id").sortWithinPartitions("folder", "name", "file_id").withColumns({"_part": F.spark_partition_id(), "_at": F.monotonically_increasing_id().bitwiseAND((1 << 33) - 1)}), "file-index")
    from pyspark.sql import Window

    sizes = dealt.groupBy("_part").agg(F.count("*").alias("_n"))
    offsets = sizes.select("_part", F.coalesce(F.sum("_n").over(Window.orderBy("_part").rowsBetween(Window.unboundedPreceding, -1)), F.lit(0)).alias("_before"))
    return dealt.join(F.broadcast(offsets), "_part").select((F.col("_before") + F.col("_at")).cast("long").alias("file_index"), "file_id", "repo", "folder", "name", "n_bytes")
