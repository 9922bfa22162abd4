"""Chunk metadata as text: grouped (a path, then its chunks) or flat (length, digest, file), as functions and as a data source."""

from __future__ import annotations

from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F
from pyspark.sql.datasource import DataSource, DataSourceReader, InputPartition

FLAT = r"^(\d+) ([0-9A-F]{32}) (\S+)$"
LISTING_SCHEMA = "len long, digest string, file_id long"


def write_listing(chunks: DataFrame, path: str, style: str = "flat") -> None:
    """Lines ``<length> <HEX digest> <file>``, or for each file its number and then ``<length> <HEX digest>`` lines."""
    if style == "flat":
        rows = chunks.select(F.concat_ws(" ", "len", F.upper(F.hex("digest")), "file_id").alias("value"))
    elif style == "grouped":
        lines = F.transform(F.sort_array(F.collect_list(F.struct("ord", "len", "digest"))), lambda x: F.concat_ws(" ", x["len"].cast("string"), F.upper(F.hex(x["digest"]))))
        rows = chunks.groupBy("file_id").agg(F.concat(F.lit("file "), F.first("file_id").cast("string"), F.lit("\n"), F.array_join(lines, "\n")).alias("value")).select("value")
    else:
        raise ValueError("style must be flat or grouped")
    rows.write.mode("overwrite").text(path)


def read_listing(spark: SparkSession, path: str) -> tuple[DataFrame, DataFrame]:
    """(len, digest, file_id of the good lines of a flat listing; the lines that are not)."""
    lines = spark.read.text(path)
    good = lines.where(F.col("value").rlike(FLAT)).select(*(F.regexp_extract("value", FLAT, k).alias(c) for k, c in ((1, "len"), (2, "digest"), (3, "file_id"))))
    return good.select(F.col("len").cast("long"), F.lower("digest").alias("digest"), F.col("file_id").cast("long")), lines.where(~F.col("value").rlike(FLAT))


def read_grouped(spark: SparkSession, path: str) -> DataFrame:
    """len, digest, file_id of a grouped listing; a whole group is one record, cut at the line that names its file."""
    rows = spark.read.option("lineSep", "file ").text(path).where("trim(value) <> ''")
    lines = F.split(F.rtrim("value"), "\n")
    each = rows.select(lines[0].cast("long").alias("file_id"), F.explode(F.slice(lines, 2, 1 << 30)).alias("x")).where("x <> ''")
    return each.select(F.split("x", " ")[0].cast("long").alias("len"), F.lower(F.split("x", " ")[1]).alias("digest"), "file_id")


class ListingSource(DataSource):
    """``spark.read.format("chunk_listing")``: flat listings, a partition per file."""

    @classmethod
    def name(cls) -> str:
        return "chunk_listing"

    def schema(self) -> str:
        return LISTING_SCHEMA

    def reader(self, schema) -> ListingReader:
        return ListingReader(self.options["path"])


class ListingReader(DataSourceReader):
    def __init__(self, path: str):
        self.path = path

    def partitions(self):
        from pyarrow import fs as pafs

        from chunkgraph.storage import open_fs

        fs, path = open_fs(self.path)
        return [InputPartition(f.path) for f in fs.get_file_info(pafs.FileSelector(path)) if f.is_file and f.base_name.startswith("part-")]

    def read(self, partition):
        import re

        from chunkgraph.storage import open_fs

        fs, _ = open_fs(self.path)
        with fs.open_input_stream(partition.value) as stream:
            for line in stream.read().decode().splitlines():
                if m := re.match(FLAT, line):
                    yield int(m[1]), m[2].lower(), int(m[3])
