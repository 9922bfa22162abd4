"""Incremental ingest and windows over arrivals, as Structured Streaming."""

from __future__ import annotations

from pyspark.errors import AnalysisException
from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F
from pyspark.sql import types as T

from chunkgraph.config import ChunkSpec
from chunkgraph.operators.chunk_table import chunk_files

FILE_STREAM = T.StructType([T.StructField("file_id", T.LongType()), T.StructField("content", T.BinaryType()), T.StructField("ts", T.TimestampType())])


def ingest(batch: DataFrame, batch_id: int, store: str, spec: ChunkSpec) -> None:
    """Chunks of a micro-batch into the store, and the links of its files to each other and to all earlier ones.

    A batch has a folder of its own that is overwritten, so a batch that is run again leaves the same store.
    """
    spark = batch.sparkSession
    path = f"{store}/edges/batch={batch_id}"
    new = chunk_files(batch.select("file_id", "content"), spec).groupBy("digest", "file_id").agg(F.max("len").alias("len"), F.count("*").alias("mult"))
    new.write.mode("overwrite").parquet(path)
    new = spark.read.parquet(path)
    known = spark.read.option("basePath", f"{store}/edges").parquet(f"{store}/edges").where(F.col("batch") <= batch_id).drop("batch")
    other = known.select("digest", F.col("file_id").alias("other"), F.col("mult").alias("mult_o"))
    links = new.join(other, "digest").where("file_id <> other")
    shared = links.groupBy(F.least("file_id", "other").alias("a"), F.greatest("file_id", "other").alias("b"), F.col("digest")).agg(F.max(F.col("len") * F.least("mult", "mult_o")).alias("x"))
    shared.groupBy("a", "b").agg(F.sum("x").cast("long").alias("shared_bytes")).write.mode("overwrite").parquet(f"{store}/links/batch={batch_id}")


def start_ingest(stream: DataFrame, store: str, checkpoint: str, spec: ChunkSpec | None = None):
    """A query that takes what has arrived and stops; run it again for what comes later."""
    spec = spec or ChunkSpec()
    return stream.writeStream.foreachBatch(lambda df, i: ingest(df, i, store, spec)).option("checkpointLocation", checkpoint).trigger(availableNow=True).start()


def new_contents(stream: DataFrame, delay: str = "7 days") -> DataFrame:
    """Arrivals whose content was not seen within the watermark."""
    return stream.withColumn("content_digest", F.md5("content")).withWatermark("ts", delay).dropDuplicatesWithinWatermark(["content_digest"])


def arrivals_by(events: DataFrame, width: str, slide: str | None = None, delay: str = "1 day") -> DataFrame:
    """Arrivals and distinct-approximate files in tumbling or sliding windows. ``events``: ts, file_id."""
    w = F.window("ts", width, slide) if slide else F.window("ts", width)
    return events.withWatermark("ts", delay).groupBy(w.alias("w")).agg(F.count("*").alias("arrivals")).select(F.col("w.start").alias("window_start"), "arrivals")


def bursts(events: DataFrame, gap: str = "30 minutes", delay: str = "1 day") -> DataFrame:
    """Sessions of arrivals by user."""
    return events.withWatermark("ts", delay).groupBy("user_id", F.session_window("ts", gap).alias("w")).agg(F.count("*").alias("arrivals")).select("user_id", F.col("w.start").alias("session_start"), "arrivals")


def against_master(stream: DataFrame, master: DataFrame) -> DataFrame:
    """Stream-static: arrivals with whether the master (content_digest) holds them."""
    marked = master.select("content_digest").distinct().withColumn("held", F.lit(True))
    return stream.withColumn("content_digest", F.md5("content")).join(marked, "content_digest", "left").withColumn("held", F.coalesce("held", F.lit(False)))


def copies_within(left: DataFrame, right: DataFrame, days: int) -> DataFrame:
    """Stream-stream: a copy that arrives up to ``days`` after an original of the same digest (both: digest, ts, file_id)."""
    a = left.withWatermark("ts", f"{days} days").select(F.col("digest"), F.col("ts").alias("first_ts"), F.col("file_id").alias("original"))
    b = right.withWatermark("ts", f"{days} days").select(F.col("digest").alias("copy_digest"), F.col("ts").alias("copy_ts"), F.col("file_id").alias("copy"))
    near = (F.col("copy_ts") > F.col("first_ts")) & (F.col("copy_ts") <= F.col("first_ts") + F.expr(f"interval {days} days"))
    return a.join(b, (F.col("digest") == F.col("copy_digest")) & near).select("original", "copy", "first_ts", "copy_ts")


def growing_degree(stream: DataFrame, cap: int) -> DataFrame:
    """digest, degree once the number of a chunk's files passes ``cap`` (``stream``: digest, file_id; a file that arrives again counts once)."""
    from pyspark.sql.streaming.state import GroupState, GroupStateTimeout

    def track(key, batches, state: GroupState):
        import pandas as pd

        count, done = state.get if state.exists else (0, False)
        count += sum(len(b) for b in batches)
        crossed = count > cap and not done
        state.update((count, done or crossed))
        if crossed:
            yield pd.DataFrame({"digest": [key[0]], "degree": [count]})

    return stream.dropDuplicates(["digest", "file_id"]).groupBy("digest").applyInPandasWithState(track, "digest string, degree long", "count long, done boolean", "append", GroupStateTimeout.NoTimeout)


def growing_degrees(batch: DataFrame, batch_id: int, store: str, cap: int) -> None:
    """The same by joins, for batches of very many chunks: pairs that are new go to the store, and what passes ``cap`` in this batch to its ``out``.

    A batch has folders of its own that are overwritten, so a batch that is run again leaves the same store.
    """
    spark, new = batch.sparkSession, batch.select("digest", "file_id").distinct()
    earlier = lambda what, like: spark.read.schema(like.schema).option("basePath", f"{store}/{what}").parquet(*(f"{store}/{what}/batch={k}" for k in range(batch_id)))
    if batch_id:
        new = new.join(earlier("pairs", new), ["digest", "file_id"], "left_anti")
    new.write.mode("overwrite").parquet(f"{store}/pairs/batch={batch_id}")
    counts = spark.read.schema(new.schema).parquet(f"{store}/pairs/batch={batch_id}").groupBy("digest").agg(F.count("*").alias("n"))
    total = counts.withColumn("before", F.lit(0).cast("long"))
    if batch_id:
        held = earlier("pairs", new).groupBy("digest").agg(F.count("*").alias("before"))
        total = counts.join(held, "digest", "left").select("digest", "n", F.coalesce("before", F.lit(0)).alias("before"))
    crossed = total.where((F.col("before") <= cap) & (F.col("before") + F.col("n") > cap)).select("digest", (F.col("before") + F.col("n")).alias("degree"))
    crossed.write.mode("overwrite").parquet(f"{store}/out/batch={batch_id}")


def run_degrees(stream: DataFrame, path: str, cap: int) -> DataFrame:
    """digest, degree as ``growing_degree`` has them, over what is there."""
    stream.writeStream.foreachBatch(lambda df, i: growing_degrees(df, i, path, cap)).option("checkpointLocation", f"{path}/state").trigger(availableNow=True).start().awaitTermination()
    out = stream.select("digest", F.lit(0).cast("long").alias("degree"))
    try:
        return stream.sparkSession.read.schema(out.schema).parquet(f"{path}/out/batch=*")
    except AnalysisException:  # nothing has arrived
        return stream.sparkSession.createDataFrame([], out.schema)


def stream_table(spark: SparkSession, path: str, schema) -> DataFrame:
    return spark.readStream.schema(schema).parquet(path)


def run_to_table(stream: DataFrame, path: str, mode: str = "append") -> DataFrame:
    """Run a streaming plan over what is there and return its rows."""
    spark = stream.sparkSession
    if mode == "append":
        stream.writeStream.format("parquet").option("path", f"{path}/out").option("checkpointLocation", f"{path}/state").outputMode("append").trigger(availableNow=True).start().awaitTermination()
        return spark.read.schema(stream.schema).parquet(f"{path}/out")
    stream.writeStream.foreachBatch(lambda df, i: df.write.mode("overwrite").parquet(f"{path}/out")).option("checkpointLocation", f"{path}/state").outputMode(mode).trigger(availableNow=True).start().awaitTermination()
    return spark.read.schema(stream.schema).parquet(f"{path}/out")


def run_updates(stream: DataFrame, path: str, keys: list[str]) -> DataFrame:
    """Run a streaming plan in update mode: each batch writes the rows that it changed, and the latest of each key counts."""
    spark = stream.sparkSession
    write = lambda df, i: df.write.mode("overwrite").parquet(f"{path}/out/batch={i}")
    stream.writeStream.foreachBatch(write).option("checkpointLocation", f"{path}/state").outputMode("update").trigger(availableNow=True).start().awaitTermination()
    rest = [c for c in stream.columns if c not in keys]
    found = spark.read.schema(stream.schema).option("basePath", f"{path}/out").parquet(f"{path}/out/batch=*").withColumn("batch", F.regexp_extract(F.input_file_name(), "batch=([0-9]+)", 1).cast("long"))
    return found.groupBy(*keys).agg(*(F.max_by(c, "batch").alias(c) for c in rest))
