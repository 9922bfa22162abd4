"""Cost and accuracy measures."""

from __future__ import annotations

import math
import time
from contextlib import contextmanager

from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from chunkgraph.operators import shingles
from chunkgraph.storage import stored


def chunk_stats(chunks: DataFrame) -> DataFrame:
    """chunks, total_bytes, mean_bp (mean length in hundredths), distinct_chunks."""
    return chunks.agg(F.count("*").alias("chunks"), F.sum("len").cast("long").alias("total_bytes"), F.floor(F.sum("len") * 100 / F.count("*")).cast("long").alias("mean_len_x100"), F.countDistinct("digest").alias("distinct_chunks"))


def degree_histogram(edges: DataFrame) -> DataFrame:
    """degree, n_chunks."""
    return edges.groupBy("digest").agg(F.count("*").alias("degree")).groupBy("degree").agg(F.count("*").alias("n_chunks"))


def metadata_ratio(chunks: DataFrame, files: DataFrame, bytes_per_chunk: int = 20) -> DataFrame:
    from chunkgraph.operators.feedback import federation_cost

    return federation_cost(chunks, files, bytes_per_chunk)


def chunks_per_file(chunks: DataFrame) -> DataFrame:
    return chunks.groupBy("file_id").agg(F.count("*").alias("n_chunks"), F.sum("len").cast("long").alias("n_bytes"), F.min("len").alias("least"), F.max("len").alias("most"))


def collision_estimate(n: float, bits: int) -> tuple[float, float]:
    """(expected pairs of different chunks with one digest, chance of any)."""
    expected = n * (n - 1) / 2 / 2.0**bits
    return expected, -math.expm1(-expected)


def expected_distinct(n: int, bits: int) -> float:
    """Distinct digests of n different chunks (occupancy), for widths where collisions are common."""
    space = 2.0**bits
    return -space * math.expm1(n * math.log1p(-1 / space)) if space > 1 else min(n, 1)


def pair_accuracy(links: DataFrame, truth: DataFrame) -> DataFrame:
    """true_positives, false_positives, false_negatives, precision_bp, recall_bp."""
    both = links.select("a", "b", F.lit(1).alias("l")).join(truth.select("a", "b", F.lit(1).alias("t")), ["a", "b"], "outer")
    count = lambda c: F.coalesce(F.sum(c.cast("long")), F.lit(0)).cast("long")
    l, t = F.col("l").isNotNull(), F.col("t").isNotNull()  # noqa: E741
    out = both.agg(count(l & t).alias("true_positives"), count(l & ~t).alias("false_positives"), count(~l & t).alias("false_negatives"))
    share = lambda of: F.when(F.col("true_positives") + F.col(of) > 0, F.floor(F.col("true_positives") * 10000 / (F.col("true_positives") + F.col(of)))).cast("long")
    return out.withColumns({"precision_bp": share("false_positives"), "recall_bp": share("false_negatives")})


def shingle_truth(docs: DataFrame, width: int = 3, min_jaccard_bp: int = 5000) -> DataFrame:
    """a, b, jaccard_bp by shared word shingles (the yardstick; no shingle is left out). ``docs``: file_id, text.

    Files with equal sets are one class. Two classes that are similar enough share a shingle among the first of each
    (a set of n leaves room for n less the least overlap), so only these are dealt, and what meets is compared in full.
    """
    members, often, bitmaps = shingles.classes(docs, width)
    one = shingles.only(docs, members.where("file_id <> rep").select("file_id"), "left_anti")
    pairs = stored(shingles.candidates(one, often, width, min_jaccard_bp), "truth-pairs")
    pairs = stored(shingles.possible(bitmaps, pairs, min_jaccard_bp), "truth-pairs")
    scored = shingles.compared(one, pairs, width, min_jaccard_bp)
    of_class = lambda side: members.select(F.col("rep").alias(f"r_{side}"), F.col("file_id").alias(side))
    across = scored.select(F.col("a").alias("r_x"), F.col("b").alias("r_y"), "jaccard_bp").join(of_class("x"), "r_x").join(of_class("y"), "r_y").select(F.least("x", "y").alias("a"), F.greatest("x", "y").alias("b"), "jaccard_bp")
    within = of_class("x").join(of_class("y"), F.col("r_x") == F.col("r_y")).where("x < y").select(F.col("x").alias("a"), F.col("y").alias("b"), F.lit(10000).cast("long").alias("jaccard_bp"))
    return across.union(within)


def edit_survival(before: DataFrame, after: DataFrame) -> DataFrame:
    """chunks, surviving, survival_bp: chunks of the first table that the edited file still has."""
    left = before.groupBy("file_id", "digest").agg(F.count("*").alias("m"))
    right = after.groupBy("file_id", "digest").agg(F.count("*").alias("k"))
    joined = left.join(right, ["file_id", "digest"], "left")
    out = joined.agg(F.sum("m").alias("chunks"), F.coalesce(F.sum(F.least("m", "k")), F.lit(0)).cast("long").alias("surviving"))
    return out.withColumn("survival_bp", F.floor(F.col("surviving") * 10000 / F.col("chunks")).cast("long"))


def review_rows(report: DataFrame) -> DataFrame:
    """Rows that a person has to read: clusters, links and files."""
    return report.agg((F.count("*") + F.coalesce(F.sum("n_links"), F.lit(0)) + F.coalesce(F.sum("n_files"), F.lit(0))).cast("long").alias("rows_to_read"))


class StageTimer:
    """Wall seconds by stage name."""

    def __init__(self):
        self.seconds: dict[str, float] = {}

    @contextmanager
    def stage(self, name: str):
        began = time.perf_counter()
        yield
        self.seconds[name] = self.seconds.get(name, 0.0) + time.perf_counter() - began


def peak_memory(spark) -> dict[str, int]:
    """Greatest bytes of execution memory, on and off the heap, that each executor has held, as the status store has them."""
    rows, out = spark.sparkContext._jsc.sc().statusStore().executorList(False), {}
    for k in range(rows.size()):
        peak = rows.apply(k).peakMemoryMetrics()
        if peak.isDefined():
            out[rows.apply(k).id()] = sum(peak.get().getMetricValue(name) for name in ("OnHeapExecutionMemory", "OffHeapExecutionMemory"))
    return out


def collision_table(chunks: DataFrame, widths: tuple[int, ...] = (16, 24, 32, 64, 128)) -> DataFrame:
    """bits, distinct_chunks, expected (millionths of colliding pairs) for the run's own number of different chunks, and the digests that are left when cut to ``bits``."""
    cut = chunks.select(F.hex("digest").alias("h")).distinct().select("h", F.explode(F.array(*map(F.lit, widths))).alias("bits"))
    found = cut.groupBy("bits").agg(F.count("*").alias("distinct_chunks"), F.countDistinct(F.expr("substring(h, 1, bits div 4)")).alias("distinct_digests"))
    n = F.col("distinct_chunks").cast("double")
    return found.select("bits", "distinct_chunks", "distinct_digests", F.floor(n * (n - 1) / 2 / F.pow(F.lit(2.0), "bits") * 1e6).cast("long").alias("expected_millionths"))
