"""Clusters of linked files, their kinds, and the hierarchical report."""

from __future__ import annotations

from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from chunkgraph.operators.components import connected_components


def cluster_links(links: DataFrame, engine: str = "forest") -> DataFrame:
    """cluster_id (smallest member), file_id of every linked file."""
    return connected_components(links.select("a", "b"), engine).select(F.col("component").alias("cluster_id"), F.col("node").alias("file_id"))


def link_kinds(links: DataFrame, files: DataFrame) -> DataFrame:
    """With link_type: contains where the larger file is at least twice the smaller, else similar."""
    size = lambda side: files.select(F.col("file_id").alias(side), F.col("n_bytes").alias(f"n_{side}"))
    sized = links.join(size("a"), "a").join(size("b"), "b")
    kind = F.when(F.greatest("n_a", "n_b") >= 2 * F.least("n_a", "n_b"), "contains").otherwise("similar")
    return sized.withColumn("link_type", kind).drop("n_a", "n_b")


def cluster_report(members: DataFrame, links: DataFrame, files: DataFrame) -> DataFrame:
    """cluster_id, n_files, n_links, total_bytes, avg_pct_bp, kind."""
    # each link is at both of its files, so all sums over files have it twice
    ends = links.select(F.explode(F.array("a", "b")).alias("file_id"), "pct_bp").groupBy("file_id").agg(F.count("*").alias("degree"), F.sum("pct_bp").alias("pct_bp"))
    each = members.join(files.select("file_id", "n_bytes"), "file_id").join(ends, "file_id").groupBy("cluster_id")
    all_of = each.agg(
        F.count("*").alias("n_files"),
        F.floor(F.sum("degree") / 2).cast("long").alias("n_links"),
        F.sum("n_bytes").cast("long").alias("total_bytes"),
        F.max("n_bytes").alias("largest"),
        F.floor(F.sum("pct_bp") / F.sum("degree")).cast("long").alias("avg_pct_bp"),
        F.max(F.struct("degree", "n_bytes")).alias("hub"),
    )
    n, e = F.col("n_files"), F.col("n_links")
    kind = (
        F.when(n == 2, "pair")
        .when(e == n * (n - 1) / 2, "clique")
        .when((e == n - 1) & (F.col("hub.degree") == n - 1) & (F.col("hub.n_bytes") >= F.col("largest")), "archive")
        .otherwise("mixed")
    )
    return all_of.select("cluster_id", "n_files", "n_links", "total_bytes", "avg_pct_bp", kind.alias("kind"))


def ordered_report(report: DataFrame) -> DataFrame:
    return report.orderBy(F.desc("n_files"), F.desc("total_bytes"), "cluster_id")


def report_totals(report: DataFrame) -> DataFrame:
    """What the head of the report says."""
    total = lambda c: F.coalesce(F.sum(c), F.lit(0)).cast("long")
    return report.agg(F.count("*").alias("clusters"), total("n_files").alias("files"), total("n_links").alias("links"), total("total_bytes").alias("total_bytes"))


def hierarchical_report(report: DataFrame, members: DataFrame, links: DataFrame, files: DataFrame) -> DataFrame:
    """Rows of all levels: 0 totals, 1 clusters, 2 links, 3 files; ``sort_key`` puts them in reading order."""
    pad = lambda c: F.lpad(c.cast("string"), 20, "0")
    null = lambda kind: F.lit(None).cast(kind)
    place = report.select("cluster_id", F.concat(pad(F.lit(10**18) - F.col("n_files")), F.lit("/"), pad(F.lit(10**18) - F.col("total_bytes")), F.lit("/"), pad(F.col("cluster_id"))).alias("at"))
    head = report_totals(report).select(F.lit(0).alias("level"), F.lit("").alias("sort_key"), null("long").alias("cluster_id"), F.format_string("%d clusters, %d files", "clusters", "files").alias("kind"), null("long").alias("pct_bp"), F.col("total_bytes").alias("bytes"), null("string").alias("name"))
    one = report.join(place, "cluster_id").select(F.lit(1).alias("level"), F.col("at").alias("sort_key"), "cluster_id", "kind", F.col("avg_pct_bp").alias("pct_bp"), F.col("total_bytes").alias("bytes"), null("string").alias("name"))
    named = files.select("file_id", "n_bytes", F.concat_ws("/", "folder", "name").alias("name"))
    placed = link_kinds(links, files).join(members.withColumnRenamed("file_id", "a"), "a").join(place, "cluster_id")
    two = placed.select(F.lit(2).alias("level"), F.concat("at", F.lit("/a/"), pad(F.col("a")), F.lit("/"), pad(F.col("b"))).alias("sort_key"), "cluster_id", F.col("link_type").alias("kind"), "pct_bp", F.col("shared_bytes").alias("bytes"), F.concat_ws(" ~ ", "a", "b").alias("name"))
    three = members.join(named, "file_id").join(place, "cluster_id").select(F.lit(3).alias("level"), F.concat("at", F.lit("/b/"), pad(F.col("file_id"))).alias("sort_key"), "cluster_id", F.lit("file").alias("kind"), null("long").alias("pct_bp"), F.col("n_bytes").alias("bytes"), "name")
    return head.union(one).union(two).union(three).orderBy("sort_key", "level")
