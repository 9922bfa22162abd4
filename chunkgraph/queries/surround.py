"""What a user runs around the methods: scans, joins, aggregates, windows, set operations, functions and streams."""

from __future__ import annotations

from pyspark.sql import DataFrame, SparkSession, Window
from pyspark.sql import functions as F

from chunkgraph.config import ChunkSpec
from chunkgraph.functions import udfs
from chunkgraph.operators import clusters, graph, measures, similarity
from chunkgraph.operators.chunk_table import chunk_files
from chunkgraph.queries import core, sql
from chunkgraph.queries.core import CLUSTERS, CONTENT, EDGES, LINKS, MATCH, ORDER, REC, REP_LINKS, SPEC, TWO, digests_of, docs, edges_of, links_of, order_edges, reach
from chunkgraph.sources import files as sources
from chunkgraph.storage import scratch, stored

QUERIES: dict = {}
SQL: dict[str, str] = {}


def query(name: str, twin: str | None = None):
    def keep(f):
        QUERIES[name] = f
        if twin:
            SQL[name] = twin
        return f

    return keep


def table(s: SparkSession, d: str, name: str) -> DataFrame:
    return s.read.parquet(f"{d}/{name}.parquet")


def lower_hex(c: str = "digest"):
    return F.lower(F.hex(c)).alias("digest")


def chunks_of(s, d) -> DataFrame:
    return chunk_files(docs(s, d), SPEC)


def flagship(s, d):
    return core.find_similar(docs(s, d), SPEC, match=MATCH)


# ---- scans, projections, filters ----
query("files_catalog", "SELECT doc_id AS file_id, source AS folder, CAST(octet_length(encode(text)) AS BIGINT) AS n_bytes, CAST(length(text) AS BIGINT) AS n_chars, octet_length(encode(text)) > length(text) AS multibyte FROM documents")(
    lambda s, d: table(s, d, "documents").select(F.col("doc_id").alias("file_id"), F.col("source").alias("folder"), F.octet_length("text").cast("long").alias("n_bytes"), F.length("text").cast("long").alias("n_chars"), (F.octet_length("text") > F.length("text")).alias("multibyte"))
)
query("pages_catalog", "SELECT page_id, regexp_extract(url, '^[a-z]+://([^/?#]+)', 1) AS host, CAST(octet_length(encode(html)) AS BIGINT) AS n_bytes FROM pages")(lambda s, d: table(s, d, "pages").select("page_id", sources.host_of(F.col("url")).alias("host"), F.octet_length("html").cast("long").alias("n_bytes")))
query("linkable_files", "SELECT lang, count(*) AS n_files FROM documents WHERE octet_length(encode(text)) > 1000 GROUP BY 1")(lambda s, d: table(s, d, "documents").where(F.octet_length("text") > 1000).groupBy("lang").agg(F.count("*").alias("n_files")))
query("files_with_phrase", "SELECT doc_id AS file_id FROM documents WHERE regexp_matches(text, '[Ll]icensed? under')")(lambda s, d: table(s, d, "documents").where(F.col("text").rlike("[Ll]icensed? under")).select(F.col("doc_id").alias("file_id")))
query("federated_catalog", "SELECT 'documents' AS repo, count(*) AS n_files FROM documents UNION ALL SELECT 'pages', count(*) FROM pages UNION ALL SELECT 'conversations', count(DISTINCT conv_id) FROM conversations UNION ALL SELECT 'benchmark', count(*) FROM benchmark")(
    lambda s, d: sources.documents(s, d).select("repo").unionAll(sources.pages(s, d).select("repo")).unionAll(sources.conversations(s, d).select("repo")).unionAll(sources.benchmark(s, d).select("repo")).groupBy("repo").agg(F.count("*").alias("n_files"))
)
query("conversation_files", "SELECT conv_id AS file_id, CAST(octet_length(encode(string_agg(text, chr(10) ORDER BY turn))) AS BIGINT) AS n_bytes FROM conversations GROUP BY 1")(lambda s, d: sources.conversations(s, d).select("file_id", "n_bytes"))

# ---- joins ----
query("links_named", f"{REC}{LINKS} SELECT a, b, p.folder || '/' || CAST(a AS VARCHAR) AS name_a, q.folder || '/' || CAST(b AS VARCHAR) AS name_b FROM links JOIN size_ p ON a = p.file_id JOIN size_ q ON b = q.file_id")(
    lambda s, d: links_of(s, d)
    .select("a", "b")
    .join(docs(s, d).select(F.col("file_id").alias("a"), F.concat_ws("/", "folder", "name").alias("name_a")), "a")
    .join(docs(s, d).select(F.col("file_id").alias("b"), F.concat_ws("/", "folder", "name").alias("name_b")), "b")
)
query("singleton_files", f"{REC}{LINKS} SELECT file_id FROM size_ WHERE file_id NOT IN (SELECT a FROM links UNION SELECT b FROM links)")(lambda s, d: docs(s, d).select("file_id").join(links_of(s, d).select(F.explode(F.array("a", "b")).alias("file_id")), "file_id", "left_anti"))
query("exact_vs_near_files", f"{REC}{LINKS}, x_ AS (SELECT doc_id AS i FROM (SELECT doc_id, count(*) OVER (PARTITION BY text) AS n FROM documents) WHERE n > 1), l_ AS (SELECT a AS j FROM links UNION SELECT b FROM links) SELECT i IS NOT NULL AS exact, j IS NOT NULL AS near, count(*) AS n_files FROM x_ FULL JOIN l_ ON i = j GROUP BY 1, 2")(
    lambda s, d: graph.identical_members(digests_of(s, d))
    .select("file_id", F.lit(True).alias("exact"))
    .join(links_of(s, d).select(F.explode(F.array("a", "b")).alias("file_id")).distinct().withColumn("near", F.lit(True)), "file_id", "outer")
    .groupBy(F.coalesce("exact", F.lit(False)).alias("exact"), F.coalesce("near", F.lit(False)).alias("near"))
    .agg(F.count("*").alias("n_files"))
)
query("clusters_with_labels", f"{REC}{LINKS},\n{reach('links')} SELECT component AS cluster_id, count(*) AS n_files, count(quality) AS n_labelled, CAST(coalesce(sum(toxic), 0) AS BIGINT) AS n_toxic FROM comp LEFT JOIN labels ON node = doc_id GROUP BY 1")(
    lambda s, d: clusters.cluster_links(stored(links_of(s, d), "links"))
    .join(table(s, d, "labels").withColumnRenamed("doc_id", "file_id"), "file_id", "left")
    .groupBy("cluster_id")
    .agg(F.count("*").alias("n_files"), F.count("quality").alias("n_labelled"), F.coalesce(F.sum("toxic"), F.lit(0)).cast("long").alias("n_toxic"))
)
query("benchmark_bruteforce", "SELECT item_id, doc_id FROM benchmark b JOIN documents d ON contains(d.text, b.text)")(
    lambda s, d: table(s, d, "documents").select("doc_id", F.col("text").alias("t")).join(F.broadcast(table(s, d, "benchmark")), F.contains("t", F.col("text"))).select("item_id", "doc_id")
)
query("edit_position_chunk", f"{REC}{TWO} SELECT file_id, CAST(ord AS INTEGER) AS ord, off FROM chunks WHERE off <= 500 AND 500 < off + len")(lambda s, d: chunks_of(s, d).where("off <= 500 and 500 < off + len").select("file_id", "ord", "off"))
query("latest_prior_copy", "SELECT event_id, doc_id, prior FROM (SELECT event_id, doc_id, lag(event_id) OVER (PARTITION BY text ORDER BY ts, event_id) AS prior FROM events JOIN documents ON doc_id = event_id % (SELECT count(*) FROM documents)) WHERE prior IS NOT NULL")(
    lambda s, d: (arrivals := table(s, d, "events").select("event_id", "ts", F.pmod("event_id", F.lit(table(s, d, "documents").count())).alias("doc_id")))
    .join(table(s, d, "documents").select("doc_id", F.md5("text").alias("c")), "doc_id")
    .withColumn("prior", F.lag("event_id").over(Window.partitionBy("c").orderBy("ts", "event_id")))
    .where("prior is not null")
    .select("event_id", "doc_id", "prior")
)
query("strategies_agree", "SELECT CAST(0 AS BIGINT) AS differences")(
    lambda s, d: (e := stored(edges_of(s, d), "edges"))
    and similarity.shared_chunks(e).exceptAll(similarity.shared_chunks(e, core.MatchSpec(strategy="hash"))).unionAll(similarity.shared_chunks(e).exceptAll(similarity.shared_chunks(e, core.MatchSpec(strategy="postings")))).agg(F.count("*").alias("differences"))
)

# ---- aggregates ----
query("distinct_chunks_by_lang", f"{REC}{TWO} SELECT lang, count(DISTINCT digest) AS n FROM chunks JOIN documents ON file_id = doc_id GROUP BY 1")(lambda s, d: chunks_of(s, d).join(table(s, d, "documents").select(F.col("doc_id").alias("file_id"), "lang"), "file_id").groupBy("lang").agg(F.countDistinct("digest").alias("n")))
query("approx_distinct_chunks")(lambda s, d: chunks_of(s, d).agg(F.approx_count_distinct("digest", 0.02).alias("approx"), F.countDistinct("digest").alias("exact")))


def with_folder(s, d) -> DataFrame:
    return chunks_of(s, d).join(table(s, d, "documents").select(F.col("doc_id").alias("file_id"), F.col("source").alias("folder"), "lang"), "file_id")


@query("chunk_totals_grouping_sets", f"{REC}{TWO} SELECT source AS folder, lang, count(*) AS n, CAST(sum(len) AS BIGINT) AS total FROM chunks JOIN documents ON file_id = doc_id GROUP BY GROUPING SETS ((source), (lang), (source, lang), ())")
def chunk_totals_grouping_sets(s, d):
    held = with_folder(s, d)
    return held.groupingSets([["folder"], ["lang"], ["folder", "lang"], []], "folder", "lang").agg(F.count("*").alias("n"), F.sum("len").cast("long").alias("total"))


def linked_langs(s, d) -> DataFrame:
    lang = lambda side: table(s, d, "documents").select(F.col("doc_id").alias(side), F.col("lang").alias(f"lang_{side}"))
    return links_of(s, d).join(lang("a"), "a").join(lang("b"), "b")


LANGS = f"{LINKS}, ll_ AS (SELECT p.lang AS lang_a, q.lang AS lang_b, shared_bytes FROM links JOIN size_ p ON a = p.file_id JOIN size_ q ON b = q.file_id)"
query("overlap_cube", f"{REC}{LANGS} SELECT lang_a, lang_b, CAST(sum(shared_bytes) AS BIGINT) AS shared_bytes FROM ll_ GROUP BY CUBE (lang_a, lang_b)")(lambda s, d: linked_langs(s, d).cube("lang_a", "lang_b").agg(F.sum("shared_bytes").cast("long").alias("shared_bytes")))
query("lang_pair_pivot", f"{REC}{LANGS} SELECT lang_a, {', '.join(f'''nullif(CAST(sum(CASE WHEN lang_b = '{g}' THEN 1 ELSE 0 END) AS BIGINT), 0) AS {g}''' for g in ('de', 'en', 'es', 'fr'))} FROM ll_ GROUP BY 1")(lambda s, d: linked_langs(s, d).groupBy("lang_a").pivot("lang_b", ["de", "en", "es", "fr"]).count())
query(
    "order_overlap_rollup",
    f"WITH {ORDER} SELECT r_name AS region, n_name AS nation, CAST(sum(len * mult) AS BIGINT) AS n_bytes FROM edges JOIN orders ON file_id = o_orderkey JOIN customer ON o_custkey = c_custkey JOIN nation ON c_nationkey = n_nationkey JOIN region ON n_regionkey = r_regionkey GROUP BY ROLLUP (r_name, n_name)",
)(
    lambda s, d: order_edges(s, d)
    .join(table(s, d, "orders").select(F.col("o_orderkey").alias("file_id"), "o_custkey"), "file_id")
    .join(table(s, d, "customer").select(F.col("c_custkey").alias("o_custkey"), "c_nationkey"), "o_custkey")
    .join(F.broadcast(table(s, d, "nation").select(F.col("n_nationkey").alias("c_nationkey"), F.col("n_name").alias("nation"), "n_regionkey")), "c_nationkey")
    .join(F.broadcast(table(s, d, "region").select(F.col("r_regionkey").alias("n_regionkey"), F.col("r_name").alias("region"))), "n_regionkey")
    .rollup("region", "nation")
    .agg(F.sum(F.col("len") * F.col("mult")).cast("long").alias("n_bytes"))
)
query("chunk_length_quantiles", f"{REC}{TWO} SELECT quantile_cont(len, 0.25) AS q25, quantile_cont(len, 0.5) AS q50, quantile_cont(len, 0.75) AS q75 FROM chunks")(lambda s, d: chunks_of(s, d).agg(*(F.percentile("len", q / 100).alias(f"q{q}") for q in (25, 50, 75))))
query("cluster_survivor", f"{REC}{LINKS},\n{reach('links')} SELECT component AS cluster_id, arg_max(node, n_bytes * 1000000000 - node) AS longest, arg_min(node, n_bytes * 1000000000 + node) AS shortest FROM comp JOIN size_ ON node = file_id GROUP BY 1")(
    lambda s, d: clusters.cluster_links(stored(links_of(s, d), "links")).join(docs(s, d).select("file_id", "n_bytes"), "file_id").groupBy("cluster_id").agg(F.max_by("file_id", F.struct("n_bytes", -F.col("file_id"))).alias("longest"), F.min_by("file_id", F.struct("n_bytes", "file_id")).alias("shortest"))
)
query("cluster_flags", f"{REC}{LINKS},\n{reach('links')} SELECT component AS cluster_id, count(DISTINCT lang) = 1 AS one_lang, bool_or(n_bytes > 5000) AS any_long FROM comp JOIN size_ ON node = file_id GROUP BY 1")(
    lambda s, d: clusters.cluster_links(stored(links_of(s, d), "links"))
    .join(docs(s, d).join(table(s, d, "documents").select(F.col("doc_id").alias("file_id"), "lang"), "file_id").select("file_id", "lang", "n_bytes"), "file_id")
    .groupBy("cluster_id")
    .agg((F.countDistinct("lang") == 1).alias("one_lang"), F.max(F.col("n_bytes") > 5000).alias("any_long"))
)
query("length_histogram_map", f"{REC}{TWO} SELECT CAST(len // 50 AS BIGINT) AS band, count(*) AS n FROM chunks GROUP BY 1")(
    lambda s, d: chunks_of(s, d).groupBy(F.floor(F.col("len") / 50).alias("band")).agg(F.count("*").alias("n")).agg(F.map_from_entries(F.collect_list(F.struct("band", "n"))).alias("m")).select(F.explode("m").alias("band", "n"))
)

# ---- windows, sorts, sets ----
query("cluster_rank", f"{REC}{CLUSTERS} SELECT cluster_id, row_number() OVER w AS rn, rank() OVER (ORDER BY n_files DESC) AS rk, dense_rank() OVER (ORDER BY n_files DESC) AS dr FROM report WINDOW w AS (ORDER BY n_files DESC, total_bytes DESC, cluster_id)")(
    lambda s, d: flagship(s, d).report.select("cluster_id", F.row_number().over(Window.orderBy(F.desc("n_files"), F.desc("total_bytes"), "cluster_id")).cast("long").alias("rn"), F.rank().over(Window.orderBy(F.desc("n_files"))).cast("long").alias("rk"), F.dense_rank().over(Window.orderBy(F.desc("n_files"))).cast("long").alias("dr"))
)
query("hot_chunk_rank", f"{REC}{EDGES} SELECT digest, degree, k FROM (SELECT digest, degree, row_number() OVER (ORDER BY degree DESC, digest) AS k FROM (SELECT digest, count(*) AS degree FROM edges GROUP BY 1)) WHERE k <= 10")(
    lambda s, d: edges_of(s, d).groupBy("digest").agg(F.count("*").alias("degree")).orderBy(F.desc("degree"), "digest").limit(10).select(lower_hex(), "degree", F.row_number().over(Window.orderBy(F.desc("degree"), "digest")).cast("long").alias("k"))
)
query("chunk_offsets", f"{REC}{TWO} SELECT file_id, CAST(ord AS INTEGER) AS ord, CAST(coalesce(sum(len) OVER (PARTITION BY file_id ORDER BY ord ROWS BETWEEN UNBOUNDED PRECEDING AND 1 PRECEDING), 0) AS BIGINT) AS summed, off FROM chunks")(
    lambda s, d: chunks_of(s, d).select("file_id", "ord", F.coalesce(F.sum("len").over(Window.partitionBy("file_id").orderBy("ord").rowsBetween(Window.unboundedPreceding, -1)), F.lit(0)).cast("long").alias("summed"), "off")
)
query("top_clusters", f"{REC}{CLUSTERS} SELECT cluster_id, n_files, total_bytes FROM report ORDER BY n_files DESC, total_bytes DESC, cluster_id LIMIT 5")(lambda s, d: clusters.ordered_report(flagship(s, d).report).limit(5).select("cluster_id", "n_files", "total_bytes"))
query("report_page_2", f"{REC}{CLUSTERS} SELECT cluster_id FROM report ORDER BY n_files DESC, total_bytes DESC, cluster_id LIMIT 5 OFFSET 5")(lambda s, d: clusters.ordered_report(flagship(s, d).report).offset(5).limit(5).select("cluster_id"))
query("top_k_chunks", f"{REC}{EDGES} SELECT digest, count(*) AS degree FROM edges GROUP BY 1 ORDER BY 2 DESC, 1 LIMIT 7")(lambda s, d: edges_of(s, d).groupBy("digest").agg(F.count("*").alias("degree")).orderBy(F.desc("degree"), "digest").limit(7).select(lower_hex(), "degree"))
query("approx_top_k_chunks")(lambda s, d: edges_of(s, d).agg(F.expr("approx_top_k(hex(digest), 5, 10000)").alias("k")).select(F.explode("k").alias("x")).select("x.item", "x.count"))
query("common_cluster_chunks", f"{REC}{LINKS},\n{reach('links')} SELECT component AS cluster_id, digest FROM edges JOIN (SELECT *, count(*) OVER (PARTITION BY component) AS n FROM comp) c_ ON file_id = node GROUP BY component, digest, n HAVING count(*) = n")(
    lambda s, d: core.feedback.template_chunks((m := clusters.cluster_links(stored(similarity.similar_pairs(e := stored(edges_of(s, d), "edges"), docs(s, d), MATCH), "links"))).select("cluster_id"), m, e).select("cluster_id", lower_hex())
)
query("master_only_chunks", f"{REC}{TWO} SELECT digest FROM chunks WHERE file_id < {core.HALF} EXCEPT SELECT digest FROM chunks WHERE file_id >= {core.HALF}")(lambda s, d: (c := chunks_of(s, d)).where(F.col("file_id") < core.half(s, d)).select("digest").subtract(c.where(F.col("file_id") >= core.half(s, d)).select("digest")).select(lower_hex()))
query("common_chunks", f"{REC}{TWO} SELECT digest FROM chunks WHERE file_id < {core.HALF} INTERSECT SELECT digest FROM chunks WHERE file_id >= {core.HALF}")(lambda s, d: (c := chunks_of(s, d)).where(F.col("file_id") < core.half(s, d)).select("digest").intersect(c.where(F.col("file_id") >= core.half(s, d)).select("digest")).select(lower_hex()))
query("distinct_contents", "SELECT count(DISTINCT text) AS n FROM documents")(lambda s, d: digests_of(s, d).dropDuplicates(["content_digest"]).agg(F.count("*").alias("n")))

# ---- scalar functions ----
query("visible_text_lengths", r"SELECT page_id AS file_id, CAST(octet_length(encode(trim(regexp_replace(regexp_replace(html, '(?s)<script.*?</script>|<style.*?</style>|<!--.*?-->|<[^>]*>', ' ', 'g'), '\s+', ' ', 'g')))) AS BIGINT) AS n_bytes FROM pages")(lambda s, d: sources.pages(s, d, "visible").select("file_id", "n_bytes"))
query("digest_variants", "SELECT doc_id AS file_id, md5(text) AS m, sha256(text) AS h FROM documents")(lambda s, d: table(s, d, "documents").select(F.col("doc_id").alias("file_id"), F.md5("text").alias("m"), F.sha2("text", 256).alias("h")))
query("arrivals_by_day", "SELECT CAST(date_trunc('day', ts) AS DATE) AS day, count(*) AS arrivals FROM events GROUP BY 1")(lambda s, d: table(s, d, "events").groupBy(F.to_date(F.date_trunc("day", "ts")).alias("day")).agg(F.count("*").alias("arrivals")))
query("chunk_list_per_file", f"{REC}{TWO} SELECT file_id, len(list(digest)) AS n, first(digest ORDER BY ord) AS first_digest, last(digest ORDER BY ord) AS last_digest FROM chunks GROUP BY 1")(
    lambda s, d: chunks_of(s, d)
    .groupBy("file_id")
    .agg(F.sort_array(F.collect_list(F.struct("ord", F.lower(F.hex("digest")).alias("h")))).alias("x"))
    .select("file_id", F.size("x").cast("long").alias("n"), F.col("x")[0]["h"].alias("first_digest"), F.element_at("x", -1)["h"].alias("last_digest"))
)
query("report_json", f"{REC}{CLUSTERS} SELECT cluster_id, '{{\"n_files\":' || n_files || ',\"kind\":\"' || kind || '\"}}' AS doc FROM report")(lambda s, d: flagship(s, d).report.select("cluster_id", F.to_json(F.struct("n_files", "kind")).alias("doc")))
query("event_props_keys", "SELECT event_type, k AS key, count(*) AS n FROM (SELECT event_type, unnest(json_keys(props)) AS k FROM events) GROUP BY 1, 2")(lambda s, d: table(s, d, "events").select("event_type", F.explode(F.json_object_keys("props")).alias("key")).groupBy("event_type", "key").agg(F.count("*").alias("n")))

# ---- functions for SQL ----


@query("udtf_chunks", f"{REC}{TWO} SELECT file_id, CAST(ord AS INTEGER) AS ord, off, len, digest FROM chunks")
def udtf_chunks(s, d):
    udfs.register(s)
    docs(s, d).createOrReplaceTempView("_files")
    return s.sql("SELECT file_id, c.ord, c.off, c.len, c.digest FROM _files, LATERAL chunk_bytes(content, 100) c")


@query("sql_udf_pct", f"{REC}{LINKS} SELECT a, b, pct_bp FROM links")
def sql_udf_pct(s, d):
    udfs.register(s)
    similarity.shared_chunks(edges_of(s, d), collapse=True).createOrReplaceTempView("_shared")
    sizes = docs(s, d).select("file_id", "n_bytes")
    # pairs are not shuffled for sizes
    (F.broadcast(sizes) if similarity.few_sizes(sizes) else sizes).createOrReplaceTempView("_sizes")
    # the threshold is compared without rounding
    return s.sql("SELECT a, b, shared_pct(shared_bytes, p.n_bytes, q.n_bytes, 'smaller') AS pct_bp FROM _shared JOIN _sizes p ON a = p.file_id JOIN _sizes q ON b = q.file_id WHERE shared_bytes * 10000 > 2500 * least(p.n_bytes, q.n_bytes)")


@query("udaf_content_digest", f"{REC}{CONTENT} SELECT file_id, content_digest FROM cd WHERE n_chunks > 0")
def udaf_content_digest(s, d):
    udfs.register(s)
    shown = core.shown(chunks_of(s, d))
    shown.createOrReplaceTempView("_chunks")
    return s.sql("SELECT file_id, list_digest(ord, digest) AS content_digest FROM _chunks GROUP BY file_id")


@query("listing_data_source", f"{REC}{TWO} SELECT len, digest, file_id FROM chunks")
def listing_data_source(s, d):
    from chunkgraph.sources.listing import ListingSource, write_listing

    path = scratch(s, "listing")
    write_listing(chunks_of(s, d), path)
    s.dataSource.register(ListingSource)
    return s.read.format("chunk_listing").load(path)


# ---- streams, run over what is there ----


def events_stream(s, d) -> DataFrame:
    """The events in a folder of their own (a stream reads folders)."""
    from chunkgraph.streaming import ingest

    path = scratch(s, "events")
    table(s, d, "events").withColumn("ts", F.col("ts").cast("timestamp")).write.parquet(path)
    return ingest.stream_table(s, path, s.read.parquet(path).schema)


@query("stream_copies_tumbling", "SELECT date_trunc('day', ts) AS window_start, count(*) AS arrivals FROM events GROUP BY 1")
def stream_copies_tumbling(s, d):
    from chunkgraph.streaming import ingest

    return ingest.run_to_table(ingest.arrivals_by(events_stream(s, d), "1 day"), scratch(s, "stream"), "complete")


@query("stream_copies_sliding", "SELECT date_trunc('day', ts) - k * INTERVAL 1 DAY AS window_start, count(*) AS arrivals FROM events, (SELECT unnest([0, 1]) AS k) GROUP BY 1")
def stream_copies_sliding(s, d):
    from chunkgraph.streaming import ingest

    return ingest.run_to_table(ingest.arrivals_by(events_stream(s, d), "2 days", "1 day"), scratch(s, "stream"), "complete")


@query("stream_sessions", "SELECT user_id, min(ts) AS session_start, count(*) AS arrivals FROM (SELECT user_id, ts, sum(n) OVER (PARTITION BY user_id ORDER BY ts ROWS UNBOUNDED PRECEDING) AS g FROM (SELECT user_id, ts, CASE WHEN ts - lag(ts) OVER (PARTITION BY user_id ORDER BY ts) < INTERVAL 30 MINUTE THEN 0 ELSE 1 END AS n FROM events)) GROUP BY user_id, g")
def stream_sessions(s, d):
    from chunkgraph.streaming import ingest

    return ingest.run_to_table(ingest.bursts(events_stream(s, d)), scratch(s, "stream"), "complete")


@query("stream_dedup", "SELECT count(DISTINCT text) AS contents FROM documents")
def stream_dedup(s, d):
    from chunkgraph.streaming import ingest

    path = scratch(s, "arrivals")
    table(s, d, "documents").select(F.col("doc_id").alias("file_id"), F.encode("text", "UTF-8").alias("content"), F.timestamp_seconds(F.col("doc_id") + 1_700_000_000).alias("ts")).write.parquet(path)
    stream = ingest.stream_table(s, path, ingest.FILE_STREAM)
    return ingest.run_to_table(ingest.new_contents(stream, "365 days").select("content_digest"), scratch(s, "stream")).agg(F.count("*").alias("contents"))


@query("stream_ingest_links", f"{REC}{EDGES},\n{core.shared()} SELECT a, b, shared_bytes FROM shared")
def stream_ingest_links(s, d):
    from chunkgraph.streaming import ingest

    path, store = scratch(s, "arrivals"), scratch(s, "store")
    table(s, d, "documents").select(F.col("doc_id").alias("file_id"), F.encode("text", "UTF-8").alias("content"), F.timestamp_seconds(F.col("doc_id") + 1_700_000_000).alias("ts")).repartition(3).write.parquet(path)
    stream = s.readStream.schema(ingest.FILE_STREAM).option("maxFilesPerTrigger", 1).parquet(path)
    ingest.start_ingest(stream, store, f"{store}/state").awaitTermination()
    return s.read.parquet(f"{store}/links").select("a", "b", "shared_bytes")


@query("stream_degree", f"{REC}{EDGES} SELECT digest FROM edges GROUP BY 1 HAVING count(*) > 4")
def stream_degree(s, d):
    from chunkgraph.streaming import ingest

    path = scratch(s, "pairs")
    # every pair arrives twice, and a file counts once
    pairs = edges_of(s, d).select("digest", "file_id")
    pairs.write.parquet(path)
    s.read.schema(pairs.schema).parquet(path).write.mode("append").parquet(path)
    stream = ingest.stream_table(s, path, pairs.schema)
    return ingest.run_degrees(stream, scratch(s, "stream"), 4).select(lower_hex())


def arrivals_stream(s, d):
    """The documents as arriving files, one a second."""
    from chunkgraph.streaming import ingest

    path = scratch(s, "arrivals")
    table(s, d, "documents").select(F.col("doc_id").alias("file_id"), F.encode("text", "UTF-8").alias("content"), F.timestamp_seconds(F.col("doc_id") + 1_700_000_000).alias("ts")).write.parquet(path)
    return ingest.stream_table(s, path, ingest.FILE_STREAM)


@query("stream_against_master", f"SELECT doc_id AS file_id, text IN (SELECT text FROM documents WHERE doc_id < {core.HALF}) AS held FROM documents WHERE doc_id >= {core.HALF}")
def stream_against_master(s, d):
    from chunkgraph.streaming import ingest

    middle = core.half(s, d)
    master = docs(s, d).where(F.col("file_id") < middle).select(F.md5("content").alias("content_digest"))
    return ingest.run_to_table(ingest.against_master(arrivals_stream(s, d).where(F.col("file_id") >= middle), master).select("file_id", "held"), scratch(s, "stream"))


@query("stream_copies_within", "SELECT x.doc_id AS original, y.doc_id AS copy FROM documents x JOIN documents y ON x.text = y.text AND y.doc_id > x.doc_id AND y.doc_id <= x.doc_id + 86400")
def stream_copies_within(s, d):
    from chunkgraph.streaming import ingest

    stream = arrivals_stream(s, d).select(F.md5("content").alias("digest"), "ts", "file_id")
    return ingest.run_to_table(ingest.copies_within(stream, stream, 1).select("original", "copy"), scratch(s, "stream"))


@query("stream_late_arrivals", "WITH o_ AS (SELECT ts, ts < (SELECT min(ts) + (max(ts) - min(ts)) / 2 FROM events) AS early, (SELECT max(ts) FROM events) - INTERVAL 1 DAY AS mark FROM events), f_ AS (SELECT early AND date_trunc('day', ts) + INTERVAL 1 DAY <= mark AS late FROM o_) SELECT count(*) AS arrivals, count(*) FILTER (NOT late) AS counted, count(*) FILTER (late) AS late FROM f_")
def stream_late_arrivals(s, d):
    """The later half of the events arrives first; what then comes behind the watermark is not counted any more. Windows are updated batch by batch."""
    from chunkgraph.streaming import ingest

    path = scratch(s, "late")
    events = table(s, d, "events").select(F.col("ts").cast("timestamp").alias("ts"))
    a, b = events.agg(F.min("ts"), F.max("ts")).first()
    middle = F.lit(a) + (F.lit(b) - F.lit(a)) / 2
    upper = middle + (F.lit(b) - F.lit(a)) / 4
    # the watermark of one batch holds for the next but one
    for part in (events.where(F.col("ts") >= upper), events.where((F.col("ts") >= middle) & (F.col("ts") < upper)), events.where(F.col("ts") < middle)):
        part.coalesce(1).write.mode("append").parquet(path)
    stream = s.readStream.schema("ts timestamp").option("maxFilesPerTrigger", 1).parquet(path)
    windows = ingest.run_updates(ingest.arrivals_by(stream, "1 day"), scratch(s, "stream"), ["window_start"])
    total = F.lit(events.count()).cast("long")
    return windows.agg(total.alias("arrivals"), F.sum("arrivals").alias("counted")).withColumn("late", F.col("arrivals") - F.col("counted"))


@query("chunks_binary_tree", f"{REC}{sql.two_threshold(sql.PAGES)} SELECT file_id, CAST(ord AS INTEGER) AS ord, len, digest FROM chunks")
def chunks_binary_tree(s, d):
    """A tree of files on disk, read as such."""
    path = scratch(s, "tree")
    sources.write_tree(sources.pages(s, d).withColumn("name", F.concat(F.col("file_id").cast("string"), F.lit(".html"))), path)
    tree = sources.binary_tree(s, path)
    names = tree.select("file_id", F.regexp_extract("name", "^(.*)[.]html$", 1).cast("long").alias("page"))
    return chunk_files(tree, SPEC).join(names, "file_id").select(F.col("page").alias("file_id"), "ord", "len", lower_hex())


query("chunks_distinct_lengths", f"{REC}{sql.two_threshold(sql.DOCUMENTS)} SELECT count(DISTINCT len) AS n FROM chunks")(lambda s, d: chunks_of(s, d).agg(F.countDistinct("len").alias("n")))
query("cluster_kind_counts", f"{REC}{CLUSTERS} SELECT kind, count(*) AS n FROM report GROUP BY 1")(lambda s, d: flagship(s, d).report.groupBy("kind").agg(F.count("*").alias("n")))
query("representative_links", f"{REC}{REP_LINKS} SELECT a, b FROM links")(lambda s, d: flagship(s, d).links.select("a", "b"))
