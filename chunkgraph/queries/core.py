"""Queries of the methods, variants, baselines, measures and workloads."""

from __future__ import annotations

import re

from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F

from chunkgraph.config import ChunkSpec, HashSpec, MatchSpec, PartitionSpec
from chunkgraph.operators import clusters, feedback, graph, measures, packing, partition, similarity
from chunkgraph.operators.chunk_table import chunk_files, edges_of_files, fixed_chunks
from chunkgraph.operators.components import connected_components
from chunkgraph.plans.pipeline import find_similar, sweep
from chunkgraph.queries import sql
from chunkgraph.sources import files as sources
from chunkgraph.storage import collected, scratch, stored

QUERIES: dict = {}
SQL: dict[str, str] = {}
SPEC = ChunkSpec()
MATCH = MatchSpec(min_pct=25.0, strategy="prefix")
CAP = 20


def query(name: str, twin: str | None = None):
    def keep(f):
        QUERIES[name] = f
        if twin:
            SQL[name] = twin
        return f

    return keep


def docs(spark: SparkSession, d: str) -> DataFrame:
    return sources.documents(spark, d)


def shown(chunks: DataFrame) -> DataFrame:
    return chunks.select("file_id", "ord", "off", "len", F.lower(F.hex("digest")).alias("digest"))


def edges_of(spark: SparkSession, d: str, spec: ChunkSpec = SPEC) -> DataFrame:
    return graph.file_chunk_edges(chunk_files(docs(spark, d), spec))


def links_of(spark: SparkSession, d: str, match: MatchSpec = MATCH, spec: ChunkSpec = SPEC) -> DataFrame:
    edges = edges_of_files(docs(spark, d), spec)
    return similarity.similar_pairs(edges, docs(spark, d).select("file_id", "n_bytes"), match, degrees_of(edges) if match.strategy == "prefix" else None)


def degrees_of(edges: DataFrame) -> DataFrame:
    """Degrees of the chunks of two files or more, so that edges which can be read again are not written for them."""
    return stored(partition.first_files(edges).where("d > 1"), "degrees")


def digests_of(spark: SparkSession, d: str) -> DataFrame:
    files = docs(spark, d)
    return graph.content_digests(chunk_files(files, SPEC), files)


# ---- shared SQL ----
TWO = sql.two_threshold(sql.DOCUMENTS)
EDGES = f"{TWO},\nedges AS (SELECT digest, file_id, max(len) AS len, count(*) AS mult FROM chunks GROUP BY 1, 2)"
SIZES = "size_ AS (SELECT doc_id AS file_id, CAST(octet_length(encode(text)) AS BIGINT) AS n_bytes, source AS folder, lang FROM documents)"


def shared(times: str = "least(x.mult, y.mult)", source: str = "edges", name: str = "shared") -> str:
    return f"""{name} AS (SELECT x.file_id AS a, y.file_id AS b, CAST(sum(x.len * {times}) AS BIGINT) AS shared_bytes, CAST(sum({times}) AS BIGINT) AS shared_chunks
  FROM {source} x JOIN {source} y ON x.digest = y.digest AND x.file_id < y.file_id GROUP BY 1, 2)"""


def linked(where: str = "shared_bytes * 10000 > 2500 * base_", basis: str = "least(p.n_bytes, q.n_bytes)", source: str = "shared", sizes: str = "size_", name: str = "links") -> str:
    return f"""{name} AS (SELECT a, b, shared_bytes, shared_chunks, CAST(shared_bytes * 10000 // base_ AS BIGINT) AS pct_bp FROM (SELECT a, b, shared_bytes, shared_chunks, {basis} AS base_
  FROM {source} JOIN {sizes} p ON a = p.file_id JOIN {sizes} q ON b = q.file_id) z_ WHERE {where})"""


LINKS = f"{EDGES},\n{SIZES},\n{shared()},\n{linked()}"
CONTENT = f"""{TWO},\n{SIZES},
cd AS (SELECT size_.file_id, n_bytes, folder, lang, coalesce(md5(string_agg(digest, '' ORDER BY ord)), '{graph.EMPTY_DIGEST}') AS content_digest, count(digest) AS n_chunks
  FROM size_ LEFT JOIN chunks ON size_.file_id = chunks.file_id GROUP BY ALL),
sets AS (SELECT content_digest, min(file_id) AS set_id, count(*) AS n_files, max(n_bytes) AS file_bytes FROM cd GROUP BY 1)"""


def reach(edges: str, name: str = "comp") -> str:
    """node, component over a table of a and b."""
    return f"""sym_ AS (SELECT a, b FROM {edges} UNION SELECT b, a FROM {edges}),
walk_ AS (SELECT a AS node, a AS component FROM sym_ UNION SELECT b, component FROM walk_ JOIN sym_ ON node = a WHERE component < b OR component <= node),
{name} AS (SELECT node, min(component) AS component FROM walk_ GROUP BY 1)"""


# the flagship: identical files collapsed, links between representatives
REP_LINKS = f"""{CONTENT},
rep_ AS (SELECT set_id AS file_id FROM sets),
edges AS (SELECT digest, file_id, max(len) AS len, count(*) AS mult FROM chunks WHERE file_id IN (SELECT file_id FROM rep_) GROUP BY 1, 2),
{shared()},\n{linked()}"""
CLUSTERS = f"""{REP_LINKS},\n{reach('links')},
held_ AS (SELECT component AS cluster_id, count(*) AS n_files, sum(n_bytes) AS total_bytes, max(n_bytes) AS largest FROM comp JOIN size_ ON node = file_id GROUP BY 1),
placed_ AS (SELECT component AS cluster_id, links.* FROM links JOIN comp ON a = node),
each_ AS (SELECT cluster_id, count(*) AS n_links, CAST(sum(pct_bp) // count(*) AS BIGINT) AS avg_pct_bp FROM placed_ GROUP BY 1),
ends_ AS (SELECT cluster_id, f, count(*) AS degree FROM (SELECT cluster_id, a AS f FROM placed_ UNION ALL SELECT cluster_id, b FROM placed_) GROUP BY 1, 2),
top_ AS (SELECT cluster_id, degree, n_bytes FROM (SELECT cluster_id, degree, n_bytes, row_number() OVER (PARTITION BY cluster_id ORDER BY degree DESC, n_bytes DESC) AS k FROM ends_ JOIN size_ ON f = file_id) WHERE k = 1),
report AS (SELECT held_.cluster_id, n_files, n_links, CAST(total_bytes AS BIGINT) AS total_bytes, avg_pct_bp,
  CASE WHEN n_files = 2 THEN 'pair' WHEN 2 * n_links = n_files * (n_files - 1) THEN 'clique' WHEN n_links = n_files - 1 AND degree = n_files - 1 AND n_bytes >= largest THEN 'archive' ELSE 'mixed' END AS kind
  FROM held_ JOIN each_ USING (cluster_id) JOIN top_ USING (cluster_id))"""
REC = "WITH RECURSIVE "


# ---- chunking ----
query("chunks_two_threshold", f"{REC}{TWO} SELECT file_id, CAST(ord AS INTEGER) AS ord, off, len, digest FROM chunks")(lambda s, d: shown(chunk_files(docs(s, d), SPEC)))
query("chunks_basic", f"{REC}{sql.basic(sql.DOCUMENTS)} SELECT file_id, ord, CAST(off AS BIGINT) AS off, CAST(len AS BIGINT) AS len, digest FROM chunks")(lambda s, d: shown(chunk_files(docs(s, d), ChunkSpec.for_average(100, "basic"))))
query("chunks_fixed", f"WITH {sql.fixed(sql.DOCUMENTS)} SELECT file_id, ord, CAST(off AS BIGINT) AS off, CAST(len AS BIGINT) AS len, digest FROM chunks")(lambda s, d: shown(fixed_chunks(docs(s, d), 100)))
query("chunks_lines", f"WITH {sql.lines(sql.DOCUMENTS)} SELECT file_id, ord, CAST(off AS BIGINT) AS off, CAST(len AS BIGINT) AS len, digest FROM chunks")(lambda s, d: shown(chunk_files(docs(s, d), ChunkSpec.for_average(100, "paragraph"))))
query("chunks_pages_raw", f"{REC}{sql.two_threshold(sql.PAGES)} SELECT file_id, CAST(ord AS INTEGER) AS ord, off, len, digest FROM chunks")(lambda s, d: shown(chunk_files(sources.pages(s, d), SPEC)))
query("chunks_pages_visible")(lambda s, d: shown(chunk_files(sources.pages(s, d, "visible"), SPEC)))
query("chunks_rabin")(lambda s, d: shown(chunk_files(docs(s, d), ChunkSpec(fingerprint="rabin64"))))
for _average in (100, 1000, 5000):
    query(
        f"chunk_stats_two_threshold_{_average}",
        f"{REC}{sql.two_threshold(sql.DOCUMENTS, _average)} SELECT count(*) AS chunks, CAST(sum(len) AS BIGINT) AS total_bytes, CAST(sum(len) * 100 // count(*) AS BIGINT) AS mean_len_x100, count(DISTINCT digest) AS distinct_chunks FROM chunks",
    )(lambda s, d, n=_average: measures.chunk_stats(chunk_files(docs(s, d), ChunkSpec.for_average(n))))
query(
    "metadata_ratio",
    f"{REC}{TWO} SELECT m AS metadata_bytes, c AS content_bytes, CAST(m * 10000 // c AS BIGINT) AS ratio_bp FROM (SELECT CAST(20 * count(*) AS BIGINT) AS m, CAST(sum(len) AS BIGINT) AS c FROM chunks)",
)(lambda s, d: measures.metadata_ratio(chunk_files(docs(s, d), SPEC), docs(s, d)))
query("chunks_per_file", f"{REC}{TWO} SELECT file_id, count(*) AS n_chunks, CAST(sum(len) AS BIGINT) AS n_bytes, min(len) AS least, max(len) AS most FROM chunks GROUP BY 1")(lambda s, d: measures.chunks_per_file(chunk_files(docs(s, d), SPEC)))


@query("listing_roundtrip", f"{REC}{TWO} SELECT len, digest, file_id FROM chunks")
def listing_roundtrip(s, d):
    from chunkgraph.sources.listing import read_listing, write_listing

    path = scratch(s, "listing")
    write_listing(chunk_files(docs(s, d), SPEC), path)
    return read_listing(s, path)[0]


@query("listing_grouped", f"{REC}{TWO} SELECT len, digest, file_id FROM chunks")
def listing_grouped(s, d):
    from chunkgraph.sources.listing import read_grouped, write_listing

    path = scratch(s, "listing")
    write_listing(chunk_files(docs(s, d), SPEC), path, "grouped")
    return read_grouped(s, path)


query("file_index", "SELECT CAST(row_number() OVER (ORDER BY source, CAST(doc_id AS VARCHAR), doc_id) - 1 AS BIGINT) AS file_index, doc_id AS file_id FROM documents")(lambda s, d: sources.index_files(docs(s, d)).select("file_index", "file_id"))

# ---- graph ----
query("file_chunk_edges", f"{REC}{EDGES} SELECT digest, file_id, len, mult FROM edges")(lambda s, d: edges_of(s, d).select(F.lower(F.hex("digest")).alias("digest"), "file_id", "len", "mult"))
query("degree_histogram", f"{REC}{EDGES} SELECT degree, count(*) AS n_chunks FROM (SELECT digest, count(*) AS degree FROM edges GROUP BY 1) GROUP BY 1")(lambda s, d: measures.degree_histogram(edges_of(s, d)))
query("heavy_chunks", f"{REC}{EDGES} SELECT digest, count(*) AS degree FROM edges GROUP BY 1 HAVING count(*) > 4")(lambda s, d: graph.heavy_chunks(edges_of(s, d), 4).select(F.lower(F.hex("digest")).alias("digest"), "degree"))
query(
    "collision_by_bits",
    f"{REC}{TWO}, w_ AS (SELECT unnest([128, 64, 32, 24, 16]) AS bits), k_ AS (SELECT CAST(bits AS INTEGER) AS bits, count(DISTINCT digest) AS distinct_chunks, count(DISTINCT substr(digest, 1, CAST(bits // 4 AS BIGINT))) AS distinct_digests FROM chunks, w_ GROUP BY 1) "
    "SELECT bits, distinct_chunks, distinct_digests, CAST(floor(CAST(distinct_chunks AS DOUBLE) * (CAST(distinct_chunks AS DOUBLE) - 1) / 2 / pow(2.0, bits) * 1e6) AS BIGINT) AS expected_millionths FROM k_",
)(lambda s, d: measures.collision_table(chunk_files(docs(s, d), SPEC)))
query("digests_64_bit", f"{REC}{TWO} SELECT file_id, CAST(ord AS INTEGER) AS ord, substr(digest, 1, 16) AS digest FROM chunks")(lambda s, d: chunk_files(docs(s, d), SPEC, HashSpec(bits=64)).select("file_id", "ord", F.lower(F.hex("digest")).alias("digest")))
query("digests_sha256", f"{REC}{TWO} SELECT cut.file_id, CAST(cut.ord AS INTEGER) AS ord, sha256(unhex(substr(h, CAST(2 * off + 1 AS BIGINT), CAST(2 * len AS BIGINT)))) AS digest FROM chunks cut JOIN files_ ON cut.file_id = files_.file_id")(
    lambda s, d: chunk_files(docs(s, d), SPEC, HashSpec("sha256", 256)).select("file_id", "ord", F.lower(F.hex("digest")).alias("digest"))
)

# ---- similar pairs ----
SHOW_LINKS = "SELECT a, b, shared_bytes, shared_chunks, pct_bp FROM links"
query("similar_pairs_pct", f"{REC}{LINKS} {SHOW_LINKS}")(links_of)
query("similar_pairs_bytes", f"{REC}{EDGES},\n{SIZES},\n{shared()},\n{linked('shared_bytes > 1000')} {SHOW_LINKS}")(lambda s, d: links_of(s, d, MatchSpec(min_shared_bytes=1000, min_pct=None)))
for _combine, _word in (("all", "AND"), ("any", "OR")):
    query(f"similar_pairs_{_combine}", f"{REC}{EDGES},\n{SIZES},\n{shared()},\n{linked(f'shared_bytes > 300 {_word} shared_bytes * 10000 > 4000 * base_')} {SHOW_LINKS}")(lambda s, d, c=_combine: links_of(s, d, MatchSpec(min_shared_bytes=300, min_pct=40.0, combine=c)))
query("similar_pairs_bag", f"{REC}{EDGES},\n{shared()} SELECT * FROM shared")(lambda s, d: similarity.shared_chunks(edges_of(s, d)))
query("similar_pairs_set", f"{REC}{EDGES},\n{shared('1')} SELECT * FROM shared")(lambda s, d: similarity.shared_chunks(edges_of(s, d), MatchSpec(multiplicity="set")))
BASES = {"smaller": "least(p.n_bytes, q.n_bytes)", "larger": "greatest(p.n_bytes, q.n_bytes)", "first": "p.n_bytes", "mean": "((p.n_bytes + q.n_bytes) // 2)", "both": "greatest(p.n_bytes, q.n_bytes)"}
for _basis, _sql in BASES.items():
    query(f"similar_pairs_basis_{_basis}", f"{REC}{EDGES},\n{SIZES},\n{shared()},\n{linked(basis=_sql)} {SHOW_LINKS}")(lambda s, d, b=_basis: links_of(s, d, MatchSpec(pct_basis=b)))
for _strategy in ("hash", "postings"):
    query(f"similar_pairs_{_strategy}", f"{REC}{LINKS} {SHOW_LINKS}")(lambda s, d, k=_strategy: links_of(s, d, MatchSpec(strategy=k)))
query("similar_pairs_lines", f"WITH {sql.lines(sql.DOCUMENTS)},\nedges AS (SELECT digest, file_id, max(len) AS len, count(*) AS mult FROM chunks GROUP BY 1, 2),\n{SIZES},\n{shared()},\n{linked()} SELECT a, b, CAST(shared_bytes AS BIGINT) AS shared_bytes, shared_chunks, pct_bp FROM links")(
    lambda s, d: similarity.similar_pairs(edges_of(s, d, ChunkSpec.for_average(100, "paragraph")), docs(s, d), MATCH)
)
# files that metadata alone calls copies: equal names (the last part of the path) and equal titles
TITLE = "(?s)<title>(.*?)</title>"
query("same_name_pairs", "SELECT regexp_extract(regexp_replace(url, '[?#].*$', ''), '[^/]*$') AS name, count(*) AS n_files, count(DISTINCT md5(html)) AS n_contents FROM pages GROUP BY 1 HAVING count(*) > 1")(
    lambda s, d: s.read.parquet(f"{d}/pages.parquet").groupBy(F.regexp_extract(F.regexp_replace("url", "[?#].*$", ""), "[^/]*$", 0).alias("name")).agg(F.count("*").alias("n_files"), F.countDistinct(F.md5("html")).alias("n_contents")).where("n_files > 1")
)
query("same_title_pairs", f"SELECT regexp_extract(html, '{TITLE}', 1) AS title, count(*) AS n_files, count(DISTINCT md5(html)) AS n_contents FROM pages GROUP BY 1 HAVING count(*) > 1")(
    lambda s, d: s.read.parquet(f"{d}/pages.parquet").groupBy(F.regexp_extract("html", TITLE, 1).alias("title")).agg(F.count("*").alias("n_files"), F.countDistinct(F.md5("html")).alias("n_contents")).where("n_files > 1")
)
query("same_url_pairs", "SELECT url, count(*) AS n_files FROM pages GROUP BY 1 HAVING count(*) > 1")(lambda s, d: s.read.parquet(f"{d}/pages.parquet").groupBy("url").agg(F.count("*").alias("n_files")).where("n_files > 1"))
query("equal_content_bytes", "SELECT x.doc_id AS a, y.doc_id AS b FROM documents x JOIN documents y ON x.text = y.text AND x.doc_id < y.doc_id")(
    lambda s, d: docs(s, d).select(F.col("file_id").alias("a"), "content").join(docs(s, d).select(F.col("file_id").alias("b"), "content"), "content").where("a < b").select("a", "b")
)

# ---- identical files ----
query("content_digests", f"{REC}{CONTENT} SELECT file_id, content_digest, n_chunks, n_bytes FROM cd")(digests_of)
query("identical_sets", "SELECT min(doc_id) AS set_id, count(*) AS n_files, CAST(max(octet_length(encode(text))) AS BIGINT) AS file_bytes, CAST((count(*) - 1) * max(octet_length(encode(text))) AS BIGINT) AS overhead_bytes FROM documents GROUP BY md5(text) HAVING count(*) > 1")(lambda s, d: graph.identical_sets(digests_of(s, d)))
query("identical_members", "SELECT set_id, doc_id AS file_id, doc_id = set_id AS is_representative FROM (SELECT doc_id, min(doc_id) OVER (PARTITION BY text) AS set_id, count(*) OVER (PARTITION BY text) AS n FROM documents) WHERE n > 1")(lambda s, d: graph.identical_members(digests_of(s, d)))
query("identical_totals", "SELECT count(*) AS n_sets, CAST(sum(n) AS BIGINT) AS n_files, CAST(sum((n - 1) * b) AS BIGINT) AS overhead_bytes FROM (SELECT count(*) AS n, max(octet_length(encode(text))) AS b FROM documents GROUP BY text HAVING count(*) > 1)")(lambda s, d: graph.identical_totals(digests_of(s, d)))
query("representative_files", "SELECT doc_id AS file_id, min(doc_id) OVER (PARTITION BY text) AS representative FROM documents")(lambda s, d: graph.representatives(digests_of(s, d)))
query("forwarding_map", "SELECT file_id, survivor FROM (SELECT doc_id AS file_id, min(doc_id) OVER (PARTITION BY text) AS survivor FROM documents) WHERE file_id <> survivor")(lambda s, d: graph.forwarding_map(digests_of(s, d)))
query("folder_twins", "SELECT x.source AS folder_a, y.source AS folder_b, count(*) AS shared_contents FROM (SELECT DISTINCT text, source FROM documents) x JOIN (SELECT DISTINCT text, source FROM documents) y ON x.text = y.text AND x.source < y.source GROUP BY 1, 2")(lambda s, d: graph.folder_twins(digests_of(s, d), docs(s, d)))
# the master is the lower half of the id range, the incoming files the upper half
HALF = "(SELECT (min(doc_id) + max(doc_id) + 1) // 2 FROM documents)"


def half(s, d) -> int:
    row = s.read.parquet(f"{d}/documents.parquet").agg(F.min("doc_id").alias("a"), F.max("doc_id").alias("b")).first()
    return ((row["a"] or 0) + (row["b"] or 0) + 1) // 2


query("not_in_master", f"SELECT doc_id AS file_id FROM documents WHERE doc_id >= {HALF} AND text NOT IN (SELECT text FROM documents WHERE doc_id < {HALF})")(
    lambda s, d: graph.not_in_master((x := digests_of(s, d)).where(F.col("file_id") >= half(s, d)), x.where(F.col("file_id") < half(s, d))).select("file_id")
)
query("link_reduction", f"{REC}{REP_LINKS}, k_ AS (SELECT set_id, n_files AS k FROM sets) SELECT (SELECT count(*) FROM links) AS with_handling, CAST((SELECT coalesce(sum(p.k * q.k), 0) FROM links JOIN k_ p ON a = p.set_id JOIN k_ q ON b = q.set_id) + (SELECT sum(k * (k - 1) // 2) FROM k_) AS BIGINT) AS without_handling")(
    lambda s, d: similarity.link_reduction((r := find_similar(docs(s, d), SPEC, match=MATCH)).links, r.digests)
)

# ---- clusters and reports ----
query("cluster_members", f"{REC}{REP_LINKS},\n{reach('links')} SELECT component AS cluster_id, node AS file_id FROM comp")(lambda s, d: find_similar(docs(s, d), SPEC, match=MATCH).members)
query("cluster_report", f"{REC}{CLUSTERS} SELECT * FROM report")(lambda s, d: find_similar(docs(s, d), SPEC, match=MATCH).report)
query("report_totals", f"{REC}{CLUSTERS} SELECT count(*) AS clusters, CAST(sum(n_files) AS BIGINT) AS files, CAST(sum(n_links) AS BIGINT) AS links, CAST(sum(total_bytes) AS BIGINT) AS total_bytes FROM report")(lambda s, d: clusters.report_totals(find_similar(docs(s, d), SPEC, match=MATCH).report))
query("links_whole_graph", f"{REC}{REP_LINKS} {SHOW_LINKS}")(lambda s, d: find_similar(docs(s, d), SPEC, match=MATCH, partitioned="never").links)
query("links_partitioned", f"{REC}{REP_LINKS} {SHOW_LINKS}")(lambda s, d: find_similar(docs(s, d), SPEC, match=MATCH, partitioned="always").links)
query("links_inline_copies", f"{REC}{LINKS} {SHOW_LINKS}")(lambda s, d: find_similar(docs(s, d), SPEC, match=MATCH, identical="inline").links)
query("link_kinds", f"{REC}{LINKS} SELECT a, b, CASE WHEN greatest(p.n_bytes, q.n_bytes) >= 2 * least(p.n_bytes, q.n_bytes) THEN 'contains' ELSE 'similar' END AS link_type FROM links JOIN size_ p ON a = p.file_id JOIN size_ q ON b = q.file_id")(lambda s, d: clusters.link_kinds(links_of(s, d), docs(s, d)).select("a", "b", "link_type"))
query("review_rows", f"{REC}{CLUSTERS} SELECT CAST(count(*) + sum(n_links) + sum(n_files) AS BIGINT) AS rows_to_read FROM report")(lambda s, d: measures.review_rows(find_similar(docs(s, d), SPEC, match=MATCH).report))


@query("report_hierarchy")
def report_hierarchy(s, d):
    files = docs(s, d)
    r = find_similar(files, SPEC, match=MATCH)
    return clusters.hierarchical_report(stored(r.report, "report"), r.members, r.links, files)


# ---- partitioning ----
UNION = "ue_ AS (SELECT a, b FROM (SELECT lag(file_id) OVER (PARTITION BY digest ORDER BY file_id) AS a, file_id AS b FROM edges) WHERE a IS NOT NULL)"
COMPONENTS = f"{EDGES},\n{UNION},\n{reach('ue_')},\nfc AS (SELECT f AS file_id, coalesce(component, f) AS component FROM (SELECT DISTINCT file_id AS f FROM edges) LEFT JOIN comp ON f = node)"
CAPPED = f"{TWO},\nedges AS (SELECT digest, file_id, max(len) AS len, count(*) AS mult FROM chunks GROUP BY 1, 2),\nlight_ AS (SELECT * FROM edges WHERE digest NOT IN (SELECT digest FROM edges GROUP BY 1 HAVING count(*) > 4)),\n{UNION.replace('FROM edges', 'FROM light_')},\n{reach('ue_')},\nfc AS (SELECT f AS file_id, coalesce(component, f) AS component FROM (SELECT DISTINCT file_id AS f FROM edges) LEFT JOIN comp ON f = node)"


def components_of(s, d, part: PartitionSpec | None = None) -> tuple[DataFrame, DataFrame]:
    edges = stored(edges_of(s, d), "edges")
    return partition.file_components(edges, docs(s, d).count(), part), edges


query("union_edges", f"{REC}{EDGES},\n{UNION} SELECT a, b FROM ue_")(lambda s, d: partition.union_edges(edges_of(s, d)))
for _mode in partition.MODES:
    query(f"digest_order_{_mode}", f"{REC}{EDGES} SELECT digest, file_id, len, mult FROM edges")(lambda s, d, m=_mode: partition.sort_by_digest(edges_of(s, d), m).select(F.lower(F.hex("digest")).alias("digest"), "file_id", "len", "mult"))
query("components_documents", f"{REC}{COMPONENTS} SELECT file_id, component FROM fc")(lambda s, d: components_of(s, d)[0])
for _engine in ("stars", "local"):
    query(f"components_{_engine}", f"{REC}{COMPONENTS} SELECT file_id, component FROM fc")(lambda s, d, e=_engine: components_of(s, d, PartitionSpec(engine=e))[0])
query("components_capped", f"{REC}{CAPPED} SELECT file_id, component FROM fc")(lambda s, d: components_of(s, d, PartitionSpec(degree_cap=4))[0])
query("component_stats", f"{REC}{COMPONENTS} SELECT count(*) AS components, CAST(sum(CASE WHEN n = 1 THEN 1 ELSE 0 END) AS BIGINT) AS singletons, max(n) AS largest, CAST(sum(n) AS BIGINT) AS files, CAST(sum(CASE WHEN n > 1 THEN n ELSE 0 END) AS BIGINT) AS files_kept FROM (SELECT component, count(*) AS n FROM fc GROUP BY 1)")(lambda s, d: partition.component_stats(components_of(s, d)[0]))
query("kept_files", f"{REC}{COMPONENTS} SELECT file_id, component FROM (SELECT *, count(*) OVER (PARTITION BY component) AS n FROM fc) WHERE n > 1")(lambda s, d: partition.drop_singletons(components_of(s, d)[0]))


def bins_of(packer: str):
    def run(s, d):
        components, edges = components_of(s, d)
        sizes = stored(partition.component_sizes(partition.drop_singletons(components), edges), "sizes")
        bins = packing.pack_components(sizes, 500, packer)
        return bins if packer == "next_fit" else packing.bin_stats(sizes, stored(bins, "bins"), 500)

    return run


NEXT_FIT = f"""{COMPONENTS},
w_ AS (SELECT component, CAST(sum(m) AS BIGINT) AS weight FROM (SELECT *, count(*) OVER (PARTITION BY component) AS n FROM fc) g_ JOIN (SELECT file_id AS f, sum(mult) AS m FROM edges GROUP BY 1) ON file_id = f WHERE n > 1 GROUP BY 1),
r_ AS (SELECT component, weight, row_number() OVER (ORDER BY weight DESC, component) AS k FROM w_),
nf_ AS (SELECT k, component, weight AS used, CAST(0 AS BIGINT) AS bin_id FROM r_ WHERE k = 1
  UNION ALL SELECT r_.k, r_.component, CASE WHEN used + weight > 500 THEN weight ELSE used + weight END, CASE WHEN used + weight > 500 THEN bin_id + 1 ELSE bin_id END FROM nf_ JOIN r_ ON r_.k = nf_.k + 1)"""
query("bins_next_fit", f"{REC}{NEXT_FIT} SELECT component, bin_id FROM nf_")(bins_of("next_fit"))
query("bins_first_fit")(bins_of("first_fit"))
query("bins_best_fit")(bins_of("best_fit"))


@query("scattered_rows", f"{REC}{COMPONENTS} SELECT chunks.file_id, CAST(ord AS INTEGER) AS ord, len FROM chunks JOIN (SELECT file_id, count(*) OVER (PARTITION BY component) AS n FROM fc) k_ ON chunks.file_id = k_.file_id WHERE n > 1")
def scattered_rows(s, d):
    components, edges = components_of(s, d)
    path = scratch(s, "scatter")
    partition.scatter(chunk_files(docs(s, d), SPEC), partition.assign_bins(components, edges, PartitionSpec(bin_capacity=500)), path)
    return s.read.parquet(path).select("file_id", "ord", "len")


# ---- templates, federation, grooming ----
PREAMBLE = "; ".join(f"template line {k} of the common script block, version {k * 37 % 101}" for k in range(12)) + "\n"
TEMPLATED = f"SELECT doc_id AS file_id, CASE WHEN doc_id % 40 = 0 THEN '{PREAMBLE}' ELSE '' END || coalesce(text, '') AS t FROM documents"
T_SIZES = f"size_ AS (SELECT file_id, CAST(octet_length(encode(t)) AS BIGINT) AS n_bytes FROM ({TEMPLATED}) t_)"
T_EDGES = f"{sql.two_threshold(TEMPLATED)},\nedges AS (SELECT digest, file_id, max(len) AS len, count(*) AS mult FROM chunks GROUP BY 1, 2),\n{T_SIZES}"
MARKED = "mark_ AS (SELECT doc_id AS file_id FROM documents WHERE doc_id % 40 = 0),\nstop_ AS (SELECT digest, max(len) AS len FROM edges JOIN mark_ USING (file_id) GROUP BY 1 HAVING count(*) = (SELECT count(*) FROM mark_))"
PAYLOAD = "pay_ AS (SELECT file_id, CAST(sum(CASE WHEN digest IN (SELECT digest FROM stop_) THEN 0 ELSE len * mult END) AS BIGINT) AS n_bytes FROM edges GROUP BY 1)"


def templated(s, d) -> tuple[DataFrame, DataFrame]:
    base = s.read.parquet(f"{d}/documents.parquet").where("doc_id is not null")
    text = F.concat(F.when(F.col("doc_id") % 40 == 0, PREAMBLE).otherwise(""), F.coalesce("text", F.lit("")))
    files = base.select(F.col("doc_id").alias("file_id"), F.encode(text, "UTF-8").alias("content")).withColumn("n_bytes", F.octet_length("content").cast("long"))
    return files, edges_of_files(files, SPEC)


def template_of(s, edges: DataFrame) -> DataFrame:
    """The chunks that an analyst's marked cluster (every file with the preamble) has in common."""
    members = edges.select("file_id").distinct().where("file_id % 40 = 0").select(F.lit(0).cast("long").alias("cluster_id"), "file_id")
    return feedback.template_chunks(members.select("cluster_id"), members, edges)


query("template_chunks", f"{REC}{T_EDGES},\n{MARKED} SELECT digest, len FROM stop_")(lambda s, d: template_of(s, templated(s, d)[1]).select(F.lower(F.hex("digest")).alias("digest"), "len"))
query("payload_bytes", f"{REC}{T_EDGES},\n{MARKED},\n{PAYLOAD} SELECT file_id, n_bytes FROM pay_")(lambda s, d: feedback.payload_bytes(e := templated(s, d)[1], template_of(s, e)))
query("pairs_with_templates", f"{REC}{T_EDGES},\n{shared()},\n{linked()} {SHOW_LINKS}")(lambda s, d: similarity.similar_pairs((x := templated(s, d))[1], x[0], MATCH))
query(
    "pairs_after_templates",
    f"{REC}{T_EDGES},\n{MARKED},\n{PAYLOAD},\nopen_ AS (SELECT * FROM edges WHERE digest NOT IN (SELECT digest FROM stop_)),\n{shared(source='open_')},\n{linked(basis='nullif(least(p.n_bytes, q.n_bytes), 0)', sizes='pay_')} {SHOW_LINKS}",
)(lambda s, d: feedback.pairs_without(e := templated(s, d)[1], template_of(s, e), MATCH))


@query("template_rounds")
def template_rounds(s, d):
    files, edges = templated(s, d)
    before = stored(similarity.similar_pairs(edges, files, MATCH, degrees_of(edges)), "links")
    after, _ = feedback.rerun_without_templates(edges, files, MATCH, links=before)
    return feedback.template_effect(before, after)


FED = f"{EDGES},\n{SIZES},\nsite_ AS (SELECT digest, edges.file_id, len, mult, CASE WHEN CAST(substr(folder, 4) AS INTEGER) % 2 = 0 THEN 'even' ELSE 'odd' END AS site FROM edges JOIN size_ ON edges.file_id = size_.file_id)"


@query("federated_links", f"{REC}{FED} SELECT x.site AS site_a, x.file_id AS a, y.site AS site_b, y.file_id AS b, CAST(sum(x.len * least(x.mult, y.mult)) AS BIGINT) AS shared_bytes FROM site_ x JOIN site_ y ON x.digest = y.digest AND x.site < y.site GROUP BY 1, 2, 3, 4 HAVING sum(x.len * least(x.mult, y.mult)) > 200")
def federated_links(s, d):
    side = F.pmod(F.substring("folder", 4, 9).cast("int"), F.lit(2))
    sites = [feedback.export_metadata(chunk_files(docs(s, d).where(side == k), SPEC), name, SPEC) for k, name in ((0, "even"), (1, "odd"))]
    return feedback.federate(sites, 200)


query("federation_cost", f"{REC}{TWO} SELECT m AS metadata_bytes, c AS content_bytes, CAST(m * 10000 // c AS BIGINT) AS ratio_bp FROM (SELECT CAST(20 * count(*) AS BIGINT) AS m, CAST(sum(len) AS BIGINT) AS c FROM chunks)")(lambda s, d: feedback.federation_cost(chunk_files(docs(s, d), SPEC), docs(s, d)))
query("overlap_matrix", f"{REC}{LINKS} SELECT least(p.folder, q.folder) AS group_a, greatest(p.folder, q.folder) AS group_b, count(*) AS n_links, CAST(sum(shared_bytes) AS BIGINT) AS shared_bytes FROM links JOIN size_ p ON a = p.file_id JOIN size_ q ON b = q.file_id GROUP BY 1, 2")(lambda s, d: feedback.overlap_matrix(links_of(s, d), docs(s, d)))
query("superseded_documents", f"{REC}{LINKS},\n{reach('links')} SELECT component AS cluster_id, node AS file_id, survivor FROM (SELECT *, max(node) OVER (PARTITION BY component) AS survivor FROM comp) WHERE node <> survivor")(
    lambda s, d: feedback.superseded(clusters.cluster_links(stored(links_of(s, d), "links")), F.col("file_id"))
)
SMALL = ChunkSpec.for_average(60, window=16)


def other_names(twin: str, prefix: str = "z") -> str:
    """A chunk table's SQL with helper names of its own, to stand beside another's."""
    return re.sub(r"\b(files_|byte_|fp_|cand_|cut_|end_)\b", rf"{prefix}\1", twin)


BENCHMARK_TEXT = "SELECT item_id AS file_id, coalesce(text, '') AS t FROM benchmark"
PURGE = f"""{sql.two_threshold(sql.DOCUMENTS, 60, 'c_doc_')},
{other_names(sql.two_threshold(BENCHMARK_TEXT, 60, 'c_old_'))},
new_ AS (SELECT digest, file_id, max(len) AS len, count(*) AS mult FROM c_doc_ GROUP BY 1, 2),
old_ AS (SELECT digest, file_id AS expired_id, count(*) AS mult_e FROM c_old_ GROUP BY 1, 2)"""
query("purge_candidates", f"{REC}{PURGE} SELECT expired_id, file_id, CAST(sum(len * least(mult, mult_e)) AS BIGINT) AS shared_bytes FROM new_ JOIN old_ ON new_.digest = old_.digest GROUP BY 1, 2")(lambda s, d: feedback.purge_candidates(graph.file_chunk_edges(chunk_files(sources.benchmark(s, d), SMALL)), edges_of(s, d, SMALL)))


def verified_sql(run: int) -> str:
    """Bytes of one file of a pair in runs of ``run`` bytes that the other has too, by joining windows."""
    return f"""{LINKS},
pair_ AS (SELECT a, b, shared_bytes, x.h AS ha, x.n AS na, y.h AS hb, y.n AS nb FROM links JOIN files_ x ON a = x.file_id JOIN files_ y ON b = y.file_id),
ga_ AS (SELECT a, b, i, substr(ha, CAST(2 * i + 1 AS BIGINT), {2 * run}) AS g FROM (SELECT a, b, ha, unnest(range(0, na - {run - 1})) AS i FROM pair_)),
gb_ AS (SELECT DISTINCT a, b, substr(hb, CAST(2 * i + 1 AS BIGINT), {2 * run}) AS g FROM (SELECT a, b, hb, unnest(range(0, nb - {run - 1})) AS i FROM pair_)),
hit_ AS (SELECT ga_.a, ga_.b, i, lag(i) OVER (PARTITION BY ga_.a, ga_.b ORDER BY i) AS before_ FROM ga_ JOIN gb_ ON ga_.a = gb_.a AND ga_.b = gb_.b AND ga_.g = gb_.g),
run_ AS (SELECT a, b, CAST(sum(least({run}, i - coalesce(before_, i - {run}))) AS BIGINT) AS covered FROM hit_ GROUP BY 1, 2),
verified_ AS (SELECT pair_.a, pair_.b, shared_bytes, coalesce(covered, 0) AS common_bytes FROM pair_ LEFT JOIN run_ ON pair_.a = run_.a AND pair_.b = run_.b)"""


query("verified_pairs", f"{REC}{verified_sql(32)} SELECT a, b, shared_bytes, common_bytes FROM verified_")(lambda s, d: feedback.verify_pairs(stored(links_of(s, d), "links"), docs(s, d)))
query("lower_bound_gap", f"{REC}{verified_sql(16)} SELECT count(*) AS pairs, CAST(sum(shared_bytes) AS BIGINT) AS shared_bytes, CAST(sum(common_bytes) AS BIGINT) AS common_bytes, CAST(sum(shared_bytes) * 10000 // sum(common_bytes) AS BIGINT) AS tightness_bp FROM verified_")(lambda s, d: feedback.lower_bound_gap(feedback.verify_pairs(stored(links_of(s, d), "links"), docs(s, d), 16)))
SWEEP = [1000, 300, 100]
query(
    "sweep_link_counts",
    REC + ",\n".join(f"{sql.two_threshold(sql.DOCUMENTS, n, f'c{n}').replace('files_', f'f{n}_').replace('byte_', f'b{n}_').replace('fp_', f'p{n}_').replace('cand_', f'd{n}_').replace('cut_', f'u{n}_')},\ne{n} AS (SELECT digest, file_id, max(len) AS len, count(*) AS mult FROM c{n} GROUP BY 1, 2),\n{shared(source=f'e{n}', name=f's{n}')}" for n in SWEEP)
    + " "
    + " UNION ALL ".join(f"SELECT CAST({n} AS INTEGER) AS average, count(*) AS n_links FROM s{n} WHERE shared_bytes > 1000" for n in SWEEP),
)(lambda s, d: sweep(docs(s, d), SWEEP, MatchSpec(min_shared_bytes=1000, min_pct=None)).groupBy("average").agg(F.count("*").alias("n_links")))

# ---- accuracy ----
TRUTH = """w_ AS (SELECT doc_id AS file_id, list_filter(regexp_split_to_array(text, '[ \t\n]+'), lambda x: x <> '') AS w FROM documents),
g_ AS (SELECT DISTINCT file_id, w[i] || ' ' || w[i + 1] || ' ' || w[i + 2] AS g FROM (SELECT file_id, w, unnest(range(1, len(w) - 1)) AS i FROM w_)),
n_ AS (SELECT file_id, count(*) AS n FROM g_ GROUP BY 1),
k_ AS (SELECT g_.* FROM g_ JOIN (SELECT g FROM g_ GROUP BY 1 HAVING count(*) >= 2) f_ ON g_.g = f_.g),
truth AS (SELECT * FROM (SELECT x.file_id AS a, y.file_id AS b, CAST(count(*) * 10000 // (max(p.n) + max(q.n) - count(*)) AS BIGINT) AS jaccard_bp FROM k_ x JOIN k_ y ON x.g = y.g AND x.file_id < y.file_id JOIN n_ p ON x.file_id = p.file_id JOIN n_ q ON y.file_id = q.file_id GROUP BY 1, 2) WHERE jaccard_bp >= 5000)"""


def truth_of(s, d) -> DataFrame:
    return measures.shingle_truth(s.read.parquet(f"{d}/documents.parquet").select(F.col("doc_id").alias("file_id"), "text"))


query("shingle_truth", f"WITH {TRUTH} SELECT a, b, jaccard_bp FROM truth")(truth_of)
def accuracy_sql(links: str = "links", name: str = "acc_") -> str:
    """One row of counts and shares of a table of links against ``truth``."""
    return f"""{name} AS (SELECT tp AS true_positives, fp AS false_positives, fn AS false_negatives, CAST(CASE WHEN tp + fp > 0 THEN tp * 10000 // (tp + fp) END AS BIGINT) AS precision_bp, CAST(CASE WHEN tp + fn > 0 THEN tp * 10000 // (tp + fn) END AS BIGINT) AS recall_bp
  FROM (SELECT count(*) FILTER (l IS NOT NULL AND t IS NOT NULL) AS tp, count(*) FILTER (t IS NULL) AS fp, count(*) FILTER (l IS NULL) AS fn FROM (SELECT k.a AS l, truth.a AS t FROM {links} k FULL JOIN truth ON k.a = truth.a AND k.b = truth.b)))"""


query("pair_accuracy", f"{REC}{LINKS},\n{TRUTH},\n{accuracy_sql()} SELECT * FROM acc_")(lambda s, d: measures.pair_accuracy(links_of(s, d), truth_of(s, d)))
#: Chunkers and mean sizes whose links are held against the yardstick.
CHUNKERS = {"two_threshold_100": ChunkSpec(), "two_threshold_300": ChunkSpec.for_average(300), "two_threshold_1000": ChunkSpec.for_average(1000), "basic_100": ChunkSpec.for_average(100, "basic")}


def chunker_sql(name: str) -> str:
    method, _, average = name.rpartition("_")
    chunks = other_names(sql.basic(sql.DOCUMENTS, int(average), f"c_{name}") if method == "basic" else sql.two_threshold(sql.DOCUMENTS, int(average), f"c_{name}"), f"{name}_")
    return f"""{chunks},
e_{name} AS (SELECT digest, file_id, max(len) AS len, count(*) AS mult FROM c_{name} GROUP BY 1, 2),
{shared(source=f"e_{name}", name=f"s_{name}")},
{linked(source=f"s_{name}", name=f"l_{name}")},
{accuracy_sql(f"l_{name}", f"a_{name}")}"""


@query("accuracy_by_chunker", REC + f"{SIZES},\n{TRUTH},\n" + ",\n".join(map(chunker_sql, CHUNKERS)) + " " + " UNION ALL ".join(f"SELECT '{n}' AS chunker, * FROM a_{n}" for n in CHUNKERS))
def accuracy_by_chunker(s, d):
    truth, out = stored(truth_of(s, d), "truth"), None
    for name, spec in CHUNKERS.items():
        one = measures.pair_accuracy(stored(links_of(s, d, spec=spec).select("a", "b"), "links"), truth).select(F.lit(name).alias("chunker"), "*")
        out = one if out is None else out.union(one)
        # the shuffle files of a chunker's links end with it
        collected(s)
    return out


@query("run_costs")
def run_costs(s, d):
    """Seconds of each stage of a whole run, and the greatest execution memory of any executor so far."""
    run = find_similar(docs(s, d), SPEC, match=MATCH)
    rows = [(k, "seconds", v) for k, v in run.seconds.items()] + [("run", "peak_execution_bytes", float(max(measures.peak_memory(s).values(), default=0)))]
    return s.createDataFrame(rows, "stage string, measure string, value double")


PREFIXED = "SELECT doc_id AS file_id, '#' || coalesce(text, '') AS t FROM documents"


def survival(kind: str):
    def cut(files):
        return fixed_chunks(files, 100) if kind == "fixed" else chunk_files(files, SPEC if kind == "two_threshold" else ChunkSpec.for_average(100, kind))

    def run(s, d):
        files = docs(s, d)
        edited = files.withColumns({"content": F.concat(F.lit(b"#"), "content"), "n_bytes": F.col("n_bytes") + 1})
        return measures.edit_survival(cut(files), cut(edited))

    return run


def survival_sql(make) -> str:
    after = other_names(make(PREFIXED, name="after_"))
    return f"{REC}{make(sql.DOCUMENTS)},\n{after},\nl_ AS (SELECT file_id, digest, count(*) AS m FROM chunks GROUP BY 1, 2),\nr_ AS (SELECT file_id, digest, count(*) AS k FROM after_ GROUP BY 1, 2),\nx_ AS (SELECT CAST(sum(m) AS BIGINT) AS chunks, CAST(coalesce(sum(least(m, k)), 0) AS BIGINT) AS surviving FROM l_ LEFT JOIN r_ ON l_.file_id = r_.file_id AND l_.digest = r_.digest) SELECT chunks, surviving, CAST(surviving * 10000 // chunks AS BIGINT) AS survival_bp FROM x_"


query("edit_survival_two_threshold", survival_sql(sql.two_threshold))(survival("two_threshold"))
query("edit_survival_basic", survival_sql(sql.basic))(survival("basic"))
query("edit_survival_fixed", survival_sql(sql.fixed))(survival("fixed"))

# ---- the order graph: file = order, chunk = part, length = size of the part ----
ORDER = "edges AS (SELECT l_partkey AS digest, l_orderkey AS file_id, CAST(max(p_size) AS BIGINT) AS len, count(*) AS mult FROM lineitem JOIN part ON l_partkey = p_partkey GROUP BY 1, 2)"


def order_edges(s, d) -> DataFrame:
    lines = s.read.parquet(f"{d}/lineitem.parquet").select(F.col("l_orderkey").alias("file_id"), F.col("l_partkey").alias("digest"))
    parts = s.read.parquet(f"{d}/part.parquet").select(F.col("p_partkey").alias("digest"), F.col("p_size").cast("long").alias("len"))
    return graph.file_chunk_edges(lines.join(parts, "digest"))


query("order_degree_histogram", f"WITH {ORDER} SELECT degree, count(*) AS n_chunks FROM (SELECT digest, count(*) AS degree FROM edges GROUP BY 1) GROUP BY 1")(lambda s, d: measures.degree_histogram(order_edges(s, d)))
query("order_similarity", f"WITH {ORDER},\n{shared()} SELECT * FROM shared WHERE shared_chunks >= 2")(lambda s, d: similarity.shared_chunks(order_edges(s, d)).where("shared_chunks >= 2"))
query("order_file_vertices", f"WITH {ORDER} SELECT file_id, CAST(sum(len * mult) AS BIGINT) AS n_bytes, CAST(sum(mult) AS BIGINT) AS n_chunks, count(*) AS distinct_chunks FROM edges GROUP BY 1")(lambda s, d: graph.file_vertices(order_edges(s, d)))
# every edge counts; the labels of the twin are kept one per node, so the walk is a breadth-first search
ORDER_WALK = f"""{ORDER},
least_ AS (SELECT digest, min(file_id) AS m FROM edges GROUP BY 1 HAVING count(*) > 1),
both_ AS (SELECT m AS a, file_id AS b FROM edges JOIN least_ USING (digest) WHERE file_id <> m UNION SELECT file_id, m FROM edges JOIN least_ USING (digest) WHERE file_id <> m),
walk_(node, component) USING KEY (node) AS (
  SELECT a AS node, a AS component FROM both_
  UNION
  SELECT b, min(w.component) FROM walk_ w JOIN both_ ON w.node = a JOIN recurring.walk_ r ON r.node = b WHERE w.component < r.component GROUP BY b)"""
query("order_components", f"{REC}{ORDER_WALK} SELECT node, component FROM walk_")(lambda s, d: connected_components(partition.union_edges(order_edges(s, d))))
