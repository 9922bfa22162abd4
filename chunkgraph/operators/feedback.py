"""After detection: template suppression, federation between sites, grooming, purging, exact follow-up."""

from __future__ import annotations

from pyspark.sql import Column, DataFrame, Window
from pyspark.sql import functions as F

from chunkgraph.config import ChunkSpec, MatchSpec
from chunkgraph.operators.clusters import cluster_links, cluster_report
from chunkgraph.operators.graph import without
from chunkgraph.operators.similarity import similar_pairs
from chunkgraph.storage import collected, stored

#: Contents of a block and their bytes; groups of pairs up to so many bytes are verified together; rows that are broadcast.
BLOCK_FILES, BLOCK_BYTES, TOGETHER, MOST_BROADCAST = 128, 1 << 20, 1 << 18, 500_000


def template_chunks(clusters: DataFrame, members: DataFrame, edges: DataFrame, min_fraction: float = 1.0) -> DataFrame:
    """cluster_id, digest, len, n_files: chunks that all (or ``min_fraction``) of a marked cluster's files have."""
    marked = members.join(clusters.select("cluster_id").distinct(), "cluster_id", "left_semi")
    sizes = marked.groupBy("cluster_id").agg(F.count("*").alias("n_files"))
    held = edges.join(marked, "file_id").groupBy("cluster_id", "digest").agg(F.max("len").alias("len"), F.count("*").alias("n_with"))
    return held.join(sizes, "cluster_id").where(F.col("n_with") >= F.ceil(F.col("n_files") * min_fraction)).select("cluster_id", "digest", "len", "n_files")


def suggest_templates(report: DataFrame, least_files: int = 3) -> DataFrame:
    """Clusters that look like templates: cliques of many files."""
    return report.where((F.col("kind") == "clique") & (F.col("n_files") >= least_files)).select("cluster_id")


def payload_bytes(edges: DataFrame, stop: DataFrame, few: bool = False) -> DataFrame:
    """file_id, n_bytes (payload): the file's length without ignored chunks, which are broadcast if they are ``few``."""
    flags = stop.select("digest").distinct().withColumn("_stop", F.lit(True))
    flagged = edges.join(F.broadcast(flags) if few else flags, "digest", "left")
    return flagged.groupBy("file_id").agg(F.sum(F.when(F.col("_stop"), 0).otherwise(F.col("len") * F.col("mult"))).cast("long").alias("n_bytes"))


def pairs_without(edges: DataFrame, stop: DataFrame, spec: MatchSpec) -> DataFrame:
    """Similar pairs of the payloads; the chunk table is used as it is."""
    return similar_pairs(without(edges, stop), payload_bytes(edges, stop), spec)


def with_end_in(links: DataFrame, files: DataFrame, wanted: bool = True) -> DataFrame:
    """Links that have (or have not) a file of ``files`` (file_id, each once)."""
    side = lambda x: files.select(F.col("file_id").alias(x), F.lit(True).alias(f"_{x}"))
    has = F.col("_a").isNotNull() | F.col("_b").isNotNull()
    return links.join(side("a"), "a", "left").join(side("b"), "b", "left").where(has if wanted else ~has).select(links.columns)


def other_sizes(before: DataFrame, after: DataFrame) -> DataFrame:
    """file_id of the files of ``after`` (one length each) whose length was another one, or one of several."""
    held = before.groupBy("file_id").agg(F.min("n_bytes").alias("was"), F.count("*").alias("n"))
    return after.join(held, "file_id", "left").where("n is null or n > 1 or not (was <=> n_bytes)").select("file_id")


def pairs_of_changed(changed: DataFrame, edges: DataFrame, sizes: DataFrame, spec: MatchSpec) -> DataFrame:
    """Similar pairs that have a file of ``changed``: from its chunks, and those edges of other files that hold one of them."""
    near = stored(edges.join(changed, "file_id", "left_semi").select("digest").distinct(), "near-chunks")
    return with_end_in(similar_pairs(edges.join(short(near), "digest", "left_semi"), sizes, spec), changed)


def rerun_without_templates(edges: DataFrame, files: DataFrame, spec: MatchSpec, least_files: int = 3, links: DataFrame | None = None) -> tuple[DataFrame, DataFrame]:
    """(links, ignored chunks) after marking suggested templates until no new ones turn up; each round ignores more chunks, so it ends.

    ``links``: those of the first round, where they are known. A round leaves the links between files that hold no chunk
    newly ignored as they are, and finds all others anew. Clusters without such links are as they were, and have no
    other template chunks than those ignored already; so only clusters with links found anew, or that lost some, are reported again.
    """
    links, sizes = stored(similar_pairs(edges, files, spec), "links") if links is None else links, files
    stop, members = edges.select("digest").limit(0), stored(cluster_links(links), "members")
    touched, between = members, links
    while True:
        report = cluster_report(touched, between, sizes)
        marked = stored(touched.join(suggest_templates(report, least_files), "cluster_id", "left_semi"), "marked")
        held = edges.join(short(marked.select("file_id")), "file_id", "left_semi")
        found = template_chunks(marked.select("cluster_id"), marked, held).select("digest").join(stop, "digest", "left_anti").distinct()
        found = stored(found, "stop")
        if not found.limit(1).count():
            return links, stop
        stop = stored(stop.union(found), "stop")
        few = stop.limit(MOST_BROADCAST + 1).count() <= MOST_BROADCAST
        payload = stored(payload_bytes(edges, stop, few), "payload")
        changed = short(stored(other_sizes(sizes, payload), "changed"))
        sizes = payload
        left = edges.join(F.broadcast(stop), "digest", "left_anti") if few else without(edges, stop)
        fresh = stored(pairs_of_changed(changed, left, sizes, spec), "fresh-links")
        links = stored(with_end_in(links, changed, False).union(fresh), "links")
        # all files of clusters that had a changed file, or have a link found anew
        ends = changed.union(fresh.select(F.explode(F.array("a", "b")))).distinct()
        lost = short(stored(members.join(ends, "file_id", "left_semi").select("cluster_id").distinct(), "clusters"))
        around = members.join(lost, "cluster_id", "left_semi").select("file_id").union(ends).distinct()
        between = stored(links.join(short(stored(around, "around")).select(F.col("file_id").alias("a")), "a", "left_semi").select(links.columns), "links-around")
        touched = stored(cluster_links(between), "members-around")
        members = stored(members.join(lost, "cluster_id", "left_anti").select("cluster_id", "file_id").union(touched), "members")
        collected(edges.sparkSession)


def template_effect(before: DataFrame, after: DataFrame) -> DataFrame:
    """links before, after and disbanded."""
    gone = before.join(after.select("a", "b"), ["a", "b"], "left_anti").select(F.lit("disbanded").alias("what"))
    rows = before.select(F.lit("before").alias("what")).union(after.select(F.lit("after").alias("what"))).union(gone)
    count = lambda w: F.coalesce(F.sum((F.col("what") == w).cast("long")), F.lit(0)).cast("long").alias(w)
    return rows.agg(count("before"), count("after"), count("disbanded"))


def export_metadata(chunks: DataFrame, site: str, spec: ChunkSpec) -> DataFrame:
    """What a site shares: digests and lengths, no content, with the key of its parameters."""
    return chunks.select(F.lit(site).alias("site"), F.lit(spec.key()).alias("spec_key"), "file_id", "digest", "len")


def federate(shared: list[DataFrame], min_bytes: int = 0) -> DataFrame:
    """site_a, a, site_b, b, shared_bytes of pairs between sites; sites with other parameters are refused."""
    whole = shared[0]
    for s in shared[1:]:
        whole = whole.unionByName(s)
    if len({r["spec_key"] for r in whole.select("spec_key").distinct().limit(2).collect()}) > 1:
        raise ValueError("the sites cut their files with different parameters")
    edges = whole.repartition("digest").groupBy("digest", "site", "file_id").agg(F.max("len").alias("len"), F.count("*").alias("mult"))
    other = edges.select("digest", F.col("site").alias("site_b"), F.col("file_id").alias("b"), F.col("mult").alias("mult_b"))
    pairs = edges.select("digest", F.col("site").alias("site_a"), F.col("file_id").alias("a"), "len", "mult").join(other, "digest").where("site_a < site_b")
    return pairs.groupBy("site_a", "a", "site_b", "b").agg(F.sum(F.col("len") * F.least("mult", "mult_b")).cast("long").alias("shared_bytes")).where(F.col("shared_bytes") > min_bytes)


def federation_cost(chunks: DataFrame, files: DataFrame, bytes_per_chunk: int = 20) -> DataFrame:
    """metadata_bytes, content_bytes, ratio in basis points."""
    rows = chunks.select(F.lit(bytes_per_chunk).cast("long").alias("m"), F.lit(0).cast("long").alias("c")).union(files.select(F.lit(0).cast("long"), F.col("n_bytes").cast("long")))
    return rows.agg(F.sum("m").alias("metadata_bytes"), F.sum("c").alias("content_bytes")).withColumn("ratio_bp", F.floor(F.col("metadata_bytes") * 10000 / F.col("content_bytes")).cast("long"))


def superseded(members: DataFrame, recency: Column) -> DataFrame:
    """cluster_id, file_id, survivor: all but the newest file of each cluster."""
    w = Window.partitionBy("cluster_id").orderBy(recency.desc(), F.desc("file_id"))
    return members.withColumn("survivor", F.first("file_id").over(w)).where("file_id <> survivor").select("cluster_id", "file_id", "survivor")


def purge_candidates(expired: DataFrame, store: DataFrame) -> DataFrame:
    """expired_id, file_id, shared_bytes: files of the store that hold chunks of expired ones (both: edges)."""
    old = expired.select("digest", F.col("file_id").alias("expired_id"), F.col("mult").alias("mult_e"))
    return store.join(old, "digest").groupBy("expired_id", "file_id").agg(F.sum(F.col("len") * F.least("mult", "mult_e")).cast("long").alias("shared_bytes"))


def overlap_matrix(links: DataFrame, files: DataFrame, by: str = "folder") -> DataFrame:
    """group_a, group_b (in order), n_links, shared_bytes between groups of files."""
    of = lambda side: files.select(F.col("file_id").alias(side), F.col(by).alias(f"g_{side}"))
    joined = links.join(of("a"), "a").join(of("b"), "b")
    return joined.groupBy(F.least("g_a", "g_b").alias("group_a"), F.greatest("g_a", "g_b").alias("group_b")).agg(F.count("*").alias("n_links"), F.sum("shared_bytes").cast("long").alias("shared_bytes"))


def covered_of_pairs(contents, x, y, run: int):
    """For each pair of places in ``contents`` (arrays of bytes), the bytes of the first in runs of ``run`` bytes that the second has too.

    Equal windows of all contents get one number: windows with equal hashes are compared word by word with the first of
    them. A pair then takes a lookup for each byte, and its windows are not hashed or sorted again.
    """
    import numpy as np

    out, size = np.zeros(len(x), np.int64), np.array([len(v) for v in contents], np.int64)
    long = np.flatnonzero((size[x] >= run) & (size[y] >= run))
    if not len(long):
        return out
    whole, ends = np.concatenate(contents), np.cumsum(size)
    starts, wide = ends - size, min(run, 8)
    at = np.flatnonzero(np.arange(len(whole)) <= np.repeat(ends, size) - run)
    word = np.zeros(len(whole) - wide + 1, np.uint64)
    for k in range(wide):
        word = word << np.uint64(8) | whole[k : k + len(word)]
    steps, hashed = [*range(0, run - wide, wide), run - wide], np.zeros(len(at), np.uint64)
    for k in steps:
        hashed = (hashed ^ word[at + k]) * np.uint64(0x9E3779B97F4A7C15)
        hashed ^= hashed >> np.uint64(32)
    _, first, number = np.unique(hashed, return_index=True, return_inverse=True)
    same = at[first][number]
    if any((word[at + k] != word[same + k]).any() for k in steps):
        number = np.unique(np.stack([word[at + k] for k in steps], 1), axis=0, return_inverse=True)[1].ravel()
    # the last bytes of a file begin no window: their number is one that no file has
    none = int(number.max()) + 1
    numbers, has = np.full(len(whole), none, np.int32), np.zeros(none + 1, bool)
    numbers[at] = number
    long = long[np.argsort(y[long], kind="stable")]
    cuts = [0, *(np.flatnonzero(np.diff(y[long])) + 1).tolist(), len(long)]
    for s, e in zip(cuts, cuts[1:], strict=False):
        of, other = long[s:e], int(y[long[s]])
        own = numbers[starts[other] : ends[other] - run + 1]
        has[own] = True
        hit, width = has[np.concatenate([numbers[starts[i] : ends[i]] for i in x[of].tolist()])], 1
        while width < run:
            step = min(width, run - width)
            hit[step:] |= hit[:-step]
            width += step
        lengths = size[x[of]]
        out[of] = np.add.reduceat(hit, np.cumsum(lengths) - lengths, dtype=np.int64)
        has[own] = False
    return out


def contents_of(links: DataFrame, files: DataFrame) -> tuple[DataFrame, DataFrame]:
    """Linked files by content. contents: c (a number), key (digest), rep (its least file), n_bytes; of: file_id, c, n_bytes."""
    ids = links.select(F.explode(F.array("a", "b")).alias("file_id")).distinct()
    content = F.coalesce("content", F.lit(b""))
    held = stored(files.select("file_id", F.sha2(content, 256).alias("key"), F.octet_length(content).cast("long").alias("n_bytes")).join(ids, "file_id", "left_semi"), "content-keys")
    contents = stored(held.groupBy("key").agg(F.min("file_id").alias("rep"), F.max("n_bytes").alias("n_bytes")).withColumn("c", F.monotonically_increasing_id()), "contents")
    return contents, stored(held.join(contents.select("key", "c"), "key").select("file_id", "c", "n_bytes"), "contents-of-files")


def content_groups(pairs: DataFrame, contents: DataFrame) -> DataFrame:
    """x, y, g of pairs of contents: g stands for two blocks of contents, which are verified together.

    A content goes with the least of those that it is paired with, so near copies of each other are in few blocks and a
    content is dealt to few groups; no block has far more than ``BLOCK_FILES`` contents or ``BLOCK_BYTES`` (but for one that is longer itself).
    """
    ends = pairs.select(F.col("x").alias("c"), F.col("y").alias("o")).union(pairs.select("y", "x"))
    hubs = stored(ends.groupBy("c").agg(F.least(F.col("c"), F.min("o")).alias("hub")).join(contents.select("c", "n_bytes"), "c"), "hubs")
    blocks = hubs.groupBy("hub").agg(F.greatest(F.ceil(F.count("*") / BLOCK_FILES), F.ceil(F.sum("n_bytes") / BLOCK_BYTES), F.lit(1)).alias("n"))
    # blocks or groups of one hash are one
    placed = stored(hubs.join(blocks, "hub").select("c", F.xxhash64("hub", F.pmod(F.xxhash64("c"), "n")).alias("block")), "blocks")
    at = lambda side: short(placed).select(F.col("c").alias(side), F.col("block").alias(f"block_{side}"))
    joined = pairs.join(at("x"), "x").join(at("y"), "y")
    return joined.select("x", "y", F.xxhash64(F.least("block_x", "block_y"), F.greatest("block_x", "block_y")).alias("g"))


def short(rows: DataFrame, most: int = MOST_BROADCAST) -> DataFrame:
    """``rows``, broadcast if they are few."""
    return F.broadcast(rows) if rows.limit(most + 1).count() <= most else rows


def verify_pairs(links: DataFrame, files: DataFrame, min_run: int = 32) -> DataFrame:
    """a, b, common_bytes: bytes of a covered by runs of at least ``min_run`` bytes that b also has (exact).

    Pairs of files are pairs of contents, which are verified once each. Contents are dealt to groups of pairs, not to each
    pair, and only those of linked files leave their task.
    """
    contents, of = contents_of(links, files)
    side = lambda x, c: short(of).select(F.col("file_id").alias(x), F.col("c").alias(c), F.col("n_bytes").alias(f"n_{x}"))
    pairs = stored(links.select("a", "b", "shared_bytes").join(side("a", "x"), "a").join(side("b", "y"), "b").drop("n_b"), "content-pairs")
    different = stored(pairs.where("x <> y").select("x", "y").distinct(), "different-contents")
    groups = stored(content_groups(different, contents), "content-groups")
    places = groups.select("g", F.explode(F.array("x", "y")).alias("c")).distinct().groupBy("c").agg(F.collect_list("g").alias("groups"))
    wanted = stored(places.join(contents, "c").select("c", F.col("rep").alias("file_id"), "key", "groups"), "places")
    # an id may stand for several files
    content = F.coalesce("content", F.lit(b""))
    texts = files.select("file_id", content.alias("content")).join(short(wanted), "file_id").where(F.sha2("content", 256) == F.col("key"))
    rows = texts.select(F.explode("groups").alias("g"), "c", F.lit(None).cast("long").alias("other"), "content").union(groups.select("g", "x", "y", F.lit(None).cast("binary")))

    def run(batches):
        import numpy as np
        import pyarrow as pa

        def verified(held, found):
            at = {c: k for k, c in enumerate(held)}
            x, y = (np.concatenate(v) for v in zip(*found, strict=True))
            places = (np.array([at[c] for c in v.tolist()], np.int64) for v in (x, y))
            return pa.RecordBatch.from_arrays([pa.array(x), pa.array(y), pa.array(covered_of_pairs([*held.values()], *places, min_run))], ["x", "y", "common_bytes"])

        held, found, size, last = {}, [], 0, None
        for batch in batches:
            group, c, other, content = (batch.column(k) for k in ("g", "c", "other", "content"))
            group = group.to_numpy()
            cuts = [0, *(np.flatnonzero(np.diff(group)) + 1).tolist(), len(group)] if len(group) else []
            for s, e in zip(cuts, cuts[1:], strict=False):
                # small groups are taken together
                if size > TOGETHER and group[s] != last:
                    yield verified(held, found)
                    held, found, size = {}, [], 0
                last, n = group[s], e - s - other[s:e].null_count
                for k in range(s, e - n):
                    if (i := c[k].as_py()) not in held:
                        held[i] = np.frombuffer(content[k].as_py(), np.uint8)
                        size += len(held[i])
                if n:
                    found.append((c[e - n : e].to_numpy(), other[e - n : e].to_numpy()))
        if found:
            yield verified(held, found)

    # in a group contents come first
    common = rows.repartition("g").sortWithinPartitions("g", F.col("other").asc_nulls_first()).mapInArrow(run, "x long, y long, common_bytes long")
    equal = pairs.where("x = y").select("a", "b", "shared_bytes", F.when(F.col("n_a") >= min_run, F.col("n_a")).otherwise(0).cast("long").alias("common_bytes"))
    return pairs.where("x <> y").join(common, ["x", "y"]).select("a", "b", "shared_bytes", "common_bytes").union(equal)


def lower_bound_gap(verified: DataFrame) -> DataFrame:
    """How much of the exact overlap the shared chunks account for, in basis points."""
    return verified.agg(F.count("*").alias("pairs"), F.sum("shared_bytes").alias("shared_bytes"), F.sum("common_bytes").alias("common_bytes")).withColumn("tightness_bp", F.floor(F.col("shared_bytes") * 10000 / F.col("common_bytes")).cast("long"))
