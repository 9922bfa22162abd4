"""The whole method: chunk, collapse identical files, prune, link, cluster, report."""

from __future__ import annotations

from dataclasses import dataclass

from pyspark.sql import DataFrame, Window
from pyspark.sql import functions as F

from chunkgraph.config import ChunkSpec, HashSpec, MatchSpec, PartitionSpec
from chunkgraph.operators import clusters, graph, packing, partition, similarity
from chunkgraph.operators.chunk_table import chunk_edges, chunk_files, cut_files, repeated_ids
from chunkgraph.plans.planner import Planner
from chunkgraph.operators.measures import StageTimer
from chunkgraph.storage import collected, stored

#: Pair rows that a task makes of a component at once, and beyond which a component is no longer solved in one task.
PAIR_ROWS, BIN_PAIRS = 1 << 20, 4 << 20


@dataclass
class Result:
    chunks: DataFrame
    digests: DataFrame
    edges: DataFrame
    components: DataFrame | None
    links: DataFrame
    members: DataFrame
    report: DataFrame
    decisions: list[str]
    seconds: dict[str, float]


def find_similar(files: DataFrame, chunk: ChunkSpec | None = None, digest: HashSpec | None = None, match: MatchSpec | None = None, part: PartitionSpec | None = None, partitioned: str = "auto", identical: str = "collapse") -> Result:
    """Links, clusters and report of a repository.

    ``partitioned``: always, never or auto (a planner's choice between ways to the same links: it partitions only where no
    chunk passes the cap, as files that only such chunks connect are not linked otherwise); ``identical``: collapse copies to one file, or inline
    them like any other. What is used more than once is written (files with their chunks, sizes, links, members); the chunks
    in order, the edges and the report are lazy. Only where an id stands for several files, chunks are brought together by a shuffle.
    """
    match, part = match or MatchSpec(), part or PartitionSpec()
    timer = StageTimer()
    collected(files.sparkSession)
    chunks = chunk_files(files, chunk, digest)
    with timer.stage("chunk"):
        cut = stored(cut_files(files, chunk, digest), "cut-files")
        digests, used = cut.drop("held"), cut
        if repeated_ids(cut):
            chunks = stored(chunks, "chunks")
            digests, used = stored(graph.content_digests(chunks, files), "digests"), chunks
    sizes = digests.select("file_id", "n_bytes")
    if identical == "collapse":
        with timer.stage("identical"):
            named = stored(graph.representatives(digests, "n_bytes"), "representatives")
        sizes = named.where("file_id = representative").select("file_id", "n_bytes")
        used = without_files(used, named.where("file_id <> representative").select("file_id"))
    collected(files.sparkSession)
    with timer.stage("graph"):
        if "held" not in used.columns:
            edges = stored(graph.file_chunk_edges(used), "edges")
            known = edges.select("file_id").distinct().count(), edges.count()
        else:
            edges = chunk_edges(used)
            row = used.agg(F.count(F.when(F.size("held") > 0, 1)).alias("files"), F.sum(F.size("held")).alias("edges")).first()
            known = row["files"], row["edges"] or 0
        # a chunk of one file can link nothing
        firsts = stored(partition.first_files(edges).where("d > 1"), "chunks-of-edges")
        planner = Planner.measure(edges, match, firsts, known)
    components = None
    if partitioned == "always" or partitioned == "auto" and planner.partitions(part):
        with timer.stage("partition"):
            components = stored(partition.connected_files(edges, planner.files, part, firsts), "components")
        edges_in = edges.join(firsts.select(F.col("digest").alias("of")), F.col("digest") == F.col("of"), "left_semi")
        if part.stop_scope == "everywhere":
            edges_in = graph.without(edges_in, graph.heavy_chunks(edges, part.cap(planner.files)))
        links = solve_partitioned(edges_in, components, sizes, planner.match, part)
    else:
        links = similarity.similar_pairs(edges, sizes, planner.match, firsts)
    collected(files.sparkSession)
    with timer.stage("links"):
        links = stored(links, "links")
    with timer.stage("clusters"):
        members = stored(clusters.cluster_links(links, part.engine), "members")
    collected(files.sparkSession)
    return Result(chunks, digests, edges, components, links, members, clusters.cluster_report(members, links, sizes), planner.decisions, timer.seconds)


def without_files(chunks: DataFrame, copies: DataFrame, most_broadcast: int = 500_000) -> DataFrame:
    """Chunks (or files with theirs) of files that are not in ``copies``; the list is broadcast only if it is short, and then no chunk is shuffled."""
    chunks = chunks.where("file_id is not null")
    return chunks.join(F.broadcast(copies) if copies.limit(most_broadcast + 1).count() <= most_broadcast else copies, "file_id", "left_anti")


def solve_partitioned(edges: DataFrame, components: DataFrame, sizes: DataFrame, match: MatchSpec, part: PartitionSpec | None = None) -> DataFrame:
    """Each sub-problem on its own: components are packed into bins of ``bin_capacity`` metadata rows, and a bin is solved
    in the memory of one task; its pairs are never shuffled. A component beyond the capacity, or with more than
    ``BIN_PAIRS`` pair rows, is solved by the joins that the planner's strategy names."""
    part = part or PartitionSpec()
    edges, files = similarity.long_enough(edges, sizes, match)
    placed = edges.join(components.join(files.select("file_id", "n_bytes"), "file_id"), "file_id")
    by_chunk = placed.groupBy("component", "digest").agg(F.count("*").alias("n"))
    # pairs beyond BIN_PAIRS weigh more than any capacity
    heavy = F.when(F.sum(F.col("n") * (F.col("n") - 1) / 2) > BIN_PAIRS, part.bin_capacity + 1)
    weights = stored(by_chunk.groupBy("component").agg(F.greatest(F.sum("n"), heavy).cast("long").alias("weight")), "weights")
    # bins no larger than the capacity, and small enough that all tasks have some
    row = weights.agg(F.sum("weight").alias("all"), F.max("weight").alias("most"), F.max(F.when(F.col("weight") <= part.bin_capacity, F.col("weight"))).alias("most_in"), F.count("*").alias("n")).first()
    each = -(-(row["all"] or 0) // (4 * int(edges.sparkSession.conf.get("spark.sql.shuffle.partitions"))))
    capacity = max(1, min(part.bin_capacity, max(each, row["most_in"] or 0)))
    bins = packing.pack_components(weights.where(F.col("weight") <= part.bin_capacity), capacity, part.packer, row["n"]) if part.packer else weights.select("component", F.col("component").alias("bin_id"))
    links = similarity.beyond_thresholds(solve_bins(placed.join(bins, "component"), match), match)
    if (row["most"] or 0) > part.bin_capacity:
        large = weights.where(F.col("weight") > part.bin_capacity)
        shared = similarity.counted(placed.join(large.select("component"), "component", "left_semi").drop("component", "n_bytes"), files, match)
        links = links.union(similarity.thresholds(shared, files, match))
    return links


def solve_bins(placed: DataFrame, match: MatchSpec) -> DataFrame:
    """a, b, shared_bytes, shared_chunks, n_a, n_b of the pairs within each bin (``placed``: edges with n_bytes, component and bin_id).

    Rows come in order of bin, component and chunk, so a task holds one component at a time.
    """
    bag = match.multiplicity == "bag"

    def pairs_of(chunk, file, length, mult):
        """Pairs of a component in blocks: every file of a chunk with each that follows it in the chunk's list."""
        import numpy as np

        first = np.flatnonzero(np.append(True, chunk[1:] != chunk[:-1]))
        n = np.diff(np.append(first, len(chunk)))
        rest = np.repeat(first + n, n) - np.arange(len(chunk)) - 1
        step = np.searchsorted(np.cumsum(rest), np.arange(PAIR_ROWS, int(rest.sum()), PAIR_ROWS), "right")
        for x, y in zip([0, *step.tolist()], [*step.tolist(), len(chunk)], strict=True):
            own = rest[x:y]
            a = np.repeat(np.arange(x, y), own)
            b = a + 1 + np.arange(len(a)) - np.repeat(np.cumsum(own) - own, own)
            times = np.minimum(mult[a], mult[b]) if bag else np.ones(len(a), np.int64)
            yield file[a], file[b], length[a] * times, times

    def summed(parts):
        import numpy as np

        a, b, size, times = (np.concatenate(x) for x in zip(*parts, strict=True))
        order = np.lexsort([b, a])
        a, b, size, times = a[order], b[order], size[order], times[order]
        at = np.flatnonzero(np.append(True, (a[1:] != a[:-1]) | (b[1:] != b[:-1]))) if len(a) else np.zeros(0, np.int64)
        return a[at], b[at], np.add.reduceat(size, at) if len(at) else size, np.add.reduceat(times, at) if len(at) else times

    def run(batches):
        import numpy as np
        import pyarrow as pa

        def solved(held):
            chunk, file, length, mult, size = (np.concatenate(x) for x in zip(*held, strict=True))
            total = None
            for part in pairs_of(chunk, file, length, mult):
                total = summed([part] if total is None else [total, part])
            if total is not None and len(total[0]):
                ids, at = np.unique(file, return_index=True)
                sizes = [size[at[np.searchsorted(ids, x)]] for x in total[:2]]
                yield pa.RecordBatch.from_arrays([pa.array(x) for x in (*total, *sizes)], ["a", "b", "shared_bytes", "shared_chunks", "n_a", "n_b"])

        held, at = [], None
        for batch in batches:
            component = batch.column("component").to_numpy()
            if not len(component):
                continue
            columns = [batch.column(c).to_numpy() for c in ("chunk", "file_id", "len", "mult", "n_bytes")]
            cuts = [0, *(np.flatnonzero(component[1:] != component[:-1]) + 1).tolist(), len(component)]
            for x, y in zip(cuts, cuts[1:], strict=False):
                if held and component[x] != at:
                    yield from solved(held)
                    held = []
                held.append([c[x:y].copy() for c in columns])
                at = component[x]
        if held:
            yield from solved(held)

    # within a component chunks are numbered by hash; equal hashes are told apart by the digest's order
    rows = placed.select("bin_id", "component", F.col("digest").cast("string").alias("d"), "file_id", F.col("len").cast("long").alias("len"), F.col("mult").cast("long").alias("mult"), "n_bytes")
    dealt = rows.repartition("bin_id").sortWithinPartitions("bin_id", "component", "d", "file_id")
    w = Window.partitionBy("bin_id", "component").orderBy("d")
    return dealt.withColumn("chunk", F.dense_rank().over(w)).sortWithinPartitions("bin_id", "component", "chunk", "file_id").select("component", "chunk", "file_id", "len", "mult", "n_bytes").mapInArrow(run, "a long, b long, shared_bytes long, shared_chunks long, n_a long, n_b long")


def sweep(files: DataFrame, averages: list[int], match: MatchSpec, method: str = "two_threshold") -> DataFrame:
    """average, a, b, shared_bytes, pct_bp: coarse chunks first, then finer ones, under one reporting threshold."""
    out = None
    for average in averages:
        chunks = chunk_files(files, ChunkSpec.for_average(average, method))
        links = similarity.similar_pairs(graph.file_chunk_edges(chunks), files.select("file_id", "n_bytes"), match)
        tagged = links.select(F.lit(average).alias("average"), "a", "b", "shared_bytes", "pct_bp")
        out = tagged if out is None else out.union(tagged)
    return out
