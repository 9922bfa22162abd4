"""What the findings of round 2 asked for."""

import random

import duckdb
import pytest
from pyspark.sql import functions as F

import __spark_entry__ as entry_module
from chunkgraph.config import ChunkSpec, HashSpec, MatchSpec, PartitionSpec
from chunkgraph.functions import chunkers
from chunkgraph.operators import chunk_table, graph, partition, similarity
from chunkgraph.plans import pipeline


def rows(df):
    return sorted(tuple(r) for r in df.collect())


@pytest.fixture(scope="module")
def graph_of(spark):
    """Edges and sizes of random files: a chunk in all of them, some in many, most in few."""
    draw, held, sizes = random.Random(5), [], {}
    for f in range(120):
        chunks = {0: 1} | {draw.randrange(1, 6): draw.randrange(1, 3) for _ in range(2)} | {draw.randrange(6, 300): draw.randrange(1, 4) for _ in range(draw.randrange(0, 12))}
        held += [(bytes([c % 251, c // 251]), f, 5 + c % 37, m) for c, m in chunks.items()]
        sizes[f] = sum((5 + c % 37) * m for c, m in chunks.items()) + draw.randrange(0, 3)
    return spark.createDataFrame(held, "digest binary, file_id long, len long, mult long"), spark.createDataFrame(list(sizes.items()), "file_id long, n_bytes long")


@pytest.mark.parametrize(
    "spec",
    [
        {"min_pct": 25.0},
        {"min_pct": 60.0, "inclusive": True, "pct_basis": "larger"},
        {"min_pct": 40.0, "pct_basis": "first", "multiplicity": "set"},
        {"min_pct": 30.0, "min_shared_bytes": 50, "combine": "all", "pct_basis": "mean"},
        {"min_pct": 70.0, "min_shared_bytes": 90, "combine": "any"},
        {"min_pct": None, "min_shared_bytes": 60, "inclusive": True},
        {"min_pct": 0.0},
    ],
)
def test_prefixes_find_what_a_self_join_finds(graph_of, spec):
    want = rows(similarity.similar_pairs(*graph_of, MatchSpec(**spec)))
    assert rows(similarity.similar_pairs(*graph_of, MatchSpec(strategy="prefix", **spec))) == want and want


def test_a_chunk_of_all_files_makes_no_pair_rows(spark):
    """400 files of one line in common made 79,800 pair rows, none of which was a link."""
    held = [(b"hot", f, 10, 1) for f in range(400)] + [(b"own%d" % f, f, 90, 1) for f in range(400)] + [(b"pair%d" % (f // 2), f, 50, 1) for f in range(400)]
    edges, files = spark.createDataFrame(held, "digest binary, file_id long, len long, mult long"), spark.range(400).select(F.col("id").alias("file_id"), F.lit(150).cast("long").alias("n_bytes"))
    made = similarity.counted(edges, files, MatchSpec(strategy="prefix"))
    assert rows(made) == [(2 * k, 2 * k + 1, 60, 2) for k in range(200)]


def test_the_report_reads_no_chunk_again(spark, small):
    """every branch of the report digested all chunks anew, and all these plans were held by the driver."""
    plan = entry_module.queries()["cluster_rank"](spark, small)._jdf.queryExecution().optimizedPlan().toString()
    assert "collect_list" not in plan and "MapInArrow" not in plan


def test_components_of_many_pairs_are_left_to_joins(graph_of, monkeypatch):
    """a component within the capacity was solved in one task however many pairs it had."""
    edges, files = graph_of
    components = partition.connected_files(edges, 120, PartitionSpec(cap_fraction=1.0))
    monkeypatch.setattr(pipeline, "BIN_PAIRS", 100)
    solved = []
    monkeypatch.setattr(similarity, "counted", lambda e, *a, f=similarity.counted: solved.append(e.count()) or f(e, *a))
    for strategy in ("merge", "prefix"):
        got = rows(pipeline.solve_partitioned(edges, components, files, MatchSpec(min_pct=30, strategy=strategy), PartitionSpec()))
        assert got == rows(similarity.similar_pairs(edges, files, MatchSpec(min_pct=30)))
    assert solved and min(solved) > 100


def test_shingle_sets_keep_to_their_white_space_and_to_any_order(spark, monkeypatch):
    """only hashes of the first shingles are dealt; a carriage return is part of a word, and groups of many files are cut."""
    from chunkgraph.operators import measures, shingles

    draw = random.Random(3)
    base = [[f"w{draw.randrange(400)}" for _ in range(40)] for _ in range(12)]
    texts = []
    for k in range(150):
        words = [w if draw.random() > 0.04 else f"x{draw.randrange(9)}\r" for w in base[k % 12]]
        texts.append((k, draw.choice([" ", "\t", "\n", " \n "]).join(words) + draw.choice(["", " all texts end like this one"])))
    texts += [(200, None), (201, ""), (202, "one two"), (203, "a b\rc d"), (204, "a b\rc d\n"), (205, "a b c d"), (206, "a b\x0bc d")]
    df = spark.createDataFrame(texts, "file_id long, text string").repartition(3)
    con = duckdb.connect()
    con.execute("CREATE TABLE documents (doc_id BIGINT, text VARCHAR)")
    con.executemany("INSERT INTO documents VALUES (?, ?)", texts)
    want = sorted(con.sql(f"WITH {entry_module.core.TRUTH} SELECT a, b, jaccard_bp FROM truth").fetchall())
    assert len(want) > 300
    for often, group in ((2, 5_000), (1 << 40, 3)):
        monkeypatch.setattr(shingles, "OFTEN", often)
        monkeypatch.setattr(shingles, "MEMBERS", group)
        assert rows(measures.shingle_truth(df)) == want
    plan = measures.shingle_truth(df)._jdf.queryExecution().optimizedPlan().toString()
    assert "array_intersect" not in plan


def test_sql_function_keeps_shares_that_round_down_to_the_threshold(spark, tmp_path, monkeypatch):
    """2,501 of 10,002 bytes are more than 25 %, and 2,500 basis points when rounded down."""
    from chunkgraph.queries import surround

    spark.createDataFrame([(1, "s", "x" * 10_002), (2, "s", "x" * 30_000), (3, "s", "y" * 10_004)], "doc_id long, source string, text string").write.parquet(f"{tmp_path}/documents.parquet")
    shared = [(b"k", f, 2501, 1) for f in (1, 2, 3)]
    monkeypatch.setattr(surround, "edges_of", lambda s, d: s.createDataFrame(shared, "digest binary, file_id long, len long, mult long"))
    assert rows(surround.sql_udf_pct(spark, str(tmp_path))) == [(1, 2, 2500), (1, 3, 2500)]


def test_degrees_grow_over_batches_as_in_the_state(spark, tmp_path):
    """each chunk was a group in pandas. Files that arrive again count once, and a chunk passes the cap once."""
    from chunkgraph.streaming import ingest

    batches = [[("a", 1), ("a", 1), ("a", 2), ("b", 1)], [("a", 2), ("a", 3), ("b", 2), ("b", 3), ("b", 4)], [("a", 4), ("b", 5), ("c", 1)]]
    for k, batch in enumerate(batches):
        spark.createDataFrame(batch, "digest string, file_id long").coalesce(1).write.parquet(f"{tmp_path}/in/{k}")
        stream = spark.readStream.schema("digest string, file_id long").option("recursiveFileLookup", True).parquet(f"{tmp_path}/in")
        found = ingest.run_degrees(stream, f"file://{tmp_path}/store", 2)
        assert rows(found) == [[], [("a", 3), ("b", 4)], [("a", 3), ("b", 4)]][k]
    ingest.growing_degrees(spark.createDataFrame(batches[2], "digest string, file_id long"), 2, f"file://{tmp_path}/store", 2)
    assert rows(spark.read.schema(found.schema).parquet(f"file://{tmp_path}/store/out/batch=*")) == [("a", 3), ("b", 4)]


def test_digests_of_the_run_are_used_again(spark, small, monkeypatch):
    """the files were cut and digested a second time."""
    monkeypatch.setattr(entry_module.core, "digests_of", None)
    assert entry_module.queries()["link_reduction"](spark, small).count() == 1


def test_pairs_are_not_shuffled_for_sizes(graph_of, monkeypatch):
    """every pair was dealt twice more to learn the sizes of its files; beyond the limit it still is."""
    want = rows(similarity.similar_pairs(*graph_of, MatchSpec(min_pct=30)))
    plan = similarity.thresholds(similarity.shared_chunks(graph_of[0]), graph_of[1], MatchSpec(min_pct=30))._jdf.queryExecution().optimizedPlan().toString()
    assert plan.count("broadcast") == 2
    monkeypatch.setattr(similarity, "MOST_SIZES", 5)
    assert rows(similarity.similar_pairs(*graph_of, MatchSpec(min_pct=30))) == want


def odd_files(spark, more=()):
    """Files with repeated chunks, no text, no id, one byte, equal contents."""
    draw = random.Random(11)
    lines = ["".join(draw.choice("abcdefgh \n") for _ in range(draw.randrange(20, 400))) for _ in range(40)]
    held = [(k, "".join(draw.choice(lines) for _ in range(draw.randrange(1, 12)))) for k in range(60)]
    held += [(100, None), (101, ""), (102, "x"), (103, lines[0] * 30), (104, held[5][1]), (None, lines[1] * 9), (None, None), (-(2**63), lines[2] * 5), *more]
    return spark.createDataFrame(held, "file_id long, text string").select("file_id", F.encode(F.coalesce("text", F.lit("")), "UTF-8").alias("content")).withColumn("n_bytes", F.octet_length("content").cast("long")).repartition(3)


@pytest.mark.parametrize("bits", [128, 8])
def test_files_with_their_chunks_agree_with_the_chunk_table(spark, bits):
    """chunks were shuffled twice, to digest their order and to fold repeated ones, though a task has the whole file."""
    files, digest = odd_files(spark), HashSpec(bits=bits)
    chunks, cut = chunk_table.chunk_files(files, None, digest), chunk_table.cut_files(files, None, digest)
    assert sorted(map(str, cut.drop("held").collect())) == sorted(map(str, graph.content_digests(chunks, files).collect()))
    assert rows(chunk_table.chunk_edges(cut)) == rows(graph.file_chunk_edges(chunks.where("file_id is not null")))
    assert "Aggregate" not in chunk_table.chunk_edges(cut)._jdf.queryExecution().optimizedPlan().toString()


def test_a_run_shuffles_no_chunk_to_fold_it(spark, monkeypatch):
    """the same links; an id of several files is still one file."""
    files = odd_files(spark)
    edges = chunk_table.edges_of_files(odd_files(spark, [(7, "other text " * 40)]))
    assert rows(edges) == rows(graph.file_chunk_edges(chunk_table.chunk_files(odd_files(spark, [(7, "other text " * 40)])).where("file_id is not null")))
    one = rows(similarity.similar_pairs(graph.file_chunk_edges(chunk_table.chunk_files(files)), files.select("file_id", "n_bytes"), MatchSpec(min_pct=25)))
    monkeypatch.setattr(graph, "content_digests", None)
    monkeypatch.setattr(graph, "file_chunk_edges", None)
    r = pipeline.find_similar(files, match=MatchSpec(min_pct=25), identical="inline")
    assert rows(r.links) == one and one


@pytest.mark.parametrize("window,base", [(1, 263), (2, 263), (16, 263), (16, 2**31 - 2), (64, 2**31 - 3), (16, 2**31 - 1)])
def test_doubled_fingerprints_are_those_of_the_formula(window, base):
    """sixteen products a byte, where four do."""
    import numpy as np

    values = np.frombuffer(random.Random(window).randbytes(300) + b"\xff" * 80, np.uint8)
    want = [sum((int(v) + 1) * pow(base, window - 1 - k, 2**31 - 1) for k, v in enumerate(values[e - window : e])) % (2**31 - 1) for e in range(window, len(values) + 1)]
    assert chunkers._doubled_fingerprints(values, window, base).tolist() == want == chunkers.poly_fingerprints(values, window, base, 2**31 - 1).tolist()


def test_the_first_links_are_made_once(spark, small, monkeypatch):
    """template_rounds made all links of the first round twice, and wrote all edges for each."""
    from chunkgraph.operators import feedback

    made = []
    monkeypatch.setattr(feedback, "similar_pairs", lambda *a, f=feedback.similar_pairs: made.append(a[1].columns) or f(*a))
    monkeypatch.setattr(graph, "file_chunk_edges", None)
    (row,) = rows(entry_module.queries()["template_rounds"](spark, small))
    assert row[0] > 0 and made.count(["file_id", "content", "n_bytes"]) == 0


def test_files_are_cut_together_as_one_by_one(monkeypatch):
    """fingerprints were made file by file, and short files take more calls than bytes."""
    import numpy as np

    draw = random.Random(2)
    files = [bytes(draw.randrange(97, 102) for _ in range(draw.choice([0, 1, 15, 46, 300, 5_000]))) for _ in range(90)]
    places = [0]
    for f in files:
        places.append(places[-1] + len(f))
    bounds, raw = list(zip(places, places[1:], strict=False)), b"".join(files)
    for spec in (ChunkSpec(), ChunkSpec.for_average(30, "basic"), ChunkSpec(method="fixed"), ChunkSpec(method="paragraph", delimiter="a")):
        want = [[x + e for e in chunkers.cuts(np.frombuffer(f, np.uint8), spec)] for f, x in zip(files, places, strict=False)]
        assert list(chunkers.cuts_of_all(np.frombuffer(raw, np.uint8), bounds, spec)) == want
    calls = []
    monkeypatch.setattr(chunkers, "candidates", lambda *a, f=chunkers.candidates: calls.append(1) or f(*a))
    list(chunkers.cuts_of_all(np.frombuffer(raw, np.uint8), bounds, ChunkSpec()))
    assert len(calls) == 1


@pytest.mark.parametrize("spec", [{"min_pct": 25.0}, {"min_pct": 60.0, "multiplicity": "set", "inclusive": True}, {"min_pct": None, "min_shared_bytes": 90}])
def test_near_copies_are_counted_as_classes(spark, spec, monkeypatch):
    """200 near copies made a row for each pair and chunk; they are few classes, and only the pairs themselves are made of files."""
    draw, held, sizes = random.Random(4), [], {}
    for f in range(200):
        gone = draw.randrange(8)
        held += [(b"%d" % c, f, 30 + c, 1 + c % 2) for c in range(8) if c != gone] + [(b"own%d" % f, f, 40, 1)]
        sizes[f] = draw.randrange(300, 900)
    # a digest that is cut short stands for chunks of two lengths
    held += [(b"cut", f, 50 + f % 2, 2) for f in range(300, 312)] + [(b"cup", f, 9, 1) for f in range(300, 312)]
    sizes |= {f: draw.randrange(200, 500) for f in range(300, 312)}
    edges = spark.createDataFrame(held, "digest binary, file_id long, len long, mult long")
    files = spark.createDataFrame(list(sizes.items()), "file_id long, n_bytes long")
    monkeypatch.setattr(similarity, "POSTING_BLOCK", 6)
    want = {(a, b): 0 for a in sizes for b in sizes if a < b}
    by_chunk = {}
    for d, f, n, m in held:
        by_chunk.setdefault(d, []).append((f, n, m))
    for group in by_chunk.values():
        for a, n, x in group:
            for b, _, y in group:
                if a < b:
                    want[a, b] += n * (1 if spec.get("multiplicity") == "set" else min(x, y))
    beyond = lambda s, n: s > 90 if spec["min_pct"] is None else s * 100 >= 60 * n if spec.get("inclusive") else s * 100 > spec["min_pct"] * n
    got = similarity.similar_pairs(edges, files, MatchSpec(strategy="prefix", **spec))
    assert rows(got.select("a", "b", "shared_bytes")) == sorted((*p, s) for p, s in want.items() if s and beyond(s, min(sizes[p[0]], sizes[p[1]])))
    members, chunks = similarity.classes(edges, files, MatchSpec(strategy="prefix", **spec))
    assert members.count() == len(sizes) and similarity.class_pairs(chunks, MatchSpec(strategy="prefix", **spec)).count() <= 8 * 7 / 2 + 1


def test_a_report_is_one_aggregate(spark):
    """links met their members, and members their sizes, two and three times in every report."""
    from chunkgraph.operators import clusters

    draw = random.Random(8)
    pairs = {(5 * k, 5 * k + j): draw.randrange(2500, 10_001) for k in range(20) for j in range(1, 1 + k % 5)} | {(5 * k + 1, 5 * k + 2): 3333 for k in range(3, 20, 2) if k % 5 > 1}
    sizes = {f: draw.randrange(1, 9) * 10 for f in range(100)}
    links = spark.createDataFrame([(a, b, p) for (a, b), p in pairs.items()], "a long, b long, pct_bp long")
    files = spark.createDataFrame(list(sizes.items()), "file_id long, n_bytes long")
    want = []
    for k in range(20):
        held = [(p, x) for p, x in pairs.items() if p[0] // 5 == k]
        if held:
            of, e = sorted({f for p, _ in held for f in p}), len(held)
            n, degree = len(of), {f: sum(f in p for p, _ in held) for f in of}
            most, size = max((degree[f], sizes[f]) for f in of)
            kind = "pair" if n == 2 else "clique" if 2 * e == n * (n - 1) else "archive" if e == n - 1 == most and size == max(sizes[f] for f in of) else "mixed"
            want.append((of[0], n, e, sum(sizes[f] for f in of), sum(x for _, x in held) // e, kind))
    report = clusters.cluster_report(clusters.cluster_links(links), links, files)
    assert rows(report) == want and {w[-1] for w in want} == {"pair", "clique", "archive", "mixed"}
    assert [kind for _, kind in report.dtypes] == ["bigint"] * 5 + ["string"]
    assert report._jdf.queryExecution().optimizedPlan().toString().count("Join") == 2


def test_bins_know_the_sizes_of_their_files(graph_of):
    """all sizes were collected by the driver and broadcast, twice, for the pairs of bins."""
    edges, files = graph_of
    components = partition.connected_files(edges, 120, PartitionSpec(cap_fraction=1.0))
    for spec in ({"min_pct": 25.0}, {"min_pct": 40.0, "pct_basis": "first"}):
        links = pipeline.solve_partitioned(edges, components, files, MatchSpec(**spec), PartitionSpec())
        assert "broadcast" not in links._jdf.queryExecution().optimizedPlan().toString()
        assert rows(links) == rows(similarity.similar_pairs(edges, files, MatchSpec(**spec)))


def test_freed_native_memory_goes_back(spark):
    """what the driver's JVM had freed outside its heap stayed with the process, and grew from run to run."""
    import os
    import re
    from pathlib import Path

    from chunkgraph.storage import collected

    jvm = spark.sparkContext._jvm
    pid = int(jvm.java.lang.management.ManagementFactory.getRuntimeMXBean().getName().split("@")[0])
    held = lambda: int(re.search(r"Anonymous:\s+(\d+)", Path(f"/proc/{pid}/smaps_rollup").read_text())[1]) / 1024
    if not os.path.exists(f"/proc/{pid}/smaps_rollup"):
        pytest.skip("memory can't be read here")
    jvm.System.gc()
    before = held()
    # each has some 260 KB of native memory; those that stay keep the allocator from shrinking by itself
    used = [jvm.java.util.zip.Deflater() for _ in range(2000)]
    most = held()
    for k, x in enumerate(used):
        if k % 20:
            x.end()
    jvm.System.gc()
    left = held()
    collected(spark)
    assert most - before > 80 and left - before > 0.5 * (most - before)
    assert left - held() > 0.4 * (most - before)
    for x in used[::20]:
        x.end()
