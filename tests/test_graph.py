import pytest
from pyspark.sql import functions as F

from chunkgraph.config import ChunkSpec, MatchSpec, PartitionSpec
from chunkgraph.operators import clusters, feedback, graph, measures, packing, partition, similarity
from chunkgraph.operators.chunk_table import chunk_files
from chunkgraph.operators.components import UnionFind, connected_components


def edges(spark, rows):
    return spark.createDataFrame(rows, "digest string, file_id long, len long, mult long")


def files(spark, sizes):
    return spark.createDataFrame([(k, "f", str(k), v) for k, v in sizes.items()], "file_id long, folder string, name string, n_bytes long")


def rows(df):
    return sorted(map(tuple, df.collect()))


def test_repeated_chunks(spark):
    e = edges(spark, [("x", 1, 10, 3), ("y", 1, 7, 1), ("x", 2, 10, 2), ("y", 2, 7, 1)])
    for strategy in ("merge", "hash", "postings"):
        assert rows(similarity.shared_chunks(e, MatchSpec(strategy=strategy))) == [(1, 2, 27, 3)]
        assert rows(similarity.shared_chunks(e, MatchSpec(multiplicity="set", strategy=strategy))) == [(1, 2, 17, 2)]


def test_posting_blocks_make_every_pair_once(spark):
    e = edges(spark, [("x", k, 5, 1) for k in range(23)])
    got = similarity.posting_pairs(e, block=4).select("a", "b").collect()
    assert sorted(map(tuple, got)) == [(a, b) for a in range(23) for b in range(a + 1, 23)]


def test_percent_bases(spark):
    e = edges(spark, [("x", 1, 362, 1), ("x", 2, 362, 1)])
    f = files(spark, {1: 671, 2: 3305})
    want = {"smaller": 5394, "larger": 1095, "first": 5394, "mean": 1820, "both": 1095}
    for basis, bp in want.items():
        (link,) = similarity.similar_pairs(e, f, MatchSpec(min_pct=0, pct_basis=basis)).collect()
        assert link.pct_bp == bp
    exact = MatchSpec(min_shared_bytes=362, min_pct=None)
    assert similarity.similar_pairs(e, f, exact).count() == 0
    assert similarity.similar_pairs(e, f, MatchSpec(min_shared_bytes=362, min_pct=None, inclusive=True)).count() == 1


def test_doubled_files_multiply_links(spark):
    links = spark.createDataFrame([(0, 1), (0, 2), (1, 2), (3, 4)], "a long, b long")
    digests = spark.createDataFrame([(k + 10 * c, f"d{k}", 1, 1) for k in range(5) for c in range(2)], "file_id long, content_digest string, n_chunks long, n_bytes long")
    assert rows(similarity.link_reduction(links, digests)) == [(4, 21)]
    assert similarity.expand_links_to_copies(links, digests).distinct().count() == 21


def test_cluster_kinds(spark):
    f = files(spark, {1: 100, 2: 90, 3: 300, 4: 100, 5: 100, 6: 100, 7: 5, 8: 5, 9: 5, 10: 5, 11: 5})
    links = [(1, 2), (3, 4), (3, 5), (3, 6), (7, 8), (7, 9), (8, 9), (9, 10), (10, 11)]
    df = spark.createDataFrame([(a, b, 50, 1, 5000) for a, b in links], "a long, b long, shared_bytes long, shared_chunks long, pct_bp long")
    members = clusters.cluster_links(df)
    report = {r.cluster_id: r for r in clusters.cluster_report(members, df, f).collect()}
    assert {k: (r.kind, r.n_files, r.n_links, r.total_bytes) for k, r in report.items()} == {1: ("pair", 2, 1, 190), 3: ("archive", 4, 3, 600), 7: ("mixed", 5, 5, 25)}
    kinds = {(r.a, r.b): r.link_type for r in clusters.link_kinds(df, f).collect()}
    assert kinds[1, 2] == "similar" and kinds[3, 4] == "contains"
    levels = [r.level for r in clusters.hierarchical_report(clusters.cluster_report(members, df, f), members, df, f).collect()]
    assert levels[0] == 0 and levels.count(1) == 3 and levels.count(2) == 9 and levels.count(3) == 11


def test_components_engines_agree(spark):
    import random

    rnd = random.Random(5)
    pairs = [(rnd.randrange(300), rnd.randrange(300)) for _ in range(200)] + [(k, k + 1) for k in range(1000, 1060)] + [(7, 7), (None, 3)]
    df = spark.createDataFrame(pairs, "a long, b long")
    held = UnionFind()
    for a, b in pairs[:-1]:
        held.union(a, b)
    want = sorted((x, held.find(x)) for x in list(held.parent))
    for engine in ("stars", "forest", "local"):
        assert rows(connected_components(df, engine)) == want
    assert connected_components(spark.createDataFrame([], "a long, b long")).count() == 0


def test_degree_cap_splits_a_common_header(spark):
    e = edges(spark, [("header", k, 50, 1) for k in range(6)] + [("p", 0, 9, 1), ("p", 1, 9, 1), ("q", 2, 9, 1), ("q", 3, 9, 1)])
    whole = partition.file_components(e, 100)
    assert whole.select("component").distinct().count() == 1
    capped = partition.file_components(e, 6, PartitionSpec())
    assert rows(capped) == [(0, 0), (1, 0), (2, 2), (3, 2), (4, 4), (5, 5)]
    assert rows(partition.drop_singletons(capped)) == [(0, 0), (1, 0), (2, 2), (3, 2)]


def test_packers(spark):
    assert packing.first_fit([7, 5, 4, 3, 1], 10) == [0, 1, 1, 0, 1]
    sizes = spark.createDataFrame([(k, w) for k, w in enumerate([7, 5, 4, 3, 1, 25])], "component long, weight long")
    for packer in ("first_fit", "best_fit", "next_fit"):
        bins = packing.pack_components(sizes, 10, packer)
        stats = packing.bin_stats(sizes, bins, 10).first()
        assert bins.count() == 6 and stats.over_capacity == 1 and stats.bins <= 4


def test_templates_disband_a_clique(spark):
    import random

    rnd = random.Random(6)
    word = lambda: "".join(rnd.choice("abcdefghijklmnop") for _ in range(7))
    preamble = " ".join(word() for _ in range(150))
    texts = [preamble + " " + " ".join(word() for _ in range(60)) for _ in range(6)] + [" ".join(word() for _ in range(100)) for _ in range(3)]
    f = spark.createDataFrame([(k, bytearray(t.encode()), len(t)) for k, t in enumerate(texts)], "file_id long, content binary, n_bytes long")
    e = graph.file_chunk_edges(chunk_files(f)).persist()
    spec = MatchSpec(min_pct=40)
    before = similarity.similar_pairs(e, f, spec)
    assert before.count() == 15
    after, stop = feedback.rerun_without_templates(e, f, spec)
    assert after.count() == 0 and stop.count() > 5
    payload = {r.file_id: r.n_bytes for r in feedback.payload_bytes(e, stop).collect()}
    assert all(payload[k] < len(texts[k]) for k in range(6)) and all(payload[k] == len(texts[k]) for k in range(6, 9))
    assert rows(feedback.template_effect(before, after)) == [(15, 0, 15)]


def test_sites_with_other_parameters_are_refused(spark):
    f = spark.createDataFrame([(1, bytearray(b"x" * 900))], "file_id long, content binary")
    one = feedback.export_metadata(chunk_files(f), "a", ChunkSpec())
    two = feedback.export_metadata(chunk_files(f), "b", ChunkSpec())
    assert feedback.federate([one, two]).count() == 1
    with pytest.raises(ValueError):
        feedback.federate([one, feedback.export_metadata(chunk_files(f), "b", ChunkSpec(window=15))])


def test_shared_chunks_are_a_lower_bound(spark, small):
    from chunkgraph.sources import files as sources

    f = sources.documents(spark, small)
    links = similarity.similar_pairs(graph.file_chunk_edges(chunk_files(f)), f, MatchSpec(min_pct=10, multiplicity="set"))
    checked = feedback.verify_pairs(links, f, 16).collect()
    # only a last chunk may be shorter than a run
    assert checked and all(r.shared_bytes < r.common_bytes + 16 for r in checked)


def test_collision_measures():
    assert measures.collision_estimate(2**32, 64)[1] == pytest.approx(0.393, abs=0.001)
    assert measures.expected_distinct(22_605, 24) == pytest.approx(22_590, abs=2)


def test_store_refuses_other_parameters(spark, tmp_path, small):
    from chunkgraph.operators import chunk_table
    from chunkgraph.sources import files as sources

    f = sources.documents(spark, small)
    held = chunk_table.load_or_build(f, str(tmp_path / "store"), ChunkSpec())
    assert held.count() == chunk_table.load_or_build(f, str(tmp_path / "store"), ChunkSpec()).count() == 5124
    with pytest.raises(ValueError):
        chunk_table.load(spark, str(tmp_path / "store"), ChunkSpec(window=15))


def test_planner_takes_posting_blocks_for_hot_chunks(spark):
    from chunkgraph.plans.planner import Planner

    hot = edges(spark, [("x", k, 5, 1) for k in range(300)])
    assert Planner.measure(hot, MatchSpec()).match.strategy == "postings"
    cool = edges(spark, [(str(k), k, 5, 1) for k in range(30)])
    assert Planner.measure(cool, MatchSpec()).prune
    assert hot.agg(F.count("*")).first()[0] == 300


def test_automatic_plan_keeps_links_of_heavy_chunks(spark):
    import random

    from chunkgraph.plans.pipeline import find_similar

    rnd = random.Random(4)
    line = lambda n: " ".join(f"w{rnd.randrange(10**6)}" for _ in range(n))
    shared = line(900)
    # a common header that is more than a quarter of each file, in all files or in most of them
    for n_files, alone in ((3, 0), (8, 2)):
        texts = [shared + " " + line(900) if k >= alone else line(900) for k in range(n_files)]
        f = spark.createDataFrame([("r", k, "f", str(k), t.encode(), len(t)) for k, t in enumerate(texts)], "repo string, file_id long, folder string, name string, content binary, n_bytes long")
        auto, never = (find_similar(f, match=MatchSpec(min_pct=25), partitioned=p) for p in ("auto", "never"))
        assert len(rows(auto.links)) == (n_files - alone) * (n_files - alone - 1) // 2
        assert rows(auto.links) == rows(never.links)
        assert auto.decisions[-1].startswith("no partition after all")


def test_thresholds_are_not_rounded(spark):
    """25.005 % is above 25 %."""
    e = edges(spark, [("x", 1, 5001, 1), ("x", 2, 5001, 1)])
    f = files(spark, {1: 20_000, 2: 30_000})
    assert [r.pct_bp for r in similarity.similar_pairs(e, f, MatchSpec(min_pct=25.0)).collect()] == [2500]
    assert similarity.similar_pairs(e, files(spark, {1: 20_004, 2: 30_000}), MatchSpec(min_pct=25.0)).count() == 0
    assert similarity.similar_pairs(e, files(spark, {1: 20_004, 2: 30_000}), MatchSpec(min_pct=25.0, inclusive=True)).count() == 1


def test_a_chunk_of_all_files_has_many_chains(spark):
    e = edges(spark, [("hot", k, 5, 1) for k in range(3000)] + [("cool", k, 5, 1) for k in range(3000, 3004)])
    plain, salted = partition.union_edges(e), partition.union_edges(e, hot=100, salts=8)
    for pairs in (plain, salted, partition.union_edges(e, "star")):
        assert rows(connected_components(pairs).groupBy("component").count()) == [(0, 3000), (3000, 4)]
    assert salted.count() == plain.count() == 3002
    assert rows(partition.connected_files(e, 100, PartitionSpec(cap_fraction=0.5))) == [(k, 3000) for k in range(3000, 3004)]


def test_bins_give_the_pairs_of_the_joins(spark, monkeypatch):
    import random

    from chunkgraph.plans import pipeline

    rnd = random.Random(7)
    e = edges(spark, sorted({(f"c{g}_{rnd.randrange(9)}", 10 * g + rnd.randrange(10)) + (7, 1) for g in range(12) for _ in range(30)}))
    e = e.withColumn("mult", F.pmod(F.col("file_id"), F.lit(3)) + 1)
    f = files(spark, {k: 60 for k in range(120)})
    components = partition.connected_files(e, 1000, PartitionSpec())
    monkeypatch.setattr(pipeline, "PAIR_ROWS", 5)
    for match in (MatchSpec(min_pct=10), MatchSpec(min_pct=None, multiplicity="set"), MatchSpec(min_pct=10, strategy="postings")):
        want = rows(similarity.similar_pairs(e, f, match))
        for part in (PartitionSpec(bin_capacity=40), PartitionSpec(packer=None), PartitionSpec(packer="best_fit"), PartitionSpec(bin_capacity=15)):
            assert rows(pipeline.solve_partitioned(e, components, f, match, part)) == want


def test_shingle_yardstick_equals_brute_force(spark):
    """Groups of any size count: no shingle is too frequent to be evidence."""
    import random

    rnd = random.Random(3)
    base = [f"w{k}" for k in range(40)]
    texts = [" ".join(w if rnd.random() > 0.03 else f"x{rnd.randrange(99)}" for w in base) for _ in range(70)] + [" ".join(base)] * 9 + ["a b", "", "p q r", "p q r s"]
    sets = [{tuple(w[i : i + 3]) for i in range(len(w) - 2)} for w in map(str.split, texts)]
    want = sorted((a, b, 10000 * len(sets[a] & sets[b]) // len(sets[a] | sets[b])) for b in range(len(texts)) for a in range(b) if sets[a] and sets[b] and 2 * len(sets[a] & sets[b]) >= len(sets[a] | sets[b]))
    df = spark.createDataFrame(list(enumerate(texts)), "file_id long, text string")
    assert rows(measures.shingle_truth(df)) == want and len(want) > 1000
