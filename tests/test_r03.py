"""Findings of round 3: each test fails on the code before it."""

import random

import pytest

import __spark_entry__ as entry_module
from chunkgraph.config import MatchSpec
from chunkgraph.operators import clusters, feedback, similarity
from chunkgraph.queries import core


def rows(df):
    return sorted(map(tuple, df.collect()))


def covered(x, y, run):
    have, marked = {y[i : i + run] for i in range(len(y) - run + 1)}, [0] * len(x)
    for i in range(len(x) - run + 1):
        if x[i : i + run] in have:
            marked[i : i + run] = [1] * run
    return sum(marked)


@pytest.mark.parametrize("run,block", [(16, 128), (32, 5), (3, 5)])
def test_contents_are_dealt_to_groups_of_pairs(spark, monkeypatch, run, block):
    """each pair of files had both contents dealt to it, and their windows sorted, though near copies and copies are in very many pairs."""
    draw = random.Random(run)
    base = bytes(draw.randrange(97, 101) for _ in range(500))
    held = [(k, bytes(98 if draw.random() < 0.02 else b for b in base[draw.randrange(40) :])) for k in range(40)]
    # copies, short ones, none, an id of two files
    held += [(100 + k, held[k % 3][1]) for k in range(12)] + [(200, b""), (201, None), (202, base[:run]), (203, base[: run - 1]), (5, base)]
    files = spark.createDataFrame([(f, None if c is None else bytearray(c)) for f, c in held], "file_id long, content binary").repartition(3)
    ids = sorted({f for f, _ in held})
    links = [(a, b, a + b) for a in ids for b in ids if a < b and draw.random() < 0.9] + [(7, 999, 1)]
    want = sorted((a, b, n, covered(x or b"", y or b"", run)) for a, b, n in links for i, x in held if i == a for j, y in held if j == b)
    monkeypatch.setattr(feedback, "BLOCK_FILES", block)
    table = spark.createDataFrame(links, "a long, b long, shared_bytes long")
    assert rows(feedback.verify_pairs(table, files, run)) == want
    monkeypatch.setattr(feedback, "MOST_BROADCAST", 3)
    monkeypatch.setattr(feedback, "TOGETHER", 0)
    assert rows(feedback.verify_pairs(table, files, run)) == want
    contents, _ = feedback.contents_of(table, files)
    assert contents.count() == len({c or b"" for f, c in held})
    pairs = spark.createDataFrame([(x, y) for x in range(40) for y in range(x)], "x long, y long")
    sizes = spark.createDataFrame([(c, 500) for c in range(40)], "c long, n_bytes long")
    places = {(g, c) for x, y, g in rows(feedback.content_groups(pairs, sizes)) for c in (x, y)}
    # 780 pairs held 1560 contents
    assert len(places) <= 40 * (2 if block > 40 else 10)


@pytest.mark.parametrize("multiplicity", ["bag", "set"])
def test_all_pairs_are_counted_between_classes(spark, monkeypatch, multiplicity):
    """every pair of 150 files that hold little but one hot chunk was a row of the self-join, for each of its chunks."""
    draw, held = random.Random(9), []
    for f in range(150):
        held += [(b"hot", f, 60, 1 + f % 2), (b"own%d" % f, f, 40, 1)]
    for f in range(100, 190):
        held += [(b"%d" % c, f, 30 + c, 1 + c % 2) for c in range(6) if c != draw.randrange(9)]
    # a digest that is cut short stands for chunks of two lengths
    held += [(b"cut", f, 50 + f % 2, 2) for f in range(200, 212)] + [(b"hot", None, 60, 1)]
    edges = spark.createDataFrame(held, "digest binary, file_id long, len long, mult long").repartition(3)
    spec = MatchSpec(multiplicity=multiplicity)
    want = rows(similarity.shared_chunks(edges, spec))
    assert len(want) > 11_000
    assert rows(similarity.shared_chunks(edges, spec, collapse=True)) == want
    monkeypatch.setattr(similarity, "POSTING_BLOCK", 7)
    assert rows(similarity.shared_chunks(edges, spec, collapse=True)) == want


def test_sql_function_query_cuts_files_once(spark, small, monkeypatch):
    """both sides of the self-join cut all files, and pairs were shuffled twice for sizes."""
    got = entry_module.queries()["sql_udf_pct"](spark, small)
    plan = got._jdf.queryExecution().optimizedPlan().toString()
    assert "MapInArrow" not in plan and plan.count("broadcast") == 2
    want = similarity.similar_pairs(core.edges_of(spark, small), core.docs(spark, small), MatchSpec()).select("a", "b", "pct_bp")
    assert rows(got) == rows(want) and got.count()


@pytest.mark.parametrize("strategy", ["prefix", "merge"])
def test_rounds_leave_links_of_other_files(spark, monkeypatch, strategy):
    """every round made the links of all files anew, though few files hold a chunk that it ignores newly."""
    draw, held = random.Random(5), []
    # cliques held together by a template, smaller ones within them by another, and files that no template touches
    for g in range(6):
        for f in range(10 * g, 10 * g + 5):
            held += [(f"t{g}", f, 100, 1), (f"u{g}{f % 5 // 3}", f, 60, 1 + f % 2), (f"v{g}{draw.randrange(3)}", f, 40, 1), (f"w{draw.randrange(4)}", f, 25, 1), (f"own{f}", f, 30, 1)]
    held += [(f"far{f // 4}{c}", f, 50, 1) for f in range(500, 560) for c in range(6) if c != f % 3] + [(f"x{f}", f, 20, 1) for f in range(500, 560)]
    edges = spark.createDataFrame(held, "digest string, file_id long, len long, mult long").repartition(3).persist()
    sizes = {}
    for _, f, n, m in held:
        sizes[f] = sizes.get(f, 0) + n * m
    # an id of two files, one with a length of its own
    files = spark.createDataFrame([*sizes.items(), (501, 70), (999, 0)], "file_id long, n_bytes long")
    spec = MatchSpec(min_pct=20.0, strategy=strategy)
    links, stop, size, rounds = similarity.similar_pairs(edges, files, spec), [], files, 0
    while True:
        members = clusters.cluster_links(links)
        marked = feedback.suggest_templates(clusters.cluster_report(members, links, size))
        found = {r.digest for r in feedback.template_chunks(marked, members, edges).collect()} - set(stop)
        if not found:
            break
        stop, rounds = stop + sorted(found), rounds + 1
        ignored = spark.createDataFrame([(c,) for c in stop], "digest string")
        size = spark.createDataFrame(rows(feedback.payload_bytes(edges, ignored)), "file_id long, n_bytes long")
        links = spark.createDataFrame(rows(feedback.pairs_without(edges, ignored, spec)), links.schema)
    seen = []
    monkeypatch.setattr(feedback, "similar_pairs", lambda e, *a, f=feedback.similar_pairs: seen.append(e.count()) or f(e, *a))
    after, ignored = feedback.rerun_without_templates(edges, files, spec)
    assert rounds > 1 and rows(after) == rows(links) and sorted(r.digest for r in ignored.collect()) == sorted(stop)
    assert seen[0] == len(held) and seen[-1] < len(held) / 2
    monkeypatch.setattr(feedback, "MOST_BROADCAST", 0)
    assert rows(feedback.rerun_without_templates(edges, files, spec)[0]) == rows(links)
