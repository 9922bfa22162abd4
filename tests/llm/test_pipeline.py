import zlib

import numpy as np
from pyspark.sql import functions as F

import corpus_pipeline
from chunkgraph.llm import decontaminate, pii, quality
from chunkgraph.llm._common import table

from .test_jaccard import brute
from .test_tokens import ids_of


def test_stages_against_brute_force(spark, small):
    docs = table(spark, small, "documents")
    columns = docs.columns
    names = [n for n, _ in corpus_pipeline.STAGES]
    assert names == ["quality classifier", "n-gram Jaccard join", "benchmark decontamination", "PII", "packing"]
    held, rows = docs, {r.doc_id: r.text for r in docs.collect()}
    verdicts = {r.doc_id: r["keep"] for r in quality.score(docs, quality.fit(docs, table(spark, small, "labels"))).collect()}
    for name, stage in corpus_pipeline.STAGES[:-1]:
        out = stage(spark, held, small).persist()
        assert out.columns == columns, name
        got = {r.doc_id: r.text for r in out.collect()}
        if name == "quality classifier":
            want = {i: t for i, t in rows.items() if verdicts[i]}
        elif name == "n-gram Jaccard join":
            ids = sorted(rows)
            want = {i: rows[i] for i, _, c in brute([rows[i] for i in ids], ids) if i == c}
        elif name == "benchmark decontamination":
            items = [decontaminate.normal(r.text) for r in table(spark, small, "benchmark").collect()]
            assert not any(p in decontaminate.normal(t) for p in items for t in got.values())
            want = {i: t for i, t in rows.items() if i in got}
            assert all(any(p in decontaminate.normal(rows[i]) for p in items) for i in rows.keys() - got.keys())
        else:
            spans = {r.doc_id: r.spans for r in pii.find_spans(held).collect()}
            assert got.keys() == rows.keys()
            want = {i: t if not spans[i] else got[i] for i, t in rows.items()}
            assert all(s.value not in got[i] or s.value.isalnum() for i in rows for s in spans[i])
        assert got == want, name
        held, rows = out, got
    packed = corpus_pipeline.STAGES[-1][1](spark, held, small).collect()
    assert {r.doc_id for r in packed} == set(rows)
    for r in packed:
        ids = np.array([*ids_of(rows[r.doc_id]), 1], "<u4")
        assert r.ids_crc32 == zlib.crc32(ids[r.start : r.start + r.length]) and r.doc_tokens == len(ids)


def test_run(spark, small):
    out = corpus_pipeline.run(spark, small)
    per_doc = out.groupBy("doc_id").agg(F.sum("length").alias("n"), F.first("doc_tokens").alias("m"))
    assert per_doc.where("n <> m").count() == 0 and per_doc.count() > 50


def awkward_tables(spark, folder, rows):
    """A folder with documents (extra columns with clashing names), labels and benchmark."""
    from .helpers import docs

    df = docs(spark, [t for _, t in rows], [i for i, _ in rows])
    for name in ("_id", "_key", "_found_spans", "_digest", "_leak", "leak", "found", "key", "of_key", "rep", "component_id", "shared", "keep", "n", "text_key"):
        df = df.withColumn(name, F.lit(f"own {name}"))
    df.write.parquet(f"{folder}/documents.parquet")
    spark.createDataFrame([(i, 1, 0) for i, _ in rows if i is not None][:5], "doc_id long, quality int, toxic int").write.parquet(f"{folder}/labels.parquet")
    spark.createDataFrame([(0, "the secret passage of the benchmark that nobody may see"), (1, None), (2, "")], "item_id long, text string").write.parquet(f"{folder}/benchmark.parquet")
    return df


def test_stages_with_awkward_rows(spark, tmp_path):
    """Nulls, empty texts, ties, repeated rows, rows without id and clashing names: what each stage is said to do."""
    base = " ".join(f"word{k}" for k in range(60))
    leak = "so: the secret passage of the benchmark that nobody may see, they say"
    rows = [(7, base), (3, base + " end"), (3, base + " end"), (None, base), (None, None), (8, None), (9, ""), (10, leak), (11, "write to boss@corp.example today"), (12, "alone here"), (12, "alone here")]
    df = awkward_tables(spark, str(tmp_path), rows)
    held, seen = df, []
    for _, stage in corpus_pipeline.STAGES[:-1]:
        out = stage(spark, held, str(tmp_path)).persist()
        assert out.columns == df.columns and out.where("_id <> 'own _id' or _leak <> 'own _leak' or key <> 'own key' or _digest <> 'own _digest'").count() == 0
        held = out
        seen.append(sorted(((r.doc_id, r.text) for r in out.collect()), key=str))
    everything = sorted(rows, key=str)
    assert seen[0] == everything  # five labels are too few to reject by
    alone = sorted([x for x in rows if x != (7, base)], key=str)
    assert seen[1] == alone  # 7 is near 3; a row without id is nobody's copy
    assert seen[2] == [x for x in alone if x[0] != 10]
    assert seen[3] == sorted([(i, "write to [EMAIL] today" if i == 11 else t) for i, t in seen[2]], key=str)
    packed = corpus_pipeline.STAGES[-1][1](spark, held, str(tmp_path)).collect()
    assert sorted({(r.doc_id, r.doc_tokens) for r in packed}, key=str) == sorted({(i, len(ids_of(t)) + 1) for i, t in seen[3]}, key=str)


def test_empty_tables(spark, tmp_path):
    awkward_tables(spark, str(tmp_path), [])
    assert corpus_pipeline.run(spark, str(tmp_path)).count() == 0
