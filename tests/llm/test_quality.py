from pyspark.sql import functions as F

from chunkgraph.llm import quality as q

from .helpers import AWKWARD, clashing, docs


def test_held_out_accuracy(spark):
    d, labels = (spark.read.parquet(f"/root/testdata/sf0.1/{t}.parquet") for t in ("documents", "labels"))
    train = labels.where("pmod(xxhash64(doc_id), 3) > 0")
    models = q.fit(d, train)
    scored = q.score(d, models).join(labels.join(train, "doc_id", "left_anti"), "doc_id")
    r = scored.agg(
        F.avg((F.col("p_quality") >= 0.5).cast("int") * F.col("quality") + (F.col("p_quality") < 0.5).cast("int") * (1 - F.col("quality"))).alias("quality"),
        F.avg(F.when((F.col("quality") == 1) & (F.col("toxic") == 0), F.col("keep").cast("int"))).alias("kept"),
        F.avg(F.when(F.col("quality") == 0, 1 - F.col("keep").cast("int"))).alias("poor"),
        F.avg(F.when(F.col("toxic") == 1, 1 - F.col("keep").cast("int"))).alias("toxic"),
    ).first()
    assert r.quality > 0.985 and r.kept > 0.97 and r.poor > 0.97 and r.toxic > 0.8, r


def test_co_training_gains_from_documents_without_labels():
    import random

    rnd = random.Random(1)

    def row(good):
        # each view alone tells the answer; most telling words are not in the few labelled rows often
        words = {b"w%d" % rnd.randrange(60) for _ in range(20)} | ({b"fine%d" % rnd.randrange(30)} if good else {b"poor%d" % rnd.randrange(30)})
        return {"words": list(words), "features": q.features(words), "measures": [0.0], "metadata": [rnd.gauss(3 * good, 0.5)], "source": "a", "lang": "x"}

    answers = [rnd.random() < 0.5 for _ in range(3000)]
    rows = [row(a) for a in answers]
    state = q.CoTraining(rows[:300], [float(a) for a in answers[:300]])
    assert state.model["mix"] is not None

    def right(view):
        scorer = q.Scorer({"quality": state.model})
        return sum((scorer.views(r)["quality"][view] > 0) == a for r, a in zip(rows[2000:], answers[2000:], strict=True))

    before, taken = right(0), 0
    for _ in range(3):
        sums = q.Pseudo({"quality": state.model})
        for r in rows[300:2000]:
            sums.add(r)
        assert sums.count["quality", "content"] > 300
        taken += state.step("content", sums.sums["quality", "content"], sums.count["quality", "content"])
        state.calibrate()
    assert taken and right(0) >= before and right(1) > 980
    scorer = q.Scorer({"quality": state.model})
    assert sum((scorer.score(r)["quality"] > 0.5) == a for r, a in zip(rows[2000:], answers[2000:], strict=True)) > 985


def test_pseudo_gradients_equal_their_definition(spark):
    """Sums over the corpus against one model's derivative by hand, and the same whatever the partitions."""
    import numpy as np

    model = {"words": [b"good", b"bad"], "views": {"content": (np.array([1.0, -1.0, *[0.0] * 60]), 0.1), "metadata": (np.zeros(q.SOURCES + q.LANGS + 10), 5.0)}, "scaling": {v: (np.array([1.0]), 0.0) for v in q.VIEWS}, "mix": (np.array([1.0, 1.0]), 0.0), "share": 0.5}
    models = {"quality": model, "toxic": {**model, "mix": None}}
    texts = ["good good", "bad", None, "good bad other"] * 5
    df = q._prepared(docs(spark, texts))
    got = q.pseudo_gradients(df.repartition(3), models)
    assert set(got) == {("quality", "content")}  # only the metadata view is sure, so only the content view gets answers
    g, n = got["quality", "content"]
    slope = lambda z: 1 / (1 + np.exp(-z)) - 1
    z = [1.1, -0.9, 0.1, 0.1]
    assert n == 20 and np.allclose(g[:2], [5 * (slope(z[0]) + slope(z[3])), 5 * (slope(z[1]) + slope(z[3]))]) and np.isclose(g[-1], 5 * sum(map(slope, z)))


def test_repeated_rows_ties_and_few_labels(spark):
    d = clashing(docs(spark, [*(f"fine text {i}" for i in range(60)), *(f"$$ poor {i} $$" for i in range(60)), "fine text 1", None], [*range(120), 1, None]))
    label = lambda n: spark.createDataFrame([(i, int(i < 60), 0) for i in range(60 - n, 60 + n)], "doc_id long, quality int, toxic int")
    kept = q.keep_good(d, label(60))
    assert kept.columns == d.columns
    ids = [r.doc_id for r in kept.collect()]
    assert ids.count(1) == 2 and len([i for i in ids if i is not None and i < 60]) >= 58 and not [i for i in ids if i is not None and i >= 65]
    # 19 of each are too few labels to reject by, 20 are enough
    assert q.fit(d, label(19))["quality"]["mix"] is None and q.keep_good(d, label(19)).count() == d.count()
    assert q.fit(d, label(20))["quality"]["mix"] is not None


def test_without_labels_nothing_is_rejected(spark):
    none = spark.createDataFrame([], "doc_id long, quality int, toxic int")
    d = clashing(docs(spark, AWKWARD)).drop("source")
    kept = q.keep_good(d, none)
    assert kept.columns == d.columns and kept.count() == len(AWKWARD)
    assert q.score(d, q.fit(d, none)).where("keep").count() == len(AWKWARD)
    few = spark.createDataFrame([(0, 0, None), (0, 1, 1), (None, 0, 0), (99, 0, 1)], "doc_id long, quality int, toxic int")
    assert q.keep_good(d, few).count() == len(AWKWARD)
    assert q.keep_good(docs(spark, []), none).count() == 0
