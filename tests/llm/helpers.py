"""Small tables with awkward rows."""

from pyspark.sql import types as T

DOCS = T.StructType([T.StructField("doc_id", T.LongType()), T.StructField("text", T.StringType()), T.StructField("lang", T.StringType()), T.StructField("source", T.StringType()), T.StructField("n_chars", T.LongType())])


def docs(spark, texts, ids=None):
    ids = list(range(len(texts))) if ids is None else ids
    return spark.createDataFrame([(i, t, None, "s", None if t is None else len(t)) for i, t in zip(ids, texts, strict=True)], DOCS)


def clashing(df):
    """With columns named like those that the operators make."""
    from pyspark.sql import functions as F

    for name in ("start", "end", "h", "e", "a", "b", "_b", "_row", "spans", "digest", "payload", "signature", "rep", "n", "length", "kind", "term", "terms", "shard", "host"):
        df = df.withColumn(name, F.lit("x"))
    return df


AWKWARD = [None, "", " \n\t ", "one", "one two three four five six", "one two three four five six", "ÀÉ 😀 ñ " * 50, "x" * 200_000, "word " * 30_000]
