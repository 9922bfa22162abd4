"""From raw documents to packed training sequences, in five stages.

Each stage is written as Parquet in the shared folder and read again as the next one's documents, so a lost executor
costs one stage's tasks at most. All stages but the last return rows with the columns of ``documents``, extra ones too,
whatever their names; the helpers' own columns get names that the rows lack.

Null texts are empty texts: they are judged by the classifier, are nobody's copies, hold no passage and no personal
data, and are packed as the end id alone. Rows without id are kept by the near-duplicate stage. Of rows with one id all
stay or all go there, and each is judged by itself elsewhere. Ties between near copies are broken by the smallest id. A
very long text is one row of each stage. Empty tables give empty tables.
"""

from __future__ import annotations

from pyspark.sql import DataFrame, SparkSession

from chunkgraph.llm import decontaminate, jaccard, packing, pii, quality
from chunkgraph.llm._common import collect_garbage, restrict, table
from chunkgraph.storage import stored


#: Rows of an Arrow batch while the stages run, so that a worker and its executor hold few texts at a time.
BATCH_ROWS = 1000


def begin(spark: SparkSession) -> None:
    """A stage begins: executors give back what the one before it left, and texts go to workers in small batches."""
    if int(spark.conf.get("spark.sql.execution.arrow.maxRecordsPerBatch")) > BATCH_ROWS:
        spark.conf.set("spark.sql.execution.arrow.maxRecordsPerBatch", BATCH_ROWS)
    collect_garbage(spark)


def quality_stage(spark: SparkSession, docs: DataFrame, sf_dir: str) -> DataFrame:
    """Documents that the classifier takes for good and not toxic."""
    begin(spark)
    return quality.keep_good(docs, table(spark, sf_dir, "labels"))


def near_duplicate_stage(spark: SparkSession, docs: DataFrame, sf_dir: str) -> DataFrame:
    """One document (smallest id) of each group that links of 80 % Jaccard similarity connect; rows that repeat it are dropped too."""
    begin(spark)
    found = jaccard.jaccard_components(docs)
    others = found.where("doc_id <> component_id").select("doc_id").distinct()
    return restrict(docs, stored(others, "pipeline-others"), "doc_id", "left_anti").select(*(f"`{c}`" for c in docs.columns))


def benchmark_stage(spark: SparkSession, docs: DataFrame, sf_dir: str) -> DataFrame:
    """Documents that hold no benchmark passage."""
    begin(spark)
    return decontaminate.remove_leaking(docs, table(spark, sf_dir, "benchmark"))


def privacy_stage(spark: SparkSession, docs: DataFrame, sf_dir: str) -> DataFrame:
    """Documents with personal data and disclosive terms masked."""
    begin(spark)
    return pii.sanitise(docs)


def packing_stage(spark: SparkSession, docs: DataFrame, sf_dir: str) -> DataFrame:
    """Pieces of training sequences."""
    begin(spark)
    return packing.pack_documents(docs)


STAGES = [
    ("quality classifier", quality_stage),
    ("n-gram Jaccard join", near_duplicate_stage),
    ("benchmark decontamination", benchmark_stage),
    ("PII", privacy_stage),
    ("packing", packing_stage),
]

#: A trained classifier and a tokenizer are beyond SQL; tests compare the stages with brute force.
ORACLE_SQL = None


def run(spark: SparkSession, sf_dir: str) -> DataFrame:
    docs = table(spark, sf_dir, "documents")
    for name, stage in STAGES[:-1]:
        docs = stored(stage(spark, docs, sf_dir), "pipeline-" + "".join(c if c.isalnum() else "-" for c in name.lower()))
    return STAGES[-1][1](spark, docs, sf_dir)
