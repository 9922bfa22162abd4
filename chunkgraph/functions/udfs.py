"""Functions for SQL: chunks as a table function, percentages and link kinds as SQL functions."""

from __future__ import annotations

from pyspark.sql import SparkSession
from pyspark.sql import functions as F


def register(spark: SparkSession) -> None:
    """chunk_bytes(content, average), list_digest(ord, digest), shared_pct(shared, n_a, n_b, basis), link_kind(n_a, n_b)."""
    from pyspark.sql.functions import pandas_udf, udtf

    @udtf(returnType="ord int, off long, len long, digest string")
    class ChunkBytes:
        def eval(self, content: bytes, average: int):
            import hashlib

            import numpy as np

            from chunkgraph.config import ChunkSpec
            from chunkgraph.functions.chunkers import cuts

            content, s = bytes(content or b""), 0
            for k, e in enumerate(cuts(np.frombuffer(content, np.uint8), ChunkSpec.for_average(average))):
                yield k, s, e - s, hashlib.md5(content[s:e], usedforsecurity=False).hexdigest()
                s = e

    spark.udtf.register("chunk_bytes", ChunkBytes)

    import pandas as pd

    def digest_list(order: pd.Series, digest: pd.Series) -> str:
        import hashlib

        joined = "".join(d for _, d in sorted(zip(order, digest, strict=True)))
        return hashlib.md5(joined.encode(), usedforsecurity=False).hexdigest()

    digest_list.__annotations__ = {"order": pd.Series, "digest": pd.Series, "return": str}
    list_digest = pandas_udf(digest_list, "string")
    spark.udf.register("list_digest", list_digest)
    spark.sql(
        """CREATE OR REPLACE TEMPORARY FUNCTION shared_pct(shared BIGINT, n_a BIGINT, n_b BIGINT, basis STRING) RETURNS BIGINT
           RETURN shared * 10000 DIV CASE basis WHEN 'smaller' THEN least(n_a, n_b) WHEN 'larger' THEN greatest(n_a, n_b) WHEN 'both' THEN greatest(n_a, n_b) WHEN 'mean' THEN (n_a + n_b) DIV 2 ELSE n_a END"""
    )
    spark.sql("CREATE OR REPLACE TEMPORARY FUNCTION link_kind(n_a BIGINT, n_b BIGINT) RETURNS STRING RETURN CASE WHEN greatest(n_a, n_b) >= 2 * least(n_a, n_b) THEN 'contains' ELSE 'similar' END")


def text_of_html():
    """The parser-free visible text, as a column function."""
    from chunkgraph.sources.files import visible_text

    return lambda c: visible_text(F.col(c))
