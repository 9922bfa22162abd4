"""Helpers that several operators of this package share."""

from __future__ import annotations

from collections.abc import Callable, Iterable, Iterator

from pyspark.sql import Column, DataFrame, SparkSession
from pyspark.sql import functions as F
from pyspark.sql import types as T

#: Rows and bytes of a table that may be broadcast; larger ones are joined by a shuffle.
BROADCAST_ROWS = 500_000
BROADCAST_BYTES = 32 << 20


def table(spark: SparkSession, sf_dir: str, name: str) -> DataFrame:
    return spark.read.parquet(f"{sf_dir}/{name}.parquet")


def input_partitions(df: DataFrame, bytes_each: int = 64 << 20) -> int:
    """Partitions that keep ``bytes_each`` bytes of scanned input each; never fewer than the session's shuffle partitions."""
    known = int(str(df._jdf.queryExecution().optimizedPlan().stats().sizeInBytes()))
    least = int(df.sparkSession.conf.get("spark.sql.shuffle.partitions"))
    # tables that are not read from files have no known size
    return least if known >= 1 << 60 else max(least, min(known // bytes_each, 1_000_000))


def unaligned(column: str) -> Column:
    """The same values, but not known to Catalyst as the key that they are already dealt by.

    A join then gets exchanges of its own on both sides, which adaptive execution can split where one key is hot.
    """
    return F.concat(F.col(column), F.lit(""))


def few(table: DataFrame, rows: int = BROADCAST_ROWS, most: int = BROADCAST_BYTES) -> bool:
    """Whether ``table`` has at most ``rows`` rows with at most ``most`` bytes; reads no more than one row beyond."""
    size = sum((_bytes(F.col(f"`{f.name}`"), f.dataType) for f in table.schema), F.lit(0).cast("long"))
    found = table.limit(rows + 1).agg(F.count("*").alias("rows"), F.coalesce(F.sum(size), F.lit(0)).alias("size")).first()
    return found["rows"] <= rows and found["size"] <= most


def _bytes(value: Column, kind: T.DataType) -> Column:
    if isinstance(kind, T.StringType | T.BinaryType):
        return F.coalesce(F.octet_length(value), F.lit(0)).cast("long") + 16
    if isinstance(kind, T.ArrayType):
        return F.coalesce(F.aggregate(value, F.lit(16).cast("long"), lambda a, x: a + _bytes(x, kind.elementType)), F.lit(16).cast("long"))
    if isinstance(kind, T.StructType):
        return sum((_bytes(value[f.name], f.dataType) for f in kind), F.lit(8).cast("long"))
    return F.lit(8).cast("long")


def bounded(table: DataFrame, rows: int = BROADCAST_ROWS) -> DataFrame:
    """``table`` as the side of a join: broadcast if its checked size allows, else as it is."""
    return F.broadcast(table) if few(table, rows) else table


def fresh_name(df: DataFrame, name: str) -> str:
    """A column name that ``df`` lacks, case and all."""
    taken = {c.lower() for c in df.columns}
    while name.lower() in taken:
        name += "_"
    return name


def restrict(df: DataFrame, keys: DataFrame, on: str, how: str = "left_semi", limit: int = BROADCAST_ROWS) -> DataFrame:
    """Semi or anti join: ``keys`` (distinct) is broadcast when its checked size allows, and shuffled beyond that."""
    return df.join(bounded(keys, limit), on, how)


def binaries(column) -> list[bytes]:
    """UTF-8 bytes of an Arrow string column; null gives the empty text."""
    import pyarrow as pa

    return [b"" if v is None else v for v in column.cast(pa.binary()).to_pylist()]


def strings(column) -> list[str]:
    return ["" if v is None else v for v in column.to_pylist()]


def rows(batches: Iterable, *columns: str) -> Iterator[tuple]:
    """Rows of Arrow batches as tuples, one batch in memory at a time."""
    for batch in batches:
        yield from zip(*(batch.column(c).to_pylist() for c in columns), strict=True)


def slices(batches: Iterable, rows: int = 512) -> Iterator:
    """Parts of Arrow batches, so that few of their values are Python objects at a time; at the end free memory is given back, as idle workers stay."""
    for batch in batches:
        for k in range(0, batch.num_rows, rows):
            yield batch.slice(k, rows)
    release()


def release() -> None:
    """Give free memory of Arrow and of the C library back to the system."""
    import ctypes
    import gc

    import pyarrow as pa

    gc.collect()
    pa.default_memory_pool().release_unused()
    trim = getattr(ctypes.CDLL(None), "malloc_trim", None)  # only glibc has it
    if trim is not None:
        trim(0)


#: What empties the caches that the modules keep in a worker, by name.
CACHES: dict[str, Callable[[], None]] = {}


def claim(owner: str) -> None:
    """A task of one operator begins: a worker keeps the caches of one kind of operator at a time."""
    others = [clear for name, clear in CACHES.items() if name != owner]
    if others:
        for clear in others:
            clear()
        release()


def collect_garbage(spark: SparkSession) -> None:
    """Between stages: every executor collects its garbage, and gives heap and buffers that are free back to the system."""
    tasks = 2 * spark.sparkContext.defaultParallelism
    spark.range(0, tasks, 1, tasks).select(F.expr("java_method('java.lang.System', 'gc')")).write.format("noop").mode("overwrite").save()
