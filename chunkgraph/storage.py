"""The folder that driver and executors share, and file access to it from Python tasks."""

from __future__ import annotations

import gc
import tempfile
import uuid
from urllib.parse import unquote, urlparse

from py4j.protocol import Py4JJavaError
from pyspark.sql import DataFrame, SparkSession


def shared_root(spark: SparkSession) -> str:
    """URI named by ``spark.checkpoint.dir``; only where that is unset (tests, one machine), a local folder."""
    root = spark.conf.get("spark.checkpoint.dir", None)
    if not root:
        held = spark.sparkContext._jsc.sc().getCheckpointDir()
        root = held.get().rsplit("/", 1)[0] if held.isDefined() else "file://" + tempfile.mkdtemp(prefix="chunkgraph-")
    if not spark.sparkContext._jsc.sc().getCheckpointDir().isDefined():
        spark.sparkContext.setCheckpointDir(root)
    return root if "://" in root else "file://" + root.removeprefix("file:")


#: Paths that this process has handed out.
_WRITTEN: list[str] = []


def scratch(spark: SparkSession, name: str) -> str:
    """A fresh path under the shared folder."""
    _WRITTEN.append(f"{shared_root(spark)}/{name}-{uuid.uuid4().hex[:12]}")
    return _WRITTEN[-1]


def clean(spark: SparkSession) -> int:
    """Delete what this process has written under the shared folder, once its results are read; the number of paths."""
    jvm, done = spark.sparkContext._jvm, 0
    while _WRITTEN:
        path = jvm.org.apache.hadoop.fs.Path(_WRITTEN.pop())
        done += path.getFileSystem(spark.sparkContext._jsc.hadoopConfiguration()).delete(path, True)
    return done


def stored(df: DataFrame, name: str) -> DataFrame:
    """Write ``df`` to the shared folder and read it back: cuts the lineage and survives lost executors."""
    spark = df.sparkSession
    path = scratch(spark, name)
    df.write.parquet(path)
    return spark.read.schema(df.schema).parquet(path)


def collected(spark: SparkSession) -> None:
    """Let go of what earlier steps have left: plans and results on the driver's heap, which shrinks, and the shuffle files of
    plans that nothing holds any longer, which Spark deletes only when their handles are collected."""
    gc.collect()
    spark.sparkContext._jvm.System.gc()
    trim_native(spark)


def trim_native(spark: SparkSession) -> bool:
    """Give back to the system what the driver's JVM has freed outside its heap, which the allocator keeps (compiling the code
    of plans leaves most of it); whether this JVM can."""
    jvm, new = spark.sparkContext._jvm, spark.sparkContext._gateway.new_array
    args = new(jvm.java.lang.Object, 4)
    args[0], args[1] = jvm.javax.management.ObjectName("com.sun.management:type=DiagnosticCommand"), "systemTrimNativeHeap"
    args[2], args[3] = new(jvm.java.lang.Object, 0), new(jvm.java.lang.String, 0)
    # by reflection, as the class of the server is not open to calls
    invoke = next(m for m in jvm.java.lang.Class.forName("javax.management.MBeanServerConnection").getMethods() if m.getName() == "invoke")
    try:
        invoke.invoke(jvm.java.lang.management.ManagementFactory.getPlatformMBeanServer(), args)
    except Py4JJavaError:
        return False
    return True


def open_fs(uri: str):
    """(pyarrow filesystem, path in it) of a URI; called inside tasks."""
    from pyarrow import fs

    if uri.startswith("file:"):
        return fs.LocalFileSystem(), unquote(urlparse(uri).path)
    if "://" not in uri:
        return fs.LocalFileSystem(), uri
    return fs.FileSystem.from_uri(uri)
