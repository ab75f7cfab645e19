"""Cutting lineage with written tables in the folder that all executors share.

The folder is the one named by ``spark.checkpoint.dir``; where the session names none (tests), a temporary
folder of this machine is used. Tables written here survive the loss of any executor and are deleted when
the driver's JVM ends, or earlier by :func:`release`.
"""

from __future__ import annotations

import contextlib
import tempfile
import time
import uuid

from py4j.protocol import Py4JError
from pyspark.sql import DataFrame, SparkSession

TRIM_S = 4  # least seconds from one return of memory to the next
_own: dict[str, str] = {}
_trimmed = [0.0]


def shared_dir(spark: SparkSession) -> str:
    """The shared scratch folder of this session."""
    named = spark.conf.get("spark.checkpoint.dir", None)
    if named:
        return named.rstrip("/")
    if "dir" not in _own:
        _own["dir"] = "file://" + tempfile.mkdtemp(prefix="rr-")
    return _own["dir"]


def _fs(spark: SparkSession, path: str):
    jvm = spark.sparkContext._jvm
    p = jvm.org.apache.hadoop.fs.Path(path)
    return p.getFileSystem(spark.sparkContext._jsc.hadoopConfiguration()), p


def scratch_path(spark: SparkSession, name: str) -> str:
    """A new path in the shared folder, removed when the driver's JVM ends."""
    path = f"{shared_dir(spark)}/rr-scratch/{name}-{uuid.uuid4().hex}"
    fs, p = _fs(spark, path)
    fs.deleteOnExit(p)
    return path


def trim(spark: SparkSession) -> bool:
    """Give memory that the driver's JVM has freed outside its heap back to the system; whether the JVM can.

    Compiling generated code for many plans leaves hundreds of MB of it in the allocator's arenas.
    """
    jvm, gateway = spark.sparkContext._jvm, spark.sparkContext._gateway
    try:
        beans = jvm.java.lang.management.ManagementFactory.getPlatformMBeanServer()
        # the server's own class is not public, so its method is taken from the interface
        call = next(m for m in jvm.java.lang.Class.forName("javax.management.MBeanServerConnection").getMethods() if m.getName() == "invoke")
        words = gateway.new_array(jvm.java.lang.Object, 4)
        words[0], words[1] = jvm.javax.management.ObjectName("com.sun.management:type=DiagnosticCommand"), "systemTrimNativeHeap"
        call.invoke(beans, words)
    except Py4JError:  # a JVM without that command keeps the memory
        return False
    return True


def cut(df: DataFrame, name: str) -> DataFrame:
    """Write ``df`` as Parquet in the shared folder and read it back, so that its plan starts there."""
    spark = df.sparkSession
    path = scratch_path(spark, name)
    df.write.parquet(path)
    if time.monotonic() - _trimmed[0] > TRIM_S:
        trim(spark)
        _trimmed[0] = time.monotonic()
    out = spark.read.schema(df.schema).parquet(path)
    out._rr_path = path
    return out


@contextlib.contextmanager
def shuffles_deleted(spark: SparkSession):
    """Spark deletes the shuffles behind a table written meanwhile as soon as it is written."""
    key = "spark.sql.classic.shuffleDependency.fileCleanup.enabled"
    before = spark.conf.get(key)
    spark.conf.set(key, "true")
    try:
        yield
    finally:
        spark.conf.set(key, before)


def release(*frames: DataFrame | None) -> None:
    """Delete the tables that :func:`cut` wrote for these frames; nothing may read them afterwards."""
    for df in frames:
        path = getattr(df, "_rr_path", None)
        if path:
            fs, p = _fs(df.sparkSession, path)
            fs.delete(p, True)
