"""What a session needs before it runs the library's Python code on executors."""

from __future__ import annotations

import atexit
import shutil
import tempfile
import uuid
import zipfile
from collections.abc import Iterator
from contextlib import contextmanager
from pathlib import Path

from py4j.protocol import Py4JJavaError
from pyspark.sql import DataFrame, SparkSession

_shipped: set[str] = set()
_written: list[list[DataFrame]] = []


def ship(spark: SparkSession) -> None:
    """Give executors this package, once for each application, so that they need no copy of the repository."""
    sc = spark.sparkContext
    if sc.applicationId in _shipped:
        return
    here = Path(__file__).resolve().parent
    folder = tempfile.mkdtemp(prefix="delaywatch-code-")
    atexit.register(shutil.rmtree, folder, ignore_errors=True)  # the driver serves it until then
    with zipfile.ZipFile(f"{folder}/{here.name}.zip", "w") as z:
        for p in sorted(here.rglob("*.py")):
            z.write(p, f"{here.name}/{p.relative_to(here)}")
    sc.addPyFile(f"{folder}/{here.name}.zip")
    _shipped.add(sc.applicationId)


def shared_dir(spark: SparkSession) -> str:
    """spark.checkpoint.dir as the session has it; on one machine, where it is unset, a temporary folder."""
    found = spark.conf.get("spark.checkpoint.dir", None) or spark.conf.get("delaywatch.shared.dir", None)
    if not found:
        if not spark.sparkContext.master.startswith("local"):
            raise ValueError("set spark.checkpoint.dir to a folder that all executors share")
        found = "file://" + tempfile.mkdtemp(prefix="delaywatch-")
        spark.conf.set("delaywatch.shared.dir", found)
    return found.rstrip("/")


def new_path(spark: SparkSession, tag: str) -> str:
    """A path in the shared folder that is removed when the driver's JVM ends."""
    path = f"{shared_dir(spark)}/{tag}-{uuid.uuid4().hex}"
    p = spark.sparkContext._jvm.org.apache.hadoop.fs.Path(path)
    p.getFileSystem(spark.sparkContext._jsc.hadoopConfiguration()).deleteOnExit(p)
    return path


def trim(spark: SparkSession) -> bool:
    """Make the driver's JVM give back native memory that it has freed: its C library keeps what compiling generated code
    took, which adds up over many plans. Whether the JVM can: only those with glibc, from 17.0.9 on."""
    sc = spark.sparkContext
    jvm = sc._jvm
    java = jvm.java.lang
    given = [jvm.javax.management.ObjectName("com.sun.management:type=DiagnosticCommand"), "systemTrimNativeHeap", None, None]
    args = sc._gateway.new_array(java.Object, len(given))
    for i, x in enumerate(given):
        args[i] = x
    # By the interface: the bean's own class isn't open to callers.
    invoke = next(m for m in java.Class.forName("javax.management.MBeanServer").getMethods() if m.getName() == "invoke")
    try:
        invoke.invoke(java.management.ManagementFactory.getPlatformMBeanServer(), args)
    except Py4JJavaError:
        return False
    return True


def materialize(df: DataFrame, tag: str) -> DataFrame:
    """Cut lineage: write to the shared folder and read back; lost executors don't lose it."""
    path = new_path(df.sparkSession, tag)
    df.write.parquet(path)
    trim(df.sparkSession)
    out = df.sparkSession.read.schema(df.schema).parquet(path)
    out.stored_at = path
    if _written:
        _written[-1].append(out)
    return out


@contextmanager
def scratch() -> Iterator[list[DataFrame]]:
    """What materialize() writes inside is deleted at the end, but for what the caller takes off the list."""
    made: list[DataFrame] = []
    _written.append(made)
    try:
        yield made
    finally:
        _written.remove(made)
        discard(*made)


def discard(*tables: DataFrame) -> None:
    """Delete what materialize() wrote, once nothing that is still to run reads it."""
    for df in tables:
        spark = df.sparkSession
        p = spark.sparkContext._jvm.org.apache.hadoop.fs.Path(df.stored_at)
        p.getFileSystem(spark.sparkContext._jsc.hadoopConfiguration()).delete(p, True)
