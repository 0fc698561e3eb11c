"""Facts about the running session that every part of the library needs."""

from __future__ import annotations

import tempfile
import uuid
import zipfile
from pathlib import Path

from py4j.protocol import Py4JJavaError
from pyspark.sql import DataFrame, SparkSession


def shared_dir(spark: SparkSession) -> str:
    """The folder that driver and executors share (``spark.checkpoint.dir``).

    Only a local session without that setting (tests, a laptop) gets a temporary one: on a cluster a folder
    of one machine would lose tables.
    """
    sc = spark.sparkContext
    found = sc.getConf().get("spark.checkpoint.dir") or sc.getCheckpointDir()
    if not found and not sc.master.startswith("local"):
        raise ValueError("set spark.checkpoint.dir to a folder that the driver and all executors share")
    if not found:
        found = f"file://{tempfile.mkdtemp(prefix='fusekit-')}"
    if sc.getCheckpointDir() is None:
        sc.setCheckpointDir(found)
    return found


def scratch_path(spark: SparkSession, name: str) -> str:
    return f"{shared_dir(spark).rstrip('/')}/fusekit/{name}-{uuid.uuid4().hex}"


def trim(spark: SparkSession) -> bool:
    """Hand memory that the driver's JVM has freed outside its heap back to the system, where the JVM knows how.

    Compiled plans and many short-lived threads leave hundreds of MB in the C library's arenas, which grow with
    the number of steps, not of rows.
    """
    lang, gateway = spark._jvm.java.lang, spark.sparkContext._gateway

    def array(kind, *values):
        out = gateway.new_array(kind, len(values))
        for i, value in enumerate(values):
            out[i] = value
        return out

    server = lang.management.ManagementFactory.getPlatformMBeanServer()
    commands = spark._jvm.javax.management.ObjectName("com.sun.management:type=DiagnosticCommand")
    names = ("javax.management.ObjectName", "java.lang.String", "[Ljava.lang.Object;", "[Ljava.lang.String;")
    try:  # by the interface, as the server's own class is hidden
        invoke = lang.Class.forName("javax.management.MBeanServer").getMethod("invoke", array(lang.Class, *map(lang.Class.forName, names)))
        invoke.invoke(server, array(lang.Object, commands, "systemTrimNativeHeap", None, None))
    except Py4JJavaError:  # JVMs and C libraries that have no such command
        return False
    return True


def written(df: DataFrame, name: str) -> DataFrame:
    """Cut the lineage of ``df`` through a Parquet table in the shared folder and read it back.

    Shuffles of earlier steps that nothing refers to any more are removed from the executors' disks first, and
    what the driver has freed goes back to the system.
    """
    spark = df.sparkSession
    spark._jvm.System.gc()
    trim(spark)
    path = scratch_path(spark, name)
    df.write.parquet(path)
    out = spark.read.schema(df.schema).parquet(path)
    out._fusekit_path = path
    return out


def forget(*tables: DataFrame) -> None:
    """Delete tables that `written` made, once all that was computed from them is written itself."""
    for df in tables:
        path = df.sparkSession._jvm.org.apache.hadoop.fs.Path(df._fusekit_path)
        path.getFileSystem(df.sparkSession.sparkContext._jsc.hadoopConfiguration()).delete(path, True)


def forget_path(spark: SparkSession, path: str) -> None:
    """Delete a scratch folder that tasks wrote to."""
    folder = spark._jvm.org.apache.hadoop.fs.Path(path)
    folder.getFileSystem(spark.sparkContext._jsc.hadoopConfiguration()).delete(folder, True)


def table(spark: SparkSession, sf_dir: str, name: str) -> DataFrame:
    return spark.read.parquet(f"{sf_dir}/{name}.parquet")


def shuffle_partitions(spark: SparkSession) -> int:
    return int(spark.conf.get("spark.sql.shuffle.partitions"))


def ship(spark: SparkSession) -> None:
    """Make this package importable on the executors, once for each Spark context."""
    sc = spark.sparkContext
    if getattr(sc, "_fusekit_shipped", False):
        return
    root = Path(__file__).resolve().parent
    archive = Path(tempfile.mkdtemp(prefix="fusekit-code-")) / "fusekit_code.zip"
    with zipfile.ZipFile(archive, "w") as z:
        for path in sorted(root.rglob("*.py")):
            z.write(path, path.relative_to(root.parent))
    sc.addPyFile(str(archive))
    sc._fusekit_shipped = True
