"""Tables written to the folder that the whole cluster shares.

Iterative jobs cut their lineage here rather than with ``localCheckpoint``: a written table survives
the loss of any executor.  The folder is the one named by ``spark.checkpoint.dir``; only a local
session without that setting gets a folder of its own.
"""

from __future__ import annotations

import atexit
import shutil
import tempfile
import uuid

from py4j.protocol import Py4JError
from pyspark.sql import DataFrame, SparkSession


def shared_root(spark: SparkSession) -> str:
    """Folder that the driver and all executors can reach."""
    context = spark.sparkContext
    named = context.getConf().get("spark.checkpoint.dir") or spark.conf.get("spark.checkpoint.dir", None)
    if named:
        return named.rstrip("/")
    current = context._jsc.sc().getCheckpointDir()
    if current.isDefined():
        return current.get().rstrip("/")
    if not context.master.startswith("local"):
        raise RuntimeError("set spark.checkpoint.dir to a folder that every executor can reach")
    own = tempfile.mkdtemp(prefix="streamwalk-")
    atexit.register(shutil.rmtree, own, ignore_errors=True)
    context.setCheckpointDir(f"file://{own}")
    return context._jsc.sc().getCheckpointDir().get().rstrip("/")


#: Part of the heap's limit from which a driver that runs no tasks collects its garbage between two tables.
HEAP_SHARE = 0.5


def give_back(spark: SparkSession) -> bool:
    """Let the driver's JVM return heap to the system, if it holds more than ``HEAP_SHARE`` of its limit.

    Jobs of many small rounds leave plans, broadcasts and generated classes behind.  Left alone the heap
    grows to its limit though little of it lives, on top of what threads and classes take.
    """
    jvm = spark.sparkContext._jvm
    heap = jvm.java.lang.Runtime.getRuntime()
    if heap.totalMemory() <= HEAP_SHARE * heap.maxMemory():
        return False
    jvm.java.lang.System.gc()
    trim_native(spark)
    return True


def trim_native(spark: SparkSession) -> bool:
    """Let the JVM's allocator return freed memory too (compilers leave much); False where a JVM has no such command."""
    context = spark.sparkContext
    jvm, array = context._jvm, context._gateway.new_array
    find = jvm.java.lang.Class.forName
    try:  # by the interface, as the server's own class is not open to py4j
        kinds, given = array(jvm.java.lang.Class, 4), array(jvm.java.lang.Object, 4)
        for i, kind in enumerate(("javax.management.ObjectName", "java.lang.String", "[Ljava.lang.Object;", "[Ljava.lang.String;")):
            kinds[i] = find(kind)
        given[0], given[1] = jvm.javax.management.ObjectName("com.sun.management:type=DiagnosticCommand"), "systemTrimNativeHeap"
        find("javax.management.MBeanServer").getMethod("invoke", kinds).invoke(jvm.java.lang.management.ManagementFactory.getPlatformMBeanServer(), given)
    except Py4JError:
        return False
    return True


class Scratch:
    """A private folder under the shared root; tables in it are written once and then read many times."""

    def __init__(self, spark: SparkSession, label: str):
        self.spark = spark
        self.path = f"{shared_root(spark)}/{label}-{uuid.uuid4().hex}"
        self._made = 0
        master = spark.sparkContext.master
        self.lean = not (master == "local" or master.startswith("local["))  # else tasks run in the driver's heap

    def folder(self, name: str) -> str:
        """Path of an (existing) folder for files that executors write themselves."""
        path = f"{self.path}/{name}"
        target = self._hadoop(path)
        target.getFileSystem(self._configuration()).mkdirs(target)
        return path

    def save(self, df: DataFrame, name: str, few: bool = False) -> DataFrame:
        """Write ``df`` and return the written table, whose plan is a plain scan.

        ``few`` is for tables that are small beside the data (manifests, models, links): as many files
        as the cluster has cores, where each shuffle partition would else leave one.
        """
        self._made += 1
        if few:
            df = df.coalesce(max(1, self.spark.sparkContext.defaultParallelism))
        path = f"{self.path}/{name}-{self._made}"
        df.write.parquet(path)
        if self.lean:
            give_back(self.spark)
        kept = self.spark.read.schema(df.schema).parquet(path)
        kept._scratch_path = path
        return kept

    def drop(self, df: DataFrame) -> None:
        """Remove a table that nothing reads any more."""
        path = getattr(df, "_scratch_path", None)
        if path:
            self._delete(path)

    def cleanup(self) -> None:
        self._delete(self.path)

    def _hadoop(self, path: str):
        return self.spark.sparkContext._jvm.org.apache.hadoop.fs.Path(path)

    def _configuration(self):
        return self.spark.sparkContext._jsc.hadoopConfiguration()

    def _delete(self, path: str) -> None:
        target = self._hadoop(path)
        target.getFileSystem(self._configuration()).delete(target, True)
