"""Written tables in the cluster's shared folder, to cut lineage between rounds."""

from __future__ import annotations

import atexit
import uuid

from py4j.protocol import Py4JError
from pyspark.sql import DataFrame, SparkSession


def shared_folder(spark: SparkSession) -> str:
    """The folder that the session names in spark.checkpoint.dir.

    Where it is unset, a folder under the warehouse on one machine (local masters, as in tests); on a cluster that is
    an error, since a folder nobody named may lie on one machine's disk.
    """
    if base := spark.conf.get("spark.checkpoint.dir", None):
        return base.rstrip("/")
    if not spark.sparkContext.master.startswith("local"):
        raise ValueError("set spark.checkpoint.dir to a folder that all executors share")
    return spark.conf.get("spark.sql.warehouse.dir").rstrip("/") + "/_scratch"


def delete(spark: SparkSession, path: str) -> None:
    target = spark.sparkContext._jvm.org.apache.hadoop.fs.Path(path)
    target.getFileSystem(spark.sparkContext._jsc.hadoopConfiguration()).delete(target, True)


def trim(spark: SparkSession) -> bool:
    """Gives native memory that the driver's JVM has freed back to the machine; whether the JVM could.

    Its compilers take hundreds of megabytes by turns in many threads, and the C library keeps what each of them frees. A
    job of many plans grows by that, far beyond its heap.
    """
    jvm, gateway = spark.sparkContext._jvm, spark.sparkContext._gateway
    try:
        connection = jvm.java.lang.Class.forName("javax.management.MBeanServerConnection")
        invoke = next(m for m in connection.getMethods() if m.getName() == "invoke")
        of = gateway.new_array(jvm.java.lang.Object, 4)
        of[0], of[1] = jvm.javax.management.ObjectName("com.sun.management:type=DiagnosticCommand"), "systemTrimNativeHeap"
        of[2], of[3] = gateway.new_array(jvm.java.lang.Object, 0), gateway.new_array(jvm.java.lang.String, 0)
        invoke.invoke(jvm.java.lang.management.ManagementFactory.getPlatformMBeanServer(), of)
    except (Py4JError, TypeError):  # another JVM or C library
        return False
    return True


class Scratch:
    """Tables under the shared folder: a lost executor costs a re-read, not a re-run of all rounds before.

    Results may read them, so they stay until close() or the end of the driver's program.
    """

    def __init__(self, spark: SparkSession, what: str, folder: str | None = None):
        self.spark = spark
        self.root = f"{folder or shared_folder(spark)}/{what}-{uuid.uuid4().hex[:12]}"
        self.n = 0
        atexit.register(self._at_exit)

    def save(self, df: DataFrame) -> DataFrame:
        """Write once, read back."""
        self.n += 1
        path = f"{self.root}/t{self.n}"
        df.write.parquet(path)
        trim(self.spark)
        out = self.spark.read.schema(df.schema).parquet(path)
        out._scratch_path = path
        return out

    def drop(self, df: DataFrame) -> None:
        """Delete one table that no plan reads any more."""
        delete(self.spark, df._scratch_path)

    def close(self) -> None:
        """Delete all tables."""
        atexit.unregister(self._at_exit)
        delete(self.spark, self.root)

    def _at_exit(self) -> None:
        if self.spark.sparkContext._jsc is not None:
            delete(self.spark, self.root)
