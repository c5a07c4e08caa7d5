"""Session helpers: shared storage for cut lineage, and the one setting the superstep plans rely on."""

from __future__ import annotations

import re
import uuid

from py4j.protocol import Py4JError
from pyspark.sql import DataFrame, SparkSession

#: Lets the cube source take filters.
PUSHDOWN = "spark.sql.python.filterPushdown.enabled"
#: Lets a join on (strip, vertex) use edges that are partitioned by the strip alone, so edges never move.
COPARTITION = "spark.sql.requireAllClusterKeysForCoPartition"


def tune(spark: SparkSession) -> SparkSession:
    """Runtime SQL settings only; nothing that is fixed when a session starts."""
    spark.conf.set(COPARTITION, "false")
    spark.conf.set(PUSHDOWN, "true")
    return spark


def shared_dir(spark: SparkSession) -> str:
    """The folder all executors share, spark.checkpoint.dir. Where it is unset, one of our own in a single JVM, and an error on a cluster."""
    found = spark.conf.get("spark.checkpoint.dir", None)
    if not found:
        where = spark.sparkContext._jsc.sc().getCheckpointDir()
        if where.isDefined():
            found = where.get().rsplit("/", 1)[0]
        elif re.fullmatch(r"local(\[[^,\]]*(,[^\]]*)?\])?", spark.sparkContext.master):
            found = "file:///tmp/latticegraph-checkpoints"
        else:
            raise ValueError("spark.checkpoint.dir must name a folder that the driver and all executors share")
    return found.rstrip("/")


def fresh_path(spark: SparkSession, kind: str) -> str:
    return f"{shared_dir(spark)}/{kind}-{uuid.uuid4().hex}"


def qualified(spark: SparkSession, path: str) -> str:
    """``path`` with its file system, as readers outside Spark want it."""
    where = spark._jvm.org.apache.hadoop.fs.Path(path)
    found = where.getFileSystem(spark.sparkContext._jsc.hadoopConfiguration()).makeQualified(where).toString()
    return re.sub(r"^file:/+", "file:///", found)


def reliable(df: DataFrame) -> DataFrame:
    """``df`` in the shared checkpoint folder, lineage cut, its partitioning kept."""
    sc = df.sparkSession.sparkContext
    if not sc._jsc.sc().getCheckpointDir().isDefined():
        sc.setCheckpointDir(shared_dir(df.sparkSession))
    return df.checkpoint()


def compact(df: DataFrame) -> DataFrame:
    """``df`` as compressed Parquet in the shared folder: far smaller than ``reliable``, but without its partitioning."""
    path = fresh_path(df.sparkSession, "compact")
    df.write.parquet(path)
    return df.sparkSession.read.schema(df.schema).parquet(path)


def give_back(spark: SparkSession) -> str | None:
    """The driver's JVM returns native memory that it has freed, such as its compiler's, to the system, and says how much. None where it cannot (Java before 17.0.9, not Linux).

    The allocator keeps what was freed otherwise: over 200 MB beside the heap after some hundred plans.
    """
    jvm, array = spark._jvm, spark.sparkContext._gateway.new_array
    try:
        # by the public interface: the class behind it is closed to reflection
        invoke = next(m for m in jvm.java.lang.Class.forName("javax.management.MBeanServerConnection").getMethods() if m.getName() == "invoke")
        args = array(jvm.java.lang.Object, 4)
        args[0], args[1] = jvm.javax.management.ObjectName("com.sun.management:type=DiagnosticCommand"), "systemTrimNativeHeap"
        args[2], args[3] = array(jvm.java.lang.Object, 0), array(jvm.java.lang.String, 0)
        return invoke.invoke(jvm.java.lang.management.ManagementFactory.getPlatformMBeanServer(), args)
    except Py4JError:
        return None


def bucketed(df: DataFrame, key: str, parts: int, order: list[str]) -> DataFrame:
    """``df``, partitioned by ``key`` into ``parts``, as a bucketed Parquet table in the shared folder.

    Spark knows the table's partitioning, reads only the columns it needs, and plans
    of many steps do not copy it; lost executors read it again.
    """
    name = f"latticegraph_{uuid.uuid4().hex}"
    df.write.bucketBy(parts, key).sortBy(*order).option("path", fresh_path(df.sparkSession, "bucketed")).saveAsTable(name)
    return df.sparkSession.table(name)
