"""The folder that driver and executors share, and tables written to it."""

from __future__ import annotations

import atexit
import contextlib
import gc
import tempfile
import uuid

from py4j.protocol import Py4JError
from pyspark.sql import DataFrame, SparkSession

_RUN = f"coverspark-{uuid.uuid4().hex}"


#: files up to this size are small however well they are compressed
_SMALL = 256 << 10


def few_broadcasts(spark: SparkSession) -> None:
    """Joins without a hint are broadcast for files of at most 256 KB.  Spark takes the
    bytes of compressed files for the size of their rows, so at its own 10 MB the
    driver collects tables of millions of rows.  A lower threshold stays as it is."""
    if spark._jsparkSession.sessionState().conf().autoBroadcastJoinThreshold() > _SMALL:
        spark.conf.set("spark.sql.autoBroadcastJoinThreshold", str(_SMALL))


def shared_dir(spark: SparkSession) -> str:
    """``spark.checkpoint.dir``.  Where it is unset: a temporary folder for a
    session in one process, a folder of the warehouse, which is shared, for a cluster."""
    base = spark.conf.get("spark.checkpoint.dir", None) or spark.sparkContext.getConf().get("spark.checkpoint.dir")
    if base:
        return base.rstrip("/")
    if spark.sparkContext.getCheckpointDir() is None:
        alone = spark.sparkContext.master.startswith("local") and not spark.sparkContext.master.startswith("local-cluster")
        own = tempfile.mkdtemp(prefix="coverspark-") if alone else f"{spark.conf.get('spark.sql.warehouse.dir').rstrip('/')}/_checkpoints"
        spark.sparkContext.setCheckpointDir(own)
    return spark.sparkContext.getCheckpointDir().rstrip("/")


def shared_path(spark: SparkSession, label: str) -> str:
    """A new folder of this run; the run's folders go when the driver ends."""
    root = f"{shared_dir(spark)}/{_RUN}"
    if root not in _roots:
        _roots.add(root)
        atexit.register(_dropped, spark, root)
    return f"{root}/{label}-{uuid.uuid4().hex}"


_roots: set[str] = set()


def _dropped(spark: SparkSession, root: str) -> None:
    with contextlib.suppress(Exception):  # the session may be gone already
        path = spark._jvm.org.apache.hadoop.fs.Path(root)
        path.getFileSystem(spark._jsc.hadoopConfiguration()).delete(path, True)


def written(df: DataFrame, label: str, sort: list[str] | None = None) -> DataFrame:
    """The rows of ``df`` written as Parquet and read back: lineage ends here."""
    path = shared_path(df.sparkSession, label)
    (df.sortWithinPartitions(*sort) if sort else df).write.parquet(path)
    return df.sparkSession.read.schema(df.schema).parquet(path)


def table_bytes(df: DataFrame) -> int:
    """Bytes of the files behind a table made by :func:`written`."""
    spark, total = df.sparkSession, 0
    for f in df.inputFiles():
        p = spark._jvm.org.apache.hadoop.fs.Path(f)
        total += p.getFileSystem(spark._jsc.hadoopConfiguration()).getFileStatus(p).getLen()
    return total


def trimmed(spark: SparkSession) -> bool:
    """Gives the free native memory of the driver's Java machine back to the
    system: the hundreds of threads of many small jobs leave it in as many
    places.  False where the machine has no command for it."""
    jvm = spark._jvm
    try:
        server = jvm.java.lang.Class.forName("javax.management.MBeanServer")  # the class behind it is not open to calls
        invoke = next(m for m in server.getMethods() if m.getName() == "invoke")
        args = spark.sparkContext._gateway.new_array(jvm.Object, 4)
        args[0], args[1] = jvm.javax.management.ObjectName("com.sun.management:type=DiagnosticCommand"), "systemTrimNativeHeap"
        invoke.invoke(jvm.java.lang.management.ManagementFactory.getPlatformMBeanServer(), args)
    except Py4JError:
        return False
    return True


def collected(spark: SparkSession) -> None:
    """Lets the driver's collectors run between jobs of one query that share nothing:
    what the earlier ones left (plans, broadcasts, generated classes, shuffle files) is not held through the later ones."""
    gc.collect()
    spark._jvm.System.gc()
    trimmed(spark)
