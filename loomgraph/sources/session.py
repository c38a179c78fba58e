"""Session helpers: durable scratch folder, code shipping, configuration presets."""

from __future__ import annotations

import gc
import os
import tempfile
import uuid
import zipfile

from pyspark.sql import DataFrame, SparkSession

_SHIPPED = "loomgraph.shipped"


def scratch_root(spark: SparkSession) -> str:
    """The shared folder for checkpoints and intermediate tables.

    On a cluster the folder is named by ``spark.checkpoint.dir``; a cluster that names none
    is an error, as its machines don't share their own folders. Only where driver and
    executors are one process (tests, a laptop) one is chosen here.
    """
    named = spark.conf.get("spark.checkpoint.dir", None)
    context = spark.sparkContext
    if not named:
        named = context._jsc.sc().getCheckpointDir()
        named = named.get() if named.isDefined() else None
    if not named and not context.master.startswith("local[") and context.master != "local":
        raise RuntimeError("set spark.checkpoint.dir to a folder that the cluster shares")
    if not named:
        named = "file:///tmp/checkpoints/loomgraph-" + uuid.uuid4().hex
    if not context._jsc.sc().getCheckpointDir().isDefined():
        context.setCheckpointDir(named)
    return named


def durable(df: DataFrame) -> DataFrame:
    """Cut the lineage by a reliable checkpoint in the shared folder (eager)."""
    scratch_root(df.sparkSession)
    return df.checkpoint(eager=True)


def sweep(spark: SparkSession) -> None:
    """Let the shuffle files and checkpoints go that nothing refers to any longer. Spark drops
    them as the driver collects its garbage, which a large heap may not do for long."""
    gc.collect()
    spark._jvm.System.gc()


def stored(df: DataFrame, tag: str) -> DataFrame:
    """Write ``df`` as a Parquet table in the shared folder and read it back."""
    spark = df.sparkSession
    path = f"{scratch_root(spark).rstrip('/')}/{tag}-{uuid.uuid4().hex}"
    df.write.parquet(path)
    _STORED.setdefault(spark.sparkContext.applicationId, []).append(path)
    return spark.read.schema(df.schema).parquet(path)


#: Tables in the shared folder, by application.
_STORED: dict[str, list[str]] = {}


def forget(spark: SparkSession) -> int:
    """Delete all tables that ``stored`` wrote for this application, and tell how many. To be
    called when no result that reads them is needed any longer. Checkpoints go by Spark's own
    cleaner (``spark.cleaner.referenceTracking.cleanCheckpoints``)."""
    paths = _STORED.pop(spark.sparkContext.applicationId, [])
    jvm = spark._jvm
    for path in paths:
        at = jvm.org.apache.hadoop.fs.Path(path)
        at.getFileSystem(spark._jsc.hadoopConfiguration()).delete(at, True)
    return len(paths)


def ship(spark: SparkSession) -> SparkSession:
    """Make this package importable in the Python workers of every executor.

    Adds a zip of the package to the context once; a no-op afterwards.
    """
    context = spark.sparkContext
    if getattr(context, "_loomgraph_shipped", None) == context.applicationId:
        return spark
    root = os.path.dirname(os.path.dirname(os.path.abspath(__file__)))
    if root.endswith(".zip") or not os.path.isdir(root):
        return spark
    target = os.path.join(tempfile.mkdtemp(prefix="loomgraph-"), "loomgraph_pkg.zip")
    with zipfile.ZipFile(target, "w") as archive:
        for folder, _, names in os.walk(root):
            for name in sorted(names):
                if name.endswith(".py"):
                    full = os.path.join(folder, name)
                    archive.write(full, os.path.join("loomgraph", os.path.relpath(full, root)))
    context.addPyFile(target)
    context._loomgraph_shipped = context.applicationId
    return spark
