"""What touches the session: shared folders, written intermediate tables, SQL views."""

from __future__ import annotations

import os
import shutil
import tempfile
import uuid

from pyspark.sql import DataFrame, SparkSession


#: shuffle files of an execution go when it ends
_CLEANUP = "spark.sql.classic.shuffleDependency.fileCleanup.enabled"


def shared_dir(spark: SparkSession) -> str:
    """A fresh path below ``spark.checkpoint.dir``, which the driver and all executors share.

    Where the session doesn't name one: the warehouse on a cluster, and a temporary folder if all runs in one process.
    """
    base = spark.sparkContext.getConf().get("spark.checkpoint.dir")
    if not base:
        alone = spark.sparkContext.master.split("[")[0] == "local"
        base = "file://" + tempfile.mkdtemp(prefix="graphkw-") if alone else spark.conf.get("spark.sql.warehouse.dir")
    return f"{base.rstrip('/')}/graphkw-{uuid.uuid4().hex}"


def materialise(df: DataFrame, path: str | None = None, **options: str) -> DataFrame:
    """Write to the shared folder and read back, so that loops don't grow their plans and lost executors cost little.

    The write's own shuffle files are removed once it is done, as nothing reads them again.
    """
    spark = df.sparkSession
    path = path or shared_dir(spark)
    before = spark.conf.get(_CLEANUP, "false")
    spark.conf.set(_CLEANUP, "true")
    try:
        df.write.options(**({"compression": "zstd"} | options)).parquet(path)
    finally:
        spark.conf.set(_CLEANUP, before)
    stored = spark.read.schema(df.schema).parquet(path)
    stored.stored_at = path
    _written.add(path)
    return stored


#: folders that ``materialise`` has written and that haven't been discarded
_written: set[str] = set()


def discard(*tables: DataFrame) -> None:
    """Delete what ``materialise`` has written, once nothing reads it any more."""
    for df in tables:
        remove(df.sparkSession, df.stored_at)


def written() -> frozenset[str]:
    """The folders of written tables that still exist."""
    return frozenset(_written)


def discard_unread(df: DataFrame, folders: frozenset[str] | set[str]) -> None:
    """Delete those of the folders that ``df`` doesn't read."""
    leaves, used = df._jdf.queryExecution().analyzed().collectLeaves(), set()
    for k in range(leaves.size()):
        leaf = leaves.apply(k)
        if leaf.getClass().getSimpleName() == "LogicalRelation" and leaf.relation().getClass().getSimpleName() == "HadoopFsRelation":
            roots = leaf.relation().location().rootPaths()
            used |= {roots.apply(i).getName() for i in range(roots.size())}
    for path in folders:
        if path.rsplit("/", 1)[-1] not in used:
            remove(df.sparkSession, path)


def remove(spark: SparkSession, path: str) -> None:
    """Delete a folder of the shared file system (through Hadoop, so that any store works)."""
    jvm = spark.sparkContext._jvm
    p = jvm.org.apache.hadoop.fs.Path(path)
    p.getFileSystem(spark.sparkContext._jsc.hadoopConfiguration()).delete(p, True)
    _written.discard(path)


def ship(spark: SparkSession) -> None:
    """Send this package to the Python workers, once an application, where their path doesn't have it anyway."""
    root = os.path.dirname(os.path.dirname(os.path.abspath(__file__)))
    app = spark.sparkContext.applicationId
    if app in _shipped or root in os.environ.get("PYTHONPATH", "").split(os.pathsep) or os.getcwd() == root:
        return
    spark.sparkContext.addPyFile(shutil.make_archive(os.path.join(tempfile.mkdtemp(prefix="graphkw-"), "graphkw"), "zip", root, "graphkw"))
    _shipped.add(app)


_shipped: set[str] = set()


def register(spark: SparkSession, tables: dict[str, DataFrame], prefix: str = "kw_") -> None:
    """Make index tables reachable from SQL."""
    for name, df in tables.items():
        df.createOrReplaceTempView(prefix + name)
