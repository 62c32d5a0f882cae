"""Shared folders, lineage cuts and code shipping for a session that somebody else has started."""

from __future__ import annotations

import atexit
import os
import shutil
import tempfile
import uuid
import weakref
import zipfile
from pathlib import Path

from pyspark.sql import DataFrame, SparkSession

_PACKAGE = Path(__file__).resolve().parent
_own_dirs: dict[str, str] = {}
_shipped: weakref.WeakSet = weakref.WeakSet()


def scratch_root(spark: SparkSession) -> str:
    """The shared folder for intermediate tables: ``spark.checkpoint.dir`` of the session.

    Only where the setting is missing is a folder made here: a temporary one in local mode (tests), one
    beside the warehouse, which a cluster shares, otherwise.
    """
    set_by_cluster = spark.conf.get("spark.checkpoint.dir", None)
    if set_by_cluster:
        return set_by_cluster.rstrip("/")
    app = spark.sparkContext.applicationId
    if app not in _own_dirs:
        if spark.sparkContext.master.startswith("local["):
            made = tempfile.mkdtemp(prefix="deltalink-")
            atexit.register(shutil.rmtree, made, True)
            _own_dirs[app] = "file://" + made
        else:
            _own_dirs[app] = spark.conf.get("spark.sql.warehouse.dir").rstrip("/") + "/_scratch"
    return _own_dirs[app]


def fresh_path(spark: SparkSession, name: str) -> str:
    return f"{scratch_root(spark)}/{name}-{uuid.uuid4().hex}"


def cut(df: DataFrame, name: str = "cut", compression: str | None = None) -> DataFrame:
    """Write ``df`` to the shared folder and read it back: a lineage cut that outlives lost executors."""
    path = fresh_path(df.sparkSession, name)
    (df.write if compression is None else df.write.option("compression", compression)).parquet(path)
    out = df.sparkSession.read.schema(df.schema).parquet(path)
    out._scratch_path = path
    return out


def cut_bucketed(df: DataFrame, key: str, name: str = "cut", buckets: int | None = None) -> DataFrame:
    """A lineage cut in a table that is bucketed and sorted by ``key``: later joins and groups on it need no exchange."""
    spark = df.sparkSession
    buckets = buckets or shuffle_width(spark)
    path, table = fresh_path(spark, name), f"cut_{uuid.uuid4().hex}"
    (
        df.repartition(buckets, key)
        .sortWithinPartitions(key)
        .write.bucketBy(buckets, key)
        .sortBy(key)
        .option("path", path)
        .option("compression", "zstd")
        .saveAsTable(table)
    )
    out = spark.table(table)
    out._scratch_path, out._scratch_table = path, table
    return out


def discard(df: DataFrame) -> None:
    """Delete the files behind a table made by :func:`cut` or :func:`cut_bucketed`, once nothing will read it again."""
    path = getattr(df, "_scratch_path", None)
    if path is None:
        return
    table = getattr(df, "_scratch_table", None)
    if table is not None:
        df.sparkSession.sql(f"DROP TABLE IF EXISTS {table}")
    jvm = df.sparkSession.sparkContext._jvm
    where = jvm.org.apache.hadoop.fs.Path(path)
    where.getFileSystem(df.sparkSession.sparkContext._jsc.hadoopConfiguration()).delete(where, True)


def release(spark: SparkSession) -> None:
    """Let Spark delete the shuffle files of plans that nothing refers to any more.

    Its cleaner acts on what the driver's collector has found to be garbage, which may otherwise take until long
    after a sequence of large jobs.
    """
    spark.sparkContext._jvm.System.gc()


def ship(spark: SparkSession) -> None:
    """Make this package importable in Python workers, whatever folder the driver was started in."""
    context = spark.sparkContext
    if context in _shipped:
        return
    folder = tempfile.mkdtemp(prefix="deltalink-ship-")
    atexit.register(shutil.rmtree, folder, True)
    archive = os.path.join(folder, "deltalink_code.zip")
    with zipfile.ZipFile(archive, "w", zipfile.ZIP_DEFLATED) as z:
        for source in sorted(_PACKAGE.rglob("*.py")):
            z.write(source, str(source.relative_to(_PACKAGE.parent)))
    context.addPyFile(archive)
    _shipped.add(context)


def shuffle_width(spark: SparkSession) -> int:
    return int(spark.conf.get("spark.sql.shuffle.partitions"))
