"""Intermediate tables in the folder that driver and executors share."""

from __future__ import annotations

import atexit
import os
import shutil
import tempfile
import uuid

from pyspark import StorageLevel
from pyspark.sql import Column, DataFrame, SparkSession, Window
from pyspark.sql import functions as F

_REPO = os.path.dirname(os.path.dirname(os.path.dirname(os.path.abspath(__file__))))
_local: dict[str, str] = {}
_roots: dict[str, str] = {}
_shipped: set[str] = set()
#: Results of up to so many rows are held on the driver instead of being written.
DRIVER_ROWS = 20_000


def shared_dir(spark: SparkSession) -> str:
    """spark.checkpoint.dir of the session; in local mode without it a temporary folder."""
    path = spark.conf.get("spark.checkpoint.dir", None) or spark.sparkContext.getConf().get("spark.checkpoint.dir")
    if path:
        return path.rstrip("/")
    if not spark.sparkContext.master.startswith("local") or spark.sparkContext.master.startswith("local-cluster"):
        raise ValueError("set spark.checkpoint.dir to a folder that driver and executors share")
    app = spark.sparkContext.applicationId
    if app not in _local:
        _local[app] = tempfile.mkdtemp(prefix="contrastry-")
        atexit.register(shutil.rmtree, _local[app], ignore_errors=True)
    return f"file://{_local[app]}"


def _root(spark: SparkSession) -> str:
    """This application's own folder under the shared one; the store's file system removes it when the driver's JVM ends."""
    app = spark.sparkContext.applicationId
    base = shared_dir(spark)
    if _roots.get(app, "").startswith(base):
        return _roots[app]
    root = f"{base}/contrastry-{app}"
    path = spark._jvm.org.apache.hadoop.fs.Path(root)
    store = path.getFileSystem(spark._jsc.hadoopConfiguration())
    store.mkdirs(path)
    store.deleteOnExit(path)
    _roots[app] = root
    return root


def new_folder(spark: SparkSession, label: str) -> str:
    """A new folder name under the shared folder."""
    return f"{_root(spark)}/{label}-{uuid.uuid4().hex}"


def written(df: DataFrame, label: str) -> DataFrame:
    """Write rows once and read them back: later steps start there, and a lost executor loses nothing."""
    path = new_folder(df.sparkSession, label)
    df.write.parquet(path)
    return df.sparkSession.read.schema(df.schema).parquet(path)


def settled(df: DataFrame, label: str, most: int = DRIVER_ROWS) -> tuple[DataFrame, int | None]:
    """The rows computed once: up to most as a local relation with their number, else written (and None)."""
    if most <= 0:
        return written(df, label), None
    held = df.persist(StorageLevel.DISK_ONLY)
    try:
        rows = held.limit(most + 1).toArrow()
        if rows.num_rows <= most:
            return df.sparkSession.createDataFrame(rows, df.schema), rows.num_rows
        return written(held, label), None
    finally:
        held.unpersist()


def numbered(df: DataFrame, order: list[Column], name: str) -> DataFrame:
    """df with numbers 1, 2, ... in the given order: sorted ranges are numbered each alone, then shifted, so that no task holds all rows."""
    part, place = f"{name}_part", f"{name}_place"
    dealt = df.repartitionByRange(*order).withColumn(part, F.spark_partition_id())
    dealt = written(dealt.withColumn(place, F.row_number().over(Window.partitionBy(part).orderBy(*order))), "numbered")
    sizes = sorted((r[0], r[1]) for r in dealt.groupBy(part).count().collect())  # a number a partition
    shifts, total = [], 0
    for p, n in sizes:
        shifts.append((p, total))
        total += n
    shift = df.sparkSession.createDataFrame(shifts, f"{part} int, {name}_shift long")
    return dealt.join(F.broadcast(shift), part).withColumn(name, (F.col(place) + F.col(f"{name}_shift")).cast("int")).drop(part, place, f"{name}_shift")


def ship(spark: SparkSession) -> None:
    """Make the package importable in Python workers that were not started in the repository."""
    app = spark.sparkContext.applicationId
    if app in _shipped or _REPO in os.environ.get("PYTHONPATH", "").split(os.pathsep) or os.path.realpath(os.getcwd()) == os.path.realpath(_REPO):
        return
    folder = tempfile.mkdtemp()  # the driver serves the file from here until it ends
    atexit.register(shutil.rmtree, folder, ignore_errors=True)
    spark.sparkContext.addPyFile(shutil.make_archive(os.path.join(folder, "contrastry_package"), "zip", _REPO, "contrastry"))
    _shipped.add(app)
