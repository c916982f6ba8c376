"""Tables in the folder that driver and executors share: they cut lineage, and outlive lost executors."""

from __future__ import annotations

import tempfile
import uuid
from collections.abc import Callable, Iterable
from weakref import WeakKeyDictionary

from pyspark.sql import DataFrame, SparkSession

_PATHS: WeakKeyDictionary[DataFrame, str] = WeakKeyDictionary()
_ONCE: dict[tuple, tuple] = {}


def shared_root(spark: SparkSession) -> str:
    """spark.checkpoint.dir; where that is unset, a folder of our own if all runs on this machine (tests), and an error if not."""
    root = spark.conf.get("spark.checkpoint.dir", None)
    if root:
        return root.rstrip("/")
    known = spark.sparkContext._jsc.sc().getCheckpointDir()
    if not known.isDefined():
        master = spark.sparkContext.master
        if not master.startswith("local") or master.startswith("local-cluster"):
            raise RuntimeError("set spark.checkpoint.dir to a folder that driver and executors share")
        spark.sparkContext.setCheckpointDir(tempfile.mkdtemp(prefix="facets-"))
        known = spark.sparkContext._jsc.sc().getCheckpointDir()
    return known.get().rstrip("/")


def _hadoop(spark: SparkSession, path: str):
    at = spark.sparkContext._jvm.org.apache.hadoop.fs.Path(path)
    return at.getFileSystem(spark.sparkContext._jsc.hadoopConfiguration()), at


def shared_path(spark: SparkSession, label: str) -> str:
    """A fresh folder under the shared root, removed when the driver's JVM ends."""
    path = f"{shared_root(spark)}/facets-{label}-{uuid.uuid4().hex}"
    files, at = _hadoop(spark, path)
    files.deleteOnExit(at)
    return path


def settle(df: DataFrame, label: str, replaces: Iterable[DataFrame] = ()) -> DataFrame:
    """Writes the rows to the shared folder and reads them again; then deletes the settled tables that these rows replace."""
    path = shared_path(df.sparkSession, label)
    df.write.parquet(path)
    out = df.sparkSession.read.schema(df.schema).parquet(path)
    _PATHS[out] = path
    for old in replaces:
        drop(old)
    return out


def settle_once(spark: SparkSession, key: tuple, make: Callable[[], DataFrame], label: str) -> DataFrame:
    """The settled rows of make(), made once for each key and Spark application, and again if their folder is gone."""
    key = (spark.sparkContext.applicationId, *key)
    if key in _ONCE:
        files, at = _hadoop(spark, _ONCE[key][0])
        if files.exists(at):
            return spark.read.schema(_ONCE[key][1]).parquet(_ONCE[key][0])
    df = make()
    path = shared_path(spark, label)
    df.write.parquet(path)
    _ONCE[key] = path, df.schema
    return spark.read.schema(df.schema).parquet(path)


def drop(df: DataFrame) -> None:
    """Deletes a settled table, which nothing may read any more."""
    if path := _PATHS.pop(df, None):
        files, at = _hadoop(df.sparkSession, path)
        files.delete(at, True)
