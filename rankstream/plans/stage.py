"""Cut lineage through the folder that all executors share."""

from __future__ import annotations

import atexit
import shutil
import tempfile
import uuid
from collections.abc import Callable

from pyspark.sql import DataFrame, SparkSession

#: Paths of the tables that this process has written and not removed.
_MADE: list[str] = []


def shared_folder(spark: SparkSession) -> str:
    """The cluster's ``spark.checkpoint.dir``; where it is unset, a temp folder in local mode, else the warehouse."""
    where = spark.conf.get("spark.checkpoint.dir", None)
    if where:
        return where.rstrip("/")
    if spark.sparkContext.master.startswith("local") and not spark.sparkContext.master.startswith("local-cluster"):
        made = tempfile.mkdtemp(prefix="rankstream-")
        atexit.register(shutil.rmtree, made, ignore_errors=True)
        return f"file://{made}"
    return spark.conf.get("spark.sql.warehouse.dir").rstrip("/") + "/_stages"


def cut(df: DataFrame, name: str = "stage") -> DataFrame:
    """Write ``df`` as Parquet to the shared folder and return a DataFrame that reads it.

    Later plans scan the written table, so lost executors cost a reread and
    nothing upstream runs twice.
    """
    path = f"{shared_folder(df.sparkSession)}/{name}-{uuid.uuid4().hex}"
    _MADE.append(path)
    df.write.parquet(path)
    return df.sparkSession.read.schema(df.schema).parquet(path)


def settled(spark: SparkSession, made: Callable[[], DataFrame], name: str = "stage") -> DataFrame:
    """``cut`` of what ``made`` returns; the tables that were written on the way, which it no longer needs, are removed."""
    before = len(_MADE)
    out = cut(made(), name)
    remove(spark, _MADE[before:-1])
    return out


def remove(spark: SparkSession, paths: list[str] | None = None) -> None:
    """Remove tables that ``cut`` wrote; by default all of this process. What reads them is no longer valid."""
    jvm, conf = spark.sparkContext._jvm, spark.sparkContext._jsc.hadoopConfiguration()
    for path in list(_MADE if paths is None else paths):
        at = jvm.org.apache.hadoop.fs.Path(path)
        at.getFileSystem(conf).delete(at, True)
        _MADE.remove(path)
