"""Tables that are built once and shared by all executors."""

from __future__ import annotations

import hashlib
import tempfile
import uuid
from collections.abc import Callable

from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F

_BUILT: dict[tuple[str, str], str] = {}


def shared_dir(spark: SparkSession) -> str:
    """The session's spark.checkpoint.dir; where it is unset, a folder of our own (beside the warehouse, or a temporary one on a local master)."""
    found = spark.conf.get("spark.checkpoint.dir", None)
    if found:
        return found.rstrip("/")
    context = spark.sparkContext
    known = context._jsc.sc().getCheckpointDir()
    if known.isDefined():
        return known.get().rstrip("/")
    local = context.master == "local" or context.master.startswith("local[")
    where = tempfile.mkdtemp(prefix="pcgrid-") if local else spark.conf.get("spark.sql.warehouse.dir").rstrip("/") + "/_pcgrid"
    context.setCheckpointDir(where)
    return context._jsc.sc().getCheckpointDir().get().rstrip("/")


def fresh_path(spark: SparkSession, name: str) -> str:
    return f"{shared_dir(spark)}/{name}-{uuid.uuid4().hex[:12]}"


def exists(spark: SparkSession, path: str) -> bool:
    p = spark._jvm.org.apache.hadoop.fs.Path(path)
    return p.getFileSystem(spark._jsc.hadoopConfiguration()).exists(p)


def build_once(spark: SparkSession, key: str, write: Callable[[str], None]) -> str:
    """Path of what ``write`` has written for ``key`` in this application; built again if it has gone."""
    slot = (spark.sparkContext.applicationId, key)
    path = _BUILT.get(slot)
    if path is None or not exists(spark, f"{path}/_SUCCESS"):
        path = fresh_path(spark, hashlib.sha1(key.encode()).hexdigest()[:12])
        write(path)
        _BUILT[slot] = path
    return path


def stored(df: DataFrame, name: str = "table") -> DataFrame:
    """``df`` written as Parquet to the shared folder and read again."""
    path = fresh_path(df.sparkSession, name)
    df.write.parquet(path)
    return df.sparkSession.read.schema(df.schema).parquet(path)


def within_rows(df: DataFrame, most: int) -> bool:
    """Whether ``df`` has at most ``most`` rows; reads no more than that."""
    return df.limit(most + 1).count() <= most


def maybe_broadcast(df: DataFrame, most: int) -> DataFrame:
    """``df`` with a broadcast hint behind a check of its size; beyond it, as it is."""
    return F.broadcast(df) if within_rows(df, most) else df
