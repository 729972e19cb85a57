"""The given tables and the named point clouds on them."""

from __future__ import annotations

from pyspark.sql import Column, DataFrame, SparkSession
from pyspark.sql import functions as F

from ..model import point_cloud

LINEITEM_ATTRS = ("l_partkey", "l_suppkey", "l_returnflag", "l_shipdate")
#: The time axis of the events cloud starts here.
EVENTS_EPOCH = "2024-01-01"


def table(spark: SparkSession, sf_dir: str, name: str) -> DataFrame:
    return spark.read.parquet(f"{sf_dir}/{name}.parquet")


def cents(column: str) -> Column:
    """Money as whole cents: exact integers, the same in every engine."""
    return F.round(F.col(column) * 100).cast("long")


def lineitem_cloud(spark: SparkSession, sf_dir: str) -> DataFrame:
    """x = order key, y = price in cents, z = quantity; unclustered in the file. No oid yet."""
    return point_cloud(table(spark, sf_dir, "lineitem"), "l_orderkey", cents("l_extendedprice"), "l_quantity", attrs=LINEITEM_ATTRS)


def lineitem_cloud_b(spark: SparkSession, sf_dir: str) -> DataFrame:
    """x = part key: a coarse axis, for grids with nx far from ny."""
    return point_cloud(table(spark, sf_dir, "lineitem"), "l_partkey", cents("l_extendedprice"), "l_quantity", attrs=("l_orderkey", "l_suppkey"))


def orders_cloud(spark: SparkSession, sf_dir: str) -> DataFrame:
    return point_cloud(table(spark, sf_dir, "orders"), "o_custkey", cents("o_totalprice"), oid="o_orderkey", attrs=("o_orderpriority", "o_orderdate"))


def seconds_since_epoch(ts: Column) -> Column:
    """Whole seconds by calendar fields, so that no session time zone takes part for timestamps without one."""
    days = F.datediff(ts.cast("date"), F.lit(EVENTS_EPOCH).cast("date")).cast("long")
    return days * 86_400 + F.hour(ts) * 3_600 + F.minute(ts) * 60 + F.second(ts)


def event_points(events: DataFrame) -> DataFrame:
    """x = seconds since the epoch, y = value in cents, of a batch or a stream of events."""
    return point_cloud(events, seconds_since_epoch(F.col("ts")), cents("value"), oid="event_id", attrs=("event_type", "user_id", "props", "ts"))


def events_cloud(spark: SparkSession, sf_dir: str) -> DataFrame:
    return event_points(table(spark, sf_dir, "events"))


def embedding_cloud(spark: SparkSession, sf_dir: str) -> DataFrame:
    """The first two components as doubles."""
    return point_cloud(table(spark, sf_dir, "embeddings"), F.col("embedding")[0].cast("double"), F.col("embedding")[1].cast("double"), oid="vec_id", attrs=("label",))


def customer_cloud(spark: SparkSession, sf_dir: str) -> DataFrame:
    """Few columns, negative values, duplicates."""
    return point_cloud(table(spark, sf_dir, "customer"), F.col("c_nationkey").cast("long"), cents("c_acctbal"), oid="c_custkey", attrs=("c_mktsegment",))


def supplier_cloud(spark: SparkSession, sf_dir: str) -> DataFrame:
    return point_cloud(table(spark, sf_dir, "supplier"), F.col("s_nationkey").cast("long"), cents("s_acctbal"), oid="s_suppkey", attrs=("s_name",))


CLOUDS = {f.__name__: f for f in (lineitem_cloud, lineitem_cloud_b, orders_cloud, events_cloud, embedding_cloud, customer_cloud, supplier_cloud)}
