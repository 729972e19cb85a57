"""Points, rectangles, windows, and the dense numbering of points."""

from __future__ import annotations

from collections.abc import Sequence
from dataclasses import dataclass

from pyspark.sql import Column, DataFrame
from pyspark.sql import functions as F

from .storage import stored

#: Row number inside a partition, as monotonically_increasing_id packs it.
_LOCAL = (1 << 33) - 1


@dataclass(frozen=True)
class Window4:
    """A query window, closed on all sides."""

    xmin: int
    ymin: int
    xmax: int
    ymax: int

    @property
    def empty(self) -> bool:
        return self.xmin > self.xmax or self.ymin > self.ymax

    def intersect(self, other: Window4) -> Window4:
        return Window4(max(self.xmin, other.xmin), max(self.ymin, other.ymin), min(self.xmax, other.xmax), min(self.ymax, other.ymax))


def div(a, b) -> Column:
    """Integer division towards zero."""
    wrap = lambda v: v if isinstance(v, Column) else F.lit(v)
    return F.call_function("div", wrap(a), wrap(b))


def point_cloud(df: DataFrame, x, y, z=None, oid=None, attrs: Sequence[str] = ()) -> DataFrame:
    """(oid?, x, y, z?, attrs): one column per attribute. Points with a null or NaN coordinate go."""
    as_col = lambda c: F.col(c) if isinstance(c, str) else c
    columns = [as_col(x).alias("x"), as_col(y).alias("y")]
    if oid is not None:
        columns.insert(0, as_col(oid).cast("long").alias("oid"))
    if z is not None:
        columns.append(as_col(z).alias("z"))
    out = df.select(*columns, *attrs)
    for axis in ("x", "y"):
        kept = F.col(axis).isNotNull()
        if out.schema[axis].dataType.typeName() in ("double", "float"):
            kept = kept & ~F.isnan(axis)
        out = out.where(kept)
    return out


def assign_oids(pc: DataFrame, order: Sequence[str] = ("x", "y")) -> DataFrame:
    """``pc`` with dense oids 0..n-1 in ``order``, without a single-partition window.

    Range partitions are sorted and written with their local row numbers; the
    partitions' sizes, a handful of numbers, become the offsets.
    """
    placed = pc.repartitionByRange(*order).sortWithinPartitions(*order).withColumn("_at", F.monotonically_increasing_id())
    placed = stored(placed, "oids")
    sizes = sorted(placed.groupBy(F.shiftright("_at", 33).alias("part")).count().collect())
    total, starts = 0, []
    for part, n in sizes:
        starts.append((int(part), total))
        total += n
    spark = pc.sparkSession
    offsets = spark.createDataFrame(starts or [(-1, 0)], "_part long, _start long")
    local = F.col("_at").bitwiseAND(F.lit(_LOCAL))
    joined = placed.withColumn("_part", F.shiftright("_at", 33)).join(F.broadcast(offsets), "_part")
    return joined.select((F.col("_start") + local).alias("oid"), *pc.columns)


def rect_set(df: DataFrame, rid="rid", xmin="xmin", ymin="ymin", xmax="xmax", ymax="ymax", keep_invalid: bool = False) -> DataFrame:
    """(rid, xmin, ymin, xmax, ymax). Inverted and null rectangles hold nothing and go, unless kept on purpose."""
    as_col = lambda c: F.col(c) if isinstance(c, str) else c
    out = df.select(as_col(rid).cast("int").alias("rid"), *[as_col(c).cast("long").alias(n) for n, c in (("xmin", xmin), ("ymin", ymin), ("xmax", xmax), ("ymax", ymax))])
    return out if keep_invalid else out.where("xmin <= xmax AND ymin <= ymax")
