"""Division of work: even and area-balanced chunks of rectangles, even chunks of cells."""

from __future__ import annotations

import math

from pyspark.sql import DataFrame, Window
from pyspark.sql import functions as F

from ..grid import GridSpec
from ..model import div
from ..sources.rects import area


def _group(df: DataFrame, key: str, group: int | None) -> int:
    """Keys that one task orders: as many as there are groups, so that both grow with the square root of the rows only."""
    return group or max(10_000, math.isqrt(max(0, int(df.agg(F.max(key) - F.min(key)).first()[0] or 0))))


def numbered(df: DataFrame, key: str, group: int | None = None) -> tuple[DataFrame, int]:
    """``df`` with its place 0..n-1 in the order of an integer key as ``_place``, and n.

    Places run on inside groups of ``group`` consecutive keys and across the groups' counts, so no
    task orders all rows.
    """
    group = _group(df, key, group)
    keyed = df.withColumn("_group", F.floor(F.col(key) / group))
    counts = keyed.groupBy("_group").agg(F.count(F.lit(1)).alias("_count"))
    n = counts.agg(F.sum("_count")).first()[0] or 0
    before = Window.orderBy("_group").rowsBetween(Window.unboundedPreceding, -1)
    starts = counts.select("_group", F.coalesce(F.sum("_count").over(before), F.lit(0)).alias("_start"))
    inside = F.row_number().over(Window.partitionBy("_group").orderBy(key)) - 1
    return keyed.withColumn("_in", inside).join(starts, "_group").select(*df.columns, (F.col("_start") + F.col("_in")).alias("_place")), n


def _even(df: DataFrame, key: str, k: int, group: int | None) -> DataFrame:
    """``df`` with chunk 0..k-1: consecutive keys, sizes that differ by one at most, the larger chunks first."""
    placed, n = numbered(df, key, group)
    size, more = divmod(n, k)
    i, head = F.col("_place"), more * (size + 1)
    chunk = F.when(i < head, div(i, F.lit(size + 1).cast("long"))).otherwise(F.lit(more).cast("long") + div(i - head, F.lit(max(1, size)).cast("long")))
    return placed.withColumn("chunk", chunk.cast("int")).drop("_place")


def split_even(rects: DataFrame, k: int, group: int | None = None) -> DataFrame:
    """``rects`` with chunk 0..k-1 of equal counts, by rid."""
    return _even(rects, "rid", k, group)


def split_by_area(rects: DataFrame, k: int, group: int | None = None) -> DataFrame:
    """``rects`` with chunk 0..k-1 of about equal area: the running area by rid decides.

    Areas run on inside groups of ``group`` consecutive rids; the groups' sums, one row each, run on
    across them. No task orders more than a group or the list of groups.
    """
    group = _group(rects, "rid", group)
    sized = rects.withColumn("_area", area().cast("decimal(38,0)")).withColumn("_group", div(F.col("rid"), F.lit(group)))
    none = F.lit(0).cast("decimal(38,0)")
    past = lambda w: w.rowsBetween(Window.unboundedPreceding, -1)
    sums = sized.groupBy("_group").agg(F.sum("_area").alias("_sum"))
    total = sums.agg(F.sum("_sum")).first()[0] or 1
    starts = sums.select("_group", F.coalesce(F.sum("_sum").over(past(Window.orderBy("_group"))), none).alias("_start"))
    inside = F.coalesce(F.sum("_area").over(past(Window.partitionBy("_group").orderBy("rid"))), none)
    share = F.floor((F.col("_start") + F.col("_in")) * k / F.lit(total).cast("decimal(38,0)")).cast("int")
    return sized.withColumn("_in", inside).join(starts, "_group").withColumn("chunk", F.least(share, F.lit(k - 1))).select(*rects.columns, "chunk")


def cell_runs(spec: GridSpec, k: int) -> list[tuple[int, int]]:
    """At most k runs of consecutive cells, ends included, of even lengths; as :func:`split_cells` deals them."""
    starts = [-(-i * spec.cells // k) for i in range(k + 1)]
    return [(a, b - 1) for a, b in zip(starts, starts[1:]) if a < b]


def split_cells(spec: GridSpec, k: int, cells: DataFrame) -> DataFrame:
    """``cells`` with chunk 0..k-1: consecutive cells, even numbers of them."""
    return cells.withColumn("chunk", div(F.col("cell") * k, F.lit(spec.cells).cast("long")).cast("int"))


def ntile_chunks(directory: DataFrame, k: int, group: int | None = None) -> DataFrame:
    """Cells with points in chunks 1..k of equal numbers, in cell order."""
    return _even(directory.select("cell", "n"), "cell", k, group).withColumn("chunk", F.col("chunk") + 1)


def balance(chunks: DataFrame, weight) -> DataFrame:
    """Rows and weight of each chunk."""
    return chunks.groupBy("chunk").agg(F.count(F.lit(1)).alias("rows"), F.sum(weight).alias("weight"))
