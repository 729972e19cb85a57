"""Aggregates over points, cells and pairs."""

from __future__ import annotations

import pandas as pd
from pyspark import cloudpickle
from pyspark.sql import DataFrame, Window
from pyspark.sql import functions as F

from ..grid import GridSpec, with_cell

cloudpickle.register_pickle_by_value(__import__(__name__, fromlist=["_"]))


def cell_stats(pc: DataFrame, spec: GridSpec) -> DataFrame:
    """Count and elevation statistics of each cell."""
    return with_cell(pc, spec).groupBy("cell").agg(
        F.count(F.lit(1)).alias("n"), F.min("z").alias("z_min"), F.max("z").alias("z_max"), F.avg("z").alias("z_mean"), F.stddev_samp("z").alias("z_stddev"))


def rect_stats(pairs: DataFrame, pc: DataFrame | None = None) -> DataFrame:
    """Count and elevation statistics of each rectangle's points. Pairs that carry z are summed where they are found; for others z is fetched from ``pc``, a shuffle of all pairs."""
    found = pairs if pc is None else pairs.join(pc.select("oid", "z"), "oid")
    return found.groupBy("rid").agg(F.count(F.lit(1)).alias("n"), F.min("z").alias("z_min"), F.max("z").alias("z_max"), F.sum("z").alias("z_sum"))


def distinct_cells(pc: DataFrame, spec: GridSpec, rsd: float | None = None) -> DataFrame:
    """Number of cells with points: exact, or by a sketch of relative error ``rsd``."""
    cell = F.col("cell")
    return with_cell(pc, spec).agg((F.count_distinct(cell) if rsd is None else F.approx_count_distinct(cell, rsd)).alias("cells"))


def cell_rollup(pc: DataFrame, spec: GridSpec) -> DataFrame:
    """Counts by cell, tile and all."""
    celled = with_cell(pc, spec).withColumn("tile", spec.tile_of(F.col("ci"), F.col("cj")))
    return celled.rollup("tile", "cell").agg(F.count(F.lit(1)).alias("n"), F.grouping_id().cast("long").alias("level"))


def flag_cube(pc: DataFrame, spec: GridSpec, flag: str) -> DataFrame:
    """Counts by every combination of flag and tile."""
    celled = with_cell(pc, spec).withColumn("tile", spec.tile_of(F.col("ci"), F.col("cj")))
    return celled.cube(flag, "tile").agg(F.count(F.lit(1)).alias("n"), F.grouping_id().cast("long").alias("level"))


def flag_grouping_sets(pc: DataFrame, spec: GridSpec, flag: str) -> DataFrame:
    """Counts by flag, by tile, and of all."""
    celled = with_cell(pc, spec).withColumn("tile", spec.tile_of(F.col("ci"), F.col("cj")))
    return celled.groupingSets([[F.col(flag)], [F.col("tile")], []], flag, "tile").agg(F.count(F.lit(1)).alias("n"), F.grouping_id().cast("long").alias("level"))


def flag_pivot(pc: DataFrame, spec: GridSpec, flag: str, values: list[str]) -> DataFrame:
    """A column of counts for each flag, a row for each tile."""
    celled = with_cell(pc, spec).withColumn("tile", spec.tile_of(F.col("ci"), F.col("cj")))
    return celled.groupBy("tile").pivot(flag, values).agg(F.count(F.lit(1))).fillna(0, values)


def z_percentiles(pc: DataFrame, spec: GridSpec, approximate: bool = False) -> DataFrame:
    """Quartiles of the elevation by tile."""
    celled = with_cell(pc, spec).withColumn("tile", spec.tile_of(F.col("ci"), F.col("cj")))
    at = [0.25, 0.5, 0.75]
    q = F.percentile_approx("z", at, 10_000) if approximate else F.percentile("z", F.array(*[F.lit(p) for p in at]))
    return celled.groupBy("tile").agg(q.alias("_q")).select("tile", *[F.col("_q")[i].cast("double").alias(f"q{int(p * 100)}") for i, p in enumerate(at)])


def rank_cells(directory: DataFrame) -> DataFrame:
    """Rank and dense rank of cells by points, in each grid row."""
    w = Window.partitionBy("cj").orderBy(F.desc("n"))
    return directory.select("cell", "cj", "n", F.rank().over(w).alias("rank"), F.dense_rank().over(w).alias("dense_rank"))


def neighbour_delta(directory: DataFrame) -> DataFrame:
    """Difference to the cells on the left and right that have points."""
    w = Window.partitionBy("cj").orderBy("ci")
    return directory.select("cell", "n", (F.col("n") - F.lag("n").over(w)).alias("d_left"), (F.lead("n").over(w) - F.col("n")).alias("d_right"), F.first("n").over(w).alias("row_first"))


def smooth(directory: DataFrame) -> DataFrame:
    """Sums over three neighbouring rows of the window, and over cells at most two columns away."""
    w = Window.partitionBy("cj").orderBy("ci")
    return directory.select("cell", "n", F.sum("n").over(w.rowsBetween(-1, 1)).alias("n3"), F.sum("n").over(w.rangeBetween(-2, 2)).alias("near"))


def densest(directory: DataFrame, k: int) -> DataFrame:
    return directory.orderBy(F.desc("n"), "cell").limit(k).select("cell", "n")


def lowest_z(pairs: DataFrame, pc: DataFrame, k: int) -> DataFrame:
    """The k lowest points of each rectangle."""
    w = Window.partitionBy("rid").orderBy("z", "oid")
    return pairs.join(pc.select("oid", "z"), "oid").withColumn("k", F.row_number().over(w)).where(F.col("k") <= k).select("rid", "oid", "z", "k")


def fullest_rects(counts: DataFrame, k: int) -> DataFrame:
    return counts.orderBy(F.desc("n"), "rid").limit(k)


def enrich(counts: DataFrame, supplier: DataFrame, nation: DataFrame, region: DataFrame) -> DataFrame:
    """Point counts of suppliers' rectangles by nation and region. Nation and region are fixed, small tables."""
    return counts.join(supplier, counts["rid"] == supplier["s_suppkey"]).join(F.broadcast(nation), F.col("s_nationkey") == F.col("n_nationkey")).join(
        F.broadcast(region), F.col("n_regionkey") == F.col("r_regionkey")).groupBy("r_name", "n_name").agg(F.sum("n").alias("n"), F.count(F.lit(1)).alias("rects"))


def cell_map(pc: DataFrame, pairs: DataFrame, spec: GridSpec) -> DataFrame:
    """For each rectangle a map from cell to count; as many entries as the rectangle has cells."""
    cells = pairs.join(with_cell(pc, spec).select("oid", "cell"), "oid").groupBy("rid", "cell").agg(F.count(F.lit(1)).alias("n"))
    return cells.groupBy("rid").agg(F.map_from_entries(F.sort_array(F.collect_list(F.struct("cell", "n")))).alias("cells"))


def by_month(pc: DataFrame, column: str) -> DataFrame:
    """Points and their span in days by month of acquisition."""
    return pc.groupBy(F.date_trunc("month", F.col(column)).alias("month")).agg(F.count(F.lit(1)).alias("n"), F.datediff(F.max(column), F.min(column)).cast("long").alias("days"))


def envelope_udaf(pc: DataFrame, by: str) -> DataFrame:
    """Envelopes by a pandas aggregate, an example beside the native :func:`pcgrid.sources.rects.envelopes`."""
    @F.pandas_udf("long")
    def low(v: pd.Series) -> int:
        return int(v.min())

    @F.pandas_udf("long")
    def high(v: pd.Series) -> int:
        return int(v.max())

    return pc.groupBy(by).agg(low("x").alias("xmin"), low("y").alias("ymin"), high("x").alias("xmax"), high("y").alias("ymax"))
