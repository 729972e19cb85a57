"""Rectangle collections and generated points."""

from __future__ import annotations

from pyspark.sql import Column, DataFrame, SparkSession
from pyspark.sql import functions as F

from ..grid import Domain
from ..model import div, rect_set
from .tables import table

#: Side of a rectangle in millionths of the domain's extents, by name of its selectivity.
SIDES = {"half": 7_416, "base": 10_488, "double": 14_832}
#: Side of the centred windows by percent of the area.
WINDOWS = {1: 100_000, 10: 316_228, 25: 500_000, 50: 707_107, 75: 866_025, 100: 1_000_000}
# Multipliers, offsets and prime moduli that spread the corners.
SPREAD_X = (48_271, 12_345, 1_000_003)
SPREAD_Y = (69_621, 54_321, 1_000_033)


def grid_free(keys: DataFrame, key: str, domain: Domain, side_ppm: int) -> DataFrame:
    """A rectangle for each key: fixed size, its corner spread over the domain by integer arithmetic."""
    x, y = domain.x1 - domain.x0, domain.y1 - domain.y0
    wx, wy = x * side_ppm // 1_000_000, y * side_ppm // 1_000_000
    k = F.col(key).cast("long")

    def corner(low: int, room: int, spread: tuple[int, int, int]) -> Column:
        a, b, m = spread
        return F.lit(low).cast("long") + div(F.lit(room).cast("long") * ((k * a + b) % m), F.lit(m).cast("long"))

    out = keys.select(k.cast("int").alias("rid"), corner(domain.x0, x - wx, SPREAD_X).alias("xmin"), corner(domain.y0, y - wy, SPREAD_Y).alias("ymin"))
    return rect_set(out, xmax=F.col("xmin") + wx, ymax=F.col("ymin") + wy)


def part_rects(spark: SparkSession, sf_dir: str, domain: Domain, size: str = "base") -> DataFrame:
    return grid_free(table(spark, sf_dir, "part"), "p_partkey", domain, SIDES[size])


def supplier_rects(spark: SparkSession, sf_dir: str, domain: Domain, size: str = "base") -> DataFrame:
    """A thin collection, about as few rectangles to points as parcels to a survey."""
    return grid_free(table(spark, sf_dir, "supplier"), "s_suppkey", domain, SIDES[size])


def envelopes(pc: DataFrame, by: str) -> DataFrame:
    """The bounding rectangle of each group of points: sizes that differ widely."""
    return rect_set(pc.groupBy(F.col(by).alias("rid")).agg(F.min("x").alias("xmin"), F.min("y").alias("ymin"), F.max("x").alias("xmax"), F.max("y").alias("ymax")))


def tiling(spark: SparkSession, domain: Domain, nx: int, ny: int) -> DataFrame:
    """nx by ny rectangles that share edges: half-open, each point lies in exactly one."""
    i, j = F.col("id") % nx, div(F.col("id"), F.lit(ny * 0 + nx).cast("long"))
    edge = lambda low, extent, k, n: F.lit(low).cast("long") + div(k * F.lit(extent).cast("long"), F.lit(n).cast("long"))
    return rect_set(spark.range(nx * ny), rid="id", xmin=edge(domain.x0, domain.width, i, nx), ymin=edge(domain.y0, domain.height, j, ny),
                    xmax=edge(domain.x0, domain.width, i + 1, nx), ymax=edge(domain.y0, domain.height, j + 1, ny))


def uniform_points(spark: SparkSession, n: int, domain: Domain, seed: int = 42) -> DataFrame:
    """(oid, x, y) spread evenly by hashes of the oid: the same points in each run, on any number of executors."""
    at = lambda salt, low, extent: F.lit(low).cast("long") + F.pmod(F.xxhash64(F.col("id"), F.lit(seed), F.lit(salt)), F.lit(extent).cast("long"))
    return spark.range(n).select(F.col("id").alias("oid"), at(1, domain.x0, domain.width).alias("x"), at(2, domain.y0, domain.height).alias("y"))


def area(r: str = "") -> Column:
    c = lambda n: F.col(f"{r}{n}")
    return (c("xmax") - c("xmin") + 1) * (c("ymax") - c("ymin") + 1)
