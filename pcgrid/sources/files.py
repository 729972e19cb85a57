"""Point files in common formats, and directories of tiles with extents."""

from __future__ import annotations

from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F
from pyspark.sql import types as T

from ..model import Window4

POINT_SCHEMA = T.StructType([T.StructField("oid", T.LongType()), T.StructField("x", T.LongType()), T.StructField("y", T.LongType()), T.StructField("z", T.DoubleType())])
MOST_TILES = 4_096
FORMATS = ("parquet", "orc", "csv", "json")


def read_points(spark: SparkSession, path: str, fmt: str = "parquet", schema: T.StructType = POINT_SCHEMA) -> DataFrame:
    """Points of a file or folder with a declared schema; nothing is inferred."""
    if fmt not in FORMATS:
        raise ValueError(f"{fmt}: not one of {FORMATS}")
    reader = spark.read.schema(schema)
    return reader.option("header", True).csv(path) if fmt == "csv" else reader.format(fmt).load(path)


def write_points(pc: DataFrame, path: str, fmt: str = "parquet", mode: str = "error") -> None:
    writer = pc.write.mode(mode)
    writer.option("header", True).csv(path) if fmt == "csv" else writer.format(fmt).save(path)


def write_tiles(pc: DataFrame, path: str, tile: str = "tile") -> None:
    """One folder a tile, and beside them a manifest of the tiles' extents and sizes."""
    pc.repartition(tile).write.partitionBy(tile).parquet(f"{path}/tiles")
    extents = pc.groupBy(tile).agg(F.min("x").alias("xmin"), F.min("y").alias("ymin"), F.max("x").alias("xmax"), F.max("y").alias("ymax"), F.count(F.lit(1)).alias("n"))
    extents.write.parquet(f"{path}/manifest")


def read_tiles(spark: SparkSession, path: str, w: Window4 | None = None, tile: str = "tile") -> DataFrame:
    """Points of the tiles whose extent meets the window; other tiles are not opened. Up to ``MOST_TILES`` tiles the driver names them; beyond, a join does."""
    tiles = spark.read.parquet(f"{path}/tiles")
    if w is None:
        return tiles
    met = spark.read.parquet(f"{path}/manifest").where((F.col("xmin") <= w.xmax) & (F.col("xmax") >= w.xmin) & (F.col("ymin") <= w.ymax) & (F.col("ymax") >= w.ymin))
    names = met.select(tile).limit(MOST_TILES + 1).collect()
    if len(names) > MOST_TILES:
        return tiles.join(met.select(tile), tile, "left_semi")
    return tiles.where(F.col(tile).isin([r[0] for r in names]))
