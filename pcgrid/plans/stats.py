"""Measures: selectivity, work counters, index sizes."""

from __future__ import annotations

from dataclasses import asdict, dataclass

from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F

from ..functions import predicates as P
from ..grid import classify
from ..layout import ClusteredIndex
from ..model import Window4
from ..operators.select import scan_select


@dataclass(frozen=True)
class Work:
    """What a grid lookup touches: cells overlapped and covered; points in them, free of a test, tested, returned."""

    cells: int
    covered: int
    touched: int
    free: int
    tested: int
    returned: int

    @property
    def false_positive_ratio(self) -> float:
        return (self.touched - self.returned) / self.touched if self.touched else 0.0

    def row(self) -> dict:
        return asdict(self)


def work_counters(index: ClusteredIndex, w: Window4) -> DataFrame:
    """One row of exact counters; only the directory and border cells are read."""
    over, covered = classify(index.spec, w)
    d = index.directory.where(over.holds())
    in_cover = covered.holds()
    sums = d.agg(F.count(F.lit(1)).alias("cells"), F.coalesce(F.sum(in_cover.cast("long")), F.lit(0)).alias("covered"),
                 F.coalesce(F.sum("n"), F.lit(0)).alias("touched"), F.coalesce(F.sum(F.when(in_cover, F.col("n"))), F.lit(0)).alias("free"))
    hits = index.points.where(over.holds() & ~in_cover & P.in_window(w)).agg(F.count(F.lit(1)).alias("_hits"))
    # one row beside one row: the two aggregates are joined by a constant key
    joined = sums.withColumn("_k", F.lit(1)).join(F.broadcast(hits.withColumn("_k", F.lit(1))), "_k")
    return joined.select("cells", "covered", "touched", "free", (F.col("touched") - F.col("free")).alias("tested"), (F.col("free") + F.col("_hits")).alias("returned"))


def work(index: ClusteredIndex, w: Window4) -> Work:
    return Work(**work_counters(index, w).first().asDict())


def selectivity(pc: DataFrame, w: Window4) -> DataFrame:
    """(qualifying, total, factor) of a window."""
    inside = F.sum(P.in_window(w).cast("long"))
    return pc.agg(F.coalesce(inside, F.lit(0)).alias("qualifying"), F.count(F.lit(1)).alias("total")).withColumn("factor", F.col("qualifying") / F.col("total"))


def sampled_selectivity(pc: DataFrame, w: Window4, fraction: float, seed: int = 7) -> float:
    """An estimate from a sample; 0 for an empty one."""
    r = selectivity(pc.sample(fraction, seed), w).first()
    return float(r["factor"] or 0.0)


def mean_rect_selectivity(counts: DataFrame, n_points: int) -> DataFrame:
    """Mean over rectangles of their share of all points."""
    return counts.agg(F.count(F.lit(1)).alias("rects"), F.sum("n").alias("pairs")).withColumn("mean_selectivity", F.col("pairs") / F.col("rects") / F.lit(float(n_points)))


def density(directory: DataFrame) -> DataFrame:
    """Histogram of points per cell: how many cells hold how many points, in powers of two."""
    return directory.groupBy(F.floor(F.log2(F.col("n").cast("double"))).cast("int").alias("power")).agg(F.count(F.lit(1)).alias("cells"), F.sum("n").alias("points"), F.min("n").alias("least"), F.max("n").alias("most"))


def index_rows(index: ClusteredIndex) -> DataFrame:
    """Entries of the directory and of the oid array."""
    return index.directory.agg(F.count(F.lit(1)).alias("directory_entries"), F.sum("n").alias("oids"))


def bytes_of(spark: SparkSession, path: str) -> int:
    """Size of a table's files, listed through the table's own file system."""
    p = spark._jvm.org.apache.hadoop.fs.Path(path)
    return int(p.getFileSystem(spark._jsc.hadoopConfiguration()).getContentSummary(p).getLength())


def index_size(spark: SparkSession, path: str) -> dict[str, int]:
    """Bytes of the parts of an index."""
    from ..storage import exists

    return {part: bytes_of(spark, f"{path}/{part}") for part in ("points", "cell_oid", "directory") if exists(spark, f"{path}/{part}")}


def selected(pc: DataFrame, w: Window4) -> int:
    return scan_select(pc, w).count()
