"""Grid indexes: directory and oid array, clustered tables, gridded rectangles, blocks."""

from __future__ import annotations

from dataclasses import dataclass, replace

from pyspark.sql import Column, DataFrame, SparkSession, Window
from pyspark.sql import functions as F

from .grid import GridSpec, cell_code, domain_of, with_cell
from .model import Window4, div

CELL_COLUMNS = ("ci", "cj", "cell")


@dataclass
class GridIndex:
    """The default index: oids in cell order beside an unclustered point table."""

    spec: GridSpec
    directory: DataFrame  # cell, ci, cj, first_pos, n, xlo, xhi, ylo, yhi
    cell_oid: DataFrame  # cell, ci, cj, oid
    points: DataFrame  # oid, x, y, ...

    def positions(self) -> DataFrame:
        """(cell, pos, oid): the oid array with its positions, numbered inside cells from the directory's first position."""
        ranked = numbered_in_cells(self.cell_oid.select("cell", "oid"))
        return ranked.join(self.directory.select("cell", "first_pos"), "cell").select("cell", (F.col("first_pos") + F.col("_k")).alias("pos"), "oid")


def numbered_in_cells(df: DataFrame, splits: int = 4_096) -> DataFrame:
    """``df`` (cell, oid, ...) with ``_k``, the place of the oid in its cell from 0.

    Oids are cut into ``splits`` ranges and numbered by cell and range, so that a hot cell is
    that many tasks' work; the ranges' counts, at most ``splits`` a cell, give the starts.
    """
    last = df.agg(F.max("oid")).first()[0] or 0
    parted = df.withColumn("_range", div(F.col("oid"), F.lit(max(1, -(-(last + 1) // splits))).cast("long")))
    before = Window.partitionBy("cell").orderBy("_range").rowsBetween(Window.unboundedPreceding, -1)
    starts = parted.groupBy("cell", "_range").agg(F.count(F.lit(1)).alias("_n")).select("cell", "_range", F.coalesce(F.sum("_n").over(before), F.lit(0)).alias("_start"))
    inside = F.row_number().over(Window.partitionBy("cell", "_range").orderBy("oid")) - 1
    return parted.withColumn("_in", inside).join(starts, ["cell", "_range"]).select(*df.columns, (F.col("_start") + F.col("_in")).alias("_k"))


@dataclass
class ClusteredIndex:
    """The clustered index: the points themselves in cell order, by tile folders; the files' min and max serve as the local directory."""

    spec: GridSpec
    points: DataFrame  # tile, cell, ci, cj, oid, x, y, ...
    directory: DataFrame


def directory(pc: DataFrame, spec: GridSpec, mbr: bool = True) -> DataFrame:
    """A row for each cell with points: first position in cell order, count, and the points' own extent.

    Counting joins rows before the shuffle; running sums go over cells, tile rows first, so
    no task sees more than a row of cells and one row per grid row.
    """
    extent = [F.min("x").alias("xlo"), F.max("x").alias("xhi"), F.min("y").alias("ylo"), F.max("y").alias("yhi")] if mbr else []
    cells = (pc if "cell" in pc.columns else with_cell(pc, spec)).groupBy("cell", "ci", "cj").agg(F.count(F.lit(1)).alias("n"), *extent)
    return _with_first(cells)


def _with_first(cells: DataFrame) -> DataFrame:
    in_row = Window.partitionBy("cj").orderBy("ci").rowsBetween(Window.unboundedPreceding, -1)
    rows = cells.groupBy("cj").agg(F.sum("n").alias("_row"))
    before = Window.orderBy("cj").rowsBetween(Window.unboundedPreceding, -1)
    starts = rows.select("cj", F.coalesce(F.sum("_row").over(before), F.lit(0)).alias("_start"))
    out = cells.withColumn("_in", F.coalesce(F.sum("n").over(in_row), F.lit(0))).join(starts, "cj")
    more = [c for c in cells.columns if c not in ("cell", "ci", "cj", "n")]
    return out.select("cell", "ci", "cj", (F.col("_start") + F.col("_in")).alias("first_pos"), "n", *more)


def build_grid(pc: DataFrame, spec: GridSpec) -> GridIndex:
    """Directory and cell-ordered oids; the points stay as they are, and must lie in the grid's domain."""
    require_inside(pc, spec)
    return _grid(pc, spec)


def _grid(pc: DataFrame, spec: GridSpec) -> GridIndex:
    celled = with_cell(pc, spec)
    oids = celled.select("cell", "ci", "cj", "oid").repartitionByRange("cell").sortWithinPartitions("cell", "oid")
    return GridIndex(spec, directory(celled, spec), oids, pc)


def clustered(pc: DataFrame, spec: GridSpec, order: str = "row") -> DataFrame:
    """``pc`` with tile and cells, range-partitioned by tile and cell and sorted inside: one wide shuffle, paid once."""
    out = with_cell(pc, spec)
    out = out.withColumn("tile", spec.tile_of(F.col("ci"), F.col("cj"))).withColumn("_code", cell_code(F.col("ci"), F.col("cj"), order, spec.nx))
    return out.repartitionByRange("tile", "_code", "x").sortWithinPartitions("tile", "_code", "x").drop("_code")


def write_grid(pc: DataFrame, spec: GridSpec, path: str) -> None:
    """The default index as tables: points, cell_oid, directory, manifest. Points outside the grid's domain are refused."""
    index = _grid(pc, spec)
    pc.write.parquet(f"{path}/points")
    index.cell_oid.write.parquet(f"{path}/cell_oid")
    index.directory.write.parquet(f"{path}/directory")
    _require_extents(pc.sparkSession.read.parquet(f"{path}/directory"), spec)
    _write_manifest(pc.sparkSession, spec, path)


def write_clustered(pc: DataFrame, spec: GridSpec, path: str, order: str = "row", compression: str = "zstd") -> None:
    """The clustered index as tables. Sorted cell columns shrink to runs in the file; the directory is counted from the written points. Points outside the grid's domain are refused."""
    clustered(pc, spec, order).write.option("compression", compression).partitionBy("tile").parquet(f"{path}/points")
    written = pc.sparkSession.read.parquet(f"{path}/points")
    directory(written, spec).write.parquet(f"{path}/directory")
    _require_extents(pc.sparkSession.read.parquet(f"{path}/directory"), spec)
    _write_manifest(pc.sparkSession, spec, path)


def _require_extents(cells: DataFrame, spec: GridSpec) -> None:
    """The guard of a build, from the extents that the directory has measured: an index without a manifest cannot be read."""
    d, r = spec.domain, cells.agg(F.min("xlo"), F.max("xhi"), F.min("ylo"), F.max("yhi")).first()
    if r[0] is not None and not (d.x0 <= r[0] and r[1] <= d.x1 and d.y0 <= r[2] and r[3] <= d.y1):
        raise ValueError(f"points reach {tuple(r)}, outside the grid's domain {d}; rim cells would count as covered by windows around it")


def _write_manifest(spark: SparkSession, spec: GridSpec, path: str) -> None:
    spark.createDataFrame([(spec.to_json(),)], "spec string").coalesce(1).write.mode("overwrite").parquet(f"{path}/manifest")


def _manifest(spark: SparkSession, path: str) -> GridSpec:
    return GridSpec.from_json(spark.read.parquet(f"{path}/manifest").first()[0])


def read_grid(spark: SparkSession, path: str) -> GridIndex:
    return GridIndex(_manifest(spark, path), *[spark.read.parquet(f"{path}/{t}") for t in ("directory", "cell_oid", "points")])


def read_clustered(spark: SparkSession, path: str) -> ClusteredIndex:
    return ClusteredIndex(_manifest(spark, path), spark.read.parquet(f"{path}/points"), spark.read.parquet(f"{path}/directory"))


def append_tiles(pc: DataFrame, index: ClusteredIndex, path: str) -> ClusteredIndex:
    """More points for a clustered index: new files beside the old ones, the directory summed again from both."""
    require_inside(pc, index.spec)
    clustered(pc, index.spec).write.mode("append").partitionBy("tile").parquet(f"{path}/points")
    return rebuild_directory(pc.sparkSession, index.spec, path)


def rebuild_tile(pc: DataFrame, index: ClusteredIndex, path: str) -> ClusteredIndex:
    """Replace the tiles that ``pc`` has points in, and no others."""
    require_inside(pc, index.spec)
    clustered(pc, index.spec).write.mode("overwrite").option("partitionOverwriteMode", "dynamic").partitionBy("tile").parquet(f"{path}/points")
    return rebuild_directory(pc.sparkSession, index.spec, path)


def require_inside(pc: DataFrame, spec: GridSpec) -> None:
    """Refuse points outside the grid's domain: they would be held in rim cells that count as covered by windows around the domain."""
    d, w = domain_of(pc), spec.domain
    if pc.isEmpty() or (w.x0 <= d.x0 and d.x1 <= w.x1 and w.y0 <= d.y0 and d.y1 <= w.y1):
        return
    raise ValueError("points outside the grid's domain; build the index again on a wider one")


def rebuild_directory(spark: SparkSession, spec: GridSpec, path: str) -> ClusteredIndex:
    directory(spark.read.parquet(f"{path}/points"), spec).write.mode("overwrite").parquet(f"{path}/directory")
    return read_clustered(spark, path)


def write_bucketed(df: DataFrame, name: str, buckets: int, key: str = "cell") -> DataFrame:
    """A catalog table bucketed and sorted by cell: joins of two such tables need no exchange."""
    df.write.mode("overwrite").bucketBy(buckets, key).sortBy(key).format("parquet").saveAsTable(name)
    return df.sparkSession.table(name)


def index_rects(rects: DataFrame, spec: GridSpec, max_cells: int | None = None) -> DataFrame:
    """(rid, cell, covered, xmin..ymax): a row for each cell a rectangle overlaps; covered cells need no test.

    With ``max_cells``, larger rectangles are left out here; see :func:`oversized`.
    """
    d = spec.domain
    held = rects.where((F.col("xmin") <= F.col("xmax")) & (F.col("ymin") <= F.col("ymax")) & (F.col("xmax") >= d.x0) & (F.col("xmin") <= d.x1) & (F.col("ymax") >= d.y0) & (F.col("ymin") <= d.y1))
    held = held.withColumns({"_i0": spec.column_of(F.col("xmin")), "_i1": spec.column_of(F.col("xmax")), "_j0": spec.row_of(F.col("ymin")), "_j1": spec.row_of(F.col("ymax"))})
    if max_cells is not None:
        held = held.where((F.col("_i1") - F.col("_i0") + 1).cast("long") * (F.col("_j1") - F.col("_j0") + 1) <= max_cells)
    cells = held.withColumn("ci", F.explode(F.sequence("_i0", "_i1"))).withColumn("cj", F.explode(F.sequence("_j0", "_j1")))
    # a cell's bounds as GridSpec.x_start and x_end have them
    x = lambda i: F.lit(d.x0).cast("long") + _ceil_div(i.cast("long") * d.width, spec.nx)
    y = lambda j: F.lit(d.y0).cast("long") + _ceil_div(j.cast("long") * d.height, spec.ny)
    ci, cj = F.col("ci"), F.col("cj")
    end = lambda of, k, n, last: F.when(k == n - 1, F.lit(last).cast("long")).otherwise(of(k + 1)) if spec.fractional else of(k + 1) - 1
    covered = (x(ci) >= F.col("xmin")) & (end(x, ci, spec.nx, d.x1) <= F.col("xmax")) & (y(cj) >= F.col("ymin")) & (end(y, cj, spec.ny, d.y1) <= F.col("ymax"))
    return cells.select("rid", (cj.cast("long") * spec.nx + ci).alias("cell"), covered.alias("covered"), "xmin", "ymin", "xmax", "ymax")


def _ceil_div(a: Column, b: int) -> Column:
    return F.call_function("div", a + (b - 1), F.lit(b).cast("long"))


def cells_of(spec: GridSpec) -> Column:
    """How many cells a rectangle overlaps, by arithmetic; 0 for one that is inverted or outside the domain."""
    d, c = spec.domain, F.col
    i = spec.column_of(c("xmax")) - spec.column_of(c("xmin")) + 1
    j = spec.row_of(c("ymax")) - spec.row_of(c("ymin")) + 1
    held = (c("xmin") <= c("xmax")) & (c("ymin") <= c("ymax")) & (c("xmax") >= d.x0) & (c("xmin") <= d.x1) & (c("ymax") >= d.y0) & (c("ymin") <= d.y1)
    return F.when(held, i.cast("long") * j).otherwise(F.lit(0).cast("long"))


def gridded_size(rects: DataFrame, spec: GridSpec) -> tuple[int, int]:
    """(rows that gridding the rectangles makes, most rows of one), without making them."""
    cells = cells_of(spec)
    total, most = rects.agg(F.sum(cells), F.max(cells)).first()
    return int(total or 0), int(most or 0)


def oversized(rects: DataFrame, spec: GridSpec, max_cells: int) -> DataFrame:
    """Rectangles over more than ``max_cells`` cells: they are gridded by tiles instead."""
    return rects.where(cells_of(spec) > max_cells)


def coarse(spec: GridSpec) -> GridSpec:
    """The grid whose cells are about the tiles of ``spec``."""
    shift = max(1, spec.tile_shift)
    return replace(spec, nx=max(1, spec.nx >> shift), ny=max(1, spec.ny >> shift))


def levels(spec: GridSpec) -> list[GridSpec]:
    """``spec`` and ever coarser grids, down to one cell."""
    out = [spec]
    while out[-1].cells > 1:
        out.append(coarse(out[-1]))
    return out


def build_blocks(pc: DataFrame, spec: GridSpec, points_per_block: int = 1024) -> DataFrame:
    """(cell, block, xlo, xhi, ylo, yhi, pts): many points in a row with their extent, the organisation the grid is compared with.

    A cell is cut into blocks of a bounded number of points before they are gathered.
    """
    ranked = numbered_in_cells(with_cell(pc.select("oid", "x", "y"), spec)).withColumn("block", div(F.col("_k"), F.lit(points_per_block).cast("long")))
    return ranked.groupBy("cell", "block").agg(F.min("x").alias("xlo"), F.max("x").alias("xhi"), F.min("y").alias("ylo"), F.max("y").alias("yhi"), F.sort_array(F.collect_list(F.struct("oid", "x", "y"))).alias("pts"))


def blocks_in(blocks: DataFrame, w: Window4) -> DataFrame:
    """(oid, x, y) of the points in the window: blocks by their extent, then points."""
    met = blocks.where((F.col("xlo") <= w.xmax) & (F.col("xhi") >= w.xmin) & (F.col("ylo") <= w.ymax) & (F.col("yhi") >= w.ymin))
    return met.select(F.inline("pts")).where(F.col("x").between(w.xmin, w.xmax) & F.col("y").between(w.ymin, w.ymax))
