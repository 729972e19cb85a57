"""Spatial selections: full scans and grid lookups, with and without the covered-cell shortcut."""

from __future__ import annotations

import math

from pyspark.sql import Column, DataFrame
from pyspark.sql import functions as F

from ..functions import predicates as P
from ..grid import CellRange, classify, tiles_in
from ..layout import ClusteredIndex, GridIndex
from ..model import Window4

#: Tile lists up to this length become a partition filter; longer ones a range.
MOST_TILES = 4_096


def scan_select(pc: DataFrame, w: Window4, style: str = "filter", chunks: int | None = None, boundary: str = "closed",
                z: tuple[float, float] | None = None, where: Column | None = None) -> DataFrame:
    """Oids of the points in the window by a full scan of x and y.

    ``style``: filter (both ranges, pushed to the scan), predicated (no branches, nothing pushed),
    two_pass (y is tested on the survivors of x; the optimizer joins both again). ``chunks``: the scan's
    input splits are dealt to so many tasks, at most one a split; each tests its own splits and keeps
    its own result, and nothing is exchanged.
    """
    if w.empty:
        return pc.where(F.lit(False)).select("oid")
    if chunks is not None:
        pc = pc.coalesce(chunks)
    if style == "filter":
        out = pc.where(P.in_window(w, boundary))
    elif style == "predicated":
        out = pc.where(P.predicated(w))
    elif style == "two_pass":
        out = pc.where(P.between(F.col("x"), w.xmin, w.xmax, boundary)).where(P.between(F.col("y"), w.ymin, w.ymax, boundary))
    else:
        raise ValueError(style)
    if z is not None:
        out = out.where(F.col("z").between(*z))
    if where is not None:
        out = out.where(where)
    return out.select("oid")


def _tile_filter(index: ClusteredIndex, over: CellRange) -> Column:
    tiles = tiles_in(index.spec, over)
    if len(tiles) <= MOST_TILES:
        return F.col("tile").isin(tiles)
    return F.col("tile").between(min(tiles), max(tiles))


def grid_select(index: GridIndex | ClusteredIndex, w: Window4, skip_covered: bool = True, chunks: int | None = None) -> DataFrame:
    """Oids of the points in the window by the grid.

    Tessellation is arithmetic on the driver. Clustered: tiles prune folders, cell ranges prune row
    groups, and one pass tests only points of cells that are not covered. Default: covered cells give
    their oids without a look at the points; oids of border cells fetch their coordinates by a join.
    ``chunks``: the driver tessellates, then so many tasks share the splits that hold the cells, without
    an exchange.
    """
    over, covered = classify(index.spec, w)
    if not skip_covered:
        covered = CellRange(0, -1, 0, -1)
    test = P.in_window(w)
    if isinstance(index, ClusteredIndex):
        met = index.points.where(_tile_filter(index, over) & over.holds()) if not over.empty else index.points.where(F.lit(False))
        if chunks is not None:
            met = met.coalesce(chunks)
        return met.where(test if covered.empty else covered.holds() | test).select("oid")
    met = index.cell_oid.where(P.cells_in(over, index.spec.nx))
    if chunks is not None:
        met = met.coalesce(chunks)
    border = met.where(~covered.holds()) if not covered.empty else met
    fetched = border.select("oid").join(index.points.select("oid", "x", "y"), "oid").where(test).select("oid")
    return fetched if covered.empty else met.where(covered.holds()).select("oid").unionAll(fetched)


def grid_count(index: ClusteredIndex, w: Window4) -> DataFrame:
    """Number of points in the window: covered cells from the directory, points read in border cells only."""
    over, covered = classify(index.spec, w)
    whole = index.directory.where(covered.holds()).agg(F.coalesce(F.sum("n"), F.lit(0)).alias("n"))
    border = index.points.where(_tile_filter(index, over) & over.holds() & ~covered.holds() & P.in_window(w)).agg(F.count(F.lit(1)).alias("n"))
    return whole.unionAll(border).agg(F.sum("n").cast("long").alias("n"))


def fetch(pc: DataFrame, oids: DataFrame) -> DataFrame:
    """Whole rows of the selected points."""
    return pc.join(oids, "oid", "left_semi")


def knn(index: ClusteredIndex, x: int, y: int, k: int) -> DataFrame:
    """The k nearest points of (x, y): (oid, d2), nearest first.

    A square grows until it holds k points; a second square, as wide as the k-th distance found, is sure to hold the answer.
    """
    d = index.spec.domain
    cell = max(d.width // index.spec.nx, d.height // index.spec.ny, 1)
    radius, widest = cell, max(d.width, d.height) + abs(x) + abs(y)
    while radius < widest and (grid_count(index, Window4(x - radius, y - radius, x + radius, y + radius)).first()[0] or 0) < k:
        radius *= 2
    d2 = P.dist2(F.col("x"), F.col("y"), F.lit(x).cast("long"), F.lit(y).cast("long"))

    def nearest(r: int) -> DataFrame:
        w = Window4(x - r, y - r, x + r, y + r)
        over, _ = classify(index.spec, w)
        return index.points.where(_tile_filter(index, over) & over.holds() & P.in_window(w)).select("oid", d2.alias("d2")).orderBy("d2", "oid").limit(k)

    found = nearest(radius).agg(F.max("d2")).first()[0]
    return nearest(math.isqrt(int(found)) + 1 if found is not None else radius)
