"""Placement of the join's sides.

agnostic: both sides are shuffled by cell, tasks read what comes. replicated: the small side, the
gridded rectangles, is copied to every executor; copying the points is ruled out at scale. sharded:
points stay split by tile, each file's min and max are its local directory, rectangles are copied.

Selections have no second side. agnostic: tasks read whatever split comes to them from the files.
local: the points are held in the executors' memory, split among them, and each task runs where its
part is held.
"""

from __future__ import annotations

from dataclasses import replace

from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from ..grid import GridSpec
from ..layout import ClusteredIndex, GridIndex, gridded_size, index_rects
from ..model import Window4
from ..operators import join as J
from ..operators import select as S

PLACEMENTS = ("agnostic", "replicated", "sharded")


def held(index: GridIndex | ClusteredIndex) -> GridIndex | ClusteredIndex:
    """The index with its tables in the executors' memory (on their disks beyond it) until :func:`release`."""
    tables = {"points": index.points.persist()} | ({"cell_oid": index.cell_oid.persist()} if isinstance(index, GridIndex) else {})
    for t in tables.values():
        t.count()
    return replace(index, **tables)


def release(index: GridIndex | ClusteredIndex) -> None:
    index.points.unpersist()
    if isinstance(index, GridIndex):
        index.cell_oid.unpersist()


def placed_select(index: GridIndex | ClusteredIndex, w: Window4, placement: str = "agnostic", method: str = "grid") -> DataFrame:
    """Oids in the window by a scan or the grid, under a placement; "local" expects an index from :func:`held`."""
    if placement not in ("agnostic", "local"):
        raise ValueError(f"{placement}: not one of agnostic, local")
    if placement == "local" and not index.points.storageLevel.useMemory:
        raise ValueError("local placement needs a held index")
    return S.scan_select(index.points, w) if method == "scan" else S.grid_select(index, w)


def placed_join(index: GridIndex | ClusteredIndex, rects: DataFrame, placement: str = "sharded") -> DataFrame:
    """(rid, oid) under a placement."""
    if placement == "agnostic":
        return J.index_probe_join(index, rects, strategy="merge")
    if placement == "replicated":
        return J.index_probe_join(index, rects, strategy="broadcast")
    if placement == "sharded":
        if not isinstance(index, ClusteredIndex):
            raise ValueError("sharding needs a clustered index")
        return sharded_join(index, rects)
    raise ValueError(f"{placement}: not one of {PLACEMENTS}")


def sharded_join(index: ClusteredIndex, rects: DataFrame) -> DataFrame:
    """The tile is part of the join key, so tiles without rectangles are pruned at run time."""
    rc = with_tile(index_rects(rects, index.spec), index.spec)
    small = J._sized(rc, "auto", gridded_size(rects, index.spec)[0])
    points = index.points.select("tile", "cell", "oid", "x", "y")
    return points.join(small, (points["tile"] == small["tile"]) & (points["cell"] == small["cell"]) & F.expr("covered OR (x >= xmin AND x <= xmax AND y >= ymin AND y <= ymax)")).select("rid", "oid")


def with_tile(cells: DataFrame, spec: GridSpec) -> DataFrame:
    ci, cj = (F.col("cell") % spec.nx).cast("int"), F.call_function("div", F.col("cell"), F.lit(spec.nx).cast("long")).cast("int")
    return cells.withColumn("tile", spec.tile_of(ci, cj))
