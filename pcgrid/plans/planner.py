"""Costs of the methods and the choice among them."""

from __future__ import annotations

from dataclasses import dataclass

from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from ..grid import classify, tessellate
from ..layout import ClusteredIndex, GridIndex, gridded_size, index_rects
from ..model import Window4
from ..operators import join as J
from ..operators import select as S


@dataclass(frozen=True)
class Estimate:
    """Points read, points fetched at random, and points tested, by method; the answer lies between ``least`` and ``most``."""

    scan: int
    lookup: int
    fetch: int
    tested: int
    least: int
    most: int


#: Sequential reads that a random fetch (a shuffle of the oid) costs, and the share of a scan from which a scan is chosen.
FETCH_COST = 8
SCAN_SHARE = 0.9
#: Pairs that brute force may test.
MOST_TESTS = 10_000_000_000


def estimate(index: GridIndex | ClusteredIndex, w: Window4) -> Estimate:
    """From the directory alone: cells for what is read and tested, the cells' measured extents for the bounds of the answer."""
    over, covered = classify(index.spec, w)
    c, n = F.col, F.col("n")
    within = (c("xlo") >= w.xmin) & (c("xhi") <= w.xmax) & (c("ylo") >= w.ymin) & (c("yhi") <= w.ymax)
    meets = (c("xlo") <= w.xmax) & (c("xhi") >= w.xmin) & (c("ylo") <= w.ymax) & (c("yhi") >= w.ymin)
    if w.empty:
        within = meets = F.lit(False)
    sums = index.directory.agg(F.sum(n), *[F.sum(F.when(on, n)) for on in (over.holds(), covered.holds(), within, meets)]).first()
    total, read, free, least, most = (int(v or 0) for v in sums)
    return Estimate(total, read, read - free, read - free, least, most)


def choose(index: GridIndex | ClusteredIndex, w: Window4) -> str:
    e = estimate(index, w)
    if isinstance(index, ClusteredIndex):
        return "scan" if e.lookup >= SCAN_SHARE * e.scan and e.tested >= SCAN_SHARE * e.scan else "grid"
    return "scan" if e.lookup + FETCH_COST * e.fetch >= e.scan else "grid"


def spatial_select(index: GridIndex | ClusteredIndex, w: Window4, method: str = "auto") -> DataFrame:
    method = choose(index, w) if method == "auto" else method
    return S.scan_select(index.points, w) if method == "scan" else S.grid_select(index, w)


def join_cost(index: ClusteredIndex, rects: DataFrame) -> dict[str, int]:
    """Gridded rectangles, pairs of points and rectangles tested by cell, and pairs tested by brute force."""
    rc = index_rects(rects, index.spec)
    by_cell = rc.groupBy("cell").agg(F.count(F.lit(1)).alias("m"))
    r = by_cell.join(index.directory.select("cell", "n"), "cell", "left").agg(F.sum("m"), F.sum(F.col("m") * F.coalesce("n", F.lit(0)))).first()
    points, n = index.directory.agg(F.sum("n")).first()[0] or 0, rects.count()
    return {"rect_cells": int(r[0] or 0), "cell_tests": int(r[1] or 0), "brute_tests": int(points) * n}


def choose_join(index: ClusteredIndex, rects: DataFrame) -> str:
    """probe while the gridded rectangles may be broadcast, or some are so large that they go by levels; merge beyond."""
    rows, widest = gridded_size(rects, index.spec)
    return "probe" if rows <= J.BROADCAST_ROWS or widest > J.MOST_CELLS else "merge"


def spatial_join(index: GridIndex | ClusteredIndex, rects: DataFrame, method: str = "auto") -> DataFrame:
    """(rid, oid): the contains-join as an equi-join on cells, by the chosen method."""
    if method == "auto":
        method = choose_join(index, rects) if isinstance(index, ClusteredIndex) else "probe"
    if method == "brute":
        tests = int(index.directory.agg(F.sum("n")).first()[0] or 0) * rects.count()
        if tests > MOST_TESTS:
            raise ValueError(f"{tests} tests by brute force; at most {MOST_TESTS}")
        return J.brute_join(index.points, rects)
    if method == "probe":
        return J.index_probe_join(index, rects)
    return J.cell_merge_join(index, index_rects(rects, index.spec), index.spec, salts="auto")


def touched_cells(index: ClusteredIndex, w: Window4) -> int:
    return tessellate(index.spec, w).cells
