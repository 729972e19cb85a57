"""Point-in-rectangle joins: brute force, index probes, cell-by-cell merges, and joins around them."""

from __future__ import annotations

from dataclasses import replace

import numpy as np
import pandas as pd
from pyspark import cloudpickle
from pyspark.sql import Column, DataFrame, Window
from pyspark.sql import functions as F

from .. import storage
from ..functions import predicates as P
from ..grid import FractionalGridSpec, GridSpec, classify, domain_of, tiles_in
from ..layout import ClusteredIndex, GridIndex, cells_of, gridded_size, index_rects, levels
from ..model import Window4
from ..plans import parallel

cloudpickle.register_pickle_by_value(__import__(__name__, fromlist=["_"]))

#: Rows of gridded rectangles that may be broadcast, some 10 MB; beyond them the join shuffles.
BROADCAST_ROWS = 250_000
#: Cells of one rectangle from which it is gridded coarser.
MOST_CELLS = 4_096
#: Points of a cell that one task of a shuffled join may get; cells above it are salted, at most so many of them.
HOT_POINTS = 1_000_000
MOST_HOT = 100_000
#: Tests of a point against a rectangle beyond which a join cuts its cells into finer ones.
MANY_TESTS = 10_000_000_000
#: Parts a side that a cell may be cut into, and the tests that a row made by cutting has to save.
CUTS = (2, 4, 8, 16, 32, 64)
TESTS_A_ROW = 1_000
#: Tests beyond which rectangles' points are counted by rank, and points of a task then.
MANY_COUNTS = 100_000_000
COLUMN_POINTS = 500_000
STRATEGIES = ("auto", "broadcast", "merge", "shuffle_hash", "none")
_X = "x >= xmin AND x <= xmax"
_Y = "y >= ymin AND y <= ymax"


def brute_join(pc: DataFrame, rects: DataFrame, boundary: str = "closed") -> DataFrame:
    """(rid, oid) by the definition: every point against every rectangle, the ground truth. Beyond ``MANY_TESTS`` tests, every point against every rectangle that reaches into the point's bin, with bins about as large as rectangles."""
    if pc.count() * (held := rects.count()) <= MANY_TESTS:
        return pc.alias("p").join(rects.alias("r"), P.in_rect(boundary, "p.", "r.")).select("rid", "oid")
    spec = _bins(pc, rects, held)
    points, rc = with_cells(pc, spec), index_rects(rects, spec).drop("covered")
    rc = _sized(rc, "auto", gridded_size(rects, spec)[0])
    return points.alias("p").join(rc.alias("r"), (F.col("p.cell") == F.col("r.cell")) & P.in_rect(boundary, "p.", "r.")).select("rid", "oid")


def _bins(pc: DataFrame, rects: DataFrame, held: int) -> GridSpec:
    """A grid over the points whose cells are about as large as the mean rectangle; coarser where wide ones would make many rows."""
    domain = domain_of(pc)
    whole = all(df.schema[c].dataType.typeName() not in ("double", "float") for df, names in ((pc, "x y"), (rects, "xmin xmax ymin ymax")) for c in names.split())
    w, h = rects.agg(F.avg(F.col("xmax") - F.col("xmin")), F.avg(F.col("ymax") - F.col("ymin"))).first()
    side = lambda extent, mean: int(min(1_024, max(1, extent // max(1, mean or 1))))
    spec = (GridSpec if whole else FractionalGridSpec)(domain, side(domain.width, w), side(domain.height, h))
    while spec.cells > 1 and gridded_size(rects, spec)[0] > 16 * held:
        spec = replace(spec, nx=max(1, spec.nx // 2), ny=max(1, spec.ny // 2))
    return spec


def _sized(rc: DataFrame, strategy: str, rows: int | None = None) -> DataFrame:
    """``rc`` with the hint of the strategy; a broadcast only behind a check of its rows, counted here where ``rows`` is not given."""
    if strategy not in STRATEGIES:
        raise ValueError(f"{strategy}: not one of {STRATEGIES}")
    if strategy in ("auto", "broadcast"):
        small = storage.within_rows(rc, BROADCAST_ROWS) if rows is None else rows <= BROADCAST_ROWS
        return F.broadcast(rc) if small else rc.hint("merge")
    return rc if strategy == "none" else rc.hint(strategy)


def hot_cells(directory: DataFrame, most_points: int = HOT_POINTS) -> DataFrame | None:
    """(cell, salts) of the cells with more points than a task should get, None if there is none. At most ``MOST_HOT`` rows: the limit rises with the cloud."""
    total = directory.agg(F.sum("n")).first()[0] or 0
    limit = max(most_points, total // MOST_HOT)
    hot = directory.where(F.col("n") > limit).select("cell", F.ceil(F.col("n") / limit).cast("int").alias("salts"))
    return None if hot.isEmpty() else hot


def _salted(points: DataFrame, rc: DataFrame, directory: DataFrame | None, salts: int | str) -> tuple[DataFrame, DataFrame]:
    """Both sides with ``_salt``, as far as salts are wanted: a number for all cells, or 'auto' for those that the directory knows to be hot."""
    hot = hot_cells(directory) if salts == "auto" and directory is not None else None
    if hot is not None:
        known = F.broadcast(hot)
        points = points.join(known, "cell", "left").withColumn("_salt", F.coalesce(F.pmod("oid", F.col("salts")), F.lit(0)).cast("int")).drop("salts")
        rc = rc.join(known, "cell", "left").withColumn("_salt", F.explode(F.sequence(F.lit(0), F.coalesce("salts", F.lit(1)) - 1))).drop("salts")
    elif isinstance(salts, int) and salts > 1:
        points = points.withColumn("_salt", F.pmod("oid", F.lit(salts)).cast("int"))
        rc = rc.withColumn("_salt", F.explode(F.sequence(F.lit(0), F.lit(salts - 1))))
    return points, rc


def _spans(spec: GridSpec, parts: int) -> tuple[GridSpec, tuple[Column, Column, Column, Column]]:
    """The grid with cells cut into ``parts`` a side, and its first and last columns and rows that a gridded rectangle has in its cell."""
    fine, c = replace(spec, nx=spec.nx * parts, ny=spec.ny * parts), F.col
    ci, cj = (c("cell") % spec.nx).cast("int") * parts, F.call_function("div", c("cell"), F.lit(spec.nx).cast("long")).cast("int") * parts
    return fine, (F.greatest(fine.column_of(c("xmin")), ci), F.least(fine.column_of(c("xmax")), ci + (parts - 1)), F.greatest(fine.row_of(c("ymin")), cj), F.least(fine.row_of(c("ymax")), cj + (parts - 1)))


def _parts(rc: DataFrame, spec: GridSpec, directory: DataFrame, salts: int | str, rows: int | None = None) -> tuple[int, int | None]:
    """(parts a side to cut cells into, rows of ``rc`` then). 1 while tests are few, or where hot cells are to be salted; a side that may be broadcast stays so."""
    points = int(directory.agg(F.sum("n")).first()[0] or 0)
    rows = rc.count() if rows is None else rows
    if rows * points <= MANY_TESTS * spec.cells or salts == "auto" and hot_cells(directory) is not None:
        return 1, rows
    made = lambda i0, i1, j0, j1: (i1 - i0 + 1).cast("long") * (j1 - j0 + 1)
    sizes = [rows, *rc.agg(*[F.sum(made(*_spans(spec, k)[1])) for k in CUTS]).first()]
    cost = {k: rows * points // (spec.cells * k * k) + rows * TESTS_A_ROW for k, rows in zip((1, *CUTS), sizes) if k == 1 or sizes[0] > BROADCAST_ROWS or rows <= BROADCAST_ROWS}
    best = min(cost, key=cost.get)
    return best, sizes[(1, *CUTS).index(best)]


def _cut(points: DataFrame, rc: DataFrame, spec: GridSpec, parts: int) -> tuple[DataFrame, DataFrame]:
    """Both sides with the cells of the finer grid, which nest in those of ``spec``; covered cells stay so."""
    if parts == 1:
        return points, rc
    fine, (i0, i1, j0, j1) = _spans(spec, parts)
    rows = rc.withColumn("_i", F.explode(F.sequence(i0, i1))).withColumn("_j", F.explode(F.sequence(j0, j1)))
    return points.withColumn("cell", fine.cell_of(F.col("x"), F.col("y"))), rows.withColumn("cell", F.col("_j").cast("long") * fine.nx + F.col("_i")).drop("_i", "_j")


def _pairs(points: DataFrame, rc: DataFrame, strategy: str, style: str, skip_covered: bool, how: str = "inner", rows: int | None = None,
           directory: DataFrame | None = None, salts: int | str = 1, spec: GridSpec | None = None, parts: int | None = None) -> DataFrame:
    """Points (with x, y) joined to gridded rectangles on the cell, and on a salt where a cell is hot and the join shuffles.

    With ``spec``, the sides' grid, cells are cut finer where the directory tells of many tests (or into the given ``parts``).
    """
    test = f"({_X}) AND ({_Y})"
    if spec is not None and directory is not None:
        if parts is None:
            parts, made = _parts(rc, spec, directory, salts, rows)
            rows = made if parts > 1 else rows
        points, rc = _cut(points, rc, spec, parts)
    if strategy in ("auto", "broadcast") and rows is not None and rows <= BROADCAST_ROWS:
        salts = 1
    points, rc = _salted(points, rc, directory, salts)
    rc = _sized(rc, strategy, rows)
    same = points["cell"] == rc["cell"]
    if "_salt" in points.columns:
        same = same & (points["_salt"] == rc["_salt"])
    if style == "candidates":
        x_test = f"covered OR ({_X})" if skip_covered else _X
        y_test = f"covered OR ({_Y})" if skip_covered else _Y
        return points.join(rc, same & F.expr(x_test)).where(y_test)
    if style != "conjunct":
        raise ValueError(style)
    return points.join(rc, same & F.expr(f"covered OR ({test})" if skip_covered else test), how)


def _default_pairs(index: GridIndex, rc: DataFrame, strategy: str, skip_covered: bool, rows: int | None = None, salts: int | str = 1, columns: tuple[str, ...] = ()) -> DataFrame:
    """Oids of shared cells; covered ones are pairs as they are, the others are tested on the coordinates fetched for them."""
    parts, made = _parts(rc, index.spec, index.directory, salts, rows)
    known, free = _fetched(index, rc, skip_covered and not columns, columns)
    paired = lambda points, k, n: _pairs(points, rc, strategy, "conjunct", skip_covered, "inner", n, index.directory, salts, index.spec, k).select("rid", "oid", *columns)
    if parts == 1:
        return paired(known if free is None else known.unionAll(free), 1, rows)
    return paired(known, parts, made) if free is None else paired(known, parts, made).unionAll(paired(free, 1, rows))


def _fetched(index: GridIndex, rc: DataFrame, skip_covered: bool, columns: tuple[str, ...] = ()) -> tuple[DataFrame, DataFrame | None]:
    """(cell, oid, x, y) of the cells that rectangles overlap: coordinates are fetched once an oid, however many rectangles share its cell. Apart, with nulls, those of cells that all their rectangles cover."""
    tested = F.bool_or(~F.col("covered") if skip_covered else F.lit(True))
    cells = rc.groupBy("cell").agg(tested.alias("_tested"))
    oids = index.cell_oid.select("cell", "oid").join(F.broadcast(cells) if index.spec.cells <= BROADCAST_ROWS else cells, "cell")
    known = oids.where("_tested").select("cell", "oid").join(index.points.select("oid", "x", "y", *columns), "oid").select("cell", "oid", "x", "y", *columns)
    if not skip_covered:
        return known, None
    return known, oids.where("NOT _tested").select("cell", "oid", *[F.lit(None).cast(index.points.schema[c].dataType).alias(c) for c in ("x", "y")])


def index_probe_join(index: GridIndex | ClusteredIndex, rects: DataFrame, strategy: str = "auto", style: str = "conjunct",
                     skip_covered: bool = True, prune_rects: int = 0, chunks: int | None = None, by: str = "even", columns: tuple[str, ...] = ()) -> DataFrame:
    """(rid, oid) by probing the point index with each rectangle's cells; ``columns`` of the points come along.

    Points stream past a hash table of the rectangles' cells; where that is too large to be broadcast the
    join shuffles, and cells that the directory knows to be hot are salted. Collections with a rectangle
    over more than ``MOST_CELLS`` cells go by several levels. For up to ``prune_rects`` rectangles the
    driver pushes the tiles they touch to the scan instead, so that only those are read. ``chunks`` divides
    the rectangles, evenly or ``by`` "area", into so many probes of their own; nothing passes between them.
    """
    if chunks is not None:
        split = {"even": parallel.split_even, "area": parallel.split_by_area}[by]
        dealt = storage.stored(split(rects, chunks), "chunks")
        return _all([index_probe_join(index, dealt.where(F.col("chunk") == k).drop("chunk"), strategy, style, skip_covered, prune_rects, columns=columns) for k in range(chunks)])
    rows, widest = gridded_size(rects, index.spec)
    if isinstance(index, GridIndex):
        return _default_pairs(index, index_rects(rects, index.spec), strategy, skip_covered, rows, "auto", columns)
    if widest > MOST_CELLS:
        return two_level_join(index, rects, MOST_CELLS, strategy, columns)
    rc = index_rects(rects, index.spec)
    points = index.points
    if prune_rects and storage.within_rows(rects, prune_rects):
        tiles: set[int] = set()
        for r in rects.collect():
            tiles.update(tiles_in(index.spec, classify(index.spec, Window4(r["xmin"], r["ymin"], r["xmax"], r["ymax"]))[0]))
        points = points.where(F.col("tile").isin(sorted(tiles)))
    return _pairs(points.select("cell", "oid", "x", "y", *columns), rc, strategy, style, skip_covered, rows=rows, directory=index.directory, salts="auto", spec=index.spec).select("rid", "oid", *columns)


def _all(parts: list[DataFrame]) -> DataFrame:
    out = parts[0]
    for part in parts[1:]:
        out = out.unionAll(part)
    return out


def cell_merge_join(index: GridIndex | ClusteredIndex, rect_cells: DataFrame, rect_spec: GridSpec, rects: DataFrame | None = None,
                    strategy: str = "merge", style: str = "conjunct", skip_covered: bool = True, salts: int | str = 1, chunks: int | None = None) -> DataFrame:
    """(rid, oid) by bringing equal cells of points and rectangles together.

    Both sides must share one grid; a rectangle side on another grid is gridded again if ``rects`` is
    given. A point lies in one cell only, so no pair comes twice. ``salts`` spreads the points of a hot
    cell over as many tasks, at the cost of as many copies of the cell's rectangles; "auto" takes them
    from the directory. ``chunks`` divides the cells into so many even runs, each merged by itself from
    the tiles and row groups that hold it.
    """
    if rect_spec != index.spec:
        if rects is None:
            raise ValueError("the sides are on different grids")
        rect_cells = index_rects(rects, index.spec)
    if chunks is not None:
        return _all([_merged(_part(index, run), rect_cells.where(F.col("cell").between(*run)), strategy, style, skip_covered, salts) for run in parallel.cell_runs(index.spec, chunks)])
    return _merged(index, rect_cells, strategy, style, skip_covered, salts)


def _merged(index: GridIndex | ClusteredIndex, rect_cells: DataFrame, strategy: str, style: str, skip_covered: bool, salts: int | str) -> DataFrame:
    if isinstance(index, GridIndex):
        return _default_pairs(index, rect_cells, strategy, skip_covered, salts=salts)
    return _pairs(index.points.select("cell", "oid", "x", "y"), rect_cells, strategy, style, skip_covered, directory=index.directory, salts=salts, spec=index.spec).select("rid", "oid")


def _part(index: GridIndex | ClusteredIndex, run: tuple[int, int]) -> GridIndex | ClusteredIndex:
    """The index's cells of a run; of a clustered one only the tiles in whose rows the run lies."""
    inside = F.col("cell").between(*run)
    if isinstance(index, GridIndex):
        return replace(index, directory=index.directory.where(inside), cell_oid=index.cell_oid.where(inside))
    spec = index.spec
    first, last = (cell // spec.nx >> spec.tile_shift for cell in run)
    tiles = F.col("tile").between(first * spec.tiles_across, (last + 1) * spec.tiles_across - 1) if "tile" in index.points.columns else F.lit(True)
    return replace(index, points=index.points.where(tiles & inside), directory=index.directory.where(inside))


def two_level_join(index: ClusteredIndex, rects: DataFrame, max_cells: int = 256, strategy: str = "auto", columns: tuple[str, ...] = ()) -> DataFrame:
    """As the probe, with each rectangle on the finest of ever coarser grids on which it overlaps at most ``max_cells`` cells: that bounds the rows made per rectangle. Where that leaves many tests, cells are cut again for the join."""
    grids = levels(index.spec)
    level = F.lit(len(grids) - 1)
    for k in reversed(range(len(grids) - 1)):
        level = F.when(cells_of(grids[k]) <= max_cells, F.lit(k)).otherwise(level)
    sizes = {r["level"]: r["cells"] for r in _levelled(rects, level, grids).groupBy("level").agg(F.sum("cells").alias("cells")).collect()}
    parts = []
    for k, rows in sorted(sizes.items()) or [(0, 0)]:
        points = index.points.select("oid", "x", "y", *columns, "cell" if k == 0 else grids[k].cell_of(F.col("x"), F.col("y")).alias("cell"))
        own = index_rects(rects.where(level == k), grids[k])
        parts.append(_pairs(points, own, strategy, "conjunct", True, rows=rows, directory=index.directory, salts="auto" if k == 0 else 1, spec=grids[k]).select("rid", "oid", *columns))
    return _all(parts)


def _levelled(rects: DataFrame, level: Column, grids: list[GridSpec]) -> DataFrame:
    """(level, cells) of each rectangle."""
    cells = F.lit(0).cast("long")
    for k, grid in enumerate(grids):
        cells = F.when(level == k, cells_of(grid)).otherwise(cells)
    return rects.select(level.alias("level"), cells.alias("cells"))


def points_in_any(index: ClusteredIndex, rects: DataFrame, how: str = "left_semi", strategy: str = "auto") -> DataFrame:
    """Oids that lie in some rectangle (left_semi) or in none (left_anti)."""
    rc, (rows, _) = index_rects(rects, index.spec), gridded_size(rects, index.spec)
    return _pairs(index.points.select("cell", "oid", "x", "y"), rc, strategy, "conjunct", True, how, rows).select("oid")


def rects_without(index: ClusteredIndex, rects: DataFrame) -> DataFrame:
    """Rectangles that hold no point."""
    return rects.join(index_probe_join(index, rects).select("rid").distinct(), "rid", "left_anti").select("rid")


def count_by_rect(index: ClusteredIndex, rects: DataFrame, use_directory: bool = True, strategy: str = "auto") -> DataFrame:
    """(rid, n) for every rectangle, 0 included. Covered cells are counted by the directory; counts are summed before the shuffle. Beyond ``MANY_COUNTS`` tests, points are counted by rank in the columns of the grid, without a test of pairs."""
    rc, (rows, _) = index_rects(rects, index.spec), gridded_size(rects, index.spec)
    points = index.points.select("cell", "oid", "x", "y")
    if use_directory and rows * int(index.directory.agg(F.sum("n")).first()[0] or 0) > MANY_COUNTS * index.spec.cells:
        found = _counts_by_column(index, rects)
    elif use_directory:
        whole = _sized(rc.where("covered"), strategy, rows).join(index.directory.select("cell", "n"), "cell").groupBy("rid").agg(F.sum("n").alias("n"))
        border = _pairs(points, rc.where("NOT covered"), strategy, "conjunct", False, rows=rows).groupBy("rid").agg(F.count(F.lit(1)).alias("n"))
        found = whole.unionAll(border).groupBy("rid").agg(F.sum("n").alias("n"))
    else:
        found = _pairs(points, rc, strategy, "conjunct", True, rows=rows).groupBy("rid").agg(F.count(F.lit(1)).alias("n"))
    return rects.select("rid").join(found, "rid", "left").select("rid", F.coalesce("n", F.lit(0)).cast("long").alias("n"))


def _counts_by_column(index: ClusteredIndex, rects: DataFrame) -> DataFrame:
    """(rid, n) from the grid's columns: one row of a rectangle for each column that it reaches, however high it is.

    Counts add up over any division of the points, so a full column is dealt by oid to tasks of at most
    about ``COLUMN_POINTS``, each with the column's rectangles.
    """
    spec, d = index.spec, index.spec.domain
    held = rects.where((F.col("xmin") <= F.col("xmax")) & (F.col("ymin") <= F.col("ymax")) & (F.col("xmax") >= d.x0) & (F.col("xmin") <= d.x1))
    shares = index.directory.groupBy("ci").agg(F.ceil(F.sum("n") / COLUMN_POINTS).cast("int").alias("_shares"))
    shares = F.broadcast(shares) if spec.nx <= BROADCAST_ROWS else shares
    points = index.points.select((F.col("cell") % spec.nx).cast("int").alias("ci"), "oid", "x", "y").join(shares, "ci").select("ci", F.pmod("oid", F.col("_shares")).cast("int").alias("share"), "x", "y")
    sides = held.withColumn("ci", F.explode(F.sequence(spec.column_of(F.col("xmin")), spec.column_of(F.col("xmax"))))).join(shares, "ci")
    sides = sides.select("ci", F.explode(F.sequence(F.lit(0), F.col("_shares") - 1)).alias("share"), "rid", "xmin", "ymin", "xmax", "ymax")

    def count(points: pd.DataFrame, rects: pd.DataFrame) -> pd.DataFrame:
        n = points_in_rects(*(points[c].to_numpy() for c in ("x", "y")), *(rects[c].to_numpy() for c in ("xmin", "ymin", "xmax", "ymax")))
        return pd.DataFrame({"rid": rects["rid"], "n": n})[n > 0]

    each = points.groupBy("ci", "share").cogroup(sides.groupBy("ci", "share")).applyInPandas(count, "rid int, n long")
    return each.groupBy("rid").agg(F.sum("n").alias("n"))


def points_in_rects(x, y, xmin, ymin, xmax, ymax) -> np.ndarray:
    """How many of the points lie in each rectangle, in time by the logarithm of the points.

    Points stand in the order of x, as their ranks by y; a rectangle is a run of places and a run of
    ranks. Ranks are dealt bit by bit, the highest first, zeros before ones, and the run of places
    follows the bits of a rank's bound; at each one bit, the zeros in the run lie below the bound.
    """
    if not len(x) or not len(xmin):
        return np.zeros(len(xmin), np.int64)
    order = np.argsort(x, kind="stable")
    x, y = x[order], y[order]
    by_y = np.argsort(y, kind="stable")
    ranks = np.empty(len(y), np.int32)
    ranks[by_y] = np.arange(len(y), dtype=np.int32)
    y = y[by_y]
    start, end = np.searchsorted(x, xmin, "left"), np.searchsorted(x, xmax, "right")
    low, high = np.searchsorted(y, ymin, "left"), np.searchsorted(y, ymax, "right")
    end = np.maximum(end, start)
    bound, a, b = np.concatenate([low, high]), np.concatenate([start, start]), np.concatenate([end, end])
    below = np.zeros(len(bound), np.int64)
    for bit in reversed(range(len(ranks).bit_length())):
        one = (ranks >> bit & 1).astype(bool)
        zeros = np.concatenate([[0], np.cumsum(~one)])
        za, zb, up = zeros[a], zeros[b], (bound >> bit & 1).astype(bool)
        below += np.where(up, zb - za, 0)
        a, b = np.where(up, zeros[-1] + a - za, za), np.where(up, zeros[-1] + b - zb, zb)
        ranks = np.concatenate([ranks[~one], ranks[one]])
    return np.maximum(below[len(low):] - below[:len(low)], 0)


def tiling_join(pc: DataFrame, spec: GridSpec, tiles: DataFrame) -> DataFrame:
    """(rid, oid) against half-open tiles: exactly one for each point in the domain."""
    rc = index_rects(tiles, spec).drop("covered")
    points = with_cells(pc, spec)
    return points.join(_sized(rc, "auto"), (points["cell"] == rc["cell"]) & F.expr("x >= xmin AND x < xmax AND y >= ymin AND y < ymax")).select("rid", "oid")


def with_cells(pc: DataFrame, spec: GridSpec) -> DataFrame:
    return pc.select("oid", "x", "y", spec.cell_of(F.col("x"), F.col("y")).alias("cell"))


def multi_select(index: ClusteredIndex, windows: dict[str, Window4]) -> DataFrame:
    """(name, oid) of several windows in one pass."""
    rows = [(i, w.xmin, w.ymin, w.xmax, w.ymax) for i, w in enumerate(windows.values())]
    spark = index.points.sparkSession
    rects = spark.createDataFrame(rows, "rid int, xmin long, ymin long, xmax long, ymax long")
    names = spark.createDataFrame([(i, n) for i, n in enumerate(windows)], "rid int, name string")
    return index_probe_join(index, rects).join(F.broadcast(names), "rid").select("name", "oid")


def dwithin_join(a: DataFrame, b: DataFrame, d: int, same: bool = False, salts: int = 1) -> DataFrame:
    """(oid, oid2) of points at most d apart. Cells are d wide, so partners lie in the nine cells around; with ``same``, each pair once.

    ``salts`` deals the first side's points of a crowded cell to as many tasks, each with a copy of the second side's.
    """
    size = max(1, d)
    cell = lambda v: F.floor(F.col(v) / size).cast("long")
    left = a.select("oid", "x", "y", cell("x").alias("_i"), cell("y").alias("_j"))
    near = F.sequence(F.lit(-1).cast("long"), F.lit(1).cast("long"))
    right = b.select(F.col("oid").alias("oid2"), F.col("x").alias("x2"), F.col("y").alias("y2"), cell("x").alias("_ci"), cell("y").alias("_cj"))
    right = right.withColumn("_di", F.explode(near)).withColumn("_dj", F.explode(near)).select("oid2", "x2", "y2", (F.col("_ci") + F.col("_di")).alias("_i"), (F.col("_cj") + F.col("_dj")).alias("_j"))
    close = (F.abs(F.col("x") - F.col("x2")) <= d) & (F.abs(F.col("y") - F.col("y2")) <= d) & (P.dist2(F.col("x"), F.col("y"), F.col("x2"), F.col("y2")) <= d * d)
    if same:
        close = close & (F.col("oid") < F.col("oid2"))
    if salts > 1:
        left = left.withColumn("_salt", F.pmod("oid", F.lit(salts)).cast("int"))
        right = right.withColumn("_salt", F.explode(F.sequence(F.lit(0), F.lit(salts - 1))))
    return left.join(right, ["_i", "_j", *["_salt"] * (salts > 1)]).where(close).select("oid", "oid2")


def interval_join(points: DataFrame, at: str, intervals: DataFrame, low: str, high: str, width: int) -> DataFrame:
    """Points joined to the closed intervals that hold them, by bins of ``width`` on one axis."""
    bin_of = lambda c: F.floor(F.col(c) / width).cast("long")
    left = points.withColumn("_bin", bin_of(at))
    right = intervals.where(F.col(low) <= F.col(high)).withColumn("_bin", F.explode(F.sequence(bin_of(low), bin_of(high))))
    return left.join(right, (left["_bin"] == right["_bin"]) & (F.col(at) >= F.col(low)) & (F.col(at) <= F.col(high))).drop("_bin")


def asof_join(left: DataFrame, right: DataFrame, by: str, on: str, value: str, key: str) -> DataFrame:
    """Each left row with the last ``value`` of ``right`` at or before its ``on``, within ``by``; ties go to the largest value. One shuffle by key."""
    rows = left.select(by, on, F.col(key), F.lit(None).cast(right.schema[value].dataType).alias("_v"), F.lit(1).alias("_side")).unionByName(
        right.select(by, on, F.lit(None).cast(left.schema[key].dataType).alias(key), F.col(value).alias("_v"), F.lit(0).alias("_side")))
    w = Window.partitionBy(by).orderBy(on, "_side", "_v").rowsBetween(Window.unboundedPreceding, 0)
    return rows.withColumn("found", F.last("_v", ignorenulls=True).over(w)).where("_side = 1").select(key, by, on, F.col("found").alias(value))


def cell_sweep_pandas(index: ClusteredIndex, rect_cells: DataFrame) -> DataFrame:
    """The cell-by-cell merge as a grouped pandas function: points of a cell sorted by x, each rectangle's run found by search. An ablation of the built-in join; a cell must fit a worker."""
    def sweep(points: pd.DataFrame, rects: pd.DataFrame) -> pd.DataFrame:
        points = points.sort_values("x")
        x, y, oid = (points[c].to_numpy() for c in ("x", "y", "oid"))
        a, b = np.searchsorted(x, rects["xmin"].to_numpy(), "left"), np.searchsorted(x, rects["xmax"].to_numpy(), "right")
        rid, out = [], []
        for k, (i, j) in enumerate(zip(a, b)):
            on = (y[i:j] >= rects["ymin"].iloc[k]) & (y[i:j] <= rects["ymax"].iloc[k])
            out.append(oid[i:j][on])
            rid.append(np.full(int(on.sum()), rects["rid"].iloc[k]))
        return pd.DataFrame({"rid": np.concatenate(rid) if rid else [], "oid": np.concatenate(out) if out else []}).astype({"rid": "int32", "oid": "int64"})

    return index.points.select("cell", "oid", "x", "y").groupBy("cell").cogroup(rect_cells.groupBy("cell")).applyInPandas(sweep, "rid int, oid long")
