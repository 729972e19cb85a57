"""The regular grid: domains, cells, tiles, tessellation of a window, cell orders."""

from __future__ import annotations

import json
import math
from dataclasses import asdict, dataclass

from pyspark.sql import Column, DataFrame
from pyspark.sql import functions as F

from .model import Window4, div


@dataclass(frozen=True)
class Domain:
    x0: int
    x1: int
    y0: int
    y1: int

    @property
    def width(self) -> int:
        return self.x1 - self.x0 + 1

    @property
    def height(self) -> int:
        return self.y1 - self.y0 + 1

    def window(self) -> Window4:
        return Window4(self.x0, self.y0, self.x1, self.y1)

    def centred(self, side_ppm: int) -> Window4:
        """The window in the middle whose sides are ``side_ppm`` millionths of the domain's extents."""
        low, high, all_ = 1_000_000 - side_ppm, 1_000_000 + side_ppm, 2_000_000
        x, y = self.x1 - self.x0, self.y1 - self.y0
        return Window4(self.x0 + x * low // all_, self.y0 + y * low // all_, self.x0 + x * high // all_, self.y0 + y * high // all_)


def domain_of(pc: DataFrame) -> Domain:
    """Extent of the points: one aggregate of two columns. An empty cloud has the domain of one cell at the origin."""
    r = pc.agg(F.min("x"), F.max("x"), F.min("y"), F.max("y")).first()
    if r[0] is None:
        return Domain(0, 0, 0, 0)
    return Domain(math.floor(r[0]), math.ceil(r[1]), math.floor(r[2]), math.ceil(r[3]))


@dataclass(frozen=True)
class CellRange:
    """Cells ci0..ci1 by cj0..cj1, ends included; empty when a start exceeds its end."""

    ci0: int
    ci1: int
    cj0: int
    cj1: int

    @property
    def empty(self) -> bool:
        return self.ci0 > self.ci1 or self.cj0 > self.cj1

    @property
    def cells(self) -> int:
        return 0 if self.empty else (self.ci1 - self.ci0 + 1) * (self.cj1 - self.cj0 + 1)

    def holds(self) -> Column:
        if self.empty:
            return F.lit(False)
        return F.col("ci").between(self.ci0, self.ci1) & F.col("cj").between(self.cj0, self.cj1)


@dataclass(frozen=True)
class GridSpec:
    domain: Domain
    nx: int
    ny: int
    tile_shift: int = 3  # a tile is 2**tile_shift cells wide and high

    @classmethod
    def for_target(cls, domain: Domain, n: int, points_per_cell: int = 30_000, tile_shift: int = 3) -> GridSpec:
        side = max(1, math.isqrt(max(1, n // points_per_cell)))
        return cls(domain, side, side, tile_shift)

    @property
    def cells(self) -> int:
        return self.nx * self.ny

    @property
    def tiles_across(self) -> int:
        return (self.nx - 1 >> self.tile_shift) + 1

    # -- from coordinates to cells; monotone in each axis, which all exactness rests on
    def column_of(self, x: Column) -> Column:
        return self._axis(x, self.domain.x0, self.domain.width, self.nx)

    def row_of(self, y: Column) -> Column:
        return self._axis(y, self.domain.y0, self.domain.height, self.ny)

    def _axis(self, v: Column, low: int, extent: int, n: int) -> Column:
        whole = F.floor(v).cast("long") if self.fractional else v
        held = F.least(F.greatest(whole - F.lit(low).cast("long"), F.lit(0).cast("long")), F.lit(extent - 1).cast("long"))
        return div(held * F.lit(n).cast("long"), F.lit(extent).cast("long")).cast("int")

    fractional = False

    def cell_of(self, x: Column, y: Column) -> Column:
        return self.row_of(y).cast("long") * self.nx + self.column_of(x)

    def tile_of(self, ci: Column, cj: Column) -> Column:
        return (F.shiftright(cj, self.tile_shift) * self.tiles_across + F.shiftright(ci, self.tile_shift)).cast("int")

    # -- the same on the driver
    def column(self, x: float) -> int:
        return min(max(math.floor(x) - self.domain.x0, 0), self.domain.width - 1) * self.nx // self.domain.width

    def row(self, y: float) -> int:
        return min(max(math.floor(y) - self.domain.y0, 0), self.domain.height - 1) * self.ny // self.domain.height

    def x_start(self, i: int) -> int:
        return self.domain.x0 - (-i * self.domain.width // self.nx)

    def y_start(self, j: int) -> int:
        return self.domain.y0 - (-j * self.domain.height // self.ny)

    def x_end(self, i: int) -> int:
        """A bound of the coordinates in column ``i``: the largest one of whole numbers, of fractions the next column's start (the domain's end for the last)."""
        if self.fractional:
            return self.domain.x1 if i == self.nx - 1 else self.x_start(i + 1)
        return self.x_start(i + 1) - 1

    def y_end(self, j: int) -> int:
        if self.fractional:
            return self.domain.y1 if j == self.ny - 1 else self.y_start(j + 1)
        return self.y_start(j + 1) - 1

    def extent(self, ci: int, cj: int) -> Window4:
        return Window4(self.x_start(ci), self.y_start(cj), self.x_end(ci), self.y_end(cj))

    def to_json(self) -> str:
        return json.dumps(asdict(self) | {"fractional": self.fractional})

    @staticmethod
    def from_json(text: str) -> GridSpec:
        raw = json.loads(text)
        kind = FractionalGridSpec if raw.pop("fractional", False) else GridSpec
        return kind(Domain(**raw.pop("domain")), **raw)


class FractionalGridSpec(GridSpec):
    """The grid over floating-point coordinates; cells by the floor, which keeps the map monotone."""

    fractional = True


def with_cell(pc: DataFrame, spec: GridSpec) -> DataFrame:
    """``pc`` with ci, cj, cell; inside generated code, no function call per row."""
    return pc.withColumns({"ci": spec.column_of(F.col("x")), "cj": spec.row_of(F.col("y"))}).withColumn("cell", F.col("cj").cast("long") * spec.nx + F.col("ci"))


def tessellate(spec: GridSpec, w: Window4) -> CellRange:
    """The cells a window overlaps, as index ranges; on the driver, never enumerated."""
    d = spec.domain
    if w.empty or w.xmax < d.x0 or w.xmin > d.x1 or w.ymax < d.y0 or w.ymin > d.y1:
        return CellRange(0, -1, 0, -1)
    return CellRange(spec.column(w.xmin), spec.column(w.xmax), spec.row(w.ymin), spec.row(w.ymax))


def classify(spec: GridSpec, w: Window4) -> tuple[CellRange, CellRange]:
    """(overlapped, covered): covered cells lie wholly inside the window and are a block of the overlapped ones."""
    over = tessellate(spec, w)
    if over.empty:
        return over, over
    ci0 = over.ci0 if spec.x_start(over.ci0) >= w.xmin else over.ci0 + 1
    ci1 = over.ci1 if spec.x_end(over.ci1) <= w.xmax else over.ci1 - 1
    cj0 = over.cj0 if spec.y_start(over.cj0) >= w.ymin else over.cj0 + 1
    cj1 = over.cj1 if spec.y_end(over.cj1) <= w.ymax else over.cj1 - 1
    return over, CellRange(ci0, ci1, cj0, cj1)


def tiles_in(spec: GridSpec, r: CellRange) -> list[int]:
    """Tile numbers that a cell range touches."""
    k = spec.tile_shift
    return [] if r.empty else [j * spec.tiles_across + i for j in range(r.cj0 >> k, (r.cj1 >> k) + 1) for i in range(r.ci0 >> k, (r.ci1 >> k) + 1)]


def cell_code(ci: Column, cj: Column, order: str = "row", nx: int = 0, bits: int = 16) -> Column:
    """Position of a cell in row-major, Z or Hilbert order."""
    if order == "row":
        return cj.cast("long") * nx + ci
    if order == "z":
        spread = lambda v: sum((F.shiftleft(F.shiftright(v.cast("long"), b).bitwiseAND(F.lit(1)), 2 * b) for b in range(bits)), F.lit(0).cast("long"))
        return spread(ci).bitwiseOR(F.shiftleft(spread(cj), 1))
    if order != "hilbert":
        raise ValueError(order)
    long = lambda v: F.lit(v).cast("long")
    start = F.struct(long(0).alias("d"), ci.cast("long").alias("x"), cj.cast("long").alias("y"))

    def step(s: Column, side: Column) -> Column:
        rx = F.when(s["x"].bitwiseAND(side) > 0, long(1)).otherwise(long(0))
        ry = F.when(s["y"].bitwiseAND(side) > 0, long(1)).otherwise(long(0))
        turn = rx == 1
        x = F.when((ry == 0) & turn, side - 1 - s["x"].bitwiseAND(side - 1)).otherwise(s["x"].bitwiseAND(side - 1))
        y = F.when((ry == 0) & turn, side - 1 - s["y"].bitwiseAND(side - 1)).otherwise(s["y"].bitwiseAND(side - 1))
        return F.struct((s["d"] + side * side * ((long(3) * rx).bitwiseXOR(ry))).alias("d"), F.when(ry == 0, y).otherwise(x).alias("x"), F.when(ry == 0, x).otherwise(y).alias("y"))

    sides = F.array(*[long(1 << b) for b in reversed(range(bits))])
    return F.aggregate(sides, start, step)["d"]
