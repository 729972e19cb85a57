"""Spatial predicates as Columns: ranges, topology, distance, direction, point in polygon."""

from __future__ import annotations

from collections.abc import Sequence

from pyspark.sql import Column
from pyspark.sql import functions as F

from ..grid import CellRange
from ..model import Window4

BOUNDARIES = ("closed", "open", "half_open")


def between(v: Column, low, high, boundary: str = "closed") -> Column:
    """low..high with both ends (closed), neither (open), or the low end only (half_open)."""
    wrap = lambda b: b if isinstance(b, Column) else F.lit(b)
    low, high = wrap(low), wrap(high)
    if boundary == "closed":
        return (v >= low) & (v <= high)
    if boundary == "open":
        return (v > low) & (v < high)
    if boundary == "half_open":
        return (v >= low) & (v < high)
    raise ValueError(f"{boundary}: not one of {BOUNDARIES}")


def in_window(w: Window4, boundary: str = "closed", x: str = "x", y: str = "y") -> Column:
    return between(F.col(x), w.xmin, w.xmax, boundary) & between(F.col(y), w.ymin, w.ymax, boundary)


def in_rect(boundary: str = "closed", p: str = "", r: str = "") -> Column:
    """Point columns x, y inside rectangle columns xmin..ymax; ``p`` and ``r`` are prefixes such as 'p.'."""
    return between(F.col(f"{p}x"), F.col(f"{r}xmin"), F.col(f"{r}xmax"), boundary) & between(F.col(f"{p}y"), F.col(f"{r}ymin"), F.col(f"{r}ymax"), boundary)


def predicated(w: Window4) -> Column:
    """The closed test without branches: comparisons as numbers, joined by AND of bits. Nothing of it is pushed to the scan."""
    bit = lambda c: c.cast("int")
    x, y = F.col("x"), F.col("y")
    return bit(x >= w.xmin).bitwiseAND(bit(x <= w.xmax)).bitwiseAND(bit(y >= w.ymin)).bitwiseAND(bit(y <= w.ymax)) == 1


def cells_in(r: CellRange, nx: int) -> Column:
    """The range as runs of cell numbers, one a grid row; joined into one when rows are whole."""
    if r.empty:
        return F.lit(False)
    cell = F.col("cell")
    if r.ci0 == 0 and r.ci1 == nx - 1:
        return cell.between(r.cj0 * nx, r.cj1 * nx + nx - 1)
    return cell.between(r.cj0 * nx + r.ci0, r.cj1 * nx + r.ci1) & r.holds()


# -- topology of rectangles; a and b are prefixes of two sets of xmin..ymax columns
def _c(prefix: str, name: str) -> Column:
    return F.col(f"{prefix}{name}")


def intersects(a: str, b: str) -> Column:
    return (_c(a, "xmin") <= _c(b, "xmax")) & (_c(a, "xmax") >= _c(b, "xmin")) & (_c(a, "ymin") <= _c(b, "ymax")) & (_c(a, "ymax") >= _c(b, "ymin"))


def disjoint(a: str, b: str) -> Column:
    return ~intersects(a, b)


def within(a: str, b: str) -> Column:
    """a lies in b, edges included."""
    return (_c(a, "xmin") >= _c(b, "xmin")) & (_c(a, "xmax") <= _c(b, "xmax")) & (_c(a, "ymin") >= _c(b, "ymin")) & (_c(a, "ymax") <= _c(b, "ymax"))


def covers(a: str, b: str) -> Column:
    return within(b, a)


def equals(a: str, b: str) -> Column:
    return within(a, b) & within(b, a)


def touches(a: str, b: str) -> Column:
    """Edges or corners meet, insides do not."""
    return intersects(a, b) & ((_c(a, "xmax") == _c(b, "xmin")) | (_c(a, "xmin") == _c(b, "xmax")) | (_c(a, "ymax") == _c(b, "ymin")) | (_c(a, "ymin") == _c(b, "ymax")))


# -- distance and direction of points
def dist2(ax, ay, bx, by) -> Column:
    """Squared distance; on Long columns exact while differences stay below three thousand million."""
    return (ax - bx) * (ax - bx) + (ay - by) * (ay - by)


def dwithin(x: int, y: int, d: int) -> Column:
    """Within distance d of a point: first the square around it, which can be pushed to the scan, then the circle."""
    return in_window(Window4(x - d, y - d, x + d, y + d)) & (dist2(F.col("x"), F.col("y"), F.lit(x).cast("long"), F.lit(y).cast("long")) <= d * d)


def left_of(v: int) -> Column:
    return F.col("x") < v


def right_of(v: int) -> Column:
    return F.col("x") > v


def above(v: int) -> Column:
    return F.col("y") > v


def below(v: int) -> Column:
    return F.col("y") < v


def point_in_ring(ring: Sequence[tuple[int, int]], x: Column | None = None, y: Column | None = None) -> Column:
    """Even-odd rule over a polygon's corners (the last joins the first): crossings of a ray to the right, as integers."""
    x, y = F.col("x") if x is None else x, F.col("y") if y is None else y
    inside = F.lit(0)
    for (x1, y1), (x2, y2) in zip(ring, [*ring[1:], ring[0]]):
        if y1 == y2:
            continue
        crosses = (F.lit(y1) > y) != (F.lit(y2) > y)
        side = (F.lit(x2 - x1).cast("long") * (y - y1)) - (x - x1) * F.lit(y2 - y1).cast("long")
        inside = inside + F.when(crosses & ((side > 0) if y2 > y1 else (side < 0)), 1).otherwise(0)
    return inside % 2 == 1


def prop(column: str, key: str) -> Column:
    """An attribute inside a JSON column."""
    return F.get_json_object(F.col(column), f"$.{key}")
