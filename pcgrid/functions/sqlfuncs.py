"""SQL functions with SQL bodies: they are inlined, so bounds of a window reach the scan."""

from __future__ import annotations

from pyspark import cloudpickle
from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F

from ..grid import GridSpec

cloudpickle.register_pickle_by_value(__import__(__name__, fromlist=["_"]))

_RECT = "STRUCT<xmin: BIGINT, ymin: BIGINT, xmax: BIGINT, ymax: BIGINT>"
_POINT = "STRUCT<x: BIGINT, y: BIGINT>"
#: A number of a well-known text, and the same only where it comes first or second of a corner.
_NUMBER = r"-?[0-9]+(?:\\.[0-9]+)?"


def register(spark: SparkSession, spec: GridSpec | None = None) -> list[str]:
    """Create the temporary functions; with a grid also those about cells. Returns their names."""
    xs = f"cast(regexp_extract_all(wkt, '({_NUMBER})\\\\s+{_NUMBER}', 1) AS ARRAY<DOUBLE>)"
    ys = f"cast(regexp_extract_all(wkt, '{_NUMBER}\\\\s+({_NUMBER})', 1) AS ARRAY<DOUBLE>)"
    bodies = {
        "pc_point(x BIGINT, y BIGINT)": (_POINT, "named_struct('x', x, 'y', y)"),
        "pc_rect(xmin BIGINT, ymin BIGINT, xmax BIGINT, ymax BIGINT)": (_RECT, "named_struct('xmin', xmin, 'ymin', ymin, 'xmax', xmax, 'ymax', ymax)"),
        "pc_geom_from_text(wkt STRING)": ("STRUCT<xs: ARRAY<DOUBLE>, ys: ARRAY<DOUBLE>>", f"named_struct('xs', {xs}, 'ys', {ys})"),
        "pc_envelope(wkt STRING)": (_RECT, f"named_struct('xmin', cast(ceil(array_min({xs})) AS BIGINT), 'ymin', cast(ceil(array_min({ys})) AS BIGINT), 'xmax', cast(floor(array_max({xs})) AS BIGINT), 'ymax', cast(floor(array_max({ys})) AS BIGINT))"),
        "pc_contains(r " + _RECT + ", p " + _POINT + ")": ("BOOLEAN", "p.x >= r.xmin AND p.x <= r.xmax AND p.y >= r.ymin AND p.y <= r.ymax"),
        "pc_as_text(r " + _RECT + ")": ("STRING", "format_string('POLYGON((%d %d, %d %d, %d %d, %d %d, %d %d))', r.xmin, r.ymin, r.xmax, r.ymin, r.xmax, r.ymax, r.xmin, r.ymax, r.xmin, r.ymin)"),
    }
    if spec is not None:
        d = spec.domain
        axis = lambda v, low, extent, n: f"(least(greatest({v} - {low}L, 0L), {extent - 1}L) * {n}L div {extent}L)"
        col, row = (lambda v: axis(v, d.x0, d.width, spec.nx)), (lambda v: axis(v, d.y0, d.height, spec.ny))
        bodies["pc_cell(x BIGINT, y BIGINT)"] = ("BIGINT", f"{row('y')} * {spec.nx}L + {col('x')}")
        cells = f"flatten(transform(sequence({row('r.ymin')}, {row('r.ymax')}), j -> transform(sequence({col('r.xmin')}, {col('r.xmax')}), i -> j * {spec.nx}L + i)))"
        bodies[f"pc_cells(r {_RECT})"] = ("ARRAY<BIGINT>", f"CASE WHEN r.xmin <= r.xmax AND r.ymin <= r.ymax THEN {cells} END")
    names = []
    for head, (kind, body) in bodies.items():
        spark.sql(f"CREATE OR REPLACE TEMPORARY FUNCTION {head} RETURNS {kind} RETURN {body}")
        names.append(head.split("(")[0])
    for alias, of in (("st_contains", "pc_contains"), ("st_envelope", "pc_envelope")):
        if not spark.catalog.functionExists(alias):
            head = next(h for h in bodies if h.startswith(of + "("))
            args = ", ".join(a.split()[0] for a in _arguments(head))
            spark.sql(f"CREATE OR REPLACE TEMPORARY FUNCTION {head.replace(of, alias, 1)} RETURNS {bodies[head][0]} RETURN {of}({args})")
            names.append(alias)
    return names


def _arguments(head: str) -> list[str]:
    """Arguments of a function head, cut at commas outside type brackets."""
    out, depth, last = [], 0, 0
    inside = head[head.index("(") + 1:-1]
    for i, c in enumerate(inside):
        depth += (c == "<") - (c == ">")
        if c == "," and not depth:
            out.append(inside[last:i].strip())
            last = i + 1
    return [*out, inside[last:].strip()]


def contains_select(spark: SparkSession, pc: DataFrame, wkt: str) -> DataFrame:
    """Points in the envelope of a polygon, in SQL."""
    pc.createOrReplaceTempView("pc")
    return spark.sql(f"SELECT oid FROM pc WHERE pc_contains(pc_envelope('{wkt}'), pc_point(x, y))")


def contains_join(spark: SparkSession, celled: DataFrame, rects: DataFrame) -> DataFrame:
    """The contains-join in SQL: the cells of each rectangle make it an equi-join."""
    celled.createOrReplaceTempView("pc_celled")
    rects.createOrReplaceTempView("rect")
    return spark.sql("""SELECT rc.rid, p.oid
        FROM (SELECT rid, r, explode(cells) AS cell FROM (SELECT rid, pc_rect(xmin, ymin, xmax, ymax) AS r, pc_cells(pc_rect(xmin, ymin, xmax, ymax)) AS cells FROM rect)) rc
        JOIN pc_celled p ON p.cell = rc.cell WHERE pc_contains(rc.r, pc_point(p.x, p.y))""")


def rect_cells_udtf(spec: GridSpec):
    """The table function in Python, slower: ``spark.udtf.register("rect_cells", rect_cells_udtf(spec))``."""
    x0, width, y0, height, nx, ny = spec.domain.x0, spec.domain.width, spec.domain.y0, spec.domain.height, spec.nx, spec.ny

    @F.udtf(returnType="cell: bigint")
    class RectCells:
        def eval(self, xmin: int, ymin: int, xmax: int, ymax: int):
            if xmin > xmax or ymin > ymax:
                return
            place = lambda v, low, extent, n: min(max(v - low, 0), extent - 1) * n // extent
            for j in range(place(ymin, y0, height, ny), place(ymax, y0, height, ny) + 1):
                for i in range(place(xmin, x0, width, nx), place(xmax, x0, width, nx) + 1):
                    yield (j * nx + i,)

    return RectCells
