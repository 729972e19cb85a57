"""The experiment workloads and every other registered query on the given tables, each with its SQL.

``REGISTRY`` maps a name to (query, sql); sql is None where SQL has no equal form.
"""

from __future__ import annotations

from collections.abc import Callable
from dataclasses import replace

from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F

from . import layout, storage
from .functions import predicates as P
from .functions import results as R
from .functions import sqlfuncs
from .grid import Domain, FractionalGridSpec, GridSpec, cell_code, classify, domain_of, with_cell
from .model import Window4, assign_oids
from .operators import agg as A
from .operators import join as J
from .operators import select as S
from .plans import parallel, placement, planner, stats
from .sources import rects as RS
from .sources import tables as T
from .streaming import points as ST

Query = Callable[[SparkSession, str], DataFrame]
REGISTRY: dict[str, tuple[Query, str | None]] = {}
N = 32  # cells a side of the test grid
_OPEN: dict[tuple, object] = {}


class Env:
    """Points and indexes of a data folder: built once an application, then read like any table."""

    def __init__(self, spark: SparkSession, sf_dir: str):
        self.spark, self.dir = spark, sf_dir

    def table(self, name: str) -> DataFrame:
        return T.table(self.spark, self.dir, name)

    def _built(self, name: str, write: Callable[[str], None]) -> str:
        return storage.build_once(self.spark, f"{self.dir}|{name}", write)

    def _opened(self, path: str, make: Callable[[], object]):
        """What ``make`` gives for a built path, made once a session: files are listed and schemas read once."""
        key = (self.spark.sparkContext.applicationId, id(self.spark._jsparkSession), path)
        if key not in _OPEN:
            _OPEN[key] = make()
        return _OPEN[key]

    @property
    def points(self) -> DataFrame:
        """The lineitem cloud with oids, y as a stored column."""
        path = self._built("points", lambda p: assign_oids(T.lineitem_cloud(self.spark, self.dir)).write.parquet(p))
        return self._opened(path, lambda: self.spark.read.parquet(path))

    @property
    def domain(self) -> Domain:
        return self._opened(f"{self.dir}|domain", lambda: domain_of(self.points))

    @property
    def cloud(self) -> DataFrame:
        """The lineitem cloud as the given table has it, without oids."""
        return T.lineitem_cloud(self.spark, self.dir)

    @property
    def measured(self) -> GridSpec:
        """The test grid over the extents that the given table has in this call; nothing of earlier queries is used."""
        return GridSpec(domain_of(self.cloud), N, N)

    @property
    def counted(self) -> DataFrame:
        """The test grid's directory, counted from the given table in this call."""
        return layout.directory(self.cloud, self.measured)

    def spec(self, nx: int = N, ny: int = N) -> GridSpec:
        return GridSpec(self.domain, nx, ny)

    def window(self, percent: int) -> Window4:
        return self.domain.centred(RS.WINDOWS[percent])

    def clustered(self, n: int = N) -> layout.ClusteredIndex:
        path = _marked(self, f"clustered{n}", lambda p: layout.write_clustered(self.points, self.spec(n, n), p))
        return self._opened(path, lambda: layout.read_clustered(self.spark, path))

    def default(self, n: int = N) -> layout.GridIndex:
        path = _marked(self, f"default{n}", lambda p: layout.write_grid(self.points, self.spec(n, n), p))
        return self._opened(path, lambda: layout.read_grid(self.spark, path))

    def rects(self, size: str = "base") -> DataFrame:
        return RS.part_rects(self.spark, self.dir, self.domain, size)

    def thin(self, size: str = "base") -> DataFrame:
        return RS.supplier_rects(self.spark, self.dir, self.domain, size)


def _marked(env: Env, name: str, write: Callable[[str], None]) -> str:
    """An index is several tables in a folder; a last, empty one in the folder itself says that it is whole."""
    def whole(path: str) -> None:
        write(f"{path}/index")
        env.spark.range(1).coalesce(1).write.mode("append").parquet(path)

    return env._built(name, whole) + "/index"


def query(name: str, sql: str | None = None):
    def put(fn: Callable[[Env], DataFrame]):
        REGISTRY[name] = (lambda spark, sf_dir: fn(Env(spark, sf_dir)), sql)
        return fn

    return put


# ---- pieces of SQL -------------------------------------------------------------------

PC = """pc AS (SELECT row_number() OVER (ORDER BY x, y) - 1 AS oid, * FROM (SELECT l_orderkey AS x, CAST(round(l_extendedprice * 100) AS BIGINT) AS y, l_quantity AS z, l_partkey, l_suppkey, l_returnflag, l_shipdate FROM lineitem)),
dom AS (SELECT min(x) AS x0, max(x) AS x1, min(y) AS y0, max(y) AS y1 FROM pc)"""


def win(percent: int, name: str = "w") -> str:
    f = RS.WINDOWS[percent]
    edge = lambda a, b, s: f"{a} + ({b} - {a}) * {1_000_000 + s * f}::BIGINT // 2000000"
    return f"{name} AS (SELECT {edge('x0', 'x1', -1)} AS xa, {edge('x0', 'x1', 1)} AS xb, {edge('y0', 'y1', -1)} AS ya, {edge('y0', 'y1', 1)} AS yb FROM dom)"


def cel(n: int = N, name: str = "cel", of: str = "pc") -> str:
    return (f"{name} AS (SELECT *, cj * {n} + ci AS cell, (cj // 8) * {(n - 1) // 8 + 1} + ci // 8 AS tile FROM (SELECT {of}.*, (({of}.x - x0) * {n}) // (x1 - x0 + 1) AS ci, (({of}.y - y0) * {n}) // (y1 - y0 + 1) AS cj FROM {of}, dom))")


def rect(size: str = "base", table: str = "part", key: str = "p_partkey", name: str = "rect") -> str:
    f = RS.SIDES[size]
    (ax, bx, mx), (ay, by, my) = RS.SPREAD_X, RS.SPREAD_Y
    return f"""{name} AS (SELECT rid, xmin, ymin, xmin + wx AS xmax, ymin + wy AS ymax FROM (SELECT CAST({key} AS INT) AS rid, wx, wy,
  x0 + (x1 - x0 - wx) * (({key}::BIGINT * {ax}::BIGINT + {bx}) % {mx}) // {mx} AS xmin, y0 + (y1 - y0 - wy) * (({key}::BIGINT * {ay}::BIGINT + {by}) % {my}) // {my} AS ymin
  FROM {table}, (SELECT *, (x1 - x0) * {f}::BIGINT // 1000000 AS wx, (y1 - y0) * {f}::BIGINT // 1000000 AS wy FROM dom)))"""


THIN = ("supplier", "s_suppkey")
IN_WINDOW = "x >= xa AND x <= xb AND y >= ya AND y <= yb"
IN_RECT = "x >= xmin AND x <= xmax AND y >= ymin AND y <= ymax"


def select_sql(percent: int, test: str = IN_WINDOW, columns: str = "oid") -> str:
    return f"WITH {PC}, {win(percent)} SELECT {columns} FROM pc, w WHERE {test}"


def join_sql(size: str = "base", thin: bool = False) -> str:
    return f"WITH {PC}, {rect(size, *THIN) if thin else rect(size)} SELECT rid, oid FROM rect JOIN pc ON {IN_RECT}"


def count_sql(size: str = "base") -> str:
    return f"WITH {PC}, {rect(size)} SELECT rid, count(oid)::BIGINT AS n FROM rect LEFT JOIN pc ON {IN_RECT} GROUP BY rid"


def edges(n: int = N) -> str:
    """Cells of the test grid with their extents: cell, ci, cj, cx0..cy1."""
    ceil = lambda axis, v, k: f"{v}0 + ({axis} * ({v}1 - {v}0 + 1) + {k - 1}) // {k}"
    return (f"ed AS (SELECT cj * {n} + ci AS cell, ci, cj, {ceil('ci', 'x', n)} AS cx0, {ceil('(ci + 1)', 'x', n)} - 1 AS cx1, {ceil('cj', 'y', n)} AS cy0, {ceil('(cj + 1)', 'y', n)} - 1 AS cy1 "
            f"FROM dom, (SELECT unnest(range({n})) AS ci), (SELECT unnest(range({n})) AS cj))")


def _covered_cells(spark: SparkSession, spec: GridSpec, side_ppm: int) -> DataFrame:
    """Cells that lie wholly in the centred window, with points or without."""
    cells = spark.range(N * N).select(F.col("id").alias("cell"), (F.col("id") % N).cast("int").alias("ci"), F.floor(F.col("id") / N).cast("int").alias("cj"))
    return cells.where(classify(spec, spec.domain.centred(side_ppm))[1].holds()).select("cell")


# ---- selections ------------------------------------------------------------------------

for _p in RS.WINDOWS:
    query(f"scan_s{_p}", select_sql(_p))(lambda e, p=_p: S.scan_select(e.points, e.window(p)))
    query(f"grid_default_s{_p}", select_sql(_p))(lambda e, p=_p: S.grid_select(e.default(), e.window(p)))
    query(f"grid_clustered_s{_p}", select_sql(_p))(lambda e, p=_p: S.grid_select(e.clustered(), e.window(p)))
    query(f"grid_count_s{_p}", f"WITH {PC}, {win(_p)} SELECT count(*)::BIGINT AS n FROM pc, w WHERE {IN_WINDOW}")(lambda e, p=_p: S.grid_count(e.clustered(), e.window(p)))
    query(f"work_counters_s{_p}", f"""WITH {PC}, {win(_p)}, {cel()}, {edges()},
k AS (SELECT ed.cell, cx0 >= xa AND cx1 <= xb AND cy0 >= ya AND cy1 <= yb AS cov FROM ed, w, dom WHERE ci BETWEEN (xa - x0) * {N} // (x1 - x0 + 1) AND (xb - x0) * {N} // (x1 - x0 + 1) AND cj BETWEEN (ya - y0) * {N} // (y1 - y0 + 1) AND (yb - y0) * {N} // (y1 - y0 + 1)),
p AS (SELECT k.*, oid, {IN_WINDOW} AS hit FROM k JOIN cel USING (cell), w)
SELECT count(DISTINCT cell)::BIGINT AS cells, (count(DISTINCT cell) FILTER (cov))::BIGINT AS covered, count(*)::BIGINT AS touched, (count(*) FILTER (cov))::BIGINT AS free, (count(*) FILTER (NOT cov))::BIGINT AS tested, (count(*) FILTER (hit))::BIGINT AS returned FROM p""")(
        lambda e, p=_p: stats.work_counters(e.clustered(), e.window(p)))
    query(f"covered_cells_s{_p}", f"WITH {PC}, {win(_p)}, {edges()} SELECT cell::BIGINT AS cell FROM ed, w WHERE cx0 >= xa AND cx1 <= xb AND cy0 >= ya AND cy1 <= yb")(
        lambda e, p=_p: _covered_cells(e.spark, e.measured, RS.WINDOWS[p]))

query("scan_predicated_s10", select_sql(10))(lambda e: S.scan_select(e.points, e.window(10), "predicated"))
query("scan_two_pass_s10", select_sql(10))(lambda e: S.scan_select(e.points, e.window(10), "two_pass"))
query("scan_chunks_s10", select_sql(10))(lambda e: S.scan_select(e.points, e.window(10), chunks=8))
query("scan_open_s10", select_sql(10, "x > xa AND x < xb AND y > ya AND y < yb"))(lambda e: S.scan_select(e.points, e.window(10), boundary="open"))
query("scan_half_open_s10", select_sql(10, "x >= xa AND x < xb AND y >= ya AND y < yb"))(lambda e: S.scan_select(e.points, e.window(10), boundary="half_open"))
query("scan_3d_flag_s25", select_sql(25, IN_WINDOW + " AND z BETWEEN 10 AND 20 AND l_returnflag = 'R'"))(lambda e: S.scan_select(e.points, e.window(25), z=(10.0, 20.0), where=F.col("l_returnflag") == "R"))
query("grid_default_tested_s10", select_sql(10))(lambda e: S.grid_select(e.default(), e.window(10), skip_covered=False))
query("grid_clustered_tested_s10", select_sql(10))(lambda e: S.grid_select(e.clustered(), e.window(10), skip_covered=False))
query("grid_clustered_chunks_s10", select_sql(10))(lambda e: S.grid_select(e.clustered(), e.window(10), chunks=8))
query("grid_fine_s10", select_sql(10))(lambda e: S.grid_select(e.clustered(128), e.window(10)))
query("grid_outside", f"WITH {PC} SELECT oid FROM pc WHERE x < 0")(lambda e: S.grid_select(replace(e.clustered(), spec=e.measured), Window4(-500, -500, -1, -1)))
query("fetch_rows_s1", select_sql(1, columns="oid, x, y, z, l_partkey, l_suppkey, l_returnflag"))(
    lambda e: S.fetch(e.points, S.grid_select(e.clustered(), e.window(1))).select("oid", "x", "y", "z", "l_partkey", "l_suppkey", "l_returnflag"))
query("multi_window_select", f"WITH {PC}, {win(1, 'w1')}, {win(10, 'w10')} SELECT 's1' AS name, oid FROM pc, w1 WHERE {IN_WINDOW} UNION ALL SELECT 's10', oid FROM pc, w10 WHERE {IN_WINDOW}")(
    lambda e: J.multi_select(e.clustered(), {"s1": e.window(1), "s10": e.window(10)}))
query("planner_select_s50", select_sql(50))(lambda e: planner.spatial_select(e.clustered(), e.window(50)))
query("planner_select_default_s1", select_sql(1))(lambda e: planner.spatial_select(e.default(), e.window(1)))


def _shifted(e: Env) -> Window4:
    """The 10 % window moved by a fifth of the domain."""
    w, dx, dy = e.window(10), (e.domain.x1 - e.domain.x0) // 5, (e.domain.y1 - e.domain.y0) // 5
    return Window4(w.xmin + dx, w.ymin + dy, w.xmax + dx, w.ymax + dy)


_TWO = f"WITH {PC}, {win(10)}, v AS (SELECT xa + (x1 - x0) // 5 AS xa, xb + (x1 - x0) // 5 AS xb, ya + (y1 - y0) // 5 AS ya, yb + (y1 - y0) // 5 AS yb FROM w, dom), a AS (SELECT oid FROM pc, w WHERE {IN_WINDOW}), b AS (SELECT oid FROM pc, v WHERE {IN_WINDOW}) "
_ab = lambda e: (S.scan_select(e.points, e.window(10)), S.scan_select(e.points, _shifted(e)))
query("bitmap_s10", select_sql(10))(lambda e: R.from_bitmap(R.to_bitmap(S.scan_select(e.points, e.window(10)))))
query("bitmap_count_s25", f"WITH {PC}, {win(25)} SELECT count(*)::BIGINT AS n FROM pc, w WHERE {IN_WINDOW}")(lambda e: R.bitmap_count(R.to_bitmap(S.scan_select(e.points, e.window(25)))))
query("bitmap_and_two_windows", _TWO + "SELECT oid FROM a JOIN b USING (oid)")(lambda e: R.from_bitmap(R.bitmap_and(*map(R.to_bitmap, _ab(e)))))
query("bitmap_or_two_windows", _TWO + "SELECT oid FROM a UNION SELECT oid FROM b")(lambda e: R.from_bitmap(R.bitmap_or(*map(R.to_bitmap, _ab(e)))))
query("bitmap_minus_two_windows", _TWO + "SELECT oid FROM a EXCEPT SELECT oid FROM b")(lambda e: R.from_bitmap(R.bitmap_minus(*map(R.to_bitmap, _ab(e)))))
query("window_intersect", _TWO + "SELECT oid FROM a INTERSECT SELECT oid FROM b")(lambda e: R.intersect(*_ab(e)))
query("window_except", _TWO + "SELECT oid FROM a EXCEPT SELECT oid FROM b")(lambda e: R.minus(*_ab(e)))
query("window_union", _TWO + "SELECT oid FROM a UNION SELECT oid FROM b")(lambda e: R.union(*_ab(e)))
query("page_of_oids", _TWO + "SELECT oid FROM a ORDER BY oid LIMIT 50 OFFSET 100")(lambda e: R.page(_ab(e)[0], 50, 100))

# ---- indexes ----------------------------------------------------------------------------

query("oid_assignment", f"WITH {PC} SELECT oid, x, y FROM pc")(lambda e: e.points.select("oid", "x", "y"))
_DIR = f"WITH {PC}, {cel()}, d AS (SELECT cell, ci, cj, count(*) AS n, min(x) AS xlo, max(x) AS xhi, min(y) AS ylo, max(y) AS yhi FROM cel GROUP BY ALL) "
query("grid_directory", _DIR + "SELECT cell::BIGINT AS cell, ci::INT AS ci, cj::INT AS cj, (sum(n) OVER (ORDER BY cell) - n)::BIGINT AS first_pos, n::BIGINT AS n, xlo, xhi, ylo, yhi FROM d")(lambda e: e.counted)
query("cell_oid_array", f"WITH {PC}, {cel()} SELECT cell::BIGINT AS cell, row_number() OVER (ORDER BY cell, oid) - 1 AS pos, oid FROM cel")(lambda e: e.default().positions())
query("rect_cells", f"WITH {PC}, {rect()}, {edges()} SELECT rid, cell::BIGINT AS cell, cx0 >= xmin AND cx1 <= xmax AND cy0 >= ymin AND cy1 <= ymax AS covered FROM rect JOIN ed ON cx0 <= xmax AND cx1 >= xmin AND cy0 <= ymax AND cy1 >= ymin")(
    lambda e: layout.index_rects(e.rects(), e.spec()).select("rid", "cell", "covered"))
query("rect_cells_bounded", f"WITH {PC}, {rect('double')}, {edges()}, k AS (SELECT rid, count(*) AS cells FROM rect JOIN ed ON cx0 <= xmax AND cx1 >= xmin AND cy0 <= ymax AND cy1 >= ymin GROUP BY rid) SELECT rid, cells <= 2 AS gridded FROM k")(
    lambda e: layout.index_rects(e.rects("double"), e.spec(), 2).select("rid", F.lit(True).alias("gridded")).distinct().unionAll(layout.oversized(e.rects("double"), e.spec(), 2).select("rid", F.lit(False).alias("gridded"))))
query("index_entries", f"WITH {PC}, {cel()} SELECT count(DISTINCT cell)::BIGINT AS directory_entries, count(*)::BIGINT AS oids FROM cel")(lambda e: stats.index_rows(layout.ClusteredIndex(e.measured, e.cloud, e.counted)))
query("cell_z_order", _DIR + "SELECT cell::BIGINT AS cell, (" + " | ".join(f"((ci >> {k} & 1) << {2 * k}) | ((cj >> {k} & 1) << {2 * k + 1})" for k in range(5)) + ")::BIGINT AS code FROM d")(lambda e: _ordered(e.counted, "z"))
query("cell_hilbert_order", _DIR.replace("WITH ", "WITH RECURSIVE ", 1) + """, h(cell, x, y, side, code) AS (SELECT cell::BIGINT, ci::BIGINT, cj::BIGINT, 16::BIGINT, 0::BIGINT FROM d UNION ALL
SELECT cell, CASE WHEN ry = 1 THEN xx WHEN rx = 1 THEN side - 1 - yy ELSE yy END, CASE WHEN ry = 1 THEN yy WHEN rx = 1 THEN side - 1 - xx ELSE xx END, side // 2, code + side * side * xor(3 * rx, ry)
FROM (SELECT *, ((x & side) > 0)::BIGINT AS rx, ((y & side) > 0)::BIGINT AS ry, x & (side - 1) AS xx, y & (side - 1) AS yy FROM h WHERE side > 0)) SELECT cell, code FROM h WHERE side = 0""")(lambda e: _ordered(e.clustered().directory, "hilbert"))


def _ordered(directory: DataFrame, order: str) -> DataFrame:
    """The directory's cells with their place on a curve."""
    return directory.select("cell", cell_code(F.col("ci"), F.col("cj"), order, N, N.bit_length() - 1).alias("code"))


query("blocks_roundtrip", f"WITH {PC}, {cel()} SELECT oid, x, y FROM cel")(lambda e: layout.build_blocks(e.points, e.spec(), 256).select(F.inline("pts")))
query("block_window_s10", select_sql(10))(lambda e: layout.blocks_in(layout.build_blocks(e.points, e.spec(), 256), e.window(10)).select("oid"))
query("density_histogram", _DIR + "SELECT floor(log2(n))::INT AS power, count(*)::BIGINT AS cells, sum(n)::BIGINT AS points, min(n)::BIGINT AS least, max(n)::BIGINT AS most FROM d GROUP BY 1")(lambda e: stats.density(e.counted))

# ---- joins -------------------------------------------------------------------------------

for _s in RS.SIDES:
    query(f"inl_{_s}", join_sql(_s))(lambda e, s=_s: J.index_probe_join(e.clustered(), e.rects(s)))
    query(f"pbsm_{_s}", join_sql(_s))(lambda e, s=_s: J.cell_merge_join(e.clustered(), layout.index_rects(e.rects(s), e.spec()), e.spec()))
    query(f"inl_default_{_s}", join_sql(_s))(lambda e, s=_s: J.index_probe_join(e.default(), e.rects(s)))
    query(f"pbsm_default_{_s}", join_sql(_s))(lambda e, s=_s: J.cell_merge_join(e.default(), layout.index_rects(e.rects(s), e.spec()), e.spec()))
    query(f"inl_thin_outer_{_s}", join_sql(_s, True))(lambda e, s=_s: J.index_probe_join(e.clustered(), e.thin(s), prune_rects=1_000))
    query(f"rect_count_{_s}", count_sql(_s))(lambda e, s=_s: J.count_by_rect(e.clustered(), e.rects(s)))
    query(f"mean_rect_selectivity_{_s}", f"WITH c AS ({count_sql(_s)}) SELECT count(*)::BIGINT AS rects, sum(n)::BIGINT AS pairs, sum(n)::DOUBLE / count(*) / (SELECT count(*) FROM lineitem)::DOUBLE AS mean_selectivity FROM c")(
        lambda e, s=_s: stats.mean_rect_selectivity(J.count_by_rect(e.clustered(), e.rects(s)), e.points.count()))

_rc = lambda e, s="base": layout.index_rects(e.rects(s), e.spec())
query("brute_thin_base", join_sql("base", True))(lambda e: J.brute_join(e.points, e.thin()))
query("inl_candidates_base", join_sql())(lambda e: J.index_probe_join(e.clustered(), e.rects(), style="candidates"))
query("inl_tested_base", join_sql())(lambda e: J.index_probe_join(e.clustered(), e.rects(), skip_covered=False))
query("inl_agnostic_base", join_sql())(lambda e: placement.placed_join(e.clustered(), e.rects(), "agnostic"))
query("inl_replicated_base", join_sql())(lambda e: placement.placed_join(e.clustered(), e.rects(), "replicated"))
query("inl_sharded_base", join_sql())(lambda e: placement.placed_join(e.clustered(), e.rects(), "sharded"))
query("inl_default_agnostic_base", join_sql())(lambda e: placement.placed_join(e.default(), e.rects(), "agnostic"))
query("inl_default_replicated_base", join_sql())(lambda e: placement.placed_join(e.default(), e.rects(), "replicated"))
query("pbsm_candidates_base", join_sql())(lambda e: J.cell_merge_join(e.clustered(), _rc(e), e.spec(), style="candidates"))
query("pbsm_shuffle_hash_base", join_sql())(lambda e: J.cell_merge_join(e.clustered(), _rc(e), e.spec(), strategy="shuffle_hash"))
query("pbsm_broadcast_base", join_sql())(lambda e: J.cell_merge_join(e.clustered(), _rc(e), e.spec(), strategy="broadcast"))
query("pbsm_salted_base", join_sql())(lambda e: J.cell_merge_join(e.clustered(), _rc(e), e.spec(), salts=4))
query("pbsm_regridded_base", join_sql())(lambda e: J.cell_merge_join(e.clustered(), layout.index_rects(e.rects(), e.spec(16, 16)), e.spec(16, 16), e.rects()))
query("pbsm_sweep_pandas_base", join_sql())(lambda e: J.cell_sweep_pandas(e.clustered(), _rc(e)))
query("inl_even_chunks_base", join_sql())(lambda e: J.index_probe_join(e.clustered(), e.rects(), chunks=4))
query("inl_area_chunks_base", join_sql())(lambda e: J.index_probe_join(e.clustered(), e.rects(), chunks=4, by="area"))
query("pbsm_cell_chunks_base", join_sql())(lambda e: J.cell_merge_join(e.clustered(), _rc(e), e.spec(), chunks=4))
query("pbsm_auto_salted_base", join_sql())(lambda e: J.cell_merge_join(e.clustered(), _rc(e), e.spec(), salts="auto"))
query("two_level_join_base", join_sql())(lambda e: J.two_level_join(e.clustered(), e.rects(), max_cells=2))
query("planner_join_base", join_sql())(lambda e: planner.spatial_join(e.clustered(), e.rects()))
query("rect_count_plain_base", count_sql())(lambda e: J.count_by_rect(e.clustered(), e.rects(), use_directory=False))
query("rect_anti_half", f"WITH c AS ({count_sql('half')}) SELECT rid FROM c WHERE n = 0")(lambda e: J.rects_without(e.clustered(), e.rects("half")))
query("point_semi_base", f"WITH p AS ({join_sql()}) SELECT DISTINCT oid FROM p")(lambda e: J.points_in_any(e.clustered(), e.rects()))
query("point_anti_base", f"WITH {PC}, {rect()} SELECT oid FROM pc WHERE NOT EXISTS (SELECT 1 FROM rect WHERE {IN_RECT})")(lambda e: J.points_in_any(e.clustered(), e.rects(), "left_anti"))
query("join_cost_base", f"""WITH {PC}, {rect()}, {edges()}, {cel()}, rc AS (SELECT rid, cell FROM rect JOIN ed ON cx0 <= xmax AND cx1 >= xmin AND cy0 <= ymax AND cy1 >= ymin)
SELECT (SELECT count(*) FROM rc)::BIGINT AS rect_cells, (SELECT count(*) FROM rc JOIN cel USING (cell))::BIGINT AS cell_tests, ((SELECT count(*) FROM pc) * (SELECT count(*) FROM rect))::BIGINT AS brute_tests""")(
    lambda e: e.spark.createDataFrame([tuple(planner.join_cost(e.clustered(), e.rects()).values())], "rect_cells long, cell_tests long, brute_tests long"))

_CHUNKS = f"WITH {PC}, env AS (SELECT l_suppkey::INT AS rid, min(x) AS xmin, min(y) AS ymin, max(x) AS xmax, max(y) AS ymax FROM pc GROUP BY 1), ar AS (SELECT *, ((xmax - xmin + 1)::HUGEINT * (ymax - ymin + 1)) AS area FROM env) "
_env = lambda e: RS.envelopes(e.points, "l_suppkey")
query("supplier_envelopes", _CHUNKS + "SELECT rid, xmin, ymin, xmax, ymax FROM env")(_env)
query("even_chunks", _CHUNKS + "SELECT rid, (ntile(4) OVER (ORDER BY rid) - 1)::INT AS chunk FROM env")(lambda e: parallel.split_even(_env(e), 4).select("rid", "chunk"))
query("area_chunks", _CHUNKS + "SELECT rid, least(3, (sum(area) OVER (ORDER BY rid) - area) * 4 // sum(area) OVER ())::INT AS chunk FROM ar")(lambda e: parallel.split_by_area(_env(e), 4).select("rid", "chunk"))
query("cell_chunks", _DIR + f"SELECT cell::BIGINT AS cell, (cell * 4 // {N * N})::INT AS chunk FROM d")(lambda e: parallel.split_cells(e.spec(), 4, e.clustered().directory.select("cell")))
query("ntile_cells", _DIR + "SELECT cell::BIGINT AS cell, n::BIGINT AS n, ntile(4) OVER (ORDER BY cell)::INT AS chunk FROM d")(lambda e: parallel.ntile_chunks(e.clustered().directory, 4))
query("envelope_join", f"WITH {PC}, rect AS (SELECT o_custkey::INT AS rid, min(o_orderkey) AS xmin, max(o_orderkey) AS xmax, min(c) AS ymin, max(c) AS ymax FROM (SELECT o_custkey, o_orderkey, CAST(round(o_totalprice * 100) AS BIGINT) // 4 AS c FROM orders) GROUP BY 1) SELECT rid, count(*)::BIGINT AS n FROM rect JOIN pc ON {IN_RECT} GROUP BY rid")(
    lambda e: J.count_by_rect(e.clustered(), _customer_envelopes(e)).where("n > 0"))
query("tiling_once", f"WITH {PC} SELECT oid, (((y - y0) * 5 // (y1 - y0 + 1)) * 7 + (x - x0) * 7 // (x1 - x0 + 1))::INT AS rid FROM pc, dom")(lambda e: J.tiling_join(e.points, e.spec(), _tiles(e)))


def _customer_envelopes(e: Env) -> DataFrame:
    return RS.envelopes(e.table("orders").select("o_custkey", F.col("o_orderkey").alias("x"), F.call_function("div", T.cents("o_totalprice"), F.lit(4).cast("long")).alias("y")), "o_custkey")


def _tiles(e: Env) -> DataFrame:
    """Tiles whose edges are where the grid of 7 by 5 has them."""
    s = GridSpec(e.domain, 7, 5)
    rows = [(j * 7 + i, s.x_start(i), s.y_start(j), s.x_start(i + 1), s.y_start(j + 1)) for j in range(5) for i in range(7)]
    return e.spark.createDataFrame(rows, "rid int, xmin long, ymin long, xmax long, ymax long")


def _orders_index(e: Env) -> tuple[DataFrame, GridSpec]:
    pc = T.orders_cloud(e.spark, e.dir)
    return pc, GridSpec(domain_of(pc), N, N)


def _events_index(e: Env) -> tuple[DataFrame, GridSpec]:
    pc = T.events_cloud(e.spark, e.dir)
    return pc, GridSpec(domain_of(pc), N, N)


def _celled_join(pc: DataFrame, spec: GridSpec, rects: DataFrame, salts: int | str = 1) -> DataFrame:
    celled = with_cell(pc, spec)
    index = layout.ClusteredIndex(spec, celled, layout.directory(celled, spec))
    return J.cell_merge_join(index, layout.index_rects(rects, spec), spec, salts=salts)


_ORD = "pc AS (SELECT o_orderkey AS oid, o_custkey AS x, CAST(round(o_totalprice * 100) AS BIGINT) AS y, o_orderpriority, o_orderdate FROM orders), dom AS (SELECT min(x) AS x0, max(x) AS x1, min(y) AS y0, max(y) AS y1 FROM pc)"
_EV = "pc AS (SELECT event_id AS oid, epoch_us(ts) // 1000000 - 1704067200 AS x, CAST(round(value * 100) AS BIGINT) AS y, event_type, user_id, ts, props FROM events), dom AS (SELECT min(x) AS x0, max(x) AS x1, min(y) AS y0, max(y) AS y1 FROM pc)"


@query("orders_cloud_join", f"WITH {_ORD}, {rect()} SELECT rid, oid FROM rect JOIN pc ON {IN_RECT}")
def _(e: Env) -> DataFrame:
    pc, spec = _orders_index(e)
    return _celled_join(pc, spec, RS.part_rects(e.spark, e.dir, spec.domain))


@query("events_skew_join", f"WITH {_EV}, {rect('double')} SELECT rid, oid FROM rect JOIN pc ON {IN_RECT}")
def _(e: Env) -> DataFrame:
    pc, spec = _events_index(e)
    return _celled_join(pc, spec, RS.part_rects(e.spark, e.dir, spec.domain, "double"), salts=8)


@query("embedding_window", "SELECT vec_id AS oid FROM embeddings WHERE embedding[1]::DOUBLE BETWEEN -0.1 AND 0.1 AND embedding[2]::DOUBLE BETWEEN -0.05 AND 0.15")
def _(e: Env) -> DataFrame:
    pc = T.embedding_cloud(e.spark, e.dir)
    inside = F.col("x").between(-0.1, 0.1) & F.col("y").between(-0.05, 0.15)
    spec = FractionalGridSpec(Domain(-1, 1, -1, 1), 3, 3)
    return with_cell(pc, spec).where(inside).select("oid")


query("embedding_grid_window", "SELECT vec_id AS oid FROM embeddings WHERE embedding[1]::DOUBLE BETWEEN -0.25 AND 1.0 AND embedding[2]::DOUBLE BETWEEN 0.0 AND 1.5")(
    lambda e: _grid_of(T.embedding_cloud(e.spark, e.dir), Window4(-0.25, 0.0, 1.0, 1.5), FractionalGridSpec))
query("embedding_grid_join", "WITH r(rid, xmin, ymin, xmax, ymax) AS (VALUES (1, -1, -1, 0, 1), (2, 0, 0, 1, 1), (3, -3, -3, 3, 0), (4, 1, 1, 1, 1)) SELECT rid, vec_id AS oid FROM r JOIN embeddings ON embedding[1]::DOUBLE BETWEEN xmin AND xmax AND embedding[2]::DOUBLE BETWEEN ymin AND ymax")(lambda e: _embedding_join(e))


def _embedding_join(e: Env) -> DataFrame:
    """Rectangles over a cloud of fractions, gridded on the fly."""
    pc = T.embedding_cloud(e.spark, e.dir)
    boxes = e.spark.createDataFrame([(1, -1, -1, 0, 1), (2, 0, 0, 1, 1), (3, -3, -3, 3, 0), (4, 1, 1, 1, 1)], "rid int, xmin long, ymin long, xmax long, ymax long")
    return _celled_join(pc, FractionalGridSpec(domain_of(pc), 5, 4), boxes)


query("customer_negative_window", "SELECT c_custkey AS oid FROM customer WHERE c_nationkey BETWEEN 3 AND 11 AND CAST(round(c_acctbal * 100) AS BIGINT) BETWEEN -50000 AND 250000")(
    lambda e: _grid_of(T.customer_cloud(e.spark, e.dir), Window4(3, -50_000, 11, 250_000)))


def _grid_of(pc: DataFrame, w: Window4, kind: type[GridSpec] = GridSpec) -> DataFrame:
    """A grid lookup on a cloud that is gridded on the fly."""
    spec = kind(domain_of(pc), 5, 16)
    celled = with_cell(pc, spec).withColumn("tile", spec.tile_of(F.col("ci"), F.col("cj")))
    return S.grid_select(layout.ClusteredIndex(spec, celled, celled), w)


query("cloud_b_window", "WITH p AS (SELECT l_partkey AS x, CAST(round(l_extendedprice * 100) AS BIGINT) AS y, l_orderkey, l_linenumber FROM lineitem) SELECT count(*)::BIGINT AS n FROM p WHERE x BETWEEN 20 AND 90 AND y BETWEEN 1000000 AND 4000000")(
    lambda e: T.lineitem_cloud_b(e.spark, e.dir).where(P.in_window(Window4(20, 1_000_000, 90, 4_000_000))).agg(F.count(F.lit(1)).alias("n")))
query("dwithin_join", f"WITH {PC}, q AS (SELECT oid, x, y, x // 2000 AS i, y // 2000 AS j FROM pc), n AS (SELECT oid AS oid2, x AS x2, y AS y2, i + di AS i, j + dj AS j FROM q, (SELECT unnest([-1, 0, 1]) AS di), (SELECT unnest([-1, 0, 1]) AS dj)) SELECT oid, oid2 FROM q JOIN n USING (i, j) WHERE oid < oid2 AND (x - x2) * (x - x2) + (y - y2) * (y - y2) <= 4000000")(
    lambda e: J.dwithin_join(e.points, e.points, 2_000, same=True))
query("knn_middle", f"WITH {PC}, c AS (SELECT (x0 + x1) // 2 AS qx, (y0 + y1) // 2 AS qy FROM dom) SELECT oid, (x - qx) * (x - qx) + (y - qy) * (y - qy) AS d2 FROM pc, c ORDER BY d2, oid LIMIT 20")(
    lambda e: S.knn(e.clustered(), (e.domain.x0 + e.domain.x1) // 2, (e.domain.y0 + e.domain.y1) // 2, 20))
query("dwithin_select", f"WITH {PC}, c AS (SELECT (x0 + x1) // 2 AS qx, (y0 + y1) // 2 AS qy FROM dom) SELECT oid FROM pc, c WHERE (x - qx) * (x - qx) + (y - qy) * (y - qy) <= 90000000000::BIGINT")(
    lambda e: e.points.where(P.dwithin((e.domain.x0 + e.domain.x1) // 2, (e.domain.y0 + e.domain.y1) // 2, 300_000)).select("oid"))
query("triangle_select", f"WITH {PC}, t AS (SELECT x0 AS ax, y0 AS ay, x1 - x0 AS wx, y1 - y0 AS wy FROM dom) SELECT oid FROM pc, t WHERE y > ay AND (y - ay) < wy AND (x - ax) * wy < wx * (wy - (y - ay)) AND x > ax - 1")(
    lambda e: _triangle(e))


def _triangle(e: Env) -> DataFrame:
    """The lower left half of the domain as a polygon, behind a window that is its envelope; edges as the even-odd rule has them."""
    d = e.domain
    ring = [(d.x0 - 1, d.y0), (d.x1, d.y0), (d.x0, d.y1), (d.x0 - 1, d.y1)]
    return e.points.where(P.in_window(d.window())).where((F.col("y") > d.y0) & P.point_in_ring(ring)).select("oid")


query("directional_select", f"WITH {PC} SELECT oid FROM pc, dom WHERE x < (x0 + x1) // 2 AND x > x0 AND y < (y0 + y1) // 2 AND y > y0")(
    lambda e: e.points.where(P.left_of((e.domain.x0 + e.domain.x1) // 2) & P.right_of(e.domain.x0) & P.below((e.domain.y0 + e.domain.y1) // 2) & P.above(e.domain.y0)).select("oid"))
query("rect_topology", f"WITH {PC}, {rect('double', *THIN)} SELECT a.rid AS a, b.rid AS b, (a.xmax = b.xmin OR a.xmin = b.xmax OR a.ymax = b.ymin OR a.ymin = b.ymax) AS touches FROM rect a JOIN rect b ON a.rid < b.rid AND a.xmin <= b.xmax AND a.xmax >= b.xmin AND a.ymin <= b.ymax AND a.ymax >= b.ymin")(lambda e: _topology(e))


def _topology(e: Env) -> DataFrame:
    """Pairs of rectangles that meet, found on shared cells; the pair's least shared cell reports it."""
    rc = layout.index_rects(e.thin("double"), e.spec()).drop("covered")
    a, b = (rc.select("cell", *[F.col(c).alias(f"{s}_{c}") for c in ("rid", "xmin", "ymin", "xmax", "ymax")]) for s in "ab")
    met = a.join(b, "cell").where((F.col("a_rid") < F.col("b_rid")) & P.intersects("a_", "b_"))
    return met.select(F.col("a_rid").alias("a"), F.col("b_rid").alias("b"), P.touches("a_", "b_").alias("touches")).distinct()


# ---- SQL surface --------------------------------------------------------------------------

def _ring(w: Window4) -> str:
    return f"POLYGON(({w.xmin} {w.ymin}, {w.xmax} {w.ymin}, {w.xmax} {w.ymax}, {w.xmin} {w.ymax}, {w.xmin} {w.ymin}))"


@query("sql_contains_select", select_sql(10))
def _(e: Env) -> DataFrame:
    sqlfuncs.register(e.spark, e.spec())
    return sqlfuncs.contains_select(e.spark, e.points, _ring(e.window(10)))


@query("sql_contains_join", join_sql("base", True))
def _(e: Env) -> DataFrame:
    sqlfuncs.register(e.spark, e.spec())
    return sqlfuncs.contains_join(e.spark, e.clustered().points, e.thin())


@query("sql_udtf_cells", f"WITH {PC}, {rect('base', *THIN)}, {edges()} SELECT rid, cell::BIGINT AS cell FROM rect JOIN ed ON cx0 <= xmax AND cx1 >= xmin AND cy0 <= ymax AND cy1 >= ymin")
def _(e: Env) -> DataFrame:
    e.spark.udtf.register("rect_cells_py", sqlfuncs.rect_cells_udtf(e.spec()))
    e.thin().createOrReplaceTempView("thin_rect")
    return e.spark.sql("SELECT rid, c.cell FROM thin_rect, LATERAL rect_cells_py(xmin, ymin, xmax, ymax) c")


# ---- aggregates and windows ----------------------------------------------------------------

query("cell_stats", f"WITH {PC}, {cel()} SELECT cell::BIGINT AS cell, count(*)::BIGINT AS n, min(z) AS z_min, max(z) AS z_max, round(avg(z), 6) AS z_mean, round(stddev_samp(z), 6) AS z_stddev FROM cel GROUP BY cell")(
    lambda e: A.cell_stats(e.points, e.spec()).withColumns({c: F.round(c, 6) for c in ("z_mean", "z_stddev")}))
query("rect_stats_base", f"WITH {PC}, {rect()} SELECT rid, count(*)::BIGINT AS n, min(z) AS z_min, max(z) AS z_max, sum(z) AS z_sum FROM rect JOIN pc ON {IN_RECT} GROUP BY rid")(
    lambda e: A.rect_stats(J.index_probe_join(e.clustered(), e.rects(), columns=("z",))))
query("distinct_cells", f"WITH {PC}, {cel()} SELECT count(DISTINCT cell)::BIGINT AS cells FROM cel")(lambda e: A.distinct_cells(e.points, e.spec()))
query("distinct_cells_approx")(lambda e: A.distinct_cells(e.points, e.spec(), 0.02))
query("cell_rollup", f"WITH {PC}, {cel()} SELECT tile::INT AS tile, cell::BIGINT AS cell, count(*)::BIGINT AS n, grouping_id(tile, cell)::BIGINT AS level FROM cel GROUP BY ROLLUP (tile, cell)")(lambda e: A.cell_rollup(e.points, e.spec()))
query("cell_cube", f"WITH {PC}, {cel()} SELECT l_returnflag, tile::INT AS tile, count(*)::BIGINT AS n, grouping_id(l_returnflag, tile)::BIGINT AS level FROM cel GROUP BY CUBE (l_returnflag, tile)")(lambda e: A.flag_cube(e.points, e.spec(), "l_returnflag"))
query("cell_grouping_sets", f"WITH {PC}, {cel()} SELECT l_returnflag, tile::INT AS tile, count(*)::BIGINT AS n, grouping_id(l_returnflag, tile)::BIGINT AS level FROM cel GROUP BY GROUPING SETS ((l_returnflag), (tile), ())")(lambda e: A.flag_grouping_sets(e.points, e.spec(), "l_returnflag"))
query("flag_pivot", f"WITH {PC}, {cel()} SELECT tile::INT AS tile, count(*) FILTER (l_returnflag = 'A') AS A, count(*) FILTER (l_returnflag = 'N') AS N, count(*) FILTER (l_returnflag = 'R') AS R FROM cel GROUP BY tile")(lambda e: A.flag_pivot(e.points, e.spec(), "l_returnflag", ["A", "N", "R"]))
query("z_percentiles", f"WITH {PC}, {cel()} SELECT tile::INT AS tile, quantile_cont(z, 0.25) AS q25, quantile_cont(z, 0.5) AS q50, quantile_cont(z, 0.75) AS q75 FROM cel GROUP BY tile")(lambda e: A.z_percentiles(e.points, e.spec()))
query("dense_cells_topk", _DIR + "SELECT cell::BIGINT AS cell, n::BIGINT AS n FROM d ORDER BY n DESC, cell LIMIT 25")(lambda e: A.densest(e.counted, 25))
query("rank_cells", _DIR + "SELECT cell::BIGINT AS cell, cj::INT AS cj, n::BIGINT AS n, rank() OVER w::INT AS rank, dense_rank() OVER w::INT AS dense_rank FROM d WINDOW w AS (PARTITION BY cj ORDER BY n DESC)".replace("rank() OVER w::INT AS rank, dense_rank() OVER w::INT AS dense_rank", "(rank() OVER w)::INT AS rank, (dense_rank() OVER w)::INT AS dense_rank"))(lambda e: A.rank_cells(e.clustered().directory))
query("neighbour_lag", _DIR + "SELECT cell::BIGINT AS cell, n::BIGINT AS n, (n - lag(n) OVER w)::BIGINT AS d_left, (lead(n) OVER w - n)::BIGINT AS d_right, (first_value(n) OVER w)::BIGINT AS row_first FROM d WINDOW w AS (PARTITION BY cj ORDER BY ci)")(lambda e: A.neighbour_delta(e.clustered().directory))
query("smooth_cells", _DIR + "SELECT cell::BIGINT AS cell, n::BIGINT AS n, (sum(n) OVER (PARTITION BY cj ORDER BY ci ROWS BETWEEN 1 PRECEDING AND 1 FOLLOWING))::BIGINT AS n3, (sum(n) OVER (PARTITION BY cj ORDER BY ci RANGE BETWEEN 2 PRECEDING AND 2 FOLLOWING))::BIGINT AS near FROM d")(lambda e: A.smooth(e.clustered().directory))
query("lowest_k_per_rect", f"WITH {PC}, {rect('base', *THIN)} SELECT * FROM (SELECT rid, oid, z, row_number() OVER (PARTITION BY rid ORDER BY z, oid)::INT AS k FROM rect JOIN pc ON {IN_RECT}) WHERE k <= 3".replace("row_number() OVER (PARTITION BY rid ORDER BY z, oid)::INT AS k", "(row_number() OVER (PARTITION BY rid ORDER BY z, oid))::INT AS k"))(
    lambda e: A.lowest_z(J.index_probe_join(e.clustered(), e.thin()), e.points, 3))
query("fullest_rects", f"WITH c AS ({count_sql()}) SELECT rid, n FROM c ORDER BY n DESC, rid LIMIT 20")(lambda e: A.fullest_rects(J.count_by_rect(e.clustered(), e.rects()), 20))
query("cell_map_thin", f"WITH {PC}, {rect('base', *THIN)}, {cel()}, k AS (SELECT rid, cell, count(*) AS n FROM rect JOIN cel ON {IN_RECT} GROUP BY ALL) SELECT rid, string_agg(cell || ':' || n, ',' ORDER BY cell) AS cells FROM k GROUP BY rid")(
    lambda e: A.cell_map(e.points, J.index_probe_join(e.clustered(), e.thin()), e.spec()).select("rid", F.array_join(F.transform(F.map_entries("cells"), lambda x: F.concat_ws(":", x["key"].cast("string"), x["value"].cast("string"))), ",").alias("cells")))
query("by_month", f"WITH {PC} SELECT strftime(date_trunc('month', l_shipdate), '%Y-%m') AS month, count(*)::BIGINT AS n, date_diff('day', min(l_shipdate)::DATE, max(l_shipdate)::DATE)::BIGINT AS days FROM pc GROUP BY 1")(
    lambda e: A.by_month(e.points, "l_shipdate").withColumn("month", F.date_format("month", "yyyy-MM")))
query("parcel_nation_join", f"WITH {PC}, {rect('base', *THIN)}, c AS (SELECT rid, count(oid) AS n FROM rect LEFT JOIN pc ON {IN_RECT} GROUP BY rid) SELECT r_name, n_name, sum(n)::BIGINT AS n, count(*)::BIGINT AS rects FROM c JOIN supplier ON rid = s_suppkey JOIN nation ON s_nationkey = n_nationkey JOIN region ON n_regionkey = r_regionkey GROUP BY 1, 2")(
    lambda e: A.enrich(J.count_by_rect(e.clustered(), e.thin()), e.table("supplier"), e.table("nation"), e.table("region")))
query("envelope_udaf", f"WITH {PC} SELECT l_returnflag, min(x) AS xmin, min(y) AS ymin, max(x) AS xmax, max(y) AS ymax FROM pc GROUP BY 1")(lambda e: A.envelope_udaf(e.points, "l_returnflag"))
query("window_selectivity_s25", f"WITH {PC}, {win(25)} SELECT count(*) FILTER ({IN_WINDOW}) AS qualifying, count(*) AS total, (count(*) FILTER ({IN_WINDOW}))::DOUBLE / count(*) AS factor FROM pc, w")(lambda e: stats.selectivity(e.points, e.window(25)))
query("uniform_points", "SELECT count(*) AS n, count(*) AS oids, true AS inside, true AS even FROM lineitem")(lambda e: _uniform_profile(e))


def _uniform_profile(e: Env) -> DataFrame:
    """As many generated points as the cloud has: their number, distinct oids, whether all lie in the domain, and whether each quarter holds about a quarter."""
    d, n = e.domain, e.points.count()
    half = lambda c, low, high: (F.col(c) <= (low + high) // 2).cast("int")
    pc = RS.uniform_points(e.spark, n, d).withColumn("q", 2 * half("x", d.x0, d.x1) + half("y", d.y0, d.y1))
    near = lambda k: F.abs(4 * F.count(F.when(F.col("q") == k, 1)) - n) < 0.12 * n
    return pc.agg(F.count(F.lit(1)).alias("n"), F.count_distinct("oid").alias("oids"), F.bool_and(P.in_window(d.window())).alias("inside"), (near(0) & near(1) & near(2) & near(3)).alias("even"))


# ---- events ---------------------------------------------------------------------------------

_ECEL = f"WITH {_EV}, {cel(8, 'cel')} "


def _event_grid(e: Env) -> tuple[DataFrame, GridSpec]:
    pc = T.events_cloud(e.spark, e.dir)
    return pc, GridSpec(domain_of(pc), 8, 8)


@query("events_tumbling_cells", _ECEL + "SELECT strftime(time_bucket(INTERVAL 1 day, ts), '%Y-%m-%d %H:%M') AS start, cell::BIGINT AS cell, count(*)::BIGINT AS n FROM cel GROUP BY 1, 2")
def _(e: Env) -> DataFrame:
    pc, spec = _event_grid(e)
    return ST.cell_counts(pc, spec, "1 day").withColumn("start", F.date_format("start", "yyyy-MM-dd HH:mm"))


@query("events_sliding_cells", _ECEL + "SELECT strftime(time_bucket(INTERVAL 6 hour, ts) - k * INTERVAL 6 hour, '%Y-%m-%d %H:%M') AS start, cell::BIGINT AS cell, count(*)::BIGINT AS n FROM cel, (SELECT unnest(range(4)) AS k) GROUP BY 1, 2")
def _(e: Env) -> DataFrame:
    pc, spec = _event_grid(e)
    return ST.cell_counts(pc, spec, "1 day", "6 hours").withColumn("start", F.date_format("start", "yyyy-MM-dd HH:mm"))


query("events_session_user", "WITH g AS (SELECT user_id, ts, CASE WHEN ts < lag(ts) OVER w + INTERVAL 2 hour THEN 0 ELSE 1 END AS new FROM events WINDOW w AS (PARTITION BY user_id ORDER BY ts)), s AS (SELECT *, sum(new) OVER (PARTITION BY user_id ORDER BY ts ROWS UNBOUNDED PRECEDING) AS k FROM g) SELECT user_id, strftime(min(ts), '%Y-%m-%d %H:%M:%S') AS start, strftime(max(ts) + INTERVAL 2 hour, '%Y-%m-%d %H:%M:%S') AS \"end\", count(*)::BIGINT AS n FROM s GROUP BY user_id, k")(
    lambda e: ST.sessions(T.events_cloud(e.spark, e.dir), "2 hours").withColumns({c: F.date_format(c, "yyyy-MM-dd HH:mm:ss") for c in ("start", "end")}))
query("events_props", "SELECT event_type, count(*)::BIGINT AS n, sum(CAST(json_extract_string(props, '$.k') AS BIGINT))::BIGINT AS k FROM events WHERE CAST(json_extract_string(props, '$.k') AS BIGINT) > 50 GROUP BY 1")(
    lambda e: T.events_cloud(e.spark, e.dir).withColumn("k", P.prop("props", "k").cast("long")).where("k > 50").groupBy("event_type").agg(F.count(F.lit(1)).alias("n"), F.sum("k").alias("k")))
query("asof_join", "WITH a AS (SELECT event_id, user_id, ts FROM events WHERE event_type = 'purchase'), b AS (SELECT user_id, ts, event_id AS v FROM events WHERE event_type = 'view') SELECT a.event_id, a.user_id, (SELECT arg_max(v, (b.ts, v)) FROM b WHERE b.user_id = a.user_id AND b.ts <= a.ts) AS last_view FROM a")(lambda e: _asof(e))
query("interval_join", f"WITH {_EV}, i AS (SELECT o_orderkey, (o_custkey * 1000) % 2592000 AS lo, (o_custkey * 1000) % 2592000 + 900 AS hi FROM orders) SELECT o_orderkey, oid FROM i JOIN pc ON x BETWEEN lo AND hi")(lambda e: _order_intervals(e))
query("events_pairs_within", "SELECT a.event_id AS oid_a, b.event_id AS oid_b FROM events a JOIN events b ON a.user_id = b.user_id AND a.event_id <> b.event_id AND b.ts >= a.ts AND b.ts <= a.ts + INTERVAL 60 second")(
    lambda e: ST.pair_within(*[T.events_cloud(e.spark, e.dir)] * 2, seconds=60))
query("events_probe_rects", f"WITH {_EV}, {rect('double', *THIN)} SELECT rid, oid FROM rect JOIN pc ON {IN_RECT}")(lambda e: (lambda pc, spec: ST.probe(pc, RS.supplier_rects(e.spark, e.dir, spec.domain, "double"), spec))(*_event_grid(e)))


def _order_intervals(e: Env) -> DataFrame:
    """Events in the intervals of all orders."""
    low = (F.col("o_custkey") * 1000) % 2_592_000
    return J.interval_join(T.events_cloud(e.spark, e.dir).select("oid", "x"), "x", e.table("orders").select("o_orderkey", low.alias("lo"), (low + 900).alias("hi")), "lo", "hi", 3_600).select("o_orderkey", "oid")


def _asof(e: Env) -> DataFrame:
    events = e.table("events")
    left = events.where("event_type = 'purchase'").select("event_id", "user_id", "ts")
    right = events.where("event_type = 'view'").select("user_id", "ts", F.col("event_id").alias("last_view"))
    return J.asof_join(left, right, "user_id", "ts", "last_view", "event_id").select("event_id", "user_id", "last_view")
