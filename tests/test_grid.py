from __future__ import annotations

import pytest
from hypothesis import given, settings
from hypothesis import strategies as st
from pyspark.sql import functions as F

from pcgrid.grid import CellRange, Domain, FractionalGridSpec, GridSpec, cell_code, classify, domain_of, tessellate, tiles_in, with_cell
from pcgrid.model import Window4

SPEC = GridSpec(Domain(0, 9, 0, 9), 2, 2)

specs = st.builds(lambda x0, w, y0, h, nx, ny: GridSpec(Domain(x0, x0 + w, y0, y0 + h), nx, ny),
                  st.integers(-50, 50), st.integers(0, 90), st.integers(-50, 50), st.integers(0, 90), st.integers(1, 12), st.integers(1, 12))
windows = st.builds(Window4, *[st.integers(-80, 160)] * 4)


@settings(max_examples=150, deadline=None)
@given(specs, windows)
def test_tessellation_and_covered_cells_are_exact(spec, w):
    over, covered = classify(spec, w)
    d = spec.domain
    for x in range(d.x0, d.x1 + 1, max(1, d.width // 11)):
        for y in range(d.y0, d.y1 + 1, max(1, d.height // 11)):
            i, j = spec.column(x), spec.row(y)
            inside = w.xmin <= x <= w.xmax and w.ymin <= y <= w.ymax
            if inside:
                assert over.ci0 <= i <= over.ci1 and over.cj0 <= j <= over.cj1
            if covered.ci0 <= i <= covered.ci1 and covered.cj0 <= j <= covered.cj1:
                assert inside


fractional_specs = st.builds(lambda x0, w, y0, h, nx, ny: FractionalGridSpec(Domain(x0, x0 + w, y0, y0 + h), nx, ny),
                             st.integers(-9, 9), st.integers(0, 12), st.integers(-9, 9), st.integers(0, 12), st.integers(1, 9), st.integers(1, 9))
edges = st.one_of(st.integers(-12, 24), st.floats(-12, 24))


@settings(max_examples=300, deadline=None)
@given(fractional_specs, st.builds(Window4, edges, edges, edges, edges), st.lists(st.tuples(st.floats(0, 1), st.floats(0, 1)), max_size=40))
def test_fractions_are_covered_only_if_inside(spec, w, shares):
    over, covered = classify(spec, w)
    d = spec.domain
    points = [(d.x0 + a * (d.x1 - d.x0), d.y0 + b * (d.y1 - d.y0)) for a, b in [*shares, (0, 0), (1, 1), (0.999999, 0.5)]]
    for x, y in points:
        i, j = spec.column(x), spec.row(y)
        if w.xmin <= x <= w.xmax and w.ymin <= y <= w.ymax:
            assert over.ci0 <= i <= over.ci1 and over.cj0 <= j <= over.cj1
        elif covered.ci0 <= i <= covered.ci1:
            assert not covered.cj0 <= j <= covered.cj1


@settings(max_examples=100, deadline=None)
@given(specs)
def test_cell_extents_partition_the_domain(spec):
    d = spec.domain
    for x in range(d.x0, d.x1 + 1):
        i = spec.column(x)
        assert spec.x_start(i) <= x < spec.x_start(i + 1)
    columns = [spec.column(x) for x in range(d.x0, d.x1 + 1)]
    assert columns == sorted(columns)


def test_column_expressions_agree_with_the_driver(spark):
    spec = GridSpec(Domain(-13, 77, 5, 1000), 7, 9)
    rows = [(x, y) for x in range(-20, 90, 7) for y in range(0, 1010, 101)]
    got = with_cell(spark.createDataFrame(rows, "x long, y long"), spec).collect()
    assert all((r["ci"], r["cj"]) == (spec.column(r["x"]), spec.row(r["y"])) for r in got)


def test_windows_outside_and_inverted():
    assert tessellate(SPEC, Window4(20, 20, 30, 30)).empty
    assert tessellate(SPEC, Window4(5, 5, 4, 9)).empty
    assert CellRange(0, 1, 0, 1).cells == 4 and tiles_in(SPEC, CellRange(0, -1, 0, -1)) == []


def test_targets_and_json():
    spec = GridSpec.for_target(Domain(0, 99, 0, 99), 500_000_000)
    assert 120 <= spec.nx <= 130
    assert GridSpec.from_json(spec.to_json()) == spec
    fractional = FractionalGridSpec(Domain(-3, 4, 0, 9), 7, 5)
    assert GridSpec.from_json(fractional.to_json()) == fractional and fractional != GridSpec(Domain(-3, 4, 0, 9), 7, 5)


@pytest.mark.parametrize("order", ["row", "z", "hilbert"])
def test_cell_orders_are_bijections(spark, order):
    cells = spark.range(64).select((F.col("id") % 8).cast("int").alias("i"), F.floor(F.col("id") / 8).cast("int").alias("j"))
    got = cells.select("i", "j", cell_code(F.col("i"), F.col("j"), order, 8, 3).alias("c")).collect()
    by = {r["c"]: (r["i"], r["j"]) for r in got}
    assert sorted(by) == list(range(64))
    if order == "hilbert":  # neighbours on the curve are neighbours on the grid
        assert all(abs(by[c][0] - by[c + 1][0]) + abs(by[c][1] - by[c + 1][1]) == 1 for c in range(63))


def test_domain_of_empty_cloud(spark):
    assert domain_of(spark.createDataFrame([], "x long, y long")) == Domain(0, 0, 0, 0)
