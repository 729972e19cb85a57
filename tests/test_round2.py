"""Joins and counts at sizes where plans change, and queries that must read the given table."""

from __future__ import annotations

import random

import numpy as np
import pytest
from pyspark.sql import functions as F

from pcgrid import layout, storage
from pcgrid.grid import FractionalGridSpec, GridSpec, domain_of
from pcgrid.operators import agg as A
from pcgrid.operators import join as J
from pcgrid.workloads import REGISTRY, Env


def pairs(df):
    return sorted((r["rid"], r["oid"]) for r in df.collect())


@pytest.fixture(scope="module", params=[False, True])
def case(request, spark):
    """A cloud of whole numbers or fractions, rectangles of all sizes, both indexes and the pairs by brute force."""
    r, real = random.Random(11), request.param
    at = lambda a, b: r.choice([r.uniform(a, b), float(r.randint(a, b))]) if real else r.randint(a, b)
    kind = "double" if real else "long"
    cloud = spark.createDataFrame([(i, at(-50, 50), at(0, 30), float(r.randint(0, 9))) for i in range(1500)], f"oid long, x {kind}, y {kind}, z double").cache()
    rows = [(k, x := r.randint(-55, 50), y := r.randint(-3, 30), x + r.randint(0, 12), y + r.randint(0, 9)) for k in range(60)]
    boxes = spark.createDataFrame(rows + [(90, -99, -9, 99, 99), (91, 5, 0, 5, 30), (92, 9, 9, 2, 20), (93, 70, 0, 80, 5)], "rid int, xmin long, ymin long, xmax long, ymax long")
    spec, path = (FractionalGridSpec if real else GridSpec)(domain_of(cloud), 5, 4, tile_shift=1), storage.fresh_path(spark, "round2")
    layout.write_clustered(cloud, spec, f"{path}/c")
    layout.write_grid(cloud, spec, f"{path}/d")
    return cloud, boxes, layout.read_clustered(spark, f"{path}/c"), layout.read_grid(spark, f"{path}/d"), pairs(J.brute_join(cloud, boxes))


def test_default_index_fetches_an_oid_once(case):
    cloud, boxes, _, default, want = case
    known, free = J._fetched(default, layout.index_rects(boxes, default.spec), True)
    oids = [r["oid"] for part in (known, free) for r in part.select("oid").collect()]
    assert len(oids) == len(set(oids)) <= cloud.count() < len(want)
    assert pairs(J.index_probe_join(default, boxes, "merge")) == want


def test_cut_cells_give_the_same_pairs(case, monkeypatch):
    _, boxes, clustered, default, want = case
    rc = layout.index_rects(boxes, clustered.spec)
    assert J._parts(rc, clustered.spec, clustered.directory, 1)[0] == 1
    monkeypatch.setattr(J, "MANY_TESTS", 0)
    monkeypatch.setattr(J, "TESTS_A_ROW", 2)
    assert J._parts(rc, clustered.spec, clustered.directory, 1)[0] > 1
    for index in (clustered, default):
        for skip in (True, False):
            assert pairs(J.index_probe_join(index, boxes, "merge", skip_covered=skip)) == want
        assert pairs(J.cell_merge_join(index, rc, index.spec)) == want
    assert pairs(J.two_level_join(clustered, boxes, 2)) == want


def test_counts_by_rank(case, monkeypatch):
    _, boxes, clustered, _, want = case
    monkeypatch.setattr(J, "MANY_COUNTS", -1)
    monkeypatch.setattr(J, "COLUMN_POINTS", 100)
    monkeypatch.setattr(J, "_pairs", None)
    assert {r["rid"]: r["n"] for r in J.count_by_rect(clustered, boxes).collect()} == {r["rid"]: sum(p[0] == r["rid"] for p in want) for r in boxes.collect()}


def test_points_in_rects_of_any_number():
    r = np.random.default_rng(1)
    for n in (0, 1, 2, 3, 7, 8, 16, 100):
        for m in (0, 1, 50):
            x, y, a, b = (r.integers(-3, 22, k) for k in (n, n, m, m))
            c, d = a + r.integers(-4, 12, m), b + r.integers(-4, 12, m)
            want = [int(((x >= a[i]) & (x <= c[i]) & (y >= b[i]) & (y <= d[i])).sum()) for i in range(m)]
            assert J.points_in_rects(x, y, a, b, c, d).tolist() == want


def test_brute_force_in_bins(case, monkeypatch):
    cloud, boxes, _, _, want = case
    edges = {b: pairs(J.brute_join(cloud, boxes, b)) for b in ("open", "half_open")}
    monkeypatch.setattr(J, "MANY_TESTS", -1)
    found = J.brute_join(cloud, boxes)
    assert "NestedLoop" not in found._jdf.queryExecution().executedPlan().toString()
    assert pairs(found) == want and edges == {b: pairs(J.brute_join(cloud, boxes, b)) for b in edges}


def test_statistics_of_pairs_that_carry_z(case):
    cloud, boxes, clustered, default, want = case
    z = {r["oid"]: r["z"] for r in cloud.collect()}
    sums = {k: sum(z[o] for rid, o in want if rid == k) for k in {p[0] for p in want}}
    for index in (clustered, default):
        assert {r["rid"]: r["z_sum"] for r in A.rect_stats(J.index_probe_join(index, boxes, columns=("z",))).collect()} == sums


def rows_read(spark, since: int = 0) -> tuple[int, int]:
    """(the last stage's number, rows that stages after ``since`` read)."""
    context = spark.sparkContext._jsc.sc()
    context.listenerBus().waitUntilEmpty(30_000)
    found = context.statusStore().stageList(None, False, False, spark.sparkContext._gateway.new_array(spark._jvm.double, 0), spark._jvm.java.util.ArrayList())
    stages = [found.apply(k) for k in range(found.size())]
    return max(s.stageId() for s in stages), sum(s.inputRecords() for s in stages if s.stageId() > since)


@pytest.mark.parametrize("name", ["cell_z_order", *[f"covered_cells_s{p}" for p in (1, 10, 25, 50, 75, 100)], "dense_cells_topk", "density_histogram", "grid_directory", "grid_outside", "index_entries"])
def test_query_reads_the_given_table(spark, small, name):
    Env(spark, small).clustered()  # what earlier queries have built
    lines = spark.read.parquet(f"{small}/lineitem.parquet").count()
    last, _ = rows_read(spark)
    REGISTRY[name][0](spark, small).collect()
    assert rows_read(spark, last)[1] >= lines


def test_stored_directory_is_the_counted_one(spark, small):
    e = Env(spark, small)
    columns = ["cell", "ci", "cj", "first_pos", "n", "xlo", "xhi", "ylo", "yhi"]
    assert sorted(map(tuple, e.counted.select(*columns).collect())) == sorted(map(tuple, e.clustered().directory.select(*columns).collect()))
