"""The seven-point fixture, and equality of all methods with brute force."""

from __future__ import annotations

import random

import pytest
from pyspark.sql import functions as F

from pcgrid import layout, model, storage
from pcgrid.functions import predicates as P
from pcgrid.functions import results as R
from pcgrid.grid import Domain, FractionalGridSpec, GridSpec, domain_of, with_cell
from pcgrid.model import Window4
from pcgrid.operators import join as J
from pcgrid.operators import select as S
from pcgrid.plans import measure, parallel, placement, planner, stats
from pcgrid.sources import files, rects

SEVEN = [(0, 7, 2), (1, 1, 8), (2, 6, 6), (3, 4, 4), (4, 9, 9), (5, 0, 0), (6, 5, 5)]
SPEC = GridSpec(Domain(0, 9, 0, 9), 2, 2)
WINDOW = Window4(4, 4, 9, 9)


@pytest.fixture(scope="module")
def seven(spark):
    return spark.createDataFrame(SEVEN, "oid long, x long, y long")


@pytest.fixture(scope="module")
def cloud(spark):
    r = random.Random(3)
    return spark.createDataFrame([(i, r.randint(-500, 500), r.randint(0, 300), r.random()) for i in range(3000)], "oid long, x long, y long, z double").cache()


@pytest.fixture(scope="module", params=[(1, 1), (7, 5), (32, 32)])
def indexes(request, spark, cloud):
    spec = GridSpec(domain_of(cloud), *request.param, tile_shift=2)
    path = storage.fresh_path(spark, "test")
    layout.write_clustered(cloud, spec, f"{path}/c")
    layout.write_grid(cloud, spec, f"{path}/d")
    return layout.read_clustered(spark, f"{path}/c"), layout.read_grid(spark, f"{path}/d")


def ids(df):
    return sorted(r[0] for r in df.collect())


def pairs(df):
    return sorted((r["rid"], r["oid"]) for r in df.collect())


def test_seven_points(spark, seven):
    index = layout.build_grid(seven, SPEC)
    assert [r["oid"] for r in index.positions().orderBy("pos").collect()] == [3, 5, 0, 1, 2, 4, 6]
    assert [(r["cell"], r["first_pos"], r["n"]) for r in index.directory.orderBy("cell").collect()] == [(0, 0, 2), (1, 2, 1), (2, 3, 1), (3, 4, 3)]
    assert ids(S.grid_select(index, WINDOW)) == [2, 3, 4, 6]
    points = layout.clustered(seven, SPEC)
    w = stats.work(layout.ClusteredIndex(SPEC, points, layout.directory(seven, SPEC)), WINDOW)
    assert (w.touched, w.free, w.tested, w.returned) == (7, 3, 4, 4)


WINDOWS = [Window4(-100, 50, 200, 120), Window4(-500, 0, 500, 300), Window4(600, 0, 700, 10), Window4(10, 10, 5, 20), Window4(3, 7, 3, 200), Window4(-9999, -9999, 9999, 9999)]


@pytest.mark.parametrize("w", WINDOWS)
def test_selections_agree(indexes, cloud, w):
    clustered, default = indexes
    want = sorted(r["oid"] for r in cloud.collect() if w.xmin <= r["x"] <= w.xmax and w.ymin <= r["y"] <= w.ymax)
    for style in ("filter", "predicated", "two_pass"):
        assert ids(S.scan_select(cloud, w, style)) == want
    for index in (clustered, default):
        for skip in (True, False):
            assert ids(S.grid_select(index, w, skip)) == want
    assert S.grid_count(clustered, w).first()[0] == len(want)
    assert ids(R.from_bitmap(R.to_bitmap(S.scan_select(cloud, w)))) == want
    assert ids(layout.blocks_in(layout.build_blocks(cloud, clustered.spec, 100), w).select("oid")) == want
    e = planner.estimate(clustered, w)
    assert e.least <= len(want) <= e.most
    assert ids(planner.spatial_select(clustered, w)) == want == ids(planner.spatial_select(default, w))


@pytest.fixture(scope="module")
def boxes(spark):
    r = random.Random(5)
    rows = [(k, x := r.randint(-520, 480), y := r.randint(0, 290), x + r.randint(0, 90), y + r.randint(0, 60)) for k in range(40)]
    rows += [(90, -600, -10, 600, 400), (91, 5, 5, 5, 250), (92, 700, 0, 800, 10), (93, 9, 9, 2, 20), (94, 500, 300, 510, 310)]
    return spark.createDataFrame(rows, "rid int, xmin long, ymin long, xmax long, ymax long")


def test_joins_agree(spark, indexes, cloud, boxes):
    clustered, default = indexes
    want = pairs(J.brute_join(cloud, boxes))
    rc = layout.index_rects(boxes, clustered.spec)
    for strategy in ("auto", "merge", "shuffle_hash", "none"):
        for style in ("conjunct", "candidates"):
            for skip in (True, False):
                assert pairs(J.index_probe_join(clustered, boxes, strategy, style, skip)) == want
    for skip in (True, False):
        assert pairs(J.index_probe_join(default, boxes, skip_covered=skip)) == want
    assert pairs(J.cell_merge_join(clustered, rc, clustered.spec)) == want
    assert pairs(J.cell_merge_join(default, rc, clustered.spec)) == want
    assert pairs(J.cell_merge_join(clustered, rc, clustered.spec, salts=3)) == want
    assert pairs(J.cell_sweep_pandas(clustered, rc)) == want
    assert pairs(J.two_level_join(clustered, boxes, 4)) == want
    assert pairs(J.index_probe_join(clustered, boxes, prune_rects=100)) == want
    for p in placement.PLACEMENTS:
        assert pairs(placement.placed_join(clustered, boxes, p)) == want
    for m in ("auto", "brute", "probe", "merge"):
        assert pairs(planner.spatial_join(clustered, boxes, m)) == want
    found = J.cell_merge_join(clustered, rc, clustered.spec)
    assert found.count() == found.distinct().count()
    counts = {r["rid"]: r["n"] for r in J.count_by_rect(clustered, boxes).collect()}
    assert counts == {r["rid"]: sum(p[0] == r["rid"] for p in want) for r in boxes.collect()}
    assert counts == {r["rid"]: r["n"] for r in J.count_by_rect(clustered, boxes, use_directory=False).collect()}
    hit = sorted({o for _, o in want})
    assert ids(J.points_in_any(clustered, boxes)) == hit
    assert ids(J.points_in_any(clustered, boxes, "left_anti")) == sorted(set(range(3000)) - set(hit))
    assert ids(J.rects_without(clustered, boxes)) == sorted(k for k, n in counts.items() if not n)


def test_divided_and_salted_joins_agree(spark, indexes, cloud, boxes, monkeypatch):
    want = pairs(J.brute_join(cloud, boxes))
    monkeypatch.setattr(J, "HOT_POINTS", 3)
    for index in indexes:
        rc = layout.index_rects(boxes, index.spec)
        for by in ("even", "area"):
            assert pairs(J.index_probe_join(index, boxes, chunks=3, by=by)) == want
        assert pairs(J.cell_merge_join(index, rc, index.spec, chunks=5)) == want
        assert pairs(J.cell_merge_join(index, rc, index.spec, salts="auto")) == want
        assert pairs(J.index_probe_join(index, boxes, "merge")) == want
    clustered = indexes[0]
    monkeypatch.setattr(J, "MOST_CELLS", 3)
    assert pairs(J.index_probe_join(clustered, boxes)) == want
    assert pairs(J.two_level_join(clustered, boxes, 1)) == want
    assert J.two_level_join(clustered, boxes.limit(0)).count() == 0
    near = pairs(J.dwithin_join(cloud, cloud, 9, same=True).withColumnRenamed("oid", "rid").withColumnRenamed("oid2", "oid"))
    assert near and near == pairs(J.dwithin_join(cloud, cloud, 9, same=True, salts=3).withColumnRenamed("oid", "rid").withColumnRenamed("oid2", "oid"))


def test_gridded_sizes_are_those_of_the_rows(indexes, boxes):
    spec = indexes[0].spec
    rows = layout.index_rects(boxes, spec).groupBy("rid").count().collect()
    assert layout.gridded_size(boxes, spec) == (sum(r["count"] for r in rows), max(r["count"] for r in rows))


def test_clouds_of_fractions_agree(spark):
    """Scan, lookups, count, probe and merge on doubles, through written indexes."""
    r = random.Random(17)
    rows = [(i, r.choice([r.uniform(-3, 4), float(r.randint(-3, 4))]), r.choice([r.uniform(0, 5), float(r.randint(0, 5))])) for i in range(800)]
    cloud = spark.createDataFrame(rows + [(800, 0.5, 0.5), (801, 1.7, 0.5), (802, 1.0, 1.0)], "oid long, x double, y double")
    boxes = spark.createDataFrame([(1, 0, 0, 1, 1), (2, -3, 0, 4, 5), (3, -1, 2, 2, 2), (4, 1, 1, 3, 4)], "rid int, xmin long, ymin long, xmax long, ymax long")
    for n in (2, 5):
        spec, path = FractionalGridSpec(domain_of(cloud), n, n, tile_shift=1), storage.fresh_path(spark, "fractions")
        layout.write_clustered(cloud, spec, f"{path}/c")
        layout.write_grid(cloud, spec, f"{path}/d")
        clustered, default = layout.read_clustered(spark, f"{path}/c"), layout.read_grid(spark, f"{path}/d")
        assert clustered.spec == spec and clustered.spec.fractional
        for w in (Window4(0, 0, 1, 1), Window4(-0.5, 0.25, 2.5, 4.75), Window4(-3, 0, 4, 5), Window4(1.0, 1.0, 1.0, 1.0)):
            want = ids(S.scan_select(cloud, w))
            assert ids(S.grid_select(clustered, w)) == want == ids(S.grid_select(default, w)) and S.grid_count(clustered, w).first()[0] == len(want)
        want = pairs(J.brute_join(cloud, boxes))
        assert pairs(J.index_probe_join(clustered, boxes)) == want == pairs(J.index_probe_join(default, boxes))
        assert pairs(J.cell_merge_join(clustered, layout.index_rects(boxes, spec), spec)) == want == pairs(J.two_level_join(clustered, boxes, 2))
        assert {r["rid"]: r["n"] for r in J.count_by_rect(clustered, boxes).collect()} == {k: sum(p[0] == k for p in want) for k in (1, 2, 3, 4)}


def test_points_outside_the_domain_are_refused(spark):
    cloud = spark.createDataFrame([(0, 1, 1), (1, 50, 1), (2, 5, 5)], "oid long, x long, y long")
    spec, path = GridSpec(Domain(0, 9, 0, 9), 2, 2), storage.fresh_path(spark, "outside")
    for write in (layout.write_clustered, layout.write_grid):
        with pytest.raises(ValueError):
            write(cloud, spec, f"{path}/{write.__name__}")
    with pytest.raises(ValueError):
        layout.build_grid(cloud, spec)
    from pcgrid.streaming import points as ST

    boxes = spark.createDataFrame([(1, 0, 0, 9, 9)], "rid int, xmin long, ymin long, xmax long, ymax long")
    assert pairs(ST.probe(cloud, boxes, spec)) == [(1, 0), (1, 2)]
    assert {r["cell"] for r in ST.inside(cloud, spec).collect()} == {0, 3, None}


def test_chunks_divide_the_scan_without_an_exchange(indexes, cloud):
    w = Window4(-100, 50, 200, 120)
    want = ids(S.scan_select(cloud, w))
    clustered, default = indexes
    for df in (S.scan_select(default.points, w, chunks=2), S.grid_select(clustered, w, chunks=2)):
        plan = df._jdf.queryExecution().executedPlan().toString()
        assert "Exchange" not in plan and "Coalesce" in plan and ids(df) == want
        assert df.rdd.getNumPartitions() <= 2
    assert ids(S.grid_select(default, w, chunks=2)) == want


def test_selections_under_placements_agree(indexes, cloud):
    w = Window4(-100, 50, 200, 120)
    want = ids(S.scan_select(cloud, w))
    for index in indexes:
        near = placement.held(index)
        for method in ("scan", "grid"):
            assert ids(placement.placed_select(index, w, "agnostic", method)) == want == ids(placement.placed_select(near, w, "local", method))
        placement.release(near)
    with pytest.raises(ValueError):
        placement.placed_select(indexes[0], w, "elsewhere")


def test_brute_force_is_guarded(indexes, boxes, monkeypatch):
    monkeypatch.setattr(planner, "MOST_TESTS", 100)
    with pytest.raises(ValueError):
        planner.spatial_join(indexes[0], boxes, "brute")


def test_grids_must_match(indexes, boxes):
    clustered, _ = indexes
    other = GridSpec(clustered.spec.domain, 3, 4)
    rc = layout.index_rects(boxes, other)
    with pytest.raises(ValueError):
        J.cell_merge_join(clustered, rc, other)
    assert pairs(J.cell_merge_join(clustered, rc, other, boxes)) == pairs(J.index_probe_join(clustered, boxes))


def test_oids_are_dense_and_ordered(spark):
    r = random.Random(1)
    rows = [(r.randint(0, 50), r.randint(0, 10**6)) for _ in range(2000)]
    got = model.assign_oids(spark.createDataFrame(rows, "x long, y long")).orderBy("oid").collect()
    assert [g["oid"] for g in got] == list(range(2000)) and [(g["x"], g["y"]) for g in got] == sorted(rows)
    assert model.assign_oids(spark.createDataFrame([], "x long, y long")).count() == 0


def test_null_and_nan_points_go(spark):
    raw = spark.createDataFrame([(1.0, 2.0), (None, 1.0), (float("nan"), 3.0)], "a double, b double")
    assert model.point_cloud(raw, "a", "b").count() == 1


def test_bucketed_tables_join_without_exchange(spark, cloud, boxes):
    spec = GridSpec(domain_of(cloud), 8, 8)
    a = layout.write_bucketed(with_cell(cloud, spec), "bucketed_points", 4)
    b = layout.write_bucketed(layout.index_rects(boxes, spec), "bucketed_rects", 4)
    plan = J._pairs(a.select("cell", "oid", "x", "y"), b, "merge", "conjunct", True)._jdf.queryExecution().executedPlan().toString()
    assert "SortMergeJoin" in plan and "Exchange" not in plan


def test_plans(spark, indexes, cloud, boxes):
    clustered, _ = indexes
    text = lambda df: df._jdf.queryExecution().executedPlan().toString()
    scan = text(S.scan_select(clustered.points, Window4(0, 0, 50, 50)))
    assert "GreaterThanOrEqual(x,0)" in scan and "LessThanOrEqual(x,50)" in scan and "GreaterThanOrEqual(y" in scan
    assert "ReadSchema: struct<oid:bigint,x:bigint,y:bigint>" in scan
    assert "tile" in text(S.grid_select(clustered, Window4(0, 0, 50, 50))).split("PartitionFilters")[1][:200]
    assert "NestedLoop" not in text(J.index_probe_join(clustered, boxes)) and "BroadcastHashJoin" in text(J.index_probe_join(clustered, boxes))


def test_tiles_append_and_rebuild(spark, cloud):
    spec = GridSpec(domain_of(cloud), 8, 8, tile_shift=2)
    path = storage.fresh_path(spark, "tiles")
    layout.write_clustered(cloud.where("x < 0"), spec, path)
    index = layout.append_tiles(cloud.where("x >= 0"), layout.read_clustered(spark, path), path)
    assert index.points.count() == 3000 and stats.index_rows(index).first()["oids"] == 3000
    first = with_cell(cloud, spec).withColumn("tile", spec.tile_of(F.col("ci"), F.col("cj"))).where("tile = 0").drop("ci", "cj", "cell", "tile")
    index = layout.rebuild_tile(first.where("oid % 2 = 0"), index, path)
    assert index.points.count() == 3000 - first.where("oid % 2 = 1").count()
    assert stats.index_size(spark, path)["points"] > 0
    with pytest.raises(ValueError):
        layout.append_tiles(spark.createDataFrame([(1, 10**6, 5, 0.0)], "oid long, x long, y long, z double"), index, path)


def test_tile_files_with_manifest(spark, cloud, tmp_path):
    tiled = cloud.withColumn("tile", F.floor((F.col("x") + 500) / 250).cast("int"))
    files.write_tiles(tiled, str(tmp_path / "t"))
    w = Window4(-400, 0, -300, 300)
    some = files.read_tiles(spark, str(tmp_path / "t"), w)
    assert some.select("tile").distinct().count() == 1
    assert ids(S.scan_select(some, w)) == ids(S.scan_select(cloud, w))


@pytest.mark.parametrize("fmt", files.FORMATS)
def test_file_formats(spark, cloud, tmp_path, fmt):
    files.write_points(cloud, str(tmp_path / fmt), fmt)
    assert ids(files.read_points(spark, str(tmp_path / fmt), fmt).select("oid")) == list(range(3000))


def test_laser_files(spark, tmp_path):
    from pcgrid.sources.laser import LaserFileSource, write_laser_file

    write_laser_file(str(tmp_path / "a.las"), range(10), range(10, 20), [5] * 10, classification=[2] * 10)
    write_laser_file(str(tmp_path / "b.las"), [7], [8], [9])
    spark.dataSource.register(LaserFileSource)
    got = spark.read.format("laser").option("rowsPerSplit", 4).load(str(tmp_path))
    assert got.count() == 11 and got.agg(F.sum("y")).first()[0] == 153 and got.where("classification = 2").count() == 10


def test_bitmap_algebra(spark, cloud):
    a, b = S.scan_select(cloud, WINDOWS[0]), S.scan_select(cloud, Window4(0, 0, 300, 300))
    x, y = set(ids(a)), set(ids(b))
    bits = [R.to_bitmap(d) for d in (a, b)]
    assert set(ids(R.from_bitmap(R.bitmap_and(*bits)))) == x & y
    assert set(ids(R.from_bitmap(R.bitmap_or(*bits)))) == x | y
    assert set(ids(R.from_bitmap(R.bitmap_minus(*bits)))) == x - y
    assert R.bitmap_count(bits[0]).first()[0] == len(x)
    assert R.bitmap_count(R.to_bitmap(a.where("false"))).first()[0] == 0
    edge = spark.createDataFrame([(0,), (32767,), (32768,), (10**10,)], "oid long")
    assert ids(R.from_bitmap(R.to_bitmap(edge))) == [0, 32767, 32768, 10**10]


def test_nearest_points(indexes, cloud):
    clustered, _ = indexes
    want = sorted(((r["x"] - 20) ** 2 + (r["y"] - 100) ** 2, r["oid"]) for r in cloud.collect())[:9]
    assert [(r["d2"], r["oid"]) for r in S.knn(clustered, 20, 100, 9).collect()] == want


def test_point_in_polygon(cloud):
    ring = [(-300, 20), (200, 10), (350, 280), (-50, 150)]

    def inside(x, y):
        odd = False
        for (x1, y1), (x2, y2) in zip(ring, ring[1:] + ring[:1]):
            if (y1 > y) != (y2 > y) and x < (x2 - x1) * (y - y1) / (y2 - y1) + x1:
                odd = not odd
        return odd

    assert ids(cloud.where(P.point_in_ring(ring)).select("oid")) == sorted(r["oid"] for r in cloud.collect() if inside(r["x"], r["y"]))


def test_boundaries_and_tiling(spark, cloud):
    spec = GridSpec(domain_of(cloud), 6, 6)
    tiles = rects.tiling(spark, spec.domain, 4, 3)
    found = J.tiling_join(cloud, spec, tiles)
    assert found.count() == 3000 and found.select("oid").distinct().count() == 3000
    assert cloud.where(P.in_window(Window4(-10, 0, 10, 300), "open")).count() <= cloud.where(P.in_window(Window4(-10, 0, 10, 300), "half_open")).count() <= cloud.where(P.in_window(Window4(-10, 0, 10, 300))).count()


def test_chunks_balance_area(spark):
    r = random.Random(2)
    boxes = spark.createDataFrame([(k, 0, 0, r.randint(1, 50) ** 2, 10) for k in range(400)], "rid int, xmin long, ymin long, xmax long, ymax long")
    for group in (7, 10_000):
        w = [row["weight"] for row in parallel.balance(parallel.split_by_area(boxes, 4, group), rects.area()).collect()]
        assert len(w) == 4 and max(w) < 1.1 * min(w)
    for group in (7, 10_000):
        assert sorted(row["rows"] for row in parallel.balance(parallel.split_even(boxes, 3, group), rects.area()).collect()) == [133, 133, 134]
        placed, n = parallel.numbered(boxes, "rid", group)
        assert n == 400 and [r["_place"] for r in placed.orderBy("rid").collect()] == list(range(400))


def test_measures(spark, cloud):
    t = measure.response_time(lambda: cloud.select("oid"), runs=2, warm=1)
    assert t["mean"] > 0 and measure.speedup({1: 8.0, 4: 2.0}) == {1: 1.0, 4: 4.0}
    used = measure.counters(spark, lambda: spark.range(100_000).repartition(3))
    assert used["executorCpuTime"] > 0 and used["shuffleWriteBytes"] == used["shuffleReadBytes"] > 0
    got = stats.selectivity(cloud, Window4(-500, 0, 500, 300)).first()
    assert got["factor"] == 1.0 and abs(stats.sampled_selectivity(cloud, Window4(0, 0, 500, 300), 0.5) - 0.5) < 0.1


def test_refining_the_grid_keeps_the_answer(cloud):
    w, seen = Window4(-222, 33, 111, 211), set()
    for n in (1, 3, 8, 21):
        spec = GridSpec(domain_of(cloud), n, n)
        celled = with_cell(cloud, spec).withColumn("tile", spec.tile_of(F.col("ci"), F.col("cj")))
        seen.add(tuple(ids(S.grid_select(layout.ClusteredIndex(spec, celled, celled), w))))
    assert len(seen) == 1
