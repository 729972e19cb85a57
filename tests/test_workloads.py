"""Registered queries against their SQL on the smallest tables, golden numbers, and streams against batches."""

from __future__ import annotations

import os
import shutil

import duckdb
import pandas as pd
import pytest
from pyspark.sql import functions as F

import __spark_entry__ as entry
from pcgrid.grid import GridSpec, domain_of
from pcgrid.sources import tables as T
from pcgrid.streaming import points as ST
from pcgrid.workloads import REGISTRY, Env


def plain(v):
    if pd.isna(v):
        return None
    if hasattr(v, "item"):
        v = v.item()
    return int(v) if isinstance(v, float) and v.is_integer() else v


def rows(frame):
    columns = sorted(frame.columns)
    return columns, sorted(repr(tuple(plain(v) for v in r)) for r in frame[columns].itertuples(index=False))


@pytest.fixture(scope="session")
def duck(small):
    c = duckdb.connect()
    for t in os.listdir(small):
        c.sql(f"CREATE VIEW {t.split('.')[0]} AS SELECT * FROM read_parquet('{small}/{t}')")
    return c


@pytest.mark.parametrize("name", [n for n, (_, sql) in REGISTRY.items() if sql])
def test_query_equals_sql(spark, small, duck, name):
    fn, sql = REGISTRY[name]
    assert rows(fn(spark, small).toPandas()) == rows(duck.sql(sql).df())


@pytest.mark.parametrize("percent, n", [(1, 67), (10, 570), (25, 1485), (50, 2984), (75, 4485), (100, 6000)])
def test_golden_windows(spark, small, percent, n):
    assert REGISTRY[f"scan_s{percent}"][0](spark, small).count() == n


@pytest.mark.parametrize("size, n", [("half", 70), ("base", 135), ("double", 281)])
def test_golden_joins(spark, small, size, n):
    assert REGISTRY[f"inl_{size}"][0](spark, small).count() == n


def test_distance_join_of_the_whole_cloud(spark, small):
    p = Env(spark, small).points.select("oid", "x", "y").toPandas().sort_values("oid")
    oid, x, y = (p[c].to_numpy() for c in ("oid", "x", "y"))
    want = [(int(oid[i]), int(oid[j])) for i in range(len(p)) for j in i + 1 + ((x[i + 1:] - x[i]) ** 2 + (y[i + 1:] - y[i]) ** 2 <= 2_000 ** 2).nonzero()[0]]
    assert sorted(map(tuple, REGISTRY["dwithin_join"][0](spark, small).collect())) == want and x[oid.searchsorted([b for _, b in want])].max() >= 400


def test_envelopes_of_all_customers(spark, small):
    p = Env(spark, small).points.select("x", "y").toPandas()
    o = Env(spark, small).table("orders").selectExpr("o_custkey", "o_orderkey AS x", "CAST(round(o_totalprice * 100) AS BIGINT) div 4 AS y").toPandas()
    r = o.groupby("o_custkey").agg(xmin=("x", "min"), xmax=("x", "max"), ymin=("y", "min"), ymax=("y", "max"))
    counts = {int(k): int((p.x.between(v.xmin, v.xmax) & p.y.between(v.ymin, v.ymax)).sum()) for k, v in r.iterrows()}
    got = [tuple(x) for x in REGISTRY["envelope_join"][0](spark, small).select("rid", "n").collect()]
    assert sorted(got) == sorted((k, n) for k, n in counts.items() if n) and any(k % 50 for k, _ in got)


def test_intervals_of_all_orders(spark, small):
    events = T.events_cloud(spark, small).select("oid", "x").toPandas()
    orders = Env(spark, small).table("orders").select("o_orderkey", "o_custkey").toPandas()
    want = [(int(k), int(oid)) for k, c in orders.itertuples(index=False) for oid in events.oid[events.x.between(c * 1000 % 2_592_000, c * 1000 % 2_592_000 + 900)]]
    got = [tuple(r) for r in REGISTRY["interval_join"][0](spark, small).select("o_orderkey", "oid").collect()]
    assert sorted(got) == sorted(want) and any(k % 20 for k, _ in got)


def test_entry(spark):
    assert entry.entry(spark).count() == 135


@pytest.fixture
def stream_dir(tmp_path, small):
    (tmp_path / "events").mkdir()
    shutil.copy(f"{small}/events.parquet", tmp_path / "events/a.parquet")
    return tmp_path


def test_streams_equal_batches(spark, small, stream_dir):
    batch = T.events_cloud(spark, small).withColumn("ts", F.col("ts").cast("timestamp"))
    spec = GridSpec(domain_of(batch), 8, 8)
    stream = lambda: ST.read_points(spark, str(stream_dir / "events"))
    w = spec.domain.centred(500_000)
    got = ST.run_available(ST.select(stream(), w).select("oid"), "sel", str(stream_dir / "c1"))
    assert sorted(got.collect()) == sorted(ST.select(batch, w).select("oid").collect())
    boxes = Env(spark, small).thin("double")
    got = ST.run_available(ST.probe(stream(), boxes, spec), "probe", str(stream_dir / "c2"))
    assert sorted(got.collect()) == sorted(ST.probe(batch, boxes, spec).collect())
    got = ST.run_available(ST.cell_counts(stream(), spec, "1 day"), "counts", str(stream_dir / "c3"), "complete")
    assert sorted(got.collect()) == sorted(ST.cell_counts(batch, spec, "1 day").collect())
    got = ST.run_available(ST.dedupe(stream()).select("oid"), "once", str(stream_dir / "c4"))
    assert got.count() == batch.count()
    got = ST.run_available(ST.cell_state(stream(), spec), "state", str(stream_dir / "c5"), "update")
    want = {r["cell"]: r["count"] for r in batch.withColumn("cell", spec.cell_of(F.col("x"), F.col("y"))).groupBy("cell").count().collect()}
    assert {r["cell"]: r["n"] for r in got.groupBy("cell").agg(F.max("n").alias("n")).collect()} == want


def test_directory_upkeep_is_idempotent(spark, small, stream_dir):
    batch = T.events_cloud(spark, small)
    spec = GridSpec(domain_of(batch), 8, 8)
    for checkpoint in ("k1", "k2"):  # the second run repeats batch 0
        ST.maintain_directory(ST.read_points(spark, str(stream_dir / "events")), spec, str(stream_dir / "dir"), str(stream_dir / checkpoint)).awaitTermination()
    assert ST.read_directory(spark, str(stream_dir / "dir")).agg(F.sum("n")).first()[0] == batch.count()


def test_late_rows_are_dropped_by_the_watermark(spark, small, tmp_path):
    events = T.table(spark, small, "events")
    (tmp_path / "in").mkdir()
    for k, part in enumerate((events.where("ts >= '2024-01-20' AND ts < '2024-01-25'"), events.where("ts >= '2024-01-25'"), events.where("ts < '2024-01-02'"))):
        part.coalesce(1).write.parquet(str(tmp_path / f"p{k}"))
        name = next(f for f in os.listdir(tmp_path / f"p{k}") if f.endswith(".parquet"))
        shutil.copy(tmp_path / f"p{k}" / name, tmp_path / "in" / f"{k}.parquet")
        os.utime(tmp_path / "in" / f"{k}.parquet", (1_700_000_000 + k, 1_700_000_000 + k))
    stream = ST.read_points(spark, str(tmp_path / "in"), files_per_trigger=1)
    spec = GridSpec(domain_of(T.events_cloud(spark, small)), 8, 8)
    counts = ST.cell_counts(stream, spec, "1 day")
    q = counts.writeStream.format("memory").queryName("late_counts").outputMode("append").option("checkpointLocation", str(tmp_path / "c")).trigger(availableNow=True).start()
    q.awaitTermination()
    got = spark.table("late_counts")
    assert ST.late_rows(q) > 0
    assert got.where("start < '2024-01-19'").count() == 0 and got.count() > 0
