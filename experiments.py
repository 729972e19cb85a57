"""The published experiments: times and speed-ups by number of workers.

    python experiments.py [--sf /root/testdata/sf0.1 | --uniform 20000000] [--workers 1,2,4,8,16]
                          [--join-runs 5] [--select-runs 7] [--windows 1,10,25,50,75,100]
                          [--sizes half,base,double] [--grid 128] [--out EXPERIMENTS.md]

Points come from the given tables (--sf), or are spread evenly over a square as in the published set-up
(--uniform, with 40,000 rectangles for 500 million points in proportion, 1,000 at least). Indexes are
built and timed with all cores, uniform ones over a quarter, a half and all of the points; then each number
of workers gets a process of its own (local[k]); numbers above the cores are allowed. Selections run by
scan, default grid, clustered grid and block extents, from files (agnostic) and from the executors' memory
(local); joins by index probe and by cell merge over three selectivities, both layouts and two placements.
Times are means after a run that does not count (with one run of joins, the first counts); speed-ups relate
to the fewest workers of the same configuration. With as many workers as there are cores, counters of the
engine stand in for those of the hardware.
"""

from __future__ import annotations

import argparse
import json
import os
import shutil
import subprocess
import sys
import tempfile
import time

HERE = os.path.dirname(os.path.abspath(__file__))
sys.path.insert(0, HERE)
PERCENTS = (1, 10, 25, 50, 75, 100)
SIZES = {"half": "0.000055", "base": "0.00011", "double": "0.00022"}


def session(workers: str):
    from pyspark.sql import SparkSession

    spark = (SparkSession.builder.master(f"local[{workers}]").config("spark.sql.shuffle.partitions", "16").config("spark.ui.enabled", "false").config("spark.driver.memory", "12g")
             .config("spark.sql.files.maxPartitionBytes", "16m").config("spark.ui.showConsoleProgress", "false").config("spark.sql.session.timeZone", "UTC").getOrCreate())
    spark.sparkContext.setLogLevel("ERROR")
    return spark


def prepare(a: argparse.Namespace) -> dict[str, float]:
    """Write points and both indexes; seconds of each build, the second of two."""
    from pcgrid import layout, model
    from pcgrid.grid import Domain, GridSpec, domain_of
    from pcgrid.plans import measure, stats
    from pcgrid.sources import rects, tables

    spark, out = session("*"), {}
    if a.uniform:
        side = Domain(0, 999_999_999, 0, 999_999_999)
        rects.uniform_points(spark, a.uniform, side).write.parquet(f"{a.work}/points")
    else:
        began = time.perf_counter()
        model.assign_oids(tables.lineitem_cloud(spark, a.sf)).write.parquet(f"{a.work}/points")
        out["oids_sec"] = time.perf_counter() - began
    points = spark.read.parquet(f"{a.work}/points")
    out["points"] = points.count()
    spec = GridSpec(domain_of(points), a.grid, a.grid)
    for name, write in (("clustered", layout.write_clustered), ("default", layout.write_grid)):
        for share in (4, 4, 2, 1) if a.uniform else (1, 1):  # the first of a kind warms up
            shutil.rmtree(f"{a.work}/{name}", ignore_errors=True)
            some = points if share == 1 else points.where(f"oid < {out['points'] // share}")
            sec = measure.build_time(lambda w=write, n=name, p=some: w(p, spec, f"{a.work}/{n}"))
            out[f"{name}_sec" if share == 1 else f"{name}_sec, a {'half' if share == 2 else 'quarter'} of the points"] = sec
        out |= {f"{name}_{part}_bytes": n for part, n in stats.index_size(spark, f"{a.work}/{name}").items()}
    out["blocks_sec"] = measure.build_time(lambda: layout.build_blocks(points, spec).write.parquet(f"{a.work}/blocks"))
    out["rectangles"] = collection(spark, a, spec.domain, "base").count()
    out["rectangles_sec"] = measure.response_time(lambda: layout.index_rects(collection(spark, a, spec.domain, "base"), spec), 5)["mean"]
    return out


def collection(spark, a: argparse.Namespace, domain, size: str):
    from pcgrid.sources import rects

    if not a.uniform:
        return rects.part_rects(spark, a.sf, domain, size)
    return rects.grid_free(spark.range(max(1_000, a.uniform * 40_000 // 500_000_000)), "id", domain, rects.SIDES[size])


def one(a: argparse.Namespace) -> dict[str, float]:
    """All configurations with one number of workers, in this process."""
    spark, out = session(str(a.one)), {}
    from pcgrid import layout
    from pcgrid.operators import join as J
    from pcgrid.operators import select as S
    from pcgrid.plans import measure, placement
    from pcgrid.sources import rects as R

    clustered, default = layout.read_clustered(spark, f"{a.work}/clustered"), layout.read_grid(spark, f"{a.work}/default")
    spec = clustered.spec
    blocks, cores = spark.read.parquet(f"{a.work}/blocks"), a.one == (os.cpu_count() or 1)
    timed = lambda fn, runs: measure.response_time(fn, runs, warm=int(runs > 1))["mean"]

    def watched(name: str, fn, runs: int, count: bool) -> None:
        out[name] = timed(fn, runs)
        if cores and count:
            out[f"counters {name}"] = measure.counters(spark, fn)

    for kind in ("agnostic", "local"):
        plain, sorted_ = (default, clustered) if kind == "agnostic" else (placement.held(default), placement.held(clustered))
        for p in map(int, str(a.windows).split(",")):
            w = spec.domain.centred(R.WINDOWS[p])
            methods = {"scan": lambda: placement.placed_select(plain, w, kind, "scan"), "grid, default": lambda: placement.placed_select(plain, w, kind), "grid, clustered": lambda: placement.placed_select(sorted_, w, kind)}  # noqa: B023
            if kind == "agnostic":
                methods |= {"count, clustered": lambda: S.grid_count(clustered, w), "blocks": lambda: layout.blocks_in(blocks, w).select("oid")}  # noqa: B023
            for method, fn in methods.items():
                watched(f"select: {method}, {kind}: s={p / 100:g}", fn, a.select_runs, p == 10)
        if kind == "local":
            placement.release(plain)
            placement.release(sorted_)
    for size, s in SIZES.items():
        if size not in str(a.sizes).split(","):
            continue
        boxes = collection(spark, a, spec.domain, size).cache()
        for kind, index in (("default", default), ("clustered", clustered)):
            for where, probe, merge in (("agnostic", "merge", "shuffle_hash"), ("replicated", "broadcast", "broadcast")):
                watched(f"join: index probe, {kind}, {where}: s={s}", lambda: J.index_probe_join(index, boxes, probe), a.join_runs, size == "base")  # noqa: B023
                watched(f"join: cell merge, {kind}, {where}: s={s}", lambda: J.cell_merge_join(index, layout.index_rects(boxes, spec), spec, strategy=merge), a.join_runs, size == "base")  # noqa: B023
    return out


def report(a: argparse.Namespace, built: dict[str, float], times: dict[int, dict[str, float]]) -> str:
    workers = sorted(times)
    what = f"{a.uniform:,} uniform points" if a.uniform else f"the lineitem cloud of {os.path.basename(a.sf)}"
    lines = [f"## {what}, grid of {a.grid} by {a.grid}", "", "| build | |", "|---|---|"]
    lines += [f"| {k.replace('_', ' ')} | {v:,.2f} |" if isinstance(v, float) else f"| {k.replace('_', ' ')} | {v:,} |" for k, v in built.items()]
    for kind in ("clustered", "default"):
        lines.append(f"| {kind} index, points a second | {built['points'] / built[f'{kind}_sec']:,.0f} |")
    lines += ["", "| configuration | " + " | ".join(f"{w} w, s" for w in workers) + " | speed-up |", "|---" * (len(workers) + 2) + "|"]
    counted = {k: v for w in workers for k, v in times[w].items() if k.startswith("counters ")}
    for name in times[workers[0]]:
        if name.startswith("counters "):
            continue
        row = [times[w][name] for w in workers]
        lines.append(f"| {name} | " + " | ".join(f"{t:.3f}" for t in row) + " | " + " / ".join(f"{row[0] / t:.2f}" for t in row) + " |")
    if counted:
        lines += ["", f"Counters with {os.cpu_count()} workers: CPU nanoseconds a point of the cloud, million rows read, MB shuffled, share of the run time without CPU, MB of peak memory in a task.", "",
                  "| configuration | CPU ns a point | million rows read | MB shuffled | waiting | peak MB |", "|---|---|---|---|---|---|"]
        for name, c in counted.items():
            wait = 1 - c["executorCpuTime"] / 1e6 / max(1, c["executorRunTime"])
            lines.append(f"| {name.removeprefix('counters ')} | {c['executorCpuTime'] / built['points']:.0f} | {c['inputRecords'] / 1e6:.2f} | {c['shuffleWriteBytes'] / 1e6:.0f} | {wait:.2f} | {c['peakExecutionMemory'] / 1e6:.0f} |")
    return "\n".join(lines) + "\n"


def main() -> None:
    p = argparse.ArgumentParser(description=__doc__, formatter_class=argparse.RawDescriptionHelpFormatter)
    p.add_argument("--sf", default="/root/testdata/sf0.1")
    p.add_argument("--uniform", type=int, default=0)
    p.add_argument("--workers", default="1,2,4,8,16")
    p.add_argument("--windows", default=",".join(map(str, PERCENTS)))
    p.add_argument("--sizes", default=",".join(SIZES))
    p.add_argument("--join-runs", type=int, default=5)
    p.add_argument("--select-runs", type=int, default=7)
    p.add_argument("--grid", type=int, default=128)
    p.add_argument("--timeout", type=int, default=1800)
    p.add_argument("--out", help="append the report to this file")
    p.add_argument("--work", help="folder for points and indexes; a temporary one by default, removed at the end")
    p.add_argument("--one", type=int, default=0, help=argparse.SUPPRESS)
    p.add_argument("--prepare", action="store_true", help=argparse.SUPPRESS)
    a = p.parse_args()
    if a.one or a.prepare:
        print("RESULT", json.dumps(prepare(a) if a.prepare else one(a)))
        return
    own = a.work is None
    a.work = a.work or tempfile.mkdtemp(prefix="pcgrid-experiments-")

    def child(*more: str) -> dict:
        base = [f"--{k.replace('_', '-')}={getattr(a, k)}" for k in ("sf", "uniform", "join_runs", "select_runs", "windows", "sizes", "grid", "work")]
        done = subprocess.run([sys.executable, __file__, *base, *more], capture_output=True, text=True, timeout=a.timeout)
        found = [x for x in done.stdout.splitlines() if x.startswith("RESULT ")]
        if not found:
            raise RuntimeError(done.stderr[-3000:])
        return json.loads(found[-1][7:])

    try:
        built, times = child("--prepare"), {}
        print("built", built, file=sys.stderr, flush=True)
        for w in map(int, a.workers.split(",")):
            times[w] = child(f"--one={w}")
            print(f"{w} workers: {sum(v for v in times[w].values() if isinstance(v, float)):.1f} s a round", file=sys.stderr, flush=True)
    finally:
        if own:
            shutil.rmtree(a.work, ignore_errors=True)
    text = report(a, built, times)
    if a.out:
        with open(a.out, "a") as f:
            f.write(text)
    print(text)


if __name__ == "__main__":
    main()
