"""Response times, speed-up by number of workers, build times."""

from __future__ import annotations

import json
import os
import statistics
import subprocess
import sys
import time
from collections.abc import Callable, Sequence

from pyspark.sql import DataFrame, SparkSession

JOIN_RUNS, SELECT_RUNS = 5, 7


def drain(df: DataFrame) -> None:
    """Run a plan to its end and keep nothing."""
    df.write.format("noop").mode("overwrite").save()


def response_time(fn: Callable[[], DataFrame], runs: int = JOIN_RUNS, warm: int = 1) -> dict[str, float]:
    """Mean and median seconds of ``runs`` runs after ``warm`` that do not count."""
    times = []
    for k in range(warm + runs):
        began = time.perf_counter()
        drain(fn())
        if k >= warm:
            times.append(time.perf_counter() - began)
    return {"mean": statistics.fmean(times), "median": statistics.median(times), "runs": runs}


COUNTERS = ("executorCpuTime", "executorRunTime", "inputBytes", "inputRecords", "shuffleReadBytes", "shuffleWriteBytes", "memoryBytesSpilled", "diskBytesSpilled", "jvmGcTime", "peakExecutionMemory")


def counters(spark: SparkSession, fn: Callable[[], DataFrame]) -> dict[str, int]:
    """What a plan's stages used: CPU and run time, bytes read, shuffled and spilled, peak memory.

    They stand in for the hardware counters of a single machine: CPU time a row for cycles an instruction,
    bytes for the use of the memory bus.
    """
    before = {s["stageId"] for s in _stages(spark)}
    drain(fn())
    out = dict.fromkeys(COUNTERS, 0)
    for s in _stages(spark):
        if s["stageId"] not in before:
            for name in COUNTERS:
                out[name] = max(out[name], s[name]) if name == "peakExecutionMemory" else out[name] + s[name]
    return out


def _stages(spark: SparkSession) -> list[dict[str, int]]:
    """Finished stages with their totals, from the application's status store; once the listeners have caught up."""
    context = spark._jsc.sc()
    context.listenerBus().waitUntilEmpty(30_000)
    found = context.statusStore().stageList(None, False, False, spark.sparkContext._gateway.new_array(spark._jvm.double, 0), None)
    return [{"stageId": (s := found.apply(i)).stageId()} | {name: int(getattr(s, name)()) for name in COUNTERS} for i in range(found.size())]


def speedup(times: dict[int, float]) -> dict[int, float]:
    """Time of the fewest workers over the time of each."""
    base = times[min(times)]
    return {k: round(base / t, 2) for k, t in sorted(times.items())}


def build_time(build: Callable[[], None]) -> float:
    began = time.perf_counter()
    build()
    return time.perf_counter() - began


def sweep(query: str, sf_dir: str, workers: Sequence[int] = (1, 2, 4, 8), runs: int = 3, timeout: int = 600) -> dict[int, float]:
    """Mean seconds of a registered query with each number of workers, each in a process of its own."""
    code = (
        "import json, sys; from pyspark.sql import SparkSession; import __spark_entry__ as e; from pcgrid.plans.measure import response_time\n"
        "k, name, d, runs = int(sys.argv[1]), sys.argv[2], sys.argv[3], int(sys.argv[4])\n"
        "s = SparkSession.builder.master(f'local[{k}]').config('spark.sql.shuffle.partitions', '8').config('spark.ui.enabled', 'false').getOrCreate()\n"
        "print('TIME', json.dumps(response_time(lambda: e.queries()[name](s, d), runs)))")
    out = {}
    for k in workers:
        done = subprocess.run([sys.executable, "-c", code, str(k), query, sf_dir, str(runs)], capture_output=True, text=True, timeout=timeout, env=os.environ | {"PYTHONPATH": os.getcwd()})
        lines = [x for x in done.stdout.splitlines() if x.startswith("TIME ")]
        if not lines:
            raise RuntimeError(done.stderr[-500:])
        out[k] = json.loads(lines[-1][5:])["mean"]
    return out
