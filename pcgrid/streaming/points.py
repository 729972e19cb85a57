"""Streams of points: selection, rectangle join, counts by cell, duplicates, directory upkeep, keyed state."""

from __future__ import annotations

from collections.abc import Iterator

import pandas as pd
from pyspark import cloudpickle
from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F
from pyspark.sql.streaming.state import GroupState, GroupStateTimeout

from ..functions import predicates as P
from ..grid import GridSpec, with_cell
from ..layout import gridded_size, index_rects
from ..model import Window4
from ..operators.join import BROADCAST_ROWS
from ..sources.tables import event_points

cloudpickle.register_pickle_by_value(__import__(__name__, fromlist=["_"]))

EVENT_SCHEMA = "event_id long, ts timestamp_ntz, user_id long, event_type string, value double, props string"


def read_points(spark: SparkSession, folder: str, schema: str = EVENT_SCHEMA, files_per_trigger: int | None = None) -> DataFrame:
    """The points of event files as they arrive in a folder."""
    reader = spark.readStream.schema(schema)
    if files_per_trigger:
        reader = reader.option("maxFilesPerTrigger", files_per_trigger)
    events = reader.parquet(folder)
    return event_points(events.withColumn("ts", F.col("ts").cast("timestamp")))


def select(stream: DataFrame, w: Window4) -> DataFrame:
    """Points in the window; no state."""
    return stream.where(P.in_window(w))


def inside(stream: DataFrame, spec: GridSpec) -> DataFrame:
    """``stream`` with ci, cj, cell; the cell is null for points outside the grid's domain, which no build has checked here."""
    return with_cell(stream, spec).withColumn("cell", F.when(P.in_window(spec.domain.window()), F.col("cell")))


def probe(stream: DataFrame, rects: DataFrame, spec: GridSpec) -> DataFrame:
    """(rid, oid): the stream's points against fixed rectangles, gridded once; broadcast behind a check of their size.

    Points may lie outside the domain: they are held in rim cells, so every point is tested, covered cell or not. Of
    rectangles only those that reach into the domain are known.
    """
    rc = index_rects(rects, spec)
    rc = F.broadcast(rc) if gridded_size(rects, spec)[0] <= BROADCAST_ROWS else rc
    points = with_cell(stream, spec).select("cell", "oid", "x", "y")
    return points.join(rc, (points["cell"] == rc["cell"]) & F.expr("x >= xmin AND x <= xmax AND y >= ymin AND y <= ymax")).select("rid", "oid")


def cell_counts(stream: DataFrame, spec: GridSpec, size: str, slide: str | None = None, delay: str = "10 minutes") -> DataFrame:
    """Points by cell and tumbling or sliding window; state is as large as the open windows' cells. Points outside the domain count under a null cell."""
    celled = inside(stream, spec)
    if celled.isStreaming:
        celled = celled.withWatermark("ts", delay)
    w = F.window("ts", size, slide or size)
    return celled.groupBy(w.alias("w"), "cell").agg(F.count(F.lit(1)).alias("n")).select(F.col("w.start").alias("start"), "cell", "n")


def sessions(stream: DataFrame, gap: str, delay: str = "10 minutes") -> DataFrame:
    """Points by user and session."""
    s = stream.withWatermark("ts", delay) if stream.isStreaming else stream
    return s.groupBy(F.session_window("ts", gap).alias("s"), "user_id").agg(F.count(F.lit(1)).alias("n")).select("user_id", F.col("s.start").alias("start"), F.col("s.end").alias("end"), "n")


def dedupe(stream: DataFrame, delay: str = "1 hour") -> DataFrame:
    """The first of points with the same oid that arrive within the delay."""
    return stream.withWatermark("ts", delay).dropDuplicatesWithinWatermark(["oid"])


def late_rows(query) -> int:
    """Rows that the watermark has dropped so far, from the query's progress."""
    return sum(op["numRowsDroppedByWatermark"] for p in query.recentProgress for op in p["stateOperators"])


def maintain_directory(stream: DataFrame, spec: GridSpec, path: str, checkpoint: str):
    """Keep a directory of counts by cell: each batch writes its own counts under its id, so a batch that runs again replaces itself."""
    def upkeep(batch: DataFrame, batch_id: int) -> None:
        counts = inside(batch, spec).groupBy("cell").agg(F.count(F.lit(1)).alias("n"), F.min("x").alias("xlo"), F.max("x").alias("xhi"), F.min("y").alias("ylo"), F.max("y").alias("yhi"))
        counts.write.mode("overwrite").parquet(f"{path}/batch={batch_id}")

    return stream.writeStream.foreachBatch(upkeep).option("checkpointLocation", checkpoint).trigger(availableNow=True).start()


def read_directory(spark: SparkSession, path: str) -> DataFrame:
    return spark.read.parquet(path).groupBy("cell").agg(F.sum("n").alias("n"), F.min("xlo").alias("xlo"), F.max("xhi").alias("xhi"), F.min("ylo").alias("ylo"), F.max("yhi").alias("yhi"))


def cell_state(stream: DataFrame, spec: GridSpec) -> DataFrame:
    """(cell, n, xlo, xhi, ylo, yhi) after each batch, for cells that it touched; five numbers of state a cell. Points outside the domain are not counted."""
    def update(key: tuple, batches: Iterator[pd.DataFrame], state: GroupState) -> Iterator[pd.DataFrame]:
        n, xlo, xhi, ylo, yhi = state.get if state.exists else (0, 2**62, -(2**62), 2**62, -(2**62))
        for b in batches:
            n += len(b)
            xlo, xhi = min(xlo, int(b["x"].min())), max(xhi, int(b["x"].max()))
            ylo, yhi = min(ylo, int(b["y"].min())), max(yhi, int(b["y"].max()))
        state.update((n, xlo, xhi, ylo, yhi))
        yield pd.DataFrame({"cell": [key[0]], "n": [n], "xlo": [xlo], "xhi": [xhi], "ylo": [ylo], "yhi": [yhi]})

    fields = "n long, xlo long, xhi long, ylo long, yhi long"
    return inside(stream, spec).where("cell IS NOT NULL").select("cell", "x", "y").groupBy("cell").applyInPandasWithState(update, f"cell long, {fields}", fields, "update", GroupStateTimeout.NoTimeout)


def pair_within(a: DataFrame, b: DataFrame, seconds: int, delay: str = "10 minutes") -> DataFrame:
    """Points of two streams by the same user at most so many seconds apart, the second not before the first."""
    left = a.select(F.col("oid").alias("oid_a"), F.col("user_id"), F.col("ts").alias("ts_a"))
    right = b.select(F.col("oid").alias("oid_b"), F.col("user_id").alias("user_b"), F.col("ts").alias("ts_b"))
    if a.isStreaming:
        left, right = left.withWatermark("ts_a", delay), right.withWatermark("ts_b", delay)
    near = (F.col("user_id") == F.col("user_b")) & (F.col("ts_b") >= F.col("ts_a")) & (F.col("ts_b") <= F.col("ts_a") + F.make_dt_interval(secs=F.lit(float(seconds))))
    return left.join(right, near).where("oid_a <> oid_b").select("oid_a", "oid_b")


def run_available(df: DataFrame, name: str, checkpoint: str, mode: str = "append") -> DataFrame:
    """Run a stream over what is there now and return what it wrote to memory; for tests and small results."""
    q = df.writeStream.format("memory").queryName(name).outputMode(mode).option("checkpointLocation", checkpoint).trigger(availableNow=True).start()
    q.awaitTermination()
    return df.sparkSession.table(name)
