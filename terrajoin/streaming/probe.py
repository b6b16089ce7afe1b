"""The join over streams: probes against a static set, windows of events, upkeep of a stored diagram, late rows."""

from __future__ import annotations

import numpy as np
import pandas as pd
import pyarrow as pa
from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F
from pyspark.sql.streaming import StreamingQuery

from ..experiments import lockstep as L
from ..functions import kernel as K
from ..operators.join import DEPTH, lazy_join
from ..plans.diagram import corrected, diagram, discs_box, materialise, points_of, polygons, seeded
from ..plans.tiles import plan
from ..points import BOX, PointSet

EVENT_SCHEMA = "event_id long, ts timestamp, user_id long, event_type string, value double, props string"


def replay(spark: SparkSession, folder: str, schema: str = EVENT_SCHEMA, files: int = 1, pattern: str = "*.parquet") -> DataFrame:
    """Files of a folder as a stream, a few at a time."""
    return spark.readStream.schema(schema).option("maxFilesPerTrigger", files).option("pathGlobFilter", pattern).parquet(folder)


def event_points(events: DataFrame, kind: str | None = None) -> DataFrame:
    """(id, ts, x, y) of events: time across, value up."""
    e = events.where(F.col("event_type") == kind) if kind else events
    x = F.lit(BOX[2]) * (F.unix_micros(F.col("ts").cast("timestamp")) - F.lit(1704067200000000)) / F.lit(2592000000000.0)
    return e.select(F.col("event_id").alias("id"), "ts", x.alias("x"), (F.lit(BOX[3]) * F.col("value") / 600.0).alias("y"))


def stream_probe(q_stream: DataFrame, p: PointSet, sink, checkpoint: str) -> StreamingQuery:
    """Points of Q arrive and probe a static P; the points of a micro-batch are each other's rivals, like those of a leaf.
    ``sink(pairs, epoch)`` gets the pairs of each batch; P is planned once."""
    tiles = plan(p.sites, p.box)
    sites = p.sites

    def each(batch: DataFrame, epoch: int) -> None:
        q = batch.select("id", "x", "y")
        sink(lazy_join(sites, diagram(q, box=p.box), tiles), epoch)

    return q_stream.writeStream.foreachBatch(each).option("checkpointLocation", checkpoint).trigger(availableNow=True).start()


PAIRS = "window_start timestamp, p_id long, q_id long"


def _window_pairs(rows: pd.DataFrame) -> pd.DataFrame:
    """Pairs of the two kinds of points in one window."""
    empty = pd.DataFrame({"window_start": pd.Series(dtype="datetime64[ns]"), "p_id": pd.Series(dtype="int64"), "q_id": pd.Series(dtype="int64")})
    rows = rows.sort_values("id").drop_duplicates(["side", "x", "y"])
    p, q = rows[rows.side == 0], rows[rows.side == 1]
    if p.empty or q.empty:
        return empty
    a, b = p[["x", "y"]].to_numpy(float), q[["x", "y"]].to_numpy(float)
    # cells by searches that follow the crowds: a window is a thin strip of the box, and blocks by area hold most of it
    i, j = K.meeting_by_blocks(*L.diagram(a, BOX), *L.diagram(b, BOX), DEPTH * BOX[2])
    return pd.DataFrame({"window_start": rows.window_start.iloc[0], "p_id": p.id.to_numpy()[i], "q_id": q.id.to_numpy()[j]})


def windowed_overlap(events: DataFrame, kind_p: str, kind_q: str, window: str = "1 day", slide: str | None = None, late: str = "1 hour") -> DataFrame:
    """(window_start, p_id, q_id): the join of two kinds of events inside each window. The same call works on a table and
    on a stream; there a window is put out once the watermark has passed its end, and rows later than that are dropped."""
    both = _sided(events, kind_p, kind_q)
    w = F.window("ts", window, slide) if slide else F.window("ts", window)
    gathered = both.withWatermark("ts", late).groupBy(w.alias("w")).agg(F.collect_list(F.struct("id", "side", "x", "y")).alias("rows"))
    schema = pa.schema([("window_start", pa.timestamp("us", tz="UTC")), ("p_id", pa.int64()), ("q_id", pa.int64())])

    def run(batches):
        for batch in batches:
            for k, start in enumerate(batch.column(0).to_pylist()):
                rows = pa.RecordBatch.from_struct_array(batch.column(1)[k].values).to_pandas()
                got = _window_pairs(rows.assign(window_start=start))
                yield pa.RecordBatch.from_arrays([pa.array([start] * len(got), schema.field(0).type), pa.array(got.p_id, pa.int64()), pa.array(got.q_id, pa.int64())], schema=schema)

    # a fixed number of parts, since windows of few bytes would else be put together in one task
    spark = events.sparkSession
    tasks = max(int(spark.conf.get("spark.sql.shuffle.partitions")), 4 * spark.sparkContext.defaultParallelism)
    return gathered.select(F.col("w.start").alias("window_start"), "rows").repartition(tasks, "window_start").mapInArrow(run, PAIRS)


def _sided(events: DataFrame, kind_p: str, kind_q: str) -> DataFrame:
    x = F.lit(BOX[2]) * (F.unix_micros(F.col("ts").cast("timestamp")) - F.lit(1704067200000000)) / F.lit(2592000000000.0)
    y = F.lit(BOX[3]) * F.col("value") / 600.0
    ts = F.col("ts").cast("timestamp").alias("ts")
    return events.where(F.col("event_type").isin(kind_p, kind_q)).select(F.col("event_id").alias("id"), ts, x.alias("x"), y.alias("y"), F.when(F.col("event_type") == kind_p, 0).otherwise(1).alias("side"))


def session_counts(events: DataFrame, gap: str = "30 minutes", late: str = "1 hour") -> DataFrame:
    """(user_id, start, n): sessions of each user, closed by a gap."""
    e = events.select("user_id", F.col("ts").cast("timestamp").alias("ts")).withWatermark("ts", late)
    return e.groupBy("user_id", F.session_window("ts", gap).alias("s")).agg(F.count("*").alias("n")).select("user_id", F.col("s.start").alias("start"), "n")


def running_grouped_nn(events: DataFrame, sites_p: list[tuple[int, float, float]], sites_q: list[tuple[int, float, float]]) -> DataFrame:
    """(p_id, q_id, n): running counts of places by their two nearest sites, for small site sets (update mode)."""
    at = event_points(events)

    def best(sites):
        d = [F.struct(((F.col("x") - x) * (F.col("x") - x) + (F.col("y") - y) * (F.col("y") - y)).alias("d"), F.lit(i).cast("long").alias("id")) for i, x, y in sites]
        return F.array_min(F.array(*d))["id"]

    return at.select(best(sites_p).alias("p_id"), best(sites_q).alias("q_id")).groupBy("p_id", "q_id").agg(F.count("*").alias("n"))


def without_repeats(events: DataFrame, late: str = "1 hour") -> DataFrame:
    """Each event once; rows behind the watermark are dropped by the state store and counted in its metrics."""
    return events.withColumn("ts", F.col("ts").cast("timestamp")).withWatermark("ts", late).dropDuplicatesWithinWatermark(["event_id"])


def interval_join(left: DataFrame, right: DataFrame, within: str = "10 minutes", late: str = "1 hour") -> DataFrame:
    """(user_id, a, b) of events of one user whose times are close; both sides may be streams."""
    a = left.select(F.col("user_id").alias("ua"), F.col("event_id").alias("a"), F.col("ts").cast("timestamp").alias("ta")).withWatermark("ta", late)
    b = right.select(F.col("user_id").alias("ub"), F.col("event_id").alias("b"), F.col("ts").cast("timestamp").alias("tb")).withWatermark("tb", late)
    near = F.expr(f"ua = ub and tb >= ta and tb <= ta + interval {within}")
    return a.join(b, near).select(F.col("ua").alias("user_id"), "a", "b")


def apply_updates(cells: DataFrame, sites: DataFrame, inserts: DataFrame | None = None, deletes: DataFrame | None = None, box: tuple = BOX) -> tuple[DataFrame, DataFrame]:
    """(new cells, new sites). Only cells that a change can touch are computed again: an inserted site touches those one
    of whose reach discs holds it, a deleted site touches its neighbours, whose discs pass through it."""
    changed = None
    for part in (inserts, deletes.join(sites, "id").select("id", "x", "y") if deletes is not None else None):
        if part is not None:
            changed = part.select("x", "y") if changed is None else changed.unionByName(part.select("x", "y"))
    now = sites
    if deletes is not None:
        now = now.join(deletes.select("id"), "id", "left_anti")
    if inserts is not None:
        now = now.unionByName(inserts.select("id", "x", "y"))
    now = materialise(now)
    tiles = plan(now, box)

    def by_discs(batches):
        for batch in batches:
            poly, size = polygons(batch.column("poly"))
            row, tile = tiles.route(discs_box(poly, size, points_of(batch)) + np.array([-1, -1, 1, 1]))
            yield pa.RecordBatch.from_arrays([pa.array(tile), *(batch.column(c).take(pa.array(row)) for c in ("id", "x", "y", "poly"))], names=["tile", "id", "x", "y", "poly"])

    def home(batches):
        for batch in batches:
            yield pa.RecordBatch.from_arrays([pa.array(tiles.home(points_of(batch))), batch.column("x"), batch.column("y")], names=["tile", "x", "y"])

    def touched(left, right):
        ids = pa.array([], pa.int64())
        if left.num_rows and right.num_rows:
            poly, size = polygons(left.column("poly"))
            own = np.stack([left.column("x").to_numpy(), left.column("y").to_numpy()], axis=1)
            at = np.stack([right.column("x").to_numpy(), right.column("y").to_numpy()], axis=1)
            v = np.arange(poly.shape[1])[None, :] < size[:, None]
            r = np.hypot(poly[:, :, 0] - own[:, None, 0], poly[:, :, 1] - own[:, None, 1])
            hit = np.zeros(len(own), bool)
            for o in at:
                d = np.hypot(poly[:, :, 0] - o[0], poly[:, :, 1] - o[1])
                hit |= ((d <= r + 1e-6) & v).any(axis=1)
            ids = left.column("id").combine_chunks().filter(pa.array(hit))
        return pa.table({"id": ids})

    a = cells.select("id", "x", "y", "poly").mapInArrow(by_discs, "tile long, id long, x double, y double, poly array<double>")
    b = changed.mapInArrow(home, "tile long, x double, y double")
    old = a.groupBy("tile").cogroup(b.groupBy("tile")).applyInArrow(touched, "id long").distinct()
    todo = old.join(now.select("id"), "id", "left_semi")
    if inserts is not None:
        todo = todo.unionByName(inserts.select("id")).distinct()
    todo = materialise(todo)
    first = materialise(seeded(now, tiles, todo))
    fresh = first.where("exact").unionByName(corrected(first.where("not exact"), now, tiles))
    kept = cells.join(todo, "id", "left_anti").join(now.select("id"), "id", "left_semi").select("id", "x", "y", "poly", "exact")
    return kept.unionByName(fresh), now


STATE_OUT = "tile long, batch long, cells long, reused long"


def reuse_buffer():
    """A stateful processor that keeps the candidates of a tile's last batch and reports how many come again."""
    from pyspark.sql.streaming import StatefulProcessor, StatefulProcessorHandle

    class Reuse(StatefulProcessor):
        def init(self, handle: StatefulProcessorHandle) -> None:
            self.last = handle.getValueState("last", "ids array<long>, batch long")

        def handleInputRows(self, key, rows, timerValues):  # noqa: N802, N803
            now = sorted({int(i) for pdf in rows for i in pdf["id"]})
            before, batch = (self.last.get() if self.last.exists() else ([], 0))
            self.last.update((now, batch + 1))
            yield pd.DataFrame({"tile": [int(key[0])], "batch": [int(batch)], "cells": [len(now)], "reused": [len(set(now) & {int(i) for i in before})]})

        def close(self) -> None:
            pass

    return Reuse()


def reuse_stream(candidates: DataFrame) -> DataFrame:
    """(tile, batch, cells, reused) from a stream of (tile, id)."""
    return candidates.groupBy("tile").transformWithStateInPandas(statefulProcessor=reuse_buffer(), outputStructType=STATE_OUT, outputMode="Append", timeMode="None")
