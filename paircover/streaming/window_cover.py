"""A cover kept under a stream: points live for a while, batches update the stored state, boxes come and go."""

from __future__ import annotations

from collections.abc import Iterator

import pandas as pd
from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import Window as W
from pyspark.sql import functions as F
from pyspark.sql.streaming.state import GroupState, GroupStateTimeout
from pyspark.sql.types import StructType

from ..functions import cells
from ..operators import cover, tree, updates
from ..sources.store import Versions
from ..spec import CoverSpec


def event_points(events: DataFrame, spec: CoverSpec) -> DataFrame:
    """(pid, ts, x): microseconds since 2024 as the coordinate."""
    micros = F.unix_micros(F.col("ts").cast("timestamp")) - F.lit(1_704_067_200_000_000)
    return events.select(F.col("event_id").alias("pid"), F.col("ts").cast("timestamp").alias("ts"), F.array(micros).alias("x"))


def withdrawals(events: DataFrame, spec: CoverSpec) -> DataFrame:
    """:func:`event_points`, where a row of type ``error`` withdraws the last point of its user before it within the batch: (pid, ts, x, withdraw).

    For ``foreachBatch``: rows of a batch are static there, so the window below is over the rows of one user of one batch.
    """
    points = event_points(events, spec).join(events.select(F.col("event_id").alias("pid"), "user_id", "event_type"), "pid")
    order = W.partitionBy("user_id").orderBy("ts", "pid")
    before = points.withColumn("last", F.max(F.when(F.col("event_type") != "error", F.struct("ts", "pid", "x"))).over(order.rowsBetween(W.unboundedPreceding, -1)))
    back = before.where("event_type = 'error' and last is not null").select("last.pid", "last.ts", "last.x", F.lit(True).alias("withdraw"))
    return points.where("event_type <> 'error'").select("pid", "ts", "x", F.lit(False).alias("withdraw")).unionByName(back)


def deduplicated(points: DataFrame, late: str = "2 hours") -> DataFrame:
    """A stream with repeated ids dropped within the watermark; later rows are dropped and counted by the query's progress."""
    return points.withWatermark("ts", late).dropDuplicatesWithinWatermark(["pid"])


class WindowCover:
    """State: the live points, their boxes and the pairs (keys only), versioned by batch, so that a replayed batch writes the same version again."""

    def __init__(self, spark: SparkSession, folder: str, spec: CoverSpec, lifetime: str = "7 days", folders: int = 16):
        self.spec, self.lifetime, self.folders, self.versions = spec, lifetime, folders, Versions(spark, folder)

    def __call__(self, batch: DataFrame, batch_id: int) -> None:
        """For ``foreachBatch``: rows (pid, ts, x) come in, rows older than the lifetime before the newest go.

        A row (pid, ts, x, withdraw) with ``withdraw`` true takes the point of that id back.
        """
        spark = batch.sparkSession
        before = self._version_before(batch_id)
        old = self.versions.table("points", before) if before is not None else spark.createDataFrame([], batch.select("pid", "ts", "x").schema)
        back = batch.where("withdraw").select("pid").distinct() if "withdraw" in batch.columns else None
        rows = (batch.where("not coalesce(withdraw, false)") if back is not None else batch).select("pid", "ts", "x").dropDuplicates(["pid"])
        every = old.unionByName(rows.join(old.select("pid"), "pid", "left_anti"))
        if back is not None:
            every = every.join(back, "pid", "left_anti")
        newest = every.agg(F.max("ts").alias("newest"))
        live = every.crossJoin(F.broadcast(newest)).where(F.col("ts") > F.col("newest") - F.expr(f"interval {self.lifetime}")).drop("newest")  # one row
        if before is None:
            pairs, boxes = cover.build(live, self.spec).select(*updates.IDENTITY), updates.Boxes.of(live, self.spec, self.folders)
        else:
            came = live.join(old.select("pid"), "pid", "left_anti").select(F.lit(1).alias("seq"), F.lit("I").alias("op"), "pid", "x")
            gone = old.join(live.select("pid"), "pid", "left_anti").select(F.lit(1).alias("seq"), F.lit("D").alias("op"), "pid", "x")
            stored = updates.Boxes.read(spark, self._boxes(before), self.folders)
            delta = updates.apply(old, came.unionByName(gone), self.spec, stored)
            kept = self.versions.table("pairs", before).join(delta.removed.select(*updates.IDENTITY), updates.IDENTITY, "left_anti")
            pairs, boxes = kept.unionByName(delta.added.select(*updates.IDENTITY)), stored.changed(delta.counts)
        boxes.write(self._boxes(batch_id))
        self.versions.write(batch_id, points=live, pairs=pairs)

    def _boxes(self, version: int) -> str:
        return f"{self.versions.folder}/v{version}/boxes"

    def _version_before(self, batch_id: int) -> int | None:
        """The state to start from; a later batch without one means that state was lost."""
        found = [v for v in self.versions.versions() if v < batch_id]
        if batch_id > 0 and not found:
            raise ValueError(f"no state before batch {batch_id} in {self.versions.folder}")
        return found[-1] if found else None

    def drain(self, points: DataFrame, checkpoint: str) -> DataFrame:
        """Run a stream until its source is empty; returns the pairs."""
        points.writeStream.foreachBatch(self).option("checkpointLocation", checkpoint).trigger(availableNow=True).start().awaitTermination()
        return self.versions.table("pairs")


def occupancy_changes(points: DataFrame, spec: CoverSpec, depths: list[int], late: str = "2 hours") -> DataFrame:
    """Stream of (depth, key, n, event): boxes that become occupied, or empty again when their newest point's hour-long stay is over."""
    each = points.withWatermark("ts", late).withColumn("depth", F.explode(F.array(*(F.lit(k) for k in depths)))).withColumn("key", cells.shown(cells.box_key("x", "depth", spec)))
    out = StructType.fromDDL("depth int, key string, n long, event string")
    kept = StructType.fromDDL("n long")

    def track(key: tuple, frames: Iterator[pd.DataFrame], state: GroupState) -> Iterator[pd.DataFrame]:
        if state.hasTimedOut:
            state.remove()
            yield pd.DataFrame([(int(key[0]), key[1], 0, "empty")], columns=["depth", "key", "n", "event"])
            return
        was, newest = (state.get[0] if state.exists else 0), None
        n = was
        for f in frames:
            n += len(f)
            top = f["ts"].max()
            newest = top if newest is None or top > newest else newest
        state.update((n,))
        stay = int(newest.timestamp() * 1000) + 3_600_000
        state.setTimeoutTimestamp(max(stay, state.getCurrentWatermarkMs() + 1))
        if not was:
            yield pd.DataFrame([(int(key[0]), key[1], n, "occupied")], columns=["depth", "key", "n", "event"])

    return each.groupBy("depth", "key").applyInPandasWithState(track, out, kept, "append", GroupStateTimeout.EventTimeTimeout)


def changes_per_hour(changes: DataFrame, late: str = "2 hours") -> DataFrame:
    """Tumbling count of rows (ts, ...) by hour."""
    return changes.withWatermark("ts", late).groupBy(F.window("ts", "1 hour").alias("w")).agg(F.count("*").alias("n")).select(F.col("w.start").alias("hour"), "n")


def sliding_size(points: DataFrame, late: str = "2 hours") -> DataFrame:
    """Points by sliding day, every six hours."""
    return points.withWatermark("ts", late).groupBy(F.window("ts", "1 day", "6 hours").alias("w")).agg(F.count("*").alias("n")).select(F.col("w.start").alias("from"), "n")


def bursts(points: DataFrame, by: str, gap: str = "30 minutes", late: str = "2 hours") -> DataFrame:
    """Sessions of insertions by ``by``."""
    return points.withWatermark("ts", late).groupBy(by, F.session_window("ts", gap).alias("w")).agg(F.count("*").alias("n")).select(by, F.col("w.start").alias("from"), F.col("w.end").alias("to"), "n")


def live_boxes(stream: DataFrame, stored: DataFrame, spec: CoverSpec, depth: int) -> DataFrame:
    """Stream-static join: incoming points with the stored count of their box."""
    keyed = stream.withColumn("key", cells.box_key("x", F.lit(depth), spec))
    return keyed.join(tree.occupied(tree.clean(stored, spec), [depth], spec).select("key", "n"), "key", "left")
