"""Cores that grow with a stream, and fronts over time windows.

A core of an append-only source never takes a row back, so a micro-batch is one
more shard to admit.  What a batch leaves is written with the batch's number, and
the manifest last: a batch that comes again after a failure is seen to be there
already and is skipped, one that was cut short is done anew, and a new driver
goes on from what is written.
"""

from __future__ import annotations

import uuid
from collections.abc import Sequence
from datetime import datetime

from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F

from ..functions.space import Scaling, Space
from ..operators.core import core_of_sites
from ..operators.front import front_per_group
from ..sources.corestore import CoreStore, latest_manifest, write_manifest


class StreamingCores:
    """``foreachBatch`` target that keeps site cores in a store; scaling is frozen at the start."""

    def __init__(self, space: Space, scaling: Scaling, path: str):
        self.space, self.scaling, self.path = space, scaling, path

    def store(self, spark: SparkSession) -> CoreStore | None:
        return CoreStore(spark, self.path) if latest_manifest(spark, self.path) else None

    def admit(self, batch: DataFrame, batch_id: int) -> None:
        store = self.store(batch.sparkSession)
        if store is not None:
            if store.manifest["batch"] < batch_id:
                store.admit(self.space.bind(batch), batch=batch_id)
            return
        cores = core_of_sites(self.space.bind(batch), self.space, self.scaling)
        CoreStore.write(cores, self.space, self.scaling, self.path, version=1, batch=batch_id)

    def run(self, stream: DataFrame, checkpoint: str) -> DataFrame:
        """Take all that is there, then return the cores."""
        query = stream.writeStream.foreachBatch(self.admit).option("checkpointLocation", checkpoint).trigger(availableNow=True).start()
        query.awaitTermination()
        return self.store(stream.sparkSession).read()


def front_by_window(bound: DataFrame, space: Space, dims: Sequence[str], time: str, size: str, slide: str | None = None) -> DataFrame:
    """The front of each time window, with ``window``'s start as ``pane``.

    Sliding windows are folded from panes of the slide's length: a row is first
    tested in its pane, and only pane fronts are copied to the windows.
    """
    scaling = Scaling.bounds(bound, space)
    if slide is None:
        paned = bound.withColumn("pane", F.window(time, size)["start"])
        return front_per_group(paned, space, dims, ["pane"], scaling=scaling)
    panes = front_per_group(bound.withColumn("__pane", F.window(time, slide)["start"]), space, dims, ["__pane"], scaling=scaling)
    spread = panes.withColumn("pane", F.window(time, size, slide)["start"]).drop("__pane")
    return front_per_group(spread, space, dims, ["pane"], scaling=scaling)


def front_by_session(bound: DataFrame, space: Space, dims: Sequence[str], time: str, by: str, gap: str) -> DataFrame:
    """The front of each session of a key; ``pane`` is the session's start."""
    sessions = bound.groupBy(F.session_window(time, gap).alias("s"), F.col(by).alias("__by")).agg(F.count("*").alias("n")).select(F.col("s.start").alias("pane"), F.col("s.end").alias("__end"), "__by")
    inside = bound.join(sessions, (F.col(by) == F.col("__by")) & (F.col(time) >= F.col("pane")) & (F.col(time) < F.col("__end"))).drop("__by", "__end")
    return front_per_group(inside, space, dims, [by, "pane"])


class MovingFronts:
    """``foreachBatch`` target that keeps the front of each tumbling pane of an event-time stream.

    A row is late if it's older than the latest time seen in earlier batches less
    ``delay``; late rows are counted and left out, all others fold into their
    pane.  Panes that no row can reach any more are final.  Fronts, latest time
    and count lie under ``path`` and outlive the driver.
    """

    def __init__(self, space: Space, scaling: Scaling, dims: Sequence[str], time: str, size: str, delay: str, path: str):
        self.space, self.scaling, self.dims, self.time, self.size, self.delay, self.path = space, scaling, list(dims), time, size, delay, path.rstrip("/")

    def state(self, spark: SparkSession) -> dict:
        return latest_manifest(spark, self.path) or {"version": -1, "folder": None, "latest": None, "late": 0}

    def fronts(self, spark: SparkSession) -> DataFrame | None:
        folder = self.state(spark)["folder"]
        return spark.read.parquet(f"{self.path}/{folder}") if folder else None

    def _closed(self, column, latest: str):
        return column < F.lit(datetime.fromisoformat(latest)) - F.expr(f"interval {self.delay}")

    def admit(self, batch: DataFrame, batch_id: int) -> None:
        spark = batch.sparkSession
        state, before = self.state(spark), self.fronts(spark)
        if batch_id <= state["version"]:
            return
        rows, late = self.space.bind(batch), state["late"]
        if state["latest"]:
            closed = self._closed(F.col(self.time), state["latest"])
            late += rows.where(closed).count()
            rows = rows.where(~closed)
        paned = rows.withColumn("pane", F.window(self.time, self.size)["start"])
        both = paned if before is None else before.unionByName(paned)
        folder = f"b{batch_id}-{uuid.uuid4().hex[:8]}"
        front_per_group(both, self.space, self.dims, ["pane"], scaling=self.scaling).write.parquet(f"{self.path}/{folder}")
        seen = batch.agg(F.max(self.time)).first()[0]
        latest = max((x for x in (state["latest"], seen and seen.isoformat()) if x), default=None)
        write_manifest(spark, self.path, {"version": batch_id, "folder": folder, "latest": latest, "late": late})

    def final(self, spark: SparkSession) -> DataFrame:
        """Fronts of panes that are closed."""
        latest, ends = self.state(spark)["latest"], F.col("pane") + F.expr(f"interval {self.size}")
        return self.fronts(spark).where(self._closed(ends, latest) | (ends == F.lit(datetime.fromisoformat(latest)) - F.expr(f"interval {self.delay}")))
