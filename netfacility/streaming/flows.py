"""Streams of events and re-solving: windows, late data, dedup, capacity ledger, warm re-solve per batch."""

from __future__ import annotations

from collections.abc import Callable, Iterator

import pandas as pd
from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F
from pyspark.sql.streaming import StatefulProcessor, StatefulProcessorHandle, StreamingQuery
from pyspark.sql.types import StructType


def source(spark: SparkSession, path: str, schema: StructType, files_per_trigger: int = 1) -> DataFrame:
    """A folder of Parquet files as a stream."""
    return spark.readStream.schema(schema).option("maxFilesPerTrigger", files_per_trigger).parquet(path)


def as_events(df: DataFrame) -> DataFrame:
    """ts as a zoned timestamp, which watermarks need."""
    return df.withColumn("ts", F.col("ts").cast("timestamp"))


def _late(df: DataFrame, lateness: str | None) -> DataFrame:
    return df.withWatermark("ts", lateness) if lateness else df


def tumbling_demand(events: DataFrame, width: str = "1 hour", lateness: str | None = "2 hours") -> DataFrame:
    """node, start, n: events per user node and window; late rows are dropped after the watermark."""
    g = _late(as_events(events), lateness).groupBy(F.window("ts", width), (F.col("user_id") * 10 + 1).alias("node"))
    return g.agg(F.count(F.lit(1)).alias("n")).select("node", F.col("window.start").alias("start"), "n")


def sliding_demand(events: DataFrame, width: str = "24 hours", slide: str = "1 hour", lateness: str | None = "2 hours") -> DataFrame:
    g = _late(as_events(events), lateness).groupBy(F.window("ts", width, slide), (F.col("user_id") * 10 + 1).alias("node"))
    return g.agg(F.count(F.lit(1)).alias("n")).select("node", F.col("window.start").alias("start"), "n")


def sessions(events: DataFrame, gap: str = "6 hours", lateness: str | None = "2 hours") -> DataFrame:
    """node, start, end, n: presences of a customer, split at gaps."""
    g = _late(as_events(events), lateness).groupBy(F.session_window("ts", gap), (F.col("user_id") * 10 + 1).alias("node"))
    return g.agg(F.count(F.lit(1)).alias("n")).select("node", F.col("session_window.start").alias("start"), F.col("session_window.end").alias("end"), "n")


def dedup(events: DataFrame, lateness: str = "2 hours") -> DataFrame:
    return as_events(events).withWatermark("ts", lateness).dropDuplicatesWithinWatermark(["event_id"])


def with_assignment(events: DataFrame, assignment: DataFrame) -> DataFrame:
    """Stream-static join: every event with its customer's facility."""
    return as_events(events).withColumn("cust", F.col("user_id") * 10 + 1).join(assignment.select("cust", "fac", "dist"), "cust")


def trips(departures: DataFrame, arrivals: DataFrame, lateness: str = "2 hours", within: str = "3 hours") -> DataFrame:
    """Stream-stream interval join of (trip, ts, ...) departures and arrivals."""
    d = departures.select("trip", F.col("ts").alias("left_at")).withWatermark("left_at", lateness)
    a = arrivals.select(F.col("trip").alias("arrived"), F.col("ts").alias("came_at")).withWatermark("came_at", lateness)
    return d.join(a, F.expr(f"trip = arrived AND came_at >= left_at AND came_at <= left_at + interval {within}")).select("trip", "left_at", "came_at")


class CapacityLedger(StatefulProcessor):
    """Load of every facility from arrivals (+1) and departures (-1): accepted up to its capacity, refused beyond."""

    def init(self, handle: StatefulProcessorHandle) -> None:
        self.load = handle.getValueState("load", "n bigint, refused bigint")

    def handleInputRows(self, key, rows: Iterator[pd.DataFrame], timerValues) -> Iterator[pd.DataFrame]:  # noqa: N802, N803
        n, refused = self.load.get() if self.load.exists() else (0, 0)
        for part in rows:
            for change, cap in zip(part["change"], part["cap"], strict=True):
                if change > 0 and n >= cap:
                    refused += 1
                else:
                    n = max(0, n + int(change))
        self.load.update((int(n), int(refused)))
        yield pd.DataFrame({"fac": [key[0]], "load": [n], "refused": [refused]})

    def close(self) -> None:
        pass


def ledger(changes: DataFrame, mode: str = "Update") -> DataFrame:
    """fac, load, refused for a stream of (fac, change, cap)."""
    return changes.groupBy("fac").transformWithStateInPandas(CapacityLedger(), "fac long, load long, refused long", mode, "None")


def sink(stream: DataFrame, fn: Callable[[DataFrame, int], None], checkpoint: str, available_now: bool = True) -> StreamingQuery:
    w = stream.writeStream.foreachBatch(fn).option("checkpointLocation", checkpoint)
    return (w.trigger(availableNow=True) if available_now else w).start()


class Resolver:
    """Re-solves an instance whenever a batch changes its customers; batches seen before are skipped.

    The last selection stays open as a warm start: unless the assignment to it has got worse than `tolerance` times the
    cost per customer at the last selection, only the exact assignment is redone.
    """

    def __init__(self, edges: DataFrame, facilities: DataFrame, k: int, tolerance: float = 1.2):
        self.edges, self.facilities, self.k, self.tolerance = edges, facilities, k, tolerance
        self.done: set[int] = set()
        self.open: DataFrame | None = None
        self.per_customer: float | None = None
        self.log: list[tuple[int, int, int, bool]] = []

    def __call__(self, batch: DataFrame, batch_id: int) -> None:
        from netfacility.operators.solve import Instance, solve

        if batch_id in self.done:
            return
        customers = batch.select((F.col("user_id") * 10 + 1).alias("node")).distinct().select(F.col("node").alias("cust"), "node").join(self.edges.select(F.col("src").alias("node")).distinct(), "node", "left_semi")
        n, cost, anew = customers.count(), 0, False
        if n:
            result = None
            if self.open is not None:
                result = solve(Instance(self.edges, customers, self.open, self.k), "assign", **{"raise": False})
                row = result.objective().first()
                cost = row["objective"] if row else None
                if cost is None or cost / n > self.tolerance * self.per_customer:
                    result = None
            if result is None:
                anew = True
                result = solve(Instance(self.edges, customers, self.facilities, self.k))
                cost = result.objective().first()["objective"]
                self.open = self.facilities.sparkSession.createDataFrame(result.selection.select("fac", "node", "cap").collect(), "fac long, node long, cap long")  # k rows
                self.per_customer = max(cost / n, 1e-9)
        self.done.add(batch_id)
        self.log.append((batch_id, n, cost, anew))
