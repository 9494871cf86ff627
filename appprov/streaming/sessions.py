"""Logs as they arrive: sessions of users become executions, late steps go to a table of their own."""

from __future__ import annotations

import pandas as pd
from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F
from pyspark.sql.streaming import StatefulProcessor, StatefulProcessorHandle

from appprov.operators.tracker import track


def session_counts(events: DataFrame, gap: str = "24 hours", delay: str = "48 hours") -> DataFrame:
    """(user_id, started, ended, n_events) of every session, batch or stream."""
    rows = events.select("user_id", "ts", "event_type")
    if rows.isStreaming:
        rows = rows.withWatermark("ts", delay)
    grouped = rows.groupBy("user_id", F.session_window("ts", gap).alias("w")).agg(F.count("*").alias("n_events"))
    return grouped.select("user_id", F.col("w.start").alias("started"), F.col("w.end").alias("ended"), "n_events")


def touched_per_window(events: DataFrame, width: str = "7 days", slide: str | None = None, delay: str = "48 hours") -> DataFrame:
    """(started, event_type, n) in tumbling windows, or sliding ones with `slide`."""
    rows = events.select("ts", "event_type")
    if rows.isStreaming and delay:
        rows = rows.withWatermark("ts", delay)
    window = F.window("ts", width, slide) if slide else F.window("ts", width)
    return rows.groupBy(window.alias("w"), "event_type").agg(F.count("*").alias("n")).select(F.col("w.start").alias("started"), "event_type", "n")


def deduplicated(events: DataFrame, delay: str = "48 hours") -> DataFrame:
    """Each event once, by its id, within the watermark."""
    return events.withWatermark("ts", delay).dropDuplicatesWithinWatermark(["event_id"])


class CurrentState(StatefulProcessor):
    """Where each execution stands: follows its edges from the start; a step that doesn't fit is reported.

    edges: edge id -> (source, target).
    """

    def __init__(self, start: str, edges: dict[str, tuple[str, str]]):
        self.start, self.edges = start, edges

    def init(self, handle: StatefulProcessorHandle) -> None:
        self.at = handle.getValueState("at", "state string, step int")

    def handleInputRows(self, key, rows, timerValues):
        state, step = self.at.get() if self.at.exists() else (self.start, 0)
        out = []
        for row in sorted((r for pdf in rows for r in pdf.itertuples(index=False)), key=lambda r: r.step):
            source, target = self.edges.get(row.edge_id, (None, None))
            fits = source == state and row.step > step
            if fits:
                state, step = target, int(row.step)
            out.append((key[0], int(row.step), row.edge_id, state, bool(fits)))
        self.at.update((state, step))
        yield pd.DataFrame(out, columns=["exec_id", "step", "edge_id", "state", "fits"])

    def close(self) -> None:
        pass


def follow(log: DataFrame, spec) -> DataFrame:
    """A stream of log rows -> (exec_id, step, edge_id, state, fits)."""
    edges = {e.id: (e.src, e.dst) for e in spec.edges.values()}
    return log.groupBy("exec_id").transformWithStateInPandas(
        statefulProcessor=CurrentState(spec.start, edges), outputStructType="exec_id long, step int, edge_id string, state string, fits boolean", outputMode="Append", timeMode="None"
    )


def track_batches(spec, db: dict[str, DataFrame], store: str):
    """For `foreachBatch` on a stream of whole executions: tracks a batch and adds its circuit and relations to the store.

    A batch that comes again replaces what it wrote before; gates are named by their content, so the store's circuit is
    the union of all folders.
    """

    def run(batch: DataFrame, batch_id: int) -> None:
        tracked = track(spec, batch, db)
        tracked.gates.write.mode("overwrite").parquet(f"{store}/gates/batch={batch_id}")
        for name, rel in spec.relations.items():
            if rel.private:
                tracked.roots(name).write.mode("overwrite").parquet(f"{store}/{name}/batch={batch_id}")

    return run


def stored(spark: SparkSession, spec, store: str, name: str) -> DataFrame:
    """A relation's rows in the store, with their conditions."""
    return spark.read.parquet(f"{store}/{name}").drop("batch")


def track_again(spec, log: DataFrame, late: DataFrame, db: dict[str, DataFrame]):
    """The runs of the executions that late steps change, and of no others; log: all steps known before."""
    touched = late.select("exec_id").distinct()
    whole = log.join(touched, "exec_id", "left_semi").select(*log.columns).union(late.select(*log.columns))
    return track(spec, whole, db)


def split_late(batch: DataFrame, seen: DataFrame) -> tuple[DataFrame, DataFrame]:
    """Rows of a batch that come after all steps seen of their execution, and those that change its history."""
    last = seen.groupBy("exec_id").agg(F.max("step").alias("_last"))
    joined = batch.join(last, "exec_id", "left")
    late = F.col("step") <= F.coalesce("_last", F.lit(0))
    return joined.where(~late).drop("_last"), joined.where(late).drop("_last")
