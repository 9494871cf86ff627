"""Reports around runs: impact with subtotals, influential events, running counts, prices as of a time, sessions."""

from __future__ import annotations

from pyspark.sql import DataFrame, Window
from pyspark.sql import functions as F


def impact(lost: DataFrame) -> DataFrame:
    """lost: (scenario_id, relation, kind) of each tuple that a scenario takes away -> counts with all subtotals."""
    return lost.rollup("scenario_id", "relation", "kind").agg(F.count("*").alias("n_lost"))


def influential(explanations: DataFrame, k: int) -> DataFrame:
    """explanations: (event) of each tuple explained -> the k events that most tuples need, ties by name."""
    counted = explanations.groupBy("event").agg(F.count("*").alias("n_tuples"))
    return counted.orderBy(F.desc("n_tuples"), "event").limit(k)


def running(log: DataFrame) -> DataFrame:
    """Per execution and step: steps so far, rank of its edge by first use, and the edge before."""
    order = Window.partitionBy("exec_id").orderBy("step")
    first = log.groupBy("exec_id", "edge_id").agg(F.min("step").alias("first"))
    ranked = first.withColumn("edge_rank", F.dense_rank().over(Window.partitionBy("exec_id").orderBy("first"))).drop("first")
    return log.join(ranked, ["exec_id", "edge_id"]).select("exec_id", "step", "edge_id", F.count("*").over(order).alias("n_so_far"), "edge_rank", F.lag("edge_id").over(order).alias("edge_before"))


def as_of(facts: DataFrame, versions: DataFrame, key: str, at: str, since: str, value: str) -> DataFrame:
    """facts with the value of the latest version of its key that is not after the fact's time.

    Versions become intervals first, so the join is one on the key with a range, which the skew join can split;
    a hot key doesn't go through one window.
    """
    until = F.lead(since).over(Window.partitionBy(key).orderBy(since))
    spans = versions.withColumn("_until", until).select(F.col(key).alias("_k"), F.col(since).alias("_since"), "_until", value)
    on = (F.col(key) == F.col("_k")) & (F.col("_since") <= F.col(at)) & (F.col("_until").isNull() | (F.col(at) < F.col("_until")))
    return facts.join(spans, on, "left").drop("_k", "_since", "_until")


def inside(points: DataFrame, intervals: DataFrame, key: str, at: str, start: str, end: str, width: int) -> DataFrame:
    """points joined to the intervals of their key that hold them (start <= at < end); all three are numbers.

    Time is cut into periods of `width`, and an interval stands in each one it touches: so the join is an equi-join on
    key and period, and a key with many points and intervals doesn't compare all of them.
    """
    spread = intervals.where(F.col(end) > F.col(start)).withColumn("_period", F.explode(F.sequence(F.floor(F.col(start) / width), F.floor((F.col(end) - 1) / width))))
    probes = points.withColumn("_period", F.floor(F.col(at) / width))
    return probes.join(spread, [key, "_period"]).where((F.col(start) <= F.col(at)) & (F.col(at) < F.col(end))).drop("_period")


def sessions(events: DataFrame, gap_hours: int = 24) -> DataFrame:
    """(user_id, session, started, n_events): sessions numbered per user; a gap of that many hours ends one."""
    order = Window.partitionBy("user_id").orderBy("ts", "event_id")
    new = F.coalesce((F.col("ts") - F.lag("ts").over(order)) >= F.expr(f"INTERVAL {gap_hours} HOURS"), F.lit(True))
    numbered = events.select("user_id", "ts", "event_id", new.cast("int").alias("new")).withColumn("session", F.sum("new").over(order))
    return numbered.groupBy("user_id", "session").agg(F.min("ts").alias("started"), F.count("*").alias("n_events"))
