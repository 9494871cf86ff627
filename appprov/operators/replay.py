"""Runs without provenance: the oblivious run, and the baselines that run a scenario again."""

from __future__ import annotations

from functools import reduce

from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from appprov.functions.storage import cut
from appprov.operators.algebra import EXEC, bindings, head_columns
from appprov.operators.tracker import step_frames, steps_of
from appprov.plans.model import Edge, Guard, ProcessSpec
from appprov.plans.sql_text import run_as_sql


def guard_holds(guard: Guard, frames, inputs, events: DataFrame) -> DataFrame:
    """_x of the executions whose guard holds."""
    if guard.op == "true":
        return events.select(EXEC)
    if guard.op == "cq":
        found = bindings(guard.body, frames, inputs, tracked=False)
        if EXEC in found.columns:
            return events.select(EXEC).join(found.select(EXEC).distinct(), EXEC, "left_semi")
        return events.select(EXEC).join(found.limit(1).select(F.lit(1).alias("one")), on=F.lit(True), how="left_semi")  # one witness will do
    parts = [guard_holds(p, frames, inputs, events) for p in guard.parts]
    if guard.op == "not":
        return events.select(EXEC).join(parts[0], EXEC, "left_anti")
    if guard.op == "and":
        return reduce(lambda a, b: a.join(b, EXEC, "left_semi"), parts)
    return reduce(DataFrame.union, parts).distinct()


def apply_event(spec: ProcessSpec, relations: dict[str, DataFrame], edge: Edge, events: DataFrame, inputs) -> dict[str, DataFrame]:
    """The relations after the event; all rules read the state before it.  Removals come before additions."""
    frames = {k: (df, spec.relations[k].names) for k, df in relations.items()}
    holds = guard_holds(edge.guard, frames, inputs, events)
    out = {}
    for name in sorted({r.rel for r in edge.rules}):
        rel = spec.relations[name]
        gone, new = [], []
        for r in edge.rules:
            if r.rel == name:
                found = bindings(r.body, frames, inputs, tracked=False)
                found = found.join(holds, EXEC, "left_semi") if EXEC in found.columns else found.crossJoin(holds)
                for head, to in [(r.head, new if r.kind == "+" else gone)] + ([(r.new, new)] if r.new is not None else []):
                    to.append(found.select(EXEC, *head_columns(head, list(rel.columns))))
        df = relations[name]
        if gone:
            df = df.exceptAll(reduce(DataFrame.union, gone).distinct())
        if new:
            df = df.union(reduce(DataFrame.union, new)).distinct()
        out[name] = df
    return out


def start(spec: ProcessSpec, db: dict[str, DataFrame], executions: DataFrame) -> dict[str, DataFrame]:
    out = {}
    for name, rel in spec.relations.items():
        df = db.get(name)
        if df is None:
            df = executions.sparkSession.createDataFrame([], ", ".join(f"{c} {t}" for c, t in rel.columns))
        df = df.select(*(F.col(c).cast(t).alias(c) for c, t in rel.columns)).distinct()
        out[name] = executions.crossJoin(df) if rel.private else df
    return out


def run(spec: ProcessSpec, log: DataFrame, db: dict[str, DataFrame], mode: str = "skip", optimize: bool = True, each_step: bool = False) -> dict[str, DataFrame]:
    """Results of all executions of the log.

    optimize=False materialises after every step, as an evaluator without an optimiser would.
    """
    log = cut(log, "log")  # every step reads it
    executions = log.select(F.col("exec_id").alias(EXEC)).distinct()
    relations = start(spec, db, executions)
    stopped: DataFrame | None = None
    for k, (_, edge, events, inputs) in enumerate(step_frames(spec, log, steps_of(log)), 1):
        if stopped is not None:
            events = events.join(stopped, EXEC, "left_anti")
        if mode == "block" and edge.guard.op != "true":
            frames = {n: (df, spec.relations[n].names) for n, df in relations.items()}
            failed = cut(events.select(EXEC).join(guard_holds(edge.guard, frames, inputs, events), EXEC, "left_anti"), "stopped")
            stopped = failed if stopped is None else stopped.union(failed)
            events = events.join(failed, EXEC, "left_anti")
        new = apply_event(spec, relations, edge, events, inputs)
        relations |= {n: cut(df, f"replay-{n}") if not optimize or k % 4 == 0 else df for n, df in new.items()}
    return relations


def run_sql(spec: ProcessSpec, log: DataFrame, db: dict[str, DataFrame], name: str, mode: str = "skip") -> DataFrame:
    """The same as one SQL text with a common table expression per step, left to the optimiser."""
    spark = log.sparkSession
    columns = sorted({c for cs in spec.inputs.values() for c, _ in cs})
    log.select("exec_id", "step", "edge_id", *(F.col("user_input").getItem(c).alias(c) for c in columns)).createOrReplaceTempView("replay_log")
    views = {}
    for rel, df in start(spec, db, spark.range(1).select(F.col("id").alias(EXEC))).items():
        df.select(*spec.relations[rel].names).createOrReplaceTempView(f"replay_{rel}")
        views[rel] = f"SELECT * FROM replay_{rel}"
    return spark.sql(run_as_sql(spec, [(s, e) for s, e in steps_of(log)], views, "SELECT * FROM replay_log", name, mode))
