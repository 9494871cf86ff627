"""Runs of a process with provenance: every tuple's condition over event and tuple tokens, as a shared circuit.

Relations are kept with two columns more: `_g`, the literal of the tuple's condition (null: the tuple is as it was
given, its condition is its own token), and `_level`, the gate's depth.  A step touches only the rows its rules
reach; deleted rows stay, with a condition.  All executions of a log take a step in one plan.
"""

from __future__ import annotations

from dataclasses import dataclass, field
from functools import reduce

from pyspark import Broadcast
from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F

from appprov.functions.storage import cut
from appprov.operators import circuit
from appprov.operators.algebra import EXEC, bindings, head_columns, token_of
from appprov.operators.circuit import MADE, as_input, literal, no_inputs, node
from appprov.plans.model import Edge, Guard, ProcessSpec, Relation, Rule

FAN_IN = 4096  # an OR over more bindings becomes a tree of two levels


def annotate(df: DataFrame) -> DataFrame:
    """The base relation: conditions are implicit."""
    return df.withColumn("_g", F.lit(None).cast("string")).withColumn("_level", F.lit(0))


def or_groups(rows: DataFrame, keys: list[str], column: str = "_n", kind: str = "or", also: dict[str, tuple] | None = None) -> DataFrame:
    """One gate per group over nodes in `column`: keys, _n, _made (all gates made on the way).

    Rows are gathered by buckets of the literal's hash first, so no array holds more than its bucket's share.
    also: further columns, each (F.sum, F.min or F.max, column), taken on the way in the same two aggregations.
    """
    also = also or {}
    rows = rows.select(*keys, F.expr(f"named_struct('lit', {column}.lit, 'level', {column}.level)").alias("_i"), F.col(f"{column}.made").alias("_m"), *(value.alias(name) for name, (_, value) in also.items()))
    again = [how(name).alias(name) for name, (how, _) in also.items()]
    rows = rows.withColumn("_b", F.pmod(F.crc32("_i.lit"), F.lit(16)))
    parts = rows.groupBy(*keys, "_b").agg(F.collect_set("_i").alias("_is"), F.flatten(F.collect_list("_m")).alias("_ms"), *again)
    parts = parts.withColumn("_p", node(kind, f"if(size(_is) * 16 <= {FAN_IN}, {no_inputs()}, _is)"))
    parts = parts.select(*keys, F.expr(f"if(size(_is) * 16 <= {FAN_IN}, _is, array({as_input('_p')}))").alias("_is"), F.concat("_ms", "_p.made").alias("_ms"), *also)
    whole = parts.groupBy(*keys).agg(F.flatten(F.collect_list("_is")).alias("_is"), F.flatten(F.collect_list("_ms")).alias("_ms"), *again)
    return whole.withColumn("_n", node(kind, "_is")).select(*keys, "_n", F.concat("_ms", "_n.made").alias("_made"), *also)


@dataclass
class State:
    """What a run has so far."""

    spec: ProcessSpec
    relations: dict[str, DataFrame]
    gates: list[DataFrame] = field(default_factory=list)
    block: DataFrame | None = None  # (_x, _blk, _blk_level): the run has not stopped before
    stops: list[DataFrame] = field(default_factory=list)

    def frames(self) -> dict[str, tuple[DataFrame, list[str]]]:
        return {k: (df, self.spec.relations[k].names) for k, df in self.relations.items()}


def witnesses(found: DataFrame, gates: list[DataFrame], step: int) -> DataFrame:
    """(_x, _n) of all bindings of a guard, with gates over large buckets of them.

    A guard may have as many witnesses as a relation has rows: their gates are written here, bucket by bucket, so
    that no row carries them all.
    """
    rows = found.select(EXEC, F.expr("named_struct('lit', _n.lit, 'level', _n.level)").alias("_i"), F.col("_n.made").alias("_m")).withColumn("_b", F.pmod(F.crc32("_i.lit"), F.lit(65536)))
    parts = rows.groupBy(EXEC, "_b").agg(F.collect_set("_i").alias("_is"), F.flatten(F.collect_list("_m")).alias("_ms"))
    parts = parts.withColumn("_p", node("or", f"if(size(_is) <= 64, {no_inputs()}, _is)"))
    parts = cut(parts.select(EXEC, F.expr(f"if(size(_is) <= 64, _is, array({as_input('_p')}))").alias("_is"), F.concat("_ms", "_p.made").alias("_ms")), "witnesses")
    gates.append(parts.select(F.explode("_ms").alias("m")).select("m.*").withColumn("step", F.lit(step)))
    return parts.select(EXEC, F.explode("_is").alias("_i")).select(EXEC, F.expr(f"named_struct('lit', _i.lit, 'level', _i.level, 'made', CAST(array() AS {MADE}))").alias("_n"))


def guard_node(guard: Guard, frames, inputs, events: DataFrame, gates: list[DataFrame], step: int) -> DataFrame:
    """(_x, _n, _made): the guard's condition for every execution that takes the step."""
    if guard.op == "true":
        return events.select(EXEC, node("and", no_inputs()).alias("_n")).withColumn("_made", F.col("_n.made"))
    if guard.op == "cq":
        found = bindings(guard.body, frames, inputs)
        if EXEC not in found.columns:
            found = found.crossJoin(events.select(EXEC))
        found = found.select(EXEC, node("and", "_in").alias("_n"))
        grouped = or_groups(witnesses(found, gates, step), [EXEC])
        false = node("or", no_inputs())
        return events.select(EXEC).join(grouped, EXEC, "left").select(EXEC, F.coalesce("_n", false).alias("_n"), F.coalesce("_made", false["made"]).alias("_made"))
    parts = [guard_node(p, frames, inputs, events, gates, step).select(EXEC, F.col("_n").alias(f"_n{i}"), F.col("_made").alias(f"_m{i}")) for i, p in enumerate(guard.parts)]
    both = reduce(lambda a, b: a.join(b, EXEC), parts)
    ins = "array(" + ", ".join(as_input(f"_n{i}", guard.op == "not") for i in range(len(parts))) + ")"
    own = node("or" if guard.op == "or" else "and", ins)
    return both.select(EXEC, own.alias("_n"), F.concat(*(F.col(f"_m{i}") for i in range(len(parts)))).alias("_made")).withColumn("_made", F.concat("_made", "_n.made"))


def event_nodes(guard: Guard, frames, inputs, events: DataFrame, block: DataFrame | None, mode: str, gates: list[DataFrame], step: int) -> DataFrame:
    """(_x, f, made, g): f = token and guard (and, in block mode, not stopped before); g the guard alone."""
    g = guard_node(guard, frames, inputs, events, gates, step).join(events.select(EXEC, "token"), EXEC)
    ins = [literal("concat('+', token)"), as_input("_n")]
    if mode == "block" and block is not None:
        g = g.join(block, EXEC, "left")
        ins.append(literal("coalesce(_blk, 'T')", "coalesce(_blk_level, 0)"))
    return g.withColumn("_f", node("and", f"array({', '.join(ins)})")).select(EXEC, "token", F.col("_n").alias("_guard"), "_f", F.concat("_made", "_f.made").alias("_made"))


def effects(rules: tuple[Rule, ...], rel: Relation, frames, inputs, events: DataFrame) -> DataFrame:
    """(_x, columns, _add, _rem): for each tuple the rules reach, the OR of its derivation conditions by side."""
    sides = []
    for r in rules:
        if r.rel != rel.name:
            continue
        found = bindings(r.body, frames, inputs)
        found = found.join(events.select(EXEC), EXEC, "left_semi") if EXEC in found.columns else found.crossJoin(events.select(EXEC))
        for head, adds in [(r.head, r.kind == "+")] + ([(r.new, True)] if r.new is not None else []):
            sides.append(found.select(EXEC, *head_columns(head, list(rel.columns)), F.lit(adds).alias("_adds"), node("and", "_in").alias("_n")))
    rows = reduce(DataFrame.unionByName, sides)
    grouped = or_groups(rows, [EXEC, *rel.names, "_adds"])
    return grouped.groupBy(EXEC, *rel.names).agg(
        F.first(F.when(F.col("_adds"), F.col("_n")), ignorenulls=True).alias("_add"), F.first(F.when(~F.col("_adds"), F.col("_n")), ignorenulls=True).alias("_rem"),
        F.flatten(F.collect_list("_made")).alias("_made"),
    )


def touched(state_rel: DataFrame, rel: Relation, effect: DataFrame, event: DataFrame) -> DataFrame:
    """The rows reached, with their new condition: (old and not (f and removed)) or (f and added)."""
    old = state_rel.select(EXEC, *rel.names, F.lit(True).alias("_there"), F.struct(F.col("_g").alias("lit"), F.col("_level").alias("level")).alias("_old"))
    keys = [EXEC, *rel.names]
    joined = effect.join(old, on=[effect[k].eqNullSafe(old[k]) for k in keys], how="left").select(*(effect[k] for k in keys), "_add", "_rem", "_made", "_there", "_old")
    joined = joined.join(event.select(EXEC, "_f"), EXEC)
    joined = joined.withColumn("_own", F.concat(F.lit("+"), token_of(rel.name, rel.names, True)))
    before = literal("if(_there, coalesce(_old.lit, _own), 'F')", "coalesce(_old.level, 0)")
    side = lambda c: f"if({c} IS NULL, {literal(repr('F'))}, {as_input(c)})"
    step = joined.withColumn("_there", F.coalesce("_there", F.lit(False)))
    step = step.withColumn("_out", node("and", f"array({as_input('_f')}, {side('_rem')})"))
    step = step.withColumn("_kept", node("and", f"array({before}, {as_input('_out', True)})"))
    step = step.withColumn("_in", node("and", f"array({as_input('_f')}, {side('_add')})"))
    step = step.withColumn("_new", node("or", f"array({as_input('_kept')}, {as_input('_in')})"))
    made = F.concat("_made", "_out.made", "_kept.made", "_in.made", "_new.made")
    # a tuple that was never there and isn't added makes no row
    return step.where("_there or _add is not null").select(*keys, F.col("_new.lit").alias("_g"), F.col("_new.level").alias("_level"), made.alias("_made"))


def apply_event(state: State, edge: Edge, events: DataFrame, inputs, step: int, mode: str = "skip") -> None:
    """One edge for all executions in events (_x, token): changes the state's relations and adds gates."""
    frames = state.frames()
    names = sorted({r.rel for r in edge.rules})
    if not names and (mode == "skip" or edge.guard.op == "true"):
        return
    event = event_nodes(edge.guard, frames, inputs, events, state.block, mode, state.gates, step)
    if edge.guard.op != "true":
        event = cut(event, "event")
    # the event's own gates once, not with every row that it touches
    state.gates.append(event.select(F.explode("_made").alias("m")).select("m.*").withColumn("step", F.lit(step)))
    new = {}
    for name in names:
        rel = state.spec.relations[name]
        effect = effects(edge.rules, rel, frames, inputs, events)
        rows = cut(touched(state.relations[name], rel, effect, event), "touched")
        keys = [EXEC, *rel.names]
        old = state.relations[name]
        untouched = old.join(rows.select(*(F.col(k).alias(f"k_{k}") for k in keys)), on=[old[k].eqNullSafe(F.col(f"k_{k}")) for k in keys], how="left_anti")
        new[name] = untouched.unionByName(rows.drop("_made"))
        state.gates.append(rows.select(F.explode("_made").alias("m")).select("m.*").withColumn("step", F.lit(step)))
    state.relations |= new
    if mode == "block" and edge.guard.op != "true":
        # the run goes on if it did so far and this event is off or its guard holds
        stop = node("or", f"array({literal("concat('-', token)")}, {as_input('_guard')})")
        block = event.withColumn("_s", stop)
        if state.block is None:
            block = block.withColumn("_blk", F.lit("T")).withColumn("_blk_level", F.lit(0))
        else:
            block = block.join(state.block, EXEC, "left").withColumn("_blk", F.coalesce("_blk", F.lit("T"))).withColumn("_blk_level", F.coalesce("_blk_level", F.lit(0)))
        block = block.withColumn("_n", node("and", f"array({literal('_blk', '_blk_level')}, {as_input('_s')})"))
        block = cut(block.select(EXEC, F.col("_n.lit").alias("_blk"), F.col("_n.level").alias("_blk_level"), F.concat("_made", "_s.made", "_n.made").alias("_made"), F.col("_s.lit").alias("_stop")), "block")
        state.gates.append(block.select(F.explode("_made").alias("m")).select("m.*").withColumn("step", F.lit(step)))
        state.stops.append(block.select(EXEC, F.lit(step).alias("step"), F.lit(edge.src).alias("state"), F.col("_blk").alias("lit")))
        rest = state.block
        state.block = block.select(EXEC, "_blk", "_blk_level")
        if rest is not None:
            state.block = state.block.unionByName(rest.join(block.select(EXEC), EXEC, "left_anti"))


@dataclass
class TrackedRun:
    """Output relations with conditions, the circuit, and the log they came from."""

    spec: ProcessSpec
    relations: dict[str, DataFrame]
    gates: DataFrame
    log: DataFrame
    hypothetical: list[str]
    stops: DataFrame | None = None
    base: dict[str, DataFrame] = field(default_factory=dict)
    wires: int | None = None  # how many, once counted
    levels: DataFrame | None = None  # the wires by level, once written
    compact: circuit.Compact | None = None  # the circuit in memory, if small and once asked for
    shared: Broadcast | None = None  # the same for the workers

    def roots(self, name: str) -> DataFrame:
        """Columns of the relation and `lit`, the literal of each tuple's condition."""
        rel = self.spec.relations[name]
        df = self.relations[name]
        own = F.concat(F.lit("+"), token_of(name, rel.names, EXEC in df.columns))
        return df.select(*([EXEC] if EXEC in df.columns else []), *rel.names, F.coalesce("_g", own).alias("lit"))


def initial(spec: ProcessSpec, db: dict[str, DataFrame], executions: DataFrame) -> dict[str, DataFrame]:
    """Annotated relations; those of executions are given to each of them."""
    out = {}
    for name, rel in spec.relations.items():
        df = db.get(name)
        if df is None:
            df = executions.sparkSession.createDataFrame([], ", ".join(f"{c} {t}" for c, t in rel.columns))
        df = df.select(*(F.col(c).cast(t).alias(c) for c, t in rel.columns)).distinct()
        if rel.private and EXEC not in df.columns:
            df = df.crossJoin(F.broadcast(executions)) if db.get(name) is not None else df.withColumn(EXEC, F.lit(None).cast("long"))
        out[name] = annotate(df)
    return out


def input_frames(spec: ProcessSpec, log: DataFrame) -> dict[str, tuple[DataFrame, list[str]]]:
    """The user's tuple of each execution at one step, as a relation of one row per execution."""
    return {name: (log.select(F.col("exec_id").alias(EXEC), *(F.col("user_input").getItem(c).cast(t).alias(c) for c, t in columns)), [c for c, _ in columns]) for name, columns in spec.inputs.items()}


def step_frames(spec: ProcessSpec, log: DataFrame, steps: list[tuple[int, str]]):
    for step, edge_id in steps:
        part = log.where((F.col("step") == step) & (F.col("edge_id") == edge_id))
        yield step, spec.edges[edge_id], part.select(F.col("exec_id").alias(EXEC), "token"), input_frames(spec, part)


def steps_of(log: DataFrame) -> list[tuple[int, str]]:
    """The (step, edge) pairs that occur; at most steps times edges of the process, however many executions."""
    return [(r["step"], r["edge_id"]) for r in log.select("step", "edge_id").distinct().orderBy("step", "edge_id").collect()]


def track(spec: ProcessSpec, log: DataFrame, db: dict[str, DataFrame], mode: str = "skip", share: bool = True, cut_every: int = 4) -> TrackedRun:
    """Provenance of all executions of the log.

    mode: a false guard skips its event (`skip`) or stops the run (`block`).  share=False keeps a gate once for
    each step and execution that makes it, for comparison.
    """
    log = cut(log, "log")  # every step reads it
    executions = cut(log.select(F.col("exec_id").alias(EXEC)).distinct(), "executions")
    state = State(spec, initial(spec, db, executions))
    base = dict(state.relations)
    done: dict[str, int] = {}
    for step, edge, events, inputs in step_frames(spec, log, steps_of(log)):
        apply_event(state, edge, events, inputs, step, mode)
        for name in {r.rel for r in edge.rules}:
            done[name] = done.get(name, 0) + 1
            if done[name] % cut_every == 0:  # else the plan is a union of all overlays so far
                state.relations[name] = cut(state.relations[name], f"relation-{name}")
    gates = reduce(DataFrame.unionByName, state.gates) if state.gates else circuit.empty(log.sparkSession)
    gates = cut(circuit.merge(gates) if share else gates, "gates")
    hypothetical = [e.id for e in spec.edges.values() if e.hypothetical]
    stops = reduce(DataFrame.unionByName, state.stops) if state.stops else None
    return TrackedRun(spec, state.relations, gates, log, hypothetical, stops, base)


def make_log(spark: SparkSession, spec: ProcessSpec, path: list[tuple[str, dict | None]], exec_id: int = 0) -> DataFrame:
    """The log of one execution from (edge, user input) pairs."""
    rows = [(exec_id, k, e, spec.edges[e].token or f"p:{exec_id}:{k}", {a: str(b) for a, b in (user or {}).items()}) for k, (e, user) in enumerate(path, 1)]
    return spark.createDataFrame(rows, "exec_id long, step int, edge_id string, token string, user_input map<string,string>")


def tracked_tokens(run: TrackedRun, name: str) -> DataFrame:
    """Columns and `token` of the tuples that a relation held at the start."""
    rel = run.spec.relations[name]
    base = run.base[name]
    return base.select("*", token_of(name, rel.names, EXEC in base.columns).alias("token"))


MOST_SHARED = 200_000  # gates that are sent to every worker: some 100 MB


def shared_circuit(run: TrackedRun) -> Broadcast | None:
    """The circuit in the workers' memory, if it has at most MOST_SHARED gates; built once a run."""
    if run.shared is None and run.gates.count() <= MOST_SHARED:
        run.shared = run.log.sparkSession.sparkContext.broadcast(circuit.Local.load(run.gates, MOST_SHARED))
    return run.shared


def tokens_of(run: TrackedRun, name: str) -> DataFrame:
    """(_x, columns, tokens): sorted tokens of each tuple's condition, from its cone; equal conditions are looked at once."""
    roots = run.roots(name)
    asked = roots.select("lit").distinct()
    shared = shared_circuit(run)
    if shared is not None:

        def find(batches):
            for pdf in batches:
                yield pdf.assign(tokens=[shared.value.tokens(x) for x in pdf["lit"]])

        grouped = asked.where("lit not in ('T', 'F')").mapInPandas(find, "lit string, tokens array<string>")
    else:
        below = circuit.cone(run.gates, asked.select(F.col("lit").alias("root"), "lit"), cut)
        leaves = below.select(F.col("root").alias("lit"), F.explode("children").alias("c")).select("lit", circuit.named("c").alias("t")).where("t not like '#%'")
        direct = asked.where("lit not like '+#%' and lit not like '-#%' and lit not in ('T', 'F')").select("lit", circuit.named("lit").alias("t"))
        grouped = leaves.union(direct).groupBy("lit").agg(F.array_sort(F.collect_set("t")).alias("tokens"))
    return roots.join(grouped, "lit", "left").select(*roots.columns, F.coalesce("tokens", F.array().cast("array<string>")).alias("tokens"))
