"""What-if: truth values for tokens instead of another run.

64 scenarios share one BIGINT lane: a gate is one `bit_and` or `bit_or` over its children's lanes.  A circuit of at
most MOST_LOCAL wires, which is counted first, is evaluated in the driver's memory by arrays (`circuit.Compact`).  A
larger one is evaluated level by level on the cluster, one join and one aggregation each: wires lie in a folder a
level, and of the values only those are kept that a later level needs and that aren't all true.  Either way the cost
follows the circuit, not the data.  Tokens default to true, those of hypothetical events to false.
"""

from __future__ import annotations

from dataclasses import dataclass
from functools import reduce

import numpy as np
import pyarrow as pa
import pyarrow.compute as pc
from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F

from appprov.functions.storage import cut
from appprov.operators import circuit
from appprov.operators.algebra import EXEC
from appprov.operators.circuit import Compact
from appprov.operators.tracker import TrackedRun, tracked_tokens

ALL = -1
MOST_LOCAL = 4_000_000  # wires, or changed tokens, that the driver takes: some 500 MB


def scenarios_frame(spark: SparkSession, rows) -> DataFrame:
    return spark.createDataFrame(list(rows), "scenario_id int, token string, value boolean")


@dataclass
class Scenario:
    """Changes of one scenario; they stay DataFrames of (token, value)."""

    changes: DataFrame

    @staticmethod
    def drop_tuples(run: TrackedRun, name: str, predicate: str) -> "Scenario":
        """Input tuples of a relation that satisfy the predicate are taken away."""
        base = tracked_tokens(run, name).where(predicate)
        return Scenario(base.select("token", F.lit(False).alias("value")))

    @staticmethod
    def disable(run: TrackedRun, predicate: str) -> "Scenario":
        """Events whose log row satisfies the predicate don't happen."""
        return Scenario(run.log.where(predicate).select("token", F.lit(False).alias("value")).distinct())

    @staticmethod
    def enable(run: TrackedRun, predicate: str) -> "Scenario":
        """Hypothetical events do."""
        return Scenario(run.log.where(predicate).select("token", F.lit(True).alias("value")).distinct())

    def __and__(self, other: "Scenario") -> "Scenario":
        return Scenario(self.changes.union(other.changes))

    def numbered(self, scenario_id: int) -> DataFrame:
        return self.changes.select(F.lit(scenario_id).alias("scenario_id"), "token", "value")


def restrict_log(run: TrackedRun, scenario: Scenario) -> DataFrame:
    """The steps that the scenario leaves: the sub-sequence that its valuation stands for."""
    said = scenario.changes.groupBy("token").agg(F.bool_and("value").alias("_said"))
    usual = ~F.col("edge_id").isin(*run.hypothetical) if run.hypothetical else F.lit(True)
    return run.log.join(said, "token", "left").where(F.coalesce("_said", usual)).select(*run.log.columns)


def defaults(run: TrackedRun) -> DataFrame:
    """Tokens that are false unless a scenario says otherwise."""
    if not run.hypothetical:
        return run.log.sparkSession.createDataFrame([], "token string")
    return run.log.where(F.col("edge_id").isin(*run.hypothetical)).select("token").distinct()


def lanes(run: TrackedRun, scenarios: DataFrame) -> DataFrame:
    """(lane, token, bits) of the tokens that differ from true anywhere."""
    used = scenarios.select(F.floor(F.col("scenario_id") / 64).cast("int").alias("lane")).distinct()
    off = defaults(run).crossJoin(used).select("lane", "token", F.lit(0).cast("long").alias("base"))
    bit = F.expr("shiftleft(1L, scenario_id % 64)")
    said = scenarios.groupBy(F.floor(F.col("scenario_id") / 64).cast("int").alias("lane"), "token").agg(
        F.coalesce(F.bit_or(F.when(F.col("value"), bit)), F.lit(0)).alias("on"), F.coalesce(F.bit_or(F.when(~F.col("value"), bit)), F.lit(0)).alias("off")
    )
    both = off.join(said, ["lane", "token"], "full_outer")
    return both.select("lane", "token", F.coalesce("base", F.lit(ALL)).bitwiseOR(F.coalesce("on", F.lit(0))).bitwiseAND(F.bitwise_not(F.coalesce("off", F.lit(0)))).alias("bits"))


def by_level(run: TrackedRun) -> DataFrame:
    """(id, kind, child, negated, level), a folder a level; `last` is the highest level that has the gate below it.  Written once a run."""
    if run.levels is None:
        wires = run.gates.select("id", "kind", "level", F.explode("children").alias("c")).select("id", "kind", "level", circuit.named("c").alias("child"), (F.substring("c", 1, 1) == "-").alias("negated"))
        wires = cut(wires, "wires")
        last = wires.where("child like '#%'").groupBy(F.col("child").alias("id")).agg(F.max("level").alias("last"))
        run.levels = cut(wires.join(last, "id", "left").withColumn("last", F.coalesce("last", F.lit(0))), "levels", "level")
    return run.levels


def compact(run: TrackedRun, most: int) -> Compact | None:
    """The circuit in arrays, if it has at most `most` wires; built once a run."""
    if run.wires is None:
        run.wires = run.gates.agg(F.coalesce(F.sum(F.size("children")), F.lit(0))).first()[0]
    if run.compact is None and run.wires <= most:
        run.compact = Compact.of(run.gates)
    return run.compact if run.wires <= most else None


def gate_values(run: TrackedRun, changed: DataFrame, most_local: int | None = None) -> DataFrame:
    """(lane, id, bits) of the gates and changed tokens that aren't true in all 64 scenarios of their lane."""
    most = MOST_LOCAL if most_local is None else most_local
    whole = compact(run, most)
    changed = cut(changed.select("lane", F.col("token").alias("id"), F.col("bits").cast("long").alias("bits")), "tokens")
    if whole is not None and changed.count() <= most:
        return changed.where(F.col("bits") != ALL).unionByName(_in_memory(run, whole, changed))
    used = cut(changed.select("lane").distinct(), "lanes")
    wires = by_level(run)
    depth = run.gates.agg(F.max("level")).first()[0] or 0
    last = F.lit(depth).cast("int").alias("last")
    known = [changed.where(F.col("bits") != ALL).withColumn("last", last)]
    for level in range(1, depth + 1):
        at = wires.where(F.col("level") == level).crossJoin(F.broadcast(used))
        values = reduce(DataFrame.unionByName, known).where(F.col("last") >= level).select("lane", F.col("id").alias("child"), "bits")
        signed = F.coalesce("bits", F.lit(ALL).cast("long"))
        joined = at.join(values, ["lane", "child"], "left").withColumn("v", F.when(F.col("negated"), F.bitwise_not(signed)).otherwise(signed))
        new = joined.groupBy("lane", "id").agg(F.when(F.first("kind") == "and", F.bit_and("v")).otherwise(F.bit_or("v")).alias("bits"), F.first("last").alias("last"))
        known.append(cut(new.where(F.col("bits") != ALL), "values"))
        if level % 8 == 0:
            known = [cut(reduce(DataFrame.unionByName, known), "values")]
    return reduce(DataFrame.unionByName, known).select("lane", "id", "bits")


def _in_memory(run: TrackedRun, whole: Compact, changed: DataFrame) -> DataFrame:
    given = changed.toArrow()
    out = []
    for lane in pc.unique(given["lane"]).to_pylist():
        own = given.filter(pc.equal(given["lane"], lane))
        bits = whole.evaluate(own["id"], own["bits"].to_numpy())
        some = np.flatnonzero(bits != ALL)
        out.append(pa.table({"lane": pa.array(np.full(len(some), lane, np.int32)), "id": whole.ids.take(pa.array(some)).cast(pa.string()), "bits": pa.array(bits[some])}))
    schema = pa.schema([("lane", pa.int32()), ("id", pa.string()), ("bits", pa.int64())])
    return run.log.sparkSession.createDataFrame(pa.concat_tables(out) if out else schema.empty_table(), "lane int, id string, bits long")


def evaluate_many(run: TrackedRun, name: str, scenarios: DataFrame, ids: DataFrame | None = None, values: DataFrame | None = None) -> DataFrame:
    """(scenario_id, [_x,] columns): the relation as it would be in each scenario.

    ids: scenario_id of scenarios to report (those without changes included); by default those with changes.
    values: gate values to reuse for another relation.
    """
    ids = (ids if ids is not None else scenarios).select(F.col("scenario_id").cast("int").alias("scenario_id")).distinct()
    if values is None:
        values = gate_values(run, lanes(run, scenarios.unionByName(ids.select("scenario_id", F.lit("").alias("token"), F.lit(True).alias("value")))))
    roots = run.roots(name).withColumn("id", circuit.named("lit"))
    # a root is joined once a lane; only then its set bits become scenarios
    each = ids.groupBy(F.floor(F.col("scenario_id") / 64).cast("int").alias("lane")).agg(F.bit_or(F.expr("shiftleft(1L, scenario_id % 64)")).alias("asked"))
    at = roots.where("lit <> 'F'").crossJoin(F.broadcast(each)).join(values, ["lane", "id"], "left")
    bits = F.coalesce("bits", F.lit(ALL).cast("long"))
    signed = F.when(F.col("lit") == "T", F.lit(ALL).cast("long")).when(F.substring("lit", 1, 1) == "-", F.bitwise_not(bits)).otherwise(bits)
    at = at.withColumn("_bits", signed.bitwiseAND(F.col("asked"))).where("_bits <> 0")
    columns = [c for c in roots.columns if c not in ("lit", "id")]
    number = F.explode(F.expr("filter(sequence(0, 63), k -> bit_get(_bits, k) = 1)"))
    return at.select("lane", number.alias("_k"), *columns).select((F.col("lane") * 64 + F.col("_k")).cast("int").alias("scenario_id"), *columns)


def evaluate(run: TrackedRun, name: str, scenario: Scenario | None = None) -> DataFrame:
    """The relation under one scenario (none: as it really went)."""
    spark = run.log.sparkSession
    one = spark.range(1).select(F.lit(0).alias("scenario_id"))
    changes = scenario.numbered(0) if scenario is not None else scenarios_frame(spark, [])
    return evaluate_many(run, name, changes, one).drop("scenario_id")


def _ranges(run: TrackedRun, said: DataFrame, most: int) -> DataFrame:
    """(id, can, must) of all gates and of the tokens said."""
    small = compact(run, most)
    if small is not None and said.count() <= most:
        given = said.toArrow()
        can, must = small.evaluate_both(given["id"], *(np.where(given[c].to_numpy(zero_copy_only=False), ALL, 0) for c in ("can", "must")))
        table = pa.table({"id": small.ids.cast(pa.string()), "can": pa.array(can != 0), "must": pa.array(must != 0)})
        return said.unionByName(run.log.sparkSession.createDataFrame(table, "id string, can boolean, must boolean"))
    wires, values = by_level(run), [said]
    depth = run.gates.agg(F.max("level")).first()[0] or 0
    for level in range(1, depth + 1):
        v = reduce(DataFrame.unionByName, values).withColumnRenamed("id", "child")
        at = wires.where(F.col("level") == level).join(v, "child", "left")
        can, must = F.coalesce("can", F.lit(True)), F.coalesce("must", F.lit(False))
        at = at.withColumn("_can", F.when(F.col("negated"), ~must).otherwise(can)).withColumn("_must", F.when(F.col("negated"), ~can).otherwise(must))
        values.append(cut(at.groupBy("id").agg(
            F.when(F.first("kind") == "and", F.bool_and("_can")).otherwise(F.bool_or("_can")).alias("can"), F.when(F.first("kind") == "and", F.bool_and("_must")).otherwise(F.bool_or("_must")).alias("must")
        ), "values"))
    return reduce(DataFrame.unionByName, values)


def specialize(run: TrackedRun, name: str, known: DataFrame, most_local: int | None = None) -> DataFrame:
    """Partial valuation, known (token, value): ([_x,] columns, certain): certain tuples, and those still open.

    Three values in two lanes: bit 0 takes open tokens as true, bit 1 as false; every gate is evaluated for the
    ends of what is possible, with negation exchanging them.
    """
    said = known.groupBy("token").agg(F.bool_and("value").alias("v"))
    said = defaults(run).join(said, "token", "full_outer").select(F.col("token").alias("id"), F.coalesce("v", F.lit(False)).alias("can"), F.coalesce("v", F.lit(False)).alias("must"))
    whole = _ranges(run, cut(said, "known"), MOST_LOCAL if most_local is None else most_local)
    roots = run.roots(name).withColumn("id", circuit.named("lit")).join(whole, "id", "left")
    can, must, minus = F.coalesce("can", F.lit(True)), F.coalesce("must", F.lit(False)), F.substring("lit", 1, 1) == "-"
    possible = F.when(F.col("lit") == "T", True).when(F.col("lit") == "F", False).when(minus, ~must).otherwise(can)
    certain = F.when(F.col("lit") == "T", True).when(minus, ~can).otherwise(must)
    columns = [c for c in run.roots(name).columns if c != "lit"]
    return roots.where(possible).select(*columns, certain.alias("certain"))


def stopping_state(run: TrackedRun, scenarios: DataFrame, ids: DataFrame) -> DataFrame:
    """(scenario_id, _x, step, state) of runs that stop at a false guard (block mode): the first such step."""
    assert run.stops is not None, "no guards, or tracked without mode='block'"
    values = gate_values(run, lanes(run, scenarios.unionByName(ids.select("scenario_id", F.lit("").alias("token"), F.lit(True).alias("value")))))
    each = ids.select("scenario_id", F.floor(F.col("scenario_id") / 64).cast("int").alias("lane"))
    at = run.stops.withColumn("id", circuit.named("lit")).crossJoin(F.broadcast(each)).join(values, ["lane", "id"], "left").withColumn("_bits", F.coalesce("bits", F.lit(ALL).cast("long")))
    on = F.expr("bit_get(_bits, scenario_id % 64)") == 1
    goes_on = F.when(F.col("lit") == "T", True).when(F.col("lit") == "F", False).when(F.substring("lit", 1, 1) == "-", ~on).otherwise(on)
    return at.where(~goes_on).groupBy("scenario_id", EXEC).agg(F.min(F.struct("step", "state")).alias("s")).select("scenario_id", EXEC, "s.step", "s.state")


def difference(a: DataFrame, b: DataFrame) -> DataFrame:
    """(side, columns): rows of one and not the other; empty where what-if and another run agree."""
    b = b.select(*a.columns)
    return a.exceptAll(b).withColumn("side", F.lit("evaluated")).unionByName(b.exceptAll(a).withColumn("side", F.lit("run again")))


def patch(run: TrackedRun, base: DataFrame, changed: DataFrame) -> DataFrame:
    """(lane, id, bits) of the gates and tokens whose value differs from `base` once `changed` tokens do.

    base: values of all gates, computed once (`gate_values`).  Walks upward from the changed tokens and stops at
    gates that keep their value, so a scenario of a few tokens costs what hangs on them, not the whole circuit.
    """
    wires = by_level(run)
    found = cut(changed.select("lane", F.col("token").alias("id"), "bits"), "patch")
    at = 0
    while True:
        # gates above something that changed, not looked at yet, lowest level first
        above = wires.where(F.col("level") > at).join(found.select(F.col("id").alias("child"), "lane").distinct(), "child")
        at = above.agg(F.min("level")).first()[0]
        if at is None:
            return found
        look = above.where(F.col("level") == at).select("lane", "id").distinct()
        children = wires.where(F.col("level") == at).join(look, "id")
        new = found.select("lane", F.col("id").alias("child"), F.col("bits").alias("new_bits"))
        old = base.select("lane", F.col("id").alias("child"), F.col("bits").alias("old_bits"))
        joined = children.join(new, ["lane", "child"], "left").join(old, ["lane", "child"], "left")
        bits = F.coalesce("new_bits", "old_bits", F.lit(ALL).cast("long"))
        signed = joined.withColumn("v", F.when(F.col("negated"), F.bitwise_not(bits)).otherwise(bits))
        value = signed.groupBy("lane", "id").agg(F.when(F.first("kind") == "and", F.bit_and("v")).otherwise(F.bit_or("v")).alias("bits"))
        kept = base.select("lane", "id", F.col("bits").alias("was"))
        differs = value.join(kept, ["lane", "id"], "left").where(F.coalesce("was", F.lit(ALL).cast("long")) != F.col("bits")).select("lane", "id", "bits")
        found = cut(found.unionByName(differs), "patch")


def patched(base: DataFrame, changes: DataFrame) -> DataFrame:
    """All values, with the patch in place of what it changes: `values` for evaluate_many."""
    return base.join(changes.select("lane", "id"), ["lane", "id"], "left_anti").unionByName(changes)
