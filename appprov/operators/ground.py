"""Unknown user input: edges that read it become one edge per candidate, up to renaming of fresh values.

Values that occur neither in the data nor in the process or goal can't be told apart by rules that only compare
for equality; a few stubs stand for all of them.  Candidates that match no tuple the edge reads are alike, too.
"""

from __future__ import annotations

from itertools import product

from pyspark.sql import DataFrame, Window
from pyspark.sql import functions as F

from appprov.plans.model import Const, Edge, ProcessSpec, RuleError, Var


def _bodies(edge: Edge):
    return [r.body for r in edge.rules] + edge.guard.bodies()


def _user_atoms(edge: Edge):
    return {a.rel for b in _bodies(edge) for a in b.atoms if a.user}


def candidates(spec: ProcessSpec, db: dict[str, DataFrame], edge: Edge, name: str, extra: list, prune: bool = True) -> list[list]:
    """For each column of the user's tuple: values worth trying (an active domain, which must be bounded).

    prune: only columns that the value is joined to count; otherwise all columns of the type do.
    """
    out = []
    for i, (_, kind) in enumerate(spec.inputs[name]):
        joined: set[tuple[str, str]] = set()
        consts: set = set()
        for body in _bodies(edge):
            if any(a.user for a in body.atoms) and body.conditions:
                raise RuleError(f"{edge.id}: conditions on user input break the renaming of fresh values")
            variables = {a.terms[i].name for a in body.atoms if a.user and a.rel == name and isinstance(a.terms[i], Var)}
            consts |= {a.terms[i].value for a in body.atoms if a.user and a.rel == name and isinstance(a.terms[i], Const)}
            for a in body.atoms:
                if not a.user:
                    joined |= {(a.rel, c) for t, c in zip(a.terms, spec.relations[a.rel].names) if isinstance(t, Var) and t.name in variables}
        if not prune:
            joined = {(r, c) for r, rel in spec.relations.items() for c, k in rel.columns if k == kind}
        values: set = set(consts) | set(extra)
        for rel, c in sorted(joined):
            if rel in db:
                values |= {r[0] for r in db[rel].select(c).distinct().collect()}
        out.append(sorted(values, key=str))
    return out


def ground(spec: ProcessSpec, db: dict[str, DataFrame], cons: list | None = None, stubs: list | None = None, prune: bool = True) -> tuple[ProcessSpec, dict[str, dict]]:
    """A process without input, and the user's tuple of each of its new edges `edge#values`.

    cons: fresh values that a goal may name.  stubs: stand-ins for unknown ones, `stub_values(...)` in number.
    """
    out = ProcessSpec(f"{spec.name}#", spec.relations, spec.start, set(spec.finals), {}, spec.inputs)
    inputs: dict[str, dict] = {}
    for e in spec.edges.values():
        names = sorted(_user_atoms(e))
        if not names:
            out.edges[e.id] = e
            continue
        columns = [(n, c) for n in names for c, _ in spec.inputs[n]]
        values = [v for n in names for v in candidates(spec, db, e, n, [*(cons or []), *(stubs or [])], prune)]
        for chosen in product(*values):
            id = f"{e.id}#{','.join(map(str, chosen))}"
            out.edges[id] = Edge(id, e.src, e.dst, e.rules, e.guard, "", e.hypothetical)
            inputs[id] = {c: v for (_, c), v in zip(columns, chosen)}
    return out, inputs


def stub_count(spec: ProcessSpec, k: int) -> int:
    """k fresh values in the goal, and one for each input position on the longest path: enough to rename injectively."""
    longest = {spec.start: 0}
    for s in spec.order():
        for e in spec.edges.values():
            if e.src == s and s in longest:
                width = sum(len(spec.inputs[n]) for n in _user_atoms(e))
                longest[e.dst] = max(longest.get(e.dst, 0), longest[s] + width)
    return k + max(longest.get(f, 0) for f in spec.finals)


def patterns(log: DataFrame, cons: list) -> DataFrame:
    """(exec_id, pattern): path and inputs with fresh values renamed in order of first occurrence.

    cons are the values that must keep their names; two executions are alike if and only if patterns are equal.
    """
    given = log.select("exec_id", "step", "edge_id", F.posexplode_outer(F.map_entries("user_input")).alias("i", "entry")).withColumn("value", F.col("entry.value"))
    fixed = F.col("value").isin(*map(str, cons)) if cons else F.lit(False)
    first = F.min(F.struct("step", "i")).over(Window.partitionBy("exec_id", "value"))
    fresh = F.when(F.col("value").isNotNull() & ~fixed, first)
    named = given.withColumn("first", fresh).withColumn("k", F.dense_rank().over(Window.partitionBy("exec_id").orderBy(F.col("first").asc_nulls_last())))
    shown = F.when(F.col("value").isNull(), "").when(fixed, F.col("value")).otherwise(F.concat(F.lit("?"), F.col("k").cast("string")))
    part = F.struct("step", "i", F.concat("edge_id", F.lit("("), shown, F.lit(")")).alias("s"))
    return named.groupBy("exec_id").agg(F.array_join(F.transform(F.array_sort(F.collect_list(part)), lambda x: x["s"]), " ").alias("pattern"))


def equivalence_classes(log: DataFrame, cons: list) -> DataFrame:
    """(pattern, n, first): classes of executions that differ only in fresh values."""
    return patterns(log, cons).groupBy("pattern").agg(F.count("*").alias("n"), F.min("exec_id").alias("first"))


def isomorphic(log: DataFrame, a: int, b: int, cons: list) -> bool:
    return patterns(log.where(F.col("exec_id").isin(a, b)), cons).select("pattern").distinct().count() == 1


def lift(path: tuple[str, ...], inputs: dict[str, dict], names: dict) -> list[tuple[str, dict | None]]:
    """A found path with its inputs, stubs replaced by names (or fresh values)."""
    return [(e.split("#")[0], {c: names.get(v, v) for c, v in inputs[e].items()} if e in inputs else None) for e in path]
