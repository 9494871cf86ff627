"""How to reach a result: one circuit over all runs of an acyclic process.

The databases of all states are built in topological order, a layer of edges at a time, in one plan: a row carries
its state like a run's row its execution.  At a state, a tuple's condition is the OR over incoming edges of (edge
and the condition behind the edge); a branch not taken contributes nothing.  A goal's circuit and the constraint
that the chosen edges form one path go to a SAT solver; the path found is run again to verify it.
"""

from __future__ import annotations

from dataclasses import dataclass, field
from functools import reduce

from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F

from appprov.functions.sat import Encoder, Solver
from appprov.functions.storage import cut
from appprov.operators import circuit, replay
from appprov.operators.algebra import EXEC, token_of
from appprov.operators.circuit import Local, literal, node
from appprov.operators.tracker import MOST_SHARED, State, annotate, apply_event, make_log, or_groups
from appprov.plans.model import Edge, ProcessSpec, RuleError


@dataclass(frozen=True)
class Goal:
    """op 'tuple' (a relation and its values), 'exact' (a relation and all its tuples), 'and', 'or', 'not'."""

    op: str
    rel: str = ""
    values: tuple = ()
    parts: tuple["Goal", ...] = ()

    @staticmethod
    def contains(rel: str, *values) -> "Goal":
        return Goal("tuple", rel, values)

    def __and__(self, other: "Goal") -> "Goal":
        return Goal("and", parts=(self, other))

    def __or__(self, other: "Goal") -> "Goal":
        return Goal("or", parts=(self, other))

    def __invert__(self) -> "Goal":
        return Goal("not", parts=(self,))

    @staticmethod
    def exactly(rel: str, tuples) -> "Goal":
        """The relation holds these tuples and no other."""
        return Goal("exact", rel, tuple(sorted(set(map(tuple, tuples)))))

    def tuples(self) -> set[tuple]:
        return {(self.rel, self.values)} if self.op == "tuple" else {t for p in self.parts for t in p.tuples()}

    def exact(self) -> set[tuple]:
        return {(self.rel, self.values)} if self.op == "exact" else {t for p in self.parts for t in p.exact()}

    def holds(self, has, only) -> bool:
        """has(rel, values) and only(rel, tuples) say what a result holds."""
        if self.op in ("tuple", "exact"):
            return (has if self.op == "tuple" else only)(self.rel, self.values)
        got = [p.holds(has, only) for p in self.parts]
        return not got[0] if self.op == "not" else all(got) if self.op == "and" else any(got)


def path_clauses(spec: ProcessSpec, var, kind: str = "flow", fresh=None) -> list[list[int]]:
    """Chosen edges form one path from the start to the final state.

    pairwise: of two chosen edges one is reachable from the other, every chosen edge but the first has a chosen
    one before it, and one enters the final state.  flow: one edge leaves the start; at inner states as many leave
    as enter, one at most.
    """
    (final,) = spec.finals
    edges = list(spec.edges.values())
    x = {e.id: var(e.id) for e in edges}
    out, into = {}, {}
    for e in edges:
        out.setdefault(e.src, []).append(x[e.id])
        into.setdefault(e.dst, []).append(x[e.id])
    clauses: list[list[int]] = []
    if spec.start == final:
        return [[-v] for v in x.values()]
    clauses += [out.get(spec.start, []), into.get(final, [])]
    if kind == "pairwise":
        order = {s: i for i, s in enumerate(spec.order())}
        ahead: dict[str, int] = {}
        for s in reversed(spec.order()):
            ahead[s] = 1 << order[s]
            for e in edges:
                if e.src == s:
                    ahead[s] |= ahead[e.dst]
        for i, a in enumerate(edges):
            for b in edges[:i]:
                if not (ahead[a.dst] >> order[b.src] & 1 or ahead[b.dst] >> order[a.src] & 1):
                    clauses.append([-x[a.id], -x[b.id]])
            if a.src != spec.start:
                clauses.append([-x[a.id], *into.get(a.src, [])])
        return clauses

    def at_most_one(vs: list[int]) -> None:
        if len(vs) <= 5:
            clauses.extend([-a, -b] for i, a in enumerate(vs) for b in vs[:i])
            return
        before = None
        for k, v in enumerate(vs):  # sequential counter
            if before is not None:
                clauses.append([-before, -v])
            if k < len(vs) - 1:
                s = fresh()
                clauses.append([-v, s])
                if before is not None:
                    clauses.append([-before, s])
                before = s

    for s in spec.states():
        if s != final:
            at_most_one(out.get(s, []))
        if s != spec.start:
            at_most_one(into.get(s, []))
        if s not in (spec.start, final):
            clauses += [[-v, *out.get(s, [])] for v in into.get(s, [])] + [[-v, *into.get(s, [])] for v in out.get(s, [])]
    # nothing comes back to the start or leaves the final state
    clauses += [[-v] for v in into.get(spec.start, []) + out.get(final, [])]
    return clauses


@dataclass
class StateCircuit:
    """What is built once: conditions of all tuples at the final state.  Goals are answered from it."""

    spec: ProcessSpec
    relations: dict[str, DataFrame]  # at the final state: columns and lit
    gates: DataFrame
    db: dict[str, DataFrame]
    inputs: dict[str, dict] = field(default_factory=dict)  # of grounded edges
    small: bool | None = None  # may the whole circuit be held in memory
    whole: Local | None = None  # it, if so and once asked for

    def cone(self, wanted: set[str]) -> Local:
        """The cone of literals: of a small circuit from memory, where it stays for further goals, else taken out on Spark."""
        if self.small is None:
            self.small = self.gates.count() <= MOST_SHARED
            self.whole = Local.load(self.gates, MOST_SHARED) if self.small else None
        if self.whole is not None:
            return self.whole.below(*wanted)
        roots = self.gates.sparkSession.createDataFrame([("goal", x) for x in wanted], "root string, lit string")
        return Local.load(circuit.cone(self.gates, roots, cut).drop("root").distinct())

    def save(self, path: str) -> None:
        self.gates.write.parquet(f"{path}/gates")
        for name, df in self.relations.items():
            df.write.parquet(f"{path}/final-{name}")

    @staticmethod
    def load(spark: SparkSession, path: str, spec: ProcessSpec, db, inputs=None) -> "StateCircuit":
        names = {n: spark.read.parquet(f"{path}/final-{n}") for n, r in spec.relations.items() if r.private}
        return StateCircuit(spec, names, spark.read.parquet(f"{path}/gates"), db, inputs or {})

    def literals(self, tuples: set[tuple]) -> dict[tuple, str]:
        out = {t: "F" for t in tuples}
        for rel, values in tuples:
            columns = self.spec.relations[rel].columns
            match = reduce(lambda a, b: a & b, (F.col(c) == F.lit(v).cast(k) for (c, k), v in zip(columns, values)))
            if rows := self.relations[rel].where(match).select("lit").collect():
                out[rel, values] = rows[0]["lit"]
        return out

    def _listed(self, rel: str, tuples: tuple) -> DataFrame:
        return self.gates.sparkSession.createDataFrame(list(tuples), ", ".join(f"{c} {t}" for c, t in self.spec.relations[rel].columns))

    def exact_literals(self, rel: str, tuples: tuple) -> tuple[set[str], set[str]]:
        """Conditions of the tuples, and of all others that the relation may hold; tuples of one condition count once."""
        names, roots, most = self.spec.relations[rel].names, self.relations[rel], 100_000
        wanted = roots.join(F.broadcast(self._listed(rel, tuples)), names, "left_semi")
        others = roots.join(F.broadcast(self._listed(rel, tuples)), names, "left_anti").select("lit").distinct().limit(most + 1).collect()
        if len(others) > most:
            raise MemoryError(f"{rel}: more than {most} different conditions")
        want = {r["lit"] for r in wanted.select("lit").distinct().collect()}
        return want if wanted.count() == len(tuples) else want | {"F"}, {r["lit"] for r in others}

    def exactly(self, rel: str, tuples: list[tuple]) -> Goal:
        """The relation holds these tuples and no other of those it could hold."""
        return Goal.exactly(rel, tuples)

    def encoded(self, goal: Goal, kind: str = "flow") -> Encoder:
        lits = self.literals(goal.tuples())
        exact = {t: self.exact_literals(*t) for t in goal.exact()}
        wanted = set(lits.values()).union(*(part for both in exact.values() for part in both))
        enc = Encoder()
        enc.circuit(self.cone(wanted))

        def of(g: Goal) -> int:
            if g.op == "tuple":
                return enc.lit(lits[g.rel, g.values])
            if g.op == "exact":
                ins = [enc.lit(x) for x in sorted(exact[g.rel, g.values][0])] + [-enc.lit(x) for x in sorted(exact[g.rel, g.values][1])]
            else:
                ins = [of(p) for p in g.parts]
            if g.op == "not":
                return -ins[0]
            z, sign = enc.var(f"(goal {len(enc.number)})"), -1 if g.op == "or" else 1
            enc.clauses.extend([-z * sign, i * sign] for i in ins)
            enc.clauses.append([z * sign, *(-i * sign for i in ins)])
            return z

        enc.clauses.append([of(goal)])
        enc.clauses += path_clauses(self.spec, enc.var, kind, lambda: enc.var(f"(count {len(enc.number)})"))
        return enc

    def find_all(self, goal: Goal, limit: int = 1, kind: str = "flow", free_tuples: bool = False) -> list[tuple[str, ...]]:
        """Up to `limit` paths that reach the goal, as edge ids in order; free_tuples: input tuples may be missing."""
        enc = self.encoded(goal, kind)
        if not free_tuples:
            enc.clauses += [[v] for name, v in enc.number.items() if name.startswith("t:")]
        solver, out = Solver(enc.clauses, len(enc.number)), []
        edges = {e.id: enc.var(e.id) for e in self.spec.edges.values()}
        while len(out) < limit:
            got = solver.solve()
            self.last = got
            if not got.satisfiable:
                break
            chosen = {e for e, v in edges.items() if got.model[v]}
            path, at = [], self.spec.start
            while at not in self.spec.finals:
                (step,) = [e for e in chosen if self.spec.edges[e].src == at]
                path.append(step)
                at = self.spec.edges[step].dst
            out.append(tuple(path))
            solver.add([-edges[e] for e in chosen])
        return out

    def find(self, goal: Goal, kind: str = "flow") -> tuple[str, ...] | None:
        found = self.find_all(goal, 1, kind)
        return found[0] if found else None

    def find_shortest(self, goal: Goal, kind: str = "flow") -> tuple[str, ...] | None:
        """A path with as few edges as any that reaches the goal: shorter ones are asked for until there are none."""
        best, enc = None, self.encoded(goal, kind)
        enc.clauses += [[v] for name, v in enc.number.items() if name.startswith("t:")]
        edges = {e: enc.var(e) for e in self.spec.edges}
        # rows of counters: of the first i edges at least j are chosen
        count: dict[tuple[int, int], int] = {}
        most = max(map(len, [self.find(goal, kind) or ()]))
        for i, v in enumerate(edges.values()):
            for j in range(1, min(i + 1, most) + 1):
                z = count[i, j] = enc.var(f"(count {i} {j})")
                if (i - 1, j) in count:
                    enc.clauses.append([-count[i - 1, j], z])
                if j == 1 or (i - 1, j - 1) in count:
                    enc.clauses.append([-v, z] if j == 1 else [-v, -count[i - 1, j - 1], z])
        while most:
            got = Solver([*enc.clauses, *([-count[i, j]] for i, j in count if j > most)], len(enc.number)).solve()
            if not got.satisfiable:
                return best
            best, at = [], self.spec.start
            while at not in self.spec.finals:
                best.append(next(e for e, v in edges.items() if got.model[v] and self.spec.edges[e].src == at))
                at = self.spec.edges[best[-1]].dst
            best, most = tuple(best), len(best) - 1
        return best

    def bind(self, values: dict) -> "StateCircuit":
        """Stubs get concrete values, once a question names them; each a value of its own that the data don't have."""
        if len(set(values.values())) < len(values):
            raise RuleError("two stubs can't be one value")
        def bound(c):
            out = F.col(c)
            for stub, value in values.items():
                out = F.when(F.col(c) == F.lit(stub), F.lit(value)).otherwise(out)
            return out
        kinds = {type(v) for v in values}
        fits = lambda kind: (kind == "string") == (str in kinds)
        relations = {n: df.select(*((bound(c).cast(k) if fits(k) else F.col(c)).alias(c) for c, k in self.spec.relations[n].columns), "lit") for n, df in self.relations.items()}
        return StateCircuit(self.spec, relations, self.gates, self.db, {e: {c: values.get(v, v) for c, v in given.items()} for e, given in self.inputs.items()})

    def possible(self, goal: Goal) -> bool:
        return self.find(goal) is not None

    def log_of(self, path: tuple[str, ...]) -> DataFrame:
        spark = self.gates.sparkSession
        return make_log(spark, self.spec, [(e, self.inputs.get(e)) for e in path])

    def verify(self, path: tuple[str, ...], goal: Goal) -> bool:
        """Run the path on the data and look."""
        result = replay.run(self.spec, self.log_of(path), self.db)

        def has(rel, values):
            columns = self.spec.relations[rel].columns
            return not result[rel].where(reduce(lambda a, b: a & b, (F.col(c) == F.lit(v).cast(k) for (c, k), v in zip(columns, values)))).isEmpty()

        def only(rel, tuples):
            names = self.spec.relations[rel].names
            want = self._listed(rel, tuples)
            got = result[rel].select(*names).distinct()
            return got.exceptAll(want).isEmpty() and want.exceptAll(got).isEmpty()

        return goal.holds(has, only)


def build(spec: ProcessSpec, db: dict[str, DataFrame], inputs: dict[str, dict] | None = None) -> StateCircuit:
    """The circuit over all runs.  inputs: of grounded edges, the user's tuple."""
    spec = spec.normalize_final()
    if not spec.is_grounded() and inputs is None:
        raise RuleError("edges read user input: ground the process first")
    order = spec.order()
    number = {s: i for i, s in enumerate(order)}
    spark = next(iter(db.values())).sparkSession
    written = {r.rel for e in spec.edges.values() for r in e.rules}
    depth = {spec.start: 0}
    for s in order:
        for e in spec.edges.values():
            if e.src == s and s in depth:
                depth[e.dst] = max(depth.get(e.dst, 0), depth[s] + 1)
    base = {}
    for name, rel in spec.relations.items():
        df = db.get(name)
        if df is None:
            df = spark.createDataFrame([], ", ".join(f"{c} {t}" for c, t in rel.columns))
        df = df.select(*(F.col(c).cast(t).alias(c) for c, t in rel.columns)).distinct()
        if name in written:
            own = F.concat(F.lit("+"), token_of(name, rel.names))
            base[name] = df.select("*", own.alias("_g"), F.lit(0).alias("_level"), F.lit(number[spec.start]).cast("long").alias(EXEC))
        else:
            base[name] = annotate(df)
    frames = {n: base[n] for n in written}
    gates: list[DataFrame] = []
    for layer in range(1, max(depth.values(), default=0) + 1):
        edges = [e for e in spec.edges.values() if depth.get(e.dst) == layer and e.src in depth]
        if not edges:
            continue
        alike: dict[tuple, int] = {}  # rules and guard, numbered; a grounded process may have an edge for each tuple of a table
        for e in edges:
            if e.rules:
                alike.setdefault((e.rules, e.guard), len(alike))
        rows = [(i, e.id, number[e.src], number[e.dst], alike.get((e.rules, e.guard)), {a: str(b) for a, b in (inputs or {}).get(e.id, {}).items()}) for i, e in enumerate(edges)]
        at = cut(spark.createDataFrame(rows, "edge long, token string, src long, dst long, alike long, user_input map<string,string>"), "edges")
        state = State(spec, dict(base))
        for n in written:
            df = frames[n]
            state.relations[n] = df.join(F.broadcast(at.select(F.col("src").alias(EXEC), "edge")), EXEC).drop(EXEC).withColumnRenamed("edge", EXEC)
        given = {name: (at.select(F.col("edge").alias(EXEC), *(F.col("user_input").getItem(c).cast(t).alias(c) for c, t in columns)), [c for c, _ in columns]) for name, columns in spec.inputs.items()}
        for (rules, guard), members in alike.items():
            events = at.where(F.col("alike") == members).select(F.col("edge").alias(EXEC), "token")
            apply_event(state, Edge("layer", "", "", rules, guard), events, given, layer)
        gates += state.gates
        enter = at.groupBy("dst").agg(F.count("*").alias("_ways"))
        for n in written:
            rel = spec.relations[n]
            keys = ["dst", *rel.names]
            merged = state.relations[n].join(F.broadcast(at.select(F.col("edge").alias(EXEC), "dst", "token")), EXEC)
            merged = merged.withColumn("_n", node("and", f"array({literal('_g', '_level')}, {literal("concat('+', token)")})"))
            also = {"_c": (F.sum, F.lit(1)), "_lo": (F.min, F.col("_g")), "_hi": (F.max, F.col("_g")), "_l": (F.max, F.col("_level"))}
            grouped = or_groups(merged, keys, also=also).join(F.broadcast(enter), "dst")
            # the same condition behind every way in: the path constraint already says that one is taken
            same = (F.col("_c") == F.col("_ways")) & (F.col("_lo") == F.col("_hi"))
            out = grouped.select(
                *rel.names, F.when(same, F.col("_lo")).otherwise(F.col("_n.lit")).alias("_g"), F.when(same, F.col("_l")).otherwise(F.col("_n.level")).cast("int").alias("_level"),
                F.col("dst").cast("long").alias(EXEC), F.when(~same, F.col("_made")).alias("_made"),
            )
            out = cut(out, f"states-{n}")
            gates.append(out.select(F.explode("_made").alias("m")).select("m.*").withColumn("step", F.lit(layer)))
            needed = [number[s] for s in order if s in depth and any(f.src == s and depth.get(f.dst, 0) > layer for f in spec.edges.values())] + [number[f] for f in spec.finals]
            frames[n] = frames[n].where(F.col(EXEC).isin(needed)).unionByName(out.drop("_made"))
    whole = cut(circuit.merge(reduce(DataFrame.unionByName, gates)) if gates else circuit.empty(spark), "gates")
    (final,) = spec.finals
    at_end = {n: cut(frames[n].where(F.col(EXEC) == number[final]).select(*spec.relations[n].names, F.col("_g").alias("lit")), f"final-{n}") for n in written}
    return StateCircuit(spec, at_end, whole, db, inputs or {})


def run_all_paths(spec: ProcessSpec, db: dict[str, DataFrame], inputs: dict[str, dict] | None = None) -> tuple[list[tuple[str, ...]], dict[str, DataFrame]]:
    """The baseline: every run, re-executed; rows carry the path's number as execution (small processes only)."""
    spec = spec.normalize_final()
    paths = spec.paths()
    spark = next(iter(db.values())).sparkSession
    rows = [(x, k, e, f"p:{x}:{k}", {a: str(b) for a, b in (inputs or {}).get(e, {}).items()}) for x, p in enumerate(paths) for k, e in enumerate(p, 1)]
    log = cut(spark.createDataFrame(rows, "exec_id long, step int, edge_id string, token string, user_input map<string,string>"), "paths")
    return paths, replay.run(spec, log, db)


