"""Why is a tuple there?  Small sets of events that explain it.

A set of events is sufficient if the tuple is derived when only they happen, and stable if it stays so whatever
other events of the run happen besides.  Explanations work on the tuple's cone, which is taken out of the circuit
first; the rest of the run never matters.  Tuple tokens are true.
"""

from __future__ import annotations

import random

import pandas as pd
from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from appprov.functions.sat import Encoder, Solver
from appprov.functions.storage import cut
from appprov.operators import circuit
from appprov.operators.circuit import Local
from appprov.operators.tracker import TrackedRun, shared_circuit, tokens_of


class Cone:
    """One tuple's condition, in memory.  events: the run's event tokens in order; off: those false by default."""

    def __init__(self, local: Local, lit: str, events: list[str], off: frozenset[str] = frozenset()):
        self.local, self.lit = local.below(lit), lit
        known = set(self.local.tokens(lit))
        self.events = [e for e in events if e in known and e not in off]  # others can't matter
        self.all_events, self.off = set(events), off

    def holds(self, kept: set[str]) -> bool:
        return bool(self.local.evaluate(self.lit, lambda t: int(t in kept if t in self.all_events else t not in self.off)))

    def is_sufficient(self, kept) -> bool:
        return self.holds(set(kept))

    def is_stable(self, kept, mode: str = "exact", samples: int = 1000, seed: int = 0) -> bool:
        """Does the tuple stay whatever other events happen?  exact: by SAT; exhaustive: all subsets, 64 bits and
        more at once; sampled: random subsets only, so that True means no counter-example was met."""
        kept = set(kept)
        free = [e for e in self.events if e not in kept]
        if mode == "exact":
            enc = Encoder()
            enc.circuit(self.local)
            goal = enc.lit(self.lit)
            for t in self.local.tokens(self.lit):
                if t in self.off or t in kept or t not in self.all_events:
                    enc.clauses.append([enc.var(t) * (-1 if t in self.off and t not in kept else 1)])
            enc.clauses.append([-goal])
            return not Solver(enc.clauses, len(enc.number)).solve().satisfiable
        if mode == "exhaustive":
            assert len(free) <= 20, "too many free events"
            n = 1 << len(free)
            ones = (1 << n) - 1
            columns = {}
            for i, e in enumerate(free):  # bit b of column i: is event i in subset b
                block = ((1 << (1 << i)) - 1) << (1 << i)
                width, whole = 2 << i, block
                while width < n:
                    whole |= whole << width
                    width *= 2
                columns[e] = whole & ones
            return self.local.evaluate(self.lit, lambda t: columns.get(t, ones if t in kept or (t not in self.all_events and t not in self.off) else 0), ones) == ones
        r = random.Random(seed)
        return all(self.holds(kept | {e for e in free if r.random() < 0.5}) for _ in range(samples)) and self.holds(kept)

    def is_necessary(self, kept, event: str) -> bool:
        return not self.is_stable(set(kept) - {event})

    def is_minimal(self, kept) -> bool:
        return self.is_stable(kept) and all(self.is_necessary(kept, e) for e in kept)

    def backward(self) -> list[str]:
        """From the last event to the first: leave out what the tuple can do without, earlier events kept."""
        kept = set(self.events)
        for e in reversed(self.events):
            if self.holds(kept - {e}):
                kept.discard(e)
        return [e for e in self.events if e in kept]

    def stable(self) -> list[str]:
        """The same order, but an event goes only if the rest is stable: the result is stable and minimal."""
        kept = set(self.events)
        for e in reversed(self.events):
            if self.is_stable(kept - {e}):
                kept.discard(e)
        return [e for e in self.events if e in kept]

    def backward_by_lanes(self, width: int = 6) -> list[str]:
        """The backward pass with all outcomes of `width` decisions evaluated at once (a bit for each)."""
        kept, order = set(self.events), list(reversed(self.events))
        for at in range(0, len(order), width):
            block = order[at : at + width]
            n = 1 << len(block)
            ones = (1 << n) - 1
            lane = {e: sum(1 << b for b in range(n) if not b >> i & 1) for i, e in enumerate(block)}  # bit b: event i on unless b has i
            bits = self.local.evaluate(self.lit, lambda t: lane[t] if t in lane else ones * int(t in kept if t in self.all_events else t not in self.off), ones)  # noqa: B023
            off = 0
            for i, e in enumerate(block):
                if bits >> (off | 1 << i) & 1:
                    off |= 1 << i
                    kept.discard(e)
        return [e for e in self.events if e in kept]

    def all_minimal(self, limit: int = 4096) -> list[tuple[str, ...]]:
        """All minimal explanations, smallest first.

        What contains a stable set is stable.  So a solver proposes sets that aren't known to be either; a stable one
        is made smaller until it is minimal, and nothing that contains it is proposed again; another one is made
        larger as long as it isn't stable, and nothing inside it is proposed again.
        """
        number = {e: i for i, e in enumerate(self.events, 1)}
        proposals, found = Solver([], len(number)), []
        while (got := proposals.solve()).satisfiable:
            kept = {e for e, i in number.items() if got.model[i]}
            if self.is_stable(kept):
                for e in sorted(kept, key=number.get, reverse=True):
                    if self.is_stable(kept - {e}):
                        kept.discard(e)
                found.append(kept)
                if len(found) > limit:
                    raise MemoryError(f"more than {limit} minimal explanations")
                clause = [-number[e] for e in kept]
            else:
                for e in self.events:
                    if e not in kept and not self.is_stable(kept | {e}):
                        kept.add(e)
                clause = [i for e, i in number.items() if e not in kept]
            if not clause:  # the empty set explains it, or nothing does
                break
            proposals.add(clause)
        return sorted((tuple(e for e in self.events if e in f) for f in found), key=lambda f: (len(f), [number[e] for e in f]))

    def full(self) -> list[str]:
        """All tokens of the condition: what full provenance offers as an explanation."""
        return self.local.tokens(self.lit)

    def conciseness(self, kept) -> tuple[int, int, int]:
        """Events explained with, events in the cone, events of the run."""
        return len(kept), len(self.events), len(self.all_events)


def event_order(run: TrackedRun) -> DataFrame:
    """(_x, events): tokens of each execution in order of their steps."""
    return run.log.groupBy(F.col("exec_id").alias("_x")).agg(F.transform(F.array_sort(F.collect_list(F.struct("step", "token"))), lambda x: x["token"]).alias("events"))


def cone_of(run: TrackedRun, name: str, predicate: str) -> Cone:
    """The cone of one tuple, taken out of the circuit on Spark."""
    roots = run.roots(name).where(predicate).limit(2).collect()
    if len(roots) != 1:
        raise LookupError(f"{predicate!r} finds {len(roots) or 'no'} tuples of {name}")
    exec_id = roots[0]["_x"] if "_x" in roots[0].asDict() else 0
    below = circuit.cone(run.gates, run.log.sparkSession.createDataFrame([("r", roots[0]["lit"])], "root string, lit string"), cut)
    steps = run.log.where(F.col("exec_id") == exec_id).orderBy("step").collect()
    off = frozenset(r["token"] for r in steps if r["edge_id"] in run.hypothetical)
    return Cone(Local.load(below.drop("root")), roots[0]["lit"], [r["token"] for r in steps], off)


def explain_many(run: TrackedRun, name: str, predicate: str = "true", method: str = "backward") -> DataFrame:
    """(_x, columns, events): an explanation for every tuple that really is there; tuples are explained in parallel.

    Tuples of one execution with the same condition are explained once.  A small circuit is sent to all tasks; of a
    larger one, the cones of all conditions are found together, level by level, and a task gets them one by one.
    """
    rel = run.spec.relations[name]
    roots = cut(run.roots(name).where(predicate).select("_x", *rel.names, "lit"), "roots")
    asked = roots.select("_x", "lit").distinct()
    off = run.log.where(F.col("edge_id").isin(*run.hypothetical) if run.hypothetical else F.lit(False)).groupBy(F.col("exec_id").alias("_x")).agg(F.collect_set("token").alias("off"))
    rows = asked.join(event_order(run), "_x").join(off, "_x", "left")
    shared = shared_circuit(run)
    if shared is None:
        below = circuit.cone(run.gates, asked.select(F.col("lit").alias("root"), "lit").distinct(), cut)
        cones = below.groupBy(F.col("root").alias("lit")).agg(F.collect_list(F.struct("id", "kind", "children", "level")).alias("gates"))
        rows = rows.join(cones, "lit", "left")

    def explain(batches):
        for pdf in batches:
            out = []
            for r in pdf.itertuples(index=False):
                local = shared.value if shared is not None else Local.of([] if r.gates is None else list(r.gates))
                c = Cone(local, r.lit, list(r.events), frozenset([] if r.off is None else r.off))
                if c.holds(set(c.events)):
                    out.append((r[0], r.lit, getattr(c, method)()))
            yield pd.DataFrame(out, columns=["_x", "lit", "events"])

    columns = ["_x", "lit", "events", "off"] + (["gates"] if shared is None else [])
    found = rows.select(*columns).mapInPandas(explain, "_x long, lit string, events array<string>")
    return roots.join(found, ["_x", "lit"]).select("_x", *rel.names, "events")


def cooccurrence(run: TrackedRun, name: str, first: str, second: str) -> DataFrame:
    """Tuples whose condition depends on tokens like both SQL patterns: where two parts of a run met."""
    has = lambda p: F.exists("tokens", lambda t: t.like(p))
    rel = run.spec.relations[name]
    return tokens_of(run, name).where(has(first) & has(second)).select("_x", *rel.names)
