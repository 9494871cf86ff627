"""Processes as data: rules, guards, edges, specifications and execution logs.

A rule is written as text, `+Basket(x) <- Offers(x, _), ?pick(x)`: `+` inserts, `-` deletes and `~` modifies
(`~Purchase(x, p => x, q) <- ...`, old tuple before the arrow, new one after it).  Names are variables, quoted texts
and numbers are constants, `_` is any value, `?name(...)` is the user's input tuple, and `[sql condition]` filters
bindings.  A guard combines conjunctive queries in braces with `and`, `or`, `not` and parentheses.
"""

from __future__ import annotations

import re
from dataclasses import dataclass, field
from functools import lru_cache

from pyspark.sql import DataFrame, Window
from pyspark.sql import functions as F


@dataclass(frozen=True)
class Var:
    name: str


@dataclass(frozen=True)
class Const:
    value: object

    def sql(self) -> str:
        return "'" + str(self.value).replace("'", "''") + "'" if isinstance(self.value, str) else str(self.value)


Term = Var | Const


@dataclass(frozen=True)
class Atom:
    rel: str
    terms: tuple[Term, ...]
    user: bool = False


@dataclass(frozen=True)
class Body:
    atoms: tuple[Atom, ...]
    conditions: tuple[str, ...] = ()

    def variables(self) -> set[str]:
        return {t.name for a in self.atoms for t in a.terms if isinstance(t, Var) and not t.name.startswith("_")}


@dataclass(frozen=True)
class Rule:
    """kind: '+', '-' or '~'.  head is the inserted, deleted or old tuple; new is the new tuple of a modification."""

    kind: str
    rel: str
    head: tuple[Term, ...]
    body: Body
    new: tuple[Term, ...] | None = None

    def heads(self) -> tuple[tuple[Term, ...], ...]:
        return (self.head,) if self.new is None else (self.head, self.new)


@dataclass(frozen=True)
class Guard:
    """op: 'true', 'cq', 'and', 'or' or 'not'."""

    op: str = "true"
    body: Body | None = None
    parts: tuple["Guard", ...] = ()

    def bodies(self) -> list[Body]:
        return [self.body] if self.op == "cq" else [b for p in self.parts for b in p.bodies()]


class RuleError(ValueError):
    """A rule, guard or specification that can't mean anything."""


_TOKEN = re.compile(r"\s*(?:(<-|=>|[(){},~+\-?])|\[([^\]]*)\]|'((?:[^']|'')*)'|(-?\d+(?:\.\d+)?)|([A-Za-z_]\w*))")


def _tokens(text: str) -> list[tuple[str, str]]:
    out, at = [], 0
    text = text.rstrip()
    while at < len(text):
        m = _TOKEN.match(text, at)
        if not m:
            raise RuleError(f"can't read {text[at:]!r}")
        kind = ("mark", "condition", "text", "number", "name")[m.lastindex - 1]
        out.append((kind, m[m.lastindex]))
        at = m.end()
    return out


class _Reader:
    def __init__(self, text: str):
        self.text, self.tokens, self.at, self.fresh = text, _tokens(text), 0, 0

    def peek(self) -> tuple[str, str]:
        return self.tokens[self.at] if self.at < len(self.tokens) else ("end", "")

    def take(self, value: str | None = None) -> tuple[str, str]:
        found = self.peek()
        if found[0] == "end" or (value is not None and found[1] != value):
            raise RuleError(f"{value or 'more'} expected in {self.text!r} at {found[1]!r}")
        self.at += 1
        return found

    def terms(self) -> list[Term]:
        out: list[Term] = []
        while True:
            kind, value = self.take()
            if kind == "text":
                out.append(Const(value.replace("''", "'")))
            elif kind == "number":
                out.append(Const(float(value) if "." in value else int(value)))
            elif kind == "name" and value == "_":
                self.fresh += 1
                out.append(Var(f"_{self.fresh}"))
            elif kind == "name":
                out.append(Var(value))
            else:
                raise RuleError(f"a term expected in {self.text!r} at {value!r}")
            if self.peek()[1] != "," or self.peek()[0] != "mark":
                return out
            self.take(",")

    def body(self, ends: tuple[str, ...] = ()) -> Body:
        atoms, conditions = [], []
        while True:
            kind, value = self.take()
            if kind == "condition":
                conditions.append(value)
            else:
                user = value == "?"
                name = self.take()[1] if user else value
                self.take("(")
                atoms.append(Atom(name, tuple(self.terms()), user))
                self.take(")")
            if self.peek() != ("mark", ","):
                return Body(tuple(atoms), tuple(conditions))
            self.take(",")


@lru_cache(maxsize=None)
def rule(text: str) -> Rule:
    r = _Reader(text)
    kind = r.take()[1]
    if kind not in "+-~":
        raise RuleError(f"+, - or ~ expected: {text!r}")
    rel = r.take()[1]
    r.take("(")
    head, new = r.terms(), None
    if kind == "~":
        r.take("=>")
        new = tuple(r.terms())
    r.take(")")
    r.take("<-")
    out = Rule(kind, rel, tuple(head), r.body(), new)
    if r.peek()[0] != "end":
        raise RuleError(f"unread rest in {text!r}")
    check_safe(out)
    return out


def check_safe(r: Rule) -> None:
    """Every variable of a head occurs in the body; heads of a modification are as long as each other."""
    known = {t.name for a in r.body.atoms for t in a.terms if isinstance(t, Var)}
    for head in r.heads():
        for t in head:
            if isinstance(t, Var) and t.name not in known:
                raise RuleError(f"{t.name} of the head of {r.rel} isn't in the body")
    if r.new is not None and len(r.new) != len(r.head):
        raise RuleError(f"old and new tuple of {r.rel} differ in length")


def always() -> Guard:
    return Guard()


@lru_cache(maxsize=None)
def guard(text: str) -> Guard:
    r = _Reader(text)

    def one() -> Guard:
        kind, value = r.take()
        if value == "not":
            return Guard("not", parts=(one(),))
        if value == "(":
            out = either()
            r.take(")")
            return out
        if value == "{":
            body = r.body()
            r.take("}")
            return Guard("cq", body)
        if value == "true":
            return Guard()
        raise RuleError(f"a guard expected in {text!r} at {value!r}")

    def chain(op, part):
        parts = [part()]
        while r.peek()[1] == op:
            r.take(op)
            parts.append(part())
        return parts[0] if len(parts) == 1 else Guard(op, parts=tuple(parts))

    def either() -> Guard:
        return chain("or", lambda: chain("and", one))

    out = either()
    if r.peek()[0] != "end":
        raise RuleError(f"unread rest in {text!r}")
    return out


@dataclass(frozen=True)
class Edge:
    """token: names the event in conditions; edges may share one.  hypothetical: off unless a scenario enables it."""

    id: str
    src: str
    dst: str
    rules: tuple[Rule, ...] = ()
    guard: Guard = field(default_factory=Guard)
    token: str = ""
    hypothetical: bool = False


@dataclass(frozen=True)
class Relation:
    """A relation's fixed columns (name -> SQL type).  private: every execution has rows of its own."""

    name: str
    columns: tuple[tuple[str, str], ...]
    private: bool = True

    @property
    def names(self) -> list[str]:
        return [c for c, _ in self.columns]


@dataclass
class ProcessSpec:
    """A state machine over relations.  inputs: name of a user atom -> its columns, as (name, SQL type)."""

    name: str
    relations: dict[str, Relation]
    start: str
    finals: set[str]
    edges: dict[str, Edge] = field(default_factory=dict)
    inputs: dict[str, tuple[tuple[str, str], ...]] = field(default_factory=dict)

    def edge(self, id: str, src: str, dst: str, *rules: str, guard_text: str = "", token: str = "", hypothetical: bool = False) -> "ProcessSpec":
        self.edges[id] = Edge(id, src, dst, tuple(rule(r) for r in rules), guard(guard_text) if guard_text else Guard(), token, hypothetical)
        return self

    def states(self) -> list[str]:
        return sorted({self.start, *self.finals, *(s for e in self.edges.values() for s in (e.src, e.dst))})

    def validate(self) -> "ProcessSpec":
        for e in self.edges.values():
            if any(name.startswith(("#", "t:")) for name in (e.id, e.token)):
                raise RuleError(f"{e.id}: `#` begins the ids of gates, `t:` those of tuples")
            for r in e.rules:
                if r.rel in self.inputs:
                    raise RuleError(f"{e.id} writes the user's input {r.rel}")
                if not self.relations[r.rel].private:
                    raise RuleError(f"{e.id} writes {r.rel}, which executions share")
                for head in r.heads():
                    if len(head) != len(self.relations[r.rel].columns):
                        raise RuleError(f"{e.id}: {r.rel} has {len(self.relations[r.rel].columns)} columns")
            for body in [r.body for r in e.rules] + e.guard.bodies():
                for a in body.atoms:
                    size = len(self.inputs[a.rel]) if a.user else len(self.relations[a.rel].columns)
                    if len(a.terms) != size:
                        raise RuleError(f"{e.id}: {a.rel} has {size} columns")
        return self

    def order(self) -> list[str]:
        """States in topological order; RuleError if there is a cycle."""
        ahead: dict[str, set[str]] = {s: set() for s in self.states()}
        for e in self.edges.values():
            ahead[e.dst].add(e.src)
        out: list[str] = []
        while ahead:
            free = sorted(s for s, p in ahead.items() if not p & set(ahead))
            if not free:
                raise RuleError("the process has a cycle")
            out += free
            for s in free:
                del ahead[s]
        return out

    def is_acyclic(self) -> bool:
        try:
            self.order()
        except RuleError:
            return False
        return True

    def is_grounded(self) -> bool:
        return not any(a.user for e in self.edges.values() for b in [r.body for r in e.rules] + e.guard.bodies() for a in b.atoms)

    def normalize_final(self) -> "ProcessSpec":
        """One final state without ways out: a state of its own behind all finals, if there are several."""
        if len(self.finals) == 1 and not any(e.src in self.finals for e in self.edges.values()):
            return self
        out = ProcessSpec(self.name, self.relations, self.start, {"(end)"}, dict(self.edges), self.inputs)
        for s in sorted(self.finals):
            out.edges[f"end:{s}"] = Edge(f"end:{s}", s, "(end)")
        return out

    def unroll(self, most_steps: int) -> "ProcessSpec":
        """All runs of at most `most_steps` edges as an acyclic process; states are numbered by step."""
        out = ProcessSpec(f"{self.name}*{most_steps}", self.relations, f"{self.start}@0", {f"{f}@{k}" for f in self.finals for k in range(most_steps + 1)}, {}, self.inputs)
        reached = {self.start}
        for k in range(most_steps):
            ahead = set()
            for e in self.edges.values():
                if e.src in reached:
                    ahead.add(e.dst)
                    id = f"{e.id}@{k + 1}"
                    out.edges[id] = Edge(id, f"{e.src}@{k}", f"{e.dst}@{k + 1}", e.rules, e.guard, "", e.hypothetical)
            reached = ahead
        alive = set(out.states())
        out.finals &= alive
        return out.normalize_final()

    def restrict(self, off: set[str]) -> "ProcessSpec":
        """Without some edges, and without what can't be reached any more."""
        edges, reached, grown = {k: e for k, e in self.edges.items() if k not in off}, {self.start}, True
        while grown:
            more = {e.dst for e in edges.values() if e.src in reached} - reached
            reached |= more
            grown = bool(more)
        return ProcessSpec(self.name, self.relations, self.start, self.finals & reached, {k: e for k, e in edges.items() if e.src in reached}, self.inputs)

    def count_paths(self) -> int:
        """How many runs lead from the start to a final state; exact."""
        ways, ahead = {self.start: 1}, {}
        for e in self.edges.values():
            ahead.setdefault(e.src, []).append(e.dst)
        for s in self.order():
            for dst in ahead.get(s, ()):
                ways[dst] = ways.get(dst, 0) + ways.get(s, 0)
        return sum(ways.get(f, 0) for f in self.finals)

    def paths(self) -> list[tuple[str, ...]]:
        """All of them, as edge ids (small processes only)."""
        out, open_ = [], [((), self.start)]
        by_src: dict[str, list[Edge]] = {}
        for e in self.edges.values():
            by_src.setdefault(e.src, []).append(e)
        while open_:
            path, s = open_.pop()
            if s in self.finals:
                out.append(path)
            open_ += [((*path, e.id), e.dst) for e in by_src.get(s, ())]
        return sorted(out)


def edges_frame(spark, spec: ProcessSpec) -> DataFrame:
    return spark.createDataFrame([(e.id, e.src, e.dst, e.token or e.id) for e in spec.edges.values()], "edge_id string, src string, dst string, token string")


def check_paths(log: DataFrame, spec: ProcessSpec) -> DataFrame:
    """(exec_id, valid): does the log of an execution lead from the start to a final state?"""
    order = Window.partitionBy("exec_id").orderBy("step")
    steps = log.join(F.broadcast(edges_frame(log.sparkSession, spec).drop("token")), "edge_id", "left")
    marked = steps.withColumn("before", F.lag("dst").over(order)).withColumn("last", F.lead("edge_id").over(order).isNull()).withColumn("first", F.col("before").isNull() & (F.row_number().over(order) == 1))
    ok = F.coalesce(F.when(F.col("first"), F.col("src") == spec.start).otherwise(F.col("src") == F.col("before")), F.lit(False)) & (
        ~F.col("last") | F.coalesce(F.col("dst").isin(*spec.finals), F.lit(False))
    )
    return marked.groupBy("exec_id").agg(F.bool_and(ok).alias("valid"))


def subsequence(log: DataFrame, keep: DataFrame) -> DataFrame:
    """The steps of the log that keep (exec_id, step) lists."""
    return log.join(keep.select("exec_id", "step").distinct(), ["exec_id", "step"], "left_semi")
