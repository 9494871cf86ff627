"""Boolean circuits as a table, shared by content.

A literal is a sign and an id: `+p:0:2`, `-#3f...`.  Ids of inputs are their tokens; ids of gates are `#` and the
hash of kind and children, so equal sub-circuits made in different tasks are one gate.  `T` and `F` are constants.
gates: id, kind (and / or), children (literals), level (inputs are 0), step.
"""

from __future__ import annotations

from dataclasses import dataclass
from functools import reduce

import numpy as np
import pyarrow as pa
import pyarrow.compute as pc
from pyspark.sql import Column, DataFrame, SparkSession
from pyspark.sql import functions as F

GATES = "id string, kind string, children array<string>, level int, step int"
IN = "array<struct<lit:string,level:int>>"


MADE = "array<struct<id:string,kind:string,children:array<string>,level:int>>"


def flipped(lit: str) -> str:
    """SQL of the negated literal."""
    return f"(CASE {lit} WHEN 'T' THEN 'F' WHEN 'F' THEN 'T' ELSE concat(if(startswith({lit}, '+'), '-', '+'), substring({lit}, 2)) END)"


def literal(lit: str, level: str | int = 0) -> str:
    """SQL of a gate's input."""
    return f"named_struct('lit', {lit}, 'level', CAST({level} AS INT))"


def as_input(n: str, negated: bool = False) -> str:
    """SQL of a node as the input of another."""
    return literal(flipped(f"{n}.lit") if negated else f"{n}.lit", f"{n}.level")


def node(kind: str, inputs: str) -> Column:
    """One gate over an array of (lit, level), given as SQL: (lit, level, made); simplified.

    Constants vanish or decide, duplicates are dropped, a single child is taken as it is, and a child beside its
    own negation decides.  `made` holds the gate, unless there was no need of one.  Names are bound by lambdas over
    one element, so that each part of the expression stands once.
    """
    absorbing, neutral = ("F", "T") if kind == "and" else ("T", "F")
    flat = lambda lit, level: f"named_struct('lit', {lit}, 'level', CAST({level} AS INT), 'made', CAST(array() AS {MADE}))"
    level = "CAST(coalesce(array_max(transform(i, x -> x.level)), 0) + 1 AS INT)"
    gate = f"named_struct('lit', concat('+', d), 'level', {level}, 'made', array(named_struct('id', d, 'kind', '{kind}', 'children', r, 'level', {level})))"
    opposed = "exists(r, x -> startswith(x, '-') AND array_contains(r, concat('+', substring(x, 2))))"
    chosen = f"""CASE WHEN exists(i, x -> x.lit = '{absorbing}') OR {opposed} THEN {flat(f"'{absorbing}'", 0)}
        WHEN size(r) = 0 THEN {flat(f"'{neutral}'", 0)}
        WHEN size(r) = 1 THEN {flat("r[0]", "array_max(transform(filter(i, x -> x.lit = r[0]), x -> x.level))")}
        ELSE transform(array(concat('#', md5(concat('{kind}', array_join(transform(r, x -> concat(length(x), ':', x)), ''))))), d -> {gate})[0] END"""
    rest = f"array_sort(array_distinct(transform(filter(i, x -> x.lit <> '{neutral}'), x -> x.lit)))"
    return F.expr(f"transform(array({inputs}), i -> transform(array({rest}), r -> {chosen})[0])[0]")


def named(lit: str) -> Column:
    """The id in a literal."""
    return F.expr(f"substring({lit}, 2)")


def no_inputs() -> str:
    return f"CAST(array() AS {IN})"


def empty(spark: SparkSession) -> DataFrame:
    return spark.createDataFrame([], GATES)


def merge(gates: DataFrame) -> DataFrame:
    """Each gate once."""
    return gates.groupBy("id").agg(F.first("kind").alias("kind"), F.first("children").alias("children"), F.min("level").alias("level"), F.min("step").alias("step"))


def wires(gates: DataFrame) -> DataFrame:
    """(parent, child, negated)."""
    child = F.explode("children")
    return gates.select(F.col("id").alias("parent"), child.alias("c")).select("parent", named("c").alias("child"), (F.substring("c", 1, 1) == "-").alias("negated"))


def statistics(gates: DataFrame) -> DataFrame:
    """One row: gates by kind, inputs, wires, negated wires, depth, largest fan-in."""
    w = wires(gates)
    own = gates.agg(
        F.count_if(F.col("kind") == "and").alias("n_and"), F.count_if(F.col("kind") == "or").alias("n_or"), F.coalesce(F.max("level"), F.lit(0)).alias("depth"),
        F.coalesce(F.max(F.size("children")), F.lit(0)).alias("max_fan_in"),
    )
    links = w.agg(F.count("*").alias("n_wires"), F.count_if("negated").alias("n_negated"), F.countDistinct(F.when(~F.col("child").startswith("#"), F.col("child"))).alias("n_inputs"))
    return own.crossJoin(links)


def cone(gates: DataFrame, roots: DataFrame, cut) -> DataFrame:
    """(root, gate columns): all gates below each root literal; roots: (root, lit).

    The frontier moves down by one join a round, carrying the root along.
    """
    frontier = roots.select("root", named("lit").alias("id")).where("id like '#%'").distinct()
    found = None
    while True:
        layer = cut(frontier.join(gates, "id"), "cone")
        if layer.isEmpty():
            break
        frontier = layer.select("root", F.explode("children").alias("c")).select("root", named("c").alias("id")).where("id like '#%'").distinct()
        if found is not None:
            frontier = frontier.join(found.select("root", "id"), ["root", "id"], "left_anti")
        found = layer if found is None else found.unionByName(layer)
    return found if found is not None else roots.select("root").limit(0).join(gates.limit(0), how="cross").select("root", *gates.columns)


def _by_level(gates: DataFrame, cut) -> tuple[list[int], DataFrame]:
    """Levels from below, and the wires (id, kind, level, i, c, child), in a folder a level."""
    levels = [r["level"] for r in gates.select("level").distinct().orderBy("level").collect()]
    links = gates.select("id", "kind", "level", F.posexplode("children").alias("i", "c")).withColumn("child", named("c"))
    return levels, cut(links, "links", "level")


def tokens_below(gates: DataFrame, cut) -> DataFrame:
    """(id, token): the tokens in the cone of each gate; a level of the circuit at a time, from below."""
    levels, links = _by_level(gates, cut)
    found: list[DataFrame] = [gates.sparkSession.createDataFrame([], "id string, token string")]
    for level in levels:
        part = links.where(F.col("level") == level)
        known = reduce(DataFrame.union, found).withColumnRenamed("id", "child")
        own = part.where("child not like '#%'").select("id", F.col("child").alias("token"))
        found.append(cut(own.union(part.where("child like '#%'").join(known, "child").select("id", "token")).distinct(), "below"))
    return reduce(DataFrame.union, found)


MOST_NODES = 10_000  # of a formula that is written out


def formulas(gates: DataFrame, cut, most: int = MOST_NODES) -> DataFrame:
    """(id, nodes, formula): the tree that unfolding each gate gives, as text if it has at most `most` nodes, else null; counts end at 10**12."""
    levels, links = _by_level(gates, cut)
    found: list[DataFrame] = [gates.sparkSession.createDataFrame([], "id string, nodes long, formula string")]
    negated = F.col("c").startswith("-")
    for level in levels:
        known = reduce(DataFrame.union, found).withColumnsRenamed({"id": "child", "nodes": "_n", "formula": "_f"})
        part = links.where(F.col("level") == level).join(known, "child", "left")
        sizes = part.groupBy("id").agg(F.least(1 + F.sum(F.coalesce("_n", F.lit(1)) + negated.cast("long")), F.lit(10**12)).alias("nodes"))
        sizes = cut(sizes, "sizes")
        # texts of those only that are short enough, so that no row gathers more
        text = F.concat(F.when(negated, "!").otherwise(""), F.coalesce("_f", "child"))
        short = part.join(sizes.where(F.col("nodes") <= most), "id").groupBy("id", "nodes", "kind").agg(F.array_sort(F.collect_list(F.struct("i", text.alias("t")))).alias("_ts"))
        joined = F.expr("array_join(transform(_ts, x -> x.t), if(kind = 'and', ' & ', ' | '))")
        written = short.select("id", "nodes", F.concat(F.lit("("), joined, F.lit(")")).alias("formula"))
        found.append(cut(written.unionByName(sizes.where(F.col("nodes") > most).withColumn("formula", F.lit(None).cast("string"))), "formulas"))
    return reduce(DataFrame.union, found)


class Compact:
    """A circuit as arrays, for whole circuits of a bounded size: gates in order of their levels, wires in order of their gates."""

    def __init__(self, gates: pa.Table):
        gates = gates.take(pc.sort_indices(gates["level"])).combine_chunks()
        children = gates["children"].combine_chunks()
        self.ids, level = _one(gates["id"]), gates["level"].to_numpy()
        self.is_and = pc.equal(_one(gates["kind"]), "and").to_numpy(zero_copy_only=False)
        wires, n = children.flatten(), pc.list_value_length(children).to_numpy(zero_copy_only=False).astype(np.int64)
        self.negated = pc.equal(pc.utf8_slice_codeunits(wires, 0, 1), "-").to_numpy(zero_copy_only=False)
        names = _one(pc.utf8_slice_codeunits(wires, 1))
        at = pc.index_in(names, self.ids)
        self.tokens = pc.unique(names.filter(pc.is_null(at)))
        child = at.fill_null(-1).to_numpy().astype(np.int64)
        self.child = np.where(child >= 0, child, len(self.ids) + pc.index_in(names, self.tokens).fill_null(0).to_numpy())
        self.first = np.concatenate(([0], np.cumsum(n)))
        self.levels = np.concatenate((np.flatnonzero(np.diff(level, prepend=-1)), [len(level)])) if len(level) else np.zeros(1, np.int64)

    @staticmethod
    def of(gates: DataFrame) -> "Compact":
        return Compact(gates.select("id", "kind", "level", "children").toArrow())

    def evaluate_both(self, tokens, can: np.ndarray, must: np.ndarray) -> tuple[np.ndarray, np.ndarray]:
        """Bits of all gates.  Of the tokens listed, `can` are the bits that may be true and `must` those that are; other tokens can, but need not."""
        n = len(self.ids)
        hi, lo = np.full(n + len(self.tokens), -1, np.int64), np.zeros(n + len(self.tokens), np.int64)
        self._set(hi, tokens, can)
        self._set(lo, tokens, must)
        self._run(hi, lo)
        return hi[:n], lo[:n]

    def evaluate(self, tokens, bits: np.ndarray) -> np.ndarray:
        """Bits of all gates; tokens that aren't listed are true."""
        values = np.full(len(self.ids) + len(self.tokens), -1, np.int64)
        self._set(values, tokens, bits)
        self._run(values, values)
        return values[: len(self.ids)]

    def _set(self, values: np.ndarray, tokens, bits: np.ndarray) -> None:
        at = pc.index_in(_one(tokens), self.tokens).fill_null(-1).to_numpy(zero_copy_only=False)
        values[len(self.ids) + at[at >= 0]] = bits[at >= 0]

    def _run(self, hi: np.ndarray, lo: np.ndarray) -> None:
        for a, b in zip(self.levels, self.levels[1:]):
            wires = slice(self.first[a], self.first[b])
            child, negated, starts = self.child[wires], self.negated[wires], self.first[a:b] - self.first[a]
            new = []
            for own, other in ((hi, lo), (lo, hi))[: 1 + (hi is not lo)]:
                v = np.where(negated, ~other[child], own[child])
                new.append(np.where(self.is_and[a:b], np.bitwise_and.reduceat(v, starts), np.bitwise_or.reduceat(v, starts)))
            for values, v in zip((hi, lo), new):
                values[a:b] = v


def _one(column) -> pa.Array:
    out = column.combine_chunks() if isinstance(column, pa.ChunkedArray) else column
    out = out.chunk(0) if isinstance(out, pa.ChunkedArray) else out
    return out.cast(pa.large_string())


@dataclass
class Local:
    """A circuit in memory: a chosen cone, of at most `most` gates."""

    gates: dict[str, tuple[str, tuple[str, ...]]]
    order: list[str]
    place: dict[str, int] | None = None

    @staticmethod
    def of(rows) -> "Local":
        rows = sorted(({r["id"]: r for r in rows}).values(), key=lambda r: (r["level"], r["id"]))
        return Local({r["id"]: (r["kind"], tuple(r["children"])) for r in rows}, [r["id"] for r in rows])

    @staticmethod
    def load(gates: DataFrame, most: int = 500_000) -> "Local":
        rows = gates.limit(most + 1).collect()
        if len(rows) > most:
            raise MemoryError(f"more than {most} gates: evaluate on Spark, or take a cone")
        return Local.of(rows)

    def below(self, *lits: str) -> "Local":
        """The cone of literals; what it costs follows the cone's size, not the circuit's."""
        if self.place is None:
            self.place = {id: i for i, id in enumerate(self.order)}
        seen, stack = set(), [x[1:] for x in lits]
        while stack:
            if (id := stack.pop()) in self.gates and id not in seen:
                seen.add(id)
                stack += [c[1:] for c in self.gates[id][1]]
        return Local({i: self.gates[i] for i in seen}, sorted(seen, key=self.place.__getitem__))

    def tokens(self, lit: str | None = None) -> list[str]:
        part = self if lit is None else self.below(lit)
        out = {c[1:] for _, children in part.gates.values() for c in children if not c[1:].startswith("#")}
        if lit is not None and lit not in "TF" and not lit[1:].startswith("#"):
            out.add(lit[1:])
        return sorted(out)

    def evaluate(self, lit: str, value, ones: int = 1) -> int:
        """value(token) -> bits; `ones` has a bit for each scenario.  Returns the literal's bits."""
        bits: dict[str, int] = {}

        def of(x: str) -> int:
            if x in "TF":
                return ones if x == "T" else 0
            v = bits[x[1:]] if x[1:].startswith("#") else value(x[1:])
            return v if x[0] == "+" else ones & ~v

        for id in self.order:
            kind, children = self.gates[id]
            v = ones if kind == "and" else 0
            for c in children:
                v = v & of(c) if kind == "and" else v | of(c)
            bits[id] = v
        return of(lit)

    def formula_size(self, lit: str) -> int:
        """Nodes of the tree that unfolding would give; without building it."""
        sizes: dict[str, int] = {}
        for id in self.order:
            sizes[id] = 1 + sum(sizes.get(c[1:], 1) + (c[0] == "-") for c in self.gates[id][1])
        return sizes.get(lit[1:], 1) + (lit[0] == "-")

    def unfold(self, lit: str, most: int = 10_000) -> str:
        """The tree as text, if it has at most `most` nodes."""
        if lit in "TF":
            return {"T": "true", "F": "false"}[lit]
        if self.formula_size(lit) > most:
            raise MemoryError(f"the formula has {self.formula_size(lit)} nodes")

        def text(x: str) -> str:
            out = x[1:]
            if out in self.gates:
                kind, children = self.gates[out]
                out = "(" + (" & " if kind == "and" else " | ").join(map(text, children)) + ")"
            return out if x[0] == "+" else f"!{out}"

        return text(lit)

    def dot(self, lit: str) -> str:
        part, lines = self.below(lit), ["digraph circuit {"]
        for id in part.order:
            kind, children = part.gates[id]
            lines.append(f'  "{id}" [label="{kind}"];')
            lines += [f'  "{id}" -> "{c[1:]}"{" [style=dashed]" if c[0] == "-" else ""};' for c in children]
        return "\n".join([*lines, "}"])

    def simplified(self, lit: str, known: dict[str, bool]) -> tuple["Local", str]:
        """Under a partial valuation: constants folded, dead gates gone."""
        new: dict[str, str] = {}
        out: dict[str, tuple[str, tuple[str, ...]]] = {}
        flip = lambda x: {"T": "F", "F": "T"}.get(x) or ("-" if x[0] == "+" else "+") + x[1:]

        def of(x: str) -> str:
            if x in "TF":
                return x
            base = new[x[1:]] if x[1:] in self.gates else ("T" if known[x[1:]] else "F") if x[1:] in known else "+" + x[1:]
            return base if x[0] == "+" else flip(base)

        for id in self.below(lit).order:
            kind, children = self.gates[id]
            stop, drop = ("F", "T") if kind == "and" else ("T", "F")
            rest = sorted({c for c in map(of, children) if c != drop})
            if stop in rest or any(flip(c) in rest for c in rest):
                new[id] = stop
            elif len(rest) < 2:
                new[id] = rest[0] if rest else drop
            else:
                new[id] = f"+{id}"
                out[id] = (kind, tuple(rest))
        whole = Local(out, [i for i in self.order if i in out])
        return whole.below(of(lit)), of(lit)

