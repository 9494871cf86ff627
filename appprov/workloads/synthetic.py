"""Small processes with known answers."""

from __future__ import annotations

from pyspark.sql import SparkSession

from appprov.operators.tracker import make_log
from appprov.plans.model import ProcessSpec, Relation

FACT = (("a", "string"),)


def one_relation(name: str, path: list[tuple[str, str]], start_facts: list[str], spark: SparkSession):
    """A chain of single-rule events over R(a): (rule, guard) pairs."""
    spec = ProcessSpec(name, {"R": Relation("R", FACT)}, "s0", {f"s{len(path)}"})
    for k, (rule, guard) in enumerate(path, 1):
        spec.edge(f"e{k}", f"s{k - 1}", f"s{k}", rule, guard_text=guard)
    db = {"R": spark.createDataFrame([(f,) for f in start_facts], "a string")}
    return spec.validate(), make_log(spark, spec, [(f"e{k}", None) for k in range(1, len(path) + 1)]), db


def insert_delete_insert(spark: SparkSession, follow: bool = False):
    """A fact comes, goes and comes again; with follow, a fourth event inserts another fact only if it is there."""
    path = [("+R('x') <- R('seed')", ""), ("-R('x') <- R('x')", ""), ("+R('x') <- R('seed')", "")]
    if follow:
        path.append(("+R('y') <- R('seed')", "{R('x')}"))
    return one_relation("again", path, ["seed"], spark)


def unstable(spark: SparkSession):
    """The backward pass keeps one event only, but with another one beside it the fact is lost."""
    return one_relation("unstable", [("-R('c') <- R('c')", ""), ("+R('a') <- R('s')", ""), ("-R('a') <- R('c')", "")], ["c", "s"], spark)


def chain(spark: SparkSession, n: int, executions: int = 1):
    """Level i + 1 is filled from level i by two ways for each fact: formulas double, circuits don't.

    Several executions take the same steps under the same tokens: all that they derive is alike.
    """
    relations = {f"L{i}": Relation(f"L{i}", FACT, private=i > 0) for i in range(n + 1)}
    relations["Link"] = Relation("Link", (("a", "string"), ("b", "string")), private=False)
    spec = ProcessSpec("chain", relations, "s0", {f"s{n}"})
    for i in range(n):
        spec.edge(f"e{i + 1}", f"s{i}", f"s{i + 1}", f"+L{i + 1}(y) <- L{i}(x), Link(x, y)")
    db = {"L0": spark.createDataFrame([("0",), ("1",)], "a string"), "Link": spark.createDataFrame([(a, b) for a in "01" for b in "01"], "a string, b string")}
    log = make_log(spark, spec, [(f"e{i}", None) for i in range(1, n + 1)])
    if executions > 1:
        log = log.drop("exec_id").crossJoin(spark.range(executions).withColumnRenamed("id", "exec_id")).select(*log.columns)
    return spec.validate(), log, db


def independent(spark: SparkSession, n: int):
    """n facts, each inserted by two events, and a goal that needs all: 2**n minimal explanations."""
    spec = ProcessSpec("independent", {"R": Relation("R", FACT)}, "s0", {f"s{2 * n + 1}"})
    for i in range(n):
        for j in (0, 1):
            spec.edge(f"e{2 * i + j + 1}", f"s{2 * i + j}", f"s{2 * i + j + 1}", f"+R('b{i}') <- R('seed')")
    spec.edge(f"e{2 * n + 1}", f"s{2 * n}", f"s{2 * n + 1}", "+R('g') <- " + ", ".join(f"R('b{i}')" for i in range(n)))
    db = {"R": spark.createDataFrame([("seed",)], "a string")}
    return spec.validate(), make_log(spark, spec, [(f"e{k}", None) for k in range(1, 2 * n + 2)]), db


def parallel_edges(spark: SparkSession):
    """Two ways between two states: A deletes t, B doesn't touch it."""
    spec = ProcessSpec("parallel", {"R": Relation("R", FACT)}, "s0", {"s1"})
    spec.edge("A", "s0", "s1", "-R('t') <- R('t')").edge("B", "s0", "s1")
    return spec.validate(), {"R": spark.createDataFrame([("t",)], "a string")}


def echo(spark: SparkSession, keys: list[int]):
    """The user says a value, which is kept beside every known key; then another one, kept twice."""
    spec = ProcessSpec("echo", {"Known": Relation("Known", (("v", "long"),), private=False), "Out": Relation("Out", (("v", "long"), ("w", "long")))}, "a", {"c"}, inputs={"say": (("v", "long"),)})
    spec.edge("one", "a", "b", "+Out(x, y) <- ?say(x), Known(y)").edge("two", "b", "c", "+Out(x, x) <- ?say(x)")
    return spec.validate(), {"Known": spark.createDataFrame([(k,) for k in keys], "v long")}


def detours(spark: SparkSession):
    """Two ways to the same fact: one of two steps, one of three."""
    spec = ProcessSpec("detours", {"R": Relation("R", FACT)}, "s0", {"s3"})
    spec.edge("direct", "s0", "s2", "+R('x') <- R('seed')").edge("out", "s0", "s1").edge("back", "s1", "s2", "+R('x') <- R('seed')").edge("end", "s2", "s3", "-R('seed') <- R('seed')")
    return spec.validate(), {"R": spark.createDataFrame([("seed",)], "a string")}
