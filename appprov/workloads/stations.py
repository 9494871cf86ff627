"""Weather-station processes: serial, parallel and dense ones over readings, with inserts, deletes, changes and guards."""

from __future__ import annotations

from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F

from appprov.operators.tracker import make_log
from appprov.plans.model import ProcessSpec, Relation

READING = (("s", "bigint"), ("month", "bigint"), ("qty", "bigint"))
RELATIONS = {
    "Reading": Relation("Reading", READING, private=False), "Station": Relation("Station", (("s", "bigint"), ("region", "string")), private=False),
    "Observed": Relation("Observed", READING),
}


def _action(k: int) -> tuple[str, str]:
    """Rule and guard of the k-th node: most insert a month; every third deletes, every fifth changes a class."""
    month = k % 12 + 1
    if k % 5 == 4:
        return f"~Observed(s, {month}, 7 => s, {month}, 8) <- Observed(s, {month}, 7)", ""
    if k % 3 == 2:
        return f"-Observed(s, m, 9) <- Observed(s, m, 9), Reading(s, {month}, 9)", "{Observed(_, _, _)}"
    return f"+Observed(s, {month}, q) <- Reading(s, {month}, q)", "{Station(_, 'ASIA')}" if k % 4 == 1 else ""


def serial(k: int) -> ProcessSpec:
    spec = ProcessSpec(f"serial{k}", RELATIONS, "n0", {f"n{k}"})
    for i in range(k):
        rule, guard = _action(i)
        spec.edge(f"e{i + 1}", f"n{i}", f"n{i + 1}", rule, guard_text=guard)
    return spec.validate()


def parallel(k: int, f: int) -> ProcessSpec:
    """k blocks one after the other, each with f ways: f**k runs."""
    spec = ProcessSpec(f"parallel{k}x{f}", RELATIONS, "b0", {f"b{k}"})
    for i in range(k):
        for j in range(f):
            rule, guard = _action(i * f + j)
            spec.edge(f"s{i}_{j}", f"b{i}", f"m{i}_{j}").edge(f"j{i}_{j}", f"m{i}_{j}", f"b{i + 1}", rule, guard_text=guard)
    return spec.validate()


def dense(k: int, f: int) -> ProcessSpec:
    """k layers of f nodes, each linked to all of the next: f**k runs."""
    spec = ProcessSpec(f"dense{k}x{f}", RELATIONS, "start", {"end"})
    for i in range(k):
        for j in range(f):
            rule, guard = _action(i * f + j)
            for a in ["start"] if i == 0 else [f"d{i - 1}_{x}" for x in range(f)]:
                spec.edge(f"{a}>d{i}_{j}", a, f"d{i}_{j}", rule, guard_text=guard)
    for j in range(f):
        spec.edge(f"d{k - 1}_{j}>end", f"d{k - 1}_{j}", "end")
    return spec.validate()


TOPOLOGIES = {"serial": lambda k, f: serial(k), "parallel": parallel, "dense": dense}  # by length and ways, which a serial one doesn't have

VIEWS = {
    "Reading": "SELECT DISTINCT l_suppkey AS s, CAST(extract(month FROM l_shipdate) AS BIGINT) AS month, CAST(l_quantity AS BIGINT) AS qty FROM lineitem",
    "Station": "SELECT s_suppkey AS s, r_name AS region FROM supplier JOIN nation ON n_nationkey = s_nationkey JOIN region ON r_regionkey = n_regionkey",
}


def database(spark: SparkSession, sf_dir: str, copies: int = 1, whole_rows: bool = False) -> dict[str, DataFrame]:
    read = lambda t: spark.read.parquet(f"{sf_dir}/{t}.parquet")
    line = read("lineitem").select(F.col("l_suppkey").alias("s"), F.month("l_shipdate").cast("long").alias("month"), F.col("l_quantity").cast("long").alias("qty"), *(["l_orderkey", "l_linenumber"] if whole_rows else []))
    if copies > 1:
        line = line.crossJoin(F.broadcast(spark.range(copies))).withColumn("s", F.col("s") + F.col("id") * 1_000_000)
    station = read("supplier").join(F.broadcast(read("nation")), F.col("n_nationkey") == F.col("s_nationkey")).join(F.broadcast(read("region")), F.col("r_regionkey") == F.col("n_regionkey"))
    return {"Reading": line.select("s", "month", "qty").distinct(), "Station": station.select(F.col("s_suppkey").alias("s"), F.col("r_name").alias("region"))}


def log(spark: SparkSession, spec: ProcessSpec) -> DataFrame:
    """The only run of a serial process."""
    return make_log(spark, spec, [(e, None) for e in spec.edges])
