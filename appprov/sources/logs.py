"""Execution logs from event tables, files and streams; the circuit as files."""

from __future__ import annotations

from pyspark.sql import DataFrame, SparkSession, Window
from pyspark.sql import functions as F
from pyspark.sql.datasource import DataSource, DataSourceReader, InputPartition, SimpleDataSourceStreamReader

LOG = "exec_id long, step int, edge_id string, token string, user_input map<string,string>"


def log_from_events(events: DataFrame, edges: dict[str, str], key: str = "user_id") -> DataFrame:
    """One execution per user: steps in order of (ts, event_id); edges: event type -> edge; others are no steps."""
    edge = F.create_map(*(F.lit(x) for pair in edges.items() for x in pair))[F.col("event_type")]
    order = Window.partitionBy(key).orderBy("ts", "event_id")
    rows = events.withColumn("edge_id", edge).where("edge_id is not null").withColumn("step", F.row_number().over(order))
    given = F.create_map(F.lit("item"), F.get_json_object("props", "$.k"))
    token = F.concat(F.lit("p:"), F.col(key).cast("string"), F.lit(":"), F.col("step").cast("string"))
    return rows.select(F.col(key).cast("long").alias("exec_id"), "step", "edge_id", token.alias("token"), given.alias("user_input"))


def read_log(spark: SparkSession, path: str, format: str = "parquet") -> DataFrame:
    """Parquet or JSON with the log's columns; CSV with exec_id, step, edge_id and the user's input as JSON."""
    if format == "csv":
        raw = spark.read.option("header", True).option("escape", '"').csv(path)
        return raw.select(
            F.col("exec_id").cast("long").alias("exec_id"), F.col("step").cast("int").alias("step"), "edge_id", F.concat_ws(":", F.lit("p"), "exec_id", "step").alias("token"),
            F.coalesce(F.from_json("user_input", "map<string,string>"), F.create_map().cast("map<string,string>")).alias("user_input"),
        )
    return spark.read.schema(LOG).format(format).load(path)


class ScriptSource(DataSource):
    """format("execution_log"): a script of edges for each of a number of executions, for tests and load.

    Options: script (edge ids, comma-separated), executions, partitions.
    """

    @classmethod
    def name(cls) -> str:
        return "execution_log"

    def schema(self) -> str:
        return "exec_id long, step int, edge_id string, token string"

    def reader(self, schema):
        return ScriptReader(self.options)

    def simpleStreamReader(self, schema):
        return ScriptStream(self.options)


class ScriptReader(DataSourceReader):
    def __init__(self, options):
        self.script = options.get("script", "").split(",")
        self.executions, self.parts = int(options.get("executions", "1")), int(options.get("partitions", "1"))

    def partitions(self):
        return [InputPartition(k) for k in range(self.parts)]

    def read(self, partition):
        for x in range(partition.value, self.executions, self.parts):
            for k, e in enumerate(self.script, 1):
                yield x, k, e, f"p:{x}:{k}"


class ScriptStream(SimpleDataSourceStreamReader):
    """The same as a stream: `batch` executions at a time, whole ones."""

    def __init__(self, options):
        self.script = options.get("script", "").split(",")
        self.executions, self.batch = int(options.get("executions", "1")), int(options.get("batch", "10"))

    def initialOffset(self):
        return {"execution": 0}

    def _rows(self, first: int, last: int):
        return iter([(x, k, e, f"p:{x}:{k}") for x in range(first, last) for k, e in enumerate(self.script, 1)])

    def read(self, start):
        last = min(self.executions, start["execution"] + self.batch)
        return self._rows(start["execution"], last), {"execution": last}

    def readBetweenOffsets(self, start, end):
        return self._rows(start["execution"], end["execution"])


def export_json(gates: DataFrame, path: str) -> None:
    """A line a gate: id, kind, children, level, step."""
    gates.write.json(path)


def save_circuit(gates: DataFrame, path: str) -> None:
    """Append-only store: a folder for each step, so that a step is one atomic append."""
    gates.write.mode("append").partitionBy("step").parquet(path)


def load_circuit(spark: SparkSession, path: str) -> DataFrame:
    return spark.read.parquet(path)
