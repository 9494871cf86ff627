"""What the operators of this subpackage share: tables, lineage cuts, small parsers."""

from __future__ import annotations

import atexit
import contextlib
import ctypes
import tempfile
import uuid

import numpy as np
import pyarrow as pa
import pyarrow.compute as pc
from pyspark.sql import DataFrame, SparkSession

SPACE = b" \t\n\x0b\x0c\r"


#: Bytes of one Arrow batch: what a worker and the JVM hold of a table at once, however long its texts are.
BATCH_BYTES = 8 << 20


def table(spark: SparkSession, sf_dir: str, name: str) -> DataFrame:
    spark.conf.set("spark.sql.execution.arrow.maxBytesPerBatch", str(BATCH_BYTES))
    return spark.read.parquet(f"{sf_dir}/{name}.parquet")


def _trim() -> None:
    """Give freed memory back: a worker lives on through many stages."""
    try:
        ctypes.CDLL(None).malloc_trim(0)
    except (AttributeError, OSError):  # another C library
        pass


def shared_dir(spark: SparkSession) -> str:
    """The folder that driver and executors share; one of our own only where there are no other machines."""
    named = spark.conf.get("spark.checkpoint.dir", None)
    if named:
        return named
    if not spark.sparkContext.master.startswith("local[") and spark.sparkContext.master != "local":
        raise RuntimeError("spark.checkpoint.dir must name a folder that driver and executors share")
    if not hasattr(spark, "_appprov_shared"):
        spark._appprov_shared = tempfile.mkdtemp(prefix="appprov-")
    return spark._appprov_shared


_tables: list[tuple[SparkSession, str]] = []


@atexit.register
def sweep() -> None:
    """Delete the tables written so far; done at the driver's end, or when no result is needed any more."""
    while _tables:
        spark, path = _tables.pop()
        with contextlib.suppress(Exception):  # the session may be gone already
            at = spark.sparkContext._jvm.org.apache.hadoop.fs.Path(path)
            at.getFileSystem(spark._jsparkSession.sessionState().newHadoopConf()).delete(at, True)


def written(df: DataFrame, label: str) -> DataFrame:
    """Cut the lineage: write a table in the shared folder and read it back.

    Later jobs then neither recompute what stands before nor depend on one executor's disk.
    """
    spark = df.sparkSession
    path = f"{shared_dir(spark)}/{label}-{uuid.uuid4().hex}"
    df.write.parquet(path)
    _tables.append((spark, path))
    # lets go of the shuffle files behind it; the context's cleaner waits for a collection otherwise
    spark.sparkContext._jvm.System.gc()
    out = spark.read.schema(df.schema).parquet(path)
    out._written_to = path
    return out


def erase(*tables: DataFrame) -> None:
    """Delete written tables that nothing will read any more."""
    for df in tables:
        jvm = df.sparkSession.sparkContext._jvm
        path = jvm.org.apache.hadoop.fs.Path(df._written_to)
        path.getFileSystem(df.sparkSession._jsparkSession.sessionState().newHadoopConf()).delete(path, True)


def renamed(df: DataFrame, made: tuple[str, ...] = ()) -> tuple[DataFrame, dict[str, str]]:
    """df under names that can't clash, _c0 and on, and the new name of each column.

    Left out are columns that share a name (in any case) with one that the operator makes, which takes their place.
    """
    names = df.columns
    inner = {n: f"_c{i}" for i, n in enumerate(names) if n.lower() not in made}
    return df.toDF(*(f"_c{i}" for i in range(len(names)))).select(*inner.values()), inner


def identified(docs: DataFrame, file: str = "_f", row: str = "_i") -> DataFrame:
    """docs with two longs more that name a row for good: its file, as a hash, and its place in the file.

    Other numberings follow how a scan is split, which follows the executors present; a later job could number rows
    differently.  What isn't a plain scan of files is written first.
    """
    from pyspark.sql import functions as F

    plan = docs._jdf.queryExecution().analyzed()
    while plan.nodeName() == "Project":
        plan = plan.child()
    if plan.nodeName() != "LogicalRelation":
        docs = written(docs, "rows")
    path = docs.metadataColumn("_metadata")["file_path"]
    salt = 0
    while not docs.select(path.alias("p")).distinct().groupBy(F.xxhash64("p", F.lit(salt))).count().where("count > 1").isEmpty():
        salt += 1  # two files share a hash
    return docs.select("*", F.xxhash64(path, F.lit(salt)).alias(file), docs.metadataColumn("_metadata")["row_index"].alias(row))


def ranged(df: DataFrame, keys: list[str], order: list[str], label: str) -> DataFrame:
    """df in the order of keys, then order, dealt over tasks by ranges, written; `_part` is the range's number.

    A key with any share of the rows spans as many ranges as it needs.
    """
    from pyspark.sql import functions as F

    return written(df.repartitionByRange(*keys, *order).withColumn("_part", F.spark_partition_id()), label)


def _borders(df: DataFrame, keys: list[str], *values) -> DataFrame:
    """(keys, _part, values) of the keys that more than one range has: two a range at most, so never more than twice the ranges."""
    from pyspark.sql import functions as F

    each = df.groupBy(*keys, "_part").agg(*values)
    spread = each.groupBy(*keys).agg(F.count("*").alias("_parts")).where("_parts > 1").select(*keys)
    return each.join(F.broadcast(spread), keys)


def next_value(df: DataFrame, keys: list[str], column: str, name: str, label: str) -> DataFrame:
    """df with the next larger row's `column` among the rows of its keys; what a window gives, but in many tasks.  Keys have no nulls."""
    from pyspark.sql import Window
    from pyspark.sql import functions as F

    at = ranged(df, keys, [column], label)
    later = F.lead("_first").over(Window.partitionBy(*keys).orderBy("_part"))
    border = _borders(at, keys, F.min(column).alias("_first")).select(*keys, "_part", later.alias("_later"))
    inside = at.withColumn(name, F.lead(column).over(Window.partitionBy("_part", *keys).orderBy(column)))
    return inside.join(F.broadcast(border), [*keys, "_part"], "left").withColumn(name, F.coalesce(name, "_later")).drop("_later", "_part")


def place_in(df: DataFrame, keys: list[str], order: list[str], name: str, label: str) -> DataFrame:
    """df with each row's place, from 1, among the rows of its keys, in many tasks.  Keys have no nulls."""
    from pyspark.sql import Window
    from pyspark.sql import functions as F

    at = ranged(df, keys, order, label)
    before = F.sum("_n").over(Window.partitionBy(*keys).orderBy("_part").rowsBetween(Window.unboundedPreceding, -1))
    border = _borders(at, keys, F.count("*").alias("_n")).select(*keys, "_part", before.alias("_before"))
    inside = at.withColumn(name, F.row_number().over(Window.partitionBy("_part", *keys).orderBy(*order)))
    return inside.join(F.broadcast(border), [*keys, "_part"], "left").withColumn(name, F.col(name) + F.coalesce("_before", F.lit(0))).drop("_before", "_part")


def raw(column: pa.ChunkedArray | pa.Array) -> list[bytes | None]:
    """UTF-8 bytes of a string column, without decoding."""
    if isinstance(column, pa.ChunkedArray):
        column = column.combine_chunks()
    return column.cast(pa.large_binary() if pa.types.is_large_string(column.type) else pa.binary()).to_pylist()


def slices(batch: pa.RecordBatch, column: str, most_bytes: int = 4 << 20):
    """A batch in pieces of about `most_bytes` of one column, so that memory doesn't follow the batch's rows."""
    if batch.num_rows == 0:
        return
    sizes = np.asarray(pc.fill_null(pc.binary_length(batch.column(column)), 0), dtype=np.int64)
    share = (np.cumsum(sizes) - sizes) // most_bytes
    cuts = [0, *(np.flatnonzero(np.diff(share)) + 1).tolist(), batch.num_rows]
    for lo, hi in zip(cuts, cuts[1:]):
        yield batch.slice(lo, hi - lo)
    pa.default_memory_pool().release_unused()
    _trim()


def components(edges: DataFrame, label: str = "component", most_rounds: int = 40) -> DataFrame:
    """(node, component) for all nodes of `edges` (a, b), longs; component is the smallest node reachable.

    Alternating star contraction: every round hangs each node's larger neighbours, then its smaller ones, on
    the smallest node it sees.  Rounds grow with the logarithm of the longest chain.  Only minima per node are
    aggregated, so a node with a huge neighbourhood is summed up map-side first.
    """
    from pyspark.sql import functions as F

    pairs = written(
        edges.where("a <> b").select(F.greatest("a", "b").alias("u"), F.least("a", "b").alias("v")).distinct(), label
    )
    spark = edges.sparkSession
    state = None
    for _ in range(most_rounds):
        both = pairs.union(pairs.select(F.col("v").alias("u"), F.col("u").alias("v")))
        least = both.groupBy("u").agg(F.least(F.min("v"), F.col("u")).alias("m"))
        large = both.where("v > u").join(least, "u").select(F.col("v").alias("u"), F.col("m").alias("v"))
        large = large.where("u <> v").distinct()
        # now u > v throughout: hang u's smaller neighbours, and u itself, on the smallest of them
        small_least = large.groupBy("u").agg(F.min("v").alias("m"))
        small = (
            large.join(small_least, "u")
            .select(F.explode(F.array(F.struct(F.col("v").alias("u"), F.col("m").alias("v")), F.struct("u", F.col("m").alias("v")))).alias("e"))
            .select("e.u", "e.v")
            .where("u <> v")
            .distinct()
        )
        pairs = written(small, label)
        now = pairs.agg(F.count("*"), F.sum(F.xxhash64("u", "v").cast("decimal(38,0)"))).first()
        if now == state:
            break
        state = now
    else:
        raise RuntimeError(f"{label}: no fixed point after {most_rounds} rounds")
    stars = pairs.groupBy("u").agg(F.min("v").alias("component")).select(F.col("u").alias("node"), "component")
    roots = stars.select(F.col("component").alias("node"), "component").distinct()
    return stars.union(roots)
