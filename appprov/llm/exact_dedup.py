"""Exact deduplication by content sort.

Texts are equal when identical without the characters SPACE.  Sampled splitters over (leading bytes, digest,
row salt) range-partition the normalised bytes; an external sort inside each partition places equal texts next
to each other and neighbours are compared in full.  The salt lets splitters fall inside a huge group of copies,
so that no single task sorts it whole; the digest names the group across such a border.

What a class's rows learn of it comes from a join.  Classes of over a thousandth of all rows, which can't be more
than a thousand, are broadcast for it, and their rows stay where they are; so no task gets the rows of a huge one.

Nulls: a null text counts as empty; a null doc_id loses every tie and never names a group unless all its
members lack one.  Repeated rows are copies like any other: exactly one row of a group is kept.  Other columns of the input are ignored.
An empty table gives an empty one.
"""

from __future__ import annotations

import hashlib
import struct

import pyarrow as pa
import xxhash
from pyspark import TaskContext
from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from appprov.llm.common import SPACE, raw, slices, written

LEADING = 32
HOT = 1000


def _normalise(batches):
    at = 0
    part = TaskContext.get().partitionId()
    for whole in batches:
        for batch in slices(whole, "text"):
            norm = [(t or b"").translate(None, SPACE) for t in raw(batch.column("text"))]
            salt = [xxhash.xxh64_intdigest(struct.pack("<qq", part, at + i)) - (1 << 63) for i in range(len(norm))]
            at += len(norm)
            yield pa.RecordBatch.from_arrays(
                [batch.column("doc_id"), batch.column("points"), pa.array([t[:LEADING] for t in norm], pa.binary()),
                 pa.array([hashlib.sha256(t).digest() for t in norm], pa.binary()), pa.array(salt, pa.int64()), pa.array(norm, pa.binary())],
                names=["doc_id", "points", "leading", "digest", "salt", "norm"],
            )


def _neighbours(batches):
    """Number the classes of a sorted partition: a new one where a full comparison with the row before fails."""
    last, digest, variant = None, None, 0
    row = TaskContext.get().partitionId() << 40
    for batch in batches:
        keys = []
        for text, sha in zip(batch.column("norm").to_pylist(), batch.column("digest").to_pylist()):
            if text != last:
                variant = variant + 1 if sha == digest else 0
                last, digest = text, sha
            keys.append(sha.hex() + (f"+{variant}" if variant else ""))
        rows = pa.array(range(row, row + len(keys)), pa.int64())
        row += len(keys)
        yield pa.RecordBatch.from_arrays([batch.column("doc_id"), batch.column("points"), pa.array(keys, pa.string()), rows], names=["doc_id", "points", "class", "row"])


def exact_dedup(docs: DataFrame) -> DataFrame:
    """One row per document: doc_id, keep_id, group_size, kept, text_sha256.

    The row with most code points in its original text stays, of those the smallest doc_id.
    """
    rows = docs.select(F.col("doc_id").cast("long").alias("doc_id"), F.col("text").cast("string").alias("text"), F.coalesce(F.length("text"), F.lit(0)).alias("points"))
    ordered = (
        rows.mapInArrow(_normalise, "doc_id long, points int, leading binary, digest binary, salt long, norm binary")
        .repartitionByRange("leading", "digest", "salt")
        .sortWithinPartitions("leading", "digest", "norm", "salt")
    )
    slim = written(ordered.mapInArrow(_neighbours, "doc_id long, points int, class string, row long"), "exact")
    rank = F.struct((-F.col("points")).alias("p"), F.col("doc_id").isNull().alias("n"), F.col("doc_id").alias("d"), F.col("row").alias("r"))
    groups = written(slim.groupBy("class").agg(F.count("*").alias("n"), F.min(rank).alias("best")).where("n > 1"), "exact-groups")
    least = slim.count() // HOT
    hot = groups.where(F.col("n") > least).select(F.col("class").alias("hot"), F.col("n").alias("hot_n"), F.col("best").alias("hot_best"))  # fewer than HOT rows
    slim = slim.join(F.broadcast(hot), F.col("class") == F.col("hot"), "left").withColumn("key", F.when(F.col("hot").isNotNull(), F.concat(F.lit("row "), F.col("row"))).otherwise(F.col("class")))
    rest = groups.where(F.col("n") <= least).withColumnRenamed("class", "key")
    best = F.coalesce("hot_best", "best")
    return slim.join(rest, "key", "left").select(
        "doc_id", F.when(best.isNull(), F.col("doc_id")).otherwise(best["d"]).alias("keep_id"), F.coalesce("hot_n", "n", F.lit(1)).alias("group_size"), F.coalesce(best["r"] == F.col("row"), F.lit(True)).alias("kept"),
        F.substring("class", 1, 64).alias("text_sha256"),
    )
