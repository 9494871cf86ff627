"""A training corpus from `documents`, in five stages; each reads what its predecessor wrote.

quality: documents that the convolutional classifier rejects go.  lines: repeated and near-repeated lines go from
the texts; n_chars follows.  near_duplicates: of every group of SimHash links the smallest doc_id stays.
decontamination: documents that hold too much of the benchmark go.  packing: the rest, tokenised, in as few
sequences as possible, a row per piece.

All stages but the last return the columns of documents; further columns are kept, whatever their names.  Null texts
pass as empty ones, an empty table gives an empty one.
"""

from __future__ import annotations

from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F

from appprov.llm import best_fit, decontamination, line_dedup, quality, simhash
from appprov.llm.common import erase, renamed, table, written

#: The learned stage and the packing can't be said in SQL: tests hold the run against brute force.
ORACLE_SQL = None


def _apart(docs: DataFrame) -> tuple[DataFrame, list[str], list]:
    """docs with doc_id and text under these names and all others under names that no stage makes; its columns; and how to call them as before."""
    rows, inner = renamed(docs)
    rows = rows.withColumnsRenamed({inner["doc_id"]: "doc_id", inner["text"]: "text"})
    return rows, rows.columns, [F.col(c).alias(n) for c, n in zip(rows.columns, docs.columns)]


def by_quality(spark: SparkSession, docs: DataFrame, sf_dir: str) -> DataFrame:
    """The rows that score 0.3 or more.  A null text scores as an empty one; repeated rows score alike and stay together."""
    scorer = quality.train(docs, table(spark, sf_dir, "labels"))
    rows, names, back = _apart(docs)
    return quality.scored(rows, scorer, names).where("score >= 0.3").select(*back)


def by_lines(spark: SparkSession, docs: DataFrame, sf_dir: str) -> DataFrame:
    """All rows, without lines that an earlier row or line has; n_chars is counted again where lines went.

    A null text stays null; rows of null doc_id come last; of repeated rows all but the first lose their lines.
    """
    rows, names, back = _apart(docs)
    at = names[docs.columns.index("n_chars")]
    cleaned = line_dedup.line_dedup(rows)
    length = F.when(F.col("n_removed") > 0, F.length("text").cast("long")).otherwise(F.col(at).cast("long"))
    return cleaned.withColumn(at, length).select(*back)


def by_near_duplicates(spark: SparkSession, docs: DataFrame, sf_dir: str) -> DataFrame:
    """One row of every group of links, of the smallest doc_id, null last; texts without words (null, empty) are one group."""
    return simhash.first_of_groups(docs)


def by_decontamination(spark: SparkSession, docs: DataFrame, sf_dir: str) -> DataFrame:
    """The rows with fewer than one word in twenty inside a benchmark window.  Texts without words stay; repeated rows stay or go together."""
    rows, names, back = _apart(docs)
    found = decontamination.matches(rows, table(spark, sf_dir, "benchmark"), names)
    return found.where("n_hit = 0 or 20 * n_hit < n_words").select(*back)


def by_packing(spark: SparkSession, docs: DataFrame, sf_dir: str) -> DataFrame:
    """A row per piece of at most 4096 tokens, as op3 returns them; a null or empty text is one piece with the end token only."""
    return best_fit.best_fit_packing(docs)


STAGES = [
    ("quality", by_quality),
    ("lines", by_lines),
    ("near_duplicates", by_near_duplicates),
    ("decontamination", by_decontamination),
    ("packing", by_packing),
]


def run(spark: SparkSession, sf_dir: str) -> DataFrame:
    docs, before = table(spark, sf_dir, "documents"), None
    for name, stage in STAGES:
        docs = written(stage(spark, docs, sf_dir), f"pipeline-{name}")
        if before is not None:
            erase(before)
        before = docs
    return docs
