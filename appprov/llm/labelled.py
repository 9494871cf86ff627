"""Bounded samples of labelled rows, the same for every size and order of the input."""

from __future__ import annotations

from pyspark.sql import DataFrame
from pyspark.sql import functions as F


def remainder(column: str, by: int):
    return F.crc32(F.col(column).cast("string").cast("binary")) % by


def sample(labels: DataFrame, target: str, by: int, held_out: int, most_per_class: int) -> dict[int, int]:
    """doc_id -> label for at most `most_per_class` rows a class, smallest hash first; held-out rows never enter.

    Null labels and ids are left out; of contradicting rows of one document the larger label counts.
    """
    usable = labels.select(F.col("doc_id").cast("long").alias("doc_id"), F.col(target).cast("int").alias("label")).where(
        F.col("doc_id").isNotNull() & F.col("label").isin(0, 1) & (remainder("doc_id", by) != held_out)
    )
    each = usable.groupBy("doc_id").agg(F.max("label").alias("label"))
    out: dict[int, int] = {}
    for label in (0, 1):
        chosen = each.where(F.col("label") == label).orderBy(F.xxhash64("doc_id"), "doc_id").limit(most_per_class)
        out |= {r["doc_id"]: label for r in chosen.select("doc_id").collect()}
    return out


def logistic(features, labels, ridge: float = 1e-3, rounds: int = 50):
    """Weights and intercept by Newton's method."""
    import numpy as np

    x = np.column_stack([features, np.ones(len(features))])
    w = np.zeros(x.shape[1])
    penalty = np.full(x.shape[1], ridge)
    penalty[-1] = 1e-9
    for _ in range(rounds):
        p = 1 / (1 + np.exp(-np.clip(x @ w, -30, 30)))
        step = np.linalg.solve((x * (p * (1 - p) + 1e-9)[:, None]).T @ x + np.diag(penalty), x.T @ (labels - p) - penalty * w)
        w = w + np.clip(step, -5, 5)
        if np.abs(step).max() < 1e-8:
            break
    return w
