"""What the experiments measure: sizes, times, gains, counts, exactness."""

from __future__ import annotations

import time
from dataclasses import dataclass

from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from appprov.operators import circuit
from appprov.operators.circuit import Local


def timed(run) -> tuple[float, object]:
    """Wall seconds of run(), and what it returned."""
    began = time.perf_counter()
    out = run()
    return time.perf_counter() - began, out


def force(frames: dict[str, DataFrame] | DataFrame) -> None:
    """Compute everything, keep nothing."""
    for df in frames.values() if isinstance(frames, dict) else [frames]:
        df.write.format("noop").mode("overwrite").save()


def overhead_percent(with_provenance: float, without: float) -> float:
    return 100 * (with_provenance / without - 1)


def gain_percent(whatif: float, again: float) -> float:
    return 100 * (1 - whatif / again)


@dataclass
class Size:
    gates: int
    wires: int
    depth: int
    bytes: int


def circuit_size(gates: DataFrame) -> Size:
    """bytes: of ids and literals, as stored before compression."""
    r = circuit.statistics(gates).first()
    n = gates.agg(F.coalesce(F.sum(F.length("id") + F.length("kind") + F.aggregate("children", F.lit(0), lambda a, x: a + F.length(x)) + 8), F.lit(0))).first()[0]
    return Size(r["n_and"] + r["n_or"], r["n_wires"], r["depth"], n)


def formula_sizes(gates: DataFrame, roots: DataFrame) -> dict[str, int]:
    """Nodes of each root's formula tree, by its circuit; roots: (root, lit), a bounded choice."""
    local = Local.load(gates)
    return {r["root"]: local.formula_size(r["lit"]) for r in roots.collect()}


def shuffled_bytes(spark) -> int:
    """Bytes that the executors have written for exchanges so far."""
    store = spark.sparkContext._jsc.sc().statusStore()
    return sum(e.totalShuffleWrite() for e in _each(store.executorList(False)))


def _each(seq):
    it = seq.iterator()
    while it.hasNext():
        yield it.next()
