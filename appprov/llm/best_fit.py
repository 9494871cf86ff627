"""Best-fit packing after Martello-Toth dominance reduction.

Documents become pieces of at most `capacity` tokens (only longer documents are cut).  Pieces of equal length are
interchangeable, so the packing problem is its histogram of lengths: at most `capacity` numbers, however many
documents there are.  On it, the reduction fixes sets that provably dominate every other set with the same
largest piece (a full bin, a bin that nothing fits beside, the best single or pair where no more could fit);
best-fit decreasing packs what remains.  The plan is a list of runs (length, ranks -> bins, offset), also bounded
by the capacity, and each piece finds its place by its rank among the pieces of its length.  Ranks come from
counts per task, so no length gathers in one task.

Nulls: a null text is an empty document, one piece that holds only the end token.  A null doc_id is carried along.
Repeated rows are packed like any other.
"""

from __future__ import annotations

import zlib
from bisect import bisect_right, insort
from collections import defaultdict

import numpy as np
import pyarrow as pa
from pyspark import TaskContext
from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from appprov.llm.common import raw, slices, written
from appprov.llm.tokens import coder, word_bpe

PIECE = "doc_id long, piece int, start long, length long, ids_crc32 long, task long, local long"


def reduce_by_dominance(counts: dict[int, int], capacity: int) -> tuple[list[tuple[tuple[int, ...], int]], dict[int, int]]:
    """Fixed bins (contents, how many alike) and the lengths that remain.

    Looked at by falling length w, free = capacity - w:
    - nothing fits beside: the bin of w alone;
    - some length equals free: it dominates whatever else could stand beside w;
    - two more never fit: the longest that fits;
    - three more never fit, and the longest k that fits beside w, with the longest l that fits beside both, is at
      least as long as the parts of every other pair: (w, k, l); or k alone is as long as any pair's sum.
    """
    left = {s: n for s, n in counts.items() if n}
    order = sorted(left)
    bins: list[tuple[tuple[int, ...], int]] = []

    def longest(most: int, used: dict[int, int]) -> int | None:
        i = bisect_right(order, most)
        while i:
            if left[order[i - 1]] > used.get(order[i - 1], 0):
                return order[i - 1]
            i -= 1
        return None

    def fix(contents: tuple[int, ...]) -> None:
        need: dict[int, int] = defaultdict(int)
        for s in contents:
            need[s] += 1
        n = min(left[s] // k for s, k in need.items())
        bins.append((contents, n))
        for s, k in need.items():
            left[s] -= n * k
            if not left[s]:
                del left[s]
                order.remove(s)

    def smallest(n: int, used: dict[int, int]) -> list[int]:
        out: list[int] = []
        for s in order:
            out += [s] * min(n - len(out), left[s] - used.get(s, 0))
            if len(out) == n:
                break
        return out

    done = False
    while not done:
        done = True
        for w in sorted(left, reverse=True):
            while left.get(w):
                free, used = capacity - w, {w: 1}
                k = longest(free, used)
                if k is None:
                    fix((w,))
                elif k == free:
                    fix((w, k))
                else:
                    least = smallest(3, used)
                    if len(least) < 2 or least[0] + least[1] > free:
                        fix((w, k))
                    elif len(least) < 3 or sum(least) > free:
                        used[k] = used.get(k, 0) + 1
                        second = longest(free - k, used)
                        # the best shorter part that any pair could have
                        half = longest(free // 2, {w: 1})
                        if second is not None and (half is None or second >= half):
                            fix((w, k, second))
                        elif second is None and half is not None:
                            pair_most = max((a + (longest(free - a, {w: 1, a: 1}) or 0) for a in order if a <= half), default=0)
                            if k < pair_most:
                                break
                            fix((w, k))
                        else:
                            break
                    else:
                        break
                done = False
    return bins, left


def best_fit_decreasing(counts: dict[int, int], capacity: int) -> list[tuple[list[tuple[int, int]], int]]:
    """Bins as (runs (length, copies), how many alike): each length, falling, goes where it leaves least room."""
    by_room: dict[int, list[tuple[list[tuple[int, int]], int]]] = defaultdict(list)
    rooms: list[int] = []
    full = []

    def put(room: int, runs: list[tuple[int, int]], n: int) -> None:
        if room == 0:
            full.append((runs, n))
            return
        if room not in by_room or not by_room[room]:
            insort(rooms, room)
        by_room[room].append((runs, n))

    for s in sorted(counts, reverse=True):
        n = counts[s]
        at = 0
        while n:
            at = bisect_right(rooms, s - 1)
            if at == len(rooms):
                fit = capacity // s
                whole, rest = divmod(n, fit)
                if whole:
                    put(capacity - fit * s, [(s, fit)], whole)
                if rest:
                    put(capacity - rest * s, [(s, rest)], 1)
                break
            room = rooms[at]
            runs, m = by_room[room].pop()
            if not by_room[room]:
                rooms.pop(at)
            fit = room // s
            take = min(m, n // fit)
            if take:
                put(room - fit * s, [*runs, (s, fit)], take)
                n -= take * fit
                if m > take:
                    put(room, runs, m - take)
            else:  # fewer left than one bin takes
                put(room - n * s, [*runs, (s, n)], 1)
                n = 0
                if m > 1:
                    put(room, runs, m - 1)
    return full + [x for group in by_room.values() for x in group]


def lower_bound(counts: dict[int, int], capacity: int) -> int:
    """Martello and Toth's L2: no packing uses fewer bins."""
    sizes = np.array(sorted(counts), np.int64)
    if not len(sizes):
        return 0
    n = np.array([counts[s] for s in sizes.tolist()], np.int64)
    best = -(-int((sizes * n).sum()) // capacity)
    for a in [0, *sizes[sizes <= capacity // 2].tolist()]:
        big, mid, small = sizes > capacity - a, (sizes <= capacity - a) & (sizes > capacity // 2), (sizes <= capacity // 2) & (sizes >= a)
        room = int(n[mid].sum()) * capacity - int((n * sizes)[mid].sum())
        best = max(best, int(n[big].sum() + n[mid].sum()) + max(0, -(-(int((n * sizes)[small].sum()) - room) // capacity)))
    return best


def plan(counts: dict[int, int], capacity: int) -> tuple[np.ndarray, int]:
    """Runs (length, first rank, rank after the last, first bin, copies in a bin, offset in the bin); number of bins."""
    fixed, rest = reduce_by_dominance(counts, capacity)
    bins = [([(s, 1) for s in contents], n) for contents, n in fixed] + best_fit_decreasing(rest, capacity)
    rank: dict[int, int] = defaultdict(int)
    out, first = [], 0
    for runs, n in bins:
        offset = 0
        for s, copies in runs:
            out.append((s, rank[s], rank[s] + n * copies, first, copies, offset))
            rank[s] += n * copies
            offset += s * copies
        first += n
    return np.array(sorted(out), np.int64).reshape(-1, 6), first


def _pieces(path: str, capacity: int, end_id: int):
    end = np.array([end_id], "<u4").tobytes()

    def run(batches):
        task, seen = TaskContext.get().partitionId(), np.zeros(capacity + 1, np.int64)
        encode = coder(path).encode
        for whole in batches:
            for batch in slices(whole, "text", 4 << 20):
                rows: list[tuple] = []
                for doc, ids in zip(batch.column("doc_id").to_pylist(), encode(raw(batch.column("text")))):
                    ids += end
                    for k, at in enumerate(range(0, len(ids), 4 * capacity)):
                        part = ids[at : at + 4 * capacity]
                        length = len(part) // 4
                        rows.append((doc, k, at // 4, length, zlib.crc32(part), task, int(seen[length])))
                        seen[length] += 1
                yield pa.RecordBatch.from_arrays(
                    [pa.array(c, t) for c, t in zip(zip(*rows), (pa.int64(), pa.int32(), *[pa.int64()] * 5))], names=["doc_id", "piece", "start", "length", "ids_crc32", "task", "local"]
                )

    return run


def _placed(runs: np.ndarray):
    lengths = runs[:, 0]
    # a run's place in one sorted key: the length, then the rank
    base = np.int64(1) << np.int64(46)
    keys = lengths * base + runs[:, 1]

    def run(batches):
        for batch in batches:
            length, rank = batch.column("length").to_numpy(), batch.column("rank").to_numpy()
            r = runs[np.searchsorted(keys, length * base + rank, "right") - 1]
            inside = rank - r[:, 1]
            names = ["doc_id", "piece", "start", "length", "ids_crc32"]
            yield pa.RecordBatch.from_arrays(
                [*(batch.column(c) for c in names), pa.array(r[:, 3] + inside // r[:, 4]), pa.array(r[:, 5] + length * (inside % r[:, 4]))],
                names=[*names, "sequence_id", "offset"],
            )

    return run


def ranked(pieces: DataFrame) -> DataFrame:
    """Adds rank, a piece's number from 0 among those of its length, from the counts of each task."""
    from pyspark.sql import Window

    before = Window.partitionBy("length").orderBy("task").rowsBetween(Window.unboundedPreceding, -1)
    counts = pieces.groupBy("task", "length").agg(F.count("*").alias("n"))
    firsts = counts.select("task", "length", F.coalesce(F.sum("n").over(before), F.lit(0)).alias("first"))
    return pieces.join(firsts, ["task", "length"]).withColumn("rank", F.col("first") + F.col("local"))


def best_fit_packing(docs: DataFrame, capacity: int = 4096, tokenizer: str | None = None, end_id: int = 1) -> DataFrame:
    """A row per piece: doc_id, piece, start, length, ids_crc32, sequence_id, offset."""
    rows = docs.select(F.col("doc_id").cast("long").alias("doc_id"), F.col("text").cast("string").alias("text"))
    pieces = written(rows.mapInArrow(_pieces(tokenizer or word_bpe(), capacity, end_id), PIECE), "pieces")
    histogram = {r["length"]: r["n"] for r in pieces.groupBy("length").agg(F.count("*").alias("n")).collect()}  # at most `capacity` rows
    runs, _ = plan(histogram, capacity)
    return ranked(pieces).mapInArrow(_placed(runs), "doc_id long, piece int, start long, length long, ids_crc32 long, sequence_id long, offset long")
