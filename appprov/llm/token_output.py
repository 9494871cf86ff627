"""Token-id output: packed id matrices with cumulative segment lengths and position resets.

A task packs its documents window by window (`window` tokens, a bound of its memory): overlong documents are cut
into pieces of `capacity`, the pieces, longest first, go into the fullest row that still takes them, found in a
segment tree over the rows' capacities by how many rows have each remaining room.  Nothing is shuffled and no
token is lost or repeated: the pieces of a document, in order of `start`, are its ids.

A row of the result is a row of the matrix: its ids and, of the same length, the positions, which restart from 0
at every segment, both little-endian unsigned 16-bit, or 32-bit where the tokenizer's ids, the end id or the
capacity need it; cumulative segment lengths from 0 to n_tokens; and the segments' documents, pieces and starts.  Rows are padded
with `pad_id` to `capacity` only by `matrix`, for training code that wants a rectangle.

Nulls: a null text is an empty document: one piece with only the end token; null doc_ids are carried along.
Repeated rows are packed like any other.  Further columns of the input are ignored.  An empty table gives an empty one.
"""

from __future__ import annotations

import numpy as np
import pyarrow as pa
from pyspark import TaskContext
from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from appprov.llm.common import raw, slices
from appprov.llm.tokens import coder, largest_id, word_bpe


class RoomTree:
    """How many rows have each remaining room, 0 .. capacity; finds the least room of at least r in log time."""

    def __init__(self, capacity: int):
        self.leaves = 1 << capacity.bit_length()
        self.count = [0] * (2 * self.leaves)

    def add(self, room: int, n: int) -> None:
        i = room + self.leaves
        while i:
            self.count[i] += n
            i >>= 1

    def least(self, room: int) -> int | None:
        i = room + self.leaves
        if self.count[i]:
            return room
        while i > 1:  # up to the first right neighbour with rows, then down its leftmost way
            if not i & 1 and self.count[i + 1]:
                i += 1
                while i < self.leaves:
                    i = 2 * i if self.count[2 * i] else 2 * i + 1
                return i - self.leaves
            i >>= 1
        return None


def best_fit_decreasing(lengths: list[int], capacity: int) -> list[list[int]]:
    """Rows of piece numbers."""
    tree, by_room, rows = RoomTree(capacity), {}, []
    for piece in sorted(range(len(lengths)), key=lambda i: (-lengths[i], i)):
        n = lengths[piece]
        room = tree.least(n)
        if room is None:
            row, room = len(rows), capacity
            rows.append([])
        else:
            row = by_room[room].pop()
            tree.add(room, -1)
        rows[row].append(piece)
        by_room.setdefault(room - n, []).append(row)
        tree.add(room - n, 1)
    return rows


SCHEMA = "row_id long, n_tokens int, ids binary, positions binary, cu_lengths array<int>, doc_ids array<long>, pieces array<int>, starts array<long>"


def _pack(path: str, capacity: int, end_id: int, window: int, wide: bool):
    kind = "<u4" if wide else "<u2"
    end = np.array([end_id], "<u4").tobytes()

    def flush(held, first):
        rows = best_fit_decreasing([len(ids) for *_, ids in held], capacity)
        columns: list[list] = [[] for _ in range(8)]
        for k, row in enumerate(rows):
            parts = [held[i] for i in row]
            lengths = [len(p[3]) for p in parts]
            values = (
                first + k, sum(lengths), np.concatenate([p[3] for p in parts]).astype(kind).tobytes(), np.concatenate([np.arange(n, dtype=kind) for n in lengths]).tobytes(),
                np.cumsum([0, *lengths]).tolist(), [p[0] for p in parts], [p[1] for p in parts], [p[2] for p in parts],
            )
            for column, value in zip(columns, values):
                column.append(value)
        types = (pa.int64(), pa.int32(), pa.binary(), pa.binary(), pa.list_(pa.int32()), pa.list_(pa.int64()), pa.list_(pa.int32()), pa.list_(pa.int64()))
        names = [x.split()[0] for x in SCHEMA.split(", ")]
        for at in range(0, len(rows), 256):
            yield pa.RecordBatch.from_arrays([pa.array(c[at : at + 256], t) for c, t in zip(columns, types)], names=names)

    def run(batches):
        encode, first = coder(path).encode, TaskContext.get().partitionId() << 33
        held, tokens = [], 0
        for whole in batches:
            for batch in slices(whole, "text", 4 << 20):
                for doc, coded in zip(batch.column("doc_id").to_pylist(), encode(raw(batch.column("text")))):
                    ids = np.frombuffer(coded + end, "<u4")
                    for k, at in enumerate(range(0, len(ids), capacity)):
                        held.append((doc, k, at, ids[at : at + capacity]))
                        tokens += len(held[-1][3])
                    if tokens >= window:
                        yield from flush(held, first)
                        first += len(held)
                        held, tokens = [], 0
        if held:
            yield from flush(held, first)

    return run


def packed_tokens(docs: DataFrame, capacity: int = 4096, tokenizer: str | None = None, end_id: int = 1, window: int = 1 << 22) -> DataFrame:
    """A row per packed sequence, see above."""
    rows = docs.select(F.col("doc_id").cast("long").alias("doc_id"), F.col("text").cast("string").alias("text"))
    path = tokenizer or word_bpe()
    wide = max(largest_id(path), end_id, capacity - 1) > 65535
    return rows.mapInArrow(_pack(path, capacity, end_id, window, wide), SCHEMA)


def write_matrices(packed: DataFrame, path: str) -> None:
    """Write rows as Parquet files: one id matrix per file, zstd-compressed."""
    packed.write.option("compression", "zstd").parquet(path)


def matrix(rows, capacity: int, pad_id: int = 0) -> np.ndarray:
    """Rows of the result (as collected or read) as one rectangle of ids."""
    out = np.full((len(rows), capacity), pad_id, np.uint32)
    for k, r in enumerate(rows):
        ids = np.frombuffer(bytes(r["ids"]), f"<u{len(r['ids']) // r['n_tokens']}")
        out[k, : len(ids)] = ids
    return out
