"""SimHash near-duplicates by a binary trie self-join.

A fingerprint bit is set where over half of the hashes of a document's word shingles (repeats included) have it.
Documents link at `budget` = 3 or fewer differing bits.  The join works on distinct fingerprints: two within the
budget agree on one of budget + 1 blocks of their bits, so every fingerprint enters one trie per block, with the
block moved to the front, and a task holds whole subtrees below one value of the block.  There, pairs of trie nodes
are walked together; a pair is left as soon as the bits its two paths differ in exceed the budget.  A subtree of over
`most_in_cell` fingerprints is split by the same argument: its members agree on one of budget + 1 blocks of the bits
that are left, so each enters that many smaller subtrees, again and again; no task gets a hot one whole, and no
pair is lost.  A task reports only a spanning forest of the links it finds, which loses no component.

Nulls: a null text has no words, as an empty one: fingerprint zero, linked like any other.  Rows of null doc_id
link like others, but never name a component unless all its rows lack one.  Repeated rows repeat in the result.
Further columns of the input are ignored.  An empty table gives an empty one.
"""

from __future__ import annotations

import numpy as np
import pyarrow as pa
import xxhash
from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from appprov.llm.common import components, identified, raw, renamed, slices, written

BITS = 64
SMALL = 64  # pairs that are compared directly rather than split further


def fingerprint(text: bytes, words: int, seed: int = 42) -> int:
    """Of UTF-8 bytes, lower-casing A-Z only; fewer words than a shingle make one shingle, none make zero."""
    tokens = text.lower().split()
    if not tokens:
        return 0
    line = b" ".join(tokens)
    digest = xxhash.xxh64_intdigest
    if len(tokens) <= words:
        return digest(line, seed)
    ends = np.cumsum(np.fromiter(map(len, tokens), np.int64, len(tokens)) + 1)
    starts = np.concatenate(([0], ends[:-words])).tolist()
    n, above = len(starts), np.zeros(BITS, np.int64)
    stops = (ends[words - 1 :] - 1).tolist()
    for at in range(0, n, 1 << 15):
        hashes = np.fromiter((digest(line[a:b], seed) for a, b in zip(starts[at : at + (1 << 15)], stops[at : at + (1 << 15)])), np.uint64)
        above += np.unpackbits(hashes.view(np.uint8).reshape(-1, 8), axis=1, bitorder="little").sum(axis=0, dtype=np.int64)
    return int.from_bytes(np.packbits(above * 2 > n, bitorder="little").tobytes(), "little")


def _sign(words: int, keep: list[str]):
    def run(batches):
        for whole in batches:
            for batch in slices(whole, "text"):
                prints = np.array([fingerprint(t or b"", words) for t in raw(batch.column("text"))], np.uint64)
                yield pa.RecordBatch.from_arrays([*(batch.column(c) for c in keep), pa.array(prints.view(np.int64), pa.int64())], names=[*keep, "fp"])

    return run


def signatures(docs: DataFrame, words: int = 3, keep: tuple[str, ...] = ("doc_id",)) -> DataFrame:
    """(keep, which are longs, fp): fp holds the 64 bits as a signed long."""
    rows = docs.select(*(F.col(c).cast("long").alias(c) for c in keep), F.col("text").cast("string").alias("text"))
    return rows.mapInArrow(_sign(words, list(keep)), ", ".join(f"{c} long" for c in keep) + ", fp long")


def _first_not_below(keys: np.ndarray, lo: np.ndarray, hi: np.ndarray, target: np.ndarray) -> np.ndarray:
    """In each sorted range [lo, hi) of keys: the first place whose key is target or more."""
    lo, hi = lo.copy(), hi.copy()
    while (open_ := lo < hi).any():
        mid = (lo + hi) >> 1
        less = open_ & (keys[np.minimum(mid, len(keys) - 1)] < target)
        lo = np.where(less, mid + 1, lo)
        hi = np.where(open_ & ~less, mid, hi)
    return lo


class Forest:
    """Union-find over row numbers; the smallest of `names` leads."""

    def __init__(self, n: int):
        self.up = list(range(n))

    def find(self, x: int) -> int:
        up = self.up
        while up[x] != x:
            up[x] = up[up[x]]
            x = up[x]
        return x

    def join(self, a: np.ndarray, b: np.ndarray) -> None:
        for x, y in zip(a.tolist(), b.tolist()):
            if (x := self.find(x)) != (y := self.find(y)):
                self.up[max(x, y)] = min(x, y)


def walk(keys: np.ndarray, pairs: np.ndarray, depth: int, budget: int, found) -> None:
    """Walk node pairs of a binary trie together, depth first.

    pairs: rows (a_lo, a_hi, b_lo, b_hi, differing): two nodes as ranges of the sorted `keys`, both `depth` bits
    deep; a self pair has equal ranges.  found(i, j) gets arrays of the leaf pairs within the budget.
    """
    stack = [(depth, pairs)]
    while stack:
        depth, pairs = stack.pop()
        if len(pairs) > 1 << 16:
            stack += [(depth, pairs[i : i + (1 << 16)]) for i in range(0, len(pairs), 1 << 16)]
            continue
        size = (pairs[:, 1] - pairs[:, 0]) * (pairs[:, 3] - pairs[:, 2])
        same = pairs[:, 0] == pairs[:, 2]
        little = (size <= SMALL) | (depth >= BITS)
        leaf, n = pairs[little], size[little]
        if len(leaf):
            which = np.repeat(np.arange(len(leaf)), n)
            inside = np.arange(len(which)) - np.repeat(np.cumsum(n) - n, n)
            wide = (leaf[:, 3] - leaf[:, 2])[which]
            i, j = leaf[which, 0] + inside // wide, leaf[which, 2] + inside % wide
            near = (np.bitwise_count(keys[i] ^ keys[j]) <= budget) & ((i < j) | ~same[little][which])
            if near.any():
                found(i[near], j[near])
        pairs, same = pairs[~little], same[~little]
        if not len(pairs):
            continue
        bit = np.uint64(1) << np.uint64(BITS - 1 - depth)
        below = ~((bit << np.uint64(1)) - np.uint64(1)) if depth else np.uint64(0)
        mids = [_first_not_below(keys, pairs[:, c], pairs[:, c + 1], (keys[pairs[:, c]] & below) | bit) for c in (0, 2)]
        sides = [((pairs[:, c], m), (m, pairs[:, c + 1])) for c, m in zip((0, 2), mids)]
        new = []
        for x in (0, 1):
            for y in (0, 1):
                child = np.column_stack([*sides[0][x], *sides[1][y], pairs[:, 4] + (x != y)])
                keep = (child[:, 0] < child[:, 1]) & (child[:, 2] < child[:, 3]) & (child[:, 4] <= budget)
                if x > y:
                    keep &= ~same  # a self pair meets its two halves once
                new.append(child[keep])
        stack.append((depth + 1, np.concatenate(new)))


def _blocks(depth: int, budget: int) -> list[tuple[int, int]]:
    """The bits behind the first `depth` in budget + 1 runs: (start, width)."""
    left, n = BITS - depth, budget + 1
    cuts = [depth + left * k // n for k in range(n + 1)]
    return [(a, b - a) for a, b in zip(cuts, cuts[1:])]


def _to_front(keys: np.ndarray, depth: int, start: int, width: int) -> np.ndarray:
    """The bits start .. start + width moved up to `depth`; those between move down.  Differing bits stay as many."""
    if start == depth:
        return keys
    one = np.uint64(1)
    run = lambda a, n: ((one << np.uint64(n)) - one) << np.uint64(BITS - a - n)
    between, moved = keys & run(depth, start - depth), keys & run(start, width)
    rest = keys & ~(run(depth, start - depth) | run(start, width))
    return rest | (moved << np.uint64(start - depth)) | (between >> np.uint64(width))


def _join_cells(budget: int):
    """Rows of whole cells, sorted by (way, depth, top, key): edges (a, b) of a spanning forest."""
    names = ("way", "depth", "top", "key", "id")

    def flush(rows: dict[str, np.ndarray]):
        n = len(rows["key"])
        keys = (rows["key"].view(np.uint64)) ^ (np.uint64(1) << np.uint64(63))
        ids, forest = rows["id"], Forest(n)
        new = np.ones(n, bool)
        new[1:] = np.any([rows[c][1:] != rows[c][:-1] for c in names[:3]], axis=0)
        lo = np.flatnonzero(new)
        hi = np.append(lo[1:], n)
        pairs = np.column_stack([lo, hi, lo, hi, np.zeros(len(lo), np.int64)])[hi - lo > 1]
        depths = rows["depth"][pairs[:, 0]]
        for depth in np.unique(depths):
            walk(keys, pairs[depths == depth], int(depth), budget, forest.join)
        roots = np.array([forest.find(i) for i in range(n)])
        linked = roots != np.arange(n)
        return pa.RecordBatch.from_arrays([pa.array(ids[linked]), pa.array(ids[roots[linked]])], names=["a", "b"])

    def run(batches):
        held: dict[str, np.ndarray] = {}
        for batch in batches:
            rows = {c: batch.column(c).to_numpy(zero_copy_only=False) for c in names}
            if held:
                rows = {c: np.concatenate([held[c], rows[c]]) for c in names}
            last = np.flatnonzero(np.any([rows[c][1:] != rows[c][:-1] for c in names[:3]], axis=0))
            cut = int(last[-1]) + 1 if len(last) else 0  # the last cell may go on in the next batch
            if cut:
                yield flush({c: v[:cut] for c, v in rows.items()})
            held = {c: v[cut:] for c, v in rows.items()}
        if held and len(held["key"]):
            yield flush(held)

    return run


CELL = "way long, depth int, top long, key long, id long"


def _cells(way, depth: int, keys: np.ndarray, ids):
    """Cells of keys whose first `depth` bits are their own; way says which blocks were moved to the front."""
    n = len(keys)
    signed = (keys ^ (np.uint64(1) << np.uint64(63))).view(np.int64)  # so that signed order is the bits' order
    top = (keys >> np.uint64(BITS - depth)).view(np.int64)
    return pa.RecordBatch.from_arrays(
        [pa.array(np.broadcast_to(np.asarray(way, np.int64), (n,))), pa.array(np.full(n, depth, np.int32)), pa.array(top), pa.array(signed), ids], names=["way", "depth", "top", "key", "id"]
    )


def _seed_cells(budget: int):
    """(fp, id) once for each block: the cell is the block's value."""

    def run(batches):
        for batch in batches:
            prints = batch.column("fp").to_numpy(zero_copy_only=False).view(np.uint64)
            for k, (start, width) in enumerate(_blocks(0, budget)):
                yield _cells(k, width, _to_front(prints, 0, start, width), batch.column("id"))

    return run


def _deepen(budget: int):
    """The members of a hot cell once for each block of the bits that are left."""

    def run(batches):
        for batch in batches:
            col = {c: batch.column(c).to_numpy(zero_copy_only=False) for c in ("way", "depth", "key")}
            keys = col["key"].view(np.uint64) ^ (np.uint64(1) << np.uint64(63))
            for depth in np.unique(col["depth"]).tolist():
                at = np.flatnonzero(col["depth"] == depth)
                take = batch.column("id").take(pa.array(at))
                for k, (start, width) in enumerate(_blocks(depth, budget)):
                    yield _cells(col["way"][at] * (budget + 1) + k, depth + width, _to_front(keys[at], depth, start, width), take)

    return run


def links(prints: DataFrame, budget: int = 3, most_in_cell: int = 1 << 15) -> DataFrame:
    """Edges (a, b) between ids of distinct fingerprints (fp, id) that span every component of links."""
    cells = prints.mapInArrow(_seed_cells(budget), CELL)
    key = ["way", "depth", "top"]
    while True:
        # fewer bits than blocks left: such a cell has 2 ** budget fingerprints at most
        hot = cells.groupBy(key).count().where((F.col("count") > most_in_cell) & (F.col("depth") < BITS - budget)).select(key)
        hot = written(hot, "simhash-hot")
        if hot.isEmpty():
            break
        split = cells.join(hot, key, "left_semi").select(*cells.columns).mapInArrow(_deepen(budget), CELL)
        cells = written(cells.join(hot, key, "left_anti").select(*cells.columns).union(split), "simhash-cells")
    placed = cells.repartition(*key).sortWithinPartitions(*key, "key")
    return placed.mapInArrow(_join_cells(budget), "a long, b long")


def grouped(signed: DataFrame, budget: int, most_in_cell: int) -> DataFrame:
    """(fp, component) of the distinct fingerprints of signed; a component is named by its smallest fingerprint."""
    prints = written(signed.select("fp").distinct(), "simhash-prints")
    stars = components(links(prints.select("fp", F.col("fp").alias("id")), budget, most_in_cell), "simhash-links")
    return prints.join(stars, prints.fp == stars.node, "left").select("fp", F.coalesce("component", "fp").alias("component"))


def simhash_groups(docs: DataFrame, words: int = 3, budget: int = 3, most_in_cell: int = 1 << 15) -> DataFrame:
    """doc_id, fingerprint (16 hex digits), component_id (smallest doc_id reachable over links)."""
    signed = written(signatures(docs, words), "simhash")
    named = written(grouped(signed, budget, most_in_cell).join(signed.groupBy("fp").agg(F.min("doc_id").alias("least")), "fp"), "simhash-named")
    labels = named.join(named.groupBy("component").agg(F.min("least").alias("component_id")), "component").select("fp", "component_id")
    return signed.join(labels, "fp").select("doc_id", F.lower(F.lpad(F.hex("fp"), 16, "0")).alias("fingerprint"), "component_id")


def first_of_groups(docs: DataFrame, words: int = 3, budget: int = 3, most_in_cell: int = 1 << 15) -> DataFrame:
    """The rows of docs that stay: one of each component, of the smallest doc_id (null last), with all its columns."""
    rows, inner = renamed(docs)
    rows = identified(rows)
    given = rows.select(F.col(inner["doc_id"]).alias("doc_id"), F.col(inner["text"]).alias("text"), "_f", "_i")
    signed = written(signatures(given, words, ("doc_id", "_f", "_i")), "simhash")
    rank = F.struct(F.col("doc_id").isNull().alias("n"), "doc_id", "_f", "_i")
    named = grouped(signed, budget, most_in_cell).join(signed.groupBy("fp").agg(F.min(rank).alias("first")), "fp")
    stays = named.groupBy("component").agg(F.min("first").alias("first")).select("first._f", "first._i")
    return rows.join(stays, ["_f", "_i"], "left_semi").select(*(F.col(c).alias(n) for n, c in inner.items()))
