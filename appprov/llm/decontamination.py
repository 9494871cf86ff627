"""Benchmark decontamination by a prefix-filtered set join.

Words are runs of `[^\\x00-\\x2F\\x3A-\\x60\\x7B-\\x7F]` in the text with A-Z lower-cased.  An item's windows are
its runs of `window` words, or all its words if it has fewer.  A window is a set of word shingles; a document
holds it only if it holds them all, so with a required similarity of 1 the prefix to be joined is a single
shingle: the rarest in the whole corpus.  Document places whose shingle is some window's prefix are candidates;
the shingle's offset in the window gives the place where the window must start (positional bound) and end inside
the document (length bound); an exact comparison of all words of the window decides.

The benchmark is cut into blocks of at most `block_bytes` of text.  What is broadcast of a block are its items' words
and a few numbers for each window, some six times its text; each block is held against all documents and let go of
before the next one is built, and blocks are merged per document where there is more than one.

Nulls: a null or wordless text has no words and is never hit; a null or wordless item has no windows.  A null
item_id reads as the empty string in the digest.  Items of one item_id count once, whatever their texts; repeated
documents repeat in the result; null doc_ids are carried along.  Further columns of the input are ignored.  An empty
table of documents gives an empty one, an empty benchmark hits nothing.
"""

from __future__ import annotations

import re
from itertools import chain

import numpy as np
import pyarrow as pa
import xxhash
from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from appprov.llm.common import raw, slices, written

WORD = re.compile(rb"[^\x00-\x2F\x3A-\x60\x7B-\x7F]+")
MULTIPLIER = np.uint64(0x9E3779B97F4A7C15)  # any odd number: weights of a shingle's words


def words_of(text: bytes | None) -> list[bytes]:
    return WORD.findall((text or b"").lower())


class WordHash:
    """64-bit hashes of words, kept for each worker process and bounded."""

    def __init__(self, most: int = 120_000):
        self.kept: dict[bytes, int] = {}
        self.most = most

    def __call__(self, words: list[bytes]) -> np.ndarray:
        kept, n = self.kept, len(words)
        try:
            return np.fromiter(map(kept.__getitem__, words), np.uint64, n)
        except KeyError:
            if len(kept) > self.most:
                kept.clear()
            digest = xxhash.xxh3_64_intdigest
            for w in words:
                if w not in kept:
                    kept[w] = digest(w)
            return np.fromiter(map(kept.__getitem__, words), np.uint64, n)


_kept = WordHash()


def word_hashes(words: list[bytes]) -> np.ndarray:
    """With what this process has kept: functions sent to workers refer to this one, not to a copy of the cache."""
    return _kept(words)


def shingles(hashes: np.ndarray, size: int) -> np.ndarray:
    """Hash of the words i .. i + size - 1, for every place i with that many."""
    n = len(hashes) - size + 1
    if n <= 0:
        return np.empty(0, np.uint64)
    out = np.zeros(n, np.uint64)
    for k in range(size):
        out = out * MULTIPLIER + hashes[k : k + n]
    return out ^ (out >> np.uint64(31))


class Index:
    """A block of the benchmark: the windows, their shingles and, once counts are known, the prefix of each."""

    def __init__(self, items: list[tuple[str, list[bytes]]], window: int, size: int):
        self.items, self.words = [i for i, _ in items], [w for _, w in items]
        windows: dict[tuple[bytes, ...], list[tuple[int, int]]] = {}
        for k, words in enumerate(self.words):
            for at in range(max(1, len(words) - window + 1)) if words else ():
                windows.setdefault(tuple(words[at : at + window]), []).append((k, at))
        self.windows = [(len(w), places) for w, places in windows.items()]  # a window's words stand in the item of its first place
        hashes = [word_hashes(w) for w in self.words]
        self.parts = []  # for each window: shingle size and shingle hashes
        for n, places in self.windows:
            k, at = places[0]
            own = min(size, n)
            self.parts.append((own, shingles(hashes[k][at : at + n], own)))
        self.sizes = sorted({own for own, _ in self.parts})
        self.tokens = {own: np.unique(np.concatenate([t for o, t in self.parts if o == own])) for own in self.sizes}

    def choose(self, frequency: dict[tuple[int, int], int]) -> None:
        """The prefix of each window: its rarest shingle, of those the smallest hash.

        Kept as sorted arrays, by shingle size: prefix, its offset in the window, the window's item, place and
        length, and a slice of all items that have the window.
        """
        rows: dict[int, list[tuple]] = {own: [] for own in self.sizes}
        owners: list[int] = []
        for (n, places), (own, tokens) in zip(self.windows, self.parts):
            best = min(range(len(tokens)), key=lambda i: (frequency.get((own, int(tokens[i])), 0), int(tokens[i])))
            if frequency.get((own, int(tokens[best])), 0):  # else no document has this window
                k, at = places[0]
                with_it = sorted({i for i, _ in places})
                rows[own].append((int(tokens[best]), best, k, at, n, len(owners), len(owners) + len(with_it)))
                owners += with_it
        self.owners = np.array(owners, np.int32)
        self.prefix = {}
        for own, found in rows.items():
            found.sort()
            self.prefix[own] = np.array([r[0] for r in found], np.uint64), np.array([r[1:] for r in found], np.int32).reshape(-1, 6)
        del self.windows, self.parts, self.tokens

    def match(self, words: list[bytes]) -> tuple[np.ndarray | None, set[int]]:
        """Words hit, and the items whose windows occur."""
        hashes = word_hashes(words)
        hit, owners = None, set()
        for own, (keys, places) in self.prefix.items():
            tokens = shingles(hashes, own)
            if not len(tokens) or not len(keys):
                continue
            first = np.searchsorted(keys, tokens)
            for p in np.flatnonzero(keys[np.minimum(first, len(keys) - 1)] == tokens).tolist():
                i = int(first[p])
                while i < len(keys) and keys[i] == tokens[p]:
                    offset, k, at, n, lo, hi = places[i].tolist()
                    start = p - offset
                    if 0 <= start and start + n <= len(words) and words[start : start + n] == self.words[k][at : at + n]:
                        if hit is None:
                            hit = np.zeros(len(words), bool)
                        hit[start : start + n] = True
                        owners.update(self.owners[lo:hi].tolist())
                    i += 1
        return hit, owners


def _count(index):
    """Of each task: in how many documents a benchmark shingle occurs; index: shingle size -> shingles."""

    def run(batches):
        sought = index.value
        counts = {own: np.zeros(len(t), np.int64) for own, t in sought.items()}
        for whole in batches:
            for batch in slices(whole, "text"):
                for text in raw(batch.column("text")):
                    hashes = word_hashes(words_of(text))
                    for own, known in sought.items():
                        tokens = shingles(hashes, own)
                        if len(tokens):
                            at = np.minimum(np.searchsorted(known, tokens), len(known) - 1)
                            counts[own][np.unique(at[known[at] == tokens])] += 1
        for own, n in counts.items():
            some = np.flatnonzero(n)
            yield pa.RecordBatch.from_arrays(
                [pa.array(np.full(len(some), own, np.int32)), pa.array(sought[own][some].view(np.int64)), pa.array(n[some])], names=["size", "token", "n"]
            )

    return run


def _match(index, keep: list[str]):
    def run(batches):
        block = index.value
        for whole in batches:
            for batch in slices(whole, "text"):
                n_words, spans, owners, n_hit = [], [], [], []
                for text in raw(batch.column("text")):
                    words = words_of(text)
                    hit, owned = block.match(words)
                    n_words.append(len(words))
                    n_hit.append(0 if hit is None else int(hit.sum()))
                    edges = [] if hit is None else np.flatnonzero(np.diff(np.concatenate(([0], hit.view(np.int8), [0])))).tolist()
                    spans.append(edges)
                    owners.append(sorted({block.items[k] for k in owned}))
                yield pa.RecordBatch.from_arrays(
                    [*(batch.column(c) for c in keep), pa.array(n_words, pa.int64()), pa.array(n_hit, pa.int64()), pa.array(spans, pa.list_(pa.int32())), pa.array(owners, pa.list_(pa.string()))],
                    names=[*keep, "n_words", "n_hit", "spans", "items"],
                )

    return run


def _blocks(benchmark: DataFrame, block_bytes: int):
    """The items, block by block, read through the driver one block at a time."""
    block, size = [], 0
    items = benchmark.select(F.coalesce(F.col("item_id").cast("string"), F.lit("")), F.coalesce(F.col("text").cast("string"), F.lit("")).cast("binary"))
    for item, text in items.distinct().toLocalIterator():
        words = words_of(bytes(text))
        if not words:
            continue
        if block and size + len(text) > block_bytes:
            yield block
            block, size = [], 0
        block.append((item, words))
        size += len(text)
    yield block


def _indexed(docs: DataFrame, items: list[tuple[str, list[bytes]]], window: int, size: int) -> Index:
    """The index of a block, with prefixes chosen by how many documents have each shingle."""
    index, frequency = Index(items, window, size), {}
    if index.sizes:
        shared = docs.sparkSession.sparkContext.broadcast(index.tokens)
        counted = docs.select("text").mapInArrow(_count(shared), "size int, token long, n long").groupBy("size", "token").agg(F.sum("n").alias("n")).collect()
        frequency = {(r["size"], r["token"] & (1 << 64) - 1): r["n"] for r in counted}  # no more rows than the block has shingles
        shared.destroy()
    index.choose(frequency)
    return index


def matches(docs: DataFrame, benchmark: DataFrame, keep: list[str], window: int = 13, size: int = 5, block_bytes: int = 4 << 20) -> DataFrame:
    """`keep` columns of every document, n_words, n_hit, spans (first word, word after the last, ...), items (sorted)."""
    spark = docs.sparkSession
    kinds = {f.name: f.dataType.simpleString() for f in docs.schema}
    found_in = "n_words long, n_hit long, spans array<int>, items array<string>"
    schema = ", ".join(f"`{c}` {kinds[c]}" for c in keep) + ", " + found_in
    blocks = _blocks(benchmark, block_bytes)
    items, more = next(blocks), next(blocks, None)
    if more is None:
        index = _indexed(docs, items, window, size)
        return docs.select(*dict.fromkeys([*keep, "text"])).mapInArrow(_match(spark.sparkContext.broadcast(index), keep), schema)
    # several blocks: number the rows once, then merge what each block found
    numbered = written(docs.select(*dict.fromkeys([*keep, "text"]), F.monotonically_increasing_id().alias("_row")), "decontaminate")
    each = None
    for items in chain([items, more], blocks):
        index = spark.sparkContext.broadcast(_indexed(numbered, items, window, size))
        found = written(numbered.select("_row", "text").mapInArrow(_match(index, ["_row"]), f"_row long, {found_in}"), "decontaminate-block")
        index.destroy()
        each = found if each is None else each.union(found)
    merged = each.groupBy("_row").agg(F.max("n_words").alias("n_words"), F.collect_list("spans").alias("all_spans"), F.array_sort(F.array_distinct(F.flatten(F.collect_list("items")))).alias("items"))
    kinds = "_row long, n_words long, n_hit long, spans array<int>, items array<string>"

    def unite(batches):
        for batch in batches:
            hits, spans = [], []
            for lists in batch.column("all_spans").to_pylist():
                runs: list[list[int]] = []
                for a, b in sorted((s[i], s[i + 1]) for s in lists for i in range(0, len(s), 2)):
                    if runs and a <= runs[-1][1]:
                        runs[-1][1] = max(runs[-1][1], b)
                    else:
                        runs.append([a, b])
                hits.append(sum(b - a for a, b in runs))
                spans.append([x for r in runs for x in r])
            yield pa.RecordBatch.from_arrays(
                [batch.column("_row"), batch.column("n_words"), pa.array(hits, pa.int64()), pa.array(spans, pa.list_(pa.int32())), batch.column("items")],
                names=["_row", "n_words", "n_hit", "spans", "items"],
            )

    return numbered.select("_row", *keep).join(merged.mapInArrow(unite, kinds), "_row").drop("_row")


def decontaminate(docs: DataFrame, benchmark: DataFrame, **options) -> DataFrame:
    """A row per document: doc_id, n_words, n_hit, n_items, items_sha256, contaminated (20 hits in 400 words or more)."""
    rows = docs.select(F.col("doc_id").cast("long").alias("doc_id"), F.col("text").cast("string").alias("text"))
    found = matches(rows, benchmark, ["doc_id"], **options)
    return found.select(
        "doc_id", "n_words", "n_hit", F.size("items").cast("long").alias("n_items"), F.sha2(F.concat_ws(",", "items"), 256).alias("items_sha256"),
        ((F.col("n_hit") > 0) & (20 * F.col("n_hit") >= F.col("n_words"))).alias("contaminated"), "spans",
    )
