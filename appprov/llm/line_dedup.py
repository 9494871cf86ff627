"""Line deduplication by an exact set-similarity join.

A line is the set of its `size`-word shingles (A-Z lower-cased, words split at white space; a shorter line is one
token).  A line is removed when an earlier line, by (doc_id, line number), has a Jaccard similarity of `percent` or
more; lines without words stay.  Lines equal word for word are one class; its first occurrence stands for it.

1. Two classes that similar share one of each one's first n - ceil(percent n) + 1 tokens, in any fixed order.  Under
   the order of the tokens' hashes, classes that share no such token with another are out (nearly all of them).
2. The rest are ordered by rarity: tokens that only one class has come first, then by frequency.  Prefix tokens are
   joined; lengths, and positions in both prefixes, bound the possible overlap; the Jaccard similarity of the
   remaining pairs is computed from the whole token sets.
3. As a line needs one earlier match, every line first tries the earliest class under each of its prefix tokens.
   Only those left without a match are joined with all.  So a large group of near copies doesn't make all its
   pairs, and no pair is given up.

Nulls: a null text stays null and has no lines; null doc_ids come last in the order.  Repeated rows: all but the
first lose their lines.  All other columns are kept, whatever their names, except that n_lines and n_removed of the
input give way to the result's.  An empty table gives an empty one.

A row is named by its file and its place in it, so that jobs agree on rows whatever executors come and go.
"""

from __future__ import annotations

import zlib

import numpy as np
import pyarrow as pa
import xxhash
import zstandard
from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from appprov.llm.common import erase, identified, raw, renamed, slices, written

LEAST_CELLS, MOST_CELLS = 1 << 20, 1 << 29  # bits of the bitmaps that are broadcast: 64 MB at most, whatever the input's size
SLICE = 1 << 20  # bytes of text that are hashed at once
FLUSH = 1 << 20  # tokens that a task holds before it ships them
_powers: dict[str, np.ndarray] = {}


def powers(n: int) -> tuple[np.ndarray, np.ndarray]:
    """Powers of an odd number and of its inverse, modulo 2**64; kept per process."""
    if len(_powers.get("up", ())) < n:
        up = 0x9E3779B97F4A7C15
        for name, base in (("up", up), ("down", pow(up, -1, 1 << 64))):
            out = np.full(n, np.uint64(base))
            out[0] = 1
            _powers[name] = np.multiply.accumulate(out)
        _powers["bytes"] = np.array([xxhash.xxh3_64_intdigest(bytes([b])) for b in range(256)], np.uint64)
    return _powers["up"], _powers["down"]


def lines_of(text: bytes | None):
    """(line number, normalised line) of the lines that have words."""
    if text:
        plain = not any(odd in text for odd in (b"  ", b"\t", b"\r", b"\x0b", b"\x0c"))
        for k, line in enumerate(text.lower().split(b"\n")):
            if line := line.strip(b" ") if plain else b" ".join(line.split()):
                yield k, line


def tokens_of(lines: list[bytes], size: int) -> tuple[np.ndarray, np.ndarray]:
    """(line, token) of the distinct tokens of all normalised lines, sorted by line, then token.

    A token is a 48-bit hash of its words' bytes, from differences of one running polynomial hash of all lines;
    with the line's number before it, it makes one number to sort.
    """
    if len(lines) > 1 << 16:
        parts = [tokens_of(lines[i : i + (1 << 16)], size) for i in range(0, len(lines), 1 << 16)]
        return np.concatenate([o + (i << 16) for i, (o, _) in enumerate(parts)]), np.concatenate([t for _, t in parts])
    data = np.frombuffer(b"\n".join(lines) + b"\n", np.uint8)
    up, down = powers(len(data) + 1)
    running = np.zeros(len(data) + 1, np.uint64)
    np.cumsum(_powers["bytes"][data] * up[: len(data)], out=running[1:])
    ends = np.flatnonzero((data == 32) | (data == 10))
    starts = np.concatenate(([0], ends[:-1] + 1))
    last = np.flatnonzero(data[ends] == 10)  # the last word of each line
    n = np.diff(np.concatenate(([-1], last)))
    first = last - n + 1
    count = np.maximum(n - size + 1, 1)
    owner = np.repeat(np.arange(len(lines)), count)
    place = np.arange(len(owner)) - np.repeat(np.cumsum(count) - count, count) + np.repeat(first, count)
    stop = ends[np.minimum(place + size - 1, last[owner])]
    begin = starts[place]
    token = (running[stop] - running[begin]) * down[begin]
    token = (token ^ (token >> np.uint64(31))) * np.uint64(0xD6E8FEB86659FD93)
    token ^= token >> np.uint64(29)
    both = np.sort((owner.astype(np.uint64) << np.uint64(48)) | (token >> np.uint64(16)))
    both = both[np.concatenate(([True], both[1:] != both[:-1]))]
    return (both >> np.uint64(48)).astype(np.int64), (both & np.uint64((1 << 48) - 1)).astype(np.int64)


def prefix_length(n, percent: int):
    return n - (percent * n + 99) // 100 + 1


def _occurrences(batches):
    for whole in batches:
        for batch in slices(whole, "text"):
            keys, owners, numbers = [], [], []
            for row, text in enumerate(raw(batch.column("text"))):
                for k, line in lines_of(text):
                    keys.append(xxhash.xxh3_128_digest(line))
                    owners.append(row)
                    numbers.append(k)
            own = [batch.column(c).take(pa.array(owners, pa.int64())) for c in ("d", "f", "i")]
            yield pa.RecordBatch.from_arrays([pa.array(keys, pa.binary()), *own, pa.array(numbers, pa.int32())], names=["key", "d", "f", "i", "l"])


def _fresh_lines(batch, seen: set[bytes], accept=None, most: int = 50_000):
    """Lines of a batch, without most of those that this task had before; and their digests."""
    lines, keys = [], []
    for text in raw(batch.column("text")):
        for _, line in lines_of(text):
            key = xxhash.xxh3_128_digest(line)
            if key not in seen and (accept is None or accept(key)):
                if len(seen) >= most:
                    seen.clear()
                seen.add(key)
                lines.append(line)
                keys.append(key)
    return lines, keys


def _short(keys: list[bytes]) -> np.ndarray:
    """The first half of each digest as a signed long."""
    return np.frombuffer(b"".join(k[:8] for k in keys), "<i8")


def _shipped(token: np.ndarray, value: np.ndarray, buckets: int) -> pa.RecordBatch:
    """(bucket, tokens, values) of sorted tokens: packed, a row per bucket, so that an exchange moves few rows.

    Buckets are ranges of the 48-bit hashes, so each is a slice.
    """
    edges = (np.arange(buckets + 1, dtype=np.int64) * ((1 << 48) // buckets + 1)).astype(np.int64)
    cut = np.searchsorted(token, edges)
    some = np.flatnonzero(cut[1:] > cut[:-1])
    packed = lambda x: pa.array([x[cut[b] : cut[b + 1]].tobytes() for b in some.tolist()], pa.binary())
    return pa.RecordBatch.from_arrays([pa.array(some.astype(np.int32)), packed(token), packed(value)], names=["bucket", "tokens", "values"])


def _unpacked(batches):
    """Bucket by bucket (rows are sorted by it): tokens and values."""
    held, at = [], None
    for batch in batches:
        for bucket, tokens, values in zip(*(batch.column(c).to_pylist() for c in ("bucket", "tokens", "values"))):
            if bucket != at and held:
                yield tuple(np.concatenate([np.frombuffer(x[i], np.int64) for x in held]) for i in (0, 1))
                held = []
            at = bucket
            held.append((tokens, values))
    if held:
        yield tuple(np.concatenate([np.frombuffer(x[i], np.int64) for x in held]) for i in (0, 1))


def _under_one_token(token: np.ndarray, h: np.ndarray):
    """Groups of equal tokens: which entries share theirs with a different h, and one entry of each group."""
    order = np.argsort(token)
    token, h = token[order], h[order]
    first = np.ones(len(token), bool)
    first[1:] = token[1:] != token[:-1]
    group = np.cumsum(first) - 1
    lead = h[np.flatnonzero(first)]
    many = np.zeros(len(lead), bool)
    many[group[h != lead[group]]] = True
    return token, h, many[group], first


def _prefixes(size: int, percent: int, buckets: int):
    """The prefix of every line in the order of tokens' hashes, as packed (token, h); h is half the line's digest.

    A task keeps to itself what it can tell alone: lines that share a token within one flush are reported (values
    without tokens), and only one of them is shipped, so that a frequent token doesn't gather all its lines.
    """

    def flush(parts):
        token, h, shared, first = _under_one_token(*(np.concatenate(x) for x in zip(*parts)))
        sure = np.unique(h[shared])
        if len(sure):
            yield pa.RecordBatch.from_arrays([pa.array([int(sure[0]) % buckets], pa.int32()), pa.array([b""], pa.binary()), pa.array([sure.tobytes()], pa.binary())], names=["bucket", "tokens", "values"])
        yield _shipped(token[first], h[first], buckets)

    def run(batches):
        seen: set[bytes] = set()
        parts, held = [], 0
        for whole in batches:
            for batch in slices(whole, "text", SLICE):
                lines, keys = _fresh_lines(batch, seen)
                if not lines:
                    continue
                owner, token = tokens_of(lines, size)
                n = np.bincount(owner, minlength=len(lines))
                rank = np.arange(len(owner)) - np.repeat(np.cumsum(n) - n, n)
                keep = rank < prefix_length(n, percent)[owner]
                parts.append((token[keep], _short(keys)[owner[keep]]))
                held += int(keep.sum())
                if held >= FLUSH:
                    yield from flush(parts)
                    parts, held = [], 0
        if parts:
            yield from flush(parts)

    return run


def _shared(batches):
    """h of the lines under tokens that two different lines have: rows of a bucket are looked at together."""

    def sort(batches):
        for batch in batches:
            sure = [i for i, t in enumerate(batch.column("tokens").to_pylist()) if not t]
            rest = batch.filter(pa.array([bool(t) for t in batch.column("tokens").to_pylist()], pa.bool_())) if sure else batch
            for i in sure:
                known.append(np.frombuffer(batch.column("values")[i].as_py(), np.int64))
            yield rest

    known: list[np.ndarray] = []
    for token, h in _unpacked(sort(batches)):
        _, h, shared, _ = _under_one_token(token, h)
        known.append(np.unique(h[shared]))
        yield pa.RecordBatch.from_arrays([pa.array(np.unique(np.concatenate(known)))], names=["h"])
        known.clear()
    if known:
        yield pa.RecordBatch.from_arrays([pa.array(np.unique(np.concatenate(known)))], names=["h"])


def _low(column, cells: int) -> np.ndarray:
    """The bit of a number, or of a digest's first half."""
    values = _short(column.to_pylist()) if pa.types.is_binary(column.type) else column.to_numpy()
    return values & (cells - 1)


def _listed(bitmap):
    """Rows whose key may be among those of the bitmap."""

    def run(batches):
        bits = bitmap.value
        for batch in batches:
            at = _low(batch.column("key"), 8 * len(bits))
            yield batch.filter(pa.array((bits[at >> 3] >> (at & 7) & 1).astype(bool)))

    return run


def _bits(column: str, cells: int, parts: int):
    """The bits' numbers, each once, by ranges of them."""
    span = cells // parts

    def run(batches):
        at = np.unique(np.concatenate([np.empty(0, np.int64), *(np.unique(_low(batch.column(column), cells)) for batch in batches)]))
        cuts = np.searchsorted(at, np.arange(parts + 1) * span)
        some = np.flatnonzero(cuts[1:] > cuts[:-1]).tolist()
        yield pa.RecordBatch.from_arrays([pa.array(some, pa.int32()), pa.array([(at[cuts[k] : cuts[k + 1]] - k * span).astype(np.uint32).tobytes() for k in some], pa.binary())], names=["part", "bits"])

    return run


def _merge_bits(span: int):
    def run(batches):
        held: dict[int, np.ndarray] = {}
        for batch in batches:
            for part, bits in zip(batch.column("part").to_pylist(), batch.column("bits").to_pylist()):
                whole, at = held.setdefault(part, np.zeros(span // 8, np.uint8)), np.frombuffer(bits, np.uint32)
                np.bitwise_or.at(whole, at >> 3, (1 << (at & 7)).astype(np.uint8))
        yield pa.RecordBatch.from_arrays([pa.array(list(held), pa.int32()), pa.array([zlib.compress(x.tobytes(), 1) for x in held.values()], pa.binary())], names=["part", "bits"])

    return run


def bitmap_of(values: DataFrame, column: str) -> np.ndarray:
    """A bit for each value's low digits, 16 bits a value but never more than MOST_CELLS.  It only rules out.

    Tasks put together a range of it each, so none reads what all values have left.
    """
    cells = min(max(LEAST_CELLS, 1 << (16 * values.count() + 1).bit_length()), MOST_CELLS)
    tasks = int(values.sparkSession.conf.get("spark.sql.shuffle.partitions"))
    parts = min(1 << tasks.bit_length(), cells >> 10)
    kind, whole = "part int, bits binary", np.zeros((parts, cells // parts // 8), np.uint8)
    for p in values.select(column).mapInArrow(_bits(column, cells, parts), kind).repartition(tasks, "part").mapInArrow(_merge_bits(cells // parts), kind).collect():
        whole[p["part"]] = np.frombuffer(zlib.decompress(bytes(p["bits"])), np.uint8)
    return whole.reshape(-1)


def _live_tokens(bitmap, size: int):
    def run(batches):
        bits = bitmap.value
        seen: set[bytes] = set()

        def accept(key):
            at = int.from_bytes(key[:8], "little", signed=True) & (8 * len(bits) - 1)
            return bits[at >> 3] >> (at & 7) & 1

        for whole in batches:
            for batch in slices(whole, "text", SLICE):
                lines, keys = _fresh_lines(batch, seen, accept)
                if not lines:
                    continue
                owner, token = tokens_of(lines, size)
                ends = np.searchsorted(owner, np.arange(len(lines) + 1)).astype(np.int32)
                yield pa.RecordBatch.from_arrays([pa.array(keys, pa.binary()), pa.ListArray.from_arrays(pa.array(ends), pa.array(token))], names=["key", "tokens"])

    return run


def _count_tokens(buckets: int):
    """In how many of a task's lines each token is, packed."""

    def run(batches):
        parts, held = [], 0
        for batch in batches:
            parts.append(batch.column("tokens").flatten().to_numpy())
            held += len(parts[-1])
            if held >= FLUSH:
                yield _shipped(*np.unique(np.concatenate(parts), return_counts=True), buckets)
                parts, held = [], 0
        if held:
            yield _shipped(*np.unique(np.concatenate(parts), return_counts=True), buckets)

    return run


def _common(batches):
    """(token, df) of the tokens that two lines or more have."""
    for token, n in _unpacked(batches):
        order = np.argsort(token, kind="stable")
        token, n = token[order], n[order]
        at = np.flatnonzero(np.concatenate(([True], token[1:] != token[:-1])))
        df = np.add.reduceat(n, at)
        yield pa.RecordBatch.from_arrays([pa.array(token[at][df > 1]), pa.array(df[df > 1])], names=["token", "df"])


def _marked(batch, bits):
    """The tokens of a batch's lines, the line of each, and whether it may be common."""
    tokens = batch.column("tokens")
    flat, n = tokens.flatten().to_numpy(), np.asarray(tokens.value_lengths()).astype(np.int64)
    at = flat & (8 * len(bits) - 1)
    return flat, np.repeat(np.arange(batch.num_rows), n), (bits[at >> 3] >> (at & 7) & 1).astype(bool), n


def _open(bitmap, percent: int):
    """Lines whose prefix isn't full of tokens of their own: only these can have a similar one."""

    def run(batches):
        for batch in batches:
            _, owner, common, n = _marked(batch, bitmap.value)
            own = n - np.bincount(owner[common], minlength=batch.num_rows)
            yield batch.filter(pa.array(own < prefix_length(n, percent)))

    return run


def _maybe_common(bitmap):
    """(id, token) of tokens that may be common."""

    def run(batches):
        for batch in batches:
            flat, owner, common, _ = _marked(batch, bitmap.value)
            yield pa.RecordBatch.from_arrays([batch.column("id").take(pa.array(owner[common])), pa.array(flat[common])], names=["id", "token"])

    return run


def similar_to_earlier(text: DataFrame, firsts: DataFrame, size: int = 5, percent: int = 80) -> DataFrame:
    """Keys of the line classes that have an earlier class `percent` similar, with `all` true.

    text: column text.  firsts: key and the first place (d, f, i, l) of every class.
    """
    spark = text.sparkSession
    # a task looks at a bucket of tokens as a whole: enough of them that one has about 2**18, however many lines there are
    tasks = max(int(spark.conf.get("spark.sql.shuffle.partitions")), firsts.count() >> 18)
    buckets = 4 * tasks
    packed = "bucket int, tokens binary, values binary"

    def by_bucket(df):
        return df.repartition(tasks, "bucket").sortWithinPartitions("bucket")

    live = written(by_bucket(text.mapInArrow(_prefixes(size, percent, buckets), packed)).mapInArrow(_shared, "h long"), "lines-live")
    bitmap = spark.sparkContext.broadcast(bitmap_of(live, "h"))
    erase(live)
    sets = text.mapInArrow(_live_tokens(bitmap, size), "key binary, tokens array<long>").groupBy("key").agg(F.first("tokens").alias("tokens"))
    sets = written(sets.select(F.monotonically_increasing_id().alias("id"), "key", "tokens", F.size("tokens").alias("n")), "lines-sets")

    common = written(by_bucket(sets.select("tokens").mapInArrow(_count_tokens(buckets), packed)).mapInArrow(_common, "token long, df long"), "lines-common")
    bitmap = spark.sparkContext.broadcast(bitmap_of(common, "token"))
    whole, sets = sets, written(sets.mapInArrow(_open(bitmap, percent), "id long, key binary, tokens array<long>, n int"), "lines-open")
    erase(whole)
    each = sets.select("id", "tokens").mapInArrow(_maybe_common(bitmap), "id long, token long")
    ordered = each.join(common, "token").groupBy("id").agg(F.array_sort(F.collect_list(F.struct("df", "token"))).alias("shared"))
    need = F.col("n") - F.floor((percent * F.col("n") + 99) / 100) + 1
    prefixes = (
        ordered.join(sets.select("id", "key", "n"), "id")
        .select("id", "key", "n", F.size("shared").alias("k"), F.posexplode("shared").alias("i", "t"), need.alias("most"))
        .select("id", "key", "n", F.col("t.token").alias("token"), (F.col("n") - F.col("k") + F.col("i")).alias("at"), "most")
        .where("at < most")
        .drop("most")
    )
    found = prefixes = written(prefixes, "lines-prefixes")
    erase(common)
    places = prefixes.select("id", "key").distinct().join(firsts.select("key", "first"), "key").select("id", "first")
    prefixes = written(prefixes.drop("key").join(places, "id"), "lines-placed")

    def verified(pairs: DataFrame) -> DataFrame:
        x = sets.select(F.col("id").alias("x"), F.col("tokens").alias("x_tokens"), F.col("n").alias("x_n"))
        y = sets.select(F.col("id").alias("y"), F.col("tokens").alias("y_tokens"), F.col("n").alias("y_n"))
        both = F.size(F.array_intersect("x_tokens", "y_tokens"))
        return pairs.distinct().join(x, "x").join(y, "y").where(both * (100 + percent) >= percent * (F.col("x_n") + F.col("y_n"))).select(F.col("y").alias("id")).distinct()

    def long_enough(a: str, b: str):
        return (100 * F.col(a) >= percent * F.col(b)) & (100 * F.col(b) >= percent * F.col(a))

    earliest = prefixes.groupBy("token").agg(F.min(F.struct("first", "id", "n")).alias("e"))
    near = prefixes.join(earliest, "token").where((F.col("e.id") != F.col("id")) & long_enough("n", "e.n"))
    matched = written(verified(near.select(F.col("e.id").alias("x"), F.col("id").alias("y"))), "lines-matched")

    later = prefixes.join(matched, "id", "left_anti").select(*(F.col(c).alias(f"y_{c}") for c in ("id", "first", "n", "at")), "token")
    sooner = prefixes.select(*(F.col(c).alias(f"x_{c}") for c in ("id", "first", "n", "at")), "token")
    overlap = F.least(F.col("x_n") - F.col("x_at"), F.col("y_n") - F.col("y_at"))
    rest = later.join(sooner, "token").where(
        (F.col("x_first") < F.col("y_first")) & long_enough("x_n", "y_n") & (overlap * (100 + percent) >= percent * (F.col("x_n") + F.col("y_n")))
    )
    removed = matched.union(verified(rest.select(F.col("x_id").alias("x"), F.col("y_id").alias("y")))).distinct()
    removed = written(sets.select("id", "key").join(removed, "id").select("key", F.lit(True).alias("all")), "lines-similar")
    erase(found, prefixes, matched, sets)
    return removed


def _small(keep: list[str]):
    """`_text` compressed, for the way through an exchange."""

    def run(batches):
        squeeze = zstandard.ZstdCompressor(level=1).compress
        for whole in batches:
            for batch in slices(whole, "_text"):
                texts = [None if t is None else squeeze(t) for t in raw(batch.column("_text"))]
                yield pa.RecordBatch.from_arrays([*(batch.column(c) for c in keep), pa.array(texts, pa.binary())], names=[*keep, "_text"])

    return run


def _without(keep: list[str]):
    """Drop the numbered lines; `text` is replaced, n_lines and n_removed are added."""

    def run(batches):
        widen = zstandard.ZstdDecompressor().decompress
        for whole in batches:
            for batch in slices(whole, "_text"):
                texts, counts, gone = [], [], []
                for text, out in zip(batch.column("_text").to_pylist(), batch.column("_out").to_pylist()):
                    text = text and widen(text)
                    lines = [] if text is None else text.split(b"\n")
                    out = set(out or ())
                    counts.append(len(lines))
                    gone.append(len(out))
                    texts.append(text if not out else b"\n".join(x for k, x in enumerate(lines) if k not in out))
                yield pa.RecordBatch.from_arrays(
                    [*(batch.column(c) for c in keep), pa.array(texts, pa.binary()).cast(pa.string()), pa.array(counts, pa.int64()), pa.array(gone, pa.int64())],
                    names=[*keep, "_text", "_lines", "_removed"],
                )

    return run


def line_dedup(docs: DataFrame, size: int = 5, percent: int = 80) -> DataFrame:
    """All columns of docs, with the cleaned text, and n_lines and n_removed."""
    rows, inner = renamed(docs, ("n_lines", "n_removed"))
    rows, own = identified(rows), inner["text"]
    text = rows.select(F.coalesce(F.col(inner["doc_id"]).cast("long"), F.lit((1 << 63) - 1)).alias("d"), F.col("_f").alias("f"), F.col("_i").alias("i"), F.col(own).cast("string").alias("text"))
    places = text.mapInArrow(_occurrences, "key binary, d long, f long, i long, l int")
    places = written(places, "lines-places")
    firsts = written(places.groupBy("key").agg(F.min(F.struct("d", "f", "i", "l")).alias("first"), F.count("*").alias("times")), "lines-first")
    similar = similar_to_earlier(text.select("text"), firsts, size, percent)
    marked = firsts.join(similar, "key", "left").where("times > 1 or all").select("key", F.col("first.f").alias("stays_f"), F.col("first.i").alias("stays_i"), F.col("first.l").alias("stays_l"), "all")
    marked = written(marked, "lines-marked")
    bitmap = docs.sparkSession.sparkContext.broadcast(bitmap_of(marked, "key"))
    out = (
        places.select("key", "f", "i", "l")
        .mapInArrow(_listed(bitmap), "key binary, f long, i long, l int")
        .join(marked, "key")
        .where(F.col("all").isNotNull() | (F.col("f") != F.col("stays_f")) | (F.col("i") != F.col("stays_i")) | (F.col("l") != F.col("stays_l")))
        .groupBy("f", "i")
        .agg(F.collect_list("l").alias("_out"))  # at most a document's lines
    )
    others = [c for c in inner.values() if c != own]
    kinds = dict(rows.dtypes)
    listed = ", ".join(f"{c} {kinds[c]}" for c in others)
    small = rows.withColumnRenamed(own, "_text").select("_f", "_i", *others, "_text").mapInArrow(_small(["_f", "_i", *others]), f"_f long, _i long, {listed}, _text binary")
    joined = small.join(out.withColumnRenamed("f", "_f").withColumnRenamed("i", "_i"), ["_f", "_i"], "left").select(*others, "_text", "_out")
    cleaned = joined.mapInArrow(_without(others), f"{listed}, _text string, _lines long, _removed long")
    return cleaned.select(*(F.col("_text" if c == own else c).alias(n) for n, c in inner.items()), F.col("_lines").alias("n_lines"), F.col("_removed").alias("n_removed"))
