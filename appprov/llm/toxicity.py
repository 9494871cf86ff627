"""Toxicity by maximum-scoring segments.

Every word scores the log-odds of its tokens between toxic and clean documents (in how many they occur), with an informative Dirichlet
prior from the counts of the whole corpus, less a margin, so that clean text drifts down.  A word's tokens are
itself and its leading 4 and 6 characters; the one with the largest z-score speaks for it, if that reaches a bound (4, or
half the binary logarithm of the toxic sample where that is less), with half that many standard errors off its
log-odds.  A linear-time scan
finds all maximal scoring segments of a document; scores of the best segments of random text follow an
extreme-value law, whose two constants come from clean sample documents, so a segment of score S among n words
has an expected number E = K n exp(-lambda S) of equals by chance.  Every segment with E under `expected` is a
toxic passage; a document's evidence is the sum of -log E over them, and a logistic fit turns it into a score.

Tokens are told apart by 64-bit hashes.  Those of the labelled sample are counted first, then each of
them in the whole corpus, a word counting once a document; tokens that no sampled document has can't have a z-score of note.  So what is
broadcast is bounded by the sample, at most `most_per_class` rows a class, whatever the corpus's vocabulary.  Counts
are summed up in two steps, by groups of tasks and then in all.

A null or empty text has no words and scores as a document without passages.  Repeated rows score alike; a null
doc_id counts as not held out.  Without both labels every score is 0.  Further columns of the input are ignored.  An
empty table gives an empty one.
"""

from __future__ import annotations

import re
import zlib
from collections import Counter

import numpy as np
import pyarrow as pa
import xxhash
from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from appprov.llm.common import raw, slices
from appprov.llm.labelled import logistic, remainder, sample

BLOCKS = 64  # ranges of tokens that are summed up apart
WORD = re.compile(rb"[^\x00-\x2F\x3A-\x60\x7B-\x7F]+")


def words_of(text: bytes | None) -> list[bytes]:
    return WORD.findall((text or b"").lower())


def tokens_of(word: bytes) -> tuple[int, ...]:
    """Hashes of the word, and of its leading 4 and 6 characters where it is longer."""
    digest = xxhash.xxh3_64_intdigest
    out = [digest(word, 1)]
    if len(word) > 4:
        chars = word.decode("utf-8", "replace")
        for n in (4, 6):
            if len(chars) > n:
                out.append(digest(chars[:n].encode(), n))
    return tuple(out)


class WordTokens:
    """The tokens of a document's distinct words; those of a word are kept, bounded."""

    def __init__(self, most: int = 200_000):
        self.kept, self.most = {}, most

    def __call__(self, words: set[bytes]) -> np.ndarray:
        kept = self.kept
        if len(kept) > self.most:
            kept.clear()
        for w in words:
            if w not in kept:
                kept[w] = tokens_of(w)
        return np.fromiter((t for w in words for t in kept[w]), np.uint64)


def _labelled(known):
    """Of each task: how often toxic and clean labelled documents have each token; packed, by block."""

    def run(batches):
        labels, tokens = known.value, WordTokens()
        held: list[list[np.ndarray]] = [[], []]
        for whole in batches:
            for batch in slices(whole, "text"):
                for doc, text in zip(batch.column("doc_id").to_pylist(), raw(batch.column("text"))):
                    held[labels[doc]].append(tokens(set(words_of(text))))  # a word counts once a document: junk repeats itself
        each = [np.unique(np.concatenate(h or [np.empty(0, np.uint64)]), return_counts=True) for h in held]
        names = np.union1d(each[0][0], each[1][0])
        counts = np.zeros((2, len(names)), np.int64)
        for label, (own, n) in enumerate(each):
            counts[label, np.searchsorted(names, own)] = n
        yield _packed(names, counts)

    return run


def _packed(names: np.ndarray, counts: np.ndarray) -> pa.RecordBatch:
    """(block, tokens, clean, toxic): a row for each block of the tokens' leading bits."""
    cuts = np.searchsorted(names >> np.uint64(58), np.arange(BLOCKS + 1))
    some = [b for b in range(BLOCKS) if cuts[b + 1] > cuts[b]]
    cut = lambda x: pa.array([np.ascontiguousarray(x[cuts[b] : cuts[b + 1]]).tobytes() for b in some], pa.binary())
    return pa.RecordBatch.from_arrays([pa.array(some, pa.int32()), cut(names), cut(counts[0]), cut(counts[1])], names=["block", "tokens", "clean", "toxic"])


PACKED = "block int, tokens binary, clean binary, toxic binary"


def _merged(batches):
    """The rows of a task's blocks summed up, a row a block again."""
    held: dict[int, tuple[np.ndarray, np.ndarray]] = {}
    for batch in batches:
        for block, *row in zip(*(batch.column(c).to_pylist() for c in ("block", "tokens", "clean", "toxic"))):
            names, counts = np.frombuffer(row[0], np.uint64), np.stack([np.frombuffer(x, np.int64) for x in row[1:]])
            if block in held:
                old, sums = held[block]
                both = np.union1d(old, names)
                whole = np.zeros((2, len(both)), np.int64)
                whole[:, np.searchsorted(both, old)] += sums
                whole[:, np.searchsorted(both, names)] += counts
                names, counts = both, whole
            held[block] = names, counts
    for names, counts in held.values():
        yield _packed(names, counts)


def _documents(tokens):
    """Of each task: how often its documents have each known token (packed as number and count), and how many tokens they have in all."""

    def run(batches):
        find, known = WordTokens(), tokens.value
        counts, total = np.zeros(len(known), np.int64), 0
        for whole in batches:
            for batch in slices(whole, "text"):
                for text in raw(batch.column("text")):
                    own = find(set(words_of(text)))
                    total += len(own)
                    at = np.minimum(np.searchsorted(known, own), len(known) - 1)
                    np.add.at(counts, at[known[at] == own], 1)
        some = np.flatnonzero(counts)
        yield _counted(some, counts[some], total)

    return run


def _counted(at: np.ndarray, n: np.ndarray, total: int) -> pa.RecordBatch:
    return pa.RecordBatch.from_arrays(
        [pa.array([zlib.compress(at.astype(np.int32).tobytes(), 1)], pa.binary()), pa.array([zlib.compress(n.astype(np.int64).tobytes(), 1)], pa.binary()), pa.array([total], pa.int64())], names=["at", "n", "total"]
    )


def _summed(batches):
    """Counts of a group of tasks in one row; at most one number a known token."""
    counts, total = np.zeros(0, np.int64), 0
    for batch in batches:
        for at, n, own in zip(*(batch.column(c).to_pylist() for c in ("at", "n", "total"))):
            at = np.frombuffer(zlib.decompress(at), np.int32)
            if len(at):
                counts = np.pad(counts, (0, max(0, int(at[-1]) + 1 - len(counts))))
                counts[at] += np.frombuffer(zlib.decompress(n), np.int64)
            total += own
    some = np.flatnonzero(counts)
    yield _counted(some, counts[some], total)


def corpus_counts(rows: DataFrame, tokens: np.ndarray) -> tuple[np.ndarray, int]:
    """How often the documents have each of the sorted tokens, a word counting once a document; and how many tokens they have in all."""
    spark = rows.sparkSession
    shared = spark.sparkContext.broadcast(tokens)
    each = rows.select("text").mapInArrow(_documents(shared), "at binary, n binary, total long")
    counts, total = np.zeros(len(tokens), np.int64), 0
    tasks = max(1, int(each.rdd.getNumPartitions() ** 0.5))  # the root of the tasks meets in each, and as many on the driver
    for r in each.repartition(tasks).mapInArrow(_summed, "at binary, n binary, total long").toLocalIterator():
        counts[np.frombuffer(zlib.decompress(bytes(r["at"])), np.int32)] += np.frombuffer(zlib.decompress(bytes(r["n"])), np.int64)
        total += r["total"]
    shared.destroy()
    return counts, total


def log_odds(everywhere: np.ndarray, total: float, toxic: np.ndarray, clean: np.ndarray, strength: float) -> tuple[np.ndarray, np.ndarray]:
    """Log-odds of each token and its z-score, with prior counts in proportion to the corpus, `strength` in all.

    everywhere, toxic, clean: of the tokens listed; total: of all tokens of the corpus.
    """
    prior = strength * everywhere / max(total, 1)
    a, b = toxic + prior, clean + prior
    delta = np.log(a / (toxic.sum() + strength - a)) - np.log(b / (clean.sum() + strength - b))
    return delta, delta / np.sqrt(1 / a + 1 / b)


def segments(scores: np.ndarray) -> list[tuple[int, int, float]]:
    """All maximal scoring segments (start, end, score), by one scan over runs of positive scores."""
    up = np.flatnonzero(scores > 0)
    if not len(up):
        return []
    total = np.concatenate(([0.0], np.cumsum(scores)))
    breaks = np.flatnonzero(np.diff(up) > 1) + 1
    starts, ends = up[np.concatenate(([0], breaks))], up[np.concatenate((breaks - 1, [len(up) - 1]))] + 1
    kept: list[tuple[int, int, float, float, int]] = []  # start, end, sum before, sum after, place of the nearest with a smaller sum before
    for start, end, before, after in zip(starts.tolist(), ends.tolist(), total[starts].tolist(), total[ends].tolist()):
        while True:
            j = len(kept) - 1
            while j >= 0 and kept[j][2] >= before:
                j = kept[j][4]
            if j < 0 or kept[j][3] >= after:
                kept.append((start, end, before, after, j))
                break
            start, before = kept[j][0], kept[j][2]
            del kept[j:]
    return [(s, e, after - before) for s, e, before, after, _ in kept]


class Model:
    """The tokens of note with what they say, and constants; words' scores are kept per process, bounded."""

    def __init__(self, tokens: np.ndarray, delta: np.ndarray, z: np.ndarray, margin: float, least_z: float = 4.0):
        note = np.abs(z) >= least_z
        self.tokens, self.delta, self.z, self.margin = tokens[note], delta[note], z[note], margin
        self.least_z, self.rate, self.k, self.weights, self.expected = least_z, 1.0, 1.0, None, 0.05

    def __getstate__(self):
        return {k: v for k, v in self.__dict__.items() if k not in ("kept", "known")}

    def word_score(self, word: bytes) -> float:
        """Of the word's tokens the one with the largest z-score speaks."""
        known = self.__dict__.get("known")
        if known is None:
            known = self.known = {t: (abs(z), d * (1 - self.least_z / 2 / abs(z))) for t, d, z in zip(self.tokens.tolist(), self.delta.tolist(), self.z.tolist())}
        return max((known[t] for t in tokens_of(word) if t in known), default=(0.0, 0.0))[1] - self.margin

    def word_scores(self, words: list[bytes]) -> np.ndarray:
        kept = self.__dict__.setdefault("kept", {})
        try:
            return np.fromiter(map(kept.__getitem__, words), np.float64, len(words))
        except KeyError:
            if len(kept) > 300_000:
                kept.clear()
            for w in words:
                if w not in kept:
                    kept[w] = self.word_score(w)
            return np.fromiter(map(kept.__getitem__, words), np.float64, len(words))

    def log_expected(self, score, n_words):
        return np.log(self.k * np.maximum(n_words, 1)) - self.rate * score

    def passages(self, words: list[bytes]) -> list[tuple[int, int, float]]:
        """(first word, word after the last, log E) of every significant segment."""
        bound, n = np.log(self.expected), len(words)
        found = ((a, b, float(self.log_expected(s, n))) for a, b, s in segments(self.word_scores(words)))
        return [x for x in found if x[2] < bound]

    def evidence(self, passages) -> float:
        return float(np.log1p(sum(-e for *_, e in passages)))

    def score(self, evidence: np.ndarray) -> np.ndarray:
        if self.weights is None:
            return np.zeros(len(evidence))
        return 1 / (1 + np.exp(-np.clip(np.asarray(evidence) * self.weights[0] + self.weights[1], -30, 30)))

    def calibrate(self, clean: list[tuple[int, float]], background: Counter) -> None:
        """The extreme-value law of clean text: lambda from the scores of its words, K from its best segments.

        lambda solves E[exp(lambda s)] = 1 where scores of both signs occur; K makes the mean of the best scores
        fit.  Where clean text has no positive word, the score of one evident token stands in for the scale.
        """
        s, n = np.array(list(background)), np.array(list(background.values()), float)
        n /= max(n.sum(), 1)
        self.rate = 1.0
        if len(s) and (s > 0).any() and (s * n).sum() < 0:
            lo, hi = 0.0, 64.0
            for _ in range(80):
                mid = (lo + hi) / 2
                lo, hi = (mid, hi) if (n * np.exp(np.minimum(mid * s, 600))).sum() < 1 else (lo, mid)
            self.rate = min(max(hi, 0.2), 5.0)
        best = [(m, x) for m, x in clean if m > 0]
        if best:
            gumbel = np.mean([self.rate * x - np.log(m) for m, x in best]) - 0.5772156649
            self.k = float(np.exp(np.clip(gumbel, -20, 0)))


def _sample(model):
    def run(batches):
        for whole in batches:
            for batch in slices(whole, "text"):
                n, best, all_scores, hist = [], [], [], []
                for text in raw(batch.column("text")):
                    scores = model.value.word_scores(words_of(text))
                    found = [s for *_, s in segments(scores)]
                    n.append(len(scores))
                    best.append(max(found, default=0.0))
                    all_scores.append(found)
                    values, counts = np.unique(np.round(scores, 1), return_counts=True)
                    hist.append(list(zip(values.tolist(), counts.tolist())))
                yield pa.RecordBatch.from_arrays(
                    [batch.column("doc_id"), pa.array(n, pa.int64()), pa.array(best, pa.float64()), pa.array(all_scores, pa.list_(pa.float64())),
                     pa.array([[{"s": a, "n": b} for a, b in h] for h in hist], pa.list_(pa.struct([("s", pa.float64()), ("n", pa.int64())])))],
                    names=["doc_id", "n", "best", "found", "hist"],
                )

    return run


def train(docs: DataFrame, labels: DataFrame, by: int = 4, held_out: int = 2, most_per_class: int = 8000, strength: float = 50_000.0, margin: float = 0.5, expected: float = 0.05) -> Model:
    spark = docs.sparkSession
    known = sample(labels, "toxic", by, held_out, most_per_class)
    if len(set(known.values())) < 2:
        return Model(np.empty(0, np.uint64), np.empty(0), np.empty(0), margin)
    rows = docs.select(F.col("doc_id").cast("long").alias("doc_id"), F.col("text").cast("string").alias("text"))
    # words are counted on two thirds of the sample; the rest, which they don't know, calibrates
    counting = {d: y for d, y in known.items() if zlib.crc32(b"part %d" % d) % 3}
    known = {d: y for d, y in known.items() if d not in counting}
    ids = spark.createDataFrame(sorted(counting), "long").toDF("doc_id")  # at most 2 * most_per_class rows
    labelled = rows.join(F.broadcast(ids), "doc_id", "left_semi").mapInArrow(_labelled(spark.sparkContext.broadcast(counting)), PACKED)
    blocks = sorted(labelled.repartition(BLOCKS, "block").mapInArrow(_merged, PACKED).collect(), key=lambda r: r["block"])  # no more than the sample's tokens
    tokens, clean, toxic = (np.concatenate([np.empty(0, t), *(np.frombuffer(bytes(r[c]), t) for r in blocks)]) for c, t in (("tokens", np.uint64), ("clean", np.int64), ("toxic", np.int64)))
    if not len(tokens):
        return Model(tokens, np.empty(0), np.empty(0), margin)
    everywhere, total = corpus_counts(rows, tokens)
    model = Model(tokens, *log_odds(everywhere.astype(float), total, toxic.astype(float), clean.astype(float), strength), margin, min(4.0, np.log2(1 + sum(counting.values())) / 2))
    model.expected = expected
    ids = spark.createDataFrame(sorted(known.items()), "doc_id long, label int")  # at most 2 * most_per_class rows
    texts = rows.join(F.broadcast(ids), "doc_id", "left_semi")
    schema = "doc_id long, n long, best double, found array<double>, hist array<struct<s: double, n: long>>"
    measured = texts.mapInArrow(_sample(spark.sparkContext.broadcast(model)), schema)
    measured = measured.groupBy("doc_id").agg(*(F.first(c).alias(c) for c in ("n", "best", "found", "hist"))).orderBy("doc_id").collect()
    background: Counter = Counter()
    for r in measured:
        if not known[r["doc_id"]]:
            background.update({x["s"]: x["n"] for x in r["hist"]})
    model.calibrate([(r["n"], r["best"]) for r in measured if not known[r["doc_id"]]], background)
    bound = np.log(model.expected)
    evidence = [np.log1p(sum(-e for s in r["found"] if (e := float(model.log_expected(s, r["n"]))) < bound)) for r in measured]
    target = np.array([known[r["doc_id"]] for r in measured], float)
    some = np.array(evidence) > 0  # labels without any passage say nothing about how much evidence it takes
    if len(set(target[some].tolist())) == 2:
        model.weights = logistic(np.array(evidence)[some, None], target[some])
    elif some.any():
        model.weights = np.array([4.0, -8.0])  # too few to fit: half at -log E summing up to e**2 - 1
    return model


def _score(model, keep: list[str]):
    def run(batches):
        for whole in batches:
            for batch in slices(whole, "text"):
                spans, evidence = [], []
                for text in raw(batch.column("text")):
                    found = model.value.passages(words_of(text))
                    spans.append([x for a, b, _ in found for x in (a, b)])
                    evidence.append(model.value.evidence(found))
                yield pa.RecordBatch.from_arrays(
                    [*(batch.column(c) for c in keep), pa.array(model.value.score(np.array(evidence)), pa.float64()), pa.array(spans, pa.list_(pa.int32()))], names=[*keep, "score", "passages"]
                )

    return run


def toxicity(docs: DataFrame, labels: DataFrame, threshold: float = 0.3, by: int = 4, held_out: int = 2, **options) -> DataFrame:
    """doc_id, held_out, score, predicted, passages (first word, word after the last, ...)."""
    model = train(docs, labels, by, held_out, **options)
    rows = docs.select(F.col("doc_id").cast("long").alias("doc_id"), F.col("text").cast("string").alias("text"))
    shared = docs.sparkSession.sparkContext.broadcast(model)  # no more tokens than the sample has
    return rows.mapInArrow(_score(shared, ["doc_id"]), "doc_id long, score double, passages array<int>").select(
        "doc_id", F.coalesce(remainder("doc_id", by) == held_out, F.lit(False)).alias("held_out"), "score", (F.col("score") >= threshold).cast("int").alias("predicted"), "passages"
    )
