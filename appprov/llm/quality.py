"""Quality classifier: a byte-level convolutional network in numpy.

Bytes are embedded; filters of WIDTH bytes run over every place of the document.  The document is cut into
chunks of CHUNK places each, whose bytes overlap by WIDTH - 1, so that no window is lost at a border.  A filter's
response is max-pooled over each chunk; the chunks' responses are averaged and max-pooled over the whole
document, and a logistic unit combines both into one probability.

Trained on the driver from the whole texts of at most `most_per_class` labelled documents a class (the parameter
that bounds the sample).  For scoring, the filters become tables over pairs of bytes; only these
tables, of a fixed size, travel to the workers.  Labels, lang, source and doc_id are never inputs.

A null text scores as an empty one, which is one chunk of zero bytes.  Repeated rows score alike; null doc_ids
are carried along and count as not held out.  An empty sample gives the score 0.5 throughout.  Further columns of
the input are ignored by `quality`.  An empty table gives an empty one.
"""

from __future__ import annotations

import numpy as np
import pyarrow as pa
from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from appprov.llm.common import raw, slices
from appprov.llm.labelled import remainder, sample

WIDTH, CHUNK, FILTERS, EMBEDDED = 8, 128, 24, 8
ROWS = 256  # chunks at a time: the responses stay in the cache


def laid_out(texts: list[bytes]) -> tuple[np.ndarray, np.ndarray]:
    """All texts in one buffer, each padded to whole chunks by WIDTH - 1 zeros or more; the number of chunks of each."""
    chunks = np.array([-(-(len(t) + WIDTH - 1) // CHUNK) for t in texts], np.int64)
    joined = b"".join(t.ljust(c * CHUNK, b"\0") for t, c in zip(texts, chunks.tolist()))
    return np.frombuffer(joined + bytes(WIDTH - 1), np.uint8), chunks


class Network:
    """embedding (256, E), filters (WIDTH, E, F), bias (F), output (2 F) and its bias."""

    def __init__(self, seed: int = 7):
        r = np.random.default_rng(seed)
        self.p = {
            "embedding": r.normal(0, 0.5, (256, EMBEDDED)),
            "filters": r.normal(0, (WIDTH * EMBEDDED) ** -0.5, (WIDTH, EMBEDDED, FILTERS)),
            "bias": np.zeros(FILTERS),
            "output": np.zeros(2 * FILTERS),
            "intercept": np.zeros(1),
        }
        self.balance = (1.0, 1.0)

    def byte_tables(self) -> np.ndarray:
        return np.einsum("be,kef->kbf", self.p["embedding"], self.p["filters"]).astype(np.float32)

    def pair_tables(self) -> np.ndarray:
        """(WIDTH / 2, 65536, F): responses to two bytes at once."""
        t = self.byte_tables()
        return np.stack([(t[k][:, None, :] + t[k + 1][None, :, :]).reshape(65536, FILTERS) for k in range(0, WIDTH, 2)])

    def fit(self, documents: list[list[bytes]], labels: np.ndarray, epochs: int = 10, rate: float = 0.02, batch: int = 64, seed: int = 11) -> "Network":
        """documents: each a list of chunks of CHUNK + WIDTH - 1 bytes."""
        r, step = np.random.default_rng(seed), 0
        share = labels.mean()
        self.balance = (0.5 / share, 0.5 / (1 - share))  # both classes weigh alike
        m = {k: np.zeros_like(v) for k, v in self.p.items()}
        v = {k: np.zeros_like(x) for k, x in self.p.items()}
        for epoch in range(epochs):
            order = r.permutation(len(documents))
            for at in range(0, len(order), batch):
                chosen = order[at : at + batch]
                grads = self._gradients([documents[i] for i in chosen], labels[chosen])
                step += 1
                for k, g in grads.items():
                    m[k] = 0.9 * m[k] + 0.1 * g
                    v[k] = 0.999 * v[k] + 0.001 * g * g
                    self.p[k] = self.p[k] - rate * (1 - epoch / epochs) * (m[k] / (1 - 0.9**step)) / (np.sqrt(v[k] / (1 - 0.999**step)) + 1e-8)
        return self

    def _gradients(self, documents: list[list[bytes]], labels: np.ndarray) -> dict[str, np.ndarray]:
        counts = np.array([len(d) for d in documents])
        firsts = np.cumsum(counts) - counts
        data = np.frombuffer(b"".join(c for d in documents for c in d), np.uint8).reshape(-1, CHUNK + WIDTH - 1)
        tables = self.byte_tables()
        place, best = np.empty((len(data), FILTERS), np.int64), np.empty((len(data), FILTERS), np.float32)
        for at in range(0, len(data), ROWS):  # a document may have any number of chunks
            part = data[at : at + ROWS]
            act = tables[0][part[:, :CHUNK]]
            for k in range(1, WIDTH):
                act += tables[k][part[:, k : k + CHUNK]]
            place[at : at + ROWS] = own = act.argmax(axis=1)  # (chunks, F)
            best[at : at + ROWS] = np.take_along_axis(act, own[:, None, :], 1)[:, 0]
        top = np.maximum(best + self.p["bias"], 0)
        average, largest = np.add.reduceat(top, firsts) / counts[:, None], np.maximum.reduceat(top, firsts)
        x = np.concatenate([average, largest], axis=1)
        p = 1 / (1 + np.exp(-np.clip(x @ self.p["output"] + self.p["intercept"], -30, 30)))
        g = (p - labels) * np.where(labels == 1, *self.balance) / len(labels)
        owner = np.repeat(np.arange(len(documents)), counts)
        gx = g[:, None] * self.p["output"]
        gtop = gx[owner, :FILTERS] / counts[owner, None] + gx[owner, FILTERS:] * (top >= largest[owner])
        gtop = gtop * (top > 0)
        grads = {"output": x.T @ g + 1e-4 * self.p["output"], "intercept": np.array([g.sum()]), "bias": gtop.sum(axis=0)}
        dfilters, dembedding = np.zeros_like(self.p["filters"]), np.zeros_like(self.p["embedding"])
        chunk, kind = np.arange(len(data))[:, None], np.arange(FILTERS)[None, :]
        for k in range(WIDTH):
            cell = data[chunk, place + k].astype(np.int64) * FILTERS + kind
            by_byte = np.bincount(cell.ravel(), weights=gtop.ravel(), minlength=256 * FILTERS).reshape(256, FILTERS)
            dfilters[k] = self.p["embedding"].T @ by_byte
            dembedding += by_byte @ self.p["filters"][k].T
        return grads | {"filters": dfilters, "embedding": dembedding}


class Scorer:
    """What workers need: the tables over byte pairs and the output unit."""

    def __init__(self, network: Network | None):
        self.tables = None if network is None else network.pair_tables()
        if network is not None:
            self.bias, self.output, self.intercept = network.p["bias"], network.p["output"], float(network.p["intercept"][0])

    def __call__(self, texts: list[bytes | None]) -> np.ndarray:
        if self.tables is None or not texts:
            return np.full(len(texts), 0.5)
        buffer, chunks = laid_out([t or b"" for t in texts])
        pairs = (buffer[:-1].astype(np.uint16) << 8) | buffer[1:]
        total = int(chunks.sum())
        lasts = np.cumsum(chunks) - 1
        top = np.empty((total, FILTERS), np.float32)
        rows = ROWS
        held = np.empty((rows * CHUNK, FILTERS), np.float32)
        part = np.empty_like(held)
        for at in range(0, total, rows):
            n = min(rows, total - at) * CHUNK
            lo = at * CHUNK
            np.take(self.tables[0], pairs[lo : lo + n], axis=0, out=held[:n], mode="clip")
            for k in range(1, WIDTH // 2):
                np.take(self.tables[k], pairs[lo + 2 * k : lo + 2 * k + n], axis=0, out=part[:n], mode="clip")
                held[:n] += part[:n]
            halved = held[:n].reshape(-1, CHUNK, FILTERS)
            # the last places of a document's padding would look into the next document
            halved[lasts[np.searchsorted(lasts, at) : np.searchsorted(lasts, at + n // CHUNK)] - at, 1 - WIDTH :] = -1e30
            width = CHUNK
            while width > 1:  # pairwise: long, contiguous inner loops
                width //= 2
                np.maximum(halved[:, :width], halved[:, width : 2 * width], out=halved[:, :width])
            top[at : at + n // CHUNK] = halved[:, 0]
        top = np.maximum(top + self.bias.astype(np.float32), 0)
        firsts = np.cumsum(chunks) - chunks
        x = np.concatenate([np.add.reduceat(top.astype(np.float64), firsts) / chunks[:, None], np.maximum.reduceat(top, firsts)], axis=1)
        return 1 / (1 + np.exp(-np.clip(x @ self.output + self.intercept, -30, 30)))


def _chunks(batches):
    """Of each labelled text: all its chunks, with the WIDTH - 1 bytes that follow each."""
    for whole in batches:
        for batch in slices(whole, "text"):
            out = []
            for text in raw(batch.column("text")):
                buffer, chunks = laid_out([text or b""])
                out.append(b"".join(buffer[a : a + CHUNK + WIDTH - 1].tobytes() for a in range(0, int(chunks[0]) * CHUNK, CHUNK)))
            yield pa.RecordBatch.from_arrays([batch.column("doc_id"), pa.array(out, pa.binary())], names=["doc_id", "chunks"])


def train(docs: DataFrame, labels: DataFrame, by: int = 5, held_out: int = 0, most_per_class: int = 1500) -> Scorer:
    known = sample(labels, "quality", by, held_out, most_per_class)
    if len(set(known.values())) < 2:
        return Scorer(None)
    ids = docs.sparkSession.createDataFrame(sorted((k, v) for k, v in known.items()), "doc_id long, label int")  # at most 2 * most_per_class rows
    texts = docs.select(F.col("doc_id").cast("long").alias("doc_id"), F.col("text").cast("string").alias("text")).join(F.broadcast(ids), "doc_id", "left_semi")
    rows = texts.mapInArrow(_chunks, "doc_id long, chunks binary").collect()
    rows.sort(key=lambda r: (r["doc_id"], bytes(r["chunks"])))
    size = CHUNK + WIDTH - 1
    documents = [[bytes(r["chunks"][a : a + size]) for a in range(0, len(r["chunks"]), size)] for r in rows]
    target = np.array([known[r["doc_id"]] for r in rows], float)
    if len(set(target.tolist())) < 2:
        return Scorer(None)
    return Scorer(Network().fit(documents, target))


def _score(scorer, keep: list[str]):
    def run(batches):
        for whole in batches:
            for batch in slices(whole, "text", 2 << 20):
                scores = scorer.value(raw(batch.column("text")))
                yield pa.RecordBatch.from_arrays([*(batch.column(c) for c in keep), pa.array(scores)], names=[*keep, "score"])

    return run


def scored(docs: DataFrame, scorer: Scorer, keep: list[str]) -> DataFrame:
    """`keep` columns of every row and its score."""
    shared = docs.sparkSession.sparkContext.broadcast(scorer)  # 16 MB of tables
    kinds = {f.name: f.dataType.simpleString() for f in docs.schema}
    columns = list(dict.fromkeys([*keep, "text"]))
    return docs.select(*columns).mapInArrow(_score(shared, keep), ", ".join(f"`{c}` {kinds[c]}" for c in keep) + ", score double")


def quality(docs: DataFrame, labels: DataFrame, threshold: float = 0.3, by: int = 5, held_out: int = 0, **options) -> DataFrame:
    """doc_id, held_out, score, predicted."""
    scorer = train(docs, labels, by, held_out, **options)
    rows = docs.select(F.col("doc_id").cast("long").alias("doc_id"), F.col("text").cast("string").alias("text"))
    return scored(rows, scorer, ["doc_id"]).select(
        "doc_id", F.coalesce(remainder("doc_id", by) == held_out, F.lit(False)).alias("held_out"), "score", (F.col("score") >= threshold).cast("int").alias("predicted")
    )
