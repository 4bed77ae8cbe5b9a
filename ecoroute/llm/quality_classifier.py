"""Quality classifier: random-indexing vectors pooled per text, then a two-layer numpy network with calibrated output.

Random indexing: each word has a fixed sparse index vector made from its hash; a word's vector is the sum of the index
vectors of the words around it over the sample, normalised.  The same is done for word shapes (runs of upper-case,
lower-case and digits shortened), with marks where a word repeats the one or two before it, so that words the sample
never had still count.  A text is the mean of its words' vectors beside the mean of its shapes' vectors.

The network is fitted on the driver from a bounded sample of labelled rows: at most ``MAX_ROWS`` rows, those with the
lowest id hashes, and of these, in that order, each one whose text still fits into ``MAX_BYTES``.  Temperature: on a fifth of the sample that the
network has not seen, the divisor of its logits with the least log loss.

Defined results: null and empty texts pool to zero vectors and get a score like any other; texts are taken whole; rows
that repeat are scored each; with labels of one class only, or none, the score is that class's share (0.5 for none);
columns beside ``doc_id`` and ``text`` are dropped.
"""

from __future__ import annotations

import re
from collections import Counter
from collections.abc import Iterator
from dataclasses import dataclass
from operator import eq

import numpy as np
import pyarrow as pa
import xxhash
from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from ecoroute.llm.common import text_bytes

MAX_ROWS, MAX_BYTES = 4000, 48 << 20
WORD_DIMS, SHAPE_DIMS, ONES, NEAR, LEAST_ROWS = 48, 48, 6, 2, 3
HIDDEN, STEPS, RATE, DECAY = 32, 400, 0.01, 1e-4
_CLASS = bytes(88 if 65 <= b <= 90 else 120 if 97 <= b <= 122 or b > 127 else 48 if 48 <= b <= 57 else b for b in range(256))
_RUNS = re.compile(rb"([Xx0])\1+|(\S)\2+")


def shapes_of(text: bytes) -> list[bytes]:
    """One shape for each word: runs of a class, and of any other character, shortened to one."""
    return _RUNS.sub(rb"\1\2", text.translate(_CLASS)).split()


def index_vector(word: bytes, dims: int) -> np.ndarray:
    out = np.zeros(dims, np.float32)
    rng = np.random.default_rng(xxhash.xxh64_intdigest(word))
    out[rng.choice(dims, ONES, replace=False)] = rng.choice([-1.0, 1.0], ONES)
    return out


def context_vectors(texts: list[list[bytes]], dims: int, least: int = LEAST_ROWS) -> dict[bytes, np.ndarray]:
    """Random indexing over texts; words in fewer than ``least`` of them get none."""
    rows = Counter(w for t in texts for w in set(t))
    known = {w: k for k, w in enumerate(sorted(w for w, n in rows.items() if n >= least))}
    if not known:
        return {}
    index = np.stack([index_vector(w, dims) for w in known])
    total = index.copy()  # a word counts as near itself, so that rare company does not decide alone
    for t in texts:
        at = np.array([known.get(w, -1) for w in t], np.int64)
        for d in range(1, NEAR + 1):
            a, b = at[:-d], at[d:]
            both = (a >= 0) & (b >= 0)
            np.add.at(total, a[both], index[b[both]])
            np.add.at(total, b[both], index[a[both]])
    total /= np.linalg.norm(total, axis=1, keepdims=True) + 1e-9
    return {w: total[k] for w, k in known.items()}


def marked(words: list[bytes], shapes: list[bytes]) -> list[bytes]:
    """Shapes followed by marks for words equal to the one, and to the second, before them."""
    return shapes + [b"\1same"] * sum(map(eq, words[1:], words)) + [b"\1second"] * sum(map(eq, words[2:], words))


@dataclass
class Pooling:
    """Vectors as rows of two tables; row 0 is zero and stands for the unknown."""

    words: dict[bytes, int]
    shapes: dict[bytes, int]
    word_rows: np.ndarray
    shape_rows: np.ndarray

    @staticmethod
    def fit(texts: list[bytes]) -> Pooling:
        words, shapes = [t.split() for t in texts], [shapes_of(t) for t in texts]
        tables, numbers = [], []
        for seqs, dims in ((words, WORD_DIMS), ([marked(w, s) for w, s in zip(words, shapes, strict=True)], SHAPE_DIMS)):
            vectors = context_vectors(seqs, dims)
            numbers.append({w: k + 1 for k, w in enumerate(vectors)})
            tables.append(np.vstack([np.zeros((1, dims), np.float32), *vectors.values()]))
        return Pooling(*numbers, *tables)

    def pool(self, text: bytes) -> np.ndarray:
        words, shapes = text.split(), shapes_of(text)
        if not words:
            return np.zeros(self.word_rows.shape[1] + self.shape_rows.shape[1], np.float32)
        out = []
        for seq, numbers, table in ((words, self.words, self.word_rows), (marked(words, shapes), self.shapes, self.shape_rows)):
            counts = Counter(map(numbers.get, seq))
            at = np.fromiter((k or 0 for k in counts), np.int64, len(counts))
            out.append(np.fromiter(counts.values(), np.float32, len(counts)) @ table[at] / len(words))
        return np.concatenate(out)


@dataclass
class Network:
    """mean, scale, two layers and a temperature."""

    mean: np.ndarray
    scale: np.ndarray
    layers: list[np.ndarray]
    temperature: float = 1.0
    constant: float | None = None

    def logits(self, x: np.ndarray) -> np.ndarray:
        w1, b1, w2, b2 = self.layers
        return np.tanh((x - self.mean) / self.scale @ w1 + b1) @ w2 + b2

    def score(self, x: np.ndarray) -> np.ndarray:
        if self.constant is not None:
            return np.full(len(x), self.constant)
        return 1 / (1 + np.exp(-np.clip(self.logits(x).astype(np.float64) / self.temperature, -30, 30)))

    @staticmethod
    def fit(x: np.ndarray, y: np.ndarray, seed: int = 7) -> Network:
        if len(set(y.tolist())) < 2:
            return Network(np.zeros(x.shape[1]), np.ones(x.shape[1]), [], constant=float(y.mean()) if len(y) else 0.5)
        mean, scale = x.mean(0), x.std(0) + 1e-3
        rng = np.random.default_rng(seed)
        held = np.arange(len(x)) % 5 == 4
        z, t = ((x - mean) / scale)[~held], y[~held].astype(np.float64)
        layers = [rng.normal(0, z.shape[1] ** -0.5, (z.shape[1], HIDDEN)), np.zeros(HIDDEN), rng.normal(0, HIDDEN**-0.5, HIDDEN), np.zeros(1)]
        first, second = [np.zeros_like(a) for a in layers], [np.zeros_like(a) for a in layers]
        for step in range(1, STEPS + 1):
            h = np.tanh(z @ layers[0] + layers[1])
            d = (1 / (1 + np.exp(-np.clip(h @ layers[2] + layers[3], -30, 30))) - t) / len(t)
            back = np.outer(d, layers[2]) * (1 - h * h)
            for k, g in enumerate((z.T @ back + DECAY * layers[0], back.sum(0), h.T @ d + DECAY * layers[2], np.array([d.sum()]))):
                first[k] = 0.9 * first[k] + 0.1 * g
                second[k] = 0.999 * second[k] + 0.001 * g * g
                layers[k] = layers[k] - RATE * (first[k] / (1 - 0.9**step)) / (np.sqrt(second[k] / (1 - 0.999**step)) + 1e-8)
        out = Network(mean, scale, layers)
        if held.any():
            logits, want = out.logits(x[held]), y[held]
            loss = lambda c: np.logaddexp(0, np.where(want == 1, -1, 1) * logits / c).mean()
            out.temperature = float(min(np.geomspace(0.25, 8, 61), key=loss))
        return out


@dataclass
class Classifier:
    pooling: Pooling
    network: Network


def fit(docs: DataFrame, labels: DataFrame, max_rows: int = MAX_ROWS, max_bytes: int = MAX_BYTES) -> Classifier:
    """``labels``: (doc_id, quality); the caller leaves out the rows that must not be learned from."""
    chosen = labels.where("doc_id is not null and quality in (0, 1)").groupBy("doc_id").agg(F.min("quality").alias("label"))
    chosen = chosen.orderBy(F.xxhash64("doc_id"), "doc_id").limit(max_rows)  # so many rows at most are broadcast
    rows = docs.select("doc_id", text_bytes().alias("text")).join(F.broadcast(chosen), "doc_id")
    sized = rows.select("doc_id", "label", F.octet_length("text").alias("n"), F.xxhash64("doc_id").alias("h")).dropDuplicates(["doc_id"]).orderBy("h", "doc_id").collect()
    held, size = [], 0
    for r in sized:
        if size + r["n"] <= max_bytes:
            size += r["n"]
            held.append((r["doc_id"],))
    if not held:
        return Classifier(Pooling.fit([]), Network.fit(np.zeros((0, WORD_DIMS + SHAPE_DIMS)), np.zeros(0)))
    wanted = F.broadcast(docs.sparkSession.createDataFrame(held, f"doc_id {docs.schema['doc_id'].dataType.simpleString()}"))
    got = rows.join(wanted, "doc_id", "left_semi").dropDuplicates(["doc_id"]).collect()
    got = sorted(((r["doc_id"], r["label"], bytes(r["text"])) for r in got), key=lambda r: (xxhash.xxh64_intdigest(str(r[0])), r[0]))
    pooling = Pooling.fit([t for _, _, t in got])
    x = np.stack([pooling.pool(t) for _, _, t in got])
    return Classifier(pooling, Network.fit(x, np.array([y for _, y, _ in got])))


def score(docs: DataFrame, model: Classifier) -> DataFrame:
    """(doc_id, score): the calibrated probability of label 1."""
    sent = docs.sparkSession.sparkContext.broadcast(model)  # bounded by the sample

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        own = sent.value
        for batch in batches:
            x = [own.pooling.pool((t.as_py() or "").encode()) for t in batch.column(1)]
            scores = own.network.score(np.stack(x)) if x else np.zeros(0)
            yield pa.RecordBatch.from_arrays([batch.column(0), pa.array(scores, pa.float64())], names=["doc_id", "score"])

    kind = docs.schema["doc_id"].dataType.simpleString()
    return docs.select("doc_id", "text").mapInArrow(run, f"doc_id {kind}, score double")
