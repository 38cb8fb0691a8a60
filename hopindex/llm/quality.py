"""Document quality: random-indexing word vectors, pooled per document, and a two-layer network with calibrated probabilities.

Words and marks are hashed to a fixed number of slots. Each slot has a sparse random index vector; its
word vector is the sum of the index vectors of its neighbours over the whole corpus, so the table has a
fixed size whatever the corpus.
"""

from __future__ import annotations

import re
from collections.abc import Iterator
from dataclasses import dataclass

import numpy as np
import pyarrow as pa
import xxhash
from pyspark.sql import DataFrame
from pyspark.sql import functions as F
from pyspark.sql import types as T

from hopindex.llm.common import mix

SLOTS, WIDTH, ONES = 1 << 15, 32, 2
HIDDEN, EPOCHS, RATE, BATCH = 32, 60, 0.01, 128
#: Labelled rows, by the hash of their id, that the network is fitted on at most.
SAMPLE = 12_000
CUT = 0.7
_TOKEN = re.compile(rb"[0-9a-z\x80-\xff]+|[^0-9a-z\x80-\xff\x20\x09-\x0d]+")
_CAPITALS = bytes(range(65, 91))
_CHUNK = 1_000_000


class Slots(dict):
    """The slot of each token, remembered for a bounded number of tokens."""

    def __missing__(self, token: bytes) -> int:
        if len(self) >= 300_000:
            self.clear()
        self[token] = s = 1 + xxhash.xxh64_intdigest(token) % (SLOTS - 1)
        return s


def _slots(texts: list[bytes | None], known: Slots) -> tuple[np.ndarray, np.ndarray]:
    """The slots of all tokens (lower-case words, runs of marks), and how many each text has."""
    out: list[int] = []
    counts = []
    for t in texts:
        own = _TOKEN.findall((t or b"").lower())
        out += map(known.__getitem__, own)
        counts.append(len(own))
    return np.array(out, np.int64), np.array(counts, np.int64)


def index_vectors() -> tuple[np.ndarray, np.ndarray]:
    """For each slot the places of its ONES entries, and their signs."""
    h = mix(np.arange(SLOTS * ONES, dtype=np.uint64) + np.uint64(77)).reshape(SLOTS, ONES)
    return (h % np.uint64(WIDTH)).astype(np.int64), np.where(h >> np.uint64(63), 1, -1)


def _portions(batch: pa.RecordBatch) -> Iterator[tuple[int, list[bytes | None]]]:
    texts = batch.column("text").cast(pa.binary()).to_pylist()
    part = np.cumsum([len(t or b"") for t in texts]) // _CHUNK
    for k in np.unique(part):
        at = np.flatnonzero(part == k)
        yield int(at[0]), texts[at[0] : at[-1] + 1]


def word_vectors(docs: DataFrame) -> np.ndarray:
    """The word vectors of all slots from all rows of docs (text), of unit length; slots never seen are zero.

    Each task adds up a table of its own, and tables are added by slot: the driver gets SLOTS rows.
    """

    def gather(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        known, (place, sign) = Slots(), index_vectors()
        total = np.zeros(SLOTS * WIDTH)
        for batch in batches:
            for _, texts in _portions(batch):
                slot, counts = _slots(texts, known)
                if len(slot) < 2:
                    continue
                inside = np.ones(len(slot), bool)
                inside[np.cumsum(counts)[counts > 0][:-1]] = False
                left, right = slot[:-1][inside[1:]], slot[1:][inside[1:]]
                for a, b in ((left, right), (right, left)):
                    for k in range(ONES):
                        total += np.bincount(a * WIDTH + place[b, k], sign[b, k], SLOTS * WIDTH)
        table = total.reshape(SLOTS, WIDTH)
        seen = np.flatnonzero(np.abs(table).sum(axis=1))
        for at in range(0, len(seen), 4096):
            s = seen[at : at + 4096]
            yield pa.RecordBatch.from_arrays([pa.array(s), pa.FixedSizeListArray.from_arrays(pa.array(table[s].ravel()), WIDTH).cast(pa.list_(pa.float64()))], ["slot", "v"])

    parts = docs.select("text").mapInArrow(gather, "slot long, v array<double>")
    sums = parts.groupBy("slot").agg(*(F.sum(F.col("v")[k]).alias(f"v{k}") for k in range(WIDTH)))
    table = np.zeros((SLOTS, WIDTH))
    for r in sums.toLocalIterator():
        table[r[0]] = r[1:]
    return table / np.maximum(1e-9, np.sqrt((table**2).sum(axis=1, keepdims=True)))


def with_squares(vectors: np.ndarray) -> np.ndarray:
    """Word vectors with their squares beside them, as pooled() takes them."""
    return np.hstack([vectors, vectors**2]).astype(np.float32)


def pooled(texts: list[bytes | None], table: np.ndarray, known: Slots) -> np.ndarray:
    """For each text the mean and the deviation of its word vectors, shares of repeats and capitals, and its length."""
    slot, counts = _slots(texts, known)
    doc = np.repeat(np.arange(len(texts)), counts)
    out = np.zeros((len(texts), 2 * WIDTH + 4), np.float32)
    n = np.maximum(1, counts)
    full = np.flatnonzero(counts)
    if len(full):
        # Each distinct word of a text is looked up once, and weighs as often as it stands there.
        pair, times = np.unique(doc * SLOTS + slot, return_counts=True)
        sums = np.add.reduceat(table[pair % SLOTS] * times[:, None].astype(np.float32), np.searchsorted(pair, full * SLOTS)) / counts[full, None]
        out[full, :WIDTH] = sums[:, :WIDTH]
        out[full, WIDTH : 2 * WIDTH] = np.sqrt(np.maximum(0, sums[:, WIDTH:] - sums[:, :WIDTH] ** 2))
        out[:, -4] = np.bincount(pair // SLOTS, minlength=len(texts)) / n
        same = np.zeros(len(slot))
        same[1:] = (slot[1:] == slot[:-1]) & (doc[1:] == doc[:-1])
        out[:, -3] = np.bincount(doc, same, len(texts)) / n
    out[:, -2] = [(len(t) - len(t.translate(None, _CAPITALS))) / max(1, len(t)) if t else 0 for t in texts]
    out[:, -1] = np.log1p(counts) / 10
    return out


@dataclass
class Network:
    shift: np.ndarray
    scale: np.ndarray
    w1: np.ndarray
    b1: np.ndarray
    w2: np.ndarray
    b2: float
    temperature: float = 1.0
    offset: float = 0.0

    def logit(self, x: np.ndarray) -> np.ndarray:
        return np.tanh((x - self.shift) / self.scale @ self.w1 + self.b1) @ self.w2 + self.b2

    def probability(self, x: np.ndarray) -> np.ndarray:
        return 1 / (1 + np.exp(-np.clip(self.logit(x) / self.temperature + self.offset, -40, 40)))


def fit_network(x: np.ndarray, y: np.ndarray, seed: int = 3) -> Network:
    """Two layers by Adam on two thirds of the rows; temperature and offset by Newton steps on the rest."""
    rng = np.random.default_rng(seed)
    order = rng.permutation(len(x))
    cut = max(1, 2 * len(x) // 3)
    train, rest = order[:cut], order[cut:]
    scale = x[train].std(axis=0) + 1e-3
    net = Network(x[train].mean(axis=0), scale, rng.normal(0, 1 / np.sqrt(x.shape[1]), (x.shape[1], HIDDEN)), np.zeros(HIDDEN), rng.normal(0, 1 / np.sqrt(HIDDEN), HIDDEN), 0.0)
    z = (x - net.shift) / net.scale
    params = [net.w1, net.b1, net.w2, np.array([net.b2])]
    m, v = [np.zeros_like(p) for p in params], [np.zeros_like(p) for p in params]
    step = 0
    for _ in range(EPOCHS):
        rng.shuffle(train)
        for at in range(0, len(train), BATCH):
            b = train[at : at + BATCH]
            h = np.tanh(z[b] @ params[0] + params[1])
            p = 1 / (1 + np.exp(-np.clip(h @ params[2] + params[3][0], -40, 40)))
            g = (p - y[b]) / len(b)
            back = np.outer(g, params[2]) * (1 - h**2)
            grads = [z[b].T @ back + 1e-4 * params[0], back.sum(axis=0), h.T @ g + 1e-4 * params[2], np.array([g.sum()])]
            step += 1
            for k, d in enumerate(grads):
                m[k] = 0.9 * m[k] + 0.1 * d
                v[k] = 0.999 * v[k] + 0.001 * d**2
                params[k] -= RATE * (m[k] / (1 - 0.9**step)) / (np.sqrt(v[k] / (1 - 0.999**step)) + 1e-8)
    net.w1, net.b1, net.w2, net.b2 = params[0], params[1], params[2], float(params[3][0])
    if len(rest):
        logit, slope, offset = net.logit(x[rest]), 1.0, 0.0
        for _ in range(50):
            p = 1 / (1 + np.exp(-np.clip(slope * logit + offset, -40, 40)))
            w = p * (1 - p)
            grad = np.array([((p - y[rest]) * logit).sum() + 0.1 * (slope - 1), (p - y[rest]).sum() + 0.1 * offset])
            hess = np.array([[(w * logit**2).sum() + 0.1, (w * logit).sum()], [(w * logit).sum(), w.sum() + 0.1]])
            move = np.clip(np.linalg.solve(hess, grad), -1, 1)
            slope, offset = max(0.05, slope - move[0]), offset - move[1]
        net.temperature, net.offset = 1 / slope, float(offset)
    return net


def fit(docs: DataFrame, labels: DataFrame, vectors: np.ndarray, label: str = "quality", sample: int = SAMPLE) -> Network:
    """The network for docs (doc_id, text) with labels (doc_id, 0 or 1).

    At most `sample` labelled ids, those of the smallest hashes, are used, each with one of its rows (the one of the
    smallest hash of the text), so repeated ids bring no more rows; null labels aren't. Without labels, or with one kind,
    every probability is a half.
    """
    known = labels.select(F.col("doc_id").cast("long").alias("doc_id"), F.col(label).cast("int").alias("y")).filter("y IN (0, 1)").groupBy("doc_id").agg(F.max("y").alias("y"))
    ids = known.orderBy(F.xxhash64("doc_id")).limit(sample)
    sent = docs.sparkSession.sparkContext.broadcast(with_squares(vectors))

    def pool(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        words = Slots()
        for batch in batches:
            for at, texts in _portions(batch):
                x = pooled(texts, sent.value, words)
                lists = pa.FixedSizeListArray.from_arrays(pa.array(x.ravel()), x.shape[1]).cast(pa.list_(pa.float32()))
                yield pa.RecordBatch.from_arrays([*(batch.column(c).slice(at, len(texts)) for c in ("doc_id", "h", "y")), lists], ["doc_id", "h", "y", "x"])

    own = docs.select(F.col("doc_id").cast("long").alias("doc_id"), "text").join(F.broadcast(ids), "doc_id").select("doc_id", F.xxhash64("text").alias("h"), "y", "text")
    pooled_rows = own.mapInArrow(pool, "doc_id long, h long, y int, x array<float>")
    rows = pooled_rows.groupBy("doc_id").agg(F.min_by(F.struct("y", "x"), "h").alias("r")).select("r.*").collect()
    x, y = np.array([r["x"] for r in rows], np.float64), np.array([r["y"] for r in rows], np.float64)
    if len(y) < 2 or len(set(y.tolist())) < 2:
        width = 2 * WIDTH + 4
        return Network(np.zeros(width), np.ones(width), np.zeros((width, HIDDEN)), np.zeros(HIDDEN), np.zeros(HIDDEN), 0.0)
    by = np.lexsort((*x.T, y))
    return fit_network(x[by], y[by])


def predict(docs: DataFrame, vectors: np.ndarray, net: Network, cut: float = CUT) -> DataFrame:
    """docs with `score`, the calibrated probability of label 1, and `predicted`, whether it reaches `cut`.

    A null text is an empty one: both are scored by the network's answer to no words. Repeated rows get the same
    score; other columns pass through, columns of these names give way.
    """
    docs = docs.drop("score", "predicted")
    fields = [f.name for f in docs.schema.fields]
    sent = docs.sparkSession.sparkContext.broadcast((with_squares(vectors), net))

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        known = Slots()
        table, by = sent.value
        for batch in batches:
            for at, texts in _portions(batch):
                p = by.probability(pooled(texts, table, known))
                yield pa.RecordBatch.from_arrays([*batch.select(fields).slice(at, len(texts)).columns, pa.array(p), pa.array((p >= cut).astype(np.int32))], [*fields, "score", "predicted"])

    return docs.mapInArrow(run, T.StructType([*docs.schema.fields, T.StructField("score", T.DoubleType()), T.StructField("predicted", T.IntegerType())]))
