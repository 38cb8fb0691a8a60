"""Toxicity by a classifier chain: linear models in a fixed order, each fed with the earlier ones' probabilities.

In training, the earlier probabilities of a row come from models that haven't seen it (out of fold), as
they will for rows to be judged. Texts are known by their whole words, and by stems (first bytes) that several of
their words share: in an inflected language no single form of an offensive word need be frequent.
"""

from __future__ import annotations

from collections.abc import Iterator
from dataclasses import dataclass, field

import numpy as np
import pyarrow as pa
import xxhash
from pyspark.sql import DataFrame
from pyspark.sql import functions as F
from pyspark.sql import types as T

#: Words are hashed to this many slots, stems to as many after them; of either, a model keeps so many slots, those that
#: tell its classes apart best.
SLOTS, KEPT = 1 << 18, 512
#: Lengths of stems in bytes, and in how many words of a text a stem must be to count.
STEMS, SHARED = range(4, 10), 3
#: Standard errors by which a slot's shares must differ, in one language or in all: words that occur by chance stay out.
APART = 5.0
FOLDS, STEPS, PENALTY = 5, 200, 1e-4
#: Labelled rows, by the hash of their id, that the chain is fitted on at most.
SAMPLE = 8_000
CUT = 0.5
#: Toxic by a whole word, by a stem, and at all. The labels say the last; the first two are derived from them.
CHAIN = ("word", "stem", "toxic")
_FOLD = bytes(c + 32 if 65 <= c <= 90 else c if c >= 128 or 48 <= c <= 57 or 97 <= c <= 122 else 32 for c in range(256))
_CHUNK = 3_000_000


def slot(word: bytes) -> int:
    return xxhash.xxh64_intdigest(word) % SLOTS


def _slots(word: bytes) -> tuple[int, ...]:
    """The slot of a word and those of its stems."""
    return slot(word), *(SLOTS + slot(word[:n] + b"*") for n in STEMS if n <= len(word))


class _Slots(dict):
    """Of each word its slots."""

    def __missing__(self, word: bytes) -> np.ndarray:
        if len(self) >= 300_000:
            self.clear()
        self[word] = s = np.array(_slots(word), np.int32)
        return s


class _Marks(dict):
    """Of each word the place in `found` of those of its slots that are `kept`: 0 if none is."""

    def __init__(self, kept: np.ndarray):
        self.kept, self.places, self.found = set(kept.tolist()), {(): 0}, [np.zeros(0, np.int32)]

    def __missing__(self, word: bytes) -> int:
        if len(self) >= 300_000:
            self.clear()
        own = tuple(s for s in _slots(word) if s in self.kept)
        at = self.places.setdefault(own, len(self.found))
        if at == len(self.found):
            self.found.append(np.array(own, np.int32))
        self[word] = at
        return at


def _portions(batch: pa.RecordBatch) -> Iterator[tuple[int, list[bytes | None]]]:
    texts = batch.column("text").cast(pa.binary()).to_pylist()
    part = np.cumsum([len(t or b"") for t in texts]) // _CHUNK
    for k in np.unique(part):
        at = np.flatnonzero(part == k)
        yield int(at[0]), texts[at[0] : at[-1] + 1]


def _split(text: bytes | None) -> list[bytes]:
    return (text or b"").translate(_FOLD).split()


def _distinct(flat: list[np.ndarray]) -> np.ndarray:
    """The distinct slots of a text's words, from those of each word: of stems, those that enough words have."""
    slots, n = np.unique(np.concatenate([np.zeros(0, np.int32), *flat]), return_counts=True)
    return slots[(slots < SLOTS) | (n >= SHARED)]


def _words(text: bytes | None, known: _Slots) -> np.ndarray:
    return _distinct([known[w] for w in _split(text)])


def _marked(text: bytes | None, known: _Marks) -> np.ndarray:
    """_words() without the slots that no model keeps."""
    own = _split(text)
    at = np.fromiter(map(known.__getitem__, own), np.int32, len(own))
    return _distinct([known.found[k] for k in at[at > 0]])


@dataclass
class Linear:
    slots: np.ndarray
    weights: np.ndarray
    earlier: np.ndarray
    bias: float

    def probability(self, present: np.ndarray, earlier: np.ndarray) -> np.ndarray:
        """present: rows by kept slots; earlier: rows by earlier categories."""
        return 1 / (1 + np.exp(-np.clip(present @ self.weights + earlier @ self.earlier + self.bias, -40, 40)))


def _matrix(rows: list[np.ndarray], slots: np.ndarray) -> np.ndarray:
    out = np.zeros((len(rows), len(slots)), np.float32)
    if len(rows) and len(slots):
        doc = np.repeat(np.arange(len(rows)), [len(r) for r in rows])
        flat = np.concatenate(rows)
        at = np.minimum(np.searchsorted(slots, flat), len(slots) - 1)
        hit = slots[at] == flat
        out[doc[hit], at[hit]] = 1
    return out


def _apart(rows: list[np.ndarray], y: np.ndarray, groups: np.ndarray) -> np.ndarray:
    """The slots whose share differs most between the classes, in standard errors: among all rows, or those of a group."""
    z, counts = np.zeros(2 * SLOTS), []
    for g in np.unique(groups):
        inside = np.flatnonzero(groups == g)
        own, of = [rows[i] for i in inside], y[inside]
        flat, owner = np.concatenate([np.zeros(0, np.int32), *own]), np.repeat(of > 0, [len(r) for r in own])
        counts.append((of.sum(), len(of) - of.sum(), np.bincount(flat[owner], minlength=2 * SLOTS), np.bincount(flat[~owner], minlength=2 * SLOTS)))
    every = [tuple(sum(x) for x in zip(*counts))] if len(counts) > 1 else []
    for n1, n0, with1, with0 in counts + every:
        n1, n0 = max(1.0, n1), max(1.0, n0)
        p = (with1 + with0 + 1) / (n1 + n0 + 2)
        z = np.maximum(z, np.abs(with1 / n1 - with0 / n0) / np.sqrt(p * (1 - p) * (1 / n1 + 1 / n0)))
    far = np.flatnonzero(z >= APART)
    far = far[np.argsort(-z[far], kind="stable")]
    return np.sort(np.concatenate([far[far < SLOTS][:KEPT], far[far >= SLOTS][:KEPT]]))


def _fit(rows: list[np.ndarray], earlier: np.ndarray, y: np.ndarray, groups: np.ndarray) -> Linear:
    """Logistic regression on the slots of _apart()."""
    slots = _apart(rows, y, groups)
    x = np.hstack([_matrix(rows, slots), earlier.astype(np.float32), np.ones((len(y), 1), np.float32)])
    w, best = np.zeros(x.shape[1], np.float32), np.zeros(x.shape[1], np.float32)
    rate = 1.0
    for step in range(STEPS):  # accelerated gradient descent
        ahead = best + step / (step + 3) * (best - w)
        w = best
        off = (1 / (1 + np.exp(-np.clip(x @ ahead, -40, 40))) - y) / len(y)
        g = x.T @ off.astype(np.float32) + PENALTY * np.r_[ahead[:-1], 0]
        best = (ahead - rate * g).astype(np.float32)
    return Linear(slots, best[: len(slots)].astype(float), best[len(slots) : -1].astype(float), float(best[-1]))


@dataclass
class Chain:
    names: tuple[str, ...]
    models: list[Linear] = field(default_factory=list)

    def probabilities(self, rows: list[np.ndarray]) -> np.ndarray:
        out = np.zeros((len(rows), len(self.names)))
        for k, m in enumerate(self.models):
            out[:, k] = m.probability(_matrix(rows, m.slots), out[:, :k])
        return out


def fit_chain(rows: list[np.ndarray], labels: dict[str, np.ndarray], names: tuple[str, ...] = CHAIN, groups: np.ndarray | None = None) -> Chain:
    """The chain of `names` for rows of slots; labels[name] is 0 or 1 for each row. Fold of a row: its place modulo FOLDS.
    groups: the group of each row (its language), by numbers; without it all rows are of one."""
    chain, n = Chain(names), len(rows)
    groups = np.zeros(n, int) if groups is None else groups
    fold, held = np.arange(n) % FOLDS, np.zeros((n, len(names)))
    for k, name in enumerate(names):
        y = labels[name].astype(np.float64)
        for f in range(FOLDS):
            inside, out = np.flatnonzero(fold != f), np.flatnonzero(fold == f)
            m = _fit([rows[i] for i in inside], held[inside, :k], y[inside], groups[inside])
            held[out, k] = m.probability(_matrix([rows[i] for i in out], m.slots), held[out, :k])
        chain.models.append(_fit(rows, held[:, :k], y, groups))
    return chain


def fit(docs: DataFrame, labels: DataFrame, label: str = "toxic", sample: int = SAMPLE) -> Chain:
    """The chain for docs (doc_id, text, and lang if there is one) with labels (doc_id, 0 or 1): at most `sample` labelled ids, those of
    the smallest hashes, each with one of its rows (the one of the smallest hash of the text). Rows of a null label aren't used; without labels everything is clean."""
    known = labels.select(F.col("doc_id").cast("long").alias("doc_id"), F.col(label).cast("int").alias("y")).filter("y IN (0, 1)").groupBy("doc_id").agg(F.max("y").alias("y"))
    ids = known.orderBy(F.xxhash64("doc_id")).limit(sample)

    def gather(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        words = _Slots()
        for batch in batches:
            for at, texts in _portions(batch):
                blobs = [_words(t, words).tobytes() for t in texts]
                yield pa.RecordBatch.from_arrays([*(batch.column(c).slice(at, len(texts)) for c in ("doc_id", "h", "y", "lang")), pa.array(blobs, pa.binary())], ["doc_id", "h", "y", "lang", "slots"])

    lang = (F.col("lang").cast("string") if "lang" in docs.columns else F.lit(None).cast("string")).alias("lang")
    own = docs.select(F.col("doc_id").cast("long").alias("doc_id"), lang, "text").join(F.broadcast(ids), "doc_id").withColumn("h", F.xxhash64("text"))
    rows = own.mapInArrow(gather, "doc_id long, h long, y int, lang string, slots binary")
    found = rows.groupBy("doc_id").agg(F.min_by(F.struct("y", "lang", "slots"), "h").alias("r")).select("doc_id", "r.*").collect()
    found.sort(key=lambda r: (xxhash.xxh64_intdigest(str(r["doc_id"]).encode()), bytes(r["slots"])))
    if not found:
        return Chain(CHAIN)
    rows = [np.frombuffer(bytes(r["slots"]), np.int32) for r in found]
    toxic = np.array([r["y"] for r in found])
    groups = np.unique([r["lang"] or "" for r in found], return_inverse=True)[1]
    apart = _apart(rows, toxic, groups)
    parts = {"word": apart[apart < SLOTS], "stem": apart[apart >= SLOTS]}
    weak = {name: toxic * np.array([np.isin(own, r).any() for r in rows]) for name, own in parts.items()}
    return fit_chain(rows, weak | {"toxic": toxic}, groups=groups)


def predict(docs: DataFrame, chain: Chain, cut: float = CUT) -> DataFrame:
    """docs with p_<category> for each link of the chain, and `toxic`: whether the last probability reaches `cut`.

    A null text is an empty one; repeated rows get the same; other columns pass through, columns of these names
    give way. A chain without models gives probabilities of 0.
    """
    new = [f"p_{name}" for name in chain.names]
    docs = docs.drop(*new, "toxic")
    fields = [f.name for f in docs.schema.fields]
    sent = docs.sparkSession.sparkContext.broadcast(chain)

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        words = _Marks(np.unique(np.concatenate([np.zeros(0, np.int64), *(m.slots for m in sent.value.models)])))
        for batch in batches:
            for at, texts in _portions(batch):
                p = sent.value.probabilities([_marked(t, words) for t in texts])
                yield pa.RecordBatch.from_arrays([*batch.select(fields).slice(at, len(texts)).columns, *(pa.array(p[:, k]) for k in range(len(new))), pa.array(p[:, -1] >= cut)], [*fields, *new, "toxic"])

    return docs.mapInArrow(run, T.StructType([*docs.schema.fields, *(T.StructField(c, T.DoubleType()) for c in new), T.StructField("toxic", T.BooleanType())]))
