"""Interpolated modified Kneser-Ney model of any order: counted in Spark, kept as sorted hash arrays, mapped by workers.

Words are known by 64-bit hashes, n-grams by a hash of theirs, and an n-gram's bucket is a range of that hash: no word,
however frequent, makes a bucket large. A bucket of the highest order sums its counts, writes them as sorted arrays to a
file of the shared folder, and sends on what it knows of the contexts (how often they are followed, and by how many words
seen once, twice, more often) and of the n-grams shorter by a word (how many words they follow). Those are the
counts of the next lower order, and so on down to words.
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

from hopindex.llm.common import mix, shared_path
from hopindex.llm.store import Store

ORDER = 2
#: Bytes of text of a bucket, and tokens that a worker holds at once.
BUCKET_BYTES, TOKENS = 24_000_000, 2_000_000
_BEGIN, _END = (np.uint64(xxhash.xxh64_intdigest(b"\x00" + x)) for x in (b"begin", b"end"))
#: Multipliers by the place from an n-gram's last word, so that the hash of what is left of its first word is made alike.
_PLACE = mix(np.arange(101, 133)) | np.uint64(1)
_MARKS = np.array([_END, _BEGIN])
#: Kinds of rows: n-grams, contexts, and totals of an order.
_GRAM, _CONTEXT, _TOTAL = 0, 1, 2


def _key(words: list[np.ndarray]) -> np.ndarray:
    """The hash of n-grams, of which `words` has the last words first."""
    total = np.full(len(words[0]), len(words), np.uint64)
    for w, m in zip(words, _PLACE, strict=False):
        total = total + w * m
    return mix(total)


def _bucket(keys: np.ndarray, buckets: int) -> np.ndarray:
    return ((keys >> np.uint64(32)) * np.uint64(buckets) >> np.uint64(32)).astype(np.int32)


@dataclass
class Tokens:
    """Tokens of some documents: each distinct word's hash, and for every token its word and those before it."""

    hashes: np.ndarray
    words: list[np.ndarray]
    ends: np.ndarray

    def grams(self) -> Iterator[tuple[np.ndarray, np.ndarray]]:
        """Of each order, where the distinct n-grams occur first, and each token's n-gram."""
        code, width = self.words[0], len(self.hashes)
        for k in range(len(self.words)):
            _, first, code = np.unique(code if k == 0 else code * width + self.words[k], return_index=True, return_inverse=True)
            yield first, code


def tokenize(texts: list[bytes | None], order: int) -> Tokens:
    """Words of A-Z in lower case, split at ASCII white space; each text closes with an end, and begins stand before it."""
    ids: dict[bytes, int] = {}
    number: list[int] = []
    ends: list[int] = []
    for t in texts:
        # 0 is the end, 1 the begin.
        number += [ids.setdefault(w, len(ids) + 2) for w in (t or b"").lower().split()]
        number.append(0)
        ends.append(len(number))
    hashes = np.concatenate([_MARKS, np.fromiter(map(xxhash.xxh64_intdigest, ids), np.uint64, len(ids))])
    words = [np.array(number, np.int64)]
    starts = np.array([0, *ends[:-1]], np.int64)
    for _ in range(order - 1):
        before = np.r_[1, words[-1][:-1]] if len(number) else words[0]
        before[starts[: len(ends)]] = 1
        words.append(before)
    return Tokens(hashes, words, np.array(ends, np.int64))


def _portions(batch: pa.RecordBatch) -> Iterator[tuple[int, list[bytes | None]]]:
    texts = batch.column("text").cast(pa.binary()).to_pylist()
    part = np.cumsum([len(t or b"") for t in texts]) // (6 * TOKENS)
    for k in np.unique(part):
        at = np.flatnonzero(part == k)
        yield int(at[0]), texts[at[0] : at[-1] + 1]


def _sums(keys: np.ndarray, *values: np.ndarray) -> tuple[np.ndarray, ...]:
    """Distinct keys, sorted, where each stood, and its sums."""
    order = np.argsort(keys)
    keys = keys[order]
    at = np.flatnonzero(np.r_[True, keys[1:] != keys[:-1]][: len(keys)])
    return keys[at], order[at], *(np.add.reduceat(v[order], at) if len(at) else v[:0] for v in values)


_SCHEMA = "kind int, bucket int, parts array<binary>"
_ROWS = pa.schema([("kind", pa.int32()), ("bucket", pa.int32()), ("parts", pa.list_(pa.binary()))])


def _tight(values: np.ndarray) -> np.ndarray:
    """Whole numbers from 0 in as few bytes as the largest needs."""
    most = int(values.max(initial=0))
    return values.astype(next(t for t in (np.uint8, np.uint16, np.uint32, np.uint64) if most <= np.iinfo(t).max))


def _packed(hashes: list[np.ndarray], values: list[np.ndarray]) -> list[bytes]:
    """Rows of hashes and counts in few bytes: each distinct hash once, places in that list, in order of the first column."""
    listed, place = np.unique(np.concatenate(hashes), return_inverse=True)
    place = place.reshape(len(hashes), -1)
    by = np.argsort(place[0], kind="stable")
    steps = np.diff(place[0][by], prepend=0)
    columns = [_tight(x) for x in (steps, *(p[by] for p in place[1:]), *(v[by] for v in values))]
    return [listed.tobytes(), *(bytes([c.itemsize]) + c.tobytes() for c in columns)]


def _unpacked(parts: list[bytes], hashes: int) -> list[np.ndarray]:
    """The columns of _packed(): hashes, then counts."""
    listed = np.frombuffer(parts[0], np.uint64)
    columns = [np.frombuffer(p, f"u{p[0]}", offset=1).astype(np.int64) for p in parts[1:]]
    columns[0] = np.cumsum(columns[0])
    return [listed[c] for c in columns[:hashes]] + columns[hashes:]


def _dealt(kind: int, bucket: np.ndarray, hashes: list[np.ndarray], values: list[np.ndarray]) -> pa.RecordBatch:
    """A row for each bucket that gets something, so there are never more rows than n-grams."""
    by = np.argsort(bucket, kind="stable")
    bucket = bucket[by]
    edges = np.flatnonzero(np.r_[True, bucket[1:] != bucket[:-1], True]) if len(bucket) else np.zeros(1, np.int64)
    rows = [{"kind": kind, "bucket": int(bucket[a]), "parts": _packed([h[by[a:b]] for h in hashes], [v[by[a:b]] for v in values])} for a, b in zip(edges[:-1], edges[1:], strict=True)]
    return pa.RecordBatch.from_pylist(rows, _ROWS)


def _counter(order: int, buckets: int):
    def count(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        """The distinct n-grams of a portion, with counts."""
        for batch in batches:
            for _, texts in _portions(batch):
                t = tokenize(texts, order)
                for first, code in t.grams():
                    pass
                words = [t.hashes[w[first]] for w in t.words]
                yield _dealt(_GRAM, _bucket(_key(words), buckets), words, [np.bincount(code, minlength=len(first))])

    return count


def _step(store: Store, order: int, level: int, buckets: int):
    """Takes in the n-grams of `level` and the contexts of the level above, by bucket, writes both, and gives the
    contexts of this level and the n-grams of the next lower; totals pass on."""

    def write(name: str, keys: np.ndarray, *values: np.ndarray) -> None:
        store.write(f"{name}.key", keys)
        store.write(f"{name}.n", _tight(np.stack(values, axis=1)))

    def gathered(table: pa.Table, hashes: int) -> list[np.ndarray]:
        parts = [_unpacked(r, hashes) for r in table.column("parts").to_pylist()]
        return [np.concatenate(c) for c in zip(*parts, strict=True)]

    def run(table: pa.Table) -> pa.Table:
        kind, bucket = table.column("kind")[0].as_py(), table.column("bucket")[0].as_py()
        if kind == _TOTAL:
            return table
        out: list[pa.RecordBatch] = []
        if kind == _CONTEXT:
            keys, _, *v = _sums(*gathered(table, 1))
            write(f"context-{level + 1}-{bucket}", keys, *v)
        else:
            held = gathered(table, level)
            words = held[:level]
            # The highest order has its tokens for its counts.
            keys, at, n, raw = _sums(_key(words), held[level], held[-1])
            words = [w[at] for w in words]
            del held
            if level > 1:
                write(f"gram-{level}-{bucket}", keys, n)
                context, _, *v = _sums(_key(words[1:]), n, (n == 1).astype(np.int64), (n == 2).astype(np.int64), (n > 2).astype(np.int64))
                out.append(_dealt(_CONTEXT, _bucket(context, buckets), [context], v))
                short, at, before, often = _sums(_key(words[:-1]), np.ones(len(n), np.int64), raw)
                out.append(_dealt(_GRAM, _bucket(short, buckets), [w[at] for w in words[:-1]], [before, often]))
            else:
                write(f"word-{bucket}", keys, raw, n)
            seen = np.bincount(np.minimum(n, 5), minlength=6)
            # How many n-grams of this order have counts 1 to 4, how many there are, their counts and tokens.
            numbers = np.array([level, *seen[1:5], len(n), n.sum(), raw.sum()], np.int64)
            out.append(pa.RecordBatch.from_pylist([{"kind": _TOTAL, "bucket": bucket, "parts": [numbers.tobytes()]}], _ROWS))
        return pa.Table.from_batches(out, _ROWS)

    return run


def _discounts(seen: np.ndarray) -> np.ndarray:
    """Discounts for counts 0, 1, 2 and more, from how many have counts 1 to 4."""
    n = [0, *map(int, seen[:4])]
    y = n[1] / (n[1] + 2 * n[2]) if n[1] else 0.0
    out = [0.0]
    for k in (1, 2, 3):
        d = k - (k + 1) * y * n[k + 1] / n[k] if n[k] else k / 2
        out.append(min(max(d, 0.05), k - 0.05))
    return np.array(out)


@dataclass
class Model:
    """What is in the store, with the totals; small enough for every task."""

    uri: str
    order: int
    buckets: int
    tokens: int
    words: int
    discounts: dict[int, np.ndarray] = field(default_factory=dict)
    continuations: int = 0
    lower: float = 1.0


def train(docs: DataFrame, order: int = ORDER, bucket_bytes: int = BUCKET_BYTES) -> Model:
    """The model of all rows of docs (text); a null text is an empty one: an end alone. What is gathered
    grows with the text and stays in the shared folder; the driver adds up eight numbers a bucket and order."""
    if not 1 <= order <= len(_PLACE):
        raise ValueError(f"an order from 1 to {len(_PLACE)}, not {order}")
    spark = docs.sparkSession
    size = docs.agg(F.sum(F.octet_length("text"))).first()[0] or 0
    buckets = max(1, -(-int(size) // bucket_bytes))
    store = Store(shared_path(spark, "ngrams"))
    rows = docs.select("text").mapInArrow(_counter(order, buckets), _SCHEMA)
    for level in range(order, 0, -1):
        rows = rows.groupBy("kind", "bucket").applyInArrow(_step(store, order, level, buckets), _SCHEMA)
    totals = np.zeros((order + 1, 7), np.int64)
    for r in rows.select(F.explode("parts").alias("numbers")).toLocalIterator():
        level, *numbers = np.frombuffer(r["numbers"], np.int64).tolist()
        totals[level] += numbers
    d = {k: _discounts(totals[k]) for k in range(1, order + 1)}
    once, twice, _, _, known, all_of, tokens = totals[1].tolist()
    held = d[1][1] * once + d[1][2] * twice + d[1][3] * (known - once - twice)
    return Model(store.uri, order, buckets, tokens, known, d, all_of, held / all_of if all_of else 1.0)


class Scorer:
    def __init__(self, model: Model):
        self.model, self.store = model, Store(model.uri)
        self.open: dict[str, tuple[np.ndarray, np.ndarray]] = {}

    def _arrays(self, name: str) -> tuple[np.ndarray, np.ndarray]:
        """Keys and values of a file; a bucket that got nothing has no file."""
        if name in self.open:
            return self.open[name]
        if not self.store.has(f"{name}.key"):
            found = np.zeros(0, np.uint64), np.zeros(0, np.uint8)
        else:
            found = self.store.read(f"{name}.key", np.uint64), self.store.read(f"{name}.n", np.uint8)
        if self.store.path is not None:
            self.open[name] = found
        return found

    def _look(self, kind: str, width: int, keys: np.ndarray) -> np.ndarray:
        """The stored values of keys, 0 where there are none; of the buckets concerned alone, keys in order."""
        out = np.zeros((len(keys), width), np.int64)
        order = np.argsort(keys)
        # Buckets are ranges of the hash, so keys in order are in the order of buckets too.
        bucket = _bucket(keys[order], self.model.buckets)
        edges = np.flatnonzero(np.r_[True, bucket[1:] != bucket[:-1], True]) if len(keys) else np.zeros(1, np.int64)
        for a, b in zip(edges[:-1], edges[1:], strict=True):
            at = order[a:b]
            stored, raw = self._arrays(f"{kind}-{bucket[a]}")
            if len(stored):
                values = raw.view(f"u{len(raw) // (width * len(stored))}").reshape(-1, width)
                place = np.minimum(np.searchsorted(stored, keys[at]), len(stored) - 1)
                hit = stored[place] == keys[at]
                out[at[hit]] = values[place[hit]].astype(np.int64)
        return out

    def score(self, texts: list[bytes | None]) -> dict[str, np.ndarray]:
        m, t = self.model, tokenize(texts, self.model.order)
        p = own = tokens = np.zeros(0)
        for k, (first, code) in enumerate(t.grams(), 1):
            words = [t.hashes[w[first]] for w in t.words[:k]]
            if k == 1:
                known = self._look("word", 2, _key(words))
                tokens, n = known[:, 0][code], known[:, 1]
                p = (n - m.discounts[1][np.minimum(n, 3)]) / max(1, m.continuations) + m.lower / (m.words + 1)
            else:
                n = self._look(f"gram-{k}", 1, _key(words))[:, 0]
                context, which = np.unique(_key(words[1:]), return_inverse=True)
                seen = self._look(f"context-{k}", 4, context)[which]
                below = p[own[first]]
                p = np.where(seen[:, 0] > 0, (n - m.discounts[k][np.minimum(n, 3)] + seen[:, 1:] @ m.discounts[k][1:] * below) / np.maximum(seen[:, 0], 1), below)
            own = code
        base = np.log10((tokens + 0.5) / (m.tokens + 0.5 * (m.words + 1)))
        at = np.r_[0, t.ends[:-1]]
        return {
            "n_tokens": t.ends - at, "n_known": np.add.reduceat((tokens > 0).astype(np.int64), at),
            "base_score": np.add.reduceat(base, at), "score": np.add.reduceat(np.log10(p)[own], at),
        }


def score(docs: DataFrame, model: Model) -> DataFrame:
    """docs with n_tokens, n_known, train_tokens, base_score and score (log10 of the text's probability).

    Null texts are empty ones and have one token, the end. Repeated rows are scored each for itself; other columns pass
    through, columns of these names give way. A model of no documents spreads all on the unknown word.
    perplexity() turns a score to a perplexity.
    """
    new = [("n_tokens", T.LongType()), ("n_known", T.LongType()), ("train_tokens", T.LongType()), ("base_score", T.DoubleType()), ("score", T.DoubleType())]
    docs = docs.drop(*(c for c, _ in new))
    fields = [f.name for f in docs.schema.fields]

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        by = Scorer(model)
        for batch in batches:
            for at, texts in _portions(batch):
                r = by.score(texts)
                r["train_tokens"] = np.full(len(texts), model.tokens, np.int64)
                yield pa.RecordBatch.from_arrays([*batch.select(fields).slice(at, len(texts)).columns, *(pa.array(r[c]) for c, _ in new)], [*fields, *(c for c, _ in new)])

    return docs.mapInArrow(run, T.StructType([*docs.schema.fields, *(T.StructField(c, k) for c, k in new)]))


def perplexity(score: str = "score", tokens: str = "n_tokens"):
    return F.pow(F.lit(10.0), -F.col(score) / F.col(tokens))
