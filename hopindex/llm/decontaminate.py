"""Benchmark decontamination with an FM-index per training shard.

Each task gathers whole documents into shards of a bounded number of words, indexes a shard, searches
all phrases backwards through it, locates the occurrences and merges them to spans of words.
"""

from __future__ import annotations

from collections.abc import Iterator
from itertools import repeat

import numpy as np
import pyarrow as pa
from pyspark.sql import DataFrame
from pyspark.sql import functions as F
from pyspark.sql import types as T

from hopindex.llm.common import runs
from hopindex.llm.fm_index import FMIndex

WINDOW = 13
SHARD_WORDS = 1_000_000
#: Text of benchmark items that one pass may broadcast (some 60 bytes of arrays a word); more items are searched in further passes.
BLOCK_BYTES = 4_000_000
_CLOSE = b"\x01"
_FOLD = bytes(c + 32 if 65 <= c <= 90 else c if c >= 128 or 48 <= c <= 57 or 97 <= c <= 122 else 32 for c in range(256))

FOUND = T.StructType([
    T.StructField("n_words", T.LongType()),
    T.StructField("spans", T.ArrayType(T.StructType([T.StructField("first", T.LongType()), T.StructField("after", T.LongType())]))),
    T.StructField("item_ids", T.ArrayType(T.LongType())),
])


def words_of(text: bytes | None) -> list[bytes]:
    """Words with A-Z lower-cased: letters a-z, digits and everything beyond ASCII."""
    return (text or b"").translate(_FOLD).split()


def _numbers(text: bytes | None, vocabulary: dict[bytes, int]) -> np.ndarray:
    """The words of a text as numbers, 1 if it isn't in the vocabulary, and 0 after the last."""
    words = words_of(text)
    words.append(_CLOSE)
    return np.fromiter(map(vocabulary.get, words, repeat(1)), np.int32, len(words))


class Phrases:
    """The distinct windows of a block of items, in the numbers of the block's own vocabulary (from 2; 1 is any other word),
    as arrays: `rows` padded with 0, `lengths`, and of window k the ids `owner[start[k] : start[k + 1]]`, sorted."""

    def __init__(self, items: list[tuple[int, str]], window: int):
        self.vocabulary: dict[bytes, int] = {_CLOSE: 0}
        rows, sizes, ids = [np.zeros((0, window), np.int32)], [np.zeros(0, np.int32)], [np.zeros(0, np.int64)]
        for item, text in items:
            numbers = np.array([self.vocabulary.setdefault(w, len(self.vocabulary) + 1) for w in words_of(text.encode())], np.int32)
            if not len(numbers):
                continue
            if len(numbers) >= window:
                rows.append(np.lib.stride_tricks.sliding_window_view(numbers, window))
            else:
                rows.append(np.pad(numbers, (0, window - len(numbers)))[None, :])
            sizes.append(np.full(len(rows[-1]), min(len(numbers), window), np.int32))
            ids.append(np.full(len(rows[-1]), item, np.int64))
        self.alphabet = len(self.vocabulary) + 1
        every = np.ascontiguousarray(np.concatenate(rows))
        # Padded with 0, which no word has, windows of different lengths differ.
        _, first, which = np.unique(every.view(np.dtype((np.void, every.itemsize * window))).ravel(), return_index=True, return_inverse=True)
        self.rows, self.lengths = every[first], np.concatenate(sizes)[first].astype(np.int64)
        owner = np.concatenate(ids)
        order = np.lexsort((owner, which))
        which, owner = which[order], owner[order]
        new = np.r_[True, (which[1:] != which[:-1]) | (owner[1:] != owner[:-1])][: len(which)]
        self.owner = owner[new]
        self.start = np.searchsorted(which[new], np.arange(len(first) + 1))


def search(texts: list[bytes | None], phrases: Phrases) -> tuple[np.ndarray, list[list[tuple[int, int]]], list[list[int]]]:
    """Number of words, merged spans [first, after) and sorted item ids for each text, by one FM-index."""
    # Text by text, so that the words of one at a time are Python's.
    symbols = np.concatenate([_numbers(t, phrases.vocabulary) for t in texts] or [np.zeros(0, np.int32)])
    ends = np.flatnonzero(symbols == 0)
    starts = np.r_[0, ends[:-1] + 1]
    spans: list[list[tuple[int, int]]] = [[] for _ in texts]
    items: list[list[int]] = [[] for _ in texts]
    if len(phrases.rows):
        index = FMIndex(symbols, phrases.alphabet)
        which, place = index.locate(*index.find(phrases.rows, phrases.lengths))
        step = np.zeros(len(symbols) + 1, np.int32)
        np.add.at(step, place, 1)
        np.add.at(step, place + phrases.lengths[which], -1)
        covered = np.r_[0, (np.cumsum(step) > 0).astype(np.int8), 0]
        edge = np.diff(covered)
        first, after = np.flatnonzero(edge == 1), np.flatnonzero(edge == -1)
        doc = np.searchsorted(ends, first)
        for d, a, b in zip(doc.tolist(), (first - starts[doc]).tolist(), (after - starts[doc]).tolist(), strict=True):
            spans[d].append((a, b))
        pair = np.unique(np.searchsorted(ends, place) * len(phrases.rows) + which)
        doc, phrase = pair // len(phrases.rows), pair % len(phrases.rows)
        n = phrases.start[phrase + 1] - phrases.start[phrase]
        doc, item = np.repeat(doc, n), phrases.owner[np.repeat(phrases.start[phrase], n) + runs(n)]
        by = np.lexsort((item, doc))
        doc, item = doc[by], item[by]
        new = np.r_[True, (doc[1:] != doc[:-1]) | (item[1:] != item[:-1])][: len(doc)]
        for d, i in zip(doc[new].tolist(), item[new].tolist(), strict=True):
            items[d].append(i)
    return ends - starts, spans, items


def _joined(a: list[tuple[int, int]], b: list[tuple[int, int]]) -> list[tuple[int, int]]:
    out: list[tuple[int, int]] = []
    for first, after in sorted(a + b):
        if out and first <= out[-1][1]:
            out[-1] = (out[-1][0], max(out[-1][1], after))
        else:
            out.append((first, after))
    return out


def _pass(docs: DataFrame, text: str, phrases, again: bool) -> DataFrame:
    own = [f for f in docs.schema.fields if f.name != "found"]
    schema = T.StructType([*own, T.StructField("found", FOUND)])

    def shards(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        value = phrases.value
        for batch in batches:
            texts = batch.column(text).cast(pa.binary()).to_pylist()
            earlier = batch.column("found").to_pylist() if again else [None] * len(texts)
            #: About six bytes a word: a batch is cut into shards of whole documents.
            shard = np.cumsum([len(t or b"") for t in texts]) // (6 * SHARD_WORDS)
            for k in np.unique(shard):
                at = np.flatnonzero(shard == k)
                low, high = int(at[0]), int(at[-1]) + 1
                counts, spans, items = search(texts[low:high], value)
                rows = []
                for n, s, i, e in zip(counts.tolist(), spans, items, earlier[low:high], strict=True):
                    if e:
                        s = _joined([(x["first"], x["after"]) for x in e["spans"]], s)
                        i = sorted({*e["item_ids"], *i})
                    rows.append({"n_words": n, "spans": [{"first": a, "after": b} for a, b in s], "item_ids": i})
                kept = batch.select([f.name for f in own]).slice(low, high - low)
                found = pa.array(rows, pa.struct([("n_words", pa.int64()), ("spans", pa.list_(pa.struct([("first", pa.int64()), ("after", pa.int64())]))), ("item_ids", pa.list_(pa.int64()))]))
                yield pa.RecordBatch.from_arrays([*kept.columns, found], [f.name for f in schema.fields])

    return docs.mapInArrow(shards, schema)


def contamination(docs: DataFrame, benchmark: DataFrame, text: str = "text", window: int = WINDOW, block_bytes: int = BLOCK_BYTES) -> DataFrame:
    """docs with a column `found`: number of words, spans of words that occur in items, ids of these items.

    benchmark has item_id and text. A null text has no words; an item without words, without text or
    without id is never found; repeated rows are judged each for itself; other columns pass through (a
    column of docs named `found` gives way). Items are broadcast in blocks of about `block_bytes`, one
    pass over the documents for each; the blocks are hashed by item, so all have about this size.
    """
    items = benchmark.select(F.col("item_id").cast("long").alias("item_id"), F.col("text").alias("text")).dropna()
    size = items.agg(F.sum(F.octet_length("text")).alias("b")).first()["b"] or 0
    blocks = int(size // block_bytes) + 1
    out = docs.drop("found")
    for k in range(blocks):
        rows = items.filter(F.pmod(F.xxhash64("item_id", "text"), F.lit(blocks)) == k).toLocalIterator()
        value = docs.sparkSession.sparkContext.broadcast(Phrases([(r["item_id"], r["text"]) for r in rows], window))
        out = _pass(out, text, value, again=k > 0)
    return out


def n_hit():
    return F.aggregate("found.spans", F.lit(0).cast("long"), lambda a, s: a + s["after"] - s["first"])


def contaminated():
    """At least a twentieth of the words, and one at least, lie in windows."""
    return (n_hit() > 0) & (20 * n_hit() >= F.col("found.n_words"))


def digest(found: DataFrame) -> DataFrame:
    """The contract's columns for documents with `found`."""
    ids = F.array_sort(F.transform("found.item_ids", lambda x: x.cast("string")))
    return found.select(
        "doc_id", F.col("found.n_words").alias("n_words"), n_hit().alias("n_hit"), F.size("found.item_ids").cast("long").alias("n_items"),
        F.sha2(F.concat_ws(",", ids), 256).alias("items_sha256"), contaminated().alias("contaminated"),
    )


def remove_spans(found: DataFrame, text: str = "text") -> DataFrame:
    """found with the words of its spans cut out of the text; the text around them stays as it was."""

    def cut(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        for batch in batches:
            out = []
            for value, hit in zip(batch.column(text).cast(pa.binary()).to_pylist(), batch.column("found").to_pylist(), strict=True):
                if value is None or not hit["spans"]:
                    out.append(value)
                    continue
                mask = np.frombuffer(value.translate(_FOLD), np.uint8) != 32
                edge = np.diff(np.r_[0, mask.astype(np.int8), 0])
                first, after = np.flatnonzero(edge == 1), np.flatnonzero(edge == -1)
                parts, at = [], 0
                for s in hit["spans"]:
                    parts.append(value[at : first[s["first"]]])
                    at = after[s["after"] - 1]
                out.append(b"".join([*parts, value[at:]]))
            k = batch.schema.get_field_index(text)
            yield batch.set_column(k, batch.schema.field(k), pa.array(out, pa.binary()).cast(batch.schema.field(k).type))

    return found.mapInArrow(cut, found.schema)
