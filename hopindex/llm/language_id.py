"""Language by rank-order profiles: out-of-place distance between n-gram rankings."""

from __future__ import annotations

from collections.abc import Iterator

import numpy as np
import pyarrow as pa
from pyspark.sql import DataFrame
from pyspark.sql import functions as F
from pyspark.sql import types as T

#: n-grams of a profile, and of a document that are compared with it.
TOP = 300
ORDERS = (1, 2, 3)
UNKNOWN = "und"
#: Characters that one step holds as numbers.
_CHUNK = 1_000_000


def _letters(texts: list[str]) -> tuple[np.ndarray, np.ndarray]:
    """All texts as code points: letters in lower case, anything else as one space; and where each starts."""
    lowered = [f" {t.lower()} " for t in texts]
    points = np.frombuffer("".join(lowered).encode("utf-32-le", "surrogatepass"), np.uint32)
    kinds, place = np.unique(points, return_inverse=True)
    letter = np.array([chr(c).isalpha() for c in kinds.tolist()], bool)
    points = np.where(letter[place], points, np.uint32(32))
    starts = np.cumsum([0, *map(len, lowered)])
    # Of a run of spaces the first stays; each text begins with one.
    keep = np.r_[True, (points[1:] != 32) | (points[:-1] != 32)] if len(points) else np.zeros(0, bool)
    keep[starts[:-1]] = True
    return points[keep].astype(np.uint64), np.r_[0, np.cumsum(keep)][starts]


def _grams(points: np.ndarray) -> np.ndarray:
    """Every n-gram of ORDERS as 64 bits: three code points of 21 bits. A space alone is none."""
    out = []
    for n in ORDERS:
        if len(points) >= n:
            key = points[: len(points) - n + 1].copy()
            for k in range(1, n):
                key = (key << np.uint64(21)) | points[k : len(points) - n + 1 + k]
            out.append(key)
    grams = np.concatenate(out) if out else points
    return grams[(grams != 32) & (grams != (32 << 21 | 32))]


def _ranked(grams: np.ndarray, top: int) -> np.ndarray:
    """The most frequent n-grams, most frequent first, ties by their value."""
    found, counts = np.unique(grams, return_counts=True)
    order = np.argsort(-counts, kind="stable")[:top]
    return found[order]


def _slices(batch: pa.RecordBatch, column: str) -> Iterator[tuple[int, list[str | None]]]:
    texts = batch.column(column).to_pylist()
    part = np.cumsum([len(t or "") for t in texts]) // _CHUNK
    for k in np.unique(part):
        at = np.flatnonzero(part == k)
        yield int(at[0]), texts[at[0] : at[-1] + 1]


Profiles = dict[str, list[int]]


def learn(docs: DataFrame, top: int = TOP) -> Profiles:
    """The profile of each language from all rows of docs (text, lang) with both.

    Tasks count the n-grams of each language and add up batches before anything is shuffled. What comes
    to the driver is `top` n-grams a language.
    """

    def count(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        held: dict[str, tuple[np.ndarray, np.ndarray]] = {}
        for batch in batches:
            langs = batch.column("lang").to_pylist()
            for at, texts in _slices(batch, "text"):
                by: dict[str, list[str]] = {}
                for lang, t in zip(langs[at:], texts, strict=False):
                    by.setdefault(lang, []).append(t)
                for lang, own in by.items():
                    grams, n = np.unique(_grams(_letters(own)[0]), return_counts=True)
                    if lang in held:
                        grams, place = np.unique(np.r_[held[lang][0], grams], return_inverse=True)
                        n = np.bincount(place, np.r_[held[lang][1], n], len(grams)).astype(np.int64)
                    held[lang] = grams, n
            if sum(len(g) for g, _ in held.values()) > 500_000:
                yield from emit(held)
                held = {}
        yield from emit(held)

    def emit(held: dict) -> Iterator[pa.RecordBatch]:
        for lang, (grams, n) in held.items():
            yield pa.RecordBatch.from_arrays([pa.array([lang] * len(grams), pa.string()), pa.array(grams.view(np.int64)), pa.array(n, pa.int64())], ["lang", "gram", "n"])

    counted = docs.select("text", "lang").dropna().mapInArrow(count, "lang string, gram long, n long")
    totals = counted.groupBy("lang", "gram").agg(F.sum("n").alias("n"))
    # The best of salted parts of a language, then the best of these: no task ranks all its n-grams.
    order = F.struct((-F.col("n")).alias("n"), "gram")
    for part in (F.pmod("gram", F.lit(64)), F.lit(0)):
        totals = totals.groupBy("lang", part.alias("part")).agg(F.slice(F.array_sort(F.collect_list(order)), 1, top).alias("best")).select("lang", F.explode("best").alias("b"))
        totals = totals.select("lang", (-F.col("b.n")).alias("n"), F.col("b.gram").alias("gram"))
    profiles: dict[str, list[tuple[int, int]]] = {}
    for r in totals.toLocalIterator():
        profiles.setdefault(r["lang"], []).append((-r["n"], r["gram"]))
    return {lang: [g for _, g in sorted(x)] for lang, x in sorted(profiles.items())}


class Judge:
    """Out-of-place distances of texts to all profiles."""

    def __init__(self, profiles: Profiles, top: int):
        self.langs, self.top = list(profiles), top
        known = np.unique(np.array([g for p in profiles.values() for g in p], np.uint64))
        self.known = known if len(known) else np.zeros(1, np.uint64)
        self.rank = np.full((len(self.langs), len(self.known)), -1, np.int64)
        for k, p in enumerate(profiles.values()):
            self.rank[k, np.searchsorted(self.known, np.array(p, np.uint64))] = np.arange(len(p))

    def judge(self, points: np.ndarray) -> tuple[str, float]:
        """The nearest language (ties: the first by name) and how near: 1 for equal rankings, 0 for no shared n-gram."""
        if not self.langs or not (points != 32).any():
            return UNKNOWN, 0.0
        own = _ranked(_grams(points), self.top)
        at = np.minimum(np.searchsorted(self.known, own), len(self.known) - 1)
        rank = self.rank[:, at]
        apart = np.where((rank >= 0) & (self.known[at] == own), np.abs(rank - np.arange(len(own))), self.top).sum(axis=1)
        best = int(np.argmin(apart))
        return self.langs[best], float(1 - apart[best] / (self.top * len(own)))


def predict(docs: DataFrame, profiles: Profiles, top: int = TOP) -> DataFrame:
    """docs with `lang_pred` and `score` for each row, from its whole text.

    A null text, or one without a letter, is `und` with score 0, as is every text where no profile was
    learned. Other columns pass through; columns of these names give way.
    """
    docs = docs.drop("lang_pred", "score")
    fields = [f.name for f in docs.schema.fields]

    def judge(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        by = Judge(profiles, top)
        for batch in batches:
            langs: list[str] = []
            scores: list[float] = []
            for _, texts in _slices(batch, "text"):
                points, starts = _letters([t or "" for t in texts])
                for a, b in zip(starts, starts[1:], strict=False):
                    lang, score = by.judge(points[a:b])
                    langs.append(lang)
                    scores.append(score)
            yield pa.RecordBatch.from_arrays([*batch.select(fields).columns, pa.array(langs, pa.string()), pa.array(scores, pa.float64())], [*fields, "lang_pred", "score"])

    schema = T.StructType([*docs.schema.fields, T.StructField("lang_pred", T.StringType()), T.StructField("score", T.DoubleType())])
    return docs.mapInArrow(judge, schema)
