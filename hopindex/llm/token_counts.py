"""Token counts of sections: whole documents are encoded once, and each token goes to one section.

A token belongs to the section that holds most of its bytes; of equal shares the earlier section gets
it. Tokens of which no byte lies in a section belong to none.
"""

from __future__ import annotations

import base64
import re
from collections.abc import Iterator

import numpy as np
import pyarrow as pa
from pyspark.sql import DataFrame
from pyspark.sql import types as T

_BLANK = "\t-\r \x85\xa0\u1680\u2000-\u200a\u2028\u2029\u202f\u205f\u3000"
#: Runs of white space that the encoder's pattern matcher isn't given: it overflows on very long ones.
_RUN = re.compile(f"[{_BLANK}]{{5000,}}")


def vocabulary(path: str | None = None) -> tuple[dict[bytes, int], str]:
    """Ranks and split pattern of a byte-level vocabulary in tiktoken's format; small enough to be broadcast."""
    from hopindex import _tokenizer_assets

    with open(path or _tokenizer_assets.path("byte_bpe_50k.tiktoken"), "rb") as f:
        return {base64.b64decode(a): int(b) for a, b in map(bytes.split, f)}, _tokenizer_assets.PATTERN


def allocate(token_ends: np.ndarray, starts: np.ndarray, ends: np.ndarray) -> tuple[np.ndarray, int]:
    """Tokens of each section and how many tokens lie across a border; all in bytes, sections sorted and disjoint.

    Token k spans from token_ends[k - 1] to token_ends[k]. Sections that a token meets are neighbours, so the
    interval join is two binary searches and a walk over the few that long tokens cover.
    """
    token_starts = np.r_[0, token_ends[:-1]]
    first = np.searchsorted(ends, token_starts, "right")
    last = np.searchsorted(starts, token_ends, "left") - 1
    best, most = np.full(len(token_ends), -1), np.zeros(len(token_ends), np.int64)
    touched = np.zeros(len(token_ends), np.int64)
    for step in range(int((last - first).max(initial=-1)) + 1):
        at = np.flatnonzero(first + step <= last)
        s = first[at] + step
        inside = np.minimum(ends[s], token_ends[at]) - np.maximum(starts[s], token_starts[at])
        touched[at] += inside > 0
        better = inside > most[at]
        best[at[better]], most[at[better]] = s[better], inside[better]
    across = (touched > 1) | ((touched == 1) & (most < token_ends - token_starts))
    return np.bincount(best[best >= 0], minlength=len(starts)), int(across.sum())


class Encoder:
    def __init__(self, ranks: dict[bytes, int], pattern: str):
        import tiktoken

        self.encoding = tiktoken.Encoding("vocabulary", pat_str=pattern, mergeable_ranks=ranks, special_tokens={})
        self.size = np.zeros(max(ranks.values()) + 1, np.int64)
        for token, k in ranks.items():
            self.size[k] = len(token)

    def ends(self, text: str) -> np.ndarray:
        """Where each token of the whole text ends, in bytes."""
        tokens, at = [], 0
        for run in _RUN.finditer(text):
            # The pattern leaves a run's last blank to what follows; all before it is one piece.
            stop = run.end() - (run.end() < len(text))
            tokens += self.encoding.encode_ordinary(text[at : run.start()])
            tokens += self.encoding._encode_single_piece(text[run.start() : stop])
            at = stop
        tokens += self.encoding.encode_ordinary(text[at:])
        return np.cumsum(self.size[np.array(tokens, np.int64)])


def _bytes_at(text: str, places: np.ndarray) -> np.ndarray:
    """Code point places as byte places."""
    raw = text.encode()
    if len(raw) == len(text):
        return np.minimum(places, len(raw))
    first = np.flatnonzero((np.frombuffer(raw, np.uint8) & 0xC0) != 0x80)
    return np.r_[first, len(raw)][np.minimum(places, len(text))]


def token_counts(docs: DataFrame, sections: str | None = None, path: str | None = None, text: str = "text") -> DataFrame:
    """docs with n_tokens, n_sections, n_crossing and section_tokens (in the order of the sections).

    `sections` names a column of arrays of (start, end) code point spans, sorted and disjoint; without it,
    lines with their line feeds are the sections. A null or empty text has no tokens; a null array has no
    sections; ends beyond the text stop at its end. Repeated rows are counted each for itself; other
    columns pass through, columns of these names give way.
    """
    new = [("n_tokens", T.LongType()), ("n_sections", T.LongType()), ("n_crossing", T.LongType()), ("section_tokens", T.ArrayType(T.LongType()))]
    docs = docs.drop(*(c for c, _ in new))
    fields = [f.name for f in docs.schema.fields]
    sent = docs.sparkSession.sparkContext.broadcast(vocabulary(path))

    def count(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        encoder = Encoder(*sent.value)
        for batch in batches:
            spans = batch.column(sections) if sections else None
            rows: list[tuple[int, int, int, np.ndarray]] = []
            for k, value in enumerate(batch.column(text)):
                own = value.as_py() or ""
                ends = encoder.ends(own)
                if spans is None:
                    raw = np.frombuffer(own.encode(), np.uint8)
                    edge = np.r_[0, np.flatnonzero(raw[:-1] == 10) + 1, len(raw)] if len(raw) else np.zeros(1, np.int64)
                    starts, stops = edge[:-1], edge[1:]
                else:
                    given = spans[k].as_py() or []
                    starts, stops = (_bytes_at(own, np.array([s[c] for s in given], np.int64)) for c in ("start", "end"))
                tokens, crossing = allocate(ends, starts, stops)
                rows.append((len(ends), len(starts), crossing, tokens))
            lists = pa.ListArray.from_arrays(pa.array(np.cumsum([0, *(len(r[3]) for r in rows)]), pa.int32()), pa.array(np.concatenate([np.zeros(0, np.int64), *(r[3] for r in rows)]).astype(np.int64)))
            yield pa.RecordBatch.from_arrays([*batch.select(fields).columns, *(pa.array([r[c] for r in rows], pa.int64()) for c in range(3)), lists], [*fields, *(c for c, _ in new)])

    return docs.mapInArrow(count, T.StructType([*docs.schema.fields, *(T.StructField(c, k) for c, k in new)]))
