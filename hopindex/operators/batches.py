"""Batches of ranks that grow by a factor."""

from __future__ import annotations

from dataclasses import dataclass


@dataclass(frozen=True)
class Batch:
    no: int
    low: int
    high: int


def sequence(n: int, b: float = 2, k: float = 2) -> list[Batch]:
    """Contiguous ranges of the ranks 1..n: the first of b, each next k times as large, the last takes the rest.

    Sizes are rounded down, to 1 at least. b = 1 and k = 1 give one vertex a batch, b = n one batch.
    """
    out: list[Batch] = []
    low, size = 1, float(b)
    while low <= n:
        high = min(n, low + max(1, int(size)) - 1)
        out.append(Batch(len(out) + 1, low, high))
        low, size = high + 1, min(size * k, float(n))
    return out
