"""Connected components by alternating large-star and small-star, over links that tasks have joined for themselves."""

from __future__ import annotations

from collections.abc import Iterator

import numpy as np
import pyarrow as pa
from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from hopindex.llm.common import durable, release

#: Links that a task joins at once (8 MB of ids, and some 40 MB of work).
PER_TASK = 500_000


def joined(a: np.ndarray, b: np.ndarray) -> tuple[np.ndarray, np.ndarray]:
    """The nodes of links that aren't their component's smallest, and the smallest of each."""
    nodes, place = np.unique(np.concatenate([a, b]), return_inverse=True)
    u, v = place[: len(a)], place[len(a) :]
    root = np.arange(len(nodes))
    while True:
        x, y = root[u], root[v]
        apart = x != y
        if not apart.any():
            break
        np.minimum.at(root, np.maximum(x, y)[apart], np.minimum(x, y)[apart])
        while (further := root[root]).tobytes() != root.tobytes():
            root = further
    below = np.flatnonzero(root != np.arange(len(nodes)))
    return nodes[below], nodes[root[below]]


def _contracted(links: DataFrame, per_task: int) -> DataFrame:
    """Links (a, b), a > b, that join the same nodes: of each portion of `per_task` links its stars."""

    def contract(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        parts: list[tuple[np.ndarray, np.ndarray]] = []
        held = 0

        def closed() -> pa.RecordBatch:
            stars = joined(*(np.concatenate(x) for x in zip(*parts, strict=True)))
            return pa.RecordBatch.from_arrays([pa.array(x) for x in stars], ["a", "b"])

        for batch in batches:
            parts.append((batch.column("a").to_numpy(), batch.column("b").to_numpy()))
            held += batch.num_rows
            if held >= per_task:
                yield closed()
                parts, held = [], 0
        if parts:
            yield closed()

    return links.mapInArrow(contract, "a long, b long")


def _large_star(edges: DataFrame) -> DataFrame:
    """Both directions come from one explode rather than a union, so that edges of one partition stay there."""
    ends = F.explode(F.array(F.struct("a", "b"), F.struct(F.col("b").alias("a"), F.col("a").alias("b")))).alias("x")
    both = edges.select(ends).select("x.*")
    least = both.groupBy("a").agg(F.least(F.col("a"), F.min("b")).alias("m"))
    return both.filter("b > a").join(least, "a").select(F.col("b").alias("a"), F.col("m").alias("b"))


def _small_star(edges: DataFrame) -> DataFrame:
    """Each smaller neighbour of a vertex hangs on the smallest, and so does the vertex itself."""
    least = edges.groupBy("a").agg(F.min("b").alias("m"))
    met = edges.join(least, "a")
    return met.select(F.when(F.col("b") == F.col("m"), F.col("a")).otherwise(F.col("b")).alias("a"), F.col("m").alias("b"))


def _mark(edges: DataFrame) -> tuple:
    return tuple(edges.agg(F.count(F.lit(1)), F.sum(F.xxhash64("a", "b").cast("decimal(20,0)"))).first())


def components(links: DataFrame, per_task: int = PER_TASK) -> DataFrame:
    """(node, root) for each node of links (a, b) that isn't its component's smallest; roots are smallest.

    Self links, repeated links and links in both directions change nothing; links with a null are no
    links; without links there are no rows. Tasks join what links they hold first, so that rounds have few links, and as
    many tasks as these ask for; links that one portion holds need no round.
    """
    links = links.select(F.col("a").cast("long").alias("a"), F.col("b").cast("long").alias("b")).filter("a <> b")
    n = links.count()
    edges = durable(_contracted(links.coalesce(max(1, -(-n // per_task))), per_task))
    mark = None if n <= per_task else _mark(edges)
    while mark is not None:
        held = edges.coalesce(max(1, -(-mark[0] // per_task)))
        done = durable(_small_star(_large_star(held).distinct()).distinct())
        release(edges)
        edges, before, mark = done, mark, _mark(done)
        if before == mark:
            break
    return edges.select(F.col("a").alias("node"), F.col("b").alias("root"))
