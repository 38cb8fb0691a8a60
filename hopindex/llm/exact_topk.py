"""Exact inner-product search: a ball tree per shard, searched by branch and bound for a block of queries at a time.

A query goes down to its best leaf first, then drops the nodes whose upper bound q.c + |q| r is under the kth score known,
and visits what is left in the order of the bounds. The kth scores are shared: each task leaves them in the shared
folder, and begins with what others left there. They only spare work, so results don't depend on who came first.
"""

from __future__ import annotations

import heapq
from collections.abc import Iterator

import numpy as np
import pyarrow as pa
from pyspark.sql import DataFrame, Window
from pyspark.sql import functions as F
from pyspark.sql import types as T

from hopindex.llm.common import durable, release, shared_path
from hopindex.llm.store import Store

SCALE = 1024
#: Vectors of a leaf, vectors and values of a shard's tree, queries of a block.
LEAF, SHARD, SHARD_VALUES, BLOCK = 64, 20_000, 4_000_000, 4096
#: Below any score of two narrow vectors.
NONE = -(1 << 62)
RESULT = T.StructType([T.StructField(c, T.LongType()) for c in ("query_id", "vec_id", "score")])


def integers(vectors: DataFrame, vec: str = "embedding", key: str = "vec_id") -> DataFrame:
    """(vec_id, v): components as doubles, rounded down to multiples of 1/1024, so that 1024 v is the integer vector.

    Rows without id or vector, or holding a null or non-finite component are dropped; all finite vectors stay, however
    large, and so does one of no components.
    """
    x = F.transform(vec, lambda c: c.cast("double"))
    finite = F.forall("x", lambda c: F.coalesce(~F.isnan(c) & (F.abs(c) < float("inf")), F.lit(False)))
    rows = vectors.filter(F.col(key).isNotNull() & F.col(vec).isNotNull()).select(F.col(key).cast("long").alias("vec_id"), x.alias("x")).filter(finite)
    # From 2**43 on, a double is a multiple of 1/1024 already.
    return rows.select("vec_id", F.transform("x", lambda c: F.when(F.abs(c) < float(1 << 43), F.floor(SCALE * c).cast("double") / SCALE).otherwise(c)).alias("v"))


class BallTree:
    """Over rows of whole numbers (as doubles), whose products with queries stay below 2**62."""

    def __init__(self, ids: np.ndarray, rows: np.ndarray, leaf: int = LEAF):
        order = np.arange(len(rows))
        self.low, self.high, self.left, self.right = [], [], [], []
        centers, radii, todo = [], [], [(0, len(rows), -1, False)]
        while todo:
            low, high, parent, is_right = todo.pop()
            own = rows[order[low:high]]
            center = own.mean(axis=0)
            away = ((own - center) ** 2).sum(axis=1)
            node = len(centers)
            centers.append(center)
            radii.append(np.sqrt(away.max()))
            self.low.append(low)
            self.high.append(high)
            self.left.append(-1)
            self.right.append(-1)
            if parent >= 0:
                (self.right if is_right else self.left)[parent] = node
            if high - low > leaf and away.max() > 0:
                # Split between the row that is farthest away and the one farthest from that.
                a = own[int(away.argmax())]
                b = own[int(((own - a) ** 2).sum(axis=1).argmax())]
                by = np.argsort(own @ (b - a), kind="stable")
                order[low:high] = order[low:high][by]
                mid = (low + high) // 2
                todo += [(low, mid, node, False), (mid, high, node, True)]
        self.centers, self.radii = np.array(centers), np.array(radii)
        self.left, self.right = np.array(self.left), np.array(self.right)
        self.ids, self.rows = ids[order], rows[order]
        self.largest = float(np.abs(rows).max(initial=0))

    def search(self, queries: np.ndarray, own: np.ndarray, k: int, floors: np.ndarray) -> tuple[np.ndarray, np.ndarray, int]:
        """Scores and ids (NONE where there are none) of the k best rows for each query but those of its own id; how many
        scores were taken. Rows under a query's floor, a score that k rows reach elsewhere, needn't be found."""
        norms = np.sqrt((queries**2).sum(axis=1))
        # Rounding moves a bound, or a kth score as a double, by far less than this.
        slack = 1e-9 * (1 + norms * float(np.abs(self.centers).max(initial=0) + self.radii.max()) * max(1, queries.shape[1]))
        scores = np.full((len(queries), k), NONE, np.int64)
        ids = np.full((len(queries), k), np.iinfo(np.int64).max, np.int64)
        exact = self.largest * float(np.abs(queries).max(initial=0)) * queries.shape[1] < 2.0**53
        taken = 0

        def bound(q: np.ndarray, node: np.ndarray) -> np.ndarray:
            return np.einsum("ij,ij->i", queries[q], self.centers[node]) + norms[q] * self.radii[node] + slack[q]

        def open_(q: np.ndarray) -> np.ndarray:
            """What a bound must reach to be looked at."""
            return np.maximum(floors[q], scores[q, -1])

        def visit(q: np.ndarray, leaf: np.ndarray) -> None:
            nonlocal taken
            by = np.argsort(leaf, kind="stable")
            edges = np.flatnonzero(np.r_[True, leaf[by][1:] != leaf[by][:-1], True])
            for a, b in zip(edges[:-1], edges[1:], strict=True):
                who, node = q[by[a:b]], leaf[by[a]]
                s = slice(self.low[node], self.high[node])
                got = (queries[who] @ self.rows[s].T).astype(np.int64) if exact else queries[who].astype(np.int64) @ self.rows[s].astype(np.int64).T
                taken += got.size
                got[self.ids[s][None, :] == own[who][:, None]] = NONE
                better = (got.max(axis=1, initial=NONE) >= open_(who)).nonzero()[0]
                all_s = np.concatenate([scores[who[better]], got[better]], axis=1)
                all_i = np.concatenate([ids[who[better]], np.broadcast_to(self.ids[s], (len(better), got.shape[1]))], axis=1)
                best = np.lexsort((all_i, -all_s), axis=1)[:, :k]
                scores[who[better]], ids[who[better]] = np.take_along_axis(all_s, best, 1), np.take_along_axis(all_i, best, 1)

        every = np.arange(len(queries))
        first = np.zeros(len(queries), np.int64)
        while len(down := np.flatnonzero(self.left[first] >= 0)):
            one, two = self.left[first[down]], self.right[first[down]]
            first[down] = np.where(bound(down, one) >= bound(down, two), one, two)
        visit(every, first)

        q, node = every, np.zeros(len(queries), np.int64)
        leaves: list[tuple[np.ndarray, np.ndarray, np.ndarray]] = []
        while len(q):
            upper = bound(q, node)
            alive = upper >= open_(q)
            q, node, upper = q[alive], node[alive], upper[alive]
            end = self.left[node] < 0
            new = end & (node != first[q])
            leaves.append((q[new], node[new], upper[new]))
            q, node = np.repeat(q[~end], 2), np.stack([self.left[node[~end]], self.right[node[~end]]], axis=1).ravel()
        q, node, upper = (np.concatenate(x) for x in zip(*leaves, strict=True)) if leaves else (every[:0], first[:0], slack[:0])
        by = np.lexsort((-upper, q))
        q, node, upper = q[by], node[by], upper[by]
        turn = np.arange(len(q)) - np.searchsorted(q, q)
        low, high = 0, 1
        # In turns of growing size, so that each leaf meets many queries at once.
        while len(q) and low <= turn.max():
            now = (turn >= low) & (turn < high)
            now[now] = upper[now] >= open_(q[now])
            visit(q[now], node[now])
            low, high = high, 2 * high
        return scores, ids, taken


def _whole(rows: np.ndarray) -> np.ndarray:
    """1024 v as Python's integers, which have no bound."""
    return np.array([[int(x) * SCALE if abs(x) >= 1 << 43 else int(x * SCALE) for x in r] for r in rows.tolist()], object).reshape(rows.shape)


def _wide(rows: np.ndarray) -> np.ndarray:
    """Rows whose products with others may leave 62 bits."""
    with np.errstate(over="ignore"):
        return ((rows * SCALE) ** 2).sum(axis=1) >= 2.0**62 * (1 - 1e-9)


def _by_hand(queries: np.ndarray, own: np.ndarray, ids: np.ndarray, rows: np.ndarray, k: int) -> Iterator[tuple[int, int, int]]:
    """(query_id, vec_id, score) of the k best for each query, in whole numbers without a bound."""
    if not len(queries) or not len(rows):
        return
    held = _whole(rows)
    for me, one in zip(own.tolist(), _whole(queries), strict=True):
        scores = (held @ one).tolist() if rows.shape[1] else [0] * len(rows)
        found = ((s, -i) for s, i in zip(scores, ids.tolist(), strict=True) if i != me and -(1 << 63) <= s < 1 << 63)
        for s, i in heapq.nlargest(k, found):
            yield me, -i, s


def top_k(vectors: DataFrame, queries: DataFrame, k: int = 10, block: int = BLOCK, shard: int = SHARD) -> DataFrame:
    """query_id, rank, vec_id and score: for each query the k rows of largest inner product but its own.

    Both sides come from `integers`. Ties go to the smaller vec_id; fewer rows give fewer results. Rows
    of one vec_id are rows of their own, but a query's own id is left out in all of them; repeated
    query ids are answered once, by the smallest of their vectors. Rows of another length than a query are none of its
    candidates; vectors of no components score 0 with each other. A pair whose score no long can hold has no row.
    Queries lie in files of the shared folder, in blocks of a bounded number; the rows are read once, and each shard's
    tree answers block after block.
    """
    spark = vectors.sparkSession
    once = durable(queries.groupBy("vec_id").agg(F.min("v").alias("v")))
    blocks = max(1, -(-once.count() // block))
    store = Store(shared_path(spark, "queries"))

    def write(table: pa.Table) -> pa.Table:
        b, v = table.column("block")[0].as_py(), table.column("v").combine_chunks()
        store.write(f"{b}.id", table.column("vec_id").to_numpy())
        store.write(f"{b}.n", np.diff(v.offsets.to_numpy()).astype(np.int64))
        store.write(f"{b}.v", v.flatten().to_numpy())
        return table.select(["block"]).slice(0, 1)

    dealt = once.withColumn("block", F.pmod(F.xxhash64("vec_id"), F.lit(blocks)).cast("int"))
    written = [r["block"] for r in dealt.groupBy("block").applyInArrow(write, "block int").collect()]
    release(once)
    found = vectors.mapInArrow(_searcher(store, sorted(written), k, shard), RESULT)
    # Of what each task found, k rows a query at most go into the exchange.
    order = Window.partitionBy("query_id").orderBy(F.desc("score"), "vec_id")
    return found.withColumn("rank", F.row_number().over(order)).filter(F.col("rank") <= k).select("query_id", "rank", "vec_id", "score")


def _queries(store: Store, block: int) -> Iterator[tuple[int, np.ndarray, np.ndarray, np.ndarray]]:
    """Length, places in the block, ids and vectors of the queries of each length."""
    ids, n, flat = store.read(f"{block}.id", np.int64), store.read(f"{block}.n", np.int64), store.read(f"{block}.v", np.float64)
    starts = np.cumsum(n) - n
    for width in np.unique(n).tolist():
        at = np.flatnonzero(n == width)
        yield width, at, np.asarray(ids)[at], np.asarray(flat)[(starts[at][:, None] + np.arange(width)).ravel()].reshape(len(at), width)


def _searcher(store: Store, blocks: list[int], k: int, shard: int):
    def known(block: int, n: int) -> np.ndarray:
        try:
            floors = store.read(f"{block}.floor", np.float64) if store.has(f"{block}.floor") else None
        except OSError:  # another task has just put a new one there
            floors = None
        return np.array(floors) if floors is not None and len(floors) == n else np.full(n, -np.inf)

    def answers(ids: np.ndarray, rows: list[np.ndarray]) -> Iterator[pa.RecordBatch]:
        trees = {}
        sizes = np.array([len(r) for r in rows])
        for width in np.unique(sizes).tolist():
            at = np.flatnonzero(sizes == width)
            table = np.stack([rows[j] for j in at]).reshape(len(at), width)
            wide = _wide(table)
            narrow = at[~wide]
            tree = BallTree(ids[narrow], table[~wide] * SCALE) if len(narrow) and width else None
            trees[width] = tree, ids[at], table, wide
        for block in blocks:
            out: list[tuple[np.ndarray, np.ndarray, np.ndarray]] = []
            total = len(store.read(f"{block}.id", np.int64))
            floors = known(block, total)
            for width, place, own, vectors in _queries(store, block):
                if width not in trees:
                    continue
                tree, all_ids, table, wide = trees[width]
                large = _wide(vectors)
                by_hand = [*_by_hand(vectors[large], own[large], all_ids, table, k), *_by_hand(vectors[~large], own[~large], all_ids[wide], table[wide], k)]
                if width == 0:
                    by_hand = list(_by_hand(vectors, own, all_ids, table, k))
                elif tree is not None and not large.all():
                    mine, where = vectors[~large] * SCALE, place[~large]
                    scores, found, _ = tree.search(mine, own[~large], k, floors[where])
                    hit = (scores > NONE) & (scores >= floors[where][:, None])
                    out.append((np.repeat(own[~large], hit.sum(axis=1)), found[hit], scores[hit]))
                    # As a double, a large score may round up; a floor must not.
                    kth = np.where(scores[:, -1] > NONE, np.nextafter(scores[:, -1].astype(np.float64), -np.inf), -np.inf)
                    floors[where] = np.maximum(floors[where], kth)
                if by_hand:
                    out.append(tuple(np.array(x, np.int64) for x in zip(*by_hand, strict=True)))
            again = known(block, total)
            if (floors > again).any():
                store.write(f"{block}.floor", np.maximum(floors, again))
            if out:
                yield pa.RecordBatch.from_arrays([pa.array(np.concatenate(x)) for x in zip(*out, strict=True)], RESULT.names)

    def search(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        ids: list[int] = []
        rows: list[np.ndarray] = []
        values = 0
        for batch in batches:
            for i, x in zip(batch.column("vec_id").to_pylist(), batch.column("v"), strict=True):
                ids.append(i)
                rows.append(x.values.to_numpy())
                values += len(rows[-1])
                if len(rows) >= shard or values >= SHARD_VALUES:
                    yield from answers(np.array(ids, np.int64), rows)
                    ids, rows, values = [], [], 0
        if rows:
            yield from answers(np.array(ids, np.int64), rows)

    return search
