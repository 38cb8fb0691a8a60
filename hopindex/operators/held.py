"""Searches from all vertices of a graph whose arcs one task may hold: sets of vertices are bits of whole numbers.

The arcs, as two arrays in a row, are broadcast; each task takes a range of targets (closures) or of sources (bounded searches).
Larger graphs are searched level by level (operators.search), with the same rows.
"""

from __future__ import annotations

from collections.abc import Iterator

import numpy as np
import pandas as pd
import pyarrow as pa
from pyspark.sql import DataFrame, Observation
from pyspark.sql import functions as F

from hopindex.session import RunOptions, durable, release, ship

#: Pairs that a task gives at once.
_CHUNK = 500_000


def components(n: int, tails: np.ndarray, heads: np.ndarray) -> np.ndarray:
    """Of arcs among 0..n-1 the strongly connected component of each vertex, numbered so that arcs between components go
    from larger numbers to smaller ones."""
    by = np.argsort(tails, kind="stable")
    to, first = heads[by].tolist(), np.concatenate([[0], np.cumsum(np.bincount(tails, minlength=n))]).tolist()
    at, low, comp = [-1] * n, [0] * n, [-1] * n
    nxt, held, clock, made = first[:n], [], 0, 0
    for root in range(n):
        if at[root] >= 0:
            continue
        at[root] = low[root] = clock
        clock += 1
        held.append(root)
        path = [root]
        while path:
            v = path[-1]
            k, end, grown = nxt[v], first[v + 1], False
            while k < end:
                w = to[k]
                k += 1
                if at[w] < 0:
                    at[w] = low[w] = clock
                    clock += 1
                    held.append(w)
                    path.append(w)
                    grown = True
                    break
                if comp[w] < 0 and at[w] < low[v]:
                    low[v] = at[w]
            nxt[v] = k
            if grown:
                continue
            path.pop()
            if path and low[v] < low[path[-1]]:
                low[path[-1]] = low[v]
            if low[v] == at[v]:
                while True:
                    w = held.pop()
                    comp[w] = made
                    if w == v:
                        break
                made += 1
    return np.array(comp, dtype=np.int64)


def _gathered(df: DataFrame, *cols: str) -> tuple[DataFrame, int]:
    """The whole numbers of some columns, as binary values of a few rows (part: how many; the columns), and the number of rows."""

    def row(frames: list[pd.DataFrame]) -> pd.DataFrame:
        return pd.DataFrame({"part": [sum(map(len, frames))]} | {c: [np.concatenate([f[c].to_numpy().astype(np.int64) for f in frames]).tobytes()] for c in cols})

    def run(frames):
        held = []
        for frame in frames:
            if len(frame):
                held.append(frame)
            if sum(map(len, held)) >= _CHUNK:
                yield row(held)
                held = []
        if held:
            yield row(held)

    seen = Observation()
    rows = durable(df.select(*cols).mapInPandas(run, ", ".join(["part long", *(f"{c} binary" for c in cols)])).observe(seen, F.sum("part").alias("rows")))
    said = seen._jo.getOrEmpty().get("rows")
    return rows, int((said.get() if said.isDefined() else rows.agg(F.sum("part")).first()[0]) or 0)


def _once(x: np.ndarray) -> np.ndarray:
    """Sorted, each value once (numpy.unique() would hash them, which takes several times as long)."""
    x = np.sort(x)
    return x[np.concatenate([np.ones(min(1, len(x)), dtype=bool), x[1:] != x[:-1]])]


def _named(x: np.ndarray, ids: np.ndarray, names: np.ndarray) -> np.ndarray:
    """x, of which those among ids (sorted) go by their names."""
    if not len(ids):
        return x
    at = np.minimum(np.searchsorted(ids, x), len(ids) - 1)
    return np.where(ids[at] == x, names[at], x)


def _pairs(u: np.ndarray, w: np.ndarray) -> tuple[np.ndarray, np.ndarray]:
    """Each pair once."""
    if len(u) and min(u.min(), w.min()) >= 0 and max(u.max(), w.max()) < 1 << 31:
        key = _once(u << 32 | w)
        return key >> 32, key & 0xFFFFFFFF
    ends = _once(np.concatenate([u, w]))
    key = _once(np.searchsorted(ends, u) * len(ends) + np.searchsorted(ends, w))
    return ends[key // max(1, len(ends))], ends[key % max(1, len(ends))]


def _within(x: np.ndarray, some: np.ndarray) -> np.ndarray:
    """Which of x are among some (sorted)."""
    if not len(some):
        return np.zeros(len(x), dtype=bool)
    return some[np.minimum(np.searchsorted(some, x), len(some) - 1)] == x


class _Share:
    """Arcs of a task, and in their place fewer by which each vertex reaches the same: what is known to be on one cycle goes by
    the name of its first vertex and is given as a ring; of arcs between two names one is given, and none from a vertex with a
    path to some hub to one with a path from it."""

    #: Hubs that are tried, and how long the paths to and from them may be.
    HUBS, STEPS = 8, 3

    def __init__(self, pool: int):
        self.pool = pool
        self.empty()

    def empty(self) -> None:
        none = np.zeros(0, dtype=np.int64)
        self.ids, self.names, self.alone, self.arcs, self.held, self.most = none, none, [], [], 0, self.pool
        self.before, self.after = none, none

    def add(self, u: np.ndarray, w: np.ndarray) -> bool:
        """Whether it holds so much that it should be given; a vertex is an arc to itself."""
        if (loops := u == w).any():
            self.alone.append(_once(u[loops]))
        u, w = _named(u, self.ids, self.names), _named(w, self.ids, self.names)
        apart = u != w
        u, w = u[apart], w[apart]
        if len(self.before):
            apart = ~(_within(u, self.before) & _within(w, self.after))
            u, w = u[apart], w[apart]
        if len(u):
            u, w = _pairs(u, w)
            self.arcs.append((u, w))
            self.held += len(u)
        if self.held >= self.most:
            self.condense()
        return len(self.ids) + self.held + sum(map(len, self.alone)) >= 4 * self.pool

    def condense(self) -> None:
        u, w = _pairs(*(np.concatenate(x) for x in zip(*self.arcs, strict=True)))
        if 2 * len(u) >= self.most:
            ends = _once(np.concatenate([u, w]))
            tails, heads = np.searchsorted(ends, u), np.searchsorted(ends, w)
            comp = components(len(ends), tails, heads)
            _, first = np.unique(comp, return_index=True)
            name = ends[first[comp]]
            new = name != ends
            names, ids = np.concatenate([_named(self.names, ends, name), name[new]]), np.concatenate([self.ids, ends[new]])
            by = np.argsort(ids)
            self.ids, self.names = ids[by], names[by]
            u, w = name[tails], name[heads]
            u, w = self.around(*_pairs(u[u != w], w[u != w]))
        self.arcs, self.held, self.most = [(u, w)], len(u), max(self.pool, 2 * len(u))

    def around(self, u: np.ndarray, w: np.ndarray) -> tuple[np.ndarray, np.ndarray]:
        """Arcs without cycles, less those that lead around a hub: paths to it and from it are never among these."""
        ends = _once(np.concatenate([u, w]))
        tails, heads = np.searchsorted(ends, u), np.searchsorted(ends, w)
        met = np.bincount(tails, minlength=len(ends)) * np.bincount(heads, minlength=len(ends))
        self.before = self.after = ends[:0]
        for hub in np.argsort(-met, kind="stable")[: self.HUBS].tolist():
            sides = []
            for a, b in ((tails, heads), (heads, tails)):
                there, n = np.zeros(len(ends), dtype=bool), 0
                there[hub] = True
                for _ in range(self.STEPS):
                    there[a[there[b]]] = True
                    if n == (n := int(there.sum())):
                        break
                there[hub] = False
                sides.append(there)
            if not len(self.before):  # of the first hub: new arcs are held against these
                self.before, self.after = ends[sides[0]], ends[sides[1]]
            left = ~(sides[0][tails] & sides[1][heads])
            tails, heads = tails[left], heads[left]
        return ends[tails], ends[heads]

    def given(self) -> Iterator[pa.RecordBatch]:
        if self.arcs:
            u, w = _pairs(*(np.concatenate(x) for x in zip(*self.arcs, strict=True)))
            yield from _packed_rows(u, w)
        if len(self.ids):
            by = np.argsort(self.names, kind="stable")
            v, name = self.ids[by], self.names[by]
            begun = np.concatenate([[True], name[1:] != name[:-1]])
            after = np.where(np.concatenate([begun[1:], [True]]), name, np.concatenate([v[1:], v[:1]]))
            yield from _packed_rows(np.concatenate([v, name[begun]]), np.concatenate([after, v[begun]]))
        if self.alone:
            yield from _packed_rows(_once(np.concatenate(self.alone)), None)
        self.empty()


_PACKED = pa.schema([("m", pa.int64()), ("n", pa.int64()), ("u", pa.binary()), ("w", pa.binary())])


def ends(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
    """(id) of arcs (u, w): the ends, of a task's arcs each once."""
    seen, held, n = np.zeros(0, dtype=np.int64), [], 0

    def new() -> np.ndarray:
        found = _once(np.concatenate(held))
        return found[~_within(found, seen)]

    for batch in batches:
        held += [batch.column(c).to_numpy(zero_copy_only=False) for c in ("u", "w")]
        n += len(batch)
        if n >= _CHUNK:
            found = new()
            yield pa.RecordBatch.from_arrays([pa.array(found)], names=["id"])
            seen, held, n = np.sort(np.concatenate([seen, found])), [], 0
    if held:
        yield pa.RecordBatch.from_arrays([pa.array(new())], names=["id"])


def _packed_rows(u: np.ndarray, w: np.ndarray | None) -> Iterator[pa.RecordBatch]:
    """Arcs (u, w), or vertices (u) where w is null, as binary values: a row for as many as fit a chunk."""
    for i in range(0, len(u), _CHUNK):
        a, b = u[i : i + _CHUNK], None if w is None else w[i : i + _CHUNK]
        row = {"m": 0 if b is None else len(a), "n": len(a) if b is None else 0, "u": a.astype(np.int64).tobytes(), "w": None if b is None else b.astype(np.int64).tobytes()}
        yield pa.RecordBatch.from_pylist([row], schema=_PACKED)


def _thinned(pool: int = _CHUNK, packed: bool = False):
    """Of arcs (u, w), where those of a vertex to itself are vertices, packed or not, what _Share gives."""

    def arrays(batches: Iterator[pa.RecordBatch]) -> Iterator[tuple[np.ndarray, np.ndarray]]:
        held, n = [], 0
        for batch in batches:
            u, w = batch.column("u"), batch.column("w")
            if packed:
                for a, b in zip(u.to_pylist(), w.to_pylist(), strict=True):
                    a = np.frombuffer(a, dtype=np.int64)
                    yield a, a if b is None else np.frombuffer(b, dtype=np.int64)
                continue
            held.append((u.to_numpy(zero_copy_only=False), w.to_numpy(zero_copy_only=False)))
            n += len(u)
            if 2 * n >= _CHUNK:
                yield tuple(np.concatenate(x) for x in zip(*held, strict=True))
                held, n = [], 0
        if held:
            yield tuple(np.concatenate(x) for x in zip(*held, strict=True))

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        share = _Share(pool)
        for u, w in arrays(batches):
            if share.add(u, w):
                yield from share.given()
        yield from share.given()

    return run


def _whole(parts: pd.Series) -> np.ndarray:
    return np.frombuffer(b"".join(parts), dtype=np.int64)


def _condensed(rows: pd.DataFrame) -> pd.DataFrame:
    """(id, comp) of the vertices, and a row with their numbers, all of them and the arcs between components."""
    arcs = rows["w"].notna().to_numpy()
    u, w = (_whole(rows[c][arcs]) for c in ("u", "w"))
    ids = _once(np.concatenate([_whole(rows["u"][~arcs]), u, w]))
    tails, heads = np.searchsorted(ids, u), np.searchsorted(ids, w)
    comp = components(len(ids), tails, heads)
    a, b = comp[tails], comp[heads]
    k = int(comp.max()) + 1 if len(comp) else 1
    between = _once((a * k + b)[a != b])
    last = {"id": len(ids), "comp": k, "tails": (between // k).astype("<i4").tobytes(), "heads": (between % k).astype("<i4").tobytes(), "ids": ids.tobytes(), "comps": comp.astype("<i4").tobytes()}
    return pd.concat([pd.DataFrame({"id": ids, "comp": comp, "tails": None, "heads": None, "ids": None, "comps": None}), pd.DataFrame([last])], ignore_index=True)


def _members(bits: int, width: int) -> np.ndarray:
    return np.nonzero(np.unpackbits(np.frombuffer(bits.to_bytes(-(-width // 8), "little"), dtype=np.uint8), bitorder="little"))[0]


def _chunks(found: Iterator[tuple[dict, str, np.ndarray]]) -> Iterator[pd.DataFrame]:
    """Frames of (constants, name, values), as many as fit a chunk at once."""
    held, n = [], 0
    for row in found:
        held.append(row)
        n += len(row[2])
        if n >= _CHUNK:
            yield _frame(held)
            held, n = [], 0
    if held:
        yield _frame(held)


def _frame(held) -> pd.DataFrame:
    lengths = [len(values) for _, _, values in held]
    out = {c: np.repeat(np.array([row[0][c] for row in held], dtype=np.int64), lengths) for c in held[0][0]}
    return pd.DataFrame(out | {held[0][1]: np.concatenate([values for _, _, values in held]).astype(np.int64)})


def _matrices(reach: list[int], width: int, ids: np.ndarray, comps: np.ndarray, order: np.ndarray, block: np.ndarray) -> Iterator[tuple[np.ndarray, np.ndarray, np.ndarray]]:
    """Sources, how many vertices of a block each reaches, and these: of many sources at once, by a matrix of their components' bits."""
    some = np.array([x != 0 for x in reach])
    order = order[some[comps[order]]]
    size, many = -(-width // 8), max(1, 2 * _CHUNK // width)
    for i in range(0, len(order), many):
        sources = order[i : i + many]
        own, which = np.unique(comps[sources], return_inverse=True)
        rows = np.frombuffer(b"".join(reach[c].to_bytes(size, "little") for c in own.tolist()), dtype=np.uint8).reshape(len(own), size)
        at, to = np.nonzero(np.unpackbits(rows, axis=1, bitorder="little")[which])
        yield ids[sources], np.bincount(at, minlength=len(sources)), block[to]


def _lists(width: int):
    """As of _reached(): a list of the vertices that a source reaches in a block, which takes half as much to send as a row each."""

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        for found in _reached(width, "lists")(batch.to_pandas() for batch in batches):
            sources, counts, values = found
            offsets = np.concatenate([[0], np.cumsum(counts)]).astype(np.int32)
            yield pa.RecordBatch.from_arrays([pa.array(sources), pa.ListArray.from_arrays(pa.array(offsets), pa.array(values))], names=["source", "v"])

    return run


def _reached(width: int, what: str):
    """Of blocks of vertices, in the order of ids, those that each source reaches: "v", or their number, or that of those with
    smaller ids ("members", "smaller"); "lists" gives arrays, of _matrices()."""

    def run(frames):
        for frame in frames:
            for low, k, tails, heads, ids, comps, wanted in frame[["low", "k", "tails", "heads", "ids", "comps", "wanted"]].itertuples(index=False):
                tails, heads = np.frombuffer(tails, dtype="<i4").tolist(), np.frombuffer(heads, dtype="<i4").tolist()
                ids, comps = np.frombuffer(ids, dtype=np.int64), np.frombuffer(comps, dtype="<i4")
                reach, block = [0] * k, ids[low : low + width]
                for i, c in enumerate(comps[low : low + width].tolist()):
                    reach[c] |= 1 << i
                for a, b in zip(tails, heads, strict=True):  # by tails, and heads have smaller numbers
                    reach[a] |= reach[b]
                order = np.argsort(comps, kind="stable")
                if wanted is not None:
                    order = order[np.isin(ids[order], np.frombuffer(wanted, dtype=np.int64))]

                if what in ("v", "lists"):
                    for sources, counts, values in _matrices(reach, width, ids, comps, order, block):
                        yield (sources, counts, values) if what == "lists" else pd.DataFrame({"source": np.repeat(sources, counts), "v": values})
                    continue

                if what == "members":
                    n = np.array([x.bit_count() for x in reach], dtype=np.int64)[comps[order]]
                    yield pd.DataFrame({"source": ids[order][n > 0], what: n[n > 0]})
                    continue

                def lists(low=low, comps=comps, reach=reach, order=order):
                    for p, c, s in zip(order.tolist(), comps[order].tolist(), ids[order].tolist(), strict=True):
                        if n := (reach[c] & ((1 << min(width, max(0, p - low))) - 1)).bit_count():
                            yield {"source": s}, what, np.array([n])

                yield from _chunks(lists())

    return run


class Condensation:
    """Components of a graph (id; u, w), and which of them reach which: None of a graph of which more than opts.task_arcs arcs are left."""

    def __init__(self, members: DataFrame, packed: DataFrame, n: int, k: int, between: int, opts: RunOptions, rows: int = 0):
        self.rows = rows  # arcs, and vertices if they were given
        self.members, self.packed, self.n, self.k, self.between, self.opts, self.few = members, packed, n, k, between, opts, n <= opts.broadcast_rows

    @classmethod
    def of(cls, ids: DataFrame | None, arcs: DataFrame, opts: RunOptions) -> Condensation | None:
        """Of vertices (id) and arcs (u, w), or of arcs and their ends alone. Each task gives fewer arcs of the same reach than it
        reads; while they are more than a task may hold, fewer tasks go over them again, as long as that helps."""
        spark = ship(arcs.sparkSession)
        both, one = arcs.select("u", "w"), F.lit(1).alias("one")
        if ids is not None:
            both = both.unionByName(ids.select(F.col("id").alias("u"), F.col("id").alias("w")))
        read = Observation()
        both = both.observe(read, F.count(F.lit(1)).alias("rows"))
        rows, m, n = cls._thin(both.coalesce(max(8, 2 * spark.sparkContext.defaultParallelism)), _thinned(max(1, min(_CHUNK, opts.task_arcs // 8))))
        while m > opts.task_arcs:
            before, were = rows, m
            rows, m, n = cls._thin(rows.repartition(-(-m // opts.task_arcs)), _thinned(max(1, opts.task_arcs // 4), packed=True))
            release(before)
            if m > opts.task_arcs and m > 0.8 * were:
                break
        if m > opts.task_arcs or not 0 < max(m, n) or n > opts.task_arcs:
            release(rows)
            return None
        found = durable(rows.select("u", "w", one).groupBy("one").applyInPandas(_condensed, "id long, comp long, tails binary, heads binary, ids binary, comps binary"))
        packed = found.filter("tails IS NOT NULL").select(F.col("comp").alias("k"), "tails", "heads", "ids", "comps")
        n, k, between = found.filter("tails IS NOT NULL").select("id", "comp", (F.length("tails") / 4).cast("long")).first()
        return cls(found.filter("tails IS NULL").select("id", "comp"), packed, n, k, between, opts, int(said.get()) if (said := read._jo.getOrEmpty().get("rows")).isDefined() else both.count())

    @staticmethod
    def _thin(arcs: DataFrame, run) -> tuple[DataFrame, int, int]:
        """Packed rows, and how many arcs and vertices they hold."""
        seen = Observation()
        rows = durable(arcs.mapInArrow(run, "m long, n long, u binary, w binary").observe(seen, F.sum("m").alias("m"), F.sum("n").alias("n")))
        said = seen._jo.getOrEmpty()
        m, n = (said.get(x).get() if said.get(x).isDefined() else rows.agg(F.sum(x)).first()[0] for x in ("m", "n"))
        return rows, int(m or 0), int(n or 0)

    @property
    def arcs(self) -> DataFrame:
        """(a, b): arcs between components."""

        def unpack(frames):
            for frame in frames:
                for tails, heads in zip(frame["tails"], frame["heads"], strict=True):
                    yield pd.DataFrame({c: np.frombuffer(x, dtype="<i4").astype(np.int64) for c, x in (("a", tails), ("b", heads))})

        return self.packed.mapInPandas(unpack, "a long, b long")

    def _found(self, what: str, sources: DataFrame | None = None) -> DataFrame:
        """(source, what) of _reached(), of sources (id) or of all vertices."""
        width = max(64, min(4096, -(-self.n // 32), (1 << 31) // self.k))
        packed = F.broadcast(self.packed)
        if sources is None:
            packed = packed.withColumn("wanted", F.lit(None).cast("binary"))
        else:
            rows, _ = _gathered(sources.select("id").distinct(), "id")
            join = lambda parts: pd.DataFrame({"wanted": [b"".join(parts["id"])]})
            packed = packed.crossJoin(F.broadcast(durable(rows.withColumn("one", F.lit(1)).groupBy("one").applyInPandas(join, "wanted binary"))))
        blocks = self.packed.sparkSession.range(0, -(-self.n // width), 1, -(-self.n // width)).select((F.col("id") * width).alias("low"))
        rows = blocks.crossJoin(F.broadcast(packed))
        if what == "v":
            return rows.mapInArrow(_lists(width), "source long, v array<long>").select("source", F.explode("v").alias("v"))
        return rows.mapInPandas(_reached(width, what), f"source long, {what} long")

    def _side(self, df: DataFrame) -> DataFrame:
        return F.broadcast(df) if self.few else df

    def reach(self, sources: DataFrame | None = None) -> DataFrame:
        """(source, v): all that sources (id), or all vertices, reach, each itself included."""
        return self._found("v", sources)

    def expanded(self, pairs: DataFrame) -> DataFrame:
        """(source, v) of pairs (a, b) of components."""
        begun = pairs.join(self._side(self.members.select(F.col("id").alias("source"), F.col("comp").alias("a"))), "a").select("source", "b")
        theirs = self.members.select(F.col("comp").alias("b"), F.col("id").alias("v"))
        large = theirs.groupBy("b").count().filter("count > 1").select("b")
        alone = begun.join(self._side(theirs.join(large, "b", "left_anti")), "b")
        # A large component is many rows of each source: sources are dealt to tasks first.
        many = 4 * max(8, int(self.members.sparkSession.conf.get("spark.sql.shuffle.partitions")))
        dealt = begun.join(self._side(large), "b", "left_semi").repartition(many, "source")
        return alone.select("source", "v").unionByName(dealt.join(self._side(theirs.join(large, "b", "left_semi")), "b").select("source", "v"))

    def sizes(self) -> DataFrame:
        """(id, members): how many each vertex reaches, itself included."""
        return self._found("members").groupBy(F.col("source").alias("id")).agg(F.sum("members").alias("members"))

    def smaller(self) -> DataFrame:
        """(id, smaller): how many with smaller ids a vertex reaches, where there are any."""
        return self._found("smaller").groupBy(F.col("source").alias("id")).agg(F.sum("smaller").alias("smaller"))


def _adjacency(n: int, tails: np.ndarray, heads: np.ndarray) -> list[int]:
    by = np.argsort(tails, kind="stable")
    heads, first = heads[by], np.concatenate([[0], np.cumsum(np.bincount(tails, minlength=n + 1))])
    out, row = [0] * (n + 1), np.zeros(n + 1, dtype=np.uint8)
    for u in np.unique(tails).tolist():
        to = heads[first[u] : first[u + 1]]
        row[to] = 1
        out[u] = int.from_bytes(np.packbits(row, bitorder="little").tobytes(), "little")
        row[to] = 0
    return out


def _bounded(stops: bool, ways: str = "IO"):
    def run(frames):
        for frame in frames:
            steps = frame["step"] if "step" in frame else [1] * len(frame)
            for (low, high, n, tails, heads), step in zip(frame[["low", "high", "n", "tails", "heads"]].itertuples(index=False), steps, strict=True):
                tails, heads = np.frombuffer(tails, dtype="<i4"), np.frombuffer(heads, dtype="<i4")
                for d, (u, w) in enumerate(((tails, heads), (heads, tails))):
                    if "IO"[d] not in ways:
                        continue
                    arcs = _adjacency(n, u, w)

                    def found(d=d, arcs=arcs, low=low, high=high, n=n, step=step):
                        for s in range(low, min(n, high) + 1, step):
                            seen = new = 1 << s
                            met, allowed = 0, (1 << (n + 1)) - (1 << (s + 1))
                            while new:
                                to = 0
                                for v in _members(new, n + 1).tolist():
                                    to |= arcs[v]
                                met |= to
                                new = to & allowed & ~seen
                                seen |= new
                            yield {"d": d, "source": s}, "v", _members(met & ((1 << s) - 1) if stops else seen, n + 1)

                    yield from _chunks(found())

    return run


def bounded(arcs: DataFrame, n: int, opts: RunOptions, stops: bool = False, ways: str = "IO") -> DataFrame | None:
    """(dir, source, v) of the rank-bounded searches of the ranks 1..n, or (stops) of the more important vertices at which they
    stop, by arcs (dir, u, w) in ranks of which those of 'O' are those of 'I' turned; ways: of which directions. None beyond
    opts.task_arcs or opts.task_ranks."""
    spark = ship(arcs.sparkSession)
    held, m = _gathered(arcs.filter("dir = 'I'"), "u", "w")
    if m > opts.task_arcs or not 0 < n <= opts.task_ranks:
        release(held)
        return None

    def pack(rows: pd.DataFrame) -> pd.DataFrame:
        return pd.DataFrame({"tails": [_whole(rows["u"]).astype("<i4").tobytes()], "heads": [_whole(rows["w"]).astype("<i4").tobytes()]})

    packed = durable(held.withColumn("one", F.lit(1)).groupBy("one").applyInPandas(pack, "tails binary, heads binary"))
    if not m:
        packed = spark.createDataFrame([(b"", b"")], "tails binary, heads binary")
    # The more important a source, the more its search may visit: each task takes one of every `tasks` in a row.
    tasks = min(n, max(8, 2 * spark.sparkContext.defaultParallelism))
    dealt = spark.range(1, tasks + 1, 1, tasks).select(F.col("id").alias("low"), *(F.lit(x).cast("long").alias(c) for c, x in (("high", n), ("n", n), ("step", tasks))))
    rows = dealt.crossJoin(F.broadcast(packed)).mapInPandas(_bounded(stops, ways), "d long, source long, v long")
    return rows.select(F.when(F.col("d") == 0, "I").otherwise("O").alias("dir"), "source", "v")
