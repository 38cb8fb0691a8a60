"""What labels compete with: online search, and an index of intervals and filters that assists it."""

from __future__ import annotations

import pandas as pd
from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from hopindex.operators import kernels, search
from hopindex.operators.graphs import DirectedGraph, written
from hopindex.operators.held import Condensation
from hopindex.operators.labels import LOCAL_ARCS, TooLarge
from hopindex.operators.order import running_sum_of
from hopindex.session import RunOptions, counted, durable, release, ship

BITS = 160


def _asked(g: DirectedGraph, pairs: DataFrame) -> DataFrame:
    """The distinct pairs (s, t) of which both are vertices: what a search is known by, whatever its qid."""
    s, t = (g.vertices.select(F.col("id").alias(c)) for c in "st")
    return pairs.select("s", "t").distinct().join(s, "s", "left_semi").join(t, "t", "left_semi")


def _answered(pairs: DataFrame, found: DataFrame) -> DataFrame:
    hit = found.select("s", "t").distinct().withColumn("reachable", F.lit(True))
    return pairs.select("qid", "s", "t").join(hit, ["s", "t"], "left").select("qid", "s", "t", F.coalesce("reachable", F.lit(False)).alias("reachable"))


def _open(new: DataFrame, n: int, found: DataFrame, n_found: int, opts: RunOptions) -> tuple[DataFrame, int]:
    """Of rows of pairs (s, t, ...) those that aren't answered."""
    if not n_found:
        return new, n
    side = F.broadcast(found) if n_found <= opts.broadcast_rows else found
    return counted(new.join(side, ["s", "t"], "left_anti"))


def online_bfs(g: DirectedGraph, pairs: DataFrame, opts: RunOptions = RunOptions()) -> DataFrame:
    """(qid, s, t, reachable) by searching from s, once for all that are asked of it. A source whose queries are answered leaves
    the frontier. Ids that are no vertices reach nothing."""
    arcs = search.gathered(search.plain_arcs(g).filter("dir = 'I'"), opts)
    asked = durable(_asked(g, pairs))
    found = search.Parts(*counted(asked.filter("s = t")), opts.merge_every)
    left, n_left = counted(asked.filter("s <> t"))
    frontier, n = counted(left.select(F.lit("I").alias("dir"), "s", F.col("s").alias("v")).distinct())
    seen, steps = search.Parts(frontier, n, opts.merge_every), 0
    while n and n_left:
        if (steps := steps + 1) > opts.max_steps:
            raise RuntimeError(f"{n} visits are still open after {opts.max_steps} levels")
        reached = search.followed(arcs, frontier, n, opts).select("dir", "s", F.col("w").alias("v")).distinct()
        frontier, n = counted(search.unseen(reached, seen, ["dir", "s", "v"], opts))
        seen.add(frontier, n)
        wanted = left.select("s", F.col("t").alias("v"))
        hits, h = counted(frontier.join(F.broadcast(wanted) if n_left <= opts.broadcast_rows else wanted, ["s", "v"], "left_semi").select("s", F.col("v").alias("t")))
        if h:
            found.add(hits, h)
            left, n_left = _open(left, n_left, hits, h, opts)
            waiting = left.select("s").distinct()
            frontier, n = counted(frontier.join(F.broadcast(waiting) if n_left <= opts.broadcast_rows else waiting, "s", "left_semi"))
    search.forget(arcs)
    return _answered(pairs, found.rows)


def online_bidirectional(g: DirectedGraph, pairs: DataFrame, opts: RunOptions = RunOptions()) -> DataFrame:
    """The same with searches from both ends; a query is answered when they meet."""
    key = ["dir", "s", "t", "v"]
    arcs = search.gathered(search.plain_arcs(g), opts)
    ends = F.explode(F.array(F.struct(F.lit("I").alias("dir"), F.col("s").alias("v")), F.struct(F.lit("O").alias("dir"), F.col("t").alias("v")))).alias("x")
    new, n = counted(_asked(g, pairs).select("s", "t", ends).select("x.dir", "s", "t", "x.v"))
    seen, steps = search.Parts(new, n, opts.merge_every), 0
    hits, h = counted(_meeting(new, seen.rows))
    found = search.Parts(hits, h, opts.merge_every)
    frontier, n = _open(new, n, hits, h, opts)
    while n:
        if (steps := steps + 1) > opts.max_steps:
            raise RuntimeError(f"{n} visits are still open after {opts.max_steps} levels")
        reached = search.followed(arcs, frontier, n, opts).select("dir", "s", "t", F.col("w").alias("v")).distinct()
        new, m = counted(search.unseen(reached, seen, key, opts))
        seen.add(new, m)
        hits, h = counted(_meeting(new, seen.rows))
        found.add(hits, h)
        # A side that is exhausted settles its query: it has met nothing.
        alive = new.groupBy("s", "t").agg(F.min("dir").alias("a"), F.max("dir").alias("b")).filter("a <> b").select("s", "t")
        frontier, n = _open(new.join(alive, ["s", "t"], "left_semi"), 1, hits, h, opts) if h else counted(new.join(alive, ["s", "t"], "left_semi"))
    search.forget(arcs)
    return _answered(pairs, found.rows)


def _meeting(new: DataFrame, seen: DataFrame) -> DataFrame:
    other = F.when(F.col("dir") == "I", "O").otherwise("I")
    return new.select("s", "t", other.alias("dir"), "v").join(seen, ["dir", "s", "t", "v"], "left_semi").select("s", "t").distinct()


def online_dfs(g: DirectedGraph, pairs: DataFrame, limit: int = LOCAL_ARCS) -> DataFrame:
    """Depth-first search from s in one task that holds the graph, refused beyond `limit` arcs."""
    return _in_one_task(g, pairs, limit, lambda _, ahead, back, asked: [kernels.depth_first(ahead, s, t) for s, t in asked])


def _in_one_task(g: DirectedGraph, pairs: DataFrame, limit: int, answer) -> DataFrame:
    if g.edges.limit(limit + 1).count() > limit:
        raise TooLarge(f"more than {limit} arcs for one task; use online_bfs")
    ship(g.edges.sparkSession)
    rows = g.edges.select(F.lit("I").alias("dir"), F.col("src").alias("u"), F.col("dst").alias("w"), F.lit(0).cast("long").alias("qid"))
    rows = rows.unionByName(g.vertices.select(F.lit("V").alias("dir"), F.col("id").alias("u"), F.lit(0).cast("long").alias("w"), F.lit(0).cast("long").alias("qid")))
    rows = rows.unionByName(pairs.select(F.lit("Q").alias("dir"), F.col("s").alias("u"), F.col("t").alias("w"), "qid"))

    def run(p: pd.DataFrame) -> pd.DataFrame:
        asked = p[p["dir"] == "Q"]
        vertices, ahead, back = kernels._adjacency(p[p["dir"] != "Q"])
        there = set(vertices)
        known = [(s, t) for s, t in zip(asked["u"].tolist(), asked["w"].tolist(), strict=True)]
        inside = [k for k in known if k[0] in there and k[1] in there]
        said = dict(zip(inside, answer(vertices, ahead, back, inside), strict=True))
        return pd.DataFrame({"qid": asked["qid"], "s": asked["u"], "t": asked["w"], "reachable": [said.get(k, False) for k in known]})

    return rows.withColumn("one", F.lit(1)).groupBy("one").applyInPandas(run, "qid long, s long, t long, reachable boolean")


# ---- intervals and filters


def filters(g: DirectedGraph, bits: int = BITS, opts: RunOptions = RunOptions()) -> DataFrame:
    """(id, f_out, f_in): bits of all that a vertex reaches, and of all that reach it, as words of 64 bits.

    A fixpoint of bitwise or over the arcs: it needs no order of the vertices, so cycles are no matter.
    """
    words = -(-bits // 64)
    bit = F.pmod(F.xxhash64("id"), F.lit(bits))
    own = [F.when(F.floor(bit / 64) == k, F.call_function("shiftleft", F.lit(1).cast("long"), F.pmod(bit, F.lit(64)).cast("int"))).otherwise(F.lit(0).cast("long")) for k in range(words)]
    turned = F.when(F.col("dir") == "I", "O").otherwise("I").alias("dir")
    # What changed goes to all whose reach it is part of: against the arcs for f_out ('I'), along them for f_in.
    arcs = search.gathered(search.plain_arcs(g).select(turned, "u", "w"), opts)
    both = F.explode(F.array(F.lit("I"), F.lit("O"))).alias("dir")
    names = [f"w{k}" for k in range(words)]
    held, n = counted(g.vertices.select(both, F.col("id").alias("v"), *(c.alias(n) for c, n in zip(own, names, strict=True)), F.lit(True).alias("moved")))
    steps = 0
    while n:
        if (steps := steps + 1) > opts.max_steps:
            raise RuntimeError(f"{n} filters still change after {opts.max_steps} steps")
        sent = search.followed(arcs, held.filter("moved").drop("moved"), n, opts)
        sent = sent.groupBy("dir", F.col("w").alias("v")).agg(*(F.bit_or(n).alias(f"n_{n}") for n in names))
        grown = held.drop("moved").join(sent, ["dir", "v"], "left")
        new = [F.coalesce(F.col(n).bitwiseOR(F.col(f"n_{n}")), F.col(n)) for n in names]
        moved = F.lit(False)
        for name, x in zip(names, new, strict=True):
            moved = moved | (x != F.col(name))
        before, held = held, durable(grown.select("dir", "v", *(x.alias(n) for x, n in zip(new, names, strict=True)), moved.alias("moved")))
        release(before)
        n = held.filter("moved").count()
    search.forget(arcs)
    side = lambda d, name: held.filter(F.col("dir") == d).select(F.col("v").alias("id"), F.array(*names).alias(name))
    return side("I", "f_out").join(side("O", "f_in"), "id")


def intervals(g: DirectedGraph, opts: RunOptions = RunOptions(), forest: str = "bfs", most_moves: int = 300) -> DataFrame:
    """(id, root, pre, last) of a forest: a vertex reaches all of its root whose pre lies in pre..last.

    "bfs": a vertex's root is the smallest id that reaches it; below the roots the forest is by levels. Sizes
    go up and places come down level by level. "dfs" passes a token, a step a move, and is for tiny graphs.
    """
    if forest == "dfs":
        return _token_forest(g, most_moves)
    arcs = search.gathered(search.plain_arcs(g).filter("dir = 'I'"), opts)
    held, n = counted(g.vertices.select(F.col("id").alias("v"), F.col("id").alias("root"), F.lit(True).alias("moved")))
    while n:
        sent = search.followed(arcs.drop("dir"), held.filter("moved").drop("moved"), n, opts, ["v"]).groupBy(F.col("w").alias("v")).agg(F.min("root").alias("r"))
        grown = held.drop("moved").join(sent, "v", "left").select("v", F.least("root", "r").alias("root"), F.coalesce(F.col("r") < F.col("root"), F.lit(False)).alias("moved"))
        before, held = held, durable(grown)
        release(before)
        n = held.filter("moved").count()
    held = held.drop("moved")
    ends = arcs.select(F.col("u").alias("src"), F.col("w").alias("dst"))
    inside = ends.join(held.select(F.col("v").alias("src"), F.col("root").alias("a")), "src").join(held.select(F.col("v").alias("dst"), F.col("root").alias("b")), "dst").filter("a = b")
    inside = search.gathered(inside.select(F.lit("I").alias("dir"), F.col("src").alias("u"), F.col("dst").alias("w")), opts)
    search.forget(arcs)
    level, n = counted(held.filter("v = root").select("v", F.lit(None).cast("long").alias("parent")))
    levels, placed = [level], search.Parts(*counted(level.select("v")), opts.merge_every)
    while n:
        below = search.followed(inside.drop("dir"), level.select("v"), n, opts, ["v"]).groupBy(F.col("w").alias("to")).agg(F.min("v").alias("parent")).select(F.col("to").alias("v"), "parent")
        level, n = counted(search.unseen(below, placed, ["v"], opts))
        if n:
            placed.add(*counted(level.select("v")))
            levels.append(level)
    search.forget(inside)
    sizes: list[DataFrame] = [None] * len(levels)  # type: ignore[list-item]
    up = None
    for k in range(len(levels) - 1, -1, -1):
        own = levels[k].withColumn("one", F.lit(1).cast("long"))
        if up is not None:
            own = own.join(up, own["v"] == up["p"], "left").withColumn("one", F.col("one") + F.coalesce("s", F.lit(0))).drop("p", "s")
        sizes[k] = durable(own.withColumnRenamed("one", "size"))
        up = sizes[k].groupBy(F.col("parent").alias("p")).agg(F.sum("size").alias("s"))
    out = durable(sizes[0].select("v", F.col("v").alias("root"), F.lit(0).cast("long").alias("pre"), "size"))
    every = out
    for k in range(1, len(levels)):
        # Places by a running sum over all parents' children: a parent of most vertices is no task of its own.
        summed = running_sum_of(sizes[k], [F.col("parent").asc(), F.col("v").asc()], "size", "upto").withColumn("upto", F.col("upto") - F.col("size"))
        base = summed.groupBy("parent").agg(F.min("upto").alias("least"))
        above = out.select(F.col("v").alias("parent"), "root", F.col("pre").alias("p")).join(base, "parent")
        out = durable(summed.join(above, "parent").select("v", "root", (F.col("p") + 1 + F.col("upto") - F.col("least")).alias("pre"), "size"))
        every = every.unionByName(out)
    return durable(every.select(F.col("v").alias("id"), "root", "pre", (F.col("pre") + F.col("size") - 1).alias("last")))


def _token_forest(g: DirectedGraph, most_moves: int) -> DataFrame:
    """Depth-first: a token goes to the smallest neighbour that it hasn't visited, or back; each move asks the arcs where.

    The visited table is written with each new vertex. That a graph of n vertices takes 2n moves, one after the other, is
    why the distributed depth-first forest is slow; more than most_moves are refused.
    """
    spark, arcs = g.vertices.sparkSession, durable(g.edges.filter("src <> dst"))
    n = g.vertices.count()
    if 2 * n > most_moves:
        raise TooLarge(f"{n} vertices take {2 * n} moves, more than {most_moves}")
    schema = "id long, root long, pre long"
    visited = search.Parts(spark.createDataFrame([], schema), 0, 10)
    ended: list[tuple[int, int]] = []
    path: list[tuple[int, int]] = []  # the token's way back: a vertex and its root
    while True:
        v, root = path[-1] if path else (None, None)
        to = arcs.filter(F.col("src") == v).select(F.col("dst").alias("id")) if path else g.vertices
        there = to.join(visited.rows, "id", "left_anti").agg(F.min("id")).first()[0]
        if there is None and not path:
            break
        if there is None:
            ended.append((v, visited.n - 1))
            path.pop()
            continue
        root = there if root is None else root
        path.append((there, root))
        visited.add(spark.createDataFrame([(there, root, visited.n)], schema), 1)
    last = spark.createDataFrame(ended, "id long, last long")
    return durable(visited.rows.join(last, "id").select("id", "root", "pre", "last"))


def interval_filter(g: DirectedGraph, bits: int = BITS, opts: RunOptions = RunOptions(), forest: str = "bfs") -> DataFrame:
    """The assisting index: (id, root, pre, last, f_out, f_in)."""
    return durable(intervals(g, opts, forest).join(filters(g, bits, opts), "id"))


def assisted_size(idx: DataFrame, bits: int = BITS) -> DataFrame:
    """(n, bytes_stored, bytes_compact): of the numbers and words that rows hold, eight bytes each; and if an interval took
    two numbers of four bytes, and a filter its bits."""
    held = 8 * (F.lit(4) + F.size("f_out") + F.size("f_in"))
    return idx.agg(F.count(F.lit(1)).alias("n"), F.coalesce(F.sum(held), F.lit(0)).cast("long").alias("bytes_stored"), (F.count(F.lit(1)) * (2 * bits // 8 + 8)).alias("bytes_compact"))


def _subset(a: str, b: str):
    """No bit of a is missing in b."""
    return F.forall(F.zip_with(a, b, lambda x, y: x.bitwiseAND(F.bitwise_not(y))), lambda z: z == 0)


def assisted_query(g: DirectedGraph, idx: DataFrame, pairs: DataFrame, opts: RunOptions = RunOptions()) -> DataFrame:
    """(qid, s, t, reachable, searched): decided by intervals and filters, else by a search that they prune."""
    arcs = search.gathered(search.plain_arcs(g).filter("dir = 'I'"), opts)
    target = idx.select(F.col("id").alias("t"), F.col("root").alias("t_root"), F.col("pre").alias("t_pre"), F.col("f_out").alias("t_out"), F.col("f_in").alias("t_in"))
    asked, n_asked = counted(_asked(g, pairs).join(target, "t"))
    about = F.broadcast(asked) if n_asked <= opts.broadcast_rows else asked
    here = idx.select(F.col("id").alias("v"), "root", "pre", "last", "f_out", "f_in")
    yes = (F.col("v") == F.col("t")) | ((F.col("root") == F.col("t_root")) & F.col("t_pre").between(F.col("pre"), F.col("last")))
    maybe = _subset("t_out", "f_out") & _subset("f_in", "t_in")

    def judge(visits: DataFrame) -> tuple[DataFrame, int]:
        """(dir, s, t, v, yes, open)"""
        both = visits.join(about, ["s", "t"]).join(here, "v")
        return counted(both.withColumn("yes", yes).withColumn("open", ~yes & maybe).select("dir", "s", "t", "v", "yes", "open"))

    judged, n = judge(asked.select(F.lit("I").alias("dir"), "s", "t", F.col("s").alias("v")))
    searched = judged.filter("open").select("s", "t", F.lit(True).alias("searched"))
    seen, steps = search.Parts(judged, n, opts.merge_every), 0
    hits, h = counted(judged.filter("yes").select("s", "t"))
    found = search.Parts(hits, h, opts.merge_every)
    frontier, n = counted(judged.filter("open").select("dir", "s", "t", "v"))
    searched = durable(searched)
    while n:
        if (steps := steps + 1) > opts.max_steps:
            raise RuntimeError(f"{n} visits are still open after {opts.max_steps} levels")
        reached = search.followed(arcs, frontier, n, opts).select("dir", "s", "t", F.col("w").alias("v")).distinct()
        judged, m = judge(search.unseen(reached, seen, ["dir", "s", "t", "v"], opts))
        seen.add(judged, m)
        hits, h = counted(judged.filter("yes").select("s", "t").distinct())
        found.add(hits, h)
        frontier, n = counted(judged.filter("open").select("dir", "s", "t", "v"))
        frontier, n = _open(frontier, n, hits, h, opts)
    search.forget(arcs)
    return _answered(pairs, found.rows).join(searched.distinct(), ["s", "t"], "left").select("qid", "s", "t", "reachable", F.coalesce("searched", F.lit(False)).alias("searched"))


def assisted_local(g: DirectedGraph, pairs: DataFrame, bits: int = BITS, limit: int = LOCAL_ARCS) -> DataFrame:
    """The assisting index of one machine: depth-first intervals, filters and pruned search in one task. Of a graph beyond
    `limit` arcs it is made of the components and the arcs between them; if these are too many too, of the distributed kind."""
    c = Condensation.of(None, search.ahead(g), RunOptions()) if g.streamed else None
    if g.streamed and (c is None or c.rows <= limit):
        g = written(g)
    if g.streamed or g.edges.count() > limit:
        c = c or Condensation.of(g.vertices, search.ahead(g), RunOptions())
        if c is None or c.arcs.limit(limit + 1).count() > limit:
            return assisted_query(g, interval_filter(g, bits), pairs).drop("searched")
        small = DirectedGraph(durable(c.members.select(F.col("comp").alias("id")).distinct()), durable(c.arcs.select(F.col("a").alias("src"), F.col("b").alias("dst"))))
        of = lambda name, end: c.members.select(F.col("id").alias(name), F.col("comp").alias(end))
        placed = durable(_asked(g, pairs).join(of("s", "a"), "s").join(of("t", "b"), "t"))
        asked = placed.select(F.lit(0).cast("long").alias("qid"), F.col("a").alias("s"), F.col("b").alias("t")).distinct()
        met = assisted_local(small, asked, bits, limit).filter("reachable").select(F.col("s").alias("a"), F.col("t").alias("b"))
        return _answered(pairs, placed.join(met, ["a", "b"], "left_semi"))

    def answer(vertices, ahead, back, asked):
        pre, last, clock = {}, {}, 0
        for root in vertices:
            if root in pre:
                continue
            stack = [(root, iter(ahead.get(root, ())))]
            pre[root], clock = clock, clock + 1
            while stack:
                v, rest = stack[-1]
                step = next((w for w in rest if w not in pre), None)
                if step is None:
                    last[v] = clock - 1
                    stack.pop()
                else:
                    pre[step], clock = clock, clock + 1
                    stack.append((step, iter(ahead.get(step, ()))))

        def spread(arcs_back):
            held = {v: 1 << (v * 0x9E3779B97F4A7C15 % 2**64 * bits >> 64) for v in vertices}
            todo = list(vertices)
            while todo:
                v = todo.pop()
                for w in arcs_back.get(v, ()):
                    if held[v] & ~held[w]:
                        held[w] |= held[v]
                        todo.append(w)
            return held

        f_out, f_in = spread(back), spread(ahead)

        def one(s, t):
            stack, seen = [s], {s}
            while stack:
                v = stack.pop()
                if pre[v] <= pre[t] <= last[v]:
                    return True
                if f_out[t] & ~f_out[v] or f_in[v] & ~f_in[t]:
                    continue
                for w in ahead.get(v, ()):
                    if w not in seen:
                        seen.add(w)
                        stack.append(w)
            return False

        return [one(s, t) for s, t in asked]

    return _in_one_task(g, pairs, limit, answer)
