"""Searches from many sources at once, level by level, in ranks.

A visit is a row (dir, source, v). Each step joins the newest visits, the frontier, with the arcs, drops what was
visited before, and writes the rest to the shared folder. The arcs stay where they are: a small frontier is broadcast to
them, a large one is shuffled to the buckets in which they lie. The visited set is moved as little: a small one is broadcast,
and to a large one go the new visits, if these are few.
"""

from __future__ import annotations

import uuid
from collections.abc import Callable
from dataclasses import dataclass

from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from hopindex.operators import held
from hopindex.operators.graphs import DirectedGraph, written
from hopindex.session import RunOptions, counted, durable, release, shared_path, ship

KEY = ["dir", "source", "v"]
#: Sources of a word (dir, v, word, mask), of which each is a bit.
BITS, WORD = 63, ["dir", "v", "word"]


@dataclass
class Visits:
    rows: DataFrame
    steps: int
    n: int = 0


class Parts:
    """Rows that grow: parts of a like size are merged, so that there are few and each row is rewritten few times.
    The newest part is never merged, so it may still be read by itself."""

    def __init__(self, first: DataFrame, n: int, most: int):
        self.newest, self.levels = first, [[]]
        self.n, self.most = n, max(2, most)

    def add(self, part: DataFrame, n: int) -> None:
        self.n += n
        self.levels[0].append(self.newest)
        self.newest = part
        k = 0
        while len(self.levels[k]) >= self.most:
            merged = durable(_union(self.levels[k]))
            release(*self.levels[k])
            self.levels[k] = []
            k += 1
            if k == len(self.levels):
                self.levels.append([])
            self.levels[k].append(merged)

    @property
    def rows(self) -> DataFrame:
        return _union([p for level in self.levels for p in level] + [self.newest])


def _union(frames: list[DataFrame]) -> DataFrame:
    out = frames[0]
    for f in frames[1:]:
        out = out.unionByName(f)
    return out


def followed(arcs: DataFrame, frontier: DataFrame, n: int, opts: RunOptions, on: list[str] | None = None) -> DataFrame:
    """The n rows of frontier (dir, v, ...) by the arcs (dir, u, w) that leave v: with w. The arcs aren't moved."""
    on = on or ["dir", "v"]
    arcs = arcs.withColumnRenamed("u", "v")
    if n <= opts.broadcast_rows:
        return arcs.drop("part").join(F.broadcast(frontier), on)
    if "part" not in arcs.columns:
        return arcs.join(frontier, on)
    copied = frontier.withColumn("part", F.explode(F.sequence(F.lit(0), F.lit(opts.salt - 1))))
    return arcs.join(copied, [*on, "part"]).drop("part")


def unseen(new: DataFrame, seen: Parts, key: list[str], opts: RunOptions) -> DataFrame:
    """The rows of new that aren't in seen."""
    if seen.n <= opts.broadcast_rows:
        return new.join(F.broadcast(seen.rows), key, "left_anti")
    new, n = counted(new)
    if n <= opts.broadcast_rows:
        again = seen.rows.join(F.broadcast(new), key, "left_semi")  # no more rows than new, as seen has each once
        return new.join(F.broadcast(again), key, "left_anti")
    return new.join(seen.rows, key, "left_anti")


def expand(arcs: DataFrame, seeds: DataFrame, opts: RunOptions, bounded: bool, keep: Callable[[DataFrame, Parts], DataFrame] | None = None, most: int | None = None) -> Visits | None:
    """All visits from seeds (dir, source, v). bounded: a visit goes on only to vertices of lower importance
    than its source. keep: (new visits, all visits before) -> those to keep and go on from. None if there are more than `most`.
    """
    frontier, n = counted(seeds.select(*KEY))
    seen, steps = Parts(frontier, n, opts.merge_every), 0
    while n:
        if steps >= opts.max_steps:
            raise RuntimeError(f"{n} visits are still open after {steps} levels")
        steps += 1
        reached = followed(arcs, frontier, n, opts)
        if bounded:
            reached = reached.filter("w > source")
        new = unseen(reached.select("dir", "source", F.col("w").alias("v")).distinct(), seen, KEY, opts)
        if keep is not None:
            new = keep(new, seen)
        frontier, n = counted(new)
        seen.add(frontier, n)
        if most is not None and seen.n > most:
            release(seen.rows)
            return None
    return Visits(seen.rows, steps, seen.n)


def bounded(arcs: DataFrame, sources: DataFrame, opts: RunOptions) -> Visits:
    """The rank-bounded search of each source (rank) in both directions: itself and what it reaches through
    vertices of lower importance alone."""
    both = F.explode(F.array(F.lit("I"), F.lit("O"))).alias("dir")
    return expand(arcs, sources.select(both, F.col("rank").alias("source"), F.col("rank").alias("v")), opts, bounded=True)


def bounded_together(arcs: DataFrame, sources: DataFrame, low: int, opts: RunOptions) -> tuple[DataFrame, int, int]:
    """Rank-bounded searches as of bounded(), from sources (rank) of `low` and more, which go as bits: (the visits as (dir, v,
    word, mask), of which several rows may have the same word; how many there are; levels). An arc is met once for all sources
    of a word that come to it at once."""
    both = F.explode(F.array(F.lit("I"), F.lit("O"))).alias("dir")
    begun = sources.select("rank", F.expr(f"(rank - {low}) div {BITS}").alias("word"), F.expr(f"shiftleft(1L, CAST((rank - {low}) % {BITS} AS INT))").alias("mask"))
    frontier, n = counted(begun.select(both, F.col("rank").alias("v"), "word", "mask"))
    seen, steps = Parts(frontier, n, opts.merge_every), 0
    less = F.expr(f"shiftrightunsigned({(1 << BITS) - 1}L, CAST({BITS} - least({BITS}, w - ({low} + {BITS} * word)) AS INT))")  # more important sources than w
    while n:
        if steps >= opts.max_steps:
            raise RuntimeError(f"{n} visits are still open after {steps} levels")
        steps += 1
        reached = followed(arcs, frontier, n, opts).filter(f"w > {low} + {BITS} * word").groupBy("dir", "w", "word").agg(F.bit_or("mask").alias("mask"))
        reached = reached.select("dir", F.col("w").alias("v"), "word", F.col("mask").bitwiseAND(less).alias("mask")).filter("mask <> 0")
        frontier, n = counted(_new_bits(reached, seen, opts))
        seen.add(frontier, n)
    visits = int(seen.rows.agg(F.sum(F.bit_count("mask"))).first()[0] or 0)
    return seen.rows, visits, steps


def _new_bits(new: DataFrame, seen: Parts, opts: RunOptions) -> DataFrame:
    """new without the bits that seen has."""
    known = lambda rows: rows.groupBy(*WORD).agg(F.bit_or("mask").alias("old"))
    if seen.n <= opts.broadcast_rows:
        old = F.broadcast(known(seen.rows))
    else:
        new, n = counted(new)
        old = F.broadcast(known(seen.rows.join(F.broadcast(new.select(*WORD)), WORD, "left_semi"))) if n <= opts.broadcast_rows else known(seen.rows)
    left = new.join(old, WORD, "left").withColumn("mask", F.col("mask").bitwiseAND(F.bitwise_not(F.coalesce("old", F.lit(0).cast("long")))))
    return left.filter("mask <> 0").select(*WORD, "mask")


def bits(masks: DataFrame, low: int) -> DataFrame:
    """(dir, source, v, word, mask): a row for each bit of (dir, v, word, mask)."""
    each = F.explode(F.expr(f"filter(sequence(0, {BITS - 1}), i -> getbit(mask, i) = 1)")).alias("i")
    return masks.select(*WORD, "mask", each).select("dir", (low + BITS * F.col("word") + F.col("i")).alias("source"), "v", "word", "mask")


def bounded_rows(arcs: DataFrame, ranks: DataFrame, opts: RunOptions = RunOptions()) -> DataFrame:
    """(dir, source, v) of bounded() from all ranks."""
    n = ranks.count()
    found = held.bounded(arcs, n, opts) if n > opts.many_sources else None
    return bounded(arcs, ranks, opts).rows if found is None else found


def blocker_rows(arcs: DataFrame, ranks: DataFrame, opts: RunOptions = RunOptions(), ways: str = "IO") -> DataFrame:
    """(dir, source, v) of blockers() of the bounded searches from all ranks, in these directions."""
    n = ranks.count()
    found = held.bounded(arcs, n, opts, stops=True, ways=ways) if n > opts.many_sources else None
    return blockers(arcs, bounded(arcs, ranks, opts).rows).filter(F.col("dir").isin(*ways)) if found is None else found


def blockers(arcs: DataFrame, low: DataFrame) -> DataFrame:
    """(dir, source, v): vertices of higher importance at which bounded searches stop."""
    met = low.join(arcs.withColumnRenamed("u", "v"), ["dir", "v"]).filter("w < source")
    return met.select("dir", "source", F.col("w").alias("v")).distinct()


def inverse_lists(low: DataFrame) -> DataFrame:
    """(dir, owner, hub): for a label direction and a vertex, who reached it in the other direction, itself left out."""
    return low.filter("source <> v").select(F.when(F.col("dir") == "I", "O").otherwise("I").alias("dir"), F.col("v").alias("owner"), F.col("source").alias("hub"))


def plain_arcs(g: DirectedGraph) -> DataFrame:
    """Arcs of both directions in ids."""
    both = F.array(F.struct(F.lit("I").alias("dir"), F.col("src").alias("u"), F.col("dst").alias("w")), F.struct(F.lit("O").alias("dir"), F.col("dst").alias("u"), F.col("src").alias("w")))
    return g.edges.filter("src <> dst").select(F.explode(both).alias("x")).select("x.*")


def ahead(g: DirectedGraph, direction: str = "out") -> DataFrame:
    """Arcs (u, w) of one direction in ids, loops among them."""
    u, w = ("src", "dst") if direction == "out" else ("dst", "src")
    return g.edges.select(F.col(u).alias("u"), F.col(w).alias("w"))


def settled(g: DirectedGraph) -> DirectedGraph:
    """A streamed graph with its vertices written, which are gathered by tasks; others as they are."""
    if not g.streamed:
        return g
    ship(g.edges.sparkSession)
    return DirectedGraph(durable(ahead(g).mapInArrow(held.ends, "id long").distinct()), g.edges, streamed=True)


def gathered(arcs: DataFrame, opts: RunOptions) -> DataFrame:
    """Arcs (dir, u, w), written once: if they are more than a broadcast may have, to a table in buckets of where they begin
    (and of `part`, which deals a vertex's arcs to opts.salt of them), to which frontiers come."""
    spark = arcs.sparkSession
    kept, n = counted(arcs.select("dir", "u", "w"))
    if n <= opts.broadcast_rows:
        return kept
    by = ["dir", "u"] if opts.salt == 1 else ["dir", "u", "part"]
    if opts.salt > 1:
        kept = kept.withColumn("part", F.pmod(F.xxhash64("w"), F.lit(opts.salt)).cast("int"))
    # Fewer buckets than partitions of a shuffle would make the planner shuffle the arcs after all.
    buckets = max(int(spark.conf.get("spark.sql.shuffle.partitions")), -(-n // opts.bucket_arcs))
    name = f"arcs_{uuid.uuid4().hex}"
    writer = kept.repartition(buckets, *by).write.bucketBy(buckets, *by).sortBy(*by).format("parquet")
    writer.option("path", shared_path(spark, "arcs")).saveAsTable(name)
    release(kept)
    return spark.table(name)


def forget(arcs: DataFrame) -> None:
    """Deletes what gathered() wrote."""
    spark, jvm = arcs.sparkSession, arcs.sparkSession.sparkContext._jvm
    leaves = jvm.scala.jdk.javaapi.CollectionConverters.asJava(arcs._jdf.queryExecution().analyzed().collectLeaves())
    for leaf in leaves:
        if leaf.getClass().getSimpleName() == "LogicalRelation" and leaf.catalogTable().isDefined():
            table = leaf.catalogTable().get()
            path = jvm.org.apache.hadoop.fs.Path(table.location())
            spark.sql(f"DROP TABLE IF EXISTS {table.identifier().quotedString()}")
            path.getFileSystem(spark.sparkContext._jsc.hadoopConfiguration()).delete(path, True)
    release(arcs)


def reach(g: DirectedGraph, ids: DataFrame, direction: str = "out", opts: RunOptions = RunOptions(), removed: DataFrame | None = None) -> DataFrame:
    """(source, v): all that each of ids (id) reaches, or is reached by with direction "in"; each reaches itself.

    removed (source, v): vertices that a source's search goes around, as if they weren't there.
    """
    d = "I" if direction == "out" else "O"
    if removed is None and (c := _condensed(g, ids, direction, opts)) is not None:
        return c.reach(None if ids is g.vertices else ids)
    every, g = ids is g.vertices, written(g)
    ids = g.vertices if every else ids
    arcs = gathered(plain_arcs(g).filter(F.col("dir") == d), opts)
    seeds = ids.select(F.lit(d).alias("dir"), F.col("id").alias("source"), F.col("id").alias("v")).distinct()
    around = None
    if removed is not None:
        gone = durable(removed.select("source", "v").distinct())
        around = lambda new, _: new.join(gone, ["source", "v"], "left_anti")
        seeds = around(seeds, None)
    found = expand(arcs, seeds, opts, bounded=False, keep=around).rows.select("source", "v")
    forget(arcs)
    return found


def _condensed(g: DirectedGraph, ids: DataFrame, direction: str, opts: RunOptions) -> held.Condensation | None:
    """The graph's components, if ids are many and the graph is one that a task may hold. A streamed graph is read once."""
    whole = g.streamed and ids is g.vertices
    if not whole and ids.limit(opts.many_sources + 1).count() <= opts.many_sources:
        return None
    return held.Condensation.of(None if whole else g.vertices, ahead(g, direction), opts)


def reach_sizes(g: DirectedGraph, direction: str = "out", opts: RunOptions = RunOptions()) -> DataFrame:
    """(id, members): how many each vertex reaches, or is reached by with direction "in"; each reaches itself."""
    if (c := _condensed(g, g.vertices, direction, opts)) is not None:
        return c.sizes()
    g = written(g)
    return reach(g, g.vertices, direction, opts).groupBy(F.col("source").alias("id")).agg(F.count(F.lit(1)).alias("members"))


def more_important(arcs: DataFrame, ranks: DataFrame, opts: RunOptions = RunOptions()) -> DataFrame:
    """(source, above): how many more important ranks each rank reaches by the arcs (dir, u, w) of dir 'I', where there are any."""
    arcs = arcs.filter("dir = 'I'")
    ids = ranks.select(F.col("rank").alias("id"))
    if ids.limit(opts.many_sources + 1).count() > opts.many_sources and (c := held.Condensation.of(ids, arcs, opts)) is not None:
        return c.smaller().select(F.col("id").alias("source"), F.col("smaller").alias("above"))
    seeds = ids.select(F.lit("I").alias("dir"), F.col("id").alias("source"), F.col("id").alias("v"))
    return expand(arcs, seeds, opts, bounded=False).rows.filter("v < source").groupBy("source").agg(F.count(F.lit(1)).alias("above"))


def closure(g: DirectedGraph, opts: RunOptions = RunOptions(), strategy: str = "steps") -> DataFrame:
    """(a, b): a reaches b, each vertex itself included. "double" joins pairs with pairs: fewer rounds, more rows."""
    if strategy == "steps":
        return reach(g, g.vertices, "out", opts).select(F.col("source").alias("a"), F.col("v").alias("b"))
    if (c := _condensed(g, g.vertices, "out", opts)) is not None:
        comps = c.members.select(F.col("comp").alias("id")).distinct()
        return c.expanded(_doubled(comps, c.arcs)).select(F.col("source").alias("a"), F.col("v").alias("b"))
    g = written(g)
    return _doubled(g.vertices, g.edges.select(F.col("src").alias("a"), F.col("dst").alias("b")))


def _doubled(ids: DataFrame, arcs: DataFrame) -> DataFrame:
    pairs, n = counted(ids.select(F.col("id").alias("a"), F.col("id").alias("b")).unionByName(arcs).distinct())
    while True:
        longer = pairs.select("a", F.col("b").alias("m")).join(pairs.select(F.col("a").alias("m"), "b"), "m").select("a", "b").distinct()
        before, last = n, pairs
        pairs, n = counted(longer)
        release(last)
        if n == before:
            return pairs


def descendants(g: DirectedGraph, ids: DataFrame, opts: RunOptions = RunOptions()) -> DataFrame:
    """(id, members): sorted sets of what ids reach."""
    return reach(g, ids, "out", opts).groupBy(F.col("source").alias("id")).agg(F.array_sort(F.collect_set("v")).alias("members"))


def ancestors(g: DirectedGraph, ids: DataFrame, opts: RunOptions = RunOptions()) -> DataFrame:
    return reach(g, ids, "in", opts).groupBy(F.col("source").alias("id")).agg(F.array_sort(F.collect_set("v")).alias("members"))


def higher_descendants(g: DirectedGraph, ranks: DataFrame, ids: DataFrame, opts: RunOptions = RunOptions()) -> DataFrame:
    """(id, v): descendants of ids that are more important than they are."""
    r = ranks.select("id", "rank")
    pairs = reach(g, ids, "out", opts).join(r.select(F.col("id").alias("source"), F.col("rank").alias("p")), "source").join(r.select(F.col("id").alias("v"), F.col("rank").alias("q")), "v")
    return pairs.filter("q < p").select(F.col("source").alias("id"), "v")
