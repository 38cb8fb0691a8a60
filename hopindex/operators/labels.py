"""Label constructions. All give the same entries (dir, owner, hub): 'I' for in-labels, 'O' for out-labels.

Everything inside works on ranks; results are ranks too, and index.pack or to_ids turn them to ids.
"""

from __future__ import annotations

from dataclasses import dataclass, field

import numpy as np
import pandas as pd
from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from hopindex.operators import batches, held, kernels, order, search
from hopindex.operators.graphs import DirectedGraph
from hopindex.session import RunOptions, counted, durable, release, ship

ENTRIES = "dir string, owner long, hub long"
#: Arcs that a construction of one task may hold.
LOCAL_ARCS = 2_000_000


@dataclass
class LabelResult:
    entries: DataFrame
    ranks: DataFrame
    metrics: dict[str, float] = field(default_factory=dict)
    #: Whether ranks are few enough to be broadcast.
    few: bool = False

    def to_ids(self) -> DataFrame:
        """(dir, owner, hub) in vertex ids."""
        r = F.broadcast(self.ranks.select("id", "rank")) if self.few else self.ranks.select("id", "rank")
        named = self.entries.join(r.select(F.col("rank").alias("owner"), F.col("id").alias("_o")), "owner").join(r.select(F.col("rank").alias("hub"), F.col("id").alias("_h")), "hub")
        return named.select("dir", F.col("_o").alias("owner"), F.col("_h").alias("hub"))


def _prepared(g: DirectedGraph, ranks: DataFrame | None, opts: RunOptions = RunOptions()) -> tuple[DataFrame, DataFrame]:
    """Ranks, and arcs in ranks."""
    ranks = order.degree_product(g) if ranks is None else durable(ranks)
    return ranks, search.gathered(order.relabel(g, ranks), opts)


def _entries(visits: DataFrame) -> DataFrame:
    return visits.select("dir", F.col("v").alias("owner"), F.col("source").alias("hub"))


def _fans(arcs: DataFrame) -> DataFrame:
    return durable(arcs.groupBy("dir", F.col("u").alias("v")).count())


def _messages(low: DataFrame, fans: DataFrame) -> int:
    """Neighbours that the visits look at."""
    return int(low.groupBy("dir", "v").agg(F.count(F.lit(1)).alias("n")).join(fans, ["dir", "v"]).agg(F.sum(F.col("n") * F.col("count"))).first()[0] or 0)


def _side(df: DataFrame, n: int | None, opts: RunOptions) -> DataFrame:
    """df, to be broadcast if it is known to have few enough rows; else it is shuffled."""
    return F.broadcast(df) if n is not None and n <= opts.broadcast_rows else df


def refuted(candidates: DataFrame, low: DataFrame, n: int | None = None, opts: RunOptions = RunOptions()) -> DataFrame:
    """The candidates (dir, source, v) that a more important vertex stands between: someone who reached the
    source in the other direction has also reached v in this one. n: rows of low, if that is known.

    Hubs are met one by one, so no task needs a vertex's whole list.
    """
    inverse = search.inverse_lists(low).select("dir", F.col("owner").alias("source"), "hub")
    via = candidates.join(_side(inverse, n, opts), ["dir", "source"])
    met = low.select("dir", F.col("source").alias("hub"), "v")
    return via.join(_side(met, n, opts), ["dir", "hub", "v"], "left_semi").select(*search.KEY).distinct()


def _first_batch(arcs: DataFrame, sources: DataFrame, n_sources: int, low: int, opts: RunOptions) -> tuple[search.Visits, DataFrame]:
    """The visits of a batch that no labels prune, whose sources (rank, of `low` and more) go as bits, and those of them that
    refuted() leaves: the hubs of a source are the bits of the visits at it in the other direction."""
    found, n, steps = search.bounded_together(arcs, sources, low, opts)
    masks, n_masks = counted(found.groupBy(*search.WORD).agg(F.bit_or("mask").alias("mask")))
    release(found)
    visits = search.bits(masks, low)
    other = F.when(F.col("dir") == "I", "O").otherwise("I").alias("dir")
    hubs = masks.join(_side(sources.select(F.col("rank").alias("v")), n_sources, opts), "v", "left_semi").withColumn("own", F.expr(f"CASE WHEN word = (v - {low}) div {search.BITS} THEN shiftleft(1L, CAST((v - {low}) % {search.BITS} AS INT)) ELSE 0L END"))
    hubs, n_hubs = counted(hubs.select(other, F.col("v").alias("source"), F.col("word").alias("at"), F.col("mask").bitwiseAND(F.bitwise_not("own")).alias("hubs")).filter("hubs <> 0"))
    near = hubs.filter(f"at = (source - {low}) div {search.BITS}").drop("at")
    left = visits.join(_side(near, n_hubs, opts), ["dir", "source"], "left").filter("hubs IS NULL OR (mask & hubs) = 0").select(*search.KEY)
    far, n_far = counted(hubs.filter(f"at <> (source - {low}) div {search.BITS}"))
    if n_far:  # hubs of other words: at the visit's vertex these have rows of their own
        via = left.join(_side(far, n_far, opts), ["dir", "source"])
        theirs = masks.select("dir", "v", F.col("word").alias("at"), F.col("mask").alias("there"))
        gone = via.join(_side(theirs, n_masks, opts), ["dir", "v", "at"]).filter("(hubs & there) <> 0").select(*search.KEY).distinct()
        left = left.join(gone, search.KEY, "left_anti")
    return search.Visits(visits.select(*search.KEY), steps, n), left


def overlap(out_label: str, in_label: str):
    """The prune test: the labels share a hub."""
    return F.arrays_overlap(F.col(out_label), F.col(in_label))


def backward(entries: DataFrame) -> DataFrame:
    """(dir, hub, members): the same labels read by hub."""
    return entries.groupBy("dir", "hub").agg(F.array_sort(F.collect_set("owner")).alias("members"))


def by_path_maximum(g: DirectedGraph, ranks: DataFrame | None = None, opts: RunOptions = RunOptions()) -> LabelResult:
    """From the definition: a hub labels a vertex if it is the most important vertex on all paths between them."""
    ranks, arcs = _prepared(g, ranks, opts)
    pairs = _closure(ranks, arcs, opts)
    search.forget(arcs)
    through = pairs.select("a", F.col("b").alias("m")).join(pairs.select(F.col("a").alias("m"), "b"), "m")
    best = through.groupBy("a", "b").agg(F.min("m").alias("best"))
    sides = F.array(F.when(F.col("best") == F.col("a"), F.struct(F.lit("I").alias("dir"), F.col("b").alias("owner"), F.col("a").alias("hub"))), F.when(F.col("best") == F.col("b"), F.struct(F.lit("O").alias("dir"), F.col("a").alias("owner"), F.col("b").alias("hub"))))
    return LabelResult(durable(best.select(F.explode(sides).alias("x")).filter("x IS NOT NULL").select("x.*")), ranks)


def _closure(ranks: DataFrame, arcs: DataFrame, opts: RunOptions) -> DataFrame:
    seeds = ranks.select(F.lit("I").alias("dir"), F.col("rank").alias("source"), F.col("rank").alias("v"))
    rows = search.expand(arcs.filter("dir = 'I'"), seeds, opts, bounded=False).rows
    return rows.select(F.col("source").alias("a"), F.col("v").alias("b"))


def closure_refine(g: DirectedGraph, ranks: DataFrame | None = None, opts: RunOptions = RunOptions()) -> LabelResult:
    """Candidates are all that a source reaches; what a more important vertex among them reaches goes."""
    ranks, arcs = _prepared(g, ranks, opts)
    pairs = _closure(ranks, arcs, opts)
    search.forget(arcs)
    both = F.array(F.struct(F.lit("I").alias("dir"), F.col("a").alias("source"), F.col("b").alias("v")), F.struct(F.lit("O").alias("dir"), F.col("b").alias("source"), F.col("a").alias("v")))
    all_reach = durable(pairs.select(F.explode(both).alias("x")).select("x.*"))
    above = all_reach.filter("v < source").select("dir", "source", F.col("v").alias("m"))
    gone = above.join(all_reach.select("dir", F.col("source").alias("m"), "v"), ["dir", "m"]).select(*search.KEY).distinct()
    left = durable(all_reach.join(gone, search.KEY, "left_anti"))
    return LabelResult(_entries(left), ranks, {"candidates": all_reach.count(), "refinement_searches": above.count()})


def blocked_refine(g: DirectedGraph, ranks: DataFrame | None = None, opts: RunOptions = RunOptions(), share: bool = True) -> LabelResult:
    """Candidates are the bounded searches; what their blockers reach goes. Each blocker is searched from once,
    for all sources (share), or the metric counts it once for every source that it blocks."""
    ranks, arcs = _prepared(g, ranks, opts)
    low = search.bounded(arcs, ranks, opts)
    stops, n_stops = counted(search.blockers(arcs, low.rows))
    seeds, n_seeds = counted(stops.select("dir", F.col("v").alias("source"), "v").distinct())
    beyond = search.expand(arcs, seeds, opts, bounded=False).rows.select("dir", F.col("source").alias("m"), "v")
    gone = stops.select("dir", "source", F.col("v").alias("m")).join(beyond, ["dir", "m"]).select(*search.KEY).distinct()
    left = durable(low.rows.join(gone, search.KEY, "left_anti"))
    metrics = {"supersteps": low.steps, "candidates": low.n, "refinement_searches": n_seeds if share else n_stops}
    if opts.measure:
        metrics["messages"] = _messages(low.rows, _fans(arcs))
    search.forget(arcs)
    return LabelResult(_entries(left), ranks, metrics)


def inverse_refine(g: DirectedGraph, ranks: DataFrame | None = None, opts: RunOptions = RunOptions()) -> LabelResult:
    """Candidates are the bounded searches; refutation is a look-up of who reached the source the other way."""
    ranks, arcs = _prepared(g, ranks, opts)
    low = _candidates(arcs, ranks.select("rank"), opts)
    left = durable(low.rows.join(refuted(low.rows, low.rows, low.n, opts), search.KEY, "left_anti"))
    metrics = {"supersteps": low.steps, "candidates": low.n}
    if opts.measure:
        metrics["messages"] = _messages(low.rows, _fans(arcs))
    search.forget(arcs)
    return LabelResult(_entries(left), ranks, metrics)


def _candidates(arcs: DataFrame, sources: DataFrame, opts: RunOptions, keep=None, most: int | None = None) -> search.Visits | None:
    """Bounded searches of both directions; with early_check, visits that are refuted already don't go on. None beyond `most` visits."""

    def early(new: DataFrame, seen: search.Parts) -> DataFrame:
        new, n = counted(new if keep is None else keep(new, seen))
        return new.join(refuted(new, seen.rows.unionByName(new), seen.n + n, opts), search.KEY, "left_anti")

    both = F.explode(F.array(F.lit("I"), F.lit("O"))).alias("dir")
    seeds = sources.select(both, F.col("rank").alias("source"), F.col("rank").alias("v"))
    return search.expand(arcs, seeds, opts, bounded=True, keep=early if opts.early_check else keep, most=most)


def _pruned_by(entries: search.Parts, sources: DataFrame, n_sources: int, opts: RunOptions):
    """Visits are kept unless labels of earlier batches say that the source reaches (or is reached by) them already:
    a label of the source, in the other direction, and one of the vertex share a hub."""
    other = F.when(F.col("dir") == "I", "O").otherwise("I").alias("dir")
    chosen = _side(sources.select(F.col("rank").alias("owner")), n_sources, opts)
    own, n_own = counted(entries.rows.join(chosen, "owner", "left_semi").select(other, F.col("owner").alias("source"), "hub"))
    theirs = entries.rows.select("dir", F.col("owner").alias("v"), "hub")

    def keep(new: DataFrame, _: object) -> DataFrame:
        if max(entries.n, n_own) <= opts.broadcast_rows:
            # All by broadcasts: rows stay where distinct() put them, and so the last groups need no exchange.
            met = new.join(F.broadcast(own), ["dir", "source"], "left").join(F.broadcast(theirs.withColumn("met", F.lit(1))), ["dir", "v", "hub"], "left")
            return met.groupBy(*search.KEY).agg(F.max("met").alias("met")).filter("met IS NULL").select(*search.KEY)
        new = durable(new)
        via, n_via = counted(new.join(_side(own, n_own, opts), ["dir", "source"]))
        if n_via <= opts.broadcast_rows:  # the labels stay where they are
            hit = theirs.join(F.broadcast(via), ["dir", "v", "hub"]).select(*search.KEY).distinct()
        else:
            hit = via.join(theirs, ["dir", "v", "hub"], "left_semi").select(*search.KEY).distinct()
        return new.join(hit, search.KEY, "left_anti")

    return keep


def _covered(entries: DataFrame) -> DataFrame:
    """(rank): vertices of which an in-label and an out-label share a hub: on a cycle through it."""
    into = entries.filter("dir = 'I'").select("owner", "hub")
    out = entries.filter("dir = 'O'").select("owner", "hub")
    return into.join(out, ["owner", "hub"], "left_semi").select(F.col("owner").alias("rank")).distinct()


def batched_refine(
    g: DirectedGraph, ranks: DataFrame | None = None, b: float = 2, k: float = 2, opts: RunOptions = RunOptions(), save: str | None = None, stop_after: int | None = None
) -> LabelResult:
    """Batches of ranks, most important first; labels of earlier batches stop sources and visits.

    save names a folder in the shared store: each batch is written there as a partition of its own, and a run that
    finds batches there goes on after the last. stop_after ends after that batch. Of the vertices still to come only those
    that no label covers yet are looked at, and once there are none no batch has work. With k = 1 batches that don't meet each
    other are searched from at once (_waves).
    """
    ranks, arcs = _prepared(g, ranks, opts)
    spark = ranks.sparkSession
    none = spark.createDataFrame([], ENTRIES)
    n, first = ranks.count(), 1
    done = search.Parts(none, 0, opts.merge_every)
    waiting, n_waiting = counted(ranks.select("rank"))
    if save is not None and (last := _saved_batches(spark, save)):
        done.add(*counted(spark.read.parquet(save).select("dir", "owner", "hub")))
        waiting, n_waiting = counted(waiting.join(_covered(done.rows), "rank", "left_anti"))
        first = last + 1
    fans = _fans(arcs) if opts.measure else None
    total = {"batches": 0, "supersteps": 0, "candidates": 0, "skipped": 0} | ({"messages": 0} if opts.measure else {})
    sequence = batches.sequence(n, b, k)
    if k == 1 and len(sequence) > 1 and opts.ahead > 1 and save is None and stop_after is None and not opts.early_check:
        _waves(arcs, waiting, n_waiting, sequence, done, total, fans, opts)
        sequence = []
    for batch in sequence:
        total["batches"] += 1
        if batch.no < first:
            continue
        sources, n_sources = counted(waiting.filter(F.col("rank").between(batch.low, batch.high))) if n_waiting else (waiting, 0)
        total["skipped"] += batch.high - batch.low + 1 - n_sources
        new = none
        if n_sources:
            keep = _pruned_by(done, sources, n_sources, opts) if done.n else None
            if keep is None and not opts.early_check and n_sources >= opts.together:
                low, left = _first_batch(arcs, sources, n_sources, batch.low, opts)
            else:
                low = _candidates(arcs, sources, opts, keep)
                left = low.rows.join(refuted(low.rows, low.rows, low.n, opts), search.KEY, "left_anti")
            new, n_new = counted(_entries(left))
            total["supersteps"] += low.steps
            total["candidates"] += low.n
            if fans is not None:
                total["messages"] += _messages(low.rows, fans)
            before = waiting
            waiting, n_waiting = counted(waiting.filter(F.col("rank") > batch.high).join(_covered(new), "rank", "left_anti"))
            release(before, sources, low.rows)
            done.add(new, n_new)
        if save is not None:
            (new if n_sources else none).write.mode("overwrite").parquet(f"{save}/batch={batch.no}")
        if stop_after is not None and batch.no >= stop_after:
            break
    search.forget(arcs)
    return LabelResult(done.rows, ranks, total)


def _waves(arcs: DataFrame, waiting: DataFrame, n_waiting: int, sequence: list[batches.Batch], done: search.Parts, total: dict[str, int], fans: DataFrame | None, opts: RunOptions) -> None:
    """Batches of one size, several at once: labels, candidates and sources are those of one batch after the other.

    Labels of earlier batches matter to a batch only through those that its sources have, and these come from searches that
    visit the sources. So all batches of a wave are searched from, pruned by what is labelled before it, which gives no
    fewer visits; batches of which an earlier one of the wave visits a source wait for the next wave, and the others had just their
    own visits. A vertex never has a less important hub, so that a batch may come after later ones. The first is alone.
    """
    size, wave, grows = sequence[0].high, 1, True
    at = lambda rank: F.expr(f"({rank} - 1) div {size}")
    total["batches"] = len(sequence)
    total["skipped"] = sequence[-1].high
    while n_waiting:
        first = int(waiting.agg(F.min(at("rank"))).first()[0])
        last = min(len(sequence), first + wave) - 1
        sources, n_sources = counted(waiting.filter(F.col("rank").between(sequence[first].low, sequence[last].high)))
        keep = _pruned_by(done, sources, n_sources, opts) if done.n else None
        if keep is None and n_sources >= opts.together:
            low, left = _first_batch(arcs, sources, n_sources, sequence[first].low, opts)
        else:
            low, left = _candidates(arcs, sources, opts, keep, max(opts.ahead_visits, 2 * n_sources) if last > first else None), None
        if low is None:  # too many to be searched from without each other's labels
            release(sources)
            wave, grows = max(1, wave // opts.ahead), False
            continue
        total["supersteps"] += low.steps
        ended, n_ended, rows, n_rows, n_late = sources, n_sources, low.rows, low.n, 0
        if last > first:
            theirs = _side(sources.select(F.col("rank").alias("v")), n_sources, opts)
            late, n_late = counted(rows.filter(at("v") > at("source")).join(theirs, "v", "left_semi").select(at("v").alias("batch")).distinct())
            if n_late:
                late = _side(late, n_late, opts)
                rows, n_rows = counted(rows.withColumn("batch", at("source")).join(late, "batch", "left_anti").select(*search.KEY))
                ended, n_ended = counted(sources.withColumn("batch", at("rank")).join(late, "batch", "left_anti").select("rank"))
        if left is None:
            left = rows.join(refuted(rows, rows, n_rows, opts), search.KEY, "left_anti")
        new, n_new = counted(_entries(left))
        total["candidates"] += n_rows
        total["skipped"] -= n_ended
        if fans is not None:
            total["messages"] += _messages(rows, fans)
        before = waiting
        waiting, n_waiting = counted(waiting.join(_side(ended, n_ended, opts), "rank", "left_anti").join(_covered(new), "rank", "left_anti"))
        release(before, sources, low.rows, *((rows, ended) if n_late else ()))
        done.add(new, n_new)
        wave = max(1, 2 * n_ended // size) if n_late else wave * opts.ahead if grows else wave


def _saved_batches(spark, path: str) -> int:
    """The last of the batches 1.. that are all there and complete."""
    jvm, conf = spark.sparkContext._jvm, spark.sparkContext._jsc.hadoopConfiguration()
    fs, no = jvm.org.apache.hadoop.fs.Path(path).getFileSystem(conf), 0
    while fs.exists(jvm.org.apache.hadoop.fs.Path(f"{path}/batch={no + 1}/_SUCCESS")):
        no += 1
    return no


class TooLarge(ValueError):
    """A graph beyond what a kernel of one task may hold."""


def _one_task(g: DirectedGraph, ranks: DataFrame | None, run, limit: int) -> LabelResult:
    """Entries from a kernel that holds the whole graph: refused for graphs beyond `limit` arcs."""
    ship(g.vertices.sparkSession)
    ranks = order.degree_product(g) if ranks is None else durable(ranks)
    arcs, m = counted(order.relabel(g, ranks))
    if m > 2 * limit:
        raise TooLarge(f"{m // 2} arcs are more than one task may hold ({limit}); use batched_refine")
    vertices = ranks.select(F.lit("V").alias("dir"), F.col("rank").alias("u"), F.lit(0).cast("long").alias("w"))
    rows = arcs.filter("dir = 'I'").unionByName(vertices).withColumn("one", F.lit(1))
    return LabelResult(durable(rows.groupBy("one").applyInPandas(run, ENTRIES)), ranks)


def serial_order(g: DirectedGraph, ranks: DataFrame | None = None, engine: str = "driver", stop_after: int | None = None, limit: int = LOCAL_ARCS, opts: RunOptions = RunOptions()) -> LabelResult:
    """Vertex by vertex in the order, on what is left of the graph, pruned by labels so far: the serial baseline.

    "driver" is a kernel in one task, with a size guard; "rounds" runs each vertex as Spark steps, for tiny graphs.
    """
    if engine == "driver":
        return _one_task(g, ranks, lambda p: kernels.serial_frame(p, stop_after), limit)
    ranks, arcs = _prepared(g, ranks, opts)
    done = search.Parts(ranks.sparkSession.createDataFrame([], ENTRIES), 0, opts.merge_every)
    for rank in range(1, min(ranks.count(), stop_after or 1 << 62) + 1):
        source = ranks.filter(F.col("rank") == rank).select("rank")
        seeds = source.select(F.explode(F.array(F.lit("I"), F.lit("O"))).alias("dir"), F.col("rank").alias("source"), F.col("rank").alias("v"))
        found = search.expand(arcs, seeds, opts, bounded=True).rows
        done.add(*counted(_entries(_pruned_by(done, source, 1, opts)(found, None) if done.n else found)))
    search.forget(arcs)
    return LabelResult(done.rows, ranks)


def batched_local(g: DirectedGraph, ranks: DataFrame | None = None, b: float = 2, k: float = 2, threads: int = 4, limit: int = LOCAL_ARCS) -> LabelResult:
    """The batched construction in shared memory: one task, sources of a batch shared among threads."""
    return _one_task(g, ranks, lambda p: kernels.batched_frame(p, b, k, threads), limit)


def by_components(g: DirectedGraph, ranks: DataFrame | None = None, limit: int = LOCAL_ARCS, opts: RunOptions = RunOptions()) -> LabelResult:
    """The serial baseline on the strongly connected components, each named by its most important vertex. Between two vertices
    paths lead through all of both components and of those on the way, so only such vertices are hubs, and all members of a
    component have the same ones. Graphs of which a task can't hold the arcs, or those between components, are done in batches."""
    ranks = order.degree_product(g) if ranks is None else durable(ranks)
    c = held.Condensation.of(g.vertices, search.ahead(g), opts)
    if c is None or c.between > limit:
        return batched_refine(g, ranks, opts=opts)
    side = F.broadcast if c.few else lambda df: df
    members = durable(c.members.join(side(ranks.select("id", "rank")), "id").select("comp", "rank"))
    rows = c.packed.select("tails", "heads", F.lit(None).cast("long").alias("comp"), F.lit(None).cast("long").alias("rank"))
    rows = rows.unionByName(members.groupBy("comp").agg(F.min("rank").alias("rank")), allowMissingColumns=True).withColumn("one", F.lit(1))
    found = durable(rows.groupBy("one").applyInPandas(_of_components, "dir string, owner long, hub long"))
    owned = found.join(side(members.select(F.col("comp").alias("owner"), F.col("rank").alias("_o"))), "owner").select("dir", F.col("_o").alias("owner"), "hub")
    return LabelResult(durable(owned), ranks, few=c.few)


def _of_components(rows: pd.DataFrame) -> pd.DataFrame:
    """Entries of components (owner), from the first rank of each and the arcs between them, as of held.Condensation."""
    arcs, own = rows[rows["tails"].notna()].iloc[0], rows[rows["tails"].isna()].sort_values("comp")
    first, comp = own["rank"].to_numpy().astype("int64"), own["comp"].to_numpy().astype("int64")  # components are numbered 0..
    tails, heads = (first[np.frombuffer(arcs[c], dtype="<i4")] for c in ("tails", "heads"))
    ends = pd.DataFrame({"dir": "I", "u": tails, "w": heads})
    found = kernels.serial_frame(pd.concat([ends, pd.DataFrame({"dir": "V", "u": first, "w": 0})], ignore_index=True))
    by = np.argsort(first)
    return found.assign(owner=comp[by[np.searchsorted(first[by], found["owner"].to_numpy())]])


METHODS = {
    "serial": serial_order, "closure": closure_refine, "blocked": blocked_refine, "inverse": inverse_refine,
    "batched": batched_refine, "local": batched_local, "definition": by_path_maximum, "components": by_components,
}


def build(g: DirectedGraph, method: str = "batched", ranks: DataFrame | None = None, **options) -> LabelResult:
    return METHODS[method](g, ranks, **options)
