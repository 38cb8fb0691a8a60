"""Cost measures: sizes, label lengths, searches, messages, times and their ratios."""

from __future__ import annotations

import time
import uuid
from collections.abc import Callable
from dataclasses import replace

from pyspark import InheritableThread
from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F

from hopindex.operators import index, labels, order, search
from hopindex.operators.graphs import DirectedGraph
from hopindex.session import RunOptions, counted, durable, release


def size(idx: DataFrame) -> DataFrame:
    """(entries_in, entries_out, entries, bytes_compact, bytes_stored): four bytes an entry, or eight and eight a vertex."""
    a, b = F.sum(F.size("l_in")).cast("long"), F.sum(F.size("l_out")).cast("long")
    sums = idx.agg(F.coalesce(a, F.lit(0).cast("long")).alias("entries_in"), F.coalesce(b, F.lit(0).cast("long")).alias("entries_out"), F.count(F.lit(1)).alias("n"))
    return sums.select("entries_in", "entries_out", (F.col("entries_in") + F.col("entries_out")).alias("entries"), (4 * (F.col("entries_in") + F.col("entries_out"))).alias("bytes_compact"), (8 * (F.col("entries_in") + F.col("entries_out") + F.col("n"))).alias("bytes_stored"))


def closure_size(g: DirectedGraph, opts: RunOptions = RunOptions()) -> DataFrame:
    """(entries_in) of index.from_closure(), whose lists aren't made: each vertex holds all it is reached by."""
    return search.reach_sizes(g, "in", opts).agg(F.coalesce(F.sum("members"), F.lit(0)).cast("long").alias("entries_in"))


def delta(idx: DataFrame) -> DataFrame:
    """(delta, entries, n): the longest label, and what the average comes from."""
    return idx.agg(F.max(F.greatest(F.size("l_in"), F.size("l_out"))).cast("long").alias("delta"), F.sum(F.size("l_in") + F.size("l_out")).cast("long").alias("entries"), F.count(F.lit(1)).alias("n"))


def inverse_size(low: DataFrame) -> DataFrame:
    """(dir, total, longest) of the inverse lists of bounded searches (dir, source, v)."""
    lists = search.inverse_lists(low).groupBy("dir", "owner").count()
    return lists.groupBy("dir").agg(F.sum("count").alias("total"), F.max("count").alias("longest"))


def bfs_counts(g: DirectedGraph, ranks: DataFrame | None = None, opts: RunOptions = RunOptions()) -> DataFrame:
    """(id, closure_searches, blocked_searches, inverse_searches) a vertex needs for its in-label side: itself and
    its more important descendants; itself and its blockers; itself and the reverse."""
    ranks = order.degree_product(g) if ranks is None else ranks
    arcs = durable(order.relabel(g, ranks))
    r = ranks.select("id", "rank")
    above = search.more_important(arcs, r, opts)
    stops = search.blocker_rows(arcs, r, opts, "I").groupBy("source").agg(F.count(F.lit(1)).alias("stops"))
    joined = r.join(above, F.col("rank") == above["source"], "left").drop("source").join(stops, F.col("rank") == stops["source"], "left")
    one = F.lit(1).cast("long")
    return joined.select("id", (one + F.coalesce("above", F.lit(0))).alias("closure_searches"), (one + F.coalesce("stops", F.lit(0))).alias("blocked_searches"), (one + one).alias("inverse_searches"))


def percentiles(idx: DataFrame) -> DataFrame:
    """(dir, half, nine_tenths, longest): how long half, and nine tenths, of the labels are at most."""
    sizes = idx.select(F.explode(F.array(*(F.struct(F.lit(d).alias("dir"), F.size(c).cast("long").alias("n")) for d, c in (("I", "l_in"), ("O", "l_out"))))).alias("x")).select("x.*")
    at = lambda p: F.expr(f"percentile_disc({p}) WITHIN GROUP (ORDER BY n)").cast("long")
    return sizes.groupBy("dir").agg(at(0.5).alias("half"), at(0.9).alias("nine_tenths"), F.max("n").alias("longest"))


def reduction(g: DirectedGraph, b: float = 2, k: float = 2, opts: RunOptions = RunOptions()) -> dict[str, float]:
    """What batches spare of the search: the counts of the batched construction, those of the unbatched one, and the share
    of its messages that is left."""
    opts = replace(opts, measure=True)
    batched, whole = labels.batched_refine(g, b=b, k=k, opts=opts).metrics, labels.inverse_refine(g, opts=opts).metrics
    left = batched["messages"] / whole["messages"] if whole["messages"] else 1.0
    return batched | {"unbatched_messages": whole["messages"], "unbatched_candidates": whole["candidates"], "messages_left": left}


def approximate_reach(g: DirectedGraph, opts: RunOptions = RunOptions(), lg_k: int = 12) -> DataFrame:
    """(id, about): about how many vertices each one reaches, itself included, by sketches of fixed size: a fixpoint of their
    unions against the arcs, in which only vertices whose estimate has grown send."""
    arcs = search.gathered(search.plain_arcs(g).filter("dir = 'O'"), opts)
    start = g.vertices.groupBy(F.col("id").alias("v")).agg(F.hll_sketch_agg("id", lg_k).alias("held"))
    now, n = counted(start.withColumn("about", F.hll_sketch_estimate("held")).withColumn("moved", F.lit(True)))
    while n:
        sent = search.followed(arcs.drop("dir"), now.filter("moved").select("v", F.col("held").alias("got")), n, opts, ["v"])
        sent = sent.groupBy(F.col("w").alias("v")).agg(F.hll_union_agg("got").alias("got"))
        grown = now.join(sent, "v", "left").withColumn("both", F.when(F.col("got").isNull(), F.col("held")).otherwise(F.hll_union("held", "got")))
        before, now = now, durable(grown.select("v", F.col("both").alias("held"), F.hll_sketch_estimate("both").alias("about"), (F.hll_sketch_estimate("both") > F.col("about")).alias("moved")))
        release(before)
        n = now.filter("moved").count()
    search.forget(arcs)
    return now.select(F.col("v").alias("id"), "about")


def timed(run: Callable[[], object], cutoff_s: float = 7200.0, spark: SparkSession | None = None) -> tuple[object | None, float, str]:
    """(result, seconds, status): "ok"; "INF" beyond the cut-off; "-" where a size guard or memory stopped it.

    With a session the run is stopped at the cut-off: its jobs are cancelled, which ends it.
    """
    said: dict[str, object] = {}
    group = f"timed-{uuid.uuid4().hex}"

    def work() -> None:
        try:
            if spark is not None:
                spark.sparkContext.setJobGroup(group, "timed", interruptOnCancel=True)
            said["result"] = run()
        except (MemoryError, labels.TooLarge):
            said["status"] = "-"
        except BaseException as e:
            said["error"] = e

    began = time.perf_counter()
    if spark is None:
        work()
    else:
        thread = InheritableThread(target=work)
        thread.start()
        thread.join(cutoff_s)
        late = thread.is_alive()
        while thread.is_alive():  # a run that catches one cancelled job may start the next
            spark.sparkContext.cancelJobGroup(group)
            thread.join(0.5)
        if late:
            return None, cutoff_s, "INF"
    took = time.perf_counter() - began
    if "error" in said:
        raise said["error"]  # type: ignore[misc]
    if "status" in said:
        return None, took, "-"
    return said["result"], took, "ok" if took <= cutoff_s else "INF"


def split(spark: SparkSession, run: Callable[[], object]) -> tuple[object, dict[str, float]]:
    """The result, and seconds of executors: computing, and reading and writing shuffles, from the status store."""
    store = spark.sparkContext._jsc.sc().statusStore()
    known = lambda: {(s.stageId(), s.attemptId()): s for s in _stages(store)}
    before = set(known())
    result = run()
    spark.sparkContext._jsc.sc().listenerBus().waitUntilEmpty(10_000)
    new = [s for k, s in known().items() if k not in before]
    wait = sum(s.shuffleFetchWaitTime() / 1e3 + s.shuffleWriteTime() / 1e9 for s in new)
    total = sum(s.executorRunTime() / 1e3 for s in new)
    moved = sum(s.shuffleReadBytes() + s.shuffleWriteBytes() for s in new)
    return result, {"compute_s": max(0.0, total - wait), "shuffle_s": wait, "shuffle_bytes": float(moved)}


def _stages(store):
    # The defaults of the store's method, by the names that the compiler gives them.
    default = lambda k: getattr(store, f"stageList$default${k}")()
    found = store.stageList(None, *(default(k) for k in range(2, 6)))
    return [found.apply(i) for i in range(found.size())]


def query_time(idx: DataFrame, pairs: DataFrame, reps: int = 3) -> dict[str, float]:
    """Seconds a query: of a batch job, and of look-ups in a dictionary on the driver."""
    n = max(1, pairs.count())
    began = time.perf_counter()
    for _ in range(reps):
        index.query(idx, pairs).agg(F.sum(F.col("reachable").cast("int"))).first()
    batch = (time.perf_counter() - began) / reps / n
    held, asked = index.to_local(idx), [(r["s"], r["t"]) for r in pairs.toLocalIterator()]
    began = time.perf_counter()
    for _ in range(reps):
        for s, t in asked:
            index.local_query(held, s, t)
    return {"batch_s": batch, "local_s": (time.perf_counter() - began) / reps / n}


def ratios(times: DataFrame, metric: str, over: str, under: str) -> DataFrame:
    """(mean_ratio, least, most, graphs): of over's metric to under's, graph by graph, from (graph, method, metric, value)."""
    rows = times.filter(F.col("metric") == metric)
    a = rows.filter(F.col("method") == over).select("graph", F.col("value").alias("x"))
    b = rows.filter((F.col("method") == under) & (F.col("value") > 0)).select("graph", F.col("value").alias("y"))
    return a.join(b, "graph").select((F.col("x") / F.col("y")).alias("r")).agg(F.avg("r").alias("mean_ratio"), F.min("r").alias("least"), F.max("r").alias("most"), F.count("r").alias("graphs"))
