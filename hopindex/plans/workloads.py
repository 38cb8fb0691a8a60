"""The experiments, each as one tidy table (graph, method, metric, value)."""

from __future__ import annotations

from collections.abc import Iterable

from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F

from hopindex.operators import baselines, graphs, index, labels, measure, search
from hopindex.operators.graphs import DirectedGraph
from hopindex.plans.inputs import loaded, sampled_pairs
from hopindex.session import RunOptions, counted, durable, release
from hopindex.sources.tables import table
from hopindex.sources.workload_graphs import shared_lines

Row = tuple[str, str, str, float]
TIDY = "graph string, method string, metric string, value double"
#: What stands in for the six graphs of the ablations.
SIX = ("basket", "supply", "links", "copies", "transitions", "nearest")
#: What stands in for the larger graphs, on which methods are compared with baselines.
FOUR = ("basket", "links", "copies", "nearest")
#: Graphs whose searches exp9 counts, and the constructions that the ablations compare.
SEARCHED, METHODS = ("links", "transitions"), ("blocked", "inverse", "batched")


def _tidy(spark: SparkSession, rows: Iterable[Row]) -> DataFrame:
    return spark.createDataFrame([(g, m, k, float(v)) for g, m, k, v in rows], TIDY)


def _seconds(seconds: float, status: str) -> float:
    """Infinity for a run that the cut-off stopped, not a number for one that a size guard or memory refused."""
    return seconds if status == "ok" else float("inf") if status == "INF" else float("nan")


def _built(spark: SparkSession, name: str, g: DirectedGraph, method: str, cutoff_s: float, label: str | None = None, **options) -> tuple[list[Row], labels.LabelResult | None]:
    if method in ("batched", "inverse", "blocked"):
        options.setdefault("opts", RunOptions(measure=True))
    result, seconds, status = measure.timed(lambda: labels.build(g, method, **options), cutoff_s, spark)
    rows: list[Row] = [(name, label or method, "index_s", _seconds(seconds, status))]
    if result is not None:
        rows += [(name, label or method, k, v) for k, v in result.metrics.items()]
    return rows, result


def _with_ratios(tidy: DataFrame, *wanted: tuple[str, str, str]) -> DataFrame:
    """tidy, and rows of graph "all": the mean, least and most of metric's ratios over / under, graph by graph."""
    tidy = durable(tidy)
    out = tidy
    for metric, over, under in wanted:
        r = measure.ratios(tidy, metric, over, under)
        parts = F.explode(F.array(*(F.struct(F.lit(f"{metric}_{c}").alias("metric"), F.col(c).cast("double").alias("value")) for c in ("mean_ratio", "least", "most", "graphs")))).alias("x")
        out = out.unionByName(r.select(parts).select(F.lit("all").alias("graph"), F.lit(f"{over}/{under}").alias("method"), "x.metric", "x.value").filter("value IS NOT NULL"))
    return out


def exp0(spark: SparkSession, sf: str, names: Iterable[str]) -> DataFrame:
    """Sizes of the graphs."""
    rows: list[Row] = []
    for name in names:
        r = graphs.describe(loaded(spark, sf, name)).first()
        rows += [(name, "graph", c, r[c]) for c in ("n", "m")]
    return _tidy(spark, rows)


def exp1(spark: SparkSession, sf: str, names: Iterable[str] = FOUR, cutoff_s: float = 7200) -> DataFrame:
    """Serial against batched: index time, size, query time, how many entries differ, and the ratio of times."""
    rows: list[Row] = []
    for name in names:
        g, results = loaded(spark, sf, name), {}
        asked = durable(sampled_pairs(g))
        for method in ("serial", "batched"):
            own, result = _built(spark, name, g, method, cutoff_s)
            rows += own
            if result is not None:
                results[method] = result
                packed = durable(index.pack(result))
                rows += [(name, method, k, v) for k, v in measure.size(packed).first().asDict().items()]
                rows += [(name, method, k, v) for k, v in measure.query_time(packed, asked, reps=1).items()]
        if len(results) == 2:
            rows.append((name, "both", "entries_that_differ", index.diff(results["serial"].to_ids(), results["batched"].to_ids()).count()))
    return _with_ratios(_tidy(spark, rows), ("index_s", "serial", "batched"))


def exp2(spark: SparkSession, sf: str, names: Iterable[str] = FOUR, cutoff_s: float = 7200, most_moves: int = 300) -> DataFrame:
    """The assisting index, on one machine and distributed (by levels, and depth-first by a token), against labels: index
    time, bytes, query time, share searched, and ratios."""
    rows: list[Row] = []
    for name in names:
        g = loaded(spark, sf, name)
        asked = durable(sampled_pairs(g))
        n = max(1, asked.count())
        own, result = _built(spark, name, g, "batched", cutoff_s)
        rows += own
        if result is not None:
            packed = durable(index.pack(result))
            rows.append((name, "batched", "bytes", measure.size(packed).first()["bytes_compact"]))
            rows.append((name, "batched", "query_s", measure.timed(lambda p=packed, a=asked: index.query(p, a).agg(F.count("reachable")).first())[1] / n))
            rows += [(name, "batched", k, v) for k, v in measure.query_time(packed, asked, reps=1).items()]
        for method, forest in (("assisted_distributed", "bfs"), ("assisted_depth_first", "dfs")):
            build = lambda g=g, f=forest: durable(baselines.intervals(g, forest=f, most_moves=most_moves).join(baselines.filters(g), "id"))
            idx, seconds, status = measure.timed(build, cutoff_s, spark)
            rows.append((name, method, "index_s", _seconds(seconds, status)))
            if idx is None:
                continue
            rows.append((name, method, "bytes", baselines.assisted_size(idx).first()["bytes_compact"]))
            answers, seconds, status = measure.timed(lambda g=g, i=idx, a=asked: durable(baselines.assisted_query(g, i, a)), cutoff_s, spark)
            rows.append((name, method, "query_s", _seconds(seconds, status) / n))
            if answers is not None:
                rows.append((name, method, "searched_share", answers.filter("searched").count() / n))
        for metric, ask in (("index_s", asked.limit(0)), ("index_and_query_s", asked)):
            _, seconds, status = measure.timed(lambda g=g, a=ask: baselines.assisted_local(g, a).agg(F.count("reachable")).first(), cutoff_s, spark)
            rows.append((name, "assisted_local", metric, _seconds(seconds, status)))
        rows.append((name, "assisted_local", "query_s", max(0.0, rows[-1][3] - rows[-2][3]) / n))
    wanted = [(metric, f"assisted_{k}", "batched") for metric in ("index_s", "query_s") for k in ("local", "distributed", "depth_first")]
    return _with_ratios(_tidy(spark, rows), *wanted, ("bytes", "assisted_distributed", "batched"))


def exp3(spark: SparkSession, sf: str, names: Iterable[str] = FOUR, threads: int = 4, cutoff_s: float = 7200) -> DataFrame:
    """Shared memory against the distributed form."""
    rows: list[Row] = []
    for name in names:
        g = loaded(spark, sf, name)
        for method, options in (("local", {"threads": threads}), ("batched", {})):
            rows += _built(spark, name, g, method, cutoff_s, **options)[0]
    return _with_ratios(_tidy(spark, rows), ("index_s", "batched", "local"))


def exp4(spark: SparkSession, sf: str, names: Iterable[str] = SIX, cutoff_s: float = 7200) -> DataFrame:
    """Basic, improved and batched: times, split into computing and shuffling, counts of work, ratios, and the share of the
    messages that batches leave."""
    rows: list[Row] = []
    for name in names:
        g, messages = loaded(spark, sf, name), {}
        for method in METHODS:
            (own, result), parts = measure.split(spark, lambda m=method, n=name, g=g: _built(spark, n, g, m, cutoff_s))
            rows += own + [(name, method, k, v) for k, v in parts.items()]
            if result is not None:
                messages[method] = result.metrics["messages"]
        if messages.get("inverse") and "batched" in messages:
            rows.append((name, "batched", "messages_left", messages["batched"] / messages["inverse"]))
    return _with_ratios(_tidy(spark, rows), ("index_s", "blocked", "inverse"), ("index_s", "inverse", "batched"), ("messages", "inverse", "batched"))


def exp5(times: dict[tuple[str, str], dict[int, float]], spark: SparkSession) -> DataFrame:
    """Speed-ups over the fewest cores, from index times by graph, method and cores: hopindex.plans.cores runs a session for each."""
    rows: list[Row] = []
    for (name, method), by in sorted(times.items()):
        rows += [(name, method, f"index_s_{c}", t) for c, t in sorted(by.items())]
        rows += [(name, method, f"speedup_{c}", by[min(by)] / t) for c, t in sorted(by.items())]
    return _tidy(spark, rows)


def _swept(spark: SparkSession, sf: str, names: Iterable[str], methods: Iterable[str], cutoff_s: float, variants) -> DataFrame:
    """variants(g) gives (label, graph, options) of each run."""
    rows: list[Row] = []
    for name in names:
        g = loaded(spark, sf, name)
        for method in methods:
            for label, graph, options in variants(g):
                rows += _built(spark, name, graph, method, cutoff_s, label=label.format(method), **options)[0]
    return _tidy(spark, rows)


def exp6(spark: SparkSession, sf: str, names: Iterable[str] = SIX, groups: int = 5, methods: Iterable[str] = METHODS, cutoff_s: float = 7200) -> DataFrame:
    """All methods on 1/5 to 5/5 of the arcs."""
    return _swept(spark, sf, names, methods, cutoff_s, lambda g: [(f"{{}}_{part}_of_{groups}", graphs.edge_fraction(g, part, groups), {}) for part in range(1, groups + 1)])


def exp7(spark: SparkSession, sf: str, names: Iterable[str] = SIX, sizes: Iterable[int] = (1, 2, 4, 8, 16, 32, 64, 128), cutoff_s: float = 7200) -> DataFrame:
    """The first batch's size b."""
    return _swept(spark, sf, names, ["batched"], cutoff_s, lambda g: [(f"b={b}", g, {"b": b}) for b in sizes])


def exp8(spark: SparkSession, sf: str, names: Iterable[str] = SIX, factors: Iterable[float] = (1, 1.5, 2, 2.5, 3, 3.5, 4), cutoff_s: float = 7200) -> DataFrame:
    """The batches' growth k; 1 is the pathological one, as batches follow each other here."""
    return _swept(spark, sf, names, ["batched"], cutoff_s, lambda g: [(f"k={k:g}", g, {"k": k, "opts": RunOptions(ahead=1)}) for k in factors])


def exp9(spark: SparkSession, sf: str, names: Iterable[str] = SEARCHED) -> DataFrame:
    """Searches a vertex needs, by method, summed over the graph."""
    rows: list[Row] = []
    for name in names:
        r = measure.bfs_counts(loaded(spark, sf, name)).agg(*(F.sum(f"{m}_searches").alias(m) for m in ("closure", "blocked", "inverse"))).first()
        rows += [(name, m, "searches", r[m]) for m in ("closure", "blocked", "inverse")]
    return _tidy(spark, rows)


def regions_to_suppliers(spark: SparkSession, sf: str) -> DataFrame:
    """(region, suppliers): how many suppliers each region reaches in the supply graph."""
    g = loaded(spark, sf, "supply")
    roots = table(spark, sf, "region", (F.col("r_regionkey").cast("long") * 8 + 1).alias("id"))
    found = search.reach(g, roots).filter("v % 8 = 6")
    return found.groupBy(F.col("source").alias("region")).agg(F.count(F.lit(1)).alias("suppliers"))


def _later_sharers(lines: DataFrame, first: DataFrame) -> DataFrame:
    """(doc_id): what the copies graph leads from to documents of first (doc_id), other than by no step. lines (doc_id, line).

    Its arcs join neighbours on a line, so a line's paths are as long as it has documents. Instead each line holds the earliest
    of its documents that has been found, and all later ones follow in one round: there are as many rounds as a path changes
    lines, and one row a document rather than one for every pair.
    """
    found, n = first.sparkSession.createDataFrame([], "doc_id long"), 0
    while True:
        here = first.unionByName(found).distinct()
        least = lines.join(here, "doc_id", "left_semi").groupBy("line").agg(F.min("doc_id").alias("least"))
        before, last = found, n
        found, n = counted(lines.join(least, "line").filter("doc_id > least").select(F.col("doc_id").cast("long").alias("doc_id")).distinct())
        if last:
            release(before)
        if n == last:
            return found


def descended_from_toxic(spark: SparkSession, sf: str) -> DataFrame:
    """(doc_id): documents that share a line, through any number of others, with an earlier toxic one."""
    lines = durable(shared_lines(spark, sf))
    toxic = durable(table(spark, sf, "labels", F.col("doc_id").cast("long").alias("doc_id"), "toxic").filter("toxic = 1").select("doc_id").join(lines, "doc_id", "left_semi").distinct())
    return _later_sharers(lines, toxic)


def descended_from_benchmark(spark: SparkSession, sf: str, words: int = 13, opts: RunOptions = RunOptions()) -> DataFrame:
    """(doc_id): documents with a passage of `words` words of a benchmark item, and those that share a line, through any
    number of others, with an earlier one of these."""
    windows = F.explode(F.transform(F.sequence(F.lit(1), F.size("w") - words + 1), lambda k: F.array_join(F.slice("w", k, words), " "))).alias("phrase")
    cut = lambda df: df.filter(F.size("w") >= words)
    items, n = counted(cut(table(spark, sf, "benchmark", F.split("text", " ").alias("w"))).select(windows).distinct())
    docs = cut(table(spark, sf, "documents", "doc_id", F.split(F.replace("text", F.lit("\n"), F.lit(" ")), " ").alias("w"))).select("doc_id", windows)
    met = docs.join(F.broadcast(items) if n <= opts.broadcast_rows else items, "phrase", "left_semi")
    lines = durable(shared_lines(spark, sf))
    held = durable(met.select(F.col("doc_id").cast("long").alias("doc_id")).distinct().join(lines, "doc_id", "left_semi"))
    return held.unionByName(_later_sharers(lines, held)).distinct()
