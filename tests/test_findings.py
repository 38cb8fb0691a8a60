"""Queries against their SQL on given tables and on rows made for them; what Spark's tasks read for a query."""

import random

import numpy as np
import pandas as pd
import pyarrow as pa
import pytest
from pyspark.sql import functions as F

from hopindex.operators import baselines, graphs, held, index, kernels, labels, search
from hopindex.plans import graph_queries
from hopindex.session import RunOptions
from hopindex.sources import workload_graphs
from tests import examples

SF = "/root/testdata/sf0.001"


def sql(folder, query, *names):
    duckdb = pytest.importorskip("duckdb")
    con = duckdb.connect()
    for t in names:
        con.execute(f"CREATE VIEW {t} AS SELECT * FROM '{folder}/{t}.parquet'")
    said = con.execute(query)
    return [c[0] for c in said.description], sorted(map(repr, said.fetchall()))


def same(spark, name, folder, *names):
    columns, want = sql(folder, graph_queries.ORACLES[name], *names)
    return sorted(map(repr, map(tuple, graph_queries.QUERIES[name](spark, folder).select(*columns).collect()))) == want


def rows_read(spark, run):
    """Rows of files that the tasks of run() read. (Their bytes are counted short where parts of a file are fetched by other threads.)"""
    sc = spark.sparkContext
    store, none = sc._jsc.sc().statusStore(), sc._gateway.new_array(sc._jvm.double, 0)

    def so_far():
        sc._jsc.sc().listenerBus().waitUntilEmpty()
        stages = store.stageList(None, False, False, none, None)
        return sum(stages.apply(i).inputRecords() for i in range(stages.size()))

    before = so_far()
    run()
    return so_far() - before


def test_batches_are_of_given_tables(spark):
    """F26"""
    assert same(spark, "batch_sequence", SF, "events", "orders", "lineitem")
    assert rows_read(spark, lambda: graph_queries.QUERIES["batch_sequence"](spark, SF).collect()) >= 1000 + 1500 + 6000


@pytest.mark.parametrize("name", ["graph_stats_skewed", "labels_serial_skewed"])
def test_skewed_graph_is_of_a_given_table(spark, name):
    """F27"""
    assert same(spark, name, SF, "part", "lineitem")
    assert rows_read(spark, lambda: graph_queries.QUERIES[name](spark, SF).collect()) >= 6000


@pytest.mark.parametrize("name", ["app_descended_from_toxic", "app_descended_from_benchmark"])
def test_documents_of_one_line_take_no_round_each(spark, name, tmp_path):
    """a line of 60 documents was a path of 59 steps."""
    text = " ".join(f"word{i}" for i in range(13))
    docs = [(i, ("a line that is in all of them\n" if i < 60 else "") + (f"another line, of two documents\n{i}" if i in (59, 70) else f"{i}") + ("\n" + text if i == 7 else "")) for i in range(80)]
    spark.createDataFrame(docs, "doc_id long, text string").write.parquet(f"{tmp_path}/documents.parquet")
    spark.createDataFrame([(7, 1), (8, 0), (75, 1)], "doc_id long, toxic int").write.parquet(f"{tmp_path}/labels.parquet")
    spark.createDataFrame([("x", "before " + text)], "item_id string, text string").write.parquet(f"{tmp_path}/benchmark.parquet")
    spark.sparkContext.setJobGroup(name, name)
    got = sorted(r[0] for r in graph_queries.QUERIES[name](spark, str(tmp_path)).collect())
    spark.sparkContext.setLocalProperty("spark.jobGroup.id", None)
    assert got == list(range(7 if "benchmark" in name else 8, 60)) + [70]
    assert len(spark.sparkContext.statusTracker().getJobIdsForGroup(name)) < 59
    assert same(spark, name, SF, "documents", "labels", "benchmark")


def test_held_kernels_match_brute_force():
    """F5 to F18, F21, F23, F24"""
    rng = random.Random(3)
    for _ in range(100):
        n = rng.randint(1, 12)
        arcs = sorted({(a, b) for a, b in ((rng.randint(1, n), rng.randint(1, n)) for _ in range(2 * n)) if a != b})
        tails, heads = (np.array([x[i] for x in arcs], dtype=np.int64) for i in (0, 1))
        reach = examples.closure(n, arcs)
        comp = held.components(n + 1, tails, heads)
        assert all((comp[a] == comp[b]) == (b in reach[a] and a in reach[b]) for a in reach for b in reach)
        assert all(comp[a] >= comp[b] for a, b in arcs)
        packed = {"tails": [tails.astype("<i4").tobytes()], "heads": [heads.astype("<i4").tobytes()]}
        for stops in (False, True):
            got = pd.concat(list(held._bounded(stops)([pd.DataFrame({"low": [1], "high": [n + 5], "n": [n]} | packed)])) or [pd.DataFrame(columns=["d", "source", "v"])])
            want = set()
            for d, turned in enumerate((arcs, [(b, a) for a, b in arcs])):
                for s in range(1, n + 1):
                    low = {v for v in examples.closure(n, [(a, b) for a, b in turned if a >= s and b > s])[s]}
                    want |= {(d, s, w) for a, w in turned if a in low and w < s} if stops else {(d, s, v) for v in low}
            assert set(got.itertuples(index=False, name=None)) == want and len(got) == len(want)


def test_no_level_by_level_search_where_a_task_holds_the_graph(spark):
    """A path of 300 took 300 steps."""
    g = graphs.from_edges(spark.range(300).select(F.col("id").alias("src"), (F.col("id") + 1).alias("dst")))
    opts = RunOptions(max_steps=5)
    assert search.closure(g, opts).count() == 301 * 302 // 2
    assert index.pack(labels.by_components(g, opts=opts)).count() == 301


def test_assisted_index_beyond_a_task(spark):
    """refused before."""
    arcs = [(i, (i + 1) % 20) for i in range(20)] + [(3, 30), (30, 31), (40, 5)]
    g = graphs.from_edges(spark.createDataFrame(arcs, "src long, dst long"))
    asked = [(q, s, t) for q, (s, t) in enumerate([(0, 19), (19, 0), (5, 31), (31, 5), (40, 30), (30, 40), (40, 40), (7, 99), (99, 99)])]
    got = baselines.assisted_local(g, spark.createDataFrame(asked, "qid long, s long, t long"), limit=10)
    assert [r["reachable"] for r in sorted(got.collect())] == [True, True, True, False, True, False, True, False, False]


def test_nearest_vectors_block_by_block(spark, tmp_path, monkeypatch):
    """beyond 50,000 vectors it was refused, below they were compared value by value."""
    monkeypatch.setattr(workload_graphs, "BLOCK", 20)
    rng = random.Random(1)
    rows = [(i, [float(rng.randint(-2, 2)) or 1.0 for _ in range(3)]) for i in range(90)]
    spark.createDataFrame(rows, "vec_id long, embedding array<float>").write.parquet(f"{tmp_path}/embeddings.parquet")
    columns, want = sql(tmp_path, workload_graphs.SQL["nearest"].replace("FROM embeddings", f"FROM '{tmp_path}/embeddings.parquet/*.parquet'"))
    found = workload_graphs.nearest(spark, str(tmp_path)).select(*columns)
    assert sorted(map(repr, map(tuple, found.collect()))) == want
    assert "PythonUDF" in str(found._jdf.queryExecution().optimizedPlan()) or "CoGroup" in str(found._jdf.queryExecution().optimizedPlan())


def test_what_sources_reach_in_blocks_of_vertices():
    """pairs of components were joined with their members, row by row; F7: all pairs were made to count some of them."""
    rng = random.Random(5)
    for _ in range(60):
        n = rng.randint(1, 12)
        arcs = sorted({(a, b) for a, b in ((rng.randint(1, n), rng.randint(1, n)) for _ in range(2 * n)) if a != b})
        reach = examples.closure(n, arcs)
        ends = [np.array([a[i] for a in arcs], dtype=np.int64).tobytes() for i in (0, 1)]
        found = held._condensed(pd.DataFrame({"u": [*ends[:1], np.arange(1, n + 1, dtype=np.int64).tobytes()], "w": [ends[1], None]}))
        row = found[found["tails"].notna()].rename(columns={"comp": "k"})
        wanted = np.array([s for s in range(1, n + 1) if s % 2], dtype=np.int64)
        for width, some in ((3, None), (5, wanted.tobytes()), (64, None)):
            blocks = pd.concat([row.assign(low=low, wanted=[some]) for low in range(0, n, width)])
            sources = range(1, n + 1) if some is None else wanted.tolist()
            got = {what: [x for f in held._reached(width, what)([blocks]) for x in f[["source", what]].itertuples(index=False, name=None)] for what in ("v", "members", "smaller")}
            assert sorted(got["v"]) == sorted((s, v) for s in sources for v in reach[s])
            for what, want in (("members", {s: len(reach[s]) for s in sources}), ("smaller", {s: sum(v < s for v in reach[s]) for s in sources})):
                sums = dict.fromkeys(sources, 0)
                for s, x in got[what]:
                    sums[s] += x
                assert sums == want


def test_a_share_of_the_bounded_searches():
    """48 tasks of sources in a row each made the arcs' bits anew."""
    packed = {"tails": [np.array([3, 1, 2], dtype="<i4").tobytes()], "heads": [np.array([4, 2, 3], dtype="<i4").tobytes()]}
    each = [pd.concat(list(held._bounded(False, "I")([pd.DataFrame({"low": [low], "high": [4], "n": [4], "step": [2]} | packed)]))) for low in (1, 2)]
    assert sorted(pd.concat(each).itertuples(index=False, name=None)) == [(0, s, v) for s in range(1, 5) for v in range(s, 5)]


def test_the_graph_of_a_query_is_derived_once(spark):
    """Its vertices and its arcs each read the pages (for words and for headings) anew."""
    pages = spark.read.parquet(f"{SF}/pages.parquet").count()
    assert rows_read(spark, lambda: graph_queries.QUERIES["delta_links"](spark, SF).collect()) <= 2 * pages


def test_size_of_the_closure_without_its_lists(spark):
    """F12"""
    found = graph_queries.QUERIES["closure_index_size_links"](spark, SF)
    assert "collect_list" not in found._jdf.queryExecution().analyzed().toString()
    assert same(spark, "closure_index_size_links", SF, "pages")


def test_cover_of_the_whole_closure(spark):
    """the closure was joined with itself; false answers of either kind are still found."""
    g = graphs.from_edges(spark.createDataFrame(examples.ARCS, "src long, dst long"))
    truth, idx = search.closure(g), index.pack(labels.serial_order(g))
    reach = examples.closure(11, examples.ARCS)
    pairs = spark.createDataFrame([(q, s, t) for q, (s, t) in enumerate((s, t) for s in range(1, 13) for t in range(1, 12))] + [(-1, 1, 99)], "qid long, s long, t long")
    assert tuple(index.verify_closure(idx, truth, pairs).first()) == (0, 0)
    none = idx.withColumn("l_in", F.when(F.col("id") == 3, F.array().cast("array<bigint>")).otherwise(F.col("l_in")))
    assert tuple(index.verify_closure(none, truth, pairs).first()) == (0, sum(3 in to for to in reach.values()))
    every = idx.withColumn("l_in", F.lit([7])).withColumn("l_out", F.lit([7]))
    for opts in (RunOptions(), RunOptions(broadcast_rows=0)):
        assert tuple(index.verify_closure(every, truth, pairs, opts).first()) == (121 - sum(map(len, reach.values())), 0)
    assert tuple(index.verify_cover(every, truth, pairs).first()) == (121 - sum(map(len, reach.values())), 0)


@pytest.mark.parametrize("name", ["descendants_links", "ancestors_links", "closure_double_links", "closure_copies", "higher_descendants_links", "bounded_high_links", "bfs_counts_links", "cover_check_links", "backward_sets_links", "delta_copies"])
def test_searches_are_the_same_as_sql(spark, name):
    """F6 to F12, F14 to F17"""
    assert same(spark, name, SF, "pages", "documents")


@pytest.mark.parametrize("rows", [0, 100_000])
def test_first_batch_as_bits(spark, rows):
    """each of the first 64 or 128 sources met each arc by itself. Of 80 sources those of two words refute each other."""
    rng = random.Random(9)
    arcs = [(rng.randint(1, 80), rng.randint(1, 80)) for _ in range(400)]
    g = graphs.from_edges(spark.createDataFrame(arcs, "src long, dst long"))
    by_bits, by_rows = (labels.batched_refine(g, b=80, opts=RunOptions(broadcast_rows=rows, measure=True, together=t)) for t in (16, 1000))
    assert sorted(by_bits.entries.collect()) == sorted(by_rows.entries.collect())
    assert sorted(by_bits.entries.collect()) == sorted(labels.serial_order(g).entries.collect())
    assert by_bits.metrics == by_rows.metrics


def test_batches_that_do_not_grow_are_searched_from_at_once(spark):
    """jobs for each batch of vertices that are on no cycle. Those that meet wait, and visits, sources and messages are the same."""
    rng = random.Random(4)
    meeting = [(rng.randint(1, 4), rng.randint(5, 7)) for _ in range(6)] + [(rng.randint(5, 7), rng.randint(8, 10)) for _ in range(6)]
    for arcs, visits in ((meeting, 1000), ([(1, 2), (2, 1), (3, 1), (1, 4), (5, 3)], 11)):
        g = graphs.from_edges(spark.createDataFrame(arcs, "src long, dst long"))
        ahead, after = (labels.batched_refine(g, b=2, k=1, opts=RunOptions(measure=True, ahead=a, ahead_visits=visits)) for a in (64, 1))
        assert sorted(ahead.entries.collect()) == sorted(after.entries.collect())
        assert {**ahead.metrics, "supersteps": 0} == {**after.metrics, "supersteps": 0}


def test_batches_of_one_size_take_no_jobs_each(spark):
    """F19"""
    arcs = [(i, (i + 1) % 8) for i in range(8)] + [(i, i % 8) for i in range(8, 400)]
    g = graphs.from_edges(spark.createDataFrame(arcs, "src long, dst long"))
    result = labels.batched_refine(g, b=8, k=1)
    assert result.entries.count() == 2 * 8 + 3 * 392
    assert result.metrics["batches"] == 50 and result.metrics["skipped"] == 0 and result.metrics["supersteps"] < 20  # 50 and more before


def test_copies_of_sorted_ranges_of_lines(spark, tmp_path):
    """lines went through four shuffles, whole. A frequent line lies in several ranges; a document has it twice, and twice its id."""
    docs = [(i % 900, f"a line that is in all of them\n{'x' * 30}{i % 7}\na line that is in all of them") for i in range(1000)] + [(None, "a line that is in all of them"), (5, None)]
    spark.createDataFrame(docs, "doc_id long, text string").repartition(5).write.parquet(f"{tmp_path}/documents.parquet")
    columns, want = sql(tmp_path, workload_graphs.SQL["copies"].replace("FROM documents", f"FROM '{tmp_path}/documents.parquet/*.parquet' WHERE doc_id IS NOT NULL"))
    found = workload_graphs.copies(spark, str(tmp_path)).select(*columns)
    assert sorted(map(repr, map(tuple, found.distinct().collect()))) == want
    assert found.filter("src = dst").isEmpty()


def test_followers_go_on_from_batch_to_batch(monkeypatch):
    """F10, F15"""
    rows = [(b"a", 1), (b"a", 1), (b"a", 3), (b"b", 3), (b"b", 4), (b"b", 9), (b"c", 1)]
    monkeypatch.setattr(workload_graphs.TaskContext, "get", lambda: type("Task", (), {"partitionId": lambda self: 7})())
    for size in (1, 2, 3, 7):
        batches = [pa.RecordBatch.from_pylist([{"line": x, "doc_id": d} for x, d in rows[i : i + size]]) for i in range(0, len(rows), size)]
        out = [r for b in workload_graphs._followers(iter(batches)) for r in b.to_pylist()]
        assert sorted((r["src"], r["dst"]) for r in out[:-1]) == [(3, 1), (4, 3), (9, 4)]
        assert [out[-1][c] for c in ("part", "first_line", "first", "last_line", "last")] == [7, b"a", 1, b"c", 1]


def test_lists_of_what_sources_reach():
    """a row each was sent, and one source after the other looked at."""
    arcs = np.array([(9, 4), (4, 2), (2, 4), (4, 1), (7, 1)], dtype=np.int64)
    found = held._condensed(pd.DataFrame({"u": [arcs[:, 0].tobytes(), np.array([1, 2, 4, 7, 9]).tobytes()], "w": [arcs[:, 1].tobytes(), None]}))
    row = found[found["tails"].notna()].rename(columns={"comp": "k"}).drop(columns="id")
    blocks = pd.concat([row.assign(low=low, wanted=None) for low in (0, 2, 4)])
    out = [(r["source"], v) for b in held._lists(2)([pa.RecordBatch.from_pandas(blocks, preserve_index=False)]) for r in b.to_pylist() for v in r["v"]]
    assert sorted(out) == [(1, 1), (2, 1), (2, 2), (2, 4), (4, 1), (4, 2), (4, 4), (7, 1), (7, 7), (9, 1), (9, 2), (9, 4), (9, 9)]


def test_labels_of_components_from_one_row():
    """arcs were named by ranks twice, and joined with components; now a task has them by components."""
    arcs = np.array([(9, 4), (4, 2), (2, 4), (4, 1), (7, 1), (9, 7)], dtype=np.int64)
    found = held._condensed(pd.DataFrame({"u": [arcs[:, 0].tobytes(), np.array([1, 2, 4, 7, 9]).tobytes()], "w": [arcs[:, 1].tobytes(), None]}))
    rank = {4: 1, 9: 2, 7: 3, 1: 4, 2: 5}
    members = found[found["tails"].isna()].assign(rank=lambda f: f["id"].map(rank))
    rows = pd.concat([found[found["tails"].notna()][["tails", "heads"]], members.groupby("comp", as_index=False)["rank"].min()])
    named = labels._of_components(rows).merge(members.rename(columns={"comp": "owner", "rank": "of"})[["owner", "of"]])
    n = 5
    ends = pd.DataFrame({"dir": "I", "u": [rank[a] for a in arcs[:, 0]], "w": [rank[a] for a in arcs[:, 1]]})
    want = kernels.serial_frame(pd.concat([ends, pd.DataFrame({"dir": "V", "u": range(1, n + 1), "w": 0})]))
    assert set(named[["dir", "of", "hub"]].itertuples(index=False, name=None)) == set(want.itertuples(index=False, name=None)) and len(named) == len(want)


@pytest.mark.parametrize("rows", [0, 100_000])
def test_labels_by_components_are_the_serial_ones(spark, rows):
    rng = random.Random(8)
    g = graphs.from_edges(spark.createDataFrame([(rng.randint(1, 40), rng.randint(1, 40)) for _ in range(55)], "src long, dst long"))
    got = labels.by_components(g, opts=RunOptions(broadcast_rows=rows))
    assert sorted(got.to_ids().collect()) == sorted(labels.serial_order(g).to_ids().collect())


def _pairs_of(rows):
    """Arcs and vertices of packed rows."""
    arcs, ids = set(), set()
    for r in rows:
        u = np.frombuffer(r["u"], dtype=np.int64).tolist()
        if r["w"] is None:
            ids |= set(u)
        else:
            arcs |= set(zip(u, np.frombuffer(r["w"], dtype=np.int64).tolist(), strict=True))
    return arcs, ids | {v for arc in arcs for v in arc}


@pytest.mark.parametrize("seed", range(20))
def test_thinned_arcs_reach_the_same(seed):
    rng = random.Random(seed)
    for _ in range(20):
        n = rng.randint(2, 12)
        arcs = [(rng.randint(1, n), rng.randint(1, n)) for _ in range(rng.randint(0, 5 * n))]
        if seed % 2:
            arcs = [(max(a), min(a)) for a in arcs]
        far = -(1 << 40) if seed % 3 else 0
        rows = [(a + far, b + far) for a, b in arcs + [(v, v) for v in range(1, n + 1)]]
        rng.shuffle(rows)
        batches = [pa.RecordBatch.from_pylist([{"u": u, "w": w} for u, w in rows[i : i + 7]]) for i in range(0, len(rows), 7)]
        got = [r for b in held._thinned(rng.randint(1, 25))(batches) for r in b.to_pylist()]
        again = held._thinned(rng.randint(1, 25), packed=True)([pa.RecordBatch.from_pylist(got, schema=held._PACKED)])
        for found, ids in (_pairs_of(got), _pairs_of(r for b in again for r in b.to_pylist())):
            assert ids == {v + far for v in range(1, n + 1)}
            assert examples.closure(n, [(a - far, b - far) for a, b in found]) == examples.closure(n, arcs)


@pytest.mark.parametrize("direction", ["out", "in"])
def test_a_graph_of_more_arcs_than_a_task_may_hold_is_condensed(spark, direction):
    rng = random.Random(3)
    arcs = {(rng.randint(1, 200), rng.randint(1, 200)) for _ in range(8000)} | {(v, rng.randint(1, 200)) for v in range(201, 301)}
    g = graphs.from_edges(spark.createDataFrame(sorted(arcs), "src long, dst long"))
    opts = RunOptions(task_arcs=2000)
    assert search._condensed(g, g.vertices, direction, opts) is not None
    want = {v: len(to) for v, to in examples.closure(300, arcs if direction == "out" else [(b, a) for a, b in arcs]).items()}
    for streamed in (False, True):
        h = graphs.DirectedGraph(g.vertices, g.edges, streamed)
        assert dict(map(tuple, search.reach_sizes(h, direction, opts).collect())) == want


def test_arcs_that_stay_too_many_are_searched_level_by_level(spark):
    g = graphs.from_edges(spark.range(70).selectExpr("id AS src", "id + 100 AS dst"))
    h, opts = graphs.DirectedGraph(g.vertices, g.edges, streamed=True), RunOptions(task_arcs=20)
    assert search._condensed(h, h.vertices, "out", opts) is None
    assert dict(map(tuple, search.reach_sizes(h, "out", opts).collect())) == {v: 2 if v < 100 else 1 for k in range(70) for v in (k, k + 100)}


def test_links_of_pages_with_several_headings_are_there_once(spark, tmp_path):
    page = lambda i, head, *to: {"page_id": i, "url": "", "html": f"<h1>{head} x</h1>" + "".join(f'<a href="/{w}">' for w in to)}
    for name, rows in (("plain", [page(1, "Tree", "root", "tree"), page(2, "root", "tree", "TREE"), page(3, "", "root")]), ("several", [page(1, "tree", "root", "leaf"), page(2, "root", "tree"), page(2, "leaf", "tree"), page(2, "leaf", "tree")])):
        folder = tmp_path / name
        folder.mkdir()
        pd.DataFrame(rows).to_parquet(folder / "pages.parquet")
        want = sql(folder, workload_graphs.SQL["links"], "pages")[1]
        assert sorted(repr(tuple(r)) for r in workload_graphs.load(spark, str(folder), "links").edges.collect()) == want


@pytest.mark.parametrize("limit", [10, 10_000])
def test_a_streamed_graph_is_asked_as_a_written_one(spark, limit):
    rng = random.Random(8)
    arcs = {(rng.randint(1, 30), rng.randint(1, 30)) for _ in range(45)} | {(31, 31)}
    reach = examples.closure(31, arcs)
    edges = graphs.from_edges(spark.createDataFrame(sorted(arcs), "src long, dst long")).edges
    g = search.settled(graphs.DirectedGraph(None, edges, streamed=True))
    ids = {v for arc in arcs for v in arc}
    assert sorted(r["id"] for r in g.vertices.collect()) == sorted(ids)
    asked = [(k, s, t) for k, (s, t) in enumerate((s, t) for s in range(1, 33) for t in range(1, 33))]
    got = baselines.assisted_local(g, spark.createDataFrame(asked, "qid long, s long, t long"), limit=limit)
    assert {(r["s"], r["t"]) for r in got.filter("reachable").collect()} == {(s, t) for s in ids for t in reach[s]}
