import pytest
from pyspark.sql import functions as F

from hopindex.operators import batches, graphs, index, labels, measure, order, search
from hopindex.session import RunOptions
from tests import examples


@pytest.fixture(scope="module")
def g(spark):
    return graphs.from_edges(spark.createDataFrame(examples.ARCS, "src long, dst long"))


@pytest.fixture(scope="module")
def by_id(spark):
    return spark.createDataFrame([(i, i) for i in range(1, 12)], "id long, rank long")


def rows(df):
    return {tuple(r) for r in df.collect()}


def test_degrees_and_neighbours(spark, g):
    d = {r["id"]: (r["in_degree"], r["out_degree"]) for r in graphs.degrees(g).collect()}
    assert d[2] == (1, 4)
    two = spark.createDataFrame([(2,)], "id long")
    assert rows(graphs.neighbors(g, two)) == {(2, 1), (2, 3), (2, 4), (2, 5)}
    assert rows(graphs.neighbors(g, two, "in")) == {(2, 6)}
    assert rows(graphs.inverse(g).edges) == {(b, a) for a, b in examples.ARCS}


def test_reach(spark, g):
    two = spark.createDataFrame([(2,)], "id long")
    assert search.descendants(g, two).first()["members"] == list(range(1, 12))
    assert search.ancestors(g, two).first()["members"] == [2, 3, 4, 6]
    three = spark.createDataFrame([(3,)], "id long")
    ranks = spark.createDataFrame([(i, i) for i in range(1, 12)], "id long, rank long")
    assert rows(search.higher_descendants(g, ranks, three)) == {(3, 1), (3, 2)}
    assert rows(search.closure(g)) == rows(search.closure(g, strategy="double"))


def test_order(g):
    assert [r["id"] for r in order.degree_product(g).orderBy("rank").collect()] == [1, 2, 4, 3, 5, 8, 7, 6, 11, 10, 9]
    s = {r["id"]: round(r["score"], 2) for r in order.score(g).collect()}
    assert s[1] == 12.08 and s[10] == 2.83 and s[4] == 9.33 and s[3] == 8.25


def test_bounded_search(g, by_id):
    arcs = order.relabel(g, by_id)
    low = search.bounded(arcs, by_id, RunOptions()).rows
    assert {r["v"] for r in low.filter("dir = 'I' AND source = 3").collect()} == {3, 4, 6, 10, 11}
    assert {r["v"] for r in search.blockers(arcs, low).filter("dir = 'I' AND source = 3").collect()} == {1, 2}
    assert search.inverse_lists(low).filter("owner = hub").isEmpty()


@pytest.mark.parametrize("ranked", [True, False])
@pytest.mark.parametrize("method", ["serial", "closure", "blocked", "inverse", "batched", "local", "definition"])
def test_all_constructions_agree(g, by_id, method, ranked):
    assert rows(labels.build(g, method, by_id if ranked else None).to_ids()) == examples.entries()


@pytest.mark.parametrize("opts", [RunOptions(early_check=True), RunOptions(broadcast_rows=0), RunOptions(broadcast_rows=20, merge_every=2), RunOptions(early_check=True, merge_every=2, broadcast_rows=0, salt=3)])
def test_options_change_nothing(g, opts):
    assert rows(labels.inverse_refine(g, opts=opts).to_ids()) == examples.entries()
    assert rows(labels.batched_refine(g, opts=opts).to_ids()) == examples.entries()


def test_backward_sets(g, by_id):
    sets = {(r["dir"], r["hub"]): r["members"] for r in labels.backward(labels.inverse_refine(g, by_id).to_ids()).collect()}
    assert sets["I", 1] == [1, 5, 7, 8, 9] and sets["I", 2] == [2, 3, 4, 6, 10, 11] and ("I", 3) not in sets
    assert sets["O", 1] == [1, 2, 3, 4, 5, 6, 7] and sets["O", 2] == [2, 3, 4, 6]


def test_rounds_and_prefixes(g, by_id):
    whole = rows(labels.serial_order(g, by_id, engine="rounds", stop_after=2).entries)
    assert whole == rows(labels.serial_order(g, by_id, stop_after=2).entries)
    assert whole == rows(labels.batched_refine(g, by_id, stop_after=1).entries)


def test_batches():
    assert [(b.low, b.high) for b in batches.sequence(11, 2, 2)] == [(1, 2), (3, 6), (7, 11)]
    assert len(batches.sequence(50, 1, 1)) == 50 and len(batches.sequence(50, 50, 2)) == 1
    for n in (1, 7, 199):
        for b, k in ((1, 1.5), (2, 2.5), (300, 2)):
            s = batches.sequence(n, b, k)
            assert s[0].low == 1 and s[-1].high == n and all(x.high + 1 == y.low for x, y in zip(s, s[1:], strict=False))
    assert batches.sequence(0) == []


def test_resume(spark, g, by_id, tmp_path):
    path = str(tmp_path / "batches")
    labels.batched_refine(g, by_id, save=path, stop_after=2)
    resumed = labels.batched_refine(g, by_id, save=path)
    assert rows(resumed.to_ids()) == examples.entries() and resumed.metrics["supersteps"] > 0


def test_index_and_queries(spark, g, tmp_path):
    packed = index.pack(labels.batched_refine(g)).cache()
    assert {r["id"]: (set(r["l_in"]), set(r["l_out"])) for r in packed.collect()} == {v: (examples.IN[v], examples.OUT[v]) for v in examples.IN}
    reach = examples.closure(11, examples.ARCS)
    pairs = spark.createDataFrame([(100 * s + t, s, t) for s in range(1, 12) for t in range(1, 12)] + [(1, 99, 99), (2, 1, 99)], "qid long, s long, t long")
    for opts in (RunOptions(), RunOptions(broadcast_rows=0)):
        for r in index.query(packed, pairs, opts).collect():
            assert r["reachable"] == (r["s"] in reach and r["t"] in reach[r["s"]]) and r["known"] == (r["s"] < 99 and r["t"] < 99)
    assert index.witness(packed, pairs.filter("qid = 203")).first()["hub"] == 2
    assert index.verify_cover(packed, search.closure(g), pairs).first().asDict() == {"false_positives": 0, "false_negatives": 0}
    held = index.to_local(packed)
    assert all(index.local_query(held, s, t) == (t in reach[s]) for s in reach for t in reach)
    with pytest.raises(ValueError):
        index.to_local(packed, max_bytes=10)
    index.save(packed, str(tmp_path / "i"), {"method": "batched"})
    loaded, manifest = index.load(spark, str(tmp_path / "i"))
    assert rows(loaded.select("id", F.concat_ws(",", "l_in"))) == rows(packed.select("id", F.concat_ws(",", "l_in"))) and manifest["method"] == "batched"
    assert {r["id"] for r in index.look_up(spark, str(tmp_path / "i"), [2, 9, 77]).collect()} == {2, 9}


def test_measures(g):
    packed = index.pack(labels.inverse_refine(g))
    assert measure.size(packed).first().asDict() == {"entries_in": 16, "entries_out": 15, "entries": 31, "bytes_compact": 124, "bytes_stored": 336}
    assert measure.delta(packed).first()["delta"] == 3
    counts = {r["id"]: tuple(r)[1:] for r in measure.bfs_counts(g).collect()}
    assert all(c >= b and i == 2 for c, b, i in counts.values())
