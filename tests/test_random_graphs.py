import random

import pandas as pd
import pytest

from hopindex.operators import baselines, graphs, index, kernels, labels, order
from tests import examples


def frame(n, arcs):
    rows = [("V", v, 0) for v in range(1, n + 1)] + [("I", a, b) for a, b in arcs]
    return pd.DataFrame(rows, columns=["dir", "u", "w"])


def digraph(rng, most=9):
    n = rng.randint(1, most)
    arcs = {(rng.randint(1, n), rng.randint(1, n)) for _ in range(rng.randint(0, 2 * n))}
    return n, sorted(a for a in arcs if a[0] != a[1])


def test_kernels_match_the_definition():
    rng = random.Random(5)
    for _ in range(300):
        n, arcs = digraph(rng)
        want = examples.labels(n, arcs)
        assert set(kernels.serial_frame(frame(n, arcs)).itertuples(index=False, name=None)) == want
        for b, k in ((1, 1), (1, 2), (2, 1.5), (2, 2), (3, 2.5), (n, 2)):
            assert set(kernels.batched_frame(frame(n, arcs), b, k, 2).itertuples(index=False, name=None)) == want


SHAPES = {
    "empty": (0, []),
    "single": (1, []),
    "isolated": (4, [(1, 2)]),
    "two_cycle": (2, [(1, 2), (2, 1)]),
    "path": (7, [(i, i + 1) for i in range(1, 7)]),
    "star": (6, [(1, i) for i in range(2, 7)]),
    "complete": (4, [(a, b) for a in range(1, 5) for b in range(1, 5) if a != b]),
    "parts": (6, [(1, 2), (2, 3), (4, 5), (5, 4)]),
    "source_prune": (3, [(2, 1), (2, 3), (3, 1)]),
}


@pytest.mark.parametrize("shape", SHAPES)
def test_spark_constructions(spark, shape):
    n, arcs = SHAPES[shape]
    g = graphs.from_edges(spark.createDataFrame(arcs + arcs[:1], "src long, dst long"), vertices=spark.range(1, n + 1))
    ranks = order.degree_product(g)
    rank = {r["id"]: r["rank"] for r in ranks.collect()}
    assert sorted(rank.values()) == list(range(1, n + 1))
    want = examples.labels(n, arcs, rank) if n else set()
    for method, options in (("inverse", {}), ("batched", {"b": 1, "k": 2})):
        assert {tuple(r) for r in labels.build(g, method, ranks, **options).to_ids().collect()} == want


def test_baselines_match_the_closure(spark):
    rng = random.Random(8)
    n, arcs = 9, [(1, 2), (2, 3), (3, 1), (3, 4), (5, 4), (4, 6), (6, 7), (7, 6), (8, 5)]
    reach = examples.closure(n, arcs)
    g = graphs.from_edges(spark.createDataFrame(arcs, "src long, dst long"), vertices=spark.range(1, n + 1))
    asked = [(100 * s + t, s, t) for s in range(1, n + 2) for t in range(1, n + 2) if rng.random() < 0.7 or s == t]
    pairs = spark.createDataFrame(asked, "qid long, s long, t long")
    want = {(s, t): s in reach and t in reach.get(s, ()) for _, s, t in asked}
    idx = baselines.interval_filter(g, bits=8)
    for answers in (baselines.online_bfs(g, pairs), baselines.online_bidirectional(g, pairs), baselines.online_dfs(g, pairs), baselines.assisted_local(g, pairs, bits=8), baselines.assisted_query(g, idx, pairs)):
        assert {(r["s"], r["t"]): r["reachable"] for r in answers.collect()} == want
    for r in idx.collect():  # an interval never claims too much
        assert all(other["id"] in reach[r["id"]] for other in idx.collect() if other["root"] == r["root"] and r["pre"] <= other["pre"] <= r["last"])
    with pytest.raises(ValueError):
        baselines.online_dfs(g, pairs, limit=3)
    with pytest.raises(ValueError):
        labels.serial_order(g, limit=3)


def test_ids_of_any_kind(spark):
    arcs = [(-5, 1 << 40), (1 << 40, 7), (7, 7), (None, 3)]
    g = graphs.from_edges(spark.createDataFrame(arcs, "src long, dst long"))
    packed = index.pack(labels.batched_refine(g))
    pairs = spark.createDataFrame([(1, -5, 7), (2, 7, -5), (3, 7, 7)], "qid long, s long, t long")
    assert {r["qid"]: r["reachable"] for r in index.query(packed, pairs).collect()} == {1: True, 2: False, 3: True}
    assert graphs.from_edges(spark.createDataFrame(arcs, "src long, dst long"), self_loops="drop").edges.count() == 2
