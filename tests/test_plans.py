import re

import pytest
from pyspark.sql import functions as F

from hopindex.operators import baselines, graphs, index, labels, search
from hopindex.session import RunOptions, counted, durable, release
from tests import examples


def plan(df):
    return df._jdf.queryExecution().executedPlan().toString()


def above_scan(text, scan):
    """The operators between the root and the scan, by the depth at which they are drawn."""
    lines = [x for x in text.splitlines() if x.strip()]
    at = next(i for i, x in enumerate(lines) if scan in x)
    depth, out = len(re.match(r"[\s:|+*()\d-]*", lines[at]).group()), []
    for line in reversed(lines[:at]):
        d = len(re.match(r"[\s:|+*()\d-]*", line).group())
        if d < depth:
            out.append(line)
            depth = d
    return " ".join(out)


@pytest.mark.parametrize("salt", [1, 3])
@pytest.mark.parametrize("rows", [10, 1000])
def test_arcs_stay_where_they_are(spark, salt, rows):
    """Beyond broadcast_rows arcs lie in buckets; neither a small frontier nor a large one moves them."""
    opts = RunOptions(broadcast_rows=100, salt=salt)
    arcs = spark.range(3000).select(F.lit("I").alias("dir"), F.col("id").alias("u"), (F.col("id") * 7 % 2999).alias("w"))
    held = search.gathered(arcs, opts)
    before = spark.conf.get("spark.sql.autoBroadcastJoinThreshold")
    spark.conf.set("spark.sql.autoBroadcastJoinThreshold", "-1")
    try:
        frontier = durable(spark.range(rows).select(F.lit("I").alias("dir"), F.lit(0).cast("long").alias("source"), F.col("id").alias("v")))
        found = search.followed(held, frontier, rows, opts)
        assert found.count() == rows
        text = plan(found)
        assert "Exchange" not in above_scan(text, "FileScan parquet")
        assert ("BroadcastExchange" in text) == (rows <= 100) and ("SortMergeJoin" in text) == (rows > 100)
    finally:
        spark.conf.set("spark.sql.autoBroadcastJoinThreshold", before)
    search.forget(held)
    assert spark.sql("SHOW TABLES").filter("tableName LIKE 'arcs_%'").isEmpty()


def test_few_arcs_are_not_shuffled_either(spark):
    opts = RunOptions()
    held = search.gathered(spark.range(300).select(F.lit("I").alias("dir"), F.col("id").alias("u"), (F.col("id") + 1).alias("w")), opts)
    frontier = durable(spark.range(5).select(F.lit("I").alias("dir"), F.col("id").alias("source"), F.col("id").alias("v")))
    text = plan(search.followed(held, frontier, 5, opts))
    assert "hashpartitioning" not in text and "BroadcastHashJoin" in text


def test_a_search_that_is_not_done_is_an_error(spark):
    g = graphs.from_edges(spark.createDataFrame([(i, i + 1) for i in range(9)], "src long, dst long"))
    with pytest.raises(RuntimeError):
        search.reach(g, g.vertices.limit(1), opts=RunOptions(max_steps=2))


def test_growing_parts_and_release(spark):
    parts = search.Parts(durable(spark.range(1)), 1, 2)
    for i in range(1, 9):
        parts.add(*counted(spark.range(i, i + 1)))
    assert parts.n == 9 and sorted(r[0] for r in parts.rows.collect()) == list(range(9))
    assert parts.newest.collect()[0][0] == 8 and sum(map(len, parts.levels)) <= 5
    kept, n = counted(spark.range(10).filter("id < 0"))
    assert n == 0 and kept.count() == 0
    release(kept)
    with pytest.raises(Exception, match="(?i)exist|found|checkpoint"):
        kept.collect()


def test_depth_first_token(spark):
    g = graphs.from_edges(spark.createDataFrame(examples.ARCS, "src long, dst long"))
    forest = {r["id"]: r for r in baselines.intervals(g, forest="dfs").collect()}
    reach = examples.closure(11, examples.ARCS)
    assert sorted(r["pre"] for r in forest.values()) == list(range(11))
    assert all((forest[a]["pre"] <= forest[b]["pre"] <= forest[a]["last"]) <= (b in reach[a]) for a in reach for b in reach)
    assert [v for v, r in sorted(forest.items(), key=lambda x: x[1]["pre"])][:4] == [1, 5, 7, 8]
    with pytest.raises(labels.TooLarge):
        baselines.intervals(g, forest="dfs", most_moves=5)


def test_small_broadcasts_only(spark):
    g = graphs.from_edges(spark.createDataFrame(examples.ARCS, "src long, dst long"))
    result = labels.batched_refine(g, opts=RunOptions(broadcast_rows=0, measure=True))
    assert {tuple(r) for r in result.to_ids().collect()} == examples.entries() and result.metrics["messages"] > 0
    assert index.diff(result.entries, labels.serial_order(g).entries).count() == 0
