import pytest
from pyspark.sql import functions as F

from hopindex.functions import sql_functions
from hopindex.operators import graphs, index, labels
from hopindex.plans import relational
from hopindex.sources import tables, workload_graphs
from hopindex.streaming import streams
from tests import examples


@pytest.fixture(scope="module")
def packed(spark):
    return index.pack(labels.inverse_refine(graphs.from_edges(spark.createDataFrame(examples.ARCS, "src long, dst long")))).cache()


def test_edge_lists(spark, tmp_path):
    (tmp_path / "e.tsv").write_text("# a comment\n1\t2\nx\ty\n3\t4\n")
    assert sorted(map(tuple, tables.edge_list(spark, str(tmp_path / "e.tsv")).collect())) == [(1, 2), (3, 4)]
    assert [r["line"] for r in tables.rejected_lines(spark, str(tmp_path / "e.tsv")).collect()] == ["x\ty"]
    arcs = spark.createDataFrame(examples.ARCS, "src long, dst long")
    for fmt in ("json", "orc", "parquet"):
        tables.write_edges(arcs, str(tmp_path / fmt), fmt)
        assert {tuple(r) for r in tables.edges(spark, str(tmp_path / fmt), fmt).collect()} == set(examples.ARCS)


def test_skewed_graph(spark):
    a, b = tables.skewed(spark, 6), tables.skewed(spark, 6)
    assert a.exceptAll(b).isEmpty() and 0 < a.count() <= 8 << 6
    top = a.groupBy("src").count().agg(F.max("count")).first()[0]
    assert top > 3 * a.count() / 64
    spark.dataSource.register(sql_functions.SkewedEdges)
    assert spark.read.format("skewed_edges").option("scale", 5).load().count() == 8 << 5


def test_sql_functions(spark, packed):
    pairs = spark.createDataFrame([(1, 2, 3), (2, 9, 1), (3, 1, 99)], "qid long, s long, t long")
    got = {r["qid"]: (r["reachable"], r["via"]) for r in sql_functions.reaches_in_sql(packed, pairs).collect()}
    assert got == {1: (True, 2), 2: (False, None), 3: (False, None)}
    rows = packed.select(F.expr("merged_overlap(l_out, l_in)").alias("m"), F.expr("reaches(l_out, l_in)").alias("r")).collect()
    assert all(r["m"] == r["r"] for r in rows)
    assert packed.agg(F.expr("label_union(l_in)").alias("u")).first()["u"] == [1, 2, 8, 9, 10, 11]
    spark.sql("SELECT * FROM VALUES (1, array(2L, 3L)), (4, NULL) t(id, ids)").createOrReplaceTempView("held")
    assert sorted(map(tuple, spark.sql("SELECT n.* FROM held, LATERAL neighbours(id, ids) n").collect())) == [(1, 2), (1, 3)]
    assert [tuple(r) for r in spark.sql("SELECT * FROM batch_ranges(11, 2, 2)").collect()] == [(1, 1, 2), (2, 3, 6), (3, 7, 11)]


def _stream(spark, df, path, files=2):
    df.repartition(files).write.parquet(str(path))
    return spark.readStream.schema(df.schema).option("maxFilesPerTrigger", 1).parquet(str(path))


def _run(df, name, mode="append"):
    q = df.writeStream.format("memory").queryName(name).outputMode(mode).trigger(availableNow=True).start()
    q.awaitTermination()
    return df.sparkSession.table(name)


def test_streams(spark, packed, tmp_path):
    pairs = spark.createDataFrame([(i, 1 + i % 11, 1 + i * 3 % 11, f"2024-01-01 00:{i % 60:02d}:00") for i in range(40)], "qid long, s long, t long, ts string").withColumn("ts", F.col("ts").cast("timestamp"))
    answers = _run(streams.answer_stream(_stream(spark, pairs, tmp_path / "q"), packed), "answers")
    want = {r["qid"]: r["reachable"] for r in index.query(packed, pairs).collect()}
    assert {r["qid"]: r["reachable"] for r in answers.collect()} == want
    counted = streams.outcomes(streams.answer_stream(pairs, packed))
    assert counted.agg(F.sum("asked")).first()[0] == 40
    assert streams.outcomes(streams.answer_stream(pairs, packed), slide="5 minutes").agg(F.sum("asked")).first()[0] == 80
    assert streams.outcomes(streams.answer_stream(pairs, packed), gap="5 minutes").count() == 1
    live = _run(streams.outcomes(streams.answer_stream(_stream(spark, pairs, tmp_path / "w", 1), packed)), "windows", "complete")
    assert {tuple(r) for r in live.collect()} == {tuple(r) for r in counted.collect()}
    arcs = spark.createDataFrame([(a, b, "2024-01-01 00:00:00") for a, b in examples.ARCS * 2], "src long, dst long, ts string").withColumn("ts", F.col("ts").cast("timestamp"))
    fresh = _run(streams.fresh_arcs(_stream(spark, arcs, tmp_path / "a", 1)), "fresh")
    assert fresh.count() == len(examples.ARCS)


def test_succession_and_rebuild(spark, packed, tmp_path):
    events = spark.createDataFrame([(i, i % 3, f"2024-01-01 00:00:{i:02d}") for i in range(12)], "event_id long, user_id long, ts string").withColumn("ts", F.col("ts").cast("timestamp"))
    got = _run(streams.succession_arcs(_stream(spark, events, tmp_path / "e", 1)), "succession")
    assert {tuple(r) for r in got.collect()} == {(i, i + 3) for i in range(9)}
    arcs = spark.createDataFrame(examples.ARCS, "src long, dst long")
    q = _stream(spark, arcs, tmp_path / "r", 1).writeStream.foreachBatch(streams.rebuild(str(tmp_path / "idx"))).option("checkpointLocation", str(tmp_path / "c")).trigger(availableNow=True).start()
    q.awaitTermination()
    loaded, _ = index.load(spark, str(tmp_path / "idx" / "0"))
    assert {(r["id"], tuple(r["l_in"])) for r in loaded.collect()} == {(r["id"], tuple(r["l_in"])) for r in packed.collect()}


def test_plans(spark):
    sf = "/root/testdata/sf0.001"
    plan = relational.broadcast_join(spark, sf)._jdf.queryExecution().executedPlan().toString()
    assert "BroadcastHashJoin" in plan and "CartesianProduct" not in plan
    scan = tables.table(spark, sf, "orders", "o_orderkey").filter("o_orderkey > 5")._jdf.queryExecution().executedPlan().toString()
    assert "PushedFilters: [IsNotNull(o_orderkey), GreaterThan(o_orderkey,5)]" in scan and "ReadSchema: struct<o_orderkey:bigint>" in scan


@pytest.mark.parametrize("name", ["links", "copies", "transitions", "turns"])
def test_workload_graphs(spark, name):
    expected = {"links": (25, 33), "copies": (88, 83), "transitions": (75, 287), "turns": (87, 67)}
    g = workload_graphs.load(spark, "/root/testdata/sf0.001", name)
    assert (g.vertices.count(), g.edges.count()) == expected[name]
