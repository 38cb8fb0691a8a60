import pytest
from pyspark.sql import functions as F

from hopindex.operators import order
from hopindex.plans import relational

SF = "/root/testdata/sf0.001"


@pytest.mark.parametrize("name", ["shuffle_join", "full_join", "as_of_join", "running_share", "json", "json_fields", "weeks", "maps", "percentiles"])
def test_whole_tables_as_in_sql(spark, name):
    duckdb = pytest.importorskip("duckdb")
    con = duckdb.connect()
    for t in ("lineitem", "orders", "part", "events"):
        con.execute(f"CREATE VIEW {t} AS SELECT * FROM '{SF}/{t}.parquet'")
    got = relational.QUERIES[f"rel_{name}"](spark, SF)
    want = con.execute(relational.ORACLES[f"rel_{name}"])
    columns = [c[0] for c in want.description]
    assert sorted(map(repr, map(tuple, got.select(*columns).collect()))) == sorted(map(repr, want.fetchall()))


def test_running_sum_over_several_ranges(spark):
    rows = spark.range(1000).select("id", (F.col("id") * 7 % 11).alias("n")).repartition(5)
    got = {r["id"]: r["s"] for r in order.running_sum_of(rows, [F.col("n").desc(), F.col("id").asc()], "n", "s").collect()}
    total = 0
    for n, i in sorted((-(i * 7 % 11), i) for i in range(1000)):
        total -= n
        assert got[i] == total
