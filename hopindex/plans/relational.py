"""The operations around labels: joins, aggregations, windows and functions, on the given tables, with their SQL."""

from __future__ import annotations

from pyspark.sql import DataFrame, SparkSession, Window
from pyspark.sql import functions as F

from hopindex.operators import order
from hopindex.sources.tables import table

QUERIES: dict = {}
ORACLES: dict[str, str] = {}


def _query(sql: str):
    def register(f):
        name = f"rel_{f.__name__}"
        QUERIES[name], ORACLES[name] = f, sql
        return f

    return register


@_query("SELECT o_orderkey, o_custkey FROM orders WHERE o_orderdate >= DATE '1995-01-01' AND o_orderdate < DATE '1996-01-01' AND o_custkey IN (1, 2, 3, 5, 8, 13, 21)")
def filter_dates(spark: SparkSession, sf: str) -> DataFrame:
    when = (F.col("o_orderdate") >= F.lit("1995-01-01").cast("timestamp")) & (F.col("o_orderdate") < F.lit("1996-01-01").cast("timestamp"))
    return table(spark, sf, "orders", "o_orderkey", "o_custkey", "o_orderdate").filter(when & F.col("o_custkey").isin(1, 2, 3, 5, 8, 13, 21)).drop("o_orderdate")


@_query("SELECT n_nationkey, count(*) AS customers FROM customer JOIN nation ON c_nationkey = n_nationkey GROUP BY 1")
def broadcast_join(spark: SparkSession, sf: str) -> DataFrame:
    nations = table(spark, sf, "nation", "n_nationkey")  # 25 rows at every scale
    return table(spark, sf, "customer", "c_nationkey").join(F.broadcast(nations), F.col("c_nationkey") == F.col("n_nationkey")).groupBy("n_nationkey").agg(F.count(F.lit(1)).alias("customers"))


@_query("SELECT l_orderkey, l_linenumber, o_custkey FROM lineitem JOIN orders ON l_orderkey = o_orderkey")
def shuffle_join(spark: SparkSession, sf: str) -> DataFrame:
    lines = table(spark, sf, "lineitem", "l_orderkey", "l_linenumber")
    return lines.join(table(spark, sf, "orders", "o_orderkey", "o_custkey").hint("merge"), F.col("l_orderkey") == F.col("o_orderkey")).drop("o_orderkey")


@_query("SELECT c_custkey FROM customer WHERE c_custkey IN (SELECT o_custkey FROM orders)")
def semi_join(spark: SparkSession, sf: str) -> DataFrame:
    return table(spark, sf, "customer", "c_custkey").join(table(spark, sf, "orders", "o_custkey"), F.col("c_custkey") == F.col("o_custkey"), "left_semi")


@_query("SELECT c_custkey FROM customer WHERE NOT EXISTS (SELECT 1 FROM orders WHERE o_custkey = c_custkey)")
def anti_join(spark: SparkSession, sf: str) -> DataFrame:
    return table(spark, sf, "customer", "c_custkey").join(table(spark, sf, "orders", "o_custkey"), F.col("c_custkey") == F.col("o_custkey"), "left_anti")


@_query("SELECT c_custkey, count(o_orderkey) AS orders FROM customer LEFT JOIN orders ON o_custkey = c_custkey GROUP BY 1")
def outer_join(spark: SparkSession, sf: str) -> DataFrame:
    orders = table(spark, sf, "orders", "o_custkey", "o_orderkey").groupBy("o_custkey").agg(F.count("o_orderkey").alias("orders"))
    return table(spark, sf, "customer", "c_custkey").join(orders, F.col("c_custkey") == F.col("o_custkey"), "left").select("c_custkey", F.coalesce("orders", F.lit(0)).alias("orders"))


@_query("SELECT coalesce(p_partkey, l_partkey) AS part, l_partkey IS NULL AS unsold, p_partkey IS NULL AS large FROM (SELECT p_partkey FROM part WHERE p_size < 20) FULL JOIN (SELECT DISTINCT l_partkey FROM lineitem) ON p_partkey = l_partkey")
def full_join(spark: SparkSession, sf: str) -> DataFrame:
    sold = table(spark, sf, "lineitem", "l_partkey").distinct()
    parts = table(spark, sf, "part", "p_partkey", "p_size").filter("p_size < 20").drop("p_size")
    return parts.join(sold, F.col("p_partkey") == F.col("l_partkey"), "full").select(F.coalesce("p_partkey", "l_partkey").alias("part"), F.col("l_partkey").isNull().alias("unsold"), F.col("p_partkey").isNull().alias("large"))


@_query("SELECT p_partkey, lo AS bracket FROM part JOIN (VALUES (1, 10), (11, 25), (26, 50)) b(lo, hi) ON p_size BETWEEN lo AND hi")
def range_join(spark: SparkSession, sf: str) -> DataFrame:
    brackets = spark.createDataFrame([(1, 10), (11, 25), (26, 50)], "lo int, hi int")  # fixed ranges, as those of batches
    return table(spark, sf, "part", "p_partkey", "p_size").join(F.broadcast(brackets), F.col("p_size").between(F.col("lo"), F.col("hi"))).select("p_partkey", F.col("lo").alias("bracket"))


@_query("SELECT count(*) AS pairs FROM orders a JOIN orders b ON a.o_custkey = b.o_custkey AND a.o_orderkey < b.o_orderkey")
def theta_join(spark: SparkSession, sf: str) -> DataFrame:
    a = table(spark, sf, "orders", "o_custkey", F.col("o_orderkey").alias("x"))
    return a.join(a.withColumnRenamed("x", "y"), "o_custkey").filter("x < y").agg(F.count(F.lit(1)).alias("pairs"))


@_query("""SELECT count(*) AS pairs FROM orders a JOIN orders b ON a.o_custkey = b.o_custkey AND a.o_orderkey < b.o_orderkey
  AND abs(date_diff('day', CAST(a.o_orderdate AS DATE), CAST(b.o_orderdate AS DATE))) <= 30""")
def interval_join(spark: SparkSession, sf: str) -> DataFrame:
    """Orders of a customer within 30 days: joined by 31-day bins, each order to its own and the next."""
    a = table(spark, sf, "orders", "o_custkey", "o_orderkey", F.datediff("o_orderdate", F.lit("1970-01-01")).alias("day")).withColumn("bin", F.floor(F.col("day") / 31))
    b = a.select("o_custkey", F.col("o_orderkey").alias("k2"), F.col("day").alias("d2"), F.explode(F.array(F.col("bin") - 1, F.col("bin"), F.col("bin") + 1)).alias("bin"))
    return a.join(b, ["o_custkey", "bin"]).filter((F.col("o_orderkey") < F.col("k2")) & (F.abs(F.col("day") - F.col("d2")) <= 30)).agg(F.count(F.lit(1)).alias("pairs"))


@_query("""SELECT event_id, last_signup FROM (SELECT event_id, event_type, last_value(CASE WHEN event_type = 'signup' THEN event_id END IGNORE NULLS)
  OVER (PARTITION BY user_id ORDER BY ts, event_id ROWS BETWEEN UNBOUNDED PRECEDING AND 1 PRECEDING) AS last_signup FROM events) WHERE event_type <> 'signup'""")
def as_of_join(spark: SparkSession, sf: str) -> DataFrame:
    """For each event the latest earlier signup of its user, by one window."""
    w = Window.partitionBy("user_id").orderBy("ts", "event_id").rowsBetween(Window.unboundedPreceding, -1)
    rows = table(spark, sf, "events", "event_id", "user_id", "event_type", "ts").withColumn("last_signup", F.last(F.when(F.col("event_type") == "signup", F.col("event_id")), ignorenulls=True).over(w))
    return rows.filter("event_type <> 'signup'").select("event_id", "last_signup")


@_query("SELECT c_nationkey AS k FROM customer UNION SELECT s_nationkey FROM supplier")
def union_distinct(spark: SparkSession, sf: str) -> DataFrame:
    return table(spark, sf, "customer", F.col("c_nationkey").alias("k")).unionByName(table(spark, sf, "supplier", F.col("s_nationkey").alias("k"))).distinct()


@_query("SELECT o_custkey AS k FROM orders INTERSECT SELECT s_suppkey FROM supplier")
def intersection(spark: SparkSession, sf: str) -> DataFrame:
    return table(spark, sf, "orders", F.col("o_custkey").alias("k")).intersect(table(spark, sf, "supplier", F.col("s_suppkey").alias("k")))


@_query("SELECT c_custkey AS k FROM customer EXCEPT SELECT o_custkey FROM orders")
def difference(spark: SparkSession, sf: str) -> DataFrame:
    return table(spark, sf, "customer", F.col("c_custkey").alias("k")).subtract(table(spark, sf, "orders", F.col("o_custkey").alias("k")))


@_query("SELECT l_returnflag, l_linestatus, count(*) AS n, count(DISTINCT l_partkey) AS parts, min(l_orderkey) AS least, max(l_orderkey) AS most FROM lineitem GROUP BY 1, 2")
def aggregates(spark: SparkSession, sf: str) -> DataFrame:
    rows = table(spark, sf, "lineitem", "l_returnflag", "l_linestatus", "l_partkey", "l_orderkey")
    return rows.groupBy("l_returnflag", "l_linestatus").agg(F.count(F.lit(1)).alias("n"), F.countDistinct("l_partkey").alias("parts"), F.min("l_orderkey").alias("least"), F.max("l_orderkey").alias("most"))


_SETS = "SELECT l_returnflag, l_linestatus, count(*) AS n FROM lineitem GROUP BY {}"


@_query(_SETS.format("ROLLUP (l_returnflag, l_linestatus)"))
def rollup(spark: SparkSession, sf: str) -> DataFrame:
    return table(spark, sf, "lineitem", "l_returnflag", "l_linestatus").rollup("l_returnflag", "l_linestatus").agg(F.count(F.lit(1)).alias("n"))


@_query(_SETS.format("CUBE (l_returnflag, l_linestatus)"))
def cube(spark: SparkSession, sf: str) -> DataFrame:
    return table(spark, sf, "lineitem", "l_returnflag", "l_linestatus").cube("l_returnflag", "l_linestatus").agg(F.count(F.lit(1)).alias("n"))


@_query(_SETS.format("GROUPING SETS ((l_returnflag), (l_linestatus))"))
def grouping_sets(spark: SparkSession, sf: str) -> DataFrame:
    return table(spark, sf, "lineitem", "l_returnflag", "l_linestatus").groupingSets([("l_returnflag",), ("l_linestatus",)], "l_returnflag", "l_linestatus").agg(F.count(F.lit(1)).alias("n"))


@_query("SELECT l_returnflag, count(*) FILTER (l_linestatus = 'F') AS F, count(*) FILTER (l_linestatus = 'O') AS O FROM lineitem GROUP BY 1")
def pivot(spark: SparkSession, sf: str) -> DataFrame:
    return table(spark, sf, "lineitem", "l_returnflag", "l_linestatus").groupBy("l_returnflag").pivot("l_linestatus", ["F", "O"]).count().fillna(0)


@_query("SELECT o_custkey, bit_or(o_orderkey) AS bits, arg_max(o_orderkey, o_orderdate) AS latest FROM (SELECT DISTINCT ON (o_custkey, o_orderdate) * FROM orders ORDER BY o_custkey, o_orderdate, o_orderkey) GROUP BY 1")
def bits_and_max_by(spark: SparkSession, sf: str) -> DataFrame:
    first = F.row_number().over(Window.partitionBy("o_custkey", "o_orderdate").orderBy("o_orderkey"))
    rows = table(spark, sf, "orders", "o_custkey", "o_orderkey", "o_orderdate").withColumn("r", first).filter("r = 1")
    return rows.groupBy("o_custkey").agg(F.bit_or("o_orderkey").alias("bits"), F.max_by("o_orderkey", "o_orderdate").alias("latest"))


@_query("SELECT o_orderkey, rank() OVER w AS r, dense_rank() OVER w AS d, ntile(4) OVER (PARTITION BY o_custkey ORDER BY o_orderdate, o_orderkey) AS q FROM orders WINDOW w AS (PARTITION BY o_custkey ORDER BY CAST(o_orderdate AS DATE))")
def rankings(spark: SparkSession, sf: str) -> DataFrame:
    w = Window.partitionBy("o_custkey").orderBy(F.to_date("o_orderdate"))
    rows = table(spark, sf, "orders", "o_orderkey", "o_custkey", "o_orderdate")
    return rows.select("o_orderkey", *(f.over(w).cast("long").alias(c) for f, c in ((F.rank(), "r"), (F.dense_rank(), "d"))), F.ntile(4).over(Window.partitionBy("o_custkey").orderBy("o_orderdate", "o_orderkey")).cast("long").alias("q"))


@_query("SELECT l_partkey, n, CAST(sum(n) OVER (ORDER BY n DESC, l_partkey ROWS UNBOUNDED PRECEDING) AS BIGINT) AS running FROM (SELECT l_partkey, count(*) AS n FROM lineitem GROUP BY 1)")
def running_share(spark: SparkSession, sf: str) -> DataFrame:
    """How many of the busiest parts cover how many lines, over all parts."""
    parts = table(spark, sf, "lineitem", "l_partkey").groupBy("l_partkey").agg(F.count(F.lit(1)).alias("n"))
    return order.running_sum_of(parts, [F.col("n").desc(), F.col("l_partkey").asc()], "n", "running")


@_query("SELECT l_partkey, count(*) AS n FROM lineitem GROUP BY 1 ORDER BY n DESC, l_partkey LIMIT 10")
def top_parts(spark: SparkSession, sf: str) -> DataFrame:
    return table(spark, sf, "lineitem", "l_partkey").groupBy("l_partkey").agg(F.count(F.lit(1)).alias("n")).orderBy(F.col("n").desc(), "l_partkey").limit(10)


@_query("SELECT o_custkey, CAST(list_sum(x) AS BIGINT) AS total, len(x) AS n, x[1] AS least, list_contains(x, 7) AS has7 FROM (SELECT o_custkey, list_sort(list(o_orderkey)) AS x FROM orders GROUP BY 1)")
def arrays(spark: SparkSession, sf: str) -> DataFrame:
    rows = table(spark, sf, "orders", "o_custkey", "o_orderkey").groupBy("o_custkey").agg(F.array_sort(F.collect_list("o_orderkey")).alias("x"))
    return rows.select("o_custkey", F.aggregate("x", F.lit(0).cast("long"), lambda a, b: a + b).alias("total"), F.size("x").cast("long").alias("n"), F.element_at("x", 1).alias("least"), F.array_contains("x", F.lit(7).cast("long")).alias("has7"))


@_query("SELECT p_partkey, bit_count(p_partkey) AS ones, CAST(p_partkey % 7 AS BIGINT) AS m, CAST(floor(log2(p_partkey + 1)) AS BIGINT) AS lg, p_partkey << 2 AS four FROM part")
def numbers(spark: SparkSession, sf: str) -> DataFrame:
    p = F.col("p_partkey")
    return table(spark, sf, "part", "p_partkey").select(p, F.bit_count(p).alias("ones"), F.pmod(p, F.lit(7)).cast("long").alias("m"), F.floor(F.log2(p + 1)).cast("long").alias("lg"), F.shiftleft(p, 2).alias("four"))


@_query("SELECT p_partkey, lower(p_brand) AS brand, length(p_type) AS n, split_part(p_type, ' ', 1) AS first_word, regexp_extract(p_brand, '([0-9]+)', 1) AS digits FROM part")
def strings(spark: SparkSession, sf: str) -> DataFrame:
    rows = table(spark, sf, "part", "p_partkey", "p_brand", "p_type")
    return rows.select("p_partkey", F.lower("p_brand").alias("brand"), F.length("p_type").cast("long").alias("n"), F.split_part("p_type", F.lit(" "), F.lit(1)).alias("first_word"), F.regexp_extract("p_brand", "([0-9]+)", 1).alias("digits"))


@_query("SELECT year(o_orderdate) AS y, month(o_orderdate) AS m, count(*) AS n FROM orders GROUP BY 1, 2")
def dates(spark: SparkSession, sf: str) -> DataFrame:
    rows = table(spark, sf, "orders", "o_orderdate").groupBy(F.year("o_orderdate").cast("long").alias("y"), F.month("o_orderdate").cast("long").alias("m"))
    return rows.agg(F.count(F.lit(1)).alias("n"))


@_query("SELECT CAST(date_trunc('week', o_orderdate) AS DATE) AS week, count(*) AS n, min(date_diff('day', CAST(o_orderdate AS DATE), DATE '2000-01-01')) AS days FROM orders GROUP BY 1")
def weeks(spark: SparkSession, sf: str) -> DataFrame:
    rows = table(spark, sf, "orders", "o_orderdate").groupBy(F.date_trunc("week", "o_orderdate").cast("date").alias("week"))
    return rows.agg(F.count(F.lit(1)).alias("n"), F.min(F.datediff(F.lit("2000-01-01").cast("date"), F.to_date("o_orderdate"))).cast("long").alias("days"))


@_query("SELECT event_id, CAST(json_extract_string(props, '$.k') AS BIGINT) AS k, CAST(json_extract_string(props, '$.k') AS BIGINT) * 2 AS twice, '{\"event_id\":' || event_id || '}' AS packed FROM events")
def json_fields(spark: SparkSession, sf: str) -> DataFrame:
    rows = table(spark, sf, "events", "event_id", "props")
    return rows.select("event_id", F.get_json_object("props", "$.k").cast("long").alias("k"), (F.from_json("props", "k long")["k"] * 2).alias("twice"), F.to_json(F.struct("event_id")).alias("packed"))


@_query("""SELECT o_custkey, max(CASE WHEN o_orderstatus = 'F' THEN n END) AS f, count(*) AS keys, CAST(sum(n) AS BIGINT) AS total
  FROM (SELECT o_custkey, o_orderstatus, count(*) AS n FROM orders GROUP BY 1, 2) GROUP BY 1""")
def maps(spark: SparkSession, sf: str) -> DataFrame:
    counts = table(spark, sf, "orders", "o_custkey", "o_orderstatus").groupBy("o_custkey", "o_orderstatus").agg(F.count(F.lit(1)).alias("n"))
    held = counts.groupBy("o_custkey").agg(F.map_from_entries(F.collect_list(F.struct("o_orderstatus", "n"))).alias("m"))
    whole = F.map_concat(F.map_filter("m", lambda k, _: k == "F"), F.map_filter("m", lambda k, _: k != "F"))
    return held.select("o_custkey", F.try_element_at("m", F.lit("F")).alias("f"), F.size(F.map_keys(whole)).cast("long").alias("keys"), F.aggregate(F.map_values(whole), F.lit(0).cast("long"), lambda a, x: a + x).alias("total"))


@_query("SELECT l_returnflag, quantile_disc(l_partkey, 0.5) AS half, quantile_disc(l_partkey, 0.95) AS most FROM lineitem GROUP BY 1")
def percentiles(spark: SparkSession, sf: str) -> DataFrame:
    rows = table(spark, sf, "lineitem", "l_returnflag", "l_partkey")
    at = lambda p: F.expr(f"percentile_disc({p}) WITHIN GROUP (ORDER BY l_partkey)").cast("long")
    return rows.groupBy("l_returnflag").agg(at(0.5).alias("half"), at(0.95).alias("most"))


@_query("SELECT event_id, json_valid(props) AS sound, len(json_keys(props)) AS keys FROM events")
def json(spark: SparkSession, sf: str) -> DataFrame:
    rows = table(spark, sf, "events", "event_id", "props")
    return rows.select("event_id", F.try_parse_json("props").isNotNull().alias("sound"), F.size(F.json_object_keys("props")).cast("long").alias("keys"))


@_query("SELECT vec_id, CAST(floor(list_sum([x * x FOR x IN [CAST(y AS DOUBLE) FOR y IN embedding]]) * 1000 + 0.5) AS BIGINT) AS norm FROM embeddings")
def vectors(spark: SparkSession, sf: str) -> DataFrame:
    square = F.aggregate(F.transform("embedding", lambda x: x.cast("double") * x.cast("double")), F.lit(0.0), lambda a, b: a + b)
    return table(spark, sf, "embeddings", "vec_id", "embedding").select("vec_id", F.floor(square * 1000 + 0.5).cast("long").alias("norm"))


@_query("SELECT doc_id, toxic FROM documents JOIN labels USING (doc_id) WHERE toxic = 1")
def labelled(spark: SparkSession, sf: str) -> DataFrame:
    return table(spark, sf, "documents", "doc_id").join(table(spark, sf, "labels", "doc_id", "toxic").filter("toxic = 1"), "doc_id")
