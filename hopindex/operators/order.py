"""Orders of importance as exact, dense ranks: 1 is the most important vertex."""

from __future__ import annotations

from pyspark.sql import Column, DataFrame, Window
from pyspark.sql import functions as F

from hopindex.operators.graphs import DirectedGraph, degrees
from hopindex.session import durable


def dense_rank_of(rows: DataFrame, keys: list[Column]) -> DataFrame:
    """rows with `rank`, 1.. in the order of keys, which must tell all rows apart.

    A sort by ranges, and one number a range for the driver: no task sees all rows, as it would with a
    window over everything. The rows are written before they are counted, so both passes agree on the ranges.
    """
    placed = durable(rows.repartitionByRange(*keys).sortWithinPartitions(*keys).withColumn("_at", F.monotonically_increasing_id()))
    part = F.shiftright("_at", 33)
    counts = {r["p"]: r["n"] for r in placed.groupBy(part.alias("p")).agg(F.count(F.lit(1)).alias("n")).collect()}
    offsets, before = [], 0
    for p in sorted(counts):
        offsets.append((p, before))
        before += counts[p]
    if not offsets:
        return placed.drop("_at").withColumn("rank", F.lit(0).cast("long"))
    start = F.element_at(F.create_map(*(F.lit(x) for pair in offsets for x in pair)), part)
    return placed.withColumn("rank", (start + F.col("_at").bitwiseAND(F.lit((1 << 33) - 1)) + 1).cast("long")).drop("_at")


def running_sum_of(rows: DataFrame, keys: list[Column], value: str, name: str) -> DataFrame:
    """rows with `name`, the sum of whole numbers `value` up to each row in the order of keys, which must tell all rows apart.

    As dense_rank_of(): a sort by ranges, and one sum a range for the driver.
    """
    placed = durable(rows.repartitionByRange(*keys).sortWithinPartitions(*keys).withColumn("_at", F.monotonically_increasing_id())).withColumn("_part", F.shiftright("_at", 33))
    sums, starts, before = {r["_part"]: r["s"] for r in placed.groupBy("_part").agg(F.sum(value).alias("s")).collect()}, [], 0
    for p in sorted(sums):
        starts.append((p, before))
        before += sums[p] or 0
    if not starts:
        return placed.drop("_at", "_part").withColumn(name, F.lit(0).cast("long"))
    start = F.element_at(F.create_map(*(F.lit(x).cast("long") for pair in starts for x in pair)), F.col("_part"))
    inside = F.sum(value).over(Window.partitionBy("_part").orderBy("_at").rowsBetween(Window.unboundedPreceding, 0))
    return placed.withColumn(name, (start + inside).cast("long")).drop("_at", "_part")


def successors_of(rows: DataFrame, group: list[str], keys: list[str], node: str, to: str) -> DataFrame:
    """rows with `to`, the `node` of the next row of the same group in the order of keys; null for a group's last.

    As dense_rank_of(): a sort by ranges, so that a group of most rows lies in many tasks; the first row of each range goes
    to the driver, since the last one of the range before may be followed by it.
    """
    by = [*group, *keys]
    placed = durable(rows.repartitionByRange(*by).sortWithinPartitions(*by).withColumn("_at", F.monotonically_increasing_id())).withColumn("_part", F.shiftright("_at", 33))
    here = F.struct(F.struct(*group).alias("g"), F.col(node).alias("n"))
    firsts = placed.groupBy("_part").agg(F.min_by(here, "_at").alias("first")).orderBy("_part")
    ranges = [r["_part"] for r in firsts.select("_part").collect()]
    after = rows.sparkSession.createDataFrame([(p, q) for p, q in zip(ranges, ranges[1:], strict=False)], "_part long, _next long")
    across = after.join(firsts.select(F.col("_part").alias("_next"), "first"), "_next").select("_part", "first")
    inside = F.lead(here).over(Window.partitionBy("_part").orderBy("_at"))
    found = placed.withColumn("_following", inside).join(F.broadcast(across), "_part", "left").withColumn("_following", F.coalesce("_following", "first"))
    return found.withColumn(to, F.when(F.col("_following.g").eqNullSafe(F.struct(*group)), F.col("_following.n"))).drop("_at", "_part", "_following", "first")


def degree_product(g: DirectedGraph) -> DataFrame:
    """(id, prod, rank) by (in-degree + 1)(out-degree + 1); of equal products the larger id comes first.

    The product is a decimal, the tie-break a sort key of its own: nothing is lost to rounding.
    """
    wide = "decimal(19,0)"
    prod = ((F.col("in_degree") + 1).cast(wide) * (F.col("out_degree") + 1).cast(wide)).cast("decimal(38,0)")
    rows = degrees(g).select("id", prod.alias("prod"))
    return dense_rank_of(rows, [F.col("prod").desc(), F.col("id").desc()])


def score(g: DirectedGraph) -> DataFrame:
    """(id, score): the real-valued form, product plus place of the id over n + 1. For display only."""
    ids = dense_rank_of(g.vertices, [F.col("id").asc()]).withColumnRenamed("rank", "place")
    n = g.vertices.count()
    d = degrees(g).join(ids, "id")
    return d.select("id", ((F.col("in_degree") + 1) * (F.col("out_degree") + 1) + F.col("place") / (n + 1)).alias("score"))


def explicit(rows: DataFrame, by: str, ascending: bool = True) -> DataFrame:
    """(id, rank) by a column of rows (id, by), ties by larger id first."""
    first = F.col(by).asc() if ascending else F.col(by).desc()
    return dense_rank_of(rows.select("id", by) if by != "id" else rows.select("id"), [first, F.col("id").desc()]).select("id", "rank")


def by(g: DirectedGraph, kind: str) -> DataFrame:
    """Other orders, for comparison: degree_sum, out_degree, or hash."""
    value = {"degree_sum": F.col("in_degree") + F.col("out_degree"), "out_degree": F.col("out_degree"), "hash": F.xxhash64("id")}[kind]
    return explicit(degrees(g).select("id", value.alias("v")), "v", ascending=False)


def relabel(g: DirectedGraph, ranks: DataFrame) -> DataFrame:
    """arcs (dir, u, w) in ranks: 'I' forward, for in-labels; 'O' reversed, for out-labels. Loops do nothing and go."""
    r = ranks.select("id", "rank")
    arcs = g.edges.filter("src <> dst").join(r.select(F.col("id").alias("src"), F.col("rank").alias("u")), "src").join(r.select(F.col("id").alias("dst"), F.col("rank").alias("w")), "dst")
    both = F.array(F.struct(F.lit("I").alias("dir"), "u", "w"), F.struct(F.lit("O").alias("dir"), F.col("w").alias("u"), F.col("u").alias("w")))
    return arcs.select(F.explode(both).alias("x")).select("x.*")
