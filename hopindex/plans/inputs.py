"""What queries and experiments begin with."""

from __future__ import annotations

from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F

from hopindex.operators.graphs import DirectedGraph
from hopindex.operators.order import dense_rank_of
from hopindex.session import durable
from hopindex.sources import workload_graphs

#: Partners of a vertex in the query set.
PARTNERS = 4


def loaded(spark: SparkSession, sf: str, name: str) -> DirectedGraph:
    """The graph, derived once: every step would derive it again otherwise."""
    g = workload_graphs.load(spark, sf, name, once=True)
    return DirectedGraph(durable(g.vertices), g.edges)


def streamed(spark: SparkSession, sf: str, name: str) -> DirectedGraph:
    """The graph as it is derived, for what reads its arcs once: they aren't written. Its vertices are the ends of arcs."""
    g = workload_graphs.load(spark, sf, name)
    return DirectedGraph(g.vertices, g.edges, streamed=True)


def sampled_pairs(g: DirectedGraph, partners: int = PARTNERS) -> DataFrame:
    """(qid, s, t): the query set. Each vertex, in the order of ids, is asked with `partners` others at places that arithmetic
    gives, and with itself; every tenth also with an id that isn't there. It grows with the vertices, and no two pairs share a qid.
    """
    place = (F.col("rank") - 1).alias("p")
    placed = durable(dense_rank_of(g.vertices, [F.col("id").asc()]).select("id", place))
    n = max(1, placed.count())
    other = F.when(F.col("k") == partners, F.col("p")).otherwise((F.col("p") * 7919 + F.col("k") * 104729 + 1) % n)
    asked = placed.withColumn("k", F.explode(F.sequence(F.lit(0).cast("long"), F.lit(partners).cast("long")))).select((F.col("p") * (partners + 1) + F.col("k")).alias("qid"), F.col("id").alias("s"), other.alias("q"))
    met = asked.join(placed.select(F.col("p").alias("q"), F.col("id").alias("t")), "q").select("qid", "s", "t")
    return met.unionByName(placed.filter("p % 10 = 0").select((-1 - F.col("p")).alias("qid"), F.col("id").alias("s"), F.lit(-1).cast("long").alias("t")))
