"""Directed graphs as two tables: vertices (id) and arcs (src, dst)."""

from __future__ import annotations

from dataclasses import dataclass

from pyspark.sql import Column, DataFrame
from pyspark.sql import functions as F

from hopindex.session import durable


@dataclass(frozen=True)
class DirectedGraph:
    vertices: DataFrame
    edges: DataFrame
    #: Whether each reader derives the arcs, of which all vertices are ends, anew.
    streamed: bool = False


def from_edges(edges: DataFrame, src: str = "src", dst: str = "dst", vertices: DataFrame | None = None, self_loops: str = "keep", once: bool = False, distinct: bool = False) -> DirectedGraph:
    """The graph of an edge table. Nulls go, parallel arcs are one; declared vertices stay even if isolated. once: arcs are
    derived here and written, and vertices are read from these. distinct: there are no parallel arcs."""
    arcs = edges.select(F.col(src).cast("long").alias("src"), F.col(dst).cast("long").alias("dst")).dropna()
    if self_loops == "drop":
        arcs = arcs.filter("src <> dst")
    if not distinct:
        arcs = arcs.dropDuplicates()
    if once:
        arcs = durable(arcs)
    ends = arcs.select(F.explode(F.array("src", "dst")).alias("id"))
    if vertices is not None:
        ends = ends.unionByName(vertices.select(F.col(vertices.columns[0]).cast("long").alias("id")).dropna())
    return DirectedGraph(ends.dropDuplicates(), arcs)


def written(g: DirectedGraph) -> DirectedGraph:
    """g, whose arcs and vertices are written if they were streamed."""
    if not g.streamed:
        return g
    written = from_edges(g.edges, once=True, distinct=True)
    return DirectedGraph(durable(written.vertices), written.edges)


def typed_id(key: Column | str, kind: int) -> Column:
    """Ids that keep tables apart: eight times the key, and the kind (0 to 7)."""
    return (F.col(key) if isinstance(key, str) else key).cast("long") * 8 + kind


def inverse(g: DirectedGraph) -> DirectedGraph:
    return DirectedGraph(g.vertices, g.edges.select(F.col("dst").alias("src"), F.col("src").alias("dst")))


def neighbors(g: DirectedGraph, ids: DataFrame, direction: str = "out") -> DataFrame:
    """(id, neighbor) of the given ids (id)."""
    here, there = ("src", "dst") if direction == "out" else ("dst", "src")
    arcs = g.edges.select(F.col(here).alias("id"), F.col(there).alias("neighbor"))
    return arcs.join(ids.select("id").distinct(), "id", "left_semi")


def degrees(g: DirectedGraph) -> DataFrame:
    """(id, in_degree, out_degree); one exchange of the arcs, told apart by where an id stands."""
    sides = g.edges.select(F.explode(F.array(F.struct(F.col("src").alias("id"), F.lit(0).alias("i"), F.lit(1).alias("o")), F.struct(F.col("dst").alias("id"), F.lit(1).alias("i"), F.lit(0).alias("o")))).alias("x"))
    counts = sides.groupBy("x.id").agg(F.sum("x.i").alias("in_degree"), F.sum("x.o").alias("out_degree"))
    return g.vertices.join(counts, "id", "left").select("id", F.coalesce("in_degree", F.lit(0)).cast("long").alias("in_degree"), F.coalesce("out_degree", F.lit(0)).cast("long").alias("out_degree"))


def without(g: DirectedGraph, ids: DataFrame) -> DirectedGraph:
    """The graph without some vertices (id) and their arcs."""
    gone = ids.select("id").distinct()
    arcs = g.edges.join(gone.withColumnRenamed("id", "src"), "src", "left_anti").join(gone.withColumnRenamed("id", "dst"), "dst", "left_anti")
    return DirectedGraph(g.vertices.join(gone, "id", "left_anti"), arcs.select("src", "dst"))


def edge_fraction(g: DirectedGraph, part: int, groups: int = 5) -> DirectedGraph:
    """The first `part` of `groups` disjoint groups of arcs: nested, and the same in every run. Vertices stay."""
    return DirectedGraph(g.vertices, g.edges.filter(F.pmod(F.col("src") * 7919 + F.col("dst") * 104729, F.lit(groups)) < part))


def describe(g: DirectedGraph) -> DataFrame:
    """(n, m, loops)"""
    n = g.vertices.agg(F.count(F.lit(1)).alias("n"))
    m = g.edges.agg(F.count(F.lit(1)).alias("m"), F.coalesce(F.sum(F.when(F.col("src") == F.col("dst"), 1).otherwise(0)), F.lit(0)).cast("long").alias("loops"))
    return n.crossJoin(m)
