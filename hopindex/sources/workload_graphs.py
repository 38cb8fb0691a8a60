"""Graphs of different kinds, derived from the given tables. Each gives arcs (src, dst), and SQL for the same."""

from __future__ import annotations

from collections.abc import Callable, Iterator

import numpy as np
import pandas as pd
import pyarrow as pa
import pyarrow.compute as pc
from pyspark import TaskContext
from pyspark.sql import DataFrame, SparkSession, Window
from pyspark.sql import functions as F

from hopindex.operators.graphs import DirectedGraph, from_edges, typed_id
from hopindex.operators.order import successors_of
from hopindex.session import durable
from hopindex.sources.tables import skewed_of, skewed_sql, table


def _succession(rows: DataFrame, by: list[str], order: list[str], node: str, keep: str | None = None) -> DataFrame:
    """Arcs from each row's node to that of the next row of its group, however many rows a group has."""
    steps = successors_of(rows, by, order, node, "dst").filter("dst IS NOT NULL")
    if keep:
        steps = steps.filter(keep)
    return steps.select(F.col(node).alias("src"), "dst").filter("src <> dst")


def handoff(spark: SparkSession, sf: str) -> DataFrame:
    """A part's orders in time: from customer to customer."""
    rows = table(spark, sf, "lineitem", "l_orderkey", "l_partkey", "l_linenumber", "l_suppkey").join(table(spark, sf, "orders", "o_orderkey", "o_custkey", "o_orderdate"), F.col("l_orderkey") == F.col("o_orderkey"))
    return _succession(rows, ["l_partkey"], ["o_orderdate", "o_orderkey", "l_linenumber", "l_suppkey"], "o_custkey")


def basket(spark: SparkSession, sf: str) -> DataFrame:
    """An order's lines: from a returned part, whose key is a multiple of three, to the next."""
    return _succession(_lines(spark, sf), ["l_orderkey"], ["l_linenumber", "l_partkey", "l_suppkey", "l_returnflag"], "l_partkey", "l_returnflag = 'R' AND l_partkey % 3 = 0")


def basket_all(spark: SparkSession, sf: str) -> DataFrame:
    return _succession(_lines(spark, sf), ["l_orderkey"], ["l_linenumber", "l_partkey", "l_suppkey", "l_returnflag"], "l_partkey")


def _lines(spark: SparkSession, sf: str) -> DataFrame:
    return table(spark, sf, "lineitem", "l_orderkey", "l_linenumber", "l_partkey", "l_suppkey", "l_returnflag")


def supply(spark: SparkSession, sf: str) -> DataFrame:
    """Region, nation, customer, order, part, supplier."""
    t = lambda name, *cols: table(spark, sf, name, *cols)
    arc = lambda df, a, i, b, j: df.select(typed_id(a, i).alias("src"), typed_id(b, j).alias("dst"))
    lines = t("lineitem", "l_orderkey", "l_partkey", "l_suppkey")
    parts = [
        arc(t("nation", "n_regionkey", "n_nationkey"), "n_regionkey", 1, "n_nationkey", 2),
        arc(t("customer", "c_nationkey", "c_custkey"), "c_nationkey", 2, "c_custkey", 3),
        arc(t("orders", "o_custkey", "o_orderkey"), "o_custkey", 3, "o_orderkey", 4),
        arc(lines, "l_orderkey", 4, "l_partkey", 5),
        arc(lines, "l_partkey", 5, "l_suppkey", 6),
    ]
    out = parts[0]
    for p in parts[1:]:
        out = out.unionByName(p)
    return out


def supply_cycle(spark: SparkSession, sf: str) -> DataFrame:
    back = table(spark, sf, "supplier", "s_suppkey", "s_nationkey")
    return supply(spark, sf).unionByName(back.select(typed_id("s_suppkey", 6).alias("src"), typed_id("s_nationkey", 2).alias("dst")))


#: Parts that the links to a word are dealt to: a frequent word's arcs are made by as many tasks.
DEALT = 16


def links(spark: SparkSession, sf: str) -> DataFrame:
    """Links of pages, to the pages whose heading begins with the linked word."""
    return _links(spark, sf)[0]


def _links(spark: SparkSession, sf: str) -> tuple[DataFrame, bool]:
    """links(), and whether no arc is there twice: a page links to a word once, and no page has several headings."""
    pages = table(spark, sf, "pages", "page_id", "html")
    heads = durable(pages.select(F.col("page_id").alias("dst"), F.lower(F.regexp_extract("html", "<h1>([^ <]*)", 1)).alias("word")).filter("word <> ''").distinct())
    once = heads.groupBy("dst").count().filter("count > 1").isEmpty()
    out = pages.select(F.col("page_id").alias("src"), F.explode(F.array_distinct(F.regexp_extract_all("html", F.lit('href="/([^"]*)"'), F.lit(1)))).alias("w")).select("src", F.lower("w").alias("word")).distinct()
    # Many more rows come of this join than go into it, so the planner, which counts these, may not choose the number of tasks.
    tasks, by = int(spark.conf.get("spark.sql.shuffle.partitions")), ["word", "part"]
    dealt = out.withColumn("part", F.pmod(F.xxhash64("src"), F.lit(DEALT)).cast("int")).repartition(tasks, *by)
    copied = heads.withColumn("part", F.explode(F.sequence(F.lit(0), F.lit(DEALT - 1)))).repartition(tasks, *by)
    return dealt.join(copied, by).select("src", "dst").filter("src <> dst"), once


def _long_lines(spark: SparkSession, sf: str) -> DataFrame:
    """(doc_id, line): lines of 20 characters or more."""
    return table(spark, sf, "documents", "doc_id", "text").select("doc_id", F.explode(F.split("text", "\n")).alias("line")).filter(F.length("line") >= 20)


def shared_lines(spark: SparkSession, sf: str) -> DataFrame:
    """(doc_id, line): the vertices of copies() and the lines that make its arcs, those of several documents, by their SHA-256."""
    held = durable(_long_lines(spark, sf).filter("doc_id IS NOT NULL").select("doc_id", F.unhex(F.sha2("line", 256)).alias("line")).distinct())
    several = held.groupBy("line").count().filter("count > 1")
    return held.join(several, "line", "left_semi")


def copies(spark: SparkSession, sf: str) -> DataFrame:
    """From a document to the one before it that has the same line, of 20 characters or more."""
    # A frequent line is no hot group: lines, by their SHA-256, are sorted by ranges, and rows that follow each other compared.
    lines = _long_lines(spark, sf).select(F.unhex(F.sha2("line", 256)).alias("line"), F.col("doc_id").cast("long").alias("doc_id")).filter("doc_id IS NOT NULL")
    placed = durable(lines).repartitionByRange("line", "doc_id").sortWithinPartitions("line", "doc_id")
    found = durable(placed.mapInArrow(_followers, ", ".join(f"{f.name} {'binary' if f.type == pa.binary() else 'long'}" for f in _FOLLOWERS)))
    ends = sorted(found.filter("part IS NOT NULL").select("part", "first_line", "first", "last_line", "last").collect())
    across = [(q.first, p.last) for p, q in zip(ends, ends[1:], strict=False) if p.last_line == q.first_line and p.last != q.first]
    return found.filter("part IS NULL").select("src", "dst").unionByName(spark.createDataFrame([(int(a), int(b)) for a, b in across], "src long, dst long"))


_FOLLOWERS = pa.schema([("src", pa.int64()), ("dst", pa.int64()), ("part", pa.int64()), ("first_line", pa.binary()), ("first", pa.int64()), ("last_line", pa.binary()), ("last", pa.int64())])


def _followers(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
    """Of a range of sorted rows (line, doc_id) the arcs between documents that follow each other with the same line, and (part)
    a row with its first and its last, since the next range may go on with its line."""
    first = last = None
    for batch in batches:
        if not batch.num_rows:
            continue
        line, doc = batch.column("line"), batch.column("doc_id")
        begun = (line[0].as_py(), doc[0].as_py())
        goes_on = pc.and_(pc.equal(line.slice(1), line.slice(0, len(line) - 1)), pc.not_equal(doc.slice(1), doc.slice(0, len(doc) - 1)))
        src, dst = doc.slice(1).filter(goes_on), doc.slice(0, len(doc) - 1).filter(goes_on)
        if last is not None and last[0] == begun[0] and last[1] != begun[1]:
            src, dst = pa.concat_arrays([src, pa.array([begun[1]], pa.int64())]), pa.concat_arrays([dst, pa.array([last[1]], pa.int64())])
        first, last = first or begun, (line[len(line) - 1].as_py(), doc[len(doc) - 1].as_py())
        yield pa.RecordBatch.from_arrays([src, dst, *(pa.nulls(len(src), f.type) for f in list(_FOLLOWERS)[2:])], schema=_FOLLOWERS)
    if first is not None:
        yield pa.RecordBatch.from_pylist([{"part": TaskContext.get().partitionId(), "first_line": first[0], "first": first[1], "last_line": last[0], "last": last[1]}], schema=_FOLLOWERS)


def succession(spark: SparkSession, sf: str) -> DataFrame:
    """From an event to the next of its user, and of its type, on the same day."""
    rows = table(spark, sf, "events", "event_id", "user_id", "event_type", "ts").withColumn("day", F.to_date("ts"))
    return _succession(rows, ["user_id", "day"], ["ts", "event_id"], "event_id").unionByName(_succession(rows, ["event_type", "day"], ["ts", "event_id"], "event_id"))


def transitions(spark: SparkSession, sf: str) -> DataFrame:
    """From state to state of a user; a state is the type of an event."""
    rows = table(spark, sf, "events", "event_id", "user_id", "event_type", "ts").withColumn("state", F.col("user_id") * 10 + F.ascii("event_type") % 10)
    return _succession(rows, ["user_id"], ["ts", "event_id"], "state")


#: Vectors of a block of nearest(), and the fineness of components.
BLOCK, FINE = 2048, 1 << 20


def _similar(k: int):
    """Of two blocks of vectors each one's k most similar in the other."""

    def run(a: pd.DataFrame, b: pd.DataFrame) -> pd.DataFrame:
        if a.empty or b.empty:
            return pd.DataFrame({"src": [], "dst": [], "c": []}).astype({"src": "int64", "dst": "int64"})
        p, q = np.stack(a["v"].to_numpy()), np.stack(b["v"].to_numpy())
        top = max(abs(int(x.min())) for x in (p, q)) + max(abs(int(x.max())) for x in (p, q))
        # Whole numbers whose sums fit a double's 53 bits are exact there in any order; larger ones are multiplied as they are.
        kind = np.float64 if top * top * max(1, p.shape[1]) < 1 << 53 else object
        dots, norms = p.astype(kind) @ q.T.astype(kind), (q.astype(kind) ** 2).sum(axis=1)
        c = dots.astype(np.float64) / np.sqrt(norms.astype(np.float64))
        src, dst = a["src"].to_numpy(), b["src"].to_numpy()
        c[src[:, None] == dst[None, :]] = -np.inf
        least = np.partition(c, -k, axis=1)[:, -k] if c.shape[1] > k else np.full(len(src), -np.inf)
        i, j = np.nonzero((c >= least[:, None]) & (c > -np.inf))
        by = np.lexsort((dst[j], -c[i, j], i))
        i, j = i[by], j[by]
        few = np.arange(len(i)) - np.searchsorted(i, i) < k
        i, j = i[few], j[few]
        return pd.DataFrame({"src": src[i], "dst": dst[j], "c": c[i, j]})

    return run


def nearest(spark: SparkSession, sf: str, k: int = 3) -> DataFrame:
    """From a vector to the k most similar by cosine. All pairs are compared, block by block."""
    # Components as whole numbers, whose sums are exact in any order: the same neighbours whoever computes them.
    v = durable(table(spark, sf, "embeddings", "vec_id", "embedding").select(F.col("vec_id").cast("long").alias("vec_id"), F.transform("embedding", lambda x: F.floor(x.cast("double") * FINE)).alias("v")))
    usable = F.coalesce(F.exists("v", lambda x: x != 0) & F.forall("v", lambda x: x.isNotNull()) & F.col("vec_id").isNotNull(), F.lit(False))
    n, plain, least, most = v.agg(F.count(F.lit(1)), F.coalesce(F.sum(usable.cast("int")), F.lit(0)), F.min(F.size("v")), F.max(F.size("v"))).first()
    if n == plain and least == most:
        blocks = max(1, -(-n // BLOCK))
        rows = v.select(F.col("vec_id").alias("src"), "v", F.pmod(F.xxhash64("vec_id"), F.lit(blocks)).cast("int").alias("own"), F.explode(F.sequence(F.lit(0), F.lit(blocks - 1))).alias("other"))
        a, b = rows.withColumnsRenamed({"own": "x", "other": "y"}), rows.withColumnsRenamed({"own": "y", "other": "x"})
        pairs = a.groupBy("x", "y").cogroup(b.groupBy("x", "y")).applyInPandas(_similar(k), "src long, dst long, c double")
    else:  # vectors that are null, zero or of different lengths: as SQL says
        dot = lambda a, b: F.aggregate(F.zip_with(a, b, lambda x, y: x * y), F.lit(0).cast("long"), lambda s, x: s + x).cast("double")
        a, b = v.select(F.col("vec_id").alias("src"), F.col("v").alias("p")), v.select(F.col("vec_id").alias("dst"), F.col("v").alias("q"), F.sqrt(dot("v", "v")).alias("n"))
        pairs = a.join(b, F.col("src") != F.col("dst")).select("src", "dst", (dot("p", "q") / F.col("n")).alias("c"))
    rank = F.row_number().over(Window.partitionBy("src").orderBy(F.col("c").desc(), "dst"))
    return pairs.withColumn("r", rank).filter(F.col("r") <= k).select("src", "dst")


def turns(spark: SparkSession, sf: str) -> DataFrame:
    """From a turn of a conversation to the next."""
    t = table(spark, sf, "conversations", "conv_id", "turn").select((F.col("conv_id").cast("long") * 1000 + F.col("turn")).alias("id"), "conv_id", "turn").distinct()
    nxt = t.select((F.col("id") - 1).alias("src"), F.col("id").alias("dst"), "turn").filter("turn > 0")
    return nxt.join(t.select(F.col("id").alias("src")), "src", "left_semi").select("src", "dst")


def skewed_arcs(spark: SparkSession, sf: str) -> DataFrame:
    """Two arcs for each part of which there are lines, dealt by hashes of its key to 2^s vertices, where the parts number 3 to 6
    times as many."""
    parts = table(spark, sf, "part", "p_partkey").count()
    key = F.col("l_partkey").cast("long") * 2
    ids = table(spark, sf, "lineitem", "l_partkey").filter("l_partkey IS NOT NULL").distinct().select(F.explode(F.array(key, key + 1)).alias("id"))
    return skewed_of(ids, max(1, (max(1, parts) // 3).bit_length() - 1))


ARCS: dict[str, Callable[[SparkSession, str], DataFrame]] = {
    "handoff": handoff, "basket": basket, "basket_all": basket_all, "supply": supply, "supply_cycle": supply_cycle, "links": links, "copies": copies,
    "succession": succession, "transitions": transitions, "nearest": nearest, "turns": turns, "skewed": skewed_arcs,
}


def load(spark: SparkSession, sf: str, name: str, once: bool = False) -> DirectedGraph:
    declared = None
    if name == "turns":
        declared = table(spark, sf, "conversations", "conv_id", "turn").select((F.col("conv_id").cast("long") * 1000 + F.col("turn")).alias("id"))
    if name == "succession":
        declared = table(spark, sf, "events", "event_id")
    arcs, distinct = _links(spark, sf) if name == "links" else (ARCS[name](spark, sf), False)
    return from_edges(arcs, vertices=declared, once=once, distinct=distinct)


_LEAD = "SELECT DISTINCT {n} AS src, d AS dst FROM (SELECT *, lead({n}) OVER (PARTITION BY {p} ORDER BY {o}) AS d FROM {t}) WHERE d IS NOT NULL AND d <> {n}"

#: Arcs in SQL.
SQL: dict[str, str] = {
    "handoff": _LEAD.format(n="o_custkey", p="l_partkey", o="o_orderdate, o_orderkey, l_linenumber, l_suppkey", t="(SELECT * FROM lineitem JOIN orders ON l_orderkey = o_orderkey)"),
    "basket": _LEAD.format(n="l_partkey", p="l_orderkey", o="l_linenumber, l_partkey, l_suppkey, l_returnflag", t="lineitem") + " AND l_returnflag = 'R' AND l_partkey % 3 = 0",
    "basket_all": _LEAD.format(n="l_partkey", p="l_orderkey", o="l_linenumber, l_partkey, l_suppkey, l_returnflag", t="lineitem"),
    "supply": """SELECT n_regionkey * 8::BIGINT + 1 AS src, n_nationkey * 8::BIGINT + 2 AS dst FROM nation UNION SELECT c_nationkey * 8::BIGINT + 2, c_custkey * 8 + 3 FROM customer
        UNION SELECT o_custkey * 8 + 3, o_orderkey * 8 + 4 FROM orders UNION SELECT l_orderkey * 8 + 4, l_partkey * 8 + 5 FROM lineitem UNION SELECT l_partkey * 8 + 5, l_suppkey * 8 + 6 FROM lineitem""",
    "links": """SELECT DISTINCT src, dst FROM (SELECT page_id AS src, lower(unnest(regexp_extract_all(html, 'href="/([^"]*)"', 1))) AS word FROM pages)
        JOIN (SELECT page_id AS dst, lower(regexp_extract(html, '<h1>([^ <]*)', 1)) AS word FROM pages) USING (word) WHERE word <> '' AND src <> dst""",
    "copies": """SELECT DISTINCT src, dst FROM (SELECT doc_id AS src, lag(doc_id) OVER (PARTITION BY line ORDER BY doc_id) AS dst
        FROM (SELECT DISTINCT doc_id, line FROM (SELECT doc_id, unnest(string_split(text, chr(10))) AS line FROM documents) WHERE length(line) >= 20)) WHERE dst IS NOT NULL""",
    "succession": _LEAD.format(n="event_id", p="user_id, CAST(ts AS DATE)", o="ts, event_id", t="events") + " UNION " + _LEAD.format(n="event_id", p="event_type, CAST(ts AS DATE)", o="ts, event_id", t="events"),
    "transitions": _LEAD.format(n="state", p="user_id", o="ts, event_id", t="(SELECT *, user_id * 10 + ascii(event_type) % 10 AS state FROM events)"),
    "turns": "SELECT a.id AS src, b.id AS dst FROM (SELECT DISTINCT conv_id * 1000 + turn AS id FROM conversations) a JOIN (SELECT DISTINCT conv_id * 1000 + turn AS id, turn FROM conversations) b ON b.id = a.id + 1 AND b.turn > 0",
}
SQL["nearest"] = f"""SELECT src, dst FROM (SELECT a.vec_id AS src, b.vec_id AS dst, row_number() OVER (PARTITION BY a.vec_id ORDER BY CAST(list_sum([a.v[i] * b.v[i] FOR i IN range(1, len(a.v) + 1)]) AS DOUBLE) / b.n DESC, b.vec_id) AS r
    FROM (SELECT vec_id, [CAST(floor(CAST(x AS DOUBLE) * {FINE}) AS BIGINT) FOR x IN embedding] AS v FROM embeddings) a
    JOIN (SELECT vec_id, v, sqrt(CAST(list_sum([x * x FOR x IN v]) AS DOUBLE)) AS n FROM (SELECT vec_id, [CAST(floor(CAST(x AS DOUBLE) * {FINE}) AS BIGINT) FOR x IN embedding] AS v FROM embeddings)) b ON a.vec_id <> b.vec_id) WHERE r <= 3"""
SQL["skewed"] = skewed_sql("greatest(1, length(bin(greatest(1, (SELECT count(*) FROM part)) // 3)) - 1)", "SELECT DISTINCT l_partkey * 2::BIGINT + k AS id FROM lineitem, (VALUES (0), (1)) two(k) WHERE l_partkey IS NOT NULL")
SQL["supply_cycle"] = SQL["supply"] + " UNION SELECT s_suppkey * 8 + 6, s_nationkey * 8::BIGINT + 2 FROM supplier"
_DECLARED = {"turns": "SELECT conv_id * 1000 + turn AS id FROM conversations", "succession": "SELECT event_id AS id FROM events"}


def vertices_sql(name: str) -> str:
    more = f" UNION {_DECLARED[name]}" if name in _DECLARED else ""
    return f"SELECT src AS id FROM arc UNION SELECT dst FROM arc{more}"
