"""Mixing sources to target weights by pivotal dependent rounding, in DataFrame functions only.

A document is to be copied target / size-of-its-source times on average. The whole part of that is
taken as it is; the fractions are rounded in pairs: words move from one document of a pair to the
other, in a direction drawn so that each keeps its expectation, until one of both is whole. Each
group of a bounded number of documents leaves one residual, and residuals meet in groups again, level
by level, until one of each source is left. The words of a source so differ from its target by less
than one document.
"""

from __future__ import annotations

from pyspark.sql import Column, DataFrame
from pyspark.sql import functions as F

from hopindex.llm.common import durable

#: Weights of the sources by code point, over and over; the words to take, and the most of a source, in sizes.
WEIGHTS = (5, 2, 1)
SHARE, MOST = 1.5, 2.0
#: Documents of a group on average; groups are hashed, so their sizes stay near this.
GROUP = 64
#: Documents of a source that wait for the last residual: a long one then meets enough others to get whole.
RESERVE = 512
WORD = "[^\\x20\\x09-\\x0D]+"


def sizes(docs: DataFrame, text: str = "text") -> DataFrame:
    """docs with `size`: its number of words; a null text has none."""
    return docs.withColumn("size", F.coalesce(F.regexp_count(F.col(text), F.lit(WORD)), F.lit(0)).cast("long"))


def _ranked(sources: DataFrame) -> DataFrame:
    """sources with `place`, from 0, by code point with null last.

    Parts by range and their row counts give each part its offset, so no task holds all sources.
    """
    parts = sources.repartitionByRange(F.col("source").isNull(), F.col("source")).sortWithinPartitions(F.col("source").isNull(), F.col("source"))
    parts = durable(parts.withColumn("row", F.monotonically_increasing_id()))
    part = F.shiftright("row", 33)
    counts = {r["part"]: r["n"] for r in parts.groupBy(part.alias("part")).agg(F.count(F.lit(1)).alias("n")).collect()}
    offsets, total = {}, 0
    for p in sorted(counts):
        offsets[p] = total
        total += counts[p]
    offset = F.element_at(F.create_map(*(F.lit(int(x)) for pair in offsets.items() for x in pair)), part.cast("int")) if offsets else F.lit(0)
    return parts.withColumn("place", offset + F.col("row").bitwiseAND(F.lit((1 << 33) - 1))).drop("row")


def targets(docs: DataFrame) -> DataFrame:
    """(source, source_size, source_rows, target) for docs with source and size.

    Shares go by weight; a source whose share passes its cap is set to the cap, and what is over is
    shared among the others, until none is above. Each round is one aggregation of the sources.
    """
    sources = docs.groupBy("source").agg(F.sum("size").alias("source_size"), F.count(F.lit(1)).alias("source_rows"))
    weight = F.element_at(F.array(*map(F.lit, WEIGHTS)), (F.col("place") % len(WEIGHTS) + 1).cast("int")).cast("double")
    sources = durable(_ranked(sources).withColumns({"weight": weight, "cap": MOST * F.col("source_size")}).drop("place"))
    total = (sources.agg(F.sum("source_size").alias("t")).first()["t"] or 0) * SHARE
    level, held = 0.0, -1
    while True:
        full = F.col("cap") <= F.col("weight") * level
        r = sources.agg(F.sum(F.when(full, F.col("cap")).otherwise(0.0)).alias("cap"), F.sum(F.when(full, 0.0).otherwise(F.col("weight"))).alias("weight"), F.count(F.when(full, 1)).alias("n")).first()
        if r["n"] == held or not r["weight"]:
            break
        held, level = r["n"], max(0.0, (total - r["cap"]) / r["weight"])
    return sources.select("source", "source_size", "source_rows", F.least("cap", F.col("weight") * level).alias("target"))


def _whole(p: Column) -> Column:
    return (p < 1e-9) | (p > 1 - 1e-9)


def _uniform(*parts: Column | str) -> Column:
    return F.pmod(F.xxhash64(*parts), F.lit(1 << 40)) / float(1 << 40)


def _fold(seed: int) -> Column:
    """All rows of a group met one after the other, long documents first: (decided rows, the one that is left).

    A long document takes many meetings to get whole, and what is left at the end should be short.
    """
    done = "struct<source:string,doc_id:bigint,size:bigint,copy:bigint,taken:bigint>"
    row = "struct<h:bigint,source:string,doc_id:bigint,size:bigint,copy:bigint,p:double>"

    def decided(x: Column, p: Column) -> Column:
        return F.struct(x["source"].alias("source"), x["doc_id"].alias("doc_id"), x["size"].alias("size"), x["copy"].alias("copy"), F.when(p > 0.5, 1).otherwise(0).cast("long").alias("taken"))

    def left(x: Column, p: Column) -> Column:
        return F.struct(x["h"].alias("h"), x["source"].alias("source"), x["doc_id"].alias("doc_id"), x["size"].alias("size"), x["copy"].alias("copy"), p.alias("p"))

    def meet(state: Column, x: Column) -> Column:
        y = state["rest"]
        s, t, p, q = y["size"].cast("double"), x["size"].cast("double"), y["p"], x["p"]
        # Words that can move to y until y is 1 or x is 0, and to x until x is 1 or y is 0.
        to_y, to_x = F.least(s * (1 - p), t * q), F.least(t * (1 - q), s * p)
        up = _uniform(F.lit(seed), y["h"], x["h"]) * (to_y + to_x) < to_x
        p2, q2 = F.when(up, p + to_y / s).otherwise(p - to_x / s), F.when(up, q - to_y / t).otherwise(q + to_x / t)
        moved = F.struct(p2.alias("p"), q2.alias("q"))

        def settle(m: Column) -> Column:
            y_done = _whole(m["p"])
            out = F.array_append(state["out"], F.when(y_done, decided(y, m["p"])).otherwise(decided(x, m["q"])).cast(done))
            return F.struct(out.alias("out"), F.when(y_done, left(x, m["q"])).otherwise(left(y, m["p"])).cast(row).alias("rest"))

        # An array of one element binds the drawn pair to a name.
        met = F.element_at(F.transform(F.array(moved), settle), 1)
        return F.when(y.isNull(), F.struct(state["out"].alias("out"), left(x, x["p"]).cast(row).alias("rest"))).otherwise(met)

    start = F.struct(F.array().cast(f"array<{done}>").alias("out"), F.lit(None).cast(row).alias("rest"))
    return F.aggregate("rows", start, meet)


def _met(rows: DataFrame, seed: int) -> DataFrame:
    """What each group (source, g) of rows has decided, and its residual."""
    own = F.struct((-F.col("size")).alias("less"), "h", "source", "doc_id", "size", "copy", "p")
    groups = rows.groupBy("source", "g").agg(F.array_sort(F.collect_list(own)).alias("rows"))
    return groups.select(_fold(seed).alias("r")).select("r.out", "r.rest")


def copies(docs: DataFrame, group: int = GROUP, seed: int = 1) -> DataFrame:
    """doc_id, source, size, source_size, target and taken (words) for each row of docs (doc_id, source, size).

    Each row is taken as often as target / source_size says, rounded down or up: at most twice. Rows of
    no words, and of sources without words, are never taken. Rows that agree in source, doc_id and size
    are one item with a count until the end, so hashing their id makes no hot group. Every draw is a hash
    of ids and the seed: reruns agree.
    """
    docs = docs.select(F.col("doc_id").cast("long").alias("doc_id"), F.col("source").cast("string").alias("source"), "size")
    goal = durable(targets(docs))
    items = durable(docs.groupBy("source", "doc_id", "size").agg(F.count(F.lit(1)).alias("n")))
    # Copies of an item are told apart by `copy`; each has the whole part and the fraction of its source.
    ratio = F.when(F.col("source_size") > 0, F.col("target") / F.col("source_size")).otherwise(0.0)
    known = goal.withColumn("ratio", F.round(ratio, 12)).withColumn("whole", F.floor("ratio")).withColumn("p", F.col("ratio") - F.col("whole"))
    rows = items.join(known.withColumnRenamed("source", "s"), F.col("source").eqNullSafe(F.col("s"))).drop("s")
    rows = rows.withColumn("copy", F.explode(F.sequence(F.lit(0).cast("long"), F.col("n") - 1))).drop("n")
    rows = durable(rows)
    h = F.xxhash64(F.lit(seed), "doc_id", "source", "size", "copy")
    fields = ("h", "source", "doc_id", "size", "copy", "p")
    waits = F.pmod(F.xxhash64(F.lit("reserve"), "h"), F.ceil(F.col("source_rows") / RESERVE)) == 0
    fractions = rows.filter((F.col("p") > 0) & (F.col("size") > 0)).withColumn("h", h)
    reserve, open_rows = fractions.filter(waits).select(*fields), fractions.filter(~waits).select(*fields)
    most = open_rows.groupBy("source").count().agg(F.max("count").alias("n")).first()["n"] or 0
    decided: list[DataFrame] = []
    level = 0
    while most > 1:
        groups = -(-most // group)
        by = F.pmod(F.xxhash64(F.lit(level), "h"), F.lit(groups))
        met = durable(_met(open_rows.withColumn("g", by), seed + level))
        decided.append(met.select(F.explode("out").alias("o")).select("o.*"))
        open_rows = met.select("rest.*")
        most = open_rows.groupBy("source").count().agg(F.max("count").alias("n")).first()["n"] or 0
        level += 1
    met = durable(_met(open_rows.unionByName(reserve).withColumn("g", F.lit(0)), seed - 1))
    decided.append(met.select(F.explode("out").alias("o")).select("o.*"))
    open_rows = met.select("rest.*")
    last = open_rows.select("source", "doc_id", "size", "copy", F.when(_uniform(F.lit(seed), F.lit("last"), "h") < F.col("p"), 1).otherwise(0).cast("long").alias("taken"))
    for d in decided:
        last = last.unionByName(d)
    more = last.filter("taken = 1").select(F.col("source").alias("s"), F.col("doc_id").alias("d"), F.col("size").alias("z"), F.col("copy").alias("c"), F.lit(1).cast("long").alias("more"))
    both = F.col("source").eqNullSafe(F.col("s")) & F.col("doc_id").eqNullSafe(F.col("d")) & (F.col("size") == F.col("z")) & (F.col("copy") == F.col("c"))
    out = rows.join(more, both, "left")
    taken = F.col("size") * (F.col("whole") + F.coalesce(F.col("more"), F.lit(0).cast("long")))
    return out.select("doc_id", "source", "size", "source_size", "target", "copy", taken.alias("taken"))
