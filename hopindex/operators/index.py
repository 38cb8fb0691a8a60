"""The packed index (id, l_in, l_out), queries on it, checks, and its place on disk."""

from __future__ import annotations

import json

from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F

from hopindex.operators.labels import LabelResult
from hopindex.session import RunOptions, counted, durable

#: Files of an index, by hash of the id.
PARTS = 16


def pack(result: LabelResult, to: str = "id") -> DataFrame:
    """One row a vertex with sorted labels, in ids or (to="rank") in ranks; vertices without labels have empty ones."""
    rows = result.to_ids() if to == "id" else result.entries
    vertices = result.ranks.select(F.col("id" if to == "id" else "rank").alias("id"))
    label = lambda d: F.array_sort(F.collect_list(F.when(F.col("dir") == d, F.col("hub"))))
    packed = rows.groupBy(F.col("owner").alias("id")).agg(label("I").alias("l_in"), label("O").alias("l_out"))
    return vertices.join(packed, "id", "left").select("id", *(F.coalesce(c, F.array().cast("array<bigint>")).alias(c) for c in ("l_in", "l_out")))


def from_closure(pairs: DataFrame) -> DataFrame:
    """The index of all pairs (a, b): every vertex holds all it is reached by. The upper bound of sizes."""
    held = pairs.groupBy(F.col("b").alias("id")).agg(F.array_sort(F.collect_list("a")).alias("l_in"))
    return held.select("id", "l_in", F.array("id").alias("l_out"))


def _joined(idx: DataFrame, pairs: DataFrame, opts: RunOptions) -> DataFrame:
    few = idx.limit(opts.broadcast_rows + 1).count() <= opts.broadcast_rows
    side = F.broadcast(idx) if few else idx
    with_s = pairs.join(side.select(F.col("id").alias("s"), F.col("l_out")), "s", "left")
    return with_s.join(side.select(F.col("id").alias("t"), F.col("l_in")), "t", "left")


def query(idx: DataFrame, pairs: DataFrame, opts: RunOptions = RunOptions()) -> DataFrame:
    """(qid, s, t, reachable, known) for pairs (qid, s, t). Unknown ids reach nothing, not even themselves; known
    says whether both are vertices. Each label is sorted and small; the graph isn't touched."""
    both = _joined(idx, pairs.select("qid", "s", "t"), opts)
    return both.select("qid", "s", "t", F.coalesce(F.arrays_overlap("l_out", "l_in"), F.lit(False)).alias("reachable"), (F.col("l_out").isNotNull() & F.col("l_in").isNotNull()).alias("known"))


def query_entries(entries: DataFrame, pairs: DataFrame) -> DataFrame:
    """The same from entries (dir, owner, hub) in ids, by joins on hubs: nothing is packed."""
    out = entries.filter("dir = 'O'").select(F.col("owner").alias("s"), "hub")
    into = entries.filter("dir = 'I'").select(F.col("owner").alias("t"), "hub")
    met = pairs.select("qid", "s", "t").join(out, "s").join(into, ["t", "hub"], "left_semi").select("qid").distinct()
    return pairs.select("qid", "s", "t").join(met.withColumn("reachable", F.lit(True)), "qid", "left").withColumn("reachable", F.coalesce("reachable", F.lit(False)))


def witness(idx: DataFrame, pairs: DataFrame, opts: RunOptions = RunOptions()) -> DataFrame:
    """(qid, s, t, hub): the first hub that both labels share; in ranks that is the most important. Null if there is none."""
    both = _joined(idx, pairs.select("qid", "s", "t"), opts)
    return both.select("qid", "s", "t", F.array_min(F.array_intersect("l_out", "l_in")).alias("hub"))


def verify_cover(idx: DataFrame, closure: DataFrame, pairs: DataFrame) -> DataFrame:
    """(false_positives, false_negatives) of the index on pairs (qid, s, t), against closure (a, b)."""
    truth = closure.select(F.col("a").alias("s"), F.col("b").alias("t"), F.lit(True).alias("truth"))
    answers = query(idx, pairs).join(truth, ["s", "t"], "left").withColumn("truth", F.coalesce("truth", F.lit(False)))
    count = lambda c: F.coalesce(F.sum(F.when(c, 1).otherwise(0)), F.lit(0)).cast("long")
    return answers.agg(count(F.col("reachable") & ~F.col("truth")).alias("false_positives"), count(~F.col("reachable") & F.col("truth")).alias("false_negatives"))


def verify_closure(idx: DataFrame, closure: DataFrame, pairs: DataFrame, opts: RunOptions = RunOptions()) -> DataFrame:
    """verify_cover() on all pairs of the closure (a, b) and on pairs (qid, s, t): those of the closure are true, so only the
    others are looked up in it."""
    truth = closure.select(F.col("a").alias("s"), F.col("b").alias("t"))
    asked, n = counted(pairs.select("s", "t").distinct())
    few = F.broadcast if n <= opts.broadcast_rows else lambda df: df
    met = durable(truth.join(few(asked), ["s", "t"], "left_semi"))
    others = asked.join(few(met), ["s", "t"], "left_anti").withColumn("truth", F.lit(False))
    rows = truth.withColumn("truth", F.lit(True)).unionByName(others).withColumn("qid", F.lit(-1).cast("long"))
    both = _joined(idx, rows, opts).withColumn("reachable", F.coalesce(F.arrays_overlap("l_out", "l_in"), F.lit(False)))
    count = lambda c: F.coalesce(F.sum(F.when(c, 1).otherwise(0)), F.lit(0)).cast("long")
    return both.agg(count(F.col("reachable") & ~F.col("truth")).alias("false_positives"), count(~F.col("reachable") & F.col("truth")).alias("false_negatives"))


def diff(a: DataFrame, b: DataFrame) -> DataFrame:
    """Entries that only one of two results has, with the side that has them: no rows for equal indexes."""
    cols = ["dir", "owner", "hub"]
    left, right = a.select(*cols), b.select(*cols)
    return left.exceptAll(right).withColumn("side", F.lit("left")).unionByName(right.exceptAll(left).withColumn("side", F.lit("right")))


def save(idx: DataFrame, path: str, manifest: dict, parts: int = PARTS) -> None:
    """Files by hash of the id, sorted by it, and a manifest (method, b, k, order) beside them."""
    part = F.pmod(F.xxhash64("id"), F.lit(parts)).cast("int")
    idx.withColumn("part", part).repartition("part").sortWithinPartitions("part", "id").write.mode("overwrite").partitionBy("part").parquet(f"{path}/index")
    idx.sparkSession.createDataFrame([(json.dumps(manifest | {"parts": parts}, sort_keys=True),)], "value string").coalesce(1).write.mode("overwrite").text(f"{path}/manifest")


def load(spark: SparkSession, path: str) -> tuple[DataFrame, dict]:
    manifest = json.loads(spark.read.text(f"{path}/manifest").first()[0])
    return spark.read.parquet(f"{path}/index").select("id", "l_in", "l_out"), manifest


def look_up(spark: SparkSession, path: str, ids: list[int]) -> DataFrame:
    """Rows of some ids; only their files are read."""
    _, manifest = load(spark, path)
    parts = spark.createDataFrame([(i,) for i in ids], "id long").select(F.pmod(F.xxhash64("id"), F.lit(manifest["parts"])).cast("int").alias("p"))
    wanted = sorted({r["p"] for r in parts.collect()})
    return spark.read.parquet(f"{path}/index").filter(F.col("part").isin(wanted) & F.col("id").isin(ids)).select("id", "l_in", "l_out")


def to_local(idx: DataFrame, max_bytes: int = 256_000_000) -> dict[int, tuple[list[int], list[int]]]:
    """The index as a dictionary on the driver, refused beyond max_bytes of labels."""
    size = idx.agg(F.sum(8 * (1 + F.size("l_in") + F.size("l_out")))).first()[0] or 0
    if size > max_bytes:
        raise ValueError(f"the index has {size} bytes, more than {max_bytes}; query it where it is")
    return {r["id"]: (r["l_in"], r["l_out"]) for r in idx.toLocalIterator()}


def local_query(held: dict[int, tuple[list[int], list[int]]], s: int, t: int) -> bool:
    """A merge of two sorted labels."""
    if s not in held or t not in held:
        return False
    a, b = held[s][1], held[t][0]
    i = j = 0
    while i < len(a) and j < len(b):
        if a[i] == b[j]:
            return True
        if a[i] < b[j]:
            i += 1
        else:
            j += 1
    return False
