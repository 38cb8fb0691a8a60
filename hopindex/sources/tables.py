"""The given tables, and edge lists in common formats."""

from __future__ import annotations

from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F
from pyspark.sql import types as T

EDGE = T.StructType([T.StructField("src", T.LongType()), T.StructField("dst", T.LongType())])


def table(spark: SparkSession, sf_dir: str, name: str, *cols: str) -> DataFrame:
    """Some columns of a table; the scan reads no others."""
    df = spark.read.parquet(f"{sf_dir}/{name}.parquet")
    return df.select(*cols) if cols else df


def edge_list(spark: SparkSession, path: str, sep: str = "\t", comment: str = "#") -> DataFrame:
    """(src, dst) of a text file of pairs; lines that begin with `comment` go, and those that aren't two numbers, which
    rejected_lines() gives."""
    return _lines(spark, path, sep, comment).filter("bad IS NULL").select("src", "dst").dropna()


def rejected_lines(spark: SparkSession, path: str, sep: str = "\t", comment: str = "#") -> DataFrame:
    """(line): the lines that edge_list() leaves out; one that lacks a number is given by what it has."""
    rows = _lines(spark, path, sep, comment).filter("bad IS NOT NULL OR src IS NULL OR dst IS NULL")
    return rows.select(F.coalesce("bad", F.concat_ws(sep, "src", "dst")).alias("line"))


def _lines(spark: SparkSession, path: str, sep: str, comment: str) -> DataFrame:
    schema = T.StructType([*EDGE.fields, T.StructField("bad", T.StringType())])
    return spark.read.csv(path, schema=schema, sep=sep, comment=comment, mode="PERMISSIVE", columnNameOfCorruptRecord="bad", ignoreLeadingWhiteSpace=True, ignoreTrailingWhiteSpace=True)


def edges(spark: SparkSession, path: str, fmt: str) -> DataFrame:
    """(src, dst) of json, orc or parquet."""
    return spark.read.format(fmt).schema(EDGE).load(path).select("src", "dst").dropna()


def write_edges(df: DataFrame, path: str, fmt: str = "parquet", parts: int = 16) -> None:
    """Arcs laid out by hash of the source, so that a later expansion from some sources reads few files."""
    part = F.pmod(F.xxhash64("src"), F.lit(parts)).cast("int")
    out = df.select("src", "dst").withColumn("part", part).repartition("part")
    out.write.mode("overwrite").partitionBy("part").format(fmt).save(path)


#: A prime, and numbers below it, of the generator's hash.
_PRIME, _FACTOR, _STEP, _ADD = 2147483647, 48271, 104729, (12345, 67891)


def skewed(spark: SparkSession, scale: int, degree: int = 8, a: int = 57, b: int = 19, c: int = 19, seed: int = 42) -> DataFrame:
    """(src, dst) of a graph of 2**scale vertices and `degree` arcs each on average, before repeats go: each arc
    picks a quadrant of the matrix bit by bit, by hashes, with chances of a, b and c in a hundred. A few vertices have most
    of the arcs. The hash is arithmetic of whole numbers, so that SQL can say the same (skewed_sql)."""
    return skewed_of(spark.range(degree << scale), scale, a, b, c, seed)


def skewed_of(ids: DataFrame, scale: int, a: int = 57, b: int = 19, c: int = 19, seed: int = 42) -> DataFrame:
    """(src, dst): the same, with an arc for each of ids (id)."""
    src = dst = F.lit(0).cast("long")
    for bit in range(scale):
        u = (F.col("id") * _FACTOR + bit * _STEP + seed) % _PRIME
        for add in _ADD:
            u = (u * u + add) % _PRIME
        u = u % 100
        src = src + F.when(u >= a + b, 1 << bit).otherwise(0)
        dst = dst + F.when(((u >= a) & (u < a + b)) | (u >= a + b + c), 1 << bit).otherwise(0)
    return ids.select(src.alias("src"), dst.alias("dst")).filter("src <> dst").distinct()


def skewed_sql(scale: str, ids: str, a: int = 57, b: int = 19, c: int = 19, seed: int = 42) -> str:
    """The same; scale is an expression of SQL, ids a query that gives id."""
    u = f"(id * {_FACTOR} + bit * {_STEP} + {seed}) % {_PRIME}"
    for add in _ADD:
        u = f"(({u}) * ({u}) + {add}) % {_PRIME}" if add == _ADD[0] else f"(h * h + {add}) % {_PRIME}"
        if add == _ADD[0]:
            first = u
    return f"""SELECT DISTINCT src, dst FROM (SELECT id, CAST(sum(CASE WHEN u >= {a + b} THEN 1 << bit ELSE 0 END) AS BIGINT) AS src,
      CAST(sum(CASE WHEN (u >= {a} AND u < {a + b}) OR u >= {a + b + c} THEN 1 << bit ELSE 0 END) AS BIGINT) AS dst
      FROM (SELECT id, bit, ({u}) % 100 AS u FROM (SELECT id, bit, {first} AS h FROM (SELECT id, unnest(range(0, s)) AS bit FROM
        ({ids}), (SELECT CAST({scale} AS INTEGER) AS s)))) GROUP BY id) WHERE src <> dst"""
