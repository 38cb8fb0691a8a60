"""Functions for SQL: queries on labels, merges of labels, batch ranges and neighbours."""

from __future__ import annotations

from collections.abc import Iterator

import pandas as pd
from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F
from pyspark.sql import types as T
from pyspark.sql.datasource import DataSource, DataSourceReader, InputPartition

from hopindex.operators.batches import sequence


def register(spark: SparkSession) -> None:
    """reaches(l_out, l_in) and via(l_out, l_in) as SQL functions that the optimizer inlines; merged_overlap, label_union,
    batch_ranges(n, b, k) and neighbours(id, ids) as Python ones."""
    spark.sql("CREATE OR REPLACE TEMPORARY FUNCTION reaches(l_out ARRAY<BIGINT>, l_in ARRAY<BIGINT>) RETURNS BOOLEAN RETURN coalesce(arrays_overlap(l_out, l_in), false)")
    spark.sql("CREATE OR REPLACE TEMPORARY FUNCTION via(l_out ARRAY<BIGINT>, l_in ARRAY<BIGINT>) RETURNS BIGINT RETURN array_min(array_intersect(l_out, l_in))")
    spark.udf.register("merged_overlap", merged_overlap())
    spark.udf.register("label_union", label_union())
    spark.udtf.register("batch_ranges", batch_ranges())
    spark.udtf.register("neighbours", neighbours())


def _meet(a, b) -> bool:
    i = j = 0
    while i < len(a) and j < len(b):
        if a[i] == b[j]:
            return True
        if a[i] < b[j]:
            i += 1
        else:
            j += 1
    return False


def merged_overlap():
    """The query test by a merge of sorted labels that stops at the first shared hub, batch by batch through Arrow."""

    def overlap(l_out: pd.Series, l_in: pd.Series) -> pd.Series:
        return pd.Series([a is not None and b is not None and _meet(a, b) for a, b in zip(l_out, l_in, strict=True)])

    return F.pandas_udf(overlap, T.BooleanType())


def label_union():
    """An aggregate: the sorted union of labels."""

    def union(labels):
        return sorted({int(h) for label in labels if label is not None for h in label})

    return F.pandas_udf(union, T.ArrayType(T.LongType()), F.PandasUDFType.GROUPED_AGG)


def batch_ranges():
    class BatchRanges:
        def eval(self, n: int, b: float, k: float) -> Iterator[tuple[int, int, int]]:
            for x in sequence(int(n), float(b), float(k)):
                yield x.no, x.low, x.high

    return F.udtf(BatchRanges, returnType="batch_no bigint, low bigint, high bigint")


def neighbours():
    class Neighbours:
        """(id, neighbor) of a vertex and the array of its neighbours; none for a null array."""

        def eval(self, id: int, ids: list[int]) -> Iterator[tuple[int, int]]:
            for x in ids or ():
                yield id, x

    return F.udtf(Neighbours, returnType="id bigint, neighbor bigint")


class SkewedEdges(DataSource):
    """spark.read.format("skewed_edges").option("scale", 10).option("degree", 8): a generated graph, part by part."""

    @classmethod
    def name(cls) -> str:
        return "skewed_edges"

    def schema(self) -> str:
        return "src bigint, dst bigint"

    def reader(self, schema) -> DataSourceReader:
        return _SkewedReader(self.options)


class _SkewedReader(DataSourceReader):
    def __init__(self, options):
        self.scale, self.degree, self.parts = (int(options.get(k, d)) for k, d in (("scale", 8), ("degree", 8), ("parts", 4)))

    def partitions(self):
        return [InputPartition(k) for k in range(self.parts)]

    def read(self, partition):
        import numpy as np

        total = self.degree << self.scale
        rows = np.arange(partition.value, total, self.parts)
        rng = np.random.default_rng([42, partition.value])
        src = dst = np.zeros(len(rows), np.int64)
        for _ in range(self.scale):
            u = rng.random(len(rows))
            src = src * 2 + (u >= 0.76)
            dst = dst * 2 + (((u >= 0.57) & (u < 0.76)) | (u >= 0.95))
        for s, d in zip(src.tolist(), dst.tolist(), strict=True):
            yield s, d


def reaches_in_sql(idx: DataFrame, pairs: DataFrame) -> DataFrame:
    """(qid, s, t, reachable, via) by a SQL statement with these functions."""
    spark = idx.sparkSession
    register(spark)
    idx.createOrReplaceTempView("hop_index")
    pairs.createOrReplaceTempView("hop_pairs")
    return spark.sql("SELECT qid, s, t, reaches(a.l_out, b.l_in) AS reachable, via(a.l_out, b.l_in) AS via FROM hop_pairs LEFT JOIN hop_index a ON a.id = s LEFT JOIN hop_index b ON b.id = t")
