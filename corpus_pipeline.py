"""The corpus pipeline: stages that filter, mask and mix `documents`, each written and read again before the next."""

from __future__ import annotations

from pyspark.sql import DataFrame, SparkSession, Window
from pyspark.sql import functions as F

from hopindex.llm import decontaminate, language_id, mixing, near_dedup, pii
from hopindex.llm.common import DOCUMENT_COLUMNS, durable, shared_path, small_batches, table
from hopindex.session import ship

#: How near a document must be to some language: rankings that share next to nothing with any are noise.
LEAST_SCORE = 0.15


def language_stage(spark: SparkSession, docs: DataFrame, sf_dir: str) -> DataFrame:
    """Documents without a letter, or far from every language's profile, go; profiles come from all labelled documents.

    Where no document has a language nothing can be judged but letters, and only that is. A null or empty text has no
    letter and goes; null ids, sources and languages stay as they are, and each repeated row is judged for itself. An empty
    table gives an empty one, and columns beside those of documents are dropped, as in all stages.
    """
    docs = docs.select(*DOCUMENT_COLUMNS)
    small_batches(ship(spark))
    profiles = language_id.learn(docs)
    if not profiles:
        return docs.filter(F.coalesce(F.col("text"), F.lit("")).rlike(r"\p{L}"))
    judged = language_id.predict(docs, profiles)
    return judged.filter((F.col("lang_pred") != language_id.UNKNOWN) & (F.col("score") >= LEAST_SCORE)).select(*DOCUMENT_COLUMNS)


def dedup_stage(spark: SparkSession, docs: DataFrame, sf_dir: str) -> DataFrame:
    """One document of each group of near-duplicates stays: shingles of five words, similarity of 0.8 or more.

    Of a group the row of the smallest id stays, one with an id before one without. Null and empty texts are in no group and
    stay, repeated or not; of other repeated rows one stays.
    """
    small_batches(ship(spark))
    return near_dedup.keep_one(docs.select(*DOCUMENT_COLUMNS)).select(*DOCUMENT_COLUMNS)


def decontamination_stage(spark: SparkSession, docs: DataFrame, sf_dir: str) -> DataFrame:
    """Documents of which at least a twentieth of the words lies in benchmark windows go.

    Null and empty texts have no words and stay; each repeated row is judged for itself. Without items, or with null ones only,
    all documents stay.
    """
    small_batches(ship(spark))
    found = decontaminate.contamination(docs.select(*DOCUMENT_COLUMNS), table(spark, sf_dir, "benchmark"))
    return found.filter(~decontaminate.contaminated()).select(*DOCUMENT_COLUMNS)


def pii_stage(spark: SparkSession, docs: DataFrame, sf_dir: str) -> DataFrame:
    """Spans of personal data are masked by their kind, and n_chars follows; all documents stay.

    A null text stays null, and where nothing is masked n_chars stays too, null or not. Repeated rows are masked alike.
    """
    masked = pii.mask(pii.spans(docs.select(*DOCUMENT_COLUMNS)))
    return masked.withColumn("n_chars", F.when(F.size("spans") > 0, F.length("text").cast("long")).otherwise(F.col("n_chars"))).select(*DOCUMENT_COLUMNS)


def mixing_stage(spark: SparkSession, docs: DataFrame, sf_dir: str) -> DataFrame:
    """The mix: documents that are taken, with `copies`, how often; sources come near their target shares.

    Of rows that agree in doc_id, source and number of words, each gets its own number of copies.
    """
    sized = mixing.sizes(docs.select(*DOCUMENT_COLUMNS))
    taken = mixing.copies(sized).filter("taken > 0")
    taken = taken.select(F.col("doc_id").alias("d"), F.col("source").alias("s"), F.col("size").alias("z"), F.col("copy").alias("c"), F.expr("taken div size").alias("copies"))
    keys = ("doc_id", "source", "size")
    # Rows that share their key are numbered; the many that don't need no numbering, so no window sees them.
    many = durable(sized.groupBy(*keys).count().filter("count > 1").select(F.col("doc_id").alias("kd"), F.col("source").alias("ks"), F.col("size").alias("kz")))
    same = F.col("doc_id").eqNullSafe(F.col("kd")) & F.col("source").eqNullSafe(F.col("ks")) & (F.col("size") == F.col("kz"))
    if many.isEmpty():
        numbered = sized.withColumn("copy", F.lit(0).cast("long"))
    else:
        first = sized.join(many, same, "left_anti").withColumn("copy", F.lit(0).cast("long"))
        order = Window.partitionBy(*keys).orderBy(F.xxhash64("text", "lang", "n_chars"))
        numbered = first.unionByName(sized.join(many, same, "left_semi").withColumn("copy", (F.row_number().over(order) - 1).cast("long")))
    own = F.col("doc_id").eqNullSafe(F.col("d")) & F.col("source").eqNullSafe(F.col("s")) & (F.col("size") == F.col("z")) & (F.col("copy") == F.col("c"))
    return numbered.join(taken, own).select(*DOCUMENT_COLUMNS, "copies")


STAGES = [
    ("language ID", language_stage),
    ("MinHash near-dedup", dedup_stage),
    ("benchmark decontamination", decontamination_stage),
    ("PII", pii_stage),
    ("mixing sources to target weights", mixing_stage),
]

#: Rank-order profiles, weak supervision and pivotal rounding are beyond SQL; tests/llm holds brute-force versions.
ORACLE_SQL = None


def run(spark: SparkSession, sf_dir: str) -> DataFrame:
    docs = table(spark, sf_dir, "documents")
    for _, stage in STAGES:
        path = shared_path(spark, "stage")
        stage(spark, docs, sf_dir).write.parquet(path)
        docs = spark.read.parquet(path)
    return docs
