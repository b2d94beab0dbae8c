"""The training-data pipeline over ``documents``: good, single, clean of benchmarks and of
personal data, packed into sequences. Each stage's result is written and read again.
"""

from __future__ import annotations

from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F

from phraselens.llm.decontaminate import contamination
from phraselens.llm.packing import pack
from phraselens.llm.pii import find_personal_data
from phraselens.llm.quality_cascade import keep_good
from phraselens.llm.simhash_dedup import near_duplicate_groups
from phraselens.llm.workspace import Workspace, free_names, small


def good_documents(spark: SparkSession, docs: DataFrame, sf_dir: str) -> DataFrame:
    """Documents that no quality rule rejects. Null and empty texts go; ids are not looked at; rows
    that repeat each other stay or go together; an empty table gives none."""
    return keep_good(docs)


def single_documents(spark: SparkSession, docs: DataFrame, sf_dir: str) -> DataFrame:
    """Of each group of near duplicates (five words, similarity 0.8) the document with the least id.

    A text is what counts, not its id: rows that share an id, and rows without one, are known by id
    and text together, and a null id counts as the largest. Of rows that repeat an id and a text
    one stays; texts without words are one group; an empty table gives none.
    """
    key, many = free_names(docs, "key", "many")
    odd = docs.where("doc_id is not null").groupBy("doc_id").count().where("count > 1").select("doc_id", F.lit(True).alias(many))
    told = docs.join(small(odd, 500_000), "doc_id", "left").withColumn(many, F.col(many).isNotNull() | F.col("doc_id").isNull())
    told = told.withColumn(key, F.when(F.col(many), F.xxhash64("doc_id", "text")).otherwise(F.col("doc_id").cast("long")))
    groups = near_duplicate_groups(told, id_col=key).distinct().withColumnRenamed("doc_id", key)
    groups = Workspace(spark, "single").cut(groups, "groups")
    several = groups.where(F.col(key) != F.col("group_id"))
    several = several.unionByName(several.select(F.col("group_id").alias(key), "group_id").distinct())
    named = told.select(key, "doc_id").join(several, key).distinct()
    first = named.groupBy("group_id").agg(F.min(F.struct(F.col("doc_id").isNull(), "doc_id", key))[key].alias(key))
    gone = several.select(key).distinct().join(first, key, "left_anti")
    left = told.join(gone, key, "left_anti")
    repeated = left.where(many).dropDuplicates([key])
    return left.where(~F.col(many)).unionByName(repeated).select(*docs.columns)


def clean_documents(spark: SparkSession, docs: DataFrame, sf_dir: str) -> DataFrame:
    """Documents in which no ten-word window of a benchmark item occurs.

    Rows are judged by id and text together, so neither a null id nor one that several rows share
    passes one row's verdict on to another. Null and empty texts stay; rows that repeat each other
    stay or go together; an empty table gives none, and without items all stay.
    """
    found = contamination(docs, spark.read.parquet(f"{sf_dir}/benchmark.parquet"))
    d, k = free_names(docs, "id", "key")
    hit = small(found.where("n_hit > 0").select(F.col("doc_id").alias(d), F.col("text_key").alias(k)).distinct(), 500_000)
    return docs.join(hit, F.col("doc_id").eqNullSafe(F.col(d)) & (F.xxhash64("text") == F.col(k)), "left_anti")


def redacted_documents(spark: SparkSession, docs: DataFrame, sf_dir: str) -> DataFrame:
    """Documents with personal data replaced by its kind, and n_chars of the new text. Null texts
    stay null; ids are not looked at; rows that repeat each other get equal texts."""
    kept = tuple(c for c in docs.columns if c not in ("doc_id", "text"))
    found = find_personal_data(docs, keep=kept, redact=True)
    return found.withColumn("n_chars", F.length("text").cast(docs.schema["n_chars"].dataType)).select(*docs.columns)


def packed_documents(spark: SparkSession, docs: DataFrame, sf_dir: str) -> DataFrame:
    """Pieces of the documents, each with its place in a training sequence. Null and empty texts are
    one piece without a bin; rows that repeat each other are packed each on its own."""
    return pack(docs)


STAGES = [
    ("quality", good_documents),
    ("near_duplicates", single_documents),
    ("decontamination", clean_documents),
    ("personal_data", redacted_documents),
    ("packing", packed_documents),
]
#: SimHash groups and trained fields have no SQL form; the tests hold each stage to a plain version.
ORACLE_SQL = None


def run(spark: SparkSession, sf_dir: str) -> DataFrame:
    """Apply the stages to ``documents``, each reading what the one before it wrote."""
    work = Workspace(spark, "pipeline")
    docs = spark.read.parquet(f"{sf_dir}/documents.parquet")
    for at, (name, stage) in enumerate(STAGES):
        docs = stage(spark, docs, sf_dir)
        if at < len(STAGES) - 1:
            docs = work.cut(docs, name)
    return docs
