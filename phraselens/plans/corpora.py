"""Corpora on the given tables: which rows are documents, and what features they have."""

from __future__ import annotations

from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F

from phraselens.config import MiningConfig
from phraselens.functions.features import bucket_expression, facet_features
from phraselens.operators.index import PhraseIndex, shared_index
from phraselens.shared import balanced

#: Inner edges of the facet on the number of characters.
CHARS_EDGES = [500.0, 1500.0, 4000.0]


def table(spark: SparkSession, sf_dir: str, name: str) -> DataFrame:
    return spark.read.parquet(f"{sf_dir}/{name}.parquet")


def documents(spark: SparkSession, sf_dir: str) -> DataFrame:
    return balanced(table(spark, sf_dir, "documents").select("doc_id", "text"), "doc_id")


def document_facets(spark: SparkSession, sf_dir: str) -> DataFrame:
    """lang:, source:, chars: of documents, and quality:, toxic: where labels have them."""
    docs = table(spark, sf_dir, "documents").join(table(spark, sf_dir, "labels"), "doc_id", "left")
    return facet_features(docs, {"lang": "lang", "source": "source", "chars": bucket_expression("n_chars", CHARS_EDGES), "quality": "quality", "toxic": "toxic"})


def orders_corpus(spark: SparkSession, sf_dir: str) -> tuple[DataFrame, DataFrame]:
    """An order is a document: the names of its parts, a line each; its facets come from the star."""
    lines = table(spark, sf_dir, "lineitem").join(table(spark, sf_dir, "part"), F.expr("l_partkey = p_partkey"))
    text = F.array_join(F.transform(F.array_sort(F.collect_list(F.struct("l_linenumber", F.concat_ws("\n", "p_name", F.concat_ws(" ", "p_brand", "p_type")).alias("t")))), lambda x: x["t"]), "\n")
    docs = lines.groupBy(F.col("l_orderkey").alias("doc_id")).agg(text.alias("text"))
    orders = table(spark, sf_dir, "orders").join(table(spark, sf_dir, "customer"), F.expr("o_custkey = c_custkey")).join(table(spark, sf_dir, "nation"), F.expr("c_nationkey = n_nationkey"))
    facets = facet_features(orders, {"segment": "c_mktsegment", "priority": "o_orderpriority", "nation": "n_name", "year": "year(o_orderdate)", "status": "o_orderstatus"}, "o_orderkey")
    return docs, facets


def sessions_corpus(spark: SparkSession, sf_dir: str, gap_minutes: int = 30) -> tuple[DataFrame, DataFrame]:
    """A session of one user's events, ended by a gap, is a document of event types."""
    from pyspark.sql import Window as W

    ev = table(spark, sf_dir, "events").withColumn("at", F.col("ts").cast("timestamp"))
    by = W.partitionBy("user_id").orderBy("at", "event_id")
    fresh = F.coalesce((F.unix_timestamp("at") - F.unix_timestamp(F.lag("at").over(by)) > gap_minutes * 60).cast("int"), F.lit(1))
    numbered = ev.withColumn("fresh", fresh).withColumn("session", F.sum("fresh").over(by))
    kept = numbered.groupBy("user_id", "session").agg(F.array_join(F.transform(F.array_sort(F.collect_list(F.struct("at", "event_id", "event_type"))), lambda x: x["event_type"]), " ").alias("text"), F.min("at").alias("start"))
    docs = kept.select((F.col("user_id") * 100000 + F.col("session")).alias("doc_id"), "text", "start", "user_id")
    return docs.select("doc_id", "text"), facet_features(docs, {"hour": "hour(start)", "users": "user_id % 4"})


def strip_tags(column):
    """Text of a page by built-in expressions: scripts, styles and comments out, tags to blanks."""
    bare = F.regexp_replace(column, r"(?is)<(script|style)\b.*?</\1\s*>|<!--.*?-->", " ")
    bare = F.regexp_replace(bare, r"(?s)<[^>]*>", " ")
    for name, sign in (("&amp;", "&"), ("&lt;", "<"), ("&gt;", ">"), ("&quot;", '"'), ("&nbsp;", " ")):
        bare = F.replace(bare, F.lit(name), F.lit(sign))
    return F.trim(F.regexp_replace(bare, r"\s+", " "))


def pages_corpus(spark: SparkSession, sf_dir: str) -> tuple[DataFrame, DataFrame]:
    pages = table(spark, sf_dir, "pages")
    return pages.select(F.col("page_id").alias("doc_id"), strip_tags(F.col("html")).alias("text")), facet_features(pages, {"host": "regexp_extract(url, '://([^/]+)', 1)"}, "page_id")


def conversations_corpus(spark: SparkSession, sf_dir: str) -> tuple[DataFrame, DataFrame]:
    turns = table(spark, sf_dir, "conversations").withColumn("doc_id", F.col("conv_id") * 1000 + F.col("turn"))
    return turns.select("doc_id", "text"), facet_features(turns, {"role": "role"})


def documents_index(spark: SparkSession, sf_dir: str, cfg: MiningConfig = MiningConfig()) -> PhraseIndex:
    """The index over documents with words and facets as features."""
    def make():
        docs = documents(spark, sf_dir)
        return PhraseIndex(docs, cfg, facets=document_facets(spark, sf_dir))

    return shared_index(spark, ("documents", sf_dir, cfg), make)


def corpus_index(spark: SparkSession, sf_dir: str, name: str, corpus, cfg: MiningConfig = MiningConfig()) -> PhraseIndex:
    """The index over another corpus, given as a function that makes its documents and facets."""
    def make():
        docs, facets = corpus(spark, sf_dir)
        return PhraseIndex(docs, cfg, name=name, facets=facets)

    return shared_index(spark, (name, sf_dir, cfg), make)
