"""Queries, the sub-collections they select, and exact answers."""

from __future__ import annotations

from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import Window as W
from pyspark.sql import functions as F

from phraselens.config import DEFAULT_K
from phraselens.functions.scoring import ranked
from phraselens.operators.slices import Postings, counted, overlaps
from phraselens.shared import broadcast_if_small, per_document

QUERY = "query_id long, features array<string>, op string"


def query_frame(spark: SparkSession, queries: list[tuple[int, list[str], str]]) -> DataFrame:
    return spark.createDataFrame(queries, QUERY)


def explode_queries(queries: DataFrame) -> DataFrame:
    """(query_id, op, r, pos, feature): a feature that a query repeats counts once."""
    once = queries.select("query_id", "op", F.array_distinct("features").alias("features"))
    return once.select("query_id", "op", F.size("features").alias("r"), F.posexplode("features").alias("pos", "feature"))


def select_docs(features: DataFrame, queries: DataFrame) -> DataFrame:
    """(query_id, doc_id): AND takes documents with all of a query's features, OR with any.

    An unknown feature empties an AND and adds nothing to an OR.
    """
    wanted = broadcast_if_small(explode_queries(queries))
    held = features.join(wanted, "feature").groupBy("query_id", "op", "r", "doc_id").agg(F.count("*").alias("n"))
    return held.where("op = 'OR' or n = r").select("query_id", "doc_id")


def exact_interestingness(selected: DataFrame, forward: DataFrame | Postings, phrases: DataFrame, count: str = "df", best: int | None = None) -> DataFrame:
    """(query_id, phrase_id, inside, total, score): share of a phrase's frequency that falls inside.

    Postings are counted on slices of the phrases; with ``best``, each slice then leaves only so many
    of a query's best.
    """
    if isinstance(forward, Postings):
        made = counted(selected, forward, phrases, count, best)
        if made is not None:
            return made
        forward = forward.rows()
    amount = F.count("*") if count == "df" else F.sum("tf")
    inside = per_document(selected, forward).groupBy("query_id", "phrase_id").agg(amount.alias("inside"))
    sizes = broadcast_if_small(phrases.select("phrase_id", F.col(count).alias("total")))
    return inside.join(sizes, "phrase_id").select("query_id", "phrase_id", "inside", "total", (F.col("inside") / F.col("total")).alias("score"))


def top_k(scored: DataFrame, k: int = DEFAULT_K, score: str = "score") -> DataFrame:
    """The k best phrases of each query, ties to the smaller ID, with rank. Spark limits each
    task's groups to k before the shuffle."""
    by = W.partitionBy("query_id").orderBy(ranked(F.col(score)).desc(), "phrase_id")
    return scored.withColumn("rank", F.row_number().over(by)).where(f"rank <= {k}")


def with_phrases(result: DataFrame, phrases: DataFrame) -> DataFrame:
    """Results with their texts: the few result rows go to the dictionary."""
    return broadcast_if_small(result).join(phrases.select("phrase_id", "phrase"), "phrase_id")


def ratio_score(exact: DataFrame, selected: DataFrame, n_docs: int) -> DataFrame:
    """The probability-ratio form: interestingness times all documents over the selected ones."""
    sizes = broadcast_if_small(selected.groupBy("query_id").agg(F.count("*").alias("n_inside")))
    return exact.join(sizes, "query_id").withColumn("ratio", F.col("inside") / F.col("n_inside") / (F.col("total") / F.lit(n_docs)))


def pmi(exact: DataFrame, selected: DataFrame, n_docs: int) -> DataFrame:
    """Pointwise mutual information of phrase and query over documents."""
    sizes = broadcast_if_small(selected.groupBy("query_id").agg(F.count("*").alias("n_inside")))
    share = F.col("inside") * F.lit(n_docs) / (F.col("total") * F.col("n_inside"))
    return exact.join(sizes, "query_id").withColumn("pmi", F.log(share))


def independence_gap(index_features: DataFrame, forward: DataFrame | Postings, queries: DataFrame, phrases: DataFrame) -> DataFrame:
    """For each feature of a query (at ``pos``) and each phrase: P(feature | the other features, p)
    against P(feature | p), and the over-estimation ratio.

    A ratio above one says that treating the features as independent given p promises more
    common documents than there are. Queries of one feature have nothing to compare.
    """
    full = overlaps(index_features, forward, phrases, queries) if isinstance(forward, Postings) else None
    if full is None:
        full = _overlaps_by_joins(index_features, forward.rows() if isinstance(forward, Postings) else forward, queries, phrases)
    given, alone = F.col("both") / F.col("others"), F.col("mine") / F.col("df")
    return full.select("query_id", "pos", "phrase_id", given.alias("p_given"), alone.alias("p_alone"), F.try_divide(alone, given).alias("over"))


def _overlaps_by_joins(index_features: DataFrame, forward: DataFrame, queries: DataFrame, phrases: DataFrame) -> DataFrame:
    wanted = broadcast_if_small(explode_queries(queries).where("r > 1"))
    masks = index_features.join(wanted, "feature").groupBy("query_id", "r", "doc_id").agg(F.sum(F.expr("shiftleft(1L, pos)")).alias("mask"))
    each = per_document(masks, forward).groupBy("query_id", "r", "phrase_id", "mask").agg(F.count("*").alias("n")).withColumn("pos", F.explode(F.expr("sequence(0, r - 1)")))
    bit, whole = "shiftleft(1L, pos)", "(shiftleft(1L, r) - 1)"
    counts = each.groupBy("query_id", "phrase_id", "pos").agg(
        F.sum(F.expr(f"if((mask & {bit}) <> 0, n, 0)")).alias("mine"), F.sum(F.expr(f"if((mask | {bit}) = {whole}, n, 0)")).alias("others"), F.sum(F.expr(f"if(mask = {whole}, n, 0)")).alias("both"),
    )
    return counts.join(broadcast_if_small(phrases.select("phrase_id", "df")), "phrase_id").where("others > 0")
