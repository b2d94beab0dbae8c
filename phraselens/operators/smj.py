"""Answers from ID-ordered lists: a merge of a query's lists, by aggregation or by merge joins."""

from __future__ import annotations

from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from phraselens.config import DEFAULT_K
from phraselens.functions.scoring import and_log_score, or_score, shown
from phraselens.operators.query import explode_queries, top_k
from phraselens.shared import broadcast_if_small


def read_lists(lists: DataFrame, queries: DataFrame) -> DataFrame:
    """List entries with the query and place they are read for; the lists are scanned once."""
    return lists.join(broadcast_if_small(explode_queries(queries)), "feature")


def smj_scores(lists: DataFrame, queries: DataFrame, or_order: int | str = 1, delta: tuple[DataFrame, DataFrame] | None = None) -> DataFrame:
    """(query_id, phrase_id, score) of every phrase that a query's lists hold.

    AND needs a phrase in all lists: one that a list lacks has probability zero there. The score
    is the sum of logarithms for AND and the inclusion-exclusion sum of the given order for OR.
    One shuffle on (query, phrase), with partial sums; only OR above first order gathers the
    probabilities of a phrase, one for each of the query's features.
    """
    read = lists
    if delta is not None:
        from phraselens.streaming.incremental import corrected

        read = corrected(lists, *delta)
    entries = read_lists(read, queries)
    if or_order == 1:
        found = entries.groupBy("query_id", "op", "r", "phrase_id").agg(F.count("*").alias("n"), F.sum(F.log("prob")).alias("log_sum"), F.sum("prob").alias("plain_sum"))
        found = found.where("op = 'OR' or n = r")
        return found.select("query_id", "phrase_id", F.expr("if(op = 'AND', log_sum, plain_sum)").alias("score"))
    gathered = entries.groupBy("query_id", "op", "r", "phrase_id").agg(F.transform(F.sort_array(F.collect_list(F.struct("pos", "prob"))), lambda x: x["prob"]).alias("probs"))
    gathered = gathered.where("op = 'OR' or size(probs) = r")
    score = F.when(F.col("op") == "AND", and_log_score(F.col("probs"))).otherwise(or_score(F.col("probs"), or_order))
    return gathered.select("query_id", "phrase_id", score.alias("score"))


def smj_topk(lists: DataFrame, queries: DataFrame, k: int = DEFAULT_K, or_order: int | str = 1, delta=None) -> DataFrame:
    """(query_id, rank, phrase_id, score)."""
    return top_k(smj_scores(lists, queries, or_order, delta), k).select("query_id", "rank", "phrase_id", "score")


def smj_join_topk(lists: DataFrame, features: list[str], op: str, k: int = DEFAULT_K) -> DataFrame:
    """One query by a chain of joins on phrase_id: inner for AND, full outer for OR.

    Over lists bucketed and sorted by phrase_id each bucket is merged where it lies, without a
    shuffle, and k rows of each bucket travel.
    """
    merged = None
    for at, feature in enumerate(dict.fromkeys(features)):
        one = lists.where(F.col("feature") == feature).select("phrase_id", F.col("prob").alias(f"p{at}"))
        if merged is None:
            merged = one
        elif op == "AND":
            merged = merged.join(one, "phrase_id")
        else:
            merged = merged.join(one, "phrase_id", "full_outer")
    probs = [c for c in merged.columns if c != "phrase_id"]
    if op == "AND":
        score = sum((F.log(c) for c in probs[1:]), F.log(probs[0]))
    else:
        score = sum((F.coalesce(c, F.lit(0.0)) for c in probs[1:]), F.coalesce(probs[0], F.lit(0.0)))
    return merged.select("phrase_id", score.alias("score")).orderBy(F.round("score", 10).desc(), "phrase_id").limit(k)


def shown_result(result: DataFrame) -> DataFrame:
    return result.select("query_id", "rank", "phrase_id", shown(F.col("score")).alias("score"))
