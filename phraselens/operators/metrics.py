"""Accuracy of approximate results against exact ones."""

from __future__ import annotations

from pyspark.sql import DataFrame
from pyspark.sql import Window as W
from pyspark.sql import functions as F

from phraselens.config import DEFAULT_K
from phraselens.operators.query import top_k
from phraselens.shared import broadcast_if_small


def mark_correct(approx: DataFrame, exact: DataFrame, best: DataFrame) -> DataFrame:
    """Result rows with ``correct``: the phrase lies wholly inside (compared as integers), or is
    among the exact best. ``exact`` has (query_id, phrase_id, inside, total)."""
    whole = exact.where("inside = total").select("query_id", "phrase_id")
    good = whole.union(best.select("query_id", "phrase_id")).distinct().withColumn("correct", F.lit(True))
    return approx.join(good, ["query_id", "phrase_id"], "left").withColumn("correct", F.coalesce("correct", F.lit(False)))


def per_query(marked: DataFrame, queries: DataFrame, k: int = DEFAULT_K) -> DataFrame:
    """(query_id, op, precision, rr, ap, ap_found, ndcg, ndcg_found) for every query; one without
    results scores zero.

    Precision, average precision and the ideal gain divide by k: missing results count as wrong.
    ap_found and ndcg_found divide by what was found right instead. Gains are binary and
    discounted by log2(rank + 1).
    """
    hits = F.sum(F.col("correct").cast("int")).over(W.partitionBy("query_id").orderBy("rank"))
    rows = marked.withColumn("hits", hits)
    got = rows.groupBy("query_id").agg(
        F.count_if("correct").alias("n"),
        F.min(F.when(F.col("correct"), F.col("rank"))).alias("first"),
        F.sum(F.when(F.col("correct"), F.col("hits") / F.col("rank"))).alias("gain"),
        F.sum(F.when(F.col("correct"), 1 / F.log2(F.col("rank") + 1))).alias("dcg"),
    )
    every = queries.select("query_id", "op").join(got, "query_id", "left").na.fill(0, ["n", "gain", "dcg"])
    ideal = f"aggregate(sequence(1, {k}), 0D, (a, i) -> a + 1 / log2(i + 1))"
    found = "aggregate(sequence(1, greatest(int(n), 1)), 0D, (a, i) -> a + 1 / log2(i + 1))"
    return every.select(
        "query_id", "op", (F.col("n") / k).alias("precision"), F.coalesce(1 / F.col("first"), F.lit(0.0)).alias("rr"), (F.col("gain") / k).alias("ap"),
        F.expr("if(n > 0, gain / n, 0D)").alias("ap_found"), F.expr(f"dcg / ({ideal})").alias("ndcg"), F.expr(f"if(n > 0, dcg / ({found}), 0D)").alias("ndcg_found"),
    )


MEASURES = ("precision", "rr", "ap", "ap_found", "ndcg", "ndcg_found")


def summary(measures: DataFrame, by: tuple[str, ...] = ("op",)) -> DataFrame:
    """Means over queries, six decimals; rr becomes MRR and ap MAP."""
    return measures.groupBy(*by).agg(F.count("*").alias("n_queries"), *(F.round(F.avg(m), 6).alias(m) for m in MEASURES))


def estimate_gap(approx: DataFrame, exact: DataFrame, queries: DataFrame) -> DataFrame:
    """Mean |estimate - reality| over result phrases, by operator. For OR three estimates: the
    plain sum, the sum capped at one, and what ``full`` holds, all terms under independence.

    ``approx`` has (query_id, phrase_id, score, full)."""
    real = approx.join(exact.select("query_id", "phrase_id", F.col("score").alias("real")), ["query_id", "phrase_id"], "left").join(queries.select("query_id", "op"), "query_id")
    real = real.withColumn("real", F.coalesce("real", F.lit(0.0))).withColumn("estimate", F.expr("if(op = 'AND', exp(score), score)"))
    return real.groupBy("op").agg(
        F.round(F.avg(F.abs(F.col("estimate") - F.col("real"))), 6).alias("gap_raw"),
        F.round(F.avg(F.abs(F.least("estimate", F.lit(1.0)) - F.col("real"))), 6).alias("gap_capped"),
        F.round(F.avg(F.abs(F.expr("if(op = 'AND', exp(full), full)") - F.col("real"))), 6).alias("gap_full"),
    )


def regret(approx: DataFrame, exact: DataFrame, best: DataFrame, queries: DataFrame) -> DataFrame:
    """Per operator: exact scores of the best k less those of the result's phrases, summed by
    query and averaged; a tie-aware measure where many phrases score one."""
    own = approx.join(exact.select("query_id", "phrase_id", F.col("score").alias("real")), ["query_id", "phrase_id"], "left").groupBy("query_id").agg(F.sum(F.coalesce("real", F.lit(0.0))).alias("own"))
    ideal = best.groupBy("query_id").agg(F.sum("score").alias("ideal"))
    both = queries.select("query_id", "op").join(ideal, "query_id", "left").join(own, "query_id", "left").na.fill(0.0, ["own", "ideal"])
    return both.groupBy("op").agg(F.round(F.avg(F.col("ideal") - F.col("own")), 6).alias("regret"))


def drop_overlapping(result: DataFrame, queries: DataFrame, phrases: DataFrame, max_overlap: int = 0, k: int = DEFAULT_K) -> DataFrame:
    """Results that share at most max_overlap words with the query, cut to k. ``result`` is every
    scored phrase (query_id, phrase_id, score), so that no phrase further down is missed."""
    worded = result.join(broadcast_if_small(phrases.select("phrase_id", F.split("phrase", " ").alias("_words"))), "phrase_id").join(broadcast_if_small(queries.select("query_id", "features")), "query_id")
    kept = worded.where(F.size(F.array_intersect("_words", "features")) <= max_overlap)
    return top_k(kept, k).select("query_id", "rank", "phrase_id", "score")


def taper(costs: DataFrame, by: str, order: str, value: str) -> DataFrame:
    """Each cost less the one at the fraction before."""
    return costs.withColumn("delta", F.col(value) - F.lag(value).over(W.partitionBy(by).orderBy(order)))
