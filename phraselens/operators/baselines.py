"""What the lists are compared with: exact scans, plain frequency, and random access."""

from __future__ import annotations

import math

from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from phraselens.config import DEFAULT_K
from phraselens.operators.query import exact_interestingness, explode_queries, select_docs, top_k
from phraselens.operators.slices import Postings, counted
from phraselens.operators.smj import read_lists
from phraselens.shared import broadcast_if_small, per_document


def forward_arrays(forward: DataFrame | Postings) -> DataFrame | Postings:
    """doc_id and the sorted array of its phrase IDs. Postings are read by document as they are."""
    if isinstance(forward, Postings):
        return forward
    return forward.groupBy("doc_id").agg(F.array_sort(F.collect_list("phrase_id")).alias("phrases"))


def baseline_forward(arrays: DataFrame | Postings, features: DataFrame, phrases: DataFrame, queries: DataFrame, k: int = DEFAULT_K) -> DataFrame:
    """Exact answers by visiting every document of the sub-collection and counting its phrases."""
    if isinstance(arrays, Postings):
        return top_k(exact_interestingness(select_docs(features, queries), arrays, phrases, best=k), k).select("query_id", "rank", "phrase_id", "score")
    visited = per_document(select_docs(features, queries), arrays)
    rows = visited.select("query_id", F.explode("phrases").alias("phrase_id"))
    inside = rows.groupBy("query_id", "phrase_id").agg(F.count("*").alias("inside"))
    scored = inside.join(broadcast_if_small(phrases.select("phrase_id", "df")), "phrase_id").select("query_id", "phrase_id", (F.col("inside") / F.col("df")).alias("score"))
    return top_k(scored, k).select("query_id", "rank", "phrase_id", "score")


def baseline_dictionary(forward: DataFrame | Postings, features: DataFrame, queries: DataFrame, k: int = DEFAULT_K) -> DataFrame:
    """Exact answers by passing over the whole dictionary: every phrase's documents against each
    sub-collection, counted by one join on the document, with no list or set gathered; postings on
    slices of the dictionary."""
    scored = counted(select_docs(features, queries), forward, None, k=k) if isinstance(forward, Postings) else None
    if scored is not None:
        return top_k(scored, k).select("query_id", "rank", "phrase_id", "score")
    forward = forward.rows() if isinstance(forward, Postings) else forward
    postings = forward.select("phrase_id", "doc_id")
    sizes = postings.groupBy("phrase_id").agg(F.count("*").alias("df"))
    inside = per_document(select_docs(features, queries), postings).groupBy("query_id", "phrase_id").agg(F.count("*").alias("n"))
    scored = sizes.join(inside, "phrase_id").select("query_id", "phrase_id", (F.col("n") / F.col("df")).alias("score"))
    return top_k(scored, k).select("query_id", "rank", "phrase_id", "score")


def exact_topk(features: DataFrame, forward: DataFrame | Postings, phrases: DataFrame, queries: DataFrame, k: int = DEFAULT_K, count: str = "df") -> DataFrame:
    """(query_id, rank, phrase_id, score) by exact interestingness."""
    scored = exact_interestingness(select_docs(features, queries), forward, phrases, count, k)
    return top_k(scored, k).select("query_id", "rank", "phrase_id", "score", "inside", "total")


def frequency_topk(features: DataFrame, forward: DataFrame, queries: DataFrame, k: int = DEFAULT_K) -> DataFrame:
    """Most frequent phrases inside, without normalising: what interestingness improves on."""
    inside = per_document(select_docs(features, queries), forward).groupBy("query_id", "phrase_id").agg(F.count("*").cast("double").alias("score"))
    return top_k(inside, k).select("query_id", "rank", "phrase_id", "score")


def random_access_topk(lists: DataFrame, queries: DataFrame, k: int = DEFAULT_K, block: int = 200, fraction: float = 1.0) -> tuple[DataFrame, dict]:
    """Top-k by reading list heads and looking up every candidate's other entries at once.

    After each block the candidates' exact scores are known, and reading ends when nothing unread
    can come before the k-th, by score or, at equal scores, by ID. Blocks double; the driver sees one row for each query.
    Returns the result and counts of reads and lookups.
    """
    from phraselens.operators.index import cut_rank, list_stats

    spark = lists.sparkSession
    wanted = explode_queries(queries).join(list_stats(lists), "feature", "left").withColumn("cut", F.coalesce(F.expr(cut_rank("len", fraction)), F.lit(0)))
    wanted = spark.createDataFrame(wanted.collect(), wanted.schema)  # the lists' lengths are counted once
    live = {r["query_id"] for r in wanted.select("query_id").distinct().collect()}
    reach, width, reads, answers = 0, block, 0, None
    every = wanted.collect()
    while live:
        reach += width
        width *= 2
        part = F.broadcast(wanted.where(F.col("query_id").isin(list(live))))
        head = lists.join(part, "feature").where(f"rank <= cut and rank <= {reach}")
        known = broadcast_if_small(head.select("query_id", "phrase_id").distinct())  # the lists then stay where they are read
        full = read_lists(lists, queries).join(F.broadcast(wanted.select("query_id", "feature", "cut")), ["query_id", "feature"]).where("rank <= cut").join(known, ["query_id", "phrase_id"], "left_semi")
        found = full.groupBy("query_id", "op", "r", "phrase_id").agg(F.count("*").alias("n"), F.sum(F.log("prob")).alias("l"), F.sum("prob").alias("s")).where("op = 'OR' or n = r")
        best = top_k(found.select("query_id", "phrase_id", F.expr("if(op = 'AND', l, s)").alias("score")), k).select("query_id", "rank", "phrase_id", "score").collect()
        heads = head.groupBy("query_id", "feature").agg(F.min("prob").alias("p"), F.max_by("phrase_id", "rank").alias("i")).collect()
        last, far = {(r["query_id"], r["feature"]): r["p"] for r in heads}, {}
        for r in heads:
            far[r["query_id"]] = max(far.get(r["query_id"], 0), r["i"])
        for q in sorted(live):
            mine = sorted((r for r in best if r["query_id"] == q), key=lambda r: r["rank"])
            parts = [r for r in every if r["query_id"] == q]
            done = all(r["cut"] <= reach for r in parts)
            tops = [0.0 if r["cut"] <= reach else last.get((q, r["feature"]), 0.0) for r in parts]
            ceiling = (sum(math.log(p) for p in tops) if all(tops) else -math.inf) if parts[0]["op"] == "AND" else sum(tops)
            least = round(mine[-1]["score"], 10) if len(mine) == k else -math.inf
            top = round(ceiling, 10) if math.isfinite(ceiling) else ceiling
            # entries of equal probability come by ID, so what ties with the k-th unread has an ID beyond all those read
            if done or len(mine) == k and (least > top or least == top and far.get(q, 0) >= mine[-1]["phrase_id"]):
                answers = (answers or []) + [tuple(r) for r in mine]
                reads += sum(min(r["cut"], reach) for r in parts)
                live.discard(q)
    result = spark.createDataFrame(answers or [], "query_id long, rank int, phrase_id long, score double")
    return result, {"reads": reads, "blocks_reach": reach}
