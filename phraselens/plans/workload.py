"""Query workloads, chosen by rule before anything is measured."""

from __future__ import annotations

from pyspark.sql import DataFrame
from pyspark.sql import Window as W
from pyspark.sql import functions as F

#: Query lengths of the first published workload, in words: how many queries of each.
QUOTAS = {6: 2, 5: 2, 4: 32, 3: 32, 2: 32}


def harvest_queries(phrases: DataFrame, quotas: dict[int, int] = QUOTAS, ops: tuple[str, ...] = ("AND", "OR")) -> DataFrame:
    """Queries whose words are those of the most frequent phrases of each length, words all
    different. Numbered by length (longest first) and rank; OR queries follow the AND ones."""
    worded = phrases.select("phrase", "df", "n_words", F.split("phrase", " ").alias("features")).where("size(array_distinct(features)) = n_words")
    by = W.partitionBy("n_words").orderBy(F.col("df").desc(), "phrase")
    limit = " or ".join(f"(n_words = {n} and at <= {q})" for n, q in quotas.items())
    kept = worded.withColumn("at", F.row_number().over(by)).where(f"at <= {max(quotas.values())}").where(limit)  # the first bound limits each task's rows before the shuffle
    return _numbered(kept.select("features", (F.lit(100_000) - F.col("n_words") * 1000 + F.col("at")).alias("place")), ops)


def extended_queries(phrases: DataFrame, features, seeds: int = 10, per_seed: int = 30, wanted: int = 52, least_docs: int = 12, ops: tuple[str, ...] = ("AND", "OR")) -> DataFrame:
    """Frequent two-word seeds, each extended by the most frequent longer phrases that hold it,
    kept if enough documents match all words; the first ``wanted`` of them. ``features`` may be what
    gives those of some queries."""
    from phraselens.operators.query import select_docs

    seed = phrases.where("n_words = 2 and size(array_distinct(split(phrase, ' '))) = 2").orderBy(F.col("df").desc(), "phrase").limit(seeds).select(F.col("phrase").alias("seed"), F.col("df").alias("seed_df"))
    longer = phrases.where("n_words > 2 and size(array_distinct(split(phrase, ' '))) = n_words")
    grown = longer.join(F.broadcast(seed), F.expr("instr(concat(' ', phrase, ' '), concat(' ', seed, ' ')) > 0"))
    by = W.partitionBy("seed").orderBy(F.col("df").desc(), "phrase")
    kept = grown.withColumn("at", F.row_number().over(by)).where(f"at <= {per_seed}")
    first = kept.groupBy("phrase").agg(F.min_by("at", F.struct(-F.col("seed_df"), "seed")).alias("at"), F.max("seed_df").alias("seed_df"), F.max("df").alias("df"))
    trial = first.select(F.split("phrase", " ").alias("features"), F.xxhash64("phrase").alias("query_id"), F.lit("AND").alias("op"), "phrase", "df")
    if callable(features):
        features = features(trial)
    matches = select_docs(features, trial).groupBy("query_id").agg(F.count("*").alias("n")).where(f"n >= {least_docs}")
    best = trial.join(matches, "query_id").orderBy(F.col("df").desc(), "phrase").limit(wanted)
    place = F.row_number().over(W.partitionBy(F.lit(1)).orderBy(F.col("df").desc(), "phrase"))
    return _numbered(best.select("features", place.alias("place")), ops)


#: Pairs of a workload.
WANTED_PAIRS = 40


def neighbours(features: DataFrame, least_df: int = 15, most_df: int = 120) -> DataFrame:
    """(feature, n, next, next_n, key): words of middling frequency, in the order of their MD5, so
    every engine picks the same; neighbours in that order are a pair, with the key pairs are taken by."""
    return placed_neighbours(features.groupBy("feature").agg(F.count("*").alias("n")), least_df, most_df)


def placed_neighbours(counts: DataFrame, least_df: int = 15, most_df: int = 120) -> DataFrame:
    """The same from (feature, n)."""
    sizes = counts.where(f"n between {least_df} and {most_df}")
    order = W.partitionBy(F.substring(F.md5(F.col("feature").cast("binary")), 1, 1)).orderBy(F.md5(F.col("feature").cast("binary")))
    placed = sizes.withColumn("next", F.lead("feature").over(order)).withColumn("next_n", F.lead("n").over(order)).where("next is not null")
    return placed.withColumn("key", F.md5(F.concat_ws(" ", "feature", "next").cast("binary")))


def unsaturated_pairs(lists: DataFrame | None, features: DataFrame, pairs: int = WANTED_PAIRS, least_df: int = 15, most_df: int = 120, min_lift: float = 0.0, ops: tuple[str, ...] = ("AND", "OR"), placed: DataFrame | None = None, counts: DataFrame | None = None) -> DataFrame:
    """Pairs of ``neighbours`` (of the given ones, the first by key) that few phrases score one for.

    Kept are pairs with fewer than five phrases at one in both lists and at least
    five in both; with ``min_lift``, only those that meet that much more often than by chance.
    ``counts`` has (feature, next, common, whole) where these were counted before.
    """
    placed = (neighbours(features, least_df, most_df) if placed is None else placed).drop("key")
    if counts is None:
        both = lists.select("feature", "phrase_id", "prob")
        met = placed.join(both, "feature").join(both.select(F.col("feature").alias("next"), "phrase_id", F.col("prob").alias("prob_2")), ["next", "phrase_id"])
        counts = met.groupBy("feature", "next", "n", "next_n").agg(F.count("*").alias("common"), F.count_if(F.expr("prob = 1 and prob_2 = 1")).alias("whole"))
    else:
        counts = placed.join(counts, ["feature", "next"])
    kept = counts.where("common >= 5 and whole < 5")
    if min_lift:
        other = features.select("doc_id", F.col("feature").alias("next"))
        docs = kept.join(features, "feature").join(other, ["next", "doc_id"]).groupBy("feature", "next").agg(F.count("*").alias("together"))
        total = features.select("doc_id").distinct().count()
        kept = kept.join(docs, ["feature", "next"]).where(f"together * {total} >= {min_lift} * n * next_n")
    best = kept.withColumn("key", F.md5(F.concat_ws(" ", "feature", "next").cast("binary"))).orderBy("key").limit(pairs)
    place = F.row_number().over(W.partitionBy(F.lit(1)).orderBy("key"))
    return _numbered(best.select(F.array("feature", "next").alias("features"), place.alias("place")), ops)


def _numbered(frame: DataFrame, ops: tuple[str, ...]) -> DataFrame:
    """Numbers by place; a workload is a few hundred rows, so one window over it is small."""
    number = F.row_number().over(W.partitionBy(F.lit(1)).orderBy("place")).cast("long")
    numbered = frame.select(number.alias("at"), "features")
    return numbered.select("features", F.explode(F.array(*(F.struct(F.lit(i * 1000).alias("add"), F.lit(op).alias("op")) for i, op in enumerate(ops)))).alias("o"), "at").select((F.col("at") + F.col("o.add")).cast("long").alias("query_id"), "features", F.col("o.op").alias("op"))
