"""Additions and removals since the index was built, as signed counts."""

from __future__ import annotations

from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from phraselens.config import MiningConfig
from phraselens.functions.blocks import find_phrases, fits, known_hashes, words_of, write_blocks
from phraselens.functions.features import word_features
from phraselens.functions.phrases import doc_phrases
from phraselens.operators.slices import Postings, counted
from phraselens.shared import Tables, broadcast_if_small, per_document


#: Features up to which an update's words are looked up on its blocks.
MOST_WORDS = 1024


def delta_counts(updates: DataFrame, phrases: DataFrame, cfg: MiningConfig = MiningConfig(), features: DataFrame | None = None, known=None) -> tuple[DataFrame, DataFrame]:
    """(phrase_id, d_df) and (feature, phrase_id, d_cooc) of signed documents.

    ``updates`` has (doc_id, text, sign), sign 1 for an added and -1 for a removed document. The
    dictionary is frozen: phrases it lacks are invisible until the index is rebuilt. Added and
    removed forms of one document stay apart. With ``features``, d_cooc has only these: a document's
    words meet its phrases for no others, and both are counted on slices. ``known`` has the hashes of
    ``phrases`` where an index holds them.
    """
    work = Tables(updates.sparkSession, "delta")
    keyed = updates.select(F.struct("doc_id", "sign").alias("doc_id"), "text")
    found, words, sign = None, None, F.col("doc_id.sign")
    signed = updates.select((F.col("doc_id") * 2 + (F.col("sign") > 0).cast("long")).alias("doc_id"), "text")
    if fits(signed):
        blocks = write_blocks(signed, cfg, work)
        if features is not None and "df" in phrases.columns:
            made = _on_slices(blocks, signed, phrases, cfg, features, known, work)
            if made is not None:
                return made
        found = find_phrases(blocks, phrases, cfg, known)
        if found is not None and features is not None:  # the few words asked for are read off the blocks too
            words = _asked_words(blocks, features)
    if found is None:
        found = doc_phrases(keyed, cfg).join(broadcast_if_small(phrases.select("phrase_id", "phrase")), "phrase").select("doc_id", "phrase_id")
    else:
        back = F.struct(F.shiftright("doc_id", 1).alias("doc_id"), F.expr("if(doc_id & 1 = 1, 1, -1)").alias("sign"))
        found = found.select(back.alias("doc_id"), "phrase_id")
    found = work.write(found, "found")  # read twice
    d_df = found.groupBy("phrase_id").agg(F.sum(sign).alias("d_df")).where("d_df <> 0")
    if words is not None:
        words = words.select(back.alias("doc_id"), "feature")
    else:
        words = word_features(keyed)
    if features is not None:
        words = words.join(broadcast_if_small(features), "feature", "left_semi")
    pairs = words.join(found, "doc_id") if features is None else per_document(words, found)
    d_cooc = pairs.groupBy("feature", "phrase_id").agg(F.sum(sign).alias("d_cooc")).where("d_cooc <> 0")
    return d_df, d_cooc


def _on_slices(blocks: DataFrame, signed: DataFrame, phrases: DataFrame, cfg: MiningConfig, features: DataFrame, known, work: Tables) -> tuple[DataFrame, DataFrame] | None:
    """The deltas from one count on slices: added and removed documents, and those of each feature,
    are groups, odd for added ones. None for more groups than one pass counts."""
    names = sorted(r[0] for r in features.select("feature").distinct().limit(MOST_WORDS + 1).collect() if r[0] is not None)
    known = known_hashes(phrases) if known is None else known
    if not 0 < len(names) <= MOST_WORDS or known is None:
        return None
    numbers = F.broadcast(signed.sparkSession.createDataFrame([(f, 2 + 2 * i) for i, f in enumerate(names)], "feature string, n long"))
    odd = F.expr("doc_id & 1")
    each = signed.select(odd.alias("query_id"), "doc_id").unionByName(words_of(blocks, names).join(numbers, "feature").select((F.col("n") + odd).alias("query_id"), "doc_id"))
    made = counted(each, Postings(blocks, phrases, cfg, known), phrases)
    if made is None:
        return None
    change = F.expr("if(query_id & 1 = 1, inside, -inside)").alias("d")
    made = work.write(made.select(F.expr("query_id - (query_id & 1)").alias("n"), "phrase_id", change), "deltas")  # read twice
    d_df = made.where("n = 0").groupBy("phrase_id").agg(F.sum("d").alias("d_df")).where("d_df <> 0")
    d_cooc = made.where("n > 0").groupBy("n", "phrase_id").agg(F.sum("d").alias("d_cooc")).where("d_cooc <> 0")
    return d_df, d_cooc.join(numbers, "n").select("feature", "phrase_id", "d_cooc")


def _asked_words(blocks: DataFrame, features: DataFrame) -> DataFrame | None:
    """Which of the features' words each document of the blocks has; None for too many features."""
    names = [r[0] for r in features.select("feature").distinct().limit(MOST_WORDS + 1).collect() if r[0] is not None]
    return words_of(blocks, names) if 0 < len(names) <= MOST_WORDS else None


def corrected(lists: DataFrame, d_df: DataFrame, d_cooc: DataFrame, phrases: DataFrame | None = None) -> DataFrame:
    """List entries with probability (cooc + d_cooc) / (df + d_df); entries that fall to zero go.

    A full join, so pairs that only the updates have come in too, where the phrase's old
    frequency is known from ``phrases`` or from another of its entries.
    """
    sizes = (phrases.select("phrase_id", "df") if phrases is not None else lists.select("phrase_id", "df").distinct()).join(d_df, "phrase_id", "full_outer")
    sizes = sizes.select("phrase_id", (F.coalesce("df", F.lit(0)) + F.coalesce("d_df", F.lit(0))).alias("df"))
    joined = lists.select("feature", "phrase_id", "cooc").join(d_cooc, ["feature", "phrase_id"], "full_outer")
    joined = joined.select("feature", "phrase_id", (F.coalesce("cooc", F.lit(0)) + F.coalesce("d_cooc", F.lit(0))).alias("cooc")).join(sizes, "phrase_id")
    return joined.where("cooc > 0 and df > 0").select("feature", "phrase_id", "cooc", "df", (F.col("cooc") / F.col("df")).alias("prob"))


def stale_corrected(ranked: DataFrame, d_df: DataFrame, d_cooc: DataFrame) -> DataFrame:
    """Score lists with corrected probabilities but the ranks they were built with: what bounded
    reading sees between rebuilds. Its bounds then only nearly hold."""
    joined = ranked.join(d_cooc, ["feature", "phrase_id"], "left").join(d_df, "phrase_id", "left")
    fixed = joined.withColumn("cooc", F.col("cooc") + F.coalesce("d_cooc", F.lit(0))).withColumn("df", F.col("df") + F.coalesce("d_df", F.lit(0)))
    return fixed.where("cooc > 0 and df > 0").select("feature", "phrase_id", "cooc", "df", (F.col("cooc") / F.col("df")).alias("prob"), "rank")


def accumulate(stream: DataFrame, phrases: DataFrame, folder: str, checkpoint: str, cfg: MiningConfig = MiningConfig()):
    """A streaming query that writes each batch's signed counts under its batch number, so a
    batch that is run again replaces its own counts. Reads (doc_id, text, sign)."""

    def write(batch: DataFrame, number: int) -> None:
        d_df, d_cooc = delta_counts(batch, phrases, cfg)
        d_df.write.mode("overwrite").parquet(f"{folder}/d_df/batch={number}")
        d_cooc.write.mode("overwrite").parquet(f"{folder}/d_cooc/batch={number}")

    return stream.writeStream.foreachBatch(write).option("checkpointLocation", checkpoint).trigger(availableNow=True).start()


def accumulated(spark, folder: str) -> tuple[DataFrame, DataFrame]:
    """The deltas of all batches so far, summed."""
    d_df = spark.read.parquet(f"{folder}/d_df").groupBy("phrase_id").agg(F.sum("d_df").alias("d_df")).where("d_df <> 0")
    d_cooc = spark.read.parquet(f"{folder}/d_cooc").groupBy("feature", "phrase_id").agg(F.sum("d_cooc").alias("d_cooc")).where("d_cooc <> 0")
    return d_df, d_cooc


def flush(lists: DataFrame, phrases: DataFrame, d_df: DataFrame, d_cooc: DataFrame) -> tuple[DataFrame, DataFrame]:
    """New dictionary frequencies and ranked lists with the deltas in; the deltas then are void."""
    from phraselens.operators.index import score_lists

    sizes = phrases.join(d_df, "phrase_id", "left").withColumn("df", F.col("df") + F.coalesce("d_df", F.lit(0))).drop("d_df").where("df > 0")
    return sizes, score_lists(corrected(lists, d_df, d_cooc, phrases))
