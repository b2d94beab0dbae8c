"""Words, n-gram phrases, the phrase dictionary, and its fixed-width block form."""

from __future__ import annotations

from pyspark.sql import Column, DataFrame
from pyspark.sql import functions as F

from phraselens.config import MiningConfig
from phraselens.shared import Tables, broadcast_if_small

LETTERS = r"\p{L}+"


def words(text: Column) -> Column:
    """Lower-case letter runs of a text; none for null."""
    return F.regexp_extract_all(F.lower(F.coalesce(text, F.lit(""))), F.lit(LETTERS), F.lit(0))


def tokens(docs: DataFrame, text: str = "text", doc_id: str = "doc_id") -> DataFrame:
    """(doc_id, words), one row per document."""
    return docs.select(F.col(doc_id).alias("doc_id"), words(F.col(text)).alias("words"))


def _segments(docs: DataFrame, cfg: MiningConfig) -> DataFrame:
    if cfg.within == "line":
        lines = docs.select("doc_id", F.explode(F.split(F.coalesce("text", F.lit("")), "\n")).alias("text"))
        return lines.select("doc_id", words(F.col("text")).alias("words"))
    return tokens(docs)


def doc_phrases(docs: DataFrame, cfg: MiningConfig = MiningConfig()) -> DataFrame:
    """(doc_id, phrase, n_words, tf): every n-gram of every document with its count there.

    Documents are cut into runs of RUN words that overlap by a phrase's length, so no row holds
    more than a run's n-grams, however long the document. Phrases over ``max_bytes`` are left out
    here, and those that begin or end with a stop word.
    """
    runs = _runs(_segments(docs, cfg), cfg.max_len)
    starts = f"if(size(run) >= n, sequence(1, least({RUN}, size(run) - n + 1)), cast(array() as array<int>))"
    made = f"flatten(transform(sequence({cfg.min_len}, {cfg.max_len}), n -> transform({starts}, i -> struct(n as n_words, array_join(slice(run, i, n), ' ') as phrase))))"
    grams = runs.select("doc_id", F.explode(F.expr(made)).alias("g")).select("doc_id", "g.n_words", "g.phrase")
    if cfg.stopwords:
        grams = grams.where(~F.substring_index("phrase", " ", 1).isin(*cfg.stopwords) & ~F.substring_index("phrase", " ", -1).isin(*cfg.stopwords))
    return grams.where(F.octet_length("phrase") <= cfg.max_bytes).groupBy("doc_id", "phrase", "n_words").agg(F.count("*").alias("tf"))


#: Words whose phrases are made in one row.
RUN = 2000


def _runs(seg: DataFrame, longest: int) -> DataFrame:
    """(doc_id, run): runs of RUN words, each with the words that phrases begun in it go on to."""
    cut = f"transform(sequence(0, (size(words) - 1) div {RUN}), c -> slice(words, int(c * {RUN} + 1), {RUN + longest - 1}))"
    return seg.where("size(words) > 0").select("doc_id", F.explode(F.expr(cut)).alias("run"))


def frequent_doc_phrases(docs: DataFrame, cfg: MiningConfig = MiningConfig(), tables: Tables | None = None) -> DataFrame:
    """The same rows, but only of phrases that reach the threshold, level by level.

    A phrase is no more frequent, by documents or by occurrences, than its first and its last n - 1
    words. So longer phrases are only cut where both are frequent: what is shuffled falls with each
    level instead of growing with max_len. Stop words and the byte bound only leave phrases out
    of the result, as parts of longer ones they count like any other. Each level is written, and
    parts are looked up by broadcast while they are few.
    """
    tables = tables or Tables(docs.sparkSession, "levels")
    seg = _segments(docs, cfg)
    found = alive = None
    for n in range(cfg.min_len, cfg.max_len + 1):
        starts = f"if(size(run) >= {n}, sequence(1, least({RUN}, size(run) - {n} + 1)), cast(array() as array<int>))"
        made = f"transform({starts}, i -> array_join(slice(run, i, {n}), ' '))"
        grams = _runs(seg, cfg.max_len).select("doc_id", F.explode(F.expr(made)).alias("phrase"))
        if alive is not None:
            parts = grams.withColumn("head", F.substring_index("phrase", " ", n - 1)).withColumn("tail", F.substring_index("phrase", " ", 1 - n))
            grams = parts.join(broadcast_if_small(alive.withColumnRenamed("phrase", "head")), "head", "left_semi").join(broadcast_if_small(alive.withColumnRenamed("phrase", "tail")), "tail", "left_semi")
        counted = tables.write(grams.groupBy("doc_id", "phrase").agg(F.count("*").alias("tf")), f"level-{n}")
        held = counted.groupBy("phrase").agg(F.count("*").alias("df"), F.sum("tf").alias("tf")).where(f"{cfg.count} >= {cfg.min_df}")
        alive = tables.write(held.select("phrase"), f"alive-{n}")
        kept = alive.where(F.octet_length("phrase") <= cfg.max_bytes)
        if cfg.stopwords:
            kept = kept.where(~F.substring_index("phrase", " ", 1).isin(*cfg.stopwords) & ~F.substring_index("phrase", " ", -1).isin(*cfg.stopwords))
        level = counted.join(broadcast_if_small(kept), "phrase", "left_semi").select("doc_id", "phrase", F.lit(n).alias("n_words"), "tf")
        found = level if found is None else found.unionByName(level)
    return found


def dictionary(counted: DataFrame, cfg: MiningConfig = MiningConfig()) -> DataFrame:
    """(phrase, n_words, df, tf) of phrases whose frequency reaches the threshold."""
    held = counted.groupBy("phrase", "n_words").agg(F.count("*").alias("df"), F.sum("tf").alias("tf"))
    return held.where(f"{cfg.count} >= {cfg.min_df}")


def with_dense_ids(frame: DataFrame, order: str, name: str, first: int = 1, tables: Tables | None = None) -> DataFrame:
    """Number rows 1, 2, ... in the binary order of a unique column.

    Rows are range-partitioned and sorted, and written once with their partition's number and
    their place in it: bounds are sampled anew whenever a plan runs, so counts and rows must come
    from one run. Offsets are one number a partition, so no task ever holds the whole table.
    """
    tables = tables or Tables(frame.sparkSession, "ids")
    placed = frame.repartitionByRange(F.col(order)).sortWithinPartitions(order).withColumn("_part", F.spark_partition_id())
    placed = placed.withColumn("_row", F.monotonically_increasing_id() - F.shiftleft(F.col("_part").cast("long"), 33))
    placed = tables.write(placed, f"placed-{name}")
    sizes = {r["_part"]: r["n"] for r in placed.groupBy("_part").agg(F.count("*").alias("n")).collect()}
    offsets, at = [], first
    for part in sorted(sizes):
        offsets.append((part, at))
        at += sizes[part]
    known = frame.sparkSession.createDataFrame(offsets or [(-1, 0)], "_part int, _offset long")
    return placed.join(F.broadcast(known), "_part").select((F.col("_row") + F.col("_offset")).alias(name), *frame.columns)


def phrase_offset(phrase_id: Column | int, size: int = 50) -> tuple:
    """First and last byte of a phrase's record in the block, counted from one."""
    return (phrase_id - 1) * size + 1, phrase_id * size


def encode_block(phrases: DataFrame, size: int = 50) -> DataFrame:
    """(block binary): records of ``size`` bytes, zero-padded, by phrase_id, in files of many ids.

    One row per thousand phrases keeps rows small; record i starts at (i - 1) * size of the whole.
    A phrase that is too long is refused.
    """
    text = F.encode("phrase", "utf-8")
    sized = F.when(F.octet_length(text) <= size, F.rpad(text, size, F.lit(b"\x00"))).otherwise(F.raise_error(F.concat(F.lit("phrase does not fit its record: "), "phrase")))
    keyed = phrases.select(((F.col("phrase_id") - 1) / 1000).cast("long").alias("page"), "phrase_id", F.hex(sized).alias("record"))
    return keyed.groupBy("page").agg(F.unhex(F.array_join(F.transform(F.sort_array(F.collect_list(F.struct("phrase_id", "record"))), lambda x: x["record"]), "")).alias("block"), F.count("*").alias("records"))


def lookup_block(blocks: DataFrame, ids: DataFrame, size: int = 50) -> DataFrame:
    """(phrase_id, phrase) read out of the block by offset arithmetic."""
    place = ids.select("phrase_id", ((F.col("phrase_id") - 1) / 1000).cast("long").alias("page"), ((F.col("phrase_id") - 1) % 1000 * size + 1).cast("int").alias("at"))
    record = F.expr(f"substring(block, at, {size})")
    return place.join(blocks, "page").select("phrase_id", F.rtrim(F.translate(F.decode(record, "utf-8"), "\x00", " ")).alias("phrase"))
