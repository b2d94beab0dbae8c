"""Benchmark decontamination over a distributed positional inverted index, DataFrame only.

Test items become windows of ``window_words`` words. Corpus counts of the test terms say which
terms of each window are rarest. Postings (term, document, position) of the two rarest terms of
every window are stored as a table; those of the rarest also keep the words around the position.
A window's occurrences are the rarest term's list, shifted by the term's offset, intersected with
the second rarest term's shifted list; what survives is compared with the stored words, so a
match is exact. The corpus is read twice and its texts are never shuffled; what is shuffled are
the postings of rare terms. Only tables derived from the test items are broadcast, and only up to
``broadcast_rows`` rows and a number of bytes; beyond either Spark joins them by a shuffle.
"""

from __future__ import annotations

from pyspark.sql import Column, DataFrame
from pyspark.sql import Window as W
from pyspark.sql import functions as F

from phraselens.llm.workspace import Workspace, ascii_lower, small

WORD = r"[^\x00-\x2F\x3A-\x60\x7B-\x7F]+"
#: Cannot be a word; stands behind the last word of each document, so its position is the length.
END = "\u0000"


def words(text: Column) -> Column:
    """Words of a text, A-Z lower-cased; null has none."""
    return F.regexp_extract_all(ascii_lower(F.coalesce(text, F.lit(""))), F.lit(WORD), F.lit(0))


def item_windows(items: DataFrame, window_words: int, id_col: str = "item_id", text_col: str = "text") -> DataFrame:
    """(win, win_id, items): distinct windows and the ids, as strings, of the items that have them.

    An item of fewer words than a window is one window; one without words, or without an id, has none.
    """
    runs = items.where(F.col(id_col).isNotNull()).select(F.col(id_col).cast("string").alias("item"), words(F.col(text_col)).alias("w")).where("size(w) > 0")
    cut = runs.select("item", "w", F.explode(F.expr(f"sequence(1, greatest(size(w) - {window_words - 1}, 1))")).alias("at"))
    return cut.select("item", F.expr(f"slice(w, at, {window_words})").alias("win")).groupBy("win").agg(F.collect_set("item").alias("items")).withColumn("win_id", F.xxhash64("win"))


def _documents(docs: DataFrame, id_col: str, text_col: str) -> DataFrame:
    """(doc_id, text_key, w). Rows with one id and different texts stay apart by text_key."""
    return docs.select(F.col(id_col).alias("doc_id"), F.xxhash64(text_col).alias("text_key"), words(F.col(text_col)).alias("w"))


def rarest_terms(docs: DataFrame, windows: DataFrame, broadcast_rows: int, id_col: str = "doc_id", text_col: str = "text") -> DataFrame:
    """Windows whose every term occurs in docs, with (count, offset, term) of the rarest two."""
    terms = windows.select("win_id", F.posexplode("win").alias("off", "term"))
    vocabulary = small(terms.select("term").distinct(), broadcast_rows)
    counts = _documents(docs, id_col, text_col).select(F.explode("w").alias("term")).join(vocabulary, "term").groupBy("term").agg(F.count("*").alias("n"))
    ranked = terms.join(counts, "term").groupBy("win_id").agg(F.sort_array(F.collect_list(F.struct("n", "off", "term"))).alias("by_rarity"))
    return windows.join(ranked, "win_id").where("size(by_rarity) = size(win)").select(
        "win_id", "win", "items",
        F.expr("by_rarity[0].term").alias("term_1"), F.expr("by_rarity[0].off").alias("off_1"),
        F.expr("get(by_rarity, 1).term").alias("term_2"), F.expr("get(by_rarity, 1).off").alias("off_2"),
    )


def build_postings(docs: DataFrame, terms: DataFrame, reach: int, broadcast_rows: int, id_col: str = "doc_id", text_col: str = "text") -> DataFrame:
    """Positional postings (term, doc_id, text_key, pos, around_from, around) of the given terms.

    terms has (term, keep): where keep is true, ``around`` holds the words within ``reach`` of the
    position. Each document also has one row of the term END, whose pos is its number of words.
    Terms that can be broadcast meet the words where they are read. Others meet them by a shuffle
    of (term, document, position), and the documents that have any are visited again for ``around``.
    """
    start = f"greatest(pos - {reach}, 0)"
    here = [F.expr(f"if(keep, {start}, null)").alias("around_from"), F.expr(f"if(keep, slice(w, {start} + 1, {2 * reach + 1}), null)").alias("around")]
    texts = _documents(docs, id_col, text_col)
    held = small(terms, broadcast_rows)
    if held is not terms:
        every = texts.select("doc_id", "text_key", "w", F.posexplode(F.concat("w", F.array(F.lit(END)))).alias("pos", "term"))
        return every.join(held, "term").select("term", "doc_id", "text_key", "pos", *here)
    places = texts.select("doc_id", "text_key", F.posexplode("w").alias("pos", "term")).join(terms, "term")
    mine = places.distinct().groupBy(F.col("doc_id").alias("d"), F.col("text_key").alias("k")).agg(F.collect_list(F.struct("pos", "term", "keep")).alias("hits"))
    found = texts.join(mine, texts.doc_id.eqNullSafe(mine.d) & (texts.text_key == mine.k)).select("doc_id", "text_key", "w", F.inline("hits"))
    ends = texts.select(F.lit(END).alias("term"), "doc_id", "text_key", F.size("w").alias("pos"), F.lit(None).cast("int").alias("around_from"), F.lit(None).cast("array<string>").alias("around"))
    return found.select("term", "doc_id", "text_key", "pos", *here).unionByName(ends)


def exact_matches(postings: DataFrame, plan: DataFrame, broadcast_rows: int) -> DataFrame:
    """(doc_id, text_key, win_id, start, length): every exact occurrence of every window."""
    first = postings.where("around is not null").join(small(plan.drop("items").withColumnRenamed("term_1", "term"), broadcast_rows), "term")
    first = first.withColumn("start", F.expr("pos - off_1")).where("start >= 0")
    kept = first.select(F.col("doc_id").alias("d"), F.col("text_key").alias("k"), "win_id", "win", "start", "around_from", "around", "term_2", (F.col("start") + F.col("off_2")).alias("pos_2"))
    second = postings.select("term", "doc_id", "text_key", "pos")
    both = kept.where("term_2 is not null").join(
        second.where(F.col("term") != END),
        F.col("d").eqNullSafe(F.col("doc_id")) & (F.col("k") == F.col("text_key")) & (F.col("pos_2") == F.col("pos")) & (F.col("term_2") == F.col("term")),
        "left_semi",
    )
    found = both.unionByName(kept.where("term_2 is null")).where("start >= 0 and slice(around, greatest(start - around_from + 1, 1), size(win)) = win")
    return found.select(F.col("d").alias("doc_id"), F.col("k").alias("text_key"), "win_id", "start", F.size("win").alias("length")).distinct()


def contamination(docs: DataFrame, items: DataFrame, window_words: int = 10, id_col: str = "doc_id", text_col: str = "text", item_id_col: str = "item_id", item_text_col: str = "text", broadcast_rows: int = 500_000) -> DataFrame:
    """One row per row of docs: doc_id, text_key, n_words, n_hit, items (sorted strings).

    A word inside any occurrence of any window is hit. Null and empty texts have no words and no
    hits; without items nothing is hit; repeated rows get equal results; a null id is kept.
    """
    work = Workspace(docs.sparkSession, "decontaminate")
    windows = work.cut(item_windows(items, window_words, item_id_col, item_text_col), "windows")
    plan = work.cut(rarest_terms(docs, windows, broadcast_rows, id_col, text_col), "plan")
    wanted = plan.select(F.col("term_1").alias("term"), F.lit(True).alias("keep")).union(plan.select("term_2", F.lit(False)).where("term_2 is not null"))
    wanted = wanted.groupBy("term").agg(F.max("keep").alias("keep")).union(docs.sparkSession.range(1).select(F.lit(END), F.lit(False)))
    postings = work.cut(build_postings(docs, work.cut(wanted, "wanted"), window_words - 1, broadcast_rows, id_col, text_col), "postings")
    found = work.cut(exact_matches(postings, plan, broadcast_rows), "matches")
    by_doc = ["doc_id", "text_key"]
    spans = found.groupBy(*by_doc, "start").agg((F.col("start") + F.max("length")).alias("end"))
    before = F.max("end").over(W.partitionBy(*by_doc).orderBy("start").rowsBetween(W.unboundedPreceding, -1))
    hit = spans.withColumn("seen", F.coalesce(before, F.lit(0))).groupBy(*by_doc).agg(F.sum(F.expr("greatest(end - greatest(start, seen), 0)")).alias("n_hit"))
    named = found.select(*by_doc, "win_id").distinct().join(small(plan.select("win_id", "items"), broadcast_rows), "win_id")
    listed = named.select(*by_doc, F.explode("items").alias("item")).groupBy(*by_doc).agg(F.sort_array(F.collect_set("item")).alias("items"))
    marks = hit.join(listed, (hit.doc_id.eqNullSafe(listed.doc_id)) & (hit.text_key == listed.text_key)).select(hit.doc_id.alias("d"), hit.text_key.alias("k"), "n_hit", "items")
    every = postings.where(F.col("term") == END).select(*by_doc, F.col("pos").cast("long").alias("n_words"))
    joined = every.join(marks, every.doc_id.eqNullSafe(marks.d) & (every.text_key == marks.k), "left")
    return joined.select(*by_doc, "n_words", F.coalesce("n_hit", F.lit(0)).cast("long").alias("n_hit"), F.coalesce("items", F.array().cast("array<string>")).alias("items"))


def proximity_matches(docs: DataFrame, items: DataFrame, window_words: int = 10, slop: int = 5, id_col: str = "doc_id", text_col: str = "text", broadcast_rows: int = 500_000) -> DataFrame:
    """(doc_id, item, pos): some span of window_words + slop words around pos, the position of a
    window's rarest term, holds all words of the window, in any order. Exact matches are among them.

    Null and empty texts match nothing, nor do items without words or without an id; rows that
    repeat each other give their matches once; a null doc_id is kept; an empty table gives no rows.
    """
    work = Workspace(docs.sparkSession, "proximity")
    windows = work.cut(item_windows(items, window_words, text_col=text_col), "windows")
    plan = work.cut(rarest_terms(docs, windows, broadcast_rows, id_col, text_col), "plan")
    span = window_words + slop
    terms = plan.select(F.col("term_1").alias("term"), F.lit(True).alias("keep")).distinct()
    near = build_postings(docs, work.cut(terms, "terms"), span - 1, broadcast_rows, id_col, text_col).where("around is not null").join(small(plan.withColumnRenamed("term_1", "term"), broadcast_rows), "term")
    near = near.where("size(array_except(win, around)) = 0").where(
        f"exists(sequence(1, greatest(size(around) - {span - 1}, 1)), s -> size(array_except(win, slice(around, s, {span}))) = 0)"
    )
    return near.select("doc_id", F.explode("items").alias("item"), "pos").distinct()
