"""Queries of the training-data operators, and their DuckDB SQL where SQL can express them."""

from __future__ import annotations

from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F

from phraselens.llm.workspace import table


def op1_pii(spark: SparkSession, sf_dir: str) -> DataFrame:
    from phraselens.llm.pii import find_personal_data

    found = find_personal_data(table(spark, sf_dir, "documents"))
    return found.select("doc_id", "n_email", "n_ip", "n_card", "n_phone", F.sha2("base_spans", 256).alias("base_sha256"), "spans")


def op2_simhash(spark: SparkSession, sf_dir: str) -> DataFrame:
    from phraselens.llm.simhash_dedup import near_duplicate_classes

    found = near_duplicate_classes(table(spark, sf_dir, "documents"))
    return found.select("doc_id", F.lower(F.lpad(F.hex("fingerprint"), 16, "0")).alias("fingerprint"), "component_id")


def op7_decontaminate(spark: SparkSession, sf_dir: str) -> DataFrame:
    from phraselens.llm.decontaminate import contamination

    found = contamination(table(spark, sf_dir, "documents"), table(spark, sf_dir, "benchmark"))
    return found.select(
        "doc_id", "n_words", "n_hit", F.size("items").cast("long").alias("n_items"),
        F.sha2(F.concat_ws(",", "items"), 256).alias("items_sha256"), (F.col("n_hit") > 0).alias("contaminated"),
    )


OP7_SQL = r"""
WITH low(a, b) AS (SELECT 'ABCDEFGHIJKLMNOPQRSTUVWXYZ', 'abcdefghijklmnopqrstuvwxyz'),
d AS (SELECT doc_id, regexp_extract_all(translate(coalesce(text, ''), a, b), '[^\x00-\x2F\x3A-\x60\x7B-\x7F]+') AS w FROM documents, low),
i AS (SELECT item_id, regexp_extract_all(translate(coalesce(text, ''), a, b), '[^\x00-\x2F\x3A-\x60\x7B-\x7F]+') AS w FROM benchmark, low),
win AS (SELECT DISTINCT item_id, array_to_string(w[s:s + 9], ' ') AS x, least(len(w), 10) AS n
        FROM (SELECT item_id, w, unnest(range(1, greatest(len(w) - 9, 1) + 1)) AS s FROM i WHERE len(w) > 0)),
lens AS (SELECT DISTINCT n FROM win),
grams AS (SELECT doc_id, s, n, array_to_string(w[s:s + n - 1], ' ') AS x
          FROM (SELECT doc_id, w, n, unnest(range(1, len(w) - n + 2)) AS s FROM d, lens WHERE len(w) >= n)),
hits AS (SELECT doc_id, s, g.n, item_id FROM grams g JOIN win USING (n, x)),
hit_words AS (SELECT doc_id, count(DISTINCT p) AS n_hit FROM (SELECT doc_id, unnest(range(s, s + n)) AS p FROM hits) GROUP BY 1),
hit_items AS (SELECT doc_id, count(*) AS n_items, string_agg(item, ',' ORDER BY item) AS listed
              FROM (SELECT DISTINCT doc_id, CAST(item_id AS VARCHAR) AS item FROM hits) GROUP BY 1)
SELECT doc_id, CAST(len(w) AS BIGINT) AS n_words, CAST(coalesce(n_hit, 0) AS BIGINT) AS n_hit,
       CAST(coalesce(n_items, 0) AS BIGINT) AS n_items, sha256(coalesce(listed, '')) AS items_sha256,
       coalesce(n_hit, 0) > 0 AS contaminated
FROM d LEFT JOIN hit_words USING (doc_id) LEFT JOIN hit_items USING (doc_id)
"""


def op3_suffix(spark: SparkSession, sf_dir: str) -> DataFrame:
    from phraselens.llm.suffix_dedup import remove_repeated_bytes

    found = remove_repeated_bytes(table(spark, sf_dir, "documents"))
    return found.select("doc_id", F.col("n_units").alias("n_bytes"), "n_removed", "n_spans", F.sha2("kept", 256).alias("kept_sha256"))


def op5_blocks(spark: SparkSession, sf_dir: str) -> DataFrame:
    from phraselens.llm.block_dedup import remove_repeated_windows

    found = remove_repeated_windows(table(spark, sf_dir, "documents"))
    return found.select("doc_id", F.col("n_units").alias("n_words"), "n_removed", F.sha2("kept", 256).alias("kept_sha256"))


OP5_SQL = r"""
WITH d AS (SELECT doc_id, regexp_extract_all(coalesce(text, ''), '[^\x20\x09-\x0D]+') AS w FROM documents),
win AS (SELECT doc_id, s, md5(array_to_string(w[s:s + 49], ' ')) AS x FROM (SELECT doc_id, w, unnest(range(1, len(w) - 48)) AS s FROM d WHERE len(w) >= 50)),
hit AS (SELECT doc_id, s FROM win JOIN (SELECT x, min(doc_id) AS first FROM win GROUP BY x) USING (x) WHERE first < doc_id),
gone AS (SELECT DISTINCT doc_id, unnest(range(s, s + 50)) AS p FROM hit),
lost AS (SELECT doc_id, count(*) AS n, list(p) AS ps FROM gone GROUP BY 1),
kept AS (SELECT doc_id, string_agg(x, ' ' ORDER BY p) AS t FROM (SELECT doc_id, unnest(w) AS x, unnest(range(1, len(w) + 1)) AS p FROM d)
         ANTI JOIN gone USING (doc_id, p) GROUP BY 1)
SELECT doc_id, CAST(len(w) AS BIGINT) AS n_words, CAST(coalesce(n, 0) AS BIGINT) AS n_removed, sha256(coalesce(t, '')) AS kept_sha256
FROM d LEFT JOIN lost USING (doc_id) LEFT JOIN kept USING (doc_id)
"""


def op6_pack(spark: SparkSession, sf_dir: str) -> DataFrame:
    from phraselens.llm.packing import pack

    return pack(table(spark, sf_dir, "documents"))


def op8_shard(spark: SparkSession, sf_dir: str) -> DataFrame:
    from phraselens.llm.sharding import external_shuffle

    dealt = external_shuffle(table(spark, sf_dir, "documents").select("doc_id", "text"))
    text = F.coalesce("text", F.lit("")).cast("binary")
    return dealt.select(
        "doc_id", (F.octet_length(text) + 16).cast("long").alias("size"), F.crc32(text).alias("text_crc32"),
        F.lit("rows").alias("law"), "shard", "slot", F.lit(None).cast("int").alias("grown_shard"),
    )


def op9_quality(spark: SparkSession, sf_dir: str) -> DataFrame:
    from phraselens.llm.quality_cascade import quality

    return quality(table(spark, sf_dir, "documents")).drop("rejected_by")


OP9_SQL = r"""
WITH d AS (SELECT doc_id, coalesce(text, '') AS t, regexp_extract_all(coalesce(text, ''), '[^\x20\x09-\x0D]+') AS w FROM documents),
grams AS (SELECT doc_id, s, array_to_string(w[s:s + 2], ' ') AS g FROM (SELECT doc_id, w, unnest(range(1, len(w) - 1)) AS s FROM d WHERE len(w) > 2)),
often AS (SELECT doc_id, s FROM grams JOIN (SELECT doc_id, g FROM grams GROUP BY 1, 2 HAVING count(*) > 1) USING (doc_id, g)),
rep AS (SELECT doc_id, count(DISTINCT p) AS r FROM (SELECT doc_id, unnest(range(s, s + 3)) AS p FROM often) GROUP BY 1),
l AS (SELECT doc_id, unnest(string_split(t, chr(10))) AS x FROM d),
li AS (SELECT doc_id, count(*) AS n, count(*) - count(DISTINCT x) AS dup FROM l WHERE regexp_matches(x, '[^\x20\x09-\x0D]') GROUP BY 1),
m AS (SELECT doc_id, CAST(len(w) AS BIGINT) AS n_words, CAST(list_sum(list_transform(w, lambda x: length(x))) AS BIGINT) AS wc,
        CAST(length(t) - length(translate(t, '#*$%&|<>', '')) AS BIGINT) AS n_symbols,
        length(t) - length(replace(t, '!', '')) AS bang,
        len(list_filter(w, lambda x: regexp_matches(x, '[A-Z].*[A-Z]') AND NOT regexp_matches(x, '[a-z]'))) AS loud FROM d),
f AS (SELECT doc_id, n_words, coalesce(wc, 0) AS word_chars, n_symbols, coalesce(dup, 0) AS n_dup_lines, coalesce(r, 0) AS n_repeat_words, bang, loud, coalesce(n, 0) AS n
      FROM m LEFT JOIN rep USING (doc_id) LEFT JOIN li USING (doc_id))
SELECT doc_id, n_words, CAST(word_chars AS BIGINT) AS word_chars, n_symbols, CAST(n_dup_lines AS BIGINT) AS n_dup_lines,
       CAST(n_repeat_words AS BIGINT) AS n_repeat_words,
       n_words < 50 OR 100 * n_repeat_words > 50 * n_words AS base_failed,
       NOT (n_words < 50 OR 100 * n_repeat_words > 50 * n_words) AND NOT (10 * n_symbols > 3 * n_words OR 10 * bang > 3 * n_words
            OR 2 * loud > n_words OR 2 * n_dup_lines > n OR word_chars < 2 * n_words OR word_chars > 20 * n_words) AS kept
FROM f
"""


def op4_templates(spark: SparkSession, sf_dir: str) -> DataFrame:
    from phraselens.llm.template_removal import extract_main_text

    return extract_main_text(table(spark, sf_dir, "pages")).withColumn("n_chars", F.length("text").cast("long"))


def op10_toxicity(spark: SparkSession, sf_dir: str) -> DataFrame:
    from phraselens.llm.toxicity_chain import CATEGORIES, score_toxicity

    found = score_toxicity(table(spark, sf_dir, "documents"), table(spark, sf_dir, "labels"))
    return found.select("doc_id", F.col("is_toxic").alias("toxic"), *(F.round(f"p_{c}", 6).alias(f"p_{c}") for c in CATEGORIES), F.col("is_toxic_junk").alias("toxic_junk"))


def queries() -> dict:
    return {
        "op1_pii": op1_pii,
        "op2_simhash": op2_simhash,
        "op3_suffix": op3_suffix,
        "op4_templates": op4_templates,
        "op5_blocks": op5_blocks,
        "op6_pack": op6_pack,
        "op7_decontaminate": op7_decontaminate,
        "op8_shard": op8_shard,
        "op9_quality": op9_quality,
        "op10_toxicity": op10_toxicity,
    }


def oracle_sql() -> dict[str, str]:
    return {"op5_blocks": OP5_SQL, "op7_decontaminate": OP7_SQL, "op9_quality": OP9_SQL}
