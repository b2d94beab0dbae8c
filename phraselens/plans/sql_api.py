"""The methods from SQL: views over an index, and a table function that answers a query."""

from __future__ import annotations

from pyspark.sql import DataFrame

from phraselens.operators.index import PhraseIndex


def register(index: PhraseIndex, lists: DataFrame) -> None:
    """Views phrases, phrase_docs, features and score_lists, and the table function
    interesting_phrases(features, op, k), which merges the lists of the features."""
    spark = lists.sparkSession
    for name, frame in (("phrases", index.phrases), ("phrase_docs", index.forward), ("features", index.features), ("score_lists", lists)):
        frame.createOrReplaceTempView(name)
    spark.sql("""
        CREATE OR REPLACE TEMPORARY FUNCTION interesting_phrases(wanted ARRAY<STRING>, op STRING, k INT)
        RETURNS TABLE (rank INT, phrase_id BIGINT, phrase STRING, score DOUBLE)
        RETURN SELECT s.rank, s.phrase_id, p.phrase, s.score FROM (
            SELECT phrase_id, score, row_number() OVER (ORDER BY round(score, 10) DESC, phrase_id) AS rank FROM (
                SELECT phrase_id, if(interesting_phrases.op = 'AND', sum(ln(prob)), sum(prob)) AS score FROM score_lists
                WHERE array_contains(interesting_phrases.wanted, feature) GROUP BY phrase_id
                HAVING interesting_phrases.op = 'OR' OR count(*) = size(array_distinct(interesting_phrases.wanted)))
            ) s JOIN phrases p ON s.phrase_id = p.phrase_id WHERE s.rank <= interesting_phrases.k""")
