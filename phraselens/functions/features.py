"""Features of documents: words, and metadata facets written name:value."""

from __future__ import annotations

from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from phraselens.functions.phrases import tokens


def word_features(docs: DataFrame) -> DataFrame:
    """(doc_id, feature), each word of a document once."""
    return tokens(docs).select("doc_id", F.explode(F.array_distinct("words")).alias("feature"))


def facet_features(frame: DataFrame, facets: dict[str, str], doc_id: str = "doc_id") -> DataFrame:
    """(doc_id, feature) for columns or expressions; nulls make no feature."""
    bag = F.array(*(F.when(F.expr(c).isNotNull(), F.concat(F.lit(f"{name}:"), F.expr(c).cast("string"))) for name, c in facets.items()))
    return frame.select(F.col(doc_id).alias("doc_id"), F.explode(F.array_distinct(F.array_compact(bag))).alias("feature")).distinct()


def bucket_expression(column: str, edges: list[float]) -> str:
    """SQL for the number of edges that are not above the column's value."""
    return "(" + " + ".join(f"cast({column} >= {e} as int)" for e in edges) + ")"


def quantile_edges(frame: DataFrame, column: str, parts: int) -> list[float]:
    """Inner edges of equal-frequency buckets, approximate; one small row on the driver."""
    return frame.stat.approxQuantile(column, [i / parts for i in range(1, parts)], 0.001)
