"""The pre-computed index: conditional probabilities P(feature | phrase), as lists per feature."""

from __future__ import annotations

from dataclasses import dataclass
from functools import cached_property

from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import Window as W
from pyspark.sql import functions as F

from phraselens.config import ENTRY_BYTES, MiningConfig
from phraselens.functions.blocks import count_phrases, find_phrases, fits, known_hashes, word_counts, words_of, write_blocks
from phraselens.functions.features import word_features
from phraselens.functions.phrases import dictionary, frequent_doc_phrases, with_dense_ids
from phraselens.operators.slices import MOST_GROUPS, Postings, ranked_lists
from phraselens.shared import Tables, broadcast_if_small, per_document


#: Row groups of list tables.
LIST_GROUP_BYTES = 1 << 20


def cooccurrence(features: DataFrame, phrase_docs: DataFrame, count: str = "df", salt: int = 0, gather: bool = True) -> DataFrame:
    """(feature, phrase_id, cooc): in how many documents (or how often there) both occur.

    Both sides meet on doc_id, a document's features gathered (``gather``, for some features, not a whole vocabulary); pairs are counted in each task before the shuffle. ``salt`` splits
    very frequent features' counts over that many more keys on the way.
    """
    amount = F.count("*") if count == "df" else F.sum("tf")
    pairs = per_document(features, phrase_docs) if gather else features.join(phrase_docs, "doc_id")
    if salt:
        part = pairs.groupBy("feature", "phrase_id", F.pmod(F.xxhash64("doc_id"), F.lit(salt)).alias("_salt")).agg(amount.alias("n"))
        return part.groupBy("feature", "phrase_id").agg(F.sum("n").alias("cooc"))
    return pairs.groupBy("feature", "phrase_id").agg(amount.alias("cooc"))


def conditional(cooc: DataFrame, phrases: DataFrame, count: str = "df") -> DataFrame:
    """(feature, phrase_id, cooc, df, prob): prob = cooc / df. Zeros never arise: a pair that
    never meets has no row."""
    sizes = phrases.select("phrase_id", F.col(count).alias("df"))
    return cooc.join(broadcast_if_small(sizes), "phrase_id").select("feature", "phrase_id", "cooc", "df", (F.col("cooc") / F.col("df")).alias("prob"))


def without_low(lists: DataFrame, min_prob: float = 0.0, min_cooc: int = 1) -> DataFrame:
    """Lists without entries too weak to matter: the main control of the index's size."""
    return lists.where((F.col("prob") >= min_prob) & (F.col("cooc") >= min_cooc))


def score_lists(lists: DataFrame) -> DataFrame:
    """Entries with rank by falling prob, then phrase_id, within each feature."""
    by = W.partitionBy("feature").orderBy(F.col("prob").desc(), "phrase_id")
    return lists.withColumn("rank", F.row_number().over(by))


def score_lists_in_parts(lists: DataFrame, parts: int = 64, least: int = 200_000) -> DataFrame:
    """The same ranks where lists are too long for one window partition each.

    The order (falling prob, phrase_id) of each list longer than ``least`` is cut at sampled
    quantiles of both, so that even a run of equal probabilities, which every list has at one, is
    sorted by many tasks. A slice's first rank is the number of entries in the slices before it.
    """
    long = lists.groupBy("feature").agg(F.count("*").alias("n"), F.approx_percentile("prob", [i / parts for i in range(1, parts)], 1000).alias("cuts")).where(f"n >= {least}")
    ids = lists.groupBy("feature").agg(F.approx_percentile("phrase_id", [i / parts for i in range(1, parts)], 1000).alias("id_cuts"))
    held = lists.join(broadcast_if_small(long.drop("n").join(ids, "feature")), "feature", "left")
    by_prob = F.size(F.filter(F.coalesce("cuts", F.array().cast("array<double>")), lambda c: c > F.col("prob")))
    by_id = F.size(F.filter(F.coalesce("id_cuts", F.array().cast("array<bigint>")), lambda c: c < F.col("phrase_id")))
    tied = F.array_contains(F.coalesce("cuts", F.array().cast("array<double>")), F.col("prob"))  # a run of equal probabilities is a slice of its own, cut by ID
    sliced = held.withColumn("slice", by_prob * 2 * parts + F.when(tied, 1 + by_id).otherwise(0)).drop("cuts", "id_cuts")
    sizes = sliced.groupBy("feature", "slice").agg(F.count("*").alias("n"))
    above = sizes.withColumn("above", F.coalesce(F.sum("n").over(W.partitionBy("feature").orderBy("slice").rowsBetween(W.unboundedPreceding, -1)), F.lit(0)))
    within = F.row_number().over(W.partitionBy("feature", "slice").orderBy(F.col("prob").desc(), "phrase_id"))
    return sliced.join(above.drop("n"), ["feature", "slice"]).withColumn("rank", (within + F.col("above")).cast("int")).drop("slice", "above")


def list_stats(lists: DataFrame) -> DataFrame:
    """(feature, len)."""
    return lists.groupBy("feature").agg(F.count("*").alias("len"))


def cut_rank(length: str = "len", fraction: str | float = 1.0) -> str:
    """SQL of the last rank a partial list keeps: the fraction of its length, rounded up."""
    return f"cast(greatest(ceil(round({fraction} * {length}, 9)), 1) as int)"


def truncate_lists(ranked: DataFrame, fraction: float) -> DataFrame:
    """The top fraction of each score-ordered list."""
    if fraction >= 1:
        return ranked
    return ranked.join(list_stats(ranked), "feature").where(f"rank <= {cut_rank('len', fraction)}").drop("len")


@dataclass(frozen=True)
class IdLists:
    """ID-ordered lists. Their fraction is fixed when they are built, from the score order."""

    frame: DataFrame
    fraction: float

    def at(self, fraction: float) -> DataFrame:
        if fraction != self.fraction:
            raise ValueError(f"these lists were built at fraction {self.fraction}, not {fraction}")
        return self.frame


def id_lists(ranked: DataFrame, fraction: float = 1.0) -> IdLists:
    kept = truncate_lists(ranked, fraction).drop("rank")
    return IdLists(kept.repartition("feature").sortWithinPartitions("feature", "phrase_id"), fraction)


def write_bucketed(lists: DataFrame, name: str, buckets: int, key: str, order: list[str], path: str | None = None) -> DataFrame:
    """A bucketed, sorted table: by feature for list reads, by phrase_id for merge joins."""
    writer = lists.repartition(buckets, key).write.mode("overwrite").bucketBy(buckets, key).sortBy(*order).format("parquet")
    (writer.option("path", path) if path else writer).saveAsTable(name)
    return lists.sparkSession.table(name)


def index_size(stats: DataFrame, fractions: list[float], vocabulary: int | None = None) -> DataFrame:
    """(fraction, entries, bytes, mean_list_bytes, whole_bytes): at ENTRY_BYTES an entry; whole_bytes
    is the mean list times the vocabulary."""
    grid = stats.sparkSession.createDataFrame([(f,) for f in fractions], "fraction double")
    kept = stats.crossJoin(F.broadcast(grid)).withColumn("kept", F.expr(cut_rank("len", "fraction")))
    words = F.lit(vocabulary) if vocabulary else F.count("*")
    return kept.groupBy("fraction").agg(
        F.sum("kept").alias("entries"), (F.sum("kept") * ENTRY_BYTES).alias("bytes"),
        F.round(F.avg("kept") * ENTRY_BYTES, 6).alias("mean_list_bytes"), F.round(F.avg("kept") * ENTRY_BYTES * words, 3).alias("whole_bytes"),
    )


def entry_bits(n_phrases: int) -> int:
    """Bits of one entry: an ID wide enough for all phrases, and a 64-bit probability."""
    return max(1, (n_phrases - 1).bit_length()) + 64


class PhraseIndex:
    """One version of the index over a corpus: dictionary, forward index and features as tables.

    The forward index and the features are written when they are first asked for; what needs the
    features of a few queries, or postings to pack, reads them off the blocks (``having``,
    ``postings``). Facets are ``name:value``, features without a colon words. Lists are made for the features that are asked for (from their postings, in time that goes
    with the documents that have them) and kept as tables; IDs belong to the version.
    """

    def __init__(self, docs: DataFrame, cfg: MiningConfig = MiningConfig(), features: DataFrame | None = None, name: str = "index", facets: DataFrame | None = None):
        self.cfg, self.docs = cfg, docs
        self.tables = Tables(docs.sparkSession, name)
        self._own, self._facets = features is None, facets
        given = word_features(docs) if features is None else features
        self._given = given if facets is None else given.unionByName(facets)
        self._blocks = write_blocks(docs, cfg, self.tables) if fits(docs) else None
        held = None if self._blocks is None else count_phrases(self._blocks, cfg)
        if held is None:
            held = dictionary(self._levels, cfg)
        self.phrases = self.tables.write(with_dense_ids(held, "phrase", "phrase_id", tables=self.tables), "phrases")
        self._lists: dict = {}

    @cached_property
    def _levels(self) -> DataFrame:
        """Rows of frequent phrases, level by level: where IDs repeat or phrases are too many to send."""
        return frequent_doc_phrases(self.docs, self.cfg, self.tables)

    @cached_property
    def _known(self):
        return None if self._blocks is None else known_hashes(self.phrases)

    @property
    def postings(self) -> Postings | DataFrame:
        """What slices are packed from: the blocks, or the forward index where they do not serve."""
        return self.forward if self._known is None else Postings(self._blocks, self.phrases, self.cfg, self._known)

    @cached_property
    def forward(self) -> DataFrame:
        """(doc_id, phrase_id, tf), made when first asked for."""
        found = None if self._known is None else find_phrases(self._blocks, self.phrases, self.cfg, self._known)
        if found is None:
            found = self._levels.join(broadcast_if_small(self.phrases.select("phrase_id", "phrase")), "phrase").select("doc_id", "phrase_id", "tf")
        made = self.tables.write(found, "forward")
        for name in (f"{kind}-{n}" for kind in ("level", "alive") for n in range(self.cfg.min_len, self.cfg.max_len + 1)):
            self.tables.drop(name)
        return made

    @cached_property
    def features(self) -> DataFrame:
        """(doc_id, feature), written when first asked for."""
        return self.tables.write(self._given, "features")

    def having(self, names: list[str]) -> DataFrame:
        """(doc_id, feature) of some features, written once for each set of them."""
        names = sorted(set(names))
        key = ("features", *names)
        if key not in self._lists:
            if self._blocks is None or not self._own or not names:
                return self.features.join(F.broadcast(self.features.sparkSession.createDataFrame([(f,) for f in names], "feature string")), "feature", "left_semi").select("doc_id", "feature")
            found, told = words_of(self._blocks, [f for f in names if ":" not in f] or [""]), [f for f in names if ":" in f]
            if told and self._facets is not None:
                found = found.unionByName(self._facets.where(F.col("feature").isin(told)).select("doc_id", "feature"))
            self._lists[key] = self.tables.write(found, f"features-{len(self._lists)}")
        return self._lists[key]

    def word_counts(self) -> DataFrame:
        """(feature, n): how many documents have each word."""
        if self._blocks is None or not self._own:
            return self.features.where("feature not like '%:%'").groupBy("feature").agg(F.count("*").alias("n"))
        return word_counts(self._blocks)

    def lists(self, features: DataFrame | None = None, key: str = "all") -> DataFrame:
        """Score lists of the given features (all of them if None), built once for each key."""
        if key not in self._lists and self._sliced(features, key):
            return self._lists[key]
        if key not in self._lists:
            held = self.features if features is None else self.features.join(broadcast_if_small(features.select("feature").distinct()), "feature", "left_semi")
            made = conditional(cooccurrence(held, self.forward, self.cfg.count, gather=features is not None), self.phrases, self.cfg.count)
            # the window leaves each file sorted by (feature, rank); small row groups let a read of a list's head skip the rest
            self._lists[key] = self.tables.write(score_lists(made), f"lists-{key}", group_bytes=LIST_GROUP_BYTES)
        return self._lists[key]

    def _sliced(self, features: DataFrame | None, key: str) -> bool:
        """Whether the lists could be counted on slices: documents with IDs of their own, and no more
        features than one pass counts."""
        if features is None or self.cfg.count != "df" or self._blocks is None:
            return False
        names = [r[0] for r in features.select("feature").distinct().limit(MOST_GROUPS + 1).collect() if r[0] is not None]
        if not 0 < len(names) <= MOST_GROUPS:
            return False
        self._lists[key] = self.tables.write(ranked_lists(self.having(names), sorted(names), self.postings, self.phrases, self.tables), f"lists-{key}", group_bytes=LIST_GROUP_BYTES)
        return True


_VERSIONS: dict = {}


def shared_index(spark: SparkSession, key: tuple, make) -> PhraseIndex:
    """The index of a key (a corpus and its settings), built on first use in this session."""
    key = (spark.sparkContext.applicationId, *key)
    if key not in _VERSIONS:
        _VERSIONS[key] = make()
    return _VERSIONS[key]
