import random

import pytest

from phraselens.config import MiningConfig
from phraselens.functions import blocks as K
from phraselens.functions.phrases import dictionary, doc_phrases
from phraselens.operators.index import PhraseIndex

CONFIGS = [MiningConfig(min_df=3), MiningConfig(min_df=4, count="tf", stopwords=("b", "e")), MiningConfig(min_df=3, min_len=1, max_bytes=5), MiningConfig(min_df=3, within="line"), MiningConfig(min_df=300)]


def _docs(spark, ids):
    rng = random.Random(3)
    return spark.createDataFrame([(i, " ".join(rng.choice(["a", "B", "c", "É", "ж", "f2", "x_y", "\n"]) for _ in range(rng.randint(0, 40)))) for i in ids] + [(99, None), (98, ""), (97, "a")], "doc_id long, text string")


@pytest.mark.parametrize("cfg", CONFIGS)
@pytest.mark.parametrize("size", [100, 12 << 20])
def test_blocks_give_the_same_index(spark, cfg, size, monkeypatch):
    monkeypatch.setattr(K, "BLOCK_BYTES", size)
    docs = _docs(spark, range(60)).repartition(3)
    flat = doc_phrases(docs, cfg)
    want = sorted(map(tuple, dictionary(flat, cfg).collect()))
    index = PhraseIndex(docs, cfg)
    assert index._blocks is not None
    assert sorted(map(tuple, index.phrases.select("phrase", "n_words", "df", "tf").collect())) == want
    rows = index.forward.join(index.phrases.select("phrase_id", "phrase", "n_words"), "phrase_id").select("doc_id", "phrase", "n_words", "tf")
    kept = flat.join(dictionary(flat, cfg).select("phrase"), "phrase", "left_semi").select("doc_id", "phrase", "n_words", "tf")
    assert sorted(map(tuple, rows.collect())) == sorted(map(tuple, kept.collect()))
    assert "_levels" not in index.__dict__


@pytest.mark.parametrize("ids, most", [([*range(50), *range(10)], K.MOST_SENT), (range(60), 3)])
def test_repeated_ids_and_too_many_phrases(spark, ids, most, monkeypatch):
    monkeypatch.setattr(K, "MOST_SENT", most)
    cfg, docs = MiningConfig(min_df=3), _docs(spark, ids)
    index = PhraseIndex(docs, cfg)
    flat = doc_phrases(docs, cfg)
    assert sorted(map(tuple, index.phrases.select("phrase", "n_words", "df", "tf").collect())) == sorted(map(tuple, dictionary(flat, cfg).collect()))
    assert index.forward.count() == flat.join(dictionary(flat, cfg).select("phrase"), "phrase", "left_semi").count()
    assert "_levels" in index.__dict__


def test_updates_of_odd_ids(spark):
    """Large, negative and repeated document IDs: blocks and the plain form count alike."""
    from phraselens.streaming.incremental import delta_counts

    phrases = spark.createDataFrame([(1, "a b"), (2, "b c")], "phrase_id long, phrase string")
    rows = [((1 << 60) + 1, "a b c", 1), (-7, "a b", -1), ((1 << 60) + 2, "b c", 1), (-7, "b c", 1)]
    make = lambda more: spark.createDataFrame(rows + more, "doc_id long, text string, sign int")
    for got, want in zip(delta_counts(make([]), phrases), delta_counts(make([(-7, "", 1), (5, None, 1)]), phrases)):
        assert sorted(map(tuple, got.collect())) == sorted(map(tuple, want.collect())) != []


def test_forward_rows_are_not_shuffled(spark):
    from phraselens.shared import per_document

    rows = spark.createDataFrame([(d, p) for d in range(20) for p in range(3)], "doc_id long, phrase_id long")
    pairs = spark.createDataFrame([(1, 5), (1, 5), (2, None), (99, 6)], "doc_id long, query_id long")
    met = per_document(pairs, rows)
    assert sorted(map(str, met.collect())) == sorted(map(str, rows.join(pairs, "doc_id").collect()))
    assert "BroadcastHashJoin" in met._jdf.queryExecution().executedPlan().toString()
