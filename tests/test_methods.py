"""Worked examples, exact baselines and invariants of the phrase-mining methods."""

import math
import random

import pytest
from pyspark.sql import functions as F

from phraselens.config import MiningConfig
from phraselens.functions.phrases import encode_block, lookup_block, phrase_offset, with_dense_ids
from phraselens.functions.scoring import and_log_score, and_score, or_score, symmetric_sums
from phraselens.operators import baselines as B
from phraselens.operators import index as I
from phraselens.operators import metrics as M
from phraselens.operators import query as Q
from phraselens.operators import smj as S
from phraselens.operators.iocost import PAGE_BYTES, simulate
from phraselens.operators.nra import _read, nra_sequential, nra_topk
from phraselens.plans.planner import choose_method, plan_text
from phraselens.streaming import incremental as N

LISTS = "feature string, phrase_id long, cooc long, df long, prob double"


def made_lists(spark, lists: dict):
    rows = [(f, i, int(p * 10_000), 10_000, p) for f, entries in lists.items() for i, p in entries]
    return I.score_lists(spark.createDataFrame(rows, LISTS))


def test_record_offsets(spark):
    assert phrase_offset(1) == (1, 50) and phrase_offset(2) == (51, 100) and phrase_offset(77) == (76 * 50 + 1, 77 * 50)
    phrases = spark.createDataFrame([(1, "a b"), (2, "x" * 50), (3, "é ü")], "phrase_id long, phrase string")
    assert {tuple(r) for r in lookup_block(encode_block(phrases), phrases).collect()} == {tuple(r) for r in phrases.collect()}
    assert len(encode_block(phrases).first()["block"]) == 150
    with pytest.raises(Exception, match="does not fit"):
        encode_block(spark.createDataFrame([(1, "x" * 51)], phrases.schema)).collect()


def test_list_order_and_ties(spark):
    got = made_lists(spark, {"w": [(1987, 0.5), (1134, 0.5), (7, 0.9)]}).orderBy("rank").collect()
    assert [r["phrase_id"] for r in got] == [7, 1134, 1987]
    by_id = I.id_lists(made_lists(spark, {"w": [(1987, 0.5), (1134, 0.5), (7, 0.9)]}), 0.5)
    assert [r["phrase_id"] for r in by_id.at(0.5).collect()] == [7, 1134]
    with pytest.raises(ValueError):
        by_id.at(0.2)


def test_missing_entry_in_and(spark):
    lists = made_lists(spark, {"a": [(1, 0.5), (2, 0.9)], "b": [(1, 0.5)]})
    qs = Q.query_frame(spark, [(1, ["a", "b"], "AND"), (2, ["a", "b"], "OR")])
    got = {(r["query_id"], r["phrase_id"]): r["score"] for r in S.smj_scores(lists, qs).collect()}
    assert got == {(1, 1): pytest.approx(math.log(0.25)), (2, 1): pytest.approx(1.0), (2, 2): pytest.approx(0.9)}


def test_inclusion_exclusion(spark):
    probs = F.array(F.lit(0.5), F.lit(0.4), F.lit(0.2))
    row = spark.range(1).select(
        *(or_score(probs, o).alias(f"o{o}") for o in (1, 2, 3, "full")), and_score(probs).alias("a"), and_log_score(probs).alias("l"), symmetric_sums(probs).alias("e")
    ).first()
    assert (row["o1"], row["o2"], row["o3"]) == pytest.approx((1.1, 0.72, 0.76)) and row["ofull"] == pytest.approx(0.76)
    assert row["a"] == pytest.approx(0.04) and math.exp(row["l"]) == pytest.approx(0.04) and row["e"] == pytest.approx([1, 1.1, 0.38, 0.04])


def test_worked_bounds():
    """The published example: read so far two lists, which two phrases are the best is settled."""
    one = [(1, 0.12167), (50, 0.0333)]
    two = [(103, 0.26), (5, 0.113), (1, 0.033)]
    full = _read({0: one, 1: two}, "OR", 2, 2, 1, "open", False)
    assert set(full["phrase_ids"]) == {1, 103}
    assert 0.113 + 0.0333 == pytest.approx(0.1463) and 0.1463 < 0.15467 and 0.26 + 0.0333 == pytest.approx(0.2933)


def test_ties_can_stop_early():
    ones = {p: [(i, 1.0) for i in range(1, 100)] for p in (0, 1)}
    ones = {p: [(i, 0.0) for i, _ in x] for p, x in ones.items()}  # logarithms
    got = _read(ones, "AND", 2, 5, 1, "closed", False)
    assert got["phrase_ids"] == [1, 2, 3, 4, 5] and got["depth"] <= 12


@pytest.mark.parametrize("batch,fraction", [(3, 1.0), (7, 0.5), (1000, 0.3)])
def test_bounded_reading_equals_merging(spark, batch, fraction):
    rng = random.Random(batch)
    lists = {f: [(i, rng.choice([0.1, 0.25, 0.5, 0.75, 1.0, rng.random()])) for i in rng.sample(range(1, 120), 80)] for f in "abcd"}
    ranked = made_lists(spark, lists).persist()
    qs = Q.query_frame(spark, [(1, ["a", "b"], "AND"), (2, ["a", "b"], "OR"), (3, ["a", "b", "c", "d"], "OR"), (4, ["b", "c", "d"], "AND"), (5, ["a", "zz"], "AND"), (6, ["a", "zz"], "OR"), (7, ["d"], "AND")])
    want = sorted(tuple(r) for r in S.smj_topk(I.truncate_lists(ranked, fraction), qs).select("query_id", "rank", "phrase_id").collect())
    got, stats = nra_topk(ranked, qs, fraction=fraction, batch=batch)
    assert sorted(tuple(r) for r in got.select("query_id", "rank", "phrase_id").collect()) == want
    assert all(r["depth"] <= r["available"] for r in stats.collect())
    sets = {}
    for q, _, i in want:
        sets.setdefault(q, set()).add(i)
    runs = {r["query_id"]: set(r["phrase_ids"]) for r in nra_sequential(ranked, qs, fractions=(fraction,), prune_every=batch).collect()}
    assert {q: s for q, s in runs.items() if s} == sets
    free, _ = B.random_access_topk(ranked, qs, block=10, fraction=fraction)
    assert sorted((r["query_id"], r["rank"], r["phrase_id"]) for r in free.collect()) == want


def test_bounds_hold(spark):
    rng = random.Random(8)
    lists = made_lists(spark, {f: [(i, rng.random()) for i in rng.sample(range(60), 50)] for f in "ab"})
    qs = Q.query_frame(spark, [(1, ["a", "b"], "OR")])
    true = {r["phrase_id"]: r["score"] for r in S.smj_scores(lists, qs).collect()}
    for r in nra_topk(lists, qs, batch=5, finalize="bounds")[0].collect():
        assert r["lo"] - 1e-9 <= true[r["phrase_id"]] <= r["hi"] + 1e-9


def test_merge_joins_equal_aggregation(spark):
    rng = random.Random(5)
    lists = made_lists(spark, {f: [(i, rng.random()) for i in rng.sample(range(60), 40)] for f in "abc"})
    for op in ("AND", "OR"):
        by_join = [r["phrase_id"] for r in S.smj_join_topk(lists, ["a", "b", "c"], op).collect()]
        by_agg = [r["phrase_id"] for r in S.smj_topk(lists, Q.query_frame(spark, [(1, ["a", "b", "c"], op)])).orderBy("rank").collect()]
        assert by_join == by_agg


def test_measures(spark):
    marked = spark.createDataFrame([(1, i + 1, c) for i, c in enumerate([True, False, True, False, False])], "query_id long, rank int, correct boolean")
    got = M.per_query(marked, spark.createDataFrame([(1, "AND"), (2, "AND")], "query_id long, op string")).orderBy("query_id").collect()
    assert (got[0]["precision"], got[0]["rr"]) == (0.4, 1.0)
    assert got[0]["ap"] == pytest.approx(0.3333, abs=1e-4) and got[0]["ndcg"] == pytest.approx(0.5087, abs=1e-4)
    assert got[1]["ndcg"] == got[1]["ap"] == got[1]["rr"] == 0.0


def test_disk_model():
    per_page = PAGE_BYTES // 12
    assert per_page == 2730
    assert simulate([(0, 1)]) == (1, 1, 11.0)  # the page at random, the next by lookahead
    assert simulate([(0, r) for r in range(1, 2 * per_page + 1)]) == (1, 1, 11.0)
    assert simulate([(0, 1), (1, 1), (0, 2), (1, 2)]) == (2, 2, 22.0)
    assert simulate([(0, 1), (0, 10 * per_page + 1)], lookahead=0) == (0, 2, 20.0)
    assert simulate([(0, 1), (0, per_page + 1), (0, 1)], cache_pages=1, lookahead=0) == (1, 2, 21.0)


def test_updates(spark):
    lists = spark.createDataFrame([("a", 1, 2, 4, 0.5), ("a", 2, 2, 2, 1.0)], LISTS)
    d_df = spark.createDataFrame([(1, 1), (2, -2)], "phrase_id long, d_df long")
    d_cooc = spark.createDataFrame([("a", 1, 1), ("a", 2, -2)], "feature string, phrase_id long, d_cooc long")
    got = [tuple(r) for r in N.corrected(lists, d_df, d_cooc).collect()]
    assert got == [("a", 1, 3, 5, 0.6)]


def test_streamed_updates_equal_a_batch(spark, tmp_path):
    docs = [(i, " ".join(random.Random(i % 7).choices("a b c d e".split(), k=20))) for i in range(30)]
    frame = spark.createDataFrame(docs, "doc_id long, text string")
    index = I.PhraseIndex(frame, MiningConfig(min_df=2, max_len=2), name="small")
    ups = spark.createDataFrame([(i + 100, t, 1) for i, t in docs[:9]] + [(i, t, -1) for i, t in docs[5:12]], "doc_id long, text string, sign int")
    ups.repartition(3).write.parquet(str(tmp_path / "in"))
    stream = spark.readStream.schema(ups.schema).option("maxFilesPerTrigger", 1).parquet(str(tmp_path / "in"))
    N.accumulate(stream, index.phrases, str(tmp_path / "out"), str(tmp_path / "check"), index.cfg).awaitTermination()
    got, want = N.accumulated(spark, str(tmp_path / "out")), N.delta_counts(ups, index.phrases, index.cfg)
    for a, b in zip(got, want):
        assert sorted(map(tuple, a.collect())) == sorted(map(tuple, b.collect()))
    after = [(i, t) for i, t in docs if i not in range(5, 12)] + [(i + 100, t) for i, t in docs[:9]]
    fresh = spark.createDataFrame(after, frame.schema)
    from phraselens.functions.features import word_features
    from phraselens.functions.phrases import doc_phrases

    forward = doc_phrases(fresh, index.cfg).join(index.phrases.select("phrase", "phrase_id"), "phrase")
    sizes = forward.groupBy("phrase_id").agg(F.count("*").alias("df"))
    rebuilt = I.score_lists(I.conditional(I.cooccurrence(word_features(fresh), forward), sizes))
    flushed = N.flush(index.lists().drop("rank"), index.phrases, *got)[1]
    pick = ("feature", "phrase_id", "cooc", "df", "rank")
    assert sorted(tuple(r) for r in flushed.select(*pick).collect()) == sorted(tuple(r) for r in rebuilt.select(*pick).collect())


def test_dense_ids_do_not_depend_on_partitions(spark):
    words = [f"w{i * 7919 % 1000:04d}" for i in range(1000)]
    for n in (1, 5, 16):
        got = with_dense_ids(spark.createDataFrame([(w,) for w in words], "w string").repartition(n), "w", "id").collect()
        assert sorted((r["w"], r["id"]) for r in got) == [(w, i + 1) for i, w in enumerate(sorted(words))]


@pytest.mark.parametrize("coalesce", ["true", "false"])
def test_dense_ids_of_a_large_dictionary(spark, coalesce):
    """Many range partitions, with and without partitions merged at run time."""
    before = {k: spark.conf.get(k) for k in ("spark.sql.adaptive.coalescePartitions.enabled", "spark.sql.shuffle.partitions")}
    spark.conf.set("spark.sql.adaptive.coalescePartitions.enabled", coalesce)
    spark.conf.set("spark.sql.shuffle.partitions", "64")
    try:
        words = spark.range(400_000).select(F.md5(F.col("id").cast("string").cast("binary")).alias("w"))
        got = with_dense_ids(words, "w", "id").agg(F.count("*").alias("n"), F.countDistinct("id").alias("d"), F.min("id").alias("lo"), F.max("id").alias("hi")).first()
        assert tuple(got) == (400_000, 400_000, 1, 400_000)
        first = with_dense_ids(words, "w", "id").where("id <= 1000").orderBy("id").collect()
        assert [r["w"] for r in first] == [r["w"] for r in words.orderBy("w").limit(1000).collect()]
    finally:
        for k, v in before.items():
            spark.conf.set(k, v)


@pytest.mark.parametrize("cfg", [MiningConfig(min_df=3), MiningConfig(min_df=4, count="tf", stopwords=("b", "e")), MiningConfig(min_df=3, min_len=1, max_bytes=5), MiningConfig(min_df=3, within="line")])
def test_levels_give_the_same_dictionary(spark, cfg):
    from phraselens.functions.phrases import dictionary, doc_phrases, frequent_doc_phrases

    rng = random.Random(3)
    docs = spark.createDataFrame([(i, " ".join(rng.choice("abcdefg\n") for _ in range(rng.randint(0, 40)))) for i in range(60)] + [(99, None)], "doc_id long, text string")
    flat, levels = doc_phrases(docs, cfg), frequent_doc_phrases(docs, cfg)
    want = sorted(map(tuple, dictionary(flat, cfg).collect()))
    assert want and sorted(map(tuple, dictionary(levels, cfg).collect())) == want
    kept = flat.join(dictionary(flat, cfg).select("phrase"), "phrase", "left_semi").select("doc_id", "phrase", "n_words", "tf")
    assert sorted(map(tuple, levels.collect())) == sorted(map(tuple, kept.collect()))


@pytest.mark.parametrize("op", ["AND", "OR"])
def test_one_query_forms_agree(op):
    """Merging and bounded reading in memory, over random lists with many ties."""
    import numpy as np

    from phraselens.operators.timing import bounded_once, merge_once

    rng = np.random.default_rng(5)
    for turn in range(200):
        r, k = int(rng.integers(1, 5)), int(rng.integers(1, 7))
        lists = {}
        for p in range(r):
            ids = rng.permutation(60)[: int(rng.integers(0, 60))]
            prob = rng.choice([1.0, 0.5, 0.25, 0.2, 0.1], len(ids))
            order = np.lexsort((ids, -prob))
            if len(ids):
                lists[p] = (ids[order], prob[order])
        want = merge_once([(i[np.argsort(i)], q[np.argsort(i)]) for i, q in lists.values()], op, r, k)
        got, done, _ = bounded_once({p: (i, np.log(q) if op == "AND" else q) for p, (i, q) in lists.items()}, op, r, k, 5)
        assert sorted(got) == sorted(want), (turn, r, k)
        assert all(done[p] <= len(lists[p][0]) for p in lists)


def test_list_storage(spark, sf):
    """Reads of list heads push features and ranks; merge joins of bucketed lists shuffle nothing."""
    from phraselens.plans import phrase_queries as P

    assert tuple(P.QUERIES["list_reads_pushed_down"](spark, sf).first()) == (True, True)
    lists = P.bucketed_lists(spark, sf).hint("merge")
    for op in ("AND", "OR"):
        assert "Exchange hashpartitioning" not in plan_text(S.smj_join_topk(lists, ["lang:en", "source:src0"], op))


def test_ranks_in_parts(spark):
    rng = random.Random(2)
    lists = spark.createDataFrame([("f", i, 1, 1, rng.choice([0.0625, 0.5, 1.0, rng.random()])) for i in range(300)], LISTS)
    pick = ("phrase_id", "rank")
    assert sorted(map(tuple, I.score_lists_in_parts(lists, 7, least=1).select(*pick).collect())) == sorted(map(tuple, I.score_lists(lists).select(*pick).collect()))


def test_single_features_are_exact_and_operators_agree(spark, sf):
    from phraselens.plans import corpora as C

    index = C.documents_index(spark, sf, MiningConfig(min_df=3))
    qs = Q.query_frame(spark, [(1, ["the"], "AND"), (2, ["the"], "OR")])
    lists = index.lists(qs.select(F.explode("features").alias("feature")), "the")
    exact = {r["phrase_id"]: r["score"] for r in Q.exact_interestingness(Q.select_docs(index.features, qs.where("query_id = 1")), index.forward, index.phrases).collect()}
    for r in S.smj_scores(lists, qs).collect():
        assert (math.exp(r["score"]) if r["query_id"] == 1 else r["score"]) == pytest.approx(exact[r["phrase_id"]])
    assert lists.where("prob <= 0 or prob > 1").count() == 0


def test_plans(spark, sf):
    from phraselens.plans import corpora as C

    index = C.documents_index(spark, sf, MiningConfig(min_df=3))
    qs = Q.query_frame(spark, [(1, ["the", "of"], "AND")])
    lists = index.lists(qs.select(F.explode("features").alias("feature")), "plan")
    text = plan_text(S.smj_topk(lists, qs))
    assert "Python" not in text and "SinglePartition" not in text and "WindowGroupLimit" in text
    assert "PushedFilters: [IsNotNull(feature), EqualTo(feature,the)" in plan_text(lists.where("feature = 'the'").select("phrase_id"))


def test_choice_of_method():
    assert choose_method(0.2, 5_000_000) == "smj" and choose_method(0.5, 5_000_000) == "nra"
    assert choose_method(0.8, 3000) == "smj" and choose_method(0.95, 3000) == "nra" and choose_method(0.1, 10, in_memory=False) == "nra"
    assert I.entry_bits(1024) == 74 and I.entry_bits(1025) == 75


def test_record_source(spark, tmp_path):
    from phraselens.sources.records import PhraseRecords

    spark.dataSource.register(PhraseRecords)
    rows = [(i, f"phrase é {i}") for i in range(1, 31)]
    path = str(tmp_path / "block")
    spark.createDataFrame(rows, "phrase_id long, phrase string").repartition(3).write.format("phrase_records").option("path", path).mode("overwrite").save()
    got = spark.read.format("phrase_records").option("path", path).option("rows", 7).load()
    assert sorted(map(tuple, got.collect())) == rows and (tmp_path / "block").stat().st_size == 30 * 50


def test_event_streams(spark, sf, tmp_path):
    from phraselens.streaming.events import clicks_with_purchases, counts_by_hour, without_duplicates

    events = spark.read.parquet(f"{sf}/events.parquet")
    events.union(events).repartition(2).write.parquet(str(tmp_path / "in"))

    def read():
        return spark.readStream.schema(events.schema).parquet(str(tmp_path / "in"))

    def result(stream, name):
        stream.writeStream.format("memory").queryName(name).outputMode("append").option("checkpointLocation", str(tmp_path / name)).trigger(availableNow=True).start().awaitTermination()
        return spark.table(name)

    assert result(without_duplicates(read(), ["event_id"]), "once").count() == events.count()
    hours = result(counts_by_hour(read()), "hours")
    assert 0 < hours.agg(F.sum("n")).first()[0] <= 2 * events.count()
    pairs = result(clicks_with_purchases(read().where("event_type = 'click'"), read().where("event_type = 'purchase'")), "pairs").distinct()
    a, b = events.where("event_type = 'click'"), events.where("event_type = 'purchase'").withColumnsRenamed({"user_id": "u", "event_id": "e", "ts": "t"})
    want = a.join(b, F.expr("user_id = u and t between ts and ts + interval 1 hour")).select("event_id", "e")
    assert sorted(map(tuple, pairs.collect())) == sorted(map(tuple, want.collect()))
