"""Counting, merging and reading on packed slices against the plain forms."""

import math
import random

import numpy as np
import pytest
from pyspark.sql import functions as F

from phraselens.config import MiningConfig
from phraselens.functions.blocks import count_longer, mined_dictionary, write_blocks
from phraselens.operators import index as I
from phraselens.operators import query as Q
from phraselens.operators import slices as Z
from phraselens.operators import smj as S
from phraselens.shared import Tables

QUERIES = [(1, ["a", "b"], "AND"), (2, ["a", "b", "b"], "OR"), (3, ["c", "nosuchword"], "AND"), (4, ["d", "nosuchword"], "OR"), (5, ["e"], "AND")] + [(n, [f"w{n}", "a"], "OR") for n in range(6, 90)]


@pytest.fixture(scope="module")
def index(spark):
    rng = random.Random(5)
    docs = spark.createDataFrame([(i * 7 - 50, " ".join(rng.choice("abcde") for _ in range(rng.randint(0, 12)))) for i in range(120)], "doc_id long, text string")
    return I.PhraseIndex(docs, MiningConfig(min_df=3), name="sliced")


def rows(frame, *columns):
    return sorted(tuple(round(x, 9) if isinstance(x, float) else x for x in r) for r in frame.select(*columns).collect())


@pytest.mark.parametrize("most", [Z.MOST_BYTES, 0])
def test_lists_on_slices(spark, index, most, monkeypatch):
    monkeypatch.setattr(Z, "MOST_BYTES", most)
    columns = ("feature", "phrase_id", "cooc", "df", "prob", "rank")
    names = ["nosuchword", *"abcde", *(f"x{n}" for n in range(70)), "z"]
    got = Z.ranked_lists(index.features, names, index.forward, index.phrases, index.tables)
    want = I.score_lists(I.conditional(I.cooccurrence(index.features.where(F.col("feature").isin(names)), index.forward), index.phrases))
    assert rows(got, *columns) == rows(want, *columns) != []


def test_index_makes_lists_on_slices(spark, index, monkeypatch):
    monkeypatch.setattr(I, "cooccurrence", None)
    assert index.lists(index.features.select("feature"), "sliced").count() > 0


def test_exact_and_merged_on_slices(spark, index):
    qs = Q.query_frame(spark, QUERIES)
    pairs = spark.createDataFrame([(1, 3), (2, 40), (5, 1), (5, 99_999)], "query_id long, phrase_id long")
    full = Q.exact_interestingness(Q.select_docs(index.features, qs), index.forward, index.phrases)
    got = Z.exact_best(index.features, index.forward, index.phrases, qs, 5, pairs)
    columns = ("query_id", "phrase_id", "inside", "total", "score")
    assert rows(Q.top_k(got), *columns, "rank") == rows(Q.top_k(full), *columns, "rank") != []
    assert rows(got.join(pairs, ["query_id", "phrase_id"]), *columns) == rows(full.join(pairs, ["query_id", "phrase_id"]), *columns)
    lists = index.lists(index.features.select("feature"), "merged")
    found = Q.top_k(Z.merged_best(lists, qs, 5))
    want = S.smj_topk(lists, qs).join(S.smj_scores(lists, qs, "full").withColumnRenamed("score", "full"), ["query_id", "phrase_id"])
    assert rows(found, "query_id", "rank", "phrase_id", "score", "full") == rows(want, "query_id", "rank", "phrase_id", "score", "full") != []


def test_too_large_workloads_are_left(spark, index, monkeypatch):
    monkeypatch.setattr(Z, "MOST_GROUPS", 3)
    assert Z.exact_best(index.features, index.forward, index.phrases, Q.query_frame(spark, QUERIES), 5) is None


def test_phrases_one_word_longer(spark, index):
    cfg, six = MiningConfig(min_df=3, max_len=3), MiningConfig(min_df=3, max_len=4)
    blocks = write_blocks(index.docs, cfg, Tables(spark, "longer"))
    known = I.with_dense_ids(mined_dictionary(index.docs, cfg), "phrase", "phrase_id", tables=index.tables)
    columns = ("phrase", "n_words", "df", "tf")
    got = count_longer(blocks, known, cfg)
    assert rows(got, *columns) == rows(mined_dictionary(index.docs, six).where("n_words = 4"), *columns) != []


def test_reading_on_arrays():
    """Depths, candidates, prunes and results of the array form are those of entry-by-entry reading,
    on whole lists and, where it can end there, on heads; the first entry of each page costs the same."""
    from phraselens.operators import nra as N
    from phraselens.operators.iocost import simulate

    rng, short = random.Random(1), 0
    for _ in range(400):
        r, op, k, step, tail = rng.randint(1, 4), rng.choice(["AND", "OR"]), rng.choice([1, 2, 5]), rng.choice([1, 3, 7, 50]), rng.choice(["closed", "open"])
        lists = {}
        for p in range(r):
            if rng.random() < 0.9:
                made = sorted((-rng.choice([1.0, 1.0, 0.5, 0.25, rng.random()]), i) for i in rng.sample(range(1, 60), rng.randint(1, 50)))
                lists[p] = [(i, math.log(-x) if op == "AND" else -x) for x, i in made]
        want = N._read(lists, op, r, k, step, tail, True)
        arrays = {p: (np.array([i for i, _ in x]), np.array([t for _, t in x])) for p, x in lists.items()}
        got = N._read_arrays(arrays, op, r, k, step, tail, dict.fromkeys(arrays, True))
        assert all(got[c] == want[c] for c in ("depth", "peak_candidates", "prunes", "phrase_ids"))
        if lists:
            assert N._accesses(got["places"]) == want["accesses"]
            cost = [simulate([(a["pos"], a["rank"]) for a in N._accesses(got["places"], n)], 10 * 12) for n in (1, 10)]
            assert cost[0] == cost[1]
        h = rng.randint(1, 40)
        head = N._read_arrays({p: (i[:h], t[:h]) for p, (i, t) in arrays.items()}, op, r, k, step, tail, {p: len(i) <= h for p, (i, _) in arrays.items()})
        short += head is not None
        assert head is None or head == got
    assert 0 < short < 400


def test_sequential_reading_by_heads(spark, monkeypatch):
    """Fractions in one group and heads that grow give what one whole read of each gives."""
    from phraselens.operators import nra as N

    rng = random.Random(2)
    entries = [(f, i, 1, 1, rng.choice([1.0, 0.5, rng.random()])) for f in "abc" for i in rng.sample(range(1, 300), 200)]
    lists = I.score_lists(spark.createDataFrame(entries, "feature string, phrase_id long, cooc long, df long, prob double"))
    lists = lists.where("feature <> 'c' or rank > 9")  # ranks with a gap, as corrected lists have them
    qs = Q.query_frame(spark, [(1, ["a", "b"], "AND"), (2, ["a", "b"], "OR"), (3, ["c", "none"], "OR"), (4, ["a", "b", "c"], "AND")])
    monkeypatch.setattr(N, "FIRST_HEAD", 8)
    got = {(r["query_id"], r["fraction"]): r for r in N.nra_sequential(lists, qs, fractions=(0.1, 0.5, 1.0), prune_every=7, log_accesses=True).collect()}
    held = {f: sorted((r["rank"], r["phrase_id"], r["prob"]) for r in lists.where(f"feature = '{f}'").collect()) for f in "abc"}
    assert len(got) == 12
    for (q, fraction), r in got.items():
        names = {1: "ab", 2: "ab", 3: "c", 4: "abc"}[q]
        cut = {p: [(i, math.log(x) if r["op"] == "AND" else x) for k, i, x in held[f] if k <= max(math.ceil(round(fraction * len(held[f]), 9)), 1)] for p, f in enumerate(names)}
        want = N._read(cut, r["op"], 2 if q == 3 else len(names), 5, 7, "closed", True)
        assert all(r[c] == want[c] for c in ("depth", "peak_candidates", "prunes", "phrase_ids")) and [a.asDict() for a in r["accesses"]] == want["accesses"]
        assert r["available"] == sum(map(len, cut.values()))


def test_updates_of_some_features(spark, index):
    """With features asked for, the deltas are those of all features cut to them."""
    from phraselens.streaming.incremental import delta_counts

    rows_ = [(1, "a b c d", 1), (2, "a b", -1), (3, "b c a b", 1), (4, None, 1)]
    ups = spark.createDataFrame(rows_, "doc_id long, text string, sign int")
    some = spark.createDataFrame([("a",), ("d",), ("z",)], "feature string")
    got, want = delta_counts(ups, index.phrases, index.cfg, some), delta_counts(ups, index.phrases, index.cfg)
    assert rows(got[0], "phrase_id", "d_df") == rows(want[0], "phrase_id", "d_df")
    assert rows(got[1], "feature", "phrase_id", "d_cooc") == rows(want[1].where("feature in ('a', 'd')"), "feature", "phrase_id", "d_cooc") != []


@pytest.fixture(scope="module")
def faceted(spark, index):
    facets = index.docs.select("doc_id", F.expr("concat('side:', doc_id % 2)").alias("feature"))
    return I.PhraseIndex(index.docs, MiningConfig(min_df=3), name="faceted", facets=facets)


def test_features_off_blocks(spark, faceted):
    names = ["a", "c", "nosuchword", "side:1", "none:1"]
    got = rows(faceted.having(names), "doc_id", "feature")
    counts = rows(faceted.word_counts(), "feature", "n")
    assert "features" not in faceted.__dict__
    assert got == rows(faceted.features.where(F.col("feature").isin(names)), "doc_id", "feature") != []
    assert counts == rows(faceted.features.where("feature not like '%:%'").groupBy("feature").agg(F.count("*").alias("n")), "feature", "n")


@pytest.mark.parametrize("most", [Z.MOST_BYTES, 0])
def test_lists_merged_beside_exact_shares_in_one_pass(spark, faceted, most, monkeypatch):
    """Neither lists nor a forward index is written, and results are those of both; pairs likewise."""
    faceted.__dict__.pop("forward", None)
    monkeypatch.setattr(I.PhraseIndex, "forward", property(lambda self: pytest.fail("a forward index is made")))
    qs = Q.query_frame(spark, [*QUERIES, (95, ["side:0", "a"], "AND"), (96, ["side:1", "e"], "OR")])
    names = sorted({f for r in qs.collect() for f in r["features"]})
    pairs = spark.createDataFrame([("a", "b"), ("c", "side:1"), ("d", "nosuchword")], "feature string, next string")
    found = rows(Q.top_k(Z.merged_and_real(faceted.having(names), faceted.postings, faceted.phrases, qs, 5)), "query_id", "rank", "phrase_id", "score", "full", "real")
    monkeypatch.setattr(Z, "MOST_BYTES", most)
    met = rows(Z.pair_counts(faceted.having(names), faceted.postings, faceted.phrases, pairs), "feature", "next", "common", "whole")
    assert most or Z.merged_and_real(faceted.having(names), faceted.postings, faceted.phrases, qs, 5) is None
    monkeypatch.undo()
    lists = I.score_lists(I.conditional(I.cooccurrence(faceted.features, faceted.forward), faceted.phrases))
    exact = Q.exact_interestingness(Q.select_docs(faceted.features, qs), faceted.forward, faceted.phrases).select("query_id", "phrase_id", F.col("score").alias("real"))
    want = S.smj_topk(lists, qs).join(S.smj_scores(lists, qs, "full").withColumnRenamed("score", "full"), ["query_id", "phrase_id"]).join(exact, ["query_id", "phrase_id"], "left").na.fill(0.0, ["real"])
    assert found == rows(want, "query_id", "rank", "phrase_id", "score", "full", "real") != []
    by = {r["feature"]: {} for r in lists.select("feature").distinct().collect()} | {"nosuchword": {}}
    for r in lists.collect():
        by[r["feature"]][r["phrase_id"]] = r["prob"]
    assert met == sorted((a, b, len(by[a].keys() & by[b].keys()), sum(by[a][p] == by[b].get(p) == 1.0 for p in by[a])) for a, b in (("a", "b"), ("c", "side:1"), ("d", "nosuchword")))


def test_timed_forms_on_packed_lists_and_slices(spark, faceted):
    """Each fraction's answers are those of merging the cut lists, and the scan's those of exact scores."""
    from phraselens.operators import timing as T

    qs = Q.query_frame(spark, [*QUERIES[:5], (7, ["a", "b"], "OR"), (8, ["side:1", "nosuchword"], "OR")])
    lists = I.score_lists(I.conditional(I.cooccurrence(faceted.features, faceted.forward), faceted.phrases)).persist()
    told = lists.selectExpr("feature", "rank", "phrase_id", "prob").mapInArrow(T._packed_runs, "feature string, data array<binary>")
    assert lists.count() > told.count() > 0
    merged = {(r["query_id"], r["fraction"]): r for r in T.smj_sequential(lists, qs, fractions=(0.3, 1.0)).collect()}
    bounded = {(r["query_id"], r["fraction"]): r for r in T.nra_heads(lists, qs, fractions=(0.3, 1.0), block=4).collect()}
    assert merged.keys() == bounded.keys() and len(merged) == 14
    for fraction in (0.3, 1.0):
        best: dict = {}
        for r in S.smj_topk(I.truncate_lists(lists, fraction), qs).orderBy("query_id", "rank").collect():
            best.setdefault(r["query_id"], []).append(r["phrase_id"])
        for q in {q for q, _ in merged}:
            one, other = merged[q, fraction], bounded[q, fraction]
            assert one["phrase_ids"] == best.get(q, []) and sorted(other["phrase_ids"]) == sorted(best.get(q, []))
            assert one["entries"] == other["available"] >= other["depth"] and other["accesses"][0]["rank"] == 1
    want: dict = {}
    for r in Q.top_k(Q.exact_interestingness(Q.select_docs(faceted.features, qs), faceted.forward, faceted.phrases)).orderBy("query_id", "rank").collect():
        want.setdefault(r["query_id"], []).append(r["phrase_id"])
    for forward in (faceted.postings, faceted.forward):
        got = T.exact_sequential(forward, faceted.features, faceted.phrases, qs).collect()
        assert {r["query_id"]: r["phrase_ids"] for r in got} == want
    lists.unpersist()


def test_update_words_come_off_their_blocks(spark, index, monkeypatch):
    from phraselens.streaming import incremental as N

    ups = spark.createDataFrame([(1, "a b c d", 1), (1, "b a", -1)], "doc_id long, text string, sign int")
    some = spark.createDataFrame([("a",), ("d",)], "feature string")
    monkeypatch.setattr(N, "word_features", None)
    assert N.delta_counts(ups, index.phrases, index.cfg, some)[1].count() > 0


def test_dictionary_sent_in_shares(spark, faceted, monkeypatch):
    """Beyond MOST_SENT phrases the blocks still serve: postings are those of one whole dictionary."""
    from phraselens.functions import blocks as K

    want = rows(K.find_phrases(faceted._blocks, faceted.phrases, faceted.cfg), "doc_id", "phrase_id", "tf")
    monkeypatch.setattr(K, "MOST_SENT", faceted.phrases.count() * 2 // 3)
    known = K.known_hashes(faceted.phrases)
    assert len(known) == 2 and all(len(x.value[0]) for x in known)
    assert rows(K.find_phrases(faceted._blocks, faceted.phrases, faceted.cfg, known), "doc_id", "phrase_id", "tf") == want != []
    monkeypatch.setattr(K, "MOST_SENT", 1)
    assert K.known_hashes(faceted.phrases) is None


@pytest.mark.parametrize("most", [Z.MOST_BYTES, 0])
def test_exact_answers_and_baselines_on_postings(spark, faceted, most, monkeypatch):
    """Postings give what the forward table gives, which is not written for them; so does a query
    with more groups than one pass counts."""
    from phraselens.operators import baselines as B

    qs = Q.query_frame(spark, [*QUERIES[:6], (95, ["side:0", "a"], "AND"), (96, ["side:1", "e", "b"], "OR"), (97, ["a", "b", "c"], "AND")])
    features, forward, phrases = faceted.features, faceted.forward, faceted.phrases
    sel, shown = Q.select_docs(features, qs), ("query_id", "rank", "phrase_id", "score")
    exact = [rows(Q.exact_interestingness(sel, forward, phrases, c), "query_id", "phrase_id", "inside", "total", "score") for c in ("df", "tf")]
    best = rows(B.exact_topk(features, forward, phrases, qs), *shown)
    by_dictionary = rows(B.baseline_dictionary(forward, features, qs), *shown)
    columns = ("query_id", "pos", "phrase_id", "p_given", "p_alone", "over")
    gap = sorted(map(str, rows(Q.independence_gap(features, forward, qs, phrases), *columns)))
    assert exact[0] and exact[1] and exact[0] != exact[1] and gap
    faceted.__dict__.pop("forward")
    monkeypatch.setattr(I.PhraseIndex, "forward", property(lambda self: pytest.fail("a forward index is made")))
    monkeypatch.setattr(Z, "MOST_BYTES", most)
    for groups in (Z.MOST_GROUPS, 2) if most else (Z.MOST_GROUPS,):
        monkeypatch.setattr(Z, "MOST_GROUPS", groups)
        posted = faceted.postings
        assert [rows(Q.exact_interestingness(sel, posted, phrases, c), "query_id", "phrase_id", "inside", "total", "score") for c in ("df", "tf")] == exact
        assert rows(B.exact_topk(features, posted, phrases, qs), *shown) == best
        assert rows(B.baseline_forward(B.forward_arrays(posted), features, phrases, qs), *shown) == best if groups > 2 else True
        assert rows(B.baseline_dictionary(posted, features, qs), *shown) == by_dictionary
        assert sorted(map(str, rows(Q.independence_gap(features, posted, qs, phrases), *columns))) == gap


def test_updates_are_counted_on_slices(spark, index, monkeypatch):
    from phraselens.streaming import incremental as N

    ups = spark.createDataFrame([(1, "a b c d", 1), (2, "b a b c", -1), (2, "a b", 1), (3, None, -1)], "doc_id long, text string, sign int")
    some = spark.createDataFrame([("a",), ("d",), ("z",)], "feature string")
    want = N.delta_counts(ups, index.phrases, index.cfg)
    want = rows(want[0], "phrase_id", "d_df"), rows(want[1].where("feature in ('a', 'd', 'z')"), "feature", "phrase_id", "d_cooc")
    monkeypatch.setattr(N, "per_document", None)  # no row of (document, phrase) meets a feature
    got = N.delta_counts(ups, index.phrases, index.cfg, some, index._known)
    assert (rows(got[0], "phrase_id", "d_df"), rows(got[1], "feature", "phrase_id", "d_cooc")) == want and all(want)
