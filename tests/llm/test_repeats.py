import hashlib
import random
from collections import Counter

import numpy as np
import pytest

from phraselens.llm import repeats
from phraselens.llm.block_dedup import block_index, maximal_repeats, remove_repeated_windows
from phraselens.llm.suffix_dedup import longest_factors, nearest_smaller, remove_repeated_bytes, suffix_order


def plain_bytes(rows, length):
    texts = [(t or "").encode() for _, t in rows]
    seen = Counter(t[i : i + length] for t in texts for i in range(len(t) - length + 1))
    out = []
    for (i, _), t in zip(rows, texts):
        gone = [False] * len(t)
        for at in range(len(t) - length + 1):
            if seen[t[at : at + length]] > 1:
                gone[at : at + length] = [True] * length
        runs = sum(g and (not k or not gone[k - 1]) for k, g in enumerate(gone))
        out.append((i, len(t), sum(gone), runs, bytes(b for b, g in zip(t, gone) if not g)))
    return sorted(out, key=str)


def plain_words(rows, window):
    texts = [(t or "").encode().split() for _, t in rows]
    big = float("inf")
    first = {}
    for (i, _), w in zip(rows, texts):
        for at in range(len(w) - window + 1):
            key = tuple(w[at : at + window])
            first[key] = min(first.get(key, big), big if i is None else i)
    out = []
    for (i, _), w in zip(rows, texts):
        gone = [False] * len(w)
        for at in range(len(w) - window + 1):
            if first[tuple(w[at : at + window])] < (big if i is None else i):
                gone[at : at + window] = [True] * window
        out.append((i, len(w), sum(gone), b" ".join(x for x, g in zip(w, gone) if not g)))
    return sorted(out, key=str)


def corpus(seed):
    rng = random.Random(seed)
    words = [rng.choice("abcde") * rng.randint(1, 4) + str(i) for i in range(400)]
    passages = [[rng.choice(words) for _ in range(rng.randint(5, 60))] for _ in range(6)]
    rows = []
    for i in range(40):
        made = []
        for _ in range(rng.randint(0, 4)):
            made += rng.choice(passages) if rng.random() < 0.6 else [rng.choice(words) for _ in range(rng.randint(1, 40))]
        rows.append((i, " ".join(made)))
    rows += [(50, rows[3][1]), (51, rows[3][1]), (52, "a" * 300), (53, "ab" * 150), (54, None), (55, ""), (56, rows[5][1] + "\n" + rows[5][1]), (57, "é" * 90)]
    rng.shuffle(rows)
    return rows


def test_shares_of_a_large_bucket(monkeypatch):
    """A bucket whose suffixes are sorted in shares gives what one sort gives."""
    from phraselens.llm import suffix_dedup

    rng = np.random.default_rng(2)
    parts = [bytes(rng.integers(0, 2, int(n)).astype(np.uint8)) for n in rng.integers(12, 40, 30)]
    bucket = repeats.Bucket(np.arange(30), rng.integers(0, 9, 30), np.ones(30), np.array([len(x) - 9 for x in parts]), parts)
    for ordered in (False, True):
        whole = suffix_dedup.factor_matcher(10, ordered)([bucket])[0]
        monkeypatch.setattr(suffix_dedup, "SORTED_AT_ONCE", 50)
        shares = suffix_dedup.factor_matcher(10, ordered)([bucket])[0]
        monkeypatch.undo()
        assert [x.tolist() for x in whole] == [x.tolist() for x in shares] and any(x.any() for x in whole)


@pytest.mark.parametrize("bucket", [1000, 3, 1])
def test_bytes_against_plain(spark, bucket):
    rows = corpus(bucket)
    docs = spark.createDataFrame([(*r, "x", 7) for r in rows], "doc_id long, text string, lo string, row int")
    got = remove_repeated_bytes(docs, 64, bucket_contexts=bucket)
    assert sorted(((r[0], r[1], r[2], r[3], bytes(r[4])) for r in got.collect()), key=str) == plain_bytes(rows, 64)


@pytest.mark.parametrize("bucket,task", [(64, 20_000), (1, 20_000), (64, 1)])
def test_words_against_plain(spark, bucket, task):
    rows = corpus(bucket + task) + [(None, "z " * 30), (None, corpus(bucket + task)[0][1])]
    docs = spark.createDataFrame(rows, "doc_id long, text string")
    got = remove_repeated_windows(docs, 12, bucket_contexts=bucket, task_contexts=task)
    assert sorted(((r["doc_id"], r["n_units"], r["n_removed"], bytes(r["kept"])) for r in got.collect()), key=str) == plain_words(rows, 12)


def test_repeated_rows_and_empty_tables(spark):
    text = " ".join(f"w{i}" for i in range(40))
    docs = spark.createDataFrame([(1, text), (1, text), (1, "other"), (2, text)], "doc_id long, text string")
    by_bytes = sorted((r["doc_id"], r["n_units"], r["n_removed"]) for r in remove_repeated_bytes(docs, 64).collect())
    assert by_bytes == [(1, 5, 0), (1, len(text), len(text)), (1, len(text), len(text)), (2, len(text), len(text))]
    by_words = sorted((r["doc_id"], r["n_units"], r["n_removed"]) for r in remove_repeated_windows(docs, 12).collect())
    assert by_words == [(1, 1, 0), (1, 40, 0), (1, 40, 0), (2, 40, 40)]
    assert remove_repeated_bytes(docs.limit(0), 64).count() == 0 == remove_repeated_windows(docs.limit(0), 12).count()


def test_keep_first(spark):
    text = "".join(random.Random(2).choice("abcdef") for _ in range(300))
    docs = spark.createDataFrame([(3, text), (1, text), (2, "x" + text)], "doc_id long, text string")
    got = {r["doc_id"]: r["n_removed"] for r in remove_repeated_bytes(docs, 64, keep_first=True).collect()}
    assert got == {1: 0, 2: 300, 3: 300}


def test_pieces_of_long_documents(monkeypatch):
    """Contexts of a document cut into pieces cover the same windows."""
    units = np.array([random.Random(1).randrange(4) for _ in range(500)], np.uint64)
    whole = sorted((int(lo) + k) for a, lo_, m_ in repeats.contexts(units, 64, 32) for lo, m in zip(lo_, m_) for k in range(m))
    monkeypatch.setattr(repeats, "PIECE", 50)
    parts = sorted((int(lo) + k) for a, lo_, m_ in repeats.contexts(units, 64, 32) for lo, m in zip(lo_, m_) for k in range(m))
    assert whole == parts == list(range(500 - 63))


@pytest.mark.parametrize("letters", [2, 256])
def test_longest_factors_against_plain(letters):
    rng = np.random.default_rng(letters)
    for turn in range(10):
        parts = [(rng.integers(0, 2, n) * (letters - 1)).astype(np.uint8) for n in (40, 25, 40)]
        rows = [bytes(x[i : i + 12]) for x in parts for i in range(len(x) - 11)]
        owner = np.repeat([4, 7, 9], [29, 14, 29])
        order, shared = suffix_order(parts, 12)
        assert sorted(rows) == [rows[i] for i in order]

        def match(i, others):
            return max((next((k for k in range(12) if rows[i][k] != rows[j][k]), 12) for j in others), default=0)

        n = len(rows)
        place = np.arange(n)
        assert longest_factors(order, shared, place).tolist() == [match(i, range(i)) for i in range(n)]
        assert longest_factors(order, shared, -place).tolist() == [match(i, range(i + 1, n)) for i in range(n)]
        assert longest_factors(order, shared, owner).tolist() == [match(i, [j for j in range(n) if owner[j] < owner[i]]) for i in range(n)]


def test_nearest_smaller():
    rng = random.Random(6)
    for _ in range(50):
        v, steps = [rng.randrange(12) for _ in range(20)], [rng.randrange(9) for _ in range(20)]
        want = [max((j for j in range(i) if v[j] < v[i]), default=-1) for i in range(20)]
        at, low = nearest_smaller(np.array(v), np.array(steps))
        assert at.tolist() == want
        assert [x for x, j in zip(low.tolist(), want) if j >= 0] == [min(steps[j + 1 : i + 1]) for i, j in enumerate(want) if j >= 0]


def test_a_very_long_text(spark):
    """Two million bytes, with one passage twice in it and once in a short text."""
    rng = np.random.default_rng(3)
    long = bytes(rng.integers(97, 123, 2_000_000).astype(np.uint8)).decode()
    text = long + long[500_000:500_600] + "!"
    docs = spark.createDataFrame([(1, text), (2, "? " + long[500_100:500_600])], "doc_id long, text string")
    got = {r["doc_id"]: (r["n_units"], r["n_removed"], r["n_spans"]) for r in remove_repeated_bytes(docs).collect()}
    assert got == {1: (len(text), 1200, 2), 2: (502, 500, 1)}
    words = spark.createDataFrame([(1, " ".join(text[i : i + 5] for i in range(0, 500_000, 5))), (2, " ".join(text[i : i + 5] for i in range(1000, 1300, 5)))], "doc_id long, text string")
    assert {r["doc_id"]: r["n_removed"] for r in remove_repeated_windows(words).collect()} == {1: 0, 2: 60}


def test_passages_by_the_length_of_their_bytes(spark, tmp_path):
    """Query op3_suffix on passages of over 50 words: 400 bytes decide, and first copies lose them too."""
    from phraselens.llm.queries import op3_suffix

    rng = random.Random(8)

    def prose(n, letters):
        return " ".join("".join(rng.choices("abcdefghij", k=letters)) for _ in range(n))

    short, exact, long = prose(60, 5), prose(57, 6) + "z", prose(60, 7)
    assert [len(x) for x in (short, exact, long)] == [359, 399, 479]
    texts = [short, "#" + short, exact + "!", "?" + exact + "!", exact + ".", long + prose(9, 5), "+" + long, prose(80, 6), "é" * 250, None]
    texts += [f"{texts[7]}\n{prose(70, 6)}", f"{long[3:]}\n{short}\n{long[3:]}"]
    rows = list(enumerate(texts))
    spark.createDataFrame(rows, "doc_id long, text string").write.parquet(f"{tmp_path}/documents.parquet")
    want = [(*r[:4], hashlib.sha256(r[4]).hexdigest()) for r in plain_bytes(rows, 400)]
    got = [tuple(r) for r in op3_suffix(spark, str(tmp_path)).collect()]
    assert sorted(got, key=str) == sorted(want, key=str)
    removed = {r[0]: r[2] for r in got}
    assert [removed[i] for i in (0, 1, 2, 3, 4, 5, 6)] == [0, 0, 400, 400, 0, 479, 479]


def test_maximal_repeats():
    a = "p q r s t u v w".split()
    b = "x q r s t u y".split()
    found = maximal_repeats([x.encode() for x in b], block_index([[x.encode() for x in a]], 2), [[x.encode() for x in a]], 2, lambda i: True)
    assert found == [(1, 6)]


def test_sliding_min():
    rng = np.random.default_rng(1)
    v = rng.integers(0, 1000, 333, dtype=np.uint64)
    for w in (1, 2, 7, 64, 333):
        assert repeats.sliding_min(v, w).tolist() == [int(v[i : i + w].min()) for i in range(333 - w + 1)]


