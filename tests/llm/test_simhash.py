import random

import numpy as np
import pytest
import xxhash

from phraselens.llm.simhash_dedup import forest, links, measured_links, near_duplicate_classes, near_duplicate_groups, simhash
from phraselens.llm.workspace import Workspace


def plain(text, n=3):
    words = (text or "").encode().lower().split()
    if not words:
        return 0
    shingles = [b" ".join(words[i : i + n]) for i in range(len(words) - n + 1)] or [b" ".join(words)]
    h = [xxhash.xxh64_intdigest(s, 42) for s in shingles]
    return sum(1 << b for b in range(64) if 2 * sum(x >> b & 1 for x in h) > len(h))


def test_fingerprint():
    rng = random.Random(1)
    for size in (0, 1, 2, 3, 4, 50, 300, 700):
        text = " ".join(rng.choice("ab cd É x1 the".split()) for _ in range(size))
        assert simhash(text.encode()) == plain(text)
    assert simhash(None) == 0 and simhash(b" \n\t ") == 0


def components(fps, ids, bits=3):
    root = list(range(len(fps)))

    def find(x):
        while root[x] != x:
            x = root[x]
        return x

    for i in range(len(fps)):
        for j in range(i):
            if (fps[i] ^ fps[j]).bit_count() <= bits:
                root[find(i)] = find(j)
    least = {}
    for i in range(len(fps)):
        least[find(i)] = min(least.get(find(i), ids[i]), ids[i])
    return [least[find(i)] for i in range(len(fps))]


@pytest.mark.parametrize("bucket_rows", [4096, 3])
def test_links_find_every_close_pair(spark, bucket_rows):
    """Also where buckets are cut further: a dense cluster, and chains of close fingerprints."""
    from phraselens.llm.components import connected_components

    rng = random.Random(bucket_rows)
    fps = [rng.getrandbits(64) for _ in range(60)]
    for base in fps[:12]:
        for _ in range(6):
            x = base
            for b in rng.sample(range(64), rng.randint(0, 4)):
                x ^= 1 << b
            fps.append(x)
    fps = sorted(set(fps))
    ids = list(range(len(fps)))
    frame = spark.createDataFrame([(int(np.uint64(f).view(np.int64)), 0, i) for f, i in zip(fps, ids)], "fp long, proof long, rep long")
    work = Workspace(spark, "test")
    found = {r["node"]: r["root"] for r in connected_components(links(frame, work, 3, bucket_rows), work).collect()}
    assert [found.get(i, i) for i in ids] == components(fps, ids)


def test_forest_connects():
    rng = random.Random(3)
    fps = np.array([rng.getrandbits(8) for _ in range(40)], np.uint64)
    none = np.zeros(40, np.uint64)
    found = forest(fps, none, 2, 64)
    assert len(found) <= 39 and all((int(fps[a]) ^ int(fps[b])).bit_count() <= 2 for a, b in found)


def test_classes_on_the_table(spark, sf):
    docs = spark.read.parquet(f"{sf}/documents.parquet")
    got = {r["doc_id"]: (r["fingerprint"], r["component_id"]) for r in near_duplicate_classes(docs).collect()}
    rows = sorted((r["doc_id"], plain(r["text"])) for r in docs.collect())
    assert [np.int64(got[i][0]).view(np.uint64) for i, _ in rows] == [f for _, f in rows]
    assert [got[i][1] for i, _ in rows] == components([f for _, f in rows], [i for i, _ in rows])


def test_edge_rows(spark):
    rows = [(5, None), (4, ""), (9, " \n"), (7, "one two"), (7, "one two"), (8, "ONE two"), (None, "one two"), (None, "zz")]
    docs = spark.createDataFrame([(*r, "x") for r in rows], "doc_id long, text string, rep string")
    got = sorted(((r["doc_id"], r["component_id"]) for r in near_duplicate_classes(docs).collect()), key=str)
    assert got == sorted([(5, 4), (4, 4), (9, 4), (7, 7), (7, 7), (8, 7), (None, 7), (None, None)], key=str)
    assert near_duplicate_classes(docs.limit(0)).count() == 0


def test_near_copies_are_grouped_and_others_not(spark):
    """Copies with a word in fifty changed (similarity about 0.82) fall together; others do not."""
    rng = random.Random(11)
    words = [f"w{i}" for i in range(3000)]
    rows, n = [], 0
    for g in range(30):
        base = [rng.choice(words) for _ in range(300)]
        for c in range(3):
            mine = list(base)
            for _ in range(3 * c):
                mine[rng.randrange(300)] = rng.choice(words)
            rows.append((n, " ".join(mine)))
            n += 1
    got = {r["doc_id"]: r["group_id"] for r in near_duplicate_groups(spark.createDataFrame(rows, "doc_id long, text string")).collect()}
    assert all(got[i] // 3 == i // 3 for i in got)
    assert sum(got[i] != i for i in got) >= 48  # of 60 copies


def test_large_family_whose_least_id_is_an_edited_copy(spark):
    """Each edit is about 0.84 similar to the base and 0.7 to other edits; the base has the last id."""
    rng = random.Random(7)
    words = [f"w{i}" for i in range(3000)]
    base = [rng.choice(words) for _ in range(300)]
    rows = []
    for n in range(120):
        mine = list(base)
        for at in rng.sample(range(5, 295, 6), 5):
            mine[at] = rng.choice(words)
        rows.append((n, " ".join(mine)))
    rows.append((120, " ".join(base)))
    got = {r["doc_id"]: r["group_id"] for r in near_duplicate_groups(spark.createDataFrame(rows, "doc_id long, text string")).collect()}
    assert sum(g == 0 for g in got.values()) >= 115


def test_pairs_near_the_threshold_are_found(spark):
    """Varied words, five-word similarity of 0.80 to 0.85: every pair is found."""
    rng = random.Random(13)
    words = [f"w{i}" for i in range(3000)]

    def shingles(text):
        return {tuple(text[i : i + 5]) for i in range(len(text) - 4)}

    rows = []
    while len(rows) < 400:
        base = [rng.choice(words) for _ in range(rng.choice([60, 150, 300]))]
        mine = list(base)
        for _ in range(rng.randint(1, 8)):
            mine[rng.randrange(len(mine))] = rng.choice(words)
        a, b = shingles(base), shingles(mine)
        if 0.8 <= len(a & b) / len(a | b) < 0.85:
            rows += [(len(rows), " ".join(base)), (len(rows) + 1, " ".join(mine))]
    got = {r["doc_id"]: r["group_id"] for r in near_duplicate_groups(spark.createDataFrame(rows, "doc_id long, text string")).collect()}
    assert [got[i] for i in range(400)] == [i - i % 2 for i in range(400)]


def test_components_compared_in_blocks_lose_no_link(spark):
    """One candidate component of families, a chain and single texts, in one task and in many."""
    rng = random.Random(17)
    words = [f"w{i}" for i in range(500)]

    def edited(text, changes):
        mine = list(text)
        for at in rng.sample(range(len(mine)), changes):
            mine[at] = rng.choice(words)
        return mine

    def shingles(text):
        return {tuple(text[i : i + 5]) for i in range(len(text) - 4)}

    texts = [[rng.choice(words) for _ in range(100)] for _ in range(20)]
    for base in texts[:4]:
        texts += [edited(base, 2) for _ in range(10)]
    chain = texts[5]
    for _ in range(15):
        chain = edited(chain, 1)
        texts.append(chain)
    sets, root = [shingles(t) for t in texts], list(range(len(texts)))
    for i in range(len(texts)):
        for j in range(i):
            if len(sets[i] & sets[j]) >= 0.8 * len(sets[i] | sets[j]):
                a, b = root[i], root[j]
                root = [min(a, b) if r in (a, b) else r for r in root]
    rows = spark.createDataFrame([(n, " ".join(t).encode()) for n, t in enumerate(texts)], "doc_id long, text binary")
    met = rows.selectExpr("doc_id", "0L as root", "cast(octet_length(text) as long) as size")
    assert 20 <= len(set(root)) < 40
    for task_bytes in (1 << 20, 8000, 1500):
        got = list(range(len(texts)))
        for r in measured_links(rows, met, 5, 0.8, task_bytes).collect():
            assert len(sets[r["a"]] & sets[r["b"]]) >= 0.8 * len(sets[r["a"]] | sets[r["b"]])
            a, b = got[r["a"]], got[r["b"]]
            got = [min(a, b) if x in (a, b) else x for x in got]
        assert got == root
    assert measured_links(rows, met.limit(0), 5, 0.8, 100).count() == 0
