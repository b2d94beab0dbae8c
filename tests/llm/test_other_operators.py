import random
import re
import zlib
from collections import Counter, defaultdict

import numpy as np
import pytest

from phraselens.llm.decontaminate import contamination, proximity_matches
from phraselens.llm.packing import CAPACITIES, best_fit, pack, packing_report, sequence_cost
from phraselens.llm.quality_cascade import EXTRA_RULES, RULES, Text, keep_good, plan_cascade, quality
from phraselens.llm.sharding import external_shuffle, write_shards
from phraselens.llm.template_removal import extract_main_text, main_text, subtrees
from phraselens.llm.toxicity_chain import chain_scores, score_toxicity, train_chain

# --- benchmark decontamination ------------------------------------------------------------------

WORD = re.compile(r"[^\x00-\x2F\x3A-\x60\x7B-\x7F]+")


def plain_hits(docs, items, n):
    lower = str.maketrans("ABCDEFGHIJKLMNOPQRSTUVWXYZ", "abcdefghijklmnopqrstuvwxyz")
    windows = defaultdict(set)
    for i, t in items:
        w = WORD.findall((t or "").translate(lower))
        for at in range(max(1, len(w) - n + 1) if w else 0):
            if i is not None:
                windows[tuple(w[at : at + n])].add(str(i))
    out = []
    for i, t in docs:
        w = WORD.findall((t or "").translate(lower))
        hit, named = set(), set()
        for win, ids in windows.items():
            for at in range(len(w) - len(win) + 1):
                if tuple(w[at : at + len(win)]) == win:
                    hit |= set(range(at, at + len(win)))
                    named |= ids
        out.append((i, len(w), len(hit), sorted(named)))
    return sorted(out, key=str)


def test_contamination_against_plain(spark):
    rng = random.Random(9)
    words = "alpha Beta gamma delta épsilon zeta eta theta x9".split()
    items = [(i, " ".join(rng.choice(words) for _ in range(rng.choice([1, 2, 3, 6, 9])))) for i in range(12)] + [(20, None), (21, "..."), (None, "alpha beta gamma delta"), (3, "zeta zeta zeta zeta zeta")]
    docs = [(i, ", ".join(rng.choice(words) for _ in range(rng.randint(0, 60)))) for i in range(30)] + [(40, None), (40, "beta gamma"), (40, "beta gamma"), (None, items[4][1]), (41, items[5][1].upper())]
    got = contamination(spark.createDataFrame([(*r, 1) for r in docs], "doc_id long, text string, pos int"), spark.createDataFrame(items, "item_id long, text string"), 4)
    assert sorted(((r["doc_id"], r["n_words"], r["n_hit"], r["items"]) for r in got.collect()), key=str) == plain_hits(docs, items, 4)
    wide = contamination(spark.createDataFrame(docs, "doc_id long, text string"), spark.createDataFrame(items, "item_id long, text string"), 4, broadcast_rows=0)
    assert sorted(((r["doc_id"], r["n_words"], r["n_hit"], r["items"]) for r in wide.collect()), key=str) == plain_hits(docs, items, 4)


def test_contamination_of_empty_tables(spark):
    docs = spark.createDataFrame([(1, "a b c")], "doc_id long, text string")
    none = spark.createDataFrame([], "item_id long, text string")
    assert [(r["n_hit"], r["items"]) for r in contamination(docs, none).collect()] == [(0, [])]
    assert contamination(docs.limit(0), none.union(spark.createDataFrame([(1, "a b")], none.schema))).count() == 0


def test_proximity(spark):
    docs = spark.createDataFrame([(1, "q one zz two yy three q"), (2, "one two three"), (3, "one " + "x " * 30 + "two three")], "doc_id long, text string")
    items = spark.createDataFrame([(7, "one two three")], "item_id long, text string")
    assert {r["doc_id"] for r in proximity_matches(docs, items, 3, 2).collect()} == {1, 2}


def test_native_plan(spark, sf):
    from phraselens.llm.decontaminate import build_postings, item_windows

    docs, items = spark.read.parquet(f"{sf}/documents.parquet"), spark.read.parquet(f"{sf}/benchmark.parquet")
    terms = item_windows(items, 10).selectExpr("win[0] as term", "true as keep").distinct()
    assert not re.search("Python|Pandas|Arrow", build_postings(docs, terms, 9, 500_000)._jdf.queryExecution().executedPlan().toString())


# --- quality rules ------------------------------------------------------------------------------


def plain_quality(text):
    t = text or ""
    words = [w for w in re.split(r"[\x20\x09-\x0D]+", t) if w]
    full = [x for x in t.split("\n") if re.search(r"[^\x20\x09-\x0D]", x)]
    grams = [tuple(words[i : i + 3]) for i in range(len(words) - 2)]
    often = {g for g, n in Counter(grams).items() if n > 1}
    inside = {i + k for i, g in enumerate(grams) if g in often for k in range(3)}
    return len(words), sum(map(len, words)), sum(c in "#*$%&|<>" for c in t), len(full) - len(set(full)), len(inside)


def test_quality_measures(spark):
    rng = random.Random(2)
    texts = [None, "", " \n ", "a b a b a b a b", "x\x1cy z\u0085w"] + ["".join(rng.choice("ab é\n\t#|\x0b") for _ in range(rng.randint(0, 300))) for _ in range(60)]
    docs = spark.createDataFrame([(i, t, True) for i, t in enumerate(texts)], "doc_id long, text string, kept boolean")
    got = {r["doc_id"]: tuple(r)[1:6] for r in quality(docs).collect()}
    assert got == {i: plain_quality(t) for i, t in enumerate(texts)}
    assert quality(docs.limit(0)).count() == 0


def test_cascade_sample_stops_reading(spark, sf):
    """The sample reads one task's rows, whatever the number of partitions."""
    seen = spark.sparkContext.accumulator(0)
    texts = [(f"text {i} " * 60,) for i in range(400)]
    docs = spark.createDataFrame(texts, "text string").repartition(40)
    rows = docs.mapInPandas(lambda parts: (seen.add(len(p)) or p for p in parts), "text string")
    assert len(plan_cascade(rows, sample_rows=5)) == len(RULES)
    assert seen.value < 200


def test_cascade_keeps_what_all_rules_keep(spark, sf):
    docs = spark.read.parquet(f"{sf}/documents.parquet")
    plan = plan_cascade(docs, RULES)
    gain = [x["selectivity"] / max(x["cost"], 1e-9) for x in plan]
    assert gain == sorted(gain, reverse=True) and {x["rule"] for x in plan} == {r.name for r in RULES}
    want = {r["doc_id"] for r in docs.collect() if not any(rule.rejects(Text(r["text"])) for rule in RULES)}
    assert {r["doc_id"] for r in keep_good(docs).collect()} == want
    assert {r["doc_id"] for r in quality(docs).where("kept").collect()} == want
    assert keep_good(docs).columns == docs.columns


def test_rules_on_plain_examples():
    prose = " ".join(f"word{i}" for i in range(80))
    assert not any(r.rejects(Text(prose)) for r in RULES)
    bad = {"symbols": prose + " #$%" * 20, "exclamations": prose.replace(" ", "! "), "shouting": prose.upper(), "repeated_lines": "\n".join([prose] * 3), "word_length": "x" * 3000}
    for rule in EXTRA_RULES:
        assert rule.rejects(Text(bad[rule.name]))


# --- packing ------------------------------------------------------------------------------------


def test_best_fit():
    lengths = sorted([500, 300, 200, 100, 60, 40, 512, 513], reverse=True)
    where, offsets, sizes = best_fit(lengths, (512, 1024))
    used = defaultdict(list)
    for n, b, o in zip(lengths, where, offsets):
        used[b].append((o, n))
    for b, parts in used.items():
        at = 0
        for o, n in sorted(parts):
            assert o == at
            at += n
        assert at <= sizes[b] and (sizes[b] == 512 or at > 512)  # downsized
    assert best_fit([], (8,)) == ([], [], [])
    assert best_fit([3], (4, 64))[2] == [4]  # nothing left to fill the larger with


def test_several_capacities_cost_less_than_one():
    rng = random.Random(3)
    lengths = sorted((min(4096, int(rng.lognormvariate(6, 1)) + 1) for _ in range(3000)), reverse=True)
    cost = lambda sizes: sum(sequence_cost(c) for c in best_fit(lengths, sizes)[2])
    assert cost(CAPACITIES) < cost((4096,))


@pytest.mark.parametrize("group_rows", [20_000, 7])
def test_pack_loses_nothing(spark, group_rows):
    rng = random.Random(1)
    rows = [(i, " ".join(["w"] * rng.choice([0, 1, 30, 100, 700]))) for i in range(40)] + [(50, None), (7, "a b"), (7, "a b"), (None, "a b c")]
    docs = spark.createDataFrame([(*r, 1) for r in rows], "doc_id long, text string, n int")
    made = pack(docs, (64, 256), group_rows=group_rows).collect()
    total = Counter()
    for r in made:
        total[r["doc_id"]] += r["n_tokens"]
        assert r["n_tokens"] <= 256 and (r["bin_id"] is None) == (r["n_tokens"] == 0)
    want = Counter()
    for i, t in rows:
        want[i] += len((t or "").split())
    assert total == want
    bins = defaultdict(list)
    for r in made:
        if r["bin_id"] is not None:
            bins[r["bin_id"], r["bin_capacity"]].append((r["bin_offset"], r["n_tokens"]))
    assert len({b for b, _ in bins}) == len(bins)
    for (_, size), parts in bins.items():
        ends = [o + n for o, n in sorted(parts)]
        assert [o for o, _ in sorted(parts)] == [0, *ends[:-1]] and ends[-1] <= size
    assert packing_report(pack(docs, (64, 256))).agg({"tokens": "sum"}).first()[0] == sum(want.values())
    assert pack(docs.limit(0)).count() == 0


# --- sharding -----------------------------------------------------------------------------------


@pytest.mark.parametrize("bucket_bytes", [1 << 24, 500])
def test_shards(spark, bucket_bytes, tmp_path):
    rows = [(i % 150, f"text {i}" if i % 9 else None, i) for i in range(203)] + [(None, "x", 500)] * 60
    docs = spark.createDataFrame(rows, "doc_id long, text string, slot int")
    made = external_shuffle(docs, 10, bucket_bytes=bucket_bytes).collect()
    assert sorted(((r["doc_id"], r["text"]) for r in made), key=str) == sorted(((r[0], r[1]) for r in rows), key=str)
    slots = defaultdict(list)
    for r in made:
        slots[r["shard"]].append(r["slot"])
    assert all(sorted(s) == list(range(len(s))) for s in slots.values()) and len(slots) == 10
    assert max(map(len, slots.values())) - min(map(len, slots.values())) <= 1
    again = external_shuffle(docs, 10, bucket_bytes=bucket_bytes).collect()
    assert sorted(map(str, again)) == sorted(map(str, made))
    assert external_shuffle(docs.limit(0)).count() == 0
    odd = docs.withColumnRenamed("slot", "_bucket").selectExpr("*", "1 as _mark", "2 as _place", "3 as _Bucket_", "4 as bucket")
    assert {r["_bucket"] for r in external_shuffle(odd, 10, bucket_bytes=bucket_bytes).collect()} == {r[2] for r in rows}
    moved = external_shuffle(spark.createDataFrame(rows, docs.schema), 10, bucket_bytes=bucket_bytes)
    assert sorted(map(str, moved.collect())) == sorted(map(str, made))
    write_shards(external_shuffle(docs, 10, bucket_bytes=bucket_bytes), str(tmp_path / "out"))
    assert spark.read.parquet(str(tmp_path / "out")).count() == len(rows)


def test_starts_of_many_buckets(spark):
    from phraselens.llm.sharding import REACH, bucket_starts

    sizes = {b: b % 3 + 1 for b in range(0, 3 * REACH, 2)}
    rows = spark.createDataFrame([(b,) for b, n in sizes.items() for _ in range(n)], "b int")
    got = {r["bucket"]: r["start"] for r in bucket_starts(rows, "b").collect()}
    at = 0
    for b in sorted(sizes):
        assert got[b] == at
        at += sizes[b]


def test_order_is_shuffled(spark):
    docs = spark.createDataFrame([(i, "t") for i in range(400)], "doc_id long, text string")
    place = [r["doc_id"] for r in external_shuffle(docs, 1).orderBy("slot").collect()]
    assert place != sorted(place) and abs(np.corrcoef(place, range(400))[0, 1]) < 0.2


def test_digest_columns(spark, sf):
    from phraselens.llm.queries import op8_shard

    texts = {r["doc_id"]: r["text"] or "" for r in spark.read.parquet(f"{sf}/documents.parquet").collect()}
    for r in op8_shard(spark, sf).collect():
        raw = texts[r["doc_id"]].encode()
        assert r["size"] == len(raw) + 16 and r["text_crc32"] == zlib.crc32(raw)


# --- pages --------------------------------------------------------------------------------------

PAGE = "<html><head><title>t</title><style>p{}</style></head><body><div id=top><p>Site name &amp; motto</p></div><nav>menu</nav>{}<form>f</form><footer>f</footer></body></html>"


def test_main_text():
    page = PAGE.replace("{}", "<article><h1>Head\n line</h1><p>one <b>two</b>&nbsp;three<br>four<p>five<div class='comments'><p>no</p></div><script>var a='</p>';</script><!-- c --></article>")
    assert main_text(page) == "Head line\none two three four\nfive"
    assert main_text("") == "" and main_text("no tags & such") == "no tags & such"
    assert main_text("<p>a<ul><li>b<li>c</ul><table><tr><td>d<td>e</table>") == "a\nb\nc\nd\ne"
    assert main_text("<div><p>open <i>never closed") == "open never closed"
    assert main_text("<" * 50_000) == "<" * 50_000


def test_templates_go_and_articles_stay(spark):
    pages = [(i, f"http://a.org/{i}", PAGE.replace("{}", f"<div><p>text number {i} of the page</p></div><div><p>Everyone quotes this.</p></div>")) for i in range(12)]
    pages += [(100 + i, "http://b.org/x", "<body><article><p>the same page</p></article></body>") for i in range(20)]
    pages += [(200, None, "<p>alone"), (201, "http://c.org", None), (202, "not a url", "")]
    docs = spark.createDataFrame([(*p, "x") for p in pages], "page_id long, url string, html string, text string")
    got = {r["page_id"]: r["text"] for r in extract_main_text(docs).collect()}
    assert all(got[i] == f"text number {i} of the page" for i in range(12))  # the motto and the shared block recur
    assert all(got[100 + i] == "the same page" for i in range(20))  # copies of one page are no template
    assert got[200] == "alone" and got[201] == "" and got[202] == ""
    wide = {r["page_id"]: r["text"] for r in extract_main_text(docs, broadcast_hosts=0).collect()}
    assert wide == got and extract_main_text(docs.limit(0)).count() == 0


def test_paragraphs_in_articles_are_no_templates(spark):
    pages = [(i, "http://a.org", f"<body><article><p>own {i}</p><p>A passage that many quote.</p></article></body>") for i in range(12)]
    got = extract_main_text(spark.createDataFrame(pages, "page_id long, url string, html string")).collect()
    assert {r["text"] for r in got} == {f"own {i}\nA passage that many quote." for i in range(12)}


def test_pages_table_against_plain(spark, sf):
    import html

    for r in extract_main_text(spark.read.parquet(f"{sf}/pages.parquet"), keep=("page_id", "url", "html")).collect():
        inner = re.search(r"<article>(.*?)</article>", r["html"], re.S)[1]
        blocks = [" ".join(html.unescape(re.sub("<[^>]*>", "", re.sub("<br>", " ", b))).split()) for b in re.split("</?(?:p|h1)>", inner)]
        assert r["text"] == "\n".join(b for b in blocks if b)


def test_subtree_hashes():
    a, b, c = subtrees("<div class=x><p>t</p></div>"), subtrees("<div id=2><p> t </p></div>"), subtrees("<div class=x><p>u</p><p>v</p></div>")
    assert [x.words for x in a] == [x.words for x in b] and a[0].words != c[0].words
    assert a[0].skeleton == c[0].skeleton != b[0].skeleton


def test_skeletons_outside_the_core(spark):
    """Menus and notices in plain elements whose words change from page to page, no class to tell."""
    page = "<body><div><a>m{0}</a><a>n{0}</a></div><section><div><p>own text {0} of this page and a good deal of it</p><p>more of {0}</p></div></section><table><tr><td>small print {0}</td></tr></table></body>"
    rows = [(i, "http://a.org/p", page.format(i)) for i in range(40)]
    got = extract_main_text(spark.createDataFrame(rows, "page_id long, url string, html string"), lists=False).collect()
    assert {r["page_id"]: r["text"] for r in got} == {i: f"own text {i} of this page and a good deal of it\nmore of {i}" for i in range(40)}


@pytest.mark.parametrize("share", [10, 25, 40])
def test_templates_of_a_section(spark, share):
    """A notice on some tenths of a large host's pages, and templates of a small host."""
    body = "<body><div><p>words of page {0} that nobody else has, a line of them</p></div>{1}</body>"
    rows = [(i, "http://big.org", body.format(i, "<div><p>Notice of this section.</p></div>" if i % 100 < share else "")) for i in range(400)]
    rows += [(1000 + i, "http://small.org", body.format(i, "<div><p>Motto of a small site.</p></div>")) for i in range(5)]
    got = extract_main_text(spark.createDataFrame(rows, "page_id long, url string, html string")).collect()
    assert {r["text"] for r in got} == {f"words of page {i} that nobody else has, a line of them" for i in range(400)}


def test_templates_without_lists_on_the_table(spark, sf):
    """With names, classes and article elements out of sight, templates alone leave the article."""
    pages = spark.read.parquet(f"{sf.replace('0.001', '0.1')}/pages.parquet")
    alone = {r["page_id"]: r["text"] for r in extract_main_text(pages, lists=False).collect()}
    whole = {r["page_id"]: main_text(r["html"], lists=False) for r in pages.collect()}
    wanted = {r["page_id"]: r["text"] for r in extract_main_text(pages).collect()}
    assert sum(alone[i] != whole[i] for i in alone) > 0.9 * len(alone)
    assert sum(alone[i] == wanted[i] for i in alone) > 0.9 * len(alone)


# --- toxicity -----------------------------------------------------------------------------------


def test_chain_learns_and_uses_earlier_categories():
    rng = random.Random(1)
    words = [f"w{i}" for i in range(200)]

    def text(bad, worse):
        return " ".join([rng.choice(words) for _ in range(40)] + ["nasty"] * bad + ["vile"] * worse)

    rows = [(rng.random() < 0.4, rng.random() < 0.5) for _ in range(400)]
    labels = np.array([(a, a and b) for a, b in rows], int)
    texts = [text(a, a and b) for a, b in rows]
    chain = train_chain(texts[:300], labels[:300], np.arange(300) % 5)
    p = chain_scores(texts[300:], chain, {})
    assert (((p[:, 0] >= chain[0].threshold) == labels[300:, 0]).mean() > 0.97) and (((p[:, 1] >= chain[1].threshold) == labels[300:, 1]).mean() > 0.95)
    assert len(chain[1].chained) == 1 and chain[1].chained[0] > 0


def test_toxicity_on_the_table(spark, sf):
    docs, labels = spark.read.parquet(f"{sf.replace('0.001', '0.01')}/documents.parquet"), spark.read.parquet(f"{sf.replace('0.001', '0.01')}/labels.parquet")
    held_out = docs.join(labels, "doc_id").where("doc_id % 3 = 0")
    found = score_toxicity(docs, labels.where("doc_id % 3 <> 0")).join(held_out.select("doc_id", "toxic"), "doc_id").collect()
    right = sum(r["is_toxic"] == bool(r["toxic"]) for r in found)
    assert right / len(found) > 0.9
    plainly = [r for r in found if r["is_toxic"]]
    assert plainly and sum(r["toxic"] for r in plainly) / len(plainly) > 0.7


def test_chain_scores_against_plain():
    """The scores written out: features of each different word, weighted, then the chain's links."""
    from phraselens.llm.toxicity_chain import WEIGHT, word_features

    rng = random.Random(5)
    texts = [" ".join(rng.choice(["good", "awful", "rotten", "table", "Straße", "x"]) for _ in range(rng.randint(0, 12))) for _ in range(80)] + [None, "", "awful " * 30_000]
    labels = np.array([["awful" in (t or ""), "rotten" in (t or "") and "awful" in (t or "")] for t in texts], int)
    chain = train_chain(texts, labels, np.arange(len(texts)) % 5)
    for row, text in zip(chain_scores(texts, chain, {}), texts):
        found, odds = Counter(re.findall(r"\w+", (text or "").lower())), []
        for m in chain:
            score = sum(WEIGHT[n > 1] * m.weights.get(b, 0.0) for w, n in found.items() for b in word_features(w)) / max(1, len(found)) ** 0.5
            score += m.constant + sum(c * o for c, o in zip(m.chained, odds))
            p = 1 / (1 + np.exp(-score))
            odds.append(np.log(min(max(p, 1e-4), 1 - 1e-4) / (1 - min(max(p, 1e-4), 1 - 1e-4))))
            assert abs(row[len(odds) - 1] - p) < 1e-9


def test_labels_that_clash(spark):
    """A text column in labels, contradicting labels, nulls and repeats: one defined sample."""
    from phraselens.llm.toxicity_chain import CATEGORIES, labelled_sample

    docs = spark.createDataFrame([(1, "b"), (1, "a"), (2, "c"), (None, "d"), (4, "e")], "doc_id long, text string")
    labels = spark.createDataFrame([(1, 1, 0, "no"), (1, 0, 1, "no"), (2, 1, None, "no"), (None, 1, 1, "no"), (4, 1, 0, "no"), (4, 1, 0, "no")], "doc_id long, quality int, toxic int, text string")
    rows = labelled_sample(docs, labels, CATEGORIES, 100, "doc_id", "text")
    assert [(r["id"], r["y0"], r["y1"], r["text"]) for r in rows] == [(1, 1, 1, "a"), (4, 0, 0, "e")]


def test_toxicity_edge_rows(spark):
    docs = spark.createDataFrame([(1, None, 1), (2, "", 1), (3, "idiot scum", 1), (3, "idiot scum", 1), (None, "hello", 1)], "doc_id long, text string, fold int")
    none = spark.createDataFrame([], "doc_id long, quality int, toxic int")
    assert [r["is_toxic"] for r in score_toxicity(docs, none).collect()] == [False] * 5
    labels = spark.createDataFrame([(1, 1, None), (2, 1, 0), (3, 0, 1)], none.schema)
    assert {r["doc_id"]: r["is_toxic"] for r in score_toxicity(docs, labels).collect()}[1] is False
    assert score_toxicity(docs.limit(0), labels).count() == 0
