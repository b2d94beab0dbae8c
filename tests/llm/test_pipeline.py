import corpus_pipeline
from phraselens.llm.quality_cascade import RULES, Text


def test_stages_by_themselves(spark, sf):
    docs = spark.read.parquet(f"{sf}/documents.parquet")
    names = docs.columns
    texts = {r["doc_id"]: r["text"] for r in docs.collect()}
    stages = dict(corpus_pipeline.STAGES)
    good = stages["quality"](spark, docs, sf)
    assert good.columns == names
    assert {r["doc_id"] for r in good.collect()} == {i for i, t in texts.items() if not any(rule.rejects(Text(t)) for rule in RULES)}
    single = stages["near_duplicates"](spark, docs, sf)
    kept = {r["doc_id"] for r in single.collect()}
    first = {}
    for i in sorted(texts):
        first.setdefault(texts[i], i)
    assert single.columns == names and not kept & {i for i in texts if first[texts[i]] != i}  # exact copies go
    for i in texts:  # and nothing goes that has no likeness left
        if i not in kept:
            mine = shingles(texts[i])
            assert max(similar(mine, shingles(texts[j])) for j in texts if j != i) > 0.5
    clean = stages["decontamination"](spark, docs, sf)
    assert clean.columns == names and 0 < clean.count() < len(texts)
    bare = stages["personal_data"](spark, docs, sf)
    assert bare.columns == names and bare.count() == len(texts)
    assert not bare.where("text like '%@%.com%'").count() and bare.where("text like '%<EMAIL>%'").count()


def shingles(text):
    words = text.lower().split()
    return {tuple(words[i : i + 5]) for i in range(max(1, len(words) - 4))}


def similar(a, b):
    return len(a & b) / max(1, len(a | b))


def test_run(spark, sf):
    rows = corpus_pipeline.run(spark, sf).collect()
    docs = spark.read.parquet(f"{sf}/documents.parquet")
    assert rows and {r["doc_id"] for r in rows} < {r["doc_id"] for r in docs.collect()}


def test_stages_of_odd_rows(spark, sf):
    schema = "doc_id long, text string, lang string, source string, n_chars long"
    prose = " ".join(f"word{i}" for i in range(70))
    rows = [(1, None, None, None, None), (2, "", "en", "s", 0), (3, prose, "en", "s", 9), (3, prose, "en", "s", 9), (None, prose + " x", None, None, None)]
    for docs in (spark.createDataFrame(rows, schema), spark.createDataFrame([], schema)):
        for _, stage in corpus_pipeline.STAGES:
            stage(spark, docs, sf).collect()
    single = corpus_pipeline.single_documents(spark, spark.createDataFrame(rows, schema), sf).collect()
    assert sorted(str(r["doc_id"]) for r in single) == ["1", "3"]  # without words: one group; a repeated row once; a near copy without an id goes


def test_ids_that_rows_share(spark, sf):
    """A verdict on one row never passes to another row with its id, or without one."""
    schema = "doc_id long, text string, lang string, source string, n_chars long, key long, d long, k long"
    item = spark.read.parquet(f"{sf}/benchmark.parquet").where("size(split(text, ' ')) > 12").first()["text"]
    prose = [" ".join(f"{a}{i}" for i in range(70)) for a in ("one", "two", "six", "ten")]
    rows = [(5, item), (5, prose[0]), (None, item), (None, prose[1]), (7, prose[2]), (8, item), (8, item)]
    docs = spark.createDataFrame([(i, t, "en", "s", 1, 1, 2, 3) for i, t in rows], schema)
    clean = corpus_pipeline.clean_documents(spark, docs, sf)
    assert clean.columns == docs.columns
    assert sorted(((r["doc_id"], r["text"]) for r in clean.collect()), key=str) == sorted([(5, prose[0]), (None, prose[1]), (7, prose[2])], key=str)

    near = [x.replace("30", "x") for x in prose]
    rows = [(2, prose[0]), (2, near[1]), (3, prose[1]), (4, near[0]), (None, prose[2]), (None, near[3]), (None, prose[3]), (9, prose[3]), (9, prose[3]), (None, prose[2])]
    docs = spark.createDataFrame([(i, t, "en", "s", 1, 1, 2, 3) for i, t in rows], schema)
    single = corpus_pipeline.single_documents(spark, docs, sf)
    assert single.columns == docs.columns
    got = sorted(((r["doc_id"], r["text"]) for r in single.collect()), key=str)
    assert got == sorted([(2, prose[0]), (2, near[1]), (None, prose[2]), (9, prose[3])], key=str)


def test_a_very_long_text(spark, sf):
    """A text of 300,000 words, and a near copy of it, through all stages."""
    schema = "doc_id long, text string, lang string, source string, n_chars long"
    long = " ".join("".join("bcdfghjklm"[int(d)] for d in str(i)) for i in range(300_000))
    docs = spark.createDataFrame([(1, long, "en", "s", 1), (2, long + " and more", "en", "s", 1), (3, " ".join(f"p{i}" for i in range(90)), "en", "s", 1)], schema)
    for name, stage in corpus_pipeline.STAGES:
        docs = stage(spark, docs, sf)
        if name == "near_duplicates":
            assert {r["doc_id"] for r in docs.select("doc_id").collect()} == {1, 3}
    assert docs.where("doc_id = 1").agg({"n_tokens": "sum"}).first()[0] == 300_000  # no word was taken for personal data
