import random
import re

import pytest

from phraselens.llm import crf, pii

EMAIL = re.compile(r"[A-Za-z0-9._%+-]+@[A-Za-z0-9-]+(\.[A-Za-z0-9-]+)+")
IP = re.compile(r"[0-9]+(\.[0-9]+)(\.[0-9]+)(\.[0-9]+)")
CARD = re.compile(r"[0-9]([\x20-]?[0-9])+")
PHONE = re.compile(r"\+[0-9][\x20().0-9-]+[0-9]")


def plain(text):
    out = [(m.start(), m.end(), "email") for m in EMAIL.finditer(text)]
    out += [(m.start(), m.end(), "ip") for m in IP.finditer(text) if all(int(x) <= 255 for x in m[0].split("."))]
    for m in CARD.finditer(text):
        digits = re.sub("[^0-9]", "", m[0])
        if 14 <= len(digits) <= 19 and pii.luhn(digits):
            out.append((m.start(), m.end(), "card"))
    out += [(m.start(), m.end(), "phone") for m in PHONE.finditer(text) if 10 <= len(re.sub("[^0-9]", "", m[0])) <= 15]
    return sorted(out, key=lambda x: (x[0], pii._RANK[x[2]]))


@pytest.mark.parametrize("letters", ["a1.@+- (9٣é", "1234567890 -+.()"])
def test_base_patterns_as_written(letters):
    rng = random.Random(5)
    for _ in range(4000):
        text = "".join(rng.choice(letters) for _ in range(rng.randint(0, 50)))
        assert pii.base_spans(text) == plain(text), text


def test_base_patterns_in_linear_time():
    for text in ("1" * 200_000, "a" * 200_000, "1." * 100_000, "+1" + "-" * 200_000, "a.b" * 50_000 + "@"):
        pii.base_spans(text)


@pytest.fixture(scope="module")
def field():
    return pii._fit(crf.LABELLED)


def test_field_learns_its_table(field):
    for text, spans in crf.labelled_rows():
        assert [(k, s, e) for s, e, k in pii.field_spans([text], field)[0]] == spans


def test_field_on_words_it_has_not_seen(field):
    found = pii.field_spans(['and then token = "ab12cd34ef56ab12cd34ef56ab12cd34ef56ab12" came', "my ssn is 321-54-9876", "mail tom dot ray at site dot com now", "a day at the sea"], field)
    assert [[k for *_, k in x] for x in found[:1] + found[2:]] == [["secret"], ["mailname"], []]


def test_plain_lines_need_no_decoding(field):
    """The shortcut for lines of plain words gives what decoding gives."""
    assert field.plain_is_outside()
    rng = random.Random(8)
    odd = ["".join(rng.choice("abzKQ([{.,'\"-/@é:=") for _ in range(rng.randint(1, 30))) for _ in range(3000)]
    texts = ["the key to it\nplain words only\nssn 123-45-6789", "no cue here at all", "at dot at dot x1"] + [" ".join(odd[i : i + 15]) for i in range(0, 3000, 15)]
    full = crf.Field(field.tables, field.moves, field.start)
    full.plain_is_outside = lambda: False
    assert pii.field_spans(texts, field) == pii.field_spans(texts, full)


def test_a_table_can_teach_plain_secrets():
    """Nothing but the labelled rows says what is outside: letters alone can be a secret."""
    made = tuple(f"we keep {{secret|{x}}} well" for x in ("qwertyuiopasdfghjklzx", "mnbvcxzlkjhgfdsapoiuy", "plokmijnuhbygvtfcrdxe", "zaqxswcdevfrbgtnhymju") * 3)
    field = pii._fit(crf.LABELLED + made)
    assert not field.plain_is_outside()
    assert [k for *_, k in pii.field_spans(["they keep wsxedcrfvtgbyhnujmikq here"], field)[0]] == ["secret"]


def test_field_on_held_out_lines(field):
    """Lines made like none of the table: at least nine in ten spans found, and nine in ten right."""
    rng = random.Random(12)
    word = lambda: "".join(rng.choice("aeioutrnsl") for _ in range(rng.randint(2, 9)))
    digits = lambda n: "".join(rng.choice("0123456789") for _ in range(n))
    right = wanted = found = 0
    for _ in range(300):
        kind = rng.choice(["secret", "ident", "mailname", None])
        span = {
            "secret": lambda: ("token = ", "".join(rng.choice("0123456789abcdef") for _ in range(40))),
            "ident": lambda: (rng.choice(["ssn ", "ssn: "]), f"{digits(3)}-{digits(2)}-{digits(4)}"),
            "mailname": lambda: (rng.choice(["write to ", "mail "]), f"{word()} dot {word()} at {word()} dot {rng.choice(['com', 'org', 'net'])}"),
            None: lambda: (word() + " ", rng.choice([word(), digits(4), f"({word()})", f"{digits(2)}.{digits(2)}"])),
        }[kind]()
        before = " ".join(word() for _ in range(rng.randint(0, 6))) + " " + span[0]
        text = before + span[1] + " " + " ".join(word() for _ in range(rng.randint(1, 6)))
        got = pii.field_spans([text], field)[0]
        want = [(len(before), len(before) + len(span[1]), kind)] if kind else []
        right, wanted, found = right + len(set(got) & set(want)), wanted + len(want), found + len(got)
    assert right >= 0.9 * wanted and right >= 0.9 * found, (right, wanted, found)


def test_viterbi_against_all_paths(field):
    import itertools

    import numpy as np

    codes = np.frombuffer("ssn 12-3 at".encode("utf-32-le"), "<u4")
    s, e, line = crf.words_of(codes)
    values = crf.features(codes, s, e, line)
    emit = field.scores(values)

    def score(path):
        return field.start[path[0]] + emit[0, path[0]] + sum(field.moves[a, b] + emit[t + 1, b] for t, (a, b) in enumerate(zip(path, path[1:])))

    best = max(itertools.product(range(len(crf.LABELS)), repeat=3), key=score)
    assert tuple(field.decode(values, line)) == best


def test_edge_rows(spark):
    rows = [(1, None, "x"), (2, "", "x"), (3, "a@b.co and a@b.co", "x"), (3, "a@b.co and a@b.co", "x"), (None, "10.0.0.1", "x")]
    docs = spark.createDataFrame(rows, "doc_id long, text string, spans string")
    got = sorted(map(tuple, pii.find_personal_data(docs).select("doc_id", "n_email", "n_ip", "base_spans", "spans").collect()), key=str)
    twice = (3, 2, 0, "email:0:6,email:11:17", "email:0:6,email:11:17")
    assert got == sorted([(1, 0, 0, "", ""), (2, 0, 0, "", ""), twice, twice, (None, 0, 1, "ip:0:8", "ip:0:8")], key=str)
    assert pii.find_personal_data(docs.limit(0)).count() == 0
    clean = pii.find_personal_data(docs, keep=("spans",), redact=True).where("doc_id = 3").first()
    assert clean["text"] == "<EMAIL> and <EMAIL>" and clean["spans"] == "x"
