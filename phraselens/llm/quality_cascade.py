"""Quality rules as a short-circuit cascade.

Each rule's cost (seconds a row) and selectivity (share of rows it rejects) are estimated on a
bounded sample; the cascade then runs the rules in falling order of rejection per cost and stops
at a document's first rejection. The verdict is a conjunction, so it does not depend on the
order, nor on the sample: those decide only how much work is done.
"""

from __future__ import annotations

import time
from collections import Counter
from collections.abc import Callable, Iterator
from dataclasses import dataclass

import pyarrow as pa
from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from phraselens.llm.workspace import BLANKS

SYMBOLS = "#*$%&|<>"


class Text:
    """One text with its parts, each made when a rule first asks for it."""

    def __init__(self, text: str | None):
        self.text = text or ""
        self._made: dict = {}

    def _once(self, name: str, make: Callable):
        if name not in self._made:
            self._made[name] = make()
        return self._made[name]

    @property
    def words(self) -> list[bytes]:
        return self._once("words", lambda: self.text.encode("utf-8").split())

    @property
    def n_words(self) -> int:
        return len(self.words)

    @property
    def word_chars(self) -> int:
        return self._once("chars", lambda: len(self.text) - sum(map(self.text.count, BLANKS)))

    @property
    def n_symbols(self) -> int:
        return self._once("symbols", lambda: sum(map(self.text.count, SYMBOLS)))

    @property
    def lines(self) -> tuple[int, int]:
        """Lines with a word, and how many of them equal an earlier line."""
        def count():
            full = [x for x in self.text.split("\n") if x.strip(BLANKS)]
            return len(full), len(full) - len(set(full))

        return self._once("lines", count)

    @property
    def n_repeat_words(self) -> int:
        """Words inside three-word windows that the text has twice or more."""
        def count():
            windows = list(zip(self.words, self.words[1:], self.words[2:]))
            if len(set(windows)) == len(windows):
                return 0
            times, covered, end = Counter(windows), 0, 0
            for at, window in enumerate(windows):
                if times[window] > 1:
                    covered += at + 3 - max(at, end)
                    end = at + 3
            return covered

        return self._once("repeats", count)

    @property
    def n_shouted(self) -> int:
        """Words with two capital letters A-Z or more and no letter a-z."""
        def count():
            return sum(1 for x in self.words if not x.islower() and x.isupper() and sum(65 <= c <= 90 for c in x) > 1)

        return self._once("shouted", count)


@dataclass(frozen=True)
class Rule:
    """``rejects`` says whether a text fails the rule."""

    name: str
    rejects: Callable[[Text], bool]


BASE_RULES = (
    Rule("few_words", lambda t: t.n_words < 50),
    Rule("repeated_windows", lambda t: 100 * t.n_repeat_words > 50 * t.n_words),
)
EXTRA_RULES = (
    Rule("symbols", lambda t: 10 * t.n_symbols > 3 * t.n_words),
    Rule("exclamations", lambda t: 10 * t.text.count("!") > 3 * t.n_words),
    Rule("shouting", lambda t: 2 * t.n_shouted > t.n_words),
    Rule("repeated_lines", lambda t: 2 * t.lines[1] > t.lines[0]),
    Rule("word_length", lambda t: not 2 * t.n_words <= t.word_chars <= 20 * t.n_words),
)
RULES = BASE_RULES + EXTRA_RULES


def plan_cascade(docs: DataFrame, rules: tuple[Rule, ...] = RULES, text_col: str = "text", sample_rows: int = 200) -> list[dict]:
    """Rules with cost and selectivity from the first sample_rows rows, best rejection per cost first.

    Spark stops reading once it has the rows, so the sample costs alike at every size. Every rule
    is timed on fresh texts, so what it needs is counted as its own. An empty table leaves the
    given order.
    """
    texts = [r[0] for r in docs.select(text_col).limit(sample_rows).collect()]
    found = []
    for rule in rules:
        began = time.perf_counter()
        rejected = sum(rule.rejects(Text(x)) for x in texts) / max(1, len(texts))
        found.append({"rule": rule.name, "cost": (time.perf_counter() - began) / max(1, len(texts)), "selectivity": rejected})
    return sorted(found, key=lambda x: -x["selectivity"] / max(x["cost"], 1e-9))


def first_rejection(text: Text, cascade: list[Rule]) -> str | None:
    return next((rule.name for rule in cascade if rule.rejects(text)), None)


def keep_good(docs: DataFrame, rules: tuple[Rule, ...] = RULES, text_col: str = "text", sample_rows: int = 200) -> DataFrame:
    """The rows of docs, with all their columns, that no rule rejects. One pass, no shuffle; the
    base rules take their place in the cascade like all others.

    Null and empty texts have no words and go; rows that repeat each other stay or go together; ids
    are not looked at, so null ones stay; an empty table gives no rows.
    """
    order = [x["rule"] for x in plan_cascade(docs, rules, text_col, sample_rows)]
    by_name = {r.name: r for r in rules}
    cascade = [by_name[x] for x in order]
    at = docs.columns.index(text_col)

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        for batch in batches:
            yield batch.filter(pa.array([first_rejection(Text(x.as_py()), cascade) is None for x in batch.column(at)], pa.bool_()))

    return docs.mapInArrow(run, docs.schema)


def quality(docs: DataFrame, rules: tuple[Rule, ...] = EXTRA_RULES, id_col: str = "doc_id", text_col: str = "text", sample_rows: int = 200) -> DataFrame:
    """Base measures and verdict of every row: doc_id, n_words, word_chars, n_symbols,
    n_dup_lines, n_repeat_words, base_failed, kept, rejected_by.

    The base measures are wanted for every row; a row that fails a base rule meets no other, and
    the rest meet ``rules`` in the cascade's order. rejected_by names the rule that ended it.
    Null and empty texts have no words and fail; repeated rows get equal results; an empty table
    gives none.
    """
    order = [x["rule"] for x in plan_cascade(docs, rules, text_col, sample_rows)]
    by_name = {r.name: r for r in rules}
    cascade = [by_name[x] for x in order]
    longs = ["n_words", "word_chars", "n_symbols", "n_dup_lines", "n_repeat_words"]

    def verdict(text: Text) -> tuple[bool, str | None]:
        for rule in BASE_RULES:
            if rule.rejects(text):
                return True, rule.name
        return False, first_rejection(text, cascade)

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        for batch in batches:
            rows = []
            for x in batch.column(1):
                t = Text(x.as_py())
                failed, by = verdict(t)
                rows.append((t.n_words, t.word_chars, t.n_symbols, t.lines[1], t.n_repeat_words, failed, by is None, by))
            cols = list(zip(*rows)) or [()] * 8
            kinds = [pa.int64()] * 5 + [pa.bool_(), pa.bool_(), pa.string()]
            yield pa.RecordBatch.from_arrays([batch.column(0), *(pa.array(c, k) for c, k in zip(cols, kinds))], ["doc_id", *longs, "base_failed", "kept", "rejected_by"])

    kind = docs.schema[id_col].dataType.simpleString()
    schema = f"doc_id {kind}, " + ", ".join(f"{x} long" for x in longs) + ", base_failed boolean, kept boolean, rejected_by string"
    return docs.select(F.col(id_col).alias("doc_id"), F.col(text_col).alias("text")).mapInArrow(run, schema)
