"""Personal data: fixed patterns, and a conditional random field for what patterns cannot tell.

The patterns find e-mail addresses, IP addresses, card and phone numbers. The field labels
secrets, identity numbers and spelled-out mail names; its spans are added where no pattern's span
lies. Both work on whole texts, in time that grows with the text's length: each pattern's match
is anchored at the start of its run of characters, and never tried again inside it.
"""

from __future__ import annotations

import functools
import re
from collections.abc import Iterator

import numpy as np
import pyarrow as pa
from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from phraselens.llm import crf

BASE_KINDS = ("email", "ip", "card", "phone")
ALL_KINDS = BASE_KINDS + crf.KINDS
_RANK = {k: i for i, k in enumerate(ALL_KINDS)}

_LOCAL = re.compile(r"[A-Za-z0-9._%+-]")
_DOMAIN = re.compile(r"@[A-Za-z0-9-]++(?:\.[A-Za-z0-9-]++)++")
_IP = re.compile(r"(?<![0-9])[0-9]++\.[0-9]++\.[0-9]++\.[0-9]++")
_CARD = re.compile(r"[0-9](?:[\x20-]?[0-9])++")
_PHONE = re.compile(r"\+[0-9][\x20().0-9-]+[0-9]")
_DIGIT = re.compile(r"[0-9]")
_EDGE = "\"'`,;:()[]{}.#*$%&!"

Span = tuple[int, int, str]


def luhn(digits: str) -> bool:
    total = 0
    for at, d in enumerate(reversed(digits)):
        x = int(d) * (1 + at % 2)
        total += x - 9 if x > 9 else x
    return total % 10 == 0


def emails(text: str) -> Iterator[Span]:
    """From each @: back over the local part, no further than the last match, and on over the domain."""
    done, at = 0, text.find("@")
    while at >= 0:
        m = _DOMAIN.match(text, at)
        if m:
            start = at
            while start > done and _LOCAL.match(text[start - 1]):
                start -= 1
            if start < at:
                yield start, m.end(), "email"
                done = m.end()
        at = text.find("@", max(at + 1, done))


def base_spans(text: str) -> list[Span]:
    """Pattern spans (start, end, kind) of one text, by start and then kind."""
    found = list(emails(text)) if "@" in text else []
    if _DIGIT.search(text):
        for m in _IP.finditer(text):
            if all(len(x.lstrip("0")) <= 3 and int(x[-3:]) <= 255 for x in m[0].split(".")):
                found.append((m.start(), m.end(), "ip"))
        for m in _CARD.finditer(text):
            if 14 <= m.end() - m.start() <= 37:
                digits = m[0].replace(" ", "").replace("-", "")
                if 14 <= len(digits) <= 19 and luhn(digits):
                    found.append((m.start(), m.end(), "card"))
        if "+" in text:
            for m in _PHONE.finditer(text):
                if 10 <= sum(c.isdigit() for c in m[0]) <= 15:
                    found.append((m.start(), m.end(), "phone"))
    return sorted(found, key=lambda x: (x[0], _RANK[x[2]]))


def field_spans(texts: list[str], field: crf.Field, chunk: int = 1_000_000) -> list[list[Span]]:
    """The field's spans of each text. Lines that no word could make other than plain are passed
    over (the field itself proves them empty); the rest are decoded in chunks of many lines."""
    out: list[list[Span]] = [[] for _ in texts]
    gated = field.plain_is_outside()
    lines: list[tuple[int, int, str]] = []
    size = 0

    def flush():
        nonlocal lines, size
        if not lines:
            return
        codes = np.frombuffer("\n".join(x for _, _, x in lines).encode("utf-32-le"), "<u4")
        starts, ends, line = crf.words_of(codes)
        labels = field.decode(crf.features(codes, starts, ends, line), line)
        begins = np.r_[0, np.flatnonzero(codes == 10) + 1]
        hits = np.flatnonzero(labels)
        k = 0
        while k < len(hits):
            i = hits[k]
            kind = crf.LABELS[labels[i]][2:]
            j = i
            while k + 1 < len(hits) and hits[k + 1] == j + 1 and line[j + 1] == line[i] and crf.LABELS[labels[j + 1]] == f"I-{kind}":
                k, j = k + 1, j + 1
            k += 1
            doc, offset, text = lines[line[i]]
            s, e = int(starts[i] - begins[line[i]]), int(ends[j] - begins[line[i]])
            while s < e and text[s] in _EDGE:
                s += 1
            while e > s and text[e - 1] in _EDGE:
                e -= 1
            if e > s:
                out[doc].append((offset + s, offset + e, kind))
        lines, size = [], 0

    for doc, text in enumerate(texts):
        if gated and not crf.gate(text):
            continue
        offset = 0
        for one in text.split("\n"):
            if not gated or crf.gate(one):
                lines.append((doc, offset, one))
                size += len(one)
                if size > chunk:
                    flush()
            offset += len(one) + 1
    flush()
    return out


def merge_spans(base: list[Span], added: list[Span]) -> list[Span]:
    """Base spans, and the added ones that meet none of them."""
    if not added:
        return base
    kept, at = [], 0
    ends = np.maximum.accumulate([x[1] for x in base]) if base else np.zeros(0, int)
    starts = [x[0] for x in base]
    for s, e, kind in added:
        at = np.searchsorted(starts, e)  # base spans that start before e
        if at == 0 or ends[at - 1] <= s:
            kept.append((s, e, kind))
    return sorted([*base, *kept], key=lambda x: (x[0], _RANK[x[2]]))


def written(spans: list[Span]) -> str:
    return ",".join(f"{k}:{s}:{e}" for s, e, k in spans)


@functools.lru_cache(maxsize=4)
def _fit(rows: tuple) -> crf.Field:
    return crf.train([crf.marked(x) for x in rows])


def find_personal_data(docs: DataFrame, labelled: tuple[str, ...] = crf.LABELLED, id_col: str = "doc_id", text_col: str = "text", keep: tuple[str, ...] = (), redact: bool = False) -> DataFrame:
    """doc_id, base_spans, spans and a count of each base kind, for every row; null is empty.

    ``labelled`` are the lines the field is trained from, spans written as {kind|words}; a small
    table by contract, held by the driver. With ``redact`` the columns are those named in ``keep``
    and the text with every span replaced by its kind in angle brackets. Repeated rows get equal
    results, an empty table none.
    """
    field = _fit(tuple(labelled))
    source = docs.select(F.col(id_col).alias("doc_id"), F.col(text_col).alias("text"), *(F.col(c).alias(f"k_{c}") for c in keep))

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        for whole in batches:
            for at in range(0, whole.num_rows, 1000):
                batch = whole.slice(at, 1000)
                raw = batch.column(1).to_pylist()
                texts = [x or "" for x in raw]
                base = [base_spans(x) for x in texts]
                every = [merge_spans(b, a) for b, a in zip(base, field_spans(texts, field))]
                if redact:
                    clean = [None if r is None else _redacted(t, s) for r, t, s in zip(raw, texts, every)]
                    yield pa.RecordBatch.from_arrays([batch.column(0), pa.array(clean, pa.string()), *batch.columns[2:]], ["doc_id", "text", *(f"k_{c}" for c in keep)])
                else:
                    counts = [pa.array([sum(1 for x in b if x[2] == kind) for b in base], pa.int64()) for kind in BASE_KINDS]
                    yield pa.RecordBatch.from_arrays(
                        [batch.column(0), *counts, pa.array(map(written, base), pa.string()), pa.array(map(written, every), pa.string())],
                        ["doc_id", *(f"n_{k}" for k in BASE_KINDS), "base_spans", "spans"],
                    )

    kind = docs.schema[id_col].dataType.simpleString()
    if redact:
        extra = "".join(f", k_{c} {docs.schema[c].dataType.simpleString()}" for c in keep)
        found = source.mapInArrow(run, f"doc_id {kind}, text string{extra}")
        return found.select("doc_id", "text", *(F.col(f"k_{c}").alias(c) for c in keep))
    return source.mapInArrow(run, f"doc_id {kind}, " + ", ".join(f"n_{k} long" for k in BASE_KINDS) + ", base_spans string, spans string")


def _redacted(text: str, spans: list[Span]) -> str:
    parts, at = [], 0
    for s, e, kind in spans:
        if s >= at:
            parts += [text[at:s], f"<{kind.upper()}>"]
        at = max(at, e)
    return "".join(parts) + text[at:] if spans else text
