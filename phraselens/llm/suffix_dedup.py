"""Repeated byte strings through longest-previous-factor arrays.

The contexts that ``repeats`` routes to one bucket are read one after another, by document id.
Their suffix array holds the suffixes that begin a window, and the common prefixes of neighbours.
From the previous and next smaller places in suffix order come each suffix's longest earlier match
(its longest previous factor) and, with places turned round, its longest later one. A window recurs
if either is as long as the window; with earlier matches alone (``keep_first``), first copies stay.
"""

from __future__ import annotations

import numpy as np
from pyspark.sql import DataFrame

from phraselens.llm.repeats import Bucket, byte_spaces, repeated_spans, window_hashes, without_repeats
from phraselens.llm.workspace import Workspace


def nearest_smaller(values: np.ndarray, between: np.ndarray) -> tuple[np.ndarray, np.ndarray]:
    """For each place the closest smaller value to its left (its index, or -1), and the least
    ``between`` on the way there; between[i] belongs to the step from i - 1 to i.

    By pointer jumping: a place whose candidate is not smaller takes that candidate's candidate,
    which is halfway there for all of them at once.
    """
    at, low = np.arange(len(values)) - 1, between.copy()
    open_ = np.flatnonzero(at >= 0)
    open_ = open_[values[at[open_]] >= values[open_]]
    while len(open_):
        over = at[open_]
        low[open_] = np.minimum(low[open_], low[over])
        at[open_] = at[over]
        open_ = open_[at[open_] >= 0]
        open_ = open_[values[at[open_]] >= values[open_]]
    return at, low


def suffix_order(parts: list[np.ndarray], depth: int, starts: list[np.ndarray] | None = None) -> tuple[np.ndarray, np.ndarray]:
    """Suffix array of the places that have ``depth`` bytes of their part before them (or of those
    in ``starts``), and common prefixes: entry i is that of the suffixes i - 1 and i in order,
    counted up to ``depth``."""
    views = [np.lib.stride_tricks.sliding_window_view(x, depth) for x in parts]
    rows = np.concatenate(views if starts is None else [v[at] for v, at in zip(views, starts)])
    order = np.argsort(rows.view(f"S{depth}").ravel(), kind="stable")
    shared = np.zeros(len(order), np.int64)
    for at in range(1, len(order), 1 << 14):
        here = order[at - 1 : at + (1 << 14)]
        unlike = rows[here[1:]] != rows[here[:-1]]
        shared[at : at + len(here) - 1] = np.where(unlike.any(axis=1), unlike.argmax(axis=1), depth)
    return order, shared


def longest_factors(order: np.ndarray, shared: np.ndarray, place: np.ndarray) -> np.ndarray:
    """Longest match of each suffix with one of a smaller place (its longest previous factor).

    Of all suffixes with a smaller place, the nearest before and after it in suffix order share
    most with it: the least common prefix on the way to them. ``place`` may rank whole documents,
    whose suffixes then count as one place.
    """
    out = np.zeros(len(order), np.int64)
    back = np.r_[0, shared[:0:-1]]
    for line, steps in ((order, shared), (order[::-1], back)):
        near, low = nearest_smaller(place[line], steps)
        out[line] = np.maximum(out[line], np.where(near >= 0, low, 0))
    return out


#: Suffixes sorted together; a larger bucket's are sorted in shares by a hash of their windows.
SORTED_AT_ONCE = 1 << 17


def factor_matcher(window: int, ordered: bool):
    """Matcher over buckets by the longest factors of the suffixes that begin at their windows.

    A window recurs where a factor is as long as the window: one with an earlier document, or, not
    ordered, one with an earlier or a later place.
    """

    def of(bucket: Bucket) -> list[np.ndarray]:
        turns = np.argsort(bucket.first, kind="stable")
        parts = [np.frombuffer(bucket.parts[i], np.uint8) for i in turns]
        sizes = np.array([len(x) - window + 1 for x in parts])
        total = int(sizes.sum())
        owner, place = np.repeat(bucket.first[turns], sizes), np.arange(total)
        long = np.zeros(total, bool)
        if total <= SORTED_AT_ONCE:
            shares = [(None, place)]
        else:  # equal windows are in one share, so a factor of the whole length is found in its share
            share = np.concatenate([window_hashes(x, window) for x in parts]) % np.uint64(-(-total // SORTED_AT_ONCE))
            edges = np.cumsum(sizes)[:-1]
            shares = ((([np.flatnonzero(x) for x in np.split(share == s, edges)]), np.flatnonzero(share == s)) for s in range(int(share.max()) + 1))
        for starts, mine in shares:
            order, shared = suffix_order(parts, window, starts)
            if ordered:
                long[mine] = longest_factors(order, shared, owner[mine]) >= window
            else:
                long[mine] = np.maximum(longest_factors(order, shared, mine), longest_factors(order, shared, -mine)) >= window
        out = [np.zeros(0, bool)] * len(parts)
        for i, hit in zip(turns.tolist(), np.split(long, np.cumsum(sizes)[:-1])):
            out[i] = hit
        return out

    return lambda buckets: [of(b) for b in buckets]


def remove_repeated_bytes(docs: DataFrame, length: int = 400, id_col: str = "doc_id", text_col: str = "text", keep_first: bool = False, bucket_contexts: int = 20_000) -> DataFrame:
    """doc_id, n_units (bytes), n_removed, n_spans, kept (binary), one row per row of docs.

    Removes each byte of a ``length``-byte string that also starts at any other place, in the same
    document or another; overlaps count, matches end with the document, and all is judged on the
    input. Null and shorter texts lose nothing; rows that repeat each other lose all long strings;
    a null id is kept; an empty table gives no rows. Ids must be integers. With ``keep_first``
    only bytes of strings that also start in a document with a smaller id go. A bucket of more than
    ``bucket_contexts`` different contexts is not sorted in one task: its windows are compared by
    a distributed aggregate over their hashes, with the same result.
    """
    units, work = byte_spaces(length), Workspace(docs.sparkSession, "suffix")
    spans, texts = repeated_spans(docs, units, factor_matcher(length, keep_first), keep_first, work, id_col, text_col, bucket_contexts, bucket_contexts)
    return without_repeats(spans, texts, units)
