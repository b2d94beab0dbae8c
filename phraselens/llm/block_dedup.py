"""Repeated word windows through fixed-block anchors.

In each bucket that ``repeats`` routes, the contexts are cut into non-overlapping blocks of half
a window, which are indexed; every context then probes the index with each of its rolling runs of
that length. A window of W words covers a whole block wherever the blocks fall, so no repeat is
missed. A hit is extended both ways, word by word, to the maximal exact repeat, and the windows
inside repeats of at least W words recur.
"""

from __future__ import annotations

from collections import defaultdict

import numpy as np
from pyspark.sql import DataFrame

from phraselens.llm.repeats import Bucket, repeated_spans, without_repeats, word_spaces
from phraselens.llm.workspace import Workspace


def maximal_repeats(words: list[bytes], index: dict, sources: list[list[bytes]], block: int, allowed) -> list[tuple[int, int]]:
    """Maximal runs of ``words`` that equal a run around an indexed block of an allowed source."""
    found, done = [], {}
    for at in range(len(words) - block + 1):
        for source, place in index.get(tuple(words[at : at + block]), ()):
            if not allowed(source) or done.get((source, at - place), -1) >= at:
                continue
            other = sources[source]
            s, p = at, place
            while s and p and words[s - 1] == other[p - 1]:
                s, p = s - 1, p - 1
            e, q = at + block, place + block
            while e < len(words) and q < len(other) and words[e] == other[q]:
                e, q = e + 1, q + 1
            done[source, at - place] = e
            found.append((s, e))
    return found


def block_index(sources: list[list[bytes]], block: int) -> dict:
    index = defaultdict(list)
    for i, words in enumerate(sources):
        for at in range(0, len(words) - block + 1, block):
            index[tuple(words[at : at + block])].append((i, at))
    return index


def block_matcher(window: int):
    block = window // 2

    def match(buckets: list[Bucket]) -> list[list[np.ndarray]]:
        out = []
        for bucket in buckets:
            sources = [x.split() for x in bucket.parts]
            index = block_index(sources, block)
            first = bucket.first.tolist()
            hits = []
            for j, words in enumerate(sources):
                hit = np.zeros(len(words) - window + 1, bool)
                if first[j] > min(first):
                    for s, e in maximal_repeats(words, index, sources, block, lambda i, own=first[j]: first[i] < own):
                        if e - s >= window:
                            hit[s : e - window + 1] = True
                hits.append(hit)
            out.append(hits)
        return out

    return match


def remove_repeated_windows(docs: DataFrame, window: int = 50, id_col: str = "doc_id", text_col: str = "text", bucket_contexts: int = 64, task_contexts: int = 20_000) -> DataFrame:
    """doc_id, n_units (words), n_removed, n_spans, kept (binary, words joined by a space), one
    row per row of docs.

    Removes each word of a window whose word sequence also starts in a document with a smaller
    id; the first document keeps all. Null has no words; repeated rows share an id and keep their
    words against each other; a null id counts as the largest; an empty table gives no rows. Ids
    must be integers.
    """
    units, work = word_spaces(window), Workspace(docs.sparkSession, "blocks")
    spans, texts = repeated_spans(docs, units, block_matcher(window), True, work, id_col, text_col, bucket_contexts, task_contexts)
    return without_repeats(spans, texts, units)
