"""Long exact repeats across a corpus: routing, shared by byte and word repeats.

A window is a run of W units (bytes, or words) of one document. Its anchor is the place of the
least hash among the short grams inside it, so equal windows have equal anchors at equal offsets.
Consecutive windows with one anchor form a context: the units from the first such window's start
to the last one's end. Windows can only be equal if their anchor grams are equal, so contexts
meet in buckets by anchor gram, and equal contexts are one class, counted by a partial aggregate
before anything else. Only where a bucket holds different classes are texts looked at: one
context for each class is sent to its bucket, and the operator's own matcher says which windows
recur. Buckets beyond ``bucket_contexts`` compare window hashes in memory, and beyond
``task_contexts`` as distributed aggregates, so no bucket has to fit in a task.

What is shuffled: one row of about 50 bytes for each anchor (two in W grams), and the compressed
texts twice, once to cut out contexts and once to apply the removals.
"""

from __future__ import annotations

from collections.abc import Callable, Iterator
from dataclasses import dataclass

import numpy as np
import pyarrow as pa
import xxhash
import zstandard
from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from phraselens.llm.workspace import Workspace

_ODD = np.uint64(0x9E3779B97F4A7C15)
_ODD2 = np.uint64(0xD6E8FEB86659FD93)
#: Windows handled at once; longer documents are cut into overlapping pieces.
PIECE = 1 << 20


def _mix(x: np.ndarray) -> np.ndarray:
    x = x * _ODD2
    x ^= x >> np.uint64(32)
    return x


def gram_hashes(units: np.ndarray, size: int) -> np.ndarray:
    """64-bit hash of the ``size`` units from each place on; size a power of two."""
    h, n = _mix(units + _ODD), 1
    while n < size:
        h = _mix(h[: len(h) - n] * _ODD + h[n:])
        n *= 2
    return h


def window_hashes(units: np.ndarray, window: int) -> np.ndarray:
    """64-bit hash of the ``window`` units from each place on."""
    size = 1 << (window.bit_length() - 1)
    if len(units) < window:
        return np.zeros(0, np.uint64)
    h = gram_hashes(units, size)
    n = len(units) - window + 1
    return _mix(h[:n] * _ODD + h[window - size : window - size + n])


def sliding_min(values: np.ndarray, width: int) -> np.ndarray:
    """Minimum of each run of ``width`` values, in time that does not depend on width."""
    n = len(values)
    full = np.full((-(-n // width), width), np.iinfo(values.dtype).max, values.dtype)
    full.ravel()[:n] = values
    ahead = np.minimum.accumulate(full, axis=1).ravel()
    behind = np.minimum.accumulate(full[:, ::-1], axis=1)[:, ::-1].ravel()
    m = n - width + 1
    return np.minimum(behind[:m], ahead[width - 1 : width - 1 + m])


@dataclass(frozen=True)
class Units:
    """How texts become units: ``split`` gives a text's units as numbers, and the text form that
    contexts are cut from; ``cut`` gives a context's bytes."""

    window: int
    gram: int
    split: Callable[[bytes], tuple[np.ndarray, object]]
    cut: Callable[[object, int, int], bytes]


def byte_units(text: bytes) -> tuple[np.ndarray, bytes]:
    return np.frombuffer(text, np.uint8), text


def word_units(text: bytes) -> tuple[np.ndarray, list[bytes]]:
    words = text.split()
    return np.fromiter(map(xxhash.xxh3_64_intdigest, words), np.uint64, len(words)), words


def byte_spaces(window: int = 400) -> Units:
    return Units(window, 32, byte_units, lambda text, s, e: text[s:e])


def word_spaces(window: int = 50) -> Units:
    return Units(window, 8, word_units, lambda words, s, e: b" ".join(words[s:e]))


def contexts(units: np.ndarray, window: int, gram: int) -> Iterator[tuple[np.ndarray, np.ndarray, np.ndarray]]:
    """(anchor gram hash, first window, number of windows) of every context, by pieces."""
    total = len(units) - window + 1
    width = window - gram + 1
    for at in range(0, max(total, 0), PIECE):
        here = min(PIECE, total - at)
        grams = gram_hashes(units[at : at + here + window - 1], gram)
        place = np.arange(len(grams), dtype=np.uint64)
        least = sliding_min((grams >> np.uint64(22) << np.uint64(22)) | place, width) & np.uint64((1 << 22) - 1)
        first = np.flatnonzero(np.r_[True, least[1:] != least[:-1]])
        yield grams[least[first].astype(np.int64)], first + at, np.diff(np.r_[first, here])


def _keyed(docs: DataFrame, id_col: str, text_col: str) -> DataFrame:
    """(doc_id, row, text): row tells apart rows that share an id."""
    text = F.coalesce(F.col(text_col), F.lit(""))
    return docs.select(F.col(id_col).cast("long").alias("doc_id"), F.xxhash64(F.col(id_col), text).alias("row"), text.cast("binary").alias("text"))


def _anchors(keyed: DataFrame, units: Units) -> DataFrame:
    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        for batch in batches:
            parts: list = []
            for i, x in enumerate(batch.column(2)):
                text = x.as_buffer()
                if text.size < units.window:  # fewer bytes than units wanted
                    continue
                numbers, form = units.split(text.to_pybytes())
                whole = memoryview(numbers).cast("B") if units.gram == 8 else memoryview(form)
                size = 8 if units.gram == 8 else 1
                for a, lo, m in contexts(numbers, units.window, units.gram):
                    ends = lo + m - 1 + units.window
                    c = np.fromiter((xxhash.xxh3_64_intdigest(whole[s * size : e * size]) for s, e in zip(lo.tolist(), ends.tolist())), np.uint64, len(lo))
                    parts.append((a, c, np.full(len(lo), i), lo, m))
            if not parts:
                continue
            a, c, i, lo, m = map(np.concatenate, zip(*parts))
            at = pa.array(i)
            yield pa.RecordBatch.from_arrays(
                [pa.array(a.view(np.int64)), pa.array(c.view(np.int64)), batch.column(0).take(at), batch.column(1).take(at), pa.array(lo.astype(np.int32)), pa.array(m.astype(np.int32))],
                ["a", "c", "doc_id", "row", "lo", "m"],
            )

    return keyed.mapInArrow(run, "a long, c long, doc_id long, row long, lo int, m int")


def _compressed(keyed: DataFrame) -> DataFrame:
    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        pack = zstandard.ZstdCompressor(level=3).compress
        for batch in batches:
            yield pa.RecordBatch.from_arrays([batch.column(0), batch.column(1), pa.array([pack(x.as_py()) for x in batch.column(2)], pa.binary())], ["doc_id", "row", "z"])

    return keyed.mapInArrow(run, "doc_id long, row long, z binary")


def _cut_contexts(wanted: DataFrame, texts: DataFrame, units: Units) -> DataFrame:
    """One row per wanted class: a, c, n, first, m and the context's bytes."""
    each = wanted.groupBy("doc_id", "row").agg(F.collect_list(F.struct("a", "c", "n", "first", "lo", "m")).alias("want"))
    joined = texts.join(each.withColumnsRenamed({"doc_id": "d", "row": "r"}), F.col("doc_id").eqNullSafe(F.col("d")) & (F.col("row") == F.col("r"))).select("z", "want")
    names = ["a", "c", "n", "first", "m"]

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        unpack = zstandard.ZstdDecompressor().decompress
        for batch in batches:
            rows: list[dict] = []
            made: list[bytes] = []
            for z, want in zip(batch.column(0), batch.column(1)):
                form = units.split(unpack(z.as_py()))[1] if units.gram == 8 else unpack(z.as_py())
                for w in want.as_py():
                    rows.append(w)
                    made.append(units.cut(form, w["lo"], w["lo"] + w["m"] - 1 + units.window))
                if len(made) > 20_000:
                    yield pa.RecordBatch.from_arrays([pa.array([r[k] for r in rows], pa.int64()) for k in names] + [pa.array(made, pa.binary())], [*names, "part"])
                    rows, made = [], []
            yield pa.RecordBatch.from_arrays([pa.array([r[k] for r in rows], pa.int64()) for k in names] + [pa.array(made, pa.binary())], [*names, "part"])

    return joined.mapInArrow(run, "a long, c long, n long, first long, m long, part binary")


@dataclass
class Bucket:
    """Contexts of one anchor gram: class, earliest document, copies, windows, and bytes."""

    c: np.ndarray
    first: np.ndarray
    n: np.ndarray
    m: np.ndarray
    parts: list[bytes]


#: A matcher gives for each bucket and class the windows (as a boolean array) that recur.
Matcher = Callable[[list[Bucket]], list[list[np.ndarray]]]


def recurring_by_hash(bucket: Bucket, units: Units, ordered: bool) -> list[np.ndarray]:
    """Windows that another class holds too (ordered: a class whose first document is smaller)."""
    hashes = [window_hashes(units.split(p)[0], units.window) for p in bucket.parts]
    size = [len(h) for h in hashes]
    flat = np.concatenate(hashes)
    owner = np.repeat(bucket.first if ordered else np.arange(len(size)), size)
    order = np.lexsort((owner, flat))
    h, o = flat[order], owner[order]
    starts = np.flatnonzero(np.r_[True, h[1:] != h[:-1]])
    run = np.repeat(np.arange(len(starts)), np.diff(np.r_[starts, len(h)]))
    least = o[starts][run]
    most = o[np.r_[starts[1:], len(h)] - 1][run]
    hit = np.empty(len(h), bool)
    hit[order] = (least < o) if ordered else (least != most)
    return np.split(hit, np.cumsum(size)[:-1])


def _match(units: Units, matcher: Matcher, ordered: bool, bucket_contexts: int, bytes_at_once: int = 1 << 20):
    """Partition function over contexts sorted by anchor: (a, c, s, e), windows that recur."""

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        def results(buckets: list[tuple[int, Bucket]]) -> pa.RecordBatch:
            out: list[tuple[int, int, int, int]] = []
            small = [(a, b) for a, b in buckets if len(b.c) <= bucket_contexts]
            found = list(zip(small, matcher([b for _, b in small]))) if small else []
            found += [((a, b), recurring_by_hash(b, units, ordered)) for a, b in buckets if len(b.c) > bucket_contexts]
            for (a, b), hits in found:
                for c, hit in zip(b.c.tolist(), hits):
                    edge = np.diff(np.r_[0, hit.view(np.int8), 0])
                    out += [(a, c, s, e) for s, e in zip(np.flatnonzero(edge == 1).tolist(), np.flatnonzero(edge == -1).tolist())]
            cols = list(zip(*out)) or [()] * 4
            return pa.RecordBatch.from_arrays([pa.array(x, pa.int64()) for x in cols], ["a", "c", "s", "e"])

        def close(rows: list[tuple]) -> Bucket:
            cols = [np.concatenate(x) for x in list(zip(*rows))[:4]]
            return Bucket(*cols, [p for r in rows for p in r[4]])

        ready: list[tuple[int, Bucket]] = []
        size, now, held = 0, None, []
        for batch in batches:
            a = batch.column(0).to_numpy()
            cols = [batch.column(i).to_numpy() for i in (1, 3, 2, 4)]
            parts = batch.column(5).to_pylist()
            edges = np.r_[0, np.flatnonzero(a[1:] != a[:-1]) + 1, len(a)]
            for s, e in zip(edges[:-1].tolist(), edges[1:].tolist()):
                if s == e:
                    continue
                if held and a[s] != now:
                    bucket = close(held)
                    ready.append((now, bucket))
                    size += sum(map(len, bucket.parts))
                    held = []
                    if size > bytes_at_once:
                        yield results(ready)
                        ready, size = [], 0
                now = int(a[s])
                held.append((*(x[s:e] for x in cols), parts[s:e]))
        if held:
            ready.append((now, close(held)))
        if ready:
            yield results(ready)

    return run


def _match_far(cut: DataFrame, units: Units, ordered: bool) -> DataFrame:
    """The same for buckets too large for a task: window hashes as a distributed aggregate."""

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        for batch in batches:
            for a, c, first, part in zip(*(batch.column(i).to_pylist() for i in (0, 1, 3, 5))):
                h = window_hashes(units.split(part)[0], units.window).view(np.int64)
                k = len(h)
                yield pa.RecordBatch.from_arrays([pa.array(np.full(k, a)), pa.array(np.full(k, c)), pa.array(np.full(k, first)), pa.array(h), pa.array(np.arange(k))], ["a", "c", "first", "h", "s"])

    rows = cut.mapInArrow(run, "a long, c long, first long, h long, s long")
    owner = "first" if ordered else "c"
    both = rows.groupBy("a", "h").agg(F.min(owner).alias("least"), F.max(owner).alias("most")).where("least < most")
    hit = rows.join(both, ["a", "h"]).where("least < first" if ordered else "true")
    return hit.select("a", "c", "s", (F.col("s") + 1).alias("e"))


def repeated_spans(docs: DataFrame, units: Units, matcher: Matcher, ordered: bool, work: Workspace, id_col: str = "doc_id", text_col: str = "text", bucket_contexts: int = 1000, task_contexts: int = 20_000) -> tuple[DataFrame, DataFrame]:
    """(doc_id, row, spans of units covered by recurring windows), and the keyed compressed texts.

    Not ordered: a window recurs if it starts anywhere else. Ordered: if it starts in a document
    with a smaller id; a null id counts as the largest.
    """
    keyed = _keyed(docs, id_col, text_col)
    texts = _compressed(keyed)
    anchors = work.cut(_anchors(keyed, units), "anchors")
    first = F.coalesce("doc_id", F.lit((1 << 63) - 1))
    classes = anchors.groupBy("a", "c").agg(F.count("*").alias("n"), F.min(F.struct(first.alias("first"), "row", "lo", "m", "doc_id")).alias("x")).select("a", "c", "n", "x.*")
    classes = work.cut(classes, "all-classes")
    shared = classes.groupBy("a").agg(F.count("*").alias("nd")).where("nd > 1")
    classes = classes.join(shared, "a", "left").withColumn("nd", F.coalesce("nd", F.lit(1))).where("n > 1 or nd > 1")
    classes = work.cut(classes, "classes")
    work.drop("all-classes")
    cut = work.cut(_cut_contexts(classes.where("nd > 1"), texts, units), "contexts")
    hot = classes.where(f"nd > {task_contexts}").select("a").distinct()
    near = cut.join(hot, "a", "left_anti") if not hot.isEmpty() else cut
    dealt = near.repartition("a").sortWithinPartitions("a")
    found = dealt.mapInArrow(_match(units, matcher, ordered, bucket_contexts), "a long, c long, s long, e long")
    if near is not cut:
        found = found.union(_match_far(cut.join(hot, "a", "left_semi"), units, ordered))
    found = found.groupBy("a", "c").agg(F.collect_list(F.struct("s", "e")).alias("parts"))
    told = classes.join(found, ["a", "c"], "left").where("n > 1 or parts is not null").select("a", "c", "n", F.col("first"), "parts")
    told = work.cut(told, "told")
    whole = "n > 1 and " + (f"coalesce(doc_id, {(1 << 63) - 1}L) > first" if ordered else "true")
    members = anchors.join(told, ["a", "c"]).select(
        "doc_id", "row",
        F.explode(F.expr(f"if({whole}, array(struct(cast(lo as long) as s, cast(lo + m - 1 + {units.window} as long) as e)), "
                         f"transform(parts, p -> struct(lo + p.s as s, lo + p.e - 1 + {units.window} as e)))")).alias("span"),
    )
    spans = members.groupBy("doc_id", "row").agg(F.collect_set("span").alias("spans"))
    return spans, texts


def union_of(spans: list[dict], length: int) -> list[tuple[int, int]]:
    """Maximal runs covered by the spans, in order."""
    out: list[tuple[int, int]] = []
    for s, e in sorted((x["s"], x["e"]) for x in spans or ()):
        if out and s <= out[-1][1]:
            out[-1] = (out[-1][0], max(e, out[-1][1]))
        else:
            out.append((s, e))
    return out


def without_repeats(spans: DataFrame, texts: DataFrame, units: Units) -> DataFrame:
    """doc_id, n_units, n_removed, n_spans, kept binary: one row per row of the texts."""
    renamed = spans.withColumnsRenamed({"doc_id": "d", "row": "r"})
    joined = texts.join(renamed, F.col("doc_id").eqNullSafe(F.col("d")) & (F.col("row") == F.col("r")), "left").select("doc_id", "z", "spans")
    words = units.gram == 8

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        unpack = zstandard.ZstdDecompressor().decompress
        for batch in batches:
            n, removed, count, kept = [], [], [], []
            for z, marks in zip(batch.column(1), batch.column(2)):
                text = unpack(z.as_py())
                form = text.split() if words else text
                cuts = union_of(marks.as_py(), len(form))
                at, left = 0, []
                for s, e in cuts:
                    left.append(form[at:s])
                    at = e
                left.append(form[at:])
                n.append(len(form))
                removed.append(sum(e - s for s, e in cuts))
                count.append(len(cuts))
                kept.append(b" ".join(w for x in left for w in x) if words else b"".join(left))
            yield pa.RecordBatch.from_arrays([batch.column(0), pa.array(n, pa.int64()), pa.array(removed, pa.int64()), pa.array(count, pa.int64()), pa.array(kept, pa.binary())], ["doc_id", "n_units", "n_removed", "n_spans", "kept"])

    return joined.mapInArrow(run, "doc_id long, n_units long, n_removed long, n_spans long, kept binary")
