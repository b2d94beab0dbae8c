"""Counts on slices of the phrases, packed: what whole workloads are counted and merged with.

The forward index, or the lists, are dealt out by phrase as packed columns, a few rows for each
task and slice. A slice holds all of its phrases, so counts, scores and a query's best of the slice
come from arrays, and no row of (query, phrase) or (feature, document, phrase) is ever shuffled.
"""

from __future__ import annotations

import numpy as np
import pyarrow as pa
from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from phraselens.config import MiningConfig
from phraselens.functions.blocks import find_phrases
from phraselens.shared import Tables

#: Bytes of documents' bits up to which they are sent to every task; beyond, rows meet them by shuffle.
MOST_BYTES = 64 << 20
#: Features, or queries, up to which one pass counts.
MOST_GROUPS = 1024
#: Rows that make a slice, and rows packed at once.
SLICE_ROWS, PACK_ROWS = 400_000, 1_000_000
PACKED = "slice int, kind int, data array<binary>"


def slice_count(rows: int) -> int:
    return min(max(rows // SLICE_ROWS, 16), 8192)


def pack(x: np.ndarray) -> bytes:
    return np.int64(x.nbytes).tobytes() + pa.Codec("zstd").compress(np.ascontiguousarray(x).tobytes(), asbytes=True)


def unpack(data: bytes, kind) -> np.ndarray:
    return np.frombuffer(pa.Codec("zstd").decompress(data[8:], int(np.frombuffer(data[:8], np.int64)[0]), asbytes=True), kind)


def _cut(columns: list[np.ndarray], slices: int, kind: int):
    at = (columns[0] % slices).astype(np.uint16)
    order = np.argsort(at, kind="stable")
    columns, ends = [c[order] for c in columns], np.searchsorted(at[order], np.arange(slices + 1))
    found = [(s, [pack(c[a:b]) for c in columns]) for s, (a, b) in enumerate(zip(ends[:-1], ends[1:])) if b > a]
    if found:
        s, data = zip(*found)
        yield pa.RecordBatch.from_arrays([pa.array(s, pa.int32()), pa.array([kind] * len(s), pa.int32()), pa.array(data, pa.list_(pa.binary()))], names=["slice", "kind", "data"])


class Postings:
    """(doc_id, phrase_id) of an index, packed straight off its blocks: a forward index that is not written."""

    def __init__(self, blocks: DataFrame, phrases: DataFrame, cfg: MiningConfig, known):
        self.blocks, self.phrases, self.cfg, self.known, self.sparkSession = blocks, phrases, cfg, known, blocks.sparkSession

    def count(self) -> int:
        return self.phrases.agg(F.sum("df")).first()[0] or 0

    def packed(self, slices: int, kind: int, change) -> DataFrame:
        return find_phrases(self.blocks, self.phrases, self.cfg, self.known, lambda doc, phrase, tf: _cut(change([phrase, doc, tf]), slices, kind), PACKED)

    def select(self, *columns: str) -> DataFrame:
        return self.rows().select(*columns)

    def rows(self) -> DataFrame:
        return find_phrases(self.blocks, self.phrases, self.cfg, self.known)


def packed(rows: DataFrame, slices: int, kind: int, change=None) -> DataFrame:
    """(slice, kind, data): the columns of ``rows`` by slice of the first, phrase_id; ``change`` turns
    the arrays of some rows into those to keep."""

    def cut(held):
        columns = [c.to_numpy() for c in pa.Table.from_batches(held).columns]
        yield from _cut(columns if change is None else change(columns), slices, kind)

    def part(batches):
        held, n = [], 0
        for batch in batches:
            held.append(batch)
            n += batch.num_rows
            if n >= PACK_ROWS:
                yield from cut(held)
                held, n = [], 0
        if n:
            yield from cut(held)

    return rows.mapInArrow(part, PACKED)


def _columns(table: pa.Table, kind: int, types: list) -> list[np.ndarray]:
    """The columns of one kind of a slice, put together."""
    rows = [d for k, d in zip(table.column("kind").to_pylist(), table.column("data").to_pylist()) if k == kind]
    return [np.concatenate([unpack(d[c], t) for d in rows]) if rows else np.zeros(0, t) for c, t in enumerate(types)]


def document_bits(features: DataFrame, names: list[str], tables: Tables) -> tuple[DataFrame, int]:
    """(doc_id, w0, w1, ...): which of the named features a document has, 64 to a word, written; and
    the number of words."""
    words = max(1, -(-len(names) // 64))
    wanted = F.broadcast(features.sparkSession.createDataFrame([(f, i) for i, f in enumerate(names)], "feature string, n int"))
    one = F.expr("shiftleft(1L, n % 64)")
    held = features.join(wanted, "feature").groupBy("doc_id").agg(*(F.bit_or(F.when(F.expr(f"n div 64 = {w}"), one).otherwise(F.lit(0).cast("long"))).alias(f"w{w}") for w in range(words)))
    return tables.write(held, "bits"), words


def sent_bits(bits: DataFrame, words: int) -> tuple[np.ndarray, np.ndarray] | None:
    """Documents in order and their words, on the driver; None if they are too many to send."""
    if bits.count() * 8 * (words + 1) > MOST_BYTES:
        return None
    table = bits.toArrow()
    docs = table.column("doc_id").to_numpy().astype(np.int64)
    order = np.argsort(docs)
    return docs[order], np.stack([table.column(f"w{w}").to_numpy()[order].astype(np.int64).view(np.uint64) for w in range(words)])


def _postings(forward, sent, bits: DataFrame | None, words: int, slices: int, tf: bool = False, every: bool = False):
    """Packed postings of the documents that have bits, or of ``every`` document, and what gives
    (phrases, words) of a slice, with ``tf`` also how often each occurs."""
    more, kinds = ["tf"] if tf else [], [np.int64] if tf else []
    if sent is None:
        told = [F.coalesce(f"w{w}", F.lit(0)).alias(f"w{w}") for w in range(words)]
        rows = packed(forward.select("phrase_id", "doc_id", *more).join(bits, "doc_id", "left" if every else "inner").select("phrase_id", *told, *more), slices, 0)

        def of(table):
            phrase, *found = _columns(table, 0, [np.int64] * (words + 1) + kinds)
            return phrase, [x.view(np.uint64) for x in found[:words]], *found[words:]

        return rows, of
    told = forward.sparkSession.sparkContext.broadcast(sent)

    def placed(columns):
        docs = told.value[0]
        phrase, doc = columns[:2]
        at = np.minimum(np.searchsorted(docs, doc), max(len(docs) - 1, 0))
        met = docs[at] == doc if len(docs) else np.zeros(len(doc), bool)
        if every:
            at, met = np.where(met, at, -1), np.ones(len(doc), bool)
        return [phrase[met], at[met].astype(np.int32), *(x[met].astype(np.int64) for x in columns[2 : 2 + len(more)])]

    def of(table):
        phrase, at, *rest = _columns(table, 0, [np.int64, np.int32, *kinds])
        return phrase, [np.r_[w, np.uint64(0)][at] for w in told.value[1]], *rest

    return forward.packed(slices, 0, placed) if isinstance(forward, Postings) else packed(forward.select("phrase_id", "doc_id", *more), slices, 0, placed), of


def posted(forward, phrases: DataFrame, sent, slices: int):
    """Postings of the documents sent and the dictionary, packed; what gives a slice's (phrases, words),
    and what gives the frequencies of phrases."""
    rows, of = _postings(forward, sent, None, len(sent[1]), slices)

    def sizes(table: pa.Table, phrase: np.ndarray) -> np.ndarray:
        known, at = np.unique(phrase, return_inverse=True)
        return _sizes(table, known)[at]

    return rows.unionByName(packed(phrases.select("phrase_id", "df"), slices, 1)), of, sizes


def _counter(phrase: np.ndarray, found: list[np.ndarray], amount: np.ndarray | None = None):
    """A slice's phrases in order, and what counts each one's postings that have bit g, or adds up
    their ``amount``."""
    order = np.argsort(phrase, kind="stable")
    phrase, found = phrase[order], [w[order] for w in found]
    amount = None if amount is None else amount[order]
    starts = np.flatnonzero(np.r_[True, phrase[1:] != phrase[:-1]]) if len(phrase) else np.zeros(0, np.int64)
    ends = np.r_[starts[1:], len(phrase)] if len(phrase) else starts

    number, some = np.repeat(np.arange(len(starts)), ends - starts), {}

    def count(g: int) -> np.ndarray:
        w, bit = g >> 6, np.uint64(1 << (g & 63))
        if w not in some:  # postings that have any of a word's bits
            at = np.flatnonzero(found[w])
            some[w] = number[at], found[w][at], None if amount is None else amount[at]
        mine, bits, much = some[w]
        has = bits & bit != 0
        return np.bincount(mine[has], None if much is None else much[has], minlength=len(starts)).astype(np.int64)

    return phrase[starts], count


def _sizes(table: pa.Table, known: np.ndarray) -> np.ndarray:
    """Frequencies from the dictionary of phrases given in order; zero where it lacks one."""
    ids, df = _columns(table, 1, [np.int64, np.int64])
    if not len(ids):
        return np.zeros(len(known), np.int64)
    order = np.argsort(ids)
    ids, df = ids[order], df[order]
    at = np.minimum(np.searchsorted(ids, known), len(ids) - 1)
    return np.where(ids[at] == known, df[at], 0)


def ranked_lists(features: DataFrame, names: list[str], forward: DataFrame, phrases: DataFrame, tables: Tables) -> DataFrame:
    """(feature, phrase_id, cooc, df, prob, rank) of the named features: score lists, counted and ranked."""
    bits, words = document_bits(features, names, tables)
    slices = slice_count(forward.count())
    rows, of = _postings(forward, sent_bits(bits, words), bits, words, slices)
    both = rows.unionByName(packed(phrases.select("phrase_id", "df"), slices, 1))

    def count(table: pa.Table) -> pa.Table:
        known, inside = _counter(*of(table))
        df, out = _sizes(table, known), []
        for g in range(len(names)):
            n = inside(g)
            held = np.flatnonzero((n > 0) & (df > 0))
            if len(held):
                out.append((g, [pack(x[held]) for x in (known, n, df)]))
        g, data = zip(*out) if out else ((), ())
        return pa.table({"g": pa.array(g, pa.int32()), "data": pa.array(data, pa.list_(pa.binary()))})

    def rank(table: pa.Table) -> pa.Table:
        ids, n, df = (np.concatenate([unpack(d[c], np.int64) for d in table.column("data").to_pylist()]) for c in range(3))
        prob = n / df
        order = np.lexsort((ids, -prob))
        name = pa.DictionaryArray.from_arrays(pa.array(np.zeros(len(ids), np.int8)), pa.array([names[table.column("g")[0].as_py()]])).cast(pa.string())
        return pa.table({"feature": name, "phrase_id": ids[order], "cooc": n[order], "df": df[order], "prob": prob[order], "rank": np.arange(1, len(ids) + 1, dtype=np.int32)})

    counted = both.groupBy("slice").applyInArrow(count, "g int, data array<binary>")
    return counted.groupBy("g").applyInArrow(rank, "feature string, phrase_id long, cooc long, df long, prob double, rank int")


def asked(queries: DataFrame) -> list[tuple[int, str, list[str]]] | None:
    """A workload on the driver: (query_id, op, different features); None if it is too large."""
    rows = queries.select("query_id", "op", F.array_distinct("features").alias("f")).limit(MOST_GROUPS + 1).collect()
    names = {f for r in rows for f in r["f"]}
    return None if len(rows) > MOST_GROUPS or len(names) > MOST_GROUPS else sorted((r["query_id"], r["op"], list(r["f"])) for r in rows)


def _best(ids: np.ndarray, scores: np.ndarray, k: int) -> np.ndarray:
    """Places of the k best by score and then ID; all that tie with the k-th are ordered by ID."""
    near = np.arange(len(scores))
    shown = np.round(scores, 10)
    if len(scores) > k:
        near = np.flatnonzero(shown >= np.partition(shown, len(scores) - k)[len(scores) - k])
    return near[np.lexsort((ids[near], -shown[near]))][:k]


def selected(bits: np.ndarray, wanted: list, number: dict[str, int]) -> np.ndarray:
    """Which of the queries select each document, 64 to a word, from the bits of its features."""
    inside = np.zeros((max(1, -(-len(wanted) // 64)), bits.shape[1]), np.uint64)
    for q, (_, op, fs) in enumerate(wanted):
        held = [bits[number[f] >> 6] >> np.uint64(number[f] & 63) & np.uint64(1) for f in fs]
        one = (np.bitwise_and if op == "AND" else np.bitwise_or).reduce(held) if held else np.zeros(bits.shape[1], np.uint64)
        inside[q >> 6] |= one << np.uint64(q & 63)
    return inside


def counted(selected: DataFrame, forward, phrases: DataFrame | None, count: str = "df", k: int | None = None) -> DataFrame | None:
    """(query_id, phrase_id, inside, total, score) of the selected (query_id, doc_id): how much of a
    phrase's frequency falls inside, or only the ``k`` best of every slice. Without ``phrases``, a
    phrase's frequency is counted from its own documents. None for more queries than one pass counts."""
    tables = Tables(forward.sparkSession, "counted")
    selected = tables.write(selected, "selected")
    ids = sorted(r[0] for r in selected.select("query_id").distinct().limit(MOST_GROUPS + 1).collect())
    if len(ids) > MOST_GROUPS:
        return None
    bits, words = document_bits(selected.select("doc_id", F.col("query_id").cast("string").alias("feature")), [str(q) for q in ids], tables)
    slices, own = slice_count(forward.count()), phrases is None
    rows, of = _postings(forward, sent_bits(bits, words), bits, words, slices, count == "tf", own)
    if not own:
        rows = rows.unionByName(packed(phrases.select("phrase_id", count), slices, 1))

    def each(table: pa.Table) -> pa.Table:
        phrase, found, *amount = of(table)
        known, inside = _counter(phrase, found, *amount)
        total, out = np.unique(phrase, return_counts=True)[1] if own else _sizes(table, known), []
        for g, q in enumerate(ids):
            n = inside(g)
            held = np.flatnonzero((n > 0) & (total > 0))
            score = n[held] / total[held]
            take = np.arange(len(held)) if k is None else _best(known[held], score, k)
            out.append((np.full(len(take), q), known[held][take], n[held][take], total[held][take], score[take]))
        columns = [np.concatenate(c) for c in zip(*out)] if out else [np.zeros(0, np.int64)] * 4 + [np.zeros(0)]
        return pa.table(dict(zip(("query_id", "phrase_id", "inside", "total", "score"), columns)))

    return rows.groupBy("slice").applyInArrow(each, "query_id long, phrase_id long, inside long, total long, score double")


def overlaps(features: DataFrame, forward, phrases: DataFrame, queries: DataFrame) -> DataFrame | None:
    """(query_id, pos, phrase_id, mine, others, both, df) of queries with more than one feature: a
    phrase's documents that have the feature at ``pos``, all the others, and all; only where some have
    all the others. None for a workload too large to send."""
    wanted = asked(queries)
    if wanted is None:
        return None
    wanted = [(q, fs) for q, _, fs in wanted if len(fs) > 1]
    names = sorted({f for _, fs in wanted for f in fs})
    number = {f: i for i, f in enumerate(names)}
    bits, words = document_bits(features, names, Tables(forward.sparkSession, "overlaps"))
    slices = slice_count(forward.count())
    rows, of = _postings(forward, sent_bits(bits, words), bits, words, slices)

    def meet(table: pa.Table) -> pa.Table:
        phrase, found = of(table)
        known, at = np.unique(phrase, return_inverse=True)
        df, out = _sizes(table, known), []
        for q, fs in wanted:
            has = [found[number[f] >> 6] >> np.uint64(number[f] & 63) & np.uint64(1) != 0 for f in fs]
            n = np.sum(has, axis=0)
            both = np.bincount(at[n == len(fs)], minlength=len(known))
            for pos, mine in enumerate(has):
                others = np.bincount(at[n - mine == len(fs) - 1], minlength=len(known))
                held = np.flatnonzero((others > 0) & (df > 0))
                alone = np.bincount(at[mine], minlength=len(known))
                out.append((np.full(len(held), q), np.full(len(held), pos), known[held], alone[held], others[held], both[held], df[held]))
        columns = [np.concatenate(c).astype(np.int64) for c in zip(*out)] if out else [np.zeros(0, np.int64)] * 7
        return pa.table(dict(zip(("query_id", "pos", "phrase_id", "mine", "others", "both", "df"), columns)))

    told = rows.unionByName(packed(phrases.select("phrase_id", "df"), slices, 1))
    made = told.groupBy("slice").applyInArrow(meet, "query_id long, pos long, phrase_id long, mine long, others long, both long, df long")
    return made.withColumn("pos", F.col("pos").cast("int"))


def exact_best(features: DataFrame, forward: DataFrame, phrases: DataFrame, queries: DataFrame, k: int, pairs: DataFrame | None = None) -> DataFrame | None:
    """(query_id, phrase_id, inside, total, score): a query's k best of every slice by exact
    interestingness, and the given ``pairs`` (query_id, phrase_id); None for a workload, or documents,
    too many to send. Pairs that never meet have no row."""
    wanted = asked(queries)
    if not wanted:
        return None
    spark, tables = forward.sparkSession, Tables(forward.sparkSession, "exact")
    names = sorted({f for _, _, fs in wanted for f in fs})
    number = {f: i for i, f in enumerate(names)}
    words = max(1, -(-len(wanted) // 64))
    sent = sent_bits(*document_bits(features, names, tables))
    if sent is None or len(sent[0]) * 8 * (words + 1) > MOST_BYTES:
        return None
    docs, bits = sent
    inside = selected(bits, wanted, number)
    slices = slice_count(forward.count())
    rows, of = _postings(forward, (docs, inside), None, words, slices)
    both = rows.unionByName(packed(phrases.select("phrase_id", "df"), slices, 1))
    extra: dict = {}
    for r in [] if pairs is None else pairs.select("query_id", "phrase_id").distinct().collect():
        extra.setdefault(r["query_id"], []).append(r["phrase_id"])
    told = spark.sparkContext.broadcast({q: np.sort(np.array(x, np.int64)) for q, x in extra.items()})

    def best(table: pa.Table) -> pa.Table:
        known, count = _counter(*of(table))
        df, out = _sizes(table, known), []
        for at, (q, _, _) in enumerate(wanted):
            n = count(at)
            held = np.flatnonzero((n > 0) & (df > 0))
            ids, score = known[held], n[held] / df[held]
            take = _best(ids, score, k)
            if q in told.value:
                take = np.union1d(take, np.flatnonzero(np.isin(ids, told.value[q])))
            out.append((np.full(len(take), q), ids[take], n[held][take], df[held][take], score[take]))
        columns = [np.concatenate(c) for c in zip(*out)]
        return pa.table(dict(zip(("query_id", "phrase_id", "inside", "total", "score"), columns)))

    return both.groupBy("slice").applyInArrow(best, "query_id long, phrase_id long, inside long, total long, score double")


def _merged(grid: np.ndarray, known: np.ndarray, wanted: list, number: dict[str, int], k: int):
    """(query, places, scores, scores of all terms) of each query's k best of a slice, by merging:
    ``grid`` has a row of probabilities for each feature, zero where a list lacks a phrase."""
    with np.errstate(divide="ignore"):
        logs = np.log(grid)
    for q, op, fs in wanted:
        rows = [number[f] for f in fs]
        if not rows:
            continue
        if op == "AND":
            place = np.flatnonzero((grid[rows] > 0).all(axis=0))
            score = logs[np.ix_(rows, place)].sum(axis=0)
            full = score
        else:
            place = np.flatnonzero((grid[rows] > 0).any(axis=0))
            score, full = grid[np.ix_(rows, place)].sum(axis=0), 1.0 - (1.0 - grid[np.ix_(rows, place)]).prod(axis=0)
        take = _best(known[place], score, k)
        yield q, place[take], score[take], full[take]


def merged_best(lists: DataFrame, queries: DataFrame, k: int) -> DataFrame | None:
    """(query_id, phrase_id, score, full): a query's k best of every slice by merging its lists, with
    the estimate of all terms beside the first-order one (the same for AND); None for a workload too
    large to send."""
    wanted = asked(queries)
    if not wanted:
        return None
    names = sorted({f for _, _, fs in wanted for f in fs})
    number = {f: i for i, f in enumerate(names)}
    numbers = F.broadcast(lists.sparkSession.createDataFrame([(f, i) for i, f in enumerate(names)], "feature string, n int"))
    held = lists.join(numbers, "feature").select("phrase_id", "n", "prob")
    slices = slice_count(lists.count())

    def best(table: pa.Table) -> pa.Table:
        phrase, n, prob = _columns(table, 0, [np.int64, np.int32, np.float64])
        known, at = np.unique(phrase, return_inverse=True)
        grid = np.zeros((len(names), len(known)))
        grid[n, at] = prob
        out = [(np.full(len(take), q), known[take], score, full) for q, take, score, full in _merged(grid, known, wanted, number, k)]
        columns = [np.concatenate(c) for c in zip(*out)] if out else [np.zeros(0, np.int64)] * 2 + [np.zeros(0)] * 2
        return pa.table(dict(zip(("query_id", "phrase_id", "score", "full"), columns)))

    return packed(held, slices, 0).groupBy("slice").applyInArrow(best, "query_id long, phrase_id long, score double, full double")


def merged_and_real(features: DataFrame, forward, phrases: DataFrame, queries: DataFrame, k: int) -> DataFrame | None:
    """(query_id, phrase_id, score, full, real): a query's k best of every slice by merging the whole
    lists of its features, with each one's exact interestingness: lists, merging and real shares
    from one pass, no list being written. None for a workload, or documents, too many to send."""
    wanted = asked(queries)
    if not wanted:
        return None
    tables = Tables(features.sparkSession, "merged")
    names = sorted({f for _, _, fs in wanted for f in fs})
    number = {f: i for i, f in enumerate(names)}
    sent = sent_bits(*document_bits(features, names, tables))
    if sent is None:
        return None
    docs, bits = sent
    inside, at = selected(bits, wanted, number), {q: i for i, (q, _, _) in enumerate(wanted)}
    both = np.concatenate([bits, inside])
    if len(docs) * 8 * (len(both) + 1) > MOST_BYTES or len(at) < len(wanted):
        return None
    slices = slice_count(forward.count())
    rows, of = _postings(forward, (docs, both), None, len(both), slices)

    def best(table: pa.Table) -> pa.Table:
        phrase, found = of(table)
        order = np.argsort(phrase, kind="stable")
        phrase, found = phrase[order], [w[order] for w in found]
        known, count = _counter(phrase, found[: len(bits)])
        df = _sizes(table, known)
        known, grid = known[df > 0], np.stack([count(g)[df > 0] for g in range(len(names))]) / df[df > 0]
        out = []
        for q, take, score, full in _merged(grid, known, wanted, number, k):
            word, bit = found[len(bits) + (at[q] >> 6)], np.uint64(at[q] & 63)
            low, high = np.searchsorted(phrase, known[take]), np.searchsorted(phrase, known[take], "right")
            n = np.array([(word[a:b] >> bit & np.uint64(1)).sum() for a, b in zip(low, high)], np.float64)
            out.append((np.full(len(take), q), known[take], score, full, n / df[df > 0][take]))
        columns = [np.concatenate(c) for c in zip(*out)] if out else [np.zeros(0, np.int64)] * 2 + [np.zeros(0)] * 3
        return pa.table(dict(zip(("query_id", "phrase_id", "score", "full", "real"), columns)))

    told = rows.unionByName(packed(phrases.select("phrase_id", "df"), slices, 1))
    return told.groupBy("slice").applyInArrow(best, "query_id long, phrase_id long, score double, full double, real double")


def pair_counts(features: DataFrame, forward, phrases: DataFrame, pairs: DataFrame) -> DataFrame | None:
    """(feature, next, common, whole): phrases in the lists of both features of a pair, and those at
    one in both. None for more features than one pass counts."""
    named = pairs.select("feature", "next").distinct().limit(MOST_GROUPS + 1).collect()
    names = sorted({f for r in named for f in r})
    if not 0 < len(names) <= MOST_GROUPS:
        return None
    number = {f: i for i, f in enumerate(names)}
    left, right = (np.array([number[r[c]] for r in named]) for c in range(2))
    bits, words = document_bits(features, names, Tables(features.sparkSession, "pairs"))
    slices = slice_count(forward.count())
    rows, of = _postings(forward, sent_bits(bits, words), bits, words, slices)

    def meet(table: pa.Table) -> pa.Table:
        known, count = _counter(*of(table))
        df = _sizes(table, known)
        n = np.stack([count(g) for g in range(len(names))])
        held, whole = (n > 0) & (df > 0), (n == df) & (df > 0)
        common = np.array([np.count_nonzero(held[a] & held[b]) for a, b in zip(left, right)], np.int64)
        ones = np.array([np.count_nonzero(whole[a] & whole[b]) for a, b in zip(left, right)], np.int64)
        return pa.table({"pair": np.arange(len(left)), "common": common, "whole": ones})

    told = rows.unionByName(packed(phrases.select("phrase_id", "df"), slices, 1))
    met = told.groupBy("slice").applyInArrow(meet, "pair long, common long, whole long").groupBy("pair").agg(F.sum("common").alias("common"), F.sum("whole").alias("whole"))
    told = F.broadcast(features.sparkSession.createDataFrame([(i, *r) for i, r in enumerate(named)], "pair long, feature string, next string"))
    return met.join(told, "pair").select("feature", "next", "common", "whole")
