"""Mining on blocks of word numbers: what is counted are short hashes, and exact phrases only of what they leave.

Texts are cut into words once and kept as blocks: a vocabulary and the word numbers of some
documents. Counts of 32-bit hashes, added up over all blocks, give a superset of the frequent
phrases (a shared hash only adds up), first of the shortest, then of longer ones all of whose
shortest parts passed. The phrases themselves are then counted exactly.
"""

from __future__ import annotations

from dataclasses import replace
from functools import reduce

import numpy as np
import pyarrow as pa
import pyarrow.compute as pc
from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from phraselens.config import MiningConfig
from phraselens.functions.phrases import dictionary, frequent_doc_phrases
from phraselens.shared import Tables

#: Bytes of text that make a block.
BLOCK_BYTES = 12 << 20
#: Hashes, or phrases, up to which they are sent to the driver and to every task.
MOST_SENT = 8_000_000
#: Shares of so many phrases in which a dictionary is sent at most: a task holds one at a time.
MOST_SHARES = 2
BREAK = "\n"
_P = np.uint64(0x9E3779B97F4A7C15)


def fits(docs: DataFrame) -> bool:
    """Whether every document has an ID of its own, as blocks need it."""
    if dict(docs.dtypes)["doc_id"] != "bigint":
        return False
    return not docs.groupBy("doc_id").agg(F.count("*").alias("n")).where("n > 1 or doc_id is null").take(1)


def write_blocks(docs: DataFrame, cfg: MiningConfig, tables: Tables, name: str = "blocks") -> DataFrame:
    """(docs, lens, ids, vocab): the blocks, written."""
    lower = F.lower(F.coalesce("text", F.lit("")))
    if cfg.within == "line":
        bare = F.replace(F.regexp_replace(lower, r"[^\p{L}\n]+", " "), F.lit(BREAK), F.lit(f" {BREAK} "))
    else:
        bare = F.regexp_replace(lower, r"[^\p{L}]+", " ")

    def pack(batches):
        held, size = [], 0
        for batch in batches:
            at = 0
            while at < batch.num_rows:
                n = max(1, min(batch.num_rows - at, 512))
                part = batch.slice(at, n)
                at += n
                held.append(part)
                size += pc.sum(pc.binary_length(part.column(1))).as_py() or 0
                if size >= BLOCK_BYTES:
                    yield _packed(held)
                    held, size = [], 0
        if held:
            yield _packed(held)

    made = docs.select("doc_id", bare.alias("text")).mapInArrow(pack, "docs binary, lens binary, ids binary, vocab binary")
    return tables.write(made, name)


def _packed(parts: list) -> pa.RecordBatch:
    table = pa.Table.from_batches(parts)
    split = pc.split_pattern(table.column(1).cast(pa.large_string()).combine_chunks(), " ")
    lens = pc.list_value_length(split).to_numpy(zero_copy_only=False).astype(np.int64)
    coded = split.flatten().dictionary_encode()
    if isinstance(coded, pa.ChunkedArray):
        coded = coded.combine_chunks()
    ids, vocab = coded.indices.to_numpy(zero_copy_only=False).astype(np.int32), coded.dictionary.to_pylist()
    if "" in vocab:  # before the first word, after the last, or no word at all
        kept = ids != vocab.index("")
        lens = np.bincount(np.repeat(np.arange(len(lens)), lens)[kept], minlength=len(lens))
        ids = ids[kept]
    squeeze = pa.Codec("zstd").compress
    row = [np.asarray(table.column(0).combine_chunks()).astype(np.int64).tobytes(), lens.astype(np.int32).tobytes(), ids.tobytes(), " ".join(vocab).encode()]
    packed = [np.int64(len(x)).tobytes() + squeeze(x, asbytes=True) for x in row]
    return pa.RecordBatch.from_arrays([pa.array([x], pa.binary()) for x in packed], names=["docs", "lens", "ids", "vocab"])


class _Block:
    """A block's words without the breaks: word hashes, and each word's document and segment."""

    def __init__(self, batch: pa.RecordBatch, at: int):
        raw = [batch.column(c)[at].as_py() for c in range(4)]
        docs, lens, ids, vocab = (pa.Codec("zstd").decompress(x[8:], int(np.frombuffer(x[:8], np.int64)[0]), asbytes=True) for x in raw)
        self.doc_ids, self.vocab = np.frombuffer(docs, np.int64), vocab.decode().split(" ")
        ids, doc = np.frombuffer(ids, np.int32), np.repeat(np.arange(len(self.doc_ids), dtype=np.int64), np.frombuffer(lens, np.int32))
        seg = doc
        if BREAK in self.vocab:
            gap = ids == self.vocab.index(BREAK)
            seg = doc + np.cumsum(gap)
            ids, doc, seg = ids[~gap], doc[~gap], seg[~gap]
        self.ids, self.doc, self.seg = ids, doc, seg
        self.words = word_hashes(self.vocab)[ids]

    def grams(self, shortest: int, longest: int):
        """(n, hashes, inside) by length; ``inside`` says where a phrase stays in its segment."""
        hashes = self.words
        for n in range(1, longest + 1):
            if n > 1:
                hashes = hashes[:-1] * _P + self.words[n - 1 :]
            if n >= shortest:
                yield n, hashes, self.seg[: len(hashes)] == self.seg[n - 1 :]

    def candidates(self, shortest: int, longest: int, first, more):
        """(n, starts, hashes) of phrases that the filters let through; without ``more``, of all
        whose shortest parts passed, and only those longer than these."""
        passed = None
        for n, hashes, inside in self.grams(shortest, longest):
            if n == shortest:
                passed = inside & first.holds(hashes)
                at = np.flatnonzero(passed)
                if more is None:
                    continue
            else:
                chain = passed[: len(hashes)].copy()
                for k in range(1, n - shortest + 1):
                    chain &= passed[k : k + len(hashes)]
                at = np.flatnonzero(chain & inside)
                if more is not None:
                    at = at[more.holds(hashes[at])]
            yield n, at, hashes[at]


def word_hashes(vocab: list) -> np.ndarray:
    from pandas.util import hash_array

    return hash_array(np.array(vocab, dtype=object), categorize=False).astype(np.uint64)


def first_bits(of: np.ndarray) -> np.ndarray:
    """Which first 24 bits some hashes have."""
    bits = np.zeros(1 << 24, bool)
    bits[of] = True
    return bits


class _Filter:
    """Which hashes are in a set, given by their upper 32 bits."""

    def __init__(self, keys: np.ndarray):
        self.keys, self.bits = keys, first_bits(keys >> np.uint32(8))

    def holds(self, hashes: np.ndarray) -> np.ndarray:
        found = self.bits[hashes >> np.uint64(40)]
        at = np.flatnonzero(found)
        if len(at):
            upper = (hashes[at] >> np.uint64(32)).astype(np.uint32)
            order = np.argsort(upper)  # looked up in order, which the keys are in
            at, upper = at[order], upper[order]
            place = np.minimum(np.searchsorted(self.keys, upper), len(self.keys) - 1)
            found[at] = self.keys[place] == upper
        return found


def _each(batches):
    for batch in batches:
        for at in range(batch.num_rows):
            yield _Block(batch, at)


def _squeezed(x: np.ndarray | bytes) -> bytes:
    raw = x if isinstance(x, bytes) else x.tobytes()
    return np.int64(len(raw)).tobytes() + pa.Codec("zstd").compress(raw, asbytes=True)


def _spread(data: bytes, kind) -> np.ndarray:
    return np.frombuffer(pa.Codec("zstd").decompress(data[8:], int(np.frombuffer(data[:8], np.int64)[0]), asbytes=True), kind)


def _counted(upper: np.ndarray, doc: np.ndarray, cfg: MiningConfig):
    """Different upper hashes in order, and their documents or occurrences, up to the threshold."""
    both = np.sort(upper.astype(np.uint64) << np.uint64(32) | doc.astype(np.uint64))
    if cfg.count == "df" and len(both):
        both = both[np.r_[True, both[1:] != both[:-1]]]
    keys = (both >> np.uint64(32)).astype(np.uint32)
    starts = np.flatnonzero(np.r_[True, keys[1:] != keys[:-1]]) if len(keys) else np.zeros(0, np.int64)
    counts = np.diff(np.r_[starts, len(keys)])
    return keys[starts], np.minimum(counts, cfg.min_df).astype(np.uint8 if cfg.min_df < 256 else np.uint32)


def _frequent(blocks: DataFrame, cfg: MiningConfig, slices: int, first) -> np.ndarray | None:
    """Upper hashes that reach the threshold: of the shortest phrases, or with their filter of the
    longer ones. None if there are too many to send."""
    least = cfg.min_df
    kind = np.uint8 if least < 256 else np.uint32

    def part(batches):
        f = None if first is None else _Filter(first.value)
        for block in _each(batches):
            if f is None:
                grams = ((n, np.flatnonzero(inside), h[inside]) for n, h, inside in block.grams(cfg.min_len, cfg.min_len))
            else:
                grams = block.candidates(cfg.min_len, cfg.max_len, f, None)
            for _, at, hashes in grams:
                keys, counts = _counted(hashes >> np.uint64(32), block.doc[at], cfg)
                cuts = np.searchsorted(keys, (np.arange(slices + 1, dtype=np.uint64) << np.uint64(32)) // np.uint64(slices))
                held = [(s, _squeezed(np.diff(keys[a:b], prepend=np.uint32(0))), _squeezed(counts[a:b])) for s, (a, b) in enumerate(zip(cuts[:-1], cuts[1:])) if b > a]
                if held:
                    s, k, c = zip(*held)
                    yield pa.RecordBatch.from_arrays([pa.array(s, pa.int32()), pa.array(k, pa.binary()), pa.array(c, pa.binary())], names=["slice", "keys", "counts"])

    def total(table: pa.Table) -> pa.Table:
        keys = np.concatenate([np.cumsum(_spread(x, np.uint32), dtype=np.uint32) for x in table.column("keys").to_pylist()])
        counts = np.concatenate([_spread(x, kind) for x in table.column("counts").to_pylist()])
        order = np.argsort(keys)
        keys, counts = keys[order], counts[order].astype(np.int64)
        starts = np.flatnonzero(np.r_[True, keys[1:] != keys[:-1]])
        held = keys[starts][np.add.reduceat(counts, starts) >= least]
        return pa.table({"keys": pa.array([held.tobytes()], pa.binary()), "n": pa.array([len(held)], pa.int64())})

    added = blocks.mapInArrow(part, "slice int, keys binary, counts binary").groupBy("slice").applyInArrow(total, "keys binary, n long").persist()
    try:
        if (added.agg(F.sum("n")).first()[0] or 0) > MOST_SENT:
            return None
        return np.sort(np.frombuffer(b"".join(r["keys"] for r in added.select("keys").collect()), np.uint32))
    finally:
        added.unpersist()


def count_phrases(blocks: DataFrame, cfg: MiningConfig, known: np.ndarray | None = None) -> DataFrame | None:
    """(phrase, n_words, df, tf) of phrases that reach the threshold; None if too many do. ``known``
    has the upper hashes of the shortest ones, if these were counted before: then only of longer ones."""
    sc = blocks.sparkSession.sparkContext
    slices = max(64, blocks.count())
    keys = _frequent(blocks, cfg, slices, None) if known is None else known
    if keys is None:
        return None
    first, more = sc.broadcast(keys), sc.broadcast(np.zeros(0, np.uint32))
    if cfg.max_len > cfg.min_len and len(keys):
        longer = _frequent(blocks, cfg, slices, first)
        if longer is None:
            return None
        more = sc.broadcast(longer)

    sent = pa.schema([("slice", pa.int32()), *((c, pa.binary()) for c in ("phrases", "df", "tf"))])

    def named(batches):
        f, m = _Filter(first.value), _Filter(more.value)
        for block in _each(batches):
            vocab = pa.array(block.vocab, pa.string())
            for n, at, hashes in block.candidates(cfg.min_len, cfg.max_len, f, m):
                if not len(at) or known is not None and n == cfg.min_len:
                    continue
                order = np.argsort(hashes, kind="stable")
                hashes, at = hashes[order], at[order]
                doc = block.doc[at]
                new = np.r_[True, hashes[1:] != hashes[:-1]]
                other = new | np.r_[True, doc[1:] != doc[:-1]]
                starts = np.flatnonzero(new)
                words = [vocab.take(pa.array(block.ids[at[starts] + k])) for k in range(n)]
                phrase = pc.binary_join_element_wise(*words, " ") if n > 1 else words[0]
                df, tf = np.add.reduceat(other.astype(np.int64), starts), np.diff(np.r_[starts, len(at)])
                cuts = np.searchsorted(hashes[starts] >> np.uint64(32), (np.arange(slices + 1, dtype=np.uint64) << np.uint64(32)) // np.uint64(slices))
                held = [(s, _lines(phrase.slice(a, b - a)), *(_squeezed(x[a:b].astype(np.int32)) for x in (df, tf))) for s, (a, b) in enumerate(zip(cuts[:-1], cuts[1:])) if b > a]
                yield pa.RecordBatch.from_arrays([pa.array(x, f.type) for x, f in zip(zip(*held), sent)], schema=sent)

    def total(table: pa.Table) -> pa.Table:
        lines = [_spread(x, np.uint8).tobytes().decode() for x in table.column("phrases").to_pylist()]
        phrase = pc.split_pattern(pa.array(lines, pa.large_string()), BREAK).flatten().cast(pa.string())
        df, tf = (np.concatenate([_spread(x, np.int32) for x in table.column(c).to_pylist()]).astype(np.int64) for c in ("df", "tf"))
        parts = pa.table({"phrase": phrase, "df": df, "tf": tf})
        added = parts.group_by("phrase", use_threads=False).aggregate([("df", "sum"), ("tf", "sum")])
        added = added.filter(pc.greater_equal(added.column(f"{cfg.count}_sum"), cfg.min_df))
        phrase = added.column("phrase")
        return pa.table({"phrase": phrase, "n_words": pc.add(pc.count_substring(phrase, " "), 1).cast(pa.int32()), "df": added.column("df_sum"), "tf": added.column("tf_sum")})

    found = blocks.mapInArrow(named, "slice int, phrases binary, df binary, tf binary").groupBy("slice").applyInArrow(total, "phrase string, n_words int, df long, tf long").where(F.octet_length("phrase") <= cfg.max_bytes)
    if cfg.stopwords:
        found = found.where(~F.substring_index("phrase", " ", 1).isin(*cfg.stopwords) & ~F.substring_index("phrase", " ", -1).isin(*cfg.stopwords))
    return found


def _lines(phrases: pa.Array) -> bytes:
    """Phrases, a line each, squeezed."""
    return _squeezed(pc.binary_join(pa.ListArray.from_arrays(pa.array([0, len(phrases)], pa.int32()), phrases), BREAK)[0].as_buffer().to_pybytes())


def _hashed(batches):
    """Hashes of phrases, as blocks have them."""
    for batch in batches:
        words = pc.split_pattern(batch.column(1), " ")
        coded = words.flatten().dictionary_encode()
        each = word_hashes(coded.dictionary.to_pylist())[coded.indices.to_numpy(zero_copy_only=False)] if len(coded) else np.zeros(0, np.uint64)
        n = pc.list_value_length(words).to_numpy(zero_copy_only=False).astype(np.int64)
        at, out = np.cumsum(n) - n, np.zeros(len(n), np.uint64)
        for k in range(n.max() if len(n) else 0):
            on = n > k
            out[on] = out[on] * _P + each[at[on] + k]
        yield pa.RecordBatch.from_arrays([batch.column(0), pa.array(out.view(np.int64))], names=["phrase_id", "h"])


def count_longer(blocks: DataFrame, phrases: DataFrame, cfg: MiningConfig) -> DataFrame | None:
    """(phrase, n_words, df, tf) of phrases one word longer than the longest of a dictionary on the
    same blocks: their parts are all in it. None if too many reach the threshold."""
    parts = phrases.where(f"n_words = {cfg.max_len}")
    if parts.count() > MOST_SENT:
        return None
    h = parts.select("phrase_id", "phrase").mapInArrow(_hashed, "phrase_id long, h long").toArrow().column("h").to_numpy().astype(np.int64).view(np.uint64)
    known = np.sort((h >> np.uint64(32)).astype(np.uint32))
    known = known[np.r_[True, known[1:] != known[:-1]]] if len(known) else known
    return count_phrases(blocks, replace(cfg, min_len=cfg.max_len, max_len=cfg.max_len + 1), known)


def known_hashes(phrases: DataFrame) -> list | None:
    """A dictionary's hashes in order and their IDs, broadcast in shares of MOST_SENT phrases at most;
    None if there are more than MOST_SHARES of them, or if two phrases share a whole hash."""
    shares = max(1, -(-phrases.count() // MOST_SENT))
    if shares > MOST_SHARES:
        return None
    hashed, held = phrases.select("phrase_id", "phrase").mapInArrow(_hashed, "phrase_id long, h long"), []
    for s in range(shares):  # cut by hash, so that two phrases of one hash meet in a share
        known = (hashed if shares == 1 else hashed.where(F.expr(f"pmod(h, {shares}) = {s}"))).toArrow()
        h, ids = known.column("h").to_numpy().view(np.uint64), known.column("phrase_id").to_numpy()
        order = np.argsort(h)
        h, ids = h[order], ids[order]
        if len(h) and (h[1:] == h[:-1]).any():
            return None
        held.append(phrases.sparkSession.sparkContext.broadcast((h, ids)))
    return held


def _found(doc: np.ndarray, phrase: np.ndarray, tf: np.ndarray):
    yield pa.RecordBatch.from_arrays([pa.array(doc), pa.array(phrase), pa.array(tf.astype(np.int64))], names=["doc_id", "phrase_id", "tf"])


def find_phrases(blocks: DataFrame, phrases: DataFrame, cfg: MiningConfig, known=None, change=_found, schema: str = "doc_id long, phrase_id long, tf long") -> DataFrame | None:
    """(doc_id, phrase_id, tf) of the given phrases, or what ``change`` makes of a block's arrays of
    them; None where ``known_hashes`` has none."""
    known = known_hashes(phrases) if known is None else known
    if known is None:
        return None

    def finder(sent):
        def found(batches):
            h, ids = sent.value
            bits = first_bits(h >> np.uint64(40))
            for block in _each(batches):
                rows = []
                for _, hashes, inside in block.grams(cfg.min_len, cfg.max_len):
                    at = np.flatnonzero(inside & bits[hashes >> np.uint64(40)])
                    if len(at):
                        order = np.argsort(hashes[at])  # looked up in order, which the dictionary is in
                        at = at[order]
                        place = np.minimum(np.searchsorted(h, hashes[at]), len(h) - 1)
                        same = h[place] == hashes[at]
                        rows.append(block.doc[at[same]].astype(np.uint64) << np.uint64(32) | place[same].astype(np.uint64))
                if rows:
                    both, tf = np.unique(np.concatenate(rows), return_counts=True)
                    yield from change(block.doc_ids[both >> np.uint64(32)], ids[both & np.uint64(0xFFFFFFFF)], tf)

        return found

    made = [blocks.mapInArrow(finder(sent), schema) for sent in known]
    return reduce(DataFrame.unionByName, made)


def words_of(blocks: DataFrame, names: list[str]) -> DataFrame:
    """(doc_id, feature): which of some words each document has."""
    wanted = pa.array(names, pa.string())

    def found(batches):
        for block in _each(batches):
            number = pc.index_in(pa.array(block.vocab, pa.string()), value_set=wanted).fill_null(-1).to_numpy(zero_copy_only=False)[block.ids]
            at = np.flatnonzero(number >= 0)
            both = np.unique(block.doc[at] * len(names) + number[at])
            yield pa.RecordBatch.from_arrays([pa.array(block.doc_ids[both // len(names)]), wanted.take(pa.array(both % len(names)))], names=["doc_id", "feature"])

    return blocks.mapInArrow(found, "doc_id long, feature string")


def word_counts(blocks: DataFrame) -> DataFrame:
    """(feature, n): the documents of every word."""

    def found(batches):
        for block in _each(batches):
            both = np.unique(block.ids.astype(np.int64) * len(block.doc_ids) + block.doc)
            n = np.bincount(both // len(block.doc_ids), minlength=len(block.vocab))
            held = np.flatnonzero(n)
            yield pa.RecordBatch.from_arrays([pa.array(block.vocab, pa.string()).take(pa.array(held)), pa.array(n[held])], names=["feature", "n"])

    return blocks.mapInArrow(found, "feature string, n long").groupBy("feature").agg(F.sum("n").alias("n"))


def mined_dictionary(docs: DataFrame, cfg: MiningConfig = MiningConfig()) -> DataFrame:
    """(phrase, n_words, df, tf) of a corpus: on blocks, or level by level where they do not serve."""
    tables = Tables(docs.sparkSession, "mined")
    held = count_phrases(write_blocks(docs, cfg, tables), cfg) if fits(docs) else None
    return dictionary(frequent_doc_phrases(docs, cfg, tables), cfg) if held is None else held
