"""SimHash near-duplicates found through deletion-variant signatures.

Fingerprints of 64 bits that differ in at most three bits agree in one of two halves up to one
bit. So each distinct fingerprint is indexed, for both halves, under the half itself and under
the half with each single bit masked out; equal keys are joined by one shuffle and every link is
verified on the whole fingerprint. A key whose bucket grows beyond ``bucket_rows`` is not
compared inside one task: its rows go on to the next level, where the half that is still free is
cut in two again in the same way (three differing bits always leave one part with at most one),
until the parts are four bits wide and a bucket can hold no more than a few hundred members.
Buckets answer with spanning forests, never with all their pairs.
"""

from __future__ import annotations

import math
from collections.abc import Iterator
from itertools import repeat

import numpy as np
import pyarrow as pa
import pyarrow.compute as pc
import xxhash
from pyspark.sql import Column, DataFrame
from pyspark.sql import functions as F

from phraselens.llm.components import connected_components
from phraselens.llm.workspace import Workspace, small

SEED = 42
MAX_BITS = 3


def simhash(text: bytes | None, shingle_words: int = 3) -> int:
    """Unsigned 64-bit fingerprint of one text (UTF-8), over its word shingles with repeats.

    A bit is one if it is one in more than half of the shingles' XXH64 values (seed 42). Fewer
    words than a shingle has: the whole sequence is the one shingle. No words, or null: zero.
    """
    words = (text or b"").lower().split()
    if not words:
        return 0
    if len(words) <= shingle_words:
        shingles = [b" ".join(words)]
    else:
        shingles = map(b" ".join, zip(*(words[i:] for i in range(shingle_words))))
    hashes = np.fromiter(map(xxhash.xxh64_intdigest, shingles, repeat(SEED)), np.uint64)
    return majority(hashes)


def majority(hashes: np.ndarray) -> int:
    """The word whose bits are one where more than half of the hashes have a one."""
    n = len(hashes)
    bits = np.unpackbits(hashes.view(np.uint8).reshape(n, 8), axis=1, bitorder="little")
    counts = np.zeros(64, np.int64)
    for at in range(0, n, 255):  # a byte can count to 255
        counts += np.add.reduce(bits[at : at + 255], axis=0, dtype=np.uint8)
    return int(np.packbits(2 * counts > n, bitorder="little").view(np.uint64)[0])


def fingerprints(docs: DataFrame, id_col: str = "doc_id", text_col: str = "text", shingle_words: int = 3) -> DataFrame:
    """(doc_id, fingerprint long), one row per row of docs; other columns are left behind."""

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        for batch in batches:
            made = np.fromiter((simhash(x.as_py(), shingle_words) for x in batch.column(1)), np.uint64, batch.num_rows)
            yield pa.RecordBatch.from_arrays([batch.column(0), pa.array(made.view(np.int64))], ["doc_id", "fingerprint"])

    kind = docs.schema[id_col].dataType.simpleString()
    return docs.select(F.col(id_col).alias("doc_id"), F.col(text_col).cast("binary").alias("text")).mapInArrow(run, f"doc_id {kind}, fingerprint long")


def _variants(rows: DataFrame, width: int) -> DataFrame:
    """One row per variant key. The free segment of ``width`` bits starts at bit ``off``.

    j runs over the two halves, and in each over the plain half (wild -1) and each masked bit.
    ``side`` is the masked bit's value, so that only unlike sides of a masked key can be new.
    """
    half = width // 2
    every = rows.withColumn("j", F.explode(F.sequence(F.lit(0), F.lit(2 * half + 1))))
    every = every.withColumn("upper", F.expr(f"j div {half + 1}")).withColumn("wild", F.expr(f"cast(j % {half + 1} as int) - 1"))
    part = f"(shiftrightunsigned(fp, cast(off + upper * {half} as int)) & {(1 << half) - 1}L)"
    bit = "if(wild < 0, 0L, shiftleft(1L, greatest(wild, 0)))"
    return every.select(
        F.expr(f"xxhash64(key, j, {part} & ~{bit})").alias("key"),
        F.expr(f"cast(if(wild < 0, 2, if(({part} & {bit}) = 0, 0, 1)) as int)").alias("side"),
        F.expr(f"cast(off + (1 - upper) * {half} as int)").alias("off"),
        "fp", "proof", "rep",
    )


def forest(prints: np.ndarray, proofs: np.ndarray, max_bits: int, proof_bits: int) -> list[tuple[int, int]]:
    """Indexes of links that connect what all links connect; at most n - 1. A link is two rows
    whose fingerprints differ in at most max_bits and whose proofs in at most proof_bits."""
    left, links, queue = np.arange(len(prints)), [], []
    while len(left) or queue:
        if not queue:
            queue, left = [int(left[0])], left[1:]
            continue
        at = queue.pop()
        near = (np.bitwise_count(prints[left] ^ prints[at]) <= max_bits) & (np.bitwise_count(proofs[left] ^ proofs[at]) <= proof_bits)
        if near.any():
            found = left[near].tolist()
            links += [(at, x) for x in found]
            queue += found
            left = left[~near]
    return links


def _compare(max_bits: int, proof_bits: int, limit: int | None):
    """Partition function over rows sorted by (key, side): links, and rows of overfull keys."""
    names = ["a", "b", "key", "side", "off", "fp", "proof"]

    def emit(a, b, key=None, side=None, off=None, fp=None, proof=None):
        n = len(a)
        blank = lambda kind: pa.nulls(n, kind)
        return pa.RecordBatch.from_arrays([
            pa.array(a, pa.int64()), pa.array(b, pa.int64()) if b is not None else blank(pa.int64()),
            *(pa.array(x, kind) if x is not None else blank(kind) for x, kind in ((key, pa.int64()), (side, pa.int32()), (off, pa.int32()), (fp, pa.int64()), (proof, pa.int64()))),
        ], names)

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        held: list[np.ndarray] = []  # columns key, side, off, fp, proof, rep of the open key
        hot = None

        def close(cols, out):
            key, side, off, fp, proof, rep = cols
            if len(key) < 2 or (side[0] == side[-1] and side[0] < 2):
                return
            turn = np.argsort(rep, kind="stable")
            fp, proof, rep = fp[turn].view(np.uint64), proof[turn].view(np.uint64), rep[turn]
            out.extend((min(rep[i], rep[j]), max(rep[i], rep[j])) for i, j in forest(fp, proof, max_bits, proof_bits))

        for batch in batches:
            cols = [batch.column(i).to_numpy(zero_copy_only=False) for i in range(6)]
            if not len(cols[0]):
                continue
            if held:
                cols = [np.concatenate(x) for x in zip(held, cols)]
                held = []
            key = cols[0]
            starts = np.flatnonzero(np.r_[True, key[1:] != key[:-1]])
            ends = np.r_[starts[1:], len(key)]
            out: list[tuple[int, int]] = []
            spill = np.zeros(len(key), bool)
            last = len(starts) - 1
            for k in np.flatnonzero((ends - starts > 1) | (np.arange(len(starts)) == last)).tolist():
                s, e = starts[k], ends[k]
                if hot is not None and key[s] == hot or limit is not None and e - s > limit:
                    spill[s:e], hot = True, key[s]
                elif k == last:
                    held = [x[s:e].copy() for x in cols]
                else:
                    close([x[s:e] for x in cols], out)
            if out:
                yield emit(*map(list, zip(*out)))
            if spill.any():
                *kept, rep = (x[spill] for x in cols)
                yield emit(rep, None, *kept)
        if held:
            out = []
            close(held, out)
            if out:
                yield emit(*map(list, zip(*out)))

    return run


def links(distinct: DataFrame, work: Workspace, max_bits: int = MAX_BITS, bucket_rows: int = 4096, proof_bits: int = 64, name: str = "links") -> DataFrame:
    """Links (a, b), a < b, among distinct rows (fp, proof, rep) that connect all rows whose
    fingerprints are within ``max_bits``, and proofs within ``proof_bits``, of each other; every
    link itself is such a pair. Buckets give the links along which their least id reaches all others."""
    if not 0 <= max_bits <= 3:
        raise ValueError("two halves find at most three differing bits")
    rows = distinct.select(F.lit(0).cast("long").alias("key"), F.lit(0).alias("off"), "fp", "proof", "rep")
    found, width, level = None, 64, 0
    while True:
        half_done = width <= 8
        keyed = _variants(rows, width)
        dealt = keyed.repartition("key").sortWithinPartitions("key", "side").select("key", "side", "off", "fp", "proof", "rep")
        made = work.cut(dealt.mapInArrow(_compare(max_bits, proof_bits, None if half_done else bucket_rows), "a long, b long, key long, side int, off int, fp long, proof long"), f"{name}-{level}")
        pairs = made.where("b is not null").select("a", "b")
        found = pairs if found is None else found.union(pairs)
        hot = made.where("b is null")
        if half_done or hot.isEmpty():
            return found.distinct()
        open_keys = hot.groupBy("key").agg(F.min("side").alias("lo"), F.max("side").alias("hi")).where("lo < hi or lo = 2").select("key")
        rows = work.cut(hot.join(open_keys, "key", "left_semi").select("key", "off", "fp", "proof", F.col("a").alias("rep")), f"{name}-hot-{level}")
        width, level = width // 2, level + 1


def near_duplicate_classes(docs: DataFrame, id_col: str = "doc_id", text_col: str = "text", shingle_words: int = 3, max_bits: int = MAX_BITS, bucket_rows: int = 4096) -> DataFrame:
    """(doc_id, fingerprint long, component_id), one row per row of docs.

    Equal fingerprints are one node before anything is compared, so exact copies cost one row.
    component_id is the smallest id reachable. Null texts count as empty (fingerprint zero), and
    all texts without words share one class. Rows with a null id keep it and belong to their
    fingerprint's class. An empty table gives no rows. Ids must be integers.
    """
    work = Workspace(docs.sparkSession, "simhash")
    prints = work.cut(fingerprints(docs, id_col, text_col, shingle_words), "fingerprints")
    distinct = prints.groupBy(F.col("fingerprint").alias("fp")).agg(F.min(F.col("doc_id").cast("long")).alias("rep"))
    distinct = work.cut(distinct, "distinct")
    nodes = distinct.where("rep is not null").withColumn("proof", F.lit(0).cast("long"))
    roots = connected_components(links(nodes, work, max_bits, bucket_rows), work)
    classes = distinct.join(roots, distinct.rep == roots.node, "left").select("fp", F.coalesce("root", "rep").alias("component_id"))
    return prints.join(classes, prints.fingerprint == classes.fp).select("doc_id", "fingerprint", "component_id")


#: Spread the hashes of a text's words into further, independent fingerprints.
_TURNS = (0x9E3779B97F4A7C15, 0xC2B2AE3D27D4EB4F, 0x165667B19E3779F9)


def word_hashes(text: bytes | None) -> np.ndarray:
    words = (text or b"").lower().split()
    return np.fromiter(map(xxhash.xxh64_intdigest, words, repeat(SEED)), np.uint64, len(words))


def shingle_hashes(words: np.ndarray, shingle_words: int) -> np.ndarray:
    """Hash of every run of so many words, made from the words' hashes; of all words if they are
    fewer, and a single fixed one if there are none."""
    size = min(shingle_words, len(words))
    h = np.zeros(max(1, len(words) - size + 1), np.uint64)
    for k in range(size):
        h = (h ^ words[k : k + len(h)]) * np.uint64(_TURNS[0])
        h ^= h >> np.uint64(32)
    return h


def wide_simhash(words: np.ndarray, shingles: np.ndarray, tables: int) -> list[int]:
    """The fingerprint over shingles, and ``tables`` fingerprints over single words."""
    if not len(words):
        return [0] * (tables + 1)
    out = [majority(shingles)]
    for turn in _TURNS[:tables]:
        h = words * np.uint64(turn)
        h ^= h >> np.uint64(29)
        h *= np.uint64(0xBF58476D1CE4E5B9)
        h ^= h >> np.uint64(32)
        out.append(majority(h))
    return out


#: Smallest hashes in a band's key, and the seeds of their orders.
BAND_ROWS = 4
_MIX = np.uint64(0x9E3779B97F4A7C15)


def band_keys(shingles: np.ndarray, bands: int) -> np.ndarray:
    """A key per band from BAND_ROWS smallest shingle hashes, each in an order of its own. Sets of
    Jaccard similarity J agree in a band with probability J ** BAND_ROWS."""
    seeds = np.arange(1, bands * BAND_ROWS + 1, dtype=np.uint64) * _MIX
    least = np.full(len(seeds), np.iinfo(np.uint64).max)
    for at in range(0, len(shingles), 2000):
        h = (shingles[at : at + 2000] ^ seeds[:, None]) * (seeds[:, None] | np.uint64(1))
        h ^= h >> np.uint64(31)
        h *= np.uint64(0xBF58476D1CE4E5B9)
        np.minimum(least, h.min(axis=1), out=least)
    keys = np.arange(bands, dtype=np.uint64)
    for part in least.reshape(bands, BAND_ROWS).T:
        keys = (keys ^ part) * _MIX
        keys ^= keys >> np.uint64(29)
    return keys


def band_links(rows: DataFrame, work: Workspace, proof_bits: int) -> DataFrame:
    """Links (a, b) that connect the rows (bands, proof, rep) that share a band's key and whose
    proofs are within ``proof_bits`` of each other."""
    keyed = rows.select(F.explode("bands").alias("key"), F.lit(2).alias("side"), F.lit(0).alias("off"), F.lit(0).cast("long").alias("fp"), "proof", "rep")
    dealt = keyed.repartition("key").sortWithinPartitions("key")
    made = dealt.mapInArrow(_compare(0, proof_bits, None), "a long, b long, key long, side int, off int, fp long, proof long")
    return work.cut(made.select("a", "b"), "bands").distinct()


def similar_forest(sets: list[np.ndarray], similarity: float) -> list[tuple[int, int]]:
    """Indexes of links that connect what all pairs with a Jaccard similarity of ``similarity`` or
    more connect; at most n - 1, each such a pair. The walk meets every pair of rows that it has
    not connected already, through lists of the rows that hold a shingle."""
    sizes = np.fromiter(map(len, sets), np.int64, len(sets))
    known, ids = np.unique(np.concatenate(sets), return_inverse=True)
    holders = np.repeat(np.arange(len(sets)), sizes)[np.argsort(ids, kind="stable")]
    many = np.bincount(ids, minlength=len(known))
    first, begin = np.cumsum(many) - many, np.cumsum(sizes) - sizes
    left, links, queue = np.arange(len(sets)), [], []
    while len(left):
        if not queue:
            queue, left = [int(left[0])], left[1:]
            continue
        at = queue.pop()
        mine = ids[begin[at] : begin[at] + sizes[at]]
        n = many[mine]
        places = np.arange(n.sum()) + np.repeat(first[mine] - (np.cumsum(n) - n), n)
        both = np.bincount(holders[places], minlength=len(sets))[left]
        near = both >= similarity * (sizes[left] + sizes[at] - both)
        if near.any():
            found = left[near].tolist()
            links += [(at, x) for x in found]
            queue += found
            left = left[~near]
    return links


def cell_links(rows: DataFrame, cells: DataFrame, shingle_words: int, similarity: float) -> DataFrame:
    """Links (a, b) that connect, within each cell of cells (doc_id, cell), what all pairs of similar
    shingle sets connect; rows are (doc_id, text). Of rows that repeat an id in a cell one is taken,
    and each task sends one at most."""

    def once(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        sent: set = set()
        for batch in batches:
            ids = list(zip(batch.column(0).to_pylist(), batch.column(1).to_pylist()))
            yield batch.filter(pa.array([not (x in sent or sent.add(x)) for x in ids], pa.bool_()))

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        open_cell, held_ids, held = None, [], []

        def close():
            found = similar_forest(held, similarity) if len(held) > 1 else []
            ends = [[held_ids[pair[k]] for pair in found] for k in (0, 1)]
            return pa.RecordBatch.from_arrays([pa.array(x, pa.int64()) for x in ends], ["a", "b"])

        for batch in batches:
            for cell, doc_id, text in zip(*(batch.column(k) for k in range(3))):
                cell, doc_id = cell.as_py(), doc_id.as_py()
                if cell != open_cell:
                    if held:
                        yield close()
                    open_cell, held_ids, held = cell, [], []
                if not held_ids or held_ids[-1] != doc_id:
                    held_ids.append(doc_id)
                    held.append(np.unique(shingle_hashes(word_hashes(text.as_py()), shingle_words)))
        if held:
            yield close()

    met = rows.join(small(cells, 500_000), "doc_id").select("cell", "doc_id", "text")
    sent = met.mapInArrow(once, "cell long, doc_id long, text binary")
    return sent.repartition("cell").sortWithinPartitions("cell", "doc_id").mapInArrow(run, "a long, b long")


def measured_links(rows: DataFrame, met: DataFrame, shingle_words: int, similarity: float, task_bytes: int) -> DataFrame:
    """Links (a, b) that connect, within each ``root`` of met (doc_id, root, size), what all pairs of
    similar shingle sets connect; rows are (doc_id, text).

    A root of up to ``task_bytes`` of text is one cell, compared in one task. A larger one is dealt
    into cells of about that size, and once more by another hash; of a family of near copies little
    is left apart by then. What is not yet connected to its root's largest part meets every text of
    the root, in blocks against blocks. So each pair of a root is either compared or connected
    already, and no task holds more than two blocks.
    """
    work = Workspace(rows.sparkSession, "measured")
    blocks = F.greatest(F.ceil(F.sum("size") / task_bytes), F.lit(1)).cast("long")
    met = work.cut(met.join(met.groupBy("root").agg(blocks.alias("blocks")), "root"), "met")

    def block(turn: int, of: str) -> Column:
        return F.pmod(F.xxhash64("doc_id", F.lit(turn)), F.col(of))

    def compared(cells: DataFrame, name: str) -> DataFrame:
        return work.cut(cell_links(rows, cells, shingle_words, similarity), name)

    same = compared(met.select("doc_id", F.xxhash64("root", block(0, "blocks")).alias("cell")), "first")
    large = met.where("blocks > 1")
    if large.isEmpty():
        return same
    same = same.union(compared(large.select("doc_id", F.xxhash64("root", block(1, "blocks")).alias("cell")), "second"))
    told = connected_components(same, work).toDF("doc_id", "part")
    told = work.cut(large.join(told, "doc_id", "left").withColumn("part", F.coalesce("part", "doc_id")), "told")
    parts = told.groupBy("root", "part").agg(F.sum("size").alias("held"))
    main = parts.groupBy("root").agg(F.max_by("part", F.struct("held", "part")).alias("main"))
    apart = told.join(main, "root").where("part <> main")
    others = work.cut(apart.groupBy("root").agg(blocks.alias("others")), "others")
    if others.isEmpty():
        return same
    apart = apart.join(others, "root").select("root", "doc_id", block(2, "others").alias("i"), F.explode(F.expr("sequence(0L, blocks - 1)")).alias("j"))
    every = told.join(others, "root").select("root", "doc_id", F.explode(F.expr("sequence(0L, others - 1)")).alias("i"), block(3, "blocks").alias("j"))
    grid = work.cut(apart.union(every).select("doc_id", F.xxhash64("root", "i", "j").alias("cell")).distinct(), "grid")
    return same.union(compared(grid, "third"))


def near_duplicate_groups(docs: DataFrame, id_col: str = "doc_id", text_col: str = "text", shingle_words: int = 5, similarity: float = 0.8, tables: int = 1, bucket_rows: int = 4096, bands: int = 20, task_bytes: int = 16 << 20) -> DataFrame:
    """(doc_id, group_id): connected components of texts whose shingle sets have a Jaccard
    similarity of ``similarity`` or more.

    A Jaccard similarity J is a cosine of 2J / (1 + J), so fingerprints over the shingles differ in
    64 * acos(2J / (1 + J)) / pi bits on average: ten bits for 0.8, too many to look up. Candidates
    come from ``tables`` independent fingerprints over single words, which near copies share up to
    three bits, through the same deletion variants, and from ``bands`` keys of smallest shingle
    hashes, which lose a pair of 0.8 about three times in 100,000; the shingles' fingerprint drops
    the unlike ones in the bucket: with half as many bits again for its spread in the tables, and
    twice as many (over three deviations) in the bands. Candidates only say which
    texts may meet: within each component of theirs the whole shingle sets are compared, so no
    similar pair of a component is lost to the links a bucket left out; one with more than
    ``task_bytes`` of text is compared in blocks, with the same result. Equal fingerprints throughout
    are one node. Texts without words are one group; ids are integers and name one text each (rows
    may repeat), and a null id is no part of any group. An empty table gives no rows.
    """
    work = Workspace(docs.sparkSession, "near-duplicates")
    mean = 64 * math.acos(2 * similarity / (1 + similarity)) / math.pi
    bits, band_bits = round(1.5 * mean), round(2 * mean) + 1
    names = ["proof", *(f"f{t}" for t in range(tables))]

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        for batch in batches:
            made, keys = np.zeros((batch.num_rows, tables + 1), np.uint64), []
            for i, x in enumerate(batch.column(1)):
                words = word_hashes(x.as_py())
                shingles = shingle_hashes(words, shingle_words)
                made[i] = wide_simhash(words, shingles, tables)
                keys.append(band_keys(np.unique(shingles), bands).view(np.int64))
            yield pa.RecordBatch.from_arrays([batch.column(0), *(pa.array(made[:, k].view(np.int64)) for k in range(tables + 1)), pa.array(keys, pa.list_(pa.int64())), pc.binary_length(batch.column(1)).cast(pa.int64())], ["doc_id", *names, "bands", "size"])

    rows = docs.where(F.col(id_col).isNotNull()).select(F.col(id_col).cast("long").alias("doc_id"), F.col(text_col).cast("binary").alias("text"))
    prints = work.cut(rows.mapInArrow(run, "doc_id long, " + ", ".join(f"{n} long" for n in names) + ", bands array<long>, size long"), "prints")
    distinct = work.cut(prints.groupBy(*names).agg(F.min("doc_id").alias("rep"), F.min_by("bands", "doc_id").alias("bands"), F.max("size").alias("size")), "distinct")
    every = band_links(distinct, work, band_bits)
    for t in range(tables):
        found = links(distinct.select(F.col(f"f{t}").alias("fp"), "proof", "rep"), work, MAX_BITS, bucket_rows, bits, f"table-{t}")
        every = every.union(found)
    every = work.cut(every.distinct(), "candidates")
    met = work.cut(connected_components(every, work), "met")
    met = met.union(met.select("root", "root").distinct()).toDF("doc_id", "root").distinct()
    sizes = distinct.groupBy(F.col("rep").alias("doc_id")).agg(F.coalesce(F.max("size"), F.lit(0)).alias("size"))
    same = measured_links(rows, met.join(sizes, "doc_id"), shingle_words, similarity, task_bytes)
    roots = connected_components(same, work)
    groups = distinct.join(roots, distinct.rep == roots.node, "left").select(*names, F.coalesce("root", "rep").alias("group_id"))
    return prints.join(groups, names).select("doc_id", "group_id")
