"""Best-fit packing into sequences of several permitted lengths.

Documents are dealt to groups of a bounded number of rows by a seeded hash; only ids and lengths
move. Inside a group, pieces go longest first into the open bin they fill best. Where none fits,
the bin size opened is the one with the least cost for each token it can still be filled with,
given the tokens left. When all is placed, every bin shrinks to the least permitted length that
holds its contents.
"""

from __future__ import annotations

from collections.abc import Sequence

import pandas as pd
from pyspark.sql import DataFrame
from pyspark.sql import functions as F

WORD = r"[^\x20\x09-\x0D]+"
CAPACITIES = (512, 1024, 2048, 4096)


def sequence_cost(capacity: int, fixed: float = 16.0, attention: float = 1 / 65536) -> float:
    """Default cost of one sequence: its tokens, a fixed share, and a term that grows with its square."""
    return fixed + capacity + attention * capacity * capacity


def best_fit(lengths: Sequence[int], capacities: Sequence[int] = CAPACITIES, cost=sequence_cost) -> tuple[list[int], list[int], list[int]]:
    """Bin and offset of each length (given longest first), and each bin's final capacity.

    Open bins are found by the room they have left: a bit of ``rooms`` is set where some bin has
    that room, so the best fit is the lowest set bit from the wanted length on.
    """
    sizes = sorted(capacities)
    costs = [cost(c) for c in sizes]
    rest = sum(lengths)
    stacks: dict[int, list[int]] = {}
    rooms, used, opened, where, offsets = 0, [], [], [], []
    for n in lengths:
        fit = rooms >> n
        if fit:
            room = n + (fit & -fit).bit_length() - 1
            at = stacks[room].pop()
            if not stacks[room]:
                rooms &= ~(1 << room)
        else:
            size = min((k / min(c, rest), c) for c, k in zip(sizes, costs) if c >= n)[1]
            at, room = len(used), size
            used.append(0)
            opened.append(size)
        where.append(at)
        offsets.append(used[at])
        used[at] += n
        rest -= n
        room -= n
        if room:
            stacks.setdefault(room, []).append(at)
            rooms |= 1 << room
    return where, offsets, [next(c for c in sizes if c >= x) for x in used]


def pack(docs: DataFrame, capacities: Sequence[int] = CAPACITIES, id_col: str = "doc_id", text_col: str = "text", length=None, group_rows: int = 20_000, seed: int = 17, cost=sequence_cost) -> DataFrame:
    """One row per piece: doc_id, piece, piece_start, n_tokens, bin_id, bin_offset, bin_capacity.

    ``length`` is a column expression for a document's tokens; words of the text if none is given.
    A document longer than the largest permitted length is cut into pieces of that length and a
    rest. Null and empty texts are one piece of no tokens and no bin (null), capacity 0. Repeated
    rows are packed each on its own. Groups take rows by a hash of the id and the row's place, so
    that no id fills one. An empty table gives no rows.
    """
    largest = max(capacities)
    tokens = length if length is not None else F.coalesce(F.regexp_count(F.col(text_col), F.lit(WORD)), F.lit(0))
    groups = max(1, -(-docs.count() // group_rows))
    rows = docs.select(
        F.col(id_col).alias("doc_id"), tokens.cast("long").alias("n"),
        F.pmod(F.xxhash64(F.lit(seed), F.col(id_col), F.monotonically_increasing_id() % 4096), F.lit(groups)).alias("grp"),
    )
    kind = docs.schema[id_col].dataType.simpleString()

    def run(key, rows: pd.DataFrame) -> pd.DataFrame:
        rows = rows.sort_values(["doc_id", "n"], kind="stable")
        pieces = (rows["n"] + largest - 1) // largest
        full = rows.loc[rows.index.repeat(pieces.clip(lower=1))].reset_index(drop=True)
        full["piece"] = full.groupby(pd.Series(range(len(rows))).repeat(pieces.clip(lower=1).to_numpy()).to_numpy()).cumcount()
        full["piece_start"] = full["piece"] * largest
        full["n_tokens"] = (full["n"] - full["piece_start"]).clip(upper=largest)
        full = full.sort_values(["n_tokens", "doc_id", "piece"], ascending=[False, True, True], kind="stable")
        held = full["n_tokens"] > 0
        where, offsets, sizes = best_fit(full.loc[held, "n_tokens"].tolist(), capacities, cost)
        full["bin_id"] = pd.Series(pd.NA, full.index, dtype="Int64")
        full["bin_offset"], full["bin_capacity"] = 0, 0
        full.loc[held, "bin_id"] = [int(key[0]) << 32 | x for x in where]
        full.loc[held, "bin_offset"] = offsets
        full.loc[held, "bin_capacity"] = [sizes[x] for x in where]
        return full[["doc_id", "piece", "piece_start", "n_tokens", "bin_id", "bin_offset", "bin_capacity"]]

    schema = f"doc_id {kind}, piece long, piece_start long, n_tokens long, bin_id long, bin_offset long, bin_capacity long"
    return rows.groupBy("grp").applyInPandas(run, schema)


def packing_report(packed: DataFrame) -> DataFrame:
    """Bins, tokens, capacity and fill by permitted length."""
    bins = packed.where("bin_id is not null").groupBy("bin_id", "bin_capacity").agg(F.sum("n_tokens").alias("tokens"))
    return bins.groupBy("bin_capacity").agg(
        F.count("*").alias("n_bins"), F.sum("tokens").alias("tokens"), (F.sum("tokens") / F.sum("bin_capacity")).alias("fill")
    )
