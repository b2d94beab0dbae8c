"""Shards of a corpus in random order, by a two-pass external shuffle.

The first pass scatters rows uniformly into buckets that fit in memory, by a seeded hash, and
writes them. The second reads the buckets, puts each in an order of its contents, and shuffles it
by Fisher-Yates with a seed of its own. Buckets in turn, rows in their shuffled order: that is the
global random order, and place g of it is slot g // shards of shard g % shards, so shard sizes are
at most one row apart and slots have no gaps.
"""

from __future__ import annotations

from collections.abc import Iterator

import numpy as np
import pyarrow as pa
from pyspark.sql import DataFrame
from pyspark.sql import Window as W
from pyspark.sql import functions as F

from phraselens.llm.workspace import Workspace, free_names

#: Starts of so many buckets are joined by broadcast (16 bytes each, 64 MB). At 100 TB a bucket
#: then has about 24 MB.
MAX_BUCKETS = 1 << 22
#: Buckets whose sizes are summed up together.
REACH = 2048


def bucket_starts(scattered: DataFrame, bucket: str) -> DataFrame:
    """(bucket, start): rows in all buckets before. Sums run within groups of REACH buckets, and
    over the groups' totals, so no task sorts more than REACH rows or groups of the fixed maximum."""
    sizes = scattered.groupBy(F.col(bucket).alias("bucket")).agg(F.count("*").alias("n")).withColumn("reach", F.expr(f"bucket div {REACH}"))
    totals = sizes.groupBy("reach").agg(F.sum("n").alias("t"))
    before = lambda by: by.rowsBetween(W.unboundedPreceding, -1)
    above = totals.select("reach", F.coalesce(F.sum("t").over(before(W.orderBy("reach"))), F.lit(0)).alias("above"))
    inside = F.coalesce(F.sum("n").over(before(W.partitionBy("reach").orderBy("bucket"))), F.lit(0))
    return sizes.withColumn("inside", inside).join(F.broadcast(above), "reach").select("bucket", (F.col("inside") + F.col("above")).alias("start"))


def external_shuffle(docs: DataFrame, shards: int = 40, seed: int = 2024, id_col: str = "doc_id", text_col: str = "text", bucket_bytes: int = 4 << 20) -> DataFrame:
    """All columns of docs, with shard int and slot long.

    Buckets are as many as bytes of text over bucket_bytes, MAX_BUCKETS at most. The scattered
    rows are written before anything depends on them, and a bucket is sorted by its rows' contents
    before it is shuffled, so a task that runs again deals the same rows to the same slots. The
    hash takes the row's place besides the id, so an id or text that a third of the rows share is
    scattered like any other. Null texts and ids are rows like others; rows that repeat each other
    get places of their own and may stand for one another; an empty table gives no rows. Columns
    named shard or slot are replaced; any other names may occur.
    """
    docs = docs.drop("shard", "slot")
    work = Workspace(docs.sparkSession, "shards")
    at, mark, place = free_names(docs, "bucket", "mark", "place")
    total = docs.agg(F.sum(F.coalesce(F.octet_length(text_col), F.lit(0)) + 16).alias("b")).first()["b"] or 0
    buckets = int(min(MAX_BUCKETS, max(1, -(-total // bucket_bytes))))
    bucket = F.pmod(F.xxhash64(F.lit(seed), F.col(id_col), F.monotonically_increasing_id() % 65536), F.lit(buckets)).cast("int")
    scattered = work.cut(docs.withColumn(at, bucket), "scattered")
    starts = bucket_starts(scattered, at).withColumnsRenamed({"bucket": at, "start": mark})

    def deal(rows: list[pa.RecordBatch], bucket: int) -> Iterator[pa.RecordBatch]:
        held = pa.Table.from_batches(rows)
        held = held.take(pa.array(fisher_yates(held.num_rows, seed, bucket)))
        yield from held.append_column(place, pa.array(np.arange(held.num_rows))).to_batches(max_chunksize=4096)

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        held: list[pa.RecordBatch] = []
        now = None
        for batch in batches:
            key = batch.column(batch.schema.get_field_index(at)).to_numpy()
            edges = np.r_[0, np.flatnonzero(key[1:] != key[:-1]) + 1, len(key)]
            for s, e in zip(edges[:-1], edges[1:]):
                if e == s:
                    continue
                if now is not None and key[s] != now:
                    yield from deal(held, now)
                    held = []
                now = int(key[s])
                held.append(batch.slice(s, e - s))
        if held:
            yield from deal(held, now)

    names = docs.columns
    kept = ", ".join(f"`{f.name}` {f.dataType.simpleString()}" for f in scattered.schema)
    order = F.xxhash64(F.lit(seed + 1), F.col(id_col), F.col(text_col))
    sorted_ = scattered.withColumn(mark, order).repartition(at).sortWithinPartitions(at, mark, id_col, text_col).drop(mark)
    shuffled = sorted_.mapInArrow(run, f"{kept}, `{place}` long").join(F.broadcast(starts), at)
    spot = F.col(mark) + F.col(place)
    return shuffled.select(*(F.col(f"`{n}`") for n in names), (spot % shards).cast("int").alias("shard"), F.floor(spot / shards).cast("long").alias("slot"))


def fisher_yates(n: int, seed: int, bucket: int) -> np.ndarray:
    """A random order of n rows: numpy's permutation is a Fisher-Yates shuffle of the indexes."""
    return np.random.Generator(np.random.PCG64([seed, bucket])).permutation(n)


def write_shards(shuffled: DataFrame, path: str, shards: int = 40) -> None:
    """One folder per shard, rows in slot order within each file. Slots are split by range, so a
    shard of any size is written by many tasks; an empty table writes no folder."""
    shuffled.repartitionByRange("shard", "slot").sortWithinPartitions("shard", "slot").write.partitionBy("shard").parquet(path)
