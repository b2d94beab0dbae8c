"""Connected components by alternating star contraction, as DataFrame joins and aggregates."""

from __future__ import annotations

from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from phraselens.llm.workspace import Workspace


def connected_components(edges: DataFrame, work: Workspace, left: str = "a", right: str = "b", max_rounds: int = 60) -> DataFrame:
    """Frame (node, root): the smallest node reachable, for every node that has a link.

    Each round points every larger neighbour of a node at the node's least neighbour, then every
    node at its own least one. No neighbour list is ever gathered: only minima are aggregated, so
    a hub costs one partial aggregate per task, and the join back on it is one Spark can split.
    The loop ends when a round changes nothing. Links to itself and nulls are ignored; no edges
    give no rows.
    """
    state = edges.where(f"{left} <> {right}").select(
        F.greatest(left, right).alias("v"), F.least(left, right).alias("m")
    ).distinct()
    state = work.cut(state, "stars-0")
    before = _digest(state)
    if before[0] == 0:
        return state.select(F.col("v").alias("node"), F.col("m").alias("root"))
    for turn in range(1, max_rounds + 1):
        both = state.union(state.select("m", "v")).toDF("u", "w")
        least = both.groupBy("u").agg(F.min(F.least("u", "w")).alias("m"))
        large = both.where("w > u").join(least, "u").select(F.col("w").alias("v"), "m").where("v <> m").distinct()
        least = large.groupBy("v").agg(F.min("m").alias("r"))
        small = (
            large.join(least, "v")
            .select(F.explode(F.array(F.struct("v", F.col("r").alias("m")), F.struct(F.col("m").alias("v"), F.col("r").alias("m")))).alias("e"))
            .select("e.*").where("v <> m").distinct()
        )
        state = work.cut(small, f"stars-{turn}")
        work.drop(f"stars-{turn - 1}")
        after = _digest(state)
        if after == before:
            break
        before = after
    else:
        raise RuntimeError("star contraction did not settle")
    return state.select(F.col("v").alias("node"), F.col("m").alias("root"))


def _digest(frame: DataFrame) -> tuple:
    """Rows and an order-free checksum of a frame of (v, m), as one row on the driver."""
    got = frame.agg(
        F.count("*").alias("n"),
        F.sum(F.xxhash64("v", "m").cast("decimal(38,0)")).alias("s"),
    ).first()
    return got["n"], got["s"]
