"""Headline timings on one machine: builds the index over documents and answers the second
published workload by merging, by bounded reading and exactly. Prints one JSON line."""

from __future__ import annotations

import json
import os
import time

from pyspark.sql import functions as F

from phraselens.config import MiningConfig
from phraselens.operators import baselines as B
from phraselens.operators import index as I
from phraselens.operators import smj as S
from phraselens.operators.nra import nra_topk
from phraselens.operators.timing import exact_sequential, nra_heads, smj_sequential
from phraselens.plans import corpora as C
from phraselens.plans.phrase_queries import lists_of
from phraselens.plans.workload import extended_queries
from phraselens.shared import session


def main() -> None:
    sf_dir = os.environ.get("BENCH_SF_DIR", "/root/testdata/sf0.1")
    cpus = os.environ.get("BENCH_CPUS", "8")
    spark = session(f"local[{cpus}]", int(cpus) if cpus.isdigit() else 8, os.environ.get("BENCH_MEMORY", "16g"))
    spark.sparkContext.setLogLevel("ERROR")
    took: dict[str, float] = {}

    def timed(name, work):
        began = time.perf_counter()
        out = work()
        took[name] = round(time.perf_counter() - began, 3)
        return out

    cfg = MiningConfig(min_df=10)
    index = timed("build_index", lambda: C.documents_index(spark, sf_dir, cfg))
    queries = timed("choose_queries", lambda: index.tables.write(extended_queries(index.phrases, index.features), "workload"))
    lists = timed("build_lists", lambda: lists_of(index, queries, "workload"))
    arrays = index.tables.write(B.forward_arrays(index.forward), "arrays")
    count = queries.count() // 2
    by_op = {op: queries.where(f"op = '{op}'").persist() for op in ("AND", "OR")}
    for op, mine in by_op.items():
        mine.count()
        for percent in (10, 20, 50, 100):
            built = index.tables.write(I.id_lists(lists, percent / 100).at(percent / 100), f"id-{percent}") if op == "AND" else index.tables.read(f"id-{percent}")
            timed(f"smj_{op.lower()}_{percent}", lambda b=built, q=mine: S.smj_topk(b, q).collect())
        for percent in (20, 50):
            timed(f"nra_{op.lower()}_{percent}", lambda q=mine, f=percent / 100: nra_heads(lists, q, fractions=(f,)).collect())
            if percent == 20:
                timed(f"nra_blocks_{op.lower()}_{percent}", lambda q=mine, f=percent / 100: nra_topk(lists, q, fraction=f, batch=2000, growth=4)[0].collect())
        timed(f"exact_{op.lower()}", lambda q=mine: B.baseline_forward(arrays, index.features, index.phrases, q).collect())
    one = by_op["AND"].limit(1).persist()
    one.count()
    timed("smj_one_query_20", lambda: S.smj_topk(index.tables.read("id-20"), one).collect())
    # one query at a time with its lists in memory, as the published times are: milliseconds of computing alone
    alone = {}
    for op, mine in by_op.items():
        for name, made in (("smj", smj_sequential(lists, mine, fractions=(0.1, 0.2, 0.5, 1.0))), ("nra", nra_heads(lists, mine, fractions=(0.1, 0.2, 0.5, 1.0))), ("exact", exact_sequential(index.forward, index.features, index.phrases, mine).withColumn("fraction", F.lit(1.0)))):
            for r in timed(f"alone_{name}_{op.lower()}", lambda m=made: m.groupBy("fraction").agg(F.avg("compute_ms").alias("ms")).collect()):
                alone[f"{name}_{op.lower()}" + ("" if name == "exact" else f"_{r['fraction'] * 100:.0f}")] = round(r["ms"], 3)
    print(json.dumps({
        "metric": "phrase_mining_total", "value": round(sum(v for k, v in took.items() if not k.startswith(("alone_", "nra_blocks_"))), 3), "unit": "sec", "queries": took, "sf": sf_dir.rsplit("sf", 1)[-1],
        "queries_in_batch": count, "in_memory_ms_per_query": dict(sorted(alone.items())), "ms_per_query": {k: round(1000 * v / max(1, count), 1) for k, v in took.items() if k.startswith(("smj_and", "smj_or", "nra_", "exact_"))},
    }))


if __name__ == "__main__":
    main()
