"""Bounded top-k reading of score-ordered lists, without random access.

``nra_topk`` is block-synchronous: each round reads the next ranks of every live query's lists,
merges them into the candidates, derives bounds, and drops candidates and whole queries that are
decided. ``nra_sequential`` reads entry by entry, one query in one group, with the depth that
single-entry reading needs and the order of accesses.
"""

from __future__ import annotations

import heapq
import math
import time
from itertools import groupby

import numpy as np
import pandas as pd
import pyarrow as pa
from pyspark.sql import DataFrame
from pyspark.sql import Window as W
from pyspark.sql import functions as F

from phraselens.config import DEFAULT_K
from phraselens.operators.index import cut_rank, list_stats
from phraselens.operators.iocost import CACHE_PAGES, LOOKAHEAD
from phraselens.operators.query import explode_queries, top_k
from phraselens.operators.slices import pack, unpack
from phraselens.operators.smj import read_lists
from phraselens.shared import BROADCAST_ROWS, Tables, broadcast_if_small

_NEVER = float("-inf")


def planned_reads(lists: DataFrame, queries: DataFrame, fraction: float) -> DataFrame:
    """(query_id, op, r, pos, feature, cut): the last rank each list may be read to; 0 if unknown."""
    wanted = explode_queries(queries).join(list_stats(lists.join(broadcast_if_small(explode_queries(queries).select("feature").distinct()), "feature", "left_semi")), "feature", "left")
    return wanted.select("query_id", "op", "r", "pos", "feature", F.when(F.col("len").isNull(), 0).otherwise(F.expr(cut_rank("len", fraction))).alias("cut"))


def nra_topk(lists: DataFrame, queries: DataFrame, k: int = DEFAULT_K, fraction: float = 1.0, batch: int = 200, tail: str = "closed", stop: str = "tie_aware", finalize: str = "lookup", growth: int = 2) -> tuple[DataFrame, DataFrame]:
    """Results (query_id, rank, phrase_id, score, lo, hi) and statistics (query_id, depth, available,
    rounds, peak_candidates, prunes).

    ``tail`` says what an ended partial list still promises: "closed" nothing (equal to merging
    the same partial lists), "open" its last value. ``stop`` "tie_aware" ends when no other
    candidate can come before the k-th in (score, ID) order; "loose" when none can score more.
    ``finalize`` "lookup" fetches the k results' true scores, "bounds" leaves lo as the score.
    Blocks grow by ``growth``; the answer does not depend on them. A round is two written tables
    (the block read and the candidates' bounds) and three small aggregates: the driver sees one row
    for each live query and list, and round. The scan gets the round's features and ranks.
    """
    spark = lists.sparkSession
    work = Tables(spark, "nra")
    held = planned_reads(lists, queries, fraction)
    if held.limit(BROADCAST_ROWS + 1).count() > BROADCAST_ROWS:
        raise ValueError("too many query features for one loop; split the queries")
    reads = [r.asDict() for r in held.collect()]
    plan = F.broadcast(spark.createDataFrame([tuple(r.values()) for r in reads], held.schema))
    parts: dict = {}
    for r in reads:
        parts.setdefault(r["query_id"], []).append(r)
    stats = {q: {"depth": 0, "available": sum(r["cut"] for r in mine), "rounds": 0, "peak": 0, "prunes": 0} for q, mine in parts.items()}
    live, admitting, done = set(stats), set(stats), None
    seen_last: dict = {}  # (query, list): last term and ID read
    state, low, width, turn = None, 0, batch, 0
    while live:
        turn += 1
        high = low + width
        open_ = [r for q in live for r in parts[q] if r["cut"] > low]
        names = sorted({r["feature"] for r in open_})
        head = lists.where(f"rank > {low} and rank <= {high}")
        if len(names) <= 1000:  # pushed to the scan with the ranks: row groups of other lists and ranks are skipped
            head = head.where(F.col("feature").isin(names))
        asked = F.broadcast(spark.createDataFrame([tuple(r.values()) for r in open_], held.schema))
        block = head.join(asked, "feature").where("rank <= cut")
        block = work.write(block.select("query_id", "phrase_id", "pos", "rank", F.expr("if(op = 'AND', ln(prob), prob)").alias("term")), f"block-{turn}")
        for r in block.groupBy("query_id", "pos").agg(F.count("*").alias("n"), F.min("term").alias("last"), F.max_by("phrase_id", "rank").alias("last_id")).collect():
            stats[r["query_id"]]["depth"] += r["n"]
            seen_last[r["query_id"], r["pos"]] = (r["last"], r["last_id"])
        frame = {}
        for q in live:
            floor = _NEVER if parts[q][0]["op"] == "AND" else 0.0
            tops, far = [], None
            for r in parts[q]:
                last, last_id = seen_last.get((q, r["pos"]), (None, None))
                over = r["cut"] <= high
                tops.append((r["pos"], floor if over and (tail == "closed" or r["cut"] == 0 or last is None) else last))
                far = max(x for x in (far, last_id, -1) if x is not None)
            frame[q] = (q, parts[q][0]["op"], parts[q][0]["r"], tops, _round(sum(t for _, t in tops)), all(r["cut"] <= high for r in parts[q]), far)
        seen = block.select("query_id", "phrase_id", F.expr("shiftleft(1L, pos)").alias("mask"), "term")
        if state is not None:
            fixed = [q for q in live if q not in admitting]
            if fixed:
                known = state.where(F.col("query_id").isin(fixed)).select("query_id", "phrase_id")
                seen = seen.where(~F.col("query_id").isin(fixed)).unionByName(seen.where(F.col("query_id").isin(fixed)).join(known, ["query_id", "phrase_id"], "left_semi"))
            seen = seen.unionByName(state.where(F.col("query_id").isin(list(live))).select("query_id", "phrase_id", "mask", "term"))
        merged = seen.groupBy("query_id", "phrase_id").agg(F.sum("mask").alias("mask"), F.sum("term").alias("term"))
        told = spark.createDataFrame([frame[q][:4] for q in sorted(live)], "query_id long, op string, r int, tops array<struct<pos:int,top:double>>")
        bound = merged.join(F.broadcast(told), "query_id")
        missing = F.expr("aggregate(filter(tops, t -> (shiftright(mask, t.pos) & 1) = 0), 0D, (a, t) -> a + t.top)")
        full = F.bit_count("mask") == F.col("r")
        bound = bound.withColumn("lo", F.when((F.col("op") == "AND") & ~full, F.lit(_NEVER)).otherwise(F.col("term"))).withColumn("hi", F.when(full, F.col("term")).otherwise(F.col("term") + missing))
        bound = bound.where("hi > double('-Infinity')").select("query_id", "phrase_id", "mask", "term", F.round("lo", 10).alias("lo"), F.round("hi", 10).alias("hi"))
        bound = work.write(bound, f"bounds-{turn}")
        by = W.partitionBy("query_id").orderBy(F.col("lo").desc(), "phrase_id")
        kth = {r["query_id"]: (r["lo"], r["phrase_id"]) for r in bound.where("lo > double('-Infinity')").withColumn("at", F.row_number().over(by)).where(f"at = {k}").select("query_id", "lo", "phrase_id").collect()}
        least = F.broadcast(spark.createDataFrame([(q, *x) for q, x in kth.items()], "query_id long, lo_k double, id_k long"))
        rival = "hi > lo_k or (hi = lo_k and phrase_id <= id_k)" if stop == "tie_aware" else "hi > lo_k"
        kept = bound.join(least, "query_id", "left").where(f"lo_k is null or {rival} or (lo >= lo_k and phrase_id <= id_k) or lo > lo_k")
        ahead = "hi > lo_k or hi = lo_k and phrase_id < id_k" if stop == "tie_aware" else "hi > lo_k"
        rivals = f"lo_k is not null and ({ahead}) and not (lo > lo_k or lo = lo_k and phrase_id <= id_k)"
        counts = {r["query_id"]: r for r in kept.groupBy("query_id").agg(F.count("*").alias("n"), F.count_if(F.expr(rivals)).alias("rivals")).collect()}
        finished = set()
        for q in live:
            s, c = stats[q], counts.get(q)
            _, _, _, _, unseen, over, far = frame[q]
            s["rounds"] = turn
            s["peak"] = max(s["peak"], c["n"] if c else 0)
            s["prunes"] += 1
            if over:  # nothing is left to read
                finished.add(q)
            elif c and q in kth:
                lo_k, id_k = kth[q]
                if unseen < lo_k or unseen == lo_k and (stop == "loose" or far >= id_k):
                    admitting.discard(q)
                    if c["rivals"] == 0:
                        finished.add(q)
        if finished:
            by = W.partitionBy("query_id").orderBy(F.col("hi" if tail == "open" else "lo").desc(), F.col("lo").desc(), "phrase_id")
            final = kept.where(F.col("query_id").isin(list(finished))).where("lo > double('-Infinity')" if tail == "closed" else "true").withColumn("at", F.row_number().over(by)).where(f"at <= {k}").select("query_id", "phrase_id", "lo", "hi")
            final = work.write(final, f"final-{turn}")
            done = final if done is None else done.unionByName(final)
            live -= finished
        state = kept
        if turn > 1:
            work.drop(f"block-{turn - 1}")
            work.drop(f"bounds-{turn - 1}")
        low, width = high, width * growth
    table = spark.createDataFrame([(q, s["depth"], s["available"], s["rounds"], s["peak"], s["prunes"]) for q, s in stats.items()], "query_id long, depth long, available long, rounds int, peak_candidates long, prunes long")
    if done is None:
        return spark.createDataFrame([], "query_id long, rank int, phrase_id long, score double, lo double, hi double"), table
    if finalize == "lookup":
        entries = read_lists(lists, queries).join(plan.select("query_id", "pos", "cut"), ["query_id", "pos"]).where("rank <= cut").join(F.broadcast(done.select("query_id", "phrase_id")), ["query_id", "phrase_id"], "left_semi")
        scores = entries.groupBy("query_id", "phrase_id").agg(F.sum(F.expr("if(op = 'AND', ln(prob), prob)")).alias("score"))
        done = done.join(scores, ["query_id", "phrase_id"])
    else:
        done = done.withColumn("score", F.col("lo"))
    return top_k(done, k).select("query_id", "rank", "phrase_id", "score", "lo", "hi"), table


#: Entries of each list that the first pass of ``nra_sequential`` reads, and how they grow for the queries that go on.
FIRST_HEAD, HEAD_GROWTH = 16_384, 4


def nra_sequential(lists: DataFrame, queries: DataFrame, k: int = DEFAULT_K, fractions: tuple[float, ...] = (1.0,), prune_every: int = 100, tail: str = "closed", log_accesses: bool = False, pages: int = 0) -> DataFrame:
    """One row per query and fraction: depth, available, compute_ms (of the reading alone, its lists
    in memory), peak_candidates, prunes, phrase_ids, and
    with log_accesses the list places in the order they were read (pos and rank of each entry).

    With ``pages`` entries to a page, only the first entry of each page is logged, where the pages
    that a query's lists are at fit in the disk model's cache: no other entry then costs anything.

    Only heads of the lists are read: a query that would go on beyond its heads comes again with
    longer ones. A group holds the heads of one query, once for all fractions. Where a read stays
    inside the shorter lists of another fraction it is the same read, and is not done again.
    """
    spark, work = lists.sparkSession, Tables(lists.sparkSession, "sequential")
    wanted = explode_queries(queries)
    used = lists.join(broadcast_if_small(wanted.select("feature").distinct()), "feature", "left_semi")
    cuts = used.select("feature", "rank").join(broadcast_if_small(list_stats(used)), "feature")
    counts = cuts.groupBy("feature").agg(F.array(*(F.count_if(F.expr(f"rank <= {cut_rank('len', f)}")) for f in fractions)).alias("held"))
    grid = wanted.join(broadcast_if_small(counts), "feature")
    if grid.limit(BROADCAST_ROWS + 1).count() > BROADCAST_ROWS:
        raise ValueError("too many query features for one loop; split the queries")
    plan: dict = {}  # queries that read the same lists: their IDs and operators, and how much of each list a fraction has
    for q, mine in groupby(sorted((r.asDict() for r in grid.collect()), key=lambda r: (r["query_id"], r["pos"])), key=lambda r: r["query_id"]):
        mine = list(mine)
        group = plan.setdefault((mine[0]["r"], *((r["pos"], r["feature"]) for r in mine)), {"queries": [], "held": {r["pos"]: r["held"] for r in mine}})
        group["queries"].append((q, mine[0]["op"]))
    groups = list(plan.items())
    schema = "query_id long, fraction double, op string, available long, compute_ms double, depth long, peak_candidates long, prunes long, phrase_ids array<long>, accesses array<struct<pos:int,rank:int>>"
    names = [c.split()[0] for c in schema.split(", ")]

    def one(q: int, op: str, r: int, lists: dict, held: dict) -> list[dict] | None:
        """A query's rows; None if it would go on beyond the heads."""
        out, reads = [], []
        for at in sorted(range(len(fractions)), key=lambda i: -fractions[i]):
            length = {p: held[p][at] for p in held}
            same = next((x for x in reads if all(n < min(length[p], x["length"][p]) for p, n in x["places"].items())), None)
            if same is None:
                part = {p: (ids[: length[p]], terms[: length[p]]) for p, (ids, terms) in lists.items() if length[p]}
                if not part:
                    continue
                began = time.perf_counter()
                same = _read_arrays(part, op, r, k, prune_every, tail, {p: length[p] <= len(lists[p][0]) for p in part})
                if same is None:
                    return None
                same |= {"compute_ms": 1000 * (time.perf_counter() - began), "length": length}
                reads.append(same)
            seen = _accesses(same["places"], pages if pages and r * (1 + LOOKAHEAD) <= CACHE_PAGES else 1) if log_accesses or pages else []
            out.append({"query_id": q, "fraction": fractions[at], "op": op, "available": sum(length.values()), **{c: same[c] for c in ("compute_ms", "depth", "peak_candidates", "prunes", "phrase_ids")}, "accesses": seen})
        return out

    done, live, head, turn = None, {q for g in plan.values() for q, _ in g["queries"]}, FIRST_HEAD, 0
    while live or done is None:
        left = {n: (key[0], [x for x in g["queries"] if x[0] in live], g["held"]) for n, (key, g) in enumerate(groups) if any(q in live for q, _ in g["queries"])}

        def run(key: tuple, rows: pd.DataFrame) -> pd.DataFrame:  # noqa: B023
            r, mine, held = left[key[0]]
            found = {}
            for p, data in rows.groupby("pos")["data"]:
                rank, ids, prob = (np.concatenate([unpack(d[c], t) for d in data]) for c, t in enumerate((np.int32, np.int64, np.float64)))
                order = np.argsort(rank)
                found[int(p)] = ids[order], prob[order]
            out: list = []
            for q, op in mine:
                made = {p: (ids, np.log(prob) if op == "AND" else prob) for p, (ids, prob) in found.items()}
                out += (one(q, op, r, made, held) if len(made) == len(held) else None) or []  # a list may lack its first ranks
            return pd.DataFrame(out, columns=names)

        asked = spark.createDataFrame([(n, p, f) for n, (key, _) in enumerate(groups) if n in left for p, f in key[1:]], "g int, pos int, feature string")
        heads = lists.select("feature", "rank", "phrase_id", "prob").where(f"rank <= {head}").join(F.broadcast(asked.select("feature").distinct()), "feature", "left_semi")
        entries = heads.mapInArrow(_packed_runs, "feature string, data array<binary>").join(F.broadcast(asked), "feature").drop("feature")
        found = work.write(entries.groupBy("g").applyInPandas(run, schema), f"read-{turn}")
        done = found if done is None else done.unionByName(found)
        live -= {r[0] for r in found.select("query_id").distinct().collect()}
        head, turn = head * HEAD_GROWTH, turn + 1
    return done


def _packed_runs(batches):
    """List entries as packed runs of one feature, so that a list read by several queries is sent small."""
    for batch in batches:
        if not batch.num_rows:
            continue
        coded = batch.column(0).dictionary_encode()
        number, columns = coded.indices.to_numpy(), [c.to_numpy() for c in batch.columns[1:]]
        cuts = [0, *(np.flatnonzero(number[1:] != number[:-1]) + 1).tolist(), len(number)]
        names = [coded.dictionary[int(number[a])].as_py() for a in cuts[:-1]]
        data = [[pack(c[a:b].astype(t)) for c, t in zip(columns, (np.int32, np.int64, np.float64))] for a, b in zip(cuts[:-1], cuts[1:])]
        yield pa.RecordBatch.from_arrays([pa.array(names), pa.array(data, pa.list_(pa.binary()))], names=["feature", "data"])


def _accesses(places: dict[int, int], step: int = 1) -> list[dict]:
    """List places in the order of round-robin reading, up to where each list was read, or every ``step``-th."""
    ranks = [np.arange(1, n + 1, step) for n in places.values()]
    rank, pos = np.concatenate(ranks), np.repeat(np.array(list(places), np.int64), [len(x) for x in ranks])
    order = np.lexsort((pos, rank))
    return [{"pos": p, "rank": t} for p, t in zip(pos[order].tolist(), rank[order].tolist())]


def _round(x: float) -> float:
    return round(x, 10) if math.isfinite(x) else x


def _read(lists: dict[int, list[tuple[int, float]]], op: str, r: int, k: int, prune_every: int, tail: str, log: bool) -> dict:
    """Round-robin reading of one query's lists with bounds, until the best k are settled."""
    floor = _NEVER if op == "AND" else 0.0
    tops = {p: (0.0 if op == "AND" else 1.0) for p in range(r)}
    for p in range(r):
        if p not in lists:
            tops[p] = floor
    terms: dict[int, dict[int, float]] = {}
    depth = peak = prunes = 0
    accesses: list[dict] = []
    admit = True
    place = {p: 0 for p in lists}
    last_id: dict[int, int] = {}
    best: list = []

    def bounds(seen: dict[int, float]) -> tuple[float, float]:
        have = sum(seen.values())
        hi = have + sum(t for p, t in tops.items() if p not in seen)
        return (have if op == "OR" or len(seen) == r else _NEVER), hi

    def settled() -> bool:
        nonlocal admit, prunes, best, terms
        prunes += 1
        made = {i: bounds(s) for i, s in terms.items()}
        best = heapq.nsmallest(k, ((-round(lo, 10), i) for i, (lo, _) in made.items() if lo > _NEVER))
        if len(best) < k:
            return False
        lo_k, id_k = -best[-1][0], best[-1][1]
        top = {i for _, i in best}
        unseen = _round(sum(tops.values()))
        far = max(last_id.values(), default=0)
        safe = unseen < lo_k or unseen == lo_k and far >= id_k
        if safe:
            admit = False
        alive = {i for i, (_, hi) in made.items() if i in top or _round(hi) > lo_k or _round(hi) == lo_k and i < id_k}
        terms = {i: s for i, s in terms.items() if i in alive}
        return safe and alive == top

    open_ = [p for p in sorted(lists) if lists[p]]
    over = False
    while open_ and not over:
        for p in list(open_):
            i, term = lists[p][place[p]]
            place[p] += 1
            depth += 1
            if log:
                accesses.append({"pos": p, "rank": place[p]})
            tops[p], last_id[p] = term, i
            if i in terms:
                terms[i][p] = term
            elif admit:
                terms[i] = {p: term}
            if place[p] == len(lists[p]):
                open_.remove(p)
                if tail == "closed":
                    tops[p] = floor
            peak = max(peak, len(terms))
            if depth % prune_every == 0 and settled():
                over = True
                break
    if not over:
        settled()
        if len(best) < k:
            best = heapq.nsmallest(k, ((-round(lo, 10), i) for i, (lo, _) in ((i, bounds(s)) for i, s in terms.items()) if lo > _NEVER))
    return {"depth": depth, "peak_candidates": peak, "prunes": prunes, "phrase_ids": [i for _, i in best], "accesses": accesses}


def _read_arrays(lists: dict[int, tuple], op: str, r: int, k: int, prune_every: int, tail: str, whole: dict[int, bool]) -> dict | None:
    """``_read`` on arrays of (IDs, terms), bounds kept for all candidates at once. Lists that are not
    ``whole`` are heads; None if the read would go on beyond one. ``places`` says how far each was read."""
    floor = _NEVER if op == "AND" else 0.0
    tops = np.full(r, floor)
    for p in lists:
        tops[p] = 0.0 if op == "AND" else 1.0
    every, full = np.unique(np.concatenate([ids for ids, _ in lists.values()])) if lists else np.zeros(0, np.int64), (1 << r) - 1
    order = sorted(lists)
    length = np.array([len(lists[p][0]) for p in order], np.int64)
    local = {p: np.searchsorted(every, lists[p][0]) for p in order}
    mask, have, alive = np.zeros(len(every), np.int64), np.zeros(len(every)), np.zeros(len(every), bool)
    found = np.zeros(0, np.int64)  # candidates, by place in ``every``
    bits = np.arange(full + 1)[:, None] >> np.arange(r)[None, :] & 1 == 0
    last_id: dict[int, int] = {}
    depth = peak = prunes = complete = 0
    admit, best, fresh, last = True, np.zeros(0, np.int64), np.zeros(0, np.int64), None

    def drop(gone: np.ndarray) -> None:
        nonlocal found, complete
        if len(gone):
            complete -= int((mask[gone] == full).sum())
            mask[gone], have[gone], alive[gone] = 0, 0.0, False
            found = found[alive[found]]

    def settled() -> bool:
        nonlocal admit, prunes, best, last
        prunes += 1
        able = len(found) if op == "OR" else complete
        if able < k:
            best, last = np.zeros(0, np.int64), None
            return False
        rest = np.where(bits, tops[None, :], 0.0).sum(axis=1)
        if last is not None and np.array_equal(rest, last[0]):  # bounds of the others stand; none of those read now comes before the k-th
            _, least, at_k, held_best = last
            x = fresh[alive[fresh]]
            m, h = mask[x], have[x]
            low, high = np.round(h, 10), np.round(h + rest[m], 10)
            if op == "AND":
                low[m != full] = _NEVER
            if not ((low > least) | (low == least) & (x < at_k)).any() and not np.isin(held_best, x).any():
                unseen = np.round(rest[0], 10)
                safe = bool(unseen < least or unseen == least and max(last_id.values(), default=0) >= every[at_k])
                if safe:
                    admit = False
                best = held_best
                drop(x[~((high > least) | (high == least) & (x < at_k))])
                return safe and len(found) == k
        m, h = mask[found], have[found]
        high = np.round(h + rest[m], 10)
        low = np.round(h, 10)
        if op == "AND":
            low[m != full] = _NEVER
        least = np.partition(low, len(low) - k)[len(low) - k]
        near = np.flatnonzero(low >= least)
        near = near[np.lexsort((found[near], -low[near]))][:k]
        best = found[near]
        id_k = every[best[-1]]
        unseen = np.round(rest[0], 10)
        safe = bool(unseen < least or unseen == least and max(last_id.values(), default=0) >= id_k)
        if safe:
            admit = False
        stays = (high > least) | (high == least) & (found < best[-1])
        stays[near] = True
        drop(found[~stays])
        last = rest, least, best[-1], best
        return safe and len(found) == k

    # entries in the order they are read: round by round, list by list
    start, width = 0, 4096
    over, stuck = False, False
    longest = int(length.max()) if len(length) else 0
    pending = [np.zeros(0, np.int64), np.zeros(0, np.int64), np.zeros(0, np.int64)]
    limit = min((int(n) for n, p in zip(length, order) if not whole[p]), default=None)
    while start < longest and not over and not stuck:
        stop = min(start + width, longest)
        width *= 2
        rounds = [np.arange(start, min(stop, n)) for n in length]
        t, at = np.concatenate(rounds), np.repeat(np.arange(len(order)), [len(x) for x in rounds])
        by = np.argsort(t, kind="stable")
        t, at = np.concatenate([pending[0], t[by]]), np.concatenate([pending[1], at[by]])
        loc, term = np.zeros(len(t), np.int64), np.zeros(len(t))
        for i, p in enumerate(order):
            mine = at == i
            loc[mine], term[mine] = local[p][t[mine]], lists[p][1][t[mine]]
        pos = np.array(order, np.int64)[at] if len(order) else at
        ends = len(t) if stop == longest else len(t) - len(t) % prune_every
        for a in range(0, ends, prune_every):
            b = min(a + prune_every, ends)
            x, p, y = loc[a:b], pos[a:b], term[a:b]
            if limit is not None and t[b - 1] + 1 >= limit:  # a head ends here, its list does not
                stuck = True
                break
            depth += b - a
            if admit:
                new = np.unique(x[~alive[x]])
                if len(new):
                    alive[new] = True
                    found = np.concatenate([found, new])
                held_x, held_p, held_y = x, p, y
            else:
                keep = alive[x]
                held_x, held_p, held_y = x[keep], p[keep], y[keep]
            np.add.at(have, held_x, held_y)
            touched = fresh = np.unique(held_x)
            before = int((mask[touched] == full).sum())
            np.bitwise_or.at(mask, held_x, np.int64(1) << held_p)
            complete += int((mask[touched] == full).sum()) - before
            for i, q in enumerate(order):
                mine = np.flatnonzero(p == q)
                if len(mine):
                    tops[q], last_id[q] = y[mine[-1]], int(every[x[mine[-1]]])
                    if tail == "closed" and t[a + mine[-1]] + 1 == length[i]:
                        tops[q] = floor
            peak = max(peak, len(found))
            if (b - a) == prune_every and settled():
                over = True
                break
        pending = [t[ends:], at[ends:]]
        start = stop
    if stuck:
        return None
    if not over:
        settled()
        if len(best) < k:
            low = np.round(have[found], 10)
            able = np.flatnonzero(mask[found] == full) if op == "AND" else np.arange(len(found))
            best = found[able[np.lexsort((found[able], -low[able]))]][:k]
    places = {p: 0 for p in order}
    left = depth
    if order:  # rounds that were whole, and the lists of the last one
        sizes = np.sort(length)
        rounds, low_t = 0, 0
        while left:
            open_ = int((length > low_t).sum())
            next_t = int(min(n for n in sizes if n > low_t))
            whole_rounds = min(left // open_, next_t - low_t)
            low_t += whole_rounds
            left -= whole_rounds * open_
            if whole_rounds == 0:
                break
        for i, p in enumerate(order):
            places[p] = min(int(length[i]), low_t)
        for i, p in enumerate(order):
            if left and length[i] > low_t:
                places[p] += 1
                left -= 1
    return {"depth": depth, "peak_candidates": peak, "prunes": prunes, "phrase_ids": [int(every[i]) for i in best], "places": places}
