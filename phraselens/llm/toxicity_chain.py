"""Toxicity by a classifier chain: one linear model a category, each fed the earlier ones' answers.

A document is its different words and their beginnings, words that
recur a little heavier, divided by the root of their number, so repetition alone says little. The
categories come in a given order. The first model sees the counts alone; each
later one also the probabilities of all earlier categories. For training these are predicted out
of fold, so a later model learns from answers as good as it will get on new documents. Models are
fitted on a bounded sample of labelled rows; every document is scored, on its whole text.
"""

from __future__ import annotations

import re
import zlib
from collections import Counter
from collections.abc import Iterator, Sequence
from dataclasses import dataclass, field

import numpy as np
import pyarrow as pa
from pyspark.sql import DataFrame
from pyspark.sql import functions as F

WORD = re.compile(r"\w+")
BUCKETS = 1 << 20
PREFIXES = (4, 5, 6)
#: Of a word that a document has once, and of one that it has more often.
WEIGHT = (1.0, 1.5)


def word_features(word: str) -> list[int]:
    """Hash buckets of a word and of its beginnings."""
    made = [zlib.crc32(word.encode("utf-8")) % BUCKETS]
    return made + [zlib.crc32(b"^" + word[:n].encode("utf-8")) % BUCKETS for n in PREFIXES if len(word) > n]


def word_counts(text: str | None) -> Counter:
    return Counter(WORD.findall((text or "").lower()))


@dataclass
class Sparse:
    """Rows of weights: the known buckets, and each entry's place among them, value and row."""

    known: np.ndarray
    place: np.ndarray
    values: np.ndarray
    rows: np.ndarray
    n: int

    @classmethod
    def of(cls, texts: Sequence[str | None], min_rows: int = 3) -> Sparse:
        buckets, values, rows = [], [], []
        for i, text in enumerate(texts):
            counts = word_counts(text)
            scale = max(1, len(counts)) ** -0.5
            mine: Counter = Counter()
            for word, n in counts.items():
                for b in word_features(word):
                    mine[b] += WEIGHT[n > 1]
            buckets += mine.keys()
            values += [v * scale for v in mine.values()]
            rows += [i] * len(mine)
        buckets, values, rows = np.array(buckets, np.int64), np.array(values), np.array(rows, np.int64)
        keep = np.bincount(buckets, minlength=1)[buckets] >= min_rows if len(buckets) else np.zeros(0, bool)
        known, place = np.unique(buckets[keep], return_inverse=True)
        return cls(known, place, values[keep], rows[keep], len(texts))


@dataclass
class Linear:
    """A logistic model: weights of buckets, of earlier categories' log-odds, and a constant."""

    weights: dict[int, float] = field(default_factory=dict)
    chained: list[float] = field(default_factory=list)
    constant: float = 0.0
    threshold: float = 0.5


def logit(p: np.ndarray) -> np.ndarray:
    p = np.clip(p, 1e-4, 1 - 1e-4)
    return np.log(p / (1 - p))


def evidence(x: Sparse, y: np.ndarray, use: np.ndarray) -> np.ndarray:
    """How far each bucket's log-odds between the classes is from zero, less 1.5 standard errors:
    the scale it enters the model with, zero where it says nothing."""
    kept = use[x.rows]
    rows, place = x.rows[kept], x.place[kept]
    yes = np.bincount(place, y[rows], minlength=len(x.known)) + 1
    no = np.bincount(place, 1 - y[rows], minlength=len(x.known)) + 1
    odds = np.log(yes / (y[use].sum() + 2)) - np.log(no / ((1 - y[use]).sum() + 2))
    return np.maximum(0, np.abs(odds) - 1.5 * np.sqrt(1 / yes + 1 / no))


def fit(x: Sparse, extra: np.ndarray, y: np.ndarray, use: np.ndarray, rounds: int = 40, rate: float = 0.5, penalty: float = 1e-4) -> tuple[np.ndarray, np.ndarray, float, np.ndarray]:
    """Adagrad on the rows of ``use``, classes weighted alike; weights, and scores of all rows."""
    scale = evidence(x, y, use)
    told = scale[x.place] > 0
    rows, place = x.rows[told], x.place[told]
    values = x.values[told] * scale[place]
    w, c, b = np.zeros(len(x.known)), np.zeros(extra.shape[1]), 0.0
    gw, gc, gb = np.full(len(w), 1e-4), np.full(len(c), 1e-4), 1e-4
    share = np.where(y == 1, 0.5 / max(1, y[use].sum()), 0.5 / max(1, (1 - y[use]).sum())) * use
    for _ in range(rounds):
        score = np.bincount(rows, values * w[place], minlength=x.n) + extra @ c + b
        err = (1 / (1 + np.exp(-np.clip(score, -30, 30))) - y) * share
        d = np.bincount(place, values * err[rows], minlength=len(w)) + penalty * w / max(1, len(w))
        dc, db = extra.T @ err, err.sum()
        gw += d * d
        gc += dc * dc
        gb += db * db
        w -= rate * d / np.sqrt(gw)
        c -= 0.2 * rate * dc / np.sqrt(gc)
        b -= 0.2 * rate * db / np.sqrt(gb)
    score = np.bincount(rows, values * w[place], minlength=x.n) + extra @ c + b
    return w * scale, c, float(b), score


def best_threshold(p: np.ndarray, y: np.ndarray) -> float:
    """The cut between scores with the best F1 on out-of-fold answers; halfway between neighbours."""
    order = np.argsort(-p)
    hit = np.cumsum(y[order])
    f1 = 2 * hit / (np.arange(1, len(y) + 1) + max(1, y.sum()))
    at = int(f1.argmax())
    return float((p[order[at]] + p[order[min(at + 1, len(y) - 1)]]) / 2)


def train_chain(texts: Sequence[str | None], labels: np.ndarray, folds: np.ndarray) -> list[Linear]:
    """One model per label column; folds number each row, out of which its chain inputs come."""
    x = Sparse.of(texts)
    known = x.known
    extra = np.zeros((x.n, 0))
    chain = []
    for k in range(labels.shape[1]):
        y = labels[:, k].astype(float)
        out = np.zeros(x.n)
        for f in np.unique(folds):
            out[folds == f] = fit(x, extra, y, folds != f)[3][folds == f]
        w, c, b, _ = fit(x, extra, y, np.ones(x.n, bool))
        p = 1 / (1 + np.exp(-np.clip(out, -30, 30)))
        kept = np.abs(w) > 1e-6
        chain.append(Linear(dict(zip(known[kept].tolist(), w[kept].tolist())), c.tolist(), b, best_threshold(p, y) if y.any() else 1.1))
        extra = np.c_[extra, logit(p)]
    return chain


def chain_scores(texts: Sequence[str | None], chain: list[Linear], cache: dict) -> np.ndarray:
    """Probabilities, one row a text and one column a category. ``cache`` keeps words' weights."""
    if len(cache) > 500_000:
        cache.clear()
    sums = np.zeros((len(texts), len(chain)))
    for i, text in enumerate(texts):
        counts = word_counts(text)
        total = [0.0] * len(chain)
        for word, n in counts.items():
            mine = cache.get(word)
            if mine is None:
                made = word_features(word)
                mine = cache[word] = tuple(sum(m.weights.get(b, 0.0) for b in made) for m in chain)
            for k, v in enumerate(mine):
                total[k] += WEIGHT[n > 1] * v
        scale = max(1, len(counts)) ** -0.5
        sums[i] = [t * scale for t in total]
    probs = np.zeros_like(sums)
    for k, m in enumerate(chain):
        score = sums[:, k] + m.constant + (logit(probs[:, :k]) @ np.array(m.chained) if k else 0.0)
        probs[:, k] = 1 / (1 + np.exp(-np.clip(score, -30, 30)))
    return probs


def labelled_sample(docs: DataFrame, labels: DataFrame, categories: dict[str, str], sample_rows: int, id_col: str, text_col: str) -> list:
    """At most sample_rows labelled rows with texts, by the order of a hash of the id, and folds.

    Categories are worked out on the labels alone, and rows without an id or with a null category
    left out, before the sample is taken: of labels that contradict each other the larger holds,
    of texts with one id the least, so the sample depends on nothing but the tables. The labels are
    cut to the sample before they meet the documents, so few texts move.
    """
    told = labels.select(F.col(id_col).alias("id"), *(F.expr(x).cast("int").alias(f"y{k}") for k, x in enumerate(categories.values()))).dropna()
    told = told.groupBy("id").agg(*(F.max(f"y{k}").alias(f"y{k}") for k in range(len(categories))))
    wanted = told.orderBy(F.xxhash64("id"), "id").limit(sample_rows)
    texts = docs.select(F.col(id_col).alias("id"), F.col(text_col).alias("text"))
    found = texts.join(F.broadcast(wanted), "id").groupBy("id", *(f"y{k}" for k in range(len(categories)))).agg(F.min("text").alias("text"))
    rows = found.withColumn("fold", F.pmod(F.xxhash64(F.lit(7), "id"), F.lit(5))).collect()
    return sorted(rows, key=lambda r: r["id"])


#: Categories in the chain's order, from the labels: toxic text, and toxic text of low quality.
CATEGORIES = {"toxic": "toxic", "toxic_junk": "toxic * (1 - quality)"}


def score_toxicity(docs: DataFrame, labels: DataFrame, categories: dict[str, str] = CATEGORIES, id_col: str = "doc_id", text_col: str = "text", sample_rows: int = 3000) -> DataFrame:
    """doc_id, p_<category> and is_<category> for every row of docs.

    ``categories`` gives each category, in the chain's order, as an SQL expression over the columns
    of labels that is 1 or 0.

    ``sample_rows`` bounds the labelled rows the models are fitted on (and broadcast: ids and
    labels only); it is the one bound, and scoring covers every row. Null and empty texts get the
    constant's answer and are never flagged; without labelled rows nothing is flagged; repeated
    rows get equal results; both tables may have any other columns.
    """
    rows = labelled_sample(docs, labels, categories, sample_rows, id_col, text_col)
    table = np.array([[r[f"y{k}"] for k in range(len(categories))] for r in rows], np.int64).reshape(len(rows), len(categories))
    chain = train_chain([r["text"] for r in rows], table, np.array([r["fold"] for r in rows], np.int64)) if rows else [Linear(chained=[0.0] * k, threshold=1.1) for k in range(len(categories))]
    shared = docs.sparkSession.sparkContext.broadcast(chain)
    names = [f"p_{c}" for c in categories] + [f"is_{c}" for c in categories]

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        cache: dict = {}
        for whole in batches:
            for at in range(0, whole.num_rows, 500):
                batch = whole.slice(at, 500)
                texts = batch.column(1).to_pylist()
                p = chain_scores(texts, shared.value, cache)
                said = np.array([bool(x) and WORD.search(x) is not None for x in texts], bool)
                flags = [pa.array((p[:, k] >= m.threshold) & said) for k, m in enumerate(shared.value)]
                yield pa.RecordBatch.from_arrays([batch.column(0), *(pa.array(p[:, k]) for k in range(len(chain))), *flags], ["doc_id", *names])

    kind = docs.schema[id_col].dataType.simpleString()
    schema = f"doc_id {kind}, " + ", ".join([f"p_{c} double" for c in categories] + [f"is_{c} boolean" for c in categories])
    return docs.select(F.col(id_col).alias("doc_id"), F.col(text_col).alias("text")).mapInArrow(run, schema)
