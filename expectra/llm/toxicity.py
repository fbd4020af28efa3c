"""Toxicity by votes of the nearest labelled examples under exact TF-IDF cosine.

Terms are all lower-cased words of the examples, weighted by damped frequency, inverse document frequency and the
term's tie to the label, of either sign, against its chance error (plain TF-IDF hides the few words that decide). The
examples' vectors lie in an inverted index cut into blocks; each block keeps every term's largest weight, which bounds
the cosine of its members. A query visits the blocks with the largest bounds and then all others whose bound can beat its
k-th best, so the neighbours are exact. Their votes are weighted by cosine and by the class's count over all
training labels against its count in the sample; with the prior as a constant vote they are the score.

Fit: at most ``per_class`` examples of each label, smallest id hashes first (a documented bound); of rows that repeat an id, the smallest text.
Defined cases: null, empty and texts without a known term get the prior; repeated rows repeat; no examples: score 0.
"""

from __future__ import annotations

from collections import Counter
from hashlib import blake2b

import numpy as np
import pyarrow as pa
from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from . import common
from .decontam import words_of

BLOCK = 256
#: Weight of a term without tie to the label, and the power of the tie in standard errors.
FLOOR, POWER = 0.1, 3
#: Nearest examples that are named as evidence.
EVIDENCE = 3


class Weights:
    """The examples' vectors as postings in order of block, term and row."""

    def __init__(self, vectors: list[tuple[np.ndarray, np.ndarray]], terms: int):
        self.shape = (len(vectors), max(terms, 1))
        rows = np.repeat(np.arange(len(vectors)), [len(t) for t, _ in vectors]) if vectors else np.zeros(0, int)
        cols = np.concatenate([t for t, _ in vectors]) if vectors else np.zeros(0, np.int64)
        values = np.concatenate([w for _, w in vectors]) if vectors else np.zeros(0)
        self.blocks = -(-len(vectors) // BLOCK)
        keys = rows // BLOCK * self.shape[1] + cols
        order = np.lexsort((rows, keys))
        self.rows, self.values, keys = rows[order].astype(np.int32), values[order], keys[order]
        cells = self.blocks * self.shape[1]
        self.start = np.searchsorted(keys, np.arange(cells + 1)).astype(np.int32)
        self.values = self.values.astype(np.float32)
        largest = np.zeros(cells, np.float32)
        np.maximum.at(largest, keys, self.values)
        self.largest = largest.reshape(self.blocks, self.shape[1])

    def postings(self, blocks, terms):
        """(rows, columns as places in ``terms``, values)."""
        at = (np.asarray(blocks)[:, None] * self.shape[1] + np.asarray(terms)).ravel()
        first, size = self.start[at].astype(np.int64), self.start[at + 1] - self.start[at]
        ends = np.cumsum(size)
        where = np.repeat(first - ends + size, size) + np.arange(ends[-1] if len(ends) else 0)
        return self.rows[where], np.repeat(np.tile(np.arange(len(terms)), len(blocks)), size), self.values[where]

    def __getitem__(self, key):
        rows, terms = key
        out = np.zeros((self.shape[0], len(terms)))
        r, c, v = self.postings(np.arange(self.blocks), terms)
        out[r, c] = v
        return out[rows]


class Neighbours:
    def __init__(self, rows: list[tuple], k: int = 15, prior_weight: float = 0.5, totals: dict[int, int] | None = None):
        """``rows``: (text, label[, id]); ``totals``: training labels of each class, of which ``rows`` are a sample."""
        self.k, self.prior_weight = k, prior_weight
        rows = sorted((*r, -1)[:3] for r in rows)
        bags = [(Counter(words_of(raw)), y) for raw, y, _ in rows]
        n = [sum(1 for _, y in bags if y == c) for c in (0, 1)]
        totals = totals or dict(enumerate(n))
        every = sum(totals.values())
        self.rest = totals.get(1, 0) / (every + 1) if bags else 0.0
        share = np.array([totals.get(c, 0) / every * len(bags) / n[c] if n[c] else 0.0 for c in (0, 1)])
        df: list[Counter] = [Counter(), Counter()]
        for bag, y in bags:
            df[y].update(bag.keys())
        terms = sorted(df[0].keys() | df[1].keys())
        self.at = {t: i for i, t in enumerate(terms)}
        b, a = (np.array([d[t] for t in terms], float) for d in df)
        odds = np.log((a + 0.5) / (n[1] + 1)) - np.log((b + 0.5) / (n[0] + 1))
        tie = np.abs(odds) / np.sqrt(1 / (a + 0.5) + 1 / (b + 0.5))  # in standard errors
        self.idf = (np.log((1 + len(bags)) / (1 + a + b)) + 1) * (FLOOR + tie**POWER)
        some = [(self.vector(bag), y, r[2]) for (bag, y), r in zip(bags, rows)]
        some = [x for x in some if len(x[0][0])]
        some.sort(key=lambda x: int(x[0][0][np.lexsort((x[0][0], x[0][1]))[-1]]))  # examples with the same weightiest term share blocks
        self.weights = Weights([x[0] for x in some], len(terms))
        self.labels = np.array([y for _, y, _ in some], float)
        self.ids = np.array([i for _, _, i in some], np.int64)
        self.votes = share[self.labels.astype(int)]
        self.memo: dict = {}

    def vector(self, bag) -> tuple[np.ndarray, np.ndarray]:
        """(terms, weights) of length one, of the words that the examples know."""
        known = [(self.at[t], c) for t, c in bag.items() if t in self.at]
        if not known:
            return np.zeros(0, np.int64), np.zeros(0)
        terms, counts = np.array(known, np.int64).T
        w = (1 + np.log(counts)) * self.idf[terms]
        norm = np.linalg.norm(w)
        return (terms, w / norm) if norm else (terms[:0], w[:0])

    def nearest(self, v: tuple[np.ndarray, np.ndarray]) -> tuple[np.ndarray, np.ndarray]:
        """(rows, cosines) of the k nearest examples, exact."""
        terms, q = v
        bound = self.weights.largest[:, terms] @ q
        order = np.argsort(-bound, kind="stable")
        ids, sims = np.zeros(0, int), np.zeros(0)
        for blocks in (order[:2], order[2:]):
            if len(sims) == self.k:
                blocks = blocks[bound[blocks] > sims[-1] - 1e-6]
            if not len(blocks):
                continue
            r, c, x = self.weights.postings(blocks, terms)
            rows = (np.sort(blocks)[:, None] * BLOCK + np.arange(BLOCK)).ravel()
            rows = rows[rows < len(self.labels)]
            ids = np.concatenate((ids, rows))
            sims = np.concatenate((sims, np.bincount(r, x * q[c], minlength=len(self.labels))[rows]))
            top = np.lexsort((ids, -sims))[: self.k]
            ids, sims = ids[top], sims[top]
        return ids, sims

    def judge(self, raw: bytes) -> tuple[float, list[int]]:
        """(score, ids of the nearest examples, nearest first: the evidence)."""
        key = blake2b(raw, digest_size=16).digest()
        if key not in self.memo:
            if len(self.memo) > 10_000:
                self.memo.clear()
            v = self.vector(Counter(words_of(raw)))
            value, evidence = self.rest, []
            if len(v[0]) and len(self.labels):
                ids, sims = self.nearest(v)
                w = np.maximum(sims, 0) * self.votes[ids]
                value = float((w @ self.labels[ids] + self.prior_weight * self.rest) / (w.sum() + self.prior_weight))
                evidence = self.ids[ids[sims > 0][:EVIDENCE]].tolist()
            self.memo[key] = value, evidence
        return self.memo[key]

    def score(self, raw: bytes) -> float:
        return self.judge(raw)[0]


def fit(docs: DataFrame, labels: DataFrame, per_class: int = 1500) -> Neighbours:
    known = labels.where("toxic is not null and doc_id is not null").where(common.holdout("doc_id", 5) != 0).groupBy("doc_id").agg(F.max("toxic").alias("toxic"))
    totals = {r[0]: r[1] for r in known.groupBy("toxic").count().collect() if r[0] in (0, 1)}
    wanted: dict[int, int] = {}
    for y in (0, 1):
        few = known.where(F.col("toxic") == y).orderBy(F.xxhash64("doc_id"), "doc_id").limit(per_class)
        wanted |= {r[0]: y for r in few.select("doc_id").collect()}  # at most per_class
    if not wanted:
        return Neighbours([])
    texts = docs.where(F.col("doc_id").isin(list(wanted))).groupBy("doc_id").agg(F.min(F.coalesce(F.col("text").cast("string"), F.lit(""))).alias("text"))
    return Neighbours([(t.encode(), wanted[i], i) for i, t in texts.select("doc_id", "text").collect()], totals=totals)  # one text an id


def score_toxicity(docs: DataFrame, labels: DataFrame) -> DataFrame:
    """(doc_id, held_out, score, predicted, evidence): evidence has the ids of the nearest examples."""
    model = fit(docs, labels)

    def run(batches):
        for batch in common.slices(batches):
            got = [model.judge(x) for x in common.as_bytes(batch.column(1))]
            s = np.clip([x[0] for x in got], 0.0, 1.0)
            yield pa.record_batch([batch.column(0).cast(pa.int64()), pa.array(s, pa.float64()), pa.array([x[1] for x in got], pa.list_(pa.int64()))], names=["doc_id", "score", "evidence"])

    source = docs.select(F.col("doc_id").cast("long").alias("doc_id"), F.col("text").cast("string").alias("text"))
    got = source.mapInArrow(run, "doc_id bigint, score double, evidence array<bigint>")
    return got.select("doc_id", (common.holdout("doc_id", 5) == 0).alias("held_out"), "score", F.when(F.col("score") >= 0.5, 1).otherwise(0).alias("predicted"), "evidence")
