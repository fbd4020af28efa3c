"""Language identification by nearest centroids of TF-IDF byte n-grams.

A text is lower-cased, everything but letters becomes a blank, and its byte two- to four-grams are counted in hashed
bins over the whole text. Counts are damped by a logarithm, weighted by inverse document frequency and normalised.
Each language has several centroids, found by spherical k-means over its sample; the prediction is the language of the
nearest centroid by cosine, from an inverted index of the centroids' bins. Each centroid has its own rejection distance: its
texts are also cut to their first words, and for each length a text is rejected under ``SLACK`` of the cosine that nearly all
(1 % quantile) of the centroid's own texts of that length reach.

Fit: all languages; at most ``per_language`` labelled texts of each, smallest hashes of ids first (a documented bound).
Defined cases: null text or one without a letter is ``und`` with score 0; empty training predicts ``und``; repeated rows repeat.
"""

from __future__ import annotations

import numpy as np
import pyarrow as pa
import regex
from pyspark.sql import DataFrame, Window
from pyspark.sql import functions as F

from . import common

LETTER = regex.compile(r"\p{L}")
LETTERS_ONLY = bytes(b if b >= 0x80 or 0x61 <= b <= 0x7A else 0x20 for b in range(256))
BINS = 1 << 16
#: Share of the cosine of a centroid's own texts under which a text is rejected.
SLACK = 0.4
#: Bytes to which training texts are cut for rejection distances; longer texts take the last one's.
CUTS = (8, 16, 32, 64, 128, 256, 512, 1024, 4096)


def cleaned(text: str) -> bytes:
    return b" " + b" ".join(text.lower().encode().translate(LETTERS_ONLY).split()) + b" "


def profile(raw: bytes) -> tuple[np.ndarray, np.ndarray]:
    """(bins, counts) of the n-grams of a whole cleaned text."""
    total = np.zeros(BINS, np.int64)
    step = 1 << 18
    for at in range(0, len(raw), step):  # n-grams that begin in this stretch
        x = np.frombuffer(raw[at : at + step + 3], np.uint8).astype(np.uint32)
        m = min(step, len(x))
        code, found = x.copy(), []
        for n in (2, 3, 4):
            code = code[:-1] * np.uint32(257) + x[n - 1 :]
            hashed = ((code[:m] + np.uint32(n * 0x9E37)) * np.uint32(2654435761)) >> np.uint32(16)
            found.append(hashed)
        total += np.bincount(np.concatenate(found), minlength=BINS)
    bins = np.flatnonzero(total)
    return bins, total[bins]


class Centroids:
    def __init__(self, idf: np.ndarray, centers: list[np.ndarray], langs: list[str]):
        self.idf, self.langs = idf, langs
        bins = [np.flatnonzero(c) for c in centers]
        at = np.concatenate(bins) if bins else np.zeros(0, int)
        order = np.argsort(at, kind="stable")
        self.names = np.repeat(np.arange(len(bins)), [len(b) for b in bins])[order].astype(np.int32) if bins else at
        self.values = np.concatenate([c[b] for c, b in zip(centers, bins)])[order] if bins else at
        self.start = np.searchsorted(at[order], np.arange(BINS + 1))
        self.least = np.zeros((len(langs), len(CUTS)))

    def cosines(self, raw: bytes) -> np.ndarray:
        bins, counts = profile(raw)
        v = np.log1p(counts) * self.idf[bins]
        v /= max(np.linalg.norm(v), 1e-12)
        size = self.start[bins + 1] - self.start[bins]
        ends = np.cumsum(size)
        where = np.repeat(self.start[bins] - ends + size, size) + np.arange(ends[-1] if len(ends) else 0)
        return np.bincount(self.names[where], self.values[where] * np.repeat(v, size), minlength=len(self.langs))

    def predict(self, text: str) -> tuple[str, float, bool]:
        if not self.langs or not LETTER.search(text):
            return "und", 0.0, True
        raw = cleaned(text)
        sims = self.cosines(raw)
        best = int(sims.argmax())
        least = np.interp(np.log(len(raw)), np.log(CUTS), self.least[best])
        return self.langs[best], float(np.clip(sims[best], 0.0, 1.0)), bool(sims[best] < least or sims[best] <= 0)


def train(rows: list[tuple[str, str]], clusters: int = 4, rounds: int = 8) -> Centroids:
    rows = sorted((lang, text) for lang, text in rows if LETTER.search(text or ""))
    if not rows:
        return Centroids(np.ones(BINS), [], [])
    raws = [cleaned(t) for _, t in rows]
    profiles = [profile(r) for r in raws]
    df = np.zeros(BINS)
    for bins, _ in profiles:
        df[bins] += 1
    idf = np.log((1 + len(rows)) / (1 + df)) + 1.0
    centers, names, own = [], [], []
    for lang in sorted({x for x, _ in rows}):
        members = [i for i, r in enumerate(rows) if r[0] == lang]
        v = np.zeros((len(members), BINS), np.float32)  # one language at a time
        for at, i in enumerate(members):
            bins, n = profiles[i]
            v[at, bins] = np.log1p(n) * idf[bins]
        v /= np.maximum(np.linalg.norm(v, axis=1, keepdims=True), 1e-12)
        k = min(clusters, len(v))
        c = [v.mean(0)]
        while len(c) < k:  # farthest first
            c.append(v[int((v @ np.array(c).T).max(1).argmin())])
        c = np.array(c)
        for _ in range(rounds):
            near = (v @ c.T).argmax(1)
            c = np.array([v[near == j].mean(0) if (near == j).any() else c[j] for j in range(len(c))])
            c /= np.maximum(np.linalg.norm(c, axis=1, keepdims=True), 1e-12)
        near = (v @ c.T).argmax(1)
        own += [[raws[i] for i, x in zip(members, near) if x == j] or [raws[i] for i in members] for j in range(len(c))]
        centers += list(c)
        names += [lang] * len(c)
    model = Centroids(idf, centers, names)
    for j, texts in enumerate(own):
        for at, cut in enumerate(CUTS):
            long = [t for t in texts if len(t) >= cut] or [max(texts, key=len)]
            model.least[j, at] = SLACK * np.quantile([model.cosines(t[:cut] if at < len(CUTS) - 1 else t)[j] for t in long], 0.01)
    return model


def fit(docs: DataFrame, per_language: int = 120) -> Centroids:
    """Learns from text and lang of rows whose id's crc32 mod 3 is not 1."""
    rows = docs.where("lang is not null and text is not null").where(common.holdout("doc_id", 3) != 1).select("doc_id", "lang")
    # A share of each language by hash first, so that the ranking meets few rows of any; then the sample's texts.
    shares = rows.groupBy("lang").agg(F.least(F.lit(1.0), F.lit(4.0 * per_language) / F.count(F.lit(1))).alias("cut"))
    few = rows.join(F.broadcast(shares), "lang").where(F.pmod(F.xxhash64("doc_id"), F.lit(1 << 30)) < F.col("cut") * (1 << 30))
    order = Window.partitionBy("lang").orderBy(F.xxhash64("doc_id"), "doc_id")
    ids = few.withColumn("at", F.row_number().over(order)).where(F.col("at") <= per_language).select("doc_id", "lang").distinct()
    texts = docs.where(F.col("text").isNotNull()).select("doc_id", "lang", "text").join(F.broadcast(ids), ["doc_id", "lang"])
    once = texts.groupBy("doc_id", "lang").agg(F.min("text").alias("text"))
    return train([(r["lang"], r["text"]) for r in once.select("lang", "text").collect()])  # per_language texts of each language


def _predict(model: Centroids):
    def run(batches):
        for batch in common.slices(batches):
            got = [model.predict(t) for t in common.as_text(batch.column(1))]
            yield pa.record_batch(
                [batch.column(0).cast(pa.int64()), pa.array([g[0] for g in got], pa.string()), pa.array([g[1] for g in got], pa.float64()), pa.array([g[2] for g in got], pa.bool_())],
                names=["doc_id", "lang_pred", "score", "rejected"],
            )

    return run


def identify(docs: DataFrame, model: Centroids | None = None) -> DataFrame:
    """(doc_id, held_out, lang_pred, score, rejected)."""
    model = model or fit(docs)
    source = docs.select(F.col("doc_id").cast("long").alias("doc_id"), F.col("text").cast("string").alias("text"))
    got = source.mapInArrow(_predict(model), "doc_id bigint, lang_pred string, score double, rejected boolean")
    return got.select("doc_id", (common.holdout("doc_id", 3) == 1).alias("held_out"), "lang_pred", "score", "rejected")


def keep_known(docs: DataFrame) -> DataFrame:
    """The documents that are not rejected, all columns, in one narrow pass."""
    model = fit(docs)
    at = docs.columns.index("text")

    def run(batches):
        for batch in common.slices(batches):
            yield batch.filter(pa.array([not model.predict(t)[2] for t in common.as_text(batch.column(at))], pa.bool_()))

    return docs.mapInArrow(run, docs.schema)
