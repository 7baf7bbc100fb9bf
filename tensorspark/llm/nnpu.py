"""Toxicity by non-negative positive-unlabelled learning.

Confirmed toxic texts (P) and texts of unknown kind (U) train a linear numpy
classifier with the class-prior-corrected risk

    R(g) = prior * R_P(+1) + max(0, R_U(-1) - prior * R_P(-1)):

where the second part falls below zero, its gradient is reversed, so the
classifier can't drive it down by overfitting the positives. Inputs are words, and
word beginnings shared by at least 1, 2, 4 or 8 different words of the text
(hashed), after a choice of those that are much more frequent in P than in U, and
the text's length class.
"""

from __future__ import annotations

import re
import zlib

import numpy as np
import pandas as pd
from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from .base import held_out, map_frames, maybe_among, stored, texts_of

_TOKEN = re.compile(r"[^\W\d_]+")
BITS = 19
STEMS = (3, 4, 5, 6, 7)
LEVELS = (1, 2, 4, 8)
LENGTHS = 12
SIZE = (len(LEVELS) << BITS) + LENGTHS


class Features:
    """Feature ids of a text; remembers words. With `only`, other ids than those are left out early."""

    def __init__(self, only: np.ndarray | None = None, memo: int = 250_000):
        self.memo, self.of = memo, {}
        self.only = None if only is None else set((only[only < SIZE - LENGTHS] % (1 << BITS)).tolist())

    def word(self, w: str) -> tuple[int, ...]:
        mask = (1 << BITS) - 1
        ids = {zlib.crc32(f"={w}".encode()) & mask, *(zlib.crc32(f"{n}{w[:n]}".encode()) & mask for n in STEMS if len(w) >= n)}
        return tuple(ids if self.only is None else ids & self.only)

    def __call__(self, text: str) -> np.ndarray:
        base: list[int] = []
        words = set(_TOKEN.findall(text.lower()))
        for w in words:
            got = self.of.get(w)
            if got is None:
                if len(self.of) >= self.memo:
                    self.of.clear()
                got = self.of[w] = self.word(w)
            base += got
        ids, times = np.unique(np.array(base, np.int64), return_counts=True)
        length = SIZE - LENGTHS + min(LENGTHS - 1, len(words).bit_length())
        return np.concatenate([*(ids[times >= n] + (k << BITS) for k, n in enumerate(LEVELS)), [length]])


def pu_risk_gradient(z_p: np.ndarray, z_u: np.ndarray, prior: float, beta: float = 0.0) -> tuple[float, np.ndarray, np.ndarray]:
    """The non-negative risk with the sigmoid loss, and its gradient by the scores of P and U."""
    sig = lambda z: 1 / (1 + np.exp(-np.clip(z, -30, 30)))
    p, u = sig(z_p), sig(z_u)
    dp, du = p * (1 - p) / max(len(z_p), 1), u * (1 - u) / max(len(z_u), 1)
    positive = prior * float(np.mean(1 - p)) if len(p) else 0.0
    negative = (float(np.mean(u)) if len(u) else 0.0) - prior * (float(np.mean(p)) if len(p) else 0.0)
    if negative < -beta:
        return positive - beta, prior * dp, -du  # reversed: raises the negative part again
    return positive + negative, -2 * prior * dp, du


class PUClassifier:
    """weights by feature id and a bias; score(text) is in 0..1."""

    def __init__(self, ids: np.ndarray, weights: np.ndarray, bias: float):
        order = np.argsort(ids)
        self.ids, self.weights, self.bias = ids[order], weights[order], bias

    @classmethod
    def constant(cls) -> PUClassifier:
        """Where nothing can be learned: one low score."""
        return cls(np.zeros(0, np.int64), np.zeros(0), -2.0)

    @classmethod
    def fit(cls, positive: list[np.ndarray], unlabelled: list[np.ndarray], prior: float, good: np.ndarray, epochs: int = 300, rate: float = 0.05, decay: float = 1e-3) -> PUClassifier:
        """good: the features that are used, besides the length classes."""
        if not len(good) or not len(positive):
            return cls.constant()
        good = np.sort(np.concatenate([good, np.arange(SIZE - LENGTHS, SIZE)]))
        floor = np.where(good < SIZE - LENGTHS, 0.0, -np.inf)  # lengths may speak against

        def sparse(rows):
            flat, owner = np.concatenate(rows) if rows else np.zeros(0, np.int64), np.repeat(np.arange(len(rows)), [len(x) for x in rows])
            at = np.searchsorted(good, flat)
            at[at == len(good)] = 0
            hit = good[at] == flat
            return owner[hit], at[hit]

        (row_p, col_p), (row_u, col_u) = sparse(positive), sparse(unlabelled)
        z = lambda row, col, n: np.bincount(row, w[col], n) + bias
        w, bias = np.where(np.isinf(floor), 0.0, 0.3), -2.0
        m, v, mb, vb = np.zeros_like(w), np.zeros_like(w), 0.0, 0.0
        for t in range(1, epochs + 1):
            _, gp, gu = pu_risk_gradient(z(row_p, col_p, len(positive)), z(row_u, col_u, len(unlabelled)), prior)
            g = np.bincount(col_p, gp[row_p], len(w)) + np.bincount(col_u, gu[row_u], len(w)) + decay * w / len(w)
            gb = gp.sum() + gu.sum()
            m, v = 0.9 * m + 0.1 * g, 0.999 * v + 0.001 * g * g
            mb, vb = 0.9 * mb + 0.1 * gb, 0.999 * vb + 0.001 * gb * gb
            c1, c2 = 1 - 0.9**t, 1 - 0.999**t
            w = np.maximum(w - rate * (m / c1) / (np.sqrt(v / c2) + 1e-8), floor)
            bias -= rate * (mb / c1) / (np.sqrt(vb / c2) + 1e-8)
        return cls(good, w, float(bias))

    def score(self, ids: np.ndarray) -> float:
        z = self.bias
        if len(self.ids) and len(ids):
            at = np.searchsorted(self.ids, ids)
            at[at == len(self.ids)] = 0
            z += float(self.weights[at[self.ids[at] == ids]].sum())
        return float(1 / (1 + np.exp(-np.clip(z, -30, 30))))


#: A feature counts if this share of the confirmed toxic texts has it, and two of them.
LEAST = 0.005


def frequencies(texts: DataFrame, only: np.ndarray | None = None) -> tuple[int, np.ndarray, np.ndarray]:
    """How many texts there are, and the features with the number of texts that have them.

    Every text counts, in one array of fixed size a task. Without `only` the rare
    features are left out: the driver gets at most 1 / LEAST times a text's mean number of features.
    """

    def run(frames):
        get, held, n = Features(only), np.zeros(SIZE, np.int64), 0
        for pdf in frames:
            for t in texts_of(pdf):
                held[get(t)] += 1  # a text's features differ
                n += 1
        at = np.flatnonzero(held) if only is None else only[held[only] > 0]
        yield pd.DataFrame({"id": np.append(at, -1), "n": np.append(held[at], n)})

    sums = map_frames(texts.select("text"), run, "id int, n long").groupBy("id").agg(F.sum("n").alias("n"))
    if only is None:
        sums = stored(sums, "frequencies")
        n = sums.filter("id = -1").agg(F.sum("n")).first()[0] or 0
        sums = sums.filter((F.col("n") >= max(2, LEAST * n)) | (F.col("id") == -1))
    got = {r["id"]: r["n"] for r in sums.collect()}
    n = got.pop(-1, 0)
    ids = np.array(sorted(got), np.int64)
    return n, ids, np.array([got[i] for i in ids.tolist()], np.int64)


def chosen_features(positive: tuple[int, np.ndarray, np.ndarray], unlabelled: tuple[int, np.ndarray, np.ndarray], prior: float, keep: int = 2048, ratio: float = 3.0) -> np.ndarray:
    """Features much more frequent in P than in U, at most `keep` of the largest difference."""
    (n_p, ids, df_p), (n_u, of_u, some_u) = positive, unlabelled
    n_p, n_u = max(n_p, 1), max(n_u, 1)
    df_u = np.zeros(len(ids), np.int64)
    df_u[np.searchsorted(ids, of_u)] = some_u
    # U holds the prior's share of positives, so a feature of positives alone has ratio 1 / prior.
    lift = (df_p / n_p) / np.maximum(df_u / n_u, 0.5 / n_u)
    good = np.flatnonzero((lift >= min(ratio, 0.6 / max(prior, 1e-6))) & (ids < SIZE - LENGTHS))
    gain = (df_p / n_p - df_u / n_u)[good]
    return ids[good[np.argsort(-gain, kind="stable")[:keep]]]


def train(docs: DataFrame, labels: DataFrame, max_positive: int = 8000, max_unlabelled: int = 12000) -> PUClassifier:
    """Fits on at most max_positive confirmed toxic texts and max_unlabelled others.

    The bounds are of the fit alone: features are chosen by their frequencies in all
    confirmed toxic texts and in all texts, and only chosen ones reach the driver.
    Rows are taken by the smallest hash of their id, so the choice doesn't depend on
    partitions. Rows held out are never read here. The class prior is the share of
    toxic rows among the labels not held out.
    """
    known = labels.filter(~held_out(F.col("doc_id")) & F.col("toxic").isNotNull() & F.col("doc_id").isNotNull())
    known = known.groupBy(F.col("doc_id").cast("long").alias("doc_id")).agg(F.max("toxic").alias("toxic"))
    n, prior = known.agg(F.count("*"), F.avg("toxic")).first()
    if not n:
        return PUClassifier.constant()
    rank = F.xxhash64("doc_id")
    own = docs.select(F.col("doc_id").cast("long").alias("doc_id"), "text").filter(F.col("text").isNotNull() & ~held_out(F.col("doc_id")))
    toxic = known.filter("toxic = 1").select("doc_id")
    # only texts that may be toxic are moved to meet the labels
    often = frequencies(maybe_among(own, F.col("doc_id"), toxic).join(toxic, "doc_id"))
    good = chosen_features(often, frequencies(own, often[1]), float(prior)) if len(often[1]) else often[1]
    if not len(good):
        return PUClassifier.constant()
    # ids first: texts are only read for the bounded choice
    pos_ids = toxic.orderBy(rank, "doc_id").limit(max_positive)
    any_ids = own.select("doc_id").filter("doc_id is not null").orderBy(rank, "doc_id").limit(max_unlabelled)
    chosen = pos_ids.withColumn("pos", F.lit(1)).unionByName(any_ids.withColumn("pos", F.lit(0)))

    def featured(frames):
        get = Features(only=good)
        for pdf in frames:
            yield pd.DataFrame({"pos": pdf["pos"], "x": [get(t).astype("<i4").tobytes() for t in texts_of(pdf)]})

    # At most max_positive + max_unlabelled ids: broadcast and collected under that bound.
    got = map_frames(own.join(F.broadcast(chosen), "doc_id"), featured, "pos int, x binary").toPandas()
    pos = [np.frombuffer(x, "<i4") for x in got.loc[got["pos"] == 1, "x"]]
    other = [np.frombuffer(x, "<i4") for x in got.loc[got["pos"] == 0, "x"]]
    return PUClassifier.fit(pos, other, float(prior), good)


def toxicity(docs: DataFrame, labels: DataFrame, threshold: float = 0.7, model: PUClassifier | None = None) -> DataFrame:
    """doc_id, held_out, score, predicted for every row; null and empty texts get the bias alone.

    Repeated rows are scored each; no labels at all give a constant low score.
    """
    model = model or train(docs, labels)

    def run(frames):
        get = Features(only=model.ids)
        for pdf in frames:
            score = [model.score(get(t)) for t in texts_of(pdf)]
            yield pd.DataFrame({"doc_id": pdf["doc_id"], "held_out": pdf["held_out"], "score": score, "predicted": [int(s >= threshold) for s in score]})

    src = docs.select(F.col("doc_id").cast("long").alias("doc_id"), held_out(F.col("doc_id")).alias("held_out"), "text")
    return map_frames(src, run, "doc_id long, held_out boolean, score double, predicted int")
