"""Language identification with hyperdimensional profiles.

Each letter has a random vector of +1 and -1. An n-gram binds its letters: their
vectors, permuted by position (rolled), are multiplied. A text bundles (adds) its
n-grams; a language's prototype bundles all its texts. The nearest prototype by
cosine is the prediction.
"""

from __future__ import annotations

import re

import numpy as np
import pandas as pd
import pyarrow as pa
import pyarrow.compute as pc
from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from .base import held_out, map_frames, map_texts, texts_of, with_column

DIM = 1024
N = 3
#: Bits of a code point; n-grams are keyed by three of them at most.
_BITS = 21
_WORDS = re.compile(r"[^\W\d_]+")


def letters(text: str) -> str:
    """Runs of letters (general category L) of the lower-cased text, parted by blanks; numerals such as a half or a squared two are none."""
    words = " ".join(_WORDS.findall(text.lower()))
    if words and not words.replace(" ", "").isalpha():
        words = " ".join("".join(c if c.isalpha() else " " for c in words).split())
    return words


class Space:
    """Letter and n-gram vectors, made when first met from the letter's code point alone; n-gram vectors are held in one array of `memo` rows."""

    def __init__(self, dim: int = DIM, n: int = N, memo: int = 49_152):
        if not 1 <= n <= 3:
            raise ValueError("n-grams of one to three letters")
        self.dim, self.n, self.memo, self.block = dim, n, memo, 2048
        self.letters: dict[str, np.ndarray] = {}
        self.rows: dict[int, int] = {}
        self.grams = np.zeros((memo, dim), np.int8)

    def letter(self, ch: str) -> np.ndarray:
        if (v := self.letters.get(ch)) is None:
            v = self.letters[ch] = np.random.Generator(np.random.Philox(key=ord(ch))).integers(0, 2, self.dim, dtype=np.int8) * 2 - 1
        return v

    def gram(self, codes: list[int]) -> np.ndarray:
        out = np.ones(self.dim, np.int8)
        for i, code in enumerate(codes):
            out = out * np.roll(self.letter(chr(code)), self.n - 1 - i)
        return out

    def vectors(self, keys: list[int]) -> np.ndarray:
        """The vectors of at most `block` n-grams; the memory is emptied when they don't fit."""
        if len(self.rows) + len(keys) > self.memo:
            self.rows.clear()
        at = list(map(self.rows.get, keys))
        if None in at:
            for key in keys:
                if key not in self.rows:
                    self.grams[len(self.rows)] = self.gram([key >> _BITS * k & (1 << _BITS) - 1 for k in reversed(range(self.n))])
                    self.rows[key] = len(self.rows)
            at = list(map(self.rows.get, keys))
        return self.grams[at]

    def counts(self, text: str) -> tuple[np.ndarray, np.ndarray]:
        """The text's n-grams and their counts; words are bordered by a blank."""
        words = letters(text)
        if not words:
            return np.zeros(0, np.int64), np.zeros(0)
        codes = np.frombuffer(f" {words} ".encode("utf-32-le", "surrogatepass"), "<u4").astype(np.int64)
        keys = np.zeros(len(codes) - self.n + 1, np.int64)
        for k in range(self.n):
            keys = keys << _BITS | codes[k : len(codes) - self.n + 1 + k]
        return np.unique(keys, return_counts=True)

    def bundle(self, text: str) -> np.ndarray:
        """Whole numbers, so the sum is the same in any order; n-grams are added in blocks."""
        grams, times = self.counts(text)
        out = np.zeros(self.dim)
        for i in range(0, len(grams), self.block):
            out += times[i : i + self.block].astype(np.float32) @ self.vectors(grams[i : i + self.block].tolist()).astype(np.float32)
        return out


class Profiles:
    def __init__(self, langs: list[str], prototypes: np.ndarray, space: dict | None = None):
        norm = np.linalg.norm(prototypes, axis=1, keepdims=True) if len(langs) else np.ones((0, 1))
        self.langs, self.unit, self.space = langs, prototypes / np.maximum(norm, 1e-12), space or {}

    def predict(self, space: Space, text: str) -> tuple[str, float]:
        """Language and score: the softmax of the cosines, sharpened; und without letters."""
        v = space.bundle(text)
        norm = np.linalg.norm(v)
        if not norm or not self.langs:
            return "und", 0.0
        cos = self.unit @ (v / norm)
        e = np.exp(20 * (cos - cos.max()))
        i = int(cos.argmax())
        return self.langs[i], float(e[i] / e.sum())


def learn(docs: DataFrame, dim: int = DIM, n: int = N) -> Profiles:
    """Prototypes of every language from all its rows that aren't held out.

    Texts weigh the same (their bundles are scaled to length one), so very long or
    repeated ones don't take a prototype over. Each task sends one number for each
    language and dimension; the driver gets languages times dim of them.
    """

    def run(frames):
        space, sums = Space(dim, n), {}
        for pdf in frames:
            for lang, text in zip(pdf["lang"].tolist(), texts_of(pdf)):
                v = space.bundle(text)
                if norm := np.linalg.norm(v):
                    sums[lang] = sums.get(lang, 0) + v / norm
        for lang, v in sums.items():
            # whole numbers: the sum is the same in any order
            yield pd.DataFrame({"lang": lang, "i": np.arange(dim), "v": np.rint(v.astype(np.float64) * 1e6).astype(np.int64)})

    src = docs.select(F.col("lang").cast("string").alias("lang"), "text").filter(~held_out(F.col("doc_id")) & F.col("lang").isNotNull() & F.col("text").isNotNull())
    got = map_frames(src, run, "lang string, i int, v long").groupBy("lang", "i").agg(F.sum("v").alias("v")).toPandas()
    langs = sorted(got["lang"].unique())
    protos = np.zeros((len(langs), dim))
    at = {x: k for k, x in enumerate(langs)}
    protos[got["lang"].map(at).to_numpy(int), got["i"].to_numpy(int)] = got["v"].to_numpy(float)
    return Profiles(langs, protos, {"dim": dim, "n": n})


def identify(docs: DataFrame, profiles: Profiles | None = None) -> DataFrame:
    """doc_id, held_out, lang_pred, score for every row.

    und with score 0 where the text is null, empty or without letters, or where no
    language could be learned. Equal texts get equal results; further columns are
    not read.
    """
    profiles = profiles or learn(docs)

    def run(frames):
        space = Space(**profiles.space)
        for pdf in frames:
            got = [profiles.predict(space, t) for t in texts_of(pdf)]
            yield pd.DataFrame({"doc_id": pdf["doc_id"], "held_out": pdf["held_out"], "lang_pred": [g[0] for g in got], "score": [g[1] for g in got]})

    src = docs.select(F.col("doc_id").cast("long").alias("doc_id"), held_out(F.col("doc_id")).alias("held_out"), "text")
    return map_frames(src, run, "doc_id long, held_out boolean, lang_pred string, score double")


def keep_identified(docs: DataFrame, profiles: Profiles | None = None) -> DataFrame:
    """Documents with a language; a missing lang is filled with the prediction. Rejects texts without letters.

    Where no language could be learned, all documents with letters stay as they are.
    """
    profiles = profiles or learn(docs)

    def run(batches):
        space = Space(**profiles.space)
        for batch in batches:
            texts = batch.column("text").to_pylist()
            if profiles.langs:
                got = [profiles.predict(space, t)[0] if t else "und" for t in texts]
                batch = with_column(batch, "lang", pc.coalesce(batch.column("lang"), pa.array(got, batch.schema.field("lang").type)))
                keep = [x != "und" for x in got]
            else:
                keep = [bool(t and letters(t)) for t in texts]
            yield batch.filter(pa.array(keep, pa.bool_()))

    return map_texts(docs.withColumn("lang", F.col("lang").cast("string")), run, docs.columns)
