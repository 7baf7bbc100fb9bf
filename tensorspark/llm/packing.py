"""Vector bin packing of token sequences.

A sequence is a bin with limits on tokens, segments and loss-bearing tokens. A
piece goes into the open bin whose remaining room points most in its own direction
(the largest dot product of demand and room, both as shares of the limits), among
the bins that can hold it. Pieces may be cut where allowed: what no open bin can hold
whole goes, cut, into the bin that it fills best, and its rest goes on. Bins left at the end are cut
into runs whose lengths are powers of two, which need no padding.
"""

from __future__ import annotations

import json
import os
import re
from array import array
from collections.abc import Callable, Iterator
from functools import cache
from itertools import chain

import numpy as np
import pandas as pd
from pyspark import TaskContext
from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from .base import crc_of_ids, map_frames, texts_of

_RESULT = "doc_id long, start long, length long, ids_crc32 long, doc_tokens long, sequence_id long, offset long, loss_tokens long, padded_to long"


#: How the given tokenizer normalises and parts its input.
_NORMALIZERS = ["NFC", "Replace", "Lowercase"]
_SPLIT = r"'s|'t|'re|'ve|'m|'ll|'d|[\p{L}]+|[\p{N}]|[^\s\p{L}\p{N}]+"
#: The same parts among lower-case Latin-1 characters, which normalisation leaves alone.
_LETTERS, _NUMBERS, _BLANKS = "a-zªµºß-öø-ÿ", "0-9²³¹¼-¾", "\\x20\\x09-\\x0D\\x85\\xA0"
_PARTS = re.compile(f"'s|'t|'re|'ve|'m|'ll|'d|[{_LETTERS}]+|[{_NUMBERS}]|[^{_BLANKS}{_LETTERS}{_NUMBERS}]+")


class WordTokenizer:
    """A tokenizer whose rules don't reach across ASCII white space: words are remembered as bytes of ids.

    Where its rules are the known ones, a new Latin-1 word is first cut into the parts
    that are tokenized apart anyway. Far fewer of these differ, as case and
    punctuation no longer make new ones. Other words go to the library whole.
    """

    def __init__(self, path: str, memo: int = 500_000):
        # the library's own threads cost more than they give for short words, and the core is the task's
        os.environ["TOKENIZERS_PARALLELISM"] = "false"
        from tokenizers import Tokenizer

        self.tokenizer, self.memo, self.of, self.of_part = Tokenizer.from_file(path), memo, {"": b""}, {}
        rules = json.loads(self.tokenizer.to_str())
        steps = [n["type"] for n in (rules["normalizer"] or {}).get("normalizers", ())]
        first = ((rules["pre_tokenizer"] or {}).get("pretokenizers") or [{}])[0]
        self.suffix = rules["model"].get("end_of_word_suffix")
        self.cuts = bool(self.suffix) and steps == _NORMALIZERS and first.get("pattern") == {"Regex": _SPLIT}
        self.marks = [t["content"] for t in rules["added_tokens"]]
        vocab = self.tokenizer.get_vocab()
        self.last = np.zeros(max(vocab.values(), default=0) + 1, bool)
        if self.cuts:
            self.last[[i for piece, i in vocab.items() if piece.endswith(self.suffix)]] = True

    def _learn(self, into: dict[str, bytes], new: list[str]) -> None:
        for w, e in zip(new, self.tokenizer.encode_batch_fast(new, add_special_tokens=False)):
            into[w] = array("I", e.ids).tobytes()

    def _learn_parts(self, new: list[str], together: int = 128) -> None:
        """Many parts in one call, parted by blanks; the last id of each part has the suffix."""
        runs = [new[i : i + together] for i in range(0, len(new), together)]
        for run, e in zip(runs, self.tokenizer.encode_batch_fast([" ".join(run) for run in runs], add_special_tokens=False)):
            ids = np.array(e.ids, np.uint32)
            ends = ((np.flatnonzero(self.last[ids]) + 1) * 4).tolist()
            if len(ends) != len(run):
                self._learn(self.of_part, run)
                continue
            packed, at = ids.tobytes(), 0
            for part, to in zip(run, ends):
                self.of_part[part] = packed[at:to]
                at = to

    def _cut(self, words: list[str]) -> list[str]:
        """Learns the words that can be cut into parts and returns the others."""
        rest, cut, alone, ended = [], [], [], []
        for w in words:
            if not (w.isascii() or max(w) < "\u0100"):
                rest.append(w)
            elif w.isalpha():  # most words: one part
                alone.append(w)
            elif w[-1] in ".,;:!?" and w[:-1].isalpha():
                ended.append(w)
            elif "<" in w and any(m in w for m in self.marks):
                rest.append(w)
            else:
                cut.append((w, _PARTS.findall(w.lower())))
        if len(self.of_part) > self.memo:
            self.of_part = {}
        single, body = [w.lower() for w in alone], [w[:-1].lower() for w in ended]
        self._learn_parts(list({*single, *body, *(w[-1] for w in ended), *chain.from_iterable(p for _, p in cut)}.difference(self.of_part)))
        part = self.of_part.__getitem__
        self.of.update(zip(alone, map(part, single)))
        for w, p in zip(ended, body):
            self.of[w] = part(p) + part(w[-1])
        for w, parts in cut:
            self.of[w] = part(parts[0]) if len(parts) == 1 else b"".join(map(part, parts))
        return rest

    def encode(self, texts: list[str]) -> list[np.ndarray]:
        for blank in "\t\n\r\x0b\x0c":
            texts = [t.replace(blank, " ") for t in texts]
        split = [t.split(" ") for t in texts]
        if len(self.of) > self.memo:
            self.of = {"": b""}
        new = list(set(chain.from_iterable(split)).difference(self.of))
        self._learn(self.of, self._cut(new) if self.cuts else new)
        of = self.of.__getitem__
        return [np.frombuffer(b"".join(map(of, words)), np.uint32) for words in split]


@cache
def word_tokenizer(path: str) -> WordTokenizer:
    return WordTokenizer(path)


class Packer:
    """Places pieces of one task; memory holds the open bins' members, never more than max_open bins."""

    def __init__(self, task: int, tokens: int = 2048, segments: int = 1024, loss: int | None = None, max_open: int = 64, cut: bool = True):
        self.limits = np.array([tokens, segments, loss or tokens], float)
        self.tokens, self.max_open, self.cut = tokens, max_open, cut
        self.room = np.zeros((0, 3))
        self.bins: list[list[tuple]] = []
        self.next_id = task << 40

    def _ship(self, members: list[tuple], size: int) -> list[tuple]:
        out, at = [], 0
        for doc, start, ids, whole, loss in members:
            out.append((doc, start, len(ids), crc_of_ids(ids), whole, self.next_id, at, int(loss.sum()), size))
            at += len(ids)
        self.next_id += 1
        return out

    def _close(self, i: int) -> list[tuple]:
        members = self.bins.pop(i)
        self.room = np.delete(self.room, i, 0)
        return self._ship(members, self.tokens)

    def _put(self, i: int, piece: tuple) -> None:
        self.bins[i].append(piece)
        self.room[i] -= (len(piece[2]), 1, piece[4].sum())

    def add(self, doc, ids: np.ndarray, loss: np.ndarray | None = None) -> list[tuple]:
        """A document's ids and which of them bear loss (all, if None); yields the sequences that closed."""
        out, start, whole = [], 0, len(ids)
        bears = np.ones(whole, bool) if loss is None else loss
        if not self.cut and (whole > self.tokens or bears.sum() > self.limits[2]):
            raise ValueError("an example is larger than a sequence and may not be cut")
        while start < whole:
            # what may go on in one sequence at most
            reach = bears[start : start + self.tokens].cumsum()
            take = min(whole - start, self.tokens, int(np.searchsorted(reach, self.limits[2], "right")))
            need = np.array([take, 1, reach[take - 1]], float)
            if take == self.tokens:
                out += self._ship([(doc, start, ids[start : start + take], whole, bears[start : start + take])], self.tokens)
                start += take
                continue
            fits = np.flatnonzero((self.room >= need).all(1)) if len(self.bins) else ()
            if len(fits):
                i = int(fits[np.argmax((self.room[fits] / self.limits) @ (need / self.limits))])
            elif len(self.bins) < self.max_open:
                self.bins.append([])
                self.room = np.vstack([self.room, self.limits])
                i = len(self.bins) - 1
            elif not self.cut:
                out += self._close(int(np.argmin(self.room[:, 0])))
                continue
            else:
                # the bin that a piece from here on fills best, under all its limits
                most = np.minimum(np.minimum(self.room[:, 0], np.searchsorted(reach, self.room[:, 2], "right")), take) * (self.room[:, 1] >= 1)
                i = int(np.lexsort((self.room[:, 0], -most / self.room[:, 0]))[0])
                take = int(most[i])
                if take < 1:
                    out += self._close(int(np.argmin(self.room[:, 0])))
                    continue
            self._put(i, (doc, start, ids[start : start + take], whole, bears[start : start + take]))
            start += take
            # a bin without room for loss still takes prompts
            if self.room[i, 0] < 1 or self.room[i, 1] < 1 or self.room[i, 2] < 1 and not self.cut:
                out += self._close(i)
        return out

    def finish(self) -> list[tuple]:
        """The open bins: cut into runs of powers of two that no limit on loss can forbid, or shipped as they are where cutting is forbidden."""
        out = []
        if not self.cut:
            while self.bins:
                out += self._close(0)
            return out
        rest = [m for members in self.bins for m in members]
        self.bins, self.room = [], np.zeros((0, 3))
        left = sum(len(m[2]) for m in rest)
        top = self.tokens if self.limits[2] >= self.tokens else 1 << (int(self.limits[2]).bit_length() - 1)
        largest = lambda n: min(top, 1 << (n.bit_length() - 1)) if n else 0
        members, held, size = [], 0, largest(left)
        for doc, start, ids, whole, loss in rest:
            at = 0
            while at < len(ids):
                to = at + min(len(ids) - at, size - held)
                members.append((doc, start + at, ids[at:to], whole, loss[at:to]))
                held, at = held + to - at, to
                if held == size or len(members) >= self.limits[1]:
                    out += self._ship(members, size if held == size else self.tokens)
                    left -= held
                    members, held, size = [], 0, largest(left)
        return out


def after_prompt(ids: np.ndarray, share: int = 4) -> np.ndarray:
    """Loss-bearing ids: all but the first of so many equal shares, which is the prompt."""
    return np.arange(len(ids)) >= len(ids) // share


def pack(docs: DataFrame, tokenizer: str, end_id: int = 1, tokens: int = 2048, segments: int = 1024, loss: int | None = None, max_open: int = 64, loss_of: Callable[[np.ndarray], np.ndarray] | None = None) -> DataFrame:
    """One row per piece: doc_id, start, length, ids_crc32, doc_tokens, sequence_id, offset, loss_tokens, padded_to.

    Each task packs its own rows as they come, so nothing is shuffled, and a task
    that runs again gives the same sequences; sequence ids hold the task's number.
    A null or empty text is its end id alone; repeated rows are packed each.
    loss_of tells which ids bear loss (default: all).
    """

    def run(frames: Iterator[pd.DataFrame]) -> Iterator[pd.DataFrame]:
        encoder = word_tokenizer(tokenizer)
        packer = Packer(TaskContext.get().partitionId(), tokens, segments, loss, max_open)
        names = [x.split()[0] for x in _RESULT.split(", ")]
        for pdf in frames:
            rows: list[tuple] = []
            got = [np.append(ids, np.uint32(end_id)) for ids in encoder.encode(texts_of(pdf))]
            # longer rests first, as in a decreasing fit, within what is at hand
            docs_ids = pdf["doc_id"].tolist()
            for k in sorted(range(len(got)), key=lambda k: -(len(got[k]) % tokens)):
                rows += packer.add(docs_ids[k], got[k], loss_of(got[k]) if loss_of else None)
            yield pd.DataFrame(rows, columns=names)
        yield pd.DataFrame(packer.finish(), columns=names)

    return map_frames(docs.select(F.col("doc_id").cast("long").alias("doc_id"), "text"), run, _RESULT, rows=256)
