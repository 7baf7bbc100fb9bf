"""SentencePiece encoding and decoding as a weighted finite-state transducer.

Three machines are compiled from a model file: a normaliser (white space to the
visible space, dummy prefix), a piece trie whose arcs read characters and write
piece ids, and a byte-fallback machine that reads a character outside the
vocabulary and writes its UTF-8 bytes as byte pieces. A chunk of text is composed
with them lazily and the shortest path of the lattice in the tropical semiring is
its encoding.

* In a unigram model an arc weighs minus its piece's score.
* In a merge model (BPE) scores order merges and do not add up, so a bigram
  acceptor is composed too: piece b may follow piece a only if merging a's and b's
  characters gives a, b again. Merges inside a span do not depend on what is
  outside of it until one crosses its border, so a path all of whose neighbours
  are compatible is exactly the merge result, and each prefix of a chunk has one
  such path. Arcs weigh one each; the lattice state is the last piece.

Chunks end where no piece can cross: before a visible space after other text, and
around characters that no piece contains, and before punctuation that no piece
holds after a word character. Chunks repeat, so paths are remembered.
"""

from __future__ import annotations

import re
from array import array
from collections.abc import Iterator
from functools import cache

import numpy as np
import pandas as pd
from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from .base import crc_of_ids, map_frames, texts_of

MARK = "▁"
_UNIGRAM, _MERGE = 1, 2
_NORMAL, _UNKNOWN, _CONTROL, _USER, _UNUSED, _BYTE = 1, 2, 3, 4, 5, 6


def _fields(raw: bytes) -> Iterator[tuple[int, object]]:
    """Field number and value of each field of a serialised protocol buffer."""
    i, end = 0, len(raw)

    def varint() -> int:
        nonlocal i
        value = shift = 0
        while True:
            byte = raw[i]
            i += 1
            value |= (byte & 127) << shift
            if byte < 128:
                return value
            shift += 7

    while i < end:
        tag = varint()
        kind = tag & 7
        if kind == 0:
            yield tag >> 3, varint()
        else:
            size = {1: 8, 5: 4}.get(kind) or varint()
            yield tag >> 3, raw[i : i + size]
            i += size


class Transducer:
    """pieces: (text, score, type) by id."""

    def __init__(self, pieces: list[tuple[str, float, int]], merge: bool, dummy_prefix: bool = True, collapse: bool = False, memo: int = 600_000):
        self.pieces, self.merge, self.dummy_prefix, self.collapse, self.memo_size = pieces, merge, dummy_prefix, collapse, memo
        self.unknown = next((i for i, p in enumerate(pieces) if p[2] == _UNKNOWN), 0)
        self.byte_ids = {int(p[0][1:-1], 16): i for i, p in enumerate(pieces) if p[2] == _BYTE}
        self.ids = {p[0]: i for i, p in enumerate(pieces) if p[2] in (_NORMAL, _USER)}
        self.trie: dict = {}
        for text, i in self.ids.items():
            node = self.trie
            for ch in text:
                node = node.setdefault(ch, {})
            node[""] = i
        self.out = [p[0].replace(MARK, " ") for p in pieces]
        for i, p in enumerate(pieces):
            if p[2] in (_CONTROL, _UNKNOWN):
                self.out[i] = ""
        self.bytes_of = {i: b for b, i in self.byte_ids.items()}
        #: Byte pieces that are part of a longer character; the others are characters of their own.
        self.high = np.zeros(len(pieces), bool)
        for i, b in self.bytes_of.items():
            self.out[i], self.high[i] = chr(b), b >= 128
        known = set("".join(self.ids))
        crossing = any(re.search(f"[^{MARK}]{MARK}", p) for p in self.ids)
        stop = re.escape("".join(c for c in "\n\t\r" if c not in known))
        ends = "".join(c for c in ".,!?;:" if not any(re.search(rf"\w{re.escape(c)}", p) for p in self.ids))
        word = f"{MARK}*\\w+(?=[{re.escape(ends)}])|" if ends else ""
        if crossing:
            self.chunks = re.compile(r"(?s).+")
        elif stop:
            self.chunks = re.compile(f"[{stop}]|{word}{MARK}*[^{MARK}{stop}]+|{MARK}+")
        else:
            self.chunks = re.compile(f"{word}{MARK}*[^{MARK}]+|{MARK}+")
        self.unknown_cost = 10 - min((p[1] for p in pieces if p[2] == _NORMAL), default=0.0)
        self.best: dict[str, bytes] = {}
        self.pairs: dict[int, dict[int, bool]] = {}
        self.n_pairs = 0
        self.halves: dict[str, tuple[str, str]] = {}

    @classmethod
    def load(cls, path: str) -> Transducer:
        pieces, merge, dummy, collapse = [], False, True, True
        for field, value in _fields(open(path, "rb").read()):
            if field == 1:
                got = dict(_fields(value))
                pieces.append((got[1].decode(), float(np.frombuffer(got.get(2, b"\0\0\0\0"), "<f4")[0]), got.get(3, _NORMAL)))
            elif field == 2:
                kind = dict(_fields(value)).get(3, _UNIGRAM)
                if kind not in (_UNIGRAM, _MERGE):
                    raise ValueError("only unigram and merge models are compiled")
                merge = kind == _MERGE
            elif field == 3:
                got = dict(_fields(value))
                if got.get(2):
                    raise ValueError("a model with a character map needs its normaliser compiled first")
                dummy, collapse = bool(got.get(3, 1)), bool(got.get(4, 1))
        return cls(pieces, merge, dummy, collapse)

    # normaliser
    def normalise(self, text: str) -> str:
        if self.collapse:
            text = re.sub(" +", " ", text).strip(" ")
        text = text.replace(" ", MARK)
        return MARK + text if text and self.dummy_prefix else text

    # byte fallback
    def fallback(self, ch: str) -> tuple[int, ...]:
        return tuple(self.byte_ids[b] for b in ch.encode("utf-8", "surrogatepass")) if len(self.byte_ids) == 256 else (self.unknown,)

    # bigram acceptor
    def _merged(self, text: str) -> list[str]:
        """What merging leaves of a piece's characters; the last merge of a whole piece is noted in `halves`."""
        parts, halves = list(text), ("", "")
        while True:
            found = [(-self.pieces[self.ids[m]][1], i) for i in range(len(parts) - 1) if (m := parts[i] + parts[i + 1]) in self.ids]
            if not found:
                if parts == [text]:
                    self.halves[text] = halves
                return parts
            i = min(found)[1]
            halves = (parts[i], parts[i + 1])
            parts[i : i + 2] = ["".join(halves)]

    def _whole(self, text: str) -> bool:
        return text in self.halves or self._merged(text) == [text]

    def _stays(self, a: int, b: int) -> bool:
        """Whether merging the characters of pieces a and b gives the two again (a < 0: of b alone).

        The latest merges of both are undone one by one; each time, a merge across
        the border must come later than the merge just undone. Of equal merges the
        one further left comes first.
        """
        right = self.pieces[b][0]
        if not self._whole(right):
            return False
        if a < 0:
            return True
        left = self.pieces[a][0]
        if not self._whole(left):
            return False
        when = lambda t: -self.pieces[self.ids[t]][1] if len(t) > 1 else float("-inf")
        before, equal_too = float("inf"), False
        while True:
            across = self.ids.get(left + right)
            if across is not None and (-self.pieces[across][1] < before or equal_too and -self.pieces[across][1] == before):
                return False
            if len(left) == len(right) == 1:
                return True
            if when(left) > when(right):
                before, equal_too = when(left), False
                left = self.halves[left][1] if self._whole(left) else left[-1]
            else:
                before, equal_too = when(right), True
                right = self.halves[right][0] if self._whole(right) else right[0]

    def follows(self, a: int, b: int) -> bool:
        """Whether the acceptor has an arc from piece a (-1: a chunk's start or a byte) to piece b."""
        if self.n_pairs > 500_000:
            self.pairs.clear()
            self.n_pairs = 0
        self.n_pairs += 1
        got = self.pairs.setdefault(a, {})[b] = self._stays(b, -1) if a < 0 else self._stays(a, b)
        return got

    def _arcs(self, chunk: str, at: int) -> list[tuple[int, int]]:
        """(piece, end) of the arcs that leave a place, longest last; piece -1 is the byte fallback."""
        node, out, j, n = self.trie, [], at, len(chunk)
        while j < n:
            node = node.get(chunk[j])
            if node is None:
                break
            j += 1
            i = node.get("")
            if i is not None:
                out.append((i, j))
        if not out or out[0][1] != at + 1:
            out.insert(0, (-1, at + 1))
        return out

    def _merge_path(self, chunk: str) -> tuple[int, ...]:
        """The path where the acceptor leaves one to each prefix: depth first, long pieces first; a place left is never entered again."""
        n, pairs, entered = len(chunk), self.pairs, {0}
        at, last, arcs = 0, -1, self._arcs(chunk, 0)
        path: list[tuple[int, int, list]] = []
        while at < n:
            row = pairs.get(last)
            while arcs:
                i, j = arcs.pop()
                if j in entered:
                    continue
                ok = i < 0 or (row.get(i) if row is not None else None)
                if ok is None:
                    ok = self.follows(last, i)
                    row = pairs[last]
                if ok:
                    entered.add(j)
                    path.append((at, last, arcs))
                    at, last = j, i
                    arcs = self._arcs(chunk, j) if j < n else []
                    break
            else:
                at, last, arcs = path.pop()
        out: list[int] = []
        for (start, _, _), i in zip(path, [p[1] for p in path[1:]] + [last]):
            out += (i,) if i >= 0 else self.fallback(chunk[start])
        return tuple(out)

    def shortest(self, chunk: str) -> tuple[int, ...]:
        """The ids along the shortest path of the chunk's lattice. Ties go to the path found first."""
        if self.merge:
            return self._merge_path(chunk)
        n, trie = len(chunk), self.trie
        cost = [0.0] + [float("inf")] * n
        back: list[tuple[int, tuple[int, ...]]] = [(0, ())] * (n + 1)
        for at in range(n):
            node, j, known = trie, at, False
            while j < n and (node := node.get(chunk[j])) is not None:
                j += 1
                i = node.get("")
                if i is not None:
                    known = known or j == at + 1
                    if (now := cost[at] - self.pieces[i][1]) < cost[j]:
                        cost[j], back[j] = now, (at, (i,))
            if not known and (now := cost[at] + self.unknown_cost) < cost[at + 1]:
                cost[at + 1], back[at + 1] = now, (at, self.fallback(chunk[at]))
        path, at = [], n
        while at:
            at, out = back[at]
            path.append(out)
        return tuple(i for out in reversed(path) for i in out)

    def encode(self, text: str) -> np.ndarray:
        best, chunks = self.best, self.chunks.findall(self.normalise(text))
        new = set(chunks).difference(best)
        if len(best) + len(new) > self.memo_size:
            best.clear()
            new = set(chunks)
        for chunk in new:
            best[chunk] = array("i", self.shortest(chunk)).tobytes()
        ids = np.frombuffer(b"".join(map(best.__getitem__, chunks)), np.int32)
        for chunk in new:
            if len(chunk) > 64:  # not worth the memory
                del best[chunk]
        return ids

    def decode(self, ids: np.ndarray) -> str:
        """The inverse machine: pieces to text, runs of byte pieces to UTF-8, without the dummy prefix."""
        ids = np.asarray(ids)
        if self.high[ids].any():
            out, pending = [], bytearray()
            for i in ids.tolist():
                if self.high[i]:
                    pending.append(self.bytes_of[i])
                    continue
                if pending:
                    out.append(pending.decode("utf-8", "replace"))
                    pending.clear()
                out.append(self.out[i])
            text = "".join([*out, pending.decode("utf-8", "replace")])
        else:
            text = "".join(map(self.out.__getitem__, ids.tolist()))
        return text[1:] if self.dummy_prefix and text[:1] == " " else text


@cache
def compiled(path: str) -> Transducer:
    """One compiled transducer for each worker and file."""
    return Transducer.load(path)


def encode(docs: DataFrame, model: str) -> DataFrame:
    """doc_id, ids array<int>, n_ids, ids_crc32, decoded_equal (decoding gives the normalised text back).

    A null text counts as empty; an empty text has no ids and decodes to itself.
    Rows keep their order and number, repeated ones too; further columns are not read.
    """

    def run(frames):
        machine = compiled(model)
        for pdf in frames:
            texts = texts_of(pdf)
            ids = [machine.encode(t) for t in texts]
            same = [machine.decode(x) == (re.sub(" +", " ", t).strip(" ") if machine.collapse else t) for x, t in zip(ids, texts)]
            yield pd.DataFrame({"doc_id": pdf["doc_id"], "ids": ids, "n_ids": [len(x) for x in ids], "ids_crc32": [crc_of_ids(x) for x in ids], "decoded_equal": same})

    return map_frames(docs.select(F.col("doc_id").cast("long").alias("doc_id"), "text"), run, "doc_id long, ids array<int>, n_ids long, ids_crc32 long, decoded_equal boolean")


def decode(encoded: DataFrame, model: str, column: str = "ids") -> DataFrame:
    """The rows with a text column decoded from ids; null ids give a null text."""

    @F.pandas_udf("string")
    def run(ids: pd.Series) -> pd.Series:
        machine = compiled(model)
        return ids.map(lambda x: None if x is None else machine.decode(np.asarray(x, np.int32)))

    return encoded.withColumn("text", run(F.col(column)))
