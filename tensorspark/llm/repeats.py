"""Substring deduplication by hashing lines and paragraphs, and word windows inside them.

Units are normalised (lower case, words parted by one blank) and hashed (128 bits);
digests are grouped over all documents; a digest's first document, by doc_id, keeps
it, and every later unit with that digest is a repeat, in its own document as well.
Every repeated line and paragraph counts, however short. A line of another document
may hold a passage next to other words, so every verbatim run of WINDOW words counts
too. Repeats that overlap or follow each other make a run with the original offsets.

Windows start at every word. Each one selects the least of its hashed GRAM-word
parts, by its content alone, so equal windows select equal parts. Neighbouring
windows with one selected part are a span. Only spans whose part is found twice go
on: equal spans are grouped as they are, and where a part has several different
spans, the windows of each one's first place are hashed one by one.

All hashes are polynomials over whole slices of the table in numpy: of characters
for words, and by prefix sums of words for any range of them.
"""

from __future__ import annotations

import re

import numpy as np
import pandas as pd
from pyspark.sql import DataFrame, Window
from pyspark.sql import functions as F

from .base import map_frames, stored, texts_of

WINDOW, GRAM = 50, 16
#: Bytes of text that are hashed at once.
SLICE = 512 << 10
_LINE = re.compile(r"[^\n]+")
_CHAR, _WORD, _OTHER, _PART = 0x9E3779B97F4A7C15, 0xD1342543DE82EF95, 0x2545F4914F6CDD1D, 0xBF58476D1CE4E5B9
_SPACES = np.array([chr(i).isspace() for i in range(0x3001)])


def split_units(text: str, unit: str) -> list[tuple[int, int]]:
    """Offsets in code points, without outer white space, of lines or paragraphs: lines with a word that follow each other."""
    out: list[tuple[int, int]] = []
    last = -1  # where a line that would go on with the paragraph begins
    for m in _LINE.finditer(text):
        body = m.group()
        core = body.strip()
        if core:
            at = m.start() + body.index(core[0])
            if unit == "paragraph" and m.start() == last:
                out[-1] = (out[-1][0], at + len(core))
            else:
                out.append((at, at + len(core)))
            last = m.end() + 1
    return out


def _mix(h: np.ndarray) -> np.ndarray:
    h = (h ^ (h >> np.uint64(30))) * np.uint64(0xBF58476D1CE4E5B9)
    h = (h ^ (h >> np.uint64(27))) * np.uint64(0x94D049BB133111EB)
    return h ^ (h >> np.uint64(31))


class _Powers:
    """Powers of an odd base modulo 2^64, and those of its inverse, as far as they were needed."""

    def __init__(self, base: int):
        self.base, self.inverse = base, pow(base, -1, 1 << 64)
        self.up = self.down = np.ones(1, np.uint64)

    def __call__(self, n: int) -> tuple[np.ndarray, np.ndarray]:
        if n > len(self.up):
            size = max(n, 2 * len(self.up))
            grow = lambda b: np.cumprod(np.concatenate([np.ones(1, np.uint64), np.full(size - 1, b, np.uint64)]))
            self.up, self.down = grow(self.base), grow(self.inverse)
        return self.up[:n], self.down[:n]


_POWERS = {b: _Powers(b) for b in (_CHAR, _WORD, _OTHER, _PART)}


class Ranges:
    """Hashes of any ranges of a sequence of hashes: equal content, equal hash, wherever it stands."""

    def __init__(self, h: np.ndarray, base: int):
        up, self.down = _POWERS[base](len(h) + 1)
        self.sums = np.concatenate([np.zeros(1, np.uint64), np.cumsum(h * up[: len(h)])])

    def __call__(self, first: np.ndarray, end: np.ndarray) -> np.ndarray:
        return _mix((self.sums[end] - self.sums[first]) * self.down[first] + (end - first).astype(np.uint64))


def _edges(codes: np.ndarray) -> tuple[np.ndarray, np.ndarray, np.ndarray]:
    """Which characters are in words, and the starts and ends of the words that str.split() gives."""
    inside = np.zeros(len(codes) + 2, np.int8)
    inside[1:-1] = ~_SPACES[np.minimum(codes, 0x3000)] | (codes > 0x3000)
    edge = np.diff(inside)
    return inside[1:-1], np.flatnonzero(edge == 1), np.flatnonzero(edge == -1)


def _codes(text: str) -> np.ndarray:
    return np.frombuffer(text.encode("utf-32-le", "surrogatepass"), "<u4")


class Words:
    """The words of several texts at once: hash, document (place in the list), line, and start and end in the original text."""

    def __init__(self, texts: list[str]):
        lower = [t.lower() for t in texts]
        codes = _codes("\n".join(lower))
        inside, begin, end = _edges(codes)
        first = lambda some: np.cumsum([0, *(len(t) + 1 for t in some)])[:-1]
        self.doc = np.searchsorted(first(lower), begin, "right") - 1
        self.line = np.cumsum(codes == 10)[begin]
        if len(begin):
            origin = np.zeros(len(codes), np.int64)
            origin[begin] = begin
            place = (np.arange(len(codes)) - np.maximum.accumulate(origin)) * inside
            up, _ = _POWERS[_CHAR](int(place.max()) + 1)
            self.hash = _mix(np.add.reduceat((codes.astype(np.uint64) + np.uint64(1)) * inside.astype(np.uint64) * up[place], begin) + (end - begin).astype(np.uint64))
        else:
            self.hash = np.zeros(0, np.uint64)
        if any(len(a) != len(b) for a, b in zip(texts, lower)):  # lower case may take more characters
            _, begin, end = _edges(_codes("\n".join(texts)))
        at = first(texts)[self.doc]
        self.start, self.end = begin - at, end - at
        #: words of the document before its first, so that places count within it
        self.before = np.searchsorted(self.doc, np.arange(len(texts)))
        self.one, self.two = Ranges(self.hash, _WORD), Ranges(_mix(self.hash), _OTHER)

    def rows(self, first: np.ndarray, end: np.ndarray) -> dict[str, np.ndarray]:
        """doc, w0, w1, start, end, h1, h2 of ranges of words."""
        doc = self.doc[first]
        return {"doc": doc, "w0": first - self.before[doc], "w1": end - self.before[doc], "start": self.start[first], "end": self.end[end - 1], "h1": self.one(first, end).view(np.int64), "h2": self.two(first, end).view(np.int64)}

    def units(self) -> dict[str, np.ndarray]:
        """Lines, and paragraphs of several lines (one of a single line is that line)."""
        n = len(self.hash)
        line = np.flatnonzero(np.diff(self.line, prepend=-2) != 0)
        closes = np.append(line[1:], n)[: len(line)]
        goes_on = (np.diff(self.line[line], prepend=-2) == 1) & (np.diff(self.doc[line], prepend=-1) == 0)
        par = np.flatnonzero(~goes_on)
        several = np.diff(np.append(par, len(line))) > 1
        last = (np.append(par[1:], len(line))[: len(par)] - 1)[several]
        return self.rows(np.concatenate([line, line[par[several]]]), np.concatenate([closes, closes[last]]))

    def spans(self) -> dict[str, np.ndarray]:
        """Windows in a row that select one part; a is the part's hash."""
        n = len(self.hash)
        size = np.diff(np.append(self.before, n))
        at = np.flatnonzero(np.arange(n) - self.before[self.doc] + WINDOW <= size[self.doc])
        if not len(at):
            none = np.zeros(0, np.int64)
            return self.rows(none, none) | {"a": none}
        grams = Ranges(self.hash, _PART)(np.arange(n - GRAM + 1), np.arange(GRAM, n + 1))
        part = _selected(grams)[at]
        cut = np.flatnonzero(np.diff(part, prepend=-1) != 0)
        first, last = at[cut], at[np.append(cut[1:], len(at)) - 1]
        return self.rows(first, last + WINDOW) | {"a": grams[part[cut]].view(np.int64)}


def _selected(grams: np.ndarray) -> np.ndarray:
    """For each window the place of its least part, the leftmost of equal ones."""
    wide = WINDOW - GRAM + 1
    least = (grams & ~np.uint64((1 << 28) - 1)) | np.arange(len(grams), dtype=np.uint64)
    size = 1
    while 2 * size <= wide:
        least = np.minimum(least[:-size], least[size:])
        size *= 2
    rest = wide - size
    least = np.minimum(least[: len(least) - rest], least[rest:])
    return (least & np.uint64((1 << 28) - 1)).astype(np.int64)


_PARTS = "doc_id long, a long, again boolean, w0 int, w1 int, start int, end int, h1 long, h2 long"


def _readable(docs: DataFrame) -> DataFrame:
    return docs.select(F.col("doc_id").cast("long").alias("doc_id"), "text").filter("doc_id is not null and text is not null")


def parts_of(docs: DataFrame) -> DataFrame:
    """All units (a is null) and spans of windows; again: seen before in the document; w0 and w1 count words."""

    def run(frames):
        for pdf in frames:
            words = Words(pdf["text"].tolist())
            ids = pdf["doc_id"].to_numpy(np.int64)
            for some, is_span in ((words.units(), False), (words.spans(), True)):
                out = pd.DataFrame(some)
                out["again"] = out.sort_values(["doc", "w0", "w1"], kind="stable").duplicated(["doc", "h1", "h2"])
                out["doc_id"] = ids[out["doc"].to_numpy()]
                if not is_span:
                    out["a"] = None
                yield out

    return map_frames(_readable(docs), run, _PARTS, most=SLICE)


def _windows_at(docs: DataFrame, places: DataFrame) -> DataFrame:
    """doc_id, again, w0, start, end, h1, h2 of every window in the spans (doc_id, w0, w1)."""

    def run(frames):
        for pdf in frames:
            words = Words(pdf["text"].tolist())
            size = np.diff(np.append(words.before, len(words.hash)))
            first = []
            for doc, spans in enumerate(pdf["spans"].tolist()):
                at = np.unique(np.concatenate([np.arange(x["w0"], x["w1"] - WINDOW + 1) for x in spans]))
                first.append(words.before[doc] + at[at + WINDOW <= size[doc]])
            first = np.concatenate(first)
            out = pd.DataFrame(words.rows(first, first + WINDOW))
            out["again"] = out.duplicated(["doc", "h1", "h2"])
            out["doc_id"] = pdf["doc_id"].to_numpy(np.int64)[out["doc"].to_numpy()]
            yield out

    by_doc = places.groupBy("doc_id").agg(F.collect_list(F.struct("w0", "w1")).alias("spans"))  # a document's own, never more than its words
    return map_frames(_readable(docs).join(by_doc, "doc_id"), run, "doc_id long, again boolean, w0 int, start int, end int, h1 long, h2 long", most=SLICE)


#: Keys of which one has more than this share of all rows are fewer than its inverse: these are broadcast.
HOT = 1 / 2000


def _met(rows: DataFrame, keys: list[str], table: DataFrame, how: str = "inner") -> DataFrame:
    """rows joined with a table of keys and times, their rows. Very frequent keys are joined where the rows are, so that none gathers in one task."""
    least = (table.agg(F.sum("times")).first()[0] or 0) * HOT
    hot, cold = F.broadcast(table.filter(F.col("times") > least)), table.filter(F.col("times") <= least)
    rest = rows.join(hot.select(*keys), keys, "left_anti").join(cold, keys, how)
    return rows.join(hot, keys, how).unionByName(rest)


def _later(found: DataFrame, first: DataFrame) -> DataFrame:
    """The rows with a digest that an earlier document has, or the document itself before."""
    return _met(found, ["h1", "h2"], first.select("h1", "h2", "keep_id", "times")).filter("again or doc_id > keep_id")


def repeated_parts(docs: DataFrame) -> DataFrame:
    """One row per removed run: doc_id, start, end, n_units, n_words, keep_id.

    A run is made of all repeated lines, paragraphs and windows that overlap or
    follow each other; n_units counts them. Offsets are in code points of the whole
    text, the end exclusive. keep_id is the least document that keeps one of the
    run's parts. Rows repeated under one doc_id are one document, whose runs come
    once. Null or empty texts have no parts, and rows without doc_id are left out:
    there is nothing to rank or to name them by. Further columns are not read.
    """
    parts = stored(parts_of(docs), "parts")
    units, spans = parts.filter("a is null"), parts.filter("a is not null")
    first = F.min("doc_id").alias("keep_id")
    lines = stored(units.groupBy("h1", "h2").agg(first, F.count("*").alias("times")).filter("times > 1"), "lines")
    twice = stored(spans.groupBy("a").agg(F.count("*").alias("times")).filter("times > 1"), "twice")
    spans = stored(_met(spans, ["a"], twice, "left_semi"), "spans")
    # one row a document for each digest, so the least document gives one place
    heads = spans.filter("not again").groupBy("a", "h1", "h2").agg(first, F.count("*").alias("times"), F.min_by("w0", "doc_id").alias("w0"), F.min_by("w1", "doc_id").alias("w1"))
    heads = stored(heads, "heads")
    several = heads.groupBy("a").count().filter("count > 1").select("a")
    windows = stored(_windows_at(docs, heads.join(several, "a", "left_semi").select(F.col("keep_id").alias("doc_id"), "w0", "w1")), "windows")
    least = stored(windows.groupBy("h1", "h2").agg(first, F.count("*").alias("times")).filter("times > 1"), "first-windows")

    columns = ["doc_id", "w0", "w1", "start", "end"]
    windows = windows.withColumn("w1", F.col("w0") + WINDOW)
    marks = [_later(found, where).select(*columns, "keep_id") for found, where in ((units, lines), (spans, heads), (windows, least))]
    marks = marks[0].unionByName(marks[1]).unionByName(marks[2]).groupBy(*columns).agg(F.min("keep_id").alias("keep_id"))
    order = Window.partitionBy("doc_id").orderBy("w0", "w1", "start", "end")
    reached = F.max("w1").over(order.rowsBetween(Window.unboundedPreceding, -1))
    marks = marks.withColumn("fresh", F.when(F.col("w0") <= reached, 0).otherwise(1)).withColumn("run", F.sum("fresh").over(order))
    out = marks.groupBy("doc_id", "run").agg(F.min("start").cast("long").alias("start"), F.max("end").cast("long").alias("end"), F.count("*").alias("n_units"), (F.max("w1") - F.min("w0")).cast("long").alias("n_words"), F.min("keep_id").alias("keep_id"))
    return out.drop("run")


def remove_runs(docs: DataFrame, runs: DataFrame, column: str = "removed") -> DataFrame:
    """Documents with the runs cut out of text and the column added: array of (start, end) in the original.

    Where documents have a column of that name, theirs stays and ours gets a bar at its end.
    """
    while column in docs.columns:
        column += "_"
    cuts = runs.groupBy("doc_id").agg(F.array_sort(F.collect_list(F.struct("start", "end"))).alias("__cuts"))

    @F.pandas_udf("string")
    def cut(text: pd.Series, spans: pd.Series) -> pd.Series:
        out = []
        for t, s in zip(text, spans):
            if t is not None and s is not None:
                at, kept = 0, []
                for x in s:
                    kept.append(t[at : x["start"]])
                    at = x["end"]
                t = "".join([*kept, t[at:]])
            out.append(t)
        return pd.Series(out, dtype=object)

    got = docs.join(cuts, "doc_id", "left")
    columns = [F.when(F.col("__cuts").isNull(), F.col("text")).otherwise(cut("text", "__cuts")).alias("text") if c == "text" else F.col(c) for c in docs.columns]
    return got.select(*columns, F.col("__cuts").alias(column))
