"""N-gram Jaccard join with a MinHash LSH forest.

A document is the set of its word shingles. Equal sets form a class, and only a
class's first document goes on. Each class has a signature of `longest` values in
every tree of the forest; a tree is the trie of its signatures, whose nodes are the
signatures' prefixes. Matching begins with whole signatures, and matched prefixes
are shortened level by level in all trees at once. Each level's new pairs are
verified in full, and the similarities of all links so far tell how many links of
each similarity the level's depth must have missed; the forest stops at the first
depth whose estimated recall reaches the target.

A level looks only at nodes that have several children, as pairs under one child
were seen before. The documents of such nodes are tied into groups across all
trees, and each document is sent once, to its group's task, which goes through the
group by blocks bounded in documents and in shingles; a pair is looked at in its
deepest level, and only there. Groups give link counts and a spanning forest, never
pairs: rows grow with the documents, and only the comparing within a task with pairs.
"""

from __future__ import annotations

import os
import tempfile
from collections.abc import Iterator
from dataclasses import dataclass
from functools import reduce

import numpy as np
import pandas as pd
import pyarrow as pa
import xxhash
from pyspark.sql import DataFrame, Window
from pyspark.sql import functions as F

from .base import WORD, map_frames, maybe_among, slices, stored, texts_of

_ODD = np.random.Generator(np.random.PCG64(20)).integers(1, 2**63, 4096, dtype=np.uint64) * np.uint64(2) + np.uint64(1)


#: Classes of similarity between the threshold and one, in which links are counted.
BINS = 20


@dataclass(frozen=True)
class Forest:
    """shingle: words; longest: values of a signature in each tree; block: documents, weight: shingles of a block."""

    threshold: float = 0.8
    shingle: int = 5
    trees: int = 32
    longest: int = 8
    recall: float = 0.9999
    block: int = 512
    weight: int = 1 << 19

    def found_at(self, depth: int, similarity: float) -> float:
        """How likely a pair shares a prefix of the depth in one tree at least."""
        return 1 - (1 - similarity**depth) ** self.trees

    def recall_after(self, depth: int, links: list[int]) -> float:
        """The recall that the links found so far, by class of similarity, imply for the depth.

        A link of similarity s stands for 1 / found_at(depth, s) links. One link
        at the threshold is added to those found, so that few links, or none, are
        no reason to stop.
        """
        lowest = [self.threshold + (1 - self.threshold) * k / BINS for k in range(BINS + 1)]
        seen = [n + (k == 0) for k, n in enumerate(links)]
        return sum(seen) / sum(n / self.found_at(depth, x) for n, x in zip(seen, lowest))


class Shingles:
    """Sorted distinct 64-bit hashes of a text's word shingles; a shorter text is one shingle."""

    def __init__(self, size: int, memo: int = 300_000):
        self.size, self.memo, self.of = size, memo, {}

    def __call__(self, text: str) -> np.ndarray:
        words, of = WORD.findall(text), self.of
        if not words:
            return np.zeros(0, np.uint64)
        if len(of) > self.memo:
            of.clear()
        values = []
        for w in words:
            v = of.get(w)
            if v is None:
                v = of[w] = xxhash.xxh3_64_intdigest(w)
            values.append(v)
        a = np.array(values, np.uint64)
        n = min(self.size, len(a))
        h = np.full(len(a) - n + 1, n, np.uint64)
        for k in range(n):
            h = (h ^ a[k : len(a) - n + 1 + k]) * _ODD[4000 + k]
            h ^= h >> np.uint64(29)
        h *= _ODD[4050]
        h ^= h >> np.uint64(32)
        return np.unique(h)


def minima(h: np.ndarray, count: int) -> np.ndarray:
    """The least value of each of `count` hash functions over the set."""
    out = np.full(count, np.iinfo(np.uint64).max, np.uint64)
    for i in range(0, len(h), 2048):
        part = h[i : i + 2048]
        for k in range(0, count, 32):
            np.minimum(out[k : k + 32], (_ODD[k : min(k + 32, count), None] * part[None, :]).min(1), out=out[k : k + 32])
    return out


def signature(h: np.ndarray, forest: Forest) -> bytes:
    """The signatures of a set in all trees, 16 bits a value: a node of depth d is a prefix of 2 d bytes."""
    low = minima(h, forest.trees * forest.longest)
    low = (low ^ (low >> np.uint64(29))) * _ODD[4060]
    return (low >> np.uint64(48)).astype("<u2").tobytes()


def node_keys(values: np.ndarray, depth: int) -> np.ndarray:
    """One number for each signature's node at the depth; values: documents x trees x longest."""
    key = np.full(values.shape[:2], depth, np.uint64)
    for k in range(depth):
        key = (key ^ values[:, :, k].astype(np.uint64)) * _ODD[4070 + k]
        key ^= key >> np.uint64(31)
    return key


def sketches(docs: DataFrame, forest: Forest) -> DataFrame:
    """doc_id, digest of the shingle set (null without words), n of shingles, signature."""

    def run(frames):
        get = Shingles(forest.shingle)
        for pdf in frames:
            sets = [get(t) for t in texts_of(pdf)]
            yield pd.DataFrame({
                "doc_id": pdf["doc_id"].to_numpy(),
                "digest": [xxhash.xxh3_128_digest(h.tobytes()) if len(h) else None for h in sets],
                "n": [len(h) for h in sets],
                "signature": [signature(h, forest) if len(h) else None for h in sets],
            })

    return map_frames(docs.select(F.col("doc_id").cast("long").alias("doc_id"), "text"), run, "doc_id long, digest binary, n int, signature binary")


class _Sets:
    """Shingle sets in order of arrival: in memory up to a bound, then in a file of this task alone."""

    def __init__(self, most: int):
        self.most, self.kept, self.bytes, self.ends, self.file = most, [], 0, [0], None

    def add(self, h: np.ndarray) -> None:
        self.ends.append(self.ends[-1] + h.nbytes)
        self.kept.append(h)
        self.bytes += h.nbytes
        if self.bytes > self.most:
            self.file = self.file or tempfile.TemporaryFile()
            self.file.write(b"".join(x.tobytes() for x in self.kept))
            self.kept, self.bytes = [], 0

    def take(self, which: list[int]) -> list[np.ndarray]:
        first = len(self.ends) - 1 - len(self.kept)
        if first and which and min(which) < first:
            self.file.flush()
        read = lambda i: np.frombuffer(os.pread(self.file.fileno(), self.ends[i + 1] - self.ends[i], self.ends[i]), np.uint64)
        return [self.kept[i - first] if i >= first else read(i) for i in which]


@dataclass
class _Group:
    """Rows of one group: what is held of a text is its shingle set."""

    id: int
    rows: list[pa.RecordBatch]
    sets: _Sets

    def column(self, name: str) -> np.ndarray:
        return np.concatenate([b.column(name).to_numpy() for b in self.rows])

    def node_keys(self, forest: Forest, depth: int) -> tuple[np.ndarray, np.ndarray | None]:
        """Node numbers at the depth and one below (None: there is none)."""
        values = np.frombuffer(b"".join(x for b in self.rows for x in b.column("signature").to_pylist()), "<u2").reshape(-1, forest.trees, forest.longest)
        return node_keys(values, depth), node_keys(values, depth + 1) if depth < forest.longest else None


def _groups(batches: Iterator[pa.RecordBatch], get: Shingles | None = None, most: int = 192 << 20) -> Iterator[_Group]:
    """Whole groups from rows sorted by group; with get, each row's text becomes its shingle set at once."""
    at = None
    for batch in slices(batches):
        group = batch.column("group").to_numpy()
        cuts = [0, *(np.flatnonzero(group[1:] != group[:-1]) + 1).tolist(), len(group)]
        texts = batch.column("text").to_pylist() if get else ()
        rows = batch.select([c for c in batch.schema.names if c != "text"])
        for a, b in zip(cuts, cuts[1:]):
            if at is None or at.id != group[a]:
                if at is not None:
                    yield at
                at = _Group(int(group[a]), [], _Sets(most))
            at.rows.append(rows.slice(a, b - a))
            for t in texts[a:b]:
                at.sets.add(get(t or ""))
    if at is not None:
        yield at


def _blocks(n: np.ndarray, forest: Forest) -> list[tuple[int, int]]:
    """Runs of rows, bounded in rows and in shingles (one row at least)."""
    total, at, out = np.concatenate([[0], n.cumsum()]), 0, []
    while at < len(n):
        to = int(np.searchsorted(total, total[at] + forest.weight, "right")) - 1
        to = min(max(to, at + 1), at + forest.block, len(n))
        out.append((at, to))
        at = to
    return out


def _share(a: np.ndarray, b: np.ndarray) -> np.ndarray:
    """Which rows of a and b have a node in common, in any tree."""
    if len(a) * len(b) <= 4096:
        return (a[:, None, :] == b[None, :, :]).any(2)
    out = np.zeros((len(a), len(b)), bool)
    for t in range(a.shape[1]):
        out |= a[:, t, None] == b[None, :, t]
    return out


def _new_pairs(here: np.ndarray, deeper: np.ndarray | None, n: np.ndarray, forest: Forest) -> Iterator[tuple[int, int, np.ndarray]]:
    """Blocks of the pairs whose deepest common node, over all trees, is at this depth: first rows and which pairs."""
    blocks = _blocks(n, forest)
    for i, (a, b) in enumerate(blocks):
        for c, d in blocks[i:]:
            new = _share(here[a:b], here[c:d])
            if deeper is not None and new.any():
                new &= ~_share(deeper[a:b], deeper[c:d])
            if a == c:
                new = np.triu(new, 1)
            if new.any():
                yield a, c, new


def _needed(batches, forest: Forest, depth: int):
    """The rows that have a pair of their own: the only ones whose texts are sent."""
    for g in _groups(batches):
        here, deeper = g.node_keys(forest, depth)
        keep = np.zeros(len(here), bool)
        for a, c, new in _new_pairs(here, deeper, g.column("n"), forest):
            keep[a : a + new.shape[0]] |= new.any(1)
            keep[c : c + new.shape[1]] |= new.any(0)
        at = 0
        for b in g.rows:
            if keep[at : at + len(b)].any():
                yield b.filter(pa.array(keep[at : at + len(b)]))
            at += len(b)


def _common(left: list[np.ndarray], right: list[np.ndarray]) -> np.ndarray:
    """How many shingles each set on the left shares with each on the right."""
    if len(left) == len(right) == 1:
        return np.array([[len(np.intersect1d(left[0], right[0], assume_unique=True))]])
    sets, m = [*left, *right], len(left)
    flat, owner = np.concatenate(sets), np.repeat(np.arange(len(sets)), [len(s) for s in sets])
    order = np.argsort(flat, kind="stable")
    flat, owner = flat[order], owner[order]
    new = np.concatenate([[True], flat[1:] != flat[:-1]])[: len(flat)]
    at = np.cumsum(new) - 1
    shared = np.bincount(at)[at] > 1 if len(at) else new
    _, col = np.unique(at[shared], return_inverse=True)
    row = owner[shared]
    out = np.zeros((m, len(right)), np.float32)
    width = int(col.max()) + 1 if len(col) else 0
    step = max(256, 4_000_000 // len(sets))
    for c in range(0, width, step):
        x = np.zeros((len(sets), min(step, width - c)), np.float32)
        now = (col >= c) & (col < c + step)
        x[row[now], col[now] - c] = 1
        out += x[:m] @ x[m:].T
    return out


def _verified(batches, forest: Forest, depth: int):
    """For each linked row of a group: its links and the least document that they lead to; and links by class of similarity, in rows without rep."""
    schema = pa.schema([("rep", pa.int64()), ("root", pa.int64()), ("classes", pa.int64()), ("documents", pa.int64())])
    batch = lambda rows: pa.RecordBatch.from_arrays([pa.array(c, pa.int64()) for c in zip(*rows)], schema=schema)
    links = np.zeros(BINS + 1, np.int64)
    out: list[tuple[int | None, int, int, int]] = []
    for g in _groups(batches, Shingles(forest.shingle)):
        here, deeper = g.node_keys(forest, depth)
        rep, size, count = g.column("rep"), g.column("size"), np.diff(g.sets.ends) // 8
        degree, docs, root = np.zeros(len(rep), np.int64), np.zeros(len(rep), np.int64), list(range(len(rep)))

        def top(i: int) -> int:
            while root[i] != i:
                root[i] = i = root[root[i]]
            return i

        for a, c, new in _new_pairs(here, deeper, count, forest):
            i, j = np.flatnonzero(new.any(1)), np.flatnonzero(new.any(0))
            common = _common(g.sets.take((a + i).tolist()), g.sets.take((c + j).tolist()))
            i, j = a + i, c + j
            union = count[i][:, None] + count[j][None, :] - common
            link = new[np.ix_(i - a, j - c)] & (common >= forest.threshold * union - 1e-9)
            if not link.any():
                continue
            similar = common[link] / union[link]
            links += np.bincount(np.clip((similar - forest.threshold) / (1 - forest.threshold) * BINS + 1e-9, 0, BINS).astype(int), minlength=BINS + 1)
            degree[i] += link.sum(1)
            degree[j] += link.sum(0)
            docs[i] += link @ size[j]
            docs[j] += size[i] @ link
            for x, y in _spanning(i, j, link):
                x, y = top(x), top(y)
                if x != y:
                    root[max(x, y, key=rep.__getitem__)] = min(x, y, key=rep.__getitem__)
        out += [(int(rep[k]), int(rep[top(k)]), int(degree[k]), int(docs[k])) for k in np.flatnonzero(degree).tolist()]
        if len(out) >= 10_000:
            yield batch(out)
            out = []
    out += [(None, int(k), int(links[k]), 0) for k in np.flatnonzero(links)]
    if out:
        yield batch(out)


def _spanning(i: np.ndarray, j: np.ndarray, link: np.ndarray) -> Iterator[tuple[int, int]]:
    """Pairs that connect what the links of a block connect, at most two for each row and column of it."""
    left, right = np.arange(len(i)), np.full(len(j), len(i))
    while True:  # least row over links, until nothing changes
        low = np.where(link, left[:, None], len(i)).min(0)
        back = np.minimum(left, np.where(link, low[None, :], len(i)).min(1))
        if (low == right).all() and (back == left).all():
            break
        left, right = back, low
    of = i[left]
    yield from zip(i[left != np.arange(len(i))].tolist(), of[left != np.arange(len(i))].tolist())
    yield from ((int(j[k]), int(of[right[k]])) for k in np.flatnonzero(right < len(i)))


def level(docs: DataFrame, reps: DataFrame, forest: Forest, depth: int) -> DataFrame:
    """The links of pairs whose deepest common node, over all trees, has this depth.

    The documents of each node are tied to its least one, and what is tied together
    is a group: a document is in one group, so it is sent once, however large its nodes are.
    """
    parts = int(reps.sparkSession.conf.get("spark.sql.shuffle.partitions"))
    width = 2 * forest.longest
    prefix = lambda d: f"substring(signature, tree * {width} + 1, {2 * d})"
    nodes = reps.select("rep", "signature", F.explode(F.sequence(F.lit(0), F.lit(forest.trees - 1))).alias("tree"))
    deeper = [F.expr(f"xxhash64({prefix(depth + 1)}) as child")] if depth < forest.longest else []
    nodes = nodes.select("rep", F.expr(f"xxhash64(tree, {prefix(depth)}) as key"), *deeper)
    node = Window.partitionBy("key")
    several = [F.min("child").over(node).alias("lo"), F.max("child").over(node).alias("hi")] if deeper else []
    ties = nodes.select("rep", F.min("rep").over(node).alias("low"), *several)
    if deeper:
        ties = ties.filter("lo <> hi")
    groups = stored(components(ties.filter("rep <> low").select(F.col("rep").alias("a"), F.col("low").alias("b")).distinct()).select(F.col("node").alias("rep"), F.col("root").alias("group")), "ties")
    # merge joins of what may be needed: the same plan, and disk in proportion, at every size
    by_group = lambda df: df.repartition(parts, "group").sortWithinPartitions("group")
    ids = groups.select("rep")
    members = by_group(maybe_among(reps.select("rep", "n", "size", "signature"), F.col("rep"), ids).join(groups.hint("merge"), "rep"))
    needed = stored(members.mapInArrow(lambda it: _needed(it, forest, depth), members.schema), "needed")
    wanted = needed.select(F.col("rep").alias("doc_id")).distinct()
    texts = maybe_among(docs.select(F.col("doc_id").cast("long").alias("doc_id"), "text"), F.col("doc_id"), wanted)
    texts = texts.join(wanted.hint("merge"), "doc_id").dropDuplicates(["doc_id"])
    payload = by_group(needed.join(texts.withColumnRenamed("doc_id", "rep").hint("merge"), "rep"))
    return stored(payload.mapInArrow(lambda it: _verified(it, forest, depth), "rep long, root long, classes long, documents long"), "links")


def matched(docs: DataFrame, reps: DataFrame, forest: Forest) -> tuple[DataFrame, list[int]]:
    """rep, root, classes, documents of all links, and the depths that were looked at, until the recall is reached."""
    found, depths, links = [], [], [0] * (BINS + 1)
    for depth in range(forest.longest, 0, -1):
        here = level(docs, reps, forest, depth)
        found.append(here.filter("rep is not null"))
        depths.append(depth)
        for r in here.filter("rep is null").groupBy("root").agg(F.sum("classes").alias("n")).collect():  # BINS + 1 rows
            links[r["root"]] += r["n"]
        if forest.recall_after(depth, links) >= forest.recall:
            break
    return reduce(DataFrame.unionByName, found), depths


def components(edges: DataFrame) -> DataFrame:
    """node, root for the nodes of edges (a, b): the least node each is connected with.

    Nodes hook to their least neighbour, chains are shortened, and edges are
    contracted, until none is left. Each round's tables are written to the shared folder.
    """
    spark = edges.sparkSession
    edges = stored(edges.filter("a <> b").select(F.col("a").cast("long").alias("a"), F.col("b").cast("long").alias("b")), "edges")
    maps: list[DataFrame] = []
    while edges.limit(1).count():
        both = edges.select(F.col("a").alias("node"), F.col("b").alias("root")).union(edges.select("b", "a"))
        hook = stored(both.groupBy("node").agg(F.min("root").alias("low")).select("node", F.least("node", "low").alias("root")), "hooks")
        while True:
            up = hook.select(F.col("node").alias("root"), F.col("root").alias("upper"))
            jumped = stored(hook.join(up, "root", "left").select("node", F.coalesce("upper", "root").alias("root"), (F.col("upper") < F.col("root")).alias("moved")), "jumps")
            moved = jumped.filter("moved").limit(1).count()
            hook = jumped.select("node", "root")
            if not moved:
                break
        maps.append(hook)
        left = edges.join(hook.select(F.col("node").alias("a"), F.col("root").alias("a2")), "a")
        left = left.join(hook.select(F.col("node").alias("b"), F.col("root").alias("b2")), "b")
        edges = stored(left.filter("a2 <> b2").select(F.greatest("a2", "b2").alias("a"), F.least("a2", "b2").alias("b")).distinct(), "edges")
    if not maps:
        return spark.createDataFrame([], "node long, root long")
    out = maps[0]
    for m in maps[1:]:
        out = out.join(m.select(F.col("node").alias("root"), F.col("root").alias("next")), "root", "left").select("node", F.coalesce("next", "root").alias("root"))
    return out


def jaccard_join(docs: DataFrame, forest: Forest = Forest()) -> DataFrame:
    """One row per document: doc_id, class_id, n_links, n_class_links, class_size, n_shingles.

    class_id is the least doc_id of the documents it is linked with, over any number
    of links; class_size counts the documents with the same shingle set; n_links
    counts the other documents at the threshold or above, copies included, and
    n_class_links the different sets among them. A text of fewer words than a
    shingle is one shingle of all its words. Texts without words are linked with
    nothing. A row without doc_id has no class. Rows repeated under one doc_id count
    as copies; further columns are not read.
    """
    sketch = stored(sketches(docs, forest), "sketches")
    reps = sketch.filter("digest is not null and doc_id is not null").groupBy("digest").agg(F.min("doc_id").alias("rep"), F.count("*").alias("size"), F.first("n").alias("n"), F.first("signature").alias("signature"))
    reps = stored(reps, "classes")
    found, _ = matched(docs, reps, forest)
    roots = components(found.select(F.col("rep").alias("a"), F.col("root").alias("b")).filter("a <> b").distinct()).withColumnRenamed("node", "rep")
    counts = found.groupBy("rep").agg(F.sum("classes").alias("classes"), F.sum("documents").alias("documents"))
    known = reps.select("digest", "rep", "size").join(roots, "rep", "left").join(counts, "rep", "left")
    known = stored(known.select("digest", F.coalesce("root", "rep").alias("class_id"), "size", F.coalesce("classes", F.lit(0)).alias("n_class_links"), F.coalesce("documents", F.lit(0)).alias("linked")), "groups")
    out = sketch.select("doc_id", "digest", "n").join(known, "digest", "left")
    alone = F.col("class_id").isNull()
    return out.select(
        "doc_id",
        F.when(alone | F.col("doc_id").isNull(), F.col("doc_id")).otherwise(F.col("class_id")).alias("class_id"),
        F.when(alone, F.lit(0)).otherwise(F.col("size") - 1 + F.col("linked")).cast("long").alias("n_links"),
        F.coalesce("n_class_links", F.lit(0)).cast("long").alias("n_class_links"),
        F.coalesce("size", F.lit(1)).cast("long").alias("class_size"),
        F.col("n").cast("long").alias("n_shingles"),
    )


def keep_one_of_each(docs: DataFrame, forest: Forest = Forest()) -> DataFrame:
    """Documents that are the first of their class; all their columns. Rows without doc_id stay."""
    gone = stored(jaccard_join(docs, forest).filter("class_id <> doc_id").select("doc_id").distinct(), "gone")
    return docs.join(gone, "doc_id", "left_anti").select(*docs.columns)
