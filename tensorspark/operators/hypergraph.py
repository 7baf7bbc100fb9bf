"""Hypergraph models of the traffic, their measures, and a balanced partitioner.

Vertices (vid, mode, idx, w), nets (nid, mode, idx, cost), pins (nid, vid); row
vertices have mode 1..N, nonzero vertices mode 0. Ids are strings mode:idx.
"""

from __future__ import annotations

import heapq
from dataclasses import dataclass
from functools import reduce

import numpy as np
import pandas as pd
import pyarrow as pa
from pyspark.sql import DataFrame, Window
from pyspark.sql import functions as F

from ..sources.store import Cut, let_go
from .placement import Placement, attached, number, place_block, running_load
from .tensor import SparseTensor, lcg, slice_profile


@dataclass
class Hypergraph:
    vertices: DataFrame
    nets: DataFrame
    pins: DataFrame


def _vid(mode, idx):
    return F.concat_ws(":", mode, idx)


def nz_id(t: SparseTensor):
    return F.concat(F.lit("0:"), F.concat_ws("-", *t.ids))


def index_pairs(t: SparseTensor) -> DataFrame:
    """mode, idx, mode2, idx2: distinct pairs of indices of two modes that share a nonzero."""
    rows = ", ".join(f"{m}, i{m}, {k}, i{k}" for m in t.modes for k in t.others(m))
    return t.nz.selectExpr(f"stack({t.order * (t.order - 1)}, {rows}) as (mode, idx, mode2, idx2)").distinct()


def coarse_hypergraph(t: SparseTensor, cost: int = 1, weights: str = "per_mode") -> Hypergraph:
    """A vertex and a net for each index; a net holds its index and all it meets in its slice."""
    profile = slice_profile(t)
    w = F.array(*(F.when(F.col("mode") == m, F.col("nnz")).otherwise(0) for m in t.modes)) if weights == "per_mode" else F.array("nnz")
    vertices = profile.select(_vid("mode", "idx").alias("vid"), "mode", "idx", w.alias("w"))
    nets = profile.select(_vid("mode", "idx").alias("nid"), "mode", "idx", F.lit(cost).alias("cost"))
    own = nets.select("nid", F.col("nid").alias("vid"))
    pins = own.unionByName(index_pairs(t).select(_vid("mode", "idx").alias("nid"), _vid("mode2", "idx2").alias("vid")))
    return Hypergraph(vertices, nets, pins)


def fine_hypergraph(t: SparseTensor, rows: bool = True, cost: int = 1, weights: str = "rows_and_load") -> Hypergraph:
    """A vertex for each nonzero, and with rows one for each index; a net holds its index and its slice's nonzeros."""
    n = t.order
    profile = slice_profile(t)
    unit = lambda k: F.array(*(F.lit(int(j == k)) for j in range(n + 1 if rows else 1)))
    vertices = t.nz.select(nz_id(t).alias("vid"), F.lit(0).alias("mode"), F.lit(-1).cast("long").alias("idx"), unit(n if rows else 0).alias("w"))
    if rows:
        w = reduce(lambda a, m: F.when(F.col("mode") == m, unit(m - 1)).otherwise(a), t.modes, unit(0))
        vertices = vertices.unionByName(profile.select(_vid("mode", "idx").alias("vid"), "mode", "idx", w.alias("w")))
    nets = profile.select(_vid("mode", "idx").alias("nid"), "mode", "idx", F.lit(cost).alias("cost"))
    stacked = ", ".join(f"'{m}:' || i{m}" for m in t.modes)
    pins = t.nz.select(*t.ids, nz_id(t).alias("vid")).selectExpr(f"stack({n}, {stacked}) as (nid)", "vid")
    if rows:
        pins = pins.unionByName(nets.select("nid", F.col("nid").alias("vid")))
    return Hypergraph(vertices, nets, pins)


def npartite_graph(t: SparseTensor) -> DataFrame:
    """Edges between indices of different modes that share a nonzero, and how many they share."""
    rows = ", ".join(f"{m}, i{m}, {k}, i{k}" for m in t.modes for k in t.modes if m < k)
    return t.nz.selectExpr(f"stack({t.order * (t.order - 1) // 2}, {rows}) as (mode, idx, mode2, idx2)").groupBy("mode", "idx", "mode2", "idx2").agg(F.count("*").alias("w"))


def edge_cut(graph: DataFrame, owners: DataFrame) -> DataFrame:
    a = owners.withColumnRenamed("owner", "a")
    b = owners.select(F.col("mode").alias("mode2"), F.col("idx").alias("idx2"), F.col("owner").alias("b"))
    return graph.join(a, ["mode", "idx"]).join(b, ["mode2", "idx2"]).agg(F.sum((F.col("a") != F.col("b")).cast("long")).alias("edge_cut"))


def model_size(h: Hypergraph) -> DataFrame:
    one = lambda df, name: df.agg(F.count("*").alias(name))
    return one(h.vertices, "n_vertices").crossJoin(one(h.nets, "n_nets")).crossJoin(one(h.pins, "n_pins"))


def connectivity(h: Hypergraph, part: DataFrame) -> DataFrame:
    """nid, lam: parts that a net touches. part: vid, part."""
    return h.pins.join(part, "vid").groupBy("nid").agg(F.countDistinct("part").alias("lam"))


def cut_size(h: Hypergraph, part: DataFrame) -> DataFrame:
    return connectivity(h, part).join(h.nets.select("nid", "cost"), "nid").agg(F.sum((F.col("lam") - 1) * F.col("cost")).alias("cut"))


def balance(h: Hypergraph, part: DataFrame, parts: int) -> DataFrame:
    """component, w_max, w_avg, eps: for each weight component."""
    per = h.vertices.select("vid", F.posexplode("w").alias("component", "w")).join(part, "vid").groupBy("component", "part").agg(F.sum("w").alias("w"))
    got = per.groupBy("component").agg(F.max("w").alias("w_max"), (F.sum("w") / parts).alias("w_avg"))
    return got.withColumn("eps", F.col("w_max") / F.col("w_avg") - 1)


# partitioner: balanced K-way, minimising the sum of (connectivity - 1) * cost

#: The driver places clusters only while clusters and nets x parts stay below these; nets with most pins go first beyond.
CLUSTERS, CELLS = 20_000, 20_000_000


def weighted(h: Hypergraph) -> DataFrame:
    """vid, kind, w: the one component in which a vertex weighs, and its weight there.

    All models here weigh in one component a vertex (a mode, or nonzeros), so the
    vector constraint is a limit for each kind and part.
    """
    most = F.array_max("w")
    return h.vertices.select("vid", (F.array_position("w", most) - 1).cast("int").alias("kind"), most.cast("long").alias("w"))


def limits(vertices: DataFrame, parts: int, eps: float) -> dict[int, int]:
    """The largest load of a part by kind: (1 + eps) times the mean, and the heaviest vertex at least."""
    rows = vertices.groupBy("kind").agg(F.sum("w").alias("total"), F.max("w").alias("most")).collect()  # a row for each component
    return {r["kind"]: max(int(r["total"] * (1 + eps) / parts), -(-r["total"] // parts), r["most"]) for r in rows}


def _quota(loads: dict[tuple[int, int], int], most: dict[int, int], parts: int) -> list[tuple[int, int, int]]:
    return [(k, p, max(0, cap - loads.get((k, p), 0))) for k, cap in most.items() for p in range(parts)]


def loads_of(vertices: DataFrame, part: DataFrame) -> dict[tuple[int, int], int]:
    """(kind, part) → load: one number for each, whatever the vertices are."""
    rows = vertices.join(part, "vid").groupBy("kind", "part").agg(F.sum("w").alias("w")).collect()
    return {(r["kind"], r["part"]): r["w"] for r in rows}


def fit_into(vertices: DataFrame, wish: DataFrame, parts: int, most: dict[int, int]) -> DataFrame:
    """vid, part: wishes (vid, part, rank) in rising rank until a part is full; what is left fills the free room in a row.

    A part's running load is a window of its own; the rest is numbered by part and
    dealt to intervals of free room, so no task sees all vertices. The last vertex
    of an interval may pass its end.
    """
    spark = vertices.sparkSession
    rows = wish.join(vertices, "vid").withColumn("cap", F.element_at(F.create_map(*(F.lit(x) for kv in most.items() for x in kv)), F.col("kind")))
    over = Window.partitionBy("kind", "part").orderBy("rank", "vid")
    rows = rows.withColumn("load", F.sum("w").over(over.rowsBetween(Window.unboundedPreceding, 0)))
    inside = rows.filter("load <= cap").select("vid", "part")
    rest = rows.filter("load > cap")
    held = {(r["kind"], r["part"]): (r["w"], r["over"]) for r in rows.groupBy("kind", "part").agg(F.coalesce(F.max(F.when(F.col("load") <= F.col("cap"), F.col("load"))), F.lit(0)).alias("w"), F.coalesce(F.sum(F.when(F.col("load") > F.col("cap"), F.col("w"))), F.lit(0)).alias("over")).collect()}
    if not any(o for _, o in held.values()):
        return inside
    starts, gaps = [], []
    for k, cap in most.items():
        total = sum(o for (kk, _), (_, o) in held.items() if kk == k)
        at = 0
        for p in range(parts):
            starts.append((k, p, at))
            at += held.get((k, p), (0, 0))[1]
        free = [(p, max(0, cap - held.get((k, p), (0, 0))[0])) for p in range(parts)]
        short = max(0.0, total - sum(f for _, f in free)) / parts
        at = 0.0
        for p, f in sorted(free, key=lambda x: -x[1]):
            gaps.append((k, p, at, at + f + short))
            at += f + short
    begin = F.broadcast(spark.createDataFrame(starts, "kind int, part int, base long"))
    room = F.broadcast(spark.createDataFrame([g for g in gaps if g[3] > g[2]], "kind int, to int, lo double, hi double"))
    rest = rest.join(begin, ["kind", "part"]).withColumn("g", F.col("base") + F.coalesce(F.sum("w").over(over.rowsBetween(Window.unboundedPreceding, -1)), F.lit(0)))
    rest = rest.join(room, (rest["kind"] == room["kind"]) & (F.col("g") >= F.col("lo")) & (F.col("g") < F.col("hi")), "left")
    return inside.unionByName(rest.select("vid", F.coalesce("to", "part").cast("int").alias("part")))


def _votes(pins: DataFrame, now: DataFrame, tops: int) -> tuple[DataFrame, DataFrame]:
    """Pins with their vertex's label, and each net's most frequent labels: nid, to, n."""
    held = pins.join(now, "vid")
    counts = held.groupBy("nid", "part").agg(F.count("*").alias("n"))
    first = Window.partitionBy("nid").orderBy(F.desc("n"), F.xxhash64("part"))
    return counts, counts.withColumn("k", F.row_number().over(first)).filter(F.col("k") <= tops).select("nid", F.col("part").alias("to"), "n")


def _joined(now: DataFrame, best: DataFrame, vertices: DataFrame, cap, k: int) -> DataFrame:
    """vid, part after a round of label propagation: three quarters of the vertices may join the label they like best, by score while it has room."""
    moves = best.join(now, "vid").join(vertices, "vid").filter((F.col("to") != F.col("part")) & ~still("vid", [k]))
    held = now.join(vertices, "vid").groupBy(F.col("part").alias("to"), "kind").agg(F.sum("w").alias("held"))
    moves = moves.join(held, ["to", "kind"], "left").withColumn("run", F.sum("w").over(Window.partitionBy("to", "kind").orderBy(F.desc("score"), "vid").rowsBetween(Window.unboundedPreceding, 0)))
    moves = moves.filter(F.col("run") + F.coalesce("held", F.lit(0)) <= cap).select("vid", F.col("to").alias("moved"))
    return now.join(moves, "vid", "left").select("vid", F.coalesce("moved", "part").alias("part"))


def clusters_of(h: Hypergraph, vertices: DataFrame, most: dict[int, int], rounds: int, cut) -> DataFrame:
    """vid, part (a cluster's name): vertices join the label that most of their nets prefer, small nets first, while it has room.

    Coarsening by size-constrained label propagation: the clusters are the vertices
    of the coarse level.
    """
    size = cut(h.pins.groupBy("nid").agg(F.count("*").alias("pins")))
    pins = h.pins.join(size.filter("pins > 1"), "nid")
    now = vertices.select("vid", F.col("vid").alias("part"))
    cap = F.element_at(F.create_map(*(F.lit(x) for kv in most.items() for x in kv)), F.col("kind"))
    for k in range(rounds):
        _, top = _votes(pins.select("nid", "vid"), now, 1)
        votes = pins.join(top, "nid").groupBy("vid", "to").agg(F.sum(1 / (F.col("pins") - 1)).alias("score"))
        best = votes.groupBy("vid").agg(F.max_by("to", F.struct("score", F.xxhash64("to"))).alias("to"), F.max("score").alias("score"))
        now = cut(_joined(now, best, vertices, cap, k))
    return now


def place_clusters(loads: np.ndarray, nets: list[np.ndarray], cost: np.ndarray, parts: int, caps: np.ndarray, passes: int = 4) -> np.ndarray:
    """A part of each cluster: heaviest first to the part that holds most of its nets and has room, then moves that gain.

    loads: clusters x kinds; nets: cluster numbers of each net; caps: by kind.
    """
    n = len(loads)
    of: list[list[int]] = [[] for _ in range(n)]
    for k, members in enumerate(nets):
        for c in members:
            of[c].append(k)
    own = [np.array(x, np.int64) for x in of]
    count, room = np.zeros((len(nets), parts), np.int32), np.tile(caps, (parts, 1)).astype(float)
    part = np.full(n, -1)
    seen = np.zeros(n)  # how much of a cluster's nets is placed already
    share = np.array([1 / len(x) for x in nets]) * cost if len(nets) else np.zeros(0)
    present = np.zeros((len(nets), parts))  # count > 0, as it is summed for each cluster
    short = [x[[len(nets[k]) <= 64 for k in x]] if len(x) else x for x in own]
    todo, left = np.ones(n, bool), n
    heavy = loads.sum(1)
    by_weight = iter(np.argsort(-heavy, kind="stable"))
    near: list[tuple[float, int]] = []
    while left:
        c = -1
        while near and c < 0:
            score, x = heapq.heappop(near)
            if todo[x] and -score == seen[x]:
                c = x
        while c < 0:
            x = int(next(by_weight))
            c = x if todo[x] else -1
        todo[c], left = False, left - 1
        pull = cost[own[c]] @ present[own[c]]
        fits = (room >= loads[c]).all(1)
        free = (room / np.maximum(caps, 1)).min(1)
        score = np.where(fits, pull + 1e-6 * free, -1e18 + free)
        p = int(np.argmax(score))
        part[c] = p
        room[p] -= loads[c]
        count[own[c], p] += 1
        present[own[c], p] = 1
        if len(short[c]):
            beside = np.concatenate([nets[k] for k in short[c]])
            np.add.at(seen, beside, np.repeat(share[short[c]], [len(nets[k]) for k in short[c]]))
            for x in np.unique(beside[todo[beside]]).tolist():
                heapq.heappush(near, (-seen[x], x))
    for _ in range(passes):
        moved = 0
        for c in range(n):
            if not len(own[c]):
                continue
            a, mine = part[c], cost[own[c]]
            gain = mine[count[own[c], a] == 1].sum() - mine.sum() + mine @ present[own[c]]
            gain = np.where((room >= loads[c]).all(1), gain, -np.inf)
            gain[a] = 0
            p = int(np.argmax(gain))
            if gain[p] > 0:
                part[c], moved = p, moved + 1
                room[a] += loads[c]
                room[p] -= loads[c]
                count[own[c], a] -= 1
                count[own[c], p] += 1
                present[own[c], a], present[own[c], p] = count[own[c], a] > 0, 1
        if not moved:
            break
    return part


def still(vid: str, rounds) -> F.Column:
    """Vertices that sit still in all of these rounds of label propagation."""
    return reduce(lambda a, k: a & (F.xxhash64(vid, F.lit(k)) % 4 == 0), rounds, F.lit(True))


def owners_of_clusters(held: DataFrame, weight: DataFrame, parts: int, most: dict[int, int]) -> DataFrame | None:
    """cluster, part as the driver places them; None where they are too many for it. held: nid, part (a cluster); weight: part, kind, w."""
    if weight.select("part").distinct().count() > CLUSTERS:
        return None
    spark, kind = weight.sparkSession, weight.schema["part"].dataType.simpleString()
    names = {r["part"]: i for i, r in enumerate(weight.select("part").distinct().orderBy("part").collect())}
    kinds = sorted(most)
    loads = np.zeros((len(names), len(kinds)))
    for r in weight.collect():
        loads[names[r["part"]], kinds.index(r["kind"])] = r["w"]
    met = held.groupBy("nid").agg(F.collect_set("part").alias("met")).filter("size(met) > 1")  # clusters, at most CLUSTERS
    alike = met.select(F.array_sort("met").alias("met")).groupBy("met").agg(F.count("*").alias("cost"))
    some = alike.orderBy(F.desc(F.col("cost") * F.size("met")), "met").limit(max(1, CELLS // parts)).collect()
    nets = [np.array([names[x] for x in r["met"]]) for r in some]
    part = place_clusters(loads, nets, np.array([float(r["cost"]) for r in some]), parts, np.array([most[k] for k in kinds], float))
    return spark.createDataFrame([(name, int(part[i])) for name, i in names.items()], f"cluster {kind}, part int")


def start_by_clusters(h: Hypergraph, vertices: DataFrame, parts: int, most: dict[int, int], cut, grain: int = 8, rounds: int = 4) -> DataFrame | None:
    """vid, part from clusters that the driver places; None where they are too many for it."""
    clusters = clusters_of(h, vertices, {k: max(1, -(-cap // grain)) for k, cap in most.items()}, rounds, cut)
    weight = cut(clusters.join(vertices, "vid").groupBy("part", "kind").agg(F.sum("w").alias("w")))
    owner = owners_of_clusters(h.pins.join(clusters, "vid").select("nid", "part"), weight, parts, most)
    if owner is None:
        return None
    wish = clusters.withColumnRenamed("part", "cluster").join(F.broadcast(owner), "cluster").select("vid", "part", F.xxhash64("cluster").alias("rank"))
    return cut(fit_into(vertices, wish, parts, most))


def cut_of(h: Hypergraph, part: DataFrame) -> int:
    return int(cut_size(h, part).first()[0] or 0)


def _accepted(gain: DataFrame, vertices: DataFrame, now: DataFrame, parts: int, most: dict[int, int]) -> DataFrame:
    """vid, moved: moves (vid, to, gain) best first while the part they go to has room in their kind."""
    room = F.broadcast(vertices.sparkSession.createDataFrame(_quota(loads_of(vertices, now), most, parts), "kind int, to int, room long"))  # kinds x parts rows
    order = Window.partitionBy("kind", "to").orderBy(F.desc("gain"), "vid").rowsBetween(Window.unboundedPreceding, 0)
    return gain.join(vertices, "vid").join(room, ["kind", "to"]).withColumn("run", F.sum("w").over(order)).filter("run <= room").select("vid", F.col("to").cast("int").alias("moved"))


def move_round(h: Hypergraph, vertices: DataFrame, now: DataFrame, parts: int, most: dict[int, int], seed: int) -> DataFrame:
    """vid, moved: vertices whose move lowers the cut, best first while the part they go to has room in their kind.

    A net's two most frequent parts are what its vertices may move to; each vertex
    takes the one that most of its nets prefer, and its gain is what the nets it
    leaves save less what the nets it enters cost. Only counts of (net, part) are
    joined. Half of the vertices may move in a round.
    """
    counts, tops = _votes(h.pins, now, 2)
    held = h.pins.join(h.nets.select("nid", "cost"), "nid").join(now, "vid")
    wish = held.join(tops, "nid").filter("to <> part").groupBy("vid", "to").agg(F.sum("cost").alias("liked"), F.sum("n").alias("n"))
    wish = wish.groupBy("vid").agg(F.max_by("to", F.struct("liked", "n", F.xxhash64("to"))).alias("to")).filter(F.xxhash64("vid", F.lit(seed)) % 2 == 0)
    own = held.join(wish, "vid").join(counts, ["nid", "part"]).withColumnRenamed("n", "here")
    there = counts.select("nid", F.col("part").alias("to"), F.col("n").alias("there"))
    gain = own.join(there, ["nid", "to"], "left").groupBy("vid", "to").agg(F.sum(F.when(F.col("here") == 1, F.col("cost")).otherwise(0) - F.when(F.col("there").isNull(), F.col("cost")).otherwise(0)).alias("gain")).filter("gain > 0")
    return _accepted(gain, vertices, now, parts, most)


def refine_parts(h: Hypergraph, vertices: DataFrame, start: DataFrame, parts: int, most: dict[int, int], rounds: int, cut) -> tuple[DataFrame, int]:
    """The best of the start and of what rounds of moves make of it, and its cut."""
    best, best_cut, now = start, cut_of(h, start), start
    for k in range(rounds):
        moves = move_round(h, vertices, now, parts, most, k)
        now = cut(now.join(moves, "vid", "left").select("vid", F.coalesce("moved", "part").cast("int").alias("part")))
        got = cut_of(h, now)
        if got < best_cut:
            best, best_cut = now, got
        elif got > best_cut * 1.02:
            break
    return best, best_cut


def partition_hypergraph(h: Hypergraph, parts: int, eps: float = 0.05, rounds: int = 2, starts: list[DataFrame] | None = None, cut=None) -> DataFrame:
    """vid, part. Multilevel: clusters, placed on the driver and projected back, or a given start if it cuts less, then rounds of moves.

    A given start that is over the limits is fitted into them before moves; loads of
    every kind stay within limits() but for the last vertices of a part.
    """
    cut = cut or Cut(h.pins.sparkSession).table
    h = Hypergraph(h.vertices, cut(h.nets), cut(h.pins))
    vertices = cut(weighted(h))
    most = limits(vertices, parts, eps)
    made = start_by_clusters(h, vertices, parts, most, cut)
    tried = [x for x in (made, *(starts or [])) if x is not None]
    if not tried:
        tried = [cut(fit_into(vertices, vertices.select("vid", F.pmod(F.xxhash64("vid"), F.lit(parts)).cast("int").alias("part"), F.lit(0).alias("rank")), parts, most))]
    start = min((cut_of(h, x), i, x) for i, x in enumerate(tried))[2]
    if any(w > most[k] for (k, _), w in loads_of(vertices, start).items()):
        start = cut(fit_into(vertices, start.withColumn("rank", F.lit(0)), parts, most))
    return refine_parts(h, vertices, start, parts, most, rounds, cut)[0]


def block_cut(t: SparseTensor, parts_of: DataFrame) -> int:
    """Sum of (connectivity - 1) over all nets for a part of each nonzero."""
    rows = ", ".join(f"{m}, i{m}" for m in t.modes)
    lam = parts_of.selectExpr("part", f"stack({t.order}, {rows}) as (mode, idx)").groupBy("mode", "idx").agg(F.countDistinct("part").alias("lam"))
    return int(lam.agg(F.sum(F.col("lam") - 1)).first()[0] or 0)


#: A nonzero's place in a start by blocks is one number: tier, key, piece of a large slice, and share of the piece.
KEY_BITS, PIECES, SHARES = 34, 1024, 100_003
#: Slices of a mode whose sizes are broadcast.
SHORT = 2_000_000


@dataclass
class Blocks:
    """Equal blocks by tier and key: columns of both, slices dealt to pieces, and the places at which parts 1.. begin."""

    tier: str
    key: str
    large: np.ndarray
    begins: np.ndarray


def _places(tier: np.ndarray, key: np.ndarray, h: np.ndarray, large: np.ndarray) -> np.ndarray:
    code = (tier.astype(np.int64) << KEY_BITS) | key
    at = np.minimum(np.searchsorted(large, code), max(len(large) - 1, 0))
    piece = np.where(large[at] == code, h % PIECES, 0) if len(large) else 0
    return (((code * PIECES) | piece) << 17) | ((h // PIECES) % SHARES)


def _blocks(t: SparseTensor, df: DataFrame, size: DataFrame, parts: int, tier: str, key: str) -> Blocks:
    """The rule of equal blocks. df: ids, tier and key; size: tier, key, n.

    A slice that is no small share of a block is dealt to 1,024 pieces by the
    hash of its nonzeros, so that the blocks it is cut into are equal, too. The
    driver gets large slices (8 x parts at most) and where parts begin; nonzeros
    find their part among these without a join.
    """
    if max(t.shape) >= 1 << KEY_BITS:
        raise ValueError("a mode is too long for blocks")
    spark = df.sparkSession
    tiers = {r["tier"]: r["n"] for r in size.groupBy("tier").agg(F.sum("n").alias("n")).collect()}  # a number for each tier
    total = max(sum(tiers.values()), 1)
    big = F.col("n") * 8 * parts > total
    large = [(r["tier"], r["key"]) for r in size.filter(big).select("tier", "key").collect()]
    load = size.filter(~big).select(F.col("tier").alias("mode"), (F.col("key") * PIECES).alias("idx"), F.col("n").alias("nnz"))
    if large:
        found = df.select(F.col(tier).alias("tier"), F.col(key).alias("key"), *t.ids).join(F.broadcast(spark.createDataFrame(large, "tier int, key long")), ["tier", "key"])
        piece = F.col("key") * PIECES + lcg(*(F.col(c) for c in t.ids)) % PIECES
        load = load.unionByName(found.groupBy(F.col("tier").alias("mode"), piece.alias("idx")).agg(F.count("*").alias("nnz")))
    base = reduce(lambda c, k: F.when(F.col("mode") == k, sum(n for j, n in tiers.items() if j < k)).otherwise(c), tiers, F.lit(0))
    load = running_load(load).select("mode", "idx", "nnz", (F.col("before") + base).alias("b"))
    ceil = lambda x, by: f"(({x}) + ({by}) - 1) div ({by})"
    over = load.withColumns({"lo": F.expr(ceil(f"b * {parts}", total)), "hi": F.expr(ceil(f"(b + nnz) * {parts}", total)) - 1}).filter(f"hi >= lo and hi >= 1 and lo < {parts}")
    over = over.select("mode", "idx", "nnz", "b", F.explode(F.sequence(F.greatest("lo", F.lit(1)), F.least("hi", F.lit(parts - 1)))).alias("q"))
    rows = over.select("mode", "idx", F.expr(ceil(f"(q * {total} - b * {parts}) * {SHARES}", f"nnz * {parts}")).alias("share")).collect()  # parts - 1 rows
    begins = np.sort(np.array([(((r["mode"] << KEY_BITS) * PIECES + r["idx"]) << 17) + r["share"] for r in rows], np.int64))
    return Blocks(tier, key, np.sort(np.array([(a << KEY_BITS) | k for a, k in large], np.int64)), begins)


def _in_blocks(t: SparseTensor, df: DataFrame, rules: list[Blocks]) -> DataFrame:
    """ids and, for each rule, its part p0..: all rules in one scan."""
    ids, names = t.ids, [f"p{k}" for k in range(len(rules))]

    def run(batches):
        for b in batches:
            col = lambda c: b.column(c).to_numpy(zero_copy_only=False)
            h = col("h")
            got = [np.searchsorted(r.begins, _places(col(r.tier), col(r.key), h, r.large), side="right") for r in rules]
            yield pa.RecordBatch.from_arrays([*(b.column(c) for c in ids), *(pa.array(x.astype(np.int32)) for x in got)], [*ids, *names])

    more = dict.fromkeys(c for r in rules for c in (r.tier, r.key) if c not in ids)
    return df.select(*ids, *more, lcg(*(F.col(c) for c in ids)).alias("h")).mapInArrow(run, ", ".join([*(f"{c} long" for c in ids), *(f"{c} int" for c in names)]))


def _sizes(profile: DataFrame, mode: int) -> DataFrame:
    return profile.filter(F.col("mode") == mode).select(F.lit(0).alias("tier"), F.col("idx").alias("key"), F.col("nnz").alias("n"))


def _flat(t: SparseTensor) -> DataFrame:
    return t.nz.select(*t.ids, F.lit(0).alias("flat"))


def _tiers(t: SparseTensor, df: DataFrame, profile: DataFrame, parts: int) -> DataFrame:
    """Adds tier and key: blocks along the two longest modes a and b, by the size of a nonzero's slice of a.

    A slice of one nonzero is never cut, so its nonzero stands with its slice of b.
    Slices of parts / 2 nonzeros and more touch most parts anyway, so theirs stand
    with b as well, in fewer parts. The others are blocks along a. Each tier has
    parts of its own, so a slice of b meets few parts in the first and the last.
    """
    a, b = sorted(t.modes, key=lambda m: -t.shape[m - 1])[:2]
    tier = F.when(F.col("nnz") == 1, 0).when(F.col("nnz") < max(2, parts // 2), 1).otherwise(2)
    size = profile.filter(F.col("mode") == a).select(F.col("idx").alias(f"i{a}"), tier.alias("tier"))
    df = df.join(F.broadcast(size) if t.shape[a - 1] <= SHORT else size, f"i{a}")
    return df.withColumn("key", F.when(F.col("tier") == 1, F.col(f"i{a}")).otherwise(F.col(f"i{b}")))


def _start(t: SparseTensor, mode: int, parts: int) -> DataFrame:
    """vid, part: nonzeros in equal blocks along a mode; a slice larger than a block is cut by the hash of its nonzeros."""
    rule = _blocks(t, _flat(t), _sizes(slice_profile(t), mode), parts, "flat", f"i{mode}")
    return _in_blocks(t, _flat(t), [rule]).select(nz_id(t).alias("vid"), F.col("p0").alias("part"))


def _tiered_start(t: SparseTensor, parts: int) -> DataFrame:
    """vid, part: blocks in tiers along the two longest modes."""
    df = _tiers(t, t.nz.select(*t.ids), slice_profile(t), parts)
    rule = _blocks(t, df, df.groupBy("tier", "key").agg(F.count("*").alias("n")), parts, "tier", "key")
    return _in_blocks(t, df, [rule]).select(nz_id(t).alias("vid"), F.col("p0").alias("part"))


# the fine model with a row for each nonzero that holds all its nets (i1..iN): pins are neither stored nor joined


def id_bits(t: SparseTensor) -> list[int]:
    return [max(1, (n - 1).bit_length()) for n in t.shape]


def packs(t: SparseTensor) -> bool:
    """Whether all ids of a nonzero fit into one number."""
    return sum(id_bits(t)) <= 63


def pin(t: SparseTensor):
    """A nonzero's ids in one number where they fit, else as a struct: rows that are exchanged stay narrow."""
    if not packs(t):
        return F.struct(*t.ids)
    bits = id_bits(t)
    return reduce(lambda a, b: a.bitwiseOR(b), (F.shiftleft(F.col(c), sum(bits[:k])) for k, c in enumerate(t.ids)))


def id_of(t: SparseTensor, mode: int, name: str = "pin"):
    """The id along a mode of a pin."""
    if not packs(t):
        return F.col(f"{name}.i{mode}").alias(f"i{mode}")
    bits = id_bits(t)
    return F.shiftrightunsigned(name, sum(bits[: mode - 1])).bitwiseAND(F.lit((1 << bits[mode - 1]) - 1)).cast("long").alias(f"i{mode}")


def ids_of(t: SparseTensor, name: str = "pin") -> list:
    return [id_of(t, m, name) for m in t.modes]


def by_net(t: SparseTensor, df: DataFrame, *carry: str, modes: list[int] | None = None) -> DataFrame:
    """net and the carried columns, for each mode of each nonzero. A net's number is its index after all indices of the modes before."""
    modes = modes or t.modes
    rows = ", ".join(f"i{m} + {sum(t.shape[: m - 1])}L" for m in modes)
    return df.selectExpr(*carry, f"stack({len(modes)}, {rows}) as (net)")


def tally(t: SparseTensor, state: DataFrame, modes: list[int] | None = None, only: DataFrame | None = None) -> DataFrame:
    """net, part, n, and the pin where n is 1. Rows of a part lie together, so most pins are counted before the exchange. only: the nets to count."""
    pins = by_net(t, state.withColumn("pin", pin(t)), "part", "pin", modes=modes)
    if only is not None:
        pins = pins.join(only, "net", "left_semi")
    got = pins.groupBy("net", "part").agg(F.count("*").alias("n"), F.min("pin").alias("pin"))
    return got.select("net", "part", "n", F.when(F.col("n") == 1, F.col("pin")).alias("pin"))


def tallied(t: SparseTensor, state: DataFrame, cut) -> tuple[DataFrame, list[DataFrame]]:
    """The tally as stored, and its tables: a mode at a time, so that shuffle files of one mode alone are held."""
    made = []
    for m in t.modes:
        made.append(cut(tally(t, state, [m])))
        let_go(t.nz.sparkSession)
    return reduce(DataFrame.unionByName, made), made


def by_part(t: SparseTensor, placed: DataFrame) -> DataFrame:
    """ids, part, those of a part together; exchanged as pins."""
    return placed.select(pin(t).alias("pin"), "part").repartition("part").select(*ids_of(t), "part")


def best_start(t: SparseTensor, parts: int, cut) -> DataFrame:
    """ids, part: the start by blocks that cuts least; every mode's, and tiers along the two longest.

    A distinct count of (net, part) is the cut but for a constant. Sketches of all
    nonzeros leave out starts that cut clearly more; the others are counted.
    """
    spark = t.nz.sparkSession
    profile, flat = cut(slice_profile(t)), _flat(t)
    rules, sizes = [_blocks(t, flat, _sizes(profile, m), parts, "flat", f"i{m}") for m in t.modes], None
    if t.order > 1:
        flat = _tiers(t, flat, profile, parts)
        sizes = cut(flat.groupBy("tier", "key").agg(F.count("*").alias("n")))
        let_go(spark)
        rules.append(_blocks(t, flat, sizes, parts, "tier", "key"))
    tried, ks = _in_blocks(t, flat, rules), range(len(rules))
    met = lambda k: reduce(lambda a, b: a + b, (F.approx_count_distinct(F.col(c) * parts + F.col(f"p{k}"), 0.02) for c in t.ids))
    about = tried.agg(*(met(k).alias(f"p{k}") for k in ks)).first()
    near = [k for k in ks if about[k] <= 1.15 * min(about)]
    near = [k for k in near if about[k] not in about[:k]]  # equal blocks have equal sketches
    exact = dict.fromkeys(near, 0)
    for k in near if len(near) > 1 else []:
        pins = by_net(t, _in_blocks(t, flat, [rules[k]]), "p0")
        exact[k] = pins.select((F.col("net") * parts + F.col("p0")).alias("met")).distinct().count()
        let_go(spark)
    rule = rules[min(near, key=lambda k: (exact[k], k))]
    state = cut(by_part(t, _in_blocks(t, flat, [rule]).withColumnRenamed("p0", "part")))
    let_go(spark, profile, *([] if sizes is None else [sizes]))
    return state


def numbered(t: SparseTensor, state: DataFrame, cut) -> DataFrame:
    """ids, vid: a number of each nonzero, its pin where ids fit into one."""
    if packs(t):
        return state.select(*t.ids, pin(t).alias("vid"))
    return cut(state.select(*t.ids, F.monotonically_increasing_id().alias("vid")))


def cluster_start(t: SparseTensor, state: DataFrame, n: int, parts: int, most: int, cut, grain: int = 8, rounds: int = 4) -> DataFrame | None:
    """ids, part from clusters as start_by_clusters makes them; None as soon as it is sure that they will be too many for the driver.

    A vertex that sits still in all rounds to come keeps its label, so the labels of
    those are clusters at the end, and are counted before each round.
    """
    if n > 2 * CLUSTERS * 4**rounds:  # twice as many as may be sit still in all rounds
        return None
    spark, cap = t.nz.sparkSession, max(1, -(-most // grain))
    slim = [] if packs(t) else t.ids  # ids are in vid, or beside it
    whole = lambda df: df if slim else df.select(*ids_of(t, "vid"), *df.columns)
    first = numbered(t, state, cut).withColumn("label", F.col("vid"))
    now, stored = first.select(*slim, "vid", "label"), None
    for k in range(rounds):
        if now.filter(still("vid", range(k, rounds))).select("label").distinct().limit(CLUSTERS + 1).count() > CLUSTERS:
            let_go(spark, *([] if stored is None else [stored]))
            return None
        labels = by_net(t, whole(now), "label")
        if k:
            counts = labels.groupBy("net", "label").agg(F.count("*").alias("n")).groupBy("net")
            nets = counts.agg(F.sum("n").alias("pins"), F.max_by("label", F.struct("n", F.xxhash64("label"))).alias("to"))
        else:  # each has a label of its own
            nets = labels.groupBy("net").agg(F.count("*").alias("pins"), F.max_by("label", F.xxhash64("label")).alias("to"))
        nets = cut(nets.filter("pins > 1"))
        let_go(spark)
        asks = whole(now)
        for m in t.modes:
            own = nets.select((F.col("net") - sum(t.shape[: m - 1])).alias(f"i{m}"), (1 / (F.col("pins") - 1)).alias(f"s{m}"), F.col("to").alias(f"t{m}")).filter(F.col(f"i{m}").between(0, t.shape[m - 1] - 1))
            asks = asks.join(F.broadcast(own) if t.shape[m - 1] <= SHORT else own, f"i{m}", "left")
        score = lambda m: reduce(lambda a, b: a + b, (F.when(F.col(f"t{j}") == F.col(f"t{m}"), F.col(f"s{j}")).otherwise(0.0) for j in t.modes))
        vote = lambda m: F.when(F.col(f"t{m}").isNotNull(), F.struct(score(m).alias("score"), F.xxhash64(f"t{m}").alias("tie"), F.col(f"t{m}").alias("to")))
        asks = asks.select(*slim, "vid", "label", (F.greatest(*map(vote, t.modes)) if t.order > 1 else vote(1)).alias("v"))
        asks = asks.select(*slim, "vid", "label", F.col("v.score").alias("score"), F.when(~still("vid", [k]) & (F.col("v.to") != F.col("label")), F.col("v.to")).alias("to"))
        held = now.groupBy(F.col("label").alias("to")).agg(F.count("*").alias("held"))
        moves = asks.filter("to is not null").join(held, "to", "left").withColumn("run", F.row_number().over(Window.partitionBy("to").orderBy(F.desc("score"), "vid")))
        moves = moves.select(*slim, "vid", F.when(F.col("run") + F.coalesce("held", F.lit(0)) <= cap, F.col("to")).otherwise(F.col("label")).alias("label"))
        now = cut(asks.filter("to is null").select(*slim, "vid", "label").unionByName(moves))
        let_go(spark, nets, *([] if stored is None else [stored]))
        stored = now
    weight = cut(now.groupBy(F.col("label").alias("part")).agg(F.count("*").alias("w")).select("part", F.lit(0).alias("kind"), "w"))
    owner = owners_of_clusters(by_net(t, whole(now), "label").select(F.col("net").alias("nid"), F.col("label").alias("part")), weight, parts, {0: most})
    if owner is None:
        let_go(spark, stored, weight)
        return None
    placed = now.join(F.broadcast(owner), now["label"] == owner["cluster"]).select(*slim, "vid", "part", F.xxhash64("cluster").alias("rank"))
    return fitted(t, whole(cut(placed)), parts, most, cut)


def fitted(t: SparseTensor, placed: DataFrame, parts: int, most: int, cut) -> DataFrame:
    """ids, part within the limit. placed: ids, vid, part, rank."""
    vertices = placed.select("vid", F.lit(0).alias("kind"), F.lit(1).cast("long").alias("w"))
    part = fit_into(vertices, placed.select("vid", "part", "rank"), parts, {0: most})
    return cut(by_part(t, placed.select(*t.ids, "vid").join(part, "vid")))


def of_mode(t: SparseTensor, counts: DataFrame, mode: int) -> DataFrame:
    """The tally of a mode, with its index in place of the net."""
    first = sum(t.shape[: mode - 1])
    return counts.filter(F.col("net").between(first, first + t.shape[mode - 1] - 1)).withColumn(f"i{mode}", F.col("net") - first).drop("net")


def top_parts(t: SparseTensor, counts: DataFrame, mode: int) -> DataFrame:
    """i<m>, and of each slice that lies in several parts its two most frequent a<m> and b<m>, their nonzeros na<m> and nb<m>, and whether there are more parts."""
    c = f"i{mode}"
    order = Window.partitionBy(c).orderBy(F.desc("n"), F.xxhash64("part"))
    rows = of_mode(t, counts, mode).select(c, "part", "n").withColumn("k", F.row_number().over(order)).filter("k <= 3")
    at = lambda k, x: F.max(F.when(F.col("k") == k, F.col(x)))
    top = rows.groupBy(c).agg(at(1, "part").alias(f"a{mode}"), at(2, "part").alias(f"b{mode}"), at(1, "n").alias(f"na{mode}"), at(2, "n").alias(f"nb{mode}"), (F.max("k") == 3).alias(f"more{mode}"))
    return top.filter(f"b{mode} is not null")


def _wishes(t: SparseTensor, df: DataFrame) -> DataFrame:
    """pin, to, gain, open1..: the part that most of a nonzero's nets prefer, its gain if that part is in all nets left open, and whether a net is. df: pin, own, saved and top_parts of each mode."""
    modes = t.modes

    def run(batches):
        for b in batches:
            col = lambda c: b.column(c).to_numpy(zero_copy_only=False)
            own, tops = col("own"), [[col(f"{x}{m}") for x in ("a", "b", "na", "nb")] for m in modes]
            best = to, liked, n, tie = [np.full(len(own), -1, np.int64) for _ in range(4)]
            for c in (x for top in tops for x in top[:2]):
                new = [c, sum(((c == a) | (c == b)).astype(np.int64) for a, b, _, _ in tops), sum(np.where(c == a, na, np.where(c == b, nb, 0)) for a, b, na, nb in tops), (c + 1) * 48271 % 65537]
                better = (new[1] > liked) | ((new[1] == liked) & ((new[2] > n) | ((new[2] == n) & (new[3] > tie))))
                for old, x in zip(best, new):
                    np.copyto(old, x, where=better & (c >= 0) & (c != own))
            inside = [(to == a) | (to == b) for a, b, _, _ in tops]
            more = [col(f"more{m}") for m in modes]
            gain = col("saved") - sum((~i & ~x).astype(np.int64) for i, x in zip(inside, more))
            got = [b.column("pin"), pa.array(to.astype(np.int32)), pa.array(gain), *(pa.array(~i & x) for i, x in zip(inside, more))]
            keep = pa.array(to >= 0)
            yield pa.RecordBatch.from_arrays(got, ["pin", "to", "gain", *(f"open{m}" for m in modes)]).filter(keep)

    known = [F.coalesce(F.col(f"{x}{m}").cast("long"), F.lit(-1)).alias(f"{x}{m}") for m in t.modes for x in ("a", "b", "na", "nb")]
    more = [F.coalesce(f"more{m}", F.lit(False)).alias(f"more{m}") for m in t.modes]
    kind = df.schema["pin"].dataType.simpleString()
    return df.select("pin", "own", "saved", *known, *more).mapInArrow(run, f"pin {kind}, to int, gain long, {', '.join(f'open{m} boolean' for m in t.modes)}")


def move_nonzeros(t: SparseTensor, counts: DataFrame, loads: dict[int, int], parts: int, most: int, seed: int, cut=None) -> DataFrame:
    """ids, moved, stored: the moves of move_round. Only a nonzero that is alone in its part for one of its nets can gain, so counts alone are read.

    Each has its nets' most frequent parts beside it, so what it likes best and most
    of what it would gain is known in its row; only nets of more parts are looked up,
    and only while there is something to gain.
    """
    spark = counts.sparkSession
    cut = cut or Cut(spark).table
    alone = counts.filter("n = 1").filter(F.xxhash64("pin", F.lit(seed)) % 2 == 0).groupBy("pin", F.col("part").alias("own")).agg(F.count("*").alias("saved"))
    wish = alone = cut(alone)
    let_go(spark)
    tops = []
    for m in t.modes:
        tops.append(cut(top_parts(t, counts, m)))
        let_go(spark)
        wish = wish.withColumn(f"i{m}", id_of(t, m)).join(F.broadcast(tops[-1]) if tops[-1].count() <= SHORT // 2 else tops[-1], f"i{m}", "left").drop(f"i{m}")
    last = wish = cut(_wishes(t, wish).filter("gain > 0"))
    let_go(spark, alone, *tops)
    for m in sorted(t.modes, key=lambda m: t.shape[m - 1]):
        key = [f"i{m}", "to"]
        wish = wish.withColumn(f"i{m}", id_of(t, m))
        asked = cut(wish.filter(f"open{m}").select(*key).distinct())
        near = F.broadcast if asked.count() <= SHORT // 4 else lambda df: df
        found = of_mode(t, counts, m).select(f"i{m}", F.col("part").alias("to")).join(near(asked), key, "left_semi").withColumn("hit", F.lit(True))
        wish = wish.join(near(found), key, "left").withColumn("gain", F.col("gain") - (F.col(f"open{m}") & F.col("hit").isNull()).cast("int")).filter("gain > 0").drop(f"i{m}", f"open{m}", "hit")
        wish, old = cut(wish), last
        let_go(spark, asked, old)
        last = wish
    room = F.broadcast(spark.createDataFrame([(p, max(0, most - loads.get(p, 0))) for p in range(parts)], "to int, room long"))  # a row for each part
    order = Window.partitionBy("to").orderBy(F.desc("gain"), "pin")
    moves = cut(wish.join(room, "to").withColumn("run", F.row_number().over(order)).filter("run <= room").select(*ids_of(t), F.col("to").alias("moved")))
    let_go(spark, last)
    return moves


def partition_nonzeros(t: SparseTensor, parts: int, eps: float, rounds: int, cut) -> tuple[DataFrame, DataFrame]:
    """ids, part of the nonzeros, and their tally. As partition_hypergraph does it for the fine model without rows, from the starts by blocks.

    A few moves stay a table of their own, and only their nets are counted again:
    neither the nonzeros nor the tally is stored twice.
    """
    spark = t.nz.sparkSession
    state = best_start(t, parts, cut)
    n = state.count()
    most = max(int(n * (1 + eps) / parts), -(-n // parts), 1)
    loads = lambda df: {r["part"]: r["count"] for r in df.groupBy("part").count().collect()}
    if any(w > most for w in loads(state).values()):
        old, state = state, fitted(t, numbered(t, state, cut).join(state, t.ids).withColumn("rank", F.lit(0)), parts, most, cut)
        let_go(spark, old)
    counts, made = tallied(t, state, cut)
    best = counts.count(), state, counts, [state, *made]  # the cut and the number of nets together, and the tables that hold it
    other = cluster_start(t, state, n, parts, most, cut)
    if other is not None:
        counts, made = tallied(t, other, cut)
        got = counts.count(), other, counts, [other, *made]
        best, got = (got, best) if got[0] < best[0] else (best, got)
        let_go(spark, *got[3])
    now, nets = best, best[2].select("net").distinct().count()
    for k in range(rounds):
        moves = move_nonzeros(t, now[2], loads(now[1]), parts, most, k, cut)
        few = moves.count()
        if not few:
            continue
        if few * t.order <= SHORT // 4:
            state = now[1].join(F.broadcast(moves), t.ids, "left").select(*t.ids, F.coalesce("moved", "part").alias("part"))
            met = cut(by_net(t, moves).distinct())
            fresh = cut(tally(t, state, only=F.broadcast(met)))
            counts, made = now[2].join(F.broadcast(met), "net", "left_anti").unionByName(fresh), [*now[3], moves, met, fresh]
        else:
            state = cut(now[1].join(moves, t.ids, "left").select(*t.ids, F.coalesce("moved", "part").alias("part")))
            let_go(spark, moves)
            counts, made = tallied(t, state, cut)
            made = [state, *made]
        old, now = now, (counts.count(), state, counts, made)
        let_go(spark)
        if now[0] < best[0]:
            best, old = now, best
        let_go(spark, *(x for x in old[3] if not any(x is y for y in (*best[3], *now[3]))))
        if now[0] - nets > 1.02 * (best[0] - nets):
            break
    let_go(spark, *(x for x in now[3] if not any(x is y for y in best[3])))
    return best[1].select(*t.ids, "part"), best[2]


def take_part(load: np.ndarray, here: list[int], limit: float) -> int:
    """The least loaded of a row's parts, unless it is overloaded, else the least loaded of all; its load grows."""
    p = min(here, key=lambda q: (load[q], q))
    if load[p] + 1 > max(limit, 1):
        p = int(np.argmin(load))
    load[p] += 1
    return p


def _greedy(t: SparseTensor, sets: DataFrame, parts: int, eps: float) -> DataFrame:
    """Row by row, by falling connectivity: a mode in a task, which holds the parts' loads alone."""

    def run(frames):
        loads: dict[int, np.ndarray] = {}
        for pdf in frames:
            owner = [take_part(loads.setdefault(m, np.zeros(parts, int)), here.tolist(), (1 + eps) * n / parts) for m, here, n in zip(pdf["mode"], pdf["parts"], pdf["n"])]
            yield pd.DataFrame({"mode": pdf["mode"], "idx": pdf["idx"], "owner": owner})

    n = sets.groupBy("mode").agg(F.count("*").alias("n"))  # a row for each mode
    dealt = sets.join(F.broadcast(n), "mode").repartition(t.order, "mode").sortWithinPartitions("mode", F.size("parts").desc(), "idx")
    return dealt.mapInPandas(run, "mode int, idx long, owner int")


def _waves(t: SparseTensor, sets: DataFrame, parts: int, eps: float, waves: int, cut) -> DataFrame:
    """The same rule for all rows of a wave at once, with a part's room as its quota.

    Each row asks for the least loaded part of its set; a part takes rows of most
    connectivity first, up to a share of its room, so that loads rise evenly; the
    others ask again. Rows that no part of their set can take fill the least loaded.
    """
    spark = t.nz.sparkSession
    total = {r["mode"]: r["n"] for r in sets.groupBy("mode").agg(F.count("*").alias("n")).collect()}
    most = {m: max(int(n * (1 + eps) / parts), -(-n // parts)) for m, n in total.items()}
    left, loads, done = cut(sets.select("mode", "idx", "parts")), {}, []
    for k in range(waves):
        table = [(m, p, loads.get((m, p), 0), most[m] - loads.get((m, p), 0)) for m in most for p in range(parts)]
        load = F.broadcast(spark.createDataFrame(table, "mode int, owner int, load long, room long"))  # modes x parts rows
        asks = left.select("mode", "idx", F.size("parts").alias("lam"), F.explode("parts").alias("owner")).join(load, ["mode", "owner"]).filter("room > 0")
        spread = F.xxhash64("idx", "owner", F.lit(k))
        asks = asks.groupBy("mode", "idx", "lam").agg(F.min_by(F.struct("owner", "room"), F.struct("load", spread)).alias("p"))
        order = Window.partitionBy("mode", "p.owner").orderBy(F.desc("lam"), "idx")
        quota = F.ceil(F.col("p.room") * (1.0 if k == waves - 1 else 0.5))
        got = cut(asks.withColumn("k", F.row_number().over(order)).filter(F.col("k") <= quota).select("mode", "idx", F.col("p.owner").alias("owner")))
        taken = {(r["mode"], r["owner"]): r["n"] for r in got.groupBy("mode", "owner").agg(F.count("*").alias("n")).collect()}
        if not taken:
            break
        for key, n in taken.items():
            loads[key] = loads.get(key, 0) + n
        done.append(got)
        left = cut(left.join(got, ["mode", "idx"], "left_anti"))
    out = reduce(DataFrame.unionByName, done) if done else spark.createDataFrame([], "mode int, idx long, owner int")
    if left.limit(1).count():
        free = []
        for m in most:
            at = 0
            for p in sorted(range(parts), key=lambda p: loads.get((m, p), 0)):
                room = most[m] - loads.get((m, p), 0)
                if room > 0:
                    free.append((m, p, at, at + room))
                    at += room
        number = F.row_number().over(Window.partitionBy("mode").orderBy("idx")) - 1  # what is left of a mode after all waves
        room = F.broadcast(spark.createDataFrame(free, "m int, owner int, lo long, hi long"))
        rest = left.withColumn("g", number).join(room, (F.col("mode") == F.col("m")) & (F.col("g") >= F.col("lo")) & (F.col("g") < F.col("hi")))
        out = out.unionByName(rest.select("mode", "idx", "owner"))
    return out


def assign_rows(t: SparseTensor, nz_parts: DataFrame, parts: int, eps: float = 0.05, how: str = "waves", waves: int = 6, cut=None, touch: DataFrame | None = None) -> DataFrame:
    """mode, idx, owner: rows by falling connectivity to the least loaded part that has a nonzero of them, unless it is overloaded.

    waves: quota rounds in parallel, at every size; exact: row by row, a mode in one
    task. touch: mode, idx, part, where the nonzeros' parts are counted already.
    """
    if how not in ("waves", "exact"):
        raise ValueError(how)
    rows = ", ".join(f"{m}, i{m}" for m in t.modes)
    sets = (nz_parts.selectExpr("part", f"stack({t.order}, {rows}) as (mode, idx)") if touch is None else touch).groupBy("mode", "idx").agg(F.array_sort(F.collect_set("part")).alias("parts"))  # at most `parts` entries
    return _greedy(t, sets, parts, eps) if how == "exact" else _waves(t, sets, parts, eps, waves, cut or Cut(t.nz.sparkSession).table)


def _nonzeros(t: SparseTensor, part: DataFrame) -> DataFrame:
    return t.nz.select(*t.ids, nz_id(t).alias("vid")).join(part, "vid").select(*t.ids, F.col("part").cast("int").alias("part"))


def place_fine_hyper(t: SparseTensor, parts: int, eps: float = 0.05, rounds: int = 2, direct: bool = False, cut=None) -> Placement:
    """Fine: in two steps, nonzeros by the partitioner, then rows; direct: both at once, with a limit for each mode's rows.

    Every mode's blocks, and tiers of blocks along the two longest modes, are starts beside the partitioner's own.
    """
    cut = cut or Cut(t.nz.sparkSession).table
    if not direct:
        nz, counts = partition_nonzeros(t, parts, eps, rounds, cut)
        mode = reduce(lambda c, m: F.when(F.col("net") >= sum(t.shape[: m - 1]), m).otherwise(c), t.modes[1:], F.lit(1))
        idx = reduce(lambda c, m: F.when(F.col("mode") == m, F.col("net") - sum(t.shape[: m - 1])).otherwise(c), t.modes[1:], F.col("net"))
        touch = counts.select("part", mode.alias("mode"), "net").select("part", "mode", idx.alias("idx"))
        return Placement(parts, "fine", cut(assign_rows(t, nz, parts, eps, cut=cut, touch=touch)), nz, "fine_hyper")
    starts = [cut(_start(t, m, parts)) for m in t.modes]
    if t.order > 1 and t.nz.limit(1).count():
        starts.append(cut(_tiered_start(t, parts)))
    h = fine_hypergraph(t)
    best = min(((block_cut(t, _nonzeros(t, s)), i, s) for i, s in enumerate(starts)))[2]
    rows = assign_rows(t, cut(_nonzeros(t, best)), parts, eps, cut=cut).select(_vid("mode", "idx").alias("vid"), F.col("owner").alias("part"))
    part = partition_hypergraph(h, parts, eps, rounds, [cut(best.unionByName(rows))], cut)
    owners = h.nets.select("mode", "idx", F.col("nid").alias("vid")).join(part, "vid").select("mode", "idx", F.col("part").cast("int").alias("owner"))
    return Placement(parts, "fine", cut(owners), cut(_nonzeros(t, part)), "fine_hyper_direct")


def refine_placement(t: SparseTensor, old: Placement, delta: DataFrame, rounds: int = 1, eps: float = 0.05, cut=None) -> Placement:
    """After growth: old nonzeros begin where they are, new ones in the part that most of their slices' nonzeros have, then moves."""
    cut = cut or Cut(t.nz.sparkSession).table
    rows = ", ".join(f"{m}, i{m}" for m in t.modes)
    top = cut(old.nz_parts.selectExpr("part", f"stack({t.order}, {rows}) as (mode, idx)").groupBy("mode", "idx", "part").agg(F.count("*").alias("n")).groupBy("mode", "idx").agg(F.max_by("part", F.struct("n", "part")).alias("top")))
    new = delta.select(*t.ids).join(old.nz_parts, t.ids, "left_anti").distinct()
    for m in t.modes:
        new = new.join(top.filter(F.col("mode") == m).select(F.col("idx").alias(f"i{m}"), F.col("top").alias(f"t{m}")), f"i{m}", "left")
    new = new.select(*t.ids, F.coalesce(*(f"t{m}" for m in t.modes), (lcg(*(F.col(c) for c in t.ids)) % old.parts).cast("int")).alias("part"), F.lit(1).alias("rank"))
    h = fine_hypergraph(t, rows=False)
    h = Hypergraph(h.vertices, cut(h.nets), cut(h.pins))
    vertices = cut(weighted(h))
    most = limits(vertices, old.parts, eps)
    wish = old.nz_parts.withColumn("rank", F.lit(0)).unionByName(new).select(nz_id(t).alias("vid"), "part", "rank")
    start = cut(fit_into(vertices, wish, old.parts, most))
    part, _ = refine_parts(h, vertices, start, old.parts, most, rounds, cut)
    nz = cut(_nonzeros(t, part))
    return Placement(old.parts, "fine", assign_rows(t, nz, old.parts, eps, cut=cut), nz, "fine_hyper_refined")


# the coarse model from the nonzeros themselves: a vertex and a net for each index, under one number; pairs of indices are met in a scan and not stored


def met(t: SparseTensor, df: DataFrame, *carry: str) -> DataFrame:
    """net, vid and carried columns for each ordered pair of modes of each nonzero: m stands for the net's mode and k for the vertex's in carry."""
    number = {m: f"i{m} + {sum(t.shape[: m - 1])}L" for m in t.modes}
    names = [c.split(" ")[-1] for c in carry]
    rows = ", ".join(", ".join([number[m], number[k], *(c.split(" ")[0].format(m=m, k=k) for c in carry)]) for m in t.modes for k in t.others(m))
    return df.selectExpr(f"stack({t.order * (t.order - 1)}, {rows}) as ({', '.join(['net', 'vid', *names])})")


def touching(t: SparseTensor, nz: DataFrame, part: DataFrame) -> DataFrame:
    """net, part, n, and the first and last of its vertices there: equal where it has one."""
    pins = met(t, attached(t, nz, part, "p"), "p{k} part").unionByName(part.select(F.col("vid").alias("net"), "vid", "part"))
    return pins.groupBy("net", "part").agg(F.count("*").alias("n"), F.min("vid").alias("lo"), F.max("vid").alias("hi"))


def cluster_indices(t: SparseTensor, nz: DataFrame, vertices: DataFrame, parts: int, most: dict[int, int], cut, grain: int = 8, rounds: int = 4) -> DataFrame | None:
    """vid, part: start_by_clusters for the coarse model, where an index votes once for each nonzero of a slice; None as soon as clusters are sure to be too many."""
    now = vertices.select("vid", F.col("vid").alias("part"))
    cap = F.element_at(F.create_map(*(F.lit(x) for k, c in most.items() for x in (k, max(1, -(-c // grain))))), F.col("kind"))
    for k in range(rounds):
        if now.filter(still("vid", range(k, rounds))).select("part").distinct().limit(CLUSTERS + 1).count() > CLUSTERS:
            return None
        nets = touching(t, nz, now).groupBy("net").agg(F.sum("n").alias("pins"), F.max_by("part", F.struct("n", F.xxhash64("part"))).alias("to"))
        top = cut(nets.filter("pins > 1").select(F.col("net").alias("vid"), "to", (1 / (F.col("pins") - 1)).alias("s")))
        votes = met(t, attached(t, nz, top, "v"), "v{m} top").filter("top.to is not null").unionByName(top.select(F.col("vid").alias("net"), "vid", F.struct("to", "s").alias("top")))
        votes = votes.groupBy("vid", F.col("top.to").alias("to")).agg(F.sum("top.s").alias("score"))
        best = votes.groupBy("vid").agg(F.max_by("to", F.struct("score", F.xxhash64("to"))).alias("to"), F.max("score").alias("score"))
        now = cut(_joined(now, best, vertices, cap, k))
        let_go(nz.sparkSession, top)
    weight = cut(now.join(vertices, "vid").groupBy("part", "kind").agg(F.sum("w").alias("w")))
    held = touching(t, nz, now).select(F.col("net").alias("nid"), "part")
    owner = owners_of_clusters(held, weight, parts, most)
    if owner is None:
        return None
    wish = now.withColumnRenamed("part", "cluster").join(F.broadcast(owner), "cluster").select("vid", "part", F.xxhash64("cluster").alias("rank"))
    return cut(fit_into(vertices, wish, parts, most))


def move_indices(t: SparseTensor, nz: DataFrame, vertices: DataFrame, now: DataFrame, counts: DataFrame, parts: int, most: dict[int, int], seed: int, cut) -> DataFrame:
    """vid, moved: the moves of move_round. Only an index that is alone in its part for one of its nets can gain; gains count each net once."""
    alone = counts.filter("lo = hi").filter(F.xxhash64("lo", F.lit(seed)) % 2 == 0).groupBy(F.col("lo").alias("vid")).agg(F.count("*").alias("saved"))
    first = Window.partitionBy("net").orderBy(F.desc("n"), F.xxhash64("part"))
    tops = counts.withColumn("k", F.row_number().over(first)).filter("k <= 2").groupBy(F.col("net").alias("vid")).agg(*(F.max(F.when(F.col("k") == k, F.col("part"))).alias(f"top{k}") for k in (1, 2)))
    own = now.join(alone, "vid", "left").select("vid", F.when(F.col("saved").isNotNull(), F.col("part")).alias("own"))
    df = attached(t, attached(t, nz, own, "o"), tops, "t")
    votes = met(t, df, "t{m} tops", "o{k} own").filter("own is not null").select("vid", "own", F.explode(F.array("tops.top1", "tops.top2")).alias("to")).filter("to <> own").groupBy("vid", "to").agg(F.count("*").alias("liked"))
    wish = cut(votes.groupBy("vid").agg(F.max_by("to", F.struct("liked", F.xxhash64("to"))).alias("to")))
    pins = met(t, attached(t, nz, wish, "w"), "w{k} to").filter("to is not null").unionByName(wish.select(F.col("vid").alias("net"), "vid", "to")).distinct()
    there = counts.select("net", F.col("part").alias("to"), F.lit(1).alias("there"))
    entered = pins.join(there, ["net", "to"], "left").groupBy("vid", "to").agg((F.count("*") - F.count("there")).alias("entered"))
    gain = entered.join(alone, "vid").select("vid", "to", (F.col("saved") - F.col("entered")).alias("gain")).filter("gain > 0")
    return _accepted(gain, vertices, now, parts, most)


def place_coarse_hyper(t: SparseTensor, parts: int, eps: float = 0.05, single: bool = False, rounds: int = 2, cut=None) -> Placement:
    """Coarse: indices by the partitioner, with a limit for each mode's load (single: one over all modes); equal blocks are a start beside its own.

    Nonzeros lie together by blocks of the longest mode, so that most pairs of them
    are counted before an exchange.
    """
    spark, cut = t.nz.sparkSession, cut or Cut(t.nz.sparkSession).table
    first = F.create_map(*(F.lit(x) for m in t.modes for x in (m, sum(t.shape[: m - 1]))))
    vid = number(t).alias("vid")
    vertices = cut(slice_profile(t).select(vid, F.lit(0).alias("kind") if single else (F.col("mode") - 1).alias("kind"), F.col("nnz").alias("w")))
    most = limits(vertices, parts, eps)
    start = cut(place_block(t, parts).owners.select(vid, F.col("owner").alias("part")))
    longest = max(t.modes, key=lambda m: t.shape[m - 1])
    nz = cut(attached(t, t.nz.select(*t.ids), start, "p", [longest]).repartition(f"p{longest}").select(*t.ids))
    let_go(spark)
    counts = cut(touching(t, nz, start))
    best = counts.count(), start, counts  # the cut and the number of nets together
    made = cluster_indices(t, nz, vertices, parts, most, cut)
    let_go(spark)
    if made is not None:
        counts = cut(touching(t, nz, made))
        if (got := counts.count()) < best[0]:
            best = got, made, counts
    if any(w > most[k] for (k, _), w in loads_of(vertices, best[1]).items()):
        start = cut(fit_into(vertices, best[1].withColumn("rank", F.lit(0)), parts, most))
        counts = cut(touching(t, nz, start))
        best = counts.count(), start, counts
    now, nets = best, vertices.count()
    for k in range(rounds):
        moves = move_indices(t, nz, vertices, now[1], now[2], parts, most, k, cut)
        part = cut(now[1].join(moves, "vid", "left").select("vid", F.coalesce("moved", "part").cast("int").alias("part")))
        let_go(spark)
        counts = cut(touching(t, nz, part))
        now = counts.count(), part, counts
        if now[0] < best[0]:
            best = now
        elif now[0] - nets > 1.02 * (best[0] - nets):
            break
    mode = reduce(lambda c, m: F.when(F.col("vid") >= sum(t.shape[: m - 1]), m).otherwise(c), t.modes[1:], F.lit(1))
    owners = best[1].select(mode.alias("mode"), "vid", "part").select("mode", (F.col("vid") - F.element_at(first, F.col("mode"))).alias("idx"), F.col("part").cast("int").alias("owner"))
    return Placement(parts, "coarse", cut(owners), None, "coarse_hyper_single" if single else "coarse_hyper")
