"""Placements of nonzeros and factor rows on parts, routes between them, and placed kernels."""

from __future__ import annotations

from dataclasses import dataclass
from functools import reduce

import numpy as np
import pyarrow as pa
from pyspark.sql import DataFrame, Window
from pyspark.sql import functions as F

from ..sources.store import Cut
from .algebra import rank_of
from .kernel import local_partials
from .tensor import SparseTensor, fiber_counts, lcg, slice_profile

#: Indices of one mode whose running load is summed in one sorted task; more are summed in two levels.
BUCKET = 1 << 12
#: Values of indices are broadcast in runs of so many, while all that are broadcast together stay below these bytes.
RUN, NEAR_BYTES = 1024, 32 << 20
#: Parts are below two to this power.
PART_BITS = 20


@dataclass
class Placement:
    """owners: mode, idx, owner. nz_parts: ids and part (fine grain only)."""

    parts: int
    grain: str
    owners: DataFrame
    nz_parts: DataFrame | None
    method: str

    def owners_of(self, mode: int) -> DataFrame:
        return self.owners.filter(F.col("mode") == mode).select("idx", "owner")


def offline(p: Placement, cut) -> Placement:
    """A placement as it is made once and reused: stored by cut, so that measures and kernels read it and don't make it again."""
    return Placement(p.parts, p.grain, cut(p.owners), None if p.nz_parts is None else cut(p.nz_parts), p.method)


def running_load(profile: DataFrame) -> DataFrame:
    """mode, idx, nnz, before: the load of smaller indices of the mode. Buckets of indices are summed first, so that no task sorts a whole long mode."""
    b = profile.withColumn("bucket", F.expr(f"idx div {BUCKET}"))
    sums = b.groupBy("mode", "bucket").agg(F.sum("nnz").alias("n"))
    over = Window.partitionBy("mode").orderBy("bucket").rowsBetween(Window.unboundedPreceding, -1)
    sums = sums.select("mode", "bucket", F.coalesce(F.sum("n").over(over), F.lit(0)).alias("base"))
    inner = Window.partitionBy("mode", "bucket").orderBy("idx").rowsBetween(Window.unboundedPreceding, -1)
    b = b.withColumn("inside", F.coalesce(F.sum("nnz").over(inner), F.lit(0)))
    return b.join(sums, ["mode", "bucket"]).select("mode", "idx", "nnz", (F.col("base") + F.col("inside")).alias("before"))


def place_block(t: SparseTensor, parts: int) -> Placement:
    """Coarse: consecutive slices with about equal nonzeros."""
    load = running_load(slice_profile(t))
    total = load.groupBy("mode").agg(F.sum("nnz").alias("total"))
    owners = load.join(F.broadcast(total), "mode").select("mode", "idx", F.expr(f"cast(least({parts} - 1, (before * {parts}) div total) as int)").alias("owner"))
    return Placement(parts, "coarse", owners, None, "coarse_block")


def place_random_coarse(t: SparseTensor, parts: int, seed: int = 0) -> Placement:
    owners = slice_profile(t).select("mode", "idx", (lcg(F.col("mode"), F.col("idx"), seed=seed) % parts).cast("int").alias("owner"))
    return Placement(parts, "coarse", owners, None, "coarse_random")


def place_random(t: SparseTensor, parts: int, seed: int = 0) -> Placement:
    """Fine: nonzeros and rows at random, by a portable hash."""
    nz = t.nz.select(*t.ids, (lcg(*(F.col(c) for c in t.ids), seed=seed) % parts).cast("int").alias("part"))
    return Placement(parts, "fine", place_random_coarse(t, parts, seed).owners, nz, "fine_random")


def place_spmv_block(t: SparseTensor, parts: int) -> Placement:
    p = place_block(t, parts)
    return Placement(parts, "coarse", p.owners, None, "spmv_block")


def before(t: SparseTensor, mode: int) -> int:
    """All indices of the modes before."""
    return sum(t.shape[: mode - 1])


def number(t: SparseTensor):
    """One number for mode and idx: its index after all indices of the modes before."""
    return F.col("idx") + F.element_at(F.create_map(*(F.lit(x) for m in t.modes for x in (m, before(t, m)))), F.col("mode"))


def _of_indices(t: SparseTensor, values: DataFrame, mode: int) -> DataFrame:
    """i<mode> and the values of a mode's indices. values: vid and others."""
    first = before(t, mode)
    own = values.filter(F.col("vid").between(first, first + t.shape[mode - 1] - 1))
    return own.select((F.col("vid") - first).alias(f"i{mode}"), *(c for c in values.columns if c != "vid"))


def in_runs(own: DataFrame, key: str) -> DataFrame:
    """run, and an array of each value: those of RUN indices side by side, null where an index has none. own: key and values."""
    kinds = {c: kind for c, kind in own.dtypes if c != key}

    def beside(rows: pa.Table) -> pa.Table:
        at, where = rows.column(key).to_numpy(), np.full(RUN, -1, np.int64)
        where[at % RUN] = np.arange(len(at))
        order = pa.array(where, mask=where < 0)
        held = {c: pa.ListArray.from_arrays(pa.array([0, RUN], pa.int32()), rows.column(c).combine_chunks().take(order)) for c in kinds}
        return pa.table({"run": pa.array([at[0] // RUN], pa.int64()), **held})

    runs = own.withColumn("run", F.expr(f"{key} div {RUN}")).groupBy("run")
    return runs.applyInArrow(beside, ", ".join(["run long", *(f"{c} array<{kind}>" for c, kind in kinds.items())]))


def near_modes(t: SparseTensor, width: int) -> set[int]:
    """The modes, short ones first, whose values of so many bytes an index may be broadcast together."""
    out, held = set(), 0
    for m in sorted(t.modes, key=lambda m: t.shape[m - 1]):
        held += t.shape[m - 1] * width
        if held <= NEAR_BYTES:
            out.add(m)
    return out


def attached(t: SparseTensor, nz: DataFrame, values: DataFrame, name: str, modes: list[int] | None = None) -> DataFrame:
    """Nonzeros with the value of each of their indices, as <name>1..<name>N; a struct where there are several, null where there is none.

    values: vid and numbers. A row of a table that is broadcast takes many times the
    bytes of its value on the driver, so values are broadcast in runs; those of
    longer modes are joined.
    """
    names = [c for c in values.columns if c != "vid"]
    near = near_modes(t, sum(4 if kind == "int" else 8 for c, kind in values.dtypes if c != "vid"))
    one = lambda cols: cols[0] if len(cols) == 1 else F.struct(*(x.alias(c) for x, c in zip(cols, names)))
    for m in modes or t.modes:
        own, kept = _of_indices(t, values, m), nz.columns
        if m in near:
            own = in_runs(own, f"i{m}")
            nz = nz.join(F.broadcast(own), F.expr(f"i{m} div {RUN}") == own["run"], "left")
            got = [F.get(own[c], (F.col(f"i{m}") % RUN).cast("int")) for c in names]
        else:
            own = own.select(f"i{m}", *(F.col(c).alias(f"value {c}") for c in names))
            nz = nz.join(own, f"i{m}", "left")
            got = [F.col(f"value {c}") for c in names]
        nz = nz.select(*kept, one(got).alias(f"{name}{m}"))
    return nz


def touched(t: SparseTensor, p: Placement) -> DataFrame:
    """mode, idx, part: the parts that need a row. Fine: those with a nonzero of its slice. Coarse: the owners of the indices it meets.

    A row and a part are exchanged as one number.
    """
    row = lambda m: f"shiftleft(i{m} + {before(t, m)}L, {PART_BITS})"
    if p.grain == "fine":
        df, pairs = p.nz_parts, [f"{row(m)} | part" for m in t.modes]
    else:
        df, pairs = with_owners(t, p), [f"{row(m)} | o{k}" for m in t.modes for k in t.others(m)]
    net = F.shiftright("code", PART_BITS)
    df = df.selectExpr(f"stack({len(pairs)}, {', '.join(pairs)}) as (code)").distinct().select(net.alias("net"), F.col("code").bitwiseAND(F.lit((1 << PART_BITS) - 1)).cast("int").alias("part"))
    mode = reduce(lambda c, m: F.when(F.col("net") >= before(t, m), m).otherwise(c), t.modes[1:], F.lit(1))
    first = reduce(lambda c, m: F.when(F.col("net") >= before(t, m), before(t, m)).otherwise(c), t.modes[1:], F.lit(0))
    return df.select(mode.alias("mode"), (F.col("net") - first).alias("idx"), "part")


def with_owners(t: SparseTensor, p: Placement) -> DataFrame:
    df = attached(t, t.nz, p.owners.select(number(t).alias("vid"), "owner"), "o")
    return df.dropna(subset=[f"o{m}" for m in t.modes])


def routes(t: SparseTensor, p: Placement) -> DataFrame:
    """mode, idx, owner, dest: which owner sends which row where (dest differs from owner). Owners are broadcast in runs while they are short."""
    need, n = touched(t, p), sum(t.shape)
    if 4 * n <= NEAR_BYTES:
        runs = in_runs(p.owners.select(number(t).alias("vid"), "owner"), "vid")
        need = need.withColumn("vid", number(t)).join(F.broadcast(runs), F.expr(f"vid div {RUN}") == runs["run"])
        need = need.select("mode", "idx", "part", F.get(runs["owner"], (F.col("vid") % RUN).cast("int")).alias("owner"))
    else:
        need = need.join(p.owners, ["mode", "idx"])
    return need.filter("part <> owner").select("mode", "idx", "owner", F.col("part").alias("dest"))


def messages(t: SparseTensor, p: Placement, known: DataFrame | None = None) -> DataFrame:
    """mode, src, dst, rows: rows for one destination travel together. known: the routes."""
    return (routes(t, p) if known is None else known).groupBy("mode", F.col("owner").alias("src"), F.col("dest").alias("dst")).agg(F.count("*").alias("n_rows"))


def materialise(t: SparseTensor, p: Placement, mode: int | None = None) -> DataFrame:
    """part, ids, x: part p is task p. Coarse placements hold a copy for each mode."""
    if p.grain == "fine":
        df = t.nz.join(p.nz_parts, t.ids)
    else:
        df = t.nz.join(p.owners_of(mode).select(F.col("idx").alias(f"i{mode}"), F.col("owner").alias("part")), f"i{mode}")
    return df.select(F.col("part").cast("int").alias("part"), *t.ids, "x").repartitionById(p.parts, F.col("part"))


def delivered(factor: DataFrame, needs: DataFrame, parts: int) -> DataFrame:
    """part, idx, u..: a factor's rows sent to the parts that need them."""
    return needs.join(factor, "idx").select(F.col("part").cast("int").alias("part"), "idx", *(f"u{r}" for r in range(rank_of(factor)))).repartitionById(parts, F.col("part"))


def needed_rows(placed: DataFrame, mode: int) -> DataFrame:
    """part, idx: the rows of a mode that each part's nonzeros meet. The same for every sweep."""
    return placed.select("part", F.col(f"i{mode}").alias("idx")).distinct()


def placed_kernel(t: SparseTensor, p: Placement, factors: dict[int, DataFrame], mode: int, placed: DataFrame | None = None, needs: dict[int, DataFrame] | None = None) -> DataFrame:
    """The kernel on a placement: rows are delivered, partial rows made in place, and (fine grain) folded at their owners."""
    placed = materialise(t, p, mode) if placed is None else placed
    local = {m: delivered(factors[m], needs[m] if needs else needed_rows(placed, m), p.parts) for m in t.others(mode)}
    part = local_partials(placed, local, t.order, mode)
    rank = rank_of(factors[t.others(mode)[0]])
    if p.grain == "coarse":
        return part.select(F.col(f"i{mode}").alias("idx"), *(f"u{r}" for r in range(rank)))
    return part.groupBy(F.col(f"i{mode}").alias("idx")).agg(*(F.sum(f"u{r}").alias(f"u{r}") for r in range(rank)))


class kernel_on:
    """A kernel for als_fit that keeps the placed nonzeros and the routes of rows between calls; release() lets them go."""

    def __init__(self, p: Placement):
        self.p, self.held, self.needs = p, {}, {}

    def __call__(self, t: SparseTensor, factors: dict[int, DataFrame], mode: int) -> DataFrame:
        key = 0 if self.p.grain == "fine" else mode
        if key not in self.held:
            self.held[key] = materialise(t, self.p, mode).persist()
        needs = {}
        for m in t.others(mode):
            if (key, m) not in self.needs:
                self.needs[key, m] = needed_rows(self.held[key], m).persist()
            needs[m] = self.needs[key, m]
        return placed_kernel(t, self.p, factors, mode, self.held[key], needs)

    def release(self) -> None:
        for df in (*self.held.values(), *self.needs.values()):
            df.unpersist()
        self.held, self.needs = {}, {}


def save_placement(p: Placement, path: str) -> None:
    p.owners.write.mode("overwrite").parquet(f"{path}/owners")
    if p.nz_parts is not None:
        p.nz_parts.write.mode("overwrite").parquet(f"{path}/nonzeros")


def save_placed(placed: DataFrame, table: str, parts: int) -> None:
    """Placed nonzeros as a table bucketed by part and sorted by it: later joins and sums by part read it without an exchange."""
    placed.write.mode("overwrite").bucketBy(parts, "part").sortBy("part").format("parquet").saveAsTable(table)


def load_placed(spark, table: str) -> DataFrame:
    return spark.table(table)


def save_parts(placed: DataFrame, path: str) -> None:
    """Placed nonzeros in a folder for each part; a reader of some parts reads their folders alone."""
    placed.write.mode("overwrite").partitionBy("part").parquet(path)


def load_parts(spark, path: str, parts: list[int] | None = None) -> DataFrame:
    df = spark.read.parquet(path)
    return df if parts is None else df.filter(F.col("part").isin(parts))


def load_placement(spark, path: str, parts: int, grain: str, method: str) -> Placement:
    nz = spark.read.parquet(f"{path}/nonzeros") if grain == "fine" else None
    return Placement(parts, grain, spark.read.parquet(f"{path}/owners"), nz, method)


# measures


def comp_load(t: SparseTensor, p: Placement) -> DataFrame:
    """mode, part, load: Hadamard products of each part. Fine grain: the same for every mode."""
    if p.grain == "fine":
        per = p.nz_parts.groupBy("part").agg(F.count("*").alias("load"))
        return per.select(F.explode(F.array(*(F.lit(m) for m in t.modes))).alias("mode"), "part", "load")
    return slice_profile(t).join(p.owners, ["mode", "idx"]).groupBy("mode", F.col("owner").alias("part")).agg(F.sum("nnz").alias("load"))


def comm_volume(t: SparseTensor, p: Placement, known: DataFrame | None = None) -> DataFrame:
    """mode, part, sent, received in rows; fine grain folds partial rows first and expands rows after. known: the routes."""
    r = routes(t, p) if known is None else known
    out = r.groupBy("mode", F.col("owner").alias("part")).agg(F.count("*").alias("expand_out"))
    into = r.groupBy("mode", F.col("dest").alias("part")).agg(F.count("*").alias("expand_in"))
    got = out.join(into, ["mode", "part"], "full").na.fill(0)
    fold = 1 if p.grain == "fine" else 0
    return got.select("mode", "part", (F.col("expand_out") + fold * F.col("expand_in")).alias("sent"), (F.col("expand_in") + fold * F.col("expand_out")).alias("received"))


def num_messages(t: SparseTensor, p: Placement, known: DataFrame | None = None) -> DataFrame:
    """mode, part, n_sent: destinations of a part, over its phases. known: the routes."""
    m = messages(t, p, known)
    out = m.groupBy("mode", F.col("src").alias("part")).agg(F.count("*").alias("n"))
    if p.grain == "fine":
        out = out.unionByName(m.groupBy("mode", F.col("dst").alias("part")).agg(F.count("*").alias("n")))
    return out.groupBy("mode", "part").agg(F.sum("n").alias("n_sent"))


def partition_report(t: SparseTensor, p: Placement) -> DataFrame:
    """One row per mode: largest and mean load, volume and messages of a part, and the total volume. Routes are made once."""
    known = Cut(t.nz.sparkSession).table(routes(t, p))
    load = comp_load(t, p).groupBy("mode").agg(F.max("load").alias("load_max"), (F.sum("load") / p.parts).alias("load_avg"))
    vol = comm_volume(t, p, known).groupBy("mode").agg(F.max("sent").alias("volume_max"), (F.sum("sent") / p.parts).alias("volume_avg"), F.sum("sent").alias("volume_total"))
    msg = num_messages(t, p, known).groupBy("mode").agg(F.max("n_sent").alias("messages_max"), (F.sum("n_sent") / p.parts).alias("messages_avg"))
    return load.join(vol, "mode", "left").join(msg, "mode", "left").na.fill(0).withColumn("method", F.lit(p.method))


def allgather_volume(t: SparseTensor, parts: int) -> DataFrame:
    """mode, n_rows, volume: every row sent to all other parts."""
    return slice_profile(t).groupBy("mode").agg(F.count("*").alias("n_rows")).withColumn("volume", F.col("n_rows") * (parts - 1))


def op_count(t: SparseTensor) -> DataFrame:
    """Operations per column over all modes of an order-3 tensor: coordinate kernels and the column-wise baseline."""
    got = fiber_counts(t).agg(F.first("nnz").alias("nnz"), F.avg("fibers").alias("fibers"))
    return got.select("nnz", "fibers", (6 * F.col("nnz")).alias("coordinate_ops"), (3 * (F.col("nnz") + F.col("fibers"))).alias("columnwise_ops"))


def replication(t: SparseTensor, p: Placement) -> DataFrame:
    """Copies of nonzeros: matricized, coarse (once for each distinct owner), fine."""
    if p.grain == "fine":
        copies = t.nz.agg(F.count("*").alias("nnz")).withColumn("copies", F.col("nnz"))
    else:
        owners = F.array_distinct(F.array(*(f"o{m}" for m in t.modes)))
        copies = with_owners(t, p).agg(F.count("*").alias("nnz"), F.sum(F.size(owners)).alias("copies"))
    return copies.select("nnz", "copies", (F.col("nnz") * t.order).alias("matricized_copies"))


def granularity(t: SparseTensor, p: Placement) -> DataFrame:
    """mode, n_rows, idle: parts that own nothing of a mode."""
    return p.owners.groupBy("mode").agg(F.count("*").alias("n_rows"), (F.lit(p.parts) - F.countDistinct("owner")).alias("idle"))


def part_memory(t: SparseTensor, p: Placement) -> DataFrame:
    """mode, part, owned, ghosts: factor rows held by a part, its own and delivered ones."""
    own = p.owners.groupBy("mode", F.col("owner").alias("part")).agg(F.count("*").alias("owned"))
    ghost = routes(t, p).groupBy("mode", F.col("dest").alias("part")).agg(F.count("*").alias("ghosts"))
    return own.join(ghost, ["mode", "part"], "full").na.fill(0)


def check_dual(t: SparseTensor, p: Placement) -> DataFrame:
    """One row: fold volume, expand volume, sum of (connectivity - 1), rows whose owner holds none of their nonzeros.

    fold counts the partial rows that parts make and don't own; expand follows the
    routes of owned rows; the cut comes from the nets alone.
    """
    need = Cut(t.nz.sparkSession).table(touched(t, p))
    lam = need.groupBy("mode", "idx").agg(F.count("*").alias("lam"))
    own = need.join(p.owners, ["mode", "idx"]).groupBy("mode", "idx").agg(F.max((F.col("part") == F.col("owner")).cast("int")).alias("inside"))
    got = lam.join(own, ["mode", "idx"]).agg(F.sum(F.col("lam") - 1).alias("cut"), F.sum(1 - F.col("inside")).alias("outside"))
    r = p.owners.withColumnRenamed("owner", "src").join(need, ["mode", "idx"]).filter("src <> part").agg(F.count("*").alias("expand"))
    placed = t.nz.join(p.nz_parts, t.ids)
    partial = reduce(DataFrame.unionByName, (placed.groupBy("part", F.col(f"i{m}").alias("idx")).agg(F.count("*").alias("n")).withColumn("mode", F.lit(m)) for m in t.modes))
    fold = partial.join(p.owners.select("mode", "idx", F.col("owner").alias("part")), ["mode", "idx", "part"], "left_anti").agg(F.count("*").alias("fold"))
    return got.crossJoin(r).crossJoin(fold)
