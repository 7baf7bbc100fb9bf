"""Sparse tensors in coordinate form: building, ids, structure, matricization."""

from __future__ import annotations

from dataclasses import dataclass, field
from functools import reduce

from pyspark.sql import Column, DataFrame, Window
from pyspark.sql import functions as F

from ..sources.store import Cut

#: Keys of one mode that are ranked in a single sorted task; more are ranked by ranges.
SMALL_DICTIONARY = 200_000
#: A dictionary is broadcast while its keys, at the longest key's length, stay below this.
BROADCAST_BYTES = 64 << 20


@dataclass
class SparseTensor:
    """nz: i1..iN long (0-based, unique together), x double."""

    nz: DataFrame
    order: int
    _shape: tuple[int, ...] | None = None
    dictionaries: dict[int, DataFrame] = field(default_factory=dict)
    #: What was counted of the nonzeros once, by mode.
    facts: dict[int, tuple[int, int]] = field(default_factory=dict)

    @property
    def modes(self) -> list[int]:
        return list(range(1, self.order + 1))

    @property
    def ids(self) -> list[str]:
        return [f"i{m}" for m in self.modes]

    @property
    def shape(self) -> tuple[int, ...]:
        if self._shape is None:
            row = self.nz.agg(*(F.max(c).alias(c) for c in self.ids)).first()
            self._shape = tuple((v if v is not None else -1) + 1 for v in row)
        return self._shape

    def others(self, mode: int) -> list[int]:
        return [m for m in self.modes if m != mode]

    def with_nz(self, nz: DataFrame) -> SparseTensor:
        return SparseTensor(nz, self.order, self._shape, self.dictionaries)


def build_tensor(df: DataFrame, columns: list[str], value: str, agg: str | None = "sum", on_null: str = "drop") -> SparseTensor:
    """One row per coordinate; values of one coordinate are merged by agg (sum, max, min, mean; None: there are none to merge)."""
    ids = [f"i{m}" for m in range(1, len(columns) + 1)]
    src = df.select(*(F.col(c).cast("long").alias(i) for c, i in zip(columns, ids)), F.col(value).cast("double").alias("x"))
    if on_null == "drop":
        src = src.dropna()
    else:
        src = src.withColumn("x", F.when(reduce(lambda a, b: a | b, (F.col(c).isNull() for c in [*ids, "x"])), F.raise_error(F.lit("null in a coordinate or value"))).otherwise(F.col("x")))
    return SparseTensor(src.groupBy(*ids).agg(getattr(F, agg)("x").alias("x")) if agg else src, len(ids))


def dictionary(df: DataFrame, column: str, small: int = SMALL_DICTIONARY) -> DataFrame:
    """key, idx: 0-based rank of the sorted distinct keys.

    Beyond `small` keys they are range-partitioned and sorted; a key's rank is its
    place in its partition plus the sizes of the partitions before, so no task sees
    all keys and the driver sees one number for each partition.
    """
    cut = Cut(df.sparkSession)
    keys = cut.table(df.select(F.col(column).alias("key")).filter("key is not null").distinct())
    if keys.count() <= small:
        return keys.select("key", (F.row_number().over(Window.orderBy("key")) - 1).cast("long").alias("idx"))
    spark = df.sparkSession
    placed = cut.table(keys.repartitionByRange(F.col("key")).sortWithinPartitions("key").withColumn("at", F.monotonically_increasing_id()))
    part, local = F.shiftright("at", 33), F.col("at").bitwiseAND(F.lit((1 << 33) - 1))
    sizes = {r["p"]: r["n"] for r in placed.groupBy(part.alias("p")).agg(F.count("*").alias("n")).collect()}
    before, rows = 0, []
    for p in sorted(sizes):
        rows.append((p, before))
        before += sizes[p]
    starts = spark.createDataFrame(rows, "p long, before long")
    return placed.withColumn("p", part).join(F.broadcast(starts), "p").select("key", (local + F.col("before")).cast("long").alias("idx"))


def dictionary_bytes(df: DataFrame, columns: list[str]) -> list[float]:
    """An upper estimate of each column's dictionary in memory, for all columns in one scan: distinct keys by their longest."""
    if not columns:
        return []
    kinds = dict(df.dtypes)
    width = lambda c: F.coalesce(F.max(F.octet_length(c)), F.lit(0)) if kinds[c] in ("string", "binary") else F.lit(16)
    row = df.agg(*(F.approx_count_distinct(c).alias(f"n{k}") for k, c in enumerate(columns)), *(width(c).alias(f"w{k}") for k, c in enumerate(columns))).first()
    return [1.2 * row[f"n{k}"] * (row[f"w{k}"] + 32) for k in range(len(columns))]


def encode(df: DataFrame, columns: list[str], how: str = "dense", small: int = SMALL_DICTIONARY) -> tuple[DataFrame, dict[int, DataFrame]]:
    """Adds <column>_id; gives the dictionaries (key, idx) by 1-based mode. how: dense, identity, hash.

    Short dictionaries, by a count of their keys, are broadcast, so that no mode shuffles all rows.
    """
    out, dictionaries = df, {}
    size = dictionary_bytes(df, columns if how == "dense" else [])
    for m, c in enumerate(columns, 1):
        if how == "identity":
            out = out.withColumn(f"{c}_id", F.col(c).cast("long"))
        elif how == "hash":
            out = out.withColumn(f"{c}_id", F.abs(F.xxhash64(c) % F.lit(2**40)))
        else:
            d = dictionaries[m] = dictionary(df, c, small)
            ids = d.select(F.col("key").alias(c), F.col("idx").alias(f"{c}_id"))
            out = out.join(F.broadcast(ids) if size[m - 1] <= BROADCAST_BYTES else ids, c)
    return out, dictionaries


def decode(nz: DataFrame, dictionaries: dict[int, DataFrame]) -> DataFrame:
    out = nz
    for m, d in dictionaries.items():
        out = out.join(d.select(F.col("idx").alias(f"i{m}"), F.col("key").alias(f"k{m}")), f"i{m}")
    return out


def tensor_stats(t: SparseTensor) -> DataFrame:
    """One row: order, nnz, dimension of each mode, density."""
    got = t.nz.agg(F.count("*").alias("nnz"), *((F.max(c) + 1).alias(f"dim{m}") for m, c in zip(t.modes, t.ids)))
    cells = reduce(lambda a, b: a * b, (F.col(f"dim{m}").cast("double") for m in t.modes))
    return got.withColumn("tensor_order", F.lit(t.order)).withColumn("density", F.col("nnz") / cells)


def mode_rows(t: SparseTensor) -> DataFrame:
    """A row for each mode of each nonzero: mode, idx, x."""
    pairs = ", ".join(f"{m}, i{m}" for m in t.modes)
    return t.nz.selectExpr("x", f"stack({t.order}, {pairs}) as (mode, idx)")


def slice_profile(t: SparseTensor) -> DataFrame:
    return mode_rows(t).groupBy("mode", "idx").agg(F.count("*").alias("nnz"))


def approx_profile(t: SparseTensor, error: float = 0.01, accuracy: int = 10_000) -> DataFrame:
    """mode, slices, median, p99, largest: the number of slices from a distinct sketch, their sizes from a quantile sketch over the slice counts."""
    slices = mode_rows(t).groupBy("mode").agg(F.approx_count_distinct("idx", error).alias("slices"))
    sizes = slice_profile(t).groupBy("mode").agg(F.percentile_approx("nnz", [0.5, 0.99, 1.0], accuracy).alias("q"))
    return slices.join(sizes, "mode").select("mode", "slices", F.col("q")[0].alias("median"), F.col("q")[1].alias("p99"), F.col("q")[2].alias("largest"))


def slice_of(t: SparseTensor, mode: int, idx: int) -> DataFrame:
    return t.nz.filter(F.col(f"i{mode}") == idx)


def fibers(t: SparseTensor, mode: int) -> DataFrame:
    """Each non-empty fiber along a mode, its entries sorted by index."""
    return t.nz.groupBy(*(f"i{m}" for m in t.others(mode))).agg(F.array_sort(F.collect_list(F.struct(F.col(f"i{mode}").alias("idx"), "x"))).alias("entries"))


def fiber_counts(t: SparseTensor) -> DataFrame:
    """mode, fibers (non-empty), nnz."""
    parts = [t.nz.select(*(f"i{k}" for k in t.others(m))).groupBy(*(f"i{k}" for k in t.others(m))).agg(F.count("*").alias("n")).agg(F.lit(m).alias("mode"), F.count("*").alias("fibers"), F.sum("n").alias("nnz")) for m in t.modes]
    return reduce(DataFrame.unionByName, parts)


def _strides(shape: tuple[int, ...], mode: int, stride: str) -> list[tuple[int, int]]:
    """(mode, factor) of the column number. dense skips the row mode; printed keeps its extent as a hole."""
    out, step = [], 1
    for m, size in enumerate(shape, 1):
        if m != mode:
            out.append((m, step))
        if m != mode or stride == "printed":
            step *= size
    return out


def matricize(t: SparseTensor, mode: int, stride: str = "dense") -> DataFrame:
    """row, col, x. Columns are decimal(38,0) where they may pass 63 bits; an overflow is an error, not a wrap."""
    kind = "decimal(38,0)" if reduce(lambda a, b: a * b, t.shape, 1) >= 2**63 else "long"
    col = reduce(lambda a, b: a + b, (F.col(f"i{m}").cast(kind) * F.lit(step).cast(kind) for m, step in _strides(t.shape, mode, stride)))
    return t.nz.select(F.col(f"i{mode}").alias("row"), col.alias("col"), "x")


def dematricize(mat: DataFrame, mode: int, shape: tuple[int, ...], stride: str = "dense") -> DataFrame:
    ids = {mode: F.col("row")}
    for m, step in _strides(shape, mode, stride):
        ids[m] = F.expr(f"cast((col div {step}) % {shape[m - 1]} as long)")
    return mat.select(*(ids[m].alias(f"i{m}") for m in range(1, len(shape) + 1)), "x")


def matricize_all(t: SparseTensor, stride: str = "dense") -> DataFrame:
    """N copies in one scan: mode, row, col, x."""
    col = lambda m: " + ".join(f"i{k} * {s}" for k, s in _strides(t.shape, m, stride))
    return t.nz.selectExpr(f"stack({t.order}, {', '.join(f'{m}, i{m}, cast({col(m)} as bigint)' for m in t.modes)}) as (mode, row, col)", "x")


def append(t: SparseTensor, delta: DataFrame) -> SparseTensor:
    both = t.nz.unionByName(delta.select(*t.ids, "x"))
    return SparseTensor(both.groupBy(*t.ids).agg(F.sum("x").alias("x")), t.order, None, t.dictionaries)


def fro_norm2(t: SparseTensor) -> DataFrame:
    return t.nz.agg(F.sum(F.col("x") * F.col("x")).alias("norm2"))


def lcg(*values: Column, seed: int = 0) -> Column:
    """A hash that any SQL engine computes alike: a multiplicative generator folded over the values."""
    h = F.lit(seed + 1).cast("long")
    for v in values:
        h = (F.lit(48271).cast("long") * ((h + v) % F.lit(2147483647))) % F.lit(2147483647)
    return (F.lit(48271).cast("long") * h) % F.lit(2147483647)


def lcg_sql(*values: str, seed: int = 0) -> str:
    h = str(seed + 1)
    for v in values:
        h = f"((48271 * (({h} + {v}) % 2147483647)) % 2147483647)"
    return f"((48271 * {h}) % 2147483647)"
