"""The mode kernel: the matricized tensor times the colwise Kronecker product of the other factors.

Every variant gives idx, u0..u{R-1} for the rows that the tensor touches.
"""

from __future__ import annotations

from functools import reduce

import numpy as np
import pandas as pd
from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from .algebra import colwise_kron, rank_of
from .tensor import SparseTensor, matricize

#: Bytes of a factor that may be broadcast; longer modes are joined by shuffle.
BROADCAST_BYTES = 64 << 20
METHODS = ("coo", "broadcast", "fiber", "spmv", "explicit", "arrow")


def gathered(nz: DataFrame, factors: dict[int, DataFrame], modes: list[int], hint: str | None = None) -> tuple[DataFrame, list]:
    """nz joined with the modes' factor rows; per component the product of value and gathered entries."""
    rank = rank_of(next(iter(factors.values())))
    out = nz
    for m in modes:
        f = factors[m].selectExpr(f"idx as i{m}", *(f"u{r} as f{m}_{r}" for r in range(rank)))
        out = out.join(f.hint(hint) if hint else f, f"i{m}")
    return out, [F.expr(" * ".join(["x", *(f"f{m}_{r}" for m in modes)])) for r in range(rank)]


def fiber_facts(t: SparseTensor, mode: int) -> tuple[int, int]:
    """Nonzeros, and fibers along the mode; counted once a tensor."""
    if mode not in t.facts:
        ids = [f"i{m}" for m in t.others(mode)]
        n, fibers = t.nz.groupBy(*ids).agg(F.count("*").alias("n")).agg(F.sum("n"), F.count("*")).first()
        t.facts[mode] = (n or 0, fibers)
    return t.facts[mode]


def choose(t: SparseTensor, mode: int, rank: int, limit: int | None = None) -> str:
    """broadcast if the other factors are small, fiber if the fibers it sums first hold over two nonzeros, else coo."""
    size = sum(t.shape[m - 1] for m in t.others(mode)) * rank * 8
    if size <= (BROADCAST_BYTES if limit is None else limit):
        return "broadcast"
    nnz, fibers = fiber_facts(t, first_summed(t, mode))
    return "fiber" if nnz > 2 * fibers else "coo"


def first_summed(t: SparseTensor, mode: int) -> int:
    """The longest other mode: summing along it first leaves the fewest rows."""
    return max(t.others(mode), key=lambda m: t.shape[m - 1])


def mode_kernel(t: SparseTensor, factors: dict[int, DataFrame], mode: int, method: str = "auto", fill: bool = False) -> DataFrame:
    rank = rank_of(factors[t.others(mode)[0]])
    if method == "auto":
        method = choose(t, mode, rank)
    run = {"coo": _coo, "broadcast": _broadcast, "fiber": _fiber, "spmv": _spmv, "explicit": _explicit, "arrow": _arrow}[method]
    out = run(t, factors, mode, rank)
    if fill:
        rows = t.nz.sparkSession.range(t.shape[mode - 1]).withColumnRenamed("id", "idx")
        out = rows.join(out, "idx", "left").na.fill(0.0)
    return out


def _sums(df: DataFrame, products: list, mode: int) -> DataFrame:
    return df.groupBy(F.col(f"i{mode}").alias("idx")).agg(*(F.sum(p).alias(f"u{r}") for r, p in enumerate(products)))


def _coo(t, factors, mode, rank):
    return _sums(*gathered(t.nz, factors, t.others(mode)), mode)


def _broadcast(t, factors, mode, rank):
    size = sum(t.shape[m - 1] for m in t.others(mode)) * rank * 8
    return _sums(*gathered(t.nz, factors, t.others(mode), "broadcast" if size <= BROADCAST_BYTES else None), mode)


def _fiber(t, factors, mode, rank):
    """Sums along one other mode first: later joins see a row for each fiber."""
    first = first_summed(t, mode)
    rest = [m for m in t.others(mode) if m != first]
    kept = [f"i{m}" for m in t.modes if m != first]
    df, products = gathered(t.nz, factors, [first])
    partial = df.groupBy(*kept).agg(*(F.sum(p).alias(f"p{r}") for r, p in enumerate(products)))
    for m in rest:
        f = factors[m].select(F.col("idx").alias(f"i{m}"), *(F.col(f"u{r}").alias(f"f{m}_{r}") for r in range(rank)))
        partial = partial.join(f, f"i{m}")
    return _sums(partial, [reduce(lambda a, b: a * b, (F.col(f"f{m}_{r}") for m in rest), F.col(f"p{r}")) for r in range(rank)], mode)


def _spmv(t, factors, mode, rank):
    """Column at a time, as two sparse matrix-vector products; three modes only."""
    if t.order != 3:
        raise ValueError("the column-wise baseline is of order 3")
    j, k = t.others(mode)
    out = None
    for r in range(rank):
        v = lambda m: factors[m].select(F.col("idx").alias(f"i{m}"), F.col(f"u{r}").alias("v"))
        half = t.nz.join(v(j), f"i{j}").groupBy(f"i{mode}", f"i{k}").agg(F.sum(F.col("x") * F.col("v")).alias("y"))
        col = half.join(v(k), f"i{k}").groupBy(F.col(f"i{mode}").alias("idx")).agg(F.sum(F.col("y") * F.col("v")).alias(f"u{r}"))
        out = col if out is None else out.join(col, "idx")
    return out


def _explicit(t, factors, mode, rank):
    """Forms the whole Kronecker table: for small tensors and as a check."""
    others = list(reversed(t.others(mode)))
    k = factors[others[0]]
    for m in others[1:]:
        k = colwise_kron(k, factors[m], t.shape[m - 1])
    k = k.withColumnRenamed("idx", "col")
    return matricize(t, mode).join(k, "col").groupBy(F.col("row").alias("idx")).agg(*(F.sum(F.col("x") * F.col(f"u{r}")).alias(f"u{r}") for r in range(rank)))


def _arrow(t, factors, mode, rank):
    """Blocks of joined rows multiplied in numpy: for ranks beyond what one generated method holds."""
    others = t.others(mode)
    df = t.nz
    for m in others:
        df = df.join(factors[m].select(F.col("idx").alias(f"i{m}"), F.array(*(f"u{r}" for r in range(rank))).alias(f"f{m}")), f"i{m}")

    def run(frames):
        for pdf in frames:
            if not len(pdf):
                continue
            prod = pdf["x"].to_numpy()[:, None] * reduce(np.multiply, (np.stack(pdf[f"f{m}"].to_numpy()) for m in others))
            idx, inv = np.unique(pdf[f"i{mode}"].to_numpy(), return_inverse=True)
            sums = np.zeros((len(idx), rank))
            np.add.at(sums, inv, prod)
            yield pd.DataFrame({"idx": idx} | {f"u{r}": sums[:, r] for r in range(rank)})

    part = df.select(f"i{mode}", "x", *(f"f{m}" for m in others)).mapInPandas(run, f"idx long, {', '.join(f'u{r} double' for r in range(rank))}")
    return part.groupBy("idx").agg(*(F.sum(f"u{r}").alias(f"u{r}") for r in range(rank)))


def all_mode_kernels(t: SparseTensor, factors: dict[int, DataFrame]) -> DataFrame:
    """mode, idx, u..: every mode's kernel from one scan and the same old factors."""
    rank = rank_of(factors[1])
    df, _ = gathered(t.nz, factors, t.modes)
    # the product of all entries but the mode's own
    part = lambda m, r: " * ".join(["x", *(f"f{k}_{r}" for k in t.others(m))])
    rows = ", ".join(f"{m}, i{m}, {', '.join(part(m, r) for r in range(rank))}" for m in t.modes)
    names = ", ".join(f"u{r}" for r in range(rank))
    return df.selectExpr(f"stack({t.order}, {rows}) as (mode, idx, {names})").groupBy("mode", "idx").agg(*(F.sum(f"u{r}").alias(f"u{r}") for r in range(rank)))


def local_partials(placed: DataFrame, local_factors: dict[int, DataFrame], order: int, mode: int) -> DataFrame:
    """part, i<mode>, u..: partial rows made where the nonzeros are.

    placed (part, ids, x) and each mode's delivered rows (part, idx, u..) are laid
    out by repartitionById on part, so neither the joins nor the sums exchange rows.
    """
    others = [m for m in range(1, order + 1) if m != mode]
    rank = rank_of(local_factors[others[0]])
    out = placed
    for m in others:
        f = local_factors[m].select("part", F.col("idx").alias(f"i{m}"), *(F.col(f"u{r}").alias(f"f{m}_{r}") for r in range(rank)))
        out = out.join(f.hint("merge"), ["part", f"i{m}"])
    sums = [F.sum(reduce(lambda a, b: a * b, (F.col(f"f{m}_{r}") for m in others), F.col("x"))).alias(f"u{r}") for r in range(rank)]
    return out.groupBy("part", f"i{mode}").agg(*sums)
