"""Matrices as tables: products, Grams, pseudo-inverse, normalisation.

A factor is wide: idx, u0..u{R-1}, so that sums and products over all components
stay in generated code. Only R x R matrices reach the driver.
"""

from __future__ import annotations

from functools import reduce

import numpy as np
from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F

from .tensor import lcg, lcg_sql


def rank_of(u: DataFrame) -> int:
    return sum(c[0] == "u" and c[1:].isdigit() for c in u.columns)


def test_factor(spark: SparkSession, mode: int, size: int, rank: int) -> DataFrame:
    """Small whole numbers, so that sums are exact in any order."""
    return spark.range(size).select(F.col("id").alias("idx"), *((1 + (F.col("id") * (2 * r + 3) + 5 * mode) % 7).cast("double").alias(f"u{r}") for r in range(rank)))


def test_value_sql(mode: int, r: int, idx: str) -> str:
    return f"(1 + ({idx} * {2 * r + 3} + {5 * mode}) % 7)"


#: Start values are of so many, evenly spaced in (0, 1].
_START = 9973


def start_factor(spark: SparkSession, mode: int, size: int, rank: int) -> DataFrame:
    """A portable start: a hash of mode, index and component, so that columns are independent at any rank."""
    return spark.range(size).select(F.col("id").alias("idx"), *(((lcg(F.lit(1000 * mode + r), F.col("id"), seed=11) % _START + 1) / float(_START)).alias(f"u{r}") for r in range(rank)))


def start_value_sql(mode: int, r: int, idx: str) -> str:
    return f"(({lcg_sql(str(1000 * mode + r), idx, seed=11)} % {_START} + 1) / {float(_START)})"


def pinv2_expr(a: str, b: str, d: str, rcond: float = 1e-12) -> tuple[str, str, str]:
    """The pseudo-inverse of the symmetric matrix ((a, b), (b, d)) as SQL text of its entries (0,0), (0,1), (1,1).

    A singular matrix of rank one is its own pseudo-inverse over its squared trace; zero stays zero.
    """
    det, trace = f"(({a}) * ({d}) - ({b}) * ({b}))", f"(({a}) + ({d}))"
    pick = lambda whole, single: f"CASE WHEN abs({det}) > {rcond} * {trace} * {trace} THEN ({whole}) / {det} WHEN {trace} > 0 THEN ({single}) / ({trace} * {trace}) ELSE 0 END"
    return pick(d, a), pick(f"-({b})", b), pick(a, d)


def kron(a: DataFrame, b: DataFrame, b_rows: int, b_cols: int) -> DataFrame:
    """Of long matrices (i, j, v): small operands by nature, so a cross join of the two."""
    c = b.select(F.col("i").alias("k"), F.col("j").alias("l"), F.col("v").alias("w"))
    return a.crossJoin(c).select((F.col("i") * b_rows + F.col("k")).alias("i"), (F.col("j") * b_cols + F.col("l")).alias("j"), (F.col("v") * F.col("w")).alias("v"))


def colwise_kron(a: DataFrame, b: DataFrame, b_rows: int) -> DataFrame:
    """Column by column, of wide factors: row i * b_rows + k."""
    c = b.select(F.col("idx").alias("k"), *(F.col(f"u{r}").alias(f"w{r}") for r in range(rank_of(b))))
    return a.crossJoin(c).select((F.col("idx") * b_rows + F.col("k")).alias("idx"), *((F.col(f"u{r}") * F.col(f"w{r}")).alias(f"u{r}") for r in range(rank_of(a))))


def hadamard(a: DataFrame, b: DataFrame) -> DataFrame:
    return a.join(b.withColumnRenamed("v", "w"), ["i", "j"]).select("i", "j", (F.col("v") * F.col("w")).alias("v"))


def outer(*vectors: DataFrame) -> DataFrame:
    """Rank-one tensor of vectors (idx, v)."""
    out = None
    for m, v in enumerate(vectors, 1):
        v = v.select(F.col("idx").alias(f"i{m}"), F.col("v").alias(f"v{m}"))
        out = v if out is None else out.crossJoin(v)
    x = reduce(lambda p, q: p * q, (F.col(f"v{m}") for m in range(1, len(vectors) + 1)))
    return out.select(*(f"i{m}" for m in range(1, len(vectors) + 1)), x.alias("x"))


def gram_table(u: DataFrame) -> DataFrame:
    """r, s, g for r <= s, in one aggregate."""
    n = rank_of(u)
    pairs = [(r, s) for r in range(n) for s in range(r, n)]
    return _gram_row(u, pairs).selectExpr(f"stack({len(pairs)}, {', '.join(f'{r}, {s}, g{r}_{s}' for r, s in pairs)}) as (r, s, g)")


def _gram_row(u: DataFrame, pairs: list[tuple[int, int]]) -> DataFrame:
    # As text: the plans of many short columns are then made in one call.
    return u.groupBy().agg(*(F.expr(f"sum(u{r} * u{s}) as g{r}_{s}") for r, s in pairs))


def gram(u: DataFrame) -> np.ndarray:
    n = rank_of(u)
    out = np.zeros((n, n))
    pairs = [(r, s) for r in range(n) for s in range(r, n)]
    for (r, s), g in zip(pairs, _gram_row(u, pairs).first()):
        out[r, s] = out[s, r] = g or 0.0
    return out


def gram_product(grams: dict[int, np.ndarray], skip: int | None = None) -> np.ndarray:
    return reduce(np.multiply, (g for m, g in grams.items() if m != skip))


def pinv(v: np.ndarray, rcond: float = 1e-12) -> np.ndarray:
    return np.linalg.pinv(v, rcond=rcond, hermitian=True)


def number(x: float) -> str:
    """A double as SQL text; the shortest text that reads back as the same double."""
    x = float(x)
    return f"({x!r}D)" if np.isfinite(x) else f"double('{x}')"


def apply_rows(m: DataFrame, right: np.ndarray) -> DataFrame:
    """Each row times an R x R matrix, whose entries become literals."""
    n = len(right)
    return m.selectExpr("idx", *(" + ".join(f"u{r} * {number(right[r, s])}" for r in range(n)) + f" as u{s}" for s in range(n)))


def column_norms(u: DataFrame, norm: str = "l2") -> np.ndarray:
    n = rank_of(u)
    if norm == "none":
        return np.ones(n)
    agg = [(F.sqrt(F.sum(F.col(f"u{r}") ** 2)) if norm == "l2" else F.max(F.abs(F.col(f"u{r}")))).alias(f"u{r}") for r in range(n)]
    return np.array([v or 0.0 for v in u.agg(*agg).first()])


def normalize(u: DataFrame, norms: np.ndarray) -> DataFrame:
    """Columns divided by their norms; a zero column stays zero."""
    return u.selectExpr("idx", *(f"u{r} / {number(x if x else 1.0)} as u{r}" for r, x in enumerate(norms)))
