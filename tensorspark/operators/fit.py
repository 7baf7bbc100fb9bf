"""CP fits: alternating least squares and gradient descent over all factors at once."""

from __future__ import annotations

from collections.abc import Callable
from dataclasses import dataclass, field
from functools import reduce

import numpy as np
import pyarrow as pa
from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F

from ..sources.store import Cut
from .algebra import apply_rows, column_norms, gram, gram_product, normalize, pinv, rank_of, start_factor, test_factor
from .kernel import all_mode_kernels, gathered, mode_kernel
from .tensor import SparseTensor, fro_norm2, lcg

#: A mode whose factor is at most so large, by its known shape, is updated on the driver: one job a mode. Longer ones are updated in place.
SHORT_BYTES = 16 << 20
NORMS = ("l2", "max", "none")


@dataclass
class CPModel:
    """lambdas (R), factors by mode (idx, u0..), history of (sweep, fit, change)."""

    lambdas: np.ndarray
    factors: dict[int, DataFrame]
    shape: tuple[int, ...]
    history: list[tuple[int, float, float]] = field(default_factory=list)
    stopped: str = ""

    def history_df(self, spark: SparkSession) -> DataFrame:
        return spark.createDataFrame(self.history, "sweep int, fit double, change double")

    def lambda_df(self, spark: SparkSession) -> DataFrame:
        return spark.createDataFrame([(i, float(v)) for i, v in enumerate(self.lambdas)], "r int, lambda double")

    def values(self, coords: DataFrame) -> DataFrame:
        """coords with xhat, the model's value there."""
        df, products = gathered(coords.withColumn("x", F.lit(1.0)) if "x" not in coords.columns else coords.withColumnRenamed("x", "x_in").withColumn("x", F.lit(1.0)), self.factors, list(range(1, len(self.shape) + 1)))
        xhat = reduce(lambda a, b: a + b, (p * float(w) for p, w in zip(products, self.lambdas)))
        keep = [c if c != "x" else "x_in" for c in coords.columns]
        return df.select(*keep, xhat.alias("xhat")).withColumnRenamed("x_in", "x")

    def reconstruct(self) -> DataFrame:
        """Every cell; for small shapes."""
        spark = next(iter(self.factors.values())).sparkSession
        grid = spark.range(self.shape[0]).withColumnRenamed("id", "i1")
        for m, n in enumerate(self.shape[1:], 2):
            grid = grid.crossJoin(spark.range(n).withColumnRenamed("id", f"i{m}"))
        return self.values(grid)

    def save(self, path: str) -> None:
        rows = [f.select(F.lit(m).alias("mode"), "idx", F.array(*(f"u{r}" for r in range(rank_of(f)))).alias("u")) for m, f in self.factors.items()]
        reduce(DataFrame.unionByName, rows).write.mode("overwrite").partitionBy("mode").parquet(f"{path}/factors")
        spark = rows[0].sparkSession
        self.lambda_df(spark).write.mode("overwrite").parquet(f"{path}/lambdas")

    @classmethod
    def load(cls, spark: SparkSession, path: str) -> CPModel:
        lam = np.array([r["lambda"] for r in spark.read.parquet(f"{path}/lambdas").orderBy("r").collect()])
        rows = spark.read.parquet(f"{path}/factors")
        modes = sorted(r["mode"] for r in rows.select("mode").distinct().collect())
        factors = {m: rows.filter(F.col("mode") == m).select("idx", *(F.col("u")[r].alias(f"u{r}") for r in range(len(lam)))) for m in modes}
        shape = tuple((f.agg(F.max("idx")).first()[0] or 0) + 1 for f in factors.values())
        return cls(lam, factors, shape)


def init_factors(spark: SparkSession, shape: tuple[int, ...], rank: int, how: str = "hash", seed: int = 0, t: SparseTensor | None = None) -> dict[int, DataFrame]:
    """hash: portable, independent columns; test: small whole numbers, whose columns repeat from rank 8 on; random: uniform by a hash of row, column and seed; slice_sum: slice sums times hash."""
    out = {}
    for m, size in enumerate(shape, 1):
        if how == "hash":
            out[m] = start_factor(spark, m, size, rank)
        elif how == "test":
            out[m] = test_factor(spark, m, size, rank)
        elif how == "random":
            out[m] = spark.range(size).select(F.col("id").alias("idx"), *(((F.pmod(F.xxhash64("id", F.lit(m), F.lit(r), F.lit(seed)), F.lit(1 << 30)) + 1) / float(1 << 30)).alias(f"u{r}") for r in range(rank)))
        elif how == "slice_sum":
            s = t.nz.groupBy(F.col(f"i{m}").alias("idx")).agg(F.sum("x").alias("s"))
            out[m] = start_factor(spark, m, size, rank).join(s, "idx", "left").select("idx", *((F.col(f"u{r}") * F.coalesce("s", F.lit(0.0))).alias(f"u{r}") for r in range(rank)))
        else:
            raise ValueError(how)
    return out


def model_norm2(lambdas: np.ndarray, grams: dict[int, np.ndarray]) -> float:
    return float(lambdas @ gram_product(grams) @ lambdas)


def fit_value(norm2: float, inner: float, model2: float) -> float:
    """1 - |X - model| / |X| without forming the model."""
    return float(1 - np.sqrt(max(norm2 - 2 * inner + model2, 0.0)) / np.sqrt(norm2)) if norm2 else 1.0


def inner_product(t: SparseTensor, model: CPModel) -> float:
    df, products = gathered(t.nz, model.factors, t.modes)
    total = reduce(lambda a, b: a + b, (p * float(w) for p, w in zip(products, model.lambdas)))
    return float(df.agg(F.sum(total)).first()[0] or 0.0)


def fit_of(t: SparseTensor, model: CPModel) -> float:
    norm2 = float(fro_norm2(t).first()[0] or 0.0)
    return fit_value(norm2, inner_product(t, model), model_norm2(model.lambdas, {m: gram(f) for m, f in model.factors.items()}))


Kernel = Callable[[SparseTensor, dict[int, DataFrame], int], DataFrame]


def local_update(kern: DataFrame, right: np.ndarray, norm: str) -> tuple[DataFrame, np.ndarray, np.ndarray, float]:
    """A short mode's new factor, its Gram, its column norms, and the kernel's inner product with the rows before normalisation."""
    got = kern.toArrow()  # at most SHORT_BYTES, by the mode's length
    rank = len(right)
    m = np.column_stack([got.column(f"u{r}").to_numpy() for r in range(rank)]) if got.num_rows else np.zeros((0, rank))
    raw = m @ right
    scale = {"l2": lambda: np.sqrt((raw * raw).sum(0)), "max": lambda: np.abs(raw).max(0, initial=0.0), "none": lambda: np.ones(rank)}[norm]()
    u = raw / np.where(scale > 0, scale, 1.0)
    table = pa.table({"idx": got.column("idx")} | {f"u{r}": u[:, r] for r in range(rank)})
    return kern.sparkSession.createDataFrame(table), u.T @ u, scale, float((m * raw).sum())


def placed_update(kern: DataFrame, right: np.ndarray, norm: str, cut: Cut, last: bool) -> tuple[DataFrame, np.ndarray, np.ndarray, float]:
    """The same for a mode of any length, in place: only R x R numbers reach the driver."""
    rank = len(right)
    kern = cut(kern) if last else kern
    raw = cut(apply_rows(kern, right))
    g = gram(raw)
    scale = np.sqrt(np.diag(g)) if norm == "l2" else column_norms(raw, norm)
    safe = np.where(scale > 0, scale, 1.0)
    inner = 0.0
    if last:
        both = kern.join(raw.selectExpr("idx", *(f"u{r} as w{r}" for r in range(rank))), "idx")
        inner = float(both.agg(F.expr("sum(" + " + ".join(f"u{r} * w{r}" for r in range(rank)) + ")")).first()[0] or 0.0)
    return normalize(raw, safe), g / np.outer(safe, safe), scale, inner


def als_fit(t: SparseTensor, rank: int, max_iter: int = 20, tol: float | None = 1e-6, init: str | dict[int, DataFrame] | CPModel = "hash", seed: int = 0, kernel: str | Kernel = "auto", norm: str = "l2", short: int = SHORT_BYTES) -> CPModel:
    """Sweeps over the modes until the fit gains less than tol or max_iter sweeps are done (tol None: always all).

    A mode's kernel, times the pseudo-inverse of the other modes' Gram product, is
    its new factor; columns are scaled by norm (l2, max or none) and the last mode's
    norms are the weights. The fit needs the last kernel only. Factors of at most
    `short` bytes are updated on the driver; longer ones stay where they are.
    """
    if norm not in NORMS:
        raise ValueError(f"norm is one of {', '.join(NORMS)}")
    spark = t.nz.sparkSession
    cut, run = Cut(spark), kernel if callable(kernel) else lambda t, f, m: mode_kernel(t, f, m, kernel)
    if isinstance(init, CPModel):
        factors = grown(init, t.shape, rank)
    else:
        factors = dict(init) if isinstance(init, dict) else init_factors(spark, t.shape, rank, init, seed, t)
    nz = t.nz.persist()
    t = t.with_nz(nz)
    try:
        norm2 = float(fro_norm2(t).first()[0] or 0.0)
        grams = {m: gram(f) for m, f in factors.items()}
        lambdas, history, last, stopped = np.ones(rank), [], None, "max_iter"
        for sweep in range(1, max_iter + 1):
            for m in t.modes:
                kern, right = run(t, factors, m), pinv(gram_product(grams, m))
                if t.shape[m - 1] * rank * 8 <= short:
                    factors[m], grams[m], lambdas, inner = local_update(kern, right, norm)
                else:
                    factors[m], grams[m], lambdas, inner = placed_update(kern, right, norm, cut, m == t.order)
            now = fit_value(norm2, inner, model_norm2(lambdas, grams))
            history.append((sweep, float(now), float(now - last) if last is not None else float("nan")))
            if tol is not None and last is not None and now - last < tol:
                stopped = "no_improvement"
                break
            last = now
    finally:
        nz.unpersist()
    return CPModel(lambdas, factors, t.shape, history, stopped)


def grown(model: CPModel, shape: tuple[int, ...], rank: int) -> dict[int, DataFrame]:
    """A model's factors with hashed rows for indices it didn't have."""
    spark = next(iter(model.factors.values())).sparkSession
    out = {}
    for m, size in enumerate(shape, 1):
        new = init_factors(spark, (size,) * m, rank, "random")[m].select("idx", *(F.col(f"u{r}").alias(f"n{r}") for r in range(rank)))
        out[m] = new.join(model.factors[m], "idx", "left").select("idx", *(F.coalesce(f"u{r}", F.col(f"n{r}") * 0.01).alias(f"u{r}") for r in range(rank)))
    return out


def als_ranks(t: SparseTensor, ranks: list[int], **options) -> dict[int, CPModel]:
    """Fits of several ranks over one layout of the nonzeros."""
    nz = t.nz.persist()
    try:
        return {r: als_fit(t.with_nz(nz), r, **options) for r in ranks}
    finally:
        nz.unpersist()


def cp_gradient(t: SparseTensor, factors: dict[int, DataFrame], kernel: Kernel | None = None) -> DataFrame:
    """mode, idx, g..: the gradient of half the squared error, of all factors, from one scan, or from the given kernel of each mode."""
    rank = rank_of(factors[1])
    whole = reduce(DataFrame.unionByName, (kernel(t, factors, m).withColumn("mode", F.lit(m)) for m in t.modes)) if kernel else all_mode_kernels(t, factors)
    kernels = whole.select("mode", "idx", *(F.col(f"u{r}").alias(f"m{r}") for r in range(rank)))
    grams = {m: gram(f) for m, f in factors.items()}
    parts = [apply_rows(f, gram_product(grams, m)).withColumn("mode", F.lit(m)) for m, f in factors.items()]
    all_rows = reduce(DataFrame.unionByName, parts)
    return all_rows.join(kernels, ["mode", "idx"], "left").select("mode", "idx", *((F.col(f"u{r}") - F.coalesce(f"m{r}", F.lit(0.0))).alias(f"g{r}") for r in range(rank)))


def loss(t: SparseTensor, factors: dict[int, DataFrame], norm2: float) -> float:
    model = CPModel(np.ones(rank_of(factors[1])), factors, t.shape)
    return 0.5 * (norm2 - 2 * inner_product(t, model) + model_norm2(model.lambdas, {m: gram(f) for m, f in factors.items()}))


def gradient_fit(t: SparseTensor, rank: int, max_iter: int = 20, tol: float = 1e-9, init: str | dict[int, DataFrame] = "random", seed: int = 0, step: float = 1.0, direction: str = "gd", kernel: Kernel | None = None) -> CPModel:
    """All factors at once from the previous iterate, with Armijo halving of the step.

    direction: gd, the gradient itself, or ncg, nonlinear conjugate gradients
    (Polak-Ribiere, begun anew where that direction would not descend).
    """
    if direction not in ("gd", "ncg"):
        raise ValueError(direction)
    spark = t.nz.sparkSession
    cut = Cut(spark)
    nz = t.nz.persist()
    t = t.with_nz(nz)
    dot = lambda df, a, b: float(df.agg(F.expr("sum(" + " + ".join(f"{a}{r} * {b}{r}" for r in range(rank)) + ")")).first()[0] or 0.0)
    try:
        norm2 = float(fro_norm2(t).first()[0] or 0.0)
        factors = dict(init) if isinstance(init, dict) else init_factors(spark, t.shape, rank, init, seed, t)
        factors = {m: cut(f) for m, f in factors.items()}
        now, history, before, size = loss(t, factors, norm2), [], None, 0.0
        for it in range(1, max_iter + 1):
            g = cut(cp_gradient(t, factors, kernel))
            along = g.selectExpr("mode", "idx", *(f"g{r}" for r in range(rank)), *(f"-g{r} as d{r}" for r in range(rank)))
            if direction == "ncg" and before is not None:
                both = cut(g.join(before, ["mode", "idx"]))
                beta = max(0.0, (dot(both, "g", "g") - dot(both, "g", "o")) / size) if size else 0.0
                turned = both.selectExpr("mode", "idx", *(f"g{r}" for r in range(rank)), *(f"-g{r} + {beta!r}D * d{r} as d{r}" for r in range(rank)))
                along = turned if dot(turned, "g", "d") < 0 else along
            along = cut(along)
            slope, size = -dot(along, "g", "d"), dot(along, "g", "g")
            done = True
            while slope > 0 and step > 1e-16:
                trial = {m: f.join(along.filter(F.col("mode") == m), "idx").selectExpr("idx", *(f"u{r} + {step!r}D * d{r} as u{r}" for r in range(rank))) for m, f in factors.items()}
                trial = {m: cut(f) for m, f in trial.items()}
                then = loss(t, trial, norm2)
                if then <= now - 1e-4 * step * slope:
                    done = now - then < tol * max(norm2, 1.0)
                    factors, now, step = trial, then, step * 2
                    break
                step /= 4
            before = along.selectExpr("mode", "idx", *(f"g{r} as o{r}" for r in range(rank)), *(f"d{r}" for r in range(rank)))
            history.append((it, 1 - float(np.sqrt(max(2 * now, 0)) / np.sqrt(norm2)) if norm2 else 1.0, float(now)))
            if done:
                break
    finally:
        nz.unpersist()
    return CPModel(np.ones(rank), factors, t.shape, history)


def estimate_fit(t: SparseTensor, model: CPModel, percent: int = 20, mode: int = 1, seed: int = 3) -> float:
    """The fit from hashed slices of one mode: their inner product with the model, scaled up by their share of the tensor's squared norm.

    A ratio estimate: inner product and norm vary together from slice to slice. The
    tensor's norm and the model's, from its Grams, are exact.
    """
    some = t.with_nz(t.nz.filter(lcg(F.col(f"i{mode}"), seed=seed) % 100 < percent))
    norm2, held = (float(fro_norm2(x).first()[0] or 0.0) for x in (t, some))
    if not held:
        raise ValueError("no nonzero in the sample")
    inner = inner_product(some, model) * norm2 / held
    return float(fit_value(norm2, inner, model_norm2(model.lambdas, {m: gram(f) for m, f in model.factors.items()})))


def congruence(a: CPModel, b: CPModel) -> float:
    """Mean best match of components: products over modes of the columns' cosines."""
    rank = len(a.lambdas)
    total = np.ones((rank, rank))
    for m, f in a.factors.items():
        both = f.join(b.factors[m].select("idx", *(F.col(f"u{r}").alias(f"v{r}") for r in range(rank))), "idx")
        dots = both.agg(*(F.sum(F.col(f"u{r}") * F.col(f"v{s}")) for r in range(rank) for s in range(rank))).first()
        na, nb = np.sqrt(np.diag(gram(f))), np.sqrt(np.diag(gram(b.factors[m])))
        total *= np.array(list(dots), float).reshape(rank, rank) / np.outer(na, nb)
    score, used = 0.0, total.copy()
    for _ in range(rank):
        i, j = np.unravel_index(np.argmax(used), used.shape)
        score += total[i, j]
        used[i, :] = used[:, j] = -np.inf
    return score / rank


def planted(spark: SparkSession, shape: tuple[int, ...], rank: int, seed: int = 0) -> tuple[SparseTensor, CPModel]:
    """A full tensor with a known model, for recovery."""
    factors = init_factors(spark, shape, rank, "random", seed)
    model = CPModel(np.ones(rank), factors, shape)
    nz = model.reconstruct().withColumnRenamed("xhat", "x")
    return SparseTensor(nz, len(shape), shape), model
