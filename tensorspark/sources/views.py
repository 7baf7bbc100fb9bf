"""A tensor, its model and its placement as SQL views, so that each measure is one statement."""

from __future__ import annotations

from functools import reduce

from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F

from ..operators.fit import CPModel
from ..operators.placement import Placement, routes
from ..operators.tensor import SparseTensor, slice_profile


def publish_views(spark: SparkSession, name: str, t: SparseTensor, model: CPModel | None = None, placement: Placement | None = None) -> list[str]:
    """Makes <name>_nz, _profile, _dict, _factor_m, _lambda, _part, _nzpart and _routes, as far as they exist; gives the names."""
    views: dict[str, DataFrame] = {"nz": t.nz, "profile": slice_profile(t)}
    if t.dictionaries:
        rows = [d.select(F.lit(m).alias("mode"), "idx", F.col("key").cast("string").alias("key")) for m, d in t.dictionaries.items()]
        views["dict"] = reduce(DataFrame.unionByName, rows)
    if model is not None:
        views |= {f"factor_{m}": f for m, f in model.factors.items()}
        views["lambda"] = model.lambda_df(spark)
    if placement is not None:
        views["part"] = placement.owners
        views["routes"] = routes(t, placement)
        if placement.nz_parts is not None:
            views["nzpart"] = placement.nz_parts
    for k, df in views.items():
        df.createOrReplaceTempView(f"{name}_{k}")
    return [f"{name}_{k}" for k in views]
