"""The tensors of the experiments, over the given tables.

Each is a raw query that both Spark and other SQL engines read: keys k1..kN and a
value x. Ids are the 0-based ranks of the sorted keys.
"""

from __future__ import annotations

import re

from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F

from ..operators.tensor import SparseTensor, build_tensor, encode
from .store import Cut, let_go

TABLES = ("region", "nation", "customer", "supplier", "part", "orders", "lineitem", "events", "documents", "embeddings", "pages", "benchmark", "labels", "conversations")
_SALES = "lineitem JOIN orders ON l_orderkey = o_orderkey"
_MONTH = "year(o_orderdate) * 12 + month(o_orderdate)"

#: name → (order, how values of one coordinate are merged, raw query).
TENSORS: dict[str, tuple[int, str, str]] = {
    "ratings3": (3, "sum", f"SELECT o_custkey AS k1, l_partkey AS k2, {_MONTH} AS k3, l_quantity AS x FROM {_SALES}"),
    "triples3": (3, "sum", "SELECT l_partkey AS k1, concat(l_returnflag, l_linestatus) AS k2, l_suppkey AS k3, 1 AS x FROM lineitem"),
    "tagging4": (4, "sum", f"SELECT o_custkey AS k1, l_partkey AS k2, l_suppkey AS k3, {_MONTH} AS k4, l_quantity AS x FROM {_SALES}"),
    "events3": (3, "sum", "SELECT user_id AS k1, event_type AS k2, CAST(ts AS date) AS k3, round(value * 100) AS x FROM events"),
    "market3": (3, "sum", f"SELECT c_nationkey AS k1, p_brand AS k2, year(o_orderdate) AS k3, l_quantity AS x FROM {_SALES} JOIN customer ON o_custkey = c_custkey JOIN part ON l_partkey = p_partkey"),
}
#: Those whose raw query differs by engine: (order, merge, Spark's, the other engine's).
DIALECT: dict[str, tuple[int, str, str, str]] = {
    "words3": (
        3,
        "sum",
        r"SELECT w[p] AS k1, lang AS k2, w[p + 1] AS k3, 1 AS x FROM (SELECT lang, w, explode(sequence(0, size(w) - 2)) AS p FROM (SELECT lang, regexp_extract_all(lower(text), '[^ .,\\n]+', 0) AS w FROM documents) WHERE size(w) > 1)",
        r"SELECT w[p] AS k1, lang AS k2, w[p + 1] AS k3, 1 AS x FROM (SELECT lang, w, unnest(range(1, len(w))) AS p FROM (SELECT lang, regexp_extract_all(lower(text), '[^ .,\n]+') AS w FROM documents) WHERE len(w) > 1)",
    ),
    "dialogue4": (
        4,
        "sum",
        r"SELECT conv_id AS k1, w AS k2, role AS k3, turn AS k4, 1 AS x FROM (SELECT conv_id, role, turn, explode(regexp_extract_all(lower(text), '[^ .,\\n]+', 0)) AS w FROM conversations)",
        r"SELECT conv_id AS k1, w AS k2, role AS k3, turn AS k4, 1 AS x FROM (SELECT conv_id, role, turn, unnest(regexp_extract_all(lower(text), '[^ .,\n]+')) AS w FROM conversations)",
    ),
    "events4": (
        4,
        "sum",
        "SELECT user_id AS k1, event_type AS k2, CAST(get_json_object(props, '$.k') AS int) AS k3, CAST(ts AS date) AS k4, round(value * 100) AS x FROM events",
        "SELECT user_id AS k1, event_type AS k2, CAST(json_extract_string(props, '$.k') AS int) AS k3, CAST(ts AS date) AS k4, round(value * 100) AS x FROM events",
    ),
    "embed3": (
        3,
        "sum",
        "SELECT vec_id AS k1, p AS k2, label AS k3, CAST(v AS double) AS x FROM (SELECT vec_id, label, posexplode(embedding) AS (p, v) FROM embeddings)",
        "SELECT vec_id AS k1, p AS k2, label AS k3, CAST(embedding[p + 1] AS double) AS x FROM (SELECT vec_id, label, embedding, unnest(range(0, len(embedding))) AS p FROM embeddings)",
    ),
}
TOY = [(0, 1, 2), (1, 2, 0), (2, 0, 1)]


def register_tables(spark: SparkSession, sf_dir: str, names=TABLES) -> None:
    for name in names:
        spark.read.parquet(f"{sf_dir}/{name}.parquet").createOrReplaceTempView(name)


def raw(spark: SparkSession, sf_dir: str, name: str) -> tuple[int, DataFrame]:
    order, _, query = (TENSORS.get(name) or DIALECT[name])[:3]
    register_tables(spark, sf_dir, [n for n in TABLES if re.search(rf"\b{n}\b", query)])
    return order, spark.sql(query)


def tensor(spark: SparkSession, sf_dir: str, name: str, keep: bool = True) -> SparseTensor:
    """A named tensor. Keys and values are merged before they get ids, and stored once, as each mode's dictionary reads them again.

    keep: the nonzeros are stored too, for methods that read them more than once.
    """
    order, df = raw(spark, sf_dir, name)
    keys, cut = [f"k{m}" for m in range(1, order + 1)], Cut(spark)
    merged = cut.table(df.dropna(subset=[*keys, "x"]).groupBy(*keys).agg(F.sum(F.col("x").cast("double")).alias("x")))
    let_go(spark)
    ids, dictionaries = encode(merged, keys)
    t = build_tensor(ids, [f"{k}_id" for k in keys], "x", agg=None)
    t.dictionaries = dictionaries
    if not keep:
        return t
    t = t.with_nz(cut.table(t.nz))
    let_go(spark, merged)  # the dictionaries have tables of their own
    return t


def toy3(spark: SparkSession) -> SparseTensor:
    return SparseTensor(spark.createDataFrame([(*c, 1.0) for c in TOY], "i1 long, i2 long, i3 long, x double"), 3, (3, 3, 3))


def tensor_sql(name: str, alias: str = "t") -> str:
    """Common table expressions that define the tensor as `alias` (i1..iN, x) for another engine."""
    got = TENSORS.get(name) or DIALECT[name]
    order, query = got[0], got[-1]
    ids = ", ".join(f"dense_rank() OVER (ORDER BY k{m}) - 1 AS i{m}" for m in range(1, order + 1))
    some = " AND ".join(f"k{m} IS NOT NULL" for m in range(1, order + 1))
    by = ", ".join(f"i{m}" for m in range(1, order + 1))
    return f"{alias}_raw AS ({query}), {alias}_ids AS (SELECT {ids}, x FROM {alias}_raw WHERE {some} AND x IS NOT NULL), {alias} AS (SELECT {by}, CAST(sum(x) AS double) AS x FROM {alias}_ids GROUP BY {by})"
