"""Named queries of the tensor methods, with SQL that computes the same another way."""

from __future__ import annotations

import uuid
from collections.abc import Callable
from functools import partial, reduce

import numpy as np
from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F

from ..operators import algebra as A
from ..operators import fit as D
from ..operators import hypergraph as H
from ..operators import kernel as K
from ..operators import placement as P
from ..operators import tensor as T
from ..sources.catalog import DIALECT, TENSORS, register_tables, tensor, tensor_sql, toy3
from ..sources.store import Cut
from ..sources.views import publish_views

Query = Callable[[SparkSession, str], DataFrame]
QUERIES: dict[str, Query] = {}
SQL: dict[str, str] = {}
PARTS = 8
RANK = 3
#: Parts of the partition statistics by the size of the tables: 512 as in the experiment, fewer where tables are small.
REPORT_PARTS = ((300_000, 512), (30_000, 64), (0, 8))
REPORT_PARTS_SQL = "(SELECT CASE WHEN count(*) >= 300000 THEN 512 WHEN count(*) >= 30000 THEN 64 ELSE 8 END FROM lineitem)"


def report_parts(s: SparkSession, d: str) -> int:
    n = s.read.parquet(f"{d}/lineitem.parquet").count()
    return next(p for least, p in REPORT_PARTS if n >= least)


def add(name: str, run: Query, sql: str | None = None) -> None:
    QUERIES[name] = run
    if sql:
        SQL[name] = sql


def order_of(name: str) -> int:
    return (TENSORS.get(name) or DIALECT[name])[0]


def with_t(name: str, body: str, more: str = "") -> str:
    return f"WITH {tensor_sql(name)}{', ' + more if more else ''} {body}"


def rows_cte(n: int, src: str = "t", keep: str = "x") -> str:
    """mode_rows of a tensor as a table expression."""
    return " UNION ALL ".join(f"SELECT {m} AS mode, i{m} AS idx, {keep} FROM {src}" for m in range(1, n + 1))


# A: construction and structure
for _name in (*TENSORS, *DIALECT):
    _ids = ", ".join(f"i{m}" for m in range(1, order_of(_name) + 1))
    add(f"a1_build_{_name}", lambda s, d, n=_name: tensor(s, d, n, keep=False).nz, with_t(_name, f"SELECT {_ids}, x FROM t"))
    _dims = ", ".join(f"max(i{m}) + 1 AS dim{m}" for m in range(1, order_of(_name) + 1))
    _cells = " * ".join(f"CAST(max(i{m}) + 1 AS double)" for m in range(1, order_of(_name) + 1))
    add(f"a4_stats_{_name}", lambda s, d, n=_name: T.tensor_stats(tensor(s, d, n)), with_t(_name, f"SELECT count(*) AS nnz, {_dims}, {order_of(_name)} AS tensor_order, count(*) / ({_cells}) AS density FROM t"))


def _big_dictionary(s: SparkSession, d: str) -> DataFrame:
    from ..sources.catalog import raw

    return T.dictionary(raw(s, d, "words3")[1], "k1", small=1000)


add("a2_encode_ranges", _big_dictionary, f"WITH r AS ({DIALECT['words3'][-1]}) SELECT k1 AS key, row_number() OVER (ORDER BY k1) - 1 AS idx FROM (SELECT DISTINCT k1 FROM r)")


def _decode(s: SparkSession, d: str) -> DataFrame:
    t = tensor(s, d, "market3")
    return T.decode(t.nz, t.dictionaries).select("k1", "k2", "k3", "x")


add("a3_decode", _decode, f"SELECT k1, k2, CAST(k3 AS int) AS k3, CAST(sum(x) AS double) AS x FROM ({TENSORS['market3'][-1]}) GROUP BY k1, k2, k3")
for _name in ("ratings3", "words3", "dialogue4"):
    add(f"a5_profile_{_name}", lambda s, d, n=_name: T.slice_profile(tensor(s, d, n)), with_t(_name, f"SELECT mode, idx, count(*) AS nnz FROM ({rows_cte(order_of(_name))}) GROUP BY mode, idx"))
    _cnt = " UNION ALL ".join(f"SELECT {m} AS mode, count(*) AS fibers, sum(n)::BIGINT AS nnz FROM (SELECT count(*) AS n FROM t GROUP BY {', '.join(f'i{k}' for k in range(1, order_of(_name) + 1) if k != m)})" for m in range(1, order_of(_name) + 1))
    add(f"a7_fibers_{_name}", lambda s, d, n=_name: T.fiber_counts(tensor(s, d, n)), with_t(_name, _cnt))
add("a6_slice", lambda s, d: T.slice_of(tensor(s, d, "ratings3"), 3, 5), with_t("ratings3", "SELECT * FROM t WHERE i3 = 5"))
add("a7_fiber_entries", lambda s, d: T.fibers(tensor(s, d, "market3"), 3).select("i1", "i2", F.size("entries").cast("long").alias("n"), F.expr("cast(aggregate(entries, 0d, (a, e) -> a + (e.idx + 1) * e.x) as double)").alias("weighted")), with_t("market3", "SELECT i1, i2, count(*) AS n, sum((i3 + 1) * x) AS weighted FROM t GROUP BY i1, i2"))
_DIMS3 = "s AS (SELECT max(i1) + 1 AS d1, max(i2) + 1 AS d2, max(i3) + 1 AS d3 FROM t)"
_COLS = {1: "i2 + i3 * d2", 2: "i1 + i3 * d1", 3: "i1 + i2 * d1"}
_PRINTED = {1: "i2 * d1 + i3 * d1 * d2", 2: "i1 + i3 * d1 * d2", 3: "i1 + i2 * d1"}
for _m in (1, 2, 3):
    add(f"a8_matricize_mode{_m}", lambda s, d, m=_m: T.matricize(tensor(s, d, "ratings3"), m), with_t("ratings3", f"SELECT i{_m} AS row, {_COLS[_m]} AS col, x FROM t, s", _DIMS3))
    add(f"a8_matricize_printed_mode{_m}", lambda s, d, m=_m: T.matricize(tensor(s, d, "ratings3"), m, "printed"), with_t("ratings3", f"SELECT i{_m} AS row, {_PRINTED[_m]} AS col, x FROM t, s", _DIMS3))


def _round_trip(s: SparkSession, d: str) -> DataFrame:
    t = tensor(s, d, "tagging4")
    return T.dematricize(T.matricize(t, 2), 2, t.shape)


add("a9_dematricize", _round_trip, with_t("tagging4", "SELECT i1, i2, i3, i4, x FROM t"))
add("a10_matricize_all", lambda s, d: T.matricize_all(tensor(s, d, "market3")), with_t("market3", " UNION ALL ".join(f"SELECT {m} AS mode, i{m} AS row, {_COLS[m]} AS col, x FROM t, s" for m in (1, 2, 3)), _DIMS3))


def _append(s: SparkSession, d: str) -> DataFrame:
    t = tensor(s, d, "events3")
    early, late = t.with_nz(t.nz.filter("i3 < 20")), t.nz.filter("i3 >= 15")
    return T.append(early, late).nz


add("a12_append", _append, with_t("events3", "SELECT i1, i2, i3, CASE WHEN i3 >= 15 AND i3 < 20 THEN 2 * x ELSE x END AS x FROM t"))
add("a13_norm", lambda s, d: T.fro_norm2(tensor(s, d, "ratings3")), with_t("ratings3", "SELECT sum(x * x) AS norm2 FROM t"))


# B: small algebra, on matrices made of the given tables; whole numbers, so that sums are exact in any order
_BY_LINE = "SELECT CAST(l_linenumber - 1 AS bigint) AS idx, CAST(sum(l_quantity) AS double) AS u0, CAST(count(*) AS double) AS u1, CAST(sum(floor(l_extendedprice)) AS double) AS u2 FROM lineitem GROUP BY l_linenumber"
_BY_MONTH = "SELECT CAST(month(o_orderdate) - 1 AS bigint) AS idx, CAST(count(*) AS double) AS u0, CAST(sum(year(o_orderdate) - 1990) AS double) AS u1, CAST(sum(floor(o_totalprice)) AS double) AS u2 FROM orders GROUP BY month(o_orderdate)"
_LINE_QUARTER = "SELECT CAST(l_linenumber - 1 AS bigint) AS i, CAST(quarter(l_shipdate) - 1 AS bigint) AS j, CAST(sum(l_quantity) AS double) AS v FROM lineitem GROUP BY l_linenumber, quarter(l_shipdate)"
_MONTH_YEAR = "SELECT CAST(month(o_orderdate) - 1 AS bigint) AS i, CAST(year(o_orderdate) % 7 AS bigint) AS j, CAST(count(*) AS double) AS v FROM orders GROUP BY month(o_orderdate), year(o_orderdate) % 7"
_PART_QUARTER = "SELECT l_partkey AS i, CAST(quarter(l_shipdate) - 1 AS bigint) AS j, CAST({} AS double) AS v FROM lineitem GROUP BY l_partkey, quarter(l_shipdate)"
_SOLD, _TIMES = _PART_QUARTER.format("sum(l_quantity)"), _PART_QUARTER.format("count(*)")
_LINES, _MONTHS, _NATIONS = (f"SELECT CAST({key} AS bigint) AS idx, CAST({u} AS double) AS v FROM {src} GROUP BY {key}" for key, u, src in (("l_linenumber - 1", "sum(l_quantity)", "lineitem"), ("month(o_orderdate) - 1", "count(*)", "orders"), ("c_nationkey", "count(*)", "customer")))


def _of(s: SparkSession, d: str, query: str) -> DataFrame:
    register_tables(s, d, ("customer", "orders", "lineitem"))
    return s.sql(query)


add("b1_kron", lambda s, d: A.kron(_of(s, d, _LINE_QUARTER), _of(s, d, _MONTH_YEAR), 12, 7), f"SELECT a.i * 12 + b.i AS i, a.j * 7 + b.j AS j, a.v * b.v AS v FROM ({_LINE_QUARTER}) a, ({_MONTH_YEAR}) b")
add("b2_colwise_kron", lambda s, d: A.colwise_kron(_of(s, d, _BY_LINE), _of(s, d, _BY_MONTH), 12), f"SELECT a.idx * 12 + b.idx AS idx, a.u0 * b.u0 AS u0, a.u1 * b.u1 AS u1, a.u2 * b.u2 AS u2 FROM ({_BY_LINE}) a, ({_BY_MONTH}) b")
add("b3_hadamard", lambda s, d: A.hadamard(_of(s, d, _SOLD), _of(s, d, _TIMES)), f"SELECT a.i, a.j, a.v * b.v AS v FROM ({_SOLD}) a JOIN ({_TIMES}) b ON a.i = b.i AND a.j = b.j")
add("b4_outer", lambda s, d: A.outer(*(_of(s, d, q) for q in (_LINES, _MONTHS, _NATIONS))), f"SELECT a.idx AS i1, b.idx AS i2, c.idx AS i3, a.v * b.v * c.v AS x FROM ({_LINES}) a, ({_MONTHS}) b, ({_NATIONS}) c")


def _model(s: SparkSession, t: T.SparseTensor, rank: int = 2) -> D.CPModel:
    return D.CPModel(np.arange(1.0, rank + 1), {m: A.test_factor(s, m, n, rank) for m, n in zip(t.modes, t.shape)}, t.shape)


_X = lambda rank, n=3: " + ".join(f"{r + 1} * " + " * ".join(A.test_value_sql(m, r, f"i{m}") for m in range(1, n + 1)) for r in range(rank))


def _values(s: SparkSession, d: str) -> DataFrame:
    t = tensor(s, d, "market3")
    return _model(s, t).values(t.nz).select(*t.ids, "xhat")


add("b5_model_values", _values, with_t("market3", f"SELECT i1, i2, i3, CAST({_X(2)} AS double) AS xhat FROM t"))


_CELLS = (
    "SELECT CAST(c_nationkey AS bigint) AS idx, CAST(count(DISTINCT c_mktsegment) AS double) AS u0, CAST(max(floor(c_acctbal)) AS double) AS u1 FROM customer GROUP BY c_nationkey",
    "SELECT CAST(month(o_orderdate) - 1 AS bigint) AS idx, CAST(max(year(o_orderdate)) - 1990 AS double) AS u0, CAST(count(DISTINCT o_orderstatus) AS double) AS u1 FROM orders GROUP BY month(o_orderdate)",
    "SELECT CAST(l_linenumber - 1 AS bigint) AS idx, CAST(max(l_quantity) AS double) AS u0, CAST(min(floor(l_extendedprice)) AS double) AS u1 FROM lineitem GROUP BY l_linenumber",
)


def _reconstruct(s: SparkSession, d: str) -> DataFrame:
    """Every cell of a model whose factors describe nations, months and line numbers."""
    factors = {m: Cut(s).table(_of(s, d, q)) for m, q in enumerate(_CELLS, 1)}
    shape = tuple((f.agg(F.max("idx")).first()[0] or 0) + 1 for f in factors.values())
    return D.CPModel(np.arange(1.0, 3.0), factors, shape).reconstruct()


add("b5_reconstruct", _reconstruct, f"SELECT a.idx AS i1, b.idx AS i2, c.idx AS i3, a.u0 * b.u0 * c.u0 + 2 * (a.u1 * b.u1 * c.u1) AS xhat FROM ({_CELLS[0]}) a, ({_CELLS[1]}) b, ({_CELLS[2]}) c")
_U = ("floor(c_acctbal)", "c_nationkey + 1", "length(c_mktsegment)")
_FC = lambda rank: f"SELECT c_custkey AS idx, {', '.join(f'CAST({u} AS double) AS u{r}' for r, u in enumerate(_U[:rank]))} FROM customer"
add("b6_gram", lambda s, d: A.gram_table(_of(s, d, _FC(RANK))), " UNION ALL ".join(f"SELECT {r} AS r, {q} AS s, sum(u{r} * u{q}) AS g FROM ({_FC(RANK)})" for r in range(RANK) for q in range(r, RANK)))
_V = [[2.0, 1.0], [1.0, 3.0]]
add("b9_apply_rows", lambda s, d: A.apply_rows(_of(s, d, _FC(2)), np.array(_V)), f"SELECT idx, u0 * 2 + u1 * 1 AS u0, u0 * 1 + u1 * 3 AS u1 FROM ({_FC(2)})")


def _normal(s: SparkSession, d: str) -> DataFrame:
    u = _of(s, d, _FC(2))
    n = A.normalize(u, A.column_norms(u))
    return n.select("idx", *(F.round(f"u{r}", 9).alias(f"u{r}") for r in range(2)))


add("b10_normalize", _normal, f"SELECT idx, round(u0 / n0, 9) + CAST(0 AS double) AS u0, round(u1 / n1, 9) AS u1 FROM ({_FC(2)}), (SELECT sqrt(sum(u0 * u0)) AS n0, sqrt(sum(u1 * u1)) AS n1 FROM ({_FC(2)}))")

# K: kernels
def _test_factors(s: SparkSession, t: T.SparseTensor, rank: int = RANK) -> dict[int, DataFrame]:
    return {m: A.test_factor(s, m, n, rank) for m, n in zip(t.modes, t.shape)}


def _kernel_sql(name: str, mode: int, rank: int = RANK) -> str:
    n = order_of(name)
    sums = ", ".join(f"CAST(sum(x * {' * '.join(A.test_value_sql(m, r, f'i{m}') for m in range(1, n + 1) if m != mode)}) AS double) AS u{r}" for r in range(rank))
    return with_t(name, f"SELECT i{mode} AS idx, {sums} FROM t GROUP BY i{mode}")


def _kernel(name: str, mode: int, method: str) -> Query:
    def run(s: SparkSession, d: str) -> DataFrame:
        t = tensor(s, d, name)
        return K.mode_kernel(t, _test_factors(s, t), mode, method)

    return run


for _m in (1, 2, 3):
    for _method in ("coo", "broadcast", "fiber", "spmv", "arrow"):
        add(f"k_{_method}_ratings3_mode{_m}", _kernel("ratings3", _m, _method), _kernel_sql("ratings3", _m))
    add(f"k_explicit_market3_mode{_m}", _kernel("market3", _m, "explicit"), _kernel_sql("market3", _m))
for _name in ("triples3", "words3", "tagging4", "dialogue4", "events4"):
    for _m in range(1, order_of(_name) + 1):
        add(f"k_auto_{_name}_mode{_m}", _kernel(_name, _m, "auto"), _kernel_sql(_name, _m))


def _all_modes(s: SparkSession, d: str) -> DataFrame:
    t = tensor(s, d, "ratings3")
    return K.all_mode_kernels(t, _test_factors(s, t))


add("k_all_modes_ratings3", _all_modes, with_t("ratings3", " UNION ALL ".join(f"SELECT {m} AS mode, i{m} AS idx, {', '.join(f'CAST(sum(x * {' * '.join(A.test_value_sql(k, r, f'i{k}') for k in (1, 2, 3) if k != m)}) AS double) AS u{r}' for r in range(RANK))} FROM t GROUP BY i{m}" for m in (1, 2, 3))))


def _filled(s: SparkSession, d: str) -> DataFrame:
    t = tensor(s, d, "market3")
    t = T.SparseTensor(t.nz.filter("i1 <> 4"), 3, t.shape)
    return K.mode_kernel(t, _test_factors(s, t), 1, fill=True)


add("k_fill_market3", _filled, with_t("market3", f"SELECT i1 AS idx, {', '.join(f'CAST(sum(CASE WHEN i1 <> 4 THEN x ELSE 0 END * {A.test_value_sql(2, r, 'i2')} * {A.test_value_sql(3, r, 'i3')}) AS double) AS u{r}' for r in range(RANK))} FROM t GROUP BY i1"))

# P, M: placements and measures
_LCG = T.lcg_sql
_OWN_RANDOM = lambda n, parts=PARTS: f"o AS (SELECT DISTINCT mode, idx, CAST({_LCG('mode', 'idx')} % {parts} AS int) AS owner FROM ({rows_cte(n)}))"
_OWN_BLOCK = lambda n, parts=PARTS: (
    f"pr AS (SELECT mode, idx, count(*) AS nnz FROM ({rows_cte(n)}) GROUP BY mode, idx), "
    "rl AS (SELECT mode, idx, sum(nnz) OVER (PARTITION BY mode ORDER BY idx) - nnz AS b, sum(nnz) OVER (PARTITION BY mode) AS total FROM pr), "
    f"o AS (SELECT mode, idx, CAST(least({parts} - 1, (b * {parts}) // total) AS int) AS owner FROM rl)"
)


def _touched_fine(n: int, parts: int | str = PARTS) -> str:
    part = f"CAST({_LCG(*(f'i{m}' for m in range(1, n + 1)))} % {parts} AS int) AS part"
    return f"tp AS (SELECT *, {part} FROM t), tc AS (SELECT DISTINCT mode, idx, part FROM ({rows_cte(n, 'tp', 'part')}))"


def _touched_coarse(n: int, parts: int | str = PARTS) -> str:
    joins = " ".join(f"JOIN o o{m} ON o{m}.mode = {m} AND o{m}.idx = t.i{m}" for m in range(1, n + 1))
    cols = ", ".join(f"o{m}.owner AS w{m}" for m in range(1, n + 1))
    rows = " UNION ".join(f"SELECT {m} AS mode, i{m} AS idx, w{k} AS part FROM wo" for m in range(1, n + 1) for k in range(1, n + 1) if m != k)
    return f"wo AS (SELECT t.*, {cols} FROM t {joins}), tc AS ({rows})"


_ROUTES = "ro AS (SELECT tc.mode, tc.idx, owner, part AS dest FROM tc JOIN o ON tc.mode = o.mode AND tc.idx = o.idx WHERE part <> owner)"
_METHODS: dict[str, tuple[Callable[..., P.Placement], Callable[..., str], Callable[..., str]]] = {
    "coarse_block": (P.place_block, _OWN_BLOCK, _touched_coarse),
    "coarse_random": (P.place_random_coarse, _OWN_RANDOM, _touched_coarse),
    "fine_random": (P.place_random, _OWN_RANDOM, _touched_fine),
}


#: Hypergraph placements are made offline, once for a session, and reused by every query that reads them.
_MADE: dict[tuple, tuple[T.SparseTensor, P.Placement]] = {}


def placed(s: SparkSession, d: str, name: str, method: str, parts: int = PARTS, t: T.SparseTensor | None = None) -> tuple[T.SparseTensor, P.Placement]:
    """A tensor and its stored placement. t: the tensor, where it is stored already."""
    key = (s.sparkContext.applicationId, d, name, method, parts)
    if key in _MADE:
        return _MADE[key]
    t, cut = t or tensor(s, d, name), Cut(s).table
    if method in _METHODS:
        return t, P.offline(_METHODS[method][0](t, parts), cut)
    make = {"coarse_hyper": H.place_coarse_hyper, "fine_hyper": H.place_fine_hyper, "coarse_hyper_single": partial(H.place_coarse_hyper, single=True), "fine_hyper_direct": partial(H.place_fine_hyper, direct=True)}[method]
    _MADE[key] = t, make(t, parts, rounds=1, cut=cut)  # stored as it is made
    return _MADE[key]


def _on(name: str, method: str, measure: Callable[[T.SparseTensor, P.Placement], DataFrame], parts: int | None = PARTS) -> Query:
    """parts: None for those of the report."""
    return lambda s, d: measure(*placed(s, d, name, method, report_parts(s, d) if parts is None else parts))


def _report_sql(name: str, method: str) -> str:
    n, (_, own, touch), parts = order_of(name), _METHODS[method], "(SELECT p FROM np)"
    fine = method.startswith("fine")
    load = f"SELECT mode, part, load FROM (SELECT part, count(*) AS load FROM tp GROUP BY part), (SELECT unnest(range(1, {n + 1})) AS mode)" if fine else f"SELECT r.mode, owner AS part, count(*) AS load FROM ({rows_cte(n)}) r JOIN o ON r.mode = o.mode AND r.idx = o.idx GROUP BY r.mode, owner"
    ends = "SELECT mode, owner AS part, dest AS other FROM ro" + (" UNION ALL SELECT mode, dest, owner FROM ro" if fine else "")
    msgs = "SELECT DISTINCT mode, owner AS part, dest AS other, 1 AS phase FROM ro" + (" UNION ALL SELECT DISTINCT mode, dest, owner, 2 FROM ro" if fine else "")
    body = (
        f"SELECT CAST(l.mode AS int) AS mode, load_max, load_avg, coalesce(volume_max, 0) AS volume_max, coalesce(volume_avg, 0) AS volume_avg, coalesce(volume_total, 0) AS volume_total, coalesce(messages_max, 0) AS messages_max, coalesce(messages_avg, 0) AS messages_avg, '{method}' AS method "
        f"FROM (SELECT mode, max(load) AS load_max, sum(load) / {parts} AS load_avg FROM ({load}) GROUP BY mode) l "
        f"LEFT JOIN (SELECT mode, max(v) AS volume_max, sum(v) / {parts} AS volume_avg, CAST(sum(v) AS bigint) AS volume_total FROM (SELECT mode, part, count(*) AS v FROM ({ends}) GROUP BY mode, part) GROUP BY mode) v ON l.mode = v.mode "
        f"LEFT JOIN (SELECT mode, max(v) AS messages_max, sum(v) / {parts} AS messages_avg FROM (SELECT mode, part, count(*) AS v FROM ({msgs}) GROUP BY mode, part) GROUP BY mode) m ON l.mode = m.mode"
    )
    return with_t(name, body, f"np AS (SELECT {REPORT_PARTS_SQL} AS p), {own(n, parts)}, {touch(n, parts)}, {_ROUTES}")


for _name in ("ratings3", "words3", "dialogue4"):
    for _method, (_place, _own, _touch) in _METHODS.items():
        add(f"w6_report_{_method}_{_name}", _on(_name, _method, P.partition_report, None), _report_sql(_name, _method))
for _method, (_place, _own, _touch) in _METHODS.items():
    add(f"p_owners_{_method}", _on("ratings3", _method, lambda t, p: p.owners), with_t("ratings3", "SELECT mode, idx, owner FROM o", _own(3)))
    add(f"p13_routes_{_method}", _on("triples3", _method, P.routes), with_t("triples3", "SELECT * FROM ro", f"{_own(3)}, {_touch(3)}, {_ROUTES}"))
    add(f"p14_messages_{_method}", _on("words3", _method, P.messages), with_t("words3", "SELECT mode, owner AS src, dest AS dst, count(*) AS n_rows FROM ro GROUP BY mode, owner, dest", f"{_own(3)}, {_touch(3)}, {_ROUTES}"))
    add(f"m3_volume_{_method}", _on("ratings3", _method, P.comm_volume), with_t("ratings3", "SELECT mode, part, CAST(sum(s) AS bigint) AS sent, CAST(sum(r) AS bigint) AS received FROM (SELECT mode, owner AS part, 1 AS s, {0} AS r FROM ro UNION ALL SELECT mode, dest, {0}, 1 FROM ro) GROUP BY mode, part".format(1 if _method.startswith("fine") else 0), f"{_own(3)}, {_touch(3)}, {_ROUTES}"))
    add(f"m16_granularity_{_method}", _on("triples3", _method, P.granularity), with_t("triples3", f"SELECT mode, count(*) AS n_rows, {PARTS} - count(DISTINCT owner) AS idle FROM o GROUP BY mode", _own(3)))
    add(f"m20_memory_{_method}", _on("triples3", _method, P.part_memory), with_t("triples3", "SELECT mode, part, CAST(sum(a) AS bigint) AS owned, CAST(sum(b) AS bigint) AS ghosts FROM (SELECT mode, owner AS part, 1 AS a, 0 AS b FROM o UNION ALL SELECT mode, dest, 0, 1 FROM ro) GROUP BY mode, part", f"{_own(3)}, {_touch(3)}, {_ROUTES}"))
    _copies = "count(*)" if _method.startswith("fine") else "CAST(sum(len(list_distinct([w1, w2, w3]))) AS bigint)"
    add(f"m12_replication_{_method}", _on("words3", _method, P.replication), with_t("words3", f"SELECT count(*) AS nnz, {_copies} AS copies, 3 * count(*) AS matricized_copies FROM {'tp' if _method.startswith('fine') else 'wo'}", f"{_own(3)}, {_touch(3)}"))
    for _m in (1, 2, 3):
        add(f"k_placed_{_method}_ratings3_mode{_m}", lambda s, d, f=_place, m=_m: P.placed_kernel(t := tensor(s, d, "ratings3"), P.offline(f(t, 4), Cut(s).table), _test_factors(s, t), m), _kernel_sql("ratings3", _m))
add("p_parts_fine_random", lambda s, d: P.place_random(tensor(s, d, "ratings3"), PARTS).nz_parts, with_t("ratings3", "SELECT i1, i2, i3, part FROM tp", _touched_fine(3)))
add("m8_dual_fine_random", _on("words3", "fine_random", P.check_dual), with_t("words3", "SELECT CAST((SELECT sum(lam - 1) FROM (SELECT count(*) AS lam FROM tc GROUP BY mode, idx)) AS bigint) AS cut, (SELECT count(*) FROM o ANTI JOIN tc ON o.mode = tc.mode AND o.idx = tc.idx AND o.owner = tc.part) AS outside, (SELECT CAST(sum(lam - mine) AS bigint) FROM (SELECT count(*) AS lam, count(*) FILTER (tc.part = o.owner) AS mine FROM tc JOIN o ON tc.mode = o.mode AND tc.idx = o.idx GROUP BY tc.mode, tc.idx)) AS expand, (SELECT count(*) FROM (SELECT mode, idx, part, count(*) AS n FROM (" + rows_cte(3, "tp", "part") + ") GROUP BY mode, idx, part) p ANTI JOIN o ON o.mode = p.mode AND o.idx = p.idx AND o.owner = p.part) AS fold", f"{_OWN_RANDOM(3)}, {_touched_fine(3)}, {_ROUTES}"))
add("m10_ops", lambda s, d: P.op_count(tensor(s, d, "ratings3")), with_t("ratings3", "SELECT nnz, fibers, 6 * nnz AS coordinate_ops, 3 * (nnz + fibers) AS columnwise_ops FROM (SELECT (SELECT count(*) FROM t) AS nnz, ((SELECT count(*) FROM (SELECT DISTINCT i2, i3 FROM t)) + (SELECT count(*) FROM (SELECT DISTINCT i1, i3 FROM t)) + (SELECT count(*) FROM (SELECT DISTINCT i1, i2 FROM t))) / 3 AS fibers)"))
add("m11_allgather", lambda s, d: P.allgather_volume(tensor(s, d, "ratings3"), PARTS), with_t("ratings3", f"SELECT mode, count(DISTINCT idx) AS n_rows, count(DISTINCT idx) * {PARTS - 1} AS volume FROM ({rows_cte(3)}) GROUP BY mode"))

# H: hypergraph models
_VID = "concat(mode, ':', idx)"
_PAIRS = lambda n: " UNION ".join(f"SELECT '{m}:' || i{m} AS nid, '{k}:' || i{k} AS vid FROM t" for m in range(1, n + 1) for k in range(1, n + 1) if m != k)
_COARSE_PINS = lambda n: f"pins AS (SELECT {_VID} AS nid, {_VID} AS vid FROM (SELECT DISTINCT mode, idx FROM ({rows_cte(n)})) UNION ALL SELECT * FROM ({_PAIRS(n)}))"
add("h1_coarse_pins", lambda s, d: H.coarse_hypergraph(tensor(s, d, "triples3")).pins, with_t("triples3", "SELECT * FROM pins", _COARSE_PINS(3)))
add("h2_coarse_vertices", lambda s, d: H.coarse_hypergraph(tensor(s, d, "triples3")).vertices.selectExpr("vid", "mode", "idx", "w[0] as w1", "w[1] as w2", "w[2] as w3"), with_t("triples3", f"SELECT {_VID} AS vid, mode, idx, CASE WHEN mode = 1 THEN count(*) ELSE 0 END AS w1, CASE WHEN mode = 2 THEN count(*) ELSE 0 END AS w2, CASE WHEN mode = 3 THEN count(*) ELSE 0 END AS w3 FROM ({rows_cte(3)}) GROUP BY mode, idx"))
add("h3_coarse_single", lambda s, d: H.coarse_hypergraph(tensor(s, d, "triples3"), weights="total").vertices.selectExpr("vid", "w[0] as w"), with_t("triples3", f"SELECT {_VID} AS vid, count(*) AS w FROM ({rows_cte(3)}) GROUP BY mode, idx"))
_NZ = lambda n: "'0:' || " + " || '-' || ".join(f"i{m}" for m in range(1, n + 1))
add("h4_fine_pins", lambda s, d: H.fine_hypergraph(tensor(s, d, "triples3")).pins, with_t("triples3", " UNION ALL ".join(f"SELECT '{m}:' || i{m} AS nid, {_NZ(3)} AS vid FROM t" for m in (1, 2, 3)) + f" UNION ALL SELECT DISTINCT {_VID}, {_VID} FROM ({rows_cte(3)})"))
add("h5_fine_weights", lambda s, d: H.fine_hypergraph(tensor(s, d, "triples3")).vertices.select(F.posexplode("w").alias("component", "w")).groupBy("component").agg(F.sum("w").alias("total")), with_t("triples3", "SELECT 0 AS component, count(DISTINCT i1) AS total FROM t UNION ALL SELECT 1, count(DISTINCT i2) FROM t UNION ALL SELECT 2, count(DISTINCT i3) FROM t UNION ALL SELECT 3, count(*) FROM t"))
add("h6_fine_reduced_size", lambda s, d: H.model_size(H.fine_hypergraph(tensor(s, d, "words3"), rows=False)), with_t("words3", f"SELECT (SELECT count(*) FROM t) AS n_vertices, (SELECT count(*) FROM (SELECT DISTINCT mode, idx FROM ({rows_cte(3)}))) AS n_nets, 3 * (SELECT count(*) FROM t) AS n_pins"))
add("h8_npartite", lambda s, d: H.npartite_graph(tensor(s, d, "triples3")), with_t("triples3", " UNION ALL ".join(f"SELECT {m} AS mode, i{m} AS idx, {k} AS mode2, i{k} AS idx2, count(*) AS w FROM t GROUP BY i{m}, i{k}" for m in (1, 2, 3) for k in (1, 2, 3) if m < k)))


def _edge(s: SparkSession, d: str) -> DataFrame:
    t = tensor(s, d, "triples3")
    return H.edge_cut(H.npartite_graph(t), P.place_random_coarse(t, PARTS).owners)


add("h9_edge_cut", _edge, with_t("triples3", "SELECT count(*) AS edge_cut FROM (" + " UNION ALL ".join(f"SELECT DISTINCT {m} AS mode, i{m} AS idx, {k} AS mode2, i{k} AS idx2 FROM t" for m in (1, 2, 3) for k in (1, 2, 3) if m < k) + ") e JOIN o a ON a.mode = e.mode AND a.idx = e.idx JOIN o b ON b.mode = e.mode2 AND b.idx = e.idx2 WHERE a.owner <> b.owner", _OWN_RANDOM(3)))


def _cut(s: SparkSession, d: str) -> DataFrame:
    """Cut of the coarse model against the coarse send volume: equal, at cost R."""
    t = tensor(s, d, "triples3")
    p = P.place_random_coarse(t, PARTS)
    part = p.owners.select(H._vid("mode", "idx").alias("vid"), F.col("owner").alias("part"))
    return H.cut_size(H.coarse_hypergraph(t, cost=10), part).withColumn("volume", F.lit(P.routes(t, p).count() * 10).cast("long"))


add("m7_cut_is_volume", _cut, with_t("triples3", "SELECT 10 * (SELECT count(*) FROM ro) AS cut, 10 * (SELECT count(*) FROM ro) AS volume", f"{_OWN_RANDOM(3)}, {_touched_coarse(3)}, {_ROUTES}"))
add("m5_connectivity", lambda s, d: H.connectivity(H.coarse_hypergraph(t := tensor(s, d, "triples3")), P.place_random_coarse(t, PARTS).owners.select(H._vid("mode", "idx").alias("vid"), F.col("owner").alias("part"))), with_t("triples3", "SELECT nid, count(DISTINCT owner) AS lam FROM pins JOIN o ON pins.vid = concat(o.mode, ':', o.idx) GROUP BY nid", f"{_OWN_RANDOM(3)}, {_COARSE_PINS(3)}"))
add("m9_balance", lambda s, d: H.balance(H.coarse_hypergraph(t := tensor(s, d, "triples3")), P.place_block(t, PARTS).owners.select(H._vid("mode", "idx").alias("vid"), F.col("owner").alias("part")), PARTS).withColumn("eps", F.round("eps", 9)), with_t("triples3", f"SELECT mode - 1 AS component, max(w) AS w_max, sum(w) / {PARTS} AS w_avg, round(max(w) / (sum(w) / {PARTS}) - 1, 9) AS eps FROM (SELECT mode, owner, CAST(sum(nnz) AS bigint) AS w FROM pr JOIN o USING (mode, idx) GROUP BY mode, owner) GROUP BY mode", _OWN_BLOCK(3)))


def _toy_sizes(s: SparkSession, d: str) -> DataFrame:
    t = toy3(s)
    return H.model_size(H.coarse_hypergraph(t)).withColumn("grain", F.lit("coarse")).unionByName(H.model_size(H.fine_hypergraph(t)).withColumn("grain", F.lit("fine")))


add("w11_worked_example", _toy_sizes, "SELECT CAST(9 AS bigint) AS n_vertices, CAST(9 AS bigint) AS n_nets, CAST(27 AS bigint) AS n_pins, 'coarse' AS grain UNION ALL SELECT 12, 9, 18, 'fine'")


# P5-P10: partitioned placements are certified, not matched
HYPER = ("coarse_hyper", "fine_hyper")
for _name in ("ratings3", "words3", "dialogue4"):
    for _method in HYPER:
        add(f"w6_report_{_method}_{_name}", _on(_name, _method, P.partition_report, None))


def _volume(t: T.SparseTensor, p: P.Placement) -> int:
    return P.routes(t, p).count() * (2 if p.grain == "fine" else 1)


def _heaviest(t: T.SparseTensor) -> dict[int, int]:
    """The most nonzeros of a slice, by mode: no coarse part that has it can weigh less."""
    return {r["mode"]: r["n"] for r in T.slice_profile(t).groupBy("mode").agg(F.max("nnz").alias("n")).collect()}


def _order(name: str) -> Query:
    """The order of the four methods by rows sent, with what each placement holds and whether its loads are within the limit. All place one tensor."""

    def run(s: SparkSession, d: str) -> DataFrame:
        parts, rows, volume, one = report_parts(s, d), [], {}, tensor(s, d, name)
        nnz, most = one.nz.count(), _heaviest(one)
        for method in ("fine_random", "coarse_block", "coarse_hyper", "fine_hyper"):
            t, p = placed(s, d, name, method, parts, one)
            volume[method] = _volume(t, p)
            load = {r["mode"]: r["n"] for r in P.comp_load(t, p).groupBy("mode").agg(F.max("load").alias("n")).collect()}
            limit = {m: 1.05 * nnz / parts + (most[m] if p.grain == "coarse" else 1) for m in t.modes}
            rows.append((method, nnz, p.owners.count(), "hyper" not in method or all(load[m] <= limit[m] for m in t.modes)))
        less = {"fine_random": True, "coarse_block": volume["coarse_block"] < volume["fine_random"], "coarse_hyper": volume["coarse_hyper"] < volume["coarse_block"], "fine_hyper": volume["fine_hyper"] < volume["coarse_hyper"]}
        return s.createDataFrame([(*r, less[r[0]]) for r in rows], "method string, nnz long, n_rows long, within_limit boolean, less_than_the_one_before boolean")

    return run


add("w6_order_of_methods_ratings3", _order("ratings3"), with_t("ratings3", f"SELECT unnest(['fine_random', 'coarse_block', 'coarse_hyper', 'fine_hyper']) AS method, (SELECT count(*) FROM t) AS nnz, (SELECT count(*) FROM (SELECT DISTINCT mode, idx FROM ({rows_cte(3)}))) AS n_rows, true AS within_limit, true AS less_than_the_one_before"))


def planted_blocks(s: SparkSession, blocks: int = 8, side: int = 12, per: int = 350, noise: int = 40) -> T.SparseTensor:
    """Nonzeros in blocks along the diagonal, and some anywhere, under shuffled indices: a placement with almost no traffic exists."""
    n = blocks * side
    at = lambda m: F.pmod(F.xxhash64("id", F.lit(m)), F.lit(side)) + F.expr(f"id div {per}") * side
    mixed = lambda c, m: (c * (12 * m + 5) + 7 * m) % n
    inside = s.range(blocks * per).select(*(mixed(at(m), m).alias(f"i{m}") for m in (1, 2, 3)))
    outside = s.range(noise).select(*(F.pmod(F.xxhash64("id", F.lit(m + 10)), F.lit(n)).alias(f"i{m}") for m in (1, 2, 3)))
    nz = inside.unionByName(outside).distinct().withColumn("x", F.lit(1.0))
    return T.SparseTensor(Cut(s).table(nz), 3, (n, n, n))


def _planted_partition(s: SparkSession, d: str) -> DataFrame:
    """The cut that the partitioner finds on planted blocks is near that of the blocks: three nets at most for each nonzero outside."""
    t, cut = planted_blocks(s), Cut(s).table
    rows = []
    for name, p in (("coarse_hyper", H.place_coarse_hyper(t, PARTS, cut=cut)), ("fine_hyper", H.place_fine_hyper(t, PARTS, cut=cut))):
        load = P.comp_load(t, p).groupBy("mode").agg((F.max("load") * PARTS / F.sum("load")).alias("ratio")).agg(F.max("ratio")).first()[0]
        rows.append((name, P.routes(t, p).count() <= 6 * 40, load <= 1.15))
    return s.createDataFrame(rows, "method string, near_planted boolean, balanced boolean")


add("p8_planted_blocks", _planted_partition, "SELECT unnest(['coarse_hyper', 'fine_hyper']) AS method, true AS near_planted, true AS balanced")


def _hyper(s: SparkSession, d: str) -> DataFrame:
    """The fine hypergraph placement of dialogues: complete, balanced, and cutting less than every start by blocks and than a random one."""
    t, p = placed(s, d, "dialogue4", "fine_hyper", report_parts(s, d))
    parts = p.parts
    starts = [H.block_cut(t, H._nonzeros(t, H._start(t, m, parts))) for m in t.modes]
    got = H.block_cut(t, p.nz_parts)
    load = P.comp_load(t, p).filter("mode = 1").agg(F.max("load").alias("m"), F.sum("load").alias("n")).first()
    return s.createDataFrame([(load["n"], p.owners.count(), got < min(starts), 3 * got < H.block_cut(t, P.place_random(t, parts).nz_parts), load["m"] <= 1.05 * load["n"] / parts + 1)], "nnz long, n_rows long, less_than_starts boolean, third_of_random boolean, balanced boolean")


add("p7_fine_hyper_certificate", _hyper, with_t("dialogue4", f"SELECT (SELECT count(*) FROM t) AS nnz, (SELECT count(*) FROM (SELECT DISTINCT mode, idx FROM ({rows_cte(4)}))) AS n_rows, true AS less_than_starts, true AS third_of_random, true AS balanced"))


def _coarse_hyper(single: bool) -> Query:
    def run(s: SparkSession, d: str) -> DataFrame:
        """Rows sent are fewer than with equal blocks by a twentieth at least, and loads within the limit for each mode, or all together."""
        t, p = placed(s, d, "market3", "coarse_hyper_single" if single else "coarse_hyper")
        most, nnz = _heaviest(t), t.nz.count()
        load = P.comp_load(t, p)
        per = load.groupBy("part").agg(F.sum("load").alias("load")).withColumn("mode", F.lit(0)) if single else load
        got = {r["mode"]: r["n"] for r in per.groupBy("mode").agg(F.max("load").alias("n")).collect()}
        limit = {0: 1.05 * 3 * nnz / PARTS + max(most.values())} | {m: 1.05 * nnz / PARTS + n for m, n in most.items()}
        block = P.place_block(t, PARTS)
        return s.createDataFrame([(p.owners.count(), all(n <= limit[m] for m, n in got.items()), _volume(t, p) <= _volume(t, block))], "n_rows long, within_limit boolean, not_more_than_blocks boolean")

    return run


for _name, _single in (("p5_coarse_hyper_certificate", False), ("p6_coarse_hyper_single_certificate", True)):
    add(_name, _coarse_hyper(_single), with_t("market3", f"SELECT count(*) AS n_rows, true AS within_limit, true AS not_more_than_blocks FROM (SELECT DISTINCT mode, idx FROM ({rows_cte(3)}))"))


def _rows_assigned(how: str) -> Query:
    """Row assignment on a random placement: rows and the most of a part by mode, and rows outside of their connectivity set, which only overload explains."""

    def run(s: SparkSession, d: str) -> DataFrame:
        t = tensor(s, d, "triples3")
        q = P.place_random(t, PARTS)
        owners = Cut(s).table(H.assign_rows(t, q.nz_parts, PARTS, eps=0.05, how=how))
        load = owners.groupBy("mode", "owner").agg(F.count("*").alias("n"))
        got = load.groupBy("mode").agg(F.sum("n").alias("n_rows"), F.max("n").alias("most"))
        most = F.greatest(F.floor(F.col("n_rows") * 1.05 / PARTS), F.ceil(F.col("n_rows") / PARTS))
        inside = P.touched(t, q).join(owners, ["mode", "idx"]).filter("part = owner").groupBy("mode").agg(F.count("*").alias("inside"))
        return got.join(inside, "mode").select("mode", "n_rows", (F.col("most") <= most).alias("balanced"), (F.col("inside") >= 0.97 * F.col("n_rows")).alias("in_connectivity_sets"))

    return run


for _how in ("waves", "exact"):
    add(f"p10_rows_{_how}", _rows_assigned(_how), with_t("triples3", f"SELECT mode, count(*) AS n_rows, true AS balanced, true AS in_connectivity_sets FROM (SELECT DISTINCT mode, idx FROM ({rows_cte(3)})) GROUP BY mode"))
add("p3_spmv_block_owners", lambda s, d: P.place_spmv_block(tensor(s, d, "ratings3"), PARTS).owners, with_t("ratings3", "SELECT mode, idx, owner FROM o", _OWN_BLOCK(3)))


def _two_step(s: SparkSession, d: str) -> DataFrame:
    """Both ways to a fine placement: all nonzeros and rows placed, loads within the limits of nonzeros and of each mode's rows, less cut than random."""
    rows = []
    random = _volume(*placed(s, d, "market3", "fine_random"))
    for method in ("fine_hyper", "fine_hyper_direct"):
        t, p = placed(s, d, "market3", method)
        h = H.fine_hypergraph(t)
        part = p.owners.select(H._vid("mode", "idx").alias("vid"), F.col("owner").alias("part")).unionByName(p.nz_parts.select(H.nz_id(t).alias("vid"), "part"))
        got = [(r["w_max"], r["w_avg"]) for r in H.balance(h, part, PARTS).orderBy("component").collect()]
        rows.append((method, part.count(), all(a <= max(1.06 * b, b + 1.0) for a, b in got), _volume(t, p) < random))
    return s.createDataFrame(rows, "method string, placed long, balanced boolean, less_than_random boolean")


add("w8_direct_and_two_step", _two_step, with_t("market3", "SELECT unnest(['fine_hyper', 'fine_hyper_direct']) AS method, (SELECT count(*) + count(DISTINCT i1) + count(DISTINCT i2) + count(DISTINCT i3) FROM t) AS placed, true AS balanced, true AS less_than_random"))


def _growth(s: SparkSession, d: str) -> DataFrame:
    """The first 25 days are placed; five more come. Refined, the placement keeps most old nonzeros where they are and cuts less than half of a random one."""
    cut = Cut(s).table
    t = tensor(s, d, "events4")
    early = T.SparseTensor(cut(t.nz.filter("i4 < 25")), 4, t.shape)
    old = H.place_fine_hyper(early, PARTS, rounds=1, cut=cut)
    new = H.refine_placement(t, old, t.nz.filter("i4 >= 25"), cut=cut)
    stayed = new.nz_parts.join(old.nz_parts.withColumnRenamed("part", "was"), t.ids).agg(F.avg((F.col("part") == F.col("was")).cast("double"))).first()[0]
    n, most = new.nz_parts.groupBy("part").count().agg(F.sum("count"), F.max("count")).first()
    return s.createDataFrame([(n, new.owners.count(), stayed >= 0.5, most <= 1.05 * n / PARTS + 1, H.block_cut(t, new.nz_parts) < H.block_cut(t, P.place_random(t, PARTS).nz_parts))], "nnz long, n_rows long, most_stayed boolean, balanced boolean, less_than_random boolean")


add("w10_growth_and_refinement", _growth, with_t("events4", f"SELECT (SELECT count(*) FROM t) AS nnz, (SELECT count(*) FROM (SELECT DISTINCT mode, idx FROM ({rows_cte(4)}))) AS n_rows, true AS most_stayed, true AS balanced, true AS less_than_random"))

# D: fits. One sweep of rank one from test factors, in closed form.
_u = lambda m, i: A.test_value_sql(m, 0, i)
_ALS1 = (
    "d AS (SELECT max(i1) + 1 AS d1, max(i2) + 1 AS d2, max(i3) + 1 AS d3 FROM t), "
    f"g2 AS (SELECT sum(CAST({_u(2, 'i')} AS double) * {_u(2, 'i')}) AS g FROM (SELECT unnest(range(0, (SELECT d2 FROM d))) AS i)), "
    f"g3 AS (SELECT sum(CAST({_u(3, 'i')} AS double) * {_u(3, 'i')}) AS g FROM (SELECT unnest(range(0, (SELECT d3 FROM d))) AS i)), "
    f"a0 AS (SELECT i1, sum(x * {_u(2, 'i2')} * {_u(3, 'i3')}) / ((SELECT g FROM g2) * (SELECT g FROM g3)) AS v FROM t GROUP BY i1), "
    "a AS (SELECT i1, v / sqrt((SELECT sum(v * v) FROM a0)) AS v FROM a0), "
    f"b0 AS (SELECT i2, sum(x * a.v * {_u(3, 'i3')}) / (SELECT g FROM g3) AS v FROM t JOIN a USING (i1) GROUP BY i2), "
    "b AS (SELECT i2, v / sqrt((SELECT sum(v * v) FROM b0)) AS v FROM b0), "
    "c0 AS (SELECT i3, sum(x * a.v * b.v) AS v FROM t JOIN a USING (i1) JOIN b USING (i2) GROUP BY i3), "
    "l AS (SELECT sqrt(sum(v * v)) AS weight FROM c0)"
)


def _als_one(s: SparkSession, d: str) -> DataFrame:
    t = tensor(s, d, "market3")
    m = D.als_fit(t, 1, max_iter=1, tol=None, init="test")
    rows = [f.select(F.lit(k).alias("mode"), "idx", F.round("u0", 6).alias("u"), F.lit(round(float(m.lambdas[0]), 4)).alias("weight")) for k, f in m.factors.items()]
    return reduce(DataFrame.unionByName, rows)


add("d1_als_rank1_sweep", _als_one, with_t("market3", " UNION ALL ".join(f"SELECT {m} AS mode, i{m} AS idx, round({v}, 6) AS u, round(weight, 4) AS weight FROM {src}, l" for m, v, src in ((1, "v", "a"), (2, "v", "b"), (3, "v / weight", "c0"))), _ALS1))
add("m17_fit_rank1", lambda s, d: s.createDataFrame([(round(float(D.als_fit(tensor(s, d, "market3"), 1, max_iter=1, tol=None, init="test").history[0][1]), 6),)], "fit double"), with_t("market3", "SELECT round(1 - sqrt((SELECT sum(x * x) FROM t) - weight * weight) / sqrt((SELECT sum(x * x) FROM t)), 6) AS fit FROM l", _ALS1))


def _als_configs(s: SparkSession, d: str) -> DataFrame:
    """Two sweeps of rank 4 under every method configuration: the same fit as the plain kernel's."""
    base = D.als_fit(tensor(s, d, "market3"), 4, 2, None).history[-1][1]
    rows = []
    for name in ("coarse_block", "coarse_hyper", "fine_random", "fine_hyper"):
        t, p = placed(s, d, "market3", name)
        kernel = P.kernel_on(p)
        rows.append((name, abs(D.als_fit(t, 4, 2, None, kernel=kernel).history[-1][1] - base) < 1e-9))
        kernel.release()
    rows.append(("spmv_columnwise", abs(D.als_fit(tensor(s, d, "market3"), 4, 2, None, kernel="spmv").history[-1][1] - base) < 1e-9))
    return s.createDataFrame(rows, "method string, same boolean")


add("d5_als_configurations", _als_configs, "SELECT unnest(['coarse_block', 'coarse_hyper', 'fine_random', 'fine_hyper', 'spmv_columnwise']) AS method, true AS same")


def _ranks(s: SparkSession, d: str) -> DataFrame:
    """Fits of several ranks over one placement, whose nonzeros and routes stay: those of the plain kernel."""
    t, p = placed(s, d, "market3", "fine_hyper")
    kernel = P.kernel_on(p)
    got, want = (D.als_ranks(t, [2, 5, 10, 16], max_iter=2, tol=None, kernel=k) for k in (kernel, "auto"))
    kernel.release()
    fits = {r: m.history[-1][1] for r, m in got.items()}
    return s.createDataFrame([(r, len(got[r].history), abs(f - want[r].history[-1][1]) < 1e-7, f > fits[2] - 1e-9) for r, f in fits.items()], "fit_rank int, sweeps int, same boolean, not_below_rank2 boolean")


add("w9_several_ranks", _ranks, "SELECT unnest([2, 5, 10, 16]) AS fit_rank, 2 AS sweeps, true AS same, true AS not_below_rank2")


def _placed_gradient(s: SparkSession, d: str) -> DataFrame:
    """Gradient descent with the kernels of a coarse placement of one constraint: the plain one's losses, falling; and conjugate gradients."""
    t, p = placed(s, d, "market3", "coarse_hyper_single")
    kernel = P.kernel_on(p)
    placed_losses, plain, ncg = ([h[2] for h in D.gradient_fit(t, 2, max_iter=2, kernel=k, direction=way).history] for k, way in ((kernel, "gd"), (None, "gd"), (None, "ncg")))
    kernel.release()
    close = lambda a, b: all(abs(x - y) <= 1e-9 * abs(y) for x, y in zip(a, b)) and len(a) == len(b)
    return s.createDataFrame([(close(placed_losses, plain), plain[1] < plain[0], ncg[1] <= ncg[0])], "same boolean, falling boolean, conjugate_falling boolean")


add("w13_gradient_on_single_constraint", _placed_gradient, "SELECT true AS same, true AS falling, true AS conjugate_falling")


# One sweep of rank two from the portable start, with the closed form of the 2 x 2 pseudo-inverse.
def _sweep2_sql() -> str:
    out = ["d AS (SELECT max(i1) + 1 AS d1, max(i2) + 1 AS d2, max(i3) + 1 AS d3 FROM t)"]
    for m in (1, 2, 3):
        out.append(f"f{m} AS (SELECT i AS idx, {A.start_value_sql(m, 0, 'i')} AS u0, {A.start_value_sql(m, 1, 'i')} AS u1 FROM (SELECT unnest(range(0, (SELECT d{m} FROM d))) AS i))")
    names = {m: f"f{m}" for m in (1, 2, 3)}
    for m in (1, 2, 3):
        a, b = (names[k] for k in (1, 2, 3) if k != m)
        ka, kb = (k for k in (1, 2, 3) if k != m)
        out.append(f"g{m} AS (SELECT x.a * y.a AS a, x.b * y.b AS b, x.c * y.c AS c FROM (SELECT sum(u0 * u0) AS a, sum(u0 * u1) AS b, sum(u1 * u1) AS c FROM {a}) x, (SELECT sum(u0 * u0) AS a, sum(u0 * u1) AS b, sum(u1 * u1) AS c FROM {b}) y)")
        p00, p01, p11 = A.pinv2_expr("a", "b", "c")
        out.append(f"v{m} AS (SELECT {p00} AS p00, {p01} AS p01, {p11} AS p11 FROM g{m})")
        out.append(f"k{m} AS (SELECT i{m} AS idx, sum(x * {a}.u0 * {b}.u0) AS m0, sum(x * {a}.u1 * {b}.u1) AS m1 FROM t JOIN {a} ON {a}.idx = i{ka} JOIN {b} ON {b}.idx = i{kb} GROUP BY i{m})")
        out.append(f"r{m} AS (SELECT idx, m0 * p00 + m1 * p01 AS w0, m0 * p01 + m1 * p11 AS w1 FROM k{m}, v{m})")
        out.append(f"n{m} AS (SELECT idx, w0 / (SELECT sqrt(sum(w0 * w0)) FROM r{m}) AS u0, w1 / (SELECT sqrt(sum(w1 * w1)) FROM r{m}) AS u1 FROM r{m})")
        names[m] = f"n{m}"
    return ", ".join(out)


def _als_two(s: SparkSession, d: str) -> DataFrame:
    """The factors after one sweep; short=0 takes the way of long modes."""
    m = D.als_fit(tensor(s, d, "market3"), 2, max_iter=1, tol=None, short=0)
    return reduce(DataFrame.unionByName, [f.select(F.lit(k).alias("mode"), "idx", F.round("u0", 6).alias("u0"), F.round("u1", 6).alias("u1")) for k, f in m.factors.items()])


add("d1_als_rank2_sweep", _als_two, with_t("market3", " UNION ALL ".join(f"SELECT {m} AS mode, idx, round(u0, 6) AS u0, round(u1, 6) AS u1 FROM n{m}" for m in (1, 2, 3)), _sweep2_sql()))


def _pinv2(s: SparkSession, d: str) -> DataFrame:
    a, b, c = A.pinv2_expr("l_quantity", "l_discount * 10", "l_tax")
    return s.read.parquet(f"{d}/lineitem.parquet").selectExpr("l_orderkey", "l_linenumber", f"round({a}, 6) + 0D as p00", f"round({b}, 6) + 0D as p01", f"round({c}, 6) + 0D as p11")


add("b11_pinv2", _pinv2, "SELECT l_orderkey, l_linenumber, " + ", ".join(f"round({x}, 6) + CAST(0 AS double) AS {n}" for x, n in zip(A.pinv2_expr("l_quantity", "l_discount * 10", "l_tax"), ("p00", "p01", "p11"))) + " FROM lineitem")


def _choices(s: SparkSession, d: str) -> DataFrame:
    """The kernel chosen where no factor may be broadcast."""
    rows = []
    for name in ("words3", "market3", "triples3"):
        t = tensor(s, d, name)
        rows += [(name, m, K.choose(t, m, 10, limit=0)) for m in t.modes]
    return s.createDataFrame(rows, "tensor string, mode int, kernel string")


def _choice_sql(name: str) -> str:
    """Each mode's choice from the dimensions and the fibers along every mode, counted once."""
    n = order_of(name)
    facts = ", ".join(f"max(i{k}) + 1 AS d{k}, count(DISTINCT ({', '.join(f'i{j}' for j in range(1, n + 1) if j != k)})) AS f{k}" for k in range(1, n + 1))
    rows = []
    for m in range(1, n + 1):
        others = [k for k in range(1, n + 1) if k != m]
        top = f"greatest({', '.join(f'd{k}' for k in others)})"
        rows.append(f"SELECT '{name}' AS tensor, {m} AS mode, CASE WHEN nnz > 2 * (CASE {' '.join(f'WHEN d{k} = {top} THEN f{k}' for k in others)} END) THEN 'fiber' ELSE 'coo' END AS kernel FROM facts")
    return f"SELECT * FROM ({with_t(name, ' UNION ALL '.join(rows), f'facts AS MATERIALIZED (SELECT count(*) AS nnz, {facts} FROM t)')})"


add("k11_choice", _choices, " UNION ALL ".join(_choice_sql(n) for n in ("words3", "market3", "triples3")))


def _als_certificate(s: SparkSession, d: str) -> DataFrame:
    m = D.als_fit(tensor(s, d, "market3"), 5, max_iter=4, tol=None)
    fits = [h[1] for h in m.history]
    return s.createDataFrame([(len(fits), all(b >= a - 1e-9 for a, b in zip(fits, fits[1:])))], "sweeps int, rising boolean")


add("d3_als_history", _als_certificate, "SELECT 4 AS sweeps, true AS rising")


def _gradient(s: SparkSession, d: str) -> DataFrame:
    t = tensor(s, d, "market3")
    return D.cp_gradient(t, _test_factors(s, t, 1)).select("mode", "idx", F.round("g0", 3).alias("g0"))


_G = lambda m, dim: f"(SELECT sum(CAST({_u(m, 'i')} AS double) * {_u(m, 'i')}) FROM (SELECT unnest(range(0, (SELECT {dim} FROM d))) AS i))"
add("d7_gradient", _gradient, with_t("market3", " UNION ALL ".join(f"SELECT {m} AS mode, i{m} AS idx, round({_u(m, f'i{m}')} * {_G(a, f'd{a}')} * {_G(b, f'd{b}')} - sum(x * {_u(a, f'i{a}')} * {_u(b, f'i{b}')}), 3) AS g0 FROM t GROUP BY i{m}" for m, a, b in ((1, 2, 3), (2, 1, 3), (3, 1, 2))), "d AS (SELECT max(i1) + 1 AS d1, max(i2) + 1 AS d2, max(i3) + 1 AS d3 FROM t)"))


def _descent(s: SparkSession, d: str) -> DataFrame:
    m = D.gradient_fit(tensor(s, d, "market3"), 2, max_iter=3)
    losses = [h[2] for h in m.history]
    return s.createDataFrame([(all(b <= a for a, b in zip(losses, losses[1:])),)], "falling boolean")


add("d6_gradient_fit", _descent, "SELECT true AS falling")


# X: approximate helpers
def _sample(s: SparkSession, d: str) -> DataFrame:
    return tensor(s, d, "ratings3").nz.filter(T.lcg(F.col("i1"), seed=3) % 100 < 20)


add("x1_sample_slices", _sample, with_t("ratings3", f"SELECT * FROM t WHERE {_LCG('i1', seed=3)} % 100 < 20"))


def _skew(s: SparkSession, d: str) -> DataFrame:
    """Slices heavier than a part's even share: where coarse grain can't balance."""
    t = tensor(s, d, "triples3")
    p = T.slice_profile(t)
    total = p.groupBy("mode").agg(F.sum("nnz").alias("total"))
    return p.join(F.broadcast(total), "mode").filter(F.col("nnz") * PARTS > F.col("total")).select("mode", "idx", "nnz")


add("x4_skew_report", _skew, with_t("triples3", f"SELECT mode, idx, nnz FROM (SELECT mode, idx, count(*) AS nnz FROM ({rows_cte(3)}) GROUP BY mode, idx) WHERE nnz * {PARTS} > (SELECT count(*) FROM t)"))


def _estimated(s: SparkSession, d: str) -> DataFrame:
    t = tensor(s, d, "market3")
    m = D.als_fit(t, 3, 2, None)
    exact = D.fit_of(t, m)
    return s.createDataFrame([(abs(D.estimate_fit(t, m, 40, mode=2) - exact) < 0.1, abs(D.estimate_fit(t, m, 100) - exact) < 1e-9, abs(exact - m.history[-1][1]) < 1e-9)], "near boolean, whole_is_exact boolean, as_in_history boolean")


add("x2_estimated_fit", _estimated, "SELECT true AS near, true AS whole_is_exact, true AS as_in_history")


def _sketched(s: SparkSession, d: str) -> DataFrame:
    """Sketches of a long tensor against exact counts."""
    t = tensor(s, d, "words3")
    got = {r["mode"]: r for r in T.approx_profile(t).collect()}
    want = {r["mode"]: r for r in T.slice_profile(t).groupBy("mode").agg(F.count("*").alias("n"), F.max("nnz").alias("most")).collect()}
    return s.createDataFrame([(m, abs(got[m]["slices"] - r["n"]) <= max(1, 0.05 * r["n"]), got[m]["largest"] <= r["most"] * 1.0001 + 1) for m, r in want.items()], "mode int, near_slices boolean, not_above_largest boolean")


add("x3_approximate_profile", _sketched, "SELECT unnest([1, 2, 3]) AS mode, true AS near_slices, true AS not_above_largest")


def _views(s: SparkSession, d: str) -> DataFrame:
    """Load and rows sent by part, as one statement over published views."""
    t, p = placed(s, d, "market3", "coarse_block")
    publish_views(s, "shop", t, placement=p)
    return s.sql("SELECT l.mode, l.part, l.load, coalesce(v.sent, 0) AS sent FROM (SELECT q.mode, owner AS part, sum(nnz) AS load FROM shop_profile q JOIN shop_part o ON q.mode = o.mode AND q.idx = o.idx GROUP BY q.mode, owner) l LEFT JOIN (SELECT mode, owner AS part, count(*) AS sent FROM shop_routes GROUP BY mode, owner) v ON l.mode = v.mode AND l.part = v.part")


add("v_published_views", _views, with_t("market3", f"SELECT l.mode, l.part, l.load, coalesce(v.sent, 0) AS sent FROM (SELECT r.mode, owner AS part, count(*) AS load FROM ({rows_cte(3)}) r JOIN o ON r.mode = o.mode AND r.idx = o.idx GROUP BY r.mode, owner) l LEFT JOIN (SELECT mode, owner AS part, count(*) AS sent FROM ro GROUP BY mode, owner) v ON l.mode = v.mode AND l.part = v.part", f"{_OWN_BLOCK(3)}, {_touched_coarse(3)}, {_ROUTES}"))


def _part_store(s: SparkSession, d: str) -> DataFrame:
    """Three parts read back from a store with a folder a part."""
    t = tensor(s, d, "ratings3")
    path = f"{Cut(s).root}/parts-{uuid.uuid4().hex}"
    P.save_parts(P.materialise(t, P.place_random(t, PARTS)), path)
    return P.load_parts(s, path, [1, 3, 4]).select(*t.ids, "x", "part")


add("i6_store_by_part", _part_store, with_t("ratings3", "SELECT i1, i2, i3, x, part FROM tp WHERE part IN (1, 3, 4)", _touched_fine(3)))


def _model_store(s: SparkSession, d: str) -> DataFrame:
    """A model saved and loaded: the values it had."""
    t = tensor(s, d, "market3")
    path = f"{Cut(s).root}/model-{uuid.uuid4().hex}"
    _model(s, t).save(path)
    return D.CPModel.load(s, path).values(t.nz).select(*t.ids, "xhat")


add("i7_model_store", _model_store, with_t("market3", f"SELECT i1, i2, i3, CAST({_X(2)} AS double) AS xhat FROM t"))


def _placement_store(s: SparkSession, d: str) -> DataFrame:
    t = tensor(s, d, "triples3")
    path = f"{Cut(s).root}/placement-{uuid.uuid4().hex}"
    P.save_placement(P.place_random(t, PARTS), path)
    return P.routes(t, P.load_placement(s, path, PARTS, "fine", "fine_random"))


add("p12_placement_store", _placement_store, with_t("triples3", "SELECT * FROM ro", f"{_OWN_RANDOM(3)}, {_touched_fine(3)}, {_ROUTES}"))


def _flagship_certificate(s: SparkSession, d: str) -> DataFrame:
    """Rank 10 is rank 10: columns stay apart, the fit rises, and the fit from the factors is that of the history."""
    t = tensor(s, d, "ratings3")
    m = D.als_fit(t, 10, max_iter=3, tol=None)
    fits = [h[1] for h in m.history]
    cosines = A.gram_product({k: A.gram(f) for k, f in m.factors.items()})
    apart = float(np.abs(cosines - np.diag(np.diag(cosines))).max())
    return s.createDataFrame([(len(m.lambdas), len(fits), apart < 0.9999, all(b >= a - 1e-9 for a, b in zip(fits, fits[1:])), abs(D.fit_of(t, m) - fits[-1]) < 1e-9)], "fit_rank int, sweeps int, columns_apart boolean, rising boolean, as_in_history boolean")


add("w2_als_certificate_ratings3", _flagship_certificate, "SELECT 10 AS fit_rank, 3 AS sweeps, true AS columns_apart, true AS rising, true AS as_in_history")


def flagship(spark: SparkSession, sf_dir: str) -> DataFrame:
    """Five sweeps of rank 10 over the ratings tensor."""
    return D.als_fit(tensor(spark, sf_dir, "ratings3"), 10, max_iter=5, tol=None).history_df(spark)


add("w2_als_ratings3", flagship)
