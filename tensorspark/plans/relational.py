"""Relational operators that the methods lean on, one named query each.

A query is one SQL text where engines agree on it, else a pair.
"""

from __future__ import annotations

import uuid
from collections.abc import Callable

from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F

from ..functions.aggregates import register_aggregates, vec_sum_native
from ..functions.sqlfn import register
from ..operators.algebra import test_factor, test_value_sql
from ..operators.kernel import mode_kernel
from ..operators.placement import place_random, touched
from ..operators.tensor import SparseTensor, lcg_sql, slice_profile
from ..sources.catalog import register_tables, tensor, tensor_sql
from ..sources.store import Cut
from ..streaming import growth

QUERIES: dict[str, Callable[[SparkSession, str], DataFrame]] = {}
SQL: dict[str, str] = {}


def both(name: str, spark_sql: str, other: str | None = None) -> None:
    def run(spark: SparkSession, sf_dir: str) -> DataFrame:
        register_tables(spark, sf_dir)
        register(spark)
        return spark.sql(spark_sql)

    QUERIES[name], SQL[name] = run, other or spark_sql


def on_tensor(name: str, source: str, spark_sql: str, other: str | None = None, profile: bool = False) -> None:
    """SQL over the tensor's view t, or its slice profile p."""

    def run(spark: SparkSession, sf_dir: str) -> DataFrame:
        t = tensor(spark, sf_dir, source)
        df = slice_profile(t) if profile else t.nz
        view = "p" if profile else "t"
        df.createOrReplaceTempView(f"{source}_{view}")
        register(spark)
        return spark.sql(spark_sql.replace(f"FROM {view}", f"FROM {source}_{view}").replace(f"JOIN {view} ", f"JOIN {source}_{view} "))

    more = ", p AS (SELECT mode, idx, count(*) AS nnz FROM (SELECT 1 AS mode, i1 AS idx FROM t UNION ALL SELECT 2, i2 FROM t UNION ALL SELECT 3, i3 FROM t) GROUP BY mode, idx)" if profile else ""
    QUERIES[name], SQL[name] = run, f"WITH {tensor_sql(source)}{more} {other or spark_sql}"


both("r1_sel_subtensor_eq", "SELECT l_orderkey, l_partkey, l_quantity FROM lineitem WHERE l_returnflag = 'R' AND l_linestatus = 'F'")
both("r2_sel_subtensor_range", "SELECT o_orderkey, o_custkey FROM orders WHERE o_orderdate BETWEEN TIMESTAMP '1996-01-01 00:00:00' AND TIMESTAMP '1996-06-30 00:00:00'")
both("r3_sel_in_like_null", "SELECT p_partkey, p_brand FROM part WHERE p_size IN (1, 5, 9, 20) AND p_brand LIKE 'Brand%' AND p_type IS NOT NULL")
both("r4_proj_case_cast", "SELECT l_orderkey, l_linenumber, CASE WHEN l_quantity > 25 THEN 'big' WHEN l_quantity > 10 THEN 'mid' ELSE 'small' END AS bucket, CAST(l_quantity AS int) AS q FROM lineitem")
both("r5_val_binary_log_center", "SELECT l_orderkey, l_partkey, CAST(sign(l_quantity) AS double) AS s, round(ln(1 + l_quantity), 6) AS lg, round(l_quantity - (SELECT avg(l_quantity) FROM lineitem), 6) AS centred FROM lineitem")
both("r6_drop_zero_null", "SELECT event_id, round(value * 100) AS cents FROM events WHERE value <> 0 AND value IS NOT NULL")
for _hint, _name in (("SHUFFLE_HASH(f)", "r7_join_hash_gather"), ("MERGE(f)", "r8_join_smj_gather"), ("BROADCAST(f)", "r9_join_bcast_gather")):
    _q = "SELECT {h} t.i1, CAST(sum(x * u) AS double) AS y FROM t JOIN (SELECT DISTINCT i2 AS j, CAST(1 + (i2 * 3 + 10) % 7 AS double) AS u FROM t) f ON t.i2 = f.j GROUP BY t.i1"
    QUERIES[_name] = lambda s, d, h=_hint: (tensor(s, d, "ratings3").nz.createOrReplaceTempView("ratings3_g"), s.sql(_q.format(h=f"/*+ {h} */").replace("FROM t", "FROM ratings3_g t")))[1]
    SQL[_name] = f"WITH {tensor_sql('ratings3')} {_q.format(h='')}"
both("r12_join_semi_slices", "SELECT l_orderkey, l_partkey FROM lineitem LEFT SEMI JOIN (SELECT p_partkey FROM part WHERE p_size < 10) q ON l_partkey = p_partkey", "SELECT l_orderkey, l_partkey FROM lineitem SEMI JOIN (SELECT p_partkey FROM part WHERE p_size < 10) q ON l_partkey = p_partkey")
both("r11_join_full_merge", "SELECT coalesce(a.k, b.k) AS k, coalesce(a.n, 0) + coalesce(b.n, 0) AS n FROM (SELECT o_custkey AS k, count(*) AS n FROM orders WHERE o_orderstatus = 'F' GROUP BY o_custkey) a FULL OUTER JOIN (SELECT o_custkey AS k, count(*) AS n FROM orders WHERE o_orderstatus = 'O' GROUP BY o_custkey) b ON a.k = b.k")
both("r14_join_cross_kron", "SELECT r_regionkey * 25 + n_nationkey AS col, concat(r_name, '/', n_name) AS pair FROM region CROSS JOIN nation")
on_tensor("r15_join_theta_blocks", "triples3", "SELECT mode, idx, b FROM p JOIN (SELECT 0 AS lo, 100 AS hi, 'light' AS b UNION ALL SELECT 100, 1000, 'mid' UNION ALL SELECT 1000, 100000000, 'heavy') q ON nnz >= lo AND nnz < hi", profile=True)
both("r18_join_interval_events", "SELECT a.event_id AS later, b.event_id AS earlier FROM events a JOIN events b ON a.user_id = b.user_id AND b.ts < a.ts AND b.ts >= a.ts - INTERVAL '1' HOUR")
on_tensor("r19_join_self_cooccur", "market3", "SELECT DISTINCT a.i1 AS a, b.i1 AS b FROM t a JOIN t b ON a.i2 = b.i2 AND a.i3 = b.i3 WHERE a.i1 < b.i1 AND a.x > 100 AND b.x > 100")
both("r21_join_star_market", "SELECT r_name, p_brand, sum(l_quantity) AS q FROM lineitem JOIN orders ON l_orderkey = o_orderkey JOIN customer ON o_custkey = c_custkey JOIN part ON l_partkey = p_partkey JOIN nation ON c_nationkey = n_nationkey JOIN region ON n_regionkey = r_regionkey GROUP BY r_name, p_brand")
on_tensor("r22_agg_hash_sum", "ratings3", "SELECT i1, sum(x) AS s, count(*) AS n FROM t GROUP BY i1")
on_tensor("r24_agg_count_distinct", "ratings3", "SELECT count(DISTINCT i1) AS d1, count(DISTINCT i2) AS d2, count(DISTINCT i3) AS d3 FROM t")
on_tensor("r26_agg_percentiles", "ratings3", "SELECT mode, percentile(nnz, 0.5) AS med, percentile(nnz, 0.9) AS p90 FROM p GROUP BY mode", "SELECT mode, quantile_cont(nnz, 0.5) AS med, quantile_cont(nnz, 0.9) AS p90 FROM p GROUP BY mode", profile=True)
on_tensor("r27_agg_max_by", "ratings3", "SELECT mode, max(nnz) AS heaviest, max_by(idx, struct(nnz, idx)) AS idx FROM p GROUP BY mode", "SELECT mode, max(nnz) AS heaviest, max_by(idx, {'a': nnz, 'b': idx}) AS idx FROM p GROUP BY mode", profile=True)
on_tensor("r28_agg_moments", "ratings3", "SELECT mode, round(stddev_pop(nnz), 6) AS sd, round(var_pop(nnz), 6) AS vr FROM p GROUP BY mode", profile=True)
on_tensor("r29_agg_bool_certificate", "triples3", "SELECT mode, bool_and(nnz > 0) AS all_used, bool_or(nnz > 1000) AS any_heavy FROM p GROUP BY mode", profile=True)
QUERIES["r30_agg_pivot"] = lambda s, d: s.read.parquet(f"{d}/lineitem.parquet").groupBy("l_suppkey").pivot("l_returnflag", ["A", "N", "R"]).agg(F.sum("l_quantity")).na.fill(0.0)
SQL["r30_agg_pivot"] = "SELECT l_suppkey, coalesce(sum(l_quantity) FILTER (l_returnflag = 'A'), 0) AS A, coalesce(sum(l_quantity) FILTER (l_returnflag = 'N'), 0) AS N, coalesce(sum(l_quantity) FILTER (l_returnflag = 'R'), 0) AS R FROM lineitem GROUP BY l_suppkey"
QUERIES["r31_agg_unpivot"] = lambda s, d: s.read.parquet(f"{d}/customer.parquet").select("c_custkey", F.col("c_nationkey").cast("double").alias("nation"), F.col("c_acctbal").alias("balance")).unpivot("c_custkey", ["nation", "balance"], "name", "v")
SQL["r31_agg_unpivot"] = "SELECT c_custkey, 'nation' AS name, CAST(c_nationkey AS double) AS v FROM customer UNION ALL SELECT c_custkey, 'balance', c_acctbal FROM customer"
on_tensor("r32_agg_grouping_sets", "market3", "SELECT i1, i2, i3, sum(x) AS s, count(*) AS n FROM t GROUP BY GROUPING SETS ((i1), (i2), (i3))")
on_tensor("r33_agg_cube", "market3", "SELECT i1, i3, sum(x) AS s FROM t GROUP BY CUBE (i1, i3)")
on_tensor("r34_agg_rollup", "market3", "SELECT i3, i1, sum(x) AS s FROM t GROUP BY ROLLUP (i3, i1)")
on_tensor("r35_agg_having", "ratings3", "SELECT i1, count(*) AS n FROM t GROUP BY i1 HAVING count(*) >= 40")
both("r36_agg_filter_clause", "SELECT l_suppkey, sum(l_quantity) FILTER (WHERE l_returnflag = 'R') AS returned, count(*) AS n FROM lineitem GROUP BY l_suppkey")
on_tensor("r37_win_running_block", "triples3", "SELECT mode, idx, CAST(coalesce(sum(nnz) OVER (PARTITION BY mode ORDER BY idx ROWS BETWEEN UNBOUNDED PRECEDING AND 1 PRECEDING), 0) AS bigint) AS b FROM p", profile=True)
on_tensor("r38_win_rank_family", "triples3", "SELECT mode, idx, CAST(row_number() OVER (PARTITION BY mode ORDER BY nnz DESC, idx) AS bigint) AS rn, CAST(rank() OVER (PARTITION BY mode ORDER BY nnz DESC) AS bigint) AS rk, CAST(dense_rank() OVER (PARTITION BY mode ORDER BY nnz DESC) AS bigint) AS dr FROM p", profile=True)
on_tensor("r39_win_ntile", "triples3", "SELECT mode, idx, CAST(ntile(8) OVER (PARTITION BY mode ORDER BY nnz DESC, idx) AS bigint) AS tile FROM p", profile=True)
on_tensor("r40_win_percent_cume", "triples3", "SELECT mode, idx, round(percent_rank() OVER (PARTITION BY mode ORDER BY nnz), 9) AS pr, round(cume_dist() OVER (PARTITION BY mode ORDER BY nnz), 9) AS cd FROM p", profile=True)
both("r41_win_lag", "SELECT m, n, n - lag(n) OVER (ORDER BY m) AS gain FROM (SELECT CAST(year(o_orderdate) * 12 + month(o_orderdate) AS bigint) AS m, count(*) AS n FROM orders GROUP BY 1) q")
both("r42_win_range_moving", "SELECT d, n, CAST(sum(n) OVER (ORDER BY d RANGE BETWEEN 6 PRECEDING AND CURRENT ROW) AS bigint) AS week FROM (SELECT datediff(CAST(ts AS date), DATE '2024-01-01') AS d, count(*) AS n FROM events GROUP BY 1) q", "SELECT CAST(d AS int) AS d, n, CAST(sum(n) OVER (ORDER BY d RANGE BETWEEN 6 PRECEDING AND CURRENT ROW) AS bigint) AS week FROM (SELECT date_diff('day', DATE '2024-01-01', CAST(ts AS date)) AS d, count(*) AS n FROM events GROUP BY 1) q")
both("r43_win_first_last", "SELECT DISTINCT user_id, first_value(event_id) OVER w AS f, last_value(event_id) OVER w AS l FROM events WINDOW w AS (PARTITION BY user_id ORDER BY ts, event_id ROWS BETWEEN UNBOUNDED PRECEDING AND UNBOUNDED FOLLOWING)")
on_tensor("r46_topk_slices", "ratings3", "SELECT mode, idx, nnz FROM p ORDER BY nnz DESC, mode, idx LIMIT 20", profile=True)
on_tensor("r48_limit_offset", "ratings3", "SELECT i1, i2, i3, x FROM t ORDER BY i1, i2, i3 LIMIT 50 OFFSET 100")
both("r49_set_union_all", "SELECT o_custkey FROM orders WHERE o_orderstatus = 'F' UNION ALL SELECT o_custkey FROM orders WHERE o_orderstatus = 'O'")
both("r50_set_union_distinct", "SELECT o_custkey FROM orders WHERE o_orderstatus = 'F' UNION SELECT o_custkey FROM orders WHERE o_orderstatus = 'O'")
both("r51_set_intersect", "SELECT o_custkey FROM orders WHERE o_orderstatus = 'F' INTERSECT SELECT o_custkey FROM orders WHERE o_orderstatus = 'O'")
both("r52_set_except", "SELECT o_custkey FROM orders WHERE o_orderstatus = 'F' EXCEPT SELECT o_custkey FROM orders WHERE o_orderstatus = 'P'")
both("r53_set_except_all", "SELECT l_partkey FROM lineitem WHERE l_returnflag = 'R' EXCEPT ALL SELECT l_partkey FROM lineitem WHERE l_returnflag = 'A'")
on_tensor("r54_sub_scalar", "ratings3", "SELECT i1, i2, i3, x FROM t WHERE x > (SELECT 2 * avg(x) FROM t)")
both("r55_sub_exists", "SELECT c_custkey FROM customer WHERE EXISTS (SELECT 1 FROM orders WHERE o_custkey = c_custkey AND o_totalprice > 200000)")
both("r56_sub_correlated_max", "SELECT l_orderkey, l_partkey, l_quantity FROM lineitem a WHERE l_quantity = (SELECT max(l_quantity) FROM lineitem b WHERE b.l_orderkey = a.l_orderkey)")
both("r58_fn_string_tokens", "SELECT doc_id, size(split(text, '\\\\n')) AS n_lines, length(text) AS n, substring(lower(text), 1, 20) AS head FROM documents", "SELECT doc_id, CAST(len(string_split(text, chr(10))) AS int) AS n_lines, CAST(length(text) AS int) AS n, substring(lower(text), 1, 20) AS head FROM documents")
both("r59_fn_url_host", "SELECT page_id, regexp_extract(url, '^[a-z]+://([^/]+)', 1) AS host FROM pages")
both("r60_fn_dates", "SELECT o_orderkey, CAST(year(o_orderdate) AS bigint) AS y, CAST(month(o_orderdate) AS bigint) AS m, CAST(CAST(date_trunc('month', o_orderdate) AS date) AS string) AS first FROM orders")
both("r61_fn_math", "SELECT l_orderkey, l_linenumber, floor(l_extendedprice) AS fl, round(sqrt(l_quantity), 6) AS sq, greatest(l_discount, l_tax) AS g, abs(l_discount - l_tax) AS a FROM lineitem", "SELECT l_orderkey, l_linenumber, CAST(floor(l_extendedprice) AS bigint) AS fl, round(sqrt(l_quantity), 6) AS sq, greatest(l_discount, l_tax) AS g, abs(l_discount - l_tax) AS a FROM lineitem")
both("r62_fn_arrays", "SELECT vec_id, size(filter(embedding, v -> v > 0)) AS pos, round(aggregate(transform(embedding, v -> CAST(v AS double) * v), 0d, (a, v) -> a + v), 4) AS norm2 FROM embeddings", "SELECT vec_id, CAST(len(list_filter(embedding, lambda v: v > 0)) AS int) AS pos, round(list_sum(list_transform(embedding, lambda v: CAST(v AS double) * v)), 4) AS norm2 FROM embeddings")
both("r65_fn_json", "SELECT event_id, CAST(get_json_object(props, '$.k') AS int) AS k FROM events", "SELECT event_id, CAST(json_extract_string(props, '$.k') AS int) AS k FROM events")
both("r66_fn_decimal_exact", "SELECT l_suppkey, CAST(CAST(sum(CAST(l_extendedprice AS decimal(18, 2))) AS decimal(28, 2)) AS string) AS revenue FROM lineitem GROUP BY l_suppkey", "SELECT l_suppkey, CAST(CAST(sum(CAST(l_extendedprice AS decimal(18, 2))) AS decimal(28, 2)) AS string) AS revenue FROM lineitem GROUP BY l_suppkey")
both("r67_fn_md5", "SELECT c_custkey, md5(c_name) AS h FROM customer")
both("f1_vec_hadamard", "SELECT n_nationkey, vec_hadamard(array(1d, 2d, double(n_nationkey)), array(3d, 4d, 5d)) AS v FROM nation", "SELECT n_nationkey, [3.0::double, 8.0::double, 5.0 * n_nationkey::double] AS v FROM nation")
both("f2_vec_dot", "SELECT n_nationkey, vec_dot(array(1d, double(n_nationkey)), array(3d, 2d)) AS v FROM nation", "SELECT n_nationkey, 3.0::double + 2 * n_nationkey::double AS v FROM nation")
both("f3_vec_axpy", "SELECT n_nationkey, vec_dot(vec_axpy(2d, array(1d, double(n_nationkey)), array(3d, 2d)), array(1d, 1d)) AS v FROM nation", "SELECT n_nationkey, 7.0::double + 2 * n_nationkey::double AS v FROM nation")
both("f4_vec_norm2", "SELECT n_nationkey, vec_norm2(vec_scale(3d, array(1d, double(n_nationkey)))) AS v FROM nation", "SELECT n_nationkey, 9.0::double + 9 * n_nationkey::double * n_nationkey AS v FROM nation")
both("f7_portable_hash", "SELECT c_custkey, portable_hash(c_custkey, 7L) AS h FROM customer", "SELECT c_custkey, (48271 * ((48271 * ((8 + c_custkey) % 2147483647)) % 2147483647)) % 2147483647 AS h FROM customer")
_digits = "least(3, length(CAST(nnz AS {text})) - 1)"
_bounds = "(SELECT 0 AS d, 0 AS lo, 10 AS hi, 'one digit' AS b UNION ALL SELECT 1, 10, 100, 'two' UNION ALL SELECT 2, 100, 1000, 'three' UNION ALL SELECT 3, 1000, 100000000, 'more')"
_bucketed = f"SELECT mode, idx, b FROM (SELECT mode, idx, nnz, {_digits.format(text='{text}')} AS d FROM p) s JOIN {_bounds} q ON s.d = q.d AND nnz >= lo AND nnz < hi"
on_tensor("r16_join_range_bucketed", "triples3", _bucketed.format(text="string"), _bucketed.format(text="varchar"), profile=True)
_periods = "(SELECT date_trunc('hour', ts) AS ts, max(event_id) AS period FROM events WHERE event_id % 7 = 0 GROUP BY 1)"
both("r17_join_asof_event_period", f"SELECT event_id, found AS period FROM (SELECT event_id, last_value(period) IGNORE NULLS OVER (PARTITION BY day ORDER BY ts, kind ROWS BETWEEN UNBOUNDED PRECEDING AND CURRENT ROW) AS found FROM (SELECT CAST(ts AS date) AS day, ts, 0 AS kind, CAST(NULL AS bigint) AS event_id, period FROM {_periods} UNION ALL SELECT CAST(ts AS date), ts, 1, event_id, NULL FROM events)) WHERE event_id IS NOT NULL", f"SELECT e.event_id, q.period FROM events e ASOF LEFT JOIN (SELECT CAST(ts AS date) AS day, ts, period FROM {_periods}) q ON CAST(e.ts AS date) = q.day AND e.ts >= q.ts")
both("r20_join_lateral_topk", "SELECT c_custkey, o_orderkey, o_totalprice FROM customer, LATERAL (SELECT o_orderkey, o_totalprice FROM orders WHERE o_custkey = c_custkey ORDER BY o_totalprice DESC, o_orderkey LIMIT 3)")
on_tensor("r23_agg_sorted_lists", "ratings3", "SELECT i1, i2, to_json(array_sort(collect_list(i3))) AS fiber FROM t GROUP BY i1, i2", "SELECT i1, i2, CAST(to_json(list_sort(list(i3))) AS varchar) AS fiber FROM t GROUP BY i1, i2")
# Sketches apart from the exact counts: in one aggregate with DISTINCT each distinct key would carry both sketches.
on_tensor("r25_agg_approx_distinct", "ratings3", "SELECT abs(a1 - n1) <= 0.05 * n1 AS near1, abs(a2 - n2) <= 0.05 * n2 AS near2 FROM (SELECT approx_count_distinct(i1, 0.01) AS a1, approx_count_distinct(i2, 0.01) AS a2 FROM t) a CROSS JOIN (SELECT count(*) AS n1 FROM (SELECT DISTINCT i1 FROM t) x) b CROSS JOIN (SELECT count(*) AS n2 FROM (SELECT DISTINCT i2 FROM t) y) c", "SELECT true AS near1, true AS near2 FROM t LIMIT 1")
on_tensor("r44_sort_global", "ratings3", "SELECT i1, i2, i3, x FROM t ORDER BY i3, i1, i2")
QUERIES["r45_sort_within"] = lambda s, d: tensor(s, d, "ratings3").nz.repartition("i1").sortWithinPartitions("i1", "i2", "i3")
SQL["r45_sort_within"] = f"WITH {tensor_sql('ratings3')} SELECT i1, i2, i3, x FROM t"
both("r47_topk_components", "SELECT label, vec_id, n FROM (SELECT label, vec_id, n, row_number() OVER (PARTITION BY label ORDER BY n DESC, vec_id) AS k FROM (SELECT label, vec_id, size(filter(embedding, v -> v > 0)) AS n FROM embeddings) s) q WHERE k <= 5", "SELECT label, vec_id, n FROM (SELECT label, vec_id, n, row_number() OVER (PARTITION BY label ORDER BY n DESC, vec_id) AS k FROM (SELECT label, vec_id, CAST(len(list_filter(embedding, lambda v: v > 0)) AS int) AS n FROM embeddings) s) q WHERE k <= 5")
both("r63_fn_posexplode", "SELECT vec_id, CAST(pos AS bigint) AS i2, CAST(col AS double) AS x FROM embeddings LATERAL VIEW posexplode(embedding) AS pos, col", "SELECT vec_id, CAST(pos AS bigint) AS i2, CAST(col AS double) AS x FROM (SELECT vec_id, unnest(range(len(embedding))) AS pos, unnest(embedding) AS col FROM embeddings) q")
both("r64_fn_maps", "SELECT o_custkey, m['F'] AS f, size(map_keys(m)) AS n FROM (SELECT o_custkey, map_from_entries(collect_list(struct(o_orderstatus, c))) AS m FROM (SELECT o_custkey, o_orderstatus, count(*) AS c FROM orders WHERE o_orderstatus IS NOT NULL GROUP BY 1, 2) s GROUP BY 1) q", "SELECT o_custkey, count(*) FILTER (o_orderstatus = 'F') + CASE WHEN count(*) FILTER (o_orderstatus = 'F') = 0 THEN NULL ELSE 0 END AS f, CAST(count(DISTINCT o_orderstatus) AS int) AS n FROM orders WHERE o_orderstatus IS NOT NULL GROUP BY o_custkey")
on_tensor("r68_sample_hash_slices", "ratings3", "SELECT i1, i2, i3, x FROM t LEFT SEMI JOIN (SELECT i1 AS k FROM t GROUP BY i1 HAVING portable_hash(i1, 11L) < 214748364) q ON i1 = k", "SELECT i1, i2, i3, x FROM t SEMI JOIN (SELECT i1 AS k FROM t GROUP BY i1 HAVING (48271 * ((48271 * ((12 + i1) % 2147483647)) % 2147483647)) % 2147483647 < 214748364) q ON i1 = k")
on_tensor("f8_mat_col", "ratings3", "SELECT i1, i2, i3, CAST(mat_col(i2, i3, (SELECT max(i2) + 1 FROM t)) AS string) AS col FROM t", "SELECT i1, i2, i3, CAST(i2 + i3 * (SELECT max(i2) + 1 FROM t) AS varchar) AS col FROM t")
on_tensor("f9_nz_pins", "ratings3", "SELECT mode, idx, count(*) AS n FROM t, LATERAL nz_pins(i1, i2, i3) GROUP BY mode, idx", "SELECT mode, idx, nnz AS n FROM p", profile=False)
SQL["f9_nz_pins"] = f"WITH {tensor_sql('ratings3')} SELECT CAST(mode AS int) AS mode, idx, count(*) AS n FROM (SELECT 1 AS mode, i1 AS idx FROM t UNION ALL SELECT 2, i2 FROM t UNION ALL SELECT 3, i3 FROM t) q GROUP BY mode, idx"


def _events(spark: SparkSession, sf_dir: str) -> DataFrame:
    return spark.read.schema(growth.EVENTS).parquet(f"{sf_dir}/events.parquet").withColumn("ts", F.col("ts").cast("timestamp"))


# the windows of streaming.growth over the bounded table; a test holds the daily stream to its batch result
QUERIES["s1_daily_cells"] = lambda s, d: growth.daily(_events(s, d)).withColumn("day", F.col("day").cast("string"))
SQL["s1_daily_cells"] = "SELECT user_id, event_type, CAST(CAST(ts AS date) AS varchar) AS day, sum(round(value * 100)) AS cents FROM events WHERE ts IS NOT NULL GROUP BY ALL"
QUERIES["s2_sliding_windows"] = lambda s, d: growth.sliding(_events(s, d)).withColumn("start", F.to_date("start").cast("string"))
SQL["s2_sliding_windows"] = "SELECT user_id, CAST(CAST(ts AS date) - CAST(k AS int) AS varchar) AS start, count(*) AS n FROM events, range(7) r(k) WHERE ts IS NOT NULL GROUP BY ALL"
QUERIES["s3_user_sessions"] = lambda s, d: growth.sessions(_events(s, d)).withColumn("start", F.unix_micros("start"))
SQL["s3_user_sessions"] = "SELECT user_id, min(epoch_us(ts)) AS start, count(*) AS n FROM (SELECT user_id, ts, sum(fresh) OVER (PARTITION BY user_id ORDER BY ts ROWS UNBOUNDED PRECEDING) AS g FROM (SELECT user_id, ts, CASE WHEN ts - lag(ts) OVER (PARTITION BY user_id ORDER BY ts) < INTERVAL 30 MINUTE THEN 0 ELSE 1 END AS fresh FROM events WHERE ts IS NOT NULL) a) b GROUP BY user_id, g"


def _ghosts(spark: SparkSession, sf_dir: str) -> DataFrame:
    """Rows that a part touches and does not own, of a random fine placement."""
    t = tensor(spark, sf_dir, "triples3")
    p = place_random(t, 8)
    own = p.owners.select("mode", "idx", F.col("owner").alias("part"))
    return touched(t, p).join(own, ["mode", "idx", "part"], "left_anti")


_random = lcg_sql("i1", "i2", "i3")
_touch = " UNION ".join(f"SELECT {m} AS mode, i{m} AS idx, CAST({_random} % 8 AS int) AS part FROM t" for m in (1, 2, 3))
QUERIES["r13_join_anti_ghost"] = _ghosts
SQL["r13_join_anti_ghost"] = f"WITH {tensor_sql('triples3')}, q AS ({_touch}) SELECT mode, idx, part FROM q WHERE part <> {lcg_sql('mode', 'idx')} % 8"


def _zero_filled(spark: SparkSession, sf_dir: str) -> DataFrame:
    """A dictionary with a kernel's rows beside it, zero where the kernel has none."""
    t = tensor(spark, sf_dir, "market3")
    late = SparseTensor(t.nz.filter("i3 >= 3 AND i1 % 5 <> 2"), 3, t.shape)
    kern = mode_kernel(late, {m: test_factor(spark, m, n, 1) for m, n in zip(t.modes, t.shape)}, 1)
    return t.dictionaries[1].join(kern, "idx", "left").select("key", "idx", F.coalesce("u0", F.lit(0.0)).alias("u0"))


QUERIES["r10_join_left_zero_fill"] = _zero_filled
SQL["r10_join_left_zero_fill"] = (
    f"WITH {tensor_sql('market3')}, k AS (SELECT i1 AS idx, sum(x * {test_value_sql(2, 0, 'i2')} * {test_value_sql(3, 0, 'i3')}) AS u0 FROM t WHERE i3 >= 3 AND i1 % 5 <> 2 GROUP BY i1), "
    "d AS (SELECT k1 AS key, row_number() OVER (ORDER BY k1) - 1 AS idx FROM (SELECT DISTINCT k1 FROM t_raw)) "
    "SELECT key, d.idx, coalesce(u0, 0.0::double) AS u0 FROM d LEFT JOIN k ON d.idx = k.idx"
)

# Power iteration for the rank-one part of the brand by year margins: a whole-number step and a rescaling a turn.
_POWER = """
WITH RECURSIVE {ctes}
g AS (SELECT a.i3 AS y, b.i3 AS z, CAST(sum(CAST(a.x AS bigint) * CAST(b.x AS bigint)) AS bigint) AS w FROM {t} a JOIN {t} b ON a.i1 = b.i1 AND a.i2 = b.i2 GROUP BY a.i3, b.i3),
m AS (SELECT {array} AS w FROM g),
r(n, v) AS (SELECT 1, {ones} UNION ALL SELECT n + 1, {step} FROM r CROSS JOIN m WHERE n < 8)
SELECT n, {out} FROM r
"""
_YEARS = range(7)
_entry = lambda y, z: f"max(CASE WHEN y = {y} AND z = {z} THEN w ELSE 0 END)"


def _power_sql(t: str, ctes: str, make: str, at: Callable[[str, int], str]) -> str:
    array = make.format(", ".join(_entry(y, z) for y in _YEARS for z in _YEARS))
    dots = [" + ".join(f"{at('m.w', 7 * y + z)} * {at('r.v', z)}" for z in _YEARS) for y in _YEARS]
    whole = f"greatest({', '.join(f'({x})' for x in dots)})"
    step = make.format(", ".join(f"CAST(floor(CAST(({x}) AS double) / ({whole}) * 1000) AS bigint)" for x in dots))
    return _POWER.format(ctes=ctes, t=t, array=array, ones=make.format(", ".join("CAST(1000 AS bigint)" for _ in _YEARS)), step=step, out=", ".join(f"{at('v', y)} AS v{y}" for y in _YEARS))


def _power(spark: SparkSession, sf_dir: str) -> DataFrame:
    tensor(spark, sf_dir, "market3").nz.createOrReplaceTempView("power_t")
    return spark.sql(_power_sql("power_t", "", "array({})", lambda a, i: f"{a}[{i}]"))


QUERIES["r57_cte_recursive_power"] = _power
SQL["r57_cte_recursive_power"] = _power_sql("t", tensor_sql("market3") + ",", "[{}]", lambda a, i: f"{a}[{i + 1}]")


# aggregates and table functions in Python, beside their native counterparts
def _registered(name: str, source: str, spark_sql: str, other: str) -> None:
    def run(spark: SparkSession, sf_dir: str) -> DataFrame:
        register_aggregates(spark)
        tensor(spark, sf_dir, source).nz.createOrReplaceTempView(f"{source}_u")
        return spark.sql(spark_sql.replace("FROM t", f"FROM {source}_u"))

    QUERIES[name], SQL[name] = run, f"WITH {tensor_sql(source)} {other}"


_registered("f5_vec_sum", "market3", "SELECT i1, v[0] AS s0, v[1] AS s1 FROM (SELECT i1, vec_sum(array(x, x * i2)) AS v FROM t GROUP BY i1)", "SELECT i1, sum(x) AS s0, sum(x * i2) AS s1 FROM t GROUP BY i1")
_registered("f6_gram_agg", "market3", "SELECT i3, g[0] AS g00, g[1] AS g01, g[3] AS g11 FROM (SELECT i3, gram_agg(array(x, double(i2))) AS g FROM t GROUP BY i3)", "SELECT i3, sum(x * x) AS g00, sum(x * i2) AS g01, CAST(sum(i2 * i2) AS double) AS g11 FROM t GROUP BY i3")
_registered("f9_nz_pins_any_order", "events4", "SELECT mode, idx, count(*) AS n FROM t, LATERAL nz_pins_any(i1, i2, i3, i4) GROUP BY mode, idx", "SELECT mode, idx, count(*) AS n FROM (" + " UNION ALL ".join(f"SELECT {m} AS mode, i{m} AS idx FROM t" for m in (1, 2, 3, 4)) + ") q GROUP BY mode, idx")
_registered("f11_mode_index_pairs", "market3", "SELECT DISTINCT mode, idx, mode2, idx2 FROM t, LATERAL mode_index_pairs(i1, i2, i3)", " UNION ".join(f"SELECT {m} AS mode, i{m} AS idx, {k} AS mode2, i{k} AS idx2 FROM t" for m in (1, 2, 3) for k in (1, 2, 3) if m != k))


def _vec_sum_native(spark: SparkSession, sf_dir: str) -> DataFrame:
    t = tensor(spark, sf_dir, "ratings3")
    return vec_sum_native(t.nz.select("i1", F.array("x", F.col("x") * F.col("i3")).alias("v")), ["i1"], "v").selectExpr("i1", "total[0] as s0", "total[1] as s1")


QUERIES["f5_vec_sum_native"] = _vec_sum_native
SQL["f5_vec_sum_native"] = f"WITH {tensor_sql('ratings3')} SELECT i1, sum(x) AS s0, sum(x * i3) AS s1 FROM t GROUP BY i1"


def _coo_text(spark: SparkSession, sf_dir: str) -> DataFrame:
    register_aggregates(spark)
    tensor(spark, sf_dir, "market3").nz.createOrReplaceTempView("coo_t")
    lines = "concat_ws(' ', i1 + 1, i2 + 1, i3 + 1, x, '# of a market')"
    return spark.sql(f"SELECT e.ids[0] AS i1, e.ids[1] AS i2, e.ids[2] AS i3, e.x AS x FROM coo_t, LATERAL coo_entries({lines}) e")


QUERIES["f10_coo_entries"] = _coo_text
SQL["f10_coo_entries"] = f"WITH {tensor_sql('market3')} SELECT i1, i2, i3, x FROM t"


# streams, drained as far as the table goes
def _where(spark: SparkSession, name: str) -> str:
    return f"{Cut(spark).root}/{name}-{uuid.uuid4().hex}"


def _drained(spark: SparkSession, stream: DataFrame, name: str, mode: str) -> DataFrame:
    return growth.drain(stream, f"{name}_{uuid.uuid4().hex}", _where(spark, name), mode)


def _late(spark: SparkSession, sf_dir: str) -> DataFrame:
    """Days counted in append mode; the first ten days come two batches after the others, too late by the watermark."""
    path, all_ = _where(spark, "late"), _events(spark, sf_dir).select("event_id", "ts")
    for days in ("ts >= '2024-01-11' AND ts < '2024-01-30'", "ts >= '2024-01-30'", "ts < '2024-01-11'"):
        all_.filter(days).coalesce(1).write.mode("append").parquet(path)
    src = spark.readStream.schema(all_.schema).option("maxFilesPerTrigger", 1).parquet(path)
    per_day = src.withWatermark("ts", "1 day").groupBy(F.window("ts", "1 day").alias("w")).agg(F.count("*").alias("n"))
    return _drained(spark, per_day.select(F.to_date("w.start").cast("string").alias("day"), "n"), "late", "append")


QUERIES["s4_late_data"] = _late
SQL["s4_late_data"] = "SELECT CAST(CAST(ts AS date) AS varchar) AS day, count(*) AS n FROM events WHERE ts >= '2024-01-11' GROUP BY CAST(ts AS date) HAVING CAST(ts AS date) + 1 <= (SELECT max(ts) FROM events) - INTERVAL 1 DAY"
QUERIES["s5_dedup"] = lambda s, d: _drained(s, growth.deduplicated(growth.stream_events(s, d)).select("event_id", "user_id"), "dedup", "append")
SQL["s5_dedup"] = "SELECT DISTINCT event_id, user_id FROM events"


def _stateful(spark: SparkSession, sf_dir: str) -> DataFrame:
    cells = growth.stream_events(spark, sf_dir).selectExpr("stack(2, 1, user_id, 2, cast(event_id % 10 as bigint)) as (mode, idx)")
    return _drained(spark, growth.profile_with_state(cells, 8), "profile", "update")


QUERIES["s7_stateful_profile"] = _stateful
SQL["s7_stateful_profile"] = "SELECT mode, idx, count(*) AS nnz, CAST(idx % 8 AS int) AS part FROM (SELECT 1 AS mode, user_id AS idx FROM events UNION ALL SELECT 2, event_id % 10 FROM events) q GROUP BY mode, idx"


def _dictionary(spark: SparkSession, sf_dir: str) -> DataFrame:
    """Users get ids as they come, and events their user's id; the stream is started twice on one checkpoint."""
    keys, at = growth.GrowingDictionary(spark, _where(spark, "keys"), "user_id"), _where(spark, "keys-at")
    for _ in range(2):
        growth.drain_into(growth.stream_events(spark, sf_dir), keys, at)
    ids = keys.table().select(F.col("key").cast("long").alias("user_id"), "idx")
    return _events(spark, sf_dir).join(ids, "user_id").groupBy("user_id", "idx").agg(F.count("*").alias("n"))


QUERIES["s8_growing_dictionary"] = _dictionary
SQL["s8_growing_dictionary"] = "SELECT user_id, row_number() OVER (ORDER BY CAST(user_id AS varchar)) - 1 AS idx, n FROM (SELECT user_id, count(*) AS n FROM events GROUP BY user_id) q"
QUERIES["s9_followed_events"] = lambda s, d: _drained(s, growth.followed(growth.stream_events(s, d)), "followed", "append")
SQL["s9_followed_events"] = "SELECT b.user_id, a.event_id AS first_id, b.event_id AS then_id FROM events a JOIN events b ON a.user_id = b.user_id WHERE a.event_type = 'click' AND b.event_type = 'purchase' AND b.ts >= a.ts AND b.ts <= a.ts + INTERVAL 1 HOUR"


def _restarted(spark: SparkSession, sf_dir: str) -> DataFrame:
    """A growing tensor whose stream is started three times on one checkpoint: the nonzeros of one pass."""
    path, at = _where(spark, "growth"), _where(spark, "growth-at")
    empty = SparseTensor(spark.createDataFrame([], "i1 long, i2 long, x double"), 2, (0, 0))
    cells = growth.stream_events(spark, sf_dir).select(F.col("user_id").alias("i1"), F.datediff("ts", F.lit("2024-01-01")).cast("long").alias("i2"), F.round(F.col("value") * 100).alias("x")).dropna()
    for _ in range(3):
        grown = growth.GrowingTensor(empty, path=path)
        growth.drain_into(cells, grown, at)
    return grown.restored().nz


QUERIES["s10_restarted_growth"] = _restarted
SQL["s10_restarted_growth"] = "SELECT user_id AS i1, CAST(CAST(ts AS date) - DATE '2024-01-01' AS bigint) AS i2, sum(round(value * 100)) AS x FROM events WHERE value IS NOT NULL AND ts IS NOT NULL AND user_id IS NOT NULL GROUP BY ALL"
