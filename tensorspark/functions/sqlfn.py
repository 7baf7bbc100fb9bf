"""SQL functions over vectors; temporary functions whose bodies Spark inlines, so no Python runs."""

from __future__ import annotations

from pyspark.sql import SparkSession

FUNCTIONS = (
    "vec_hadamard(a ARRAY<DOUBLE>, b ARRAY<DOUBLE>) RETURNS ARRAY<DOUBLE> RETURN zip_with(a, b, (x, y) -> x * y)",
    "vec_dot(a ARRAY<DOUBLE>, b ARRAY<DOUBLE>) RETURNS DOUBLE RETURN aggregate(zip_with(a, b, (x, y) -> x * y), 0d, (s, x) -> s + x)",
    "vec_axpy(s DOUBLE, a ARRAY<DOUBLE>, b ARRAY<DOUBLE>) RETURNS ARRAY<DOUBLE> RETURN zip_with(a, b, (x, y) -> s * x + y)",
    "vec_scale(s DOUBLE, a ARRAY<DOUBLE>) RETURNS ARRAY<DOUBLE> RETURN transform(a, x -> s * x)",
    "vec_norm2(a ARRAY<DOUBLE>) RETURNS DOUBLE RETURN aggregate(a, 0d, (s, x) -> s + x * x)",
    "portable_hash(id BIGINT, seed BIGINT) RETURNS BIGINT RETURN (48271 * ((48271 * ((seed + 1 + id) % 2147483647)) % 2147483647)) % 2147483647",
    "mat_col(j BIGINT, k BIGINT, stride BIGINT) RETURNS DECIMAL(38, 0) RETURN CAST(j AS DECIMAL(19, 0)) + CAST(k AS DECIMAL(19, 0)) * CAST(stride AS DECIMAL(18, 0))",
    "nz_pins(i1 BIGINT, i2 BIGINT, i3 BIGINT) RETURNS TABLE (mode INT, idx BIGINT) RETURN SELECT stack(3, 1, i1, 2, i2, 3, i3)",
)


def register(spark: SparkSession) -> None:
    for f in FUNCTIONS:
        spark.sql(f"CREATE OR REPLACE TEMPORARY FUNCTION {f}")
