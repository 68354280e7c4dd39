"""SQL functions whose bodies the analyser puts in place, so plans stay transparent."""

from __future__ import annotations

from pyspark.sql import SparkSession

BODIES = {
    "ss_dot(a ARRAY<DOUBLE>, b ARRAY<DOUBLE>) RETURNS DOUBLE": "aggregate(zip_with(a, b, (x, y) -> x * y), 0D, (s, x) -> s + x)",
    "ss_l2(a ARRAY<DOUBLE>, b ARRAY<DOUBLE>) RETURNS DOUBLE": "sqrt(aggregate(zip_with(a, b, (x, y) -> (x - y) * (x - y)), 0D, (s, x) -> s + x))",
    "ss_l1(a ARRAY<DOUBLE>, b ARRAY<DOUBLE>) RETURNS DOUBLE": "aggregate(zip_with(a, b, (x, y) -> abs(x - y)), 0D, (s, x) -> s + x)",
    "ss_cosine(a ARRAY<DOUBLE>, b ARRAY<DOUBLE>) RETURNS DOUBLE": "try_divide(ss_dot(a, b), sqrt(ss_dot(a, a)) * sqrt(ss_dot(b, b)))",
    "ss_hamming(a ARRAY<BIGINT>, b ARRAY<BIGINT>) RETURNS INT": "aggregate(zip_with(a, b, (x, y) -> bit_count(x ^ y)), 0, (s, x) -> s + x)",
    "ss_weighted_hamming(p ARRAY<INT>, q ARRAY<INT>, w ARRAY<DOUBLE>) RETURNS DOUBLE": (
        "aggregate(zip_with(zip_with(p, q, (x, y) -> x <> y), w, (d, z) -> IF(d, z, 0D)), 0D, (s, x) -> s + x)"
    ),
}


def register(spark: SparkSession) -> list[str]:
    """Create the functions for this session and return their names."""
    for head, body in BODIES.items():
        spark.sql(f"CREATE OR REPLACE TEMPORARY FUNCTION {head} RETURN {body}")
    return [h.partition("(")[0] for h in BODIES]
