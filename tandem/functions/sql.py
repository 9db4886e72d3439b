"""The functions as SQL users call them."""

from __future__ import annotations

from pyspark.sql import SparkSession

FUNCTIONS = {
    "audience_jaccard": ("a ARRAY<STRING>, b ARRAY<STRING>", "DOUBLE", "CASE WHEN size(array_union(a, b)) = 0 THEN 0D ELSE size(array_intersect(a, b)) / size(array_union(a, b)) END"),
    "histogram_similarity": ("a ARRAY<BIGINT>, b ARRAY<BIGINT>", "DOUBLE", "aggregate(zip_with(a, b, (x, y) -> least(x, y)), 0L, (s, x) -> s + x) / nullif(aggregate(zip_with(a, b, (x, y) -> greatest(x, y)), 0L, (s, x) -> s + x), 0L)"),
    "signature_similarity": ("emd DOUBLE", "DOUBLE", "1 / (1 + emd)"),
    "name_hash": ("name STRING, buckets INT", "INT", "CAST(aggregate(split(name, ''), 7L, (h, c) -> h ^ ((shiftleft(h, 5) + shiftright(h, 2) + ascii(c)) & 4294967295L)) % buckets AS INT)"),
    "common_prefix": ("a BIGINT, b BIGINT, bits INT", "INT", "CASE WHEN a = b THEN bits ELSE bits - length(bin(a ^ b)) END"),
    "fused_relevance": ("content DOUBLE, audience DOUBLE, omega DOUBLE", "DOUBLE", "(1 - omega) * coalesce(content, 0D) + omega * coalesce(audience, 0D)"),
}


def register_all(spark: SparkSession) -> None:
    """Temporary SQL functions; their bodies are inlined, so plans stay in the JVM."""
    for name, (arguments, kind, body) in FUNCTIONS.items():
        spark.sql(f"CREATE OR REPLACE TEMPORARY FUNCTION {name}({arguments}) RETURNS {kind} RETURN {body}")
