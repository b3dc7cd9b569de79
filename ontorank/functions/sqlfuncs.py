"""SQL functions for sessions: onto_band, onto_lcp, onto_distance (of addresses)."""

from __future__ import annotations

from pyspark.sql import SparkSession

FUNCTIONS = (
    "CREATE OR REPLACE TEMPORARY FUNCTION onto_band(size INT) RETURNS INT RETURN CAST(floor((size - 1) / 5) AS INT)",
    # how many leading components two addresses share
    "CREATE OR REPLACE TEMPORARY FUNCTION onto_lcp(a ARRAY<INT>, b ARRAY<INT>) RETURNS INT RETURN aggregate(sequence(1, greatest(1, least(size(a), size(b)))), 0, (n, i) -> CASE WHEN n = i - 1 AND get(a, i - 1) = get(b, i - 1) THEN n + 1 ELSE n END)",
    "CREATE OR REPLACE TEMPORARY FUNCTION onto_distance(a ARRAY<INT>, b ARRAY<INT>) RETURNS INT RETURN size(a) + size(b) - 2 * onto_lcp(a, b)",
)


def register(spark: SparkSession) -> None:
    for text in FUNCTIONS:
        spark.sql(text)
