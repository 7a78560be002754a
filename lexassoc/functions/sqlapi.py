"""The measures and text helpers as SQL functions of a session."""

from __future__ import annotations

from pyspark.sql import SparkSession

_ARGS = "a DOUBLE, l DOUBLE, r DOUBLE, n DOUBLE"

#: Bodies by name; each is an expression of its arguments, so Catalyst inlines it.
FUNCTIONS = {
    "assoc_pmi": (_ARGS, "DOUBLE", "ln(a * n / (l * r))"),
    "assoc_ps": (_ARGS, "DOUBLE", "CASE WHEN n > 1 THEN a * (ln(a) - ln(l * r / n) - 1) / ln(n) END"),
    "assoc_pmi3": (_ARGS, "DOUBLE", "ln(n * a * a * a / (l * r))"),
    "assoc_cell": ("o DOUBLE, e DOUBLE", "DOUBLE", "CASE WHEN o > 0 AND e > 0 THEN o * ln(o / e) ELSE 0 END"),
    "assoc_ll": (
        _ARGS,
        "DOUBLE",
        "2 * (assoc_cell(a, l * r / n) + assoc_cell(l - a, l * (n - r) / n) + assoc_cell(r - a, (n - l) * r / n) + assoc_cell(n - l - r + a, (n - l) * (n - r) / n))",
    ),
}


def install(spark: SparkSession) -> list[str]:
    """Creates the functions for this session and returns their names."""
    for name, (args, kind, body) in FUNCTIONS.items():
        spark.sql(f"CREATE OR REPLACE TEMPORARY FUNCTION {name}({args}) RETURNS {kind} RETURN {body}")
    return list(FUNCTIONS)
