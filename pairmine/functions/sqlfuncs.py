"""SQL names for the functions: the analyzer puts their bodies in place, so they stay in the optimizer's sight."""

from __future__ import annotations

from pyspark.sql import SparkSession

FUNCTIONS = {
    "is_subseq": (
        "pat ARRAY<INT>, seq ARRAY<INT>", "BOOLEAN",
        "aggregate(seq, 0, (j, x) -> j + IF(get(pat, j) <=> x AND j < size(pat), 1, 0)) = size(pat)",
    ),
    "pair_occurs": (
        "pl ARRAY<INT>, pr ARRAY<INT>, l ARRAY<INT>, r ARRAY<INT>", "BOOLEAN",
        "(is_subseq(pl, l) AND is_subseq(pr, r)) OR (is_subseq(pl, r) AND is_subseq(pr, l))",
    ),
    "class_entropy": (
        "a DOUBLE, b DOUBLE", "DOUBLE",
        "-(IF(a > 0, a / (a + b) * log2(a / (a + b)), 0D) + IF(b > 0, b / (a + b) * log2(b / (a + b)), 0D))",
    ),
    "info_gain": (
        "p DOUBLE, q DOUBLE, pos DOUBLE, neg DOUBLE", "DOUBLE",
        "class_entropy(pos, neg) - (p + q) / (pos + neg) * class_entropy(p, q) - (pos + neg - p - q) / (pos + neg) * class_entropy(pos - p, neg - q)",
    ),
}


def register(spark: SparkSession) -> None:
    """Create the functions for the session."""
    for name, (args, kind, body) in FUNCTIONS.items():
        spark.sql(f"CREATE OR REPLACE TEMPORARY FUNCTION {name}({args}) RETURNS {kind} RETURN {body}")
