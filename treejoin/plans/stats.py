"""Statistics of coded node sets: histograms by subtree, height profiles, size estimates, table statistics."""

from __future__ import annotations

from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from ..functions.codes import height_of, subtree_of


def code_histogram(df: DataFrame, level: int, height: int) -> DataFrame:
    """(prefix, n): nodes by the subtree of the level in which they begin."""
    return df.where("code is not null").groupBy(subtree_of("code", level, height).alias("prefix")).agg(F.count("*").alias("n"))


def height_profile(df: DataFrame) -> DataFrame:
    return df.where("code is not null").groupBy(height_of("code").alias("height")).agg(F.count("*").alias("n"))


def estimate_join_size(A: DataFrame, D: DataFrame, level: int, height: int) -> DataFrame:
    """(estimate): pairs if, within each subtree, every ancestor covered its share of the subtree's descendants."""
    width = F.lit(float(1 << (height - level)))
    a = A.groupBy(subtree_of("code", level, height).alias("prefix")).agg(F.sum(F.least(F.call_function("shiftleft", F.lit(2).cast("long"), height_of("code")) / width, F.lit(1.0))).alias("cover"))
    d = code_histogram(D, level, height)
    return a.join(d, "prefix").agg(F.coalesce(F.sum(F.col("cover") * F.col("n")), F.lit(0.0)).alias("estimate"))


def table_stats(df: DataFrame, row_bytes: int = 16, page_bytes: int = 4096) -> DataFrame:
    """(n_rows, n_codes, n_heights, min_code, max_code, n_pages)."""
    return df.agg(
        F.count("*").alias("n_rows"),
        F.approx_count_distinct("code").alias("n_codes"),
        F.size(F.collect_set(height_of("code"))).cast("long").alias("n_heights"),
        F.min("code").alias("min_code"),
        F.max("code").alias("max_code"),
        F.ceil(F.count("*") * row_bytes / page_bytes).alias("n_pages"),
    )


def plan_operators(df: DataFrame) -> list[str]:
    """The names of the physical plan's operators, for tests that no nested loop has crept in."""
    import re

    text = df._jdf.queryExecution().executedPlan().toString()
    return re.findall(r"(?:^|[\s+\-:*()\d]*)([A-Z][A-Za-z]+)(?= |\[|\()", text, re.M)
