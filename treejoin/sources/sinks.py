"""Writing coded nodes so that later joins can skip files and row groups."""

from __future__ import annotations

from pyspark.sql import DataFrame

from ..functions.codes import subtree_of


def write_nodes(df: DataFrame, path: str, layout: str = "code_sorted", height: int | None = None, level: int = 8, fmt: str = "parquet", table: str | None = None, buckets: int = 64) -> None:
    """layout: 'code_sorted' (ranges of codes, sorted: min/max pruning for BETWEEN), 'by_subtree' (a folder a subtree of
    `level`), 'bucketed' (table `table`, buckets by code: joins without a shuffle)."""
    if layout == "code_sorted":
        df.repartitionByRange("code").sortWithinPartitions("code").write.mode("overwrite").format(fmt).save(path)
    elif layout == "by_subtree":
        if height is None:
            raise ValueError("by_subtree needs the tree's height")
        df.withColumn("subtree", subtree_of("code", level, height)).repartition("subtree").sortWithinPartitions("code").write.mode("overwrite").partitionBy("subtree").format(fmt).save(path)
    elif layout == "bucketed":
        df.write.mode("overwrite").bucketBy(buckets, "code").sortBy("code").option("path", path).saveAsTable(table)
    else:
        raise ValueError(f"unknown layout {layout!r}")


def run_only(df: DataFrame) -> None:
    """Run a plan for its time alone."""
    df.write.format("noop").mode("overwrite").save()
