"""Functions that need Python: table functions for SQL, and pandas functions for wide prefixes and skewness."""

from __future__ import annotations

import pandas as pd
from pyspark.sql import Column, SparkSession
from pyspark.sql import functions as F

from ..joins.shipping import ship


class Ancestors:
    """SQL table function: the nodes above a code in a tree of the given height, lowest first."""

    def eval(self, code: int, height: int):
        h = (code & -code).bit_length()
        while h < height:
            yield h, (code >> (h + 1) << (h + 1)) + (1 << h)
            h += 1


class HtmlNodes:
    """SQL table function: the elements of an HTML text."""

    def eval(self, html: str):
        from treejoin.sources.pages import parse

        for i, (parent, ordinal, depth, label, value, fanout) in enumerate(parse(html or "")):
            yield i, parent, ordinal, depth, label, value, fanout


def register(spark: SparkSession) -> None:
    """tree_ancestors(code, height) and html_elements(html), to be used with LATERAL."""
    ship(spark)
    spark.udtf.register("tree_ancestors", F.udtf(Ancestors, returnType="height int, code bigint"))
    spark.udtf.register("html_elements", F.udtf(HtmlNodes, returnType="node_id int, parent_id int, ordinal int, depth int, label string, value string, fanout int"))


def prefix_of_wide(alpha: Column | str, level: Column | str) -> Column:
    """The prefix string of a place given as a decimal string, for places beyond 64 bits."""

    @F.pandas_udf("string")
    def digits(a: pd.Series, n: pd.Series) -> pd.Series:
        return pd.Series([None if x is None or y is None else format(int(x), f"0{int(y)}b") if y else "" for x, y in zip(a, n)])

    return digits(alpha, level)


def skewness_of_parts(rows: Column | str) -> Column:
    """Aggregate: the largest part over the mean part."""

    @F.pandas_udf("double")
    def skew(n: pd.Series) -> float:
        return float(n.max() / n.mean()) if len(n) and n.mean() else 0.0

    return skew(rows)
