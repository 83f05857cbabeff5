"""Aggregation along the tree: roll-ups by height, nearest ancestors, subtree counts, document order."""

from __future__ import annotations

from pyspark.sql import Column, DataFrame, Window
from pyspark.sql import functions as F

from ..functions.codes import ancestor_at, end_of, height_of, start_of
from ..joins.horizontal import height_split_join
from .encode import with_fanout


def rollup_to_height(df: DataFrame, h: int, *aggs: Column) -> DataFrame:
    """Aggregates by the node at height h above (or equal to) each row; higher rows are left out."""
    return df.where(height_of("code") <= h).groupBy(ancestor_at("code", h).alias("code")).agg(*aggs)


def rollup_all_levels(df: DataFrame, heights: list[int], *aggs: Column) -> DataFrame:
    """(height, code, aggregates) for several heights in one pass, as grouping sets over the ancestors."""
    named = df
    for h in heights:
        named = named.withColumn(f"at_{h}", F.when(height_of("code") <= h, ancestor_at("code", h)))
    keys = [f"at_{h}" for h in heights]
    sets = named.groupingSets([[F.col(k)] for k in keys], *[F.col(k) for k in keys]).agg(*aggs, *[F.grouping(k).alias(f"g_{k}") for k in keys])
    height = F.coalesce(*[F.when(F.col(f"g_at_{h}") == 0, F.lit(h)) for h in heights])
    code = F.coalesce(*[F.when(F.col(f"g_at_{h}") == 0, F.col(f"at_{h}")) for h in heights])
    return sets.select(height.alias("height"), code.alias("code"), *[c for c in sets.columns if c not in keys and not c.startswith("g_at_")]).where("code is not null")


def descendant_count(A: DataFrame, D: DataFrame, on_tree: bool = False) -> DataFrame:
    """(tree_id?, code, n) for each of A's codes that has descendants in D."""
    return height_split_join(A, D, "explode", "count", on_tree)


def nearest_ancestor(A: DataFrame, D: DataFrame, on_tree: bool = False) -> DataFrame:
    """D's rows with the lowest of their ancestors in A, as d_* and a_*; D's rows should differ."""
    pairs = height_split_join(A, D, "explode", on_tree=on_tree)
    mine = [c for c in pairs.columns if c.startswith("d_")]
    theirs = [c for c in pairs.columns if c.startswith("a_")]
    best = pairs.groupBy(*mine).agg(F.min_by(F.struct(*theirs), height_of("a_code")).alias("near"))
    return best.select(*mine, "near.*")


def top_k_subtrees(A: DataFrame, D: DataFrame, k: int) -> DataFrame:
    """The k codes of A with most descendants in D, ties by code."""
    return descendant_count(A, D).orderBy(F.desc("n"), "code").limit(k)


def document_order(df: DataFrame) -> DataFrame:
    """Rows in the order of their start tags: an ancestor comes before what it holds."""
    return df.orderBy(start_of("code"), F.desc(end_of("code")))


def document_places(df: DataFrame) -> DataFrame:
    """df plus `place` (long, from 1) in document order, numbered over many tasks; repeated codes get places in any order."""
    keyed = df.select(F.struct("*").alias("row_"), start_of("code").alias("start_"), (-end_of("code")).alias("end_"))
    return with_fanout(keyed, [], ["start_", "end_"], wide=True).select("row_.*", (F.col("ordinal") + 1).alias("place"))


def sibling_windows(df: DataFrame, parent: list[str]) -> DataFrame:
    """df (with ordinal) plus rank, share and neighbours among the children of a parent."""
    w = Window.partitionBy(*parent)
    o = w.orderBy("ordinal")
    return df.select("*", F.row_number().over(o).alias("place"), F.count("*").over(w).alias("n_siblings"), F.lag("code").over(o).alias("before_code"), F.lead("code").over(o).alias("after_code"), F.first("code").over(o).alias("first_code"), F.ntile(4).over(o).alias("quarter"))


def subtree_frame_count(df: DataFrame, span: int) -> DataFrame:
    """df plus how many rows lie in the `span` codes up to each, a range frame over codes within blocks of `span` places."""
    w = Window.partitionBy(F.floor(F.col("code") / span)).orderBy("code").rangeBetween(-span, 0)
    return df.withColumn("n_in_span", F.count("*").over(w))
