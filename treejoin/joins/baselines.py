"""The region-coded baselines, distributed by ranges of start positions.

Ranges are the cut of the subtree partition, balanced by the histogram but never purged: ancestors that reach over a
boundary are copied, descendants have one home.  Sorting or indexing each range is the "on the fly" preparation.
"""

from __future__ import annotations

import time
from dataclasses import dataclass

from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from ..functions.codes import ancestors_of, end_of, height_of, start_of
from . import vertical
from .common import ancestors_side, as_form, checkpointed, descendants_side, same_tree
from .local import kernel_join


def with_regions(df: DataFrame) -> DataFrame:
    """The region-stored form: start_pos and end_pos beside the code."""
    return df.withColumn("start_pos", start_of("code")).withColumn("end_pos", end_of("code"))


@dataclass(frozen=True)
class Prepared:
    """Both sides dealt into ranges once and stored, each range sorted; `seconds` is what that took."""

    a: DataFrame
    d: DataFrame
    stored: bool
    seconds: float


def prepare(A: DataFrame, D: DataFrame, height: int, budget_rows: int = 1_000_000, kind: str = "sort", region_source: str = "derived") -> Prepared:
    """The step that unordered inputs need before a region join.

    kind='sort': ranges of both sides in document order.  'index': D's ranges as ordered lists of codes and A's as nested
    intervals, each with the nearest one around it (a_around), worked out by a window over the sorted range.
    """
    begun = time.perf_counter()
    a, d = _routed(A, D, height, budget_rows, region_source)
    start, end = (F.col("a_start_pos"), F.col("a_end_pos")) if region_source == "stored" else (start_of("a_code"), end_of("a_code"))
    a = a.repartition("__a_part").sortWithinPartitions("__a_part", start, F.desc(end))
    d = d.repartition("__d_part").sortWithinPartitions("__d_part", "d_code")
    if kind == "index":
        a = a.join(_around(a), ["__a_part", "a_code"], "left")
    elif kind != "sort":
        raise ValueError(f"unknown preparation {kind!r}")
    a, d = checkpointed(a), checkpointed(d)
    return Prepared(a, d, region_source == "stored", time.perf_counter() - begun)


def _around(a: DataFrame) -> DataFrame:
    """(part, a_code, a_around): the lowest node of the same part above each distinct code, by equal codes at the heights above."""
    codes = a.select("__a_part", "a_code").distinct()
    heights = sorted(r[0] for r in codes.select(height_of("a_code").alias("h")).distinct().collect())
    up = codes.select("__a_part", "a_code", F.explode(ancestors_of("a_code", heights)).alias("a_around"))
    known = codes.select(F.col("__a_part").alias("p"), F.col("a_code").alias("c"))
    found = up.join(known, (F.col("__a_part") == F.col("p")) & (F.col("a_around") == F.col("c")), "left_semi")
    return found.groupBy("__a_part", "a_code").agg(F.min_by("a_around", height_of("a_around")).alias("a_around"))


def join_prepared(prepared: Prepared, kernel: str, counters: bool = False) -> DataFrame:
    """A kernel on prepared sides, with nothing left to be dealt or sorted."""
    found = kernel_join(prepared.a, prepared.d, kernel, "__a_part", "__d_part", counters, prepared.stored)
    return found if counters else found.drop("__a_part", "__d_part", "a_around")


def _routed(A: DataFrame, D: DataFrame, height: int, budget_rows: int, region_source: str) -> tuple[DataFrame, DataFrame]:
    cut = vertical.plan(A, D, height, budget_rows, purge=False)
    return vertical.route_ancestors(ancestors_side(A), cut, region_source == "stored"), vertical.route_descendants(descendants_side(D), cut)


def _kernel(A: DataFrame, D: DataFrame, height: int, budget_rows: int, kernel: str, counters: bool, region_source: str = "derived") -> DataFrame:
    if region_source not in ("derived", "stored"):
        raise ValueError(f"unknown region source {region_source!r}")
    a, d = _routed(A, D, height, budget_rows, region_source)
    found = kernel_join(a, d, kernel, "__a_part", "__d_part", counters, region_source == "stored")
    return found if counters else found.drop("__a_part", "__d_part")


def _baseline(kernel: str, A: DataFrame, D: DataFrame, height: int, budget_rows: int, how: str, counters: bool, region_source: str, prepared: Prepared | None) -> DataFrame:
    """A kernel's join: on prepared sides (build time left out), or with all that unordered sides need (build time included)."""
    if prepared is not None:
        if how != "inner":
            raise ValueError("prepared sides give inner joins")
        return join_prepared(prepared, kernel, counters)
    if counters:
        return _kernel(A, D, height, budget_rows, kernel, True, region_source)
    if region_source == "stored" and how != "inner":
        raise ValueError("stored regions give inner joins")
    return as_form(lambda a, d: _kernel(a, d, height, budget_rows, kernel, False, region_source), A, D, how, False)


def index_probe_join(A: DataFrame, D: DataFrame, height: int, outer: str = "auto", budget_rows: int = 1_000_000, how: str = "inner", counters: bool = False, region_source: str = "derived", prepared: Prepared | None = None) -> DataFrame:
    """outer='A': an ordered index on D is probed by ranges; 'D': a nested-interval index on A by points; 'auto': the smaller.

    Here and below, region_source='stored' reads A's start_pos and end_pos instead of working them out from the codes, and
    `prepared` sides leave the time to build out.
    """
    if outer == "auto":
        outer = "A" if A.count() <= D.count() else "D"
    return _baseline("probe_descendants" if outer == "A" else "probe_ancestors", A, D, height, budget_rows, how, counters, region_source, prepared)


def merge_rescan_join(A: DataFrame, D: DataFrame, height: int, budget_rows: int = 1_000_000, how: str = "inner", counters: bool = False, region_source: str = "derived", prepared: Prepared | None = None) -> DataFrame:
    """Merge of sorted ranges that reads A once and D's segments as often as ancestors nest."""
    return _baseline("merge_rescan", A, D, height, budget_rows, how, counters, region_source, prepared)


def stack_merge_join(A: DataFrame, D: DataFrame, height: int, order: str = "descendant", budget_rows: int = 1_000_000, how: str = "inner", counters: bool = False, region_source: str = "derived", prepared: Prepared | None = None) -> DataFrame:
    """Merge of sorted ranges with a stack of open ancestors; each part's output in the order of either side."""
    return _baseline(f"stack_{order}", A, D, height, budget_rows, how, counters, region_source, prepared)


def skip_merge_join(A: DataFrame, D: DataFrame, height: int, budget_rows: int = 1_000_000, how: str = "inner", counters: bool = False, region_source: str = "derived", prepared: Prepared | None = None, skip: str = "ranges") -> DataFrame:
    """Merge that jumps over runs without partners: skip='ranges' by index look-ups, 'enclosing' by pointers of nested intervals."""
    kernel = {"ranges": "skip", "enclosing": "skip_enclosing"}[skip]
    return _baseline(kernel, A, D, height, budget_rows, how, counters, region_source, prepared)


def spatial_grid_join(A: DataFrame, D: DataFrame, height: int, cells: int = 10, region_source: str = "derived", how: str = "inner") -> DataFrame:
    """Regions as points (start, end), containment as a quadrant: 2^cells columns of the grid, then the exact test.

    region_source='stored' reads start_pos and end_pos from both sides; 'derived' works them out from the codes.
    """
    shift = F.lit(max(0, height - cells))

    def pairs(A: DataFrame, D: DataFrame) -> DataFrame:
        if region_source == "derived":
            A, D = with_regions(A), with_regions(D)
        a, d = ancestors_side(A), descendants_side(D)
        cell = lambda c: F.call_function("shiftright", F.col(c), shift)
        a = a.withColumn("__a_cell", F.explode(F.sequence(cell("a_start_pos"), cell("a_end_pos"))))
        d = d.withColumn("__d_cell", cell("d_start_pos"))
        inside = (F.col("a_start_pos") <= F.col("d_start_pos")) & (F.col("d_end_pos") <= F.col("a_end_pos")) & (F.col("a_code") != F.col("d_code"))
        found = a.join(d, [F.col("__a_cell") == F.col("__d_cell"), inside]).drop("__a_cell", "__d_cell")
        return found.drop("a_start_pos", "a_end_pos", "d_start_pos", "d_end_pos") if region_source == "derived" else found

    return as_form(pairs, A, D, how, False)


def stored_region_join(A: DataFrame, D: DataFrame, on_tree: bool = False) -> DataFrame:
    """The region-native nested loop on stored regions, as the adapted forms' counterpart."""
    a, d = ancestors_side(with_regions(A)), descendants_side(with_regions(D))
    return a.join(d, [F.col("d_code").between(F.col("a_start_pos"), F.col("a_end_pos")), F.col("a_code") != F.col("d_code"), *same_tree(on_tree)])
