"""One entry for all containment joins, and the rules by which it picks a strategy."""

from __future__ import annotations

from dataclasses import dataclass, field

from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from ..functions.codes import MAX_HEIGHT
from ..joins import baselines, horizontal, vertical
from ..joins.common import as_form, distinct_heights, sided
from .cost import METHODS, Stats, io_cost, stats_of

STRATEGIES = ("auto", "theta", "single", "split", "split_explode", "lifted", "partition", "broadcast_a", "broadcast_d", "index_probe", "merge_rescan", "stack", "skip", "grid")


@dataclass(frozen=True)
class Choice:
    strategy: str
    reasons: tuple[str, ...]
    costs: dict[str, float] = field(default_factory=dict)


def choose_strategy(stats: Stats, indexed: tuple[bool, bool] = (False, False), ordered: tuple[bool, bool] = (False, False), budget_rows: int = 1_000_000, on_tree: bool = False) -> Choice:
    """The rules, in order: nothing to join; a side that fits in memory; prepared inputs; one height; the cut or the lift."""
    costs = {m: io_cost(m, stats) for m in METHODS}
    if not (stats.a_rows and stats.d_rows):
        return Choice("split_explode", ("a side is empty",), costs)
    if not on_tree:
        if all(indexed):
            return Choice("skip", ("both sides are indexed",), costs)
        if any(indexed):
            return Choice("index_probe", ("one side is indexed",), costs)
        if all(ordered):
            return Choice("stack", ("both sides are in document order",), costs)
    if min(stats.a_rows, stats.d_rows) <= budget_rows:
        side = "a" if stats.a_rows <= stats.d_rows else "d"
        return Choice(f"broadcast_{side}", (f"side {side} has {min(stats.a_rows, stats.d_rows)} rows; {budget_rows} fit",), costs)
    if stats.heights == 1:
        return Choice("single", ("all ancestors have one height",), costs)
    if on_tree or costs["lifted_max"] <= costs["subtree_partition"] and stats.heights <= 3:
        return Choice("lifted", (f"{stats.heights} heights; lifting moves each side once",), costs)
    return Choice("partition", (f"{stats.heights} heights, neither side fits",), costs)


def containment_join(
    A: DataFrame,
    D: DataFrame,
    strategy: str = "auto",
    *,
    axis: str = "descendant",
    how: str = "inner",
    on_tree: bool = False,
    H: int = MAX_HEIGHT,
    lift: str | int | list[int] = "auto",
    budget_rows: int = 1_000_000,
    level: int | None = None,
    max_depth: int = 62,
    replicate: str = "ancestors",
    purge: bool = True,
    merge: bool = True,
    local: str = "sql",
    indexed: tuple[bool, bool] = (False, False),
    sorted: tuple[bool, bool] = (False, False),
    order: str = "descendant",
    keep_false_hits: bool = False,
    late_payload: bool = False,
    salt: int = 1,
) -> DataFrame:
    """Pairs (or another form `how`) of A's and D's rows, A's node a proper ancestor of D's.

    axis: 'descendant'; 'child' (both sides need `depth`); 'self_or_descendant'.  H is the tree's height, which the range
    partitioned strategies need.  late_payload=True joins the codes only and re-attaches the payload afterwards.
    """
    if strategy not in STRATEGIES:
        raise ValueError(f"strategy must be one of {STRATEGIES}")
    if strategy == "auto":
        heights = len(distinct_heights(A))
        strategy = choose_strategy(stats_of(A.count(), D.count(), max(1, heights)), indexed, sorted, budget_rows, on_tree).strategy
    forms = {
        "theta": lambda a, d: horizontal.theta_join(a, d, on_tree=on_tree),
        "single": lambda a, d: horizontal.single_height_join(a, d, on_tree=on_tree),
        "split": lambda a, d: horizontal.height_split_join(a, d, "union", on_tree=on_tree),
        "split_explode": lambda a, d: horizontal.height_split_join(a, d, "explode", on_tree=on_tree),
        "lifted": lambda a, d: horizontal.lifted_join(a, d, lift, on_tree=on_tree, keep_false_hits=keep_false_hits, salt=salt),
        "partition": lambda a, d: vertical.subtree_partition_join(a, d, H, budget_rows, level, max_depth, merge, purge, replicate, local),
        "broadcast_a": lambda a, d: horizontal.broadcast_join(a, d, "A", on_tree=on_tree, most_rows=budget_rows),
        "broadcast_d": lambda a, d: horizontal.broadcast_join(a, d, "D", on_tree=on_tree, most_rows=budget_rows),
        "index_probe": lambda a, d: baselines.index_probe_join(a, d, H, budget_rows=budget_rows),
        "merge_rescan": lambda a, d: baselines.merge_rescan_join(a, d, H, budget_rows),
        "stack": lambda a, d: baselines.stack_merge_join(a, d, H, order, budget_rows),
        "skip": lambda a, d: baselines.skip_merge_join(a, d, H, budget_rows),
        "grid": lambda a, d: baselines.spatial_grid_join(a, d, H),
    }
    base = forms[strategy]

    def pairs(a: DataFrame, d: DataFrame) -> DataFrame:
        found = base(a, d)
        if axis == "child":
            found = found.where(F.col("d_depth") == F.col("a_depth") + 1)
        elif axis == "self_or_descendant":
            on = [F.col("a_code") == F.col("d_code"), *([F.col("a_tree_id") == F.col("d_tree_id")] if on_tree else [])]
            found = found.unionByName(sided(a, "a").join(sided(d, "d"), on))
        elif axis != "descendant":
            raise ValueError(f"unknown axis {axis!r}")
        return found

    if how == "inner" and late_payload:
        return with_payload(pairs, A, D, on_tree)
    return as_form(pairs, A, D, how, on_tree)


def with_payload(pairs, A: DataFrame, D: DataFrame, on_tree: bool) -> DataFrame:
    """The codes' pairs first, each distinct pair once; then both payloads by two equi-joins, so the join moves 16 bytes a row."""
    keys = ["tree_id", "code"] if on_tree else ["code"]
    slim = [*keys, *[c for c in ("depth",) if c in A.columns and c in D.columns]]
    found = pairs(A.select(*slim).distinct(), D.select(*slim).distinct()).select(*[f"{s}_{k}" for s in "ad" for k in keys]).distinct()
    return found.join(sided(A, "a"), [f"a_{k}" for k in keys]).join(sided(D, "d"), [f"d_{k}" for k in keys])


def explain_strategy(A: DataFrame, D: DataFrame, budget_rows: int = 1_000_000) -> DataFrame:
    """(method, pages, chosen, reason): the modelled cost of every method, and what would be run."""
    stats = stats_of(A.count(), D.count(), max(1, len(distinct_heights(A))))
    choice = choose_strategy(stats, budget_rows=budget_rows)
    rows = [(m, c, choice.strategy, "; ".join(choice.reasons)) for m, c in choice.costs.items()]
    return A.sparkSession.createDataFrame(rows, "method string, pages double, chosen string, reason string")
