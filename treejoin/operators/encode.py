"""Encoding data trees: children go onto the nearest level that holds them all, side by side and in order."""

from __future__ import annotations

from dataclasses import dataclass

from pyspark.sql import Column, DataFrame, Window
from pyspark.sql import functions as F

from ..functions.codes import MAX_HEIGHT, alpha_of, code_of, height_of, is_ancestor
from ..joins.common import checkpointed


class CodeSpaceExceeded(ValueError):
    """The tree needs more levels than a long code has."""


class UnplacedNodes(ValueError):
    """Nodes that no root is above: their parent is missing, or they are in a cycle."""


#: Children of one parent that one task still numbers; parents with more have theirs numbered over many tasks.
WIDE_ROWS = 1_000_000


@dataclass(frozen=True)
class TreeMeta:
    height: int
    fanout: str = "per_parent"


def extra_levels(fanout: Column, slack_bits: int = 0) -> Column:
    """How many levels below their parent `fanout` children go: one at least, so that an only child gets a code of its own."""
    return (F.greatest(F.length(F.bin(fanout.cast("long") - 1)), F.lit(1)) + slack_bits).cast("int")


def with_fanout(nodes: DataFrame, parent: list[str], order: list[str], wide: bool | None = False) -> DataFrame:
    """nodes plus `ordinal` (long, from 0, in order) and `fanout` (long) among the children of a parent.

    `order` should be total; ties are broken arbitrarily.  With wide=True the children of one parent may be spread over
    many tasks: they are range-partitioned, numbered within each partition, and offset by what earlier partitions hold.
    wide=None counts first and does so where a parent has over WIDE_ROWS children.
    """
    if wide is None:
        wide = (nodes.groupBy(*parent).count().agg(F.max("count")).first()[0] or 0) > WIDE_ROWS
    if not wide:
        w = Window.partitionBy(*parent)
        return nodes.withColumn("ordinal", F.row_number().over(w.orderBy(*order)).cast("long") - 1).withColumn("fanout", F.count("*").over(w))
    laid = checkpointed(nodes.repartitionByRange(*parent, *order)).withColumn("part_", F.spark_partition_id())
    counts = laid.groupBy(*parent, "part_").agg(F.count("*").alias("n_"))
    w = Window.partitionBy(*parent)
    offsets = counts.select(*parent, "part_", F.coalesce(F.sum("n_").over(w.orderBy("part_").rowsBetween(Window.unboundedPreceding, -1)), F.lit(0)).alias("before_"), F.sum("n_").over(w).alias("fanout"))
    local = laid.withColumn("local_", F.row_number().over(Window.partitionBy("part_", *parent).orderBy(*order)))
    named = offsets.select(*[F.col(p).alias(f"of_{k}_") for k, p in enumerate(parent)], F.col("part_").alias("of_part_"), "before_", "fanout")
    same = [F.col("part_") == F.col("of_part_"), *[F.col(p).eqNullSafe(F.col(f"of_{k}_")) for k, p in enumerate(parent)]]  # roots have no parent
    joined = local.join(named, same)
    return joined.select(*nodes.columns, (F.col("before_") + F.col("local_") - 1).alias("ordinal"), "fanout")


def place(parent_alpha: Column, parent_level: Column, ordinal: Column, fanout: Column, slack_bits: int = 0) -> tuple[Column, Column]:
    """(alpha, level) of a child."""
    k = extra_levels(fanout, slack_bits)
    return F.call_function("shiftleft", parent_alpha.cast("long"), k) + ordinal.cast("long"), (parent_level + k).cast("int")


def encode_paths(df: DataFrame, path: str = "path", slack_bits: int = 0) -> DataFrame:
    """df plus alpha and level, from the root-to-node path ARRAY<STRUCT<ordinal, fanout>>: a fold in the row, no shuffle."""
    zero = F.struct(F.lit(0).cast("long").alias("alpha"), F.lit(0).alias("level"))

    def step(acc: Column, x: Column) -> Column:
        alpha, level = place(acc["alpha"], acc["level"], x["ordinal"], x["fanout"], slack_bits)
        return F.struct(alpha.alias("alpha"), level.alias("level"))

    spot = F.aggregate(F.col(path), zero, step)
    return df.withColumn("alpha", spot["alpha"]).withColumn("level", spot["level"])


def finish(placed: DataFrame, height: int | None = None) -> tuple[DataFrame, TreeMeta]:
    """The codes of placed nodes, and the tree's height: one more than the deepest level."""
    if height is None:
        height = (placed.agg(F.max("level")).first()[0] or 0) + 1
    if height > MAX_HEIGHT:
        raise CodeSpaceExceeded(f"the tree needs {height} levels; a long code has {MAX_HEIGHT}")
    return placed.withColumn("code", code_of("alpha", "level", height)), TreeMeta(height)


def encode_tree(nodes: DataFrame, fanout: str = "per_parent", slack_bits: int = 0, order: list[str] | None = None, unplaced: str = "raise") -> tuple[DataFrame, TreeMeta]:
    """(tree_id, node_id, parent_id, ordinal, ...) rows as the same plus fanout, depth, alpha, level, code; all depths in step.

    Roots have a null parent_id.  Each round joins one depth to its parents and is checkpointed, so lineage stays short
    and a lost executor costs one depth at most.  fanout='per_depth' gives all nodes of a depth one height (and the
    tree more levels), so that single-height joins always apply.  Nodes that no root is above raise UnplacedNodes;
    unplaced='drop' leaves them out, and unplaced_nodes() tells which they are.
    """
    if "ordinal" not in nodes.columns or order:
        nodes = with_fanout(nodes, ["tree_id", "parent_id"], order or ["node_id"], None)
    else:
        counts = nodes.where("parent_id is not null").groupBy(F.col("tree_id").alias("t_"), F.col("parent_id").alias("p_")).agg(F.count("*").alias("fanout"))
        on = (F.col("tree_id") == F.col("t_")) & (F.col("parent_id") == F.col("p_"))
        nodes = nodes.drop("fanout").join(counts, on, "left").drop("t_", "p_")
    keep = checkpointed(nodes.drop("depth", "alpha", "level"))
    front = checkpointed(keep.where("parent_id is null").select("*", F.lit(0).alias("depth"), F.lit(0).cast("long").alias("alpha"), F.lit(0).alias("level")))
    done, rest, placed = front, keep.where("parent_id is not null"), 0
    while n_front := front.count():
        placed += n_front
        up = front.select(F.col("tree_id").alias("t_"), F.col("node_id").alias("p_"), F.col("alpha").alias("a_"), F.col("level").alias("l_"), F.col("depth").alias("d_"))
        below = rest.join(up, (F.col("tree_id") == F.col("t_")) & (F.col("parent_id") == F.col("p_")))
        n = F.col("fanout")
        if fanout == "per_depth":
            n = F.lit(below.agg(F.max("fanout")).first()[0] or 1)
        alpha, level = place(F.col("a_"), F.col("l_"), F.col("ordinal"), n, slack_bits)
        front = checkpointed(below.select(*keep.columns, (F.col("d_") + 1).alias("depth"), alpha.alias("alpha"), level.alias("level")))
        done = done.unionByName(front)
    if unplaced == "raise" and (lost := keep.count() - placed):
        raise UnplacedNodes(f"{lost} of {placed + lost} nodes have no root above them: a missing parent, or a cycle")
    return finish(done)


def unplaced_nodes(nodes: DataFrame, coded: DataFrame) -> DataFrame:
    """The rows of nodes that the encoder couldn't place."""
    return nodes.join(coded.select("tree_id", "node_id"), ["tree_id", "node_id"], "left_anti")


def reencode_subtree(nodes: DataFrame, top: DataFrame, height: int, extra_levels_below: int = 0) -> tuple[DataFrame, TreeMeta]:
    """Codes of a subtree whose free places ran out, within its own place in the tree: no code outside it moves.

    nodes: the subtree's (tree_id, node_id, parent_id, ordinal) rows, its top with a null parent_id; top: one row with the
    top's (alpha, level).  CodeSpaceExceeded if the subtree needs more levels than there are below its top.
    """
    inner, meta = encode_tree(nodes.drop("alpha", "level", "code", "depth", "fanout"))
    alpha, level = top.select("alpha", "level").first()
    if level + meta.height + extra_levels_below > height:
        raise CodeSpaceExceeded(f"the subtree needs {meta.height + extra_levels_below} levels; {height - level} are left below its top")
    moved = inner.withColumn("alpha", F.call_function("shiftleft", F.lit(alpha).cast("long"), F.col("level")) + F.col("alpha")).withColumn("level", F.col("level") + level)
    return moved.withColumn("code", code_of("alpha", "level", height)), TreeMeta(height)


def encode_key_tree(levels: list[tuple[str, DataFrame, list[str], list[str] | None, list[str]]], slack_bits: int = 0, wide: frozenset[str] | None = None, orphans: str = "raise") -> tuple[dict[str, DataFrame], TreeMeta]:
    """Codes of a tree given by foreign keys, level by level under a virtual root.

    levels: (name, table, key columns, columns that refer to the keys above or None for the first level, total order).
    Returns every table with `code` and `depth`, each stored once, as later levels and joins read it again.  Levels named in
    `wide` have siblings numbered over many tasks; with None that is found out by counting.  Rows that refer to no key
    above raise UnplacedNodes; orphans='drop' leaves them out.
    """
    above: DataFrame | None = None
    above_key: list[str] = []
    placed: dict[str, DataFrame] = {}
    height = 1
    for depth, (name, table, key, refer, order) in enumerate(levels, 1):
        spread = None if wide is None else name in wide
        if refer is None:
            numbered = with_fanout(table.withColumn("one_", F.lit(0)), ["one_"], order, spread).drop("one_")
            alpha, level = place(F.lit(0), F.lit(0), F.col("ordinal"), F.col("fanout"), slack_bits)
        else:
            numbered = with_fanout(table, refer, order, spread)
            up = above.select(*[F.col(k).alias(f"up_{r}") for k, r in zip(above_key, refer)], F.col("alpha").alias("up_alpha"), F.col("level").alias("up_level"))
            numbered = numbered.join(up, [F.col(r) == F.col(f"up_{r}") for r in refer], "left")
            alpha, level = place(F.col("up_alpha"), F.col("up_level"), F.col("ordinal"), F.col("fanout"), slack_bits)
        spot = checkpointed(numbered.select(*table.columns, "ordinal", "fanout", alpha.alias("alpha"), level.alias("level"), F.lit(depth).alias("depth")))
        deepest, lost = spot.agg(F.max("level"), F.sum(F.col("alpha").isNull().cast("long"))).first()
        if lost:
            if orphans == "raise":
                raise UnplacedNodes(f"{lost} rows of {name} refer to no key above")
            spot = spot.where("alpha is not null")
        height = max(height, 1 + (deepest or 0))
        placed[name], above, above_key = spot, spot, key
    return {name: finish(df, height)[0] for name, df in placed.items()}, TreeMeta(height)


#: Bits of a calendar tree below its root: day of a month's 32 places, hour, minute, and the place within the minute.
CALENDAR_BITS = (("day", 5), ("hour", 5), ("minute", 6), ("event", 10))
CALENDAR_HEIGHT = 1 + sum(b for _, b in CALENDAR_BITS)


def calendar_alpha(ts: Column, seq: Column | int = 0) -> dict[str, Column]:
    """alpha of the day, hour, minute and event node of a time: fixed bits, so it needs no other row (and suits streams)."""
    day = (F.dayofmonth(ts) - 1).cast("long")
    hour = day * 32 + F.hour(ts)
    minute = hour * 64 + F.minute(ts)
    return {"day": day, "hour": hour, "minute": minute, "event": minute * 1024 + (F.lit(seq) if isinstance(seq, int) else seq)}


def encode_calendar(df: DataFrame, ts: str = "ts", seq: str | int = 0) -> DataFrame:
    """df plus day_code, hour_code, minute_code and code (the event's)."""
    alphas = calendar_alpha(F.col(ts), F.col(seq) if isinstance(seq, str) else seq)
    level = 0
    for name, bits in CALENDAR_BITS:
        level += bits
        df = df.withColumn("code" if name == "event" else f"{name}_code", code_of(alphas[name], level, CALENDAR_HEIGHT))
    return df


def merge_forest(nodes: DataFrame, height: int) -> tuple[DataFrame, TreeMeta]:
    """All trees of a forest (tree_id, code) under one super-root: `code` becomes global.

    Trees are numbered in order of tree_id by ranges, so that no task sees all of them.
    """
    trees = with_fanout(nodes.select("tree_id").distinct().withColumn("one_", F.lit(0)), ["one_"], ["tree_id"], wide=True).select("tree_id", F.col("ordinal").alias("tree_no_"))
    n = trees.count()
    bits = max(1, (n - 1).bit_length())
    if bits + height > MAX_HEIGHT:
        raise CodeSpaceExceeded(f"{n} trees of height {height} need {bits + height} levels")
    shifted = nodes.join(trees, "tree_id").withColumn("code", F.call_function("shiftleft", F.col("tree_no_"), F.lit(height)) + F.col("code")).drop("tree_no_")
    return shifted.select(*nodes.columns), TreeMeta(height + bits)


def split_forest(nodes: DataFrame, height: int) -> DataFrame:
    """The inverse: `tree_no` (the tree's number) and the code within the tree."""
    return nodes.withColumn("tree_no", F.call_function("shiftright", F.col("code"), F.lit(height))).withColumn("code", F.col("code").bitwiseAND(F.lit((1 << height) - 1)))


def free_slots(children: DataFrame, parent: list[str], slack_bits: int = 0) -> DataFrame:
    """(parent, used, places, next_slot): how many more children each parent can take without moving any code."""
    used = children.groupBy(*parent).agg(F.count("*").alias("used"), (F.max("ordinal") + 1).alias("next_slot"), F.max("fanout").alias("fanout"))
    return used.select(*parent, "used", F.call_function("shiftleft", F.lit(1).cast("long"), extra_levels(F.col("fanout"), slack_bits)).alias("places"), "next_slot")


def append_children(parents: DataFrame, slots: DataFrame, new: DataFrame, key: str, refer: str, order: list[str], height: int, slack_bits: int = 0) -> tuple[DataFrame, DataFrame]:
    """(coded, overflow): new children in their parents' free places, and those that no place is left for.

    parents: (key, alpha, level); slots: free_slots() by `refer`.  Existing codes never change; the caller re-encodes the
    subtrees of the overflow.
    """
    numbered = with_fanout(new, [refer], order).drop("fanout")
    at = numbered.join(slots, refer, "left").join(parents.select(F.col(key).alias(refer), F.col("alpha").alias("up_alpha"), F.col("level").alias("up_level")), refer)
    at = at.withColumn("slot", F.coalesce("next_slot", F.lit(0)) + F.col("ordinal")).withColumn("places", F.coalesce("places", power2(1 + slack_bits)))
    bits = F.length(F.bin(F.col("places"))) - 1
    coded = at.where("slot < places").withColumn("alpha", F.call_function("shiftleft", F.col("up_alpha"), bits) + F.col("slot")).withColumn("level", F.col("up_level") + bits)
    return coded.withColumn("code", code_of("alpha", "level", height)).select(*new.columns, "alpha", "level", "code"), at.where("slot >= places").select(*new.columns)


def power2(bits: int) -> Column:
    return F.lit(1 << bits).cast("long")


def audit_embedding(edges: DataFrame, codes: DataFrame) -> DataFrame:
    """(check, violations): codes are unique; every (code, parent_code) edge keeps its parent above it."""
    twice = codes.groupBy("code").count().where("count > 1").agg(F.count("*").alias("violations")).select(F.lit("unique").alias("check"), "violations")
    wrong = edges.where(~is_ancestor("parent_code", "code")).agg(F.count("*").alias("violations")).select(F.lit("parent_above").alias("check"), "violations")
    return twice.unionByName(wrong)


def virtual_ratio(codes: DataFrame, height: int) -> DataFrame:
    """(height, n_nodes, n_places): occupied against possible codes, by node height; nothing virtual is made."""
    return codes.groupBy(height_of("code").alias("height")).agg(F.count("*").alias("n_nodes")).withColumn("n_places", F.call_function("shiftleft", F.lit(1).cast("long"), F.lit(height - 1) - F.col("height")))


def alphas(df: DataFrame) -> DataFrame:
    return df.withColumn("alpha", alpha_of("code"))
