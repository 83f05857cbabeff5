"""Prefix strings for trees too deep for long codes, and their join."""

from __future__ import annotations

from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from ..operators.encode import checkpointed, extra_levels, with_fanout
from .common import sided


def encode_wide(nodes: DataFrame, order: list[str] | None = None) -> DataFrame:
    """(tree_id, node_id, parent_id, ...) rows plus depth and `prefix`: the path of binary digits that the code would have.

    A prefix grows with the depth, not with 64 bits; the same placement as for codes, one join and checkpoint a depth.
    """
    kids = with_fanout(nodes, ["tree_id", "parent_id"], order or ["node_id"], None)
    front = checkpointed(kids.where("parent_id is null").select("*", F.lit(0).alias("depth"), F.lit("").alias("prefix")))
    done, rest = front, kids.where("parent_id is not null")
    while not front.isEmpty():
        up = front.select(F.col("tree_id").alias("t_"), F.col("node_id").alias("p_"), F.col("prefix").alias("x_"), F.col("depth").alias("d_"))
        below = rest.join(up, (F.col("tree_id") == F.col("t_")) & (F.col("parent_id") == F.col("p_")))
        digits = F.call_function("lpad", F.bin("ordinal"), extra_levels(F.col("fanout")), F.lit("0"))
        front = checkpointed(below.select(*kids.columns, (F.col("d_") + 1).alias("depth"), F.concat("x_", digits).alias("prefix")))
        done = done.unionByName(front)
    return done


def prefix_equi_join(A: DataFrame, D: DataFrame, on_tree: bool = False) -> DataFrame:
    """Pairs of sides with `prefix` strings: each d emits its prefixes of the lengths that A has, and one equi-join does."""
    lengths = sorted(r[0] for r in A.where("prefix is not null").select(F.length("prefix")).distinct().collect())
    d = sided(D.where("prefix is not null"), "d")
    at = F.filter(F.array(*[F.lit(n) for n in lengths or [0]]), lambda n: n < F.length("d_prefix"))
    below = d.withColumn("__d_key", F.explode(F.transform(at, lambda n: F.substring(F.col("d_prefix"), F.lit(1), n))))
    on = [F.col("a_prefix") == F.col("__d_key"), *([F.col("a_tree_id") == F.col("d_tree_id")] if on_tree else [])]
    return sided(A, "a").join(below, on).drop("__d_key")
