"""The in-order code of a perfect binary tree's nodes, as built-in column expressions.

In a tree of height H the codes are 1 .. 2^H - 1 in in-order.  A node's height is the number of its code's trailing
zeros (leaves have 0), its level is counted from the root (which has 0).  H may be 62 at most: shifts stay in 64 bits.
"""

from __future__ import annotations

from pyspark.sql import Column, DataFrame
from pyspark.sql import functions as F

MAX_HEIGHT = 62
ColumnLike = Column | str | int


def _c(x: ColumnLike) -> Column:
    return F.lit(x).cast("long") if isinstance(x, int) else F.col(x) if isinstance(x, str) else x


def _n(x: ColumnLike) -> Column:
    """A shift amount."""
    return F.lit(x) if isinstance(x, int) else _c(x).cast("int")


def _left(x: Column, by: Column) -> Column:
    return F.call_function("shiftleft", x, by)


def _right(x: Column, by: Column) -> Column:
    return F.call_function("shiftright", x, by)


def power(h: ColumnLike) -> Column:
    """2^h as a long."""
    return _left(F.lit(1).cast("long"), _n(h))


def height_of(code: ColumnLike) -> Column:
    c = _c(code)
    return F.bit_count(c.bitwiseAND(-c) - 1).cast("int")


def level_of(code: ColumnLike, height: int) -> Column:
    return F.lit(height - 1) - height_of(code)


def ancestor_at(code: ColumnLike, h: ColumnLike) -> Column:
    """The node at height h on the path from code to the root; the node itself at its own height.

    Below the node's height it gives some descendant: callers guard with height_of.
    """
    up = _n(h) + 1
    return _left(_right(_c(code), up), up) + power(h)


def code_of(alpha: ColumnLike, level: ColumnLike, height: int) -> Column:
    """The code of the alpha-th node (from 0) of a level."""
    return _left(_c(alpha) * 2 + 1, F.lit(height - 1) - _n(level))


def alpha_of(code: ColumnLike) -> Column:
    return _right(_c(code), height_of(code) + 1)


def topdown_of(code: ColumnLike, height: int) -> Column:
    return F.struct(alpha_of(code).alias("alpha"), level_of(code, height).alias("level"))


def is_ancestor(a: ColumnLike, d: ColumnLike, strict: bool = True) -> Column:
    """Whether a is above d.  The height guard keeps out self pairs and pairs the wrong way round."""
    above = (height_of(a) > height_of(d)) & (_c(a) == ancestor_at(d, height_of(a)))
    return above if strict else above | (_c(a) == _c(d))


def region_of(code: ColumnLike) -> Column:
    """(start_pos, end_pos): the least and the greatest code in the node's subtree."""
    half = power(height_of(code)) - 1
    return F.struct((_c(code) - half).alias("start_pos"), (_c(code) + half).alias("end_pos"))


def start_of(code: ColumnLike) -> Column:
    return _c(code) - (power(height_of(code)) - 1)


def end_of(code: ColumnLike) -> Column:
    return _c(code) + (power(height_of(code)) - 1)


def region_contains(a: ColumnLike, d: ColumnLike, mode: str = "point") -> Column:
    """Containment by regions.  point and nonstrict are exact; strict_literal misses nodes that share an end with a."""
    x, y = _c(a), _c(d)
    if mode == "point":
        return y.between(start_of(x), end_of(x)) & (x != y)
    if mode == "nonstrict":
        return (start_of(x) <= start_of(y)) & (end_of(y) <= end_of(x)) & (x != y)
    if mode == "strict_literal":
        return (start_of(x) < start_of(y)) & (end_of(y) < end_of(x))
    raise ValueError(f"unknown mode {mode!r}")


def prefix_of(code: ColumnLike, height: int) -> Column:
    """The path from the root as binary digits, one a level: the root's is empty."""
    level = level_of(code, height)
    return F.when(level == 0, "").otherwise(F.call_function("lpad", F.bin(alpha_of(code)), level, F.lit("0")))


def prefix_contains(p: Column, q: Column) -> Column:
    return F.startswith(q, p) & (p != q)


def ancestors_of(code: ColumnLike, heights: list[int]) -> Column:
    """The nodes above code at those of the given heights that are above its own."""
    at = F.filter(F.array(*[F.lit(h) for h in heights]), lambda h: h > height_of(code))
    return F.transform(at, lambda h: ancestor_at(code, h))


def subtree_of(code: ColumnLike, level: int, height: int) -> Column:
    """Which of the 2^level subtrees the node's leftmost leaf lies in; for nodes at or below the level, their own."""
    return _right(start_of(code), F.lit(height - level))


def lca_of(x: ColumnLike, y: ColumnLike) -> Column:
    """The lowest node above or equal to both."""
    a, b = _c(x), _c(y)
    apart = a.bitwiseXOR(b)
    bits = F.when(apart == 0, F.lit(0)).otherwise(F.length(F.bin(apart)))
    return ancestor_at(a, F.greatest(bits - 1, height_of(a), height_of(b)))


def embedding_distance(x: ColumnLike, y: ColumnLike) -> Column:
    """Edges between the two nodes in the binary tree."""
    return 2 * height_of(lca_of(x, y)) - height_of(x) - height_of(y)


def siblings_between(x: ColumnLike, y: ColumnLike) -> Column:
    """How many places of their level lie between two nodes of one level; null for nodes of different levels."""
    return F.when(height_of(x) == height_of(y), F.greatest(F.abs(alpha_of(x) - alpha_of(y)) - 1, F.lit(0).cast("long")))


def validate_codes(df: DataFrame, height: int, code: str = "code") -> DataFrame:
    """(issue, n): null codes, codes out of 1 .. 2^height - 1, codes that occur more than once."""
    c = F.col(code)
    counts = df.groupBy(c.alias("c")).agg(F.count("*").alias("n"))
    issue = F.when(F.col("c").isNull(), "null").when((F.col("c") < 1) | (F.col("c") > (1 << height) - 1), "out_of_range").when(F.col("n") > 1, "duplicate")
    return counts.withColumn("issue", issue).where("issue is not null").groupBy("issue").agg(F.sum("n").alias("n"))


def required_height(df: DataFrame, code: str = "code") -> DataFrame:
    return df.agg(F.coalesce(F.max(F.length(F.bin(code))), F.lit(0)).cast("int").alias("height"))


def scheme_footprint(df: DataFrame, height: int, code: str = "code") -> DataFrame:
    """(scheme, bytes, local_convertible): what the codes, regions and prefixes of df take."""
    bits = F.sum(level_of(code, height).cast("long"))
    row = df.agg((F.count(code) * 8).alias("in_order"), (F.count(code) * 16).alias("region"), F.coalesce(F.floor((bits + 7 * F.count(code)) / 8), F.lit(0)).cast("long").alias("prefix"))
    return row.select(F.explode(F.array(*[F.struct(F.lit(s).alias("scheme"), F.col(s).alias("bytes"), F.lit(s == "in_order").alias("local_convertible")) for s in ("in_order", "region", "prefix")])).alias("x")).select("x.*")
