"""Sixteen pairs of node sets with given sizes, heights and result counts, made from dense row numbers by bijections."""

from __future__ import annotations

from dataclasses import dataclass

from pyspark.sql import Column, DataFrame, SparkSession
from pyspark.sql import functions as F

from ..functions.codes import power
from .tables import load_table

#: An odd multiplier: times it, modulo a power of two, is a bijection on slots.
SPREAD = 2_654_435_761
SLOT_BITS, LOWEST = 21, 10


@dataclass(frozen=True)
class Shape:
    """Heights of both sides, which side is large, results per ancestor, and how many ancestors nest in a slot."""

    a_heights: int
    d_heights: int
    a_large: bool
    d_large: bool
    ratio: float
    chain: int = 1


# Heights and results per ancestor of the published sets.
SHAPES = {
    "SLLH": Shape(1, 1, True, True, 0.906192),
    "SLSH": Shape(1, 1, True, False, 0.008842),
    "SSLH": Shape(1, 1, False, True, 1.8596),
    "SSSH": Shape(1, 1, False, False, 0.9088),
    "SLLL": Shape(1, 1, True, True, 0.094426),
    "SLSL": Shape(1, 1, True, False, 0.000363),
    "SSLL": Shape(1, 1, False, True, 0.0385),
    "SSSL": Shape(1, 1, False, False, 0.0801),
    "MLLH": Shape(2, 6, True, True, 0.941056),
    "MLSH": Shape(9, 9, True, False, 0.018758, 2),
    "MSLH": Shape(2, 7, False, True, 1.2263),
    "MSSH": Shape(7, 9, False, False, 0.8692),
    "MLLL": Shape(3, 7, True, True, 0.045315),
    "MLSL": Shape(7, 5, True, False, 0.000338),
    "MSLL": Shape(7, 4, False, True, 0.0326),
    "MSSL": Shape(3, 2, False, False, 0.0784),
}


@dataclass(frozen=True)
class Sizes:
    n_a: int
    n_d: int
    slots: int
    bits: int
    matched: int
    near: int

    @property
    def height(self) -> int:
        return self.bits + SLOT_BITS

    @property
    def free(self) -> int:
        return (1 << self.bits) - self.slots


def sizes(name: str, large: int, small: int) -> Sizes:
    s = SHAPES[name]
    n_a, n_d = (large if s.a_large else small), (large if s.d_large else small)
    slots = n_a // s.chain
    matched = round(n_a * s.ratio) // s.chain
    near = min((n_d - matched) // 4, slots // s.a_heights) if s.a_heights > 1 else 0
    return Sizes(slots * s.chain, n_d, slots, (slots + n_d).bit_length(), matched, near)


def base_of(q: Column, bits: int) -> Column:
    return F.call_function("shiftleft", (q * SPREAD).bitwiseAND(F.lit((1 << bits) - 1)), F.lit(SLOT_BITS))


def ancestors(spark: SparkSession, name: str, z: Sizes) -> DataFrame:
    s = SHAPES[name]
    q, k = F.floor(F.col("id") / s.chain).cast("long"), F.col("id") % s.chain
    return spark.range(z.n_a).select(F.col("id").alias("row"), (base_of(q, z.bits) + power(LOWEST + (q + k) % s.a_heights)).alias("code"))


def descendants(spark: SparkSession, name: str, z: Sizes) -> DataFrame:
    s, j = SHAPES[name], F.col("id")
    own = power(j % s.d_heights)
    place = lambda q, t: base_of(q, z.bits) + (2 * t + 1) * own
    under = place(j % z.slots, F.floor(j / z.slots).cast("long"))
    jn = j - z.matched
    beside = base_of(jn * s.a_heights, z.bits) + power(LOWEST + s.a_heights - 1) + own
    jf = j - z.matched - z.near
    alone = place(F.lit(z.slots) + jf % z.free, F.floor(jf / z.free).cast("long"))
    return spark.range(z.n_d).select(j.alias("row"), F.when(j < z.matched, under).when(j < z.matched + z.near, beside).otherwise(alone).alias("code"))


def synthetic_pair(spark: SparkSession, sf_dir: str, name: str, large: int | None = None) -> tuple[DataFrame, DataFrame, int]:
    """(A, D, tree height): large sides have as many rows as lineitem, small ones a hundredth."""
    large = load_table(spark, sf_dir, "lineitem").count() if large is None else large
    z = sizes(name, large, large // 100)
    return ancestors(spark, name, z), descendants(spark, name, z), z.height


def pair_sql(name: str, n: str = "(SELECT count(*) FROM lineitem)") -> str:
    """The same sets as SQL: CTEs z, a(code, h), d(code, h)."""
    s = SHAPES[name]
    large = lambda yes: "n" if yes else "n // 100"
    near = f"least((nd - m) // 4, ns // {s.a_heights})" if s.a_heights > 1 else "0"
    return f"""
z0 AS (SELECT {n}::BIGINT AS n),
z1 AS (SELECT ({large(s.a_large)}) // {s.chain} AS ns, ({large(s.d_large)})::BIGINT AS nd, round_even(({large(s.a_large)}) * {s.ratio}::DOUBLE, 0)::BIGINT // {s.chain} AS m FROM z0),
z AS (SELECT *, {near} AS near, (1::BIGINT << length(bin(ns + nd))::INT) AS slots FROM z1),
a AS (SELECT ((q * {SPREAD}) % slots) * {1 << SLOT_BITS} + (1::BIGINT << h::INT) AS code, h FROM (SELECT i // {s.chain} AS q, {LOWEST} + ((i // {s.chain} + i % {s.chain}) % {s.a_heights}) AS h, slots FROM z, range(ns * {s.chain}) r(i))),
d AS (SELECT CASE WHEN j < m THEN (((j % ns) * {SPREAD}) % slots) * {1 << SLOT_BITS} + (2 * (j // ns) + 1) * (1::BIGINT << h::INT)
  WHEN j < m + near THEN (((j - m) * {s.a_heights} * {SPREAD}) % slots) * {1 << SLOT_BITS} + {1 << (LOWEST + s.a_heights - 1)} + (1::BIGINT << h::INT)
  ELSE (((ns + (j - m - near) % (slots - ns)) * {SPREAD}) % slots) * {1 << SLOT_BITS} + (2 * ((j - m - near) // (slots - ns)) + 1) * (1::BIGINT << h::INT) END AS code, h
  FROM (SELECT j, j % {s.d_heights} AS h, ns, m, near, slots FROM z, range(nd) r(j)))"""
