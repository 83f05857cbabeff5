"""SimHash near-duplicates by meet-in-the-middle ball hashing.

Two fingerprints at most r bits apart have a common point at most r/2 bits from each.  So every distinct fingerprint
emits its ball of radius r/2; points are shuffled; fingerprints that meet at a point are verified and linked.  A point's
bucket holds distinct fingerprints of one ball, so its size is bounded by the radius and never by the data.
"""

from __future__ import annotations

from itertools import combinations

import numpy as np
import xxhash
from pyspark.sql import DataFrame, SparkSession, Window
from pyspark.sql import functions as F
from pyspark.sql import types as T

from .common import checkpointed, load, map_texts, numbered, place_of
from .graph import connected_components

SEED = 42
_CHUNK = 1 << 15


def fingerprint(text: str | None, width: int = 3) -> int:
    """64 bits, unsigned: a bit is set if over half of the hashes of the text's word shingles have it.

    Words are lower-cased in A-Z only.  A text with fewer words than `width` is one shingle; without words it gives 0.
    """
    words = (text or "").encode("utf-8", "surrogatepass").lower().split()
    if not words:
        return 0
    n = max(1, len(words) - width + 1)
    total = np.zeros(64, dtype=np.int64)
    digest, join = xxhash.xxh64_intdigest, b" ".join
    for at in range(0, n, _CHUNK):
        part = words[at : at + _CHUNK + width - 1]
        if n == 1:
            hashes = [digest(join(part), SEED)]
        else:
            hashes = [digest(join(s), SEED) for s in zip(*(part[k:] for k in range(width)))]
        bits = np.unpackbits(np.array(hashes, dtype="<u8").view(np.uint8).reshape(-1, 8), axis=1, bitorder="little")
        total += bits.sum(axis=0, dtype=np.int64)
    return int(np.packbits(2 * total > n, bitorder="little").view("<u8")[0])


def fingerprints(docs: DataFrame, width: int = 3, id_col: str = "doc_id", text_col: str = "text") -> DataFrame:
    """doc_id, fp (long, the 64 bits as a signed number) of every whole text, nulls as empty; rows stay in place."""

    def each(texts: list) -> dict:
        return {"fp": [(f := fingerprint(t, width)) - (f >> 63 << 64) for t in texts]}

    return map_texts(docs, [T.StructField("fp", T.LongType())], each, id_col, text_col)


def ball(radius: int) -> list[int]:
    """The signed masks of up to `radius` set bits: a fingerprint's ball is its exclusive or with each."""
    masks = [sum(1 << b for b in bits) for k in range(radius + 1) for bits in combinations(range(64), k)]
    return [m - (m >> 63 << 64) for m in masks]


def links(fps: DataFrame, radius: int = 2) -> DataFrame:
    """Pairs (a, b) of distinct fingerprints that connect all those at most `radius` bits apart.

    For an even radius any two fingerprints that meet are in reach of each other, so each is linked to the one before it
    in its bucket: linear output, no link lost.  For an odd radius all pairs of the bounded bucket are verified.
    """
    distinct = fps.select("fp").distinct()
    # Dealt by what the balls will make, not by the few bytes that there are before: about a million points a task.
    balls = -(-distinct.count() * len(ball((radius + 1) // 2)) // 1_000_000)
    distinct = distinct.repartition(max(1, balls), "fp")
    points = distinct.select("fp", F.explode(F.transform(F.array(*map(F.lit, ball((radius + 1) // 2))), lambda m: F.col("fp").bitwiseXOR(m))).alias("point"))
    if radius % 2:
        other = points.withColumnRenamed("fp", "b")
        found = points.withColumnRenamed("fp", "a").join(other, "point").where("a > b").select("a", "b")
    else:
        before = F.lag("fp").over(Window.partitionBy("point").orderBy("fp"))
        found = points.select(F.col("fp").alias("a"), before.alias("b")).where("b is not null")
    return found.where(F.bit_count(F.col("a").bitwiseXOR(F.col("b"))) <= radius).distinct()


def near_duplicates(docs: DataFrame, width: int = 3, radius: int = 2, id_col: str = "doc_id", text_col: str = "text") -> DataFrame:
    """doc_id, fp (long), component_id: the least doc_id that can be reached over links of `radius` bits or fewer.

    Exact copies share a fingerprint and are aggregated before anything is emitted.  Texts without words have fingerprint
    zero and link like any other.  Repeated ids give a row each; a null id never is a component's name unless
    it has no other.  An empty table gives an empty result.
    """
    fps = checkpointed(fingerprints(docs, width, id_col, text_col))
    firsts = checkpointed(fps.groupBy("fp").agg(F.min("doc_id").alias("first_id")))
    roots = connected_components(links(firsts, radius))
    rooted = firsts.join(roots, F.col("fp") == F.col("node"), "left").select("fp", "first_id", F.coalesce("root", "fp").alias("root"))
    named = rooted.groupBy("root").agg(F.min("first_id").alias("component_id"))
    of = checkpointed(rooted.join(named, "root").select("fp", "component_id"))
    return fps.join(of, "fp").select("doc_id", "fp", "component_id")


def keep_one(docs: DataFrame, width: int = 3, radius: int = 2, id_col: str = "doc_id", text_col: str = "text") -> DataFrame:
    """The rows of docs, all columns, that stand for their component: those with its least id.

    Rows that repeat an id count as one group of their own; one of them stays.  Rows without an id stay as they are:
    nothing could name them.
    """
    found = near_duplicates(docs, width, radius, id_col, text_col)
    keeper = checkpointed(found.where("doc_id = component_id").groupBy("doc_id").agg(F.count("*").alias("n")))
    wanted = docs.columns
    rows, names = numbered(docs)
    own = names[place_of(docs, id_col)]
    ids = lambda which: keeper.where(which).select(F.col("doc_id").alias("keeper"))
    named = rows.where(F.col(own).isNotNull())
    single = named.join(ids("n = 1"), F.col(own) == F.col("keeper"), "left_semi")
    repeated = named.join(ids("n > 1"), F.col(own) == F.col("keeper"), "left_semi").dropDuplicates([own])
    return single.unionByName(repeated).unionByName(rows.where(F.col(own).isNull())).toDF(*wanted)


def op6_simhash_near_dedup(spark: SparkSession, sf_dir: str) -> DataFrame:
    """Fingerprint and component of every whole document."""
    found = near_duplicates(load(spark, sf_dir, "documents"))
    return found.select("doc_id", F.lpad(F.lower(F.hex("fp")), 16, "0").alias("fingerprint"), "component_id")
