"""Uniform shuffle into shards of exact size by a hypergeometric communication matrix.

Rows are dealt into blocks by a hash.  Only the blocks' counts reach the driver, which draws how many rows of each block
go to each shard (multivariate hypergeometric, so all placements are equally likely and every shard gets its exact
size).  Each block then permutes its rows and cuts the permutation by its row of the matrix; after the exchange each
shard's rows are permuted again, in cells of a random key, so that no task ever holds a shard.
"""

from __future__ import annotations

import math

import numpy as np
from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F
from pyspark.sql import types as T

from .common import checkpointed, hashable, load, numbered


def draw_hypergeometric(rng: np.random.Generator, good: int, bad: int, drawn: int) -> int:
    """One draw of any size, exact to the precision of a double.

    Beyond the generator's own range, the chances relative to the mode's follow by ratios of neighbours; they are
    summed outward from the mode until they no longer count, and one uniform number picks among them.
    """
    if good + bad < 10**9:
        return int(rng.hypergeometric(good, bad, drawn)) if drawn and good else 0
    low, high = max(0, drawn - bad), min(good, drawn)
    mode = min(high, max(low, (drawn + 1) * (good + 1) // (good + bad + 2)))
    spread = drawn * (good / (good + bad)) * (bad / (good + bad))
    reach = 64 + int(12 * math.sqrt(spread))
    up = np.arange(mode, min(high, mode + reach), dtype=float)
    down = np.arange(mode, max(low, mode - reach), -1, dtype=float)
    above = np.cumprod((good - up) / (up + 1) * ((drawn - up) / (bad - drawn + up + 1)))
    below = np.cumprod(down / (good - down + 1) * ((bad - drawn + down) / (drawn - down + 1)))
    chances = np.concatenate([below[::-1], [1.0], above])
    total = np.cumsum(chances)
    return mode - len(below) + int(np.searchsorted(total, rng.random() * total[-1], "right"))


def communication_matrix(counts: list[int], sizes: list[int], seed: int) -> list[list[int]]:
    """Row b: how many rows of block b go to each shard.  Row sums are `counts`, column sums `sizes`."""
    rng, left, rest = np.random.default_rng(seed), list(sizes), sum(sizes)
    if sum(counts) != rest:
        raise ValueError("counts and sizes must have the same sum")
    matrix = []
    for n in counts:
        row, open_places, wanted = [], rest, n
        for j, free in enumerate(left):
            got = draw_hypergeometric(rng, free, open_places - free, wanted)
            row.append(got)
            open_places -= free
            wanted -= got
            left[j] -= got
        rest -= n
        matrix.append(row)
    return matrix


def shard(df: DataFrame, n_shards: int = 8, seed: int = 7, rows_per_block: int = 65_536) -> DataFrame:
    """df plus `shard` (int), `slot` (long, gapless from 0 in a shard): a uniform random placement, fixed by seed and rows.

    Sizes differ by one row at most.  Nulls hash as values, maps as their JSON; repeated rows are placed one by one; equal
    rows may trade places when a task runs again, which no result can show.  An empty table gives an empty result.  Columns
    of df named shard or slot are replaced; other names may hold anything.  Blocks number rows / rows_per_block (256 at
    least, fewer on tiny tables), so the driver holds that many counts times n_shards.  The rows are read twice: for
    their hashes, which are stored, and to be dealt.
    """
    spark = df.sparkSession
    df = df.drop("shard", "slot")
    wanted = df.columns
    df, names = numbered(df)
    keyed = df.withColumn("key", F.xxhash64(F.lit(seed), *[hashable(df, c) for c in names]))
    keys = checkpointed(keyed.select("key"))
    n = keys.count()
    blocks = max(1, min(max(n // 256, 1), max(256, n // rows_per_block)))
    cells = max(1, blocks // n_shards)
    in_block = lambda rows: rows.withColumn("block", F.pmod(F.col("key"), F.lit(blocks)))
    counts = {r[0]: r[1] for r in in_block(keys).groupBy("block").count().collect()}
    sizes = [n // n_shards + (j < n % n_shards) for j in range(n_shards)]
    matrix = communication_matrix([counts.get(b, 0) for b in range(blocks)], sizes, seed)
    cuts = spark.createDataFrame([(b, [int(x) for x in np.cumsum(row)]) for b, row in enumerate(matrix)], T.StructType([T.StructField("block", T.LongType()), T.StructField("cuts", T.ArrayType(T.LongType()))]))

    def placed(rows: DataFrame) -> DataFrame:
        mixed = in_block(rows).withColumn("rank", F.expr(f"row_number() OVER (PARTITION BY block ORDER BY xxhash64(key, {seed + 1}), key)"))
        cut = mixed.join(cuts, "block").withColumn("shard", F.size(F.filter("cuts", lambda c: c < F.col("rank"))).cast("int"))
        return cut.withColumn("key", F.xxhash64(F.col("key"), F.lit(seed + 2))).withColumn("cell", F.pmod(F.col("key"), F.lit(cells))).drop("cuts", "rank", "block")

    filled = placed(keys).groupBy("shard", "cell").count()
    offsets = filled.select("shard", "cell", F.expr("coalesce(sum(count) OVER (PARTITION BY shard ORDER BY cell ROWS BETWEEN UNBOUNDED PRECEDING AND 1 PRECEDING), 0)").alias("before"))
    ranked = placed(keyed).withColumn("rank", F.expr(f"row_number() OVER (PARTITION BY shard, cell ORDER BY xxhash64(key, {seed + 3}), key)"))
    slot = (F.col("before") + F.col("rank") - 1).cast("long")
    return ranked.join(offsets, ["shard", "cell"]).select(*names, "shard", slot.alias("slot")).toDF(*wanted, "shard", "slot")


def op7_sharding(spark: SparkSession, sf_dir: str) -> DataFrame:
    """Every document in shards 0 to 7; sizes one row apart at most (law `rows`)."""
    octets = F.coalesce(F.octet_length("text"), F.lit(0)).cast("long")
    crc = F.crc32(F.coalesce(F.col("text"), F.lit("")).cast("binary"))
    facts = load(spark, sf_dir, "documents").select("doc_id", (octets + 1).alias("size"), crc.alias("text_crc32"))
    return shard(facts).select("doc_id", "size", "text_crc32", F.lit("rows").alias("law"), "shard", "slot", F.lit(None).cast("int").alias("grown_shard"))
