"""Parts that the joins share: sides, keys, join forms, kernels' plumbing.

A side is a DataFrame with a long `code` (and `tree_id` for forests) and any payload.  Pairs have the ancestor's columns
as a_*, the descendant's as d_*.  Sides are multisets: each row pairs.  Null codes match nothing.
"""

from __future__ import annotations

import tempfile
import uuid

from pyspark.sql import Column, DataFrame, SparkSession
from pyspark.sql import functions as F

from ..functions.codes import ancestor_at, ancestors_of, height_of

def checkpoint_folder(spark: SparkSession) -> str:
    """The folder that the cluster names in spark.checkpoint.dir; a temporary one only where a single machine runs it all."""
    sc = spark.sparkContext
    named = sc._jsc.sc().getCheckpointDir()
    if named.isDefined():
        return named.get()
    folder = spark.conf.get("spark.checkpoint.dir", None) or sc.getConf().get("spark.checkpoint.dir")
    if not folder:
        if not sc.master.startswith("local"):
            raise RuntimeError("set spark.checkpoint.dir to a folder that the driver and all executors share")
        folder = tempfile.mkdtemp(prefix="treejoin-ckpt-")
    sc.setCheckpointDir(folder)
    return sc._jsc.sc().getCheckpointDir().get()


def shared_folder(spark: SparkSession, name: str) -> str:
    """A new folder under the cluster's checkpoint folder."""
    return f"{checkpoint_folder(spark).rstrip('/')}/{name}-{uuid.uuid4().hex}"


def checkpointed(df: DataFrame) -> DataFrame:
    """df with its lineage cut, in the shared folder."""
    checkpoint_folder(df.sparkSession)
    return df.checkpoint(eager=True)


HOWS = ("inner", "left_semi", "left_anti", "left_outer", "desc_semi", "desc_anti", "count")


def sided(df: DataFrame, side: str) -> DataFrame:
    return df.select([F.col(f"`{c}`").alias(f"{side}_{c}") for c in df.columns])


def ancestors_side(A: DataFrame) -> DataFrame:
    return sided(A.where("code is not null"), "a")


def descendants_side(D: DataFrame) -> DataFrame:
    return sided(D.where("code is not null"), "d")


def distinct_heights(A: DataFrame) -> list[int]:
    """The heights that occur in A: 62 numbers at most."""
    return sorted(r[0] for r in A.where("code is not null").select(height_of("code").alias("h")).distinct().collect())


def same_tree(on_tree: bool) -> list[Column]:
    return [F.col("a_tree_id") == F.col("d_tree_id")] if on_tree else []


def pruned(A: DataFrame, D: DataFrame, how: str) -> tuple[DataFrame, DataFrame]:
    """Sides without what the form of the join doesn't return."""
    ids = ["tree_id"] if "tree_id" in A.columns and "tree_id" in D.columns else []
    if how in ("left_semi", "left_anti"):
        D = D.select(*ids, "code", *([] if "depth" not in D.columns else ["depth"]))
    return A, D


def as_form(pairs_of, A: DataFrame, D: DataFrame, how: str, on_tree: bool) -> DataFrame:
    """Any form of a join from pairs_of(A, D), which gives the inner pairs.

    Semi and anti joins need each row once, however many partners it has: the partners' codes decide, so the rows are
    matched against the distinct codes that occur in pairs, and repeated rows stay.
    """
    if how == "inner":
        return pairs_of(A, D)
    ids = ["tree_id"] if on_tree else []
    slim = lambda df: df.select(*ids, "code", *[c for c in ("depth",) if c in df.columns])
    if how == "count":
        one = pairs_of(slim(A), slim(D).withColumn("one", F.lit(1)))
        return one.groupBy(*[F.col(f"a_{c}").alias(c) for c in (*ids, "code")]).agg(F.count("*").alias("n"))
    if how in ("left_semi", "left_anti", "left_outer"):
        if how == "left_outer":
            found = pairs_of(A, D)
            alone = as_form(pairs_of, A, D, "left_anti", on_tree)
            blank = [F.lit(None).cast(f.dataType).alias(f"d_{f.name}") for f in D.schema.fields]
            return found.unionByName(sided(alone, "a").select("*", *blank))
        side, other, rest = "a", A, D
    elif how in ("desc_semi", "desc_anti"):
        side, other, rest = "d", D, A
    else:
        raise ValueError(f"how must be one of {HOWS}")
    few = (slim(A).distinct(), slim(D).distinct())
    keys = [*ids, "code", *[c for c in ("depth",) if c in other.columns]]
    hit = pairs_of(*few).select(*[F.col(f"{side}_{k}").alias(f"k_{k}") for k in keys]).distinct()
    match = [F.col(k).eqNullSafe(F.col(f"k_{k}")) if k == "depth" else F.col(k) == F.col(f"k_{k}") for k in keys]
    return other.join(hit, match, "left_anti" if how.endswith("anti") else "left_semi")


def probe_keys(D: DataFrame, heights: list[int], key: str = "__d_key") -> DataFrame:
    """D's rows with the code of each node above them at the given heights: one row for each, made in the map stage.

    Rows that are as high as all the heights go before any exchange.
    """
    low = D.where(height_of("d_code") < max(heights, default=0))
    if len(heights) == 1:
        return low.withColumn(key, ancestor_at("d_code", heights[0]))
    return low.withColumn(key, F.explode(ancestors_of("d_code", heights)))


def hinted(df: DataFrame, hint: str | None) -> DataFrame:
    return df.hint(hint) if hint else df
