"""Streaming forms.  Event times are cast to timestamps, which watermarks need."""

from __future__ import annotations

from collections.abc import Iterator

import pandas as pd
from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F
from pyspark.sql.streaming.state import GroupState, GroupStateTimeout

from ..functions.codes import ancestor_at, ancestors_of, code_of, height_of
from ..joins.common import ancestors_side, descendants_side, shared_folder
from ..operators.encode import encode_calendar


def event_stream(spark: SparkSession, sf_dir: str, files_a_batch: int | None = 1) -> DataFrame:
    """events as a file stream with calendar codes and a timestamp `at`; files_a_batch=None: what there is comes as one batch."""
    path = f"{sf_dir}/events.parquet"
    reader = spark.readStream.schema(spark.read.parquet(path).schema)
    if files_a_batch is not None:
        reader = reader.option("maxFilesPerTrigger", files_a_batch)
    at = spark._jvm.org.apache.hadoop.fs.Path(path)
    if at.getFileSystem(spark._jsc.hadoopConfiguration()).getFileStatus(at).isFile():
        # A file source watches folders.
        raw = reader.option("pathGlobFilter", "events.parquet").parquet(sf_dir)
    else:
        raw = reader.parquet(path)
    return encode_calendar(raw.withColumn("at", F.col("ts").cast("timestamp")))


def stream_contained(A: DataFrame, D_stream: DataFrame, heights: list[int]) -> DataFrame:
    """Static ancestors against a stream of coded rows, append mode, no state: an equi-join on exploded ancestors."""
    below = descendants_side(D_stream).withColumn("__d_key", F.explode(ancestors_of("d_code", heights)))
    return ancestors_side(A).join(below, F.col("a_code") == F.col("__d_key")).drop("__d_key")


def stream_stream_contain(A_stream: DataFrame, D_stream: DataFrame, h: int, late: str = "10 minutes", marked: bool = False) -> DataFrame:
    """Ancestors of height h as a stream with (code, start_at, end_at), against rows with (code, at): rows leave the state when
    the watermark has passed their ancestor's end.  marked=True: the ancestors have a watermark on start_at already."""
    a = ancestors_side(A_stream)
    a = a if marked else a.withWatermark("a_start_at", late)
    d = descendants_side(D_stream.where(height_of("code") < h)).withWatermark("d_at", late).withColumn("__d_key", ancestor_at("d_code", h))
    return a.join(d, (F.col("a_code") == F.col("__d_key")) & (F.col("d_at") >= F.col("a_start_at")) & (F.col("d_at") < F.col("a_end_at"))).drop("__d_key")


def windowed_descendants(D_stream: DataFrame, width: str = "1 hour", slide: str | None = None, late: str = "10 minutes") -> DataFrame:
    """(window, n): tumbling windows, or sliding ones; a tumbling hour equals the calendar tree's hour node."""
    return D_stream.withWatermark("at", late).groupBy(F.window("at", width, slide) if slide else F.window("at", width)).agg(F.count("*").alias("n"))


def session_descendants(D_stream: DataFrame, key: str, gap: str = "30 minutes", late: str = "10 minutes") -> DataFrame:
    return D_stream.withWatermark("at", late).groupBy(F.session_window("at", gap), key).agg(F.count("*").alias("n"))


def dedup_nodes(stream: DataFrame, late: str = "1 hour") -> DataFrame:
    """Each (tree_id, code) once within the watermark."""
    keys = [c for c in ("tree_id", "code") if c in stream.columns]
    return stream.withWatermark("at", late).dropDuplicatesWithinWatermark(keys)


def running_descendant_count(D_stream: DataFrame, h: int) -> DataFrame:
    """(code, n) by ancestors of height h, for update or complete mode."""
    return D_stream.where(height_of("code") <= h).groupBy(ancestor_at("code", h).alias("code")).agg(F.count("*").alias("n"))


def append_children_stream(new: DataFrame, height: int) -> DataFrame:
    """(parent_code, up_alpha, up_level, bits, child) rows as (parent_code, child, slot, alpha, level, overflow).

    State is each parent's next free slot.  A batch's children take theirs in order of `child`; they come in several frames,
    so a task holds one parent's rows of one batch.  Children that find none are marked overflow: their subtree is to be encoded
    anew by the batch path; no code that was given changes.
    """

    def place(key: tuple, frames: Iterator[pd.DataFrame], state: GroupState) -> Iterator[pd.DataFrame]:
        slot = state.get[0] if state.exists else 0
        rows = pd.concat(list(frames)).sort_values("child", kind="stable")
        slots = range(slot, slot + len(rows))
        slot += len(rows)
        yield pd.DataFrame({"parent_code": key[0], "child": rows["child"].to_numpy(), "slot": list(slots), "alpha": [(int(a) << int(b)) + s for a, b, s in zip(rows["up_alpha"], rows["bits"], slots)], "level": (rows["up_level"] + rows["bits"]).to_numpy(), "overflow": [s >= 1 << int(b) for s, b in zip(slots, rows["bits"])]})
        state.update((slot,))

    out = new.groupBy("parent_code").applyInPandasWithState(place, "parent_code long, child long, slot long, alpha long, level int, overflow boolean", "next long", "append", GroupStateTimeout.NoTimeout)
    return out.withColumn("code", F.when(~F.col("overflow"), code_of("alpha", "level", height)))


def run_to_end(stream: DataFrame, name: str, mode: str = "append") -> DataFrame:
    """Run a stream over what there is now and give what it wrote."""
    spark = stream.sparkSession
    out, state = shared_folder(spark, name), shared_folder(spark, f"{name}-state")
    if mode == "append":
        stream.writeStream.format("parquet").option("path", out).option("checkpointLocation", state).trigger(availableNow=True).start().awaitTermination()
    else:
        def keep(batch: DataFrame, number: int) -> None:
            batch.write.mode("overwrite").parquet(out)

        stream.writeStream.outputMode(mode).option("checkpointLocation", state).trigger(availableNow=True).foreachBatch(keep).start().awaitTermination()
    return spark.read.parquet(out)
