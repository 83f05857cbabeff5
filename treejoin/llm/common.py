"""Helpers shared by the training-data operators: tables, checkpoints, Arrow passes, bounded samples."""

from __future__ import annotations

import os
import tempfile
import uuid
import zipfile
from collections.abc import Callable, Iterator

import pyarrow as pa
import pyarrow.compute as pc
from pyspark.sql import Column, DataFrame, SparkSession
from pyspark.sql import functions as F
from pyspark.sql import types as T

#: The five whitespace characters that separate words, next to the blank.
WORD_SPLIT = r"[\x20\x09-\x0D]+"

_shipped: set[str] = set()


def load(spark: SparkSession, sf_dir: str, name: str) -> DataFrame:
    return spark.read.parquet(f"{sf_dir}/{name}.parquet")


def ship(spark: SparkSession) -> None:
    """Hand this package to the Python workers, once a session, so that they need no install."""
    sc = spark.sparkContext
    if sc.applicationId in _shipped:
        return
    root = os.path.dirname(os.path.dirname(os.path.abspath(__file__)))
    path = os.path.join(os.path.realpath(tempfile.mkdtemp()), "treejoin_package.zip")
    with zipfile.ZipFile(path, "w") as z:
        for folder, _, names in os.walk(root):
            for name in names:
                if name.endswith(".py"):
                    full = os.path.join(folder, name)
                    z.write(full, os.path.relpath(full, os.path.dirname(root)))
    sc.addPyFile(path)
    _shipped.add(sc.applicationId)


def shared_folder(spark: SparkSession) -> str:
    """The folder that the cluster names in spark.checkpoint.dir; a temporary one only where a single machine runs it all."""
    sc = spark.sparkContext
    named = sc._jsc.sc().getCheckpointDir()
    if named.isDefined():
        return named.get()
    folder = sc.getConf().get("spark.checkpoint.dir")
    if not folder:
        if not sc.master.startswith("local"):
            raise RuntimeError("set spark.checkpoint.dir to a folder that the driver and all executors share")
        folder = tempfile.mkdtemp(prefix="treejoin-ckpt-")
    sc.setCheckpointDir(folder)
    return sc._jsc.sc().getCheckpointDir().get()


def checkpointed(df: DataFrame) -> DataFrame:
    """df with its lineage cut, in the shared folder."""
    shared_folder(df.sparkSession)
    return df.checkpoint(eager=True)


def stored(df: DataFrame, name: str) -> DataFrame:
    """df written once as Parquet in the shared folder, and read again."""
    path = f"{shared_folder(df.sparkSession).rstrip('/')}/{name}-{uuid.uuid4().hex}"
    df.write.parquet(path)
    return df.sparkSession.read.parquet(path)


def fresh(df: DataFrame, *names: str) -> list[str]:
    """Column names that no column of df has."""
    taken = {c.lower() for c in df.columns}
    out = []
    for name in names:
        while name.lower() in taken:
            name += "_"
        taken.add(name.lower())
        out.append(name)
    return out


def place_of(df: DataFrame, name: str) -> int:
    """Where the column of this name stands: the one spelled so, or else the one that differs in case alone."""
    if name in df.columns:
        return df.columns.index(name)
    alike = [i for i, c in enumerate(df.columns) if c.lower() == name.lower()]
    if not alike:
        raise KeyError(f"no column {name!r} among {df.columns}")
    return alike[0]


def numbered(df: DataFrame) -> tuple[DataFrame, list[str]]:
    """df with its columns renamed c0_, c1_, ... by place, so that dots, quotes and repeats in names do no harm; toDF() takes them back."""
    names = [f"c{i}_" for i in range(len(df.columns))]
    return df.toDF(*names), names


def id_and_text(docs: DataFrame, id_col: str, text_col: str) -> DataFrame:
    """Only the two columns a text pass needs, so that the scan reads no others and no name can clash."""
    plain, names = numbered(docs)
    return plain.select(F.col(names[place_of(docs, id_col)]).alias("doc_id"), F.col(names[place_of(docs, text_col)]).cast("string").alias("text"))


def hashable(df: DataFrame, name: str) -> Column:
    """The column as xxhash64 takes it: maps and variants, at any depth, as JSON."""

    def odd(kind: T.DataType) -> bool:
        if isinstance(kind, T.StructType):
            return any(odd(f.dataType) for f in kind.fields)
        if isinstance(kind, T.ArrayType):
            return odd(kind.elementType)
        return isinstance(kind, (T.MapType, T.VariantType))

    return F.to_json(F.struct(F.col(name))) if odd(df.schema[name].dataType) else F.col(name)


def map_texts(docs: DataFrame, fields: list[T.StructField], each: Callable[[list], dict], id_col: str = "doc_id", text_col: str = "text") -> DataFrame:
    """doc_id plus `fields`, from each(texts) -> column lists, over Arrow batches.

    Rows stay in place (no shuffle).  A batch is cut into slices of about 16 million characters, so long texts don't add up.
    """
    pairs = id_and_text(docs, id_col, text_col)
    schema = T.StructType([T.StructField("doc_id", pairs.schema["doc_id"].dataType), *fields])
    arrow = _arrow_schema(schema)
    ship(docs.sparkSession)

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        for batch in batches:
            for piece in slices(batch):
                made = each(piece.column(1).to_pylist())
                yield pa.RecordBatch.from_arrays([piece.column(0).cast(arrow.field(0).type), *(pa.array(made[f.name], type=arrow.field(f.name).type) for f in fields)], schema=arrow)

    return pairs.mapInArrow(run, schema)


def slices(batch: pa.RecordBatch, text_at: int = 1, most: int = 16_000_000) -> Iterator[pa.RecordBatch]:
    """Consecutive pieces of a batch whose texts have about `most` bytes at most (one longer text stands alone)."""
    sizes = pc.binary_length(batch.column(text_at)).to_pylist()
    start = held = 0
    for i, n in enumerate(sizes):
        if held and held + (n or 0) > most:
            yield batch.slice(start, i - start)
            start, held = i, 0
        held += n or 0
    if len(sizes) > start:
        yield batch.slice(start)


def _arrow_schema(schema: T.StructType) -> pa.Schema:
    from pyspark.sql.pandas.types import to_arrow_schema

    return to_arrow_schema(schema)


def let(value: Column, body: Callable[[Column], Column]) -> Column:
    """body(value) with value computed once a row, however often body names it inside lambdas."""
    return F.transform(F.array(value), body)[0]


def settled(df: DataFrame) -> DataFrame:
    """df with its columns worked out once, whatever is done with them later.

    Spark pushes a filter on a column below the projections that make it, with their expressions written out again at
    every mention; a column of random numbers beside them, which it doesn't move, holds the filter above them.
    """
    (held,) = fresh(df, "held_here")
    return df.withColumn(held, F.rand(0)).select(*[F.when(F.col(held) >= 0, F.col(f"`{c}`")).alias(c) for c in df.columns])


def where_once(df: DataFrame, condition: Column) -> DataFrame:
    """df.where(condition), with the columns that the condition names worked out once (see settled)."""
    (held,) = fresh(df, "held_here")
    return df.withColumn(held, F.rand(0)).where(condition & (F.col(held) >= 0)).drop(held)


def bounded_sample(rows: DataFrame, group: str, text: str, per_group: int, chars_per_group: int, seed: int) -> list[tuple[str, str]]:
    """At most `per_group` whole texts a group, for fitting a model, with about `chars_per_group` characters in all.

    The texts of a group are dealt by hash into `per_group` cells; the least hash of each cell is drawn.  Only numbers
    are aggregated, so the driver gets per_group rows a group, whatever the input has.  Of the drawn, those whose
    whole text still fits are taken in order of their hash; where none fits, the shortest.  No text is cut.
    """
    keyed = rows.where(F.col(group).isNotNull() & F.col(text).isNotNull()).select(F.col(group).alias("g"), F.col(text).alias("t"), F.xxhash64(F.lit(seed), F.col(text)).alias("h"))
    least = keyed.groupBy("g", F.pmod("h", F.lit(per_group)).alias("cell")).agg(F.min(F.struct("h", F.length("t").alias("n"))).alias("x"))
    drawn: dict[str, list[tuple[int, int]]] = {}
    for r in least.collect():
        drawn.setdefault(r["g"], []).append((r["x"]["h"], r["x"]["n"]))
    wanted: set[tuple[str, int]] = set()
    for g, cells in drawn.items():
        room = chars_per_group
        for h, n in sorted(cells):
            if n <= room:
                room -= n
                wanted.add((g, h))
        if room == chars_per_group:
            wanted.add((g, min(cells, key=lambda x: (x[1], x[0]))[0]))
    if not wanted:
        return []
    found = keyed.where(F.col("h").isin(sorted({h for _, h in wanted}))).groupBy("g", "h").agg(F.min("t").alias("t"))
    return sorted((r["g"], r["t"]) for r in found.collect() if (r["g"], r["h"]) in wanted)
