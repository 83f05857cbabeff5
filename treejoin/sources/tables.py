"""The given tables as coded trees."""

from __future__ import annotations

from functools import lru_cache

from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F

from ..functions.codes import code_of
from ..operators.encode import CALENDAR_HEIGHT, TreeMeta, encode_calendar, encode_key_tree, encode_paths, finish, with_fanout

LINEITEM_ORDER = ["l_linenumber", "l_partkey", "l_suppkey", "l_quantity", "l_extendedprice", "l_discount", "l_tax", "l_returnflag", "l_linestatus", "l_shipdate"]


def load_table(spark: SparkSession, sf_dir: str, name: str) -> DataFrame:
    return spark.read.parquet(f"{sf_dir}/{name}.parquet")


@lru_cache(maxsize=4)
def _trade(app: str, spark: SparkSession, sf_dir: str) -> tuple[dict[str, DataFrame], TreeMeta]:
    t = lambda name: load_table(spark, sf_dir, name)
    return encode_key_tree([
        ("region", t("region"), ["r_regionkey"], None, ["r_regionkey"]),
        ("nation", t("nation"), ["n_nationkey"], ["n_regionkey"], ["n_nationkey"]),
        ("customer", t("customer"), ["c_custkey"], ["c_nationkey"], ["c_custkey"]),
        ("orders", t("orders"), ["o_orderkey"], ["o_custkey"], ["o_orderkey"]),
        ("lineitem", t("lineitem"), ["l_orderkey"], ["l_orderkey"], LINEITEM_ORDER),
    ], wide=frozenset({"customer"}))


def trade_tree(spark: SparkSession, sf_dir: str) -> tuple[dict[str, DataFrame], TreeMeta]:
    """region > nation > customer > orders > lineitem, coded once a session and stored in the checkpoint folder.

    A nation's customers grow with the data, so they are numbered over many tasks.
    """
    return _trade(spark.sparkContext.applicationId, spark, sf_dir)


@lru_cache(maxsize=4)
def _supply(app: str, spark: SparkSession, sf_dir: str) -> tuple[dict[str, DataFrame], TreeMeta]:
    t = lambda name: load_table(spark, sf_dir, name)
    return encode_key_tree([
        ("region", t("region"), ["r_regionkey"], None, ["r_regionkey"]),
        ("nation", t("nation"), ["n_nationkey"], ["n_regionkey"], ["n_nationkey"]),
        ("supplier", t("supplier"), ["s_suppkey"], ["s_nationkey"], ["s_suppkey"]),
        ("lineitem", t("lineitem"), ["l_orderkey"], ["l_suppkey"], ["l_orderkey", *LINEITEM_ORDER]),
    ], wide=frozenset({"lineitem"}))


def supply_tree(spark: SparkSession, sf_dir: str) -> tuple[dict[str, DataFrame], TreeMeta]:
    """region > nation > supplier > lineitem."""
    return _supply(spark.sparkContext.applicationId, spark, sf_dir)


def catalog_tree(spark: SparkSession, sf_dir: str) -> tuple[dict[str, DataFrame], TreeMeta]:
    """part type > brand > part."""
    part = load_table(spark, sf_dir, "part")
    brands = part.select("p_type", "p_brand").distinct()
    return encode_key_tree([
        ("type", part.select("p_type").distinct(), ["p_type"], None, ["p_type"]),
        ("brand", brands, ["p_type", "p_brand"], ["p_type"], ["p_brand"]),
        ("part", part, ["p_partkey"], ["p_type", "p_brand"], ["p_partkey"]),
    ])


def dialog_nodes(spark: SparkSession, sf_dir: str) -> tuple[DataFrame, TreeMeta]:
    """Forest of conversations: (tree_id, turn, line, kind, depth, alpha, level, code) for turns and their lines."""
    turns = with_fanout(load_table(spark, sf_dir, "conversations").select("conv_id", "turn", F.split(F.coalesce("text", F.lit("")), "\n").alias("lines")), ["conv_id"], ["turn"])
    spot = F.struct("ordinal", "fanout")
    turn = turns.select(F.col("conv_id").alias("tree_id"), "turn", F.lit(-1).alias("line"), F.lit("turn").alias("kind"), F.lit(1).alias("depth"), F.array(spot).alias("path"))
    line = turns.select(F.col("conv_id").alias("tree_id"), "turn", F.posexplode("lines").alias("line", "text"), F.size("lines").cast("long").alias("n"), spot.alias("up")).select("tree_id", "turn", "line", F.lit("line").alias("kind"), F.lit(2).alias("depth"), F.array("up", F.struct(F.col("line").cast("long").alias("ordinal"), F.col("n").alias("fanout"))).alias("path"))
    return finish(encode_paths(turn.unionByName(line)).drop("path"))


def text_nodes(spark: SparkSession, sf_dir: str) -> tuple[DataFrame, TreeMeta]:
    """Forest of documents: (tree_id, line, word, kind, depth, alpha, level, code); words are split at blanks."""
    docs = load_table(spark, sf_dir, "documents").select(F.col("doc_id").alias("tree_id"), F.split(F.coalesce("text", F.lit("")), "\n").alias("lines"))
    line = docs.select("tree_id", F.posexplode("lines").alias("line", "text"), F.size("lines").cast("long").alias("n"))
    at = F.struct(F.col("line").cast("long").alias("ordinal"), F.col("n").alias("fanout"))
    lines = line.select("tree_id", "line", F.lit(-1).alias("word"), F.lit("line").alias("kind"), F.lit(1).alias("depth"), F.array(at).alias("path"))
    word = line.withColumn("words", F.filter(F.split("text", " "), lambda w: w != "")).select("tree_id", "line", at.alias("up"), F.size("words").cast("long").alias("m"), F.posexplode("words").alias("word", "w"))
    words = word.select("tree_id", "line", "word", F.lit("word").alias("kind"), F.lit(2).alias("depth"), F.array("up", F.struct(F.col("word").cast("long").alias("ordinal"), F.col("m").alias("fanout"))).alias("path"))
    return finish(encode_paths(lines.unionByName(words)).drop("path"))


def url_nodes(spark: SparkSession, sf_dir: str) -> tuple[DataFrame, TreeMeta]:
    """One tree of hosts and path segments: every distinct prefix of a url is a node (path string, depth, code)."""
    pages = load_table(spark, sf_dir, "pages").where("url is not null")
    split = pages.select(F.filter(F.split(F.regexp_replace(F.regexp_replace("url", "^[a-z]+://", ""), "[?#].*$", ""), "/"), lambda s: s != "").alias("s"))
    prefix = split.select(F.explode(F.transform(F.sequence(F.lit(1), F.size("s")), lambda i: F.slice("s", 1, i))).alias("s")).distinct()
    nodes = prefix.select(F.lit(0).alias("tree_id"), F.concat_ws("/", "s").alias("node_id"), F.concat_ws("/", F.slice("s", 1, F.size("s") - 1)).alias("parent_id"))
    root = nodes.sparkSession.createDataFrame([(0, "", None)], "tree_id int, node_id string, parent_id string")
    from ..operators.encode import encode_tree

    return encode_tree(root.unionByName(nodes))


def props_nodes(spark: SparkSession, sf_dir: str) -> DataFrame:
    """events.props as tiny trees of height 2: a root and one child a key, (tree_id, label, value, depth, code)."""
    events = load_table(spark, sf_dir, "events").select(F.col("event_id").alias("tree_id"), F.from_json("props", "map<string,string>").alias("m"))
    keys = events.select("tree_id", F.posexplode(F.array_sort(F.map_keys("m"))).alias("i", "label"), "m")
    child = keys.select("tree_id", "label", F.element_at("m", F.col("label")).alias("value"), F.lit(1).alias("depth"), code_of(F.col("i").cast("long"), F.lit(1), 2).alias("code"))
    return events.select("tree_id", F.lit("#root").alias("label"), F.lit(None).cast("string").alias("value"), F.lit(0).alias("depth"), code_of(0, 0, 2).alias("code")).unionByName(child)


def calendar_events(spark: SparkSession, sf_dir: str) -> tuple[DataFrame, TreeMeta]:
    """events with day_code, hour_code, minute_code and code."""
    return encode_calendar(load_table(spark, sf_dir, "events")), TreeMeta(CALENDAR_HEIGHT, "fixed")


def xml_nodes(spark: SparkSession, path: str, row_tag: str, schema: str) -> DataFrame:
    """Records of an XML file by Spark's own reader."""
    return spark.read.format("xml").option("rowTag", row_tag).schema(schema).load(path)


def node_list(spark: SparkSession, path: str, fmt: str = "csv") -> DataFrame:
    """(tree_id, node_id, parent_id, ordinal) lists from csv, json, orc or parquet."""
    schema = "tree_id long, node_id long, parent_id long, ordinal long"
    reader = spark.read.format(fmt).schema(schema)
    return (reader.option("header", True) if fmt == "csv" else reader).load(path)
