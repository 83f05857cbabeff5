"""HTML pages as coded element trees."""

from __future__ import annotations

import re
from collections.abc import Iterator
from functools import lru_cache

import pyarrow as pa
from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F
from pyspark.sql import types as T

from ..joins.shipping import ship
from ..operators.encode import TreeMeta, checkpointed, encode_paths, finish
from .tables import load_table

RAW, VOID = {"script", "style", "title"}, {"br", "meta", "img", "hr", "input", "link"}
_TOKEN = re.compile(r"<!--.*?(?:-->|\Z)|<![^>]*>|<(/?)([A-Za-z][A-Za-z0-9]*)[^>]*?(/?)>", re.S)


def parse(html: str) -> list[list]:
    """[parent place, ordinal, depth, label, text] of every element in document order; the root is a #root element.

    Raw-text elements run to their end tag; void elements hold nothing; a new p closes an open p with all in it; an
    end tag closes its nearest open match or is ignored; the end closes all.
    """
    nodes: list[list] = [[-1, 0, 0, "#root", ""]]
    children, stack, at = [0], [0], 0
    low = None
    while m := _TOKEN.search(html, at):
        nodes[stack[-1]][4] += html[at : m.start()]
        at = m.end()
        if not m[2]:
            continue
        tag = m[2].lower()
        if m[1]:
            for k in range(len(stack) - 1, 0, -1):
                if nodes[stack[k]][3] == tag:
                    del stack[k:]
                    break
            continue
        if tag == "p":
            for k in range(len(stack) - 1, 0, -1):
                if nodes[stack[k]][3] == "p":
                    del stack[k:]
                    break
        parent = stack[-1]
        node = [parent, children[parent], nodes[parent][2] + 1, tag, ""]
        children[parent] += 1
        nodes.append(node)
        children.append(0)
        if tag in RAW:
            low = low if low is not None else html.lower()
            end = low.find(f"</{tag}", at)
            end = len(html) if end < 0 else end
            node[4] = html[at:end]
            close = html.find(">", end)
            at = len(html) if end >= len(html) or close < 0 else close + 1
        elif tag not in VOID and not m[3]:
            stack.append(len(nodes) - 1)
    nodes[stack[-1]][4] += html[at:]
    for node, n in zip(nodes, children):
        node.append(n)
    return nodes


def html_nodes(pages: DataFrame) -> DataFrame:
    """(tree_id, node_id, parent_id, ordinal, depth, label, value, path) of every page; path as encode_paths takes it."""
    ship(pages.sparkSession)
    spot = T.StructType([T.StructField("ordinal", T.LongType()), T.StructField("fanout", T.LongType())])
    schema = T.StructType([*(T.StructField(n, T.LongType()) for n in ("tree_id", "node_id", "parent_id", "ordinal")), T.StructField("depth", T.IntegerType()), T.StructField("label", T.StringType()), T.StructField("value", T.StringType()), T.StructField("path", T.ArrayType(spot))])

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        from pyspark.sql.pandas.types import to_arrow_schema

        arrow = to_arrow_schema(schema)
        for batch in batches:
            rows: list[tuple] = []
            for tree, html in zip(*(c.to_pylist() for c in batch.columns)):
                nodes, paths = parse(html or ""), []
                for i, (parent, ordinal, depth, label, text, _) in enumerate(nodes):
                    paths.append([] if parent < 0 else [*paths[parent], {"ordinal": ordinal, "fanout": nodes[parent][5]}])
                    rows.append((tree, i, None if parent < 0 else parent, ordinal, depth, label, text, paths[i]))
            yield pa.RecordBatch.from_arrays([pa.array(c, type=f.type) for c, f in zip(zip(*rows), arrow)], schema=arrow)

    return pages.select("page_id", "html").mapInArrow(run, schema)


@lru_cache(maxsize=4)
def _dom(app: str, spark: SparkSession, sf_dir: str) -> tuple[DataFrame, TreeMeta]:
    placed = checkpointed(encode_paths(html_nodes(load_table(spark, sf_dir, "pages"))).drop("path"))
    return finish(placed)


def dom_nodes(spark: SparkSession, sf_dir: str) -> tuple[DataFrame, TreeMeta]:
    """The forest of page trees (tree_id = page_id), coded once a session."""
    return _dom(spark.sparkContext.applicationId, spark, sf_dir)


def elements(nodes: DataFrame, *labels: str) -> DataFrame:
    return nodes.where(F.col("label").isin(*labels))
