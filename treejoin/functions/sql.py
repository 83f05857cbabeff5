"""The code functions as temporary SQL functions, so that plain SQL can use them."""

from __future__ import annotations

from pyspark.sql import SparkSession

FUNCTIONS = {
    "tree_height(code BIGINT) RETURNS INT": "bit_count((code & -code) - 1)",
    "tree_ancestor_at(code BIGINT, h INT) RETURNS BIGINT": "shiftleft(shiftright(code, h + 1), h + 1) + shiftleft(1L, h)",
    "tree_start(code BIGINT) RETURNS BIGINT": "code - (shiftleft(1L, bit_count((code & -code) - 1)) - 1)",
    "tree_end(code BIGINT) RETURNS BIGINT": "code + (shiftleft(1L, bit_count((code & -code) - 1)) - 1)",
    "tree_code(alpha BIGINT, level INT, height INT) RETURNS BIGINT": "shiftleft(2 * alpha + 1, height - level - 1)",
    "tree_contains(a BIGINT, d BIGINT) RETURNS BOOLEAN": "bit_count((a & -a) - 1) > bit_count((d & -d) - 1) AND a = shiftleft(shiftright(d, bit_count((a & -a) - 1) + 1), bit_count((a & -a) - 1) + 1) + shiftleft(1L, bit_count((a & -a) - 1))",
}


def register(spark: SparkSession) -> None:
    for head, body in FUNCTIONS.items():
        spark.sql(f"CREATE OR REPLACE TEMPORARY FUNCTION {head} RETURN {body}")
