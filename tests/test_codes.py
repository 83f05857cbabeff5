"""Worked numbers of the code functions (tree height 5), and brute force over whole trees."""

import pytest
from pyspark.sql import functions as F

from treejoin.functions import codes as C
from treejoin.functions.sql import register

H = 6
N = (1 << H) - 1


def up(code, height=H):
    """The proper ancestors of a node, by walking to the parent."""
    out, h = [], (code & -code).bit_length() - 1
    while h < height - 1:
        h += 1
        code = (code >> (h + 1) << (h + 1)) + (1 << h)
        out.append(code)
    return out


def walk():
    """(ancestor, descendant) pairs of the full tree, from nested intervals of a recursive build."""
    pairs = set()

    def build(lo, hi, above):
        if lo > hi:
            return
        mid = (lo + hi) // 2
        pairs.update((a, mid) for a in above)
        build(lo, mid - 1, [*above, mid])
        build(mid + 1, hi, [*above, mid])

    build(1, N, [])
    return pairs


TRUE = walk()


def one(spark, *columns):
    return tuple(spark.range(1).select(*columns).first())


def test_worked_numbers(spark):
    at = lambda h: C.ancestor_at(F.lit(18).cast("long"), h)
    assert one(spark, at(2), at(3), at(4)) == (20, 24, 16)
    assert one(spark, C.height_of(18), C.level_of(18, 5)) == (1, 3)
    assert one(spark, C.code_of(4, 3, 5), C.code_of(0, 0, 5), C.code_of(0, 4, 5)) == (18, 16, 1)
    assert tuple(one(spark, C.topdown_of(18, 5))[0]) == (4, 3)
    assert [tuple(x) for x in one(spark, C.region_of(18), C.region_of(20))] == [(17, 19), (17, 23)]
    assert one(spark, *[C.code_of(k, 2, 5) for k in range(3)]) == (4, 12, 20)
    assert one(spark, C.prefix_of(16, 5), C.prefix_of(18, 5)) == ("", "100")
    assert one(spark, C.lca_of(18, 23), C.embedding_distance(18, 23), C.embedding_distance(18, 18)) == (20, 3, 0)


def test_predicates_over_the_whole_tree(spark):
    tree = spark.range(1, N + 1)
    a, d = tree.select(F.col("id").alias("a")), tree.select(F.col("id").alias("d"))
    both = a.crossJoin(d).select("a", "d", C.is_ancestor("a", "d").alias("eq"), C.region_contains("a", "d").alias("point"), C.region_contains("a", "d", "nonstrict").alias("nonstrict"), C.region_contains("a", "d", "strict_literal").alias("strict"), C.prefix_contains(C.prefix_of("a", H), C.prefix_of("d", H)).alias("prefix"), (F.col("a") == C.ancestor_at("d", C.height_of("a"))).alias("bare"), C.is_ancestor("a", "d", strict=False).alias("self")).collect()
    pick = lambda name: {(r["a"], r["d"]) for r in both if r[name]}
    assert len(TRUE) == 258
    assert pick("eq") == pick("point") == pick("nonstrict") == pick("prefix") == TRUE
    assert len(pick("strict")) == 144 and pick("strict") < TRUE
    assert len(pick("bare")) == 378 and len(pick("self")) == 258 + N


def test_all_ancestors(spark):
    got = {r["id"]: r["u"] for r in spark.range(1, N + 1).select("id", C.ancestors_of("id", list(range(H))).alias("u")).collect()}
    assert all(got[c] == up(c) for c in got)


def test_widest_codes(spark):
    deep = (1 << 62) - 1
    assert one(spark, C.height_of(deep), C.ancestor_at(deep, 61), C.ancestor_at(deep, 60)) == (0, 1 << 61, 3 << 60)
    assert one(spark, C.start_of(1 << 61), C.end_of(1 << 61)) == (1, deep)


def test_validation_and_sizes(spark):
    df = spark.createDataFrame([(None,), (0,), (64,), (5,), (5,), (9,)], "code long")
    assert {r["issue"]: r["n"] for r in C.validate_codes(df, H).collect()} == {"null": 1, "out_of_range": 2, "duplicate": 2}
    assert C.required_height(df).first()[0] == 7


def test_sql_functions(spark):
    register(spark)
    assert tuple(spark.sql("SELECT tree_ancestor_at(18L, 2), tree_height(18L), tree_start(20L), tree_end(20L), tree_code(4L, 3, 5), tree_contains(20L, 17L), tree_contains(21L, 20L)").first()) == (20, 1, 17, 23, 18, True, False)


@pytest.mark.parametrize("mode", ["unknown"])
def test_unknown_mode(spark, mode):
    with pytest.raises(ValueError):
        C.region_contains("a", "d", mode)
