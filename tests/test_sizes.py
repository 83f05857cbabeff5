"""What larger tables need: sides beyond a broadcast, dense parts, counts form by form, appends over several frames and files."""

import pytest
from pyspark.sql import functions as F

from test_joins import CASES, enumerate_pairs, frame

from treejoin import queries, workloads
from treejoin.joins import horizontal, vertical


def test_lift_ablation_counts_each_form_by_itself(spark, sf):
    got = workloads.lift_ablation(spark, sf)
    assert "Join" not in got._jdf.queryExecution().executedPlan().toString()
    assert got.count() == 12 and got.select("name", "n_pairs").distinct().count() == 3


@pytest.mark.parametrize("side", ["A", "D"])
def test_sides_beyond_a_broadcast_go_piece_by_piece(spark, side):
    A, D = CASES["duplicates"]
    a, d = frame(spark, A), frame(spark, D)
    assert sum(1 for _ in horizontal._pieces(a if side == "A" else d, False, 2, 10**6)) > 1
    for how in ("inner", "left_outer"):
        want = horizontal.height_split_join(a, d, "explode", how)
        got = horizontal.broadcast_join(a, d, side, how, most_rows=2 * horizontal.PIECE_SHARE if how == "inner" and side == "D" else 2, beyond="pieces")
        assert sorted(map(str, got.collect())) == sorted(map(str, want.collect())), how
    same = frame(spark, [8] * 12).withColumn("row", F.lit(1))
    assert max(p.count() for p, _, _ in horizontal._pieces(same, False, 4, 10**6)) <= 4


def test_pieces_of_a_forest(spark):
    forest = spark.createDataFrame([(t, c) for t in (1, 2) for c in (8, 12, 13)], "tree_id long, code long")
    for side in ("A", "D"):
        got = horizontal.broadcast_join(forest, forest, side, on_tree=True, most_bytes=60, beyond="pieces")
        assert sorted((r["a_tree_id"], r["a_code"], r["d_code"]) for r in got.collect()) == [(t, a, d) for t in (1, 2) for a, d in ((8, 12), (8, 13), (12, 13))]


def test_parts_keep_to_the_budget_where_many_subtrees_are_dense(spark):
    """300 subtrees of the first count hold 4 ancestors each: all are cut again, however many they are."""
    top = 24
    A = [(s << 12) + (k << 9) + 16 for s in range(300) for k in range(4)]
    a, d = frame(spark, A), frame(spark, [c + 1 for c in A])
    cut = vertical.plan(a, d, top, 1)
    assert max(min(p.a_rows, p.d_rows) for p in cut.parts) == 1
    assert sum(p.a_rows for p in cut.parts) == len(A) == sum(cut.low_rows)
    got = vertical.subtree_partition_join(a, d, top, 1)
    assert sorted((r["a_code"], r["d_code"]) for r in got.collect()) == [(c, c + 1) for c in A]


def test_dense_parts_make_no_false_hits(spark):
    """A part over the budget isn't lifted to its highest ancestor, which would pair all of its rows."""
    A, D = CASES["with_root"]
    got = vertical.subtree_partition_join(frame(spark, A), frame(spark, D), 12, 4, level=0, max_depth=0, local="auto")
    assert sorted((r["a_code"], r["d_code"]) for r in got.collect()) == enumerate_pairs(A, D)
    assert "__a_key" not in got._jdf.queryExecution().optimizedPlan().toString()


def test_method_results_count_each_method_by_itself(spark, sf):
    got = workloads.method_results(spark, sf, ("D8",))
    assert "Join" not in got._jdf.queryExecution().executedPlan().toString()
    assert {r["n_pairs"] for r in got.collect()} == {3} and got.count() == 5


def test_appended_slots_go_by_child_over_frames_and_files(spark, tmp_path):
    """Frames of 7 rows, two files, the later ids in the earlier file."""
    def rows(lo):
        return spark.range(lo, lo + 40).selectExpr("id * 37 %% 40 + %d as event_id" % lo, "timestamp_ntz'2024-01-02 03:04:05' as ts", "id % 2 as user_id").coalesce(1)

    path = str(tmp_path / "events.parquet")
    rows(40).write.parquet(path)
    rows(0).write.mode("append").parquet(path)
    was = spark.conf.get("spark.sql.execution.arrow.maxRecordsPerBatch")
    spark.conf.set("spark.sql.execution.arrow.maxRecordsPerBatch", "7")
    try:
        got = queries.Q["stream_append"](spark, str(tmp_path)).collect()
    finally:
        spark.conf.set("spark.sql.execution.arrow.maxRecordsPerBatch", was)
    want: dict[int, list[int]] = {}
    for r in spark.read.parquet(path).select("user_id", "event_id").collect():
        want.setdefault(r[0], []).append(r[1])
    assert sorted((r["parent_code"], r["child"], r["slot"]) for r in got) == sorted((u, e, k) for u, es in want.items() for k, e in enumerate(sorted(es)))
