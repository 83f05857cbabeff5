"""Every join form against plain enumeration, on random and edge-case sets; plans; the cut; the kernels."""

import random

import numpy as np
import pytest
from pyspark.sql import functions as F

from treejoin.functions import codes as C
from treejoin.joins import baselines, horizontal, local, vertical
from treejoin.operators import measures
from treejoin.plans import cost, planner, stats

H = 12


def contains(a, d):
    half = (a & -a) - 1
    return a - half <= d <= a + half and a != d


def enumerate_pairs(A, D):
    return sorted((a, d) for a in A for d in D if a is not None and d is not None and contains(a, d))


def cases():
    r = random.Random(1)
    top = (1 << H) - 1
    high = lambda: ((r.randint(1, top) >> (k := r.randint(2, 9))) << k) | 1 << (k - 1)
    return {
        "random": ([high() for _ in range(60)], [r.randint(1, top) for _ in range(300)]),
        "duplicates": ([8, 8, 12, None], [9, 9, 11, 8, None, 13]),
        "empty_a": ([], [1, 2, 3]),
        "empty_d": ([4, 8], []),
        "same": ([high() for _ in range(40)],) * 2,
        "with_root": ([1 << (H - 1), 1 << (H - 2), 20, 21], [*range(1, 60), 1 << (H - 1)]),
        "inverted": ([21], [20]),
        "spine": ([20], [17]),
    }


CASES = cases()
FORMS = {
    "theta": lambda a, d: horizontal.theta_join(a, d),
    "union": lambda a, d: horizontal.height_split_join(a, d, "union"),
    "explode": lambda a, d: horizontal.height_split_join(a, d, "explode"),
    "lifted_max": lambda a, d: horizontal.lifted_join(a, d, "max"),
    "lifted_auto": lambda a, d: horizontal.lifted_join(a, d, "auto"),
    "lifted_4": lambda a, d: horizontal.lifted_join(a, d, 4),
    "salted": lambda a, d: horizontal.lifted_join(a, d, [3, 7], salt=3),
    "broadcast_a": lambda a, d: horizontal.broadcast_join(a, d, "A"),
    "broadcast_d": lambda a, d: horizontal.broadcast_join(a, d, "D"),
    "partition": lambda a, d: vertical.subtree_partition_join(a, d, H, 5),
    "partition_arrow": lambda a, d: vertical.subtree_partition_join(a, d, H, 9, local="arrow"),
    "partition_auto": lambda a, d: vertical.subtree_partition_join(a, d, H, 4, level=2, max_depth=3, local="auto"),
    "partition_copied": lambda a, d: vertical.subtree_partition_join(a, d, H, 5, level="replicas", replicate="ancestors"),
    "partition_both": lambda a, d: vertical.subtree_partition_join(a, d, H, 5, level=3, replicate="both", purge=False, merge=False),
    "grid": lambda a, d: baselines.spatial_grid_join(a, d, H, 5),
    "auto": lambda a, d: planner.containment_join(a, d, H=H, budget_rows=20),
}


def frame(spark, codes):
    return spark.createDataFrame([(c, i) for i, c in enumerate(codes)], "code long, row int")


@pytest.mark.parametrize("case", CASES)
def test_forms_equal_enumeration(spark, case):
    A, D = CASES[case]
    want = enumerate_pairs(A, D)
    a, d = frame(spark, A), frame(spark, D)
    for name, form in FORMS.items():
        got = sorted((r["a_code"], r["d_code"]) for r in form(a, d).select("a_code", "d_code").collect())
        assert got == want, name


@pytest.mark.parametrize("kernel", local.KERNELS)
def test_kernels_equal_enumeration(kernel):
    for A, D in CASES.values():
        a, d = (np.array([c for c in s if c is not None], dtype=np.int64) for s in (A, D))
        ai, di, scanned, skipped, rescanned = local.KERNELS[kernel](a, d)
        assert sorted(zip(a[ai].tolist(), d[di].tolist())) == enumerate_pairs(A, D)
        assert min(scanned, skipped, rescanned) >= 0
        assert len(set(zip(np.asarray(ai).tolist(), np.asarray(di).tolist()))) == len(ai)


def chains(A, D):
    """For each d: how many rows of A have it in their region, itself included."""
    low = lambda a: (a & -a) - 1
    return [sum(a - low(a) <= d <= a + low(a) for a in A) for d in D]


def test_counters_are_what_a_plain_pass_counts():
    """Reads, rescans and skips against definitions that look at every pair."""
    for A, D in CASES.values():
        A, D = ([c for c in s if c is not None] for s in (A, D))
        a, d = (np.array(s, dtype=np.int64) for s in (A, D))
        inside = chains(A, D)
        *_, read, skipped, again = local.merge_rescan(a, d)
        assert again == sum(max(0, n - 1) for n in inside)
        ends = [x + (x & -x) - 1 for x in A]
        starts = [x - (x & -x) + 1 for x in A]
        beyond = sum(c > max(ends) for c in D) if A else len(D)
        # D is read from its begin to the last that any a reaches, or that lies before the last a.
        last = max((c for c in D if A and (c <= max(starts) or any(s <= c <= e for s, e in zip(starts, ends)))), default=0)
        assert skipped == sum(c > last for c in D) and skipped >= beyond
        assert read == len(A) + len(D) - skipped + again
        *_, read, skipped, again = local.probe_descendants(a, d)
        assert read == len(A) + sum(inside) and skipped == sum(n == 0 for n in inside)
        if A and D:
            *_, skipped, _ = local.probe_ancestors(a, d)
            distinct = {x: A.count(x) for x in A}
            never = 0
            for x, n in distinct.items():
                lo, hi = x - (x & -x) + 1, x + (x & -x) - 1
                # Visited if some d lies in it, or if it is on the way: the last to begin before some d, or around that.
                seen = False
                for c in D:
                    begun = [y for y in distinct if y - (y & -y) + 1 <= c]
                    if not begun:
                        continue
                    near = max(begun, key=lambda y: (y - (y & -y) + 1, -(y + (y & -y) - 1)))
                    ylo = near - (near & -near) + 1
                    seen |= lo <= ylo and near + (near & -near) - 1 <= hi
                never += 0 if seen else n
            assert skipped == never


def test_stored_regions_and_prepared_sides(spark):
    A, D = CASES["random"]
    want = enumerate_pairs(A, D)
    a, d = frame(spark, A), frame(spark, D)
    shown = lambda df: sorted((r["a_code"], r["d_code"]) for r in df.collect())
    whole = baselines.with_regions(a)
    for join in (baselines.merge_rescan_join, baselines.stack_merge_join, baselines.skip_merge_join, baselines.index_probe_join):
        assert shown(join(whole, d, H, budget_rows=7, region_source="stored")) == want
    assert shown(baselines.skip_merge_join(a, d, H, 7, skip="enclosing")) == want
    for kind in ("sort", "index"):
        made = baselines.prepare(a, d, H, 7, kind)
        assert made.seconds > 0
        for kernel in ("stack_descendant", "probe_ancestors", "skip_enclosing", "merge_rescan"):
            assert shown(baselines.join_prepared(made, kernel)) == want
    around = {r["a_code"]: r["a_around"] for r in baselines.prepare(a, d, H, 10**6, "index").a.collect()}
    for x in set(A):
        above = [y for y in A if contains(y, x)]
        assert around[x] == (min(above, key=lambda y: y & -y) if above else None)
    with pytest.raises(ValueError):
        baselines.prepare(a, d, H, 7, "unknown")


def test_dense_subtrees_are_counted_again(spark):
    """Deeper than the first count reaches: all nodes crowd into one of its subtrees."""
    r = random.Random(9)
    top, crowd = 24, 5 << 12
    A = [crowd + (((r.randint(1, 4000) >> k) << k) | 1 << (k - 1)) for k in (r.randint(2, 6) for _ in range(80))] + [1 << (top - 1), 1 << (top - 4)]
    D = [crowd + r.randint(1, 4090) for _ in range(300)] + [r.randint(1, 1 << 22) for _ in range(50)]
    a, d = frame(spark, A), frame(spark, D)
    cut = vertical.plan(a, d, top, 10, first=4, step=5)
    assert len(cut.tables) > 2 and cut.a_rows == len(A) and cut.d_rows == len(D)
    spans = [(p.lo << (top - p.bits), (p.hi + 1) << (top - p.bits)) for p in cut.parts]
    assert spans[0][0] == 0 and spans[-1][1] == 1 << top and all(x[1] == y[0] for x, y in zip(spans, spans[1:]))
    rows = d.select("code", cut.part_of(C.start_of("code")).alias("p")).collect()
    for row in rows:
        start = row["code"] - (row["code"] & -row["code"]) + 1
        assert spans[row["p"]][0] <= start < spans[row["p"]][1]
    kept = [p for p in cut.parts if p.action != "purge"]
    assert max(min(p.a_rows, p.d_rows) for p in kept) <= 10
    assert sum(cut.low_rows) + cut.high_rows == len(A)
    want = enumerate_pairs(A, D)
    for more in ({}, {"replicate": "ancestors"}, {"local": "auto"}, {"local": "arrow"}, {"replicate": "both"}):
        got = vertical.subtree_partition_join(a, d, top, 10, **more)
        assert sorted((x["a_code"], x["d_code"]) for x in got.select("a_code", "d_code").collect()) == want, more


def test_broadcasts_are_bounded_by_bytes(spark):
    fat = spark.createDataFrame([(8, "x" * 1000)] * 50, "code long, payload string")
    rows, octets = horizontal.side_size(fat)
    assert rows == 50 and octets >= 50_000
    with pytest.raises(ValueError):
        horizontal.broadcast_join(fat, frame(spark, [1]), "A", most_bytes=10_000)
    pairs = horizontal.broadcast_join(frame(spark, [8, 48]), fat.withColumn("code", F.lit(9).cast("long")), "D")
    assert pairs.count() == 50 and pairs.first()["d_payload"] == "x" * 1000
    forest = spark.createDataFrame([(1, 8), (1, 12), (2, 8), (3, 13)], "tree_id long, code long")
    got = horizontal.broadcast_join(forest, forest, "D", on_tree=True).collect()
    assert [(r["a_tree_id"], r["a_code"], r["d_code"]) for r in got] == [(1, 8, 12)]


def test_physical_cost(spark):
    A, D = CASES["random"]
    cost_of = measures.physical_cost(horizontal.height_split_join(frame(spark, A), frame(spark, D), hint="merge"))
    assert cost_of["rows"] == len(enumerate_pairs(A, D)) and cost_of["joins"] >= 1 and cost_of["stages"] >= 1 and cost_of["shuffle_bytes"] > 0


def test_buffers_and_pages():
    s = [cost.Stats(10_000, 10_000, 400, 400, buffer_pages=b) for b in (2, 4, 16, 64, 400)]
    cut, region = ([cost.buffered_cost(m, x) for x in s] for m in ("subtree_partition", "best_region"))
    assert cut == sorted(cut, reverse=True) and region == sorted(region, reverse=True)
    assert cut[-1] == 800 and cut[-2] == 3 * 800 and all(c <= r for c, r in zip(cut, region))


def test_output_orders():
    A, D = CASES["random"]
    a, d = np.array(A), np.array(D)
    _, di, *_ = local.stack_merge(a, d)
    assert (np.diff(d[di]) >= 0).all()
    ai, _, *_ = local.stack_merge(a, d, "ancestor")
    start = local.regions(a[ai])[0]
    assert (np.diff(start) >= 0).all()


def test_region_baselines_in_parts(spark):
    A, D = CASES["random"]
    want = enumerate_pairs(A, D)
    a, d = frame(spark, A), frame(spark, D)
    forms = [baselines.index_probe_join(a, d, H, "A", 7), baselines.index_probe_join(a, d, H, "D", 7), baselines.merge_rescan_join(a, d, H, 7), baselines.stack_merge_join(a, d, H, "ancestor", 7), baselines.skip_merge_join(a, d, H, 7), baselines.stored_region_join(a, d)]
    for form in forms:
        assert sorted((r["a_code"], r["d_code"]) for r in form.collect()) == want


HOWS = ("left_semi", "left_anti", "left_outer", "desc_semi", "desc_anti", "count")


@pytest.mark.parametrize("how", HOWS)
def test_other_forms_of_the_join(spark, how):
    A, D = CASES["duplicates"]
    for A, D in (CASES["duplicates"], CASES["random"]):
        pairs = enumerate_pairs(A, D)
        left, right = {a for a, _ in pairs}, {d for _, d in pairs}
        one, two = frame(spark, A), frame(spark, D)
        got = horizontal.height_split_join(one, two, how=how).collect()
        if how == "left_semi":
            assert sorted(r["code"] for r in got) == sorted(a for a in A if a in left)
        elif how == "left_anti":
            assert sorted(str(r["code"]) for r in got) == sorted(str(a) for a in A if a not in left)
        elif how == "desc_semi":
            assert sorted(r["code"] for r in got) == sorted(d for d in D if d in right)
        elif how == "desc_anti":
            assert sorted(str(r["code"]) for r in got) == sorted(str(d) for d in D if d not in right)
        elif how == "count":
            assert {r["code"]: r["n"] for r in got} == {a: sum(x == a for x, _ in pairs) for a in left}
        else:
            assert len(got) == len(pairs) + sum(a not in left for a in A)


def test_forest_and_axes(spark):
    nodes = spark.createDataFrame([(1, 8, 0), (1, 12, 1), (1, 13, 2), (2, 8, 0), (2, 13, 1)], "tree_id long, code long, depth int")
    pairs = lambda **k: sorted((r["a_tree_id"], r["a_code"], r["d_code"]) for r in planner.containment_join(nodes, nodes, "split_explode", on_tree=True, **k).collect())
    assert pairs() == [(1, 8, 12), (1, 8, 13), (1, 12, 13), (2, 8, 13)]
    assert pairs(axis="child") == [(1, 8, 12), (1, 12, 13), (2, 8, 13)]
    assert len(pairs(axis="self_or_descendant")) == 9
    assert pairs(late_payload=True) == pairs()


def test_false_hits(spark):
    a, d = frame(spark, [14]), frame(spark, [9])
    found = horizontal.lifted_join(a, d, 2, keep_false_hits=True).collect()
    assert len(found) == 1 and not found[0]["is_true"]
    assert horizontal.lifted_join(a, d, 2).count() == 0
    A, D = CASES["random"]
    row = measures.false_hits(frame(spark, A), frame(spark, D)).first()
    assert row["n_true"] == len(enumerate_pairs(A, D)) and row["n_candidates"] == row["n_true"] + row["n_false"]
    tops = {c: max(cost_heights(A)) for c in A}
    assert row["n_candidates"] == cost.candidates_at(frame(spark, A), frame(spark, D), max(tops.values()))


def cost_heights(codes):
    return [(c & -c).bit_length() - 1 for c in codes]


def test_single_height_needs_one_height(spark):
    with pytest.raises(ValueError):
        horizontal.single_height_join(frame(spark, [4, 8]), frame(spark, [1]))
    with pytest.raises(ValueError):
        horizontal.broadcast_join(frame(spark, [4, 8]), frame(spark, [1]), "A", most_rows=1)


def test_cut_like_the_example():
    """Room for 3, 8 ancestors and 13 descendants: level 2; the third of four subtrees is purged, the first refined; 4 parts."""
    a, d = [2, 2, 0, 1, 0, 0, 1, 2], [4, 4, 1, 0, 0, 2, 1, 1]
    assert vertical.cut_level(min(sum(a), sum(d)), 3, 3) == 2
    parts = vertical.plan_cuts(a, d, [], 3, merge=False)
    assert [(p.lo, p.hi, p.action) for p in parts] == [(0, 0, "refine"), (1, 1, "refine"), (2, 3, "keep"), (4, 5, "purge"), (6, 7, "keep")]
    assert sum(p.action != "purge" for p in parts) == 4


def test_cuts_cover_and_keep_to_the_budget():
    r = random.Random(3)
    for _ in range(100):
        a, d = ([r.choice((0, 0, 1, 5, 9)) for _ in range(64)] for _ in range(2))
        budget = r.randint(9, 40)
        parts = vertical.plan_cuts(a, d, [(3, 17)], budget)
        assert [p.lo for p in parts] == [0] + [p.hi + 1 for p in parts[:-1]] and parts[-1].hi == 63
        for p in parts:
            n = (sum(a[p.lo : p.hi + 1]), sum(d[p.lo : p.hi + 1]))
            assert (p.a_rows, p.d_rows) == n
            if p.action == "purge":
                assert n[1] == 0 or n[0] == 0 and (p.hi < 3 or p.lo > 17)
            else:
                assert min(n) <= budget


def test_replicas_are_few(spark):
    A = [1 << (H - 1), 1 << (H - 2), 1 << (H - 3), 5, 9]
    rows = vertical.replication_profile(frame(spark, A), H, 4).collect()
    assert max(r["n_replicas"] for r in rows) <= 4


def test_no_nested_loops(spark):
    A, D = CASES["random"]
    a, d = frame(spark, A), frame(spark, D)
    for name in ("explode", "union", "lifted_max", "partition", "grid"):
        plan = FORMS[name](a, d)._jdf.queryExecution().executedPlan().toString()
        assert "NestedLoop" not in plan and "Cartesian" not in plan, name
        assert "Join" in plan
    plan = FORMS["theta"](a, d)._jdf.queryExecution().executedPlan().toString()
    assert "NestedLoop" in plan or "Cartesian" in plan
    assert any("Join" in x for x in stats.plan_operators(FORMS["explode"](a, d)))


def test_guard_stands_below_the_exchange(spark):
    spark.conf.set("spark.sql.autoBroadcastJoinThreshold", "-1")
    try:
        plan = horizontal.single_height_join(spark.range(16, 17).withColumnRenamed("id", "code"), spark.range(1, 5000).withColumnRenamed("id", "code"), 4)._jdf.queryExecution().executedPlan().toString()
        side = plan[plan.rindex("Exchange") :]
        assert "bit_count" in side and "Filter" in side
    finally:
        spark.conf.unset("spark.sql.autoBroadcastJoinThreshold")


def test_cost_formulas():
    s = cost.Stats(1000, 4000, 10, 40, heights=3, buffer_pages=8)
    assert cost.io_cost("single_height", s) == cost.io_cost("subtree_partition", s) == 150
    assert cost.io_cost("height_split", s) == 5 * 10 + 9 * 40
    # Partitioning A costs 2 pages each; then every height is a single-height join with all of D.
    assert cost.io_cost("height_split", s) == 2 * 10 + 3 * 10 + 3 * (3 * 40)
    assert cost.io_cost("in_memory", s) == 50
    assert cost.relative_buffer(8, 10, 40) == 0.8
    assert measures.improvement_ratio(400, 100) == 0.75 and measures.speedup(400, 100) == 4
    assert abs(measures.scaling_slope([(1, 2), (2, 4), (4, 8)]) - 1) < 1e-9
    assert measures.best_region_baseline({"stack": 3, "skip": 2, "lifted": 1}) == ("skip", 2)


def test_strategies():
    s = cost.stats_of(10**7, 10**8, 1)
    pick = lambda s, **k: planner.choose_strategy(s, **k).strategy
    assert pick(s) == "single"
    assert pick(cost.stats_of(10**7, 10**8, 3)) == "lifted"
    assert pick(cost.stats_of(10**7, 10**8, 7)) == "partition"
    assert pick(cost.stats_of(100, 10**8, 7)) == "broadcast_a"
    assert pick(s, indexed=(True, True)) == "skip" and pick(s, indexed=(True, False)) == "index_probe" and pick(s, ordered=(True, True)) == "stack"
    assert pick(cost.stats_of(0, 5)) == "split_explode"
