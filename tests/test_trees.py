"""Encoders, sources, roll-ups, paths, streams and workloads."""

import random

import pytest
from pyspark.sql import functions as F

from treejoin import workloads
from treejoin.functions import codes as C
from treejoin.joins import horizontal
from treejoin.operators import encode, paths, rollup
from treejoin.sources import pages, sinks, synthetic, tables
from treejoin.streaming import ops as streams

SHAPES = ("random", "star", "path", "comb", "forest")


def tree(shape, n=60):
    r = random.Random(shape)
    up = {0: None}
    for k in range(1, n):
        up[k] = {"random": r.randrange(k), "star": 0, "path": k - 1 if k < 20 else None, "comb": k - 1 if k % 2 else max(0, k - 2), "forest": None if k % 7 == 0 else k - 1}[shape]
        if shape == "comb" and k > 40:
            up[k] = 0
    trees = {}
    for k in up:
        top = k
        while up[top] is not None:
            top = up[top]
        trees[k] = top
    return [(trees[k], k, p) for k, p in up.items()]


def closure(rows):
    up = {k: p for _, k, p in rows}
    out = set()
    for k in up:
        p = up[k]
        while p is not None:
            out.add((p, k))
            p = up[p]
    return out


@pytest.mark.parametrize("shape", SHAPES)
def test_encoded_trees_keep_their_pairs(spark, shape):
    rows = tree(shape)
    nodes = spark.createDataFrame(rows, "tree_id int, node_id int, parent_id int")
    coded, meta = encode.encode_tree(nodes)
    got = {r["node_id"]: (r["tree_id"], r["code"]) for r in coded.collect()}
    assert len(set(got.values())) == len(rows)
    pairs = horizontal.height_split_join(coded.select("tree_id", "node_id", "code"), coded.select("tree_id", "node_id", "code"), on_tree=True)
    assert {(r["a_node_id"], r["d_node_id"]) for r in pairs.collect()} == closure(rows)
    kids = {}
    for _, k, p in rows:
        kids.setdefault(p, []).append(k)
    for p, ks in kids.items():
        if p is not None:
            assert [got[k][1] for k in sorted(ks)] == sorted(got[k][1] for k in ks)


def test_only_children_and_slack(spark):
    chain = spark.createDataFrame([(0, 1, None), (0, 2, 1), (0, 3, 2), (0, 4, 3)], "tree_id int, node_id int, parent_id int")
    coded, meta = encode.encode_tree(chain)
    assert coded.select("code").distinct().count() == 4 and meta.height == 4
    assert encode.encode_tree(chain, slack_bits=1)[1].height == 7


def test_unplaced_nodes_are_reported(spark):
    rows = [(0, 1, None), (0, 2, 1), (0, 3, 99), (0, 4, 5), (0, 5, 4)]
    nodes = spark.createDataFrame(rows, "tree_id int, node_id int, parent_id int")
    with pytest.raises(encode.UnplacedNodes, match="3 of 5"):
        encode.encode_tree(nodes)
    coded, _ = encode.encode_tree(nodes, unplaced="drop")
    assert {r["node_id"] for r in encode.unplaced_nodes(nodes, coded).collect()} == {3, 4, 5}
    up, low = spark.createDataFrame([(1,)], "k long"), spark.createDataFrame([(1, 1), (2, 7)], "k2 long, up long")
    levels = [("up", up, ["k"], None, ["k"]), ("low", low, ["k2"], ["up"], ["k2"])]
    with pytest.raises(encode.UnplacedNodes, match="1 rows of low"):
        encode.encode_key_tree(levels)
    assert encode.encode_key_tree(levels, orphans="drop")[0]["low"].count() == 1


def test_overflowed_subtree_is_coded_anew(spark):
    """Five children where four had room: their subtree moves below its own top, and stays within its region."""
    top = spark.createDataFrame([(3, 4)], "alpha long, level int")
    nodes = spark.createDataFrame([(0, 1, None)] + [(0, k, 1) for k in range(2, 7)] + [(0, 7, 2)], "tree_id int, node_id int, parent_id int")
    coded, _ = encode.reencode_subtree(nodes, top, 12)
    rows = {r["node_id"]: r["code"] for r in coded.collect()}
    own = (2 * 3 + 1) << (12 - 4 - 1)
    assert rows[1] == own and len(set(rows.values())) == 7 and all(abs(c - own) < (own & -own) for k, c in rows.items() if k > 1)
    pairs = horizontal.height_split_join(coded.select("node_id", "code"), coded.select("node_id", "code"))
    assert {(r["a_node_id"], r["d_node_id"]) for r in pairs.collect()} == {(1, k) for k in range(2, 8)} | {(2, 7)}
    with pytest.raises(encode.CodeSpaceExceeded):
        encode.reencode_subtree(nodes, top, 7)


def test_code_space_runs_out(spark):
    deep = spark.createDataFrame([(0, k) for k in (1, 70)], "alpha long, level int")
    with pytest.raises(encode.CodeSpaceExceeded):
        encode.finish(deep)


def test_siblings_over_many_tasks(spark):
    df = spark.range(5000).selectExpr("id % 3 AS p", "id * 37 % 5001 AS v")
    wide = {(r["p"], r["v"]): (r["ordinal"], r["fanout"]) for r in encode.with_fanout(df, ["p"], ["v"], wide=True).collect()}
    slim = {(r["p"], r["v"]): (r["ordinal"], r["fanout"]) for r in encode.with_fanout(df, ["p"], ["v"]).collect()}
    assert wide == slim


def test_appended_children_move_no_code(spark):
    parents = spark.createDataFrame([(1, 0, 1), (2, 1, 1)], "id long, alpha long, level int")
    kids = encode.with_fanout(spark.createDataFrame([(1, 10), (1, 11), (1, 12), (2, 20)], "id long, kid long"), ["id"], ["kid"])
    slots = encode.free_slots(kids, ["id"])
    assert {r["id"]: (r["used"], r["places"], r["next_slot"]) for r in slots.collect()} == {1: (3, 4, 3), 2: (1, 2, 1)}
    new = spark.createDataFrame([(1, 13), (1, 14), (2, 21)], "id long, kid long")
    coded, over = encode.append_children(parents, slots, new, "id", "id", ["kid"], 8)
    assert {(r["kid"], r["alpha"], r["level"]) for r in coded.collect()} == {(13, 3, 3), (21, 3, 2)}
    assert [r["kid"] for r in over.collect()] == [14]


def test_forests_merge_and_split(spark):
    nodes = spark.createDataFrame([(t, c) for t in (3, 9, 40) for c in (4, 2, 6)], "tree_id long, code long")
    one, meta = encode.merge_forest(nodes, 3)
    assert meta.height == 5 and one.select("code").distinct().count() == 9
    assert horizontal.height_split_join(one.where("tree_id = 9"), one).count() == 2
    back = encode.split_forest(one, 3)
    assert {(r["tree_no"], r["code"]) for r in back.collect()} == {(k, c) for k in range(3) for c in (4, 2, 6)}


def test_page_repairs():
    html = '<!DOCTYPE html><html><head><title>a<b</title><script>"</p>"</script></head><body><p><b>x<br><p>y</b><!-- <p> --><li>z</div></body>'
    nodes = pages.parse(html)
    shown = [(n[2], n[3]) for n in nodes]
    assert shown == [(0, "#root"), (1, "html"), (2, "head"), (3, "title"), (3, "script"), (2, "body"), (3, "p"), (4, "b"), (5, "br"), (3, "p"), (4, "li")]
    assert nodes[3][4] == "a<b" and nodes[4][4] == '"</p>"'
    assert pages.parse("") == [[-1, 0, 0, "#root", "", 0]]
    assert pages.parse("<p")[0][4] == "<p" and pages.parse("<script>x")[1][4] == "x"


def test_path_queries(spark):
    html = spark.createDataFrame([(1, "<article><h1>the x</h1><p><b>1</b></p><p>2</p></article>"), (2, "<article><h1>some</h1><p><b>3</b></p></article>"), (3, None)], "page_id long, html string")
    nodes, _ = encode.finish(encode.encode_paths(pages.html_nodes(html)).drop("path"))
    values = lambda p: sorted(r["value"] for r in paths.path_query(nodes, p).collect())
    assert values('//article[h1~"the"]//b') == ["1"]
    assert values("/article/p/b") == ["1", "3"]
    assert values("//article[p[b]]/h1") == ["some", "the x"]
    assert values("//p[1]") == [] and values("//p[3]") == ["2"]
    assert values("//article/*[b=3]") == [""]
    with pytest.raises(ValueError):
        paths.parse("article")


def test_rollups(spark, sf):
    t, meta = tables.trade_tree(spark, sf)
    near = rollup.nearest_ancestor(t["orders"].select("code").unionByName(t["customer"].select("code")), t["lineitem"].select("code"))
    assert near.where(C.is_ancestor("a_code", "d_code")).count() == t["lineitem"].count()
    assert rollup.top_k_subtrees(t["customer"], t["orders"], 3).count() == 3
    assert rollup.subtree_frame_count(t["orders"].select("code"), 1 << 8).where("n_in_span < 1").count() == 0


# Results and false hits of the sets at 60,000 and 600 rows, from the survey's own prototype.
ANCHORS = {"SLLH": (54372, 0), "SSLH": (1116, 0), "SLSL": (22, 0), "SSSL": (48, 0), "MLLH": (56463, 884), "MLSH": (1124, 18), "MSLH": (736, 300), "MSSH": (522, 19), "MLLL": (2719, 14320), "MSSL": (47, 138)}


@pytest.mark.parametrize("name", ANCHORS)
def test_synthetic_sets(spark, name):
    z = synthetic.sizes(name, 60_000, 600)
    a, d = synthetic.ancestors(spark, name, z), synthetic.descendants(spark, name, z)
    rows = horizontal.lifted_join(a, d, "max", keep_false_hits=True).groupBy("is_true").count().collect()
    got = {r["is_true"]: r["count"] for r in rows}
    assert (got.get(True, 0), got.get(False, 0)) == ANCHORS[name]
    assert a.select("code").distinct().count() == z.n_a and d.select("code").distinct().count() == z.n_d
    assert a.select(C.height_of("code")).distinct().count() == synthetic.SHAPES[name].a_heights


def test_more_buffer_never_costs_more(spark):
    rows = workloads.cost_crossover(spark, 10**6).orderBy("buffer_pages").collect()
    costs = [r["sort_pages"] for r in rows]
    assert costs == sorted(costs, reverse=True)


def test_layouts(spark, sf, tmp_path):
    t, meta = tables.trade_tree(spark, sf)
    path = str(tmp_path / "nodes")
    sinks.write_nodes(t["lineitem"].select("code", "l_linenumber"), path)
    back = spark.read.parquet(path).where("code between 100 and 5000")
    assert "PushedFilters: [IsNotNull(code), GreaterThanOrEqual(code,100), LessThanOrEqual(code,5000)]" in back._jdf.queryExecution().executedPlan().toString()
    sinks.write_nodes(t["orders"].select("code"), str(tmp_path / "cut"), "by_subtree", meta.height, 3)
    assert spark.read.parquet(str(tmp_path / "cut")).count() == t["orders"].count()
    with pytest.raises(ValueError):
        sinks.write_nodes(t["orders"], path, "unknown")


def test_streams_equal_batches(spark, sf):
    events, _ = tables.calendar_events(spark, sf)
    hours = events.select(F.col("hour_code").alias("code")).distinct()
    found = streams.run_to_end(streams.stream_contained(hours, streams.event_stream(spark, sf).select("code", "event_id"), [16]), "t1")
    assert found.count() == events.count()
    placed = streams.run_to_end(streams.append_children_stream(streams.event_stream(spark, sf).select(F.col("user_id").alias("parent_code"), F.col("user_id").alias("up_alpha"), F.lit(8).alias("up_level"), F.lit(2).alias("bits"), F.col("event_id").alias("child")), 40), "t2")
    assert placed.where("overflow and code is not null").count() == 0
    assert placed.where("not overflow").select("code").distinct().count() == placed.where("not overflow").count()
    deduped = streams.run_to_end(streams.dedup_nodes(streams.event_stream(spark, sf).select("at", "code")), "t3")
    assert deduped.count() == events.select("code").distinct().count()


def test_windows_are_hours(spark, sf):
    got = streams.run_to_end(streams.windowed_descendants(streams.event_stream(spark, sf)), "t4", "complete")
    events, _ = tables.calendar_events(spark, sf)
    assert sorted(r["n"] for r in got.collect()) == sorted(r["count"] for r in events.groupBy("hour_code").count().collect())


def test_sliding_and_session_windows_and_late_rows(spark, tmp_path):
    from datetime import datetime

    at = lambda minute: datetime(2024, 1, 1, 10, minute)
    rows = [[(1, "u", at(0)), (2, "u", at(10)), (3, "v", at(11))], [(4, "u", at(59))], [(6, "v", at(58))], [(5, "u", at(1))]]
    for k, batch in enumerate(rows):
        spark.createDataFrame(batch, "code long, user string, at timestamp").coalesce(1).write.parquet(str(tmp_path / "in" / f"b{k}"))
    read = lambda: spark.readStream.schema("code long, user string, at timestamp").option("maxFilesPerTrigger", 1).option("recursiveFileLookup", True).parquet(str(tmp_path / "in"))
    sliding = streams.run_to_end(streams.windowed_descendants(read(), "20 minutes", "10 minutes", "2 hours"), "slide", "complete")
    assert sum(r["n"] for r in sliding.collect()) == 12
    sessions = streams.run_to_end(streams.session_descendants(read(), "user", "30 minutes", "2 hours"), "sess", "complete").collect()
    assert sorted((r["user"], r["n"]) for r in sessions) == [("u", 1), ("u", 3), ("v", 1), ("v", 1)]
    # Files are read in order of their time: the last comes after a batch at the watermark 10:54, so its row is late.
    late = streams.run_to_end(streams.windowed_descendants(read(), "10 minutes", late="5 minutes"), "late")
    assert sum(r["n"] for r in late.collect()) == 3


def test_stream_of_ancestors_meets_stream_of_descendants(spark, sf):
    events, _ = tables.calendar_events(spark, sf)
    raw = streams.event_stream(spark, sf)
    hours = raw.select(F.col("hour_code").alias("code"), F.date_trunc("hour", "at").alias("start_at")).withWatermark("start_at", "10 minutes").dropDuplicates(["code", "start_at"])
    hours = hours.withColumn("end_at", F.col("start_at") + F.expr("interval 1 hour"))
    found = streams.run_to_end(streams.stream_stream_contain(hours, streams.event_stream(spark, sf).select("code", "at", "event_id"), 16, marked=True), "both")
    assert found.select("d_event_id").distinct().count() == found.count() == events.count()


def test_entry_works_without_the_operators_for_text(spark):
    import __spark_entry__ as e

    assert e.entry(spark).count() > 0
    assert set(e.oracle_sql()) <= set(e.queries())


def test_places_in_document_order_equal_one_sort(spark):
    """Over several tasks, with columns named like the numbering's own, repeated codes and no rows at all."""
    import random

    r = random.Random(5)
    codes = [r.randrange(1, 1 << 12) for _ in range(500)] + [1 << 11] * 3
    df = spark.createDataFrame([(c, i, "x") for i, c in enumerate(codes)], "code long, ordinal long, `a.b` string").repartition(7)
    got = rollup.document_places(df)
    assert got.columns == [*df.columns, "place"]
    rows = sorted(got.select("place", "code", "ordinal").collect())
    low = lambda c: c & -c
    assert [x[0] for x in rows] == list(range(1, len(codes) + 1)) and sorted(x[2] for x in rows) == list(range(len(codes)))
    assert [x[1] for x in rows] == sorted(codes, key=lambda c: (c - low(c) + 1, -(c + low(c) - 1)))
    assert rollup.document_places(df.where("code < 0")).count() == 0


def test_wide_prefixes_equal_for_hot_parents(spark, monkeypatch):
    """Siblings numbered over many tasks get the prefixes and codes that one task gives them, and the root, which has no parent, stays."""
    from treejoin.joins.prefix import encode_wide

    nodes = spark.createDataFrame([(0, "r", None)] + [(0, f"k{i:03d}", "r") for i in range(200)] + [(0, f"m{i}", "k007") for i in range(3)], "tree_id int, node_id string, parent_id string")
    before = sorted(encode_wide(nodes).select("node_id", "depth", "prefix").collect())
    codes = sorted(encode.encode_tree(nodes)[0].select("node_id", "code").collect())
    monkeypatch.setattr(encode, "WIDE_ROWS", 50)
    assert sorted(encode_wide(nodes).select("node_id", "depth", "prefix").collect()) == before
    assert sorted(encode.encode_tree(nodes)[0].select("node_id", "code").collect()) == codes and len(codes) == 204
    assert len(before) == 204 and len({x[2] for x in before}) == 204
