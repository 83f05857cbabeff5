"""The experiment workloads on the given tables: page joins, key-tree joins, and the parameter sweeps."""

from __future__ import annotations

import time
from collections.abc import Callable
from dataclasses import replace
from functools import partial

from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F

from .joins import baselines
from .joins.common import as_form, checkpointed, distinct_heights
from .joins.horizontal import height_split_join, lifted_join, single_height_join
from .joins.vertical import subtree_partition_join
from .operators.encode import merge_forest
from .operators.measures import best_region_baseline, improvement_ratio, speedup, timed
from .plans.cost import Stats, buffered_cost, io_cost, relative_buffer, stats_of
from .sources.pages import dom_nodes, elements
from .sources.synthetic import LOWEST, SHAPES, ancestors, descendants, sizes, synthetic_pair
from .sources.tables import LINEITEM_ORDER, load_table, trade_tree

Pair = tuple[DataFrame, DataFrame]


def dom_pair(spark: SparkSession, sf_dir: str, name: str) -> Pair:
    """A and D of page join B1 .. B10, as (tree_id, code, ...)."""
    nodes, meta = dom_nodes(spark, sf_dir)
    tag = lambda *labels: elements(nodes, *labels)
    exploded = lambda a, d: height_split_join(a, d, "explode", on_tree=True)
    if name == "B1":
        return tag("li"), tag("a").orderBy("tree_id", "code").limit(1)
    if name == "B2":
        return tag("b"), tag("br", "li")
    if name == "B3":
        one, _ = merge_forest(nodes, meta.height)
        return elements(one, "article").where("tree_id = 6").withColumn("tree_id", F.lit(0)), elements(one, "p").withColumn("tree_id", F.lit(0))
    if name == "B4":
        return tag("li"), tag("a").where("length(value) >= 6")
    if name == "B5":
        return tag("head"), tag("title")
    if name == "B6":
        return tag("article"), tag("b").where("tree_id % 25 = 0")
    if name == "B7":
        return tag("body"), tag("nav")
    if name == "B8":
        return as_form(exploded, tag("p"), tag("b"), "left_semi", True), tag("b")
    if name == "B9":
        return tag("b"), tag("br")
    if name == "B10":
        roots = tag("head", "nav", "article")
        return roots, as_form(exploded, roots, nodes, "desc_semi", True)
    raise KeyError(name)


def key_pair(spark: SparkSession, sf_dir: str, name: str) -> Pair:
    """A and D of key-tree join D1 .. D10 (and D10b)."""
    t, _ = trade_tree(spark, sf_dir)
    orders, items, customers = t["orders"], t["lineitem"], t["customer"]
    some = customers.where("c_mktsegment <> 'HOUSEHOLD'")
    pairs = {
        "D1": lambda: (orders, items.where("l_quantity = 50")),
        "D2": lambda: (orders, items.where("l_returnflag = 'R' AND l_quantity > 49 AND l_discount >= 0.09")),
        "D3": lambda: (orders, items.where("l_shipdate >= timestamp_ntz'1997-03-01' AND l_shipdate < timestamp_ntz'1997-03-08'")),
        "D4": lambda: (orders, items.where("ordinal = 0")),
        "D5": lambda: (some, orders.where("o_orderpriority LIKE '1-%'")),
        "D6": lambda: (some, items.where("l_quantity = 1 AND l_returnflag = 'A'")),
        "D7": lambda: (customers, orders.where("year(o_orderdate) = 1997")),
        "D8": lambda: (customers, items.orderBy("l_orderkey", *LINEITEM_ORDER).limit(3)),
        "D9": lambda: (customers, orders),
        "D10": lambda: (orders.where("o_orderstatus = 'F'"), items),
        "D10b": lambda: (t["nation"].select("code").unionByName(customers.select("code")).unionByName(orders.where("o_orderstatus = 'F'").select("code")), items),
    }
    a, d = pairs[name]()
    return a.select("code"), d.select("code")


def sizes_of(pair: Pair, on_tree: bool) -> DataFrame:
    """(n_a, n_d, n_pairs) of a join."""
    a, d = pair
    n = lambda df, name: df.agg(F.count("*").alias(name))
    pairs = height_split_join(a, d, "explode", on_tree=on_tree)
    return n(a, "n_a").join(n(d, "n_d"), F.lit(True)).join(n(pairs, "n_pairs"), F.lit(True))


def synthetic_result(spark: SparkSession, sf_dir: str, name: str) -> DataFrame:
    """(name, n_a, n_d, h_a, h_d, n_pairs, n_false): single-height sets by the single-height join, others lifted to the top."""
    from .functions.codes import height_of

    a, d, _ = synthetic_pair(spark, sf_dir, name)
    side = lambda df, s: df.agg(F.count("*").alias(f"n_{s}"), F.size(F.collect_set(height_of("code"))).cast("long").alias(f"h_{s}"))
    if SHAPES[name].a_heights == 1:
        got = single_height_join(a, d, 10).agg(F.count("*").alias("n_pairs"), F.lit(0).cast("long").alias("n_false"))
    else:
        got = lifted_join(a, d, "max", keep_false_hits=True).agg(F.coalesce(F.sum(F.col("is_true").cast("long")), F.lit(0)).alias("n_pairs"), F.coalesce(F.sum((~F.col("is_true")).cast("long")), F.lit(0)).alias("n_false"))
    return side(a, "a").join(side(d, "d"), F.lit(True)).join(got, F.lit(True)).select(F.lit(name).alias("name"), "n_a", "n_d", "h_a", "h_d", "n_pairs", "n_false")


SHARES = (0.5, 1.0, 2.0, 4.0, 8.0, 16.0, 32.0)


def buffer_sweep(spark: SparkSession, sf_dir: str) -> DataFrame:
    """(name, share, n_pairs, cut_pages, region_pages): the partition join run with each buffer share of the smaller side, and
    both methods' modelled pages with that buffer."""
    out = None
    for name in ("SLLL", "MLLL"):
        a, d, height = synthetic_pair(spark, sf_dir, name)
        n_a, n_d = a.count(), d.count()
        for share in SHARES:
            s = at_share(n_a, n_d, share)
            pairs = subtree_partition_join(a, d, height, max(1, int(min(n_a, n_d) * share / 100)))
            pages = [F.lit(buffered_cost(m, s)).cast("long").alias(c) for m, c in (("subtree_partition", "cut_pages"), ("best_region", "region_pages"))]
            row = pairs.agg(F.count("*").alias("n_pairs")).select(F.lit(name).alias("name"), F.lit(share).alias("share"), "n_pairs", *pages)
            out = row if out is None else out.unionByName(row)
    return out


def at_share(n_a: int, n_d: int, share: float) -> Stats:
    s = stats_of(n_a, n_d)
    return replace(s, buffer_pages=int(min(s.a_pages, s.d_pages) * share / 100))


def buffer_parts(spark: SparkSession, sf_dir: str) -> DataFrame:
    """(name, share, budget_rows, n_parts, max_rows): the cut per buffer share."""
    from .joins.vertical import plan

    rows = []
    for name in ("SLLL", "MLLL"):
        a, d, height = synthetic_pair(spark, sf_dir, name)
        n_a, n_d = a.count(), d.count()
        for share in SHARES:
            budget = max(1, int(min(n_a, n_d) * share / 100))
            kept = [p for p in plan(a, d, height, budget).parts if p.action != "purge"]
            rows.append((name, share, budget, len(kept), max((min(p.a_rows, p.d_rows) for p in kept), default=0)))
    return spark.createDataFrame(rows, "name string, share double, budget_rows long, n_parts long, max_rows long")


def scalability(spark: SparkSession, sf_dir: str) -> DataFrame:
    """(name, k, n_a, n_pairs) for k eighths of lineitem's size."""
    base = load_table(spark, sf_dir, "lineitem").count() // 8
    out = None
    for name in ("SLLL", "MLLL"):
        for k in range(1, 9):
            z = sizes(name, k * base, k * base // 100)
            a, d = ancestors(spark, name, z), descendants(spark, name, z)
            pairs = single_height_join(a, d, 10) if name == "SLLL" else lifted_join(a, d, "max")
            row = pairs.agg(F.count("*").alias("n_pairs")).select(F.lit(name).alias("name"), F.lit(k).alias("k"), F.lit(z.n_a).cast("long").alias("n_a"), "n_pairs")
            out = row if out is None else out.unionByName(row)
    return out


def lift_ablation(spark: SparkSession, sf_dir: str) -> DataFrame:
    """(name, form, n_pairs): the height split in both forms and the lift, on a set of many heights.

    The sides are stored first, as every branch of a plan would work their codes out again, and each form is counted by
    itself, as one plan of them all would hold all their branches and broadcasts in the driver at once.
    """
    rows = []
    for name in ("MLSH", "MSSH", "MLSL"):
        a, d = (checkpointed(side) for side in synthetic_pair(spark, sf_dir, name)[:2])
        forms = {"union": partial(height_split_join, form="union"), "explode": partial(height_split_join, form="explode"), "lifted": partial(lifted_join, lift="max"), "auto": partial(lifted_join, lift="auto")}
        rows += [(name, form, join(a, d).count()) for form, join in forms.items()]
    return spark.createDataFrame(rows, "name string, form string, n_pairs long")


def cost_crossover(spark: SparkSession, n: int) -> DataFrame:
    """(buffer_pages, relative, cut_pages, sort_pages, cut_wins): where cutting is cheaper than sorting first."""
    rows = []
    for power in range(2, 16):
        s = stats_of(n, n, buffer_pages=1 << power)
        cut, sort = io_cost("subtree_partition", s), io_cost("sort_first", s)
        rows.append((1 << power, relative_buffer(1 << power, s.a_pages, s.d_pages), cut, sort, cut < sort))
    return spark.createDataFrame(rows, "buffer_pages long, relative double, cut_pages double, sort_pages double, cut_wins boolean")


Forms = dict[str, Callable[[], DataFrame]]


def forms_of(a: DataFrame, d: DataFrame, height: int, heights: list[int], budget_rows: int = 1_000_000) -> Forms:
    """The proposed joins and the three region baselines on one pair; every method is told A's heights."""
    forms = {
        "index_probe": lambda: baselines.index_probe_join(a, d, height, "auto", budget_rows),
        "stack": lambda: baselines.stack_merge_join(a, d, height, budget_rows=budget_rows),
        "skip": lambda: baselines.skip_merge_join(a, d, height, budget_rows),
        "partition": lambda: subtree_partition_join(a, d, height, budget_rows),
    }
    if len(heights) == 1:
        return forms | {"single": lambda: single_height_join(a, d, heights[0])}
    return forms | {"lifted": lambda: lifted_join(a, d, "max", heights=heights)}


def set_heights(name: str) -> list[int]:
    return list(range(LOWEST, LOWEST + SHAPES[name].a_heights))


def global_pair(spark: SparkSession, sf_dir: str, name: str) -> tuple[DataFrame, DataFrame, int]:
    """A page join's sides with one code a node over all pages, for methods that know one tree only."""
    a, d = dom_pair(spark, sf_dir, name)
    _, meta = dom_nodes(spark, sf_dir)
    if name == "B3":
        pages = dom_nodes(spark, sf_dir)[0].select("tree_id").distinct().count()
        return a.select("code"), d.select("code"), meta.height + max(1, (pages - 1).bit_length())
    last = dom_nodes(spark, sf_dir)[0].agg(F.max("tree_id")).first()[0] or 0
    whole = lambda df: df.select((F.call_function("shiftleft", F.col("tree_id").cast("long"), F.lit(meta.height)) + F.col("code")).alias("code"))
    return whole(a), whole(d), meta.height + max(1, int(last).bit_length())


def real_pairs(spark: SparkSession, sf_dir: str, names: tuple[str, ...]) -> dict[str, tuple[DataFrame, DataFrame, int]]:
    """Page joins (B..) and key-tree joins (D..) by name, with the tree's height."""
    _, meta = trade_tree(spark, sf_dir)
    return {n: global_pair(spark, sf_dir, n) if n.startswith("B") else (*key_pair(spark, sf_dir, n), meta.height) for n in names}


def method_results(spark: SparkSession, sf_dir: str, names: tuple[str, ...], budget_rows: int = 2000) -> DataFrame:
    """(name, method, n_pairs): every method's results on synthetic sets, page joins or key-tree joins.

    Sides are stored once and each method is counted by itself: one plan of all would hold all cuts' look-up tables at once.
    """
    rows = []
    for name in names:
        if name in SHAPES:
            a, d, height = synthetic_pair(spark, sf_dir, name)
            heights = set_heights(name)
        else:
            a, d, height = real_pairs(spark, sf_dir, (name,))[name]
            heights = distinct_heights(a)
        a, d = checkpointed(a), checkpointed(d)
        rows += [(name, method, form().count()) for method, form in forms_of(a, d, height, heights, budget_rows).items()]
    return spark.createDataFrame(rows, "name string, method string, n_pairs long")


def stored_against_derived(spark: SparkSession, sf_dir: str, names: tuple[str, ...] = ("SSLH", "MSLH"), budget_rows: int = 20_000) -> DataFrame:
    """(name, method, source, n_pairs): the baselines on stored regions and on regions worked out from the codes."""
    out = None
    for name in names:
        a, d, height = synthetic_pair(spark, sf_dir, name)
        for source in ("stored", "derived"):
            one = baselines.with_regions(a) if source == "stored" else a
            forms = {
                "index_probe": baselines.index_probe_join(one, d, height, "A", budget_rows, region_source=source),
                "merge_rescan": baselines.merge_rescan_join(one, d, height, budget_rows, region_source=source),
                "stack": baselines.stack_merge_join(one, d, height, budget_rows=budget_rows, region_source=source),
                "skip": baselines.skip_merge_join(one, d, height, budget_rows, region_source=source),
            }
            for method, pairs in forms.items():
                row = pairs.agg(F.count("*").alias("n_pairs")).select(F.lit(name).alias("name"), F.lit(method).alias("method"), F.lit(source).alias("source"), "n_pairs")
                out = row if out is None else out.unionByName(row)
    return out


def compare(pairs: dict[str, tuple[DataFrame, DataFrame, int, list[int]]], budget_rows: int = 1_000_000, warm: bool = True) -> dict[str, dict[str, float]]:
    """Seconds by set and method, build time included; sides should be stored; warm=True runs each form once before."""
    out: dict[str, dict[str, float]] = {}
    for name, (a, d, height, heights) in pairs.items():
        out[name] = {}
        for method, form in forms_of(a, d, height, heights, budget_rows).items():
            if warm:
                timed(form())
            out[name][method] = seconds(form)
    return out


def seconds(form: Callable[[], DataFrame]) -> float:
    """Seconds to plan and run a form, all rows produced."""
    start = time.perf_counter()
    timed(form())
    return time.perf_counter() - start


def improvements(times: dict[str, dict[str, float]]) -> list[tuple[str, str, float, float, float]]:
    """(name, method, seconds, improvement, speedup) of the proposed joins against the best region baseline of their set."""
    rows = []
    for name, own in times.items():
        _, best = best_region_baseline(own)
        rows += [(name, m, s, improvement_ratio(best, s), speedup(best, s)) for m, s in own.items() if m in ("single", "lifted", "partition")]
    return rows


def compare_methods(spark: SparkSession, sf_dir: str, names: tuple[str, ...] = tuple(SHAPES), budget_rows: int = 1_000_000) -> DataFrame:
    """improvements() of synthetic sets, page joins and key-tree joins, each side stored once before anything is timed."""
    pairs = {}
    for name in names:
        a, d, height = synthetic_pair(spark, sf_dir, name) if name in SHAPES else real_pairs(spark, sf_dir, (name,))[name]
        a, d = checkpointed(a), checkpointed(d)
        pairs[name] = (a, d, height, set_heights(name) if name in SHAPES else distinct_heights(a))
    return spark.createDataFrame(improvements(compare(pairs, budget_rows)), "name string, method string, seconds double, improvement double, speedup double")
