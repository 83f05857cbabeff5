"""Measures: results, false hits, selectivity, time ratios, partition reports, kernel counters, scaling."""

from __future__ import annotations

import math
import re
import time

from pyspark.sql import DataFrame, Observation
from pyspark.sql import functions as F

from ..joins import baselines, vertical
from ..joins.horizontal import lifted_join
from ..plans.cost import choose_lift, relative_buffer, stats_of  # noqa: F401


def timed(df: DataFrame) -> float:
    """Seconds that the plan takes when its rows go nowhere."""
    start = time.perf_counter()
    df.write.format("noop").mode("overwrite").save()
    return time.perf_counter() - start


def physical_cost(df: DataFrame) -> dict[str, int]:
    """What a run of the plan costs: rows out, exchanges and joins of the plan, bytes shuffled and spilled by its stages."""
    spark = df.sparkSession
    store = spark.sparkContext._jsc.sc().statusStore()
    empty, quantiles = spark._jvm.java.util.ArrayList(), spark.sparkContext._gateway.new_array(spark._jvm.double, 0)
    stages = lambda: {(x.stageId(), x.attemptId()): x for x in (lambda found: [found.apply(i) for i in range(found.size())])(store.stageList(empty, False, False, quantiles, empty))}
    before = set(stages())
    seen = Observation()
    df.observe(seen, F.count(F.lit(1)).alias("rows")).write.format("noop").mode("overwrite").save()
    own = [x for k, x in stages().items() if k not in before]
    plan = df._jdf.queryExecution().executedPlan().toString()
    return {
        "rows": seen.get["rows"],
        "exchanges": len(re.findall(r"\b(?:Exchange|BroadcastExchange)\b", plan)),
        "joins": len(re.findall(r"\b\w*(?:HashJoin|MergeJoin|NestedLoopJoin|CartesianProduct)\b", plan)),
        "stages": len(own),
        "shuffle_bytes": sum(x.shuffleWriteBytes() for x in own),
        "spilled_bytes": sum(x.diskBytesSpilled() for x in own),
    }


def timed_with_build(A: DataFrame, D: DataFrame, height: int, kernel: str, kind: str = "sort", budget_rows: int = 1_000_000) -> tuple[float, float]:
    """(seconds to sort or index both sides, seconds to join what that gave)."""
    made = baselines.prepare(A, D, height, budget_rows, kind)
    return made.seconds, timed(baselines.join_prepared(made, kernel))


def improvement_ratio(base: float, own: float) -> float:
    return (base - own) / base


def speedup(base: float, own: float) -> float:
    return base / own


def scaling_slope(points: list[tuple[float, float]]) -> float:
    """Least-squares slope of log seconds over log size."""
    xs, ys = [math.log(x) for x, _ in points], [math.log(y) for _, y in points]
    mx, my = sum(xs) / len(xs), sum(ys) / len(ys)
    return sum((x - mx) * (y - my) for x, y in zip(xs, ys)) / sum((x - mx) ** 2 for x in xs)


def best_region_baseline(times: dict[str, float]) -> tuple[str, float]:
    """The least of the index-probe, stack-merge and skip-merge times."""
    return min(((m, times[m]) for m in ("index_probe", "stack", "skip") if m in times), key=lambda x: x[1])


def false_hits(A: DataFrame, D: DataFrame, lift: str | int = "max") -> DataFrame:
    """(n_candidates, n_true, n_false, precision) of a lifted join, in one pass."""
    found = lifted_join(A.select("code"), D.select("code"), lift, keep_false_hits=True)
    row = found.agg(F.count("*").alias("n_candidates"), F.coalesce(F.sum(F.col("is_true").cast("long")), F.lit(0)).alias("n_true"))
    return row.select("n_candidates", "n_true", (F.col("n_candidates") - F.col("n_true")).alias("n_false"), (F.col("n_true") / F.col("n_candidates")).alias("precision"))


def selectivity(A: DataFrame, D: DataFrame, pairs: DataFrame) -> DataFrame:
    """(n_a, n_d, n_pairs, per_a, per_min, a_matched, d_matched): results per ancestor and per row of the smaller side."""
    a, d = A.agg(F.count("*").alias("n_a")), D.agg(F.count("*").alias("n_d"))
    r = pairs.agg(F.count("*").alias("n_pairs"), F.countDistinct("a_code").alias("a_matched"), F.countDistinct("d_code").alias("d_matched"))
    one = a.join(d, F.lit(True)).join(r, F.lit(True))
    return one.select("n_a", "n_d", "n_pairs", (F.col("n_pairs") / F.col("n_a")).alias("per_a"), (F.col("n_pairs") / F.least("n_a", "n_d")).alias("per_min"), "a_matched", "d_matched")


def partition_report(A: DataFrame, D: DataFrame, height: int, budget_rows: int, level: int | None = None) -> DataFrame:
    """The cut plan: (part, lo, hi, a_rows, d_rows, action, bits)."""
    return vertical.as_table(A.sparkSession, vertical.plan(A, D, height, budget_rows, level).parts)


def kernel_counters(A: DataFrame, D: DataFrame, height: int, budget_rows: int = 1_000_000) -> DataFrame:
    """(method, n_pairs, scanned, skipped, rescanned) of the merge and probe baselines."""
    forms = {
        "index_probe_d": lambda: baselines.index_probe_join(A, D, height, "A", budget_rows, counters=True),
        "merge_rescan": lambda: baselines.merge_rescan_join(A, D, height, budget_rows, counters=True),
        "stack": lambda: baselines.stack_merge_join(A, D, height, budget_rows=budget_rows, counters=True),
        "skip": lambda: baselines.skip_merge_join(A, D, height, budget_rows, counters=True),
        "skip_enclosing": lambda: baselines.skip_merge_join(A, D, height, budget_rows, counters=True, skip="enclosing"),
    }
    out = None
    for name, form in forms.items():
        row = form().agg(*[F.coalesce(F.sum(c), F.lit(0)).alias(c) for c in ("n_pairs", "scanned", "skipped", "rescanned")]).select(F.lit(name).alias("method"), "*")
        out = row if out is None else out.unionByName(row)
    return out
