"""Headline queries at $BENCH_SF_DIR on local[$BENCH_CPUS]; prints one JSON line.

All sides are stored once before anything is timed, every method is told the ancestors' heights, and a method's time has
all that it plans, sorts and builds, with all rows produced (noop sink).  A small set of each kind warms up first; then every form
is run once.  Beside the seconds: improvement and speedup of the proposed joins over the best region baseline of each set.
"""

from __future__ import annotations

import json
import os
import sys

sys.path.insert(0, os.path.dirname(os.path.abspath(__file__)))

from treejoin import workloads as w  # noqa: E402
from treejoin.joins import baselines, horizontal, vertical  # noqa: E402
from treejoin.joins.common import checkpointed, distinct_heights  # noqa: E402
from treejoin.operators.measures import scaling_slope, timed_with_build  # noqa: E402
from treejoin.session import local_session  # noqa: E402
from treejoin.sources.synthetic import SHAPES, ancestors, descendants, sizes, synthetic_pair  # noqa: E402

SF = os.environ.get("BENCH_SF_DIR", "/root/testdata/sf0.1")
BUDGET = 100_000
REAL = ("B2", "B4", "B8", "B10", "D1", "D4", "D9", "D10", "D10b")


def main() -> None:
    spark = local_session()
    spark.sparkContext.setLogLevel("ERROR")

    def stored(a, d, height, heights=None):
        a, d = checkpointed(a), checkpointed(d)
        return a, d, height, heights or distinct_heights(a)

    sets = {n: stored(*synthetic_pair(spark, SF, n), w.set_heights(n)) for n in SHAPES}
    w.compare({n: sets[n] for n in ("SSSH", "MSSH")}, BUDGET, warm=True)
    times = w.compare(sets, BUDGET, warm=False)
    times |= w.compare({n: stored(*w.real_pairs(spark, SF, (n,))[n]) for n in REAL}, BUDGET, warm=False)
    out = {f"{method}_{name}": seconds for name, own in times.items() for method, seconds in own.items()}
    for name in ("MLLH", "MLSH", "MSLH", "MLLL"):
        a, d, _, heights = sets[name]
        out[f"split_{name}"] = w.seconds(lambda: horizontal.height_split_join(a, d, "explode", heights=heights))
        out[f"split_union_{name}"] = w.seconds(lambda: horizontal.height_split_join(a, d, "union", heights=heights))
    for name in ("SLLL", "MLLL"):
        a, d, height, _ = sets[name]
        smaller = min(a.count(), d.count())
        for share in (0.5, 2.0, 8.0, 32.0):
            out[f"buffer_{share:g}_{name}"] = w.seconds(lambda: vertical.subtree_partition_join(a, d, height, max(1, int(smaller * share / 100))))
    a, d, height, _ = sets["SSLH"]
    for source, side in (("stored", checkpointed(baselines.with_regions(a))), ("derived", a)):
        out[f"regions_{source}_SSLH"] = w.seconds(lambda: baselines.stack_merge_join(side, d, height, budget_rows=BUDGET, region_source=source))
    out["build_sort_SSLH"], out["stack_prepared_SSLH"] = timed_with_build(a, d, height, "stack_descendant", "sort", BUDGET)
    out["build_index_SSLH"], out["skip_prepared_SSLH"] = timed_with_build(a, d, height, "skip_enclosing", "index", BUDGET)
    points = []
    for k in (1, 4, 16, 64):
        z = sizes("MLLL", k * 75_000, k * 750)
        points.append((z.n_a, w.seconds(lambda: horizontal.lifted_join(ancestors(spark, "MLLL", z), descendants(spark, "MLLL", z), "max", heights=w.set_heights("MLLL")))))
    gains = w.improvements(times)
    print(json.dumps({
        "metric": "total_seconds_containment_joins",
        "value": round(sum(out.values()), 3),
        "unit": "sec",
        "queries": {k: round(v, 3) for k, v in out.items()},
        "sf": os.path.basename(SF.rstrip("/")),
        "improvement": {f"{m}_{n}": round(i, 3) for n, m, _, i, _ in gains},
        "speedup": {f"{m}_{n}": round(x, 2) for n, m, _, _, x in gains},
        "scaling_slope": round(scaling_slope(points), 3),
    }))


if __name__ == "__main__":
    main()
