"""Cost formulas in pages, and the choices that rest on them."""

from __future__ import annotations

import math
from dataclasses import dataclass

from pyspark.sql import Column, DataFrame
from pyspark.sql import functions as F

from ..functions.codes import ancestor_at, height_of


@dataclass(frozen=True)
class Stats:
    """Rows and pages of both sides, the ancestors' distinct heights, and the buffer in pages."""

    a_rows: int
    d_rows: int
    a_pages: int
    d_pages: int
    heights: int = 1
    buffer_pages: int = 500


def pages(rows: int, row_bytes: int = 16, page_bytes: int = 4096) -> int:
    return -(-rows * row_bytes // page_bytes)


def stats_of(a_rows: int, d_rows: int, heights: int = 1, buffer_pages: int = 500, row_bytes: int = 16, page_bytes: int = 4096) -> Stats:
    return Stats(a_rows, d_rows, pages(a_rows, row_bytes, page_bytes), pages(d_rows, row_bytes, page_bytes), heights, buffer_pages)


def _sort(n: int, b: int) -> float:
    """Passes over n pages with b buffer pages, twice a level."""
    return 2 * n * max(1.0, math.log(max(n, 2), max(b, 2)))


def io_cost(method: str, s: Stats) -> float:
    """Modelled page reads and writes of a method."""
    both = s.a_pages + s.d_pages
    formulas = {
        "index_probe": lambda: min(s.a_pages + s.a_rows * math.log2(max(s.d_rows, 2)), s.d_pages + s.d_rows * math.log2(max(s.a_rows, 2))),
        "stack_merge": lambda: both,
        "skip_merge": lambda: both,
        "sort_first": lambda: _sort(s.a_pages, s.buffer_pages) + _sort(s.d_pages, s.buffer_pages) + both,
        "single_height": lambda: 3 * both,
        "height_split": lambda: 5 * s.a_pages + 3 * s.heights * s.d_pages if s.heights > 1 else 3 * both,
        "lifted_max": lambda: 3 * both,
        "subtree_partition": lambda: 3 * both,
        "in_memory": lambda: both,
        "theta": lambda: s.a_pages + s.a_pages * s.d_pages,
    }
    return float(formulas[method]())


def passes(s: Stats) -> int:
    """Rounds of cutting until the smaller side's parts fit the buffer: none if it fits whole, one up to the buffer's square."""
    smaller, b = min(s.a_pages, s.d_pages), max(3, s.buffer_pages)
    rounds = 0
    while smaller > b:
        smaller = -(-smaller // (b - 1))
        rounds += 1
    return rounds


def buffered_cost(method: str, s: Stats) -> int:
    """Page reads and writes as they depend on the buffer: each round of cutting moves both sides twice, sorting goes by runs."""
    both = s.a_pages + s.d_pages
    if method in ("subtree_partition", "lifted_max", "single_height"):
        return both * (1 + 2 * passes(s))
    if method == "best_region":
        b = max(3, s.buffer_pages)

        def sort(n: int) -> int:
            runs, rounds = -(-n // b), 1
            while runs > 1:
                runs = -(-runs // (b - 1))
                rounds += 1
            return 2 * n * rounds

        return sort(s.a_pages) + sort(s.d_pages) + both
    raise KeyError(method)


METHODS = ("in_memory", "single_height", "lifted_max", "subtree_partition", "height_split", "sort_first", "stack_merge", "skip_merge", "index_probe", "theta")


def relative_buffer(buffer: int, a: int, d: int) -> float:
    """The buffer as a share of the smaller side, in the unit of the arguments."""
    return buffer / max(1, min(a, d))


def cut_pays(s: Stats) -> bool:
    """Whether joining by parts costs less than sorting first and merging."""
    return io_cost("subtree_partition", s) < io_cost("sort_first", s)


def candidates_at(A: DataFrame, D: DataFrame, h: int) -> Column | int:
    """Candidates of a lift to h, exactly: the sum over lifted keys of both sides' counts."""
    own = height_of("code")
    a = A.where(own <= h).groupBy(ancestor_at("code", h).alias("k")).agg(F.count("*").alias("na"))
    d = D.where(own < h).groupBy(ancestor_at("code", h).alias("k")).agg(F.count("*").alias("nd"))
    return a.join(d, "k").agg(F.coalesce(F.sum(F.col("na") * F.col("nd")), F.lit(0))).first()[0]


def choose_lift(A: DataFrame, D: DataFrame, heights: list[int], row_cost: float = 3.0, candidate_cost: float = 0.2) -> list[int]:
    """The heights to lift to: fewer keys a descendant against more false hits.

    For each height h the cost is that of moving both sides, D once for every height at or above h, plus h's candidates;
    ties go to fewer keys.  All candidate counts come from one pass over each side, as partial aggregates.
    """
    if len(heights) == 1:
        return heights
    own = height_of("code")
    at = lambda strict: F.filter(F.array(*[F.lit(h) for h in heights]), (lambda h: h > own) if strict else (lambda h: h >= own))
    grouped = {}
    for name, df, strict in (("na", A, False), ("nd", D, True)):
        lifted = df.where("code is not null").select("code", F.explode(at(strict)).alias("h"))
        grouped[name] = lifted.groupBy("h", ancestor_at("code", F.col("h")).alias("k")).agg(F.count("*").alias(name))
    counted = grouped["na"].join(grouped["nd"], ["h", "k"]).groupBy("h").agg(F.sum(F.col("na") * F.col("nd")).alias("c"))
    found = dict(counted.collect())
    n_a, n_d = A.count(), D.count()

    def cost(h: int) -> float:
        return row_cost * (n_a + n_d * sum(x >= h for x in heights)) + candidate_cost * (found.get(h) or 0)

    return [min(heights, key=lambda h: (cost(h), -h))]
