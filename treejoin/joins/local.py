"""Joins of one part within a task, over Arrow columns: binary search, index probes, merges and stacks.

Each kernel takes the two code arrays of a part (and A's regions, where they are stored) and returns the matching positions
with counts of the elements it read, never read, and read again; they are counted as it goes.  Regions contain points: a
contains d if d's code is within a's region and differs.
"""

from __future__ import annotations

from dataclasses import dataclass

import numpy as np
import pyarrow as pa
from pyspark.sql import DataFrame
from pyspark.sql import types as T

Pairs = tuple[np.ndarray, np.ndarray, int, int, int]
Regions = tuple[np.ndarray, np.ndarray]


def regions(codes: np.ndarray) -> tuple[np.ndarray, np.ndarray]:
    half = (codes & -codes) - 1
    return codes - half, codes + half


def _document_order(region: Regions) -> np.ndarray:
    """By start, then by falling end: an ancestor comes before what it contains.  Sorted input is only read once."""
    start, end = region
    if len(start) < 2 or ((start[1:] > start[:-1]) | (start[1:] == start[:-1]) & (end[1:] <= end[:-1])).all():
        return np.arange(len(start))
    return np.lexsort((-end, start))


def _by_code(codes: np.ndarray) -> np.ndarray:
    if (codes[1:] >= codes[:-1]).all():
        return np.arange(len(codes))
    return np.argsort(codes, kind="stable")


def _ranges(lo: np.ndarray, hi: np.ndarray) -> tuple[np.ndarray, np.ndarray]:
    """(owner, position) of every position in lo[i] .. hi[i] - 1."""
    n = np.maximum(hi - lo, 0)
    owner = np.repeat(np.arange(len(lo)), n)
    return owner, np.arange(n.sum()) - np.repeat(np.cumsum(n) - n, n) + np.repeat(lo, n)


def search(a: np.ndarray, d: np.ndarray, region: Regions | None = None) -> Pairs:
    """D sorted by code; each a takes its range by two binary searches."""
    order = _by_code(d)
    ds = d[order]
    start, end = region or regions(a)
    ai, at = _ranges(np.searchsorted(ds, start), np.searchsorted(ds, end, "right"))
    own = ds[at] != a[ai]
    return ai[own], order[at[own]], len(a) + len(d), 0, 0


def probe_descendants(a: np.ndarray, d: np.ndarray, region: Regions | None = None) -> Pairs:
    """An ordered index on D, probed by each a with its range.  Only entries in a range are read."""
    order = _by_code(d)
    ds = d[order]
    start, end = region or regions(a)
    ai, at = _ranges(np.searchsorted(ds, start), np.searchsorted(ds, end, "right"))
    touched = np.zeros(len(ds), dtype=bool)
    touched[at] = True
    own = ds[at] != a[ai]
    return ai[own], order[at[own]], len(a) + len(at), int((~touched).sum()), len(at) - int(touched.sum())


@dataclass(frozen=True)
class Nest:
    """An index of nested intervals: distinct codes in document order, their regions, for each the place of the nearest
    one around it (or -1), and where its rows stand in `rows`."""

    codes: np.ndarray
    starts: np.ndarray
    ends: np.ndarray
    around: np.ndarray
    rows: np.ndarray
    first: np.ndarray
    n: np.ndarray

    @classmethod
    def of(cls, codes: np.ndarray, region: Regions | None = None) -> Nest:
        start, end = region or regions(codes)
        order = _document_order((start, end))
        sorted_codes = codes[order]
        fresh = np.append(True, sorted_codes[1:] != sorted_codes[:-1])[: len(codes)]
        first = np.nonzero(fresh)[0]
        starts, ends = start[order][first], end[order][first]
        around, stack = np.full(len(first), -1), []
        for i, (s, e) in enumerate(zip(starts.tolist(), ends.tolist())):
            while stack and stack[-1][1] < s:
                stack.pop()
            around[i] = stack[-1][0] if stack else -1
            stack.append((i, e))
        return cls(sorted_codes[first], starts, ends, around, order, first, np.diff(np.append(first, len(codes))))

    def rows_of(self, places: np.ndarray, owners: np.ndarray) -> tuple[np.ndarray, np.ndarray]:
        """(row, owner) of all rows at the places."""
        own, at = _ranges(self.first[places], self.first[places] + self.n[places])
        return self.rows[at], owners[own]


_NONE = np.array([], dtype=int)


def probe_ancestors(a: np.ndarray, d: np.ndarray, region: Regions | None = None) -> Pairs:
    """A nested-interval index on A, probed by each d: the nearest interval before it, then outward along the pointers.

    All probes climb together, one step a round.
    """
    if not len(a) or not len(d):
        return _NONE, _NONE, 0, len(a), 0
    nest = Nest.of(a, region)
    at = np.searchsorted(nest.starts, d, "right") - 1
    who = np.nonzero(at >= 0)[0]
    at = at[who]
    seen = np.zeros(len(nest.codes), dtype=bool)
    places, owners, read = [], [], 0
    while len(who):
        read += len(who)
        seen[at] = True
        hit = (nest.ends[at] >= d[who]) & (nest.codes[at] != d[who])
        places.append(at[hit])
        owners.append(who[hit])
        at = nest.around[at]
        who, at = who[at >= 0], at[at >= 0]
    if not places:
        return _NONE, _NONE, len(d), len(a), 0
    ai, di = nest.rows_of(np.concatenate(places), np.concatenate(owners))
    return ai, di, read + len(d), int(nest.n[~seen].sum()), read - int(seen.sum())


def merge_rescan(a: np.ndarray, d: np.ndarray, region: Regions | None = None) -> Pairs:
    """Two pointers over sorted sides: for each a, D is read from the first that can match it; nested ancestors read D's segments again."""
    start, end = region or regions(a)
    ao, do = _document_order((start, end)), _by_code(d)
    codes, ds = a[ao].tolist(), d[do].tolist()
    out_a, out_d = [], []
    mark = furthest = read = again = 0
    n = len(ds)
    for i, (code, low, high) in enumerate(zip(codes, start[ao].tolist(), end[ao].tolist())):
        read += 1
        while mark < n and ds[mark] < low:
            if mark >= furthest:
                read += 1
                furthest = mark + 1
            mark += 1
        j = mark
        while j < n and ds[j] <= high:
            read += 1
            if j < furthest:
                again += 1
            else:
                furthest = j + 1
            if ds[j] != code:
                out_a.append(i)
                out_d.append(j)
            j += 1
    return ao[np.array(out_a, int)], do[np.array(out_d, int)], read, n - furthest, again


def stack_merge(a: np.ndarray, d: np.ndarray, order: str = "descendant", region: Regions | None = None) -> Pairs:
    """One pass over both in document order; open ancestors are on a stack.  Output in the order of either side."""
    start, end = region or regions(a)
    ao, do = _document_order((start, end)), _by_code(d)
    asorted, ds = a[ao].tolist(), d[do].tolist()
    starts, ends = start[ao].tolist(), end[ao].tolist()
    stack: list[int] = []
    out: list[tuple[int, int]] = []
    i = 0
    for j, c in enumerate(ds):
        while i < len(asorted) and starts[i] <= c:
            while stack and ends[stack[-1]] < starts[i]:
                stack.pop()
            stack.append(i)
            i += 1
        while stack and ends[stack[-1]] < c:
            stack.pop()
        out.extend((k, j) for k in stack if asorted[k] != c and ends[k] >= c)
    if order == "ancestor":
        out.sort()
    ai, di = (np.array([p[s] for p in out], int) for s in (0, 1))
    return ao[ai], do[di], i + len(ds), len(asorted) - i, 0


def skip_merge(a: np.ndarray, d: np.ndarray, region: Regions | None = None) -> Pairs:
    """Both sorted and indexed; runs of A that end before the next d, and of D outside any open a, are jumped over."""
    start, end = region or regions(a)
    ao, do = _document_order((start, end)), _by_code(d)
    asorted, ds = a[ao], d[do]
    starts, ends = start[ao], end[ao]
    top = np.maximum.accumulate(ends) if len(ends) else ends
    out_a, out_d = [], []
    stack: list[int] = []
    i = j = read = skipped = 0
    while j < len(ds):
        c = int(ds[j])
        while stack and ends[stack[-1]] < c:
            stack.pop()
        if not stack:
            # No a that ends before c can match: begin at the first whose furthest end so far reaches c.
            to = max(i, int(np.searchsorted(top, c)))
            skipped += to - i
            i = to
            if i >= len(asorted):
                skipped += len(ds) - j
                break
            if starts[i] > c:
                jump = int(np.searchsorted(ds, starts[i]))
                skipped += jump - j
                j = jump
                continue
        while i < len(asorted) and starts[i] <= c:
            read += 1
            while stack and ends[stack[-1]] < starts[i]:
                stack.pop()
            if ends[i] >= c:
                stack.append(i)
            i += 1
        read += 1
        for k in stack:
            if asorted[k] != c and ends[k] >= c:
                out_a.append(k)
                out_d.append(j)
        j += 1
    ai, di = np.array(out_a, int), np.array(out_d, int)
    return ao[ai], do[di], read, skipped + len(asorted) - i, 0


def skip_enclosing(a: np.ndarray, d: np.ndarray, region: Regions | None = None) -> Pairs:
    """A as nested intervals, D sorted: the chain of intervals around a d comes from the pointers and serves the whole run of
    D up to the next boundary; what lies between chains is not read."""
    if not len(a) or not len(d):
        return _NONE, _NONE, 0, len(a) + len(d), 0
    nest, do = Nest.of(a, region), _by_code(d)
    ds = d[do]
    seen = np.zeros(len(nest.codes), dtype=bool)
    places, owners = [], []
    j = read = again = skipped = 0
    while j < len(ds):
        c = ds[j]
        after = int(np.searchsorted(nest.starts, c, "right"))
        at = after - 1
        while at >= 0 and nest.ends[at] < c:
            read, again, seen[at] = read + 1, again + int(seen[at]), True
            at = int(nest.around[at])
        limit = nest.starts[after] if after < len(nest.starts) else np.iinfo(np.int64).max
        if at < 0:
            to = int(np.searchsorted(ds, limit))
            skipped += to - j
            j = to
            continue
        to = int(np.searchsorted(ds, min(limit, nest.ends[at] + 1)))
        run = np.arange(j, to)
        read += len(run)
        while at >= 0:
            read, again, seen[at] = read + 1, again + int(seen[at]), True
            other = run[ds[run] != nest.codes[at]]
            places.append(np.full(len(other), at))
            owners.append(other)
            at = int(nest.around[at])
        j = to
    skipped += int(nest.n[~seen].sum())
    if not places:
        return _NONE, _NONE, read, skipped, again
    ai, di = nest.rows_of(np.concatenate(places), np.concatenate(owners))
    return ai, do[di], read, skipped, again


KERNELS = {
    "search": search,
    "probe_descendants": probe_descendants,
    "probe_ancestors": probe_ancestors,
    "merge_rescan": merge_rescan,
    "stack_descendant": lambda a, d, region=None: stack_merge(a, d, "descendant", region),
    "stack_ancestor": lambda a, d, region=None: stack_merge(a, d, "ancestor", region),
    "skip": skip_merge,
    "skip_enclosing": skip_enclosing,
}


def kernel_join(a: DataFrame, d: DataFrame, kernel: str, a_part: str, d_part: str, counters: bool = False, stored: bool = False) -> DataFrame:
    """a (columns a_*) and d (columns d_*) joined part by part by a kernel; stored=True reads A's regions from a_start_pos and a_end_pos.

    With counters=True, every part gives one row of its counts instead of its pairs: part, n_pairs, scanned, skipped,
    rescanned.  Parts are groups in a task's memory, so the caller's cut must keep them to a budget.
    """
    from .shipping import ship

    ship(a.sparkSession)
    names = ("part", "n_pairs", "scanned", "skipped", "rescanned")
    schema = T.StructType([T.StructField(n, T.LongType()) for n in names]) if counters else T.StructType([*a.schema.fields, *d.schema.fields])
    run = KERNELS[kernel]
    columns = (a.columns, d.columns)

    def join(left: pa.Table, right: pa.Table) -> pa.Table:
        x, y = (t.column(c).to_numpy() for t, c in ((left, "a_code"), (right, "d_code")))
        region = tuple(left.column(c).to_numpy() for c in ("a_start_pos", "a_end_pos")) if stored else None
        ai, di, scanned, skipped, rescanned = run(x, y, region)
        if counters:
            part = (left if len(left) else right).column(a_part if len(left) else d_part)[0].as_py()
            return pa.table({n: pa.array([v], pa.int64()) for n, v in zip(names, (part, len(ai), scanned, skipped, rescanned))})
        taken = [t.take(pa.array(at)) for t, at in ((left, ai), (right, di))]
        return pa.table({c: t.column(c) for t, names in zip(taken, columns) for c in names})

    return a.groupBy(a_part).cogroup(d.groupBy(d_part)).applyInArrow(join, schema)
