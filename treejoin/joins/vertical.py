"""The join that cuts the tree into subtrees.

One pass over both sides counts them by coarse subtrees; dense ones are counted again, finer, until they fit the budget or
have no finer cut.  The counts, small enough for the driver, plan the cut: dense subtrees are refined, light neighbours
merged, one-sided ones purged.  Descendants have one home, the part of their leftmost leaf.  Ancestors that lie in one
part go there; the few that reach over several are joined beside the parts, or copied to all that they meet.  So
parts are disjoint, no pair occurs twice, and a part's smaller side keeps to a budget.
"""

from __future__ import annotations

from dataclasses import dataclass, field

from pyspark.sql import Column, DataFrame, SparkSession
from pyspark.sql import functions as F
from pyspark.sql import types as T

from ..functions.codes import end_of, height_of, power, start_of
from .common import ancestors_side, as_form, descendants_side, probe_keys
from .local import kernel_join

#: Bits of the first count, the most of each finer one, and how many subtrees a finer one is to look at: where many are
#: dense, each is cut by fewer bits a round (one at least), and there are more rounds.
FIRST, STEP, ROUND_SUBTREES = 12, 10, 1 << 16


@dataclass(frozen=True)
class Part:
    """Subtrees lo .. hi (inclusive) of those that `bits` bits tell apart, and what was done to get there."""

    part: int
    lo: int
    hi: int
    a_rows: int
    d_rows: int
    action: str
    bits: int = 0


def code_prefix(code: str, finest: int, height: int, end: bool = False) -> Column:
    return F.call_function("shiftright", end_of(code) if end else start_of(code), F.lit(height - finest))


Count = tuple[int, int, int, int, int]


def bits_at(place: Column, height: int, used: int, width: int) -> Column:
    """`width` bits of a leaf's place, below the `used` highest."""
    return F.call_function("shiftright", place, F.lit(height - used - width)).bitwiseAND(F.lit((1 << width) - 1))


def look_up(tables: list[tuple[int, list[int]]], height: int, place: Column) -> Column:
    """What the tables' entries lead to: the first table goes by the place's highest bits; -1 - k leads on to block k of the next."""
    at, used = None, 0
    for width, entries in tables:
        own = bits_at(place, height, used, width).cast("int")
        table = F.split(F.lit(",".join(map(str, entries))), ",").cast("array<int>")
        at = F.get(table, own) if at is None else F.when(at < 0, F.get(table, (-1 - at) * (1 << width) + own)).otherwise(at)
        used += width
    return at


def subtree_counts(A: DataFrame, D: DataFrame, height: int, width: int, tables: list[tuple[int, list[int]]] | None = None) -> dict[int, list[Count]]:
    """By block: (lo, hi, n_a, n_d, heights), rows by the subtrees of the block in which they begin and (for A) end.

    Without tables the whole tree is one block; else the blocks are those that the tables lead on to, and ancestors that
    reach beyond their block are left out.  heights has a bit for each height of the ancestors.  Both sides are passed
    over once; only nodes above the level span two subtrees, so there are at most two rows a subtree.
    """
    used = sum(w for w, _ in tables or [])
    start, end = start_of("code"), end_of("code")
    lo, hi = bits_at(start, height, used, width), bits_at(end, height, used, width)
    block = F.lit(0) if not tables else -1 - look_up(tables, height, start)
    a, d = A.where("code is not null"), D.where("code is not null")
    if tables:
        inside = F.call_function("shiftright", start, F.lit(height - used)) == F.call_function("shiftright", end, F.lit(height - used))
        a, d = a.where((block >= 0) & inside), d.where(block >= 0)
    one, none = F.lit(1).cast("long"), F.lit(0).cast("long")
    a = a.select(block.alias("block"), lo.alias("lo"), hi.alias("hi"), one.alias("a"), none.alias("d"), power(height_of("code")).alias("heights"))
    d = d.select(block.alias("block"), lo.alias("lo"), lo.alias("hi"), none.alias("a"), one.alias("d"), none.alias("heights"))
    counts = a.unionByName(d).groupBy("block", "lo", "hi").agg(F.sum("a").alias("a"), F.sum("d").alias("d"), F.bit_or("heights").alias("heights"))
    out: dict[int, list[Count]] = {}
    for r in counts.collect():
        out.setdefault(r["block"], []).append((r["lo"], r["hi"], r["a"], r["d"], r["heights"]))
    return out


def cut_level(smaller: int, budget: int, most: int) -> int:
    """The first level with as many subtrees as the smaller side needs parts."""
    wanted = -(-smaller // max(1, budget))
    return min(most, max(0, (wanted - 1).bit_length()))


def plan_cuts(a: list[int], d: list[int], spanning: list[tuple[int, int]], budget: int, level: int | None = None, max_depth: int = 62, merge: bool = True, purge: bool = True) -> list[Part]:
    """Parts for histograms a and d over 2^finest subtrees.

    spanning: the prefix ranges of ancestors that begin in one finest subtree and end in another; they keep parts
    alive, but don't count toward the budget (they are copied to each part, one a level at most).
    """
    finest = (len(a) - 1).bit_length()
    level = cut_level(min(sum(a), sum(d)), budget, finest) if level is None else min(level, finest)
    sums = [[0], [0]]
    for total, hist in zip(sums, (a, d)):
        for n in hist:
            total.append(total[-1] + n)
    count = lambda side, lo, hi: sums[side][hi + 1] - sums[side][lo]
    over = [0] * (len(a) + 1)
    for lo, hi in spanning:
        over[lo] += 1
        over[hi + 1] -= 1
    for p in range(1, len(over)):
        over[p] += over[p - 1]
    reach = [0]
    for n in over[:-1]:
        reach.append(reach[-1] + (n > 0))
    cut: list[tuple[int, int, str]] = []

    def split(lo: int, width: int, depth: int, action: str) -> None:
        n = (count(0, lo, lo + width - 1), count(1, lo, lo + width - 1))
        if min(n) > budget and width > 1 and depth < max_depth:
            half = width // 2
            split(lo, half, depth + 1, "refine")
            split(lo + half, half, depth + 1, "refine")
        else:
            cut.append((lo, lo + width - 1, action))

    step = len(a) >> level
    for lo in range(0, len(a), step):
        split(lo, step, 0, "keep")
    parts: list[Part] = []
    for lo, hi, action in cut:
        n = (count(0, lo, hi), count(1, lo, hi))
        if purge and (n[1] == 0 or n[0] == 0 and reach[hi + 1] == reach[lo]):
            action = "purge"
        last = parts[-1] if parts else None
        if last and action == "purge" and last.action == "purge" and min(last.a_rows + n[0], last.d_rows + n[1]) == 0:
            parts[-1] = Part(last.part, last.lo, hi, last.a_rows + n[0], last.d_rows + n[1], "purge")
        elif merge and last and "purge" not in (action, last.action) and min(last.a_rows + n[0], last.d_rows + n[1]) <= budget:
            parts[-1] = Part(last.part, last.lo, hi, last.a_rows + n[0], last.d_rows + n[1], "merge")
        else:
            parts.append(Part(len(parts), lo, hi, *n, action))
    return parts


@dataclass(frozen=True)
class Cut:
    """The parts in code order, the look-up tables that lead from a code's bits to its part, and A's heights.

    A table has (bits, entries): a part's number, or -1 - k for block k of the next table.  low_heights are those of
    ancestors within one part, high_heights those of the others; low_rows are the former by part.
    """

    height: int
    parts: tuple[Part, ...]
    tables: list[tuple[int, list[int]]]
    heights: tuple[int, ...]
    low_heights: tuple[int, ...]
    high_heights: tuple[int, ...]
    low_rows: tuple[int, ...]
    high_rows: int
    a_rows: int
    d_rows: int

    def part_of(self, place: Column) -> Column:
        """The part of a leaf's place, by look-ups that the optimizer folds to literals."""
        return look_up(self.tables, self.height, place)

    def chosen(self, part: Column, yes: list[bool]) -> Column:
        if all(yes):
            return F.lit(True)
        return F.get(F.split(F.lit(",".join(str(int(y)) for y in yes)), ",").cast("array<int>"), part) == 1

    def alive(self, part: Column) -> Column:
        return self.chosen(part, [p.action != "purge" for p in self.parts])


def choose_level(a: list[int], d: list[int], spans: list[Count], budget: int) -> int:
    """The level that copies least: rows that parts beyond the budget make be moved again, against copies of ancestors.

    From the first level with parts enough to two below it; both counts come from the histogram.
    """
    finest = (len(a) - 1).bit_length()
    first = cut_level(min(sum(a), sum(d)), budget, finest)

    def moved(level: int) -> int:
        width = len(a) >> level
        over = sum(x + y for x, y in ((sum(a[k : k + width]), sum(d[k : k + width])) for k in range(0, len(a), width)) if min(x, y) > budget)
        return over + sum(n * ((hi // width) - (lo // width)) for lo, hi, n, _, _ in spans)

    return min(range(first, min(finest, first + 2) + 1), key=lambda level: (moved(level), level))


@dataclass
class Block:
    """One subtree that is cut: its parts, the ranges that ancestors cover, its counts, and which parts are cut further."""

    parts: list[Part]
    over: list[tuple[int, int]]
    counts: list[Count]
    finer: dict[int, int] = field(default_factory=dict)


def plan(A: DataFrame, D: DataFrame, height: int, budget_rows: int, level: int | str | None = None, max_depth: int = 62, merge: bool = True, purge: bool = True, first: int = FIRST, step: int = STEP) -> Cut:
    """The cut, from one pass over both sides a round; most inputs take one or two rounds.

    Rounds go on until all parts fit or have no finer cut, so what the driver holds grows with the number of parts.
    level: the first cut's level, 'replicas' for the one that moves and copies least, None for parts enough.
    """
    rounds: list[tuple[int, list[Block]]] = []
    tables: list[tuple[int, list[int]]] = []
    width, used = min(first, height - 1), 0
    counts, covered = subtree_counts(A, D, height, width), [False]
    while True:
        blocks = []
        for k, whole in enumerate(covered):
            a, d, rows = [0] * (1 << width), [0] * (1 << width), counts.get(k, [])
            for lo, _, n_a, n_d, _ in rows:
                a[lo] += n_a
                d[lo] += n_d
            spans = [r for r in rows if r[1] > r[0]]
            asked = None if rounds else choose_level(a, d, spans, budget_rows) if level == "replicas" else level
            over = [(r[0], r[1]) for r in spans] + [(0, len(a) - 1)] * whole
            blocks.append(Block(plan_cuts(a, d, over, budget_rows, asked, max_depth, merge, purge), over, rows))
        rounds.append((width, blocks))
        used += width
        dense = [[used < max_depth and p.lo == p.hi and p.action != "purge" and min(p.a_rows, p.d_rows) > budget_rows for p in b.parts] for b in blocks]
        share = ROUND_SUBTREES // max(1, sum(map(sum, dense)))
        finer, covered = min(step, height - 1 - used, max(1, share.bit_length() - 1)), []
        entries: list[int] = []
        for block, finer_wanted in zip(blocks, dense):
            for k, part in enumerate(block.parts):
                if finer_wanted[k] and finer > 0:
                    block.finer[k] = len(covered)
                    covered.append(any(lo <= part.lo <= hi for lo, hi in block.over))
                entries += [-1 - block.finer[k] if k in block.finer else 0] * (part.hi - part.lo + 1)
        tables.append((width, entries))
        if not covered:
            return _numbered(rounds, height)
        width = finer
        counts = subtree_counts(A, D, height, width, tables)


def _numbered(rounds: list[tuple[int, list[Block]]], height: int) -> Cut:
    """Parts of all blocks numbered in code order, the look-up tables, and which ancestors lie within one part."""
    parts: list[Part] = []
    ids: list[list[list[int]]] = [[[0] * len(b.parts) for b in blocks] for _, blocks in rounds]

    def walk(depth: int, at: int, prefix: int, used: int) -> None:
        width, block = rounds[depth][0], rounds[depth][1][at]
        for k, part in enumerate(block.parts):
            base = prefix << width
            if k in block.finer:
                walk(depth + 1, block.finer[k], base + part.lo, used + width)
                ids[depth][at][k] = -1 - block.finer[k]
            else:
                ids[depth][at][k] = len(parts)
                parts.append(Part(len(parts), base + part.lo, base + part.hi, part.a_rows, part.d_rows, part.action, used + width))

    walk(0, 0, 0, 0)
    tables, masks, low_rows, high_rows = [], [0, 0], [0] * len(parts), 0
    for (width, blocks), named in zip(rounds, ids):
        table: list[int] = []
        for block, own in zip(blocks, named):
            entries = [i for part, i in zip(block.parts, own) for _ in range(part.lo, part.hi + 1)]
            table += entries
            for lo, hi, n_a, _, heights in block.counts:
                if not n_a or lo == hi and entries[lo] < 0:
                    continue  # no ancestors, or counted again in a block of their own
                high = lo < hi and (entries[lo] != entries[hi] or entries[lo] < 0)
                masks[high] |= heights
                if high:
                    high_rows += n_a
                else:
                    low_rows[entries[lo]] += n_a
        tables.append((width, table))
    listed = lambda mask: tuple(h for h in range(63) if mask >> h & 1)
    whole = rounds[0][1][0].counts
    return Cut(height, tuple(parts), tables, listed(masks[0] | masks[1]), listed(masks[0]), listed(masks[1]), tuple(low_rows), high_rows, sum(r[2] for r in whole), sum(r[3] for r in whole))


def as_table(spark: SparkSession, parts: tuple[Part, ...]) -> DataFrame:
    schema = T.StructType([T.StructField(n, T.StringType() if n == "action" else T.LongType()) for n in ("part", "lo", "hi", "a_rows", "d_rows", "action", "bits")])
    return spark.createDataFrame([(p.part, p.lo, p.hi, p.a_rows, p.d_rows, p.action, p.bits) for p in parts], schema)


def route_descendants(D: DataFrame, cut: Cut) -> DataFrame:
    at = D.withColumn("__d_part", cut.part_of(start_of("d_code")))
    return at.where(cut.alive(F.col("__d_part")))


def route_ancestors(A: DataFrame, cut: Cut, stored: bool = False) -> DataFrame:
    """A's rows, copied to every part that their region meets; stored=True reads a_start_pos and a_end_pos."""
    start, end = (F.col("a_start_pos"), F.col("a_end_pos")) if stored else (start_of("a_code"), end_of("a_code"))
    return A.withColumn("__a_part", F.explode(F.sequence(cut.part_of(start), cut.part_of(end)))).where(cut.alive(F.col("__a_part")))


def subtree_partition_join(A: DataFrame, D: DataFrame, height: int, budget_rows: int = 1_000_000, level: int | str | None = None, max_depth: int = 62, merge: bool = True, purge: bool = True, replicate: str = "side", local: str = "sql", how: str = "inner", most_broadcast: int = 100_000) -> DataFrame:
    """Cut, route, then join each part by itself.

    local='sql': an equi-join on (part, code), so parts that stay dense still spill and split; 'arrow': each part's D is sorted
    and every a takes its range by binary search; 'auto': the latter where a part's descendants fit the budget, else
    the former.  replicate='side' joins ancestors over several parts by their heights, beside the parts and as a
    broadcast up to `most_broadcast` of them; 'ancestors' copies them to the parts that they meet; 'both' also copies
    D's high nodes and drops the pairs that a later part finds again (the literal form, kept for comparison).
    """

    def pairs(A: DataFrame, D: DataFrame) -> DataFrame:
        cut = plan(A, D, height, budget_rows, level, max_depth, merge, purge)
        a, d = ancestors_side(A), descendants_side(D)
        if replicate == "side":
            return _beside(a, d, cut, local, budget_rows, most_broadcast)
        a = route_ancestors(a, cut)
        owner = None
        if replicate == "both":
            home, last = cut.part_of(start_of("d_code")), cut.part_of(end_of("d_code"))
            d = d.withColumn("__d_home", home).withColumn("__d_part", F.explode(F.sequence(home, last))).where(cut.alive(F.col("__d_part")))
            owner = F.col("__d_part") == F.col("__d_home")
        else:
            d = route_descendants(d, cut)
        found = _local(a, d, cut, local, budget_rows, list(cut.heights))
        if owner is not None:
            found = found.where(owner).drop("__d_home")
        return found.drop("__a_part", "__d_part", "scanned", "skipped", "rescanned")

    return as_form(pairs, A, D, how, False)


def _beside(a: DataFrame, d: DataFrame, cut: Cut, local: str, budget_rows: int, most_broadcast: int) -> DataFrame:
    first, last = cut.part_of(start_of("a_code")), cut.part_of(end_of("a_code"))
    some = [p.action != "purge" and n > 0 for p, n in zip(cut.parts, cut.low_rows)]
    low = a.withColumn("__a_part", first).where(cut.chosen(F.col("__a_part"), some))
    if cut.high_rows:
        low = low.where(F.col("__a_part") == last)
    below = d.withColumn("__d_part", cut.part_of(start_of("d_code")))
    below = below.where(cut.chosen(F.col("__d_part"), some))
    found = _local(low, below, cut, local, budget_rows, list(cut.low_heights)).drop("__a_part", "__d_part")
    if cut.high_rows:
        high = a.where(first != last)
        if cut.high_rows <= most_broadcast:
            high = F.broadcast(high)
        found = found.unionByName(high.join(probe_keys(d, list(cut.high_heights)), F.col("a_code") == F.col("__d_key")).drop("__d_key"))
    return found


def _local(a: DataFrame, d: DataFrame, cut: Cut, local: str, budget_rows: int, heights: list[int]) -> DataFrame:
    """Routed sides joined part by part."""
    if local == "arrow":
        return kernel_join(a, d, "search", "__a_part", "__d_part")
    if local == "auto":
        fits = [p.d_rows <= budget_rows for p in cut.parts]
        small = lambda df, c: df.where(cut.chosen(F.col(c), fits))
        large = lambda df, c: df.where(cut.chosen(F.col(c), [not x for x in fits]))
        found = None
        if any(fits):
            found = kernel_join(small(a, "__a_part"), small(d, "__d_part"), "search", "__a_part", "__d_part")
        if not all(fits):
            # Not lifted: in a dense part a high ancestor's key would pair all of A with all of D.
            equal = _local(large(a, "__a_part"), large(d, "__d_part"), cut, "sql", budget_rows, heights)
            found = equal if found is None else found.unionByName(equal)
        return found
    if local != "sql":
        raise ValueError(f"unknown local join {local!r}")
    below = probe_keys(d, heights or [0])
    return a.join(below, [F.col("__a_part") == F.col("__d_part"), F.col("a_code") == F.col("__d_key")]).drop("__d_key")


def replication_profile(A: DataFrame, height: int, level: int) -> DataFrame:
    """(part, n_a, n_replicas): ancestors of each of the 2^level subtrees, and how many of them began in another."""
    lo, hi = F.call_function("shiftright", start_of("code"), F.lit(height - level)), F.call_function("shiftright", end_of("code"), F.lit(height - level))
    spread = A.select(lo.alias("home"), F.explode(F.sequence(lo, hi)).alias("part"))
    return spread.groupBy("part").agg(F.count("*").alias("n_a"), F.sum((F.col("part") != F.col("home")).cast("long")).alias("n_replicas"))
