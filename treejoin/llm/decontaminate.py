"""Benchmark decontamination: a random-walk embedding of edit distance, bit sampling, exact verification.

An item-sized window of words is walked at random: at each step the word under the walk is put out, and a random bit of
(step, word) tells whether the walk moves on.  Windows few edits apart give outputs few places apart, so sampling some
places makes them collide; enough repetitions reach the recall asked for.  Every collision is then verified exactly, as
the least edit distance between the item and any run of words there.

Only windows where a match can begin are walked: of an item cut into one piece more than it may have edits, one
piece at least stays whole, and the words of a text are looked up in a table of all items' pieces.  That loses no match, and
costs the same however many items there are.
"""

from __future__ import annotations

import re
from collections.abc import Iterator
from functools import lru_cache

import numpy as np
import pyarrow as pa
from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F
from pyspark.sql import types as T

from .common import id_and_text, load, numbered, place_of, ship, slices

_WORD = re.compile(r"[^\W_]+")
MOST_REPETITIONS, MOST_SAMPLES = 64, 3
#: Words of a part at most, where a long item is cut.
PART_WORDS = 64
_MIX = np.array([0x9E3779B97F4A7C15, 0xC2B2AE3D27D4EB4F, 0x165667B19E3779F9, 0xD6E8FEB86659FD93], dtype=np.uint64)


def words(text: str | None) -> list[str]:
    return _WORD.findall((text or "").lower())


def least_distance(item: np.ndarray, run: np.ndarray) -> tuple[int, int]:
    """(least edit distance of item from any part of run, where that part ends)."""
    n = len(run)
    ramp = np.arange(n + 1)
    row = np.zeros(n + 1, dtype=np.int64)
    for i, word in enumerate(item):
        moved = row + 1
        moved[1:] = np.minimum(moved[1:], row[:-1] + (run != word))
        moved[0] = i + 1
        row = np.minimum.accumulate(moved - ramp) + ramp
    end = int(row.argmin())
    return int(row[end]), end


def run_hashes(run: np.ndarray, length: int, at: np.ndarray | None = None) -> np.ndarray:
    """64-bit hashes of the runs of `length` words that begin at the given places (all places if none are given)."""
    at = np.arange(len(run) - length + 1) if at is None else at
    out = np.zeros(len(at), dtype=np.uint64)
    for k in range(length):
        out = (out ^ run[at + k].astype(np.uint64)) * _MIX[k % 4]
        out ^= out >> np.uint64(32)
    return out


class Index:
    """Hash tables over a block of items; their size grows with the items' words, not with their vocabulary.

    items: (item_id, text); those with fewer than `least_words` words are found as exact runs of all their words.
    `edit_rate` of an item's words may be edited.  `recall` is reached, as measured on the items with that many random
    edits, by choosing how many places to sample and how often.  An item of over `most_chars` characters is cut into even
    parts of PART_WORDS words at most, and each is searched: where the whole item is within its bound, some part is.
    `chosen` are (samples, repetitions) of an index over the same items, which saves measuring again.
    """

    def __init__(self, items: list[tuple], edit_rate: float = 0.2, recall: float = 0.97, least_words: int = 5, seed: int = 3, most_chars: int = 100_000, chosen: tuple[int, int] | None = None):
        self.rng = np.random.default_rng(seed)
        self.vocabulary: dict[str, int] = {}
        kept, short = [], []
        self.first: list[int] = []
        for i, t in items:
            w = words(t)
            if 0 < len(w) < least_words:
                short.append((i, w))
            elif w:
                cuts = np.linspace(0, len(w), (-(-len(w) // PART_WORDS) if len(t) > most_chars else 1) + 1).astype(int).tolist()
                self.first += [len(kept)] * (len(cuts) - 1)
                kept += [(i, w[a:b]) for a, b in zip(cuts, cuts[1:])]
        for _, w in kept + short:
            for x in w:
                self.vocabulary.setdefault(x, len(self.vocabulary) + 1)
        self.items, self.short = ([(i, np.array([self.vocabulary[x] for x in w], dtype=np.int32)) for i, w in some] for some in (kept, short))
        self.rate = edit_rate
        self.by_size: dict[int, list[int]] = {}
        for k, (_, w) in enumerate(self.items):
            self.by_size.setdefault(len(w), []).append(k)
        self.exact: dict[int, dict[bytes, list[int]]] = {}
        for k, (_, w) in enumerate(self.short):
            self.exact.setdefault(len(w), {}).setdefault(w.tobytes(), []).append(k)
        self.places = {m: self.rng.integers(0, 2 * m, (MOST_REPETITIONS, MOST_SAMPLES)) for m in sorted(self.by_size)}
        self.samples, self.repetitions = chosen or self._calibrate(recall)
        self.tables: dict[int, dict[int, list[int]]] = {}
        for m, own in self.by_size.items():
            table: dict[int, list[int]] = {}
            for k in own:
                for key in self.keys(self.items[k][1], np.array([0]), m)[:, 0].tolist():
                    table.setdefault(key, []).append(k)
            self.tables[m] = table
        self.sorted_keys = {m: np.array(sorted(t), dtype=np.uint64) for m, t in self.tables.items()}
        self._cut_pieces()

    def _cut_pieces(self) -> None:
        """For each length of pieces: their sorted hashes, where each one's uses begin, and the uses as (size, offset)."""
        uses: dict[int, dict[int, set[tuple[int, int]]]] = {}
        for _, w in self.items:
            cuts = np.linspace(0, len(w), self.edits(len(w)) + 2).astype(int).tolist()
            for a, b in zip(cuts, cuts[1:]):
                uses.setdefault(b - a, {}).setdefault(int(run_hashes(w[a:b], b - a)[0]), set()).add((len(w), a))
        self.pieces = {}
        for length, table in uses.items():
            keys = sorted(table)
            begins = np.cumsum([0] + [len(table[x]) for x in keys])
            flat = np.array([u for x in keys for u in sorted(table[x])], dtype=np.int64)
            self.pieces[length] = (np.array(keys, dtype=np.uint64), begins, flat)

    def id_of(self, place: int):
        """The id of the item at a place; short items stand behind the others."""
        return (self.items[place] if place < len(self.items) else self.short[place - len(self.items)])[0]

    def edits(self, size: int) -> int:
        return int(self.rate * size)

    def walk(self, run: np.ndarray, starts: np.ndarray, size: int, repetitions: int) -> np.ndarray:
        """The sampled outputs (repetitions x windows x MOST_SAMPLES) of the windows of `size` words at `starts`.

        The random bit of a repetition, step and word is one of a hash of the three, so no table of them is kept.
        """
        places = self.places[size][:repetitions]
        at = np.zeros((repetitions, len(starts)), dtype=np.int64)
        out = np.zeros((repetitions, len(starts), MOST_SAMPLES), dtype=np.int64)
        behind = len(self.vocabulary) + 1  # the word that stands behind a window's end
        rows = (np.arange(repetitions, dtype=np.uint64)[:, None] + np.uint64(1)) * _MIX[0]
        padded = np.append(run, np.zeros(size, dtype=run.dtype))
        for step in range(int(places.max()) + 1):
            word = np.where(at < size, padded[starts + np.minimum(at, size - 1)], behind)
            for s in range(MOST_SAMPLES):
                hit = places[:, s] == step
                if hit.any():
                    out[hit, :, s] = word[hit]
            mixed = (word.astype(np.uint64) * _MIX[1] + rows + np.uint64(step * int(_MIX[2]) % (1 << 64))) * _MIX[3]
            mixed ^= mixed >> np.uint64(31)
            at += (mixed * _MIX[1] >> np.uint64(63)).astype(np.int64)
        return out

    def keys(self, run: np.ndarray, starts: np.ndarray, size: int) -> np.ndarray:
        out = self.walk(run, starts, size, self.repetitions).astype(np.uint64)
        own = (np.arange(self.repetitions, dtype=np.uint64) + np.uint64(1)) * _MIX[3]
        mixed = np.repeat(own[:, None], len(starts), 1)
        for s in range(self.samples):
            mixed = (mixed ^ (out[:, :, s] + np.uint64(1))) * _MIX[s]
            mixed ^= mixed >> np.uint64(29)
        return mixed

    def _calibrate(self, recall: float) -> tuple[int, int]:
        """The most places, then the fewest repetitions, that find edited items as often as asked for."""
        if not self.items:
            return MOST_SAMPLES, 1
        agree: list[np.ndarray] = []
        for k in self.rng.permutation(len(self.items))[:100]:
            item = self.items[k][1]
            m = len(item)
            for _ in range(3):
                run = item.tolist()
                for _ in range(self.edits(m)):
                    kind, p = self.rng.integers(3), int(self.rng.integers(len(run)))
                    if kind == 0:
                        run[p] = 0
                    elif kind == 1:
                        run.insert(p, 0)
                    elif len(run) > 1:
                        del run[p]
                edited = self.walk(np.array(run, dtype=np.int32), np.array([0]), m, MOST_REPETITIONS)
                agree.append((edited == self.walk(item, np.array([0]), m, MOST_REPETITIONS))[:, 0, :])
        same = np.array(agree)
        for samples in range(MOST_SAMPLES, 0, -1):
            p = same[:, :, :samples].all(2).mean(1)
            for n in range(1, MOST_REPETITIONS + 1):
                if (1 - (1 - p) ** n).mean() >= recall:
                    return samples, n
        return 1, MOST_REPETITIONS

    def find(self, texts: list) -> list[tuple[int, int, int, int]]:
        """(text's place in the list, item's place, distance, end word) for each text and each item within its bound.

        An item that was cut has the place of its first part, with the distance and end of its best part.
        """
        get = self.vocabulary.get
        runs, owners, begins, total = [], [], [], 0
        gap = max(*self.by_size, *self.exact, 0, 0)
        for t, text in enumerate(texts):
            run = np.array([get(x, 0) for x in words(text)], dtype=np.int32)
            if np.count_nonzero(run):
                runs += [run, np.zeros(gap, dtype=np.int32)]
                owners.append(t)
                begins.append(total)
                total += len(run) + gap
        if not runs:
            return []
        run = np.concatenate(runs)
        starts_of, sizes = np.array(begins), np.array([len(r) for r in runs[::2]])
        known = np.concatenate([[0], np.cumsum(run > 0, dtype=np.int64)])
        found = []
        for m, here in self._begins(run, known, starts_of, sizes).items():
            e = self.edits(m)
            for part in np.array_split(here, len(here) // 100_000 + 1):
                keys = self.keys(run, part, m)
                at = np.minimum(np.searchsorted(self.sorted_keys[m], keys), len(self.sorted_keys[m]) - 1)
                pairs = {(k, int(part[w])) for r, w in zip(*np.nonzero(self.sorted_keys[m][at] == keys)) for k in self.tables[m][int(keys[r, w])]}
                found += self._verified(pairs, run, m, e, starts_of, sizes, owners)
        found = [(t, self.first[k], *v) for t, k, *v in found] + list(self._exact(run, starts_of, owners))
        best: dict[tuple[int, int], tuple[int, int]] = {}
        for t, k, distance, end in found:
            best[t, k] = min(best.get((t, k), (distance, end)), (distance, end))
        return [(t, k, *v) for (t, k), v in sorted(best.items())]

    def _exact(self, run: np.ndarray, starts_of: np.ndarray, owners: list[int]) -> Iterator[tuple[int, int, int, int]]:
        """Where a short item's words stand one after the other; texts are apart by zeros, so no window spans two."""
        for m, table in self.exact.items():
            windows = np.lib.stride_tricks.sliding_window_view(run, m)
            maybe = np.ones(len(windows), dtype=bool)
            for at, held in enumerate(zip(*(np.frombuffer(w, dtype=np.int32) for w in table))):
                member = np.zeros(len(self.vocabulary) + 1, dtype=bool)
                member[list(held)] = True
                maybe &= member[windows[:, at]]
            for p in np.nonzero(maybe)[0].tolist():
                for k in table.get(windows[p].tobytes(), ()):
                    d = int(np.searchsorted(starts_of, p, "right")) - 1
                    yield owners[d], len(self.items) + k, 0, p + m - int(starts_of[d])

    def _begins(self, run: np.ndarray, known: np.ndarray, starts_of: np.ndarray, sizes: np.ndarray) -> dict[int, np.ndarray]:
        """For each item size: the places where a window of that size is to be walked.

        A whole piece of an item at a place stands at its own offset, give or take the edits before it; and the window has
        all but the edited words in the vocabulary.
        """
        wanted: dict[int, list[np.ndarray]] = {}
        for length, (keys, begins, uses) in self.pieces.items():
            if len(run) < length:
                continue
            at = np.nonzero(known[length:] - known[:-length] == length)[0]
            hashes = run_hashes(run, length, at)
            place = np.minimum(np.searchsorted(keys, hashes), len(keys) - 1)
            hit = keys[place] == hashes
            at, place = at[hit], place[hit]
            n = begins[place + 1] - begins[place]
            use = np.arange(n.sum()) - np.repeat(np.cumsum(n) - n, n) + np.repeat(begins[place], n)
            size, start = uses[use, 0], np.repeat(at, n) - uses[use, 1]
            for m in np.unique(size).tolist():
                wanted.setdefault(m, []).append(np.unique(start[size == m]))
        out = {}
        for m, some in wanted.items():
            e, starts = self.edits(m), np.unique(np.concatenate(some))
            near = np.unique(starts[:, None] + np.arange(-e, e + 1))
            near = near[(near >= 0) & (near + m <= len(run))]
            near = near[known[near + m] - known[near] >= m - e]
            owner = np.searchsorted(starts_of, near, "right") - 1
            near = near[near < starts_of[owner] + sizes[owner]]
            if len(near):
                out[m] = near
        return out

    def _verified(self, pairs, run, m, e, starts_of, sizes, owners) -> Iterator[tuple[int, int, int, int]]:
        """Windows of an item that are near each other are verified as one stretch, clipped to their text."""
        stretches: list[list[int]] = []
        for k, p in sorted(pairs):
            d = int(np.searchsorted(starts_of, p, "right")) - 1
            if stretches and stretches[-1][:2] == [k, d] and p - stretches[-1][3] <= m:
                stretches[-1][3] = p
            else:
                stretches.append([k, d, p, p])
        for k, d, first, last in stretches:
            low, high = max(first - e, int(starts_of[d])), min(last + m + e, int(starts_of[d] + sizes[d]))
            distance, end = least_distance(self.items[k][1], run[low:high])
            if distance <= e:
                yield owners[d], k, distance, low + end - int(starts_of[d])


@lru_cache(maxsize=4)
def _index(items: tuple, edit_rate: float, recall: float, chosen: tuple[int, int] | None = None) -> Index:
    return Index(list(items), edit_rate, recall, chosen=chosen)


def _share(spark: SparkSession, block: tuple, edit_rate: float, recall: float):
    """The block as a broadcast, with the sampling that was measured once, on the driver."""
    index = _index(block, edit_rate, recall)
    return spark.sparkContext.broadcast((block, edit_rate, recall, (index.samples, index.repetitions)))


def blocks_of(items: DataFrame, item_id: str, item_text: str, items_per_block: int, chars_per_block: int = 50_000_000) -> Iterator[tuple]:
    """The items in blocks of bounded size, each small enough to go to all workers.  Null and empty items are left out."""
    slim = items.select(F.col(item_id).alias("i"), F.col(item_text).cast("string").alias("t")).where(F.length("t") > 0)
    n, chars = slim.agg(F.count("*"), F.coalesce(F.sum(F.length("t")), F.lit(0))).first()
    blocks = max(-(-n // items_per_block), -(-chars // chars_per_block))
    for b in range(blocks):
        block = slim if blocks == 1 else slim.where(F.pmod(F.xxhash64("i", "t"), F.lit(blocks)) == b)
        yield tuple(sorted(((r["i"], r["t"]) for r in block.collect()), key=lambda x: (str(x[0]), x[1])))


def contaminated(docs: DataFrame, items: DataFrame, edit_rate: float = 0.2, recall: float = 0.97, items_per_block: int = 20_000, id_col: str = "doc_id", text_col: str = "text", item_id: str = "item_id", item_text: str = "text") -> DataFrame:
    """(doc_id, item_id, n_edits, end_word): documents that hold an item with at most edit_rate of its words edited.

    One row a document row and item, its best place.  Items under five words are found unedited, those of over 100,000
    characters by any of their parts (n_edits and end_word are then the best part's).  Words are lower-cased runs of letters and digits; whole texts are
    searched in place, without a shuffle.  Null texts hold nothing; ids may be null or repeat; no items, no rows.
    """
    pairs = id_and_text(docs, id_col, text_col)
    schema = T.StructType([T.StructField("doc_id", pairs.schema["doc_id"].dataType), T.StructField("item_id", items.schema[item_id].dataType), T.StructField("n_edits", T.IntegerType()), T.StructField("end_word", T.LongType())])
    spark = docs.sparkSession
    ship(spark)
    out = spark.createDataFrame([], schema)
    for block in blocks_of(items, item_id, item_text, items_per_block):
        shared = _share(spark, block, edit_rate, recall)

        def run(batches: Iterator[pa.RecordBatch], shared=shared) -> Iterator[pa.RecordBatch]:
            from pyspark.sql.pandas.types import to_arrow_schema

            arrow = to_arrow_schema(schema)
            index = _index(*shared.value)
            for batch in batches:
                for piece in slices(batch):
                    ids, rows = piece.column(0).to_pylist(), index.find(piece.column(1).to_pylist())
                    columns = [[ids[t] for t, *_ in rows], [index.id_of(k) for _, k, *_ in rows], [d for *_, d, _ in rows], [e for *_, e in rows]]
                    yield pa.RecordBatch.from_arrays([pa.array(c, type=f.type) for c, f in zip(columns, arrow)], schema=arrow)

        out = out.unionByName(pairs.mapInArrow(run, schema))
    return out


def keep_clean(docs: DataFrame, items: DataFrame, edit_rate: float = 0.2, recall: float = 0.97, items_per_block: int = 20_000, text_col: str = "text", item_id: str = "item_id", item_text: str = "text") -> DataFrame:
    """The rows of docs, all columns, that hold no item; filtered in place, row by row.

    Null texts and ids stay; repeated rows are judged alike; an empty table gives an empty result.
    """
    ship(docs.sparkSession)
    at, names = place_of(docs, text_col), docs.columns
    docs, inner = numbered(docs)
    # Texts of another type than string are read as strings beside the rows.
    as_is = isinstance(docs.schema[inner[at]].dataType, T.StringType)
    with_text = docs if as_is else docs.withColumn("text_", F.col(inner[at]).cast("string"))
    schema, place = with_text.schema, at if as_is else len(inner)
    for block in blocks_of(items, item_id, item_text, items_per_block):
        shared = _share(docs.sparkSession, block, edit_rate, recall)

        def run(batches: Iterator[pa.RecordBatch], shared=shared) -> Iterator[pa.RecordBatch]:
            index = _index(*shared.value)
            for batch in batches:
                for piece in slices(batch, place):
                    bad = {t for t, *_ in index.find(piece.column(place).to_pylist())}
                    yield piece.filter(pa.array([i not in bad for i in range(piece.num_rows)]))

        with_text = with_text.mapInArrow(run, schema)
    return with_text.drop("text_").toDF(*names)


def op10_decontamination(spark: SparkSession, sf_dir: str) -> DataFrame:
    """Every whole document against every benchmark item."""
    return contaminated(load(spark, sf_dir, "documents"), load(spark, sf_dir, "benchmark"))
