"""Greedy word-piece counts by a trie with failure links, in time linear in the text.

Every trie node knows how many pieces are popped when the scan falls back over its failure link, so a word's length in
pieces comes from one pass over its characters; no piece is built and no character is read twice.
"""

from __future__ import annotations

import re
from collections import Counter, deque
from functools import lru_cache

from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import types as T

from .common import load, map_texts

_SPLIT = re.compile(r"\w+|[^\w\s]")
#: Words the worker remembers at most, and the longest that it remembers.
MEMO_WORDS, MEMO_CHARS = 1 << 19, 48


class PieceCounter:
    """initial: pieces that begin a word.  inner: pieces that continue one.  A word that no split covers is one unknown piece."""

    INITIAL, INNER = 0, 1

    def __init__(self, initial: set[str], inner: set[str]):
        self.steps: list[dict[str, int]] = [{}, {}]
        ends = set()
        for root, pieces in ((self.INITIAL, initial), (self.INNER, inner)):
            for piece in pieces:
                node = root
                for c in piece:
                    node = self.steps[node].setdefault(c, len(self.steps))
                    if node == len(self.steps):
                        self.steps.append({})
                if piece:
                    ends.add(node)
        # Breadth first: a node's link needs only the links of shallower nodes.
        self.link: list[int] = [-1] * len(self.steps)
        self.popped = [0] * len(self.steps)
        queue = deque([self.INITIAL, self.INNER])
        while queue:
            parent = queue.popleft()
            for c, node in self.steps[parent].items():
                if node in ends:
                    self.link[node], self.popped[node] = self.INNER, 1
                else:
                    at, n = self.link[parent], self.popped[parent]
                    while at >= 0 and c not in self.steps[at]:
                        n += self.popped[at]
                        at = self.link[at]
                    if at >= 0:
                        self.link[node], self.popped[node] = self.steps[at][c], n
                queue.append(node)

    def pieces(self, word: str) -> int:
        """How many pieces the greedy longest-match split of a word has; 0 if there is none."""
        steps, link, popped = self.steps, self.link, self.popped
        at, n = self.INITIAL, 0
        for c in word:
            while c not in steps[at]:
                n += popped[at]
                at = link[at]
                if at < 0:
                    return 0
            at = steps[at][c]
        while at != self.INNER:
            n += popped[at]
            at = link[at]
            if at < 0:
                return 0
        return n


def default_vocabulary() -> str:
    from treejoin import _tokenizer_assets

    return _tokenizer_assets.path("piece_bpe_32k.model")


@lru_cache(maxsize=2)
def counter_of(vocabulary: str) -> PieceCounter:
    return PieceCounter(*pieces_of(vocabulary))


@lru_cache(maxsize=2)
def _shared_counter(pieces: tuple[frozenset[str], frozenset[str]]) -> PieceCounter:
    return PieceCounter(*pieces)


def pieces_of(vocabulary: str) -> tuple[frozenset[str], frozenset[str]]:
    """From a sentencepiece model: pieces with the word mark begin words, the others continue them."""
    import sentencepiece

    model = sentencepiece.SentencePieceProcessor(model_file=vocabulary)
    plain = [model.id_to_piece(i) for i in range(model.get_piece_size()) if not (model.is_control(i) or model.is_unknown(i) or model.is_byte(i))]
    return frozenset(p[1:] for p in plain if p[0] == "▁" and len(p) > 1), frozenset(p for p in plain if "▁" not in p)


def count_tokens(docs: DataFrame, vocabulary: str | None = None, id_col: str = "doc_id", text_col: str = "text") -> DataFrame:
    """doc_id, n_words, n_tokens, n_unknown (long) of every whole text.

    Words are runs of letters, digits and underscores, or single other visible characters.  A null or empty text has
    none.  Rows are kept as they are: ids may be null or repeat.  Words of any length are split; none is cut short.  An
    empty table gives an empty result; other columns are not read.  The vocabulary file is read on the driver, and its pieces
    go to the workers as one broadcast of the file's size.
    """
    path = vocabulary or default_vocabulary()
    shared = docs.sparkSession.sparkContext.broadcast(pieces_of(path))

    def each(texts: list) -> dict:
        model, memo = _shared_counter(shared.value), _memo(path)
        out: dict[str, list] = {"n_words": [], "n_tokens": [], "n_unknown": []}
        for text in texts:
            words = tokens = unknown = 0
            for chunk, times in Counter((text or "").split()).items():
                known = memo.get(chunk)
                if known is None:
                    split = [model.pieces(w) for w in _SPLIT.findall(chunk)]
                    known = (len(split), sum(split) + split.count(0), split.count(0))
                    if len(chunk) <= MEMO_CHARS:
                        if len(memo) >= MEMO_WORDS:
                            memo.clear()
                        memo[chunk] = known
                words += times * known[0]
                tokens += times * known[1]
                unknown += times * known[2]
            for name, value in zip(out, (words, tokens, unknown)):
                out[name].append(value)
        return out

    return map_texts(docs, [T.StructField(n, T.LongType()) for n in ("n_words", "n_tokens", "n_unknown")], each, id_col, text_col)


@lru_cache(maxsize=2)
def _memo(path: str) -> dict:
    return {}


def op3_token_counts(spark: SparkSession, sf_dir: str) -> DataFrame:
    """Word-piece counts of every whole document."""
    return count_tokens(load(spark, sf_dir, "documents"))
