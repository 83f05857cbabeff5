"""Language identification by cross-parsing entropy.

Per language a suffix automaton of labelled text tells the longest match of what comes next in a document.  Parsing
the document into such longest matches, the language that needs the fewest phrases, normalised, wins.  The greedy parse is
itself an automaton: a step without a match ends the open phrase and starts anew at the same character, which is a
phrase of its own if no match begins with it.  Its transitions by the commonest characters are laid out as one table for all
languages, so that many documents advance together, one character a step; those by rarer ones are looked up.
"""

from __future__ import annotations

import math
from functools import lru_cache

import numpy as np
from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F
from pyspark.sql import types as T

from .common import bounded_sample, load, map_texts

#: Characters with columns in the table (the first is for all that no training text has), and documents below which
#: the parse goes one document at a time.
DENSE, FEW = 64, 12
UNKNOWN = "und"


class SuffixAutomaton:
    """All substrings of a text as paths from state 0; `steps` has a dict of transitions a state."""

    def __init__(self, text: str):
        self.steps: list[dict[str, int]] = [{}]
        link, length, last = [-1], [0], 0
        for c in text:
            at = len(self.steps)
            self.steps.append({})
            link.append(0)
            length.append(length[last] + 1)
            p = last
            while p >= 0 and c not in self.steps[p]:
                self.steps[p][c] = at
                p = link[p]
            if p >= 0:
                q = self.steps[p][c]
                if length[q] == length[p] + 1:
                    link[at] = q
                else:
                    twin = len(self.steps)
                    self.steps.append(dict(self.steps[q]))
                    link.append(link[q])
                    length.append(length[p] + 1)
                    while p >= 0 and self.steps[p].get(c) == q:
                        self.steps[p][c] = twin
                        p = link[p]
                    link[q] = link[at] = twin
            last = at


class CrossParser:
    """texts: a training text for each language.

    Every character of the training texts has a code, the commonest ones those below DENSE.  A move holds the next
    state's place and, in its two low bits, how many phrases it ends.
    """

    def __init__(self, texts: dict[str, str]):
        self.langs = sorted(texts)
        counts: dict[str, int] = {}
        for text in texts.values():
            for c in text:
                counts[c] = counts.get(c, 0) + 1
        known = sorted(counts, key=lambda c: (-counts[c], c))
        self.codes = np.zeros(0x110000, dtype=np.int32)
        for k, c in enumerate(known):
            self.codes[ord(c)] = k + 1
        code = {c: k + 1 for k, c in enumerate(known)}
        self.n_codes = len(known) + 1
        tables, self.roots, base = [], [], 0
        rare: dict[int, int] = {}
        # By language and code: the move that starts anew, from a state with an open phrase.
        self.anew = np.zeros((len(self.langs), self.n_codes), dtype=np.int64)
        for k, lang in enumerate(self.langs):
            steps = SuffixAutomaton(texts[lang]).steps
            self.anew[k] = base << 2 | 2
            for c, to in steps[0].items():
                self.anew[k, code[c]] = (base + to * DENSE) << 2 | 1
            table = np.zeros((len(steps), DENSE), dtype=np.int64)
            table[:, : self.n_codes] = self.anew[k, :DENSE]
            table[0, : self.n_codes] -= 1  # no phrase is open at the root
            for state, row in enumerate(steps):
                for c, to in row.items():
                    if code[c] < DENSE:
                        table[state, code[c]] = (base + to * DENSE) << 2
                    else:
                        rare[(base // DENSE + state) * self.n_codes + code[c]] = (base + to * DENSE) << 2
            self.roots.append(base)
            base += table.size
            tables.append(table.ravel())
        self.table = np.concatenate(tables).astype(np.int32)
        self.rare = rare
        self.rare_keys = np.array(sorted(rare), dtype=np.int64)
        self.rare_moves = np.array([rare[x] for x in self.rare_keys.tolist()], dtype=np.int64)
        self.weight = np.array([math.log2(len(texts[x]) + 2) for x in self.langs])

    def _moves(self, state: np.ndarray, codes: np.ndarray) -> np.ndarray:
        """The moves of states (languages x documents) by one code a document."""
        move = self.table[state + np.where(codes < DENSE, codes, 0)]
        at = np.nonzero(codes >= DENSE)[0]
        if len(at):
            own, c = state[:, at], codes[at]
            keys = (own // DENSE).astype(np.int64) * self.n_codes + c
            place = np.minimum(np.searchsorted(self.rare_keys, keys), len(self.rare_keys) - 1)
            anew = self.anew[:, c] - (own == np.array(self.roots)[:, None])
            move[:, at] = np.where(self.rare_keys[place] == keys, self.rare_moves[place], anew)
        return move

    def phrases(self, texts: list[str]) -> np.ndarray:
        """Phrase counts (documents x languages).  The last, open phrase counts too."""
        order = sorted(range(len(texts)), key=lambda i: -len(texts[i]))
        sizes = np.array([len(texts[i]) for i in order], dtype=np.int64)
        joined = self.codes[np.frombuffer("".join(texts[i] for i in order).encode("utf-32-le", "surrogatepass"), dtype=np.uint32)]
        begins = np.concatenate([[0], np.cumsum(sizes)[:-1]]).astype(np.int64)
        roots = np.array(self.roots, dtype=np.int32)[:, None]
        state = np.repeat(roots, len(texts), 1)
        count = np.zeros(state.shape, dtype=np.int64)
        busy, step, table = len(texts), 0, self.table
        plain = not (joined >= DENSE).any()
        while True:
            while busy and sizes[busy - 1] <= step:
                busy -= 1
            if busy < FEW:
                break
            codes = joined[begins[:busy] + step]
            move = table[state[:, :busy] + codes] if plain else self._moves(state[:, :busy], codes)
            count[:, :busy] += move & 3
            state[:, :busy] = move >> 2
            step += 1
        view, rare, wide = memoryview(table), self.rare, self.n_codes
        for d in range(busy):
            rest = joined[begins[d] + step : begins[d] + sizes[d]].tolist()
            for k, root in enumerate(self.roots):
                s, n, anew = int(state[k, d]), 0, self.anew[k].tolist() if not plain else []
                for c in rest:
                    if c < DENSE:
                        s = view[s + c]
                    else:
                        move = rare.get(s // DENSE * wide + c)
                        s = anew[c] - (s == root) if move is None else move
                    n += s & 3
                    s >>= 2
                state[k, d] = s
                count[k, d] += n
        out = np.zeros((len(texts), len(self.langs)), dtype=np.int64)
        out[order] = (count + (state != roots)).T
        return out

    def rates(self, texts: list[str]) -> np.ndarray:
        """Bits a character: phrases times the bits that name a place in the training text."""
        sizes = np.array([max(1, len(t)) for t in texts])[:, None]
        return self.phrases(texts) * self.weight / sizes


@lru_cache(maxsize=2)
def _parser(training: tuple[tuple[str, str], ...]) -> CrossParser:
    return CrossParser(dict(training))


def normal(text: str) -> str:
    """Lower case; digits and marks other than white space are left as they are."""
    return text.lower()


def training_texts(labelled: DataFrame, lang_col: str, text_col: str, texts_per_lang: int = 64, chars_per_lang: int = 60_000) -> dict[str, str]:
    """A bounded text for each language: `texts_per_lang` whole texts at most, drawn by hash, of `chars_per_lang` characters in all."""
    found: dict[str, list[str]] = {}
    for lang, text in bounded_sample(labelled, lang_col, text_col, texts_per_lang, chars_per_lang, seed=5):
        found.setdefault(lang, []).append(normal(text))
    return {lang: "\n".join(texts) for lang, texts in found.items()}


def identify(docs: DataFrame, training: dict[str, str], id_col: str = "doc_id", text_col: str = "text") -> DataFrame:
    """doc_id, lang_pred, score of every whole text, rows in place.

    `und` with score 0 for null texts, texts without a letter, or without any training text.  The score is the best
    language's lead over the next, as a share of the latter's rate; 1 if only one was learned.  Ties go to the first
    language in alphabetic order, with score 0.  Ids may be null or repeat; an empty table gives an empty result.
    """
    learned = tuple(sorted(training.items()))

    def each(texts: list) -> dict:
        given = [normal(t) if t and any(map(str.isalpha, t)) else None for t in texts]
        out = {"lang_pred": [UNKNOWN] * len(texts), "score": [0.0] * len(texts)}
        places = [i for i, t in enumerate(given) if t is not None]
        if learned and places:
            parser = _parser(learned)
            rates = parser.rates([given[i] for i in places])
            best = rates.argmin(1)
            for row, i in enumerate(places):
                rest = np.delete(rates[row], best[row])
                out["lang_pred"][i] = parser.langs[best[row]]
                out["score"][i] = float(1 - rates[row, best[row]] / rest.min()) if len(rest) else 1.0
        return out

    return map_texts(docs, [T.StructField("lang_pred", T.StringType()), T.StructField("score", T.DoubleType())], each, id_col, text_col)


def op8_language_id(spark: SparkSession, sf_dir: str) -> DataFrame:
    """Language of every whole document; documents whose id's checksum leaves 2 are held out of training."""
    docs = load(spark, sf_dir, "documents").select("doc_id", "text", "lang")
    out = F.coalesce(F.crc32(F.col("doc_id").cast("string").cast("binary")) % 4 == 2, F.lit(False))
    training = training_texts(docs.where(~out & F.col("doc_id").isNotNull()), "lang", "text")
    return identify(docs, training).select("doc_id", out.alias("held_out"), "lang_pred", "score")
