"""Personal data: base patterns, and a skip-chain conditional random field that carries their labels through a document.

Nodes are the base spans and the further candidate spans of a text.  Neighbours share a chain potential; occurrences of
the same form share a skip potential, however far apart, and those of a similar form a weaker one.  Loopy sum-product
passing then lets certain occurrences (base spans) and telling spellings settle uncertain ones, so that one entity gets one
label throughout a document.  What the field finds probable enough is added to the base.
"""

from __future__ import annotations

import re
from bisect import bisect_left
from functools import lru_cache

import numpy as np
from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F
from pyspark.sql import types as T

from .common import bounded_sample, id_and_text, load, map_texts

KINDS = ("email", "ip", "card", "phone")
LABELS = ("none", *KINDS)

_LOCAL_CHARS = frozenset("ABCDEFGHIJKLMNOPQRSTUVWXYZabcdefghijklmnopqrstuvwxyz0123456789._%+-")
_DOMAIN = re.compile(r"[A-Za-z0-9-]++(?:\.[A-Za-z0-9-]++)++")
_IP = re.compile(r"(?<![0-9])[0-9]++\.[0-9]++\.[0-9]++\.[0-9]++")
_CARD = re.compile(r"[0-9](?:[ -]?[0-9])+")
_PHONE = re.compile(r"\+[0-9][ ().0-9-]+[0-9]")
_DIGITS = re.compile(r"[0-9](?:[ ().-]{0,3}[0-9]){6,}")
_NOT_DIGIT = re.compile(r"[^0-9]")
_SIGN = re.compile(r" ?@ ?| ?[\[(]at[\])] ?", re.I)
_DOMAIN_OUT = re.compile(r"(?:[A-Za-z0-9-]++(?:\.| ?\[dot\] ?| ?\(dot\) ?))++[A-Za-z]{2,}+(?![A-Za-z0-9_@])", re.I)
_NAME = re.compile(r"[A-Za-z0-9._%+-]++")


def luhn(digits: str) -> bool:
    total = 0
    for k, c in enumerate(reversed(digits)):
        d = ord(c) - 48
        if k % 2:
            d = d * 2 - 9 * (d > 4)
        total += d
    return total % 10 == 0


def _emails(text: str) -> list[tuple[int, int]]:
    """Leftmost matches, found from their @: the run before it is the local part.  Linear in the text."""
    out, end, at = [], 0, text.find("@")
    while at >= 0:
        start = at
        while start > end and text[start - 1] in _LOCAL_CHARS:
            start -= 1
        if start < at and (m := _DOMAIN.match(text, at + 1)):
            end = m.end()
            out.append((start, end))
        else:
            end = max(end, at + 1)  # no match can hold this @, so none begins before it
        at = text.find("@", max(at + 1, end))
    return out


def base_spans(text: str) -> list[tuple[str, int, int]]:
    """(kind, start, end) of all base matches, by kind as listed, then start; code points, end exclusive."""
    spans = [("email", a, b) for a, b in _emails(text)]
    for m in _IP.finditer(text):
        if all(len(p.lstrip("0")) <= 3 and int(p.lstrip("0") or 0) <= 255 for p in m[0].split(".")):
            spans.append(("ip", *m.span()))
    for m in _CARD.finditer(text):
        digits = _NOT_DIGIT.sub("", m[0]) if m.end() - m.start() < 40 else ""
        if 16 <= len(digits) <= 19 and luhn(digits):
            spans.append(("card", *m.span()))
    for m in _PHONE.finditer(text):
        if 8 <= len(_NOT_DIGIT.sub("", m[0])) <= 15:
            spans.append(("phone", *m.span()))
    return spans


def forms(kind: str, text: str) -> list[str]:
    """The forms by which occurrences are alike: spelling without case and edge marks, digits, the local part of an address."""
    plain = re.sub(r"\s*[\[(]at[\])]\s*|\s*@\s*", "@", re.sub(r"[\[(]dot[\])]", ".", text.lower()))
    out = ["t:" + plain.strip(".,;:!?\"'()[]<>")]
    digits = _NOT_DIGIT.sub("", text)
    if len(digits) >= 7 and kind != "ip" and not re.search("[A-Za-z]", text):
        out.append("d:" + digits)
        if len(digits) > 10:
            out.append("d:" + digits[-10:])
    if "@" in plain and kind == "email":
        local = plain.split("@")[0]
        if len(local) >= 5 and re.search("[0-9._]", local):
            out.append("t:" + local)
    return out


def _addresses(text: str) -> list[tuple[int, int]]:
    """Addresses written out or with blanks around their sign, found from the sign.  Linear in the text."""
    out, end = [], 0
    for m in _SIGN.finditer(text):
        start = m.start()
        while start > end and text[start - 1] in _LOCAL_CHARS:
            start -= 1
        domain = _DOMAIN_OUT.match(text, m.end()) if start < m.start() else None
        end = domain.end() if domain else m.end()
        if domain:
            out.append((start, end))
    return out


def candidates(text: str, base: list[tuple[str, int, int]]) -> list[tuple[int, int]]:
    """Disjoint spans outside the base that could be personal data: digit groups, written-out addresses, names of base addresses.

    Every pattern passes over the text once, and names are looked up in a set.
    """
    found = {m.span() for m in _DIGITS.finditer(text)}
    if "@" in text or "at]" in text.lower() or "at)" in text.lower():
        found |= set(_addresses(text))
    names = {f[2:] for kind, a, b in base if kind == "email" for f in forms(kind, text[a:b])[1:]}
    if names:
        for m in _NAME.finditer(text):
            word = m[0].rstrip(".-")
            if word.lower() in names and text[m.end() : m.end() + 1] != "@" and text[m.start() - 1 : m.start()] != "@":
                found.add((m.start(), m.start() + len(word)))
    merged: list[list[int]] = []
    for _, a, b in sorted(base, key=lambda s: s[1]):
        if merged and a <= merged[-1][1]:
            merged[-1][1] = max(merged[-1][1], b)
        else:
            merged.append([a, b])
    ends = [b for _, b in merged]
    out, last = [], 0
    for a, b in sorted(found, key=lambda s: (s[0], -s[1])):
        k = bisect_left(ends, a + 1)
        if a >= last and (k == len(merged) or merged[k][0] >= b):
            out.append((a, b))
            last = b
    return out


def near_forms(text: str) -> list[str]:
    """Keys that a string of digits shares with most strings one edit away: with one edit, one half stays whole."""
    digits = _NOT_DIGIT.sub("", text)
    if len(digits) < 8 or re.search("[A-Za-z]", text):
        return []
    half = len(digits) // 2
    return ["a:" + digits[:half], "b:" + digits[-half:]]


def one_edit(x: str, y: str) -> bool:
    """Whether x and y differ by one changed, added or missing character at most."""
    if abs(len(x) - len(y)) > 1:
        return False
    k = 0
    while k < min(len(x), len(y)) and x[k] == y[k]:
        k += 1
    if len(x) == len(y):
        return x[k + 1 :] == y[k + 1 :]
    return x[k + 1 :] == y[k:] if len(x) > len(y) else x[k:] == y[k + 1 :]


def shape(text: str) -> np.ndarray:
    """Features of a span's spelling, each 0 or 1.  How digits are grouped says nothing of a span with an address's sign."""
    sign = bool(_SIGN.search(text))
    digits = 0 if sign else len(_NOT_DIGIT.sub("", text))
    return np.array([1, sign, bool(re.search("[A-Za-z]", text)), text[:1] == "+", text.count(".") == 3, bool(digits) and (" " in text or "-" in text), 7 <= digits <= 12, digits >= 13, bool(digits) and "(" in text], dtype=float)


FEATURES = len(shape(""))


class SkipChain:
    """Weights: unary (labels x features), chain (labels x labels), and the log odds that alike spans agree."""

    def __init__(self, unary: np.ndarray, chain: np.ndarray, agree: float):
        self.unary, self.chain, self.agree = unary, chain, agree

    @classmethod
    def fit(cls, texts: list[str], rounds: int = 200) -> "SkipChain":
        """Piecewise training: each kind of potential on its own, with base spans and the plain candidates as examples.

        A candidate that no base span resembles is an example of `none`, unless it is an address by its spelling; one
        alike to a base span is left out, since its label is what the model has to find.
        """
        rows, labels = [np.eye(FEATURES)[0]], [0]
        follows, same, other = np.ones((len(LABELS), len(LABELS))), 1.0, 1.0
        for text in texts:
            base = base_spans(text)
            known: dict[str, set[str]] = {}
            for kind, a, b in base:
                for f in forms(kind, text[a:b]):
                    known.setdefault(f, set()).add(kind)
            same += sum(len(k) == 1 for k in known.values())
            other += sum(len(k) > 1 for k in known.values())
            nodes = [(a, LABELS.index(kind), text[a:b]) for kind, a, b in base]
            for a, b in candidates(text, base):
                if not any(f in known for f in forms("", text[a:b])):
                    nodes.append((a, LABELS.index("email") if _SIGN.search(text, a, b) else 0, text[a:b]))
            nodes.sort()
            for (_, x, _), (_, y, _) in zip(nodes, nodes[1:]):
                follows[x, y] += 1
            rows += [shape(t) for *_, t in nodes]
            labels += [y for _, y, _ in nodes]
        x, y = np.array(rows), np.eye(len(LABELS))[labels]
        w = np.zeros((len(LABELS), FEATURES))
        for _ in range(rounds):
            z = x @ w.T
            p = np.exp(z - z.max(1, keepdims=True))
            w += 0.5 * ((y - p / p.sum(1, keepdims=True)).T @ x / len(x) - 1e-3 * w)
        own = follows.sum(0) / follows.sum()
        chain = np.log(follows / follows.sum(1, keepdims=True)) - np.log(own)
        return cls(w, np.clip(chain, -1, 1), float(np.log(1 + 20 * same / other)))

    def posteriors(self, nodes: list[tuple[int, str, str | None]], rounds: int = 12, damping: float = 0.3) -> np.ndarray:
        """Label marginals of nodes (position, text, known kind or None), by loopy sum-product in log space.

        Alike nodes are linked each to the next of the same form, so a form that repeats k times has k - 1 links; nodes whose
        digits are one edit apart are linked by half the potential.
        """
        n, m = len(nodes), len(LABELS)
        phi = np.stack([self.unary @ shape(t) for _, t, _ in nodes])
        phi -= phi.max(1, keepdims=True)
        for i, (_, _, kind) in enumerate(nodes):
            if kind is not None:
                phi[i] = -30.0
                phi[i, LABELS.index(kind)] = 0.0
        edges = [(i, i + 1, 0) for i in range(n - 1)]
        last: dict[str, int] = {}
        for i, (_, t, kind) in enumerate(nodes):
            linked = set()
            for f in forms(kind or "", t):
                if f in last and last[f] not in linked:
                    linked.add(last[f])
                    edges.append((last[f], i, 1))
                last[f] = i
            for f in near_forms(t):
                j = last.get(f)
                if j is not None and j not in linked and one_edit(_NOT_DIGIT.sub("", nodes[j][1]), _NOT_DIGIT.sub("", t)):
                    linked.add(j)
                    edges.append((j, i, 2))
                last[f] = i
        if not edges:
            return _normal(phi)
        skip = np.where(np.eye(m, dtype=bool), self.agree, -self.agree)
        tables = np.stack([self.chain, skip, skip / 2])
        src = np.array([e[0] for e in edges] + [e[1] for e in edges])
        dst = np.array([e[1] for e in edges] + [e[0] for e in edges])
        pair = np.concatenate([tables[[e[2] for e in edges]], tables[[e[2] for e in edges]].transpose(0, 2, 1)])
        back = np.concatenate([np.arange(len(edges)) + len(edges), np.arange(len(edges))])
        sent = np.zeros((len(src), m))
        for _ in range(rounds):
            belief = phi.copy()
            np.add.at(belief, dst, sent)
            out = belief[src] - sent[back]
            new = out[:, :, None] + pair
            top = new.max(1)
            new = top + np.log(np.exp(new - top[:, None, :]).sum(1))
            new -= new.max(1, keepdims=True)
            moved = np.abs(new - sent).max()
            sent = damping * sent + (1 - damping) * new
            if moved < 1e-4:
                break
        belief = phi.copy()
        np.add.at(belief, dst, sent)
        return _normal(belief)

    def spans(self, text: str, least: float = 0.9) -> tuple[list[tuple[str, int, int]], list[tuple[str, int, int]]]:
        """(base spans, added spans): candidates whose most probable label is a kind, with `least` or more."""
        base = base_spans(text)
        more = candidates(text, base)
        if not more:
            return base, []
        nodes = sorted([(a, b, kind) for kind, a, b in base] + [(a, b, None) for a, b in more], key=lambda x: x[:2])
        p = self.posteriors([(a, text[a:b], kind) for a, b, kind in nodes])
        best = p.argmax(1)
        return base, [(LABELS[k], a, b) for (a, b, kind), k, q in zip(nodes, best, p) if kind is None and k and q[k] >= least]


def _normal(logs: np.ndarray) -> np.ndarray:
    p = np.exp(logs - logs.max(1, keepdims=True))
    return p / p.sum(1, keepdims=True)


@lru_cache(maxsize=2)
def _model(texts: tuple[str, ...]) -> SkipChain:
    return SkipChain.fit(list(texts))


def written(spans: list[tuple[str, int, int]]) -> str:
    return ",".join(f"{k}:{a}:{b}" for k, a, b in sorted(spans, key=lambda s: (KINDS.index(s[0]), s[1], s[2])))


def find_pii(docs: DataFrame, fit_texts: int = 256, fit_chars: int = 1_000_000, id_col: str = "doc_id", text_col: str = "text") -> DataFrame:
    """doc_id, base and spans (arrays of kind, start, end; `spans` has the base and what the field added), rows in place.

    The field is fitted on `fit_texts` whole texts at most, with `fit_chars` characters in all, drawn by hash from the texts
    that hold an @ or a +; it is then run on every whole text.  Null texts are empty.  Ids may be null or repeat.  An
    empty table gives an empty result; other columns are not read.
    """
    hinted = id_and_text(docs, id_col, text_col).where(F.col("text").contains("@") | F.col("text").contains("+")).withColumn("g", F.lit("all"))
    texts = tuple(t for _, t in bounded_sample(hinted, "g", "text", fit_texts, fit_chars, seed=11))
    span = T.ArrayType(T.StructType([T.StructField("kind", T.StringType()), T.StructField("start", T.LongType()), T.StructField("end", T.LongType())]))

    def each(rows: list) -> dict:
        model = _model(texts)
        out: dict[str, list] = {"base": [], "spans": []}
        for text in rows:
            base, added = model.spans(text or "")
            out["base"].append([dict(zip(("kind", "start", "end"), s)) for s in base])
            out["spans"].append([dict(zip(("kind", "start", "end"), s)) for s in sorted(base + added, key=lambda s: (KINDS.index(s[0]), s[1], s[2]))])
        return out

    return map_texts(docs, [T.StructField("base", span), T.StructField("spans", span)], each, id_col, text_col)


def op1_pii(spark: SparkSession, sf_dir: str) -> DataFrame:
    """Counts and spans of personal data in every whole document."""
    found = find_pii(load(spark, sf_dir, "documents"))
    listed = lambda c: F.concat_ws(",", F.transform(c, lambda s: F.concat_ws(":", s["kind"], s["start"].cast("string"), s["end"].cast("string"))))
    of_kind = lambda kind: F.size(F.filter("base", lambda s: s["kind"] == kind)).cast("long").alias(f"n_{kind}")
    return found.select("doc_id", *map(of_kind, KINDS), F.sha2(listed("base").cast("binary"), 256).alias("base_sha256"), listed("spans").alias("spans"))
