"""Mixing sources to target weights with soft membership, in DataFrame functions only.

A naive Bayes classifier fitted on a labelled table gives each document a posterior over domains.  Nonnegative document
rates are then fitted so that the expected tokens of each domain meet their targets in the least squares sense.  The best
rate of a document is 1 less a product of its posterior and one short vector, cut off at 0; Newton steps find that
vector: documents carry no rates between passes, and each pass is one partial aggregate.
"""

from __future__ import annotations

import warnings
from collections.abc import Callable
from dataclasses import dataclass, field

import numpy as np
from pyspark.sql import Column, DataFrame, SparkSession
from pyspark.sql import functions as F

from .common import WORD_SPLIT, checkpointed, hashable, id_and_text, let, load, numbered, place_of, where_once

#: Domains by (quality, toxic).
DOMAINS = {(1, 0): "good", (1, 1): "good_toxic", (0, 0): "poor", (0, 1): "poor_toxic"}
TARGETS = {"good": 0.97, "good_toxic": 0.01, "poor": 0.015, "poor_toxic": 0.005}


@dataclass(frozen=True)
class WordTable:
    """Perfect hashing of chosen word hashes: a word's place by its low bits, displaced by what its high bits' bucket says."""

    words: tuple[int, ...] = field(repr=False)
    places: tuple[int, ...] = field(repr=False)
    displaced: tuple[int, ...] = field(repr=False)

    @classmethod
    def of(cls, words: list[int]) -> WordTable:
        size = 1 << max(8, (4 * len(words) - 1).bit_length())
        while True:
            buckets: dict[int, list[int]] = {}
            for w in words:
                buckets.setdefault(w >> 32 & size // 4 - 1, []).append(w)
            displaced, taken = [0] * (size // 4), np.zeros(size, dtype=bool)
            for k, held in sorted(buckets.items(), key=lambda x: -len(x[1])):
                low = np.array([w & size - 1 for w in held])
                fits = (d for d in range(size if len(set(low)) == len(low) else 0) if not taken[low + d & size - 1].any())
                displaced[k] = next(fits, -1)
                if displaced[k] < 0:
                    break
                taken[low + displaced[k] & size - 1] = True
            else:
                places = [0] * size
                for i, w in enumerate(words):
                    places[(w & size - 1) + displaced[w >> 32 & size // 4 - 1] & size - 1] = i + 1
                return cls(tuple(words), tuple(places), tuple(displaced))
            size *= 2

    def hits(self, hashes: Column) -> Column:
        """The places in `words`, from 1, of those among the hashes that are chosen; each once."""
        put = lambda numbers, kind: F.split(F.lit(",".join(map(str, numbers))), ",").cast(f"array<{kind}>")
        places, displaced = put(self.places, "int"), put(self.displaced, "int")
        # No hash equals the null of an empty place.
        words = F.concat(F.array(F.lit(None).cast("bigint")), put(self.words, "bigint"))
        size = len(self.places)

        def place(h: Column) -> Column:
            bucket = F.shiftright(h, 32).bitwiseAND(F.lit(size // 4 - 1)).cast("int")
            return F.get(places, (h.bitwiseAND(F.lit(size - 1)) + F.get(displaced, bucket)).bitwiseAND(F.lit(size - 1)).cast("int"))

        return F.array_distinct(F.transform(F.filter(hashes, lambda h: F.get(words, place(h)) == h), place))


@dataclass(frozen=True)
class Classifier:
    """Log odds against the first domain: of a text without any chosen word (`base`), and what each chosen word adds."""

    domains: tuple[str, ...]
    base: tuple[float, ...]
    chosen: tuple[int, ...] = field(default=(), repr=False)
    weights: tuple[str, ...] = field(default=(), repr=False)

    def posteriors(self, words: Column) -> Column:
        """Array of the domains' probabilities, from a text's lower-cased words; a word costs one hash and its look-up."""
        if len(self.domains) == 1:
            return F.array(F.lit(1.0))
        start = F.struct(*[F.lit(p).alias(f"s{k}") for k, p in enumerate(self.base[1:])])
        if self.chosen:
            tables = [F.split(F.lit(w), ",").cast("array<double>") for w in self.weights]
            hits = WordTable.of(list(self.chosen)).hits(F.transform(words, lambda w: F.xxhash64(w)))
        else:
            tables, hits = [F.array(F.lit(0.0))] * (len(self.domains) - 1), F.expr("cast(array() as array<int>)")
        add = lambda acc, i: F.struct(*[(acc[f"s{k}"] + F.get(t, i - 1)).alias(f"s{k}") for k, t in enumerate(tables)])
        odds = F.aggregate(hits, start, add, lambda s: F.array(F.lit(0.0), *[s[f"s{k}"] for k in range(len(tables))]))

        def softmax(o: Column) -> Column:
            top = F.array_max(o)
            return let(F.transform(o, lambda x: F.exp(x - top)), lambda e: let(F.aggregate(e, F.lit(0.0), lambda a, x: a + x), lambda total: F.transform(e, lambda x: x / total)))

        return let(odds, softmax)


def tokens(text: Column) -> Column:
    return F.filter(F.split(F.coalesce(text, F.lit("")), WORD_SPLIT), lambda w: w != "")


def words_of(docs: DataFrame) -> Column:
    """The lower-cased words of the column `text`; as many as tokens() finds."""
    return tokens(F.lower(docs["text"].cast("string")))


def traits_of(names: list[str]) -> np.ndarray:
    """A row a domain: whether it is poor and whether it is toxic; names not in DOMAINS have a trait each, but the first."""
    known = {name: (1 - quality, toxic) for (quality, toxic), name in DOMAINS.items()}
    return np.array([known[d] for d in names]) if all(d in known for d in names) else np.eye(len(names), dtype=int)[:, 1:]


def fit_classifier(docs: DataFrame, labels: DataFrame, domain: Column, names: list[str], per_domain: int = 2000, errors: float = 1.5, least_ratio: float = 3.0, prior_count: float = 0.5, seed: int = 9) -> Classifier:
    """From `per_domain` labelled documents a domain at most, drawn by hash of their ids; priors from all labels.

    Domains are told apart by traits (toxic or not, poor or not), so that what few labels show of a word counts for all
    domains of the trait.  A word's weight for a trait is the log ratio of its odds with and without it, both drawn
    toward even by `prior_count`; it counts where `errors` standard errors below it the ratio is still `least_ratio`.
    No count is asked for: a word that few documents hold, as in a language with few labels, counts if those with the
    trait hold it nearly alone, while differences by chance, by length or by language, which would add up over a long
    text, stay out.  Words count once a text, whether present or absent, under their whole hash.  Labels whose domain is
    null are left out; so are domains without labels.  The drawn ids are the only thing that is broadcast.
    """
    known = labels.select(F.col("doc_id").alias("id"), domain.alias("domain")).where(F.col("domain").isin(names) & F.col("id").isNotNull())
    counts = dict(known.groupBy("domain").count().collect())
    present = [n for n in names if n in counts]
    if not present:
        return Classifier((names[0],), (0.0,))
    hashed = known.withColumn("h", F.xxhash64(F.lit(seed), "id"))
    drawn = hashed.groupBy("domain", F.pmod("h", F.lit(per_domain)).alias("cell")).agg(F.min("h").alias("h")).drop("cell")
    chosen = hashed.join(F.broadcast(drawn), ["domain", "h"], "left_semi").groupBy("id", "domain").agg(F.count("*").alias("times"))
    chosen = checkpointed(chosen)
    drawn_of = dict(chosen.groupBy("domain").agg(F.sum("times")).collect())
    texts = docs.select(F.col("doc_id").alias("id"), words_of(docs).alias("words")).join(F.broadcast(chosen), "id")
    traits = traits_of(present)
    n = np.array([drawn_of.get(d, 0) for d in present], dtype=float)
    sides = [k for k in range(traits.shape[1]) if n @ traits[:, k] and n @ (1 - traits[:, k])]
    prior = np.log([counts[d] for d in present])
    base, weights, words = prior - prior[0], np.zeros((len(present), 0)), []
    if sides:
        held, low = [], []
        for k in sides:
            # An id may repeat among the documents, so a word's count is held to the number of labels.
            with_it = F.col("domain").isin([d for d, t in zip(present, traits[:, k]) if t])
            for on, some in ((1, with_it), (0, ~with_it)):
                held.append(F.least(F.coalesce(F.sum(F.when(some, F.col("times"))), F.lit(0)), F.lit(float(n @ (traits[:, k] == on)))).alias(f"n{k}_{on}"))
            (a, na), (b, nb) = [(F.col(f"n{k}_{on}") + prior_count, float(n @ (traits[:, k] == on)) + 2 * prior_count) for on in (1, 0)]
            odds = F.log(a / (na - a)) - F.log(b / (nb - b))
            low.append(F.abs(odds) - errors * F.sqrt(1 / a + 1 / b))
        seen = texts.select("domain", "times", F.explode(F.array_distinct(F.transform("words", lambda w: F.xxhash64(w)))).alias("word"))
        rows = seen.groupBy("word").agg(*held).where(F.greatest(F.lit(-np.inf), *low) >= float(np.log(least_ratio))).orderBy("word").collect()
        words = [r["word"] for r in rows]
        weights = np.zeros((len(present), len(words)))
        for k in sides:
            (a, na), (b, nb) = [(np.array([r[f"n{k}_{on}"] for r in rows], dtype=float) + prior_count, n @ (traits[:, k] == on) + 2 * prior_count) for on in (1, 0)]
            odds = np.log(a / (na - a)) - np.log(b / (nb - b))
            tells = np.abs(odds) - errors * np.sqrt(1 / a + 1 / b) >= np.log(least_ratio)
            weights += np.outer(traits[:, k], np.where(tells, odds, 0.0))
            base = base + traits[:, k] * np.where(tells, np.log1p(-a / na) - np.log1p(-b / nb), 0.0).sum()
        weights, base = weights - weights[0], base - base[0]
    return Classifier(tuple(present), tuple(map(float, base)), tuple(words), tuple(",".join(f"{x:.5g}" for x in row) for row in weights[1:]))


@dataclass(frozen=True)
class Rates:
    """What a fit takes off the rate 1, one vector a step; apply(p) is a document's rate, from its posterior array alone."""

    steps: tuple[tuple[float, ...], ...]
    targets: tuple[float, ...]
    reached: tuple[float, ...]
    met: bool = True

    def apply(self, p: Column) -> Column:
        rate = F.lit(1.0)
        for step in self.steps:
            rate = F.greatest(F.lit(0.0), rate - sum((F.get(p, F.lit(d)) * y for d, y in enumerate(step)), F.lit(0.0)))
        return rate


def solve_rates(passed: Callable[[np.ndarray], tuple[float, np.ndarray, np.ndarray]], scale: float, targets: np.ndarray, most_steps: int, precision: float, near: float) -> tuple[np.ndarray, np.ndarray]:
    """The vector y of the rates max(0, 1 - p.y) that solve the least squares, and the tokens these rates reach.

    passed(y) has, over all documents, half the tokens times the squared rate, the reached tokens, and the tokens' Gram
    matrix where the rate is positive.  The rates minimize half the squared residual, over `scale`, plus `near` times half the
    tokens' squared distance from the rate 1; of all rates with the same residual these are the nearest to 1.  All
    domains' tokens weigh alike, so a domain that hardly any document belongs to doesn't blow up the rates of others.  The dual is convex in y alone, and Newton steps with halving minimize it.  They end where its gradient
    is within `precision`: then every positive rate balances its residual against `near` and none at zero would gain by
    growing.  RuntimeError if `most_steps` passes don't get there.
    """
    white, root = np.eye(len(targets)) / np.sqrt(scale), np.eye(len(targets)) * np.sqrt(scale)
    aim = white.T @ targets
    u = np.zeros(len(targets))

    def at(u: np.ndarray) -> tuple[float, np.ndarray, np.ndarray, np.ndarray]:
        half, reached, active = passed(white @ u)
        return half + u @ aim + near * (u @ u) / 2, aim - white.T @ reached + near * u, white.T @ active @ white + near * np.eye(len(u)), reached

    value, slope, curve, reached = at(u)
    passes, size = 1, 1.0
    while len(u) and np.abs(root.T @ slope).max() > precision:
        if passes == most_steps:
            raise RuntimeError(f"rates not optimal after {passes} passes: gradient {np.abs(root.T @ slope).max():.3g}, allowed {precision:.3g}")
        move = -np.linalg.solve(curve, slope)
        tried = at(u + size * move)
        passes += 1
        # Near the end the value's rounding hides its fall; the gradient's tells then.
        if tried[0] <= value + 1e-4 * size * (slope @ move) or np.linalg.norm(tried[1]) < 0.5 * np.linalg.norm(slope):
            u, size = u + size * move, 1.0
            value, slope, curve, reached = tried
        else:
            size /= 2
    return white @ u, reached


def fit_rates(posteriors: DataFrame, weights: list[float], anchor: int = 0, most_steps: int = 200, tolerance: float = 1e-6, near: float = 1e-6) -> Rates:
    """Nonnegative rates, the nearest to 1 that solve the least squares, for (n_tokens, p) rows; p an array as long as `weights`.

    The targets are `weights` of a budget at which the anchor domain's expected tokens stay what they are.  A pass over
    the documents aggregates one short vector.  The fit runs until the optimality condition of solve_rates holds within
    `tolerance` of the budget, or raises.  Targets that no rates reach, such as those of a domain that no document
    belongs to, are left as near as least squares gets; `met` and a warning tell.
    """
    n = len(weights)
    p = [F.get("p", F.lit(d)) for d in range(n)]
    pairs = [(a, b) for a in range(n) for b in range(a, n)]

    def sums(of: Column, more: list[Column]) -> np.ndarray:
        return np.array(posteriors.withColumn("rate", of).agg(*[F.coalesce(F.sum(x), F.lit(0.0)) for x in more]).first(), dtype=float)

    def square(flat: np.ndarray) -> np.ndarray:
        full = np.zeros((n, n))
        for (a, b), x in zip(pairs, flat):
            full[a, b] = full[b, a] = x
        return full

    def passed(y: np.ndarray) -> tuple[float, np.ndarray, np.ndarray]:
        rate = Rates((tuple(map(float, y)),), (), ()).apply(F.col("p"))
        some = F.when(F.col("rate") > 0, F.col("n_tokens")).otherwise(F.lit(0))
        got = sums(rate, [F.col("n_tokens") * F.col("rate") * F.col("rate") / 2, *[F.col("n_tokens") * F.col("rate") * x for x in p], *[some * p[a] * p[b] for a, b in pairs]])
        return got[0], got[1 : n + 1], square(got[n + 1 :])

    _, mass, _ = passed(np.zeros(n))
    share = np.array(weights) / sum(weights)
    budget = mass[anchor] / share[anchor] if mass[anchor] > 0 else mass.sum()
    targets = share * budget
    allowed = tolerance * max(budget, 1)
    y, reached = solve_rates(passed, max(float(mass.sum()), 1.0), targets, most_steps, allowed, near)
    # The term `near` keeps rates a little off; that much doesn't count as missed.
    missed = np.abs(reached - targets).max()
    met = bool(missed <= 1e-4 * max(budget, 1))
    if not met:
        warnings.warn(f"no rates reach the targets: the nearest miss by {missed / max(budget, 1):.3g} of the budget", stacklevel=2)
    return Rates((tuple(map(float, y)),), tuple(map(float, targets)), tuple(map(float, reached)), met)


def domain_of(labels: DataFrame) -> Column:
    named = F.lit(None).cast("string")
    for (quality, toxic), name in DOMAINS.items():
        named = F.when((labels["quality"] == quality) & (labels["toxic"] == toxic), name).otherwise(named)
    return named


def fitted(docs: DataFrame, labels: DataFrame, targets: dict[str, float] = TARGETS) -> tuple[Classifier, Rates, DataFrame]:
    """The classifier, the rates and the documents' (doc_id, n_tokens, p), which are stored once for all passes."""
    docs = id_and_text(docs, "doc_id", "text")
    model = fit_classifier(docs, labels, domain_of(labels), list(targets))
    # Both columns name the words, which keeps Spark from writing the split out twice.
    split = docs.select("doc_id", words_of(docs).alias("words"))
    soft = checkpointed(split.select("doc_id", F.size("words").cast("long").alias("n_tokens"), model.posteriors(F.col("words")).alias("p")))
    weights = [targets[d] for d in model.domains]
    return model, fit_rates(soft, weights), soft


def mix(docs: DataFrame, labels: DataFrame, targets: dict[str, float] = TARGETS) -> DataFrame:
    """doc_id, n_tokens, one posterior column p_<domain> each, and rate: the copies of a document to take on average.

    Null texts have no tokens and the prior as posterior; they move no total.  Ids may be null or repeat.  An empty table
    gives an empty result.  Without labels, all documents are of the first domain.
    """
    model, rates, soft = fitted(docs, labels, targets)
    return soft.select("doc_id", "n_tokens", *[F.get("p", F.lit(k)).alias(f"p_{d}") for k, d in enumerate(model.domains)], rates.apply(F.col("p")).alias("rate"))


def draw(docs: DataFrame, labels: DataFrame, targets: dict[str, float] = TARGETS, seed: int = 13) -> DataFrame:
    """The rows of docs, all columns, each as often as its rate says: the whole part, and one more with the rest's chance.

    The chance is a hash of the row, so that the draw doesn't depend on how rows are dealt and a task that runs again draws the
    same; rows equal in all columns, id included, share one chance.  Rates are worked out in place.  docs needs doc_id
    and text; other columns may have any names and types.
    """
    wanted = docs.columns
    model, rates, _ = fitted(docs, labels, targets)
    plain, names = numbered(docs)
    text = F.col(names[place_of(docs, "text")]).cast("string")
    # Bound once: every step of the rate names the posteriors.
    rate = let(model.posteriors(tokens(F.lower(text))), rates.apply)
    own = F.xxhash64(F.lit(seed), *[hashable(plain, c) for c in names])
    chance = F.pmod(own, F.lit(1 << 30)) / F.lit(float(1 << 30))
    row = plain.select(F.struct(*names).alias("row"), F.floor(rate + chance).cast("int").alias("copies"))
    return where_once(row, F.col("copies") > 0).select("row", F.explode(F.sequence(F.lit(1), F.col("copies"))).alias("copy")).select("row.*").toDF(*wanted)


def op2_mixing(spark: SparkSession, sf_dir: str) -> DataFrame:
    """Rates of every whole document toward the default targets."""
    return mix(load(spark, sf_dir, "documents"), load(spark, sf_dir, "labels"))
