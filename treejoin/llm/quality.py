"""Quality rules by distribution divergence, in DataFrame functions only.

A text's character-class histogram and its histogram over a language's common words are compared with references of
that language by Jensen-Shannon distance.  Short texts, whose histograms say little, are not judged; nor are texts in a
script that no reference covers.  References are given values for four languages, or learned from labelled texts.
"""

from __future__ import annotations

from dataclasses import dataclass

from pyspark.sql import Column, DataFrame, SparkSession
from pyspark.sql import functions as F

from .common import WORD_SPLIT, id_and_text, let, load, numbered, place_of, settled, where_once

# The most frequent function words of each language.
COMMON_WORDS = {
    "en": ["the", "of", "and", "to", "in", "is", "that", "it", "was", "for", "on", "as"],
    "fr": ["de", "la", "le", "et", "les", "des", "en", "un", "une", "du", "que", "qui"],
    "de": ["der", "die", "und", "in", "den", "von", "zu", "das", "mit", "sich", "des", "auf"],
    "es": ["de", "la", "que", "el", "en", "y", "a", "los", "se", "del", "las", "un"],
}
# Usual shares of character classes in running text: letters A-Z, digits, sentence marks,
# other marks, bytes beyond one a character, white space, and the rest: letters a-z.
CLASS_SHARES = {
    "en": [0.025, 0.005, 0.020, 0.004, 0.001, 0.165, 0.780],
    "fr": [0.023, 0.005, 0.022, 0.005, 0.030, 0.160, 0.755],
    "de": [0.050, 0.005, 0.018, 0.004, 0.018, 0.135, 0.770],
    "es": [0.023, 0.005, 0.019, 0.004, 0.022, 0.162, 0.765],
}
# The share that common words have in running text, spread over them as 1 / (rank + 2).
COMMON_SHARE = {"en": 0.27, "fr": 0.27, "de": 0.22, "es": 0.29}

CLASS_PATTERNS = ["A-Z", "0-9", ".,;:!?'\"\\-", r"#*$%&|<>@/\\()_=+~^`{}\[\]"]


@dataclass(frozen=True)
class Rules:
    """min_words and max_repeat_percent are the base rules; the rest belongs to the divergence test.

    Texts with more than max_foreign_percent bytes beyond one a character, a hundred characters, are in another script.
    """

    min_words: int = 50
    max_repeat_percent: int = 50
    judged_words: int = 80
    max_class_distance: float = 0.25
    max_word_distance: float = 0.34
    max_foreign_percent: int = 40


@dataclass(frozen=True)
class Reference:
    """A language's common words, their shares (the last is every other word's) and the shares of the character classes."""

    words: tuple[str, ...]
    word_shares: tuple[float, ...]
    class_shares: tuple[float, ...]


def word_reference(lang: str) -> list[float]:
    """The language's common-word histogram; its last bin is every other word."""
    weights = [1 / (k + 3) for k in range(len(COMMON_WORDS[lang]))]
    return [COMMON_SHARE[lang] * w / sum(weights) for w in weights] + [1 - COMMON_SHARE[lang]]


REFERENCES = {x: Reference(tuple(COMMON_WORDS[x]), tuple(word_reference(x)), tuple(CLASS_SHARES[x])) for x in COMMON_WORDS}


def learn_references(docs: DataFrame, lang_col: str = "lang", text_col: str = "text", n_words: int = 12, least_share: float = 0.002) -> dict[str, Reference]:
    """References from all texts whose language is known: each language's n_words commonest words and its class shares.

    Words are counted as partial aggregates; only those with `least_share` of their language's words, 1 / least_share at
    most, reach the driver.  Rows without language or text are left out.
    """
    plain, names = numbered(docs)
    rows = plain.select(F.col(names[place_of(docs, lang_col)]).alias("lang"), F.col(names[place_of(docs, text_col)]).cast("string").alias("text")).where("lang is not null and text is not null")
    marks = [marked(F.col("text"), p) for p in CLASS_PATTERNS]
    blank = F.length(F.regexp_replace("text", r"[^\x20\x09-\x0D]+", ""))
    total = rows.groupBy("lang").agg(F.sum(F.length("text")).alias("n"), *[F.sum(m).alias(f"m{k}") for k, m in enumerate([*marks, F.octet_length("text") - F.length("text"), blank])])
    words = rows.select("lang", F.explode(plain_words(F.filter(F.split("text", WORD_SPLIT), lambda w: w != ""))).alias("word")).groupBy("lang", "word").agg(F.count("*").alias("n"))
    n_all = {r["lang"]: r["n"] for r in words.groupBy("lang").agg(F.sum("n").alias("n")).collect()}
    common: dict[str, list[tuple[int, str]]] = {}
    for lang, n in n_all.items():
        common[lang] = sorted((-r["n"], r["word"]) for r in words.where((F.col("lang") == lang) & (F.col("n") >= least_share * n)).collect())[:n_words]
    out = {}
    for r in sorted(total.collect(), key=lambda r: str(r["lang"])):
        lang, counts = r["lang"], [r[f"m{k}"] for k in range(len(CLASS_PATTERNS) + 2)]
        if not common.get(lang):
            continue
        classes = [*counts, max(r["n"] - sum(counts), 0)]
        shares = [-n / n_all[lang] for n, _ in common[lang]]
        out[lang] = Reference(tuple(w for _, w in common[lang]), (*shares, max(0.0, 1 - sum(shares))), tuple(c / sum(classes) for c in classes))
    return out


def js_distance(counts: Column, reference: Column) -> Column:
    """Jensen-Shannon distance (base 2, 0 to 1) of a count array from a share array; 1 when nothing was counted."""
    total = F.aggregate(counts, F.lit(0.0), lambda a, x: a + x)

    def part(p: Column, m: Column) -> Column:
        return F.when(p > 0, p * F.log2(p / m)).otherwise(0.0)

    def divergence(n: Column) -> Column:
        terms = F.zip_with(counts, reference, lambda c, q: part(c / n, (c / n + q) / 2) + part(q, (c / n + q) / 2))
        return F.sqrt(F.greatest(F.aggregate(terms, F.lit(0.0), lambda a, x: a + x) / 2, F.lit(0.0)))

    return F.when(total > 0, let(total, divergence)).otherwise(1.0)


def repeated_words(words: Column) -> Column:
    """How many words lie in 3-word windows that the text has twice or more.

    Most texts have no such window, which the count of distinct window hashes shows; only the others sort their windows.
    """
    places = F.sequence(F.lit(1), F.size(words) - 2)
    three = lambda i: [F.element_at(words, i + k) for k in range(3)]
    hashes = F.transform(places, lambda i: F.xxhash64(*three(i)))
    windows = F.sort_array(F.transform(places, lambda i: F.struct(F.concat_ws(" ", *three(i)).alias("w"), i.alias("i"))))

    def covered(ordered: Column) -> Column:
        pairs = F.zip_with(ordered, F.slice(ordered, 2, F.size(ordered)), lambda a, b: F.when(a["w"] == b["w"], F.array(a["i"], b["i"])))
        starts = F.sort_array(F.array_distinct(F.flatten(F.filter(pairs, lambda x: x.isNotNull()))))
        return let(starts, lambda s: F.aggregate(F.zip_with(s, F.slice(s, 2, F.greatest(F.size(s), F.lit(1))), lambda a, b: F.when(b.isNull(), 3).otherwise(F.least(b - a, F.lit(3)))), F.lit(0), lambda n, x: n + x))

    alike = let(hashes, lambda h: F.size(F.array_distinct(h)) < F.size(h))
    return F.when((F.size(words) >= 4) & alike, let(windows, covered)).otherwise(0)


def marked(text: Column, marks: str) -> Column:
    """How many characters of a class a text has."""
    return F.length(F.regexp_replace(text, f"[^{marks}]+", ""))


def plain_words(words: Column) -> Column:
    return F.transform(words, lambda w: F.lower(F.rtrim(w, F.lit(".,;:!?"))))


def count_in(array: str, values: list[str]) -> Column:
    return F.size(F.filter(array, lambda w: w.isin(values)))


def quality(docs: DataFrame, rules: Rules = Rules(), id_col: str = "doc_id", text_col: str = "text", references: dict[str, Reference] = REFERENCES) -> DataFrame:
    """One row a document: the base counts, the language that fits best, both distances and the verdict `kept`.

    Null and empty texts have no words and fail the base rules.  Ids may be null or repeat: rows are judged one by one
    and in place, so there is no shuffle.  Ties between languages go to the first in `references`; lang_fit is null where
    none is judged.  An empty table gives an empty result; other columns of docs are not read.
    """
    pairs = id_and_text(docs, id_col, text_col)
    return settled(judged(pairs.select(F.struct("doc_id").alias("row"), "text"), rules, references).select("row.doc_id", *JUDGED))


def keep(docs: DataFrame, rules: Rules = Rules(), text_col: str = "text", references: dict[str, Reference] = REFERENCES) -> DataFrame:
    """The rows of docs, all columns, whose text is kept."""
    plain, names = numbered(docs)
    rows = plain.select(F.struct(*names).alias("row"), F.col(names[place_of(docs, text_col)]).cast("string").alias("text"))
    return where_once(judged(rows, rules, references).select("row", "kept"), F.col("kept")).select("row.*").toDF(*docs.columns)


JUDGED = ["n_words", "word_chars", "n_symbols", "n_dup_lines", "n_repeat_words", "base_failed", "kept", "lang_fit", "class_distance", "word_distance"]


def judged(rows: DataFrame, rules: Rules, references: dict[str, Reference] = REFERENCES) -> DataFrame:
    """(row, text) rows as (row, *JUDGED)."""
    text = F.col("text")
    langs = list(references)
    words = F.filter(F.split(text, WORD_SPLIT), lambda w: w != "")
    lines = F.filter(F.split(text, "\n"), lambda x: x.rlike(r"[^\x20\x09-\x0D]"))
    base = rows.withColumn("text", F.coalesce("text", F.lit(""))).withColumn("words", words)
    every = sorted({w for x in references.values() for w in x.words})
    hits = F.filter(plain_words(F.col("words")), lambda w: w.isin(every))
    only = lambda marks: marked(text, marks)
    classes = [*map(only, CLASS_PATTERNS), F.octet_length(text) - F.length(text)]
    counted = base.select(
        "row",
        F.size("words").cast("long").alias("n_words"),
        F.aggregate("words", F.lit(0), lambda n, w: n + F.length(w)).cast("long").alias("word_chars"),
        only("#*$%&|<>").cast("long").alias("n_symbols"),
        let(lines, lambda x: F.size(x) - F.size(F.array_distinct(x))).cast("long").alias("n_dup_lines"),
        repeated_words(F.col("words")).cast("long").alias("n_repeat_words"),
        F.length(text).alias("n_chars"),
        F.array(*[c.cast("double") for c in classes]).alias("class_counts"),
        hits.alias("hits"),
    )
    failed = (F.col("n_words") < rules.min_words) | (100 * F.col("n_repeat_words") > rules.max_repeat_percent * F.col("n_words"))
    shares = counted.withColumn("base_failed", failed).withColumn("by_lang", F.array(*[count_in("hits", list(references[x].words)) for x in langs]))
    best = shares.withColumn("fit", F.array_position("by_lang", F.array_max("by_lang")).cast("int"))
    of = lambda part: F.element_at(F.array(*[F.array(*map(F.lit, getattr(references[x], part))) for x in langs]), F.col("fit"))
    bins = best.withColumn("bins", F.transform(of("words"), lambda r: F.size(F.filter("hits", lambda h: h == r)).cast("double")))
    bins = bins.withColumn("bins", F.concat("bins", F.array(F.col("n_words") - F.aggregate("bins", F.lit(0.0), lambda a, x: a + x))))
    bins = bins.withColumn("class_counts", F.concat("class_counts", F.array((F.col("n_chars") - F.col("word_chars")).cast("double"))))
    bins = bins.withColumn("class_counts", F.concat("class_counts", F.array(F.greatest(F.col("n_chars") - F.aggregate("class_counts", F.lit(0.0), lambda a, x: a + x), F.lit(0.0)))))
    measured = bins.select("*", js_distance(F.col("class_counts"), of("class_shares")).alias("class_distance"), js_distance(F.col("bins"), of("word_shares")).alias("word_distance"))
    foreign = 100 * F.get("class_counts", F.lit(len(CLASS_PATTERNS))) > rules.max_foreign_percent * F.col("n_chars")
    fits = (F.col("n_words") < rules.judged_words) | foreign | ((F.col("class_distance") <= rules.max_class_distance) & (F.col("word_distance") <= rules.max_word_distance))
    named = F.when(~foreign, F.element_at(F.array(*map(F.lit, langs)), F.col("fit"))).alias("lang_fit")
    return measured.select("row", *JUDGED[:6], (~F.col("base_failed") & fits).alias("kept"), named, *JUDGED[-2:])


def op4_quality_rules(spark: SparkSession, sf_dir: str) -> DataFrame:
    """Base counts and verdict of every whole document."""
    return quality(load(spark, sf_dir, "documents")).select("doc_id", "n_words", "word_chars", "n_symbols", "n_dup_lines", "n_repeat_words", "base_failed", "kept")


def _quality_sql(rules: Rules = Rules()) -> str:
    """The same counts and verdict by unnested windows and plain arithmetic."""
    langs = list(COMMON_WORDS)
    quoted = lambda s: "'" + s.replace("'", "''") + "'"
    only = lambda marks: f"length(regexp_replace(text, {quoted('[^' + marks + ']+')}, '', 'g'))"
    listed = lambda xs: "[" + ", ".join(quoted(x) if isinstance(x, str) else repr(float(x)) for x in xs) + "]"
    pick = lambda table: "CASE fit " + " ".join(f"WHEN {k + 1} THEN {listed(table[x])}" for k, x in enumerate(langs)) + " END"
    distance = lambda c, r: f"CASE WHEN list_sum({c}) > 0 THEN sqrt(greatest(list_sum(list_transform(range(1, len({c}) + 1), lambda i: (CASE WHEN {c}[i] > 0 THEN {c}[i] / list_sum({c}) * log2({c}[i] / list_sum({c}) / (({c}[i] / list_sum({c}) + {r}[i]) / 2)) ELSE 0.0 END) + {r}[i] * log2({r}[i] / (({c}[i] / list_sum({c}) + {r}[i]) / 2)))) / 2, 0.0)) ELSE 1.0 END"
    return f"""
WITH t AS (SELECT doc_id, coalesce(text, '') AS text FROM documents),
w AS (SELECT *, list_filter(string_split_regex(text, '[\\x20\\x09-\\x0D]+'), lambda x: x <> '') AS words, list_filter(string_split(text, chr(10)), lambda x: regexp_matches(x, '[^\\x20\\x09-\\x0D]')) AS lines FROM t),
g AS (SELECT doc_id, i, words[i] || ' ' || words[i + 1] || ' ' || words[i + 2] AS g FROM w, unnest(range(1, len(words) - 1)) u(i)),
r AS (SELECT doc_id, i FROM (SELECT doc_id, i, count(*) OVER (PARTITION BY doc_id, g) AS n FROM g) WHERE n > 1),
c AS (SELECT doc_id, count(DISTINCT i + k) AS n_repeat_words FROM r, range(3) s(k) GROUP BY 1),
b AS (SELECT w.doc_id, len(words)::BIGINT AS n_words, coalesce(list_sum(list_transform(words, lambda x: length(x))), 0)::BIGINT AS word_chars, {only('#*$%&|<>')}::BIGINT AS n_symbols,
  (len(lines) - len(list_distinct(lines)))::BIGINT AS n_dup_lines, coalesce(n_repeat_words, 0)::BIGINT AS n_repeat_words, length(text) AS n_chars,
  [{', '.join(only(p) for p in CLASS_PATTERNS)}, strlen(text) - length(text)] AS marks0,
  list_transform(words, lambda x: lower(regexp_replace(x, '[.,;:!?]+$', ''))) AS plain FROM w LEFT JOIN c USING (doc_id)),
f AS (SELECT *, [{', '.join(f"len(list_filter(plain, lambda x: list_contains({listed(COMMON_WORDS[x])}, x)))" for x in langs)}] AS by_lang, list_concat(marks0, [n_chars - word_chars]) AS marks1 FROM b),
p AS (SELECT *, list_position(by_lang, list_max(by_lang)) AS fit, list_transform(list_concat(marks1, [greatest(n_chars - list_sum(marks1), 0)]), lambda x: x::DOUBLE) AS classes FROM f),
q AS (SELECT *, {pick(COMMON_WORDS)} AS common, {pick(CLASS_SHARES)} AS cref, {pick({x: word_reference(x) for x in langs})} AS wref FROM p),
v AS (SELECT *, list_transform(common, lambda r: len(list_filter(plain, lambda x: x = r))::DOUBLE) AS bins0 FROM q),
d AS (SELECT *, list_concat(bins0, [n_words - list_sum(bins0)]) AS bins, (n_words < {rules.min_words} OR 100 * n_repeat_words > {rules.max_repeat_percent} * n_words) AS base_failed FROM v)
SELECT doc_id, n_words, word_chars, n_symbols, n_dup_lines, n_repeat_words, base_failed,
  NOT base_failed AND (n_words < {rules.judged_words} OR 100 * classes[{len(CLASS_PATTERNS) + 1}] > {rules.max_foreign_percent} * n_chars OR ({distance('classes', 'cref')} <= {rules.max_class_distance} AND {distance('bins', 'wref')} <= {rules.max_word_distance})) AS kept FROM d
"""


OP4_SQL = _quality_sql()
