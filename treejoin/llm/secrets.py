"""Secret scans in DataFrame functions only: base patterns, and sliding-window entropy of candidate strings.

A candidate is a long run of key characters with a digit.  A window of fixed length slides over it; the counts of its
characters, packed into a few longs, change by one in and one out, and with them the sum that gives the Shannon entropy.
Where windows reach the bound of the candidate's character class, their extent is a span, unless the candidate is on the
allow list.  Places come from running sums, and overlaps from running maxima, both worked out block by block, so that a
text with many matches doesn't cost the square of their number.
"""

from __future__ import annotations

from collections.abc import Callable
from dataclasses import dataclass

from pyspark.sql import Column, DataFrame, SparkSession
from pyspark.sql import functions as F

from .common import id_and_text, let, load, settled

BASE_KINDS = ("assign", "access", "hex")
KINDS = (*BASE_KINDS, "entropy_hex", "entropy_mixed")
ASSIGN = r"""(?i)(password|passwd|secret|token|api_?key)["']?\x20*[:=]\x20*["']?([A-Za-z0-9+/_.=-]+)"""
ACCESS = r"AKIA[A-Z0-9]{12,}"
HEX = r"(?<![0-9a-f])[0-9a-f]{32,}"
ALPHABET = "ABCDEFGHIJKLMNOPQRSTUVWXYZabcdefghijklmnopqrstuvwxyz0123456789+/_=-"
CANDIDATE = r"(?<![A-Za-z0-9+/_=-])(?=[A-Za-z+/_=-]*[0-9])[A-Za-z0-9+/_=-]{20,}"
#: Counts in a long, and a place beyond every text.
PACKED, LAST = 12, 1 << 40
#: Candidates that are no secrets: numbers, identifiers in groups of hex digits, ruled lines and slugs of words.
ALLOWED = (r"[0-9=+/_-]+", r"[0-9a-fA-F]{8}(?:-[0-9a-fA-F]{4}){3}-[0-9a-fA-F]{12}", r"[A-Z]?[a-z]+(?:[/_-][A-Z]?[a-z]+|[/_-][0-9]+)*")


@dataclass(frozen=True)
class Bounds:
    """Window length (31 at most: a count has five bits) and the least bits a character of a hot window, by class."""

    window: int = 20
    hex_bits: float = 3.01
    mixed_bits: float = 3.81

    def __post_init__(self) -> None:
        if not 2 <= self.window <= 31:
            raise ValueError("window must be 2 to 31")


def _no_spans() -> Column:
    return F.expr("cast(array() as array<struct<start: bigint, end: bigint, rank: int, hit: string, key: string>>)")


def running(values: Column, of: Callable[[Column, Column], Column], zero: int) -> Column:
    """The values before each place combined by an associative `of`, from an array of longs.

    Appending to an array copies it, so blocks of about the square root of the length are run through by themselves.
    """
    start = F.lit(zero).cast("long")

    def through(block: Column, first: Column) -> Column:
        step = lambda acc, x: F.struct(of(acc["at"], x).alias("at"), F.concat(acc["out"], F.array(acc["at"])).alias("out"))
        return F.aggregate(block, F.struct(first.alias("at"), F.expr("cast(array() as array<bigint>)").alias("out")), step, lambda acc: acc["out"])

    def blocked(v: Column) -> Column:
        width = F.ceil(F.sqrt(F.size(v))).cast("int")
        blocks = F.transform(F.sequence(F.lit(0), F.greatest(F.ceil(F.size(v) / width).cast("int"), F.lit(1)) - 1), lambda i: F.slice(v, i * width + 1, width))
        return let(blocks, lambda bs: F.flatten(F.zip_with(bs, through(F.transform(bs, lambda b: F.aggregate(b, start, lambda a, x: of(a, x))), start), through)))

    return F.when(F.size(values) == 0, F.expr("cast(array() as array<bigint>)")).otherwise(let(values, blocked))


def matches(text: Column, pattern: str, rank: int, group: int = 0) -> Column:
    """Spans (start, end, rank, hit, key) of a pattern's leftmost matches; key is its group.  The gaps that splitting leaves give the places."""
    found = F.regexp_extract_all(text, F.lit(pattern), F.lit(0))
    keys = F.regexp_extract_all(text, F.lit(pattern), F.lit(group))
    rows = F.arrays_zip(F.split(text, pattern, -1).alias("gap"), found.alias("hit"), keys.alias("key"))

    def placed(rows: Column) -> Column:
        moved = F.transform(rows, lambda x: (F.length(x["gap"]) + F.coalesce(F.length(x["hit"]), F.lit(0))).cast("long"))
        spans = F.zip_with(rows, running(moved, lambda a, x: a + x, 0), lambda x, at: F.struct((at + F.length(x["gap"])).alias("start"), (at + F.length(x["gap"]) + F.length(x["hit"])).alias("end"), F.lit(rank).alias("rank"), x["hit"].alias("hit"), x["key"].alias("key")))
        return F.filter(spans, lambda s: s["hit"].isNotNull())

    return F.when(text.rlike(pattern), let(rows, placed)).otherwise(_no_spans())


def apart(spans: Column, others: Column) -> Column:
    """Those of `spans`, which are disjoint, that no one of `others` overlaps.

    All are sorted by start.  A span is touched if the furthest end before it is beyond its start, or if the next start of
    the others is before its end.
    """
    ours = F.transform(spans, lambda s: F.struct(s["start"].alias("start"), F.lit(1).alias("own"), s.alias("span")))
    theirs = F.transform(others, lambda s: F.struct(s["start"].alias("start"), F.lit(0).alias("own"), s.alias("span")))

    def swept(line: Column) -> Column:
        far = running(F.transform(line, lambda x: F.when(x["own"] == 0, x["span"]["end"]).otherwise(-1)), F.greatest, -1)
        back = F.transform(F.reverse(line), lambda x: F.when(x["own"] == 0, -x["start"]).otherwise(-LAST))
        near = F.reverse(running(back, F.greatest, -LAST))
        judged = F.arrays_zip(line.alias("x"), far.alias("far"), near.alias("near"))
        free = F.filter(judged, lambda j: (j["x"]["own"] == 1) & (j["far"] <= j["x"]["start"]) & (-j["near"] >= j["x"]["span"]["end"]))
        return F.transform(free, lambda j: j["x"]["span"])

    return F.when((F.size(spans) == 0) | (F.size(others) == 0), spans).otherwise(let(F.sort_array(F.concat(ours, theirs)), swept))


def hot_extent(hit: Column, bits: Column, window: int) -> Column:
    """(first, last): places in hit, from 0, where windows of at least `bits` bits begin and end; null if there is none."""
    log = lambda k: F.when(k > 1, k * F.log2(k.cast("double"))).otherwise(F.lit(0.0))
    codes = F.transform(F.filter(F.split(hit, ""), lambda c: c != ""), lambda c: F.instr(F.lit(ALPHABET), c) - 1)
    packs = range(-(-len(ALPHABET) // PACKED))
    one = F.lit(1).cast("long")

    def slide(codes: Column) -> Column:
        gone = F.slice(F.concat(F.array_repeat(F.lit(-1), window), codes), 1, F.size(codes))
        place = lambda c: F.struct(F.floor(c / PACKED).cast("int").alias("pack"), (F.pmod(c, F.lit(PACKED)) * 5).cast("int").alias("shift"))
        moves = F.zip_with(codes, gone, lambda a, b: F.struct(place(a).alias("come"), place(b).alias("go"), (a == b).alias("same")))

        def step(s: Column, m: Column) -> Column:
            def count(at: Column) -> Column:
                held = F.lit(0).cast("long")
                for k in packs:
                    held = F.when(at["pack"] == k, s[f"p{k}"]).otherwise(held)
                return F.call_function("shiftright", held, at["shift"]).bitwiseAND(F.lit(31))

            def counted(n: Column) -> Column:
                return F.when(m["same"], s["held"]).otherwise(s["held"] + log(n["k"] + 1) - log(n["k"]) + F.when(m["go"]["pack"] >= 0, log(n["g"] - 1) - log(n["g"])).otherwise(0.0))

            held = let(F.struct(count(m["come"]).alias("k"), count(m["go"]).alias("g")), counted)
            bit = lambda at, k: F.when(at["pack"] == k, F.call_function("shiftleft", one, at["shift"])).otherwise(F.lit(0).cast("long"))
            n = s["n"] + 1
            hot = lambda h: (n >= window) & (F.log2(F.lit(float(window))) - h / window >= bits)
            return let(held, lambda h: F.struct(*[(s[f"p{k}"] + bit(m["come"], k) - bit(m["go"], k)).alias(f"p{k}") for k in packs], h.alias("held"), n.alias("n"), F.when(hot(h), F.coalesce(s["first"], n - window)).otherwise(s["first"]).alias("first"), F.when(hot(h), n).otherwise(s["last"]).alias("last")))

        none = F.lit(None).cast("int")
        start = F.struct(*[F.lit(0).cast("long").alias(f"p{k}") for k in packs], F.lit(0.0).alias("held"), F.lit(0).alias("n"), none.alias("first"), none.alias("last"))
        return F.aggregate(moves, start, step, lambda s: F.when(s["first"].isNotNull(), F.struct(s["first"].alias("first"), s["last"].alias("last"))))

    return let(codes, slide)


def find_secrets(docs: DataFrame, bounds: Bounds = Bounds(), allowed: tuple[str, ...] = ALLOWED, id_col: str = "doc_id", text_col: str = "text") -> DataFrame:
    """doc_id, base and spans: arrays of (kind, start, end, hit) by start, then kind as listed; `spans` has both sorts.

    Places are code points, ends exclusive.  Null texts are empty.  Ids may be null or repeat; rows stay in place.  An
    empty table gives an empty result; other columns are not read.  An entropy span that touches a base span is
    dropped: the base has it already.
    """
    rows = id_and_text(docs, id_col, text_col).withColumn("text", F.coalesce("text", F.lit("")))
    text = F.col("text")
    assign = F.filter(F.when(text.rlike("(?i)passw|secret|token|api_?key"), matches(text, ASSIGN, 0, 2)).otherwise(_no_spans()), lambda s: F.length(s["key"]) >= 8)
    access = F.when(text.contains("AKIA"), matches(text, ACCESS, 1)).otherwise(_no_spans())
    found = rows.select("doc_id", F.sort_array(F.concat(assign, access, matches(text, HEX, 2))).alias("base"), matches(text, CANDIDATE, 3).alias("candidates"))
    free = apart(F.filter("candidates", lambda c: ~c["hit"].rlike("^(?:" + "|".join(allowed) + ")$")), F.col("base"))

    def judged(c: Column) -> Column:
        is_hex = c["hit"].rlike("^(?:[0-9a-f]+|[0-9A-F]+)$")
        hot = hot_extent(c["hit"], F.when(is_hex, bounds.hex_bits).otherwise(bounds.mixed_bits), bounds.window)
        return let(hot, lambda h: F.when(h.isNotNull(), F.struct((c["start"] + h["first"]).cast("long").alias("start"), (c["start"] + h["last"]).cast("long").alias("end"), F.when(is_hex, 3).otherwise(4).alias("rank"), F.substring(c["hit"], h["first"] + 1, h["last"] - h["first"]).alias("hit"), F.lit(None).cast("string").alias("key"))))

    more = found.select("doc_id", "base", F.filter(F.transform(free, judged), lambda s: s.isNotNull()).alias("more"))
    kinds = F.array(*map(F.lit, KINDS))
    shown = lambda spans: F.transform(spans, lambda s: F.struct(F.element_at(kinds, s["rank"] + 1).alias("kind"), s["start"], s["end"], s["hit"]))
    return settled(more.select("doc_id", shown(F.col("base")).alias("base"), shown(F.sort_array(F.concat("base", "more"))).alias("spans")))


def op9_secrets(spark: SparkSession, sf_dir: str) -> DataFrame:
    """Counts and spans of secrets in every whole document."""
    found = find_secrets(load(spark, sf_dir, "documents"))
    listed = lambda c: F.concat_ws(",", F.transform(c, lambda s: F.concat_ws(":", s["kind"], s["start"].cast("string"), s["end"].cast("string"))))
    of_kind = lambda kind: F.size(F.filter("base", lambda s: s["kind"] == kind)).cast("long").alias(f"n_{kind}")
    return found.select("doc_id", *map(of_kind, BASE_KINDS), F.sha2(listed("base").cast("binary"), 256).alias("base_sha256"), listed("spans").alias("spans"))


def _secrets_sql(bounds: Bounds = Bounds(), allowed: tuple[str, ...] = ALLOWED) -> str:
    """The same spans by splitting at matches and by the entropy of every window on its own."""
    quoted = lambda s: "'" + s.replace("'", "''") + "'"
    # Here (?i) would fold letters beyond A-Z too.
    words = "|".join("".join(f"[{c.upper()}{c}]" for c in w) for w in ("password", "passwd", "secret", "token")) + "|[Aa][Pp][Ii]_?[Kk][Ee][Yy]"
    assign = ASSIGN.removeprefix("(?i)").replace("password|passwd|secret|token|api_?key", words)

    def spans(pattern: str, rank: int, group: int) -> str:
        p = quoted(pattern)
        return f"SELECT doc_id, {rank} AS rank, m[i] AS hit, g[i] AS key, (list_sum(list_transform(p[1:i], lambda x: length(x))) + coalesce(list_sum(list_transform(m[1:i - 1], lambda x: length(x))), 0))::BIGINT AS s FROM (SELECT doc_id, regexp_extract_all(text, {p}) AS m, regexp_extract_all(text, {p}, {group}) AS g, string_split_regex(text, {p}) AS p FROM t), unnest(range(1, len(m) + 1)) u(i)"

    return f"""
WITH t AS (SELECT doc_id, coalesce(text, '') AS text FROM documents),
m AS ({spans(assign, 0, 2)} UNION ALL {spans('AKIA[A-Z0-9]+', 1, 0)} UNION ALL {spans('[0-9a-f]+', 2, 0)} UNION ALL {spans('[A-Za-z0-9+/_=-]+', 3, 0)}),
b AS (SELECT doc_id, s, s + length(hit) AS e, rank FROM m WHERE rank = 0 AND length(key) >= 8 OR rank = 1 AND length(hit) >= 16 OR rank = 2 AND length(hit) >= 32),
c AS (SELECT *, regexp_full_match(hit, '[0-9a-f]+|[0-9A-F]+') AS is_hex FROM m WHERE rank = 3 AND length(hit) >= 20 AND regexp_matches(hit, '[0-9]') AND NOT regexp_full_match(hit, {quoted('|'.join(allowed))})),
f AS (SELECT * FROM c WHERE NOT EXISTS (SELECT 1 FROM b WHERE b.doc_id = c.doc_id AND b.s < c.s + length(c.hit) AND c.s < b.e)),
h AS (SELECT doc_id, s, is_hex, i FROM (SELECT *, string_split(hit, '') AS chars FROM f), unnest(range(0, length(hit) - {bounds.window} + 1)) u(i) WHERE list_aggregate(chars[i + 1:i + {bounds.window}], 'entropy') >= CASE WHEN is_hex THEN {bounds.hex_bits} ELSE {bounds.mixed_bits} END),
x AS (SELECT doc_id, s + min(i) AS s, s + max(i) + {bounds.window} AS e, CASE WHEN is_hex THEN 3 ELSE 4 END AS rank FROM h GROUP BY doc_id, s, is_hex),
k AS (SELECT *, [{', '.join(map(quoted, KINDS))}][rank + 1] || ':' || s || ':' || e AS shown FROM (SELECT doc_id, s, e, rank FROM b UNION ALL SELECT doc_id, s, e, rank FROM x)),
r AS (SELECT doc_id, count(*) FILTER (rank = 0) AS n_assign, count(*) FILTER (rank = 1) AS n_access, count(*) FILTER (rank = 2) AS n_hex, string_agg(shown, ',' ORDER BY s, rank) FILTER (rank < 3) AS base, string_agg(shown, ',' ORDER BY s, rank, e) AS spans FROM k GROUP BY 1)
SELECT t.doc_id, coalesce(n_assign, 0)::BIGINT AS n_assign, coalesce(n_access, 0)::BIGINT AS n_access, coalesce(n_hex, 0)::BIGINT AS n_hex, sha256(coalesce(base, '')) AS base_sha256, coalesce(spans, '') AS spans FROM t LEFT JOIN r USING (doc_id)
"""


OP9_SQL = _secrets_sql()
