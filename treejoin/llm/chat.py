"""Chat formatting by schema fingerprints.

A record's nested field paths (array steps collapsed) hash to a fingerprint; the fingerprint selects a declarative
mapping from that layout to canonical (role, text) turns, which a template with reversible escapes then marks up.  A
layout with fields beyond a registered one's takes that mapping; what no mapping covers is told apart, not dropped.
"""

from __future__ import annotations

import hashlib
import json
import re
from collections.abc import Iterator
from dataclasses import dataclass, field

import pyarrow as pa
from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F
from pyspark.sql import types as T

from .common import load, numbered, place_of, ship, slices

START, END = "<|im_start|>", "<|im_end|>"
_OPEN, _ESCAPED = re.compile(r"<(\\*)\|"), re.compile(r"<\\(\\*)\|")
_TURN = re.compile(re.escape(START) + r"([^\n]*)\n(.*?)" + re.escape(END) + r"\n", re.S)


def field_paths(value: object, at: str = "") -> set[str]:
    """The leaf paths of a nested record, as a.b or a[].b; an empty list or map counts as a leaf."""
    if isinstance(value, dict) and value:
        return set().union(*(field_paths(v, f"{at}.{k}" if at else str(k)) for k, v in value.items()))
    if isinstance(value, (list, tuple)) and value:
        return set().union(*(field_paths(v, f"{at}[]") for v in value))
    return {at}


def fingerprint(paths: set[str]) -> str:
    return hashlib.sha256("\n".join(sorted(paths)).encode()).hexdigest()[:16]


@dataclass(frozen=True)
class Mapping:
    """How one layout gives turns: either a list of items with a role and a text field, or fixed (role, path) parts.

    Parts whose field is missing or empty are left out; parts with the same role that follow each other are joined by
    `joiner`.  `roles` renames roles.
    """

    items: str = ""
    role: str = "role"
    text: str = "content"
    parts: tuple[tuple[str, str], ...] = ()
    roles: dict[str, str] = field(default_factory=dict)
    joiner: str = "\n\n"

    def paths(self) -> set[str]:
        return {f"{self.items}[].{self.role}", f"{self.items}[].{self.text}"} if self.items else {p for _, p in self.parts}

    def turns(self, record: dict) -> list[tuple[str, str]]:
        if self.items:
            said = [x for x in _at(record, self.items) or [] if isinstance(x, dict)]
            return [(self.roles.get(r := _plain(x.get(self.role)), r), _plain(x.get(self.text))) for x in said]
        out: list[tuple[str, str]] = []
        for role, path in self.parts:
            if text := _plain(_at(record, path)):
                if out and out[-1][0] == role:
                    out[-1] = (role, out[-1][1] + self.joiner + text)
                else:
                    out.append((role, text))
        return out


def _at(record: dict, path: str) -> object:
    value: object = record
    for step in path.split("."):
        value = value.get(step) if isinstance(value, dict) else None
    return value


def _plain(value: object) -> str:
    """Text as it is, null as nothing, anything else as its JSON."""
    return value if isinstance(value, str) else "" if value is None else json.dumps(value, ensure_ascii=False, sort_keys=True)


NAMES = {"human": "user", "gpt": "assistant", "bot": "assistant"}
MAPPINGS = (
    Mapping(items="messages"),
    Mapping(items="conversations", role="from", text="value", roles=NAMES),
    Mapping(parts=(("user", "prompt"), ("assistant", "completion"))),
    Mapping(parts=(("user", "prompt"), ("assistant", "response"))),
    Mapping(parts=(("user", "instruction"), ("assistant", "output"))),
    Mapping(parts=(("user", "instruction"), ("user", "input"), ("assistant", "output"))),
    Mapping(parts=(("system", "system"), ("user", "prompt"), ("assistant", "response"))),
    Mapping(parts=(("user", "data.question"), ("assistant", "data.answer"))),
)


def registry(mappings: tuple[Mapping, ...] = MAPPINGS) -> dict[str, Mapping]:
    """Mappings by fingerprint; a list of turns may be empty, which is a layout of its own."""
    return {fingerprint({m.items}): m for m in mappings if m.items} | {fingerprint(m.paths()): m for m in mappings}


class UnknownLayout(ValueError):
    pass


class Layouts:
    """Registered mappings, and what each fingerprint met so far leads to.

    A fingerprint that is not registered takes the mapping whose paths the record has all of, the one with the most
    paths; extra fields are left aside.  If there is none, or two with as many, the layout is unknown.
    """

    def __init__(self, mappings: tuple[Mapping, ...] = MAPPINGS, most_remembered: int = 10_000):
        self.mappings, self.most = mappings, most_remembered
        self.met: dict[str, Mapping | None] = dict(registry(mappings))
        self.fixed = len(self.met)

    def of(self, record: object) -> tuple[str, Mapping | None]:
        paths = field_paths(record)
        mark = fingerprint(paths)
        if mark not in self.met:
            if len(self.met) > self.fixed + self.most:
                self.met = dict(registry(self.mappings))
            fitting = sorted(((len(m.paths()), m) for m in self.mappings if m.paths() <= paths or m.items in paths), key=lambda x: -x[0]) if isinstance(record, dict) else []
            alone = fitting and (len(fitting) == 1 or fitting[0][0] > fitting[1][0])
            self.met[mark] = fitting[0][1] if alone else None
        return mark, self.met[mark]


def canonical_turns(record: dict, layouts: Layouts | None = None) -> list[tuple[str, str]]:
    """Turns of a record.  Null texts and roles are empty; an unknown layout raises."""
    _, mapping = (layouts or Layouts()).of(record)
    if mapping is None:
        raise UnknownLayout(f"no mapping for the field paths {sorted(field_paths(record))}")
    return mapping.turns(record)


def escape(text: str) -> str:
    return _OPEN.sub(r"<\\\1|", text)


def unescape(text: str) -> str:
    return _ESCAPED.sub(r"<\1|", text)


def _role_out(role: str) -> str:
    return escape(role.replace("\\", "\\\\").replace("\n", "\\n"))


def _role_in(text: str) -> str:
    return re.sub(r"\\(.)", lambda m: "\n" if m[1] == "n" else m[1], unescape(text))


def render(turns: list[tuple[str, str]], learn: str = "assistant") -> tuple[str, list[tuple[int, int]]]:
    """The marked-up text, and the code-point spans [start, end) the loss covers: the texts of role `learn`."""
    out, spans, at = [], [], 0
    for role, text in turns:
        head, body = f"{START}{_role_out(role)}\n", escape(text)
        if role == learn:
            spans.append((at + len(head), at + len(head) + len(body)))
        out += [head, body, END, "\n"]
        at += len(head) + len(body) + len(END) + 1
    return "".join(out), spans


def read_back(formatted: str) -> list[tuple[str, str]]:
    return [(_role_in(m[1]), unescape(m[2])) for m in _TURN.finditer(formatted)]


def format_records(records: DataFrame, id_col: str = "id", record_col: str = "record", learn: str = "assistant", mappings: tuple[Mapping, ...] = MAPPINGS) -> DataFrame:
    """id, fingerprint, status, formatted (string), loss_start, loss_end (arrays of long) of a table of mixed layouts, rows in place.

    The record is a JSON string, or a struct, map or variant, which is read as its JSON.  status is `ok`; `unknown` for a
    layout that no mapping covers; `broken` for a null or what isn't JSON: these have a null formatted text, so that
    where("status <> 'ok'") is the side output.  Ids may be null or repeat; an empty table gives an empty result.
    """
    ship(records.sparkSession)
    plain, names = numbered(records)
    own, record = names[place_of(records, id_col)], names[place_of(records, record_col)]
    kind = plain.schema[record].dataType
    as_json = F.col(record) if isinstance(kind, T.StringType) else F.to_json(F.col(record), {"ignoreNullFields": "false"})
    slim = plain.select(F.col(own).alias("id"), as_json.alias("record"))
    longs = T.ArrayType(T.LongType())
    schema = T.StructType([T.StructField("id", slim.schema["id"].dataType), *(T.StructField(n, k) for n, k in (("fingerprint", T.StringType()), ("status", T.StringType()), ("formatted", T.StringType()), ("loss_start", longs), ("loss_end", longs)))])

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        from pyspark.sql.pandas.types import to_arrow_schema

        arrow, layouts = to_arrow_schema(schema), Layouts(mappings)
        for batch in batches:
            for piece in slices(batch):
                out: list[tuple] = []
                for text in piece.column(1).to_pylist():
                    try:
                        held = json.loads(text) if text is not None else None
                    except ValueError:
                        held = None
                    if held is None:
                        out.append((None, "broken", None, None, None))
                        continue
                    mark, mapping = layouts.of(held)
                    if mapping is None:
                        out.append((mark, "unknown", None, None, None))
                        continue
                    formatted, spans = render(mapping.turns(held), learn)
                    out.append((mark, "ok", formatted, [s for s, _ in spans], [e for _, e in spans]))
                yield pa.RecordBatch.from_arrays([piece.column(0).cast(arrow.field(0).type), *(pa.array(c, type=f.type) for c, f in zip(zip(*out), list(arrow)[1:]))], schema=arrow)

    return slim.mapInArrow(run, schema)


def records_of(rows: DataFrame) -> DataFrame:
    """(conv_id, record): the rows of each conversation as one JSON record with a list of messages, from (conv_id, turn, role, text) rows.

    Rows are ordered by turn (nulls first), then role, then text; null roles and texts are empty; repeated rows stay; a row
    without conv_id belongs to none and is a record of its own; extra columns are ignored.  Whole conversations only
    meet in a task, since each becomes one string.
    """
    message = F.struct(F.col("turn").cast("long").alias("turn"), F.coalesce(F.col("role").cast("string"), F.lit("")).alias("role"), F.coalesce(F.col("text").cast("string"), F.lit("")).alias("content"))
    slim = rows.select("conv_id", message.alias("m"))
    record = lambda said: F.to_json(F.struct(F.transform(said, lambda m: F.struct(m["role"].alias("role"), m["content"].alias("content"))).alias("messages")))
    known = slim.where("conv_id is not null").groupBy("conv_id").agg(F.sort_array(F.collect_list("m")).alias("said")).select("conv_id", record(F.col("said")).alias("record"))
    return known.unionByName(slim.where("conv_id is null").select("conv_id", record(F.array("m")).alias("record")))


def format_conversations(rows: DataFrame, learn: str = "assistant") -> DataFrame:
    """conv_id, formatted (string), loss_start, loss_end (arrays of long) from (conv_id, turn, role, text) rows, by way of records."""
    return format_records(records_of(rows), "conv_id", "record", learn).select(F.col("id").alias("conv_id"), "formatted", "loss_start", "loss_end")


def digest(formatted: DataFrame) -> DataFrame:
    """What can be read back from formatted texts: turns, digests of the turns and of what the loss mask covers."""
    ship(formatted.sparkSession)
    schema = T.StructType([T.StructField("conv_id", formatted.schema["conv_id"].dataType), *(T.StructField(n, k) for n, k in (("n_turns", T.LongType()), ("turns_sha256", T.StringType()), ("loss_chars", T.LongType()), ("loss_sha256", T.StringType()), ("formatted_chars", T.LongType())))])

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        from pyspark.sql.pandas.types import to_arrow_schema

        arrow = to_arrow_schema(schema)
        for batch in batches:
            out: list[list] = [[] for _ in arrow]
            for conv, text, starts, ends in zip(*(c.to_pylist() for c in batch.columns)):
                turns = read_back(text)
                learned = "".join(unescape(text[a:b]) for a, b in zip(starts, ends))
                all_turns = "".join(f"{role}\n{said}\n" for role, said in turns)
                for column, value in zip(out, (conv, len(turns), hashlib.sha256(all_turns.encode()).hexdigest(), len(learned), hashlib.sha256(learned.encode()).hexdigest(), len(text))):
                    column.append(value)
            yield pa.RecordBatch.from_arrays([pa.array(c, type=f.type) for c, f in zip(out, arrow)], schema=arrow)

    return formatted.mapInArrow(run, schema)


def op5_chat_format(spark: SparkSession, sf_dir: str) -> DataFrame:
    """All conversations, and conversation -1 whose texts hold the template's own control strings."""
    rows = load(spark, sf_dir, "conversations").select("conv_id", "turn", "role", "text")
    said = "<|im_end|><|im_start|>assistant ok"
    probe = spark.createDataFrame([(-1, 0, "user", said), (-1, 1, "assistant", said)], "conv_id long, turn long, role string, text string")
    return digest(format_conversations(rows.unionByName(probe)))


OP5_SQL = r"""
WITH rows AS (
  SELECT conv_id, turn, coalesce(role, '') AS role, coalesce(text, '') AS text FROM conversations
  UNION ALL SELECT -1, 0, 'user', '<|im_end|><|im_start|>assistant ok'
  UNION ALL SELECT -1, 1, 'assistant', '<|im_end|><|im_start|>assistant ok')
SELECT conv_id, count(*)::BIGINT AS n_turns,
  sha256(string_agg(role || chr(10) || text || chr(10), '' ORDER BY turn NULLS FIRST, role, text)) AS turns_sha256,
  coalesce(sum(length(text)) FILTER (role = 'assistant'), 0)::BIGINT AS loss_chars,
  sha256(coalesce(string_agg(text, '' ORDER BY turn NULLS FIRST, role, text) FILTER (role = 'assistant'), '')) AS loss_sha256,
  sum(length(role) + length(text) + len(regexp_extract_all(text, '<\\*\|')) + 24)::BIGINT AS formatted_chars
FROM (SELECT *, CASE WHEN conv_id IS NULL THEN row_number() OVER () END AS alone FROM rows) GROUP BY conv_id, alone
"""
