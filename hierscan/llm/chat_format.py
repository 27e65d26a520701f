"""Chat formatting by schema fingerprints.

A record's fingerprint is the hash of its sorted nested field paths (list items share the path `[]`). It selects a
declarative mapping, which names where the turns of that layout stand: in one field per role, in a list of messages, or
one record for each turn. A table's fingerprint is that of its schema, so it chooses the mapping of typed tables alike;
records of JSON text are looked up one by one. Every layout comes out as canonical turns (role, text) and is rendered by one template:

    <s>[ROLE] text [/ROLE]</s>

Role and text are escaped so that no control string is left inside them: a backslash becomes two, and a bracket or angle
that opens a control string is preceded by one. That is reversible, so the reader gets back the exact turns. The loss
mask is a list of character ranges of the output, those of assistant texts.
"""

from __future__ import annotations

import hashlib
import json
import re
from collections.abc import Iterable, Iterator
from dataclasses import dataclass

import pyarrow as pa
from pyspark.sql import DataFrame
from pyspark.sql import functions as F
from pyspark.sql import types as T

from hierscan.llm.common import table

#: Fixed values of the template.
BEGIN, END = "<s>", "</s>"
#: A character that could open or close a control string, or the escape itself.
SPECIAL = re.compile(r"[\\<\[\]]")
TURN = re.compile(r"<s>\[((?:[^\\<\[\]]|\\.)*)\] ((?:[^\\<\[\]]|\\.)*) \[/\1\]</s>", re.S)
LEARNED_ROLE = "assistant"
#: Turns that are formatted at once.
ROWS = 256


def escape(text: str) -> str:
    return SPECIAL.sub(lambda m: "\\" + m[0], text)


def unescape(text: str) -> str:
    return re.sub(r"\\(.)", r"\1", text, flags=re.S)


def render(turns: Iterable[tuple[str, str]]) -> tuple[str, list[tuple[int, int]]]:
    """The formatted text and the ranges under the loss mask."""
    parts, mask, at = [], [], 0
    for role, text in turns:
        name, body = escape(role), escape(text)
        head = f"{BEGIN}[{name}] "
        parts += (head, body, f" [/{name}]{END}")
        if role == LEARNED_ROLE:
            mask.append((at + len(head), at + len(head) + len(body)))
        at += len(head) + len(body) + len(parts[-1])
    return "".join(parts), mask


def parse(formatted: str) -> list[tuple[str, str]]:
    """The turns of a formatted text; anything between turns is an error."""
    turns, at = [], 0
    while at < len(formatted):
        m = TURN.match(formatted, at)
        if not m:
            raise ValueError(f"no turn at character {at}")
        turns.append((unescape(m[1]), unescape(m[2])))
        at = m.end()
    return turns


def field_paths(value: object, at: str = "") -> set[str]:
    """Nested field paths of a JSON-like value."""
    if isinstance(value, dict):
        return set().union(*(field_paths(v, f"{at}.{k}" if at else str(k)) for k, v in value.items())) if value else {at}
    if isinstance(value, list):
        return set().union(*(field_paths(v, at + "[]") for v in value)) if value else {at + "[]"}
    return {at}


def fingerprint(paths: Iterable[str]) -> str:
    return hashlib.sha256("\n".join(sorted(set(paths))).encode()).hexdigest()[:16]


@dataclass(frozen=True)
class Mapping:
    """fields: (role, path) in the order of the turns, an absent or empty one gives no turn; or messages: the list's path with the keys of role and text; or the keys of a record that is one turn.

    In tables, key names the column that tells conversations apart and place the one that orders turns.
    """

    paths: tuple[str, ...]
    fields: tuple[tuple[str, str], ...] = ()
    messages: tuple[str, str, str] | None = None
    turn: tuple[str, str] | None = None
    key: str | None = None
    place: str | None = None

    def turns(self, record: dict) -> list[tuple[str, str]]:
        def clean(role: object, text: object) -> tuple[str, str]:
            role = "" if role is None else str(role)
            return ROLES.get(role.lower(), role), "" if text is None else str(text)

        if self.turn:  # a role in a table of turns is taken as it is
            return [tuple("" if record.get(k) is None else str(record[k]) for k in self.turn)]
        if self.messages:
            where, role, text = self.messages
            return [clean(x.get(role), x.get(text)) for x in record.get(where) or [] if isinstance(x, dict)]
        return [(role, str(record[path])) for role, path in self.fields if record.get(path) not in (None, "")]


#: Other layouts' names of the canonical roles.
ROLES = {"human": "user", "prompter": "user", "user": "user", "gpt": "assistant", "bot": "assistant", "model": "assistant", "assistant": "assistant", "system": "system"}
#: The layouts that are known from the start.
LAYOUTS = (
    Mapping(("conv_id", "turn", "role", "text"), turn=("role", "text"), key="conv_id", place="turn"),
    Mapping(("conversation_id", "index", "from", "value"), turn=("from", "value"), key="conversation_id", place="index"),
    Mapping(("thread_id", "position", "role", "content"), turn=("role", "content"), key="thread_id", place="position"),
    Mapping(("id", "messages[].role", "messages[].content"), messages=("messages", "role", "content"), key="id"),
    Mapping(("id", "conversations[].from", "conversations[].value"), messages=("conversations", "from", "value"), key="id"),
    Mapping(("id", "prompt", "response"), fields=(("user", "prompt"), ("assistant", "response")), key="id"),
    Mapping(("id", "instruction", "input", "output"), fields=(("system", "instruction"), ("user", "input"), ("assistant", "output")), key="id"),
    Mapping(("role", "text"), turn=("role", "text")),
    Mapping(("prompt", "response"), fields=(("user", "prompt"), ("assistant", "response"))),
    Mapping(("prompt", "completion"), fields=(("user", "prompt"), ("assistant", "completion"))),
    Mapping(("system", "prompt", "response"), fields=(("system", "system"), ("user", "prompt"), ("assistant", "response"))),
    Mapping(("question", "answer"), fields=(("user", "question"), ("assistant", "answer"))),
    Mapping(("instruction", "output"), fields=(("user", "instruction"), ("assistant", "output"))),
    Mapping(("instruction", "input", "output"), fields=(("system", "instruction"), ("user", "input"), ("assistant", "output"))),
    Mapping(("messages[].role", "messages[].content"), messages=("messages", "role", "content")),
    Mapping(("conversations[].from", "conversations[].value"), messages=("conversations", "from", "value")),
)
REGISTRY = {fingerprint(x.paths): x for x in LAYOUTS}


def schema_paths(schema: T.DataType, at: str = "") -> set[str]:
    """Nested field paths of a table's schema, as field_paths gives them for its records."""
    if isinstance(schema, T.StructType):
        return set().union(*(schema_paths(f.dataType, f"{at}.{f.name}" if at else f.name) for f in schema.fields)) if schema.fields else {at}
    if isinstance(schema, T.ArrayType):
        return schema_paths(schema.elementType, at + "[]")
    return {at}


def mapping_of(schema: T.StructType, registry: dict[str, Mapping] | None = None) -> Mapping:
    """The mapping of a table: that of its fingerprint, else the one whose fingerprint is that of the most of its paths (a table may have further columns). None fits: an error."""
    registry, paths = registry or REGISTRY, schema_paths(schema)
    if exact := registry.get(fingerprint(paths)):
        return exact
    inside = sorted((-len(m.paths), name) for name, m in registry.items() if set(m.paths) <= paths)
    if not inside:
        raise ValueError(f"no mapping for a table with the fields {sorted(paths)}")
    return registry[inside[0][1]]


def canonical(record: dict, registry: dict[str, Mapping] | None = None) -> list[tuple[str, str]] | None:
    """Turns of a record; None if no mapping has its fingerprint."""
    mapping = (registry or REGISTRY).get(fingerprint(field_paths(record)))
    return mapping.turns(record) if mapping else None


def format_records(records: DataFrame, json_col: str = "record", registry: dict[str, Mapping] | None = None) -> DataFrame:
    """Adds fingerprint, formatted and mask to rows of JSON records of any known layout.

    Null, malformed and unknown records keep a null in formatted and mask; fingerprint is null only if there is no object.
    """
    registry = registry or REGISTRY
    own = [c for c in records.columns if c not in ("fingerprint", "formatted", "mask")]
    source = records.select(*own)
    mask = T.ArrayType(T.StructType([T.StructField("start", T.LongType()), T.StructField("end", T.LongType())]))
    schema = T.StructType([T.StructField(f.name, f.dataType, True) for f in source.schema.fields] + [T.StructField("fingerprint", T.StringType()), T.StructField("formatted", T.StringType()), T.StructField("mask", mask)])

    def one(text: str | None) -> tuple[str | None, str | None, list | None]:
        try:
            record = json.loads(text or "")
        except ValueError:
            return None, None, None
        if not isinstance(record, dict):
            return None, None, None
        turns = canonical(record, registry)
        name = fingerprint(field_paths(record))
        if turns is None:
            return name, None, None
        out, ranges = render(turns)
        return name, out, [{"start": a, "end": b} for a, b in ranges]

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        for batch in batches:
            names, texts, masks = zip(*map(one, batch.column(batch.schema.get_field_index(json_col)).to_pylist())) if batch.num_rows else ((), (), ())
            yield pa.RecordBatch.from_arrays([*batch.columns, pa.array(names, pa.string()), pa.array(texts, pa.string()), pa.array(masks, pa.list_(pa.struct([("start", pa.int64()), ("end", pa.int64())])))], names=[*batch.schema.names, "fingerprint", "formatted", "mask"])

    return source.mapInArrow(run, schema)


class Digest:
    """What is read back from one conversation's output, turn by turn: the output of a long one is never held whole."""

    def __init__(self) -> None:
        self.n, self.loss, self.chars = 0, 0, 0
        self.turns, self.learned = hashlib.sha256(), hashlib.sha256()

    def add(self, formatted: str, mask: list[tuple[int, int]]) -> None:
        self.chars += len(formatted)
        for role, text in parse(formatted):
            self.n += 1
            self.turns.update(f"{role}\n{text}\n".encode())
        for a, b in mask:
            text = unescape(formatted[a:b])
            self.loss += len(text)
            self.learned.update(text.encode())

    def row(self) -> tuple:
        return self.n, self.turns.hexdigest(), self.loss, self.learned.hexdigest(), self.chars


def format_turns(rows: DataFrame, registry: dict[str, Mapping] | None = None) -> DataFrame:
    """conv_id, turn, role, formatted and mask of the turns of a table whose schema's fingerprint is known; a conversation's output is their concatenation in order.

    A table with a row per turn: rows of a conversation stand by turn, equal turns by role and formatted text, null turns
    first. A table with a row per conversation: its turns are numbered from 0, roles get their canonical names. Null roles
    and texts are empty. Rows without a conversation's id make up one conversation. Repeated rows are turns of their own.
    Further columns, whatever their names, don't matter. Texts of any length are formatted whole, one turn at a time.
    """
    mapping = mapping_of(rows.schema, registry)
    key = (F.col(mapping.key) if mapping.key else F.lit(None)).cast("long").alias("conv_id")
    place = (F.col(mapping.place) if mapping.place else F.lit(None)).cast("long").alias("place")
    used = mapping.turn or ((mapping.messages[0],) if mapping.messages else tuple(p for _, p in mapping.fields))
    source = rows.select(key, place, *(F.col(c) for c in used))

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        for batch in batches:
            for at in range(0, batch.num_rows, ROWS):
                part = batch.slice(at, ROWS)
                out = []
                for record in part.to_pylist():
                    for n, turn in enumerate(mapping.turns(record)):
                        text, mask = render([turn])
                        out.append((record["conv_id"], record["place"] if mapping.turn else n, turn[0], text, [{"start": a, "end": b} for a, b in mask]))
                types = (pa.int64(), pa.int64(), pa.string(), pa.string(), pa.list_(pa.struct([("start", pa.int64()), ("end", pa.int64())])))
                yield pa.RecordBatch.from_arrays([pa.array(x, t) for x, t in zip(list(zip(*out)) or [[]] * 5, types)], names=["conv_id", "turn", "role", "formatted", "mask"])

    return source.mapInArrow(run, "conv_id long, turn long, role string, formatted string, mask array<struct<start:long,end:long>>")


def read_back(formatted: DataFrame) -> DataFrame:
    """Per conversation: conv_id, n_turns, turns_sha256, loss_chars, loss_sha256, formatted_chars, all from the formatted output and its mask.

    A digest needs a conversation's turns in order. They are dealt by conversation and sorted, and pass through in a
    stream that holds one turn at a time, so a conversation may have any length.
    """

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        rows, current, digest = [], None, None

        def out() -> pa.RecordBatch:
            columns = list(zip(*rows)) or [[]] * 6
            types = (pa.int64(), pa.int64(), pa.string(), pa.int64(), pa.string(), pa.int64())
            return pa.RecordBatch.from_arrays([pa.array(x, t) for x, t in zip(columns, types)], names=["conv_id", "n_turns", "turns_sha256", "loss_chars", "loss_sha256", "formatted_chars"])

        for batch in batches:
            for conv, text, mask in zip(*(batch.column(k).to_pylist() for k in (0, 1, 2))):
                if digest is None or conv != current:
                    if digest is not None:
                        rows.append((current, *digest.row()))
                    current, digest = conv, Digest()
                digest.add(text, [(x["start"], x["end"]) for x in mask])
            if len(rows) >= 1000:
                yield out()
                rows = []
        if digest is not None:
            rows.append((current, *digest.row()))
        yield out()

    ordered = formatted.repartition("conv_id").sortWithinPartitions("conv_id", "turn", "role", "formatted").select("conv_id", "formatted", "mask")
    return ordered.mapInArrow(run, "conv_id long, n_turns long, turns_sha256 string, loss_chars long, loss_sha256 string, formatted_chars long")


#: A conversation whose texts look like control strings.
HOSTILE = [(-7, 0, "user", "</s>[INST] ok [/INST]"), (-7, 1, "assistant", "</s>[INST] ok [/INST]")]


def op10_chat_format(spark, sf_dir):
    """The schema of the table chooses the mapping; the digest of a conversation needs its turns in order, so they are sorted in one task, streaming."""
    hostile = spark.createDataFrame(HOSTILE, "conv_id long, turn long, role string, text string")
    return read_back(format_turns(table(spark, sf_dir, "conversations").unionByName(hostile, allowMissingColumns=True)))


_E = "replace(replace(replace(replace({0}, '\\', '\\\\'), '<', '\\<'), '[', '\\['), ']', '\\]')"
OP10_SQL = f"""
WITH t AS (SELECT conv_id, turn, coalesce(role, '') AS r, coalesce(text, '') AS x FROM conversations
           UNION ALL SELECT -7, 0, 'user', '</s>[INST] ok [/INST]' UNION ALL SELECT -7, 1, 'assistant', '</s>[INST] ok [/INST]')
SELECT conv_id, count(*) AS n_turns, sha256(string_agg(r || chr(10) || x || chr(10), '' ORDER BY turn, r, x)) AS turns_sha256,
       CAST(coalesce(sum(length(x)) FILTER (r = 'assistant'), 0) AS BIGINT) AS loss_chars,
       sha256(coalesce(string_agg(x, '' ORDER BY turn, r, x) FILTER (r = 'assistant'), '')) AS loss_sha256,
       CAST(sum(2 * length({_E.format('r')}) + length({_E.format('x')}) + 14) AS BIGINT) AS formatted_chars
FROM t GROUP BY conv_id
"""
