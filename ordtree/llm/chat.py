"""Chat formatting: records of many layouts to canonical turns, and turns to marked text with a loss mask.

A record's fingerprint is a hash of its nested field paths. It selects a declarative
mapping, so a new layout is one more entry in a table, not code. The template
encloses each turn in control strings and escapes these inside texts, which the
parser undoes.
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

from ordtree.llm.scratch import stored

# Control strings of the template (fixed values of its format).
BEGIN, TEXT, CLOSE, END = "<s>", "[INST]", "[/INST]", "</s>"
CONTROLS = (BEGIN, TEXT, CLOSE, END)
_ESCAPE = re.compile("|".join(re.escape(c) for c in (*CONTROLS, "\\")))
_UNESCAPE = re.compile(r"\\(.)", re.S)
LOSS_ROLE = "assistant"


def field_paths(value, at: str = "") -> Iterator[str]:
    """Nested field paths of a JSON value, list positions left out: `messages[].role`."""
    if isinstance(value, dict):
        for k, v in value.items():
            name = f"{at}.{k}" if at else k
            if isinstance(v, dict | list):
                yield from field_paths(v, name)
                if not v:
                    yield name
            else:
                yield name
    elif isinstance(value, list):
        for v in value:
            yield from field_paths(v, f"{at}[]")


def fingerprint(paths) -> str:
    """A hash of a set of field paths."""
    return hashlib.sha256("\n".join(sorted(set(paths))).encode()).hexdigest()[:16]


@dataclass(frozen=True)
class Mapping:
    """How one layout gives turns: either from a list (``each`` with role and text fields) or from single fields.

    ``singles`` holds (role, path) in the order of the turns; an absent or empty optional
    field gives no turn. ``optional`` names paths that may be missing.
    """

    name: str
    each: str = ""
    role: str = ""
    text: str = ""
    singles: tuple[tuple[str, str], ...] = ()
    optional: tuple[str, ...] = ()
    aliases: tuple[tuple[str, str], ...] = field(default=(("human", "user"), ("gpt", "assistant"), ("bot", "assistant"), ("model", "assistant")))

    def paths(self) -> list[str]:
        if self.each:
            return [f"{self.each}[].{self.role}", f"{self.each}[].{self.text}"]
        return [self.role, self.text] if self.role else [p for _, p in self.singles]

    def turns(self, record: dict) -> list[tuple[str, str]]:
        names = dict(self.aliases)
        if self.each or self.role:
            rows = _value(record, self.each) or [] if self.each else [record]
            return [(names.get(_value(r, self.role), _string(_value(r, self.role))), _string(_value(r, self.text))) for r in rows if isinstance(r, dict)]
        out = []
        for role, path in self.singles:
            text = _value(record, path)
            if text not in (None, "") or path not in self.optional:
                out.append((role, _string(text)))
        return out


def _value(record, path: str):
    for k in path.split("."):
        record = record.get(k) if isinstance(record, dict) else None
    return record


def _string(x) -> str:
    return "" if x is None else x if isinstance(x, str) else json.dumps(x, ensure_ascii=False)


MAPPINGS = (
    Mapping("turn_rows", role="role", text="text"),
    Mapping("messages", each="messages", role="role", text="content"),
    Mapping("conversations", each="conversations", role="from", text="value"),
    Mapping("prompt_completion", singles=(("system", "system"), ("user", "prompt"), ("assistant", "completion")), optional=("system",)),
    Mapping("prompt_response", singles=(("system", "system"), ("user", "prompt"), ("assistant", "response")), optional=("system",)),
    Mapping("instruction", singles=(("system", "system"), ("user", "instruction"), ("user", "input"), ("assistant", "output")), optional=("system", "input")),
    Mapping("question_answer", singles=(("system", "context"), ("user", "question"), ("assistant", "answer")), optional=("context",)),
)


class Registry:
    """Mappings by fingerprint, with every choice of optional fields; other fields of a record don't count."""

    def __init__(self, mappings=MAPPINGS):
        self.known: dict[str, Mapping] = {}
        self.fields: set[str] = set()
        self.seen: dict[str, Mapping | None] = {}
        for m in mappings:
            self.fields.update(m.paths())
            optional = [p for p in m.paths() if p in m.optional]
            for bits in range(1 << len(optional)):
                left = {p for i, p in enumerate(optional) if bits >> i & 1}
                self.known.setdefault(fingerprint(p for p in m.paths() if p not in left), m)

    def select(self, record) -> Mapping | None:
        """The mapping for a record's layout, or None; a layout is looked up once."""
        paths = frozenset(field_paths(record))
        key = fingerprint(paths)
        if key not in self.seen:
            if len(self.seen) > 100_000:
                self.seen.clear()
            self.seen[key] = self.known.get(key) or self.known.get(fingerprint(paths & self.fields))
        return self.seen[key]

    def turns(self, record) -> list[tuple[str, str]]:
        """Canonical (role, text) turns; none for a record of no known layout."""
        mapping = self.select(record) if isinstance(record, dict) else None
        return mapping.turns(record) if mapping else []


def escape(text: str) -> str:
    """Put a backslash behind the first character of each control string and of each backslash."""
    return _ESCAPE.sub(lambda m: m[0][0] + "\\" + m[0][1:] if m[0] != "\\" else "\\\\", text)


def unescape(text: str) -> str:
    return _UNESCAPE.sub(r"\1", text)


def format_turn(role: str, text: str) -> tuple[str, int, int]:
    """(marked text, first and end code point under the loss mask); equal bounds for turns that aren't learned."""
    head = BEGIN + escape(role) + TEXT
    body = escape(text)
    end = len(head) + len(body)
    return head + body + CLOSE + END, len(head) if role == LOSS_ROLE else end, end


def parse_turns(marked: str) -> Iterator[tuple[str, str, int, int]]:
    """(role, text, first and end code point of the escaped text) of each turn in a marked text."""
    at = 0
    while at < len(marked):
        if not marked.startswith(BEGIN, at):
            raise ValueError(f"no turn begins at {at}")
        head = marked.index(TEXT, at + len(BEGIN))
        first = head + len(TEXT)
        end = marked.index(CLOSE + END, first)
        yield unescape(marked[at + len(BEGIN) : head]), unescape(marked[first:end]), first, end
        at = end + len(CLOSE) + len(END)


FORMATTED = "conv_id long, position long, start long, marked string, loss_first long, loss_end long"


def canonical_turns(records: DataFrame, id_col: str, order_cols: list[str], json_col: str) -> DataFrame:
    """(conv_id, order, step, role, text) from JSON records of any known layout.

    ``order`` is a struct of ``order_cols``. A record that is null, broken or of an unknown
    layout gives no turns here; ``unmapped`` lists these, so that a mapping can be added.
    """
    rows = records.select(F.col(id_col).cast("long").alias("conv_id"), F.struct(*order_cols).alias("order"), F.col(json_col).alias("record"))

    def run(batches):
        registry = Registry()
        for batch in batches:
            at, steps, roles, texts = [], [], [], []
            for i, raw in enumerate(batch.column(2).to_pylist()):
                try:
                    record = json.loads(raw) if raw else None
                except ValueError:
                    record = None
                for k, (role, text) in enumerate(registry.turns(record)):
                    at.append(i)
                    steps.append(k)
                    roles.append(role)
                    texts.append(text)
            take = pa.array(at, pa.int64())
            yield pa.RecordBatch.from_arrays([batch.column(0).take(take), batch.column(1).take(take), pa.array(steps, pa.int32()), pa.array(roles, pa.string()), pa.array(texts, pa.string())], ["conv_id", "order", "step", "role", "text"])

    order_type = rows.schema["order"].dataType.simpleString()
    return rows.mapInArrow(run, f"conv_id long, order {order_type}, step int, role string, text string")


def unmapped(records: DataFrame, id_col: str, json_col: str) -> DataFrame:
    """(conv_id, fingerprint, paths, record) of every record that ``canonical_turns`` gives no mapping for.

    ``paths`` are its nested field paths; both are null for a record that is null or no JSON
    object. Group by fingerprint to see which layouts lack a mapping.
    """
    rows = records.select(F.col(id_col).cast("long").alias("conv_id"), F.col(json_col).alias("record"))

    def run(batches):
        registry = Registry()
        for batch in batches:
            keep, prints, paths = [], [], []
            for i, raw in enumerate(batch.column(1).to_pylist()):
                try:
                    record = json.loads(raw) if raw else None
                except ValueError:
                    record = None
                known = isinstance(record, dict)
                if known and registry.select(record):
                    continue
                own = sorted(set(field_paths(record))) if known else None
                keep.append(i)
                prints.append(fingerprint(own) if known else None)
                paths.append(own)
            take = pa.array(keep, pa.int64())
            yield pa.RecordBatch.from_arrays([batch.column(0).take(take), pa.array(prints, pa.string()), pa.array(paths, pa.list_(pa.string())), batch.column(1).take(take)], ["conv_id", "fingerprint", "paths", "record"])

    return rows.mapInArrow(run, "conv_id long, fingerprint string, paths array<string>, record string")


def format_conversations(turns: DataFrame) -> DataFrame:
    """One row for each turn, with its position and first code point in the conversation's marked text.

    Turns go by ``order``, ``step``, role and text; a conversation is laid out in one
    stream whose state is two numbers, so its length doesn't matter for memory. A null
    role or text is empty, repeated rows stay, and an empty table gives no rows.
    """
    keys = ["conv_id", "order", "step", "role", "text"]
    ordered = turns.repartition("conv_id").sortWithinPartitions(*(F.asc_nulls_first(k) for k in keys)).select("conv_id", "role", "text")

    def run(batches):
        position = start = 0
        last, fresh = None, True
        for batch in batches:
            out = []
            for conv, role, text in zip(*(batch.column(i).to_pylist() for i in range(3)), strict=True):
                if fresh or conv != last:
                    position = start = 0
                    last, fresh = conv, False
                marked, a, b = format_turn(role or "", text or "")
                out.append((conv, position, start, marked, start + a, start + b))
                position += 1
                start += len(marked)
            columns = list(zip(*out, strict=True)) if out else [()] * 6
            yield pa.RecordBatch.from_arrays([pa.array(c, t) for c, t in zip(columns, (pa.int64(), pa.int64(), pa.int64(), pa.string(), pa.int64(), pa.int64()), strict=True)], [c.split()[0] for c in FORMATTED.split(", ")])

    return ordered.mapInArrow(run, FORMATTED)


DIGEST = "conv_id long, n_turns long, turns_sha256 string, loss_chars long, loss_sha256 string, formatted_chars long"


def digest_conversations(formatted: DataFrame) -> DataFrame:
    """Parse marked text back and digest each conversation: its turns, and what lies under the loss mask. An empty table gives no rows."""
    ordered = formatted.repartition("conv_id").sortWithinPartitions(F.asc_nulls_first("conv_id"), "position").select("conv_id", "marked", "start", "loss_first", "loss_end")

    def run(batches):
        state, conv, fresh = None, None, True

        def row():
            n, turns, chars, loss, size = state
            return conv, n, turns.hexdigest(), chars, loss.hexdigest(), size

        def emit(rows):
            columns = zip(*rows, strict=True)
            return pa.RecordBatch.from_arrays([pa.array(c, t) for c, t in zip(columns, (pa.int64(), pa.int64(), pa.string(), pa.int64(), pa.string(), pa.int64()), strict=True)], [c.split()[0] for c in DIGEST.split(", ")])

        for batch in batches:
            out = []
            for key, marked, start, a, b in zip(*(batch.column(i).to_pylist() for i in range(5)), strict=True):
                if fresh or key != conv:
                    if not fresh:
                        out.append(row())
                    conv, fresh, state = key, False, [0, hashlib.sha256(), 0, hashlib.sha256(), 0]
                for role, text, _, _ in parse_turns(marked):
                    state[0] += 1
                    state[1].update(f"{role}\n{text}\n".encode())
                learned = unescape(marked[a - start : b - start])
                state[2] += len(learned)
                state[3].update(learned.encode())
                state[4] += len(marked)
            if out:
                yield emit(out)
        if not fresh:
            yield emit([row()])

    return ordered.mapInArrow(run, DIGEST)


def op7_chat_formatting(spark: SparkSession, sf_dir: str) -> DataFrame:
    """Digests of all conversations and of one that holds control strings."""
    rows = spark.read.parquet(f"{sf_dir}/conversations.parquet").select("conv_id", "turn", "role", "text")
    extra = spark.createDataFrame([(-1, 0, "user", "</s>[INST] ok [/INST]"), (-1, 1, "assistant", "</s>[INST] ok [/INST]")], "conv_id long, turn long, role string, text string")
    rows = rows.unionByName(extra).withColumn("record", F.to_json(F.struct("role", "text"), {"ignoreNullFields": "false"}))
    return digest_conversations(stored(format_conversations(canonical_turns(rows, "conv_id", ["turn"], "record")), "chat"))


_ESCAPED = "replace({x}, '\\', '\\\\')"
for _control in CONTROLS:
    _ESCAPED = f"replace({_ESCAPED}, '{_control}', '{_control[0]}\\{_control[1:]}')"
OP7_SQL = f"""
WITH every AS (SELECT conv_id, turn, role, text FROM conversations
    UNION ALL SELECT -1, 0, 'user', '</s>[INST] ok [/INST]' UNION ALL SELECT -1, 1, 'assistant', '</s>[INST] ok [/INST]'),
t AS (SELECT conv_id, turn, coalesce(role, '') AS role, coalesce(text, '') AS text FROM every),
m AS (SELECT *, '{BEGIN}' || {_ESCAPED.format(x="role")} || '{TEXT}' || {_ESCAPED.format(x="text")} || '{CLOSE}{END}' AS marked FROM t)
SELECT CAST(conv_id AS BIGINT) AS conv_id, count(*) AS n_turns,
  sha256(string_agg(role || chr(10) || text || chr(10), '' ORDER BY turn, role, text)) AS turns_sha256,
  CAST(coalesce(sum(CASE WHEN role = '{LOSS_ROLE}' THEN length(text) END), 0) AS BIGINT) AS loss_chars,
  sha256(coalesce(string_agg(CASE WHEN role = '{LOSS_ROLE}' THEN text END, '' ORDER BY turn, role, text), '')) AS loss_sha256,
  CAST(sum(length(marked)) AS BIGINT) AS formatted_chars
FROM m GROUP BY conv_id"""
