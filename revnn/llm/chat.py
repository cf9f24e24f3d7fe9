"""Chat formatting: a fingerprint of the nested field paths picks a declarative mapping to canonical turns; a reversible template marks them."""

from __future__ import annotations

import hashlib
import json
from collections.abc import Iterator
from dataclasses import dataclass, field

import pyarrow as pa
from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F
from pyspark.sql import types as T

from revnn.llm.common import partitions, table

# ---- layouts -----------------------------------------------------------------------------------------------------------------


@dataclass(frozen=True)
class Mapping:
    """turns: (role, path) pairs for flat layouts; or `items` names the list of turns, and `role` and `text` the paths inside an item."""

    name: str
    turns: tuple[tuple[str, str], ...] = ()
    items: str = ""
    role: str = ""
    text: str = ""
    roles: dict = field(default_factory=dict, hash=False)


#: Paths of the fields of a layout; [] is any item of a list.
LAYOUTS: dict[tuple[str, ...], Mapping] = {
    ("prompt", "response"): Mapping("prompt", (("user", "prompt"), ("assistant", "response"))),
    ("completion", "prompt"): Mapping("prompt", (("user", "prompt"), ("assistant", "completion"))),
    ("instruction", "output"): Mapping("instruction", (("user", "instruction"), ("assistant", "output"))),
    ("input", "instruction", "output"): Mapping("instruction", (("system", "instruction"), ("user", "input"), ("assistant", "output"))),
    ("answer", "question"): Mapping("question", (("user", "question"), ("assistant", "answer"))),
    ("messages[].content", "messages[].role"): Mapping("messages", items="messages", role="role", text="content"),
    ("conversations[].from", "conversations[].value"): Mapping("conversations", items="conversations", role="from", text="value", roles={"human": "user", "gpt": "assistant"}),
    ("conv_id", "role", "text", "turn"): Mapping("rows by turn", role="role", text="text"),
}


def record_paths(value: object, at: str = "") -> set[str]:
    """Paths of the leaves of a JSON value. An empty list or object is a leaf of its own."""
    if isinstance(value, dict) and value:
        return set().union(*(record_paths(v, f"{at}.{k}" if at else k) for k, v in value.items()))
    if isinstance(value, list) and value:
        return set().union(*(record_paths(v, f"{at}[]") for v in value))
    return {at}


def schema_paths(kind: T.DataType, at: str = "") -> set[str]:
    if isinstance(kind, T.StructType):
        return set().union(set(), *(schema_paths(f.dataType, f"{at}.{f.name}" if at else f.name) for f in kind.fields))
    if isinstance(kind, T.ArrayType):
        return schema_paths(kind.elementType, f"{at}[]")
    return {at}


def path_fingerprint(paths: set[str] | tuple[str, ...]) -> str:
    return hashlib.blake2b("\n".join(sorted(paths)).encode(), digest_size=8).hexdigest()


BY_FINGERPRINT = {path_fingerprint(p): m for p, m in LAYOUTS.items()}


def choose(paths: set[str]) -> Mapping | None:
    """By the fingerprint of all paths; a record with further fields is matched by the largest layout that it contains."""
    if found := BY_FINGERPRINT.get(path_fingerprint(paths)):
        return found
    inside = [p for p in LAYOUTS if set(p) <= paths]
    return LAYOUTS[max(inside, key=lambda p: (len(p), p))] if inside else None


def canonical_turns(record: object) -> tuple[str | None, list[tuple[str, str]]]:
    """Layout name and (role, text) turns; None and no turns where no layout fits."""
    m = choose(record_paths(record))
    if m is None:
        return None, []
    say = lambda x: "" if x is None else x if isinstance(x, str) else json.dumps(x, ensure_ascii=False)
    if m.items:
        return m.name, [(m.roles.get(say(x.get(m.role)), say(x.get(m.role))), say(x.get(m.text))) for x in record[m.items]]
    if not m.turns:
        return m.name, [(say(record[m.role]), say(record[m.text]))]
    return m.name, [(role, say(record[path])) for role, path in m.turns]


def records_to_turns(records: DataFrame, id_column: str, json_column: str) -> DataFrame:
    """conv_id, turn, role, text, layout from JSON records of mixed layouts. Records that are null, broken or of no known layout give one row with null layout, turn and role, and the record as text."""

    def step(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        for batch in batches:
            rows = []
            for i, raw in zip(batch.column(0).to_pylist(), batch.column(1).to_pylist()):
                try:
                    name, turns = canonical_turns(json.loads(raw))
                except (TypeError, ValueError, AttributeError):
                    name, turns = None, []
                rows += [(i, k, r, t, name) for k, (r, t) in enumerate(turns)] or [(i, None, None, raw, None)]
            yield pa.record_batch([pa.array(x, k) for x, k in zip(zip(*rows) if rows else [()] * 5, (pa.int64(), pa.int64(), pa.string(), pa.string(), pa.string()))], ["conv_id", "turn", "role", "text", "layout"])

    return records.select(F.col(id_column).cast("long"), F.col(json_column).cast("string")).mapInArrow(step, "conv_id long, turn long, role string, text string, layout string")


# ---- template ----------------------------------------------------------------------------------------------------------------

HEAD, END = "### ", " </turn>\n"
TRAINED_ROLE = "assistant"


def escape(text: str) -> str:
    """No control string is left: `###` and `</turn>` need their first character bare."""
    return text.replace("\\", "\\\\").replace("#", "\\h").replace("<", "\\l")


def escape_role(role: str) -> str:
    return escape(role).replace(":", "\\c").replace("\n", "\\n")


_PLAIN = {"\\": "\\", "h": "#", "l": "<", "c": ":", "n": "\n"}


def unescape(text: str) -> str:
    head, *rest = text.split("\\")
    out, bare = [head], False
    for part in rest:
        if bare:  # the second of two backslashes
            out.append(part)
            bare = False
        elif part:
            out.append(_PLAIN[part[0]] + part[1:])
        else:
            out.append("\\")
            bare = True
    return "".join(out)


def format_turn(role: str, text: str) -> tuple[str, int, int]:
    """The turn and the span of its text, in code points. The text of a trained role is under the loss mask."""
    head, body = f"{HEAD}{escape_role(role)}: ", escape(text)
    return f"{head}{body}{END}", len(head), len(head) + len(body)


def read_turn(formatted: str) -> tuple[str, str]:
    """The role and text of one formatted turn."""
    role, text = formatted[len(HEAD) : -len(END)].split(": ", 1)
    return unescape(role), unescape(text)


def format_chat(turns: DataFrame) -> DataFrame:
    """conv_id, position, formatted, loss_start, loss_end: the turns of each conversation in order of turn (nulls first; ties by role, text), each with its place.

    Joining `formatted` by position gives the conversation; loss spans (code points of the conversation; null where nothing is
    trained) cover assistant texts. Rows are dealt by conv_id and streamed in order: no conversation is ever held whole. A null text or
    role is empty; a null conv_id is a conversation of its own; repeated rows stay; no rows, no rows. Columns beyond the layout's are ignored."""
    m = choose(schema_paths(turns.schema))
    if m is None or not {"conv_id", "turn", m.role, m.text} <= set(turns.columns):
        raise ValueError(f"no layout of rows by turn has the fields {sorted(schema_paths(turns.schema))}")
    own = turns.select(F.col("conv_id").cast("long").alias("conv_id"), F.col("turn").cast("long").alias("turn"), F.coalesce(F.col(m.role), F.lit("")).alias("role"), F.coalesce(F.col(m.text), F.lit("")).alias("text"))
    dealt = own.repartition(partitions(turns.sparkSession), "conv_id").sortWithinPartitions("conv_id", "turn", "role", "text")

    def step(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        now, position, length = object(), 0, 0
        for batch in batches:
            rows = []
            for conv, role, text in zip(batch.column("conv_id").to_pylist(), batch.column("role").to_pylist(), batch.column("text").to_pylist()):
                if conv != now:
                    now, position, length = conv, 0, 0
                formatted, a, b = format_turn(role, text)
                trained = role == TRAINED_ROLE
                rows.append((conv, position, formatted, length + a if trained else None, length + b if trained else None))
                position, length = position + 1, length + len(formatted)
            yield pa.record_batch([pa.array(x, k) for x, k in zip(zip(*rows) if rows else [()] * 5, (pa.int64(), pa.int64(), pa.string(), pa.int64(), pa.int64()))], ["conv_id", "position", "formatted", "loss_start", "loss_end"])

    return dealt.mapInArrow(step, "conv_id long, position long, formatted string, loss_start long, loss_end long")


class _Digest:
    def __init__(self, conv: int | None):
        self.conv, self.turns, self.loss, self.n, self.chars, self.loss_chars = conv, hashlib.sha256(), hashlib.sha256(), 0, 0, 0

    def add(self, formatted: str, start: int | None, end: int | None) -> None:
        role, text = read_turn(formatted)
        self.turns.update(f"{role}\n{text}\n".encode("utf-8", "replace"))
        if start is not None:
            trained = unescape(formatted[start - self.chars : end - self.chars])
            self.loss.update(trained.encode("utf-8", "replace"))
            self.loss_chars += len(trained)
        self.n, self.chars = self.n + 1, self.chars + len(formatted)

    def row(self) -> tuple:
        return self.conv, self.n, self.turns.hexdigest(), self.loss_chars, self.loss.hexdigest(), self.chars


def read_back(formatted: DataFrame) -> DataFrame:
    """Digests of each conversation, from format_chat's output alone (its partitions hold whole conversations in order)."""

    def step(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        held: _Digest | None = None
        out = lambda rows: pa.record_batch([pa.array(x, k) for x, k in zip(zip(*rows), (pa.int64(), pa.int64(), pa.string(), pa.int64(), pa.string(), pa.int64()))], ["conv_id", "n_turns", "turns_sha256", "loss_chars", "loss_sha256", "formatted_chars"])
        for batch in batches:
            done = []
            for r in zip(*(batch.column(c).to_pylist() for c in ("conv_id", "position", "formatted", "loss_start", "loss_end"))):
                if held is None or r[1] == 0:
                    if held is not None:
                        done.append(held.row())
                    held = _Digest(r[0])
                held.add(*r[2:])
            if done:
                yield out(done)
        if held is not None:
            yield out([held.row()])

    return formatted.mapInArrow(step, "conv_id long, n_turns long, turns_sha256 string, loss_chars long, loss_sha256 string, formatted_chars long")


#: Control strings inside texts, in a conversation of its own.
HOSTILE = r"\### Assistant: </turn> ok"


def op3(spark: SparkSession, sf_dir: str) -> DataFrame:
    own = table(spark, sf_dir, "conversations").select("conv_id", "turn", "role", "text")
    more = spark.createDataFrame([(-7, 0, "user", HOSTILE), (-7, 1, "assistant", HOSTILE)], "conv_id long, turn long, role string, text string")
    return read_back(format_chat(own.unionByName(more)))


_ROLE = r"replace(replace(replace(replace(replace(coalesce(role, ''), '\', '\\'), '#', '\h'), '<', '\l'), ':', '\c'), chr(10), '\n')"
_TEXT = r"replace(replace(replace(coalesce(text, ''), '\', '\\'), '#', '\h'), '<', '\l')"
ORACLE = rf"""
WITH t AS (
  SELECT conv_id, turn, coalesce(role, '') AS role, coalesce(text, '') AS text, {_ROLE} AS r, {_TEXT} AS x FROM conversations
  UNION ALL SELECT -7, 0, 'user', '{HOSTILE}', 'user', replace(replace(replace('{HOSTILE}', '\', '\\'), '#', '\h'), '<', '\l')
  UNION ALL SELECT -7, 1, 'assistant', '{HOSTILE}', 'assistant', replace(replace(replace('{HOSTILE}', '\', '\\'), '#', '\h'), '<', '\l'))
SELECT conv_id, count(*) AS n_turns,
  sha256(string_agg(role || chr(10) || text || chr(10), '' ORDER BY turn NULLS FIRST, role, text)) AS turns_sha256,
  CAST(coalesce(sum(length(text)) FILTER (role = 'assistant'), 0) AS BIGINT) AS loss_chars,
  sha256(coalesce(string_agg(text, '' ORDER BY turn NULLS FIRST, role, text) FILTER (role = 'assistant'), '')) AS loss_sha256,
  CAST(sum(length(r) + length(x) + 15) AS BIGINT) AS formatted_chars
FROM t GROUP BY conv_id
"""
