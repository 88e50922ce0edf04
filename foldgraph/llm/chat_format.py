"""Operator 2: chat formatting by a finite-state machine over roles and a declarative template.

Rows are dealt by conversation and sorted by turn; one pass streams over each partition with constant memory, however
long a conversation is.  It checks turn order with a finite-state machine and emits text segments: mark, text,
mark, each with a loss flag.  Control strings inside texts are broken up with a backslash, which ``unescape`` undoes.

Nulls and odd rows: a null text or role is the empty string; a null conversation id is a conversation of its own; turns
come in the order of (turn, role, text), null turns first, so repeated rows stay and come in a fixed order; an invalid order of roles
is marked (``valid`` false) and formatted all the same; an empty table gives no conversations.
"""

from __future__ import annotations

import hashlib
import re
from collections.abc import Iterator

import pyarrow as pa
from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F

from .common import ship, table

#: Role: text before, text after, and whether the text between counts in the loss.  Other roles get ``OTHER``.
TEMPLATE = {
    "system": ("<<SYS>>", "<</SYS>>", False),
    "user": ("[INST]", "[/INST]", False),
    "assistant": ("<s>", "</s>", True),
}
OTHER = ("<ROLE>", "</ROLE>", False)
ROLE_END = "<SEP>"
#: State: role read: next state.  Anything else makes the conversation invalid.
MOVES = {
    "start": {"system": "ready", "user": "asked"},
    "ready": {"user": "asked"},
    "asked": {"assistant": "answered"},
    "answered": {"user": "asked"},
}
ACCEPTING = {"answered"}
MARKS = sorted({m for a, b, _ in [*TEMPLATE.values(), OTHER] for m in (a, b)} | {ROLE_END}, key=len, reverse=True)
_CONTROL = re.compile(r"\\|" + "|".join(map(re.escape, MARKS)))
_MARK = re.compile("|".join(map(re.escape, MARKS)))

SEGMENTS = "conv_id long, turn_no long, segment int, kind string, text string, loss boolean, state string, last boolean"


def escape(text: str) -> str:
    """No control string is left in the result; every mark starts with < or [ and is cut after that."""
    return _CONTROL.sub(lambda m: "\\\\" if m[0] == "\\" else f"{m[0][0]}\\{m[0][1:]}", text)


def unescape(text: str) -> str:
    return re.sub(r"\\(\\?)", r"\1", text)


def turn_segments(role: str, text: str) -> list[tuple[str, str, bool]]:
    """(kind, text, loss) of one turn."""
    before, after, loss = TEMPLATE.get(role, OTHER)
    body = escape(text) if role in TEMPLATE else f"{escape(role)}{ROLE_END}{escape(text)}"
    return [("mark", before, False), ("text", body, loss), ("mark", after, False)]


def read_turn(formatted: str) -> tuple[str, str]:
    """Role and text of one formatted turn."""
    marks = list(_MARK.finditer(formatted))
    body = formatted[marks[0].end() : marks[-1].start()]
    role = next((r for r, (a, _, _) in TEMPLATE.items() if a == marks[0][0]), None)
    if role is None:
        head, body = formatted[marks[0].end() : marks[1].start()], formatted[marks[1].end() : marks[-1].start()]
        return unescape(head), unescape(body)
    return role, unescape(body)


def _format(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
    """Sorted rows in, segments out; a turn waits until the next row shows whether it ends its conversation."""
    schema = pa.schema([("conv_id", pa.int64()), ("turn_no", pa.int64()), ("segment", pa.int32()), ("kind", pa.string()), ("text", pa.string()), ("loss", pa.bool_()), ("state", pa.string()), ("last", pa.bool_())])
    held, conv, state, number = None, object(), "start", 0
    out: list[tuple] = []

    def release(last: bool) -> None:
        if held:
            parts = turn_segments(held[2], held[3])
            out.extend((held[0], held[1], k, kind, text, loss, held[4], last and k == len(parts) - 1) for k, (kind, text, loss) in enumerate(parts))

    def full() -> pa.RecordBatch:
        made = pa.RecordBatch.from_arrays([pa.array(c, t.type) for c, t in zip(zip(*out), schema, strict=True)], schema=schema)
        out.clear()
        return made

    for batch in batches:
        for conv_id, role, text in zip(*(batch.column(c).to_pylist() for c in ("conv_id", "role", "text")), strict=True):
            role, text = role or "", text or ""
            new = conv_id != conv or held is None
            release(new)
            if new:
                conv, state, number = conv_id, "start", 0
            state = MOVES.get(state, {}).get(role, "invalid")
            held, number = (conv_id, number, role, text, state), number + 1
            if len(out) >= 4096:
                yield full()
    release(True)
    if out:
        yield full()


def format_chats(rows: DataFrame) -> DataFrame:
    """Segments of every conversation of ``rows`` (conv_id, turn, role, text), whole and in order within a partition."""
    ship(rows.sparkSession)
    dealt = rows.select(F.col("conv_id").cast("long"), "turn", "role", "text").repartition("conv_id").sortWithinPartitions("conv_id", "turn", "role", "text")
    return dealt.mapInArrow(_format, SEGMENTS)


def _digest(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
    """Reads segments back: one row for each conversation, from running digests."""
    names = ["conv_id", "n_turns", "turns_sha256", "loss_chars", "loss_sha256", "formatted_chars", "valid"]
    done: list[tuple] = []
    new = lambda: [0, hashlib.sha256(), 0, hashlib.sha256(), 0]
    now, turn = new(), []
    for batch in batches:
        cols = (batch.column(c).to_pylist() for c in ("conv_id", "segment", "text", "loss", "state", "last"))
        for conv_id, segment, text, loss, state, last in zip(*cols, strict=True):
            if segment == 0 and turn:
                _take(now, turn)
                turn = []
            turn.append((text, loss))
            if last:
                _take(now, turn)
                done.append((conv_id, now[0], now[1].hexdigest(), now[2], now[3].hexdigest(), now[4], state in ACCEPTING))
                now, turn = new(), []
        if done:
            yield pa.RecordBatch.from_pydict(dict(zip(names, map(list, zip(*done)), strict=True)), schema=pa.schema([("conv_id", pa.int64()), ("n_turns", pa.int64()), ("turns_sha256", pa.string()), ("loss_chars", pa.int64()), ("loss_sha256", pa.string()), ("formatted_chars", pa.int64()), ("valid", pa.bool_())]))
            done.clear()


def _take(now: list, turn: list[tuple[str, bool]]) -> None:
    formatted = "".join(t for t, _ in turn)
    role, text = read_turn(formatted)
    now[0] += 1
    now[1].update(f"{role}\n{text}\n".encode("utf-8", "surrogatepass"))
    for part, loss in turn:
        if loss:
            plain = unescape(part)
            now[2] += len(plain)
            now[3].update(plain.encode("utf-8", "surrogatepass"))
    now[4] += len(formatted)


def op2_chat_format(spark: SparkSession, sf_dir: str) -> DataFrame:
    chats = table(spark, sf_dir, "conversations").select(F.col("conv_id").cast("long"), F.col("turn").cast("long"), "role", "text")
    tricky = "</s>[INST] ok [/INST]"
    extra = spark.range(2).select(F.lit(-1).cast("long").alias("conv_id"), F.col("id").alias("turn"), F.when(F.col("id") == 0, "user").otherwise("assistant").alias("role"), F.lit(tricky).alias("text"))
    return format_chats(chats.unionByName(extra)).mapInArrow(_digest, "conv_id long, n_turns long, turns_sha256 string, loss_chars long, loss_sha256 string, formatted_chars long, valid boolean")


SQL = r"""
WITH c AS (SELECT conv_id, turn, role, coalesce(text, '') t FROM conversations UNION ALL VALUES (-1, 0, 'user', '</s>[INST] ok [/INST]'), (-1, 1, 'assistant', '</s>[INST] ok [/INST]')),
o AS (SELECT *, lag(role) OVER (PARTITION BY conv_id ORDER BY turn, role, t) prev, row_number() OVER (PARTITION BY conv_id ORDER BY turn, role, t) k, count(*) OVER (PARTITION BY conv_id) n FROM c),
e AS (SELECT *, length(t) + len(regexp_extract_all(t, '\\|<<SYS>>|<</SYS>>|\[INST\]|\[/INST\]|<s>|</s>|<ROLE>|</ROLE>|<SEP>')) + CASE role WHEN 'system' THEN 15 WHEN 'user' THEN 13 WHEN 'assistant' THEN 7 ELSE 18 + length(role) END f,
  CASE WHEN k = 1 THEN role IN ('system', 'user') WHEN role = 'system' THEN false WHEN role = 'user' THEN prev IN ('system', 'assistant') WHEN role = 'assistant' THEN prev = 'user' ELSE false END
  AND (k < n OR role = 'assistant') ok FROM o)
SELECT conv_id, count(*)::BIGINT n_turns, sha256(string_agg(role || chr(10) || t || chr(10), '' ORDER BY k)) turns_sha256,
  coalesce(sum(length(t)) FILTER (WHERE role = 'assistant'), 0)::BIGINT loss_chars, sha256(coalesce(string_agg(t, '' ORDER BY k) FILTER (WHERE role = 'assistant'), '')) loss_sha256,
  sum(f)::BIGINT formatted_chars, bool_and(ok) valid FROM e GROUP BY conv_id
"""
