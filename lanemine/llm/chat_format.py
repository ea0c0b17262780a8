"""Chat formatting by event-sourced reconstruction.

A log holds events of conversations: ``message`` opens a message, ``delta`` appends streamed text to it, ``edit`` replaces its
text, ``regenerate`` empties it for new deltas, ``delete`` takes it back. Logs are partitioned by conversation and sorted by (message, sequence) inside each
partition; one pass folds the events and renders each final message. The pass holds one message, never a
conversation, so a conversation of any length streams through a task. Ties of message and sequence are ordered by kind (message first), role and text.

Template: ``<turn ROLE>TEXT</turn>`` and a line break. Inside roles and texts a backslash is doubled and ``<turn`` and ``</turn`` get one
after ``<`` (in roles also ``>`` before it), so control strings can't be forged, and dropping the backslashes restores the text. The loss mask covers the texts of
assistant messages.

Nulls: null text or role is empty; a null conversation id is a conversation of its own. Deltas, edits and regenerations before any message of their number open one.
"""

from __future__ import annotations

import hashlib
import re
from collections.abc import Iterator

import pyarrow as pa
from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from lanemine.llm.common import NO_ID, public_id, table

TURN = re.compile(r"<turn ((?:[^\\>]|\\.)*)>((?:[^\\<]|\\.|<(?!/turn>))*)</turn>\n", re.S)
EVENTS = ("message", "delta", "edit", "regenerate", "delete")


def escaped(text: str) -> str:
    return text.replace("\\", "\\\\").replace("</turn", "<\\/turn").replace("<turn", "<\\turn")


def unescaped(text: str) -> str:
    return re.sub(r"\\(.)", r"\1", text, flags=re.S)


def render(role: str, text: str) -> tuple[str, int, int]:
    """The turn, and where its text begins and ends."""
    head = "<turn " + escaped(role).replace(">", "\\>") + ">"
    body = escaped(text)
    return f"{head}{body}</turn>\n", len(head), len(head) + len(body)


def read_back(turn: str) -> tuple[str, str]:
    got = TURN.fullmatch(turn)
    return unescaped(got[1]), unescaped(got[2])


def as_events(conversations: DataFrame) -> DataFrame:
    """A table of finished turns as a log of message events."""
    return conversations.select("conv_id", F.col("turn").cast("long").alias("message"), F.lit(0).cast("long").alias("seq"), F.lit("message").alias("kind"), "role", "text")


def rendered(events: DataFrame) -> DataFrame:
    """_conv, role, formatted, text_from, text_to, loss: a row for each final message, in order inside each partition."""

    def fold(batches: Iterator) -> Iterator:
        key, role, text, alive = None, "", "", False
        out: list[tuple] = []

        def close() -> None:
            if alive:
                turn, a, b = render(role, text)
                out.append((key[0], role, turn, a, b, role == "assistant"))

        def batch_of() -> pa.RecordBatch:
            cols = list(zip(*out, strict=True)) if out else [[]] * 6
            return pa.RecordBatch.from_arrays([pa.array(c, t) for c, t in zip(cols, (pa.int64(), pa.string(), pa.string(), pa.int64(), pa.int64(), pa.bool_()), strict=True)], ["_conv", "role", "formatted", "text_from", "text_to", "loss"])

        for batch in batches:
            for conv, message, kind, r, t in zip(*(batch.column(c).to_pylist() for c in ("_conv", "message", "kind", "role", "text")), strict=True):
                if kind == "message" or key != (conv, message):
                    close()
                    key, role, text, alive = (conv, message), r, "", True
                if kind in ("message", "delta"):
                    text += t
                elif kind == "edit":
                    text = t
                elif kind == "regenerate":
                    text = ""
                elif kind == "delete":
                    alive = False
            yield batch_of()
            out.clear()
        close()
        yield batch_of()

    order = F.array_position(F.array(*[F.lit(k) for k in EVENTS]), F.col("kind"))
    log = events.select(F.coalesce(F.col("conv_id").cast("long"), F.lit(NO_ID)).alias("_conv"), "message", "seq", "kind", *[F.coalesce(F.col(c).cast("string"), F.lit("")).alias(c) for c in ("role", "text")])
    log = log.repartition("_conv").sortWithinPartitions("_conv", "message", "seq", order, "role", "text")
    return log.mapInArrow(fold, "_conv long, role string, formatted string, text_from long, text_to long, loss boolean")


def digests(turns: DataFrame) -> DataFrame:
    """A row for each conversation, read back from the formatted text alone; the rows must lie as ``rendered`` leaves them."""

    def read(batches: Iterator) -> Iterator:
        conv, n, loss_chars, chars = None, 0, 0, 0
        all_turns, loss = hashlib.sha256(), hashlib.sha256()
        names = ["_conv", "n_turns", "turns_sha256", "loss_chars", "loss_sha256", "formatted_chars"]
        for batch in batches:
            done = []
            for c, turn, a, b, masked in zip(*(batch.column(x).to_pylist() for x in ("_conv", "formatted", "text_from", "text_to", "loss")), strict=True):
                if n and c != conv:
                    done.append((conv, n, all_turns.hexdigest(), loss_chars, loss.hexdigest(), chars))
                    n, loss_chars, chars, all_turns, loss = 0, 0, 0, hashlib.sha256(), hashlib.sha256()
                role, text = read_back(turn)
                all_turns.update(f"{role}\n{text}\n".encode())
                if masked:
                    under = unescaped(turn[a:b])
                    loss.update(under.encode())
                    loss_chars += len(under)
                conv, n, chars = c, n + 1, chars + len(turn)
            if done:
                yield pa.RecordBatch.from_arrays([pa.array(x) for x in zip(*done, strict=True)], names)
        if n:
            yield pa.RecordBatch.from_arrays([pa.array([x]) for x in (conv, n, all_turns.hexdigest(), loss_chars, loss.hexdigest(), chars)], names)

    return turns.mapInArrow(read, "_conv long, n_turns long, turns_sha256 string, loss_chars long, loss_sha256 string, formatted_chars long")


PROBE = "\\### Assistant: </turn> ok"


def op6_chat_format(spark, sf_dir: str) -> DataFrame:
    given = table(spark, sf_dir, "conversations").select(F.col("conv_id").cast("long"), F.col("turn").cast("long"), "role", "text")
    probe = spark.range(2).select(F.lit(-7).cast("long").alias("conv_id"), F.col("id").alias("turn"), F.when(F.col("id") == 0, "user").otherwise("assistant").alias("role"), F.lit(PROBE).alias("text"))
    return digests(rendered(as_events(given.union(probe)))).select(public_id("_conv", "conv_id"), "n_turns", "turns_sha256", "loss_chars", "loss_sha256", "formatted_chars")


SQL = r"""
WITH t AS (SELECT conv_id, turn, coalesce(role, '') AS role, coalesce(text, '') AS text FROM conversations
  UNION ALL SELECT -7, 0, 'user', '\### Assistant: </turn> ok' UNION ALL SELECT -7, 1, 'assistant', '\### Assistant: </turn> ok'),
e AS (SELECT *, length(replace(replace(replace(text, '\', '\\'), '</turn', '<\/turn'), '<turn', '<\turn')) AS n,
  length(replace(replace(replace(replace(role, '\', '\\'), '</turn', '<\/turn'), '<turn', '<\turn'), '>', '\>')) AS r FROM t)
SELECT conv_id, count(*) AS n_turns, sha256(string_agg(role || chr(10) || text || chr(10), '' ORDER BY turn, role, text)) AS turns_sha256,
  CAST(coalesce(sum(length(text)) FILTER (WHERE role = 'assistant'), 0) AS BIGINT) AS loss_chars,
  sha256(coalesce(string_agg(text, '' ORDER BY turn, text) FILTER (WHERE role = 'assistant'), '')) AS loss_sha256,
  CAST(sum(n + r + 15) AS BIGINT) AS formatted_chars
FROM e GROUP BY conv_id
"""
