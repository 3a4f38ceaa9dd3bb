"""Chat formatting by event-sourced reconstruction.

A log of conversation events (message, delta, edit, regenerate, delete) is partitioned by conversation, sorted by sequence
number and folded in one pass into final messages, which are rendered with a reversible template. A task holds one
conversation at a time; a rendered conversation is one value, so a single conversation is bounded by the size of a value.

Events by conv_id and seq: `message` starts a message of a turn; `delta` adds text to the turn's latest message or starts one;
`edit` replaces its text; `regenerate` empties it, its event's text begins the new one; `delete` removes it. Edits and deletions
of turns that are not there do nothing; an unknown kind is an error.

Template: `<|turn|>` role, line feed, text, `<|end|>`, line feed. Inside roles and texts a backslash is doubled and every control
string has a backslash put after its first character; a line feed in a role is preceded by one. Reading back drops each backslash
and keeps the character after it, so any text comes back as it was.

Defined cases: null text is empty, a null role is empty, null sequence numbers come first, ties are ordered by role and text,
equal rows are turns of their own, null conv_ids form one conversation, an empty table gives no rows, other columns are ignored.
"""

from __future__ import annotations

import hashlib
import re

import pyarrow as pa
from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F

from .common import read_table

TURN, END = "<|turn|>", "<|end|>"
# Control strings of common chat templates; "<|" covers this template and its kind.
CONTROL = ("<|", "<s>", "</s>", "[INST]", "[/INST]", "<<SYS>>", "<</SYS>>")
LEARNED_ROLE = "assistant"
_SPECIAL = re.compile("|".join(map(re.escape, ("\\", *CONTROL))))
_TURN = re.compile(re.escape(TURN) + r"((?:[^\\\n]|\\.)*)\n(.*?)" + re.escape(END) + "\n", re.DOTALL)


def escape(text: str) -> str:
    return _SPECIAL.sub(lambda m: "\\\\" if m[0] == "\\" else f"{m[0][0]}\\{m[0][1:]}", text)


def unescape(text: str) -> str:
    return re.sub(r"\\(.)", r"\1", text, flags=re.DOTALL)


class Transcript:
    """The messages that a conversation's events lead to. A turn's latest message is found by the turn's own list of places, and
    pieces of a text are joined at the end, so an event costs the same however long the conversation is."""

    def __init__(self):
        self.rows: list[list | None] = []  # [turn, role, pieces of text]; None where one was deleted
        self.places: dict[int | None, list[int]] = {}

    def apply(self, kind: str, turn, role: str, text: str) -> None:
        places = self.places.setdefault(turn, [])
        if kind == "message" or (kind == "delta" and not places):
            places.append(len(self.rows))
            self.rows.append([turn, role, [text]])
        elif kind == "delta":
            self.rows[places[-1]][2].append(text)
        elif kind in ("edit", "regenerate"):
            if places:
                self.rows[places[-1]][2] = [text]
        elif kind == "delete":
            if places:
                self.rows[places.pop()] = None
        else:
            raise ValueError(f"unknown event {kind!r}")

    def messages(self) -> list[list]:
        """[turn, role, text] of what is left, in order."""
        return [[turn, role, "".join(pieces)] for turn, role, pieces in filter(None, self.rows)]


def render(messages: list[list], learned: str = LEARNED_ROLE) -> tuple[str, list[tuple[int, int]]]:
    """The formatted conversation, and the spans (code points) that a loss is taken on."""
    out, spans, at = [], [], 0
    for _, role, text in messages:
        head = TURN + escape(role).replace("\n", "\\\n") + "\n"
        body = escape(text)
        if role == learned:
            spans.append((at + len(head), at + len(head) + len(body)))
        out.append(f"{head}{body}{END}\n")
        at += len(out[-1])
    return "".join(out), spans


def read_back(formatted: str) -> list[tuple[str, str]]:
    """(role, text) of every turn of a formatted conversation."""
    turns, at = [], 0
    while at < len(formatted):
        m = _TURN.match(formatted, at)
        if not m:
            raise ValueError(f"not a turn at {at}")
        turns.append((unescape(m[1]), unescape(m[2])))
        at = m.end()
    return turns


_FORMATTED = pa.schema(
    [("conv_id", pa.int64()), ("formatted", pa.string()), ("loss_spans", pa.list_(pa.struct([("start", pa.int32()), ("end", pa.int32())])))]
)
_ROWS_AT_ONCE = 500


def format_conversations(events: DataFrame, learned: str = LEARNED_ROLE) -> DataFrame:
    """conv_id, formatted, loss_spans from events(conv_id, seq, kind, turn, role, text)."""

    def run(batches):
        held, current, started, done = Transcript(), None, False, []

        def finished():
            text, spans = render(held.messages(), learned)
            return {"conv_id": current, "formatted": text, "loss_spans": [{"start": a, "end": b} for a, b in spans]}

        for batch in batches:
            for conv, kind, turn, role, text in zip(*(c.to_pylist() for c in batch.columns), strict=True):
                if not started or conv != current:
                    if started:
                        done.append(finished())
                        if len(done) >= _ROWS_AT_ONCE:
                            yield pa.RecordBatch.from_pylist(done, schema=_FORMATTED)
                            done = []
                    held, current, started = Transcript(), conv, True
                held.apply(kind, turn, role, text)
        if started:
            done.append(finished())
        yield pa.RecordBatch.from_pylist(done, schema=_FORMATTED)

    empty = F.lit("")
    rows = events.select(
        F.col("conv_id").cast("bigint").alias("conv_id"), F.col("seq").cast("bigint").alias("seq"), "kind", F.col("turn").cast("bigint").alias("turn"),
        F.coalesce("role", empty).alias("role"), F.coalesce("text", empty).alias("text"),
    )
    dealt = rows.repartition("conv_id").sortWithinPartitions("conv_id", "seq", "kind", "turn", "role", "text")
    return dealt.select("conv_id", "kind", "turn", "role", "text").mapInArrow(run, "conv_id bigint, formatted string, loss_spans array<struct<start:int,end:int>>")


def conversation_events(conversations: DataFrame) -> DataFrame:
    """One message event for each row of conversations(conv_id, turn, role, text)."""
    return conversations.select("conv_id", F.col("turn").alias("seq"), F.lit("message").alias("kind"), "turn", "role", "text")


def formatted_digests(formatted: DataFrame) -> DataFrame:
    """What reading the formatted conversations back gives."""

    def run(batches):
        for batch in batches:
            out = []
            for row in batch.to_pylist():
                text = row["formatted"]
                turns = read_back(text)
                loss = "".join(unescape(text[s["start"] : s["end"]]) for s in row["loss_spans"])
                sha = lambda s: hashlib.sha256(s.encode()).hexdigest()
                out.append(
                    {
                        "conv_id": row["conv_id"],
                        "n_turns": len(turns),
                        "turns_sha256": sha("".join(f"{r}\n{t}\n" for r, t in turns)),
                        "loss_chars": len(loss),
                        "loss_sha256": sha(loss),
                        "formatted_chars": len(text),
                    }
                )
            kinds = (pa.int64(), pa.int64(), pa.string(), pa.int64(), pa.string(), pa.int64())
            names = ("conv_id", "n_turns", "turns_sha256", "loss_chars", "loss_sha256", "formatted_chars")
            yield pa.RecordBatch.from_pylist(out, schema=pa.schema(list(zip(names, kinds, strict=True))))

    schema = "conv_id bigint, n_turns bigint, turns_sha256 string, loss_chars bigint, loss_sha256 string, formatted_chars bigint"
    return formatted.mapInArrow(run, schema)


def op3_chat(spark: SparkSession, sf_dir: str) -> DataFrame:
    said = F.lit("</s>[INST] ok [/INST]")
    planted = spark.range(2).select(
        F.lit(-1).cast("bigint").alias("conv_id"), F.col("id").alias("turn"),
        F.when(F.col("id") == 0, "user").otherwise("assistant").alias("role"), said.alias("text"),
    )
    rows = read_table(spark, sf_dir, "conversations").select("conv_id", "turn", "role", "text").unionByName(planted)
    return formatted_digests(format_conversations(conversation_events(rows)))


_ESCAPED = r"replace({}, '\', '\\')"
for _c in CONTROL:
    _ESCAPED = f"replace({_ESCAPED}, '{_c}', '{_c[0]}\\{_c[1:]}')"
OP3_SQL = f"""
WITH c AS (SELECT conv_id, turn, coalesce(role, '') AS role, coalesce(text, '') AS text FROM conversations
           UNION ALL SELECT -1, 0, 'user', '</s>[INST] ok [/INST]' UNION ALL SELECT -1, 1, 'assistant', '</s>[INST] ok [/INST]'),
s AS (SELECT *, {_ESCAPED.format("text")} AS safe FROM c)
SELECT conv_id, count(*) AS n_turns, sha256(string_agg(role || chr(10) || text || chr(10), '' ORDER BY turn, role, text)) AS turns_sha256,
       CAST(coalesce(sum(length(text)) FILTER (role = 'assistant'), 0) AS BIGINT) AS loss_chars,
       sha256(coalesce(string_agg(text, '' ORDER BY turn, role, text) FILTER (role = 'assistant'), '')) AS loss_sha256,
       CAST(sum({len(TURN) + len(END) + 2} + length(role) + length(safe)) AS BIGINT) AS formatted_chars
FROM s GROUP BY conv_id
"""
