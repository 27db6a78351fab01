r"""Chat formatting by a grammar round trip.

Grammar (one frame a turn, frames without anything between them)::

    user       <s>[INST] TEXT [/INST]
    assistant  (space) TEXT </s>
    other      <<ROLE>> TEXT <</TURN>>

Control strings are ``<s> </s> [INST] [/INST] << >>``; ``\`` escapes the character after it.  A turn is first written as it
is; the conversation is parsed again and the recovered turns are compared with the source; a turn that breaks the
parse or comes back changed is escaped (``\`` before every ``\ < > [``), and only that turn, until all are identical.

Rows of a conversation are put in order of (turn, role, text) and streamed from sorted partitions.  A
conversation is one output row, so its turns meet in one task by the nature of the result.

Defined results: a null text is empty, a null role is an empty role, a null turn comes first; equal turns stand in order
of role and text; a null conversation id is a conversation of its own; an empty table gives no rows; other columns are
not returned.
"""

from __future__ import annotations

import hashlib
import re
from collections.abc import Iterator

import pyarrow as pa
from pyspark.sql import DataFrame
from pyspark.sql import functions as F
from pyspark.sql import types as T

from .common import q

_TOKEN = re.compile(r"\\(.?)|<s>|</s>|\[INST\]|\[/INST\]|<<|>>", re.S)
_SPECIAL = re.compile(r"[\\<>\[]")
_ESCAPED = re.compile(r"\\(.)", re.S)


class Conflict(ValueError):
    """The text doesn't follow the grammar."""


def escape(text: str) -> str:
    return _SPECIAL.sub(lambda m: "\\" + m.group(), text)


def unescape(text: str) -> str:
    return _ESCAPED.sub(r"\1", text)


def frame(role: str, text: str) -> tuple[str, int, int]:
    """A turn as written, and where its text stands in it."""
    if role == "user":
        head, tail = "<s>[INST] ", " [/INST]"
    elif role == "assistant":
        head, tail = " ", " </s>"
    else:
        head, tail = f"<<{escape(role)}>> ", " <</TURN>>"
    return head + text + tail, len(head), len(head) + len(text)


def _expect(text: str, at: int, what: str) -> int:
    if not text.startswith(what, at):
        raise Conflict(what)
    return at + len(what)


def _body(text: str, at: int, tail: str) -> tuple[int, int]:
    """From ``at`` to the first control string, which must be the frame's tail: the text's end and the frame's."""
    marker = tail.lstrip(" ")
    for m in _TOKEN.finditer(text, at):
        if m.group()[0] == "\\":
            if m.group(1) not in ("\\", "<", ">", "["):
                raise Conflict("escape")
            continue
        lo = m.start()
        if not text.startswith(marker, lo) or lo - 1 < at or text[lo - 1] != " ":
            raise Conflict(m.group())
        return lo - 1, lo + len(marker)
    raise Conflict("open frame")


def parse(text: str) -> list[tuple[str, str, int, int]]:
    """(role, unescaped text, start, end) of every turn; start and end are the written text's."""
    out, at = [], 0
    while at < len(text):
        if text.startswith("<s>", at):
            role, start = "user", _expect(text, at, "<s>[INST] ")
            end, at = _body(text, start, " [/INST]")
        elif text[at] == " ":
            role, start = "assistant", at + 1
            end, at = _body(text, start, " </s>")
        else:
            head = _expect(text, at, "<<")
            for m in _TOKEN.finditer(text, head):
                if m.group() == ">>":
                    break
                if m.group()[0] != "\\" or not m.group(1):
                    raise Conflict("role")
            else:
                raise Conflict("role")
            role, start = unescape(text[head : m.start()]), _expect(text, m.end(), " ")
            end, at = _body(text, start, " <</TURN>>")
        out.append((role, unescape(text[start:end]), start, end))
    return out


def _same(role: str, text: str, written: str) -> bool:
    try:
        got = parse(frame(role, written)[0])
    except Conflict:
        return False
    return [(r, t) for r, t, _, _ in got] == [(role, text)]


def render(turns: list[tuple[str, str]]) -> tuple[str, list[tuple[int, int]], int]:
    """The formatted conversation, the spans of assistant texts in it, and how many turns had to be escaped."""
    texts = [t if _same(r, t, t) else escape(t) for r, t in turns]
    out, spans, at = [], [], 0
    for (role, _), text in zip(turns, texts, strict=True):
        piece, lo, hi = frame(role, text)
        if role == "assistant":
            spans.append((at + lo, at + hi))
        out.append(piece)
        at += len(piece)
    whole = "".join(out)
    if [(r, t) for r, t, _, _ in parse(whole)] != list(turns):  # frames stand alone, so this can't differ
        raise Conflict("round trip")
    return whole, spans, sum(a != b for a, (_, b) in zip(texts, turns, strict=True))


FORMATTED = T.StructType(
    [
        T.StructField("formatted", T.StringType()),
        T.StructField("loss_start", T.ArrayType(T.IntegerType())),
        T.StructField("loss_end", T.ArrayType(T.IntegerType())),
        T.StructField("n_escaped", T.LongType()),
    ]
)


def format_chat(conversations: DataFrame, conv_id: str = "conv_id", turn: str = "turn", role: str = "role", text: str = "text") -> DataFrame:
    """(conv_id, formatted, loss_start, loss_end, n_escaped): one row a conversation, spans in code points."""
    rows = conversations.select(F.col(q(conv_id)).cast("long").alias("c"), F.col(q(turn)).cast("long").alias("n"), F.coalesce(F.col(q(role)).cast("string"), F.lit("")).alias("r"), F.coalesce(F.col(q(text)).cast("string"), F.lit("")).alias("t"))
    rows = rows.repartition("c").sortWithinPartitions("c", "n", "r", "t")
    schema = T.StructType([T.StructField("conv_id", T.LongType()), *FORMATTED])

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        done: list[tuple] = []
        now, turns, began = None, [], False

        def close() -> None:
            whole, spans, escaped = render(turns)
            done.append((now, whole, [s for s, _ in spans], [e for _, e in spans], escaped))

        def emit() -> pa.RecordBatch:
            kinds = (pa.int64(), pa.string(), pa.list_(pa.int32()), pa.list_(pa.int32()), pa.int64())
            return pa.RecordBatch.from_arrays([pa.array([d[i] for d in done], k) for i, k in enumerate(kinds)], names=schema.fieldNames())

        for batch in batches:
            for c, r, t in zip(batch.column(0).to_pylist(), batch.column(2).to_pylist(), batch.column(3).to_pylist(), strict=True):
                if began and c != now:
                    close()
                    turns = []
                    if len(done) >= 500:
                        yield emit()
                        done.clear()
                now, began = c, True
                turns.append((r, t))
        if began:
            close()
        if done:
            yield emit()

    return rows.mapInArrow(run, schema)


def read_chat(formatted: DataFrame) -> DataFrame:
    """Turns read back from formatted text: (conv_id, roles, texts, loss_text), with the text under the loss mask unescaped."""

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        for batch in batches:
            ids, texts, starts, ends = (batch.column(i).to_pylist() for i in range(4))
            turns = [parse(t) for t in texts]
            loss = ["".join(unescape(t[a:b]) for a, b in zip(s, e, strict=True)) for t, s, e in zip(texts, starts, ends, strict=True)]
            yield pa.RecordBatch.from_arrays(
                [
                    pa.array(ids, pa.int64()),
                    pa.array([len(x) for x in turns], pa.int64()),
                    pa.array([hashlib.sha256("".join(f"{r}\n{t}\n" for r, t, _, _ in x).encode()).hexdigest() for x in turns], pa.string()),
                    pa.array(loss, pa.string()),
                    pa.array([len(t) for t in texts], pa.int64()),
                ],
                names=["conv_id", "n_turns", "turns_sha256", "loss_text", "formatted_chars"],
            )

    return formatted.select("conv_id", "formatted", "loss_start", "loss_end").mapInArrow(run, "conv_id long, n_turns long, turns_sha256 string, loss_text string, formatted_chars long")


#: A conversation whose texts hold the template's own control strings.
PROBE = "</s>[INST] ok [/INST]"


def op6_chat(spark, sf_dir: str) -> DataFrame:
    """All conversations and the probe, formatted and read back."""
    rows = spark.read.parquet(f"{sf_dir}/conversations.parquet").select("conv_id", "turn", "role", "text")
    probe = spark.createDataFrame([(-1, 0, "user", PROBE), (-1, 1, "assistant", PROBE)], "conv_id long, turn long, role string, text string")
    read = read_chat(format_chat(rows.unionByName(probe)))
    return read.select("conv_id", "n_turns", "turns_sha256", F.length("loss_text").cast("long").alias("loss_chars"), F.sha2("loss_text", 256).alias("loss_sha256"), "formatted_chars")


#: A turn is escaped if it holds a control string or a backslash escape that the parser would not give back.
OP6_SQL = r"""
WITH src AS (
  SELECT conv_id, turn, coalesce(role, '') AS role, coalesce(text, '') AS text FROM conversations
  UNION ALL VALUES (-1, 0, 'user', '</s>[INST] ok [/INST]'), (-1, 1, 'assistant', '</s>[INST] ok [/INST]')
), sized AS (
  SELECT *, CASE WHEN regexp_matches(text, '<s>|</s>|\[INST\]|\[/INST\]|<<|>>|\\')
                 THEN length(regexp_replace(text, '[\\<>\[]', '##', 'g')) ELSE length(text) END
            + CASE role WHEN 'user' THEN 18 WHEN 'assistant' THEN 6
                   ELSE 15 + length(regexp_replace(role, '[\\<>\[]', '##', 'g')) END AS chars
  FROM src
)
SELECT conv_id, count(*) AS n_turns,
       sha256(string_agg(role || chr(10) || text || chr(10), '' ORDER BY turn NULLS FIRST, role, text)) AS turns_sha256,
       coalesce(sum(length(text)) FILTER (role = 'assistant'), 0)::BIGINT AS loss_chars,
       sha256(coalesce(string_agg(text, '' ORDER BY turn NULLS FIRST, role, text) FILTER (role = 'assistant'), '')) AS loss_sha256,
       sum(chars)::BIGINT AS formatted_chars
FROM sized GROUP BY conv_id
"""
