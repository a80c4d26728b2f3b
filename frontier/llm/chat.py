"""Chat formatting by grammar round trip.

A conversation is rendered turn by turn as

    <s>[INST] role [/INST]
    text</s>

Rendered text is read back by a deterministic parser and compared with its source; a field
that comes back different holds text the grammar would take for markup, so it is escaped
and the turn is read back again, until both are identical. Escaping puts a backslash
before a control string and doubles the backslashes that stand before it (or at the end of
a field, where a marker follows), so it is undone exactly.

Turns are rendered where they lie; the shuffle brings each conversation's turns together in
order, and segments of bounded length are streamed out, so a conversation of any length
passes through a task without being held there.
"""

from __future__ import annotations

import hashlib
import re

import pyarrow as pa
from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from frontier.llm.kit import ship, small_batches

ship(__name__)

#: The control strings of the template.
BEGIN, HEAD, BODY, END = "<s>", "[INST]", "[/INST]", "</s>"
CONTROL = r"<s>|</s>|\[INST\]|\[/INST\]"
SEGMENTS = "conv_id long, segment int, n_turns long, formatted string, loss array<struct<start:int,end:int>>"
READ_BACK = "conv_id long, n_turns long, turns_sha256 string, loss_chars long, loss_sha256 string, formatted_chars long"


def escape(text: str) -> str:
    text = re.sub(rf"(\\*)({CONTROL})", lambda m: m[1] * 2 + "\\" + m[2], text)
    tail = len(text) - len(text.rstrip("\\"))
    return text + "\\" * tail


def unescape(text: str) -> str:
    """Undo escape() on a field whose end was followed by a marker."""
    tail = len(text) - len(text.rstrip("\\"))
    text = text[: len(text) - tail // 2]
    return re.sub(rf"(\\+)({CONTROL})", lambda m: m[1][: len(m[1]) // 2] + m[2], text)


def parse(rendered: str) -> list[tuple[str, str, int, int]]:
    """(role, text, start, end) of each turn; start and end bound the escaped text. ValueError if not of the grammar."""
    marks = []
    for m in re.finditer(rf"(\\*)({CONTROL})", rendered):
        if len(m[1]) % 2 == 0:
            marks.append((m[2], m.start(2), m.end(2)))
    at, turns = 0, []
    if len(marks) % 4:
        raise ValueError("a turn is cut")
    for k in range(0, len(marks), 4):
        (a, a0, a1), (b, b0, b1), (c, c0, c1), (d, d0, d1) = marks[k : k + 4]
        if (a, b, c, d) != (BEGIN, HEAD, BODY, END) or a0 != at or b0 != a1 or rendered[b1] != " " or rendered[c0 - 1] != " " or c0 - 1 <= b1 or rendered[c1] != "\n" or rendered[d1 : d1 + 1] != "\n":
            raise ValueError(f"not a turn at {at}")
        # a role is followed by a blank, so only its control strings are escaped, not its end
        turns.append((unescape(rendered[b1 + 1 : c0 - 1] + "x")[:-1], unescape(rendered[c1 + 1 : d0]), c1 + 1, d0))
        at = d1 + 1
    if at != len(rendered):
        raise ValueError("text after the last turn")
    return turns


def compose(role: str, text: str) -> str:
    return f"{BEGIN}{HEAD} {role} {BODY}\n{text}{END}\n"


def render_turn(role: str, text: str) -> tuple[str, int, int]:
    """The turn as it goes into the output, and the range of its text in it."""
    forms = ((role, text), (role, escape(text)), (escape(role + "x")[:-1], escape(text)))
    for role_form, text_form in forms:
        out = compose(role_form, text_form)
        try:
            turns = parse(out)
        except (ValueError, IndexError):
            continue
        if len(turns) == 1 and turns[0][:2] == (role, text):
            return out, turns[0][2], turns[0][3]
    raise AssertionError("escaping must make every turn readable")


def render(batches):
    for batch in batches:
        done = [render_turn(r or "", t or "") for r, t in zip(batch.column(2).to_pylist(), batch.column(3).to_pylist())]
        yield pa.RecordBatch.from_arrays(
            [*batch.columns, pa.array([x[0] for x in done], pa.string()), pa.array([x[1] for x in done], pa.int32()), pa.array([x[2] for x in done], pa.int32())],
            names=["conv_id", "turn", "role", "text", "piece", "lo", "hi"],
        )


def segments(segment_chars: int):
    """Rendered turns in order -> segments of whole turns of about `segment_chars` characters."""

    def work(batches):
        none = object()
        now, number, pieces, loss, size = none, 0, [], [], 0
        out = []

        def close():
            out.append((now, number, len(pieces), "".join(pieces), [{"start": a, "end": b} for a, b in loss]))

        def batch_of():
            ids, numbers, turns, texts, spans = zip(*out)
            out.clear()
            return pa.RecordBatch.from_arrays(
                [pa.array(ids, pa.int64()), pa.array(numbers, pa.int32()), pa.array(turns, pa.int64()), pa.array(texts, pa.string()), pa.array(spans, pa.list_(pa.struct([("start", pa.int32()), ("end", pa.int32())])))],
                names=["conv_id", "segment", "n_turns", "formatted", "loss"],
            )

        for batch in batches:
            for conv, role, piece, lo, hi in zip(*(batch.column(k).to_pylist() for k in ("conv_id", "role", "piece", "lo", "hi"))):
                if conv != now or size > segment_chars:
                    if pieces:
                        close()
                    number = number + 1 if conv == now else 0
                    now, pieces, loss, size = conv, [], [], 0
                if role == "assistant":
                    loss.append((size + lo, size + hi))
                pieces.append(piece)
                size += len(piece)
            if out:
                yield batch_of()
        if pieces:
            close()
        if out:
            yield batch_of()

    return work


def format_chats(conversations: DataFrame, segment_chars: int = 4_000_000) -> DataFrame:
    """Formatted conversations: conv_id, segment, n_turns, formatted, loss (ranges of assistant text).

    Columns used: conv_id, turn, role, text; others are ignored. Nearly every conversation is one
    segment (number 0); longer ones go on in further segments that join without a break.

    Defined cases: null text and null role count as empty; rows with a null conv_id form one
    conversation; turns with a null number come first; rows of equal turn are ordered by role, then
    text, and repeated rows are kept. An empty table gives no rows.
    """
    small_batches(conversations.sparkSession)
    turns = conversations.select(F.col("conv_id").cast("long").alias("conv_id"), F.col("turn").cast("long").alias("turn"), F.col("role").cast("string").alias("role"), F.col("text").cast("string").alias("text"))
    done = turns.mapInArrow(render, "conv_id long, turn long, role string, text string, piece string, lo int, hi int")
    dealt = done.repartition("conv_id").sortWithinPartitions("conv_id", "turn", "role", "text")
    return dealt.select("conv_id", "role", "piece", "lo", "hi").mapInArrow(segments(segment_chars), SEGMENTS)


def summarize(batches):
    """Segments in order -> digests of what the parser reads back from them, one row per conversation."""
    none = object()
    now, out = none, []
    for batch in batches:
        for conv, text, loss in zip(*(batch.column(k).to_pylist() for k in ("conv_id", "formatted", "loss"))):
            if conv != now:
                if now is not none:
                    out.append((now, turns, said.hexdigest(), loss_chars, learnt.hexdigest(), chars))  # noqa: F821
                now, turns, chars, loss_chars, said, learnt = conv, 0, 0, 0, hashlib.sha256(), hashlib.sha256()
            for role, body, _, _ in parse(text):
                said.update(f"{role}\n{body}\n".encode())
                turns += 1
            for span in loss:
                body = unescape(text[span["start"] : span["end"]])
                learnt.update(body.encode())
                loss_chars += len(body)
            chars += len(text)
        if out:
            yield pa.RecordBatch.from_pylist([dict(zip(("conv_id", "n_turns", "turns_sha256", "loss_chars", "loss_sha256", "formatted_chars"), x)) for x in out], SUMMARY)
            out = []
    if now is not none:
        out.append((now, turns, said.hexdigest(), loss_chars, learnt.hexdigest(), chars))
        yield pa.RecordBatch.from_pylist([dict(zip(("conv_id", "n_turns", "turns_sha256", "loss_chars", "loss_sha256", "formatted_chars"), x)) for x in out], SUMMARY)


SUMMARY = pa.schema([("conv_id", pa.int64()), ("n_turns", pa.int64()), ("turns_sha256", pa.string()), ("loss_chars", pa.int64()), ("loss_sha256", pa.string()), ("formatted_chars", pa.int64())])


def read_back(formatted: DataFrame) -> DataFrame:
    """Digests per conversation of format_chats() output, in whatever order its rows are stored.

    Defined cases: segments with a null conv_id are one conversation; an empty table gives no rows; other
    columns are ignored. A segment that is missing or stands twice shows in n_turns and the digests.
    """
    dealt = formatted.select("conv_id", "segment", "formatted", "loss").repartition("conv_id").sortWithinPartitions("conv_id", "segment")
    return dealt.select("conv_id", "formatted", "loss").mapInArrow(summarize, READ_BACK)
