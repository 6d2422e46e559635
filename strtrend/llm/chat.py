"""Chat formatting by incremental black-box rendering.

A template is a function from a list of turns to a string, and nothing else is known of it. Rendering each prefix of a
conversation and comparing it with the one before tells which characters a turn added; a template that changes what it has
written before is found by the same comparison and refused."""

from __future__ import annotations

import hashlib
import re
from collections.abc import Callable, Iterable, Iterator

import pyarrow as pa
from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from .common import prepare

Turn = tuple[str, str]
Template = Callable[[list[Turn]], str]

START, END = "<|im_start|>", "<|im_end|>"
#: "<" and "|" with any backslashes between: text gets one more backslash there, so that no control string can begin in it.
_OPEN, _SHUT = re.compile(r"<(\\*)\|"), re.compile(r"<\\(\\*)\|")
_HEAD = re.compile(re.escape(START) + r"([^\n]*)\n")


class HistoryRewritten(ValueError):
    """A template changed what it had rendered of earlier turns."""


def escape(text: str) -> str:
    return _OPEN.sub(r"<\\\1|", text)


def unescape(text: str) -> str:
    return _SHUT.sub(r"<\1|", text)


def escape_role(role: str) -> str:
    return escape(role.replace("\\", "\\\\").replace("\n", "\\n"))


def unescape_role(role: str) -> str:
    return re.sub(r"\\(.)", lambda m: "\n" if m[1] == "n" else m[1], unescape(role))


def marked(turns: list[Turn]) -> str:
    """The template: each turn between its control strings, role on the first line."""
    return "".join(f"{START}{escape_role(r)}\n{escape(t)}{END}\n" for r, t in turns)


def spans(turns: list[Turn], template: Template = marked) -> tuple[str, list[tuple[int, int]]]:
    """The whole rendering, and for each turn the [begin, end) that it added to the rendering of the turns before it.

    Raises HistoryRewritten if a prefix's rendering does not begin with the one before."""
    out, found = template([]), []
    for n in range(1, len(turns) + 1):
        now = template(turns[:n])
        if not now.startswith(out):
            raise HistoryRewritten(f"turn {n} changed the rendering of turns before it")
        found.append((len(out), len(now)))
        out = now
    return out, found


def read_back(out: str, span: tuple[int, int]) -> tuple[str, str, tuple[int, int]]:
    """Role, text and the [begin, end) of the escaped text, of a turn in a rendering by marked."""
    head = _HEAD.match(out, *span)
    if head is None or not out.endswith(END + "\n", head.end(), span[1]):
        raise ValueError("not a rendered turn")
    body = head.end(), span[1] - len(END) - 1
    return unescape_role(head[1]), unescape(out[slice(*body)]), body


def formatted(turns: list[Turn]) -> dict:
    """Rendering of a conversation, loss mask spans (the assistant's texts) and turns, all from the output."""
    out, found = spans(turns)
    back = [read_back(out, s) for s in found]
    return {"formatted": out, "turns": [(r, t) for r, t, _ in back], "loss_spans": [b for r, _, b in back if r == "assistant"], "loss_texts": [t for r, t, _ in back if r == "assistant"]}


def _conversations(batches: Iterable[pa.RecordBatch]) -> Iterator[tuple[int | None, list[Turn]]]:
    """Conversations from rows in order; one at a time is held."""
    now, turns = (), []
    for batch in batches:
        for conv, role, text in zip(*(batch.column(i).to_pylist() for i in range(3)), strict=True):
            if (conv,) != now:
                if now:
                    yield now[0], turns
                now, turns = (conv,), []
            turns.append((role or "", text or ""))
    if now:
        yield now[0], turns


def format_chats(conversations: DataFrame, digest: bool = False) -> DataFrame:
    """One row per conversation (conv_id, turn, role, text): the rendering and its loss spans, or with digest their digests.

    Turns go by turn (nulls first), then role and text; repeated rows are turns of their own; null role and text are empty;
    rows of null conv_id are one conversation. A conversation is one unit of rendering and is held as such; conversations
    stream through a task one by one."""
    prepare(conversations.sparkSession)
    held = conversations.select(F.col("conv_id").cast("long"), F.col("role").cast("string"), F.col("text").cast("string"), F.col("turn").cast("long"))
    rows = held.repartition("conv_id").sortWithinPartitions("conv_id", "turn", "role", "text").select("conv_id", "role", "text")
    if not digest:
        kind = "conv_id long, formatted string, loss_spans array<struct<begin:int,end:int>>"
    else:
        kind = "conv_id long, n_turns long, turns_sha256 string, loss_chars long, loss_sha256 string, formatted_chars long"
    schema = pa.schema([(f.name, _arrow(f.dataType)) for f in _schema(kind)])

    def work(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        rows: list[dict] = []
        held = 0
        for conv, turns in _conversations(batches):
            x = formatted(turns)
            if digest:
                loss = "".join(x["loss_texts"])
                all_turns = "".join(f"{r}\n{t}\n" for r, t in x["turns"])
                rows.append({"conv_id": conv, "n_turns": len(x["turns"]), "turns_sha256": _sha(all_turns), "loss_chars": len(loss), "loss_sha256": _sha(loss), "formatted_chars": len(x["formatted"])})
            else:
                rows.append({"conv_id": conv, "formatted": x["formatted"], "loss_spans": [{"begin": a, "end": b} for a, b in x["loss_spans"]]})
                held += len(x["formatted"])
            if len(rows) >= 4096 or held > 8 << 20:
                yield pa.RecordBatch.from_pylist(rows, schema)
                rows, held = [], 0
        if rows:
            yield pa.RecordBatch.from_pylist(rows, schema)

    return rows.mapInArrow(work, kind)


def _sha(text: str) -> str:
    return hashlib.sha256(text.encode()).hexdigest()


def _schema(ddl: str):
    from pyspark.sql.types import StructType

    return StructType.fromDDL(ddl)


def _arrow(kind) -> pa.DataType:
    from pyspark.sql.pandas.types import to_arrow_type

    return to_arrow_type(kind)
