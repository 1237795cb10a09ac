"""Chat formatting in budgeted windows.

Turns of a conversation become windows of at most ``budget`` tokens, cut only between turns: running
sums of turn tokens tell how many new turns still fit beside the system turn and the repeated history.
The system turn (a first turn of that role) heads every window; up to ``history`` tokens of the turns
before the first new one are repeated, masked. Targets are the texts of new assistant turns, so each
is under the loss mask of one window only.

Template: ``<|im_start|>role`` newline text ``<|im_end|>`` newline. Inside roles and texts every
``<``, any backslashes, ``|`` gets one more backslash, so no text can close or open a turn, and taking
one away restores it; line breaks and backslashes of a role are written as escapes too.

Rows are dealt by conversation and sorted by turn; a worker streams them, holding one window's turns.

Defined results: null text and role count as empty; null turns come first, ties are ordered by role
and text; repeated rows are turns of their own; null conversation ids form one conversation; a turn
longer than the budget is a window by itself, whole; an empty table has no windows; other columns are
not read.
"""

from __future__ import annotations

import hashlib
import re
from collections import deque
from collections.abc import Iterable, Iterator

import pyarrow as pa
from pyspark.sql import DataFrame
from pyspark.sql import functions as F

#: The marks of the template.
START, END = "<|im_start|>", "<|im_end|>"
_MARK, _MARKED = re.compile(r"<(\\*)\|"), re.compile(r"<\\(\\*)\|")


def escaped(text: str) -> str:
    return _MARK.sub(r"<\1\\|", text) if "|" in text else text


def unescaped(text: str) -> str:
    return _MARKED.sub(r"<\1|", text) if "\\" in text else text


def role_line(role: str) -> str:
    return escaped(role.replace("\\", "\\\\").replace("\n", "\\n"))


def role_of(line: str) -> str:
    return re.sub(r"\\(.)", lambda m: "\n" if m[1] == "n" else m[1], unescaped(line))


def tokens_of(text: str) -> int:
    """Words and the marks around a turn; any counter may replace it."""
    return len(text.split()) + 4


class Window:
    """Formatted text, loss spans in it (code points), and how many of its turns were in earlier windows."""

    def __init__(self, repeated: list[tuple[str, str]], new: list[tuple[str, str]], first_is_system: bool) -> None:
        parts, at, self.spans = [], 0, []
        for k, (role, text) in enumerate(repeated + new):
            head, body = f"{START}{role_line(role)}\n", escaped(text)
            if k >= len(repeated) and role == "assistant":
                self.spans.append((at + len(head), at + len(head) + len(body)))
            parts += [head, body, END, "\n"]
            at += len(head) + len(body) + len(END) + 1
        self.text, self.repeated, self.system = "".join(parts), len(repeated), first_is_system


def windows(turns: Iterable[tuple[str, str]], budget: int, history: int, tokens=tokens_of) -> Iterator[Window]:
    """Windows of one conversation, from its turns in order."""
    system: tuple[str, str] | None = None
    fixed = 0  # tokens of the system turn
    past: deque[tuple[tuple[str, str], int]] = deque()  # turns before the window's first new one
    new: list[tuple[tuple[str, str], int]] = []
    total = base = held = 0  # running sum of turn tokens; its value before the window; tokens of past

    def close() -> Window:
        nonlocal new, base, held
        first = system is not None and not closed
        repeated = ([system] if system is not None and closed else []) + [t for t, _ in past]
        w = Window(repeated, ([system] if first else []) + [t for t, _ in new], system is not None)
        for t in new:
            past.append(t)
            held += t[1]
        while past and held > history:
            held -= past.popleft()[1]
        new, base = [], total
        return w

    closed = 0
    for k, turn in enumerate(turns):
        n = tokens(turn[1])
        if k == 0 and turn[0] == "system":
            system, fixed = turn, n
            continue
        if new and fixed + held + (total - base) + n > budget:
            yield close()
            closed += 1
        while past and not new and fixed + held + n > budget:  # history gives way to a long turn
            held -= past.popleft()[1]
        new.append((turn, n))
        total += n
    if new or (system is not None and not closed):
        yield close()


def parse(text: str) -> list[tuple[str, str, int]]:
    """Turns of a formatted window: role, text, and where the escaped text begins."""
    out, at = [], 0
    while at < len(text):
        line = text.index("\n", at)
        end = text.index(END, line)
        out.append((role_of(text[at + len(START) : line]), unescaped(text[line + 1 : end]), line + 1))
        at = end + len(END) + 1
    return out


_WINDOW = pa.schema([("conv_id", pa.int64()), ("window", pa.int64()), ("text", pa.string()), ("repeated", pa.int32()), ("spans", pa.list_(pa.list_(pa.int64())))])


def format_windows(rows: DataFrame, budget: int = 1024, history: int = 256, conv_col: str = "conv_id", turn_col: str = "turn", role_col: str = "role", text_col: str = "text") -> DataFrame:
    """conv_id, window, text, repeated (turns seen before), spans (loss mask); a conversation's windows are adjacent and in order."""

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        def conversations() -> Iterator[tuple[int | None, Iterator[tuple[str, str]]]]:
            flat = (r for b in batches for r in zip(*(c.to_pylist() for c in b.columns), strict=True))
            row = next(flat, None)
            while row is not None:
                conv = row[0]

                def turns():
                    nonlocal row
                    while row is not None and row[0] == conv:
                        yield row[1] or "", row[2] or ""
                        row = next(flat, None)

                yield conv, turns()

        held, size = [], 0
        for conv, turns in conversations():
            for k, w in enumerate(windows(turns, budget, history)):
                held.append((conv, k, w.text, w.repeated, [list(s) for s in w.spans]))
                size += len(w.text)
                if size > 1 << 21:
                    yield pa.RecordBatch.from_arrays([pa.array(c, f.type) for c, f in zip(zip(*held, strict=True), _WINDOW, strict=True)], schema=_WINDOW)
                    held, size = [], 0
        if held:
            yield pa.RecordBatch.from_arrays([pa.array(c, f.type) for c, f in zip(zip(*held, strict=True), _WINDOW, strict=True)], schema=_WINDOW)

    r = rows.select(F.col(conv_col).cast("bigint").alias("__c"), F.col(role_col).cast("string").alias("__r"), F.col(text_col).cast("string").alias("__t"), F.col(turn_col).alias("__n"))
    r = r.repartition("__c").sortWithinPartitions("__c", F.col("__n").asc_nulls_first(), "__r", "__t").select("__c", "__r", "__t")
    return r.mapInArrow(run, "conv_id bigint, window bigint, text string, repeated int, spans array<array<bigint>>")


def digests(formatted: DataFrame) -> DataFrame:
    """From formatted windows alone: conv_id, n_turns, turns_sha256, loss_chars, loss_sha256, formatted_chars, n_windows."""
    out = pa.schema([("conv_id", pa.int64()), ("n_turns", pa.int64()), ("turns_sha256", pa.string()), ("loss_chars", pa.int64()), ("loss_sha256", pa.string()), ("formatted_chars", pa.int64()), ("n_windows", pa.int64())])

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        state, rows, nothing = None, [], object()
        last = nothing

        def row():
            return (last, state["turns"], state["all"].hexdigest(), state["chars"], state["loss"].hexdigest(), state["formatted"], state["windows"])

        for batch in batches:
            for conv, _, text, repeated, spans in zip(*(c.to_pylist() for c in batch.columns), strict=True):
                if last is nothing or conv != last:
                    if last is not nothing:
                        rows.append(row())
                    last, state = conv, {"turns": 0, "all": hashlib.sha256(), "chars": 0, "loss": hashlib.sha256(), "formatted": 0, "windows": 0}
                for role, said, _at in parse(text)[repeated:]:
                    state["turns"] += 1
                    state["all"].update(f"{role}\n{said}\n".encode("utf-8", "surrogatepass"))
                for a, b in spans:
                    target = unescaped(text[a:b])
                    state["chars"] += len(target)
                    state["loss"].update(target.encode("utf-8", "surrogatepass"))
                state["formatted"] += len(text)
                state["windows"] += 1
            if rows:
                yield pa.RecordBatch.from_arrays([pa.array(c, f.type) for c, f in zip(zip(*rows, strict=True), out, strict=True)], schema=out)
                rows = []
        if last is not nothing:
            yield pa.RecordBatch.from_arrays([pa.array([x], f.type) for x, f in zip(row(), out, strict=True)], schema=out)

    return formatted.mapInArrow(run, "conv_id bigint, n_turns bigint, turns_sha256 string, loss_chars bigint, loss_sha256 string, formatted_chars bigint, n_windows bigint")
