"""Chat formatting: conversations as event logs, folded into final messages, then rendered.

An event is (conv_id, seq, kind, message, role, text). Kinds: message (a whole message; one without
a number is a message of its own, which no later event can reach), delta
(append text to a streamed message, opening it if new), edit (replace its text), regenerate
(drop it and everything after it, then open it anew with text), delete (drop it). Events of a
conversation are folded in order of seq, message, kind, role and text, so equal logs give equal
output whatever their row order; repeated rows are messages of their own if they have no number. An edit or delete of an unknown message does nothing.

Rendering marks turns with <|im_start|>role\n and <|im_end|>\n. Inside roles and texts every "<",
backslashes, "|" gets one more backslash, so no control string survives in them and reading back
is exact; in roles a newline is written as backslash n.

Nulls: a null role or text is empty; all rows with a null conv_id make one conversation. Other
columns are ignored. Conversations are dealt by key and sorted on disk if need be; a task holds one
conversation at a time, as its formatted text is one value.
"""

from __future__ import annotations

import hashlib
import re
from collections.abc import Iterator

import pyarrow as pa
from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from . import store

OPEN, CLOSE = "<|im_start|>", "<|im_end|>\n"
EVENT = ["conv_id", "seq", "kind", "message", "role", "text"]
RENDERED = "conv_id long, formatted string, loss_start array<long>, loss_end array<long>"
DIGEST = "conv_id long, n_turns long, turns_sha256 string, loss_chars long, loss_sha256 string, formatted_chars long"


def escape(text: str) -> str:
    return re.sub(r"<(\\*)\|", r"<\1\\|", text)


def unescape(text: str) -> str:
    return re.sub(r"<(\\*)\\\|", r"<\1|", text)


def escape_role(role: str) -> str:
    return escape(role.replace("\\", "\\\\").replace("\n", "\\n"))


def unescape_role(role: str) -> str:
    return re.sub(r"\\(.)", lambda m: "\n" if m[1] == "n" else m[1], unescape(role))


def fold(events: Iterator[tuple]) -> list[tuple[str, str]]:
    """Final (role, text) of each message, in the order in which messages were opened."""
    found: dict = {}
    for kind, message, role, text in events:
        if kind == "delta" and message in found:
            found[message][1].append(text)
        elif kind in ("message", "delta"):
            found[("own", len(found)) if message is None else message] = [role, [text]]
        elif kind == "edit" and message in found:
            found[message][1] = [text]
        elif kind == "delete":
            found.pop(message, None)
        elif kind == "regenerate":
            order = list(found)
            old = found.get(message)
            for gone in order[order.index(message) :] if message in found else []:
                del found[gone]
            found[message] = [role or (old[0] if old else ""), [text]]
    return [(role, "".join(parts)) for role, parts in found.values()]


def render(turns: list[tuple[str, str]], learn: str = "assistant") -> tuple[str, list[int], list[int]]:
    """The formatted conversation, and where the texts of role learn start and end in it."""
    out, at, start, end = [], 0, [], []
    for role, text in turns:
        head, body = f"{OPEN}{escape_role(role)}\n", escape(text)
        if role == learn:
            start.append(at + len(head))
            end.append(at + len(head) + len(body))
        out += [head, body, CLOSE]
        at += len(head) + len(body) + len(CLOSE)
    return "".join(out), start, end


def parse(formatted: str) -> list[tuple[str, str]]:
    """The turns of a rendered conversation."""
    turns = []
    for part in formatted.split(OPEN)[1:]:
        role, _, body = part.partition("\n")
        if not body.endswith(CLOSE):
            raise ValueError("a turn is not closed")
        turns.append((unescape_role(role), unescape(body[: -len(CLOSE)])))
    return turns


def format_events(events: DataFrame, learn: str = "assistant") -> DataFrame:
    """One row a conversation: its formatted text and the loss mask's spans in code points."""
    spark = events.sparkSession
    store.prepare(spark)
    rows = events.select(F.col("conv_id").cast("long").alias("conv_id"), F.col("seq").cast("long").alias("seq"), "kind", F.col("message").cast("long").alias("message"), F.coalesce("role", F.lit("")).alias("role"), F.coalesce("text", F.lit("")).alias("text"))
    dealt = rows.repartition(store.width(events, spark), "conv_id").sortWithinPartitions(*EVENT)

    def task(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        done: list[tuple] = []
        size, now, log = 0, None, []

        def close() -> None:
            text, start, end = render(fold(iter(log)), learn)
            done.append((now, text, start, end))

        def batch_of() -> pa.RecordBatch:
            c = list(zip(*done, strict=True))
            return pa.RecordBatch.from_arrays([pa.array(c[0], pa.int64()), pa.array(c[1], pa.string()), pa.array(c[2], pa.list_(pa.int64())), pa.array(c[3], pa.list_(pa.int64()))], ["conv_id", "formatted", "loss_start", "loss_end"])

        for batch in batches:
            for conv, _, kind, message, role, text in zip(*(c.to_pylist() for c in batch.columns), strict=True):
                if log and conv != now:
                    close()
                    size += len(done[-1][1])
                    log = []
                    if size > 4 << 20:
                        yield batch_of()
                        done, size = [], 0
                now = conv
                log.append((kind, message, role, text))
        if log:
            close()
        if done:
            yield batch_of()

    return dealt.mapInArrow(task, RENDERED)


def read_back(rendered: DataFrame) -> DataFrame:
    """Digests of what the formatted texts and their masks hold."""
    store.prepare(rendered.sparkSession)

    def row(text: str, start: list[int], end: list[int]) -> tuple:
        turns = parse(text)
        learnt = "".join(unescape(text[a:b]) for a, b in zip(start, end, strict=True))
        whole = "".join(f"{r}\n{t}\n" for r, t in turns)
        return len(turns), hashlib.sha256(whole.encode()).hexdigest(), len(learnt), hashlib.sha256(learnt.encode()).hexdigest(), len(text)

    def task(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        kinds = [pa.int64(), pa.string(), pa.int64(), pa.string(), pa.int64()]
        for batch in batches:
            rows = [row(*x) for x in zip(*(c.to_pylist() for c in batch.columns[1:]), strict=True)]
            if rows:
                yield pa.RecordBatch.from_arrays([batch.column(0), *(pa.array(c, k) for c, k in zip(zip(*rows, strict=True), kinds, strict=True))], ["conv_id", "n_turns", "turns_sha256", "loss_chars", "loss_sha256", "formatted_chars"])

    return rendered.select("conv_id", "formatted", "loss_start", "loss_end").mapInArrow(task, DIGEST)


def events_of(conversations: DataFrame) -> DataFrame:
    """A table of turns as an event log: every row is a message of its own; equal turns come by role and text."""
    message = F.lit(None).cast("long").alias("message")
    return conversations.select("conv_id", F.col("turn").alias("seq"), F.lit("message").alias("kind"), message, "role", "text")
