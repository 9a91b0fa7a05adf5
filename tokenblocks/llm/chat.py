"""Chat formatting from event logs.

A log row is an event: conversation, sequence number, message key, kind and text. One sequence counts through a whole
conversation, whose messages may interleave. Kinds: `open` starts a message (its text is the role), `delta` appends
text, `edit` replaces all text so far, `regenerate` clears the message and drops every message that was opened after
it and has no event since, `delete` removes the message. Messages stand in the order in which they were opened.

Logs are dealt by conversation and message and sorted by sequence; a fold of a conversation is the folds of its
messages, since only `regenerate` reaches beyond one. That is settled where the conversation is streamed in order: a
message is gone if its last event lies before the latest regeneration of a message in front of it. So a conversation of any
length needs no memory, and one message (all its drafts) is what a task holds.

Rendering: `<|im_start|>role\\ntext<|im_end|>\\n` per message. Control strings inside texts are escaped by one more
backslash between `<` and `|`, and only there, so the escape is reversible and all other text stays as it is. The
loss mask is a span of code points per assistant message, within the whole formatted conversation.

`events_of` writes the log of given messages as a server would have: by a hash, messages are streamed plainly, drafted and
edited, regenerated after an answer to the first draft, or followed by one that is deleted. Numbering a conversation
and its digest are streams over its sorted rows: a conversation with a third of all rows is one task there, which sorts on disk.

Defined cases: null text and null role are empty; null conversation ids are one conversation; rows with the same turn
are messages of their own, ordered by role, text, then key; null turns come first; very long texts are streamed as
many deltas and joined again; repeated rows are messages; events without an `open` make a message with an empty role; an empty table gives no rows.
"""

from __future__ import annotations

import hashlib
import re
from collections.abc import Iterator

import pyarrow as pa
from pyspark.sql import DataFrame, Window
from pyspark.sql import functions as F

from .shared import tidied

START, END, TRAINED = "<|im_start|>", "<|im_end|>", "assistant"
_RENDERED = "conv_id long, n long, start long, loss_start long, loss_end long, formatted string"
_DIGEST = "conv_id long, n_turns long, turns_sha256 string, loss_chars long, loss_sha256 string, formatted_chars long"


def escape(text: str) -> str:
    return re.sub(r"<(\\*)\|", r"<\\\1|", text)


def unescape(text: str) -> str:
    return re.sub(r"<\\(\\*)\|", r"<\1|", text)


def escape_role(role: str) -> str:
    return escape(role.replace("\\", "\\\\").replace("\n", "\\n"))


def unescape_role(role: str) -> str:
    return re.sub(r"\\(.)", lambda m: "\n" if m[1] == "n" else m[1], unescape(role), flags=re.DOTALL)


#: Histories that events_of gives to messages.
PLAIN, EDITED, REGENERATED, DELETED = range(4)
STRIDE = 1 << 24  # events of a message


def events_of(messages: DataFrame, delta_chars: int = 512) -> DataFrame:
    """Final messages (conv_id, turn, role, text) as the log that a streaming server would have written: conv_id, seq,
    message, kind, text. Folding it gives the messages again."""
    base = messages.select("conv_id", "turn", F.monotonically_increasing_id().alias("message"), F.coalesce("role", F.lit("")).alias("role"), F.coalesce("text", F.lit("")).alias("text"))
    place = F.row_number().over(Window.partitionBy("conv_id").orderBy(F.col("turn").asc_nulls_first(), "role", "text", "message")) - 1
    base = base.select("conv_id", "message", "role", "text", place.cast("long").alias("place")).withColumn("history", F.pmod(F.xxhash64("conv_id", "place"), F.lit(4)))
    pieces = F.greatest(F.lit(1), F.ceil(F.length("text") / delta_chars)).cast("int")
    of = lambda kind, text, message=F.col("message"): F.struct(message.alias("message"), F.lit(kind).alias("kind"), text.alias("text"))
    drafts = lambda *kinds: F.array(*kinds)
    other, draft = -F.col("message") - 1, F.concat(F.lit("a draft of "), F.substring("text", 1, 40))
    begun, first = of("open", F.col("role")), F.substring("text", 1, delta_chars)
    deltas = F.transform(F.sequence(F.lit(0), pieces - 1), lambda k: of("delta", F.substring("text", k * delta_chars + 1, F.lit(delta_chars))))
    answer = [of("open", F.lit("user"), other), of("delta", F.lit("about that draft"), other)]
    told = (
        F.when(F.col("history") == EDITED, F.concat(drafts(begun, of("delta", draft), of("edit", first)), F.slice(deltas, 2, pieces)))
        .when(F.col("history") == REGENERATED, F.concat(drafts(begun, of("delta", draft), *answer, of("regenerate", F.lit(None).cast("string"))), deltas))
        .when(F.col("history") == DELETED, F.concat(drafts(begun), deltas, drafts(*answer, of("delete", F.lit(None).cast("string"), other))))
        .otherwise(F.concat(drafts(begun), deltas))
    )
    rows = base.select("conv_id", "place", F.posexplode(told).alias("k", "event"))
    return rows.select("conv_id", (F.col("place") * STRIDE + F.col("k")).alias("seq"), "event.message", "event.kind", "event.text")


def fold(events: DataFrame) -> DataFrame:
    """Messages that stand at the end of the log, but for those that a regeneration drops: conv_id, message, role, text,
    first_seq, last_seq, regenerated (the last time, or null)."""
    e = F.col("e")
    last = lambda *kinds: F.array_max(F.transform(F.filter(e, lambda x: x["kind"].isin(*kinds)), lambda x: x["seq"]))
    told = events.groupBy("conv_id", "message").agg(F.array_sort(F.collect_list(F.struct("seq", "kind", "text"))).alias("e"))
    text = F.array_join(F.transform(F.filter(e, lambda x: (x["seq"] >= F.col("reset")) & x["kind"].isin("delta", "edit")), lambda x: F.coalesce(x["text"], F.lit(""))), "")
    opened = F.filter(e, lambda x: x["kind"] == "open")
    return (
        told.where(~F.exists("e", lambda x: x["kind"] == "delete")).withColumn("reset", F.coalesce(last("edit", "regenerate"), e[0]["seq"]))
        .select("conv_id", "message", F.coalesce(F.try_element_at(opened, F.lit(-1))["text"], F.lit("")).alias("role"), text.alias("text"), e[0]["seq"].alias("first_seq"), F.element_at(e, -1)["seq"].alias("last_seq"), last("regenerate").alias("regenerated"))
    )


def _render(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
    conv, begun, n, at, cut = None, False, 0, 0, None
    for batch in batches:
        out = []
        for conv_id, role, text, last_seq, regenerated in zip(*(batch.column(k).to_pylist() for k in ("conv_id", "role", "text", "last_seq", "regenerated"))):
            if not begun or conv_id != conv:
                conv, begun, n, at, cut = conv_id, True, 0, 0, None
            if cut is not None and last_seq < cut:
                continue
            if regenerated is not None:
                cut = regenerated if cut is None else max(cut, regenerated)
            head = f"{START}{escape_role(role)}\n"
            body = escape(text)
            formatted = f"{head}{body}{END}\n"
            trained = role == TRAINED
            a = at + len(head)
            out.append((conv_id, n, at, a if trained else None, a + len(body) if trained else None, formatted))
            n, at = n + 1, at + len(formatted)
        kinds = [pa.int64()] * 5 + [pa.string()]
        yield pa.RecordBatch.from_arrays([pa.array(c, k) for c, k in zip(zip(*out) if out else [()] * 6, kinds)], names=["conv_id", "n", "start", "loss_start", "loss_end", "formatted"])


def render(messages: DataFrame) -> DataFrame:
    """One row per message, in order within its conversation: its text starts at `start` of the formatted conversation."""
    dealt = messages.repartition("conv_id").sortWithinPartitions("conv_id", "first_seq", "message")
    return dealt.select("conv_id", "role", "text", "last_seq", "regenerated").mapInArrow(tidied(_render), _RENDERED)


def format_conversations(events: DataFrame) -> DataFrame:
    return render(fold(events))


def parse(formatted: str) -> tuple[str, str]:
    """Role and text of one rendered message."""
    if not formatted.startswith(START) or not formatted.endswith(END + "\n"):
        raise ValueError("not a rendered message")
    inner = formatted[len(START) : -len(END) - 1]
    if START in inner or END in inner:
        raise ValueError("a control string isn't escaped")
    role, _, text = inner.partition("\n")
    return unescape_role(role), unescape(text)


def _digest(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
    state = None

    def done() -> tuple:
        return state["conv"], state["n"], state["turns"].hexdigest(), state["loss_chars"], state["loss"].hexdigest(), state["chars"]

    for batch in batches:
        out = []
        for conv, start, a, b, formatted in zip(*(batch.column(k).to_pylist() for k in ("conv_id", "start", "loss_start", "loss_end", "formatted"))):
            if state is None or state["conv"] != conv:
                if state:
                    out.append(done())
                state = {"conv": conv, "n": 0, "turns": hashlib.sha256(), "loss_chars": 0, "loss": hashlib.sha256(), "chars": 0}
            if start != state["chars"]:
                raise ValueError("rendered messages are out of order")
            role, text = parse(formatted)
            state["turns"].update(f"{role}\n{text}\n".encode())
            if a is not None:
                trained = unescape(formatted[a - start : b - start])
                state["loss_chars"] += len(trained)
                state["loss"].update(trained.encode())
            state["n"] += 1
            state["chars"] += len(formatted)
        yield pa.RecordBatch.from_arrays([pa.array(c) if c else pa.array([], k) for c, k in zip(zip(*out) if out else [()] * 6, [pa.int64(), pa.int64(), pa.string(), pa.int64(), pa.string(), pa.int64()])], names=["conv_id", "n_turns", "turns_sha256", "loss_chars", "loss_sha256", "formatted_chars"])
    if state:
        kinds = [pa.int64(), pa.int64(), pa.string(), pa.int64(), pa.string(), pa.int64()]
        yield pa.RecordBatch.from_arrays([pa.array([v], k) for v, k in zip(done(), kinds)], names=["conv_id", "n_turns", "turns_sha256", "loss_chars", "loss_sha256", "formatted_chars"])


def digests(rendered: DataFrame) -> DataFrame:
    """Per conversation, what its rendered text says when parsed again. rendered: sorted, as render() returns it."""
    return rendered.mapInArrow(tidied(_digest), _DIGEST)
