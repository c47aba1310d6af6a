"""Chat formatting by prefix-target expansion.

Every assistant turn becomes an example of its own: the text of all turns before it and of
its own, and the span of its reply, which alone is under the loss mask. Turns after the
last reply (or of a conversation without replies) form a last example without loss, so
that the output holds every turn.

A turn is ``<s>[ROLE]role[/ROLE]text</s>``. Inside roles and texts a control string gets
a backslash after its bracket (one more, if it has some), which reading back removes.

``examples`` is the output, a row for each example in order. ``digests`` reads these rows
back: a conversation's turns from the tail that each example adds to the one before, which
must be its beginning, and the replies from the masks.

Cases: null text or role counts as empty; turns that tie, or repeat, are ordered by role
and text and all kept; a null conversation id is a conversation of its own; an empty table
gives no rows; other columns are ignored. A conversation is read in order in one task,
which holds its text once and hands on a few megabytes of examples at a time, however many
turns it has; its examples together grow with the square of its replies, as the method has
it. An example must fit in one value (2 GB).
"""

from __future__ import annotations

import hashlib
import re
from collections.abc import Iterator

import pyarrow as pa
from pyspark.sql import Column, DataFrame, Window
from pyspark.sql import functions as F

OPEN, ROLE_END, CLOSE = "<s>[ROLE]", "[/ROLE]", "</s>"
_CONTROL = r"(/?(?:s>|ROLE\]|INST\]|SYS\]))"
_UNESCAPE = re.compile(r"([<\[])\\(\\*)" + _CONTROL)
TARGET_ROLE = "assistant"


def escape(text: Column) -> Column:
    return F.regexp_replace(text, r"([<\[])(\\*)" + _CONTROL, r"$1\\$2$3")


def unescape(text: str) -> str:
    return _UNESCAPE.sub(r"\1\2\3", text) if "\\" in text else text


def render(turns: DataFrame, *, conv_col: str = "conv_id", turn_col: str = "turn", role_col: str = "role", text_col: str = "text") -> DataFrame:
    """One row for each turn, in order within its conversation.

    ``piece`` is the rendered turn and ``piece_start`` its offset in the conversation; for
    an example's last turn ``example_end`` is set, and for a reply also ``loss_start`` and
    ``loss_end``, all in code points of the conversation's rendering.
    """
    rows = turns.select(
        F.col(conv_col).alias("conv_id"), F.col(turn_col).alias("turn"),
        F.coalesce(F.col(role_col).cast("string"), F.lit("")).alias("role"), F.coalesce(F.col(text_col).cast("string"), F.lit("")).alias("text"),
    )
    order = Window.partitionBy("conv_id").orderBy("turn", "role", "text")
    head = F.concat(F.lit(OPEN), escape(F.col("role")), F.lit(ROLE_END))
    piece = F.concat(head, escape(F.col("text")), F.lit(CLOSE))
    size = F.length("piece").cast("long")
    return (
        rows.withColumn("piece", piece).withColumn("__head", F.length(head).cast("long"))
        .withColumn("piece_start", F.coalesce(F.sum(size).over(order.rowsBetween(Window.unboundedPreceding, -1)), F.lit(0)))
        .withColumn("pos", F.row_number().over(order) - 1)
        .withColumn("__last", F.lead("piece").over(order).isNull())
        .withColumn("__reply", F.col("role") == TARGET_ROLE)
        .select(
            "conv_id", "pos", "piece", "piece_start",
            F.when(F.col("__reply") | F.col("__last"), F.col("piece_start") + size).alias("example_end"),
            F.when(F.col("__reply"), F.col("piece_start") + F.col("__head")).alias("loss_start"),
            F.when(F.col("__reply"), F.col("piece_start") + size - len(CLOSE)).alias("loss_end"),
        )
    )


def _expand(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
    """Rendered turns, in order, as examples; what is ready is handed on every few megabytes."""
    names = [c.split()[0] for c in _EXAMPLE.split(", ")]
    kinds = [pa.int64(), pa.int64(), pa.int64(), pa.string(), pa.int64(), pa.int64()]
    ready: list[tuple] = []
    size, text, fresh, example = 0, "", [], 0

    def packed() -> pa.RecordBatch:
        return pa.RecordBatch.from_arrays([pa.array([r[i] for r in ready], k) for i, k in enumerate(kinds)], names)

    for batch in batches:
        for conv_id, pos, piece, end, loss_start, loss_end in zip(*(batch.column(c).to_pylist() for c in ("conv_id", "pos", "piece", "example_end", "loss_start", "loss_end"))):
            if pos == 0:
                text, fresh, example = "", [], 0
            fresh.append(piece)
            if end is None:
                continue
            text += "".join(fresh)
            fresh = []
            ready.append((conv_id, example, pos + 1, text, loss_start, loss_end))
            example, size = example + 1, size + len(text)
            if size > _READY_CHARS:
                yield packed()
                ready, size = [], 0
    if ready:
        yield packed()


_READY_CHARS = 1 << 21
_EXAMPLE = "conv_id long, example long, n_turns long, text string, loss_start long, loss_end long"


def _in_order(turns: DataFrame, **cols) -> DataFrame:
    return render(turns, **cols).withColumn("conv_id", F.col("conv_id").cast("long")).sortWithinPartitions("conv_id", "pos")


def examples(turns: DataFrame, **cols) -> DataFrame:
    """One row for each example: its whole text and the span of its reply (null in an example without loss), in code points."""
    return _in_order(turns, **cols).mapInArrow(_expand, _EXAMPLE)


def example_texts(rendered: DataFrame) -> DataFrame:
    """The same from the rendered turns, by a window: for conversations whose examples together fit in a task's memory."""
    upto = Window.partitionBy("conv_id").orderBy("pos").rowsBetween(Window.unboundedPreceding, Window.currentRow)
    return (
        rendered.withColumn("text", F.concat_ws("", F.collect_list("piece").over(upto)))
        .where(F.col("example_end").isNotNull())
        .select("conv_id", F.col("pos").alias("example"), "text", "loss_start", "loss_end")
    )


_TURN = re.compile(re.escape(OPEN) + r"(.*?)" + re.escape(ROLE_END) + r"(.*?)" + re.escape(CLOSE), re.S)


class _Reader:
    """Reads one conversation's examples in order and sums up what they hold.

    An example must begin with the one before it, its tail must be whole turns, and its
    mask must cover the last of them and nothing else.
    """

    def __init__(self, conv_id):
        self.conv_id, self.turns, self.loss_chars, self.chars, self.before = conv_id, 0, 0, 0, ""
        self.every, self.loss = hashlib.sha256(), hashlib.sha256()

    def read(self, text: str, n_turns: int, loss_start, loss_end) -> None:
        if not text.startswith(self.before):
            raise ValueError("an example lacks its context")
        at, role, content = len(self.before), "", ""
        while at < len(text):
            m = _TURN.match(text, at)
            if not m:
                raise ValueError("not a rendered turn")
            role, content, at = unescape(m.group(1)), unescape(m.group(2)), m.end()
            self.turns += 1
            self.every.update(f"{role}\n{content}\n".encode())
        if self.turns != n_turns:
            raise ValueError("an example lacks a turn")
        if loss_start is not None:
            reply = unescape(text[loss_start:loss_end])
            if reply != content or role != TARGET_ROLE or loss_end + len(CLOSE) != len(text):
                raise ValueError("the mask is not the reply")
            self.loss_chars += len(reply)
            self.loss.update(reply.encode())
        self.chars += len(text)
        self.before = text

    def row(self) -> tuple:
        return self.conv_id, self.turns, self.every.hexdigest(), self.loss_chars, self.loss.hexdigest(), self.chars


_DIGEST = "conv_id long, n_turns long, turns_sha256 string, loss_chars long, loss_sha256 string, formatted_chars long"


def _read_back(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
    names = [x.split()[0] for x in _DIGEST.split(", ")]
    now: _Reader | None = None

    def packed(rows: list[tuple]) -> pa.RecordBatch:
        kinds = [pa.int64(), pa.int64(), pa.string(), pa.int64(), pa.string(), pa.int64()]
        return pa.RecordBatch.from_arrays([pa.array([r[i] for r in rows], k) for i, k in enumerate(kinds)], names)

    for batch in batches:
        done = []
        for conv_id, example, n_turns, text, loss_start, loss_end in zip(*(c.to_pylist() for c in batch.columns)):
            if example == 0:
                if now:
                    done.append(now.row())
                now = _Reader(conv_id)
            now.read(text, n_turns, loss_start, loss_end)
        if done:
            yield packed(done)
    if now:
        yield packed([now.row()])


def _expand_and_read_back(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
    """The rows that ``examples`` puts out, read back as they come, so that only a few megabytes of them exist at a time."""
    return _read_back(_expand(batches))


def digests(turns: DataFrame, **cols) -> DataFrame:
    """One row for each conversation, read back from its examples."""
    return _in_order(turns, **cols).mapInArrow(_expand_and_read_back, _DIGEST)
