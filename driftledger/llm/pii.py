"""Personal data: detection that also sees through disguises, with exact source offsets.

Plain patterns find e-mail addresses, IPv4 addresses, card and phone numbers. Then small
transducers normalise the text (look-alike letters and digits of other scripts, invisible
characters, spelled digits, "at" and "dot" in words or brackets), each keeping for every
output character the source span it came from; the same detectors run on the normalised
text and their spans are mapped back. Disguised finds are added where no plain find of
the kind holds them already; plain finds always stay.

Cases: null text counts as empty and gives no spans; every detector is linear in the
text, also on very long runs of digits or letters, and so is putting their finds together;
repeated rows give equal results; an empty table gives no rows; other columns are ignored,
or kept as they are by ``redact``, whatever they are called.
"""

from __future__ import annotations

import hashlib
import re
from bisect import bisect_right
from collections.abc import Iterator

import pandas as pd
import pyarrow as pa
from pyspark.sql import Column, DataFrame
from pyspark.sql import functions as F
from pyspark.sql.types import ArrayType, BooleanType, IntegerType, StringType, StructType

from driftledger.llm.shared import lean

KINDS = ("email", "ip", "card", "phone")
Span = tuple[str, int, int]

_LOCAL = frozenset("ABCDEFGHIJKLMNOPQRSTUVWXYZabcdefghijklmnopqrstuvwxyz0123456789._%+-")
_DOMAIN = re.compile(r"[A-Za-z0-9-]++(?:\.[A-Za-z0-9-]+)+")
_IP = re.compile(r"(?<![0-9])[0-9]++(?:\.[0-9]++){3}")
_CARD = re.compile(r"[0-9](?:[ -]?[0-9])+")
_PHONE = re.compile(r"\+[0-9][ ().0-9-]+[0-9]")
_DIGITS = re.compile(r"[0-9]")
_ANY = re.compile(r"[0-9@]")


def emails(text: str) -> list[tuple[int, int]]:
    """Leftmost, non-overlapping; looks left and right of each @ only."""
    found, last, at = [], 0, text.find("@")
    while at >= 0:
        start = at
        while start > last and text[start - 1] in _LOCAL:
            start -= 1
        if start < at and (m := _DOMAIN.match(text, at + 1)):
            found.append((start, m.end()))
            last = m.end()
        at = text.find("@", max(at + 1, last))
    return found


def ips(text: str) -> list[tuple[int, int]]:
    small = lambda part: len(p := part.lstrip("0")) <= 3 and int(p or 0) <= 255
    return [m.span() for m in _IP.finditer(text) if all(map(small, m.group().split(".")))]


def luhn(digits: str) -> bool:
    total = 0
    for i, c in enumerate(reversed(digits)):
        d = ord(c) - 48
        total += d if i % 2 == 0 else (2 * d - 9 if d > 4 else 2 * d)
    return total % 10 == 0


def cards(text: str) -> list[tuple[int, int]]:
    found = []
    for m in _CARD.finditer(text):
        if m.end() - m.start() >= 14:
            digits = m.group().replace(" ", "").replace("-", "")
            if 14 <= len(digits) <= 19 and luhn(digits):
                found.append(m.span())
    return found


def phones(text: str) -> list[tuple[int, int]]:
    if "+" not in text:
        return []
    return [m.span() for m in _PHONE.finditer(text) if 10 <= len(_DIGITS.findall(m.group())) <= 15]


_DETECTORS = dict(zip(KINDS, (emails, ips, cards, phones)))


def plain_spans(text: str) -> list[Span]:
    if not _ANY.search(text):
        return []
    return [(kind, s, e) for kind in KINDS for s, e in _DETECTORS[kind](text)]


def _order(spans: list[Span]) -> list[Span]:
    return sorted(spans, key=lambda x: (x[1], KINDS.index(x[0]), x[2]))


# Look-alikes of ASCII letters in Cyrillic and Greek, and signs that stand for ASCII ones.
_LOOKALIKES = dict(zip("асеоріхуѕјһԁԛԝАВЕКМНОРСТХУЅІЈαορνικΑΒΕΖΗΙΚΜΝΟΡΤΥΧ", "aceopixysjhdqwABEKMHOPCTXYSIJaopvikABEZHIKMNOPTYX"))
_SIGNS = {"．": ".", "。": ".", "․": ".", "﹒": ".", "﹫": "@", "‐": "-", "‑": "-", "‒": "-", "–": "-", "−": "-", " ": " ", " ": " ", " ": " ", " ": " "}
_INVISIBLE = "​‌‍⁠﻿­"
_FULL = {chr(c): chr(c - 0xFEE0) for c in range(0xFF01, 0xFF5F)}
#: First digits of decimal number blocks of other scripts (Arabic, Persian, Devanagari, Bengali, Thai).
_DIGIT_BLOCKS = (0x0660, 0x06F0, 0x0966, 0x09E6, 0x0E50)
_OTHER_DIGITS = {chr(b + i): str(i) for b in _DIGIT_BLOCKS for i in range(10)}
_FOLD = {**_LOOKALIKES, **_FULL, **_SIGNS, **_OTHER_DIGITS}
_FOLDABLE = re.compile("[" + re.escape("".join(_FOLD) + _INVISIBLE) + "]")

_NUMBER_WORDS = {"zero": "0", "oh": "0", "one": "1", "two": "2", "three": "3", "four": "4", "five": "5", "six": "6", "seven": "7", "eight": "8", "nine": "9"}
_NUMBER = "|".join(_NUMBER_WORDS)
#: Spaces before a sign, tried once for each run of spaces, so that long runs stay linear.
_LEAD = "(?:(?<![ ])[ ]++)?"
_SPELLED_RUN = re.compile(rf"(?<![A-Za-z0-9])(?:plus[ -]++)?(?:{_NUMBER}|[0-9])(?:[ -]++(?:(?:dot|point|dash)[ -]*+)?(?:{_NUMBER}|[0-9]+))+(?![A-Za-z])", re.I)
_SPELLED_WORD = re.compile(rf"plus[ -]+|{_LEAD}(?:dot|point|dash)[ ]*|(?:{_NUMBER})", re.I)
_DOT_WORD = r"(?:dot|punto|punkt|point)"
_BRACKET_AT = re.compile(_LEAD + r"(?:\[[ ]?(?:at|@)[ ]?\]|\([ ]?(?:at|@)[ ]?\)|\{[ ]?(?:at|@)[ ]?\}|<(?:at|@)>)[ ]*", re.I)
_BRACKET_DOT = re.compile(_LEAD + rf"(?:\[[ ]?(?:{_DOT_WORD}|\.)[ ]?\]|\([ ]?(?:{_DOT_WORD}|\.)[ ]?\)|\{{[ ]?(?:{_DOT_WORD}|\.)[ ]?\}}|<{_DOT_WORD}>)[ ]*", re.I)
_WORDED = re.compile(r"(?<=[A-Za-z0-9])[ ]+at[ ]+(?=[A-Za-z0-9-]+(?:[ ]+dot[ ]+[A-Za-z0-9-]+)+)", re.I)
_NUMBER_DOT = re.compile(r"(?<=[0-9])[ ]+dot[ ]+(?=[0-9])", re.I)
_WORD_DOT = re.compile(r"(?<=[A-Za-z0-9])[ ]+dot[ ]+(?=[A-Za-z0-9])", re.I)


class Tape:
    """A text under rewriting; ``lo[i]`` and ``hi[i]`` bound the source of character i."""

    def __init__(self, text: str):
        self.text, self.lo, self.hi = text, range(len(text)), range(1, len(text) + 1)

    def rewrite(self, pattern: re.Pattern, put) -> bool:
        """Replace each match by ``put(match)`` (a text, or None to leave it); True if any was replaced."""
        out, lo, hi, at, any_put = [], [], [], 0, False
        for m in pattern.finditer(self.text):
            new = put(m)
            if new is None:
                continue
            any_put = True
            s, e = m.span()
            out += (self.text[at:s], new)
            lo += self.lo[at:s]
            hi += self.hi[at:s]
            lo += [self.lo[s]] * len(new)
            hi += [self.hi[e - 1]] * len(new)
            at = e
        if any_put:
            self.text = "".join((*out, self.text[at:]))
            self.lo, self.hi = [*lo, *self.lo[at:]], [*hi, *self.hi[at:]]
        return any_put


def _spelled(tape: Tape) -> bool:
    """Number words in a run become digits; each keeps its own source span."""
    runs = [m.span() for m in _SPELLED_RUN.finditer(tape.text)]
    if not runs:
        return False
    inside = iter(runs)
    now = [next(inside)]

    def put(m: re.Match) -> str | None:
        while now[0] and m.start() >= now[0][1]:
            now[0] = next(inside, None)
        if not now[0] or m.start() < now[0][0] or m.end() > now[0][1]:
            return None
        word = m.group().strip(" -").lower()
        if word == "plus":
            return "+"
        if word in ("dot", "point"):
            return "."
        return "-" if word == "dash" else _NUMBER_WORDS[word]

    return tape.rewrite(_SPELLED_WORD, put)


def disguised_spans(text: str) -> list[Span]:
    """Spans found after normalisation, in source offsets."""
    tape = Tape(text)
    changed = tape.rewrite(_FOLDABLE, lambda m: _FOLD.get(m.group(), ""))
    if any(c in tape.text for c in "[({<"):
        changed |= tape.rewrite(_BRACKET_AT, lambda m: "@")
        changed |= tape.rewrite(_BRACKET_DOT, lambda m: ".")
    if tape.rewrite(_WORDED, lambda m: "@") or "@" in tape.text:
        changed |= tape.rewrite(_WORD_DOT, lambda m: ".")
    changed |= tape.rewrite(_NUMBER_DOT, lambda m: ".")
    changed |= _spelled(tape)
    if not changed:
        return []
    return [(kind, tape.lo[s], tape.hi[e - 1]) for kind, s, e in plain_spans(tape.text)]


def _outside(base: list[Span], more: set[Span]) -> list[Span]:
    """Those of ``more`` that no plain find of their kind holds. Plain finds of a kind do not overlap, so only the last that begins before counts."""
    starts = {k: [x[1] for x in base if x[0] == k] for k in KINDS}
    ends = {k: [x[2] for x in base if x[0] == k] for k in KINDS}
    out = []
    for kind, s, e in more:
        at = bisect_right(starts[kind], s) - 1
        if at < 0 or ends[kind][at] < e:
            out.append((kind, s, e))
    return out


def spans_of(text: str) -> tuple[list[Span], list[Span]]:
    """(plain spans, all spans), both in order."""
    base = plain_spans(text)
    more = disguised_spans(text)
    if more:
        more = _outside(base, set(more))
    base = _order(base)
    return base, _order(base + more) if more else base


def _line(spans: list[Span]) -> str:
    return ",".join(f"{k}:{s}:{e}" for k, s, e in spans)


def _digest_batches(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
    for batch in batches:
        for start in range(0, batch.num_rows, 1000):
            part = batch.slice(start, 1000)
            found = [spans_of(t or "") for t in part.column(1).to_pylist()]
            counts = [[sum(x[0] == k for x in base) for base, _ in found] for k in KINDS]
            yield pa.RecordBatch.from_arrays(
                [part.column(0), *(pa.array(c, pa.int64()) for c in counts),
                 pa.array([hashlib.sha256(_line(base).encode()).hexdigest() for base, _ in found]), pa.array([_line(every) for _, every in found])],
                ["doc_id", *(f"n_{k}" for k in KINDS), "base_sha256", "spans"],
            )


def digests(docs: DataFrame, *, id_col: str = "doc_id", text_col: str = "text") -> DataFrame:
    """For each document the counts and digest of plain finds, and all spans."""
    rows = docs.select(F.col(id_col).cast("long").alias("doc_id"), F.col(text_col).alias("text"))
    return rows.mapInArrow(lean(_digest_batches), "doc_id long, " + "".join(f"n_{k} long, " for k in KINDS) + "base_sha256 string, spans string")


_SPAN_TYPE = ArrayType(
    StructType().add("kind", StringType()).add("start", IntegerType()).add("end", IntegerType()).add("disguised", BooleanType())
)


@F.pandas_udf(_SPAN_TYPE)
def _spans_udf(texts: pd.Series) -> pd.Series:
    out = []
    for t in texts:
        base, every = spans_of(t or "")
        known = set(base)
        out.append([{"kind": k, "start": s, "end": e, "disguised": (k, s, e) not in known} for k, s, e in every])
    return pd.Series(out, dtype=object)


def span_column(text: Column) -> Column:
    """All spans of a text, as an array of structs with code-point offsets."""
    return _spans_udf(text)


def redact_text(text: str) -> str:
    """Each run of overlapping spans becomes one tag that names its first kind."""
    spans = spans_of(text)[1]
    if not spans:
        return text
    out, at, i = [], 0, 0
    while i < len(spans):
        kind, start, end = spans[i]
        i += 1
        while i < len(spans) and spans[i][1] < end:
            end = max(end, spans[i][2])
            i += 1
        out += (text[at:start], f"[{kind.upper()}]")
        at = end
    return "".join((*out, text[at:]))


@F.arrow_udf(StringType())
def _redact_udf(batches: Iterator[pa.Array]) -> Iterator[pa.Array]:
    def run(texts: Iterator[pa.Array]) -> Iterator[pa.Array]:
        for column in texts:
            parts = [pa.array([None if t is None else redact_text(t) for t in column.slice(at, 500).to_pylist()], pa.string()) for at in range(0, len(column), 500)]
            yield pa.concat_arrays(parts) if parts else pa.array([], pa.string())

    yield from lean(run)(batches)


def redact(docs: DataFrame, *, text_col: str = "text", n_chars_col: str = "n_chars") -> DataFrame:
    """Documents with every found span replaced by a tag; columns as in ``docs``; null texts stay null."""
    out = docs.withColumn(text_col, _redact_udf(F.col(text_col)))
    if n_chars_col in docs.columns:
        out = out.withColumn(n_chars_col, F.when(F.col(text_col).isNull(), F.col(n_chars_col)).otherwise(F.length(text_col).cast(docs.schema[n_chars_col].dataType)))
    return out.select(*docs.columns)
