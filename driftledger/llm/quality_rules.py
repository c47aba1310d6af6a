"""Quality rules: cross-document line frequency, after per-document base rules.

Lines are normalised (A-Z lower-cased, ASCII white space collapsed) and hashed; for each
host the distinct documents that carry a line are counted, exact copies of a text once.
A line in more than ``max(min_docs, min(share * documents of the host, max_docs))``
documents is removed from every document of that host, and a document that loses more than
``max_lost`` of its words is rejected. ``max_docs`` keeps the limit from growing with the
host: from 500 texts on, a line's verdict depends on its documents alone. Counts run as two aggregations that combine before the shuffle, so a
line, text or host with a third of all rows never meets in one task.

Cases: null text counts as empty; a null host is a host of its own; empty lines are never
counted or removed; empty tables give no rows; repeated rows are judged alike, since the
verdict depends on host and text only; very long texts are read as a whole; columns of the
input keep their names and values whatever they are called.
"""

from __future__ import annotations

from collections import Counter
from collections.abc import Iterator

import pyarrow as pa
import xxhash
from pyspark.sql import Column, DataFrame
from pyspark.sql import functions as F

from driftledger.llm.shared import broadcast_if, lean, materialize, settle

SYMBOLS = "#*$%&|<>"
SPACES = " \t\n\x0b\x0c\r"
MIN_WORDS = 50
MAX_REPEAT_PERCENT = 50
MIN_DOCS = 20
SHARE = 0.05
#: The share's limit at 500 texts of a host; no host's limit is above it.
MAX_DOCS = 25
MAX_LOST = 0.5
NO_HOST = "\x00"

_STATS = ["n_words", "word_chars", "n_symbols", "n_dup_lines", "n_repeat_words"]


def line_hash(normal: bytes) -> int:
    """The hash that the built-in ``xxhash64`` gives, so that lines are told again without Python."""
    h = xxhash.xxh64_intdigest(normal, 42)
    return h - (1 << 64) if h >> 63 else h


def repeated_words(words: list[bytes]) -> int:
    """Positions covered by a 3-word window that the text holds at least twice."""
    windows = list(zip(words, words[1:], words[2:]))
    if len(set(windows)) == len(windows):
        return 0
    times = Counter(windows)
    covered, upto = 0, 0
    for i, w in enumerate(windows):
        if times[w] > 1:
            covered += i + 3 - max(i, upto)
            upto = i + 3
    return covered


def profile_text(text: str) -> tuple[list[int], list[int], list[int]]:
    """Base statistics, then the distinct lines' hashes and the words each takes up."""
    raw = text.encode("utf-8", "surrogatepass")
    words = raw.split()
    seen: set[bytes] = set()
    dup = 0
    lines: dict[int, int] = {}
    for line in raw.split(b"\n"):
        if line and (parts := line.split()):
            if line in seen:
                dup += 1
            seen.add(line)
            key = line_hash(b" ".join(parts).lower())
            lines[key] = lines.get(key, 0) + len(parts)
    stats = [len(words), len(text) - sum(map(text.count, SPACES)), sum(map(text.count, SYMBOLS)), dup, repeated_words(words)]
    return stats, list(lines), list(lines.values())


def _profile_batches(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
    for batch in batches:
        for start in range(0, batch.num_rows, 500):
            part = batch.slice(start, 500)
            found = [profile_text(t or "") for t in part.column("__text").to_pylist()]
            cols = [part.column(i) for i, name in enumerate(part.schema.names) if name != "__text"]
            names = [name for name in part.schema.names if name != "__text"]
            cols += [pa.array([f[0][i] for f in found], pa.int64()) for i in range(len(_STATS))]
            cols += [pa.array([f[1] for f in found], pa.list_(pa.int64())), pa.array([f[2] for f in found], pa.list_(pa.int32()))]
            yield pa.RecordBatch.from_arrays(cols, [*names, *_STATS, "__lines", "__line_words"])


def profile(docs: DataFrame, *, id_col: str = "doc_id", text_col: str = "text", host_col: str = "source") -> DataFrame:
    """One row for each document: id, host, two hashes of the text, base statistics, line hashes."""
    rows = docs.select(
        F.col(id_col).cast("long").alias("doc_id"),
        F.coalesce(F.col(host_col).cast("string"), F.lit(NO_HOST)).alias("__host"),
        F.xxhash64(F.coalesce(text_col, F.lit(""))).alias("__k1"),
        F.hash(F.coalesce(text_col, F.lit(""))).alias("__k2"),
        F.col(text_col).alias("__text"),
    )
    schema = "doc_id long, __host string, __k1 long, __k2 int, " + "".join(f"{s} long, " for s in _STATS) + "__lines array<long>, __line_words array<int>"
    return rows.mapInArrow(lean(_profile_batches), schema)


def frequent_lines(profiled: DataFrame, min_docs: int = MIN_DOCS, share: float = SHARE, max_docs: int = MAX_DOCS) -> DataFrame:
    """(host, line hash) of the lines above their host's limit."""
    hosts = profiled.groupBy("__host", "__k1", "__k2").agg(F.lit(1)).groupBy("__host").agg(F.count(F.lit(1)).alias("__docs"))
    counted = (
        profiled.select("__host", "__k1", "__k2", F.explode("__lines").alias("__line"))
        .groupBy("__host", "__line", "__k1", "__k2").agg(F.lit(1))
        .groupBy("__host", "__line").agg(F.count(F.lit(1)).alias("__n"))
        .where(F.col("__n") > min_docs)
    )
    return counted.join(hosts, "__host").where(F.col("__n") > F.least(F.col("__docs") * share, F.lit(float(max_docs)))).select("__host", "__line")


def judge(
    docs: DataFrame, *, id_col: str = "doc_id", text_col: str = "text", host_col: str = "source",
    min_docs: int = MIN_DOCS, share: float = SHARE, max_docs: int = MAX_DOCS, max_lost: float = MAX_LOST,
) -> tuple[DataFrame, DataFrame]:
    """(profiled documents with verdicts, host and text hashes with the lines to remove)."""
    profiled = materialize(profile(docs, id_col=id_col, text_col=text_col, host_col=host_col), "lines")
    frequent = materialize(frequent_lines(profiled, min_docs, share, max_docs), "frequent")
    frequent = broadcast_if(frequent, frequent.count(), 48)
    losses = (
        profiled.select("__host", "__k1", "__k2", F.explode(F.arrays_zip("__lines", "__line_words")).alias("__l"))
        .select("__host", "__k1", "__k2", F.col("__l.__lines").alias("__line"), F.col("__l.__line_words").alias("__w"))
        .join(frequent, ["__host", "__line"])
        .groupBy("__host", "__k1", "__k2", "__line").agg(F.first("__w").cast("long").alias("__w"))
        .groupBy("__host", "__k1", "__k2").agg(F.sum("__w").alias("n_removed_words"), F.collect_list("__line").alias("__drop"))
    )
    base_failed = (F.col("n_words") < MIN_WORDS) | (F.col("n_repeat_words") * 100 > F.col("n_words") * MAX_REPEAT_PERCENT)
    verdicts = (
        profiled.drop("__lines", "__line_words").join(losses.drop("__drop"), ["__host", "__k1", "__k2"], "left")
        .withColumn("n_removed_words", F.coalesce("n_removed_words", F.lit(0)))
        .withColumn("base_failed", base_failed)
        .withColumn("kept", ~F.col("base_failed") & (F.col("n_removed_words") <= F.col("n_words") * max_lost))
    )
    return verdicts, losses


def verdicts(docs: DataFrame, **params) -> DataFrame:
    """One row for each document with its base statistics and verdict."""
    return judge(docs, **params)[0].select("doc_id", *_STATS, "base_failed", "n_removed_words", "kept")


def without_lines(text: Column, drop: Column) -> Column:
    """A text without the lines whose hash, once normalised, is in ``drop``; a null ``drop`` leaves it as it is."""

    def stays(line: Column) -> Column:
        normal = F.trim(F.regexp_replace(F.translate(line, "ABCDEFGHIJKLMNOPQRSTUVWXYZ", "abcdefghijklmnopqrstuvwxyz"), r"[\x20\x09-\x0D]+", " "))
        return (normal == "") | ~F.array_contains(drop, F.xxhash64(normal))

    return F.when(drop.isNull(), text).otherwise(F.array_join(F.filter(F.split(text, "\n", -1), stays), "\n"))


def filter_documents(docs: DataFrame, *, text_col: str = "text", host_col: str = "source", n_chars_col: str = "n_chars", **params) -> DataFrame:
    """The kept documents, without their hosts' frequent lines; columns as in ``docs``."""
    judged, losses = judge(docs, text_col=text_col, host_col=host_col, **params)
    judged = judged.where(~F.col("kept")).select("__host", "__k1", "__k2").distinct().withColumn("__out", F.lit(True)).join(
        losses.select("__host", "__k1", "__k2", "__drop"), ["__host", "__k1", "__k2"], "full_outer"
    )
    decided = materialize(judged, "verdicts")
    settle(docs.sparkSession)
    n, n_lines = decided.agg(F.count(F.lit(1)), F.coalesce(F.sum(F.greatest(F.size("__drop"), F.lit(0))), F.lit(0))).first()
    decided = broadcast_if(decided, n, 128 + 8 * -(-n_lines // max(n, 1)))
    names = docs.columns
    own = docs.select(
        F.struct(*(F.col(f"`{c}`") for c in names)).alias("__doc"), F.coalesce(F.col(host_col).cast("string"), F.lit(NO_HOST)).alias("__host"),
        F.xxhash64(F.coalesce(text_col, F.lit(""))).alias("__k1"), F.hash(F.coalesce(text_col, F.lit(""))).alias("__k2"),
    )
    of = lambda c: F.col(f"__doc.`{c}`")
    left = own.join(decided, ["__host", "__k1", "__k2"], "left").where(F.col("__out").isNull()).withColumn("__text", without_lines(of(text_col), F.col("__drop")))
    made = {text_col: F.col("__text")}
    if n_chars_col in names:
        made[n_chars_col] = F.when(F.col("__drop").isNull(), of(n_chars_col)).otherwise(F.length("__text").cast(docs.schema[n_chars_col].dataType))
    return left.select(*(made.get(c, of(c)).alias(c) for c in names))
