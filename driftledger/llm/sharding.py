"""Sharding by jump consistent hashing, in built-in expressions only.

The key seeds a 64-bit linear congruential sequence; each step jumps to the next shard
count at which the key would move, and the last jump below ``n_shards`` is its shard. So
one more shard takes rows only into itself, and no ring table is kept. ANSI mode forbids
64-bit overflow, so a state is held as two 32-bit words whose products fit in 64 bits.

Cases: a null key counts as 0; an empty or null text has size 1; equal keys share a
shard; equal rows get adjacent slots; an empty table gives no rows. Columns of the input
that bear the name of an added column are replaced.
"""

from __future__ import annotations

from pyspark.sql import Column, DataFrame, Window
from pyspark.sql import functions as F

# Fixed values of the published jump hash: the multiplier 2862933555777941757, the increment 1 and 2^31.
MULTIPLIER = 2862933555777941757
INCREMENT = 1
SPAN = float(1 << 31)

WORD = 0xFFFFFFFF
#: Steps taken before the rare longer walks continue in a second, exact pass.
FIRST_STEPS = 24
#: Sub-buckets of a shard within which slots are counted; a shard's rows never meet in one task.
SLOT_BUCKETS = 256


def _long(x: int) -> Column:
    return F.lit(x).cast("long")


def _next_words(h: Column, l: Column) -> tuple[Column, Column]:
    """High and low words of (h * 2^32 + l) * MULTIPLIER + INCREMENT modulo 2^64."""
    ch, cl = MULTIPLIER >> 32, MULTIPLIER & WORD
    low = l.bitwiseAND(_long(0xFFFF)) * _long(cl)
    mid = F.shiftrightunsigned(l, 16) * _long(cl)
    bottom = low + F.shiftleft(mid.bitwiseAND(_long(0xFFFF)), 16) + _long(INCREMENT)
    cross = h.bitwiseAND(_long(0xFFFF)) * _long(cl) + F.shiftleft((F.shiftrightunsigned(h, 16) * _long(cl & 0xFFFF)).bitwiseAND(_long(WORD)), 16)
    top = F.shiftrightunsigned(bottom, 32) + F.shiftrightunsigned(mid, 16) + cross + (l * _long(ch)).bitwiseAND(_long(WORD))
    return top.bitwiseAND(_long(WORD)), bottom.bitwiseAND(_long(WORD))


def _walk(state: Column, n_shards: int, steps: Column) -> Column:
    """Take up to ``steps`` jumps from ``state`` (h, l, shard, ahead) while ``ahead`` is below ``n_shards``."""

    def jump(s: Column, _: Column) -> Column:
        h, l = _next_words(s["h"], s["l"])
        ahead = F.floor((s["ahead"] + 1) * (F.lit(SPAN) / (F.shiftrightunsigned(h, 1) + 1))).cast("long")
        return F.when(s["ahead"] < n_shards, F.struct(h.alias("h"), l.alias("l"), s["ahead"].alias("shard"), ahead.alias("ahead"))).otherwise(s)

    return F.aggregate(steps, state, jump)


def jump_state(key: Column, n_shards: int) -> Column:
    """Struct with ``shard`` (0 to n_shards - 1) and ``ahead``, the shard count beyond which the key moves next."""
    key = F.coalesce(key.cast("long"), _long(0))
    start = F.struct(
        F.shiftrightunsigned(key, 32).alias("h"), key.bitwiseAND(_long(WORD)).alias("l"), _long(-1).alias("shard"), _long(0).alias("ahead")
    )
    first = _walk(start, n_shards, F.sequence(F.lit(1), F.lit(min(FIRST_STEPS, n_shards))))
    if n_shards <= FIRST_STEPS:
        return first
    rest = F.when(first["ahead"] < n_shards, F.sequence(F.lit(1), F.lit(n_shards))).otherwise(F.array().cast("array<int>"))
    return _walk(first, n_shards, rest)


def with_shard(df: DataFrame, key: str, n_shards: int, *, shard: str = "shard", grown: str = "grown_shard") -> DataFrame:
    """Add each row's shard among ``n_shards`` and among one more. No shuffle."""
    if n_shards < 1:
        raise ValueError("n_shards must be at least 1")
    state = F.col("__jump")
    return (
        df.withColumn("__jump", jump_state(F.col(key), n_shards))
        .withColumn(shard, state["shard"].cast("int"))
        .withColumn(grown, F.when(state["ahead"] == n_shards, F.lit(n_shards)).otherwise(state["shard"]).cast("int"))
        .drop("__jump")
    )


def with_slot(df: DataFrame, key: str, order: list[str], n_shards: int, *, shard: str = "shard", slot: str = "slot") -> DataFrame:
    """Number the rows of each shard without gaps from 0.

    Rows are counted by shard and sub-bucket (at most n_shards * SLOT_BUCKETS sums, hence
    broadcast), and numbered inside a sub-bucket only.
    """
    _, low = _next_words(F.shiftrightunsigned(F.coalesce(F.col(key).cast("long"), _long(0)), 32), F.coalesce(F.col(key).cast("long"), _long(0)).bitwiseAND(_long(WORD)))
    rows = df.withColumn("__sub", F.shiftrightunsigned(low, 16).bitwiseAND(_long(SLOT_BUCKETS - 1)).cast("int"))
    before = Window.partitionBy("__s").orderBy("__u").rowsBetween(Window.unboundedPreceding, -1)
    starts = (
        rows.groupBy(F.col(shard).alias("__s"), F.col("__sub").alias("__u")).agg(F.count(F.lit(1)).alias("__n"))
        .withColumn("__start", F.coalesce(F.sum("__n").over(before), F.lit(0))).drop("__n")
    )
    inside = Window.partitionBy(shard, "__sub").orderBy(*[F.col(c).asc_nulls_first() for c in order])
    return (
        rows.withColumn("__at", F.row_number().over(inside) - 1)
        .join(F.broadcast(starts), (F.col(shard) == F.col("__s")) & (F.col("__sub") == F.col("__u")))
        .withColumn(slot, F.col("__start") + F.col("__at"))
        .drop("__sub", "__at", "__s", "__u", "__start")
    )


def shard_documents(docs: DataFrame, n_shards: int = 16) -> DataFrame:
    """Digest of every document's place: size, checksum, shard, slot and shard after growth by one."""
    rows = docs.select(
        F.col("doc_id").cast("long").alias("doc_id"),
        (F.coalesce(F.octet_length("text"), F.lit(0)) + 1).cast("long").alias("size"),
        F.crc32(F.coalesce(F.col("text"), F.lit("")).cast("binary")).alias("text_crc32"),
        F.lit("key").alias("law"),
    )
    return with_slot(with_shard(rows, "doc_id", n_shards), "doc_id", ["doc_id", "size", "text_crc32"], n_shards).select(
        "doc_id", "size", "text_crc32", "law", "shard", "slot", "grown_shard"
    )


def write_shards(df: DataFrame, key: str, n_shards: int, path: str) -> None:
    """Write whole rows, one folder for each shard; a shard's files are written by many tasks."""
    with_shard(df, key, n_shards).drop("grown_shard").write.partitionBy("shard").parquet(path)
