"""Mixing sources to target weights with a multivariate-hypergeometric splitting tree.

A source's documents are permuted by a seeded hash and cut into blocks. Its target gives
whole passes over the source and a rest, which is met by the first blocks of the
permutation, the last of them in part. The blocks taken of all sources form one urn;
a binary tree over the output shards splits the urn's exact counts, drawing at each node
the left half's share without replacement, so shards get near equal numbers of blocks, in
random but exactly summing mixes. Sources fall into ``GROUPS`` groups by a hash: the tree
splits the groups' counts on the driver, and a task for each group splits its shards'
counts among its sources, which draws from the same distribution. A shard's blocks are
disjoint ranges of each source's permutation, and a shard is shuffled inside by another
hash. A document is in the mix as often as the tree has drawn its block.

What is known for each source fits in one row (passes, cut, shard bounds), so documents
are joined with one small table and their texts are never shuffled. The driver sees sums
over all sources, one row for each group, and a few numbers while targets are shared anew.

Cases: a null source is a source of its own, ordered last; null text has size 0; sources
of size 0 take nothing; rows that repeat (same id and text) are taken alike; very long
texts count by their words like others; an empty table gives no rows; columns of the input
keep their names and values whatever they are called. The same rows and seed give the same
result in any order.
"""

from __future__ import annotations

from fractions import Fraction

import numpy as np
import pandas as pd
from pyspark.sql import Column, DataFrame, Window
from pyspark.sql import functions as F

from driftledger.llm.shared import broadcast_if, materialize, settle

WEIGHTS = (5, 2, 1)
TOTAL_PERCENT = 150
MAX_REPEATS = 2
#: Least documents of a block; a larger table has larger blocks, so that the urn stays one that numpy can draw from.
BLOCK_DOCS = 128
MOST_BLOCKS = 1 << 28
GROUPS = 1024
#: Sources that are ranked in one window.
RANKED_TOGETHER = 100_000
SEED = 20
WORD = r"[^\x20\x09-\x0D]+"
_PLACES = 1 << 53


def _key(source: Column) -> Column:
    return F.coalesce(F.concat(F.lit("s"), source.cast("string")), F.lit("n"))


def _spot(id_col: str, text_col: str, seed: int) -> Column:
    """Place of a row in its source's permutation, a whole number below 2^53."""
    return F.shiftrightunsigned(F.xxhash64(F.lit(seed), F.col(id_col), F.xxhash64(text_col)), 11)


def _block(n_blocks: Column) -> Column:
    return F.floor(F.col("__u") / F.lit(float(_PLACES)) * n_blocks)


def _ranked(sources: DataFrame) -> DataFrame:
    """Number sources by code point, null last: ranges are numbered apart and their sizes added up."""
    n = sources.count()
    parts = max(1, -(-n // RANKED_TOGETHER))
    ranged = materialize(sources.repartitionByRange(parts, F.col("source").asc_nulls_last()).withColumn("__part", F.spark_partition_id()), "ranged")
    starts, at = [], 0
    for row in ranged.groupBy("__part").count().orderBy("__part").collect():  # one row for each range
        starts.append((row["__part"], at))
        at += row["count"]
    inside = Window.partitionBy("__part").orderBy(F.col("source").asc_nulls_last())
    numbered = ranged.withColumn("__n", F.row_number().over(inside) - 1)
    return numbered.join(F.broadcast(ranged.sparkSession.createDataFrame(starts, "__part int, __start long")), "__part").withColumn("__rank", F.col("__n") + F.col("__start")).drop("__part", "__n", "__start")


def targets(sources: DataFrame, weights=WEIGHTS, total_percent: int = TOTAL_PERCENT, max_repeats: int = MAX_REPEATS) -> DataFrame:
    """Add ``target`` to (source, __key, source_size, n_docs): shares by weight under caps.

    The excess of capped sources is shared anew until no share exceeds its cap. Each round
    is one aggregate over the table of sources; the level (share for each weight) is an
    exact fraction, which only rises, so the capped sources only grow in number.
    """
    weight = F.element_at(F.array(*map(F.lit, weights)), (F.col("__rank") % len(weights) + 1).cast("int")).cast("long")
    placed = materialize(_ranked(sources).withColumn("__w", weight).withColumn("__cap", F.col("source_size") * max_repeats), "weighed")
    total = placed.agg(F.coalesce(F.sum("source_size"), F.lit(0)).alias("n")).first()["n"]
    level, capped = Fraction(0), -1
    while True:
        over = F.col("__cap").cast("decimal(38,0)") * F.lit(level.denominator).cast("decimal(38,0)") < F.col("__w").cast("decimal(38,0)") * F.lit(level.numerator).cast("decimal(38,0)")
        row = placed.agg(F.coalesce(F.sum(F.when(over, F.col("__cap"))), F.lit(0)).alias("cap"), F.coalesce(F.sum(F.when(~over, F.col("__w"))), F.lit(0)).alias("w"), F.count(F.when(over, F.lit(1))).alias("n")).first()
        if row["n"] == capped or not row["w"]:
            break
        level, capped = (Fraction(total * total_percent, 100) - row["cap"]) / row["w"], row["n"]
    share = F.col("__w") * F.lit(float(level.numerator)) / F.lit(float(level.denominator))
    return placed.withColumn("target", F.when(over, F.col("__cap").cast("double")).otherwise(F.least(F.col("__cap").cast("double"), share))).drop("__rank", "__w", "__cap")


def split_tree(quotas: np.ndarray, n_shards: int, rng: np.random.Generator) -> np.ndarray:
    """Matrix (source, shard) of block counts; rows sum to ``quotas``, columns differ by one at most."""
    out = np.zeros((len(quotas), n_shards), np.int64)

    def split(counts: np.ndarray, lo: int, hi: int, ends: np.ndarray) -> None:
        if hi - lo == 1:
            out[:, lo] = counts
            return
        mid = (lo + hi) // 2
        take, left = int(ends[mid] - ends[lo]), counts.copy()
        urn = int(counts.sum())
        drawn = np.zeros_like(counts)
        for s in range(len(counts)):  # one source after another, from what is left of the urn
            urn -= int(left[s])
            drawn[s] = rng.hypergeometric(int(left[s]), urn, take) if take and left[s] else 0
            take -= int(drawn[s])
        split(drawn, lo, mid, ends)
        split(counts - drawn, mid, hi, ends)

    total = int(quotas.sum())
    split(quotas.astype(np.int64), 0, n_shards, np.array([total * k // n_shards for k in range(n_shards + 1)]))
    return out


def split_within(quotas: np.ndarray, shards: np.ndarray, rng: np.random.Generator) -> np.ndarray:
    """Matrix (source, shard) for the sources of a group whose shards' counts are known: each shard draws from what is left."""
    out, left = np.zeros((len(quotas), len(shards)), np.int64), quotas.astype(np.int64).copy()
    for k, need in enumerate(shards.tolist()):
        urn = int(left.sum())
        for s in range(len(left)):
            if not need:
                break
            urn -= int(left[s])
            out[s, k] = rng.hypergeometric(int(left[s]), urn, need) if left[s] else 0
            need -= int(out[s, k])
        left -= out[:, k]
    return out


class Mix:
    """A mix of ``docs``: the table of sources, and the copies and shards of documents by it."""

    def __init__(
        self, docs: DataFrame, *, id_col: str = "doc_id", text_col: str = "text", source_col: str = "source", weights=WEIGHTS,
        total_percent: int = TOTAL_PERCENT, max_repeats: int = MAX_REPEATS, n_shards: int = 16, block_docs: int = BLOCK_DOCS, seed: int = SEED,
    ):
        self.docs, self.id_col, self.text_col, self.source_col, self.n_shards, self.seed = docs, id_col, text_col, source_col, n_shards, seed
        self.max_repeats = max_repeats
        sized = docs.select(
            F.col(id_col).alias("doc_id"), F.col(source_col).cast("string").alias("source"), _key(F.col(source_col)).alias("__key"),
            F.coalesce(F.regexp_count(F.col(text_col), F.lit(WORD)), F.lit(0)).cast("long").alias("size"), _spot(id_col, text_col, seed).alias("__u"),
        )
        self.sized = materialize(sized, "sizes")
        sums = self.sized.groupBy("source", "__key").agg(F.sum("size").alias("source_size"), F.count(F.lit(1)).alias("n_docs"))
        planned = targets(materialize(sums, "sources"), weights, total_percent, max_repeats)
        n_docs = planned.agg(F.coalesce(F.sum("n_docs"), F.lit(0)), F.coalesce(F.max("n_docs"), F.lit(0))).first()
        block_docs = max(block_docs, -(-n_docs[0] * max_repeats // MOST_BLOCKS))
        plan = (
            planned
            .withColumn("passes", F.when(F.col("source_size") > 0, F.least(F.lit(max_repeats), F.floor(F.col("target") / F.col("source_size")))).otherwise(0).cast("int"))
            .withColumn("__rest", F.greatest(F.lit(0.0), F.col("target") - F.col("passes") * F.col("source_size")))
            .withColumn("n_blocks", F.ceil(F.col("n_docs") / block_docs).cast("long"))
        )
        plan = materialize(plan, "targets")
        cut = self._cuts(plan, n_docs[1])
        settle(docs.sparkSession)
        self.sources = self._with_bounds(plan.join(cut, "__key", "left").withColumn("cut", F.coalesce("cut", F.lit(0).cast("long"))))

    def _cuts(self, plan: DataFrame, most_docs: int) -> DataFrame:
        """(source key, cut): rows whose place is below the cut are taken once more.

        The place where a source's rest is met is found digit by digit: of the 1,024 cells
        that the last cell is cut into, the one whose running sum passes the rest. When a
        cell holds a block or so, its rows decide, one place at a time.
        """
        need = plan.where(F.col("__rest") > 0).select("__key", "__rest", F.lit(0).cast("long").alias("__cell"), F.lit(0).cast("long").alias("__start"))
        n, bits = need.count(), 53
        while most_docs > BLOCK_DOCS and bits > 3:
            most_docs, bits = -(-most_docs // 1024), bits - 10
            inside = self.sized.join(broadcast_if(need, n, 128), "__key").where(F.shiftrightunsigned("__u", bits + 10) == F.col("__cell"))
            cells = inside.groupBy("__key", F.shiftrightunsigned("__u", bits).alias("__sub")).agg(F.sum("size").alias("__sum"), F.first("__rest").alias("__rest"), F.first("__start").alias("__start"))
            before = F.col("__start") + F.coalesce(F.sum("__sum").over(Window.partitionBy("__key").orderBy("__sub").rowsBetween(Window.unboundedPreceding, -1)), F.lit(0))
            reached = cells.withColumn("__before", before).where(F.col("__before") <= F.col("__rest"))
            last = reached.groupBy("__key").agg(F.max("__sub").alias("__cell"), F.max_by("__before", "__sub").alias("__start"), F.first("__rest").alias("__rest"))
            need = materialize(last.select("__key", "__rest", "__cell", "__start"), "cells")
        rows = self.sized.join(broadcast_if(need, n, 128), "__key").where(F.shiftrightunsigned("__u", bits) == F.col("__cell"))
        places = rows.groupBy("__key", "__u").agg(F.sum("size").alias("__sum"), F.first("__rest").alias("__rest"), F.first("__start").alias("__start"))
        upto = F.sum("__sum").over(Window.partitionBy("__key").orderBy("__u").rowsBetween(Window.unboundedPreceding, Window.currentRow))
        middle = F.col("__start") + upto - F.col("__sum") / 2
        return places.withColumn("__mid", middle).groupBy("__key").agg(
            F.coalesce(F.min(F.when(F.col("__mid") > F.col("__rest"), F.col("__u"))), F.max("__u") + 1).alias("cut"))

    def _with_bounds(self, plan: DataFrame) -> DataFrame:
        """Add ``bounds``: after the blocks of how many units of its permutation each shard of a source ends."""
        partial = F.ceil(F.col("cut") / F.lit(float(_PLACES)) * F.col("n_blocks"))
        quotas = materialize(plan.withColumn("__quota", F.col("passes") * F.col("n_blocks") + partial).withColumn("__group", F.pmod(F.xxhash64("__key"), F.lit(GROUPS)).cast("int")), "quotas")
        sums = [(r["__group"], int(r["n"])) for r in quotas.groupBy("__group").agg(F.sum("__quota").alias("n")).orderBy("__group").collect()]  # GROUPS rows at most
        shares = split_tree(np.array([n for _, n in sums], np.int64), self.n_shards, np.random.default_rng(self.seed)) if sums else []
        spark = plan.sparkSession
        split = spark.createDataFrame([(g, [int(x) for x in row]) for (g, _), row in zip(sums, shares)], "__group int, __shares array<long>")
        seed, names = self.seed, ["__key", "source", "source_size", "target", "passes", "cut", "n_blocks"]

        def within(key: tuple, rows: pd.DataFrame) -> pd.DataFrame:
            rows = rows.sort_values("__key", ignore_index=True)
            drawn = split_within(rows["__quota"].to_numpy(np.int64), np.asarray(rows["__shares"].iloc[0], np.int64), np.random.default_rng([seed, int(key[0])]))
            return rows[names].assign(bounds=[x.tolist() for x in np.cumsum(drawn, axis=1)])

        schema = "__key string, source string, source_size long, target double, passes int, cut long, n_blocks long, bounds array<long>"
        found = materialize(quotas.join(F.broadcast(split), "__group").select("__group", "__quota", "__shares", *names).groupBy("__group").applyInPandas(within, schema), "bounds")
        return broadcast_if(found, found.count(), 128 + 8 * self.n_shards)

    def _units(self) -> Column:
        """The units of a row: (copy, shard) of each copy whose block the tree has drawn."""
        block = _block(F.col("n_blocks"))

        def drawn(copy: Column) -> Column:
            unit = copy * F.col("n_blocks") + block
            return F.struct(copy.cast("int").alias("copy"), F.size(F.filter("bounds", lambda b: b <= unit)).alias("shard"), ((copy < F.col("passes")) | (F.col("__u") < F.col("cut"))).alias("whole"))

        every = F.transform(F.sequence(F.lit(0), F.least(F.col("passes"), F.lit(self.max_repeats - 1))), drawn)
        return F.filter(every, lambda x: x["whole"] & (x["shard"] < self.n_shards))

    def _order(self, id_col: str, copy: Column) -> Column:
        return F.xxhash64(F.lit(self.seed + 1), F.col(id_col), copy)

    def taken(self) -> DataFrame:
        """For each document its size, its source's size and target, the words the mix takes of it, and shard and local order of each copy."""
        drawn = self.sized.drop("source").join(self.sources, "__key").withColumn("__units", self._units())
        return drawn.select(
            F.col("doc_id").cast("long").alias("doc_id"), "size", "source_size", "target", (F.size("__units") * F.col("size")).cast("long").alias("taken"),
            F.transform("__units", lambda x: x["shard"]).alias("shards"), F.transform("__units", lambda x: self._order("doc_id", x["copy"])).alias("orders"),
        )

    def rows(self) -> DataFrame:
        """The mixed documents: one row for each copy, with ``mix_copy``, ``mix_shard`` and ``mix_order`` (local shuffle key)."""
        names = self.docs.columns
        own = self.docs.select(F.struct(*(F.col(f"`{c}`") for c in names)).alias("__doc"), _key(F.col(self.source_col)).alias("__key"), _spot(self.id_col, self.text_col, self.seed).alias("__u"))
        drawn = own.join(self.sources.drop("source", "source_size", "target"), "__key").select("__doc", F.explode(self._units()).alias("__unit"))
        return drawn.select(
            *(F.col(f"__doc.`{c}`").alias(c) for c in names), F.col("__unit.copy").alias("mix_copy"), F.col("__unit.shard").alias("mix_shard"),
            self._order(f"__doc.`{self.id_col}`", F.col("__unit.copy")).alias("mix_order"))

    def shuffled(self) -> DataFrame:
        """The mixed documents with the columns of ``docs``; each partition in the order of shards, and shuffled within them."""
        order = self.rows().sortWithinPartitions("mix_shard", "mix_order")
        return order.drop("mix_copy", "mix_shard", "mix_order")

    def write(self, path: str) -> None:
        """One folder for each shard, its rows in shuffled order inside each file."""
        self.rows().repartition("mix_shard", F.pmod("mix_order", F.lit(64))).sortWithinPartitions("mix_shard", "mix_order").write.partitionBy("mix_shard").parquet(path)
