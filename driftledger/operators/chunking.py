"""Cutting files into blocks: content-defined, fixed and whole-file.

The window fingerprint over GF(2) is linear: at every position it is the XOR of one table
entry for each byte of the window. So a file needs no loop over its bytes, only a few
table lookups over whole arrays. A cut is where the low bits equal a mark (all ones by
default; a zero mark would cut runs of zero bytes at every byte). A greatest length adds
cuts between natural ones in closed form.
"""

from __future__ import annotations

import hashlib
from collections.abc import Iterator
from dataclasses import dataclass

import numpy as np
import pyarrow as pa
from pyspark.sql import DataFrame, Window
from pyspark.sql import functions as F
from pyspark.sql.types import BinaryType, LongType, StructField, StructType


@dataclass(frozen=True)
class Profile:
    """Polynomial (with its leading term), window, mask bits and greatest block length."""

    poly: int
    window: int
    bits: int
    max_len: int
    min_len: int = 0

    @property
    def degree(self) -> int:
        return self.poly.bit_length() - 1

    @property
    def mask(self) -> int:
        return (1 << self.bits) - 1


# x^31 + x^3 + 1, and an irreducible polynomial of degree 53 (x^53 + x^6 + x^2 + x + 1).
TEST = Profile((1 << 31) | 0b1001, 16, 7, 512)
PROD = Profile((1 << 53) | 0b1000111, 48, 13, 65536)
_SLICE = 1 << 17


def tables(profile: Profile) -> np.ndarray:
    """Entry (j, v): the value v times x^(8j), reduced by the polynomial."""

    def reduce(x: int) -> int:
        while x.bit_length() > profile.degree:
            x ^= profile.poly << (x.bit_length() - 1 - profile.degree)
        return x

    out = np.zeros((profile.window, 256), np.uint64)
    for j in range(profile.window):
        ones = [reduce(1 << (8 * j + b)) for b in range(8)]
        for b in range(8):  # linear: combine the eight single bits
            out[j, 1 << b : 2 << b] = out[j, : 1 << b] ^ np.uint64(ones[b])
    return out


def _lookup(profile: Profile) -> tuple[list[np.ndarray], np.dtype]:
    """Tables for two neighbouring bytes at a time."""
    kind = np.uint32 if profile.degree <= 32 else np.uint64
    t = tables(profile).astype(kind)
    return [np.ascontiguousarray((t[j + 1][:, None] ^ t[j][None, :]).reshape(65536)) for j in range(0, profile.window - 1, 2)] + ([t[profile.window - 1]] if profile.window % 2 else []), kind


def natural_cuts(data: np.ndarray, profile: Profile, lookup=None, mark: int | None = None) -> np.ndarray:
    """Cut offsets (the first byte after a block) where the window ending before them has the mark."""
    lookup, kind = lookup or _lookup(profile)
    mark = profile.mask if mark is None else mark
    w, found = profile.window, []
    for at in range(0, len(data) - w + 1, _SLICE):
        piece = data[at : min(len(data), at + _SLICE + w - 1)]
        n = len(piece) - w + 1
        pairs = (piece[:-1].astype(np.uint16) << 8) | piece[1:]
        total = np.zeros(n, kind)
        for k in range(w // 2):
            total ^= lookup[k][pairs[w - 2 - 2 * k : w - 2 - 2 * k + n]]
        if w % 2:
            total ^= lookup[-1][piece[:n]]
        found.append(np.flatnonzero((total & kind(profile.mask)) == kind(mark)) + (at + w))
    return np.concatenate(found) if found else np.empty(0, np.int64)


def poly_cuts(data: np.ndarray, profile: Profile, mark: int | None = None) -> np.ndarray:
    """Cuts by a multiplicative rolling hash modulo 2^64, its window doubled log2(w) times (w a power of two)."""
    w, mult = profile.window, np.uint64(0x9E3779B97F4A7C15)
    mark = profile.mask if mark is None else mark
    found = []
    for at in range(0, len(data) - w + 1, _SLICE):
        piece = data[at : min(len(data), at + _SLICE + w - 1)]
        h, size, power = piece.astype(np.uint64) + np.uint64(1), 1, int(mult)
        while size < w:
            h = h[:-size] * np.uint64(power) + h[size:]
            power, size = power * power % (1 << 64), size * 2
        found.append(np.flatnonzero((h >> np.uint64(64 - profile.bits)) == np.uint64(mark)) + (at + w))
    return np.concatenate(found) if found else np.empty(0, np.int64)


def bounded(cuts: np.ndarray, size: int, max_len: int, min_len: int = 0) -> np.ndarray:
    """Cuts with the file's end, none further apart than ``max_len`` nor (but at the end) closer than ``min_len``."""
    cuts = np.append(cuts[cuts < size], size) if size else np.empty(0, np.int64)
    if min_len:
        kept, last = [], 0
        for c in cuts.tolist():
            while c - last > max_len:
                last += max_len
                kept.append(last)
            if c - last >= min_len or c == size:
                kept.append(c)
                last = c
        return np.unique(np.array(kept, np.int64))
    before = np.concatenate([[0], cuts[:-1]]).astype(np.int64) if len(cuts) else cuts
    extra = np.maximum(0, (cuts - before - 1) // max_len)
    if not extra.any():
        return cuts
    step = np.arange(int(extra.sum())) - np.repeat(np.cumsum(extra) - extra, extra) + 1
    return np.sort(np.concatenate([cuts, np.repeat(before, extra) + step * max_len]))


def _with(df: DataFrame, fields: list[StructField]) -> StructType:
    return StructType([f for f in df.schema.fields if f.name != "content"] + fields)


def batch_cuts(data: np.ndarray, offsets: np.ndarray, natural, window: int, max_len: int, min_len: int = 0) -> np.ndarray:
    """Cuts of all files of a buffer at once, as offsets in the buffer; every file's end is one.

    Windows that reach over the start of their file are not looked at, so a cut depends on
    its own file only.
    """
    ends = offsets[1:][np.diff(offsets) > 0]
    found = natural(data)
    begin = offsets[np.searchsorted(offsets, found - 1, side="right") - 1]
    cuts = np.union1d(found[found - begin >= window], ends).astype(np.int64)
    if not min_len:
        return bounded(cuts, int(offsets[-1]), max_len)
    edges = np.searchsorted(cuts, np.concatenate([[0], ends]), side="right")
    begins = np.concatenate([[0], ends[:-1]]).astype(np.int64) if len(ends) else ends
    parts = [bounded(cuts[lo:hi] - at, int(end - at), max_len, min_len) + at for lo, hi, at, end in zip(edges[:-1], edges[1:], begins, ends)]
    return np.concatenate(parts) if parts else np.empty(0, np.int64)


def _buffer(column: pa.Array) -> tuple[np.ndarray, np.ndarray]:
    """(bytes, offsets from 0) of a binary column; nulls are empty."""
    column = pa.concat_arrays([column.cast(pa.large_binary()).fill_null(b"")])
    _, at, raw = column.buffers()
    offsets = np.frombuffer(at, np.int64)[column.offset : column.offset + len(column) + 1]
    data = np.frombuffer(raw, np.uint8) if raw is not None else np.empty(0, np.uint8)
    return data[offsets[0] : offsets[-1]], offsets - offsets[0]


#: Bytes of content worked on at a time; a larger file is worked on as a whole.
_PIECE = 1 << 22


def _by_bytes(df: DataFrame, cutter, digest: bool) -> DataFrame:
    """Run a cutter over ``content`` and emit a row for each block; content itself goes no further.

    ``cutter()`` is made once a task and maps (data, offsets) to the cuts of all files.
    """
    fields = [StructField(n, LongType()) for n in ("blk_no", "off", "len")] + ([StructField("digest", BinaryType())] if digest else [])
    names = [f.name for f in df.schema.fields if f.name != "content"]
    out_names = [*names, *(f.name for f in fields)]

    def cut_piece(piece: pa.RecordBatch, cut_of) -> pa.RecordBatch | None:
        data, offsets = _buffer(piece.column("content"))
        cuts = cut_of(data, offsets)
        if not len(cuts):
            return None
        starts = np.concatenate([[0], cuts[:-1]])
        rows = np.searchsorted(offsets, starts, side="right") - 1
        no = np.arange(len(cuts)) - np.searchsorted(starts, offsets[rows])
        cols = [piece.column(n).take(pa.array(rows)) for n in names] + [pa.array(x.astype(np.int64)) for x in (no, starts - offsets[rows], cuts - starts)]
        if digest:
            view = memoryview(data)
            cols.append(pa.array([hashlib.sha256(view[a:b]).digest() for a, b in zip(starts.tolist(), cuts.tolist())], pa.binary()))
        return pa.RecordBatch.from_arrays(cols, names=out_names)

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        cut_of = cutter()
        for batch in batches:
            if not batch.num_rows:
                continue
            _, offsets = _buffer(batch.column("content"))
            at = 0
            while at < batch.num_rows:
                end = max(at + 1, int(np.searchsorted(offsets, offsets[at] + _PIECE, side="right")) - 1)
                if (rows := cut_piece(batch.slice(at, end - at), cut_of)) is not None:
                    yield rows
                at = end

    out = df.mapInArrow(run, _with(df, fields))
    return out.withColumn("digest", F.lower(F.hex("digest"))) if digest else out


def _cutter(profile: Profile, max_len: int, hashed=None):
    """A cutter of whole buffers by the polynomial fingerprint, or by ``hashed(data, profile)``."""

    def make():
        lookup = None if hashed else _lookup(profile)
        natural = (lambda data: hashed(data, profile)) if hashed else (lambda data: natural_cuts(data, profile, lookup))
        return lambda data, offsets: batch_cuts(data, offsets, natural, profile.window, max_len, profile.min_len)

    return make


def rabin_blocks(df: DataFrame, profile: Profile = TEST) -> DataFrame:
    """Content-defined blocks with their digests."""
    return _by_bytes(df, _cutter(profile, profile.max_len), True)


def poly_blocks(df: DataFrame, profile: Profile = TEST) -> DataFrame:
    """The same by the multiplicative hash, which costs log2(w) multiplications a byte."""
    return _by_bytes(df, _cutter(profile, profile.max_len, poly_cuts), True)


def candidates(df: DataFrame, profile: Profile = TEST) -> DataFrame:
    """Natural pieces only: each row ends at a natural cut, or at the end of its file."""
    return _by_bytes(df, _cutter(profile, 1 << 62), False)


def fixed_blocks(df: DataFrame, size: int) -> DataFrame:
    """Blocks of equal length, in built-in expressions only."""
    cols = [c for c in df.columns if c != "content"]
    pieces = df.where(F.octet_length("content") > 0).withColumn("off", F.explode(F.sequence(F.lit(0).cast("long"), (F.octet_length("content") - 1).cast("long"), F.lit(size).cast("long"))))
    block = F.substring(F.col("content"), (F.col("off") + 1).cast("int"), F.lit(size))
    return pieces.select(*cols, F.expr(f"off div {size}").alias("blk_no"), "off", F.octet_length(block).cast("long").alias("len"), F.sha2(block, 256).alias("digest"))


def whole_files(df: DataFrame) -> DataFrame:
    """One block for each file."""
    cols = [c for c in df.columns if c != "content"]
    zero = F.lit(0).cast("long")
    return df.where(F.octet_length("content") > 0).select(*cols, zero.alias("blk_no"), zero.alias("off"), F.octet_length("content").cast("long").alias("len"), F.sha2("content", 256).alias("digest"))


def enforce_max(cands: DataFrame, key: list[str], max_len: int) -> DataFrame:
    """Forced cuts between neighbouring natural cuts (rows key, cut): previous + max, + 2 max, ..."""
    before = F.coalesce(F.lag("cut").over(Window.partitionBy(*key).orderBy("cut")), F.lit(0))
    spaced = cands.withColumn("prev", before)
    ends = F.when(
        F.col("cut") - F.col("prev") > max_len, F.array_append(F.sequence(F.col("prev") + max_len, F.col("cut") - 1, F.lit(max_len).cast("long")), F.col("cut"))
    ).otherwise(F.array("cut"))
    ended = spaced.select(*key, F.explode(ends).alias("cut"))
    last = F.coalesce(F.lag("cut").over(Window.partitionBy(*key).orderBy("cut")), F.lit(0))
    return ended.withColumn("off", last).withColumn("len", F.col("cut") - F.col("off"))


def enforce_min_max(cands: DataFrame, key: list[str], min_len: int, max_len: int) -> DataFrame:
    """With a least length too, each cut depends on the one kept before it: a fold over a file's cuts."""
    start = F.struct(F.lit(0).cast("long").alias("last"), F.array().cast("array<bigint>").alias("kept"))

    def step(s, c):
        forced = F.when(c - s["last"] > max_len, F.sequence(s["last"] + max_len, c - 1, F.lit(max_len).cast("long"))).otherwise(F.array().cast("array<bigint>"))
        last = F.when(F.size(forced) > 0, F.element_at(forced, -1)).otherwise(s["last"])
        kept = F.concat(s["kept"], forced)
        return F.when(c - last >= min_len, F.struct(c.alias("last"), F.array_append(kept, c).alias("kept"))).otherwise(F.struct(last.alias("last"), kept.alias("kept")))

    folded = cands.groupBy(*key).agg(F.array_sort(F.collect_list("cut")).alias("cuts"))
    end = F.element_at("cuts", -1)
    kept = F.aggregate("cuts", start, step)["kept"]
    whole = F.array_distinct(F.array_append(kept, end))
    return folded.select(*key, F.posexplode(whole).alias("blk_no", "cut"))
