"""Exact top-k inner products by norm-bucketed retrieval.

Vectors are sorted by length into buckets. Queries come in chunks of bounded size, which
are broadcast while every bucket is read once. For a query and a bucket the score that
must be reached, over the query's length and the bucket's greatest length, is a cosine
threshold: above 1 the bucket is skipped; when it is high, single coordinates of the unit
vectors must lie in narrow ranges (coordinate pruning); else only vectors long enough are
looked at (length pruning). What is left is verified by exact integer products. Each task
keeps the best k of its buckets and sends only these.

Components are floor(256 * x), whole numbers of any size: where doubles cannot hold them or
their products, whole-number arithmetic decides and nothing is pruned. A score outside a
long counts as the nearest long. Cases: vectors that are null or hold null or non-finite
components, and null ids, take no part; vectors of different dimension never meet; an
empty vector scores 0 with every other empty one; rows with the query's own id are no
candidates; repeated query rows are answered each; ties go to the smaller id; an empty
table gives no rows; other columns are ignored.
"""

from __future__ import annotations

import math
from collections.abc import Iterator

import numpy as np
import pyarrow as pa
from pyspark.sql import Column, DataFrame, Window
from pyspark.sql import functions as F

from driftledger.llm.shared import materialize

SCALE = 256.0
BUCKET_ROWS = 4096
CHUNK_QUERIES = 32_768
#: Cosine from which coordinates are looked at instead of lengths.
HIGH_COSINE = 0.5
FOCUS = 4
SLACK = 1e-9
EXACT = float(1 << 53)
#: Vectors with a component from here on are kept as they came and scaled as whole numbers.
LARGE = float(1 << 44)
_LONG = (-(1 << 63), (1 << 63) - 1)


def usable(vector: Column) -> Column:
    return vector.isNotNull() & F.forall(vector, lambda x: x.isNotNull() & ~F.isnan(x) & (F.abs(x) < F.lit(float("inf"))))


Key = tuple[int, bool]  # dimension, and whether components are large


def _matrices(batch: pa.RecordBatch) -> Iterator[tuple[Key, np.ndarray, np.ndarray]]:
    """(key, ids, vectors) of a batch for each dimension; vectors are scaled, but for large ones."""
    lists = batch.column("vector")
    sizes = np.diff(lists.offsets.to_numpy())
    ids, values = batch.column("id").to_numpy(zero_copy_only=False), lists.flatten().to_numpy(zero_copy_only=False).astype(np.float64)
    starts = np.cumsum(sizes) - sizes
    for d in np.unique(sizes).tolist():
        rows = np.flatnonzero(sizes == d)
        m = values[(starts[rows][:, None] + np.arange(d)).astype(np.int64)].reshape(len(rows), d)
        large = (np.abs(m) >= LARGE).any(1)
        if not large.all():
            yield (d, False), ids[rows[~large]], np.floor(SCALE * m[~large])
        if large.any():
            yield (d, True), ids[rows[large]], m[large]


def whole(m: np.ndarray, large: bool) -> np.ndarray:
    """Components as whole numbers of any size."""
    scaled = (lambda x: int(x) * int(SCALE) if abs(x) >= LARGE else math.floor(SCALE * x)) if large else int
    return np.array([[scaled(x) for x in row] for row in m.tolist()], object).reshape(m.shape)


def _lengths(m: np.ndarray) -> np.ndarray:
    with np.errstate(over="ignore"):
        return np.sqrt((m * m).sum(1))


def _buckets(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
    """Pack a partition's vectors, longest first, into buckets of bounded size."""
    held: dict[Key, list] = {}

    def pack(key: Key, parts: list) -> pa.RecordBatch:
        ids, m = np.concatenate([p[0] for p in parts]), np.concatenate([p[1] for p in parts])
        norms = _lengths(m)
        order = np.lexsort((ids, -norms))
        ids, m, norms = ids[order], m[order], norms[order]
        small = np.abs(m).max(initial=0) < 32768
        cols = [[key[0]], [len(ids)], [float(norms[0])], [key[1]], [bool(small)], [ids.astype(np.int64).tobytes()], [m.astype(np.int16 if small else np.float64).tobytes()]]
        kinds = [pa.int32(), pa.int32(), pa.float64(), pa.bool_(), pa.bool_(), pa.binary(), pa.binary()]
        return pa.RecordBatch.from_arrays([pa.array(c, k) for c, k in zip(cols, kinds)], ["dim", "n", "top_norm", "large", "small", "ids", "data"])

    for batch in batches:
        if batch.num_rows:
            for key, ids, m in _matrices(batch):
                for at in range(0, len(ids), BUCKET_ROWS):
                    parts = held.setdefault(key, [])
                    parts.append((ids[at : at + BUCKET_ROWS], m[at : at + BUCKET_ROWS]))
                    if sum(len(p[0]) for p in parts) >= BUCKET_ROWS:
                        yield pack(key, held.pop(key))
    for key, parts in held.items():
        yield pack(key, parts)


class Best:
    """The k best candidates so far of each query of a chunk; ``floor[q]`` is the score to reach."""

    def __init__(self, query_ids: np.ndarray, queries: np.ndarray, k: int, floor: np.ndarray | None = None, large: bool = False):
        self.ids, self.q, self.k, self.large = query_ids, queries, k, large
        self.norms = _lengths(queries)
        self.top = float(np.abs(queries).max(initial=0))
        self.floor = np.full(len(query_ids), -np.inf) if floor is None else floor.copy()
        self.found: list[tuple[np.ndarray, np.ndarray]] = [(np.empty(0, np.int64), np.empty(0, np.float64))] * len(query_ids)

    def add(self, i: int, ids: np.ndarray, scores: np.ndarray) -> None:
        keep = (scores >= self.floor[i]) & (ids != self.ids[i])
        if not keep.any():
            return
        ids, scores = np.concatenate([self.found[i][0], ids[keep]]), np.concatenate([self.found[i][1], scores[keep]])
        order = np.lexsort((ids, -scores))[: self.k]
        self.found[i] = ids[order], scores[order]
        if len(order) == self.k:
            # a double may lie above the whole number it stands for, so the floor goes down by more than that
            self.floor[i] = max(self.floor[i], float(scores[order[-1]]) - abs(float(scores[order[-1]])) * 2.0**-50 if scores.dtype == object else float(scores[order[-1]]))

    def visit(self, ids: np.ndarray, m: np.ndarray, large: bool = False) -> None:
        """Look at a bucket, its vectors longest first."""
        d = m.shape[1]
        if d and (self.large or large or self.top * np.abs(m).max(initial=0) * d >= EXACT):
            rows, queries = whole(m, large), whole(self.q, self.large)
            for i, q in enumerate(queries):
                self.add(i, ids, np.array([min(max(s, _LONG[0]), _LONG[1]) for s in rows.dot(q).tolist()], object))
            return
        norms = _lengths(m)
        reach = self.norms * norms[0]
        with np.errstate(divide="ignore", invalid="ignore"):
            cosine = np.where(reach > 0, self.floor / reach, np.where(self.floor > 0, np.inf, -np.inf))
        alive = np.flatnonzero(cosine <= 1 + SLACK)
        high = alive[cosine[alive] >= HIGH_COSINE] if d else alive[:0]
        low = alive[cosine[alive] < HIGH_COSINE] if d else alive
        if len(low):
            self._by_length(low, ids, m, norms)
        if len(high):
            self._by_coordinate(high, np.minimum(cosine, 1.0), ids, m, norms)

    def _by_length(self, which: np.ndarray, ids: np.ndarray, m: np.ndarray, norms: np.ndarray) -> None:
        with np.errstate(divide="ignore", invalid="ignore"):
            least = np.where(self.norms[which] > 0, self.floor[which] / self.norms[which], -np.inf) - SLACK * norms[0] - SLACK
        upto = np.searchsorted(-norms, -least, side="right")
        for at in range(0, len(which), 512):
            part, longest = which[at : at + 512], int(upto[at : at + 512].max())
            scores = self.q[part] @ m[:longest].T
            for row, i in enumerate(part):
                self.add(i, ids[:longest], scores[row])

    def _by_coordinate(self, which: np.ndarray, cosine: np.ndarray, ids: np.ndarray, m: np.ndarray, norms: np.ndarray) -> None:
        unit = np.ascontiguousarray((m / np.maximum(norms, 1e-300)[:, None]).T)
        for i in which:
            q = self.q[i] / self.norms[i]
            c, live = cosine[i], None
            for f in np.argsort(-np.abs(q))[:FOCUS]:
                mid, half = q[f] * c, np.sqrt(max(0.0, (1 - c * c) * (1 - q[f] * q[f]))) + SLACK
                # a vector may exceed the threshold up to a cosine of 1, where its coordinate is q[f]
                lo = -1.0 if q[f] <= -c else mid - half
                hi = 1.0 if q[f] >= c else mid + half
                column = unit[f] if live is None else unit[f][live]
                inside = (column >= lo - SLACK) & (column <= hi + SLACK)
                live = np.flatnonzero(inside) if live is None else live[inside]
                if not len(live):
                    break
            if len(live):
                self.add(i, ids[live], m[live] @ self.q[i])


def _open(batch: pa.RecordBatch) -> Iterator[tuple[int, np.ndarray, np.ndarray, bool]]:
    for d, large, small, ids, data in zip(*(batch.column(c).to_pylist() for c in ("dim", "large", "small", "ids", "data"))):
        ids = np.frombuffer(ids, np.int64)
        yield d, ids, np.frombuffer(data, np.int16 if small else np.float64).astype(np.float64).reshape(len(ids), d), large


def _search(chunk):
    """Task code: the best k of a partition's buckets for a broadcast chunk of queries."""

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        by_key = {key: Best(ids, q, chunk.value["k"], chunk.value["floor"][key], key[1]) for key, (ids, q) in chunk.value["queries"].items()}
        for batch in batches:
            for d, ids, m, large in _open(batch):
                for key, best in by_key.items():
                    if key[0] == d:
                        best.visit(ids, m, large)
        for (d, large), best in by_key.items():
            rows = [(i, int(v), int(s)) for i, (ids, scores) in enumerate(best.found) for v, s in zip(ids, scores)]
            if rows:
                at, ids, scores = zip(*rows)
                cols = [pa.array([d] * len(rows), pa.int32()), pa.array([large] * len(rows)), pa.array(at, pa.int64()), pa.array([int(best.ids[i]) for i in at], pa.int64()), pa.array(ids, pa.int64()), pa.array(scores, pa.int64())]
                yield pa.RecordBatch.from_arrays(cols, ["dim", "large", "at", "query_id", "vec_id", "score"])

    return run


_FOUND = "dim int, large boolean, at long, query_id long, vec_id long, score long"


def search(vectors: DataFrame, is_query: Column, k: int = 5, *, id_col: str = "vec_id", vector_col: str = "embedding") -> DataFrame:
    """(query_id, rank, vec_id, score): the k best of each row that ``is_query`` picks, among all other rows."""
    spark = vectors.sparkSession
    wide = F.transform(F.col(vector_col), lambda x: x.cast("double"))
    rows = vectors.where(F.col(id_col).isNotNull()).select(F.col(id_col).cast("long").alias("id"), is_query.alias("q"), wide.alias("vector")).where(usable(F.col("vector")))
    n = rows.count()
    n_parts = max(1, -(-n // (4 * BUCKET_ROWS)))
    length = F.aggregate("vector", F.lit(0.0), lambda a, x: a + x * x)  # may be infinite: only an order
    sorted_rows = rows.select("id", "vector", length.alias("__n")).repartitionByRange(n_parts, F.size("vector"), F.col("__n").desc(), F.xxhash64("id"))
    buckets = materialize(
        sorted_rows.sortWithinPartitions(F.col("__n").desc()).select("id", "vector").mapInArrow(_buckets, "dim int, n int, top_norm double, large boolean, small boolean, ids binary, data binary"), "buckets"
    )
    queries = rows.where("q").select("id", "vector")
    n_chunks = max(1, -(-queries.count() // CHUNK_QUERIES))
    queries = materialize(queries.repartition(n_chunks, F.xxhash64("id")).withColumn("chunk", F.spark_partition_id()), "queries") if n_chunks > 1 else queries.withColumn("chunk", F.lit(0))
    parts = []
    for c in range(n_chunks):  # bounded chunks of the stated query set, each against all buckets
        table = queries.where(F.col("chunk") == c).select("id", "vector").toArrow().combine_chunks()
        by_key: dict[Key, list] = {}
        for batch in table.to_batches():
            for key, ids, m in _matrices(batch):
                by_key.setdefault(key, []).append((ids, m))
        chunk = {"k": k, "queries": {key: (np.concatenate([p[0] for p in ps]), np.concatenate([p[1] for p in ps])) for key, ps in by_key.items()}}
        chunk["floor"] = _floors(buckets, chunk)
        found = buckets.mapInArrow(_search(spark.sparkContext.broadcast(chunk)), _FOUND).withColumn("chunk", F.lit(c))
        parts.append(found)
    found = parts[0]
    for p in parts[1:]:
        found = found.unionByName(p)
    order = Window.partitionBy("chunk", "dim", "large", "at").orderBy(F.col("score").desc(), "vec_id")
    return found.withColumn("rank", F.row_number().over(order)).where(F.col("rank") <= k).select("query_id", "rank", "vec_id", "score")


def _floors(buckets: DataFrame, chunk: dict) -> dict[Key, np.ndarray]:
    """Scores that k candidates of the bucket of longest vectors reach: what any answer must reach."""
    out, longest = {}, {}
    for key, (ids, q) in chunk["queries"].items():
        best = Best(ids, q, chunk["k"], None, key[1])
        if key[0] not in longest:
            longest[key[0]] = buckets.where(F.col("dim") == key[0]).orderBy(F.col("top_norm").desc()).limit(1).toArrow()
        for batch in longest[key[0]].to_batches():
            for _, *got in _open(batch):
                best.visit(*got)
        out[key] = best.floor
    return out
