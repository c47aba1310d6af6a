"""N-gram Jaccard join with parity sketches.

A document is the set of its word shingles. Each shingle's hash toggles one bit of a
sketch, so the Hamming distance of two sketches never exceeds the symmetric difference of
their sets. A sketch is cut into parts (a part's 2^32 bits are kept as one XOR hash): at a
Jaccard threshold t the smaller set's size n bounds the difference by n(1-t)/t, so of more
parts than that at least one must be equal. Sizes fall into classes with their own parts;
``Scheme`` says which parts a set signs. Documents that share a signed part are
candidates. Of candidates a second sketch, with some bits for each shingle, is compared
whole: a pair whose Hamming distance is above the greatest difference goes no further.
The rest is verified on whole sets.

Equal sets form a class that goes on with one representative. What is wanted of links is
who is connected, so pairs inside a known component are never made: first each document
is compared with the most central one that shares a bucket with it; buckets that are one
component then are done. In the others documents of different components are compared: in
buckets of at most ``FEW`` members one with another, so that pairs stay in proportion to
members; in larger ones if they also share a rare shingle early in their sets
(``_prefix_pairs``), as every pair that links does. So every link between different
components is found, and no large group is expanded into its pairs.

Cases: null text counts as empty; documents without words have no shingles and link with
nothing; shorter texts than a shingle are one shingle; very long texts are read as a
whole; repeated rows share a class; rows with one id but different texts are one document
that holds the links of all; an empty table gives no rows; other columns are ignored.
Words are hashed byte by byte with an independent 64-bit value for each byte and place;
equality of shingles and sets is by 64-bit and 128-bit hashes.
"""

from __future__ import annotations

from collections.abc import Iterator

import numpy as np
import pyarrow as pa
from pyspark.sql import Column, DataFrame
from pyspark.sql import functions as F

from driftledger.llm.shared import broadcast_if, discard, lean, materialize, settle

U = np.uint64
CHUNK_BYTES = 1 << 18
#: Members of a bucket that are compared one with another.
FEW = 8
#: Slots in which shingles are counted to order them, a power of two; eight bytes each on the driver and in a broadcast.
SLOTS = 1 << 20

_LOWER = np.arange(256, dtype=np.int64)
_LOWER[65:91] = _LOWER[97:123]
_SPACE = np.zeros(256, bool)
_SPACE[[32, 9, 10, 11, 12, 13]] = True


def mix(x: np.ndarray) -> np.ndarray:
    """Spread 64-bit values (the finaliser of splitmix64)."""
    x = (x ^ (x >> U(30))) * U(0xBF58476D1CE4E5B9)
    x = (x ^ (x >> U(27))) * U(0x94D049BB133111EB)
    return x ^ (x >> U(31))


#: Places of a word whose byte values are looked up; those of later places are computed, by the same rule.
_PLACES = 64


def byte_values(places: np.ndarray, values: np.ndarray) -> np.ndarray:
    """An independent 64-bit value for each (place in its word, byte)."""
    return mix((places.astype(np.uint64) << U(8) | values.astype(np.uint64)) * U(0x9E3779B97F4A7C15) + U(0xD1B54A32D192ED03))


_VALUES = byte_values(*np.divmod(np.arange(_PLACES * 256), 256))


def word_hashes(data: np.ndarray, starts: np.ndarray, ends: np.ndarray) -> np.ndarray:
    """A hash of each word [start, end) of a byte buffer, A-Z in lower case: the sum of its bytes' values, mixed with its length."""
    sizes = ends - starts
    first = np.cumsum(sizes) - sizes
    places = np.arange(int(sizes.sum())) - np.repeat(first, sizes)
    letters = _LOWER[data[places + np.repeat(starts, sizes)]]
    values = _VALUES[np.minimum(places, _PLACES - 1) * 256 + letters]
    far = np.flatnonzero(places >= _PLACES)
    if len(far):
        values[far] = byte_values(places[far], letters[far])
    return mix(np.add.reduceat(values, first) + sizes.astype(np.uint64) * U(0xD6E8FEB86659FD93))


def shingle_sets(data: np.ndarray, offsets: np.ndarray, width: int) -> list[np.ndarray]:
    """Sorted distinct shingle hashes of each text of a byte buffer."""
    n, docs = len(data), len(offsets) - 1
    if not n:
        return [np.empty(0, np.uint64)] * docs
    space = _SPACE[data]
    first, last = np.empty(n, bool), np.empty(n, bool)
    first[0], last[-1] = True, True
    first[1:], last[:-1] = space[:-1], space[1:]
    filled = offsets[:-1][offsets[1:] > offsets[:-1]]
    first[filled] = True
    last[filled[1:] - 1] = True
    starts, ends = np.flatnonzero(first & ~space), np.flatnonzero(last & ~space) + 1
    if not len(starts):
        return [np.empty(0, np.uint64)] * docs
    words = word_hashes(data, starts, ends)
    per_doc = np.diff(np.searchsorted(starts, offsets))
    upto = np.cumsum(per_doc)
    grams = words * U(0xA24BAED4963EE407)
    for k in range(1, width):
        grams = grams[:-1] if len(grams) else grams
        grams = mix(grams + U(k)) + words[k:] * U(0x9FB21C651E98DF25) if len(words) > k else grams[:0]
    grams = mix(grams)
    out = []
    for d in range(docs):
        m, end = int(per_doc[d]), int(upto[d])
        if m >= width:
            out.append(np.unique(grams[end - m : end - width + 1]))
        elif m:
            h = np.array([m], np.uint64)
            for k in range(end - m, end):
                h = mix(h + words[k : k + 1] * U(0xC2B2AE3D27D4EB4F))
            out.append(h)
        else:
            out.append(np.empty(0, np.uint64))
    return out


class Scheme:
    """Size classes and sketch parts for the threshold ``num / den``.

    Class j holds sizes from ``least * 2^j`` to below twice that, all cut into the same
    number of parts. A set also takes part in the class below if a smaller partner may be
    there. A part's key grows with its number of tokens, then by a hash of its bits; a set
    signs only its D + 1 parts of highest keys, D being the greatest difference its pairs
    may have. Of two linked sets take the one whose last signed key is higher: one of its
    D + 1 parts is equal in the other, which signs it too, as its last key is lower.
    """

    SPARE = 1.2

    def __init__(self, num: int, den: int):
        self.num, self.den = num, den

    def most(self, n: int) -> int:
        """Greatest symmetric difference of a linked pair whose smaller set has n elements."""
        return n * (self.den - self.num) // self.num

    @property
    def least(self) -> int:
        """Smallest set that may link with a different one."""
        return -(-self.num // (self.den - self.num))

    def signatures(self, grams: np.ndarray) -> np.ndarray:
        """Hashes of (class, part, the part's bits) of the signed parts."""
        n = len(grams)
        if n < self.least:
            return np.empty(0, np.uint64)
        own = (n // self.least).bit_length() - 1
        floor = self.least << own
        classes = [(own, self.most(n))]
        if own and -(-n * self.num // self.den) < floor:
            classes.append((own - 1, self.most(floor - 1)))
        bits = np.zeros(n + 1, np.uint64)
        np.bitwise_xor.accumulate(mix((grams & U(0xFFFFFFFF)) + U(0x632BE59BD9B4E019)), out=bits[1:])
        out = []
        for j, most in classes:
            parts = int(np.ceil(self.SPARE * (self.most(2 * (self.least << j) - 1) + 1)))
            edges = np.searchsorted((grams >> U(32)) * U(parts) >> U(32), np.arange(parts + 1))
            words = mix((bits[edges[1:]] ^ bits[edges[:-1]]) + mix(np.arange(parts, dtype=np.uint64) + U(j * 1_000_003 + 17)))
            keys = (np.diff(edges).astype(np.uint64) << U(40)) | (words >> U(24))
            cut = np.partition(keys, parts - 1 - most)[parts - 1 - most]
            out.append(words[keys >= cut])
        return np.concatenate(out)


def parity_sketch(grams: np.ndarray) -> np.ndarray:
    """Words of 64 bits, four bits for each shingle and more: a shingle's hash toggles one. A power of two, so that sketches fold."""
    n_bits = 64 << max(0, (4 * len(grams) - 1) // 64).bit_length()
    odd = np.bincount((mix(grams ^ U(0x8F14E45FCEEA167A)) & U(n_bits - 1)).astype(np.int64), minlength=n_bits) & 1
    return np.packbits(odd.astype(np.uint8), bitorder="little").view(np.uint64)


def hamming(a: Column, b: Column) -> Column:
    """Hamming distance of two parity sketches; the longer is folded onto the length of the shorter, which keeps parities."""
    size = F.least(F.size(a), F.size(b))
    fold = lambda x, k: F.aggregate(F.sequence(F.lit(0), (F.size(x) / size).cast("int") - 1), F.lit(0).cast("long"), lambda acc, i: acc.bitwiseXOR(F.get(x, i * size + k)))
    return F.aggregate(F.sequence(F.lit(0), size - 1), F.lit(0), lambda acc, k: acc + F.bit_count(fold(a, k).bitwiseXOR(fold(b, k))))


def _texts(batch: pa.RecordBatch, column: str) -> Iterator[tuple[int, int, np.ndarray, np.ndarray]]:
    """(first row, row after the last, bytes, offsets) of pieces of a batch, whole texts each."""
    texts = batch.column(column).cast(pa.binary()).fill_null(b"")
    texts = pa.concat_arrays([texts])  # offsets from 0
    offsets = np.frombuffer(texts.buffers()[1], np.int32)[texts.offset : texts.offset + len(texts) + 1].astype(np.int64)
    data = np.frombuffer(texts.buffers()[2], np.uint8) if texts.buffers()[2] is not None else np.empty(0, np.uint8)
    at = 0
    while at < len(texts):
        end = max(at + 1, int(np.searchsorted(offsets, offsets[at] + CHUNK_BYTES, side="right")) - 1)
        yield at, end, data[offsets[at] : offsets[end]], offsets[at : end + 1] - offsets[at]
        at = end


def _sketch(width: int, scheme: Scheme):
    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        for batch in batches:
            for at, end, data, offsets in _texts(batch, "text"):
                sets = shingle_sets(data, offsets, width)
                one = [int(mix(s).sum(dtype=np.uint64).astype(np.int64)) for s in sets]
                two = [int(np.bitwise_xor.reduce(mix(s + U(0x5851F42D4C957F2D)), initial=U(0)).astype(np.int64)) for s in sets] if sets else []
                sigs = [scheme.signatures(s).view(np.int64) for s in sets]
                sizes = np.zeros(len(sets) + 1, np.int32)
                np.cumsum([len(s) for s in sigs], out=sizes[1:])
                yield pa.RecordBatch.from_arrays(
                    [batch.column("doc_id").slice(at, end - at), pa.array([len(s) for s in sets], pa.int64()), pa.array(one, pa.int64()), pa.array(two, pa.int64()),
                     pa.ListArray.from_arrays(pa.array(sizes), pa.array(np.concatenate(sigs) if sigs else np.empty(0, np.int64)))],
                    ["doc_id", "n", "c1", "c2", "sigs"],
                )

    return run


_SETS = "rid long, n long, sketch array<long>, grams array<long>"


def _pack_sets(width: int):
    """Whole sets and their parity sketches."""

    def lists(rows: list[np.ndarray]) -> pa.Array:
        sizes = np.zeros(len(rows) + 1, np.int32)
        np.cumsum([len(r) for r in rows], out=sizes[1:])
        return pa.ListArray.from_arrays(pa.array(sizes), pa.array(np.concatenate(rows).view(np.int64) if rows else np.empty(0, np.int64)))

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        for batch in batches:
            for at, end, data, offsets in _texts(batch, "text"):
                sets = shingle_sets(data, offsets, width)
                yield pa.RecordBatch.from_arrays(
                    [batch.column("rid").slice(at, end - at), pa.array([len(s) for s in sets], pa.int64()), lists([parity_sketch(s) for s in sets]), lists(sets)], ["rid", "n", "sketch", "grams"])

    return run


def _slot_counts(tokens: DataFrame) -> np.ndarray:
    """How often the shingles of each slot occur; as many numbers as there are slots, however large the table."""
    counted = tokens.groupBy(F.col("gram").bitwiseAND(SLOTS - 1).alias("slot")).agg(F.count(F.lit(1)).alias("times")).toArrow()
    out = np.zeros(SLOTS, np.int64)
    out[counted.column("slot").to_numpy()] = counted.column("times").to_numpy()
    return out


def _prefixes(shared, num: int, den: int):
    """Each set's first shingles, from rare to frequent, with their places; counts by slot order them alike in every set."""

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        times = shared.value
        for batch in batches:
            grams, offsets = batch.column("grams").values.to_numpy(), batch.column("grams").offsets.to_numpy()
            for at in range(0, batch.num_rows, 256):
                rows = range(at, min(at + 256, batch.num_rows))
                firsts = []
                for i in rows:
                    own = grams[offsets[i] : offsets[i + 1]]
                    firsts.append(own[np.lexsort((own, times[own & (SLOTS - 1)]))[: (len(own) * (den - num) + den) // den]])
                sizes = [len(f) for f in firsts]
                of = np.repeat(np.array(rows), sizes)
                places = np.concatenate([np.arange(1, k + 1) for k in sizes])
                columns = [batch.column(c).take(pa.array(of)) for c in ("rid", "root", "n")]
                yield pa.RecordBatch.from_arrays([pa.array(np.concatenate(firsts)), *columns, pa.array(places)], ["gram", "rid", "root", "n", "place"])

    return run


def _by_run(of_runs):
    """Task code over rows in the order of ``sig``: ``of_runs(batch)`` gets whole runs of equal signatures."""

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        held: list[pa.RecordBatch] = []

        def joined() -> pa.RecordBatch:
            return pa.Table.from_batches(held).combine_chunks().to_batches()[0]

        for batch in batches:
            if not batch.num_rows:
                continue
            held.append(batch)
            last = batch.column("sig")[-1].as_py()
            if held[0].column("sig")[0].as_py() == last:  # one signature so far: it may go on
                continue
            part = joined()
            cut = int(np.searchsorted(part.column("sig").to_numpy(), last))
            if (out := of_runs(part.slice(0, cut))) is not None:
                yield out
            held = [part.slice(cut)]
        if held and (out := of_runs(joined())) is not None:
            yield out

    return run


def _starts(sig: np.ndarray) -> np.ndarray:
    return np.flatnonzero(np.concatenate([[True], sig[1:] != sig[:-1]]))


def _several(column: str):
    """Of runs in which ``column`` takes several values all rows, with the number of rows of the run."""

    def of_runs(part: pa.RecordBatch) -> pa.RecordBatch | None:
        sig, value = part.column("sig").to_numpy(), part.column(column).to_numpy()
        starts = _starts(sig)
        several = np.minimum.reduceat(value, starts) < np.maximum.reduceat(value, starts)
        if not several.any():
            return None
        sizes = np.diff(np.append(starts, len(sig)))
        keep = pa.array(np.repeat(several, sizes))
        counted = part.append_column("members", pa.array(np.repeat(sizes, sizes))) if "members" not in part.schema.names else part
        return counted.filter(keep)

    return of_runs


def _hubs(part: pa.RecordBatch) -> pa.RecordBatch | None:
    """For each row the most central of its run: that of the greatest weight, of equal ones the smallest id."""
    sig, rid, weight = (part.column(c).to_numpy() for c in ("sig", "rid", "weight"))
    starts = _starts(sig)
    sizes = np.diff(np.append(starts, len(sig)))
    order = np.lexsort((rid, -weight, np.repeat(np.arange(len(starts)), sizes)))
    hub = np.repeat(order[starts], sizes)
    other = rid != rid[hub]
    return pa.RecordBatch.from_arrays([pa.array(rid[other]), pa.array(weight[hub][other]), pa.array(rid[hub][other])], ["b", "weight", "a"]) if other.any() else None


_shared_only = _by_run(_several("rid"))


def _in_runs(rows: DataFrame, of_runs, schema: str) -> DataFrame:
    """Deal rows out by signature, once, and stream over them; whatever the size, nothing is joined."""
    return rows.repartition("sig").sortWithinPartitions("sig").mapInArrow(lean(_by_run(of_runs)), schema)


def components(links: DataFrame) -> DataFrame:
    """(node, root): for each node of the undirected links (a, b) the smallest node it reaches.

    Alternates two steps that hang each node's neighbours on its smallest one, until the
    links form stars.
    """
    edges = materialize(links.select(F.greatest("a", "b").alias("u"), F.least("a", "b").alias("v")).where("u <> v").distinct(), "edges")
    before = None
    while True:
        both = edges.unionByName(edges.select(F.col("v").alias("u"), F.col("u").alias("v")))
        low = both.groupBy("u").agg(F.least(F.min("v"), F.col("u")).alias("m"))
        large = both.where("v > u").join(low, "u").select(F.col("v").alias("u"), F.col("m").alias("v")).where("u <> v").distinct()
        low = large.groupBy("u").agg(F.min("v").alias("m"))
        small = large.join(low, "u").select(F.col("v").alias("u"), F.col("m").alias("v")).unionByName(low.select("u", F.col("m").alias("v"))).where("u <> v").distinct()
        older, edges = edges, materialize(small, "edges")
        discard(older)
        now = edges.agg(F.count(F.lit(1)), F.sum(F.xxhash64("u", "v").cast("decimal(38,0)"))).first()
        if now == before:
            settle(edges.sparkSession)
            return edges.select(F.col("u").alias("node"), F.col("v").alias("root"))
        before = now


class Join:
    """The join of one table; ``links`` are found while components are built."""

    def __init__(self, docs: DataFrame, *, id_col: str = "doc_id", text_col: str = "text", width: int = 3, num: int = 90, den: int = 100):
        self.width, self.num, self.den = width, num, den
        rows = docs.select(F.col(id_col).cast("long").alias("doc_id"), F.col(text_col).alias("text"))
        self.rows = rows
        sketched = rows.mapInArrow(lean(_sketch(width, Scheme(num, den))), "doc_id long, n long, c1 long, c2 long, sigs array<long>")
        self.sketched = materialize(sketched, "sketches")
        classes = self.sketched.where("n > 0").groupBy("c1", "c2", "n").agg(F.min("doc_id").alias("rep"), F.count(F.lit(1)).alias("copies"))
        many = materialize(classes.where("copies > 1").drop("copies"), "classes")
        self.classes = broadcast_if(many, many.count(), 48)

    def members(self) -> DataFrame:
        """(doc_id, n, rep): every document and its class's representative."""
        return self.sketched.select("doc_id", "n", "c1", "c2").join(self.classes, ["c1", "c2", "n"], "left").select("doc_id", "n", F.coalesce("rep", "doc_id").alias("rep"))

    def repeated(self) -> bool:
        """Whether an id occurs on several rows."""
        return not self.sketched.groupBy("doc_id").count().where("count > 1").isEmpty()

    def _buckets(self) -> DataFrame:
        """(sig, rid, members): representatives that share a signature with another.

        Most signatures are held once. They are dealt out and sorted once, by signature, and
        a stream over them keeps the runs of several; nothing is joined or counted for that.
        """
        reps = self.sketched.join(self.classes, ["c1", "c2", "n"], "left").where(F.col("rep").isNull() | (F.col("rep") == F.col("doc_id"))).where("doc_id IS NOT NULL")
        sigs = reps.select(F.explode("sigs").alias("sig"), F.col("doc_id").alias("rid"))
        found = materialize(_in_runs(sigs, _several("rid"), "sig long, rid long, members long"), "buckets")
        settle(found.sparkSession)
        return found

    def _linked(self, pairs: DataFrame, sets: DataFrame) -> DataFrame:
        """The pairs (a, b) that reach the threshold: sketches within the greatest difference, then whole sets."""
        side = lambda c, *more: sets.select(F.col("rid").alias(c), *(F.col(x).alias(f"{x}_{c}") for x in more))

        def both_sides(found: DataFrame, *columns: str) -> DataFrame:
            """Pairs with columns of both sets; few pairs go to the sets, whose columns then only move for what is paired."""
            n = found.count()
            second = found.select("b").distinct()
            left = side("a", *columns).join(broadcast_if(found, n, 16), "a")
            return left.join(side("b", *columns).join(broadcast_if(second, n, 8), "b", "left_semi"), "b")

        near = both_sides(pairs, "n", "sketch")
        total = F.col("n_a") + F.col("n_b")
        sized = F.least("n_a", "n_b") * self.den >= F.greatest("n_a", "n_b") * self.num
        # sets that link differ in at most (n_a + n_b)(1 - t) / (1 + t) shingles
        near = near.where(sized).where(hamming(F.col("sketch_a"), F.col("sketch_b")) * (self.den + self.num) <= total * (self.den - self.num))
        near = materialize(near.select("a", "b").distinct(), "near")
        full = both_sides(near, "n", "grams")
        both, every = F.size(F.array_intersect("grams_a", "grams_b")), total
        return materialize(full.where(both * self.den >= (every - both) * self.num).select("a", "b").distinct(), "links")

    def _central_pairs(self, buckets: DataFrame) -> DataFrame:
        """Each representative with the most central one it shares a bucket with: that whose buckets are largest.

        Copies of one text differ from it in fewer places than from one another, and its
        parts are what they have kept, so it is the most central of them.
        """
        weight = materialize(buckets.groupBy("rid").agg(F.sum("members").alias("weight")), "weights")
        weighed = buckets.join(broadcast_if(weight, weight.count(), 16), "rid").select("sig", "rid", "weight")
        hubs = _in_runs(weighed, _hubs, "b long, weight long, a long")
        return hubs.groupBy("b").agg(F.max(F.struct("weight", (-F.col("a")).alias("neg"))).alias("hub")).select((-F.col("hub.neg")).alias("a"), "b")

    def _open(self, buckets: DataFrame, roots: DataFrame) -> DataFrame:
        """(sig, rid, root, members) of the buckets that span several components."""
        labelled = buckets.join(broadcast_if(roots, roots.count(), 16).withColumnRenamed("node", "rid"), "rid", "left").select("sig", "rid", F.coalesce("root", "rid").alias("root"), "members")
        return materialize(_in_runs(labelled, _several("root"), "sig long, rid long, root long, members long"), "open")

    def _few_pairs(self, opened: DataFrame) -> DataFrame:
        """Pairs of different components in small buckets: fewer than FEW / 2 for each member."""
        few = opened.where(F.col("members") <= FEW)
        other = few.select("sig", F.col("rid").alias("b"), F.col("root").alias("root_b"))
        return few.join(other, "sig").where("rid < b AND root <> root_b").select(F.col("rid").alias("a"), "b").distinct()

    def _prefix_pairs(self, unsettled: DataFrame, sets: DataFrame) -> DataFrame:
        """Pairs of different components that may link: those that share a crowded bucket, and a rare shingle early enough.

        With shingles ordered from rare to frequent, as counts by slot tell (any one order
        serves; a frequent shingle makes its slot frequent), two linked sets share one among
        the first n - tn + 1 of each, and what follows the first shared one must suffice for
        the overlap they need. Copies with many edits begin with shingles of their own and
        meet nobody. Of the documents with a shingle, those of its most frequent
        component are never paired with one another.
        """
        of = broadcast_if(unsettled.select("rid", "root"), unsettled.count(), 24)
        rows = sets.select("rid", "n", "grams").join(of, "rid")
        shared = sets.sparkSession.sparkContext.broadcast(_slot_counts(rows.select(F.explode("grams").alias("gram"))))
        first = rows.select("rid", "root", "n", "grams").mapInArrow(lean(_prefixes(shared, self.num, self.den)), "gram long, rid long, root long, n long, place long")
        first = materialize(first, "prefixes")
        groups = first.groupBy("gram", "root").agg(F.count(F.lit(1)).alias("k")).groupBy("gram").agg(F.count(F.lit(1)).alias("roots"), F.max(F.struct("k", "root")).alias("top")).where("roots > 1").select("gram", F.col("top.root").alias("top"))
        marked = first.join(groups, "gram")
        few = marked.where("root <> top").select("gram", *(F.col(c).alias(f"{c}_a") for c in ("rid", "root", "n", "place")))
        need = (F.col("n_a") + F.col("n")) * self.num
        room = F.least(F.col("n_a") - F.col("place_a"), F.col("n") - F.col("place")) + 1
        pairs = few.join(marked.drop("top"), "gram").where(F.col("root_a") != F.col("root")).where(room * (self.num + self.den) >= need)
        pairs = pairs.select(F.least("rid_a", "rid").alias("a"), F.greatest("rid_a", "rid").alias("b")).distinct()
        signed = lambda c: unsettled.select(F.col("rid").alias(c), F.col("sigs").alias(f"sigs_{c}"))
        return pairs.join(signed("a"), "a").join(signed("b"), "b").where(F.arrays_overlap("sigs_a", "sigs_b")).select("a", "b")

    def _one_id(self) -> DataFrame:
        """(a, b): representatives that rows of one id belong to."""
        several = self.sketched.groupBy("doc_id").count().where("count > 1").select("doc_id")
        return self.members().where("n > 0").join(several, "doc_id").where("doc_id <> rep").select(F.col("doc_id").alias("a"), F.col("rep").alias("b")).distinct()

    def roots(self) -> DataFrame:
        """(node, root) for the representatives that are linked with another, under the smallest one."""
        buckets = self._buckets()
        ids = materialize(buckets.select("rid").distinct(), "candidates")
        ids = broadcast_if(ids, ids.count(), 16)
        sets = self.rows.join(ids, F.col("doc_id") == F.col("rid"), "left_semi").select(F.col("doc_id").alias("rid"), "text").mapInArrow(lean(_pack_sets(self.width)), _SETS)
        repeated = self.repeated()
        sets = materialize(sets.dropDuplicates(["rid", "grams"]) if repeated else sets, "sets")
        settle(sets.sparkSession)
        links = self._linked(materialize(self._central_pairs(buckets), "pairs"), sets)
        roots = components(links.unionByName(self._one_id()) if repeated else links)
        opened = self._open(buckets, roots)
        if opened.isEmpty():
            return roots
        pairs = self._few_pairs(opened)
        crowded = materialize(opened.where(F.col("members") > FEW).groupBy("rid", "root").agg(F.collect_set("sig").alias("sigs")), "crowded")
        if not crowded.isEmpty():
            pairs = pairs.unionByName(self._prefix_pairs(crowded, sets)).distinct()
        found = self._linked(materialize(pairs, "pairs"), sets)
        return components(roots.select(F.col("node").alias("a"), F.col("root").alias("b")).unionByName(found))


def _with_components(join: Join) -> DataFrame:
    roots = join.roots()
    roots = broadcast_if(roots, roots.count(), 32)
    return join.members().join(roots, F.col("rep") == F.col("node"), "left").select("doc_id", F.col("n").alias("n_shingles"), F.coalesce("root", "rep").alias("component_id"))


def link_components(docs: DataFrame, **params) -> DataFrame:
    """(doc_id, n_shingles, component_id): the smallest id that each document reaches by links."""
    return _with_components(Join(docs, **params))


def keep_one(docs: DataFrame, *, id_col: str = "doc_id", text_col: str = "text", width: int = 5, num: int = 80, den: int = 100) -> DataFrame:
    """One document of each component, that of the smallest id; columns as in ``docs``. Null ids stay."""
    join = Join(docs, id_col=id_col, text_col=text_col, width=width, num=num, den=den)
    gone = materialize(_with_components(join).where("doc_id <> component_id").select("doc_id").distinct(), "removed")
    settle(docs.sparkSession)
    gone = broadcast_if(gone.withColumnRenamed("doc_id", "__gone"), gone.count(), 16)
    left = docs.join(gone, F.col(id_col) == F.col("__gone"), "left_anti")
    if not join.repeated():
        return left
    twice = join.sketched.groupBy("doc_id").count().where("count > 1 AND doc_id IS NOT NULL").select(F.col("doc_id").alias("__twice"))
    once = left.join(twice, F.col(id_col) == F.col("__twice"), "left_anti")
    return once.unionByName(left.join(twice, F.col(id_col) == F.col("__twice"), "left_semi").dropDuplicates([id_col]))
