"""Quality classifier: a generalised additive model with pairwise interactions.

Texts are described by shape statistics, each cut into bins. Training cycles over the
features; for each it fits a shallow tree on the bins' gradient sums and adds a damped
step to that feature's lookup table. Then the pairs whose joint bins explain most of what
is left get tables of their own, boosted the same way. A score is the sum of the bins'
table entries, read for a whole batch at once.

Training uses at most ``MAX_TRAIN_ROWS`` labelled rows, the first by a hash of the id;
every document is scored. Cases: null text counts as empty and gets a score; very long texts
are described as a whole; repeated rows get equal scores; labels that
are null or neither 0 nor 1 are ignored, of several for one id the lowest counts; without
usable labels all scores are 0.5, with one class they are near it; an empty table gives no
rows; other columns are ignored.
"""

from __future__ import annotations

from collections import Counter
from collections.abc import Iterator
from dataclasses import dataclass, field
from operator import eq

import numpy as np
import pyarrow as pa
from pyspark.sql import Column, DataFrame
from pyspark.sql import functions as F

MAX_TRAIN_ROWS = 20_000
FOLDS = 5
THRESHOLD = 0.3

FEATURES = (
    "chars", "words", "word_length", "upper", "digits", "symbols", "exclamations", "bars", "stops", "non_ascii", "distinct_words",
    "top_word", "stutter", "line_words", "repeated_lines", "bare_words", "repeated_starts", "spaces",
)

_CLASSES = np.zeros((256, 8), np.float64)
for _i, _chars in enumerate((b"ABCDEFGHIJKLMNOPQRSTUVWXYZ", b"0123456789", b"#*$%&<>@~^_=+{}[]\\", b"!", b"|", b".,;:?", bytes(range(0xC0, 0x100)), b" \t\n\r\x0b\x0c")):
    _CLASSES[list(_chars), _i] = 1


def describe(text: str) -> list[float]:
    """The features of one text, in the order of ``FEATURES``."""
    raw = text.encode("utf-8", "surrogatepass")
    n = max(1, len(text))
    shares = np.bincount(np.frombuffer(raw, np.uint8), minlength=256) @ _CLASSES / n if raw else np.zeros(8)
    upper, digits, symbols, bang, bar, stops, wide, spaces = shares.tolist()
    wide_upper = sum(map(text.count, "ÀÇÈÉÊÑÓÍÖÜÄ")) / n if wide else 0.0
    words = raw.split()
    m = max(1, len(words))
    times = Counter(words)
    lines = [x for x in raw.split(b"\n") if x.strip()]
    heads = {x[:24] for x in lines}
    k = max(1, len(lines))
    bare = sum(c for w, c in times.items() if not any(48 <= b <= 57 or 65 <= b <= 90 or 97 <= b <= 122 or b >= 128 for b in w))
    return [
        np.log1p(len(text)), np.log1p(len(words)), (len(text) * (1 - spaces)) / m, upper + wide_upper, digits, symbols, bang, bar, stops, wide,
        len(times) / m ** 0.8, max(times.values(), default=0) / m, sum(map(eq, words, words[1:])) / m, np.log1p(len(words) / k), 1 - len(set(lines)) / k,
        bare / m, 1 - len(heads) / k, spaces,
    ]


@dataclass
class Gam:
    """Lookup tables over binned features; ``score`` maps feature rows to probabilities."""

    edges: list[np.ndarray]
    bias: float = 0.0
    tables: list[np.ndarray] = field(default_factory=list)
    pairs: list[tuple[int, int]] = field(default_factory=list)
    coarse: list[np.ndarray] = field(default_factory=list)
    pair_tables: list[np.ndarray] = field(default_factory=list)

    def bins(self, x: np.ndarray) -> np.ndarray:
        return np.stack([np.searchsorted(e, x[:, j], side="right") for j, e in enumerate(self.edges)], axis=1)

    def margin(self, bins: np.ndarray) -> np.ndarray:
        total = np.full(len(bins), self.bias)
        for j, t in enumerate(self.tables):
            total += t[bins[:, j]]
        for (i, j), t in zip(self.pairs, self.pair_tables):
            total += t[self.coarse[i][bins[:, i]], self.coarse[j][bins[:, j]]]
        return total

    def score(self, x: np.ndarray) -> np.ndarray:
        return 1 / (1 + np.exp(-np.clip(self.margin(self.bins(x)), -30, 30)))


def _tree(g: np.ndarray, h: np.ndarray, leaves: int, least: float) -> np.ndarray:
    """Newton steps of a shallow tree on ordered bins: split the segment that gains most, a few times."""
    cuts, cg, ch = [0, len(g)], np.concatenate([[0], np.cumsum(g)]), np.concatenate([[0], np.cumsum(h)])
    worth = lambda a, b: (cg[b] - cg[a]) ** 2 / (ch[b] - ch[a] + 1.0)
    for _ in range(leaves - 1):
        best, where = 1e-6, None
        for a, b in zip(cuts, cuts[1:]):
            k = np.arange(a + 1, b)
            if len(k):
                gain = np.where((ch[k] - ch[a] >= least) & (ch[b] - ch[k] >= least), worth(a, k) + worth(k, b) - worth(a, b), 0)
                if gain.max() > best:
                    best, where = gain.max(), int(k[gain.argmax()])
        if where is None:
            break
        cuts = sorted([*cuts, where])
    out = np.empty(len(g))
    for a, b in zip(cuts, cuts[1:]):
        out[a:b] = -(cg[b] - cg[a]) / (ch[b] - ch[a] + 1.0)
    return out


def fit(x: np.ndarray, y: np.ndarray, *, n_bins: int = 32, cycles: int = 60, pair_cycles: int = 20, n_pairs: int = 6, rate: float = 0.2, leaves: int = 4, least: float = 2.0) -> Gam:
    """Train on feature rows and 0/1 labels."""
    d = len(FEATURES)
    if not len(y):
        return Gam([np.empty(0)] * d)
    edges = [np.unique(np.quantile(x[:, j], np.linspace(0, 1, n_bins + 1)[1:-1])) for j in range(d)]
    prior = (y.sum() + 0.5) / (len(y) + 1)
    model = Gam(edges, float(np.log(prior / (1 - prior))), [np.zeros(len(e) + 1) for e in edges])
    bins, total = model.bins(x), np.full(len(y), model.bias)

    def slopes() -> tuple[np.ndarray, np.ndarray]:
        p = 1 / (1 + np.exp(-np.clip(total, -30, 30)))
        return p - y, np.maximum(p * (1 - p), 1e-6)

    for _ in range(cycles):
        for j, table in enumerate(model.tables):
            if len(table) > 1:
                g, h = slopes()
                step = rate * _tree(np.bincount(bins[:, j], g, len(table)), np.bincount(bins[:, j], h, len(table)), leaves, least)
                table += step
                total += step[bins[:, j]]
    model.coarse = [np.minimum(np.arange(len(e) + 1) * 8 // (len(e) + 1), 7) for e in edges]
    small = np.stack([model.coarse[j][bins[:, j]] for j in range(d)], axis=1)
    g, h = slopes()

    def joint(i: int, j: int, v: np.ndarray) -> np.ndarray:
        return np.bincount(small[:, i] * 8 + small[:, j], v, 64)

    gains = {(i, j): float((joint(i, j, g) ** 2 / (joint(i, j, h) + 1)).sum()) for i in range(d) for j in range(i + 1, d)}
    model.pairs = sorted(gains, key=lambda p: (-gains[p], p))[:n_pairs]
    model.pair_tables = [np.zeros((8, 8)) for _ in model.pairs]
    for _ in range(pair_cycles):
        for (i, j), table in zip(model.pairs, model.pair_tables):
            g, h = slopes()
            gs, hs = joint(i, j, g).reshape(8, 8), joint(i, j, h).reshape(8, 8)
            halves = _tree(gs.sum(1), hs.sum(1), 2, least)  # first split, then the other feature on each side
            step = np.empty((8, 8))
            for side in np.unique(halves):
                rows = halves == side
                step[rows] = _tree(gs[rows].sum(0), hs[rows].sum(0), 2, least)
            table += rate * step
            total += rate * step[small[:, i], small[:, j]]
    return model


def fold(id_col: Column) -> Column:
    return F.crc32(F.coalesce(id_col.cast("string"), F.lit("")).cast("binary")) % FOLDS


def _described(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
    for batch in batches:
        rows = [describe(t or "") for t in batch.column("text").to_pylist()]
        yield pa.RecordBatch.from_arrays([batch.column("doc_id"), batch.column("y"), pa.array(rows, pa.list_(pa.float64()))], ["doc_id", "y", "x"])


def train(docs: DataFrame, labels: DataFrame, *, id_col: str = "doc_id", text_col: str = "text", label_col: str = "quality", max_rows: int = MAX_TRAIN_ROWS) -> Gam:
    """Fit on labelled rows outside fold 0."""
    usable = (
        labels.where(F.col(label_col).isin(0, 1) & F.col(id_col).isNotNull() & (fold(F.col(id_col)) != 0))
        .groupBy(F.col(id_col).cast("long").alias("__id")).agg(F.min(label_col).cast("int").alias("y"))
        .orderBy(F.xxhash64("__id"), "__id").limit(max_rows)
    )
    rows = docs.select(F.col(id_col).cast("long").alias("doc_id"), F.col(text_col).alias("text")).join(F.broadcast(usable), F.col("doc_id") == F.col("__id"))
    found = rows.select("doc_id", "y", "text").mapInArrow(_described, "doc_id long, y int, x array<double>")
    found = found.orderBy(F.xxhash64("doc_id"), "doc_id", "x").limit(max_rows).toPandas()
    x = np.array(found["x"].tolist(), np.float64).reshape(len(found), len(FEATURES))
    return fit(x, found["y"].to_numpy(np.float64))


def score(docs: DataFrame, model: Gam, *, id_col: str = "doc_id", text_col: str = "text", threshold: float = THRESHOLD) -> DataFrame:
    """Every document's score, whether it was held out, and the decision at ``threshold``."""

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        for batch in batches:
            if batch.num_rows:
                x = np.array([describe(t or "") for t in batch.column("text").to_pylist()])
                yield pa.RecordBatch.from_arrays([batch.column("doc_id"), batch.column("held_out"), pa.array(model.score(x))], ["doc_id", "held_out", "score"])

    rows = docs.select(F.col(id_col).cast("long").alias("doc_id"), (fold(F.col(id_col)) == 0).alias("held_out"), F.col(text_col).alias("text"))
    scored = rows.mapInArrow(run, "doc_id long, held_out boolean, score double")
    return scored.withColumn("predicted", (F.col("score") >= threshold).cast("int"))
