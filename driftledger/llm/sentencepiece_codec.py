"""SentencePiece encoding and decoding with an Aho-Corasick automaton and one Viterbi pass.

The automaton holds every ordinary piece. It reads a text once; at each position its
output links give the pieces that end there, and each relaxes the best score of that
position from the position where it starts. For a unigram model the score is the sum of
the pieces' scores. For a BPE model a piece may follow another only if merging their
joined characters gives back just these two; by that rule every prefix has exactly one
path, which is what the merges of the model give, so the ids equal the reference
library's. Characters without a piece become UTF-8 byte pieces, or the unknown piece.

No piece holds a space mark after another character (checked when the model is loaded), so
texts are cut before space marks and the paths of words are kept in a bounded memory.

Cases: null text counts as empty and gives no ids; the mark U+2581 inside a text decodes
to a space, as in the library; very long texts are encoded as a whole; repeated rows give
equal ids; an empty table gives no rows; a kept column that bears the name of a result gives
way to it, and no other column is touched.
Models that normalise text other than by marking spaces are refused.
"""

from __future__ import annotations

import hashlib
import re
from array import array
from collections import Counter
from collections.abc import Iterator
from typing import NamedTuple

import ahocorasick
import pyarrow as pa
from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F

from driftledger.llm.shared import WORKER_MEMORY, give_back, release_worker_memory

MARK = "▁"
#: Words whose paths a worker keeps, in each of two generations: when the younger is full it
#: becomes the older one, so that frequent words stay.
MEMORY = 65_000
#: Pairs of pieces whose fit a worker keeps, one in each slot: eight bytes a slot, a power of two.
PAIRS = 1 << 19
#: What an unknown character costs below the lowest score of the model.
UNKNOWN_PENALTY = 10.0
NORMAL, UNKNOWN, CONTROL, USER, UNUSED, BYTE = 1, 2, 3, 4, 5, 6


class Model(NamedTuple):
    """What a model file says, without the library's classes."""

    bpe: bool
    prefix: str
    pieces: list[str]
    kinds: list[int]
    scores: list[float]


def parse_model(model: bytes) -> Model:
    from sentencepiece import sentencepiece_model_pb2 as pb

    proto = pb.ModelProto()
    proto.ParseFromString(model)
    norm, trainer = proto.normalizer_spec, proto.trainer_spec
    if norm.precompiled_charsmap or norm.remove_extra_whitespaces or not norm.escape_whitespaces:
        raise ValueError("only models that leave texts as they are, but for space marks, are supported")
    bpe = trainer.model_type == pb.TrainerSpec.BPE
    if not bpe and trainer.model_type != pb.TrainerSpec.UNIGRAM:
        raise ValueError("only unigram and BPE models are supported")
    return Model(bpe, MARK if norm.add_dummy_prefix else "", [p.piece for p in proto.pieces], [p.type for p in proto.pieces], [p.score for p in proto.pieces])


class Codec:
    """Encoder and decoder of one model, given as the bytes of its file or as what they say."""

    def __init__(self, model: bytes | Model):
        self.bpe, self.prefix, self.pieces, self.kinds, self.scores = parse_model(model) if isinstance(model, bytes) else model
        self.ids = {p: i for i, (p, kind) in enumerate(zip(self.pieces, self.kinds)) if kind in (NORMAL, USER)}
        self.bytes = {int(p[3:5], 16): i for i, (p, kind) in enumerate(zip(self.pieces, self.kinds)) if kind == BYTE}
        self.byte_of = {i: b for b, i in self.bytes.items()}
        self.unknown = next(i for i, k in enumerate(self.kinds) if k == UNKNOWN)
        self.lowest = min((self.scores[i] for i in self.ids.values()), default=0.0) - UNKNOWN_PENALTY
        self.automaton = ahocorasick.Automaton()
        for piece, i in self.ids.items():
            self.automaton.add_word(piece, (i, len(piece)))
        if self.ids:
            self.automaton.make_automaton()
        self.by_word = not any(MARK in p.lstrip(MARK) for p in self.ids)
        self.by_line = self.by_word and not any("\n" in p for p in self.ids)
        self.single = {p for p in self.ids if len(p) == 1}
        self.stride = len(self.pieces) | 1
        self.fits = array("q", [-1 << 62]) * PAIRS  # twice (left id times stride plus right id), plus one where they fit
        self.spines: dict[tuple[int, bool], tuple | None] = {}
        self.ordered = self.bpe and self._ordered()
        self.words: dict[str, tuple[int, ...]] = {}
        self.older: dict[str, tuple[int, ...]] = {}
        self.shown = [self._shown(i) for i in range(len(self.pieces))]

    def _shown(self, i: int) -> str:
        kind = self.kinds[i]
        return "" if kind == CONTROL else " ⁇ " if kind == UNKNOWN else self.pieces[i].replace(MARK, " ")

    def merged(self, chars: list[str]) -> list[str]:
        """Plain merging: join the neighbours whose piece has the best score, leftmost first, until none is left."""
        parts = list(chars)
        while len(parts) > 1:
            best, where = None, -1
            for k in range(len(parts) - 1):
                i = self.ids.get(parts[k] + parts[k + 1])
                if i is not None and (best is None or self.scores[i] > best):
                    best, where = self.scores[i], k
            if best is None:
                break
            parts[where : where + 2] = [parts[where] + parts[where + 1]]
        return parts

    def _last_merge(self, piece: str) -> tuple[str, str] | None:
        """The two parts whose joining makes a piece of its characters; None if merging does not end with the piece."""
        parts = list(piece)
        while len(parts) > 2:
            best, where = None, -1
            for k in range(len(parts) - 1):
                i = self.ids.get(parts[k] + parts[k + 1])
                if i is not None and (best is None or self.scores[i] > best):
                    best, where = self.scores[i], k
            if best is None:
                return None
            parts[where : where + 2] = [parts[where] + parts[where + 1]]
        return (parts[0], parts[1]) if len(parts) == 2 else None

    def _ordered(self) -> bool:
        """Note each piece's parts; whether every piece comes after its parts, as training by merges leaves them.

        Pieces that share a score, as runs of space marks do, are left to plain merging.
        """
        times = Counter(self.scores[i] for p, i in self.ids.items() if len(p) > 1)
        self.tied = {p for p, i in self.ids.items() if len(p) > 1 and times[self.scores[i]] > 1}
        self.parts: dict[str, tuple[str, str]] = {}
        for piece, i in self.ids.items():
            if len(piece) > 1 and piece not in self.tied and (parts := self._last_merge(piece)) is not None:
                if any(len(p) > 1 and self.scores[self.ids[p]] <= self.scores[i] for p in parts):
                    return False
                self.parts[piece] = parts
        return True

    def _spine(self, piece: str, right: bool) -> list[tuple[str, float]] | None:
        """What stands at a piece's edge while it is merged, from the whole piece down, each with the score of the merge that takes it up."""
        key = piece, right
        if key not in self.spines:
            if len(self.spines) >= MEMORY:
                self.spines.clear()
            out, taken, at = [], float("-inf"), piece
            while at is not None:
                out.append((at, taken))
                if len(at) == 1:
                    break
                taken = self.scores[self.ids[at]]
                at = self.parts[at][right] if at in self.parts else None
            self.spines[key] = tuple(out) if at is not None else None
        return self.spines[key]

    def _stand(self, a: str, b: str) -> bool:
        """Whether no merge across the border comes before both pieces are whole; both spines are walked down together."""
        left, right = self._spine(a, True), self._spine(b, False)
        if left is None or right is None:
            return False
        ids, scores = self.ids, self.scores
        k = m = 0
        while True:
            (x, x_taken), (y, y_taken) = left[k], right[m]
            i = ids.get(x + y)
            # of equal merges the leftmost goes first: the one inside a, then that across, then the one inside b
            if i is not None and scores[i] > x_taken and scores[i] >= y_taken:
                return False
            # before the later of the two was made, its part stood there
            if k + 1 < len(left) and (m + 1 == len(right) or left[k + 1][1] <= right[m + 1][1]):
                k += 1
            elif m + 1 < len(right):
                m += 1
            else:
                return True

    def _fit(self, left: int, right: int) -> bool:
        """Whether the second piece may follow the first (BPE)."""
        a, b = (self.pieces[left] if left >= 0 else ""), self.pieces[right]
        if not self.ordered or a in self.tied or b in self.tied:
            found = self.merged(list(a + b)) == ([a, b] if a else [b])
        else:
            found = self._stand(a, b) if a else self._spine(b, False) is not None
        key = left * self.stride + right
        self.fits[key & PAIRS - 1] = key << 1 | found
        return found

    def path(self, text: str) -> tuple[int, ...]:
        """Ids of a text in which spaces are marked already."""
        n = len(text)
        starts: list[int] = [0] * (n + 1)  # of the last piece on the best path to each position
        last: list[int | None] = [None] * (n + 1)  # that piece; -1 for a character without a piece
        last[0] = -1
        whole = self.single.issuperset(text)
        if self.bpe:
            self._merge_pass(text, starts, last, whole)
        else:
            self._score_pass(text, starts, last, whole)
        out: list[int] = []
        p = n
        while p > 0:
            start, i = starts[p], last[p]
            if i >= 0:
                out.append(i)
            elif self.bytes:
                out += [self.bytes[b] for b in reversed(text[start:p].encode())]
            elif not out or out[-1] != self.unknown:
                out.append(self.unknown)
            p = start
        out.reverse()
        return tuple(out)

    def _merge_pass(self, text: str, starts: list[int], last: list, whole: bool) -> None:
        """BPE: the first piece that fits at a position is the only one, as every prefix has one path."""
        fits, fit_anew, ids, stride, slots = self.fits, self._fit, self.ids, self.stride, PAIRS - 1
        at = 0  # characters up to here are settled
        for end, (i, size) in self.automaton.iter(text) if ids else ():
            if not whole:
                for p in range(at, end):
                    if last[p + 1] is None and text[p] not in ids:
                        last[p + 1], starts[p + 1] = -1, p
                at = max(at, end)
            upto = end + 1
            if last[upto] is None:
                start = upto - size
                before = last[start]
                if before is not None:
                    key = before * stride + i
                    known = fits[key & slots]
                    if known & 1 if known >> 1 == key else fit_anew(before, i):
                        last[upto], starts[upto] = i, start
        for p in range(at, len(text)) if not whole else ():
            if last[p + 1] is None and text[p] not in ids:
                last[p + 1], starts[p + 1] = -1, p

    def _score_pass(self, text: str, starts: list[int], last: list, whole: bool) -> None:
        """Unigram: every piece that ends at a position relaxes its best score."""
        ids, scores, lowest = self.ids, self.scores, self.lowest
        best: list[float | None] = [None] * (len(text) + 1)
        best[0] = 0.0

        def settle(p: int) -> None:
            if text[p] not in ids and best[p] is not None and (best[p + 1] is None or best[p] + lowest > best[p + 1]):
                best[p + 1], last[p + 1], starts[p + 1] = best[p] + lowest, -1, p

        at = 0
        for end, (i, size) in self.automaton.iter(text) if ids else ():
            if not whole:
                for p in range(at, end):
                    settle(p)
                at = max(at, end)
            upto = end + 1
            start = upto - size
            if best[start] is not None and (best[upto] is None or best[start] + scores[i] > best[upto]):
                best[upto], last[upto], starts[upto] = best[start] + scores[i], i, start
        for p in range(at, len(text)) if not whole else ():
            settle(p)

    def _word(self, word: str) -> tuple[int, ...]:
        """Path of a space mark and a word without spaces, kept for the next time."""
        if self.by_line and "\n" in word:
            head, *rest = word.split("\n")
            ids = list(self._remembered(MARK + head))
            for line in rest:
                ids += self._remembered("\n")
                ids += self._remembered(line)
            found = tuple(ids)
        else:
            found = self.path(MARK + word)
        return found

    def _remembered(self, marked: str) -> tuple[int, ...]:
        if not marked:
            return ()
        key = " " + marked  # no word holds a space
        found = self.words.get(key)
        if found is None:
            found = self.older.get(key)
            if found is None:
                found = self.path(marked)
            self._keep(key, found)
        return found

    def _keep(self, word: str, ids: tuple[int, ...]) -> None:
        if len(self.words) >= MEMORY:
            self.words, self.older = {}, self.words
        if len(word) < 64:
            self.words[word] = ids

    def encode(self, text: str) -> list[int]:
        if not text:
            return []
        if not self.by_word or not self.prefix:
            return list(self.path(self.prefix + text.replace(" ", MARK)))
        out: list[int] = []
        if text[0] == " " or text[-1] == " " or "  " in text or MARK in text:
            marked = self.prefix + text.replace(" ", MARK)
            for run in re.findall(f"{MARK}*[^{MARK}]+|{MARK}+", marked):
                out += self._remembered(run) if "\n" not in run or not self.by_line else self._lines(run)
            return out
        for word in text.split(" "):
            ids = self.words.get(word)
            if ids is None:
                ids = self.older.get(word)
                if ids is None:
                    ids = self._word(word)
                self._keep(word, ids)
            out += ids
        return out

    def _lines(self, run: str) -> list[int]:
        out: list[int] = []
        for k, line in enumerate(run.split("\n")):
            out += self._remembered("\n") if k else ()
            out += self._remembered(line)
        return out

    def decode(self, ids: list[int]) -> str:
        shown, byte_of = self.shown, self.byte_of
        if byte_of and any(i in byte_of for i in set(ids)):
            out, run = [], bytearray()
            for i in ids:
                if i in byte_of:
                    run.append(byte_of[i])
                    continue
                if run:
                    out.append(run.decode("utf-8", "replace"))
                    run.clear()
                out.append(shown[i])
            out.append(run.decode("utf-8", "replace"))
            text = "".join(out)
        else:
            text = "".join([shown[i] for i in ids])
        return text[1:] if self.prefix and text[:1] == " " else text


_CODECS: dict[str, Codec] = {}
WORKER_MEMORY.append(_CODECS)


def _codec(key: str, shared) -> Codec:
    """The codec of a broadcast model, built once in each worker."""
    if key not in _CODECS:
        release_worker_memory()
        _CODECS[key] = Codec(shared.value)
        give_back()
    return _CODECS[key]


def read_model(path: str) -> bytes:
    """The bytes of a model file on the driver; executors get them by broadcast."""
    with open(path, "rb") as f:
        return f.read()


def _shared(spark: SparkSession, path: str):
    """(key, broadcast) of a model: the driver reads it, workers get what it says."""
    model = read_model(path)
    return hashlib.sha256(model).hexdigest(), spark.sparkContext.broadcast(parse_model(model))


def _encoder(spark: SparkSession, path: str):
    key, shared = _shared(spark, path)

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        import numpy as np

        pa.set_memory_pool(pa.system_memory_pool())
        codec = _codec(key, shared)
        for batch in batches:
            for start in range(0, batch.num_rows, 256):
                part = batch.slice(start, 256)
                texts = part.column("__text").to_pylist()
                rows = [codec.encode(t or "") for t in texts]
                same = [codec.decode(ids) == (t or "").replace(MARK, " ") for ids, t in zip(rows, texts)]
                offsets = np.zeros(len(rows) + 1, np.int32)
                np.cumsum([len(r) for r in rows], out=offsets[1:])
                flat = np.fromiter((i for r in rows for i in r), np.int32, int(offsets[-1]))
                keep = [i for i, name in enumerate(part.schema.names) if name != "__text"]
                yield pa.RecordBatch.from_arrays(
                    [*(part.column(i) for i in keep), pa.array(np.diff(offsets).astype(np.int64)), pa.ListArray.from_arrays(pa.array(offsets), pa.array(flat)), pa.array(same)],
                    [*(part.schema.names[i] for i in keep), "n_tokens", "ids", "round_trip"],
                )

    return run


def encode_documents(docs: DataFrame, model_path: str, *, keep: tuple[str, ...] = ("doc_id",), text_col: str = "text") -> DataFrame:
    """Columns ``keep`` with ``n_tokens``, ``ids`` and ``round_trip`` (decoding gives the text back)."""
    rows = docs.select(*(c for c in keep if c not in ("n_tokens", "ids", "round_trip", "__text")), F.col(text_col).alias("__text"))
    schema = ", ".join(f"`{f.name}` {f.dataType.simpleString()}" for f in rows.schema.fields if f.name != "__text")
    return rows.mapInArrow(_encoder(docs.sparkSession, model_path), f"{schema}, n_tokens long, ids array<int>, round_trip boolean")


def decode_documents(encoded: DataFrame, model_path: str, *, keep: tuple[str, ...] = ("doc_id",), ids_col: str = "ids") -> DataFrame:
    """Columns ``keep`` with the decoded ``text``; null ids give null."""
    key, shared = _shared(encoded.sparkSession, model_path)
    rows = encoded.select(*(c for c in keep if c not in ("text", "__ids")), F.col(ids_col).alias("__ids"))
    schema = ", ".join(f"`{f.name}` {f.dataType.simpleString()}" for f in rows.schema.fields if f.name != "__ids")

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        codec = _codec(key, shared)
        for batch in batches:
            names = [n for n in batch.schema.names if n != "__ids"]
            texts = [None if ids is None else codec.decode(ids) for ids in batch.column("__ids").to_pylist()]
            yield pa.RecordBatch.from_arrays([*(batch.column(n) for n in names), pa.array(texts, pa.string())], [*names, "text"])

    return rows.mapInArrow(run, f"{schema}, text string")
