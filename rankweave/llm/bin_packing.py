"""Best-two-fit packing of tokenised documents into sequences of bounded length.

The plan needs only how many pieces have each length, at most ``capacity`` numbers whatever the corpus. Bins are made in bulk:
fill one greedily, longest piece first; swap its smallest piece for the two unpacked ones that fit the widened gap best, if
they fit more tightly; then repeat that bin as often as the counts allow. Every piece finds its place by its rank
among pieces of its length: rank within its task, plus the pieces that earlier tasks counted.
"""

from __future__ import annotations

import zlib
from bisect import bisect_right
from collections import Counter
from collections.abc import Iterator
from itertools import repeat

import numpy as np
import pyarrow as pa
import pyarrow.compute as pc
from pyspark import TaskContext
from pyspark.sql import DataFrame, Window
from pyspark.sql import functions as F
from tokenizers import Tokenizer, pre_tokenizers

from .common import relieve, settled

CAPACITY = 2048
END = bytes(4)
#: Words that a worker remembers ids of.
MEMO = 400_000
#: Words given to the tokenizer at once.
JOINED = 500
#: Words that end in an ASCII letter and then marks: both halves are tokenised alone, as such a letter ends a run of the tokenizer.
HALVES = r"^(?P<core>.*[a-z])(?P<tail>[.,!?;:*$%&#|]+)$"
PIECES = "doc_id long, piece int, start long, length long, ids_crc32 long, task int, nth long"


class WordIds:
    """Ids of texts, word by word: this tokenizer drops white space, so that no token spans words."""

    def __init__(self, path: str):
        self.tokenizer, self.plain = Tokenizer.from_file(path), Tokenizer.from_file(path)
        self.plain.normalizer = None  # no-ops for lower-case ASCII letters between spaces
        self.plain.pre_tokenizer = pre_tokenizers.Sequence([pre_tokenizers.WhitespaceSplit(), pre_tokenizers.ByteLevel(add_prefix_space=False, use_regex=False)])
        vocabulary = self.tokenizer.get_vocab()
        self.closes = np.zeros(max(vocabulary.values()) + 1, bool)
        self.closes[[i for x, i in vocabulary.items() if x.endswith("</w>")]] = True
        self.forget()

    def forget(self) -> None:
        """Row r, that of the word known[r], has pool[starts[r] : starts[r] + sizes[r]]."""
        self.known = pa.array([], pa.string())
        self.pool, self.starts, self.sizes = np.zeros(0, np.uint32), np.zeros(0, np.int64), np.zeros(0, np.int64)

    def _ids(self, text: str, tokenizer: Tokenizer) -> np.ndarray:
        return np.array(tokenizer.encode_batch_fast([text], add_special_tokens=False)[0].ids, np.uint32)

    def _learn(self, fresh: pa.Array) -> None:
        """Words of letters only are one run of the tokenizer each, so that many can go to it as one text; where that doesn't hold, each goes alone."""
        letters, plain = pc.utf8_is_alpha(fresh), pc.and_(pc.string_is_ascii(fresh), pc.ascii_is_lower(fresh))
        words, ids, sizes = [], [], []

        def alone(part: list[str]) -> None:
            each = [self._ids(w, self.tokenizer) for w in part]
            words.extend(part)
            ids.extend(each)
            sizes.append(np.array([len(x) for x in each], np.int64))

        for own, tokenizer in ((pc.and_(letters, plain), self.plain), (pc.and_not(letters, plain), self.tokenizer)):
            chosen = fresh.filter(own).to_pylist()
            for at in range(0, len(chosen), JOINED):
                part = chosen[at : at + JOINED]
                found = self._ids(" ".join(part), tokenizer)
                cuts = np.flatnonzero(self.closes[found]) + 1
                if len(cuts) == len(part) and cuts[-1] == len(found):
                    words += part
                    ids.append(found)
                    sizes.append(np.diff(cuts, prepend=0))
                else:
                    alone(part)
        alone(fresh.filter(pc.invert(letters)).to_pylist())
        sizes = np.concatenate(sizes)
        self.starts = np.concatenate([self.starts, len(self.pool) + np.cumsum(sizes) - sizes])
        self.sizes = np.concatenate([self.sizes, sizes])
        self.pool = np.concatenate([self.pool, *ids])
        self.known = pa.concat_arrays([self.known, pa.array(words, pa.string())])

    def rows(self, words: pa.Array) -> np.ndarray:
        """The row of each."""
        coded = words.dictionary_encode()
        at = pc.index_in(coded.dictionary, value_set=self.known)
        if at.null_count:
            self._learn(coded.dictionary.filter(at.is_null()))
            at = pc.index_in(coded.dictionary, value_set=self.known)
        return at.to_numpy()[coded.indices.to_numpy()]

    def gathered(self, rows: np.ndarray) -> np.ndarray:
        sizes = self.sizes[rows]
        return self.pool[np.repeat(self.starts[rows] - (np.cumsum(sizes) - sizes), sizes) + np.arange(sizes.sum())]

    def encode(self, texts: pa.Array) -> list[bytes]:
        """Ids of each text, 4 bytes each; ASCII letters are lowered first, as the tokenizer would, but where special tokens might stand, which it finds before. Null: none."""
        if len(self.known) > MEMO:
            self.forget()
        texts = texts.fill_null("")
        words = pc.ascii_split_whitespace(pc.if_else(pc.match_substring(texts, "<|"), texts, pc.ascii_lower(texts)))
        coded = words.flatten().dictionary_encode()
        each = coded.dictionary
        halves = pc.extract_regex(each, HALVES)
        core, tail = pc.coalesce(halves.field(0), each), pc.coalesce(halves.field(1), "")
        whole = np.asarray(halves.is_null())
        core, tail = pc.if_else(whole, each, core), pc.if_else(whole, "", tail)
        at, rows = coded.indices.to_numpy(), np.stack([self.rows(core), self.rows(tail)], axis=1)
        ends = np.cumsum(np.concatenate([[0], self.sizes[rows].sum(axis=1)[at]]))
        rows = rows[at].ravel()
        raw = self.gathered(rows[self.sizes[rows] > 0]).astype("<u4", copy=False)
        cuts = ends[words.offsets.to_numpy() - words.offsets[0].as_py()].tolist()
        return [raw[a:b].tobytes() for a, b in zip(cuts, cuts[1:], strict=False)]


_WORDS: dict[str, WordIds] = {}


def tokenised(path: str, capacity: int = CAPACITY, hold: int = 1 << 22):
    """For mapInArrow over (doc_id, text): PIECES. hold: bytes of text worked on together, unless one text has more."""

    def rows(own: WordIds, ids: list, texts: pa.Array, nth: Counter, task: int) -> Iterator[pa.RecordBatch]:
        out = []
        for doc_id, packed in zip(ids, own.encode(texts), strict=True):
            packed += END
            for piece, at in enumerate(range(0, len(packed), 4 * capacity)):
                part = packed[at : at + 4 * capacity]
                length = len(part) // 4
                out.append((doc_id, piece, at // 4, length, zlib.crc32(part), task, nth[length]))
                nth[length] += 1
        kinds = [pa.int64(), pa.int32(), *[pa.int64()] * 3, pa.int32(), pa.int64()]
        names = [x.split()[0] for x in PIECES.split(", ")]
        for at in range(0, len(out), 20_000):
            yield pa.RecordBatch.from_arrays([pa.array(list(c), k) for c, k in zip(zip(*out[at : at + 20_000], strict=True), kinds, strict=True)], names)

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        if path not in _WORDS:
            _WORDS[path] = WordIds(path)
        nth, task = Counter(), TaskContext.get().partitionId()
        for batch in batches:
            ids, texts = batch.column(0).to_pylist(), batch.column(1)
            sizes = np.cumsum(pc.binary_length(texts).fill_null(0).to_numpy(zero_copy_only=False).astype(np.int64))
            at = 0
            while at < len(ids):
                to = max(at + 1, int(np.searchsorted(sizes, (sizes[at - 1] if at else 0) + hold, side="right")))
                yield from rows(_WORDS[path], ids[at:to], texts.slice(at, to - at), nth, task)
                at = to
            relieve()

    return run


def plan_bins(counts: dict[int, int], capacity: int = CAPACITY) -> list[tuple[Counter, int]]:
    """(lengths of a bin, how many such bins), in the order of sequence numbers; every piece is in one."""
    left = {k: v for k, v in counts.items() if v > 0}
    if left and (min(left) < 1 or max(left) > capacity):
        raise ValueError("lengths have to be from 1 to the capacity")
    lengths = sorted(left)
    bins = []
    while lengths:
        own, gap = Counter(), capacity

        def spare(x: int, own: Counter = own) -> int:
            return left[x] - own[x]

        at = len(lengths)
        while gap and (at := bisect_right(lengths, gap, 0, at)):
            x = lengths[at - 1]
            n = min(spare(x), gap // x)
            own[x] += n
            gap -= n * x
            at -= 1
        while gap:
            smallest = min(x for x, n in own.items() if n)
            room = gap + smallest
            free = [x for x in lengths if spare(x) > 0 and x < room]
            best = (smallest, 0, 0)
            i, j = 0, len(free) - 1
            while i <= j:
                a, b = free[i], free[j]
                if a + b > room or (i == j and spare(a) < 2):
                    j -= 1
                    continue
                best = max(best, (a + b, b, a))
                i += 1
            if not best[1]:
                break
            own[smallest] -= 1
            own[best[1]] += 1
            own[best[2]] += 1
            gap = room - best[0]
        own = +own
        times = min(left[x] // n for x, n in own.items())
        for x, n in own.items():
            left[x] -= n * times
        lengths = [x for x in lengths if left[x]]
        bins.append((own, times))
    return bins


class Places:
    """Where the n-th piece of a length goes: numbers of a bounded plan, looked up by binary search."""

    def __init__(self, bins: list[tuple[Counter, int]]):
        slots, first, used = [], 0, Counter()
        for own, times in bins:
            offset = 0
            for x, n in sorted(own.items(), reverse=True):
                slots.append((x, used[x], n, first, offset))
                used[x] += n * times
                offset += n * x
            first += times
        slots = sorted(slots) or [(0, 0, 1, 0, 0)]
        self.length, self.begin, self.copies, self.first, self.offset = map(np.array, zip(*slots, strict=True))
        self.sequences = first

    def find(self, length: np.ndarray, rank: np.ndarray) -> tuple[np.ndarray, np.ndarray]:
        order = self.length * (1 << 48) + self.begin
        at = np.searchsorted(order, length * (1 << 48) + rank, side="right") - 1
        inside = rank - self.begin[at]
        return self.first[at] + inside // self.copies[at], self.offset[at] + inside % self.copies[at] * length


def pack(documents: DataFrame, path: str, capacity: int = CAPACITY) -> DataFrame:
    """One row for each piece: doc_id, piece, start, length, ids_crc32, sequence_id, offset.

    Null texts are empty: one piece of one id. Repeated rows are packed each. Only the counts by length (``capacity`` at most) reach the driver.
    """
    pieces = settled(documents.select("doc_id", "text").mapInArrow(tokenised(path, capacity), PIECES))
    by_task = pieces.groupBy("task", "length").agg(F.count("*").alias("n"))
    totals = {r["length"]: r["n"] for r in by_task.groupBy("length").agg(F.sum("n").alias("n")).collect()}
    places = Places(plan_bins(totals, capacity))
    earlier = by_task.withColumn("base", F.sum("n").over(Window.partitionBy("length").orderBy("task")) - F.col("n")).drop("n")
    names = ["doc_id", "piece", "start", "length", "ids_crc32", "sequence_id", "offset"]

    def seat(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        for batch in batches:
            length, rank = (batch.column(i).to_numpy() for i in (3, 5))
            sequence, offset = places.find(length, rank)
            yield pa.RecordBatch.from_arrays([*batch.columns[:5], pa.array(sequence, pa.int64()), pa.array(offset, pa.int64())], names)

    ranked = pieces.join(earlier, ["task", "length"]).select(*names[:5], (F.col("nth") + F.col("base")).alias("rank"))
    return ranked.mapInArrow(seat, "doc_id long, piece int, start long, length long, ids_crc32 long, sequence_id long, offset long")
