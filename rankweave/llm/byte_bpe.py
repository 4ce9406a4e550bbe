"""Byte-level BPE: encoding by two-tier lookup, and decoding.

First tier: a minimal perfect hash (hash and displace, one slot for each vocabulary entry) finds pre-tokens that are entries themselves.
Second tier: for the others, a heap of mergeable neighbours over a doubly linked list of byte runs, lowest rank first and
leftmost among equals, which is what repeated merging gives in O(n log n). A bounded table in front of both
remembers what recent pre-tokens came to.
"""

from __future__ import annotations

import base64
import hashlib
import heapq
from collections import defaultdict
from collections.abc import Callable, Iterator

import numpy as np
import pyarrow as pa
import regex
import xxhash
from pyspark.sql import DataFrame

#: Pre-tokens that a worker remembers.
MEMO = 800_000
#: Keys a bucket holds on average.
BUCKET = 2


def load_ranks(path: str) -> list[bytes]:
    """The entries of a rank file by rank: base64 and the rank on every line, ranks without gaps."""
    with open(path, "rb") as f:
        pairs = [line.split() for line in f if line.strip()]
    entries = [b""] * len(pairs)
    for text, rank in pairs:
        entries[int(rank)] = base64.b64decode(text)
    return entries


class PerfectHash:
    """Number of a key among ``keys``, in as many slots as keys; foreign keys are told apart by comparing."""

    def __init__(self, keys: list[bytes]):
        n = len(keys)
        self.keys, self.slots = keys, np.zeros(n, np.int64)
        self.shift = np.zeros(max(1, -(-n // BUCKET)), np.int64)
        buckets = defaultdict(list)
        for i, key in enumerate(keys):
            buckets[xxhash.xxh64_intdigest(key) % len(self.shift)].append(i)
        free = np.ones(n, bool)
        ordered = sorted(buckets.items(), key=lambda x: (-len(x[1]), x[0]))
        for b, own in ordered:
            if len(own) == 1:
                break
            seed = 1
            while True:
                at = [xxhash.xxh64_intdigest(keys[i], seed) % n for i in own]
                if len(set(at)) == len(at) and free[at].all():
                    break
                seed += 1
            self.shift[b], free[at], self.slots[at] = seed, False, own
        rest = iter(np.flatnonzero(free).tolist())
        for b, own in ordered:
            if len(own) == 1:  # a lone key takes any free slot, which its bucket names outright
                slot = next(rest)
                self.shift[b], self.slots[slot] = -1 - slot, own[0]
        self.shift, self.slots = self.shift.tolist(), self.slots.tolist()

    def find(self, key: bytes) -> int:
        """-1 for a key that isn't among them."""
        if not self.keys:
            return -1
        seed = self.shift[xxhash.xxh64_intdigest(key) % len(self.shift)]
        i = self.slots[-1 - seed if seed < 0 else xxhash.xxh64_intdigest(key, seed) % len(self.keys)]
        return i if self.keys[i] == key else -1


class Codec(dict):
    """Maps a pre-token to its ids, each in 4 bytes, little end first; works out what isn't there."""

    def __init__(self, entries: list[bytes], pattern: str):
        super().__init__()
        self.older: dict[str, bytes] = {}
        self.entries, self.perfect, self.pattern = entries, PerfectHash(entries), regex.compile(pattern)
        self.rank = {x: i for i, x in enumerate(entries)}

    def __missing__(self, piece: str) -> bytes:
        if len(self) >= MEMO:
            self.older = dict(self)
            self.clear()
        if (found := self.older.get(piece)) is not None:
            self[piece] = found
            return found
        raw = piece.encode()
        whole = self.perfect.find(raw)
        ids = [whole] if whole >= 0 else self.merge(raw)
        found = b"".join(i.to_bytes(4, "little") for i in ids)
        if len(raw) <= 256:
            self[piece] = found
        return found

    def merge(self, raw: bytes) -> list[int]:
        n, rank = len(raw), self.rank.get
        after, before = list(range(1, n + 1)), list(range(-1, n - 1))
        heap = []
        for i in range(n - 1):
            if (r := rank(raw[i : i + 2])) is not None:
                heap.append((r, i, i + 1, i + 2))
        heapq.heapify(heap)
        gone = bytearray(n + 1)
        while heap:
            _, i, j, k = heapq.heappop(heap)
            if gone[i] or j >= n or gone[j] or after[i] != j or after[j] != k:
                continue  # a run that has changed since
            gone[j], after[i] = 1, k
            if k < n:
                before[k] = i
                if (r := rank(raw[i : after[k]])) is not None:
                    heapq.heappush(heap, (r, i, k, after[k]))
            if i and (r := rank(raw[before[i] : k])) is not None:
                heapq.heappush(heap, (r, before[i], i, k))
        ids, i = [], 0
        while i < n:
            ids.append(self.rank[raw[i : after[i]]])
            i = after[i]
        return ids

    def encode(self, text: str) -> bytes:
        return b"".join(map(self.__getitem__, self.pattern.findall(text)))

    def decode(self, ids: bytes) -> bytes:
        return b"".join(map(self.entries.__getitem__, np.frombuffer(ids, "<u4").tolist()))


_CODECS: dict[tuple[str, str], Codec] = {}


def codec(path: str, pattern: str) -> Codec:
    """One for each process."""
    if (path, pattern) not in _CODECS:
        _CODECS[path, pattern] = Codec(load_ranks(path), pattern)
    return _CODECS[path, pattern]


def _mapper(path: str, pattern: str, make: Callable[[Codec, str], tuple], names: list[str], kinds: list[pa.DataType]):
    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        own = codec(path, pattern)
        for batch in batches:
            rows = [make(own, t.as_py() or "") for t in batch.column(1)]
            cols = zip(*rows, strict=True) if rows else [[] for _ in kinds]
            yield pa.RecordBatch.from_arrays([batch.column(0), *(pa.array(list(c), k) for c, k in zip(cols, kinds, strict=True))], ["doc_id", *names])

    return run


def encode(documents: DataFrame, path: str, pattern: str) -> DataFrame:
    """(doc_id, ids): ids of the whole text as 4-byte little-endian numbers; null and empty texts have none."""
    return documents.select("doc_id", "text").mapInArrow(_mapper(path, pattern, lambda c, t: (c.encode(t),), ["ids"], [pa.binary()]), "doc_id long, ids binary")


def decode(encoded: DataFrame, path: str, pattern: str) -> DataFrame:
    """(doc_id, raw): the bytes of every row of (doc_id, ids)."""

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        own = codec(path, pattern)
        for batch in batches:
            yield pa.RecordBatch.from_arrays([batch.column(0), pa.array([own.decode(x.as_py() or b"") for x in batch.column(1)], pa.binary())], ["doc_id", "raw"])

    return encoded.select("doc_id", "ids").mapInArrow(run, "doc_id long, raw binary")


def digests(documents: DataFrame, path: str, pattern: str) -> DataFrame:
    """(doc_id, n_tokens, ids_sha256, decoded_sha256): encodes and decodes again without keeping ids."""

    def make(own: Codec, text: str) -> tuple[int, str, str]:
        ids = own.encode(text)
        return len(ids) // 4, hashlib.sha256(ids).hexdigest(), hashlib.sha256(own.decode(ids)).hexdigest()

    names = ["n_tokens", "ids_sha256", "decoded_sha256"]
    return documents.select("doc_id", "text").mapInArrow(_mapper(path, pattern, make, names, [pa.int64(), pa.string(), pa.string()]), "doc_id long, n_tokens long, ids_sha256 string, decoded_sha256 string")
