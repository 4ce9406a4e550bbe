"""SimHash fingerprints of whole texts (worker-side, one Arrow batch at a time).

A-Z are lower-cased, words are runs of characters other than ASCII white space, and every 4-word
shingle counts once per occurrence. A text with fewer words is one shingle; a text without words
(or a null one) has fingerprint zero. Memory: one text and at most ``BLOCK`` hashes at a time.
"""

from __future__ import annotations

from collections.abc import Iterator
from itertools import islice, repeat

import numpy as np
import pyarrow as pa
import xxhash

from .common import relieve

SHINGLE_WORDS = 4
SEED = 42
BLOCK = 255 * 256
#: Numbers of 64 bits that hold the parities of a set.
ODD = 8
#: Hashes among which a task looks for shingles that several sets have.
AMONG = 1 << 20


def _bit_counts(digests: bytes) -> np.ndarray:
    """Set bits by position (most significant first) over 8-byte digests laid end to end."""
    bits = np.unpackbits(np.frombuffer(digests, np.uint8).reshape(-1, 8), axis=1)
    whole = len(bits) // 255 * 255
    counts = bits[whole:].sum(axis=0, dtype=np.int64)
    if whole:
        counts += bits[:whole].reshape(-1, 255, 64).sum(axis=1, dtype=np.uint8).sum(axis=0, dtype=np.int64)
    return counts


def fingerprint(text: bytes | None, width: int = SHINGLE_WORDS) -> int:
    """The fingerprint of a UTF-8 text as a signed 64-bit number."""
    words = text.lower().split() if text else []
    if not words:
        return 0
    line = b" ".join(words)
    if len(words) <= width:
        spans = [line]
    else:
        lengths = np.fromiter(map(len, words), np.int64, len(words))
        stops = np.cumsum(lengths + 1) - 1
        starts = (stops - lengths)[: len(words) - width + 1].tolist()
        spans = map(line.__getitem__, map(slice, starts, stops[width - 1 :].tolist()))
    n = max(1, len(words) - width + 1)
    digests = map(xxhash.xxh64_digest, spans, repeat(SEED))
    counts = np.zeros(64, np.int64)
    for _ in range(0, n, BLOCK):
        counts += _bit_counts(b"".join(islice(digests, BLOCK)))
    return int.from_bytes(np.packbits(2 * counts > n).tobytes(), "big", signed=True)


def _mixed(x: np.ndarray, lane: int) -> np.ndarray:
    """Another 64 bits for every lane, from one hash (the finaliser of SplitMix64)."""
    with np.errstate(over="ignore"):
        x = x + np.uint64(lane + 1) * np.uint64(0x9E3779B97F4A7C15)
        x = (x ^ (x >> np.uint64(30))) * np.uint64(0xBF58476D1CE4E5B9)
        x = (x ^ (x >> np.uint64(27))) * np.uint64(0x94D049BB133111EB)
        return x ^ (x >> np.uint64(31))


def shingles(text: bytes | None, width: int) -> np.ndarray:
    """Sorted distinct hashes of a UTF-8 text's shingles; a shorter text is one shingle, one without words has none."""
    words = text.lower().split() if text else []
    spans = map(b" ".join, zip(*(words[i:] for i in range(width)), strict=False)) if len(words) > width else [b" ".join(words)] if words else []
    return np.unique(np.frombuffer(b"".join(map(xxhash.xxh64_digest, spans, repeat(SEED))), ">u8").astype(np.uint64))


def lanes_of(hashes: np.ndarray, lanes: int) -> list[int]:
    """A long fingerprint of a set of shingles, as signed numbers of 64 bits; zeros for the empty set."""
    out = []
    for lane in range(lanes):
        counts = np.zeros(64, np.int64)
        for at in range(0, len(hashes), BLOCK):
            counts += _bit_counts(_mixed(hashes[at : at + BLOCK], lane).astype(">u8").tobytes())
        out.append(int.from_bytes(np.packbits(2 * counts > len(hashes)).tobytes(), "big", signed=True))
    return out


def parities(hashes: np.ndarray) -> list[int]:
    """Whether a set has an odd number of hashes of each residue modulo 64 * ODD, as signed numbers of 64 bits. Two sets differ in at least as many members as their parities in bits."""
    odd = np.bincount((hashes % np.uint64(64 * ODD)).astype(np.int64), minlength=64 * ODD) & 1
    return np.packbits(odd.astype(np.uint8)).view(">i8").tolist()


def digests(hashes: np.ndarray) -> tuple[int, int]:
    """Two numbers of 64 bits that tell a set from others."""
    raw = hashes.tobytes()
    return xxhash.xxh64_intdigest(raw, 0) - (1 << 63), xxhash.xxh64_intdigest(raw, 1) - (1 << 63)


def long_fingerprints(width: int, lanes: int):
    """For mapInArrow: (doc_id, text) to (doc_id, h1, h2, n, fps, odd): a digest and the size of the text's set of shingles, its long fingerprint and its parities."""

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        for batch in batches:
            sets = (shingles(t.as_py(), width) for t in batch.column(1).cast(pa.binary()))
            rows = [(*digests(s), len(s), lanes_of(s, lanes), parities(s)) for s in sets]
            cols = [pa.array([r[i] for r in rows], k) for i, k in enumerate((pa.int64(), pa.int64(), pa.int32(), *[pa.list_(pa.int64())] * 2))]
            yield pa.RecordBatch.from_arrays([batch.column(0), *cols], ["doc_id", "h1", "h2", "n", "fps", "odd"])
        relieve()

    return run


def several(width: int):
    """For mapInArrow: (text) to (shingle, times): shingles that two or more of some consecutive sets have, and how many. Memory: AMONG hashes and one batch's."""

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        held: list[np.ndarray] = []
        n = 0

        def counted() -> Iterator[pa.RecordBatch]:
            found, times = np.unique(np.concatenate(held), return_counts=True)
            held.clear()
            more = times > 1
            yield pa.RecordBatch.from_arrays([pa.array(found[more].view(np.int64)), pa.array(times[more])], ["shingle", "times"])

        for batch in batches:
            for t in batch.column(0).cast(pa.binary()):
                held.append(shingles(t.as_py(), width))
                n += len(held[-1])
                if n >= AMONG:
                    yield from counted()
                    n = 0
        if held:
            yield from counted()
        relieve()

    return run


def first_shingles(width: int, over: int, under: int, often: np.ndarray, times: np.ndarray):
    """For mapInArrow: (doc_id, text) to (doc_id, h1, h2, n, firsts): the text's set as in ``long_fingerprints``, and the first of its shingles in one order for all sets.

    Shingles that aren't in ``often`` (sorted, signed) come first, the others by their times, all else by hash. Of n shingles as many are taken that the rest is fewer
    than over/under of n: whatever shares so much with the set shares one of them.
    """

    def firsts(s: np.ndarray) -> np.ndarray:
        s = s.view(np.int64)
        if len(often):
            at = np.minimum(np.searchsorted(often, s), len(often) - 1)
            s = s[np.argsort(np.where(often[at] == s, times[at], 0), kind="stable")]
        return s[: len(s) + over * -len(s) // under + 1]

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        for batch in batches:
            sets = (shingles(t.as_py(), width) for t in batch.column(1).cast(pa.binary()))
            rows = [(*digests(s), len(s), firsts(s)) for s in sets]
            cols = [pa.array([r[i] for r in rows], k) for i, k in enumerate((pa.int64(), pa.int64(), pa.int32(), pa.list_(pa.int64())))]
            yield pa.RecordBatch.from_arrays([batch.column(0), *cols], ["doc_id", "h1", "h2", "n", "firsts"])
        relieve()

    return run


def fingerprints(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
    """For mapInArrow: (doc_id, text) to (doc_id, fp)."""
    for batch in batches:
        texts = batch.column(1).cast(pa.binary())
        fps = pa.array([fingerprint(t.as_py()) for t in texts], pa.int64())
        yield pa.RecordBatch.from_arrays([batch.column(0), fps], ["doc_id", "fp"])
