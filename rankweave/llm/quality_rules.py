"""Quality rules with line sequence labelling.

Counts of the whole text decide the base rule. The verdict comes from Viterbi decoding of a linear-chain
conditional random field that marks every line content or boilerplate: a document stays if content makes up at least
``CONTENT_SHARE`` of its lines' bytes. The field is fitted on lines of labelled texts, each taking its text's label, so that what it learns comes from the
labels and not from a rule over its own features; where there are no labels, seed rules name lines instead.
"""

from __future__ import annotations

from collections.abc import Callable, Iterator

import numpy as np
import pyarrow as pa
from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from .common import relieve
from .line_crf import FEATURES, OWN, SYMBOLS, LineCrf, best_labels, features, fit, lines_of
from .quality_classifier import BLOCK_LINES, learn_from

#: Texts that the field is fitted on, at most.
SAMPLE_ROWS = 800
#: Share of content below which a document goes.
CONTENT_SHARE = 0.5
WINDOW = 5
_SPACES = " \t\n\x0b\x0c\r"
SCHEMA = "doc_id long, n_words long, word_chars long, n_symbols long, n_dup_lines long, n_repeat_words long, base_failed boolean, kept boolean, content_share double"


def repeated_words(words: list[bytes], width: int = WINDOW) -> int:
    """Words inside windows that occur twice or more. Windows are numbered exactly: no hash stands for one."""
    n = len(words) - width + 1
    if n < 2:
        return 0
    number: dict[bytes, int] = {}
    ids = np.fromiter((number.setdefault(w, len(number)) for w in words), np.int64, len(words))
    base = len(number)
    key, bound = ids, base
    for i in range(1, width):
        if bound * base >= 1 << 62:
            key = np.unique(key, return_inverse=True)[1].reshape(-1)
            bound = len(key)
        key, bound = key[:-1] * base + ids[i:], bound * base
    _, where, counts = np.unique(key, return_inverse=True, return_counts=True)
    twice = counts[where.reshape(-1)] > 1
    covered = np.zeros(len(words), bool)
    for i in range(width):
        covered[i : i + n] |= twice
    return int(covered.sum())


def counts(text: str | None) -> tuple[int, int, int, int, int]:
    """(n_words, word_chars, n_symbols, n_dup_lines, n_repeat_words); all zero for a null text."""
    text = text or ""
    raw = text.encode()
    words = raw.split()
    seen: set[str] = set()
    dup = 0
    for line in text.split("\n"):
        if line in seen:
            dup += bool(line.strip(_SPACES))
        else:
            seen.add(line)
    chars = len(text) - sum(map(text.count, _SPACES))
    return len(words), chars, len(raw) - len(raw.translate(None, SYMBOLS)), dup, repeated_words(words)


def seeds(x: np.ndarray) -> np.ndarray:
    """Lines that are boilerplate beyond doubt get 0: symbols on many words, bars between words, shouting, one word over and over, links."""
    of = dict(zip(OWN, x.T[: len(OWN)], strict=True))
    bad = (of["tagged"] > 0.3) | (of["piped"] > 0.9) | ((of["upper"] > 0.7) & (of["marks"] > 0.2)) | (of["echo"] > 0.3) | ((of["link"] > 0) & (of["short"] > 0))
    return (~bad).astype(np.int64)


def train_field(documents: DataFrame, labels: DataFrame | None = None, rows: int = SAMPLE_ROWS) -> LineCrf:
    """Fit on stretches of up to ``rows`` texts, of labelled ids if there are labels of both kinds, else of the ids that hash lowest with ``seeds``. An empty table gives a field that calls everything content."""
    found = learn_from(documents, labels, rows) if labels is not None else []
    if len({r["quality"] for r in found}) < 2:
        chosen = documents.where(F.col("doc_id").isNotNull()).select("doc_id", F.lit(1).alias("quality")).groupBy("doc_id").agg(F.max("quality").alias("quality"))
        found = learn_from(documents, chosen, rows)
    x = np.concatenate([np.zeros(0), *(np.array(r["x"]) for r in found)]).reshape(-1, FEATURES)
    sizes = np.array([len(r["long"]) for r in found], np.int64)
    y = np.repeat(np.array([r["quality"] for r in found], np.int64), sizes)
    y = y if len(set(y.tolist())) == 2 else seeds(x)
    if len(set(y.tolist())) < 2:
        return LineCrf(np.eye(1, FEATURES, FEATURES - 1)[0], np.zeros((2, 2)))
    return fit(x, y, sizes, steps=120)


def content_shares(texts: list[bytes], field: LineCrf) -> np.ndarray:
    """Share of the bytes in lines with a word that Viterbi decoding calls content; 0 without such lines."""
    lines = [lines_of(t) for t in texts]
    sizes = np.array([len(x) for x in lines], np.int64)
    if not sizes.sum():
        return np.zeros(len(texts))
    labels = best_labels(field.emissions(np.vstack([features(x) for x in lines if x])), field.links, sizes)
    long = np.array([len(x) for y in lines for x in y], np.float64)
    of = np.repeat(np.arange(len(texts)), sizes)
    return np.bincount(of, long * labels, len(texts)) / np.maximum(1, np.bincount(of, long, len(texts)))


def judge(field: LineCrf, share: float = CONTENT_SHARE) -> Callable[[Iterator[pa.RecordBatch]], Iterator[pa.RecordBatch]]:
    """For mapInArrow over (doc_id, text)."""

    def block(ids: list[int], texts: list[str | None]) -> pa.RecordBatch:
        rows = [counts(t) for t in texts]
        shares = content_shares([(t or "").encode() for t in texts], field)
        failed = [r[0] < 10 or 100 * r[4] > 20 * r[0] for r in rows]
        cols = [ids, *zip(*rows, strict=True), failed, [not f and s >= share for f, s in zip(failed, shares.tolist(), strict=True)], shares.tolist()]
        names = [f.split()[0] for f in SCHEMA.split(", ")]
        kinds = [pa.int64()] * 6 + [pa.bool_()] * 2 + [pa.float64()]
        return pa.RecordBatch.from_arrays([pa.array(list(c), k) for c, k in zip(cols, kinds, strict=True)], names)

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        for batch in batches:
            ids, texts, lines = [], [], 0
            for i, t in zip(batch.column(0).to_pylist(), batch.column(1), strict=True):
                ids.append(i)
                texts.append(t.as_py())
                lines += (texts[-1] or "").count("\n") + 1
                if lines >= BLOCK_LINES:
                    yield block(ids, texts)
                    ids, texts, lines = [], [], 0
            if ids:
                yield block(ids, texts)
            relieve()

    return run


def apply_rules(documents: DataFrame, field: LineCrf, share: float = CONTENT_SHARE) -> DataFrame:
    """SCHEMA for every row: null texts count as empty and fail, repeated rows each come back, other columns are ignored."""
    return documents.select("doc_id", "text").mapInArrow(judge(field, share), SCHEMA)


def keep_content(documents: DataFrame, field: LineCrf, share: float = CONTENT_SHARE) -> DataFrame:
    """The rows that the rules keep, with all their columns; nothing is shuffled."""
    place = documents.columns.index("text")

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        verdict = judge(field, share)
        for batch in batches:
            blocks = verdict(iter([pa.RecordBatch.from_arrays([pa.array(range(batch.num_rows), pa.int64()), batch.column(place)], ["doc_id", "text"])]))
            kept = [k for b in blocks for k in b.column("kept").to_pylist()]
            yield batch.filter(pa.array(kept, pa.bool_()))

    return documents.mapInArrow(run, documents.schema)
