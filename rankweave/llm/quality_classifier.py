"""Document quality from line labels: a linear-chain conditional random field marks every line good or bad.

Lines that hold a word are the chain; features come from the line and both neighbours. A document's mean
forward-backward marginal, weighted by line length, goes through a fitted logistic link to its score.
The model is fitted on the driver, on a sample of labelled rows whose size is a parameter; scoring covers every row.
"""

from __future__ import annotations

from collections.abc import Callable, Iterator
from dataclasses import dataclass

import numpy as np
import pyarrow as pa
import pyarrow.compute as pc
from pyspark.sql import Column, DataFrame
from pyspark.sql import functions as F

from .line_crf import FEATURES, LineCrf, features, fit, lines_of, marginals

#: Labelled rows that the model is fitted on, at most, lines of a text among them, and lines that a stretch of a longer text has. Bounds of the fit only.
SAMPLE_ROWS, SAMPLE_LINES, STRETCH = 2_000, 120, 20
#: Score from which a document counts as good.
CUT = 0.3
#: Lines that a worker holds features of at a time, unless one text has more.
BLOCK_LINES = 20_000


@dataclass
class QualityModel:
    crf: LineCrf
    slope: float
    offset: float

    def scores(self, texts: list[bytes | None]) -> np.ndarray:
        """In 0..1; texts without a word score as half-good marginals do."""
        lines = [lines_of(t or b"") for t in texts]
        sizes = np.array([len(x) for x in lines], np.int64)
        mean = np.full(len(texts), 0.5)
        if sizes.sum():
            p, _, _ = marginals(self.crf.emissions(np.vstack([features(x) for x in lines if x])), self.crf.links, sizes)
            long = np.array([len(x) for y in lines for x in y], np.float64)
            of = np.repeat(np.arange(len(texts)), sizes)
            total = np.bincount(of, long, len(texts))
            mean = np.where(total > 0, np.bincount(of, long * p, len(texts)) / np.maximum(total, 1), 0.5)
        return 1 / (1 + np.exp(-(self.slope * _logit(mean) + self.offset)))


def _logit(p: np.ndarray) -> np.ndarray:
    p = np.clip(p, 1e-6, 1 - 1e-6)
    return np.log(p) - np.log1p(-p)


def held_out(doc_id: Column) -> Column:
    """Rows that training never sees; never null."""
    return F.coalesce(F.crc32(doc_id.cast("string")) % 5 == 0, F.lit(False))


def sampled(text: bytes) -> list[tuple[np.ndarray, np.ndarray]]:
    """(features, lengths) of a text's lines, all features from the whole text. Of over SAMPLE_LINES lines come evenly spaced stretches, each a chain of its own."""
    lines = lines_of(text)
    if not lines:
        return []
    x, long = features(lines), np.array([len(v) for v in lines], np.float64)
    if len(lines) <= SAMPLE_LINES:
        return [(x, long)]
    begins = np.linspace(0, len(lines) - STRETCH, SAMPLE_LINES // STRETCH).astype(int).tolist()
    return [(x[a : a + STRETCH], long[a : a + STRETCH]) for a in begins]


def _stretches(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
    """For mapInArrow over (doc_id, quality, text)."""
    for batch in batches:
        out = [(i, y, k, long.tolist(), x.ravel().tolist()) for i, y, t in zip(batch.column(0).to_pylist(), batch.column(1).to_pylist(), batch.column(2).cast(pa.binary()), strict=True) for k, (x, long) in enumerate(sampled(t.as_py()))]
        kinds = (pa.int64(), pa.int64(), pa.int32(), pa.list_(pa.float64()), pa.list_(pa.float64()))
        yield pa.RecordBatch.from_arrays([pa.array([r[c] for r in out], k) for c, k in enumerate(kinds)], ["doc_id", "quality", "place", "long", "x"])


def learn_from(documents: DataFrame, labels: DataFrame, rows: int) -> list:
    """Stretches of the texts of up to ``rows`` labelled, not held-out ids that hash lowest, as (doc_id, quality, place, long, x). A repeated doc_id gives one text, the least, so the driver gets no more than the bound."""
    usable = labels.where(F.col("quality").isin(0, 1) & F.col("doc_id").isNotNull() & ~held_out(F.col("doc_id")))
    chosen = usable.groupBy("doc_id").agg(F.min("quality").alias("quality"), F.max("quality").alias("other")).where("quality = other")
    chosen = chosen.select("doc_id", F.col("quality").cast("long").alias("quality")).orderBy(F.xxhash64("doc_id"), "doc_id").limit(rows)
    texts = documents.select("doc_id", "text").where("text IS NOT NULL").join(F.broadcast(chosen), "doc_id")
    one = texts.groupBy("doc_id", "quality").agg(F.min("text").alias("text"))
    return sorted(one.mapInArrow(_stretches, "doc_id long, quality long, place int, long array<double>, x array<double>").collect())


def train(documents: DataFrame, labels: DataFrame, rows: int = SAMPLE_ROWS) -> QualityModel:
    """Fit on ``rows`` labelled texts at most; every line of a text takes the text's label.

    Without usable rows, or with one class only, every text scores 0.5.
    """
    found = learn_from(documents, labels, rows)
    if len({r["quality"] for r in found}) < 2:
        return QualityModel(LineCrf(np.zeros(FEATURES), np.zeros((2, 2))), 1.0, 0.0)
    sizes = np.array([len(r["long"]) for r in found], np.int64)
    x = np.concatenate([np.array(r["x"]) for r in found]).reshape(-1, FEATURES)
    crf = fit(x, np.repeat(np.array([r["quality"] for r in found], np.int64), sizes), sizes, steps=120)
    p, _, _ = marginals(crf.emissions(x), crf.links, sizes)
    ids, of = np.unique([r["doc_id"] for r in found], return_inverse=True)
    of = np.repeat(of.reshape(-1), sizes)
    long = np.concatenate([np.array(r["long"]) for r in found])
    raw = _logit(np.bincount(of, long * p, len(ids)) / np.bincount(of, long, len(ids)))
    y = np.zeros(len(ids))
    y[of] = np.repeat([r["quality"] for r in found], sizes)
    slope, offset = 1.0, 0.0
    for _ in range(50):  # Newton's method, with a ridge that keeps separable samples finite
        p = 1 / (1 + np.exp(-(slope * raw + offset)))
        w = p * (1 - p)
        g = np.array([((p - y) * raw).sum() + 0.1 * (slope - 1), (p - y).sum()])
        h = np.array([[(w * raw * raw).sum() + 0.1, (w * raw).sum()], [(w * raw).sum(), w.sum() + 1e-6]])
        step = np.linalg.solve(h, g)
        slope, offset = slope - step[0], offset - step[1]
        if abs(step).max() < 1e-9:
            break
    return QualityModel(crf, max(0.05, float(slope)), float(offset))


def scorer(model: QualityModel) -> Callable[[Iterator[pa.RecordBatch]], Iterator[pa.RecordBatch]]:
    """For mapInArrow: the batch's columns but the last, which is the text, and its score."""

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        for batch in batches:
            texts, out, held, lines = batch.column(batch.num_columns - 1).cast(pa.binary()), [], [], 0
            for text in texts:
                held.append(text.as_py())
                lines += (held[-1] or b"").count(b"\n") + 1
                if lines >= BLOCK_LINES:
                    out.append(model.scores(held))
                    held, lines = [], 0
            out.append(model.scores(held))
            names = batch.schema.names[:-1]
            yield pa.RecordBatch.from_arrays([*batch.columns[:-1], pa.array(np.concatenate(out), pa.float64())], [*names, "score"])

    return run


def score_quality(documents: DataFrame, model: QualityModel) -> DataFrame:
    """(doc_id, score) of every row: null and empty texts score too, repeated rows each come back, other columns are ignored."""
    return documents.select("doc_id", "text").mapInArrow(scorer(model), "doc_id long, score double")


def keep_good(documents: DataFrame, model: QualityModel, cut: float = CUT) -> DataFrame:
    """The rows whose text scores at least ``cut``, with all their columns; nothing is shuffled."""
    place = documents.columns.index("text")

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        score = scorer(model)
        for batch in batches:
            (scored,) = score(iter([pa.RecordBatch.from_arrays([batch.column(place)], ["text"])]))
            yield batch.filter(pc.greater_equal(scored.column(0), cut))

    return documents.mapInArrow(run, documents.schema)
