"""Quality scores from a naive-Bayes-scaled support vector machine.

A text is its set of hashed n-grams: byte 1- to 4-grams, and word-shape grams
for how often words repeat. Each indicator is scaled by the log ratio of its
smoothed counts in the two classes; a linear hinge-loss model is fitted to the
scaled indicators by dual coordinate descent. A sigmoid fitted to the margins of rows kept out of the fit
brings them into 0 to 1.

The fit uses at most ``TRAIN_ROWS`` labelled rows (a documented bound); every
text is scored whole. Defined results: null and empty text have no n-grams and
get the score of the intercept; with no labels, or one class, all scores are
the share of that class (0.5 with none); ids labelled both ways are not learned
from; rows that repeat an id each get their score, and equal ones are learned
from once; ids keep all their bits, a null id its row; other columns are
ignored; empty tables give no rows.
"""

from __future__ import annotations

from collections.abc import Iterator

import numpy as np
import pyarrow as pa
from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from switchscan.llm.linear import bounded_sample, fit_sigmoid, fit_svm, fold, squash

SLOTS = 1 << 16
SHAPES = 256  # the last slots are for word-shape grams
TRAIN_ROWS = 6000


def grams(text: str | None) -> np.ndarray:
    """Sorted slots of the n-grams that the text has."""
    if not text:
        return np.zeros(0, np.uint16)
    b = np.frombuffer(text.encode(errors="replace"), np.uint8).astype(np.uint32)
    seen = np.zeros(SLOTS, bool)
    code, room = b, np.uint64(SLOTS - SHAPES)
    seen[b] = True
    for n in (2, 3, 4):
        if len(b) < n:
            break
        code = code[:-1] * np.uint32(256) + b[n - 1 :]
        mixed = (code ^ (code >> np.uint32(15))) * np.uint32(2246822519) + np.uint32(n * 7919)
        seen[256 + ((mixed.astype(np.uint64) * (room - np.uint64(256))) >> np.uint64(32)).astype(np.int64)] = True
    words = text.split()
    if words:
        again = list(map(str.__eq__, words, words[1:]))
        same = sum(again) / len(words)
        runs = sum(map(bool.__and__, again, again[1:]))  # three equal words
        kinds = len(set(words)) / len(words)
        base, size = SLOTS - SHAPES, min(len(words).bit_length() // 2, 7)
        seen[base + int(same * 15.99)] = True
        seen[base + 160 + runs.bit_length()] = True
        seen[base + 16 + 16 * size + int(kinds * 15.99)] = True
    return np.flatnonzero(seen).astype(np.uint16)


class QualityModel:
    """Scores are those of ``weights`` over a text's slots; ``constant`` if there was nothing to learn from."""

    def __init__(self, weights: np.ndarray, intercept: float, sigmoid: tuple[float, float], constant: float | None = None):
        self.weights, self.intercept, self.sigmoid, self.constant = weights, intercept, sigmoid, constant

    def score(self, slots: np.ndarray) -> float:
        if self.constant is not None:
            return self.constant
        length = np.sqrt(max(len(slots), 1))
        return float(squash(self.weights[slots].sum() / length + self.intercept, self.sigmoid))

    @staticmethod
    def fit(rows: list[np.ndarray], y: np.ndarray, c: float = 1.0) -> "QualityModel":
        if len(rows) == 0 or y.min() == y.max():
            return QualityModel(np.zeros(SLOTS), 0.0, (1.0, 0.0), 0.5 if len(rows) == 0 else float(y[0] > 0))
        kept = np.arange(len(rows)) % 4 != 0 if min((y > 0).sum(), (y < 0).sum()) >= 20 else np.ones(len(rows), bool)
        up, down = np.ones(SLOTS), np.ones(SLOTS)
        for r, label, use in zip(rows, y, kept):
            if use:
                (up if label > 0 else down)[r] += 1
        ratio = np.log(up / up.sum()) - np.log(down / down.sum())
        scaled = [(r.astype(np.int64), ratio[r] / np.sqrt(max(len(r), 1))) for r in rows]
        w = fit_svm([x for x, use in zip(scaled, kept) if use], y[kept], SLOTS, c=c)
        weights = w[:-1] * ratio
        model = QualityModel(weights, float(w[-1]), (1.0, 0.0))
        apart = ~kept if (~kept).any() else kept
        margins = np.array([weights[r].sum() / np.sqrt(max(len(r), 1)) + w[-1] for r, out in zip(rows, apart) if out])
        model.sigmoid = fit_sigmoid(margins, y[apart])
        return model


def train(docs: DataFrame, labels: DataFrame, *, id_col: str = "doc_id", text_col: str = "text", label_col: str = "quality", held_out: int | None = 1, most: int = TRAIN_ROWS) -> QualityModel:
    known = labels.select(F.col(id_col).cast("long").alias("doc_id"), F.col(label_col).cast("int").alias("y")).where("doc_id is not null and y in (0, 1)")
    if held_out is not None:
        known = known.where(fold(F.col("doc_id")) != held_out)
    known = known.groupBy("doc_id").agg(F.min("y").alias("y"), F.max("y").alias("_y")).where("y = _y").select("doc_id", "y", F.lit(1).alias("all"))
    chosen = bounded_sample(known, "all", "doc_id", most).select("doc_id", "y")

    def features(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        for batch in batches:
            x = [grams(t).tobytes() for t in batch.column(3).to_pylist()]
            yield pa.RecordBatch.from_arrays([*batch.columns[:3], pa.array(x, pa.binary())], names=["doc_id", "_h", "y", "x"])

    rows = docs.select(F.col(id_col).cast("long").alias("doc_id"), F.col(text_col).alias("text")).join(F.broadcast(chosen), "doc_id")
    # an id may stand on many rows: equal ones count once, and the bound holds for the rows too
    rows = rows.select("doc_id", F.xxhash64("doc_id", "text").alias("_h"), "y", "text").dropDuplicates(["doc_id", "_h"])
    got = rows.mapInArrow(features, "doc_id long, _h long, y int, x binary").orderBy("_h", "doc_id").limit(most).collect()
    got.sort(key=lambda r: (r.doc_id, bytes(r.x)))
    order = np.random.default_rng(3).permutation(len(got))
    return QualityModel.fit([np.frombuffer(bytes(got[i].x), np.uint16) for i in order], np.array([2.0 * got[i].y - 1 for i in order]))


def score_texts(docs: DataFrame, model: QualityModel, *, id_col: str = "doc_id", text_col: str = "text") -> DataFrame:
    """(doc_id, score) of every row."""
    shared = docs.sparkSession.sparkContext.broadcast(model)

    def scores(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        for batch in batches:
            out = [shared.value.score(grams(t)) for i in range(0, batch.num_rows, 512) for t in batch.column(1).slice(i, 512).to_pylist()]
            yield pa.RecordBatch.from_pydict({"doc_id": batch.column(0), "score": pa.array(out, pa.float64())})

    return docs.select(F.col(id_col).cast("long").alias("doc_id"), F.col(text_col).alias("text")).mapInArrow(scores, "doc_id long, score double")


def classify_quality(docs: DataFrame, labels: DataFrame) -> DataFrame:
    """(doc_id, held_out, score, predicted) of every document."""
    scored = score_texts(docs, train(docs, labels))
    return scored.select("doc_id", (fold(F.col("doc_id")) == 1).alias("held_out"), "score", (F.col("score") >= 0.5).cast("int").alias("predicted"))
