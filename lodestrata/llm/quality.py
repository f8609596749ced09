"""Quality classifier: histogram gradient-boosted trees over document statistics.

Statistics are of the whole text only (never lang, source or id); empty and null texts have statistics of
zeros and get a score like any other. The model is fitted on at most 2 * SAMPLE labelled documents outside
the held-out fold, weighted to the shares of the classes among all of them. Without labels of both classes every score is the prior. Empty tables: empty results.
"""

from __future__ import annotations

import numpy as np
import pyarrow as pa
from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from .common import slices, texts, utf8_parts
from .labelled import class_counts, class_weights, held_out, sampled_texts
from .near_dedup import word_hashes
from .trees import FlatTrees, boost

SAMPLE, THRESHOLD = 8000, 0.3
_MARKS = "!?.,;:#$%&*|@/\\-_=+<>()[]{}\"'~^`"


def _classes() -> np.ndarray:
    """Byte -> class: 0 rest, 1 lower, 2 upper, 3 digit, 4 blank, 5 line end, 6 beyond ASCII, 7... one per mark."""
    out = np.zeros(256, np.uint8)
    out[97:123], out[65:91], out[48:58], out[[32, 9]], out[10], out[128:] = 1, 2, 3, 4, 5, 6
    for k, c in enumerate(_MARKS):
        out[ord(c)] = 7 + k
    return out


CLASS = _classes()
N_CLASSES = 7 + len(_MARKS)


def statistics(offsets: np.ndarray, data: np.ndarray, lo: int, hi: int) -> np.ndarray:
    """One row of numbers per document lo..hi-1."""
    begin = offsets[lo]
    block, bounds = data[begin : offsets[hi]], offsets[lo : hi + 1] - begin
    n = hi - lo
    size = np.diff(bounds)
    doc = np.repeat(np.arange(n), size)
    kind = CLASS[block]
    shares = np.bincount(doc * N_CLASSES + kind, minlength=n * N_CLASSES).reshape(n, N_CLASSES) / np.maximum(size, 1)[:, None]
    h, at = word_hashes(block, bounds)
    words = np.diff(at)
    owner = np.repeat(np.arange(n), words)
    pair = np.zeros(len(h), np.uint64)
    if len(h) > 1:
        pair[:-1] = h[:-1] * np.uint64(31) + h[1:]

    def distinct(values: np.ndarray, who: np.ndarray) -> tuple[np.ndarray, np.ndarray]:
        order = np.lexsort((values, who))
        v, w = values[order], who[order]
        fresh = np.ones(len(v), bool)
        fresh[1:] = (v[1:] != v[:-1]) | (w[1:] != w[:-1])
        first = np.flatnonzero(fresh)
        runs = np.diff(np.append(first, len(v)))
        most = np.zeros(n)
        np.maximum.at(most, w[first], runs)
        return np.bincount(w[first], minlength=n), most

    kinds, most = distinct(h, owner)
    pairs, _ = distinct(pair, owner)
    same = np.zeros(len(h), bool)
    if len(h) > 1:
        same[1:] = (h[1:] == h[:-1]) & (owner[1:] == owner[:-1])
    repeats = np.bincount(owner, same, n)
    # words without a small letter; words that end in a mark other than a comma or full stop
    blank = np.isin(kind, (4, 5))
    last = np.zeros(len(block), bool)
    if len(block):
        last[:-1] = ~blank[:-1] & blank[1:]
        last[bounds[1:][size > 0] - 1] = True
        last &= ~blank
    odd_end = np.bincount(doc[last], (kind[last] >= 7) & ~np.isin(block[last], (44, 46)), n)
    small = np.concatenate([[0], np.cumsum(np.isin(kind, (1, 6)))])
    ends = np.flatnonzero(last) + 1
    starts = np.concatenate([[0], ends[:-1]]) if len(ends) else ends
    starts = np.maximum(starts, bounds[:-1][doc[ends - 1]]) if len(ends) else starts
    loud = np.bincount(doc[ends - 1], small[ends] == small[starts], n) if len(ends) else np.zeros(n)
    lines = shares[:, 5] * size + 1
    w = np.maximum(words, 1)
    extra = [np.log1p(size), np.log1p(words), size / w, kinds / w, most / w, pairs / w, repeats / w, odd_end / w, loud / w, words / lines, np.log1p(lines)]
    return np.column_stack([shares, *extra]) if n else np.zeros((0, N_CLASSES + len(extra)))


COLUMNS = N_CLASSES + 11


def features(docs: DataFrame) -> DataFrame:
    """docs (doc_id, text, …) -> (doc_id, x binary: doubles)."""

    def work(batches):
        for b in batches:
            offsets, data = utf8_parts(b.column(1))
            for lo, hi in slices(offsets):
                yield pa.RecordBatch.from_arrays([b.column(0)[lo:hi], pa.array([r.tobytes() for r in statistics(offsets, data, lo, hi)], pa.binary())], ["doc_id", "x"])

    return docs.select("doc_id", "text").mapInArrow(work, "doc_id bigint, x binary")


def fit(docs: DataFrame, labels: DataFrame, label: str = "quality", bound: int = SAMPLE, **options) -> FlatTrees:
    chosen = sampled_texts(docs, labels, label, bound)

    def work(batches):
        for b in batches:
            offsets, data = utf8_parts(b.column(1))
            for lo, hi in slices(offsets):
                yield pa.RecordBatch.from_arrays([b.column(0)[lo:hi], b.column(2)[lo:hi], pa.array([r.tobytes() for r in statistics(offsets, data, lo, hi)], pa.binary())], ["doc_id", "label", "x"])

    rows = chosen.select("doc_id", "text", "label").mapInArrow(work, "doc_id bigint, label int, x binary").toPandas().sort_values("doc_id")
    x = np.frombuffer(b"".join(map(bytes, rows["x"])), float).reshape(-1, COLUMNS) if len(rows) else np.zeros((0, COLUMNS))
    y = rows["label"].to_numpy(float)
    return boost(x, y, weight=class_weights(y, class_counts(labels, label)), **options)


def score(docs: DataFrame, model: FlatTrees) -> DataFrame:
    """(doc_id, score)."""
    shared = docs.sparkSession.sparkContext.broadcast(model)

    def work(batches):
        for b in batches:
            offsets, data = utf8_parts(b.column(1))
            for lo, hi in slices(offsets):
                p = 1 / (1 + np.exp(-shared.value.sums(statistics(offsets, data, lo, hi))))
                yield pa.RecordBatch.from_arrays([b.column(0)[lo:hi], pa.array(p, pa.float64())], ["doc_id", "score"])

    return texts(docs).mapInArrow(work, "doc_id bigint, score double")


def digest(docs: DataFrame, labels: DataFrame) -> DataFrame:
    scored = score(docs, fit(docs, labels))
    return scored.select("doc_id", held_out(F.col("doc_id")).alias("held_out"), "score", (F.col("score") >= THRESHOLD).cast("int").alias("predicted"))
