"""Ordinal quality classifier: cumulative-link (proportional odds) regression on graded ratings.

A text becomes hashed features: the presence of each of its distinct words and of the words' first
bytes (one shared weight per hash slot) and a few shape measures in bins (share of upper-case words, of marks inside words, of
repeated words, and so on). One score x.w is compared with ordered thresholds t1 < t2: the
probability of a grade of at least k is the logistic function of score - t_k. Scoring gives the
expected grade and the tail probabilities, over whole texts.

Grades from the labels: 0 for low quality, 1 for sound but toxic, 2 for sound and clean. The fit
takes a bounded sample of labelled rows (FIT_ROWS, by the hash of their ids) and runs on the driver.

Defined results: null and empty texts have only the shape features; labels with nulls or without a
document are left out of the fit; documents labelled twice take the lower grade; with no labels all
weights are zero and every document is kept; repeated rows each get a row.
"""

from __future__ import annotations

import numpy as np
import pyarrow as pa
from pyspark.sql import DataFrame, SparkSession, functions as F

from gridloom.llm.common import batch, id_and_text
from gridloom.llm.textkernel import U, column_words, mix, sorted_distinct, text_buffers

SLOTS = 1 << 22
#: Bound of the labelled sample that is fitted on the driver.
FIT_ROWS = 12_000
EPOCHS = 10
RIDGE = 1.0
RATE = 1.0
#: Absolute penalty at FIT_ROWS rows (it falls with the root of the rows): words that say nothing about the grade get weight zero.
LASSO = 10.0
LEAST_DOCS = 5
#: Bytes of a word's beginning that form a feature of their own.
PREFIX = 4
KEEP_TAIL = 0.5
#: Text of the rows that are turned into features at once.
BLOCK_BYTES = 1 << 20

_UPPER, _LETTER, _DIGIT, _MARK = (np.zeros(256, bool) for _ in range(4))
_UPPER[65:91] = True
_LETTER[65:91] = _LETTER[97:123] = True
_LETTER[0x80:] = True
_DIGIT[48:58] = True
_MARK[[ord(c) for c in "!#$%&*+/<=>@\\^_`{|}~"]] = True
_BINS = np.array([0.005, 0.02, 0.05, 0.1, 0.2, 0.35, 0.5, 0.7, 0.9])


def _shape_slots(measures: np.ndarray) -> np.ndarray:
    """(texts, measures) -> a hashed slot for each measure's bin."""
    bins = np.searchsorted(_BINS, measures)
    code = (np.arange(measures.shape[1]) * 16 + 1).astype(U)[None, :] + bins.astype(U)
    return (mix(code * U(0x9E3779B97F4A7C15)) % U(SLOTS)).astype(np.int64)


def features(column: pa.Array):
    """For blocks of rows: (first row, slots, slots per row), distinct within a row."""
    data, offsets = text_buffers(column)
    for row, words, sizes, starts in column_words(column, BLOCK_BYTES, PREFIX):
        n = len(sizes)
        lo, hi = int(offsets[row]), int(offsets[row + n])
        raw, cut = data[lo:hi], offsets[row : row + n + 1] - lo
        owner = np.repeat(np.arange(n), sizes)
        owner = owner.astype(U) << U(32)
        key = sorted_distinct(np.concatenate([owner | words % U(SLOTS), owner | mix(starts) % U(SLOTS)]))
        distinct = np.bincount((key >> U(32)).astype(np.int64), minlength=n)
        part = [np.add.reduceat(np.append(t[raw], False).astype(np.int64), cut[:-1]) if len(raw) else np.zeros(n, np.int64) for t in (_UPPER, _LETTER, _DIGIT, _MARK)]
        empty = cut[1:] == cut[:-1]
        upper, letters, digits, marks = (np.where(empty, 0, p) for p in part)
        some = np.maximum(sizes, 1)
        measures = np.stack([upper / np.maximum(letters, 1), marks / some, digits / some, distinct / some, np.minimum(sizes, 1000) / 1000], axis=1)
        shape = _shape_slots(measures)
        all_slots = np.concatenate([(key & U(0xFFFFFFFF)).astype(np.int64), shape.ravel()])
        all_owner = np.concatenate([(key >> U(32)).astype(np.int64), np.repeat(np.arange(n), shape.shape[1])])
        order = np.argsort(all_owner, kind="stable")
        yield row, all_slots[order], distinct + shape.shape[1]


def _sigmoid(x):
    return 1 / (1 + np.exp(-np.clip(x, -40, 40)))


class OrdinalModel:
    def __init__(self, weights: np.ndarray, thresholds: np.ndarray):
        self.weights, self.thresholds = weights, thresholds

    @classmethod
    def fit(cls, slots: np.ndarray, sizes: np.ndarray, grades: np.ndarray, n_grades: int = 3, epochs: int = EPOCHS, seed: int = 7) -> OrdinalModel:
        """Penalised likelihood by follow-the-regularised-leader steps; thresholds stay ordered by construction.

        Slots that fewer than LEAST_DOCS of the fitted texts have keep weight zero: a word met once or
        twice only tells its own text apart.
        """
        weights = np.zeros(SLOTS, dtype=np.float32)
        if not len(sizes):
            return cls(weights, np.array([-9.0, *([-8.0 + k for k in range(n_grades - 2)])]))
        used = np.flatnonzero(np.bincount(slots, minlength=1) >= LEAST_DOCS)
        place = np.minimum(np.searchsorted(used, slots), max(len(used) - 1, 0))
        known = used[place] == slots if len(used) else np.zeros(len(slots), bool)
        owner = np.repeat(np.arange(len(sizes)), sizes)[known]
        at = place[known]
        count = np.bincount(owner, minlength=len(sizes))
        begins = np.concatenate([[0], np.cumsum(count)])
        w, pull, seen = np.zeros(len(used)), np.zeros(len(used)), np.zeros(len(used))
        gaps, gap_seen = np.zeros(n_grades - 1), np.full(n_grades - 1, 1e-4)  # first threshold, then logarithms of the distances
        gaps[0] = -2.0
        last = n_grades - 1
        lasso = LASSO * min(1.0, (len(sizes) / FIT_ROWS) ** 0.5)
        rng = np.random.default_rng(seed)
        for epoch in range(epochs):
            rate = 0.25 * (1 - epoch / epochs)
            for rows in np.array_split(rng.permutation(len(sizes)), max(1, len(sizes) // 48)):
                n = count[rows]
                mine = np.repeat(np.arange(len(rows)), n)
                index = np.repeat(begins[rows] - np.concatenate([[0], np.cumsum(n)[:-1]]), n) + np.arange(len(mine))
                x = at[index]
                score = np.bincount(mine, w[x], minlength=len(rows))
                t = np.concatenate([[gaps[0]], gaps[0] + np.cumsum(np.exp(gaps[1:]))])
                g = grades[rows]
                upper = np.where(g < last, _sigmoid(t[np.minimum(g, last - 1)] - score), 1.0)
                lower = np.where(g > 0, _sigmoid(t[np.maximum(g - 1, 0)] - score), 0.0)
                p = np.maximum(upper - lower, 1e-9)
                d_up, d_low = upper * (1 - upper) / p, lower * (1 - lower) / p
                grad = np.bincount(x, (d_low - d_up)[mine], minlength=len(used))
                hit = np.flatnonzero(grad)
                was = np.sqrt(seen[hit])
                seen[hit] += grad[hit] ** 2
                root = np.sqrt(seen[hit])
                pull[hit] += grad[hit] + (root - was) / RATE * w[hit]
                w[hit] = np.sign(pull[hit]) * np.maximum(np.abs(pull[hit]) - lasso, 0) / ((1 + root) / RATE + RIDGE)
                by_t = np.bincount(np.minimum(g, last - 1), np.where(g < last, d_up, 0), minlength=last) - np.bincount(np.maximum(g - 1, 0), np.where(g > 0, d_low, 0), minlength=last)
                by_gap = np.array([by_t.sum(), *[by_t[k:].sum() * np.exp(gaps[k]) for k in range(1, last)]])
                gap_seen += by_gap**2
                gaps += rate * by_gap / np.sqrt(gap_seen)
        weights[used] = w
        return cls(weights, np.concatenate([[gaps[0]], gaps[0] + np.cumsum(np.exp(gaps[1:]))]))

    def tails(self, score: np.ndarray) -> np.ndarray:
        """(rows, grades - 1): probability of a grade of at least 1, 2, ..."""
        return _sigmoid(score[:, None] - self.thresholds[None, :])


def graded_labels(labels: DataFrame) -> DataFrame:
    """doc_id and grade (0 low, 1 sound but toxic, 2 sound and clean)."""
    grade = F.when(F.col("quality") == 0, 0).when(F.col("toxic") == 1, 1).otherwise(2)
    known = labels.where("doc_id IS NOT NULL AND quality IS NOT NULL AND toxic IS NOT NULL")
    return known.select("doc_id", grade.alias("grade")).groupBy("doc_id").agg(F.min("grade").alias("grade"))


def train(docs: DataFrame, labels: DataFrame, fit_rows: int = FIT_ROWS) -> OrdinalModel:
    """Fits on at most ``fit_rows`` labelled documents, those with the smallest hashes of their ids."""
    sample = graded_labels(labels).orderBy(F.xxhash64("doc_id", F.lit(11)), "doc_id").limit(fit_rows)
    rows = id_and_text(docs).join(F.broadcast(sample), "doc_id").select("doc_id", "grade", "text")
    schema = pa.schema([("doc_id", pa.int64()), ("grade", pa.int32()), ("slots", pa.binary())])

    def run(batches):
        for b in batches:
            for row, slots, sizes in features(b.column(2)):
                cut = np.cumsum(sizes)[:-1]
                part = b.slice(row, len(sizes))
                yield batch(schema, doc_id=part.column(0), grade=part.column(1), slots=[s.astype(np.int32).tobytes() for s in np.split(slots, cut)])

    table = rows.mapInArrow(run, "doc_id long, grade int, slots binary").toArrow().sort_by([("doc_id", "ascending"), ("grade", "ascending")])
    held = [np.frombuffer(x, np.int32) for x in table.column("slots").to_pylist()]
    sizes = np.array([len(x) for x in held], dtype=np.int64)
    grades = np.array(table.column("grade").to_pylist(), dtype=np.int64)
    return OrdinalModel.fit(np.concatenate(held).astype(np.int64) if held else np.zeros(0, np.int64), sizes, grades)


def grade_documents(docs: DataFrame, model: OrdinalModel, keep_tail: float = KEEP_TAIL) -> DataFrame:
    """doc_id, expected_grade, p_at_least_1, p_at_least_2 and keep (p_at_least_2 >= keep_tail)."""
    sent = docs.sparkSession.sparkContext.broadcast((model.weights, model.thresholds))
    schema = pa.schema([("doc_id", pa.int64()), ("expected_grade", pa.float64()), ("p_at_least_1", pa.float64()), ("p_at_least_2", pa.float64()), ("keep", pa.bool_())])

    def run(batches):
        own = OrdinalModel(*sent.value)
        for b in batches:
            for row, slots, sizes in features(b.column(1)):
                owner = np.repeat(np.arange(len(sizes)), sizes)
                tails = own.tails(np.bincount(owner, own.weights[slots].astype(np.float64), minlength=len(sizes)))
                yield batch(schema, doc_id=b.column(0).slice(row, len(sizes)), expected_grade=tails.sum(axis=1), p_at_least_1=tails[:, 0], p_at_least_2=tails[:, 1], keep=tails[:, 1] >= keep_tail)

    return id_and_text(docs).mapInArrow(run, "doc_id long, expected_grade double, p_at_least_1 double, p_at_least_2 double, keep boolean")


def select_documents(docs: DataFrame, model: OrdinalModel, keep_tail: float = KEEP_TAIL, text_col: str = "text") -> DataFrame:
    """The rows of ``docs`` whose text is graded good enough, all columns kept; rows stay where they are.

    Only the text goes to the workers.
    """
    sent = docs.sparkSession.sparkContext.broadcast((model.weights, model.thresholds))

    @F.arrow_udf("boolean")
    def keep(text: pa.Array) -> pa.Array:
        own, out = OrdinalModel(*sent.value), np.zeros(len(text), bool)
        for row, slots, sizes in features(text):
            owner = np.repeat(np.arange(len(sizes)), sizes)
            tails = own.tails(np.bincount(owner, own.weights[slots].astype(np.float64), minlength=len(sizes)))
            out[row : row + len(sizes)] = tails[:, 1] >= keep_tail
        return pa.array(out)

    return docs.where(keep(F.coalesce(F.col(f"`{text_col}`").cast("string"), F.lit(""))))


def query(spark: SparkSession, sf_dir: str) -> DataFrame:
    docs = spark.read.parquet(f"{sf_dir}/documents.parquet")
    return grade_documents(docs, train(docs, spark.read.parquet(f"{sf_dir}/labels.parquet")))
