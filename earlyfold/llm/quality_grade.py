"""Quality as an ordinal grade: cumulative-link regression on hashed text.

A text's features are its words (hashed, lower-cased), its pairs of neighbouring bytes (hashed, as they stand) and its
words that repeat the word before or two before, each kind as shares of the text.  One weight vector is shared by all
grades: ``P(grade <= k) = logistic(threshold_k - weights . features)`` with rising thresholds.  The expected grade and
the probability of reaching a grade follow, and selection keeps texts whose tail probability is high enough.

Training sees at most ``SAMPLE`` rated texts of each grade, those of the least id hashes, outside the held-out fold.

Edge cases: null and empty texts have no features and get the thresholds' own probabilities; without two grades in the
sample every text gets the middle; repeated rows and null ids are kept; very long texts are read whole; other columns,
whatever their names, are ignored; an empty table gives an empty result.
"""

from __future__ import annotations

import numpy as np
import pyarrow as pa
from pyspark.sql import Column, DataFrame
from pyspark.sql import functions as F

from .common import remainder
from .textkernel import Kernel, buffer_of, mix, per_text, slices

WORD_BITS, PAIR_BITS = 16, 14
SIZE = (1 << WORD_BITS) + (1 << PAIR_BITS) + 2
SAMPLE = 1500
KEEP_GRADE, KEEP_PROBABILITY = 1, 0.5
#: Scale of the three kinds of features before training.
SCALES = (2.0, 4.0, 4.0)
_kernel: list[Kernel] = []


def parts_of(batch: pa.RecordBatch) -> list[tuple[np.ndarray, np.ndarray, float]]:
    """For each kind: feature of every occurrence, bounds by text, scale."""
    if not _kernel:
        _kernel.append(Kernel())
    buf, at = buffer_of(batch.column("text"))
    words, starts, _ = _kernel[0].words(buf, at)
    bounds = per_text(starts, at)
    pair_rows = (mix(np.arange(1 << 16, dtype=np.uint64) + np.uint64(77)) >> np.uint64(64 - PAIR_BITS)).astype(np.int32)
    pairs = pair_rows[(buf[:-1].astype(np.int32) << 8) | buf[1:]] + (1 << WORD_BITS) if len(buf) > 1 else np.zeros(0, np.int32)
    pair_bounds = np.concatenate([np.minimum(at[:-1], len(pairs)), [len(pairs)]])
    again = np.flatnonzero(words[1:] == words[:-1]) + 1
    twice = np.flatnonzero(words[2:] == words[:-2]) + 2
    repeats = np.concatenate([again, twice])
    order = np.argsort(repeats, kind="stable")
    kind = np.concatenate([np.zeros(len(again), np.int32), np.ones(len(twice), np.int32)])[order] + (SIZE - 2)
    return [
        ((words >> np.uint64(64 - WORD_BITS)).astype(np.int32), bounds, SCALES[0]), (pairs, pair_bounds, SCALES[1]), (kind, np.searchsorted(repeats[order], bounds), SCALES[2]),
    ]


def shares(kinds: list) -> list[np.ndarray]:
    """What one occurrence of each kind weighs in its text; repeats are shares of the words."""
    of = [np.diff(kinds[0][1]), np.diff(kinds[1][1]), np.diff(kinds[0][1])]
    return [scale / np.maximum(m, 1) for m, (_, _, scale) in zip(of, kinds, strict=True)]


def feature_batches(batches):
    for batch in batches:
        for part in slices(batch):
            kinds = parts_of(part)
            for i in range(part.num_rows):
                f, v = [], []
                for (rows, bounds, _), share in zip(kinds, shares(kinds), strict=True):
                    found, n = np.unique(rows[bounds[i] : bounds[i + 1]], return_counts=True)
                    f.append(found)
                    v.append(n * share[i])
                yield pa.RecordBatch.from_arrays([part.column("doc_id").slice(i, 1), part.column("grade").slice(i, 1), pa.array([np.concatenate(f)], pa.list_(pa.int32())), pa.array([np.concatenate(v)], pa.list_(pa.float64()))], ["doc_id", "grade", "f", "v"])


def logistic(x):
    return 0.5 * np.tanh(0.5 * np.clip(x, -60, 60)) + 0.5


class Ordinal:
    def __init__(self, weights: np.ndarray, thresholds: np.ndarray):
        self.weights, self.thresholds = weights, thresholds

    def probabilities(self, s: np.ndarray) -> np.ndarray:
        """(texts, grades)."""
        below = logistic(self.thresholds[None, :] - s[:, None])
        return np.diff(np.concatenate([np.zeros((len(s), 1)), below, np.ones((len(s), 1))], axis=1), axis=1)


def train(rows: np.ndarray, values: np.ndarray, owner: np.ndarray, grade: np.ndarray, grades: int, steps: int = 400, decay: float = 1e-5) -> Ordinal:
    """Likelihood by Adam over the whole sample; gaps between thresholds stay positive as exponentials."""
    w, start, gaps = np.zeros(SIZE), np.array([0.0]), np.zeros(grades - 2)
    weight = 1 / np.bincount(grade, minlength=grades)[grade] / grades
    state = [(np.zeros_like(x), np.zeros_like(x)) for x in (w, start, gaps)]
    for t in range(1, steps + 1):
        th = start[0] + np.concatenate([[0.0], np.cumsum(np.exp(gaps))])
        s = np.bincount(owner, values * w[rows], len(grade))
        edges = np.concatenate([[-np.inf], th, [np.inf]])
        hi, lo = logistic(np.minimum(edges[grade + 1], 1e3) - s), logistic(np.maximum(edges[grade], -1e3) - s)
        p = np.maximum(hi - lo, 1e-9)
        d_hi, d_lo = -weight * hi * (1 - hi) / p, weight * lo * (1 - lo) / p
        d_th = np.bincount(grade + 1, d_hi, grades + 1)[1:grades] + np.bincount(grade, d_lo, grades + 1)[1:grades]
        d_s = -(d_hi + d_lo)
        d = [np.bincount(rows, values * d_s[owner], SIZE) + decay * w, np.array([d_th.sum()]), np.array([d_th[k + 1 :].sum() for k in range(grades - 2)]) * np.exp(gaps)]
        for x, g, (m, v) in zip((w, start, gaps), d, state, strict=True):
            m += 0.1 * (g - m)
            v += 0.001 * (g * g - v)
            x -= 0.05 * (m / (1 - 0.9**t)) / (np.sqrt(v / (1 - 0.999**t)) + 1e-10)
    return Ordinal(w, start[0] + np.concatenate([[0.0], np.cumsum(np.exp(gaps))]))


def fit(docs: DataFrame, ratings: DataFrame, grades: int, sample: int = SAMPLE) -> Ordinal:
    """``ratings``: doc_id and grade (0 ... grades - 1)."""
    known = ratings.where(F.col("grade").between(0, grades - 1) & F.col("doc_id").isNotNull()).where(remainder(F.col("doc_id"), 4) != 2).groupBy("doc_id").agg(F.min("grade").cast("int").alias("grade"))
    ids = None
    for g in range(grades):
        some = known.where(F.col("grade") == g).orderBy(F.xxhash64("doc_id"), "doc_id").limit(sample)
        ids = some if ids is None else ids.union(some)
    texts = docs.select("doc_id", "text").join(F.broadcast(ids), "doc_id")
    id_type = docs.schema["doc_id"].dataType.simpleString()
    found = texts.mapInArrow(feature_batches, f"doc_id {id_type}, grade int, f array<int>, v array<double>").toArrow().sort_by("doc_id")
    grade = np.asarray(found["grade"]).astype(np.int64)
    if len(set(grade.tolist())) < 2:
        return Ordinal(np.zeros(SIZE), np.linspace(-1, 1, grades - 1))
    # Grades that the sample lacks have no threshold to learn; the others are learned as they stand.
    f, v = found["f"].combine_chunks(), found["v"].combine_chunks()
    owner = np.repeat(np.arange(len(grade)), np.diff(np.asarray(f.offsets)))
    return train(np.asarray(f.flatten()), np.asarray(v.flatten()), owner, grade, grades)


def grade_batches(model: Ordinal, at_least: int):
    def run(batches):
        for batch in batches:
            for part in slices(batch):
                kinds = parts_of(part)
                s = np.zeros(part.num_rows)
                for (rows, bounds, _), share in zip(kinds, shares(kinds), strict=True):
                    total = np.concatenate([[0.0], np.cumsum(model.weights[rows])])
                    s += (total[bounds[1:]] - total[bounds[:-1]]) * share
                p = model.probabilities(s)
                expected, tail = p @ np.arange(p.shape[1]), p[:, at_least:].sum(axis=1)
                yield pa.RecordBatch.from_arrays([part.column("doc_id"), pa.array(expected), pa.array(tail)], ["doc_id", "expected_grade", "tail_probability"])

    return run


def graded(docs: DataFrame, ratings: DataFrame, grades: int, at_least: int = KEEP_GRADE) -> DataFrame:
    model = fit(docs, ratings, grades)
    id_type = docs.schema["doc_id"].dataType.simpleString()
    return docs.select("doc_id", "text").mapInArrow(grade_batches(model, at_least), f"doc_id {id_type}, expected_grade double, tail_probability double")


def rating(quality: Column, toxic: Column) -> Column:
    """0: poor; 1: well written but toxic; 2: well written and clean."""
    return F.when(quality == 0, 0).when(quality == 1, F.when(toxic == 1, 1).otherwise(2)).cast("int")


def op7_quality_grade(docs: DataFrame, labels: DataFrame) -> DataFrame:
    ratings = labels.select("doc_id", rating(F.col("quality"), F.col("toxic")).alias("grade")).where("grade IS NOT NULL")
    held_out = F.coalesce(remainder(F.col("doc_id"), 4) == 2, F.lit(False))
    return graded(docs, ratings, 3).select("doc_id", held_out.alias("held_out"), "expected_grade", "tail_probability", (F.col("tail_probability") >= KEEP_PROBABILITY).alias("kept"))
