"""Quality classifier: ordinal cumulative-link regression on graded ratings.

P(grade <= k) = sigmoid(theta_k - w.x), theta rising: one weight vector over hashed words and
word shapes, shared by all grades.  Grades of the given labels: 0 toxic, 1 not toxic but of
low quality, 2 good.  Scoring gives the expected grade and tail probability P(grade >= cut).

x holds log(1 + count) of hashed words (ASCII lower case, edge punctuation kept apart by the
shape), of word shapes (runs of letters, digits, other bytes) and of classes of repetition, weighted
by inverse document frequency and scaled to length 1 over each group.

Training reads at most ``sample`` labelled documents (smallest hash of the id first), the
documented bound.  Nulls: rows with a null label are not learned from; a null text is empty and is scored by the thresholds alone;
without any label every score is null and everything is kept; a null id keeps its row.  Of ratings of one document the
lowest counts, of texts with one id the smallest is learned from.  Repeated rows each get a row; ties in score are kept or
dropped alike; very long and empty texts are scored whole.  Other columns are ignored, whatever their names; an empty table gives no rows.
"""

from __future__ import annotations

from collections.abc import Iterator
from dataclasses import dataclass

import numpy as np
import pyarrow as pa
from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from . import textkit as tk

BITS = 17
_SHAPES = 10
DIMS = (1 << BITS) + (1 << _SHAPES) + 64
_CLASS = np.full(256, 4, np.uint8)
_CLASS[48:58] = 1
_CLASS[65:91] = 2
_CLASS[97:123] = 3
_CLASS[128:] = 3
for _c in b".,;:?'\"()-":
    _CLASS[_c] = 5
for _i, _c in enumerate(b"#*$%&|<>!@=+_/\\{}[]~^"):
    _CLASS[_c] = 6 + _i
_TRIM = np.zeros(256, bool)
_TRIM[[i for i in range(33, 127) if not chr(i).isalnum()]] = True


@dataclass
class Model:
    weights: np.ndarray
    thresholds: np.ndarray


def features(chunk: tk.Chunk) -> tuple[np.ndarray, np.ndarray, np.ndarray]:
    """(text, feature, value) of a chunk, sorted by text; values are log(1 + count), not weighted."""
    texts, found = len(chunk.offsets) - 1, tk.words(chunk)
    owner = found.owner().astype(np.int64)
    data = tk.LOWER[chunk.data]
    starts, ends = found.starts.copy(), found.ends.copy()
    for _ in range(4):  # edge punctuation does not make another word
        inner = ends - starts > 1
        ends = np.where(inner & _TRIM[data[ends - 1]], ends - 1, ends) if len(ends) else ends
        inner = ends - starts > 1
        starts = np.where(inner & _TRIM[data[starts]], starts + 1, starts) if len(starts) else starts
    word = (tk.span_hashes(data, starts, ends) >> np.uint64(64 - BITS)).astype(np.int64)
    kind = _CLASS[chunk.data]
    new = np.ones(len(kind), bool)
    new[1:] = kind[1:] != kind[:-1]
    new[found.starts] = True
    new[tk.SPACE[chunk.data]] = False
    at = np.flatnonzero(new)
    shape = tk.span_hashes(kind[at], np.searchsorted(at, found.starts), np.searchsorted(at, found.ends)) if len(at) else np.zeros(0, np.uint64)
    shape = (shape >> np.uint64(64 - _SHAPES)).astype(np.int64) + (1 << BITS)
    code = np.sort(np.concatenate([owner * DIMS + word, owner * DIMS + shape]))
    first = np.ones(len(code), bool)
    first[1:] = code[1:] != code[:-1]
    at = np.flatnonzero(first)
    count = np.diff(np.append(at, len(code)))
    text, feature = code[at] // DIMS, code[at] % DIMS
    # repetition: distinct words against words, by length
    words, distinct = found.counts, np.bincount(text[feature < (1 << BITS)], minlength=texts)
    level = np.minimum((8 * distinct / np.maximum(words, 1)).astype(np.int64), 7) + 8 * np.minimum(np.log2(np.maximum(words, 1)).astype(np.int64) // 2, 7)
    text = np.concatenate([text, np.arange(texts)])
    feature = np.concatenate([feature, (1 << BITS) + (1 << _SHAPES) + level])
    value = np.concatenate([np.log1p(count), np.ones(texts)])
    order = np.argsort(text, kind="stable")
    return text[order], feature[order], value[order]


def scaled(text: np.ndarray, feature: np.ndarray, value: np.ndarray, idf: np.ndarray, texts: int) -> np.ndarray:
    """Length 1 for each text's words, and for its shapes."""
    value = value * idf[feature]
    group = np.where(feature < (1 << BITS), 0, np.where(feature < (1 << BITS) + (1 << _SHAPES), 1, 2))
    norm = np.bincount(text * 3 + group, value * value, minlength=texts * 3)
    return value / np.sqrt(np.maximum(norm[text * 3 + group], 1e-12))


def _sigmoid(z: np.ndarray) -> np.ndarray:
    return 1 / (1 + np.exp(-np.clip(z, -35, 35)))


def fit_ordinal(text: np.ndarray, feature: np.ndarray, value: np.ndarray, grade: np.ndarray, grades: int, *, rounds: int = 250, penalty: float = 2e-4, rate: float = 0.3) -> tuple[np.ndarray, np.ndarray]:
    """Weights and rising thresholds by full-batch Adam on the penalised likelihood; rarer grades weigh more (square root)."""
    n = len(grade)
    share = np.bincount(grade, minlength=grades) / n
    w, cut = np.zeros(DIMS), np.zeros(grades - 1)
    total = np.cumsum(share)[:-1]
    cut[:] = np.log(np.clip(total, 1e-3, 1 - 1e-3) / np.clip(1 - total, 1e-3, 1))
    raw = np.concatenate([[cut[0]], np.log(np.maximum(np.diff(cut), 1e-2))])  # first, then log of the gaps
    weight = 1 / np.sqrt(np.maximum(share[grade], 1e-6))
    weight /= weight.mean()
    state = [np.zeros(DIMS), np.zeros(DIMS), np.zeros(grades - 1), np.zeros(grades - 1)]
    for step in range(1, rounds + 1):
        cut = np.cumsum(np.concatenate([[raw[0]], np.exp(raw[1:])]))
        z = np.bincount(text, w[feature] * value, minlength=n)
        up = np.where(grade < grades - 1, np.append(cut, np.inf)[grade] - z, 35.0)
        low = np.where(grade > 0, np.concatenate([[-np.inf], cut])[grade] - z, -35.0)
        a, b = _sigmoid(up), _sigmoid(low)
        p = np.maximum(a - b, 1e-9)
        da, db = np.where(grade < grades - 1, a * (1 - a), 0) / p, np.where(grade > 0, b * (1 - b), 0) / p
        slope_z = weight * (da - db) / n
        slope_w = np.bincount(feature, slope_z[text] * value, minlength=DIMS) + penalty * w
        slope_cut = np.array([(-(weight * da)[grade == k].sum() + (weight * db)[grade == k + 1].sum()) / n for k in range(grades - 1)])
        slope_raw = np.cumsum(slope_cut[::-1])[::-1] * np.concatenate([[1.0], np.exp(raw[1:])])
        now = rate / (1 + step / 100)
        for x, slope, i in ((w, slope_w, 0), (raw, slope_raw, 2)):
            state[i] = 0.9 * state[i] + 0.1 * slope
            state[i + 1] = 0.99 * state[i + 1] + 0.01 * slope * slope
            x -= now * (state[i] / (1 - 0.9**step)) / (np.sqrt(state[i + 1] / (1 - 0.99**step)) + 1e-6)
    return w, np.cumsum(np.concatenate([[raw[0]], np.exp(raw[1:])]))


def _featured(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
    for batch in batches:
        for chunk in tk.chunks(batch.column(1)):
            texts = chunk.hi - chunk.lo
            text, feature, value = features(chunk)
            at = np.searchsorted(text, np.arange(texts + 1))
            feature, value = feature.astype(np.int32), value.astype(np.float32)
            yield pa.record_batch(
                [batch.column(0).slice(chunk.lo, texts), batch.column(2).slice(chunk.lo, texts), pa.array([feature[a:b].tobytes() for a, b in zip(at[:-1], at[1:], strict=True)], pa.binary()), pa.array([value[a:b].tobytes() for a, b in zip(at[:-1], at[1:], strict=True)], pa.binary())],
                names=["doc_id", "grade", "features", "values"],
            )


def fit(docs: DataFrame, graded: DataFrame, *, id_col: str = "doc_id", text_col: str = "text", grade_col: str = "grade", grades: int = 3, sample: int = 6000) -> Model | None:
    """Learn from at most ``sample`` graded documents."""
    few = graded.where(F.col(grade_col).isNotNull() & F.col(id_col).isNotNull()).groupBy(F.col(id_col).cast("long").alias("doc_id")).agg(F.min(F.col(grade_col).cast("int")).alias("grade"))
    few = few.orderBy(F.xxhash64("doc_id"), "doc_id").limit(sample)
    texts = docs.select(F.col(id_col).cast("long").alias("doc_id"), F.col(text_col).cast("string").alias("text")).where("text is not null")
    # documents that share an id count once, so what the driver gathers stays within the sample
    one = texts.join(F.broadcast(few), "doc_id").groupBy("doc_id", "grade").agg(F.min("text").alias("text"))
    rows = one.select("doc_id", "text", "grade").mapInArrow(tk.lean(_featured), "doc_id bigint, grade int, features binary, values binary").collect()
    rows.sort(key=lambda r: (r["doc_id"], len(r["features"])))
    if not rows:
        return None
    grade = np.array([r["grade"] for r in rows])
    feature = [np.frombuffer(r["features"], np.int32) for r in rows]
    value = np.concatenate([np.frombuffer(r["values"], np.float32) for r in rows]).astype(float)
    text = np.repeat(np.arange(len(rows)), [len(f) for f in feature])
    feature = np.concatenate(feature).astype(np.int64)
    held = np.bincount(feature, minlength=DIMS)
    idf = np.log((1 + len(rows)) / (1 + held)) + 0.1
    w, cut = fit_ordinal(text, feature, scaled(text, feature, value, idf, len(rows)), grade, grades)
    return Model(np.stack([w * 1.0, idf]), cut)


def _scorer(model: Model, cut: int):
    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        w, idf = model.weights
        for batch in batches:
            for chunk in tk.chunks(batch.column(1)):
                texts = chunk.hi - chunk.lo
                text, feature, value = features(chunk)
                z = np.bincount(text, w[feature] * scaled(text, feature, value, idf, texts), minlength=texts)
                above = 1 - _sigmoid(model.thresholds[None, :] - z[:, None])  # P(grade > k)
                yield pa.record_batch([batch.column(0).slice(chunk.lo, texts), pa.array(above.sum(1)), pa.array(above[:, cut - 1])], names=["doc_id", "expected_grade", "tail_probability"])

    return run


def score(docs: DataFrame, model: Model | None, *, id_col: str = "doc_id", text_col: str = "text", cut: int = 2, least: float = 0.5) -> DataFrame:
    """Per document: doc_id, expected_grade, tail_probability = P(grade >= cut), kept."""
    texts = docs.select(F.col(id_col).cast("long").alias("doc_id"), F.col(text_col).cast("string").alias("text"))
    if model is None:
        return texts.select("doc_id", F.lit(None).cast("double").alias("expected_grade"), F.lit(None).cast("double").alias("tail_probability"), F.lit(True).alias("kept"))
    return texts.mapInArrow(tk.lean(_scorer(model, cut)), "doc_id bigint, expected_grade double, tail_probability double").withColumn("kept", F.col("tail_probability") >= least)


def grades_of(labels: DataFrame) -> DataFrame:
    """0 toxic, 1 low quality, 2 good; rows that lack either label have none."""
    return labels.select("doc_id", F.when(F.col("toxic") == 1, 0).when(F.col("toxic") == 0, F.col("quality") + 1).cast("int").alias("grade"))
