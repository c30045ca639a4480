"""Language ID by hierarchical discrimination.

Level 1: language families, found by merging languages by the mean cosine of their n-gram profiles
(average linkage) as far as the widest drop in it, are told apart by one-versus-rest linear support vector machines (a family
may be one language, or all).
Level 2: inside a family one-versus-one linear support vector machines vote; the margin
breaks ties.  Features are hashed byte n-grams (1 to 4 bytes) of the letters of the whole
text, lower-cased in ASCII, as relative frequencies, so a score is a mean of weights and a text of any length is read in one pass.

Training reads at most ``sample`` labelled texts for each language (smallest hash of id and text
first) and ``most`` of all languages, the documented bound; prediction reads everything.

Nulls: a null text, an empty one, or one without a letter, is ``und`` with score 0; rows with a null label
are not learned from; a null id keeps its row.  Without any labelled row everything is ``und``.  Repeated rows each
get a row, and count once in training; ties go to the language first in code point order; very long texts are read
whole.  Other columns are ignored, whatever their names; an empty table gives no rows.
"""

from __future__ import annotations

from collections.abc import Iterator
from dataclasses import dataclass

import numpy as np
import pyarrow as pa
from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from . import textkit as tk

DIMS = 4096
GRAMS = (1, 2, 3, 4)
#: Languages of a family have at least this mean cosine.
FAMILY_COSINE = 0.5
#: A drop of the cosine from one merge to the next that ends the merging; without one all that reach FAMILY_COSINE are merged.
FAMILY_DROP = 0.02
#: Labels whose counts are broadcast.
MOST_LABELS = 10_000
#: Gathered weights that one step of scoring holds.
GATHERED = 2_000_000


@dataclass
class Model:
    languages: list[str]
    families: list[list[int]]
    #: one column of weights for each machine: families (one versus rest), then pairs
    weights: np.ndarray
    bias: np.ndarray
    pairs: list[tuple[int, int]]


_KEEP = np.zeros(256, bool)
_KEEP[[*range(65, 91), *range(97, 123), *range(128, 256)]] = True


def _grams(chunk: tk.Chunk) -> Iterator[tuple[np.ndarray, np.ndarray]]:
    """For each n: hashed n-grams at each byte, and which of them count (letters, within one text)."""
    # runs of bytes that are no letters become one space, so words keep their edges
    data = np.where(_KEEP[chunk.data], tk.LOWER[chunk.data], 32).astype(np.uint64)
    owner_edge = np.zeros(len(data) + 1, np.int64)
    np.add.at(owner_edge, chunk.offsets[1:-1], 1)
    text = np.cumsum(owner_edge[:-1])
    code = np.zeros(len(data), np.uint64)
    for n in GRAMS:
        size = len(data) - n + 1
        if size <= 0:
            return
        code = code[:size] * np.uint64(257) + data[n - 1 :]
        ok = text[:size] == text[n - 1 :]
        blank = data == 32
        if n == 1:
            ok = ok & ~blank
        else:
            ok = ok & ~(blank[:size] & blank[1 : size + 1])
        yield ((code + np.uint64(n)) * np.uint64(0x9E3779B97F4A7C15) >> np.uint64(52)).astype(np.int64), ok


def profiles(chunk: tk.Chunk) -> np.ndarray:
    """Relative frequencies: texts x DIMS."""
    texts = len(chunk.offsets) - 1
    out = np.zeros((texts, DIMS), np.float32)
    for slot, ok in _grams(chunk):
        for d in range(texts):
            a, b = chunk.offsets[d], min(chunk.offsets[d + 1], len(slot))
            if b > a:
                out[d] += np.bincount(slot[a:b][ok[a:b]], minlength=DIMS)
    total = out.sum(1, keepdims=True)
    return out / np.maximum(total, 1)


def scores(chunk: tk.Chunk, model: Model) -> np.ndarray:
    texts, machines = len(chunk.offsets) - 1, model.weights.shape[1]
    total, count = np.zeros((texts, machines)), np.zeros(texts)
    # one row of weights a slot, machines side by side, and a row of zeros for what does not count; as many machines at once as memory allows
    table = np.concatenate([model.weights, np.zeros((1, machines))])
    wide = max(1, GATHERED // max(1, len(chunk.data)))
    for slot, ok in _grams(chunk):
        bounds = np.minimum(chunk.offsets, len(slot))
        seen = np.concatenate([[0], np.cumsum(ok)])
        count += seen[bounds[1:]] - seen[bounds[:-1]]
        some = np.flatnonzero(bounds[1:] > bounds[:-1])
        at = np.where(ok, slot, DIMS)
        for m in range(0, machines if len(some) else 0, wide):
            total[some, m : m + wide] += np.add.reduceat(table[at, m : m + wide], bounds[:-1][some], axis=0)
    return total / np.maximum(count, 1)[:, None] + model.bias


def _machine(x: np.ndarray, y: np.ndarray, scale: np.ndarray, rounds: int = 60, reg: float = 1e-4) -> tuple[np.ndarray, float]:
    """A linear support vector machine by averaged Pegasos steps over small batches; fixed order."""
    rng = np.random.default_rng(7)
    w, b = np.zeros(x.shape[1]), 0.0
    mean_w, mean_b, steps = np.zeros_like(w), 0.0, 0
    weight = np.where(y > 0, len(y) / (2 * max(1, (y > 0).sum())), len(y) / (2 * max(1, (y < 0).sum())))
    for r in range(rounds):
        for part in np.array_split(rng.permutation(len(y)), max(1, len(y) // 64)):
            steps += 1
            rate = 1.0 / (1.0 + reg * 100 * steps)
            z = x[part] * scale
            off = (y[part] * (z @ w + b) < 1) * weight[part] * y[part]
            w = (1 - rate * reg) * w + rate * (off @ z) / len(part)
            b += rate * off.mean() * 0.1
            if r >= rounds // 2:
                mean_w += w
                mean_b += b
    half = max(1, steps - steps // rounds * (rounds // 2))
    return mean_w / half * scale, mean_b / half


def families_of(near: np.ndarray, least: float = FAMILY_COSINE, drop: float = FAMILY_DROP) -> list[list[int]]:
    """Average linkage on a matrix of cosines."""
    groups = [[i] for i in range(len(near))]
    steps, levels = [list(groups)], [1.0]
    while len(groups) > 1:
        link = np.array([[near[np.ix_(a, b)].mean() if i < j else -np.inf for j, b in enumerate(groups)] for i, a in enumerate(groups)])
        i, j = np.unravel_index(link.argmax(), link.shape)
        levels.append(float(link[i, j]))
        groups = [g for k, g in enumerate(groups) if k not in (i, j)] + [sorted(groups[i] + groups[j])]
        steps.append(list(groups))
    last = sum(v >= least for v in levels) - 1  # merges that are allowed
    falls = {k: levels[k] - levels[k + 1] for k in range(1, min(last, len(levels) - 2) + 1)}
    stop = max(falls, key=falls.get) if falls and max(falls.values()) >= drop else last
    return sorted(steps[stop])


def fit_profiles(x: np.ndarray, labels: list[str]) -> Model:
    languages = sorted(set(labels))
    y = np.array([languages.index(v) for v in labels], np.int64)
    mean = np.array([x[y == k].mean(0) for k in range(len(languages))]) if len(languages) else np.zeros((0, DIMS))
    centred = np.sqrt(mean)
    norm = centred / np.maximum(np.linalg.norm(centred, axis=1, keepdims=True), 1e-12)
    families = families_of(norm @ norm.T)
    scale = 1.0 / (x.std(0) + 1e-3) if len(x) else np.ones(DIMS)
    scale /= np.sqrt((x * scale).var(0).sum() + 1e-9) if len(x) else 1.0
    columns, bias, pairs = [], [], []
    for members in families if len(families) > 1 else []:
        w, b = _machine(x, np.where(np.isin(y, members), 1.0, -1.0), scale)
        columns.append(w)
        bias.append(b)
    for members in families:
        for i, a in enumerate(members):
            for c in members[i + 1 :]:
                some = (y == a) | (y == c)
                w, b = _machine(x[some], np.where(y[some] == a, 1.0, -1.0), scale)
                columns.append(w)
                bias.append(b)
                pairs.append((a, c))
    weights = np.array(columns).T if columns else np.zeros((DIMS, 0))
    return Model(languages, families, weights, np.array(bias), pairs)


def decide(z: np.ndarray, model: Model) -> tuple[np.ndarray, np.ndarray]:
    """Index of the language of each row of machine scores, and a score from 0 to 1."""
    n, f = len(z), len(model.families) if len(model.families) > 1 else 0
    chosen = z[:, :f].argmax(1) if f else np.zeros(n, np.int64)
    sure = 1 / (1 + np.exp(-3 * np.clip(z[np.arange(n), chosen], -20, 20))) if f else np.ones(n)
    votes, margin = np.full((n, len(model.languages)), -1.0), np.zeros((n, len(model.languages)))
    family_of = {k: i for i, members in enumerate(model.families) for k in members}
    for k in range(len(model.languages)):
        votes[chosen == family_of[k], k] = 0
    least = np.full(n, np.inf)
    for m, (a, c) in enumerate(model.pairs):
        v, mine = z[:, f + m], chosen == family_of[a]
        votes[mine, np.where(v[mine] > 0, a, c)] += 1
        margin[:, a] += np.tanh(v)
        margin[:, c] -= np.tanh(v)
    best = (votes + 0.1 / (1 + len(model.languages)) * margin).argmax(1)
    for m, (a, c) in enumerate(model.pairs):
        own = (best == a) | (best == c)
        least[own] = np.minimum(least[own], np.where(best[own] == a, 1, -1) * z[own, f + m])
    inner = np.where(np.isinf(least), 1.0, 1 / (1 + np.exp(-3 * np.clip(np.where(np.isinf(least), 0, least), -20, 20))))
    return best, np.minimum(sure, inner)


def fit(train: DataFrame, *, text_col: str = "text", label_col: str = "lang", order_col: str = "doc_id", sample: int = 400, most: int = 20_000) -> Model:
    """Learn from at most ``sample`` texts of each label and ``most`` of all; the sample depends on ids and texts alone."""
    from pyspark.sql import Window

    rows = train.where(F.col(label_col).isNotNull() & F.col(text_col).isNotNull())
    some = rows.select(F.col(label_col).cast("string").alias("label"), F.col(text_col).cast("string").alias("text"), F.col(order_col).cast("string").alias("at")).withColumn("h", F.xxhash64("at", "text"))
    low = some.groupBy("label").agg(F.count("*").alias("n"))
    labels = low.limit(MOST_LABELS + 1).count()
    sample = max(1, min(sample, most // max(labels, 1)))
    # thin by hash first (about twice the sample), so that no label's rows meet in one task; rows that repeat another are one
    counted = some.join(F.broadcast(low) if labels <= MOST_LABELS else low, "label")
    thin = counted.where(F.col("n") * F.pmod("h", F.lit(1_000_000)) <= F.lit(2.0 * sample * 1_000_000) + F.lit(30_000_000)).groupBy("label", "h").agg(F.min("at").alias("at"), F.min("text").alias("text"))
    texts = thin.withColumn("k", F.row_number().over(Window.partitionBy("label").orderBy("h"))).where(F.col("k") <= sample).select("label", "text", "at")

    def profile(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        for batch in batches:
            for chunk in tk.chunks(batch.column(1), 500_000):
                x = profiles(chunk)
                yield pa.record_batch([batch.column(0).slice(chunk.lo, chunk.hi - chunk.lo), batch.column(2).slice(chunk.lo, chunk.hi - chunk.lo), pa.array([r.tobytes() for r in x], pa.binary())], names=["label", "at", "x"])

    got = sorted(texts.mapInArrow(tk.lean(profile), "label string, at string, x binary").collect(), key=lambda r: (r["label"], r["at"] or "", r["x"]))
    rows = [np.frombuffer(r["x"], np.float32) for r in got]
    labels = [r["label"] for r, x in zip(got, rows, strict=True) if x.any()]
    x = np.zeros((len(labels), DIMS), np.float32)
    for i, row in enumerate(r for r in rows if r.any()):
        x[i] = row
    del got, rows  # one copy of the sample is enough
    return fit_profiles(x, labels)


def _predictor(model: Model, carry: tuple[str, ...]):
    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        for batch in batches:
            ids, texts, rest = batch.column(0), batch.column(1), batch.column(2)
            for chunk in tk.chunks(texts, 300_000):
                names = np.array([*model.languages, "und"], object)
                raw, at = chunk.data.tobytes(), chunk.offsets.tolist()
                ascii_letters = np.concatenate([[0], np.cumsum(_KEEP[chunk.data] & (chunk.data < 128))])
                letters = ascii_letters[chunk.offsets[1:]] > ascii_letters[chunk.offsets[:-1]]
                for d in np.flatnonzero(~letters):
                    letters[d] = any(map(str.isalpha, raw[at[d] : at[d + 1]].decode("utf-8", "replace")))
                if model.languages:
                    best, score = decide(scores(chunk, model), model)
                    best, score = np.where(letters, best, len(model.languages)), np.where(letters, score, 0.0)
                else:
                    best, score = np.zeros(len(letters), np.int64), np.zeros(len(letters))
                cut = lambda column: column.slice(chunk.lo, chunk.hi - chunk.lo)  # noqa: B023, E731
                others = [cut(texts if c == "text" else batch.column(c)) for c in carry]
                yield pa.record_batch([cut(ids), cut(rest), pa.array(names[best].tolist(), pa.string()), pa.array(score, pa.float64()), *others], names=["doc_id", "held_out", "lang_pred", "score", *carry])

    return run


def predict(docs: DataFrame, model: Model, *, id_col: str = "doc_id", text_col: str = "text", held_out: str = "false", carry: tuple[str, ...] = ()) -> DataFrame:
    """Per document: doc_id, held_out, lang_pred, score and the columns to carry (``text`` is the text that was read)."""
    others = [c for c in carry if c != "text"]
    texts = docs.select(F.col(id_col).cast("long").alias("doc_id"), F.col(text_col).cast("string").alias("text"), F.expr(held_out).alias("held_out"), *others)
    kinds = "".join(f", `{c}` {texts.schema[c].dataType.simpleString()}" for c in carry)
    return texts.mapInArrow(tk.lean(_predictor(model, carry)), f"doc_id bigint, held_out boolean, lang_pred string, score double{kinds}")


def identify(docs: DataFrame, *, id_col: str = "doc_id", text_col: str = "text", label_col: str = "lang", sample: int = 400, carry: tuple[str, ...] = ()) -> DataFrame:
    """Per document: doc_id, held_out, lang_pred, score.  Learns from documents with crc32(id) mod 3 other than 1."""
    held = f"coalesce(pmod(crc32(cast({id_col} as string)), 3) = 1, false)"
    model = fit(docs.where(~F.expr(held)), text_col=text_col, label_col=label_col, order_col=id_col, sample=sample)
    return predict(docs, model, id_col=id_col, text_col=text_col, held_out=held, carry=carry)
