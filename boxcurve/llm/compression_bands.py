"""Quality rules by compression bands.

zstandard ratios (bytes before / bytes after) of the whole text and of fixed chunks are held
against limits for texts of that length: a ratio above the band is repetitive text, one
below it is noise.  Cheap counts of the same pass give the base rule.

Nulls: a null text is an empty text (no words, ``base_failed``); a null id is returned as it
is.  Repeated rows each get a row; other columns are ignored; an empty table gives no rows.
"""

from __future__ import annotations

from collections.abc import Iterator
from dataclasses import dataclass

import numpy as np
import pyarrow as pa
import zstandard
from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from . import textkit as tk


@dataclass(frozen=True)
class Bands:
    """(from this many bytes on, lowest ratio, highest ratio); the last line that applies holds.

    ``rise`` lets the highest ratio of a whole text grow with each doubling of its bytes beyond the start of the last line.
    """

    whole: tuple[tuple[int, float, float], ...] = ((0, 0.0, 99.0), (200, 1.05, 3.0), (500, 1.2, 3.2), (1000, 1.4, 3.5), (4000, 1.5, 4.2), (16000, 1.5, 5.0))
    chunk: tuple[tuple[int, float, float], ...] = ((0, 0.0, 99.0), (512, 1.1, 4.0), (2048, 1.3, 5.0))
    chunk_bytes: int = 4096
    #: share of a text's chunks outside their band that rejects it
    most_bad_chunks: float = 0.5
    level: int = 3
    symbols: str = "#*$%&|<>"
    least_words: int = 50
    most_repeat_percent: int = 50
    window: int = 3
    rise: float = 0.0

    def limits(self, table: tuple, sizes: np.ndarray, rise: float = 0.0) -> tuple[np.ndarray, np.ndarray]:
        start = np.array([x[0] for x in table])
        at = np.searchsorted(start, sizes, "right") - 1
        grown = np.where(at == len(start) - 1, rise * np.log2(np.maximum(sizes, 1) / max(start[-1], 1)), 0.0)
        return np.array([x[1] for x in table])[at], np.array([x[2] for x in table])[at] + grown


#: Limits for running prose.  The highest ratios are those of ``fit_ceilings`` on the good documents of sf0.1 whose crc32(doc_id) is even,
#: to two places; beyond 8 KB, where these are few, the limit rises by a tenth for each doubling.  Other limits are set by hand, wide.
PROSE = Bands(
    whole=((0, 0.0, 99.0), (256, 1.05, 1.90), (512, 1.2, 2.08), (1024, 1.4, 2.20), (2048, 1.4, 2.32), (4096, 1.5, 2.46), (8192, 1.5, 2.52)),
    chunk=((0, 0.0, 99.0), (512, 1.1, 2.6), (2048, 1.3, 3.0)),
    rise=0.1,
)


def _per_text(mark: np.ndarray, offsets: np.ndarray) -> np.ndarray:
    sums = np.concatenate([[0], np.cumsum(mark, dtype=np.int64)])
    return sums[offsets[1:]] - sums[offsets[:-1]]


def base_counts(chunk: tk.Chunk, rules: Bands) -> dict[str, np.ndarray]:
    data, offsets, found = chunk.data, chunk.offsets, tk.words(chunk)
    n, texts = found.counts, len(offsets) - 1
    symbol = np.zeros(256, bool)
    symbol[list(rules.symbols.encode())] = True
    breaks = np.flatnonzero(data == 10)
    filled = offsets[:-1][np.diff(offsets) > 0]
    starts = np.unique(np.concatenate([filled, breaks[breaks + 1 < len(data)] + 1])).astype(np.int64)
    ends = np.append(starts[1:], len(data)) if len(starts) else starts
    ends = ends - ((ends > starts) & (data[np.maximum(ends, 1) - 1] == 10)) if len(starts) else ends
    held = np.searchsorted(found.starts, ends) - np.searchsorted(found.starts, starts)
    starts, ends = starts[held > 0], ends[held > 0]
    whose = np.searchsorted(offsets, starts, "right") - 1
    salt = tk.mix(np.arange(texts, dtype=np.uint64) + np.uint64(1))
    line = tk.mix(tk.span_hashes(data, starts, ends) ^ salt[whose])
    order = np.argsort(line, kind="stable")
    again = line[order][1:] == line[order][:-1]
    windows = tk.gram_starts(found, rules.window)
    owner = found.owner()
    cover = np.zeros(len(found.starts) + 1, np.int64)
    if len(windows):
        grams = tk.mix(tk.gram_hashes(tk.word_hashes(chunk, found), rules.window)[windows] ^ salt[owner[windows]])
        by = np.argsort(grams, kind="stable")
        same = np.zeros(len(by) + 1, bool)
        same[1:-1] = grams[by][1:] == grams[by][:-1]
        hit = windows[by[same[:-1] | same[1:]]]
        np.add.at(cover, hit, 1)
        np.add.at(cover, hit + rules.window, -1)
    return {
        "n_words": n,
        "word_chars": _per_text(((data & 0xC0) != 0x80) & ~tk.SPACE[data], offsets),
        "n_symbols": _per_text(symbol[data], offsets),
        "n_dup_lines": np.bincount(whose[order[1:][again]], minlength=texts) if len(order) else np.zeros(texts, np.int64),
        "n_repeat_words": np.bincount(owner[np.cumsum(cover[:-1]) > 0], minlength=texts) if len(owner) else np.zeros(texts, np.int64),
    }


def ratios(text: bytes, rules: Bands, squeeze: zstandard.ZstdCompressor) -> tuple[float, float, bool]:
    """Ratio of the whole text, share of chunks outside their band, and whether the text stays."""
    if not text:
        return 1.0, 0.0, False
    whole = len(text) / len(squeeze.compress(text))
    low, high = rules.limits(rules.whole, np.array([len(text)]), rules.rise)
    step = rules.chunk_bytes
    parts = [text[i : i + step] for i in range(0, len(text), step)]
    each = np.array([len(p) / len(squeeze.compress(p)) for p in parts]) if len(parts) > 1 else np.array([whole])
    lows, highs = rules.limits(rules.chunk, np.array([len(p) for p in parts]))
    bad = float(((each < lows) | (each > highs)).mean())
    return whole, bad, bool(low[0] <= whole <= high[0]) and bad <= rules.most_bad_chunks


_COLUMNS = ("n_words", "word_chars", "n_symbols", "n_dup_lines", "n_repeat_words")


def _judge(rules: Bands):
    schema = pa.schema([("doc_id", pa.int64()), *((c, pa.int64()) for c in _COLUMNS), ("base_failed", pa.bool_()), ("kept", pa.bool_()), ("ratio", pa.float64()), ("bad_chunks", pa.float64()), ("n_bytes", pa.int64())])

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        squeeze = zstandard.ZstdCompressor(level=rules.level, write_content_size=False)
        for batch in batches:
            for chunk in tk.chunks(batch.column(1)):
                counts = base_counts(chunk, rules)
                n = counts["n_words"]
                failed = (n < rules.least_words) | (100 * counts["n_repeat_words"] > rules.most_repeat_percent * n)
                raw, at = chunk.data.tobytes(), chunk.offsets.tolist()
                seen = [ratios(raw[a:b], rules, squeeze) for a, b in zip(at[:-1], at[1:], strict=True)]
                verdict = np.array([x[2] for x in seen], bool)
                yield pa.record_batch(
                    [batch.column(0).slice(chunk.lo, chunk.hi - chunk.lo), *(pa.array(counts[c], pa.int64()) for c in _COLUMNS), pa.array(failed), pa.array(~failed & verdict), pa.array([x[0] for x in seen]), pa.array([x[1] for x in seen]), pa.array(np.diff(chunk.offsets), pa.int64())],
                    schema=schema,
                )

    return run


def compression_bands(docs: DataFrame, *, id_col: str = "doc_id", text_col: str = "text", rules: Bands | None = None) -> DataFrame:
    """Per document: doc_id, the base counts, base_failed, kept, ratio, bad_chunks, n_bytes."""
    texts = docs.select(F.col(id_col).cast("long").alias("doc_id"), F.col(text_col).cast("string").alias("text"))
    ddl = f"doc_id bigint, {', '.join(f'{c} bigint' for c in _COLUMNS)}, base_failed boolean, kept boolean, ratio double, bad_chunks double, n_bytes bigint"
    return texts.mapInArrow(tk.lean(_judge(rules or Bands())), ddl)


def fit_ceilings(docs: DataFrame, *, id_col: str = "doc_id", text_col: str = "text", margin: float = 1.05, least: int = 20, shortest: int = 256) -> list[tuple[int, float]]:
    """(from this many bytes on, highest ratio) by doublings, from documents that are known to be good.

    A line's limit is the highest ratio of its documents and of shorter ones, times ``margin``.  Lines of fewer than ``least``
    documents and texts under ``shortest`` bytes have none; without a document the list is empty.  All documents count; one row
    a doubling reaches the driver.
    """
    seen = compression_bands(docs, id_col=id_col, text_col=text_col).where(F.col("n_bytes") >= shortest)
    lines = seen.groupBy(F.floor(F.log2("n_bytes")).cast("int").alias("line")).agg(F.max("ratio").alias("high"), F.count("*").alias("held")).collect()  # 32 rows at most
    out, high = [], 0.0
    for r in sorted(lines, key=lambda r: r["line"]):
        high = max(high, r["high"])
        if r["held"] >= least:
            out.append((1 << r["line"], high * margin))
    return out
