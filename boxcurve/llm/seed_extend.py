"""Substring dedup by seed and extend (exact for windows of a fixed number of words, which are compared by 128 bits of hash).

* Blocks: texts are packed into compressed blocks of about 1 MB in the shared folder, so
  that later passes move blocks and not rows.
* Seeds: winnowing over k-word hashes with k + w - 1 = length keeps, of every window of
  ``length`` words, one anchor, chosen by content alone.  Equal windows keep the same
  anchor, so a window can repeat only under an anchor that occurs in two documents.
  Blocks send each of their distinct anchors once; the owner of a slice of the hash
  space answers with one bit for each.
* Extend: under a shared anchor the match is extended to the left and right, that is, the
  windows that have chosen this anchor are hashed whole; the smallest document of each is
  found in the same way and answered with a bit.
* Maximal repeats: covered windows that overlap or touch are one span.

Copies are combined inside a block before anything is sent, so a passage that a third of
all documents hold is one entry a block.  Nulls: a null text has no words; rows with a
null id (or the id 2^63 - 1, which stands for null) come back unchanged and are the source of nothing.  Rows with equal ids do not
make each other's words repeats.  An empty table gives no rows.
"""

from __future__ import annotations

import hashlib
from collections.abc import Iterator

import numpy as np
import pyarrow as pa
from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from . import blocks as bl
from . import textkit as tk
from .scratch import Scratch

#: Words of an anchor.
ANCHOR_WORDS = 5


class _Block:
    def __init__(self, ids: bytes, sizes: bytes, body: bytes, length: int):
        self.ids = np.frombuffer(ids, np.int64)
        self.raw, self.chunk = bl.unpack(sizes, body)
        self.words = tk.words(self.chunk)
        self.hash = tk.word_hashes(self.chunk, self.words)
        self.length = length
        #: windows: index of their first word
        self.windows = tk.gram_starts(self.words, length)

    def anchors(self) -> tuple[np.ndarray, np.ndarray]:
        """Distinct anchors in order, and for each window the index of the one it has chosen."""
        if not len(self.windows):
            return np.zeros(0, np.uint64), np.zeros(0, np.int64)
        grams = tk.gram_hashes(self.hash, ANCHOR_WORDS)
        width = self.length - ANCHOR_WORDS + 1
        n = len(grams) - width + 1
        least = grams[:n].copy()
        for j in range(1, width):
            np.minimum(least, grams[j : j + n], out=least)
        return np.unique(least[self.windows], return_inverse=True)


def _in_other_blocks(hashes: np.ndarray, extras: list[bytes]) -> np.ndarray:
    _, group, count = np.unique(hashes, return_inverse=True, return_counts=True)
    return count[group] > 1


#: What goes with the first 64 bits of a window's hash: the other 64, and the smallest document of the block that holds it.
_OWNED = np.dtype([("more", np.uint64), ("owner", np.int64)])


def _distinct(hashes: np.ndarray, more: np.ndarray) -> tuple[np.ndarray, np.ndarray]:
    """Indices of distinct pairs in order, and for each pair which of them it is."""
    order = np.lexsort((more, hashes))
    a, b = hashes[order], more[order]
    new = np.ones(len(order), bool)
    new[1:] = (a[1:] != a[:-1]) | (b[1:] != b[:-1])
    group = np.empty(len(order), np.int64)
    group[order] = np.cumsum(new) - 1
    return order[new], group


def _in_smaller_document(hashes: np.ndarray, extras: list[bytes]) -> np.ndarray:
    told = np.concatenate([np.frombuffer(x, _OWNED) for x in extras])
    owner, (first, group) = told["owner"], _distinct(hashes, told["more"])
    low = np.full(len(first), bl.NO_ID)
    np.minimum.at(low, group, owner)
    return low[group] < owner


def _seeder(length: int, slices: int):
    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        for block, ids, sizes, body in bl.rows_of(batches, ("block", "ids", "sizes", "body")):
            yield bl.entries(block, _Block(ids, sizes, body, length).anchors()[0], None, slices)

    return run


class _Matched(_Block):
    """A block whose shared anchors are known: the windows to be extended, and their hashes."""

    def __init__(self, ids, sizes, body, length, seeds, slices):
        super().__init__(ids, sizes, body, length)
        anchors, chosen = self.anchors()
        shared = bl.answers_to(anchors, seeds, slices) > 0
        if len(self.windows):  # shared inside the block: by windows of two documents
            whose = self.words.owner()[self.windows]
            low, high = np.full(len(anchors), len(self.ids)), np.full(len(anchors), -1)
            np.minimum.at(low, chosen, whose)
            np.maximum.at(high, chosen, whose)
            shared |= low < high
            take = shared[chosen]
            self.seeded = self.windows[take]
            self.owner = self.ids[whose[take]]
            hashes, more = (tk.gram_hashes(self.hash, length, second)[self.seeded] for second in (False, True))
        else:
            self.seeded, self.owner = self.windows, np.zeros(0, np.int64)
            hashes, more = np.zeros(0, np.uint64), np.zeros(0, np.uint64)
        first, self.group = _distinct(hashes, more)
        self.values = hashes[first]
        self.low = np.full(len(first), bl.NO_ID)
        np.minimum.at(self.low, self.group, self.owner)
        self.extras = np.zeros(len(first), _OWNED)
        self.extras["more"], self.extras["owner"] = more[first], self.low


_JOINED = ("block", "ids", "sizes", "body", "seeds")


def _extender(length: int, seed_slices: int, slices: int):
    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        for block, ids, sizes, body, seeds in bl.rows_of(batches, _JOINED):
            m = _Matched(ids, sizes, body, length, seeds, seed_slices)
            yield bl.entries(block, m.values, m.extras, slices)

    return run


_RESULT = pa.schema([("doc_id", pa.int64()), ("n_words", pa.int64()), ("n_removed", pa.int64()), ("kept_sha256", pa.string()), ("spans", pa.string()), ("kept_text", pa.string())])
_RESULT_DDL = "doc_id bigint, n_words bigint, n_removed bigint, kept_sha256 string, spans string, kept_text string"


def _remover(length: int, seed_slices: int, slices: int, with_text: bool):
    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        for _, ids, sizes, body, seeds, smaller in bl.rows_of(batches, (*_JOINED, "smaller")):
            m = _Matched(ids, sizes, body, length, seeds, seed_slices)
            known = np.where(bl.answers_to(m.values, smaller, slices) > 0, np.iinfo(np.int64).min, m.low)
            hit = m.seeded[(known[m.group] < m.owner) & (m.owner != bl.NO_ID)]
            cover = np.zeros(len(m.words.starts) + 1, np.int64)
            np.add.at(cover, hit, 1)
            np.add.at(cover, hit + length, -1)
            covered = np.cumsum(cover[:-1]) > 0
            rows = []
            for d in range(len(m.ids)):
                a, b = int(m.words.first[d]), int(m.words.first[d + 1])
                tokens, gone = m.raw[m.chunk.offsets[d] : m.chunk.offsets[d + 1]].split(), covered[a:b]
                removed = int(gone.sum())
                if removed:
                    edges = np.flatnonzero(np.diff(np.concatenate([[0], gone.astype(np.int8), [0]])))
                    spans = ",".join(f"{x}:{y}" for x, y in edges.reshape(-1, 2))
                    tokens = [w for w, g in zip(tokens, gone.tolist(), strict=True) if not g]
                else:
                    spans = ""
                kept = b" ".join(tokens)
                rows.append((None if m.ids[d] == bl.NO_ID else int(m.ids[d]), b - a, removed, hashlib.sha256(kept).hexdigest(), spans, kept.decode("utf-8", "replace") if with_text else None))
            yield pa.record_batch([pa.array(x, f.type) for x, f in zip(zip(*rows, strict=True), _RESULT, strict=True)], schema=_RESULT)

    return run


def remove_repeats(docs: DataFrame, *, id_col: str = "doc_id", text_col: str = "text", length: int = 13, with_text: bool = False, scratch: Scratch | None = None) -> DataFrame:
    """Per document: doc_id, n_words, n_removed, kept_sha256, spans (``first:end`` words, end exclusive), kept_text.

    A word goes if it lies in a window of ``length`` words that also starts in a document with a smaller id.
    """
    if length <= ANCHOR_WORDS:
        raise ValueError(f"length must be over {ANCHOR_WORDS}")
    spark = docs.sparkSession
    scratch = scratch or Scratch(spark, "repeats")
    texts = docs.select(F.col(id_col).cast("long").alias("doc_id"), F.col(text_col).cast("string").alias("text"))
    blocks, blocks_path = scratch.write(texts.mapInArrow(tk.lean(bl.pack), bl.BLOCK_DDL), "blocks")
    n_words = blocks.agg(F.sum("n_words")).first()[0] or 0
    seed_slices = int(max(1, n_words * 8 // 4 // bl.SLICE_BYTES))
    slices = int(max(1, n_words * 24 // 2 // bl.SLICE_BYTES))
    bare = blocks.select("block", "ids", "sizes", "body")
    sent = bare.mapInArrow(tk.lean(_seeder(length, seed_slices)), bl.ENTRY_DDL)
    seeds, seeds_path = scratch.write(bl.answered(sent, _in_other_blocks).withColumnRenamed("answers", "seeds"), "seeds")
    seeded = scratch.keep(bare.join(seeds, "block", "left").select(*_JOINED), "seeded")
    scratch.drop(blocks_path)
    scratch.drop(seeds_path)
    sent = seeded.mapInArrow(tk.lean(_extender(length, seed_slices, slices)), bl.ENTRY_DDL)
    smaller = scratch.keep(bl.answered(sent, _in_smaller_document).withColumnRenamed("answers", "smaller"), "smaller")
    return seeded.join(smaller, "block", "left").select(*_JOINED, "smaller").mapInArrow(tk.lean(_remover(length, seed_slices, slices, with_text)), _RESULT_DDL)
