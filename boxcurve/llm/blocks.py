"""Texts packed into blocks, and an exchange of hashes for which each block gets answers back.

A block is about 1 MB of text in one row, compressed.  To learn something about hashes
that other blocks may hold too, each block sends its distinct hashes, sorted and cut into
slices of the hash space, a few rows of packed bytes; the owner of a slice answers every
block in the order of its entries.  Copies within a block are combined before they are
sent, so no hash weighs more than one entry a block, however frequent it is.  Slices are as many
as the hashes fill at ``SLICE_BYTES`` each; a block has at most one row a slice and at most one a
hash, so from some TB of text on an entry is a row of about one hash, and the exchange grows with
the text from there as before.
"""

from __future__ import annotations

from collections.abc import Callable, Iterator

import numpy as np
import pyarrow as pa
import zstandard
from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from . import textkit as tk

#: Bytes of entries that one slice of the hash space should hold.
SLICE_BYTES = 8_000_000
#: Stands for a null id.
NO_ID = np.iinfo(np.int64).max

BLOCK_DDL = "block bigint, n_words bigint, ids binary, sizes binary, body binary"
_BLOCK = pa.schema([("block", pa.int64()), ("n_words", pa.int64()), ("ids", pa.binary()), ("sizes", pa.binary()), ("body", pa.binary())])
ENTRY_DDL = "slice int, block bigint, hashes binary, extras binary"
_ENTRY = pa.schema([("slice", pa.int32()), ("block", pa.int64()), ("hashes", pa.binary()), ("extras", pa.binary())])
ANSWER_DDL = "block bigint, slice int, said binary"
_ANSWER = pa.schema([("block", pa.int64()), ("slice", pa.int32()), ("said", pa.binary())])


def pack(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
    """Blocks of rows (id bigint, text string); a null text is empty."""
    from pyspark import TaskContext

    # blocks are written once, so partition and place name them
    context = TaskContext.get()
    k, squeeze = (context.partitionId() if context else 0) << 32, zstandard.ZstdCompressor(level=1)
    for batch in batches:
        ids = batch.column(0).fill_null(NO_ID).to_numpy(zero_copy_only=False).astype(np.int64)
        for chunk in tk.chunks(batch.column(1)):
            n = len(tk.words(chunk).starts)
            yield pa.record_batch([[k], [n], [ids[chunk.lo : chunk.hi].tobytes()], [chunk.offsets.tobytes()], [squeeze.compress(chunk.data.tobytes())]], schema=_BLOCK)
            k += 1


def unpack(sizes: bytes, body: bytes) -> tuple[bytes, tk.Chunk]:
    raw = zstandard.ZstdDecompressor().decompress(body)
    offsets = np.frombuffer(sizes, np.int64)
    return raw, tk.Chunk(0, len(offsets) - 1, np.frombuffer(raw, np.uint8), offsets)


def rows_of(batches: Iterator[pa.RecordBatch], columns: tuple[str, ...]) -> Iterator[tuple]:
    for batch in batches:
        for i in range(batch.num_rows):
            yield tuple(batch.column(c)[i].as_py() for c in columns)


def _cuts(values: np.ndarray, n: int) -> tuple[np.ndarray, np.ndarray]:
    """The slices (of n equal ones of the hash space) that sorted hashes fall into, and where each starts, the end last."""
    slices = ((values >> np.uint64(32)) * np.uint64(n) >> np.uint64(32)).astype(np.int64)
    at = np.flatnonzero(np.diff(slices, prepend=-1))
    return slices[at], np.append(at, len(values))


def entries(block: int, hashes: np.ndarray, extras: np.ndarray | None, n: int) -> pa.RecordBatch:
    """The entries of a block: sorted distinct hashes, and something small of fixed width for each."""
    full, at = _cuts(hashes, n)
    cut = list(zip(at[:-1], at[1:], strict=True))
    return pa.record_batch(
        [
            pa.array(full, pa.int32()),
            pa.array([block] * len(full), pa.int64()),
            pa.array([hashes[a:b].tobytes() for a, b in cut], pa.binary()),
            pa.array([b"" if extras is None else extras[a:b].tobytes() for a, b in cut], pa.binary()),
        ],
        schema=_ENTRY,
    )


def answered(sent: DataFrame, answer: Callable[[np.ndarray, list[bytes]], np.ndarray]) -> DataFrame:
    """block, answers: what ``answer(hashes, extras)`` says (one uint8 for each hash), gathered by block."""

    def of_slice(key: tuple, table: pa.Table) -> pa.Table:
        tk.release()
        names = table.column("block").to_pylist()
        parts = [np.frombuffer(x, np.uint64) for x in table.column("hashes").to_pylist()]
        said = answer(np.concatenate(parts), table.column("extras").to_pylist()).astype(np.uint8)
        at = np.concatenate([[0], np.cumsum([len(x) for x in parts])])
        # bits when there is nothing else
        small = not len(said) or said.max() <= 1
        packed = [(b"b" + np.packbits(said[a:b]).tobytes()) if small else (b"B" + said[a:b].tobytes()) for a, b in zip(at[:-1], at[1:], strict=True)]
        return pa.table([names, [key[0].as_py()] * len(names), packed], schema=_ANSWER)

    return sent.groupBy("slice").applyInArrow(of_slice, ANSWER_DDL).groupBy("block").agg(F.collect_list(F.struct("slice", "said")).alias("answers"))


def answers_to(hashes: np.ndarray, answers: list | None, n: int) -> np.ndarray:
    """The answers in the order of the block's sorted distinct hashes; 0 where there is none."""
    (full, at), out = _cuts(hashes, n), np.zeros(len(hashes), np.uint8)
    for x in answers or []:
        i, said = int(np.searchsorted(full, x["slice"])), x["said"]
        size = at[i + 1] - at[i]
        body = np.frombuffer(said, np.uint8, offset=1)
        out[at[i] : at[i + 1]] = np.unpackbits(body, count=size) if said[:1] == b"b" else body
    return out
