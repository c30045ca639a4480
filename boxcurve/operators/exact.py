"""Exact top-k, for truth: all distances, and a 4D tree built in memory for each partition.

Both take a stated query set against all boxes.  Queries are asked in blocks of about ``MOST_QUERIES``
(counted; larger sets take more passes), and every partition answers a block with k rows a query,
which are merged.  All distances are worked out on small tiles of queries by boxes; only those that
can be among the k nearest leave a tile.
"""

from __future__ import annotations

import heapq
from collections.abc import Callable, Iterator
from functools import reduce

import numpy as np
import pyarrow as pa
from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from .grid import BOX
from .probe import Q_BOX, ranked

#: Queries that one pass holds.
MOST_QUERIES = 20_000
#: Boxes that one in-memory tree holds; a partition with more is answered from several.
MOST_TREE_ROWS = 5_000_000
#: Queries and boxes of a tile.
TILE = (64, 2048)


def _in_blocks(boxes: DataFrame, queries: DataFrame, k: int, answer: Callable[[np.ndarray, np.ndarray], Callable]) -> DataFrame:
    """qid, id, dist2, rnk; ``answer(qids, points)`` makes the function that runs over a partition's batches (id, box)."""
    whole = all(boxes.schema[c].dataType.typeName() in ("long", "integer") and queries.schema[q].dataType.typeName() in ("long", "integer") for c, q in zip(BOX, Q_BOX, strict=True))
    kind = "long" if whole else "double"
    asked = queries.select(F.col("qid").cast("long").alias("qid"), *(F.col(q).cast(kind).alias(q) for q in Q_BOX))
    blocks = max(1, -(-asked.count() // MOST_QUERIES))
    stored = boxes.select(F.col("id").cast("long").alias("id"), *(F.col(c).cast(kind).alias(c) for c in BOX))
    parts = []
    for b in range(blocks):
        mine = asked if blocks == 1 else asked.where(F.pmod(F.xxhash64("qid", *Q_BOX), F.lit(blocks)) == b)
        held = mine.collect()  # about MOST_QUERIES rows
        points = np.array([[r[q] for q in Q_BOX] for r in held], np.int64 if whole else float).reshape(-1, 4)
        run = answer(np.array([r["qid"] for r in held], np.int64), points)
        parts.append(stored.mapInArrow(run, f"qid bigint, id bigint, dist2 {'bigint' if whole else 'double'}"))
    return ranked(reduce(DataFrame.unionByName, parts), k)


def _columns(batch: pa.RecordBatch, kind) -> tuple[np.ndarray, list[np.ndarray]]:
    return batch.column(0).to_numpy(zero_copy_only=False), [batch.column(i).to_numpy(zero_copy_only=False).astype(kind) for i in range(1, 5)]


class Nearest:
    """The k nearest boxes so far of each of some queries, ties by id."""

    def __init__(self, qids: np.ndarray, points: np.ndarray, k: int):
        self.qids, self.points, self.k = qids, points, k
        self.best = [(np.zeros(0, np.int64), np.zeros(0, points.dtype), np.zeros(0, np.int64)) for _ in range(0, len(qids), TILE[0])]
        self.bound = np.full(len(qids), np.iinfo(np.int64).max if points.dtype == np.int64 else np.inf, points.dtype)

    def add(self, ids: np.ndarray, box: list[np.ndarray]) -> None:
        for t, lo in enumerate(range(0, len(self.qids), TILE[0])):
            asked = self.points[lo : lo + TILE[0]]
            found = [self.best[t]]
            for at in range(0, len(ids), TILE[1]):
                d = np.zeros((len(asked), min(TILE[1], len(ids) - at)), self.points.dtype)
                for axis, x in enumerate(box):
                    gap = x[None, at : at + TILE[1]] - asked[:, axis, None]
                    gap *= gap
                    d += gap
                limit = self.bound[lo : lo + TILE[0], None]
                if d.shape[1] > self.k and (limit == limit.max()).all():  # nothing is known yet
                    limit = np.partition(d, self.k - 1, axis=1)[:, self.k - 1 : self.k]
                q, i = np.nonzero(d <= limit)
                found.append((q, d[q, i], ids[at + i]))
                if sum(len(x[0]) for x in found) > 4 * self.k * len(asked):
                    found = [self._least(found, lo)]
            self.best[t] = self._least(found, lo)

    def _least(self, found: list[tuple], lo: int) -> tuple:
        q, d, i = (np.concatenate(x) for x in zip(*found, strict=True))
        order = np.lexsort((i, d, q))
        q, d, i = q[order], d[order], i[order]
        rank = np.arange(len(q)) - np.searchsorted(q, q)
        last = rank == self.k - 1
        self.bound[lo + q[last]] = d[last]
        keep = rank < self.k
        return q[keep], d[keep], i[keep]

    def rows(self) -> Iterator[pa.RecordBatch]:
        for t, lo in enumerate(range(0, len(self.qids), TILE[0])):
            q, d, i = self.best[t]
            if len(q):
                yield pa.record_batch([pa.array(self.qids[lo + q]), pa.array(i), pa.array(d)], names=["qid", "id", "dist2"])


def brute_topk(boxes: DataFrame, queries: DataFrame, k: int) -> DataFrame:
    """qid, id, dist2, rnk by all distances; only the best k of a partition are shuffled."""

    def of(qids: np.ndarray, points: np.ndarray):
        def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
            near = Nearest(qids, points, k)
            for batch in batches:
                near.add(*_columns(batch, points.dtype))
            yield from near.rows()

        return run

    return _in_blocks(boxes, queries, k, of)


class Tree:
    """Boxes split at medians down to leaves, with the bounds of each part."""

    def __init__(self, ids: np.ndarray, points: np.ndarray, leaf: int):
        self.ids, self.points = ids, points
        self.parts: list = []
        self.root = self._grow(np.arange(len(ids)), leaf) if len(ids) else None

    def _grow(self, at: np.ndarray, leaf: int) -> int:
        p = self.points[at]
        low, high = p.min(0), p.max(0)
        here = len(self.parts)
        self.parts.append(None)
        if len(at) <= leaf or (low == high).all():
            self.parts[here] = (low, high, at, None, None)
        else:
            axis = int((high - low).argmax())
            order = np.argpartition(p[:, axis], len(at) // 2)
            left, right = self._grow(at[order[: len(at) // 2]], leaf), self._grow(at[order[len(at) // 2 :]], leaf)
            self.parts[here] = (low, high, None, left, right)
        return here

    def nearest(self, q: np.ndarray, k: int) -> list[tuple[float, int]]:
        """(dist2, id) of the k nearest, ties by id; parts are visited nearest first."""
        best: list[tuple[float, int]] = []  # negated, so the worst is on top
        if self.root is None:
            return best
        todo = [(0.0, self.root)]
        while todo:
            bound, part = heapq.heappop(todo)
            if len(best) == k and bound > -best[0][0]:
                break
            _, _, at, left, right = self.parts[part]
            if at is None:
                for child in (left, right):
                    low, high = self.parts[child][:2]
                    gap = np.maximum(np.maximum(low - q, q - high), 0)
                    heapq.heappush(todo, (float(gap @ gap), child))
                continue
            gap = self.points[at] - q
            d = (gap * gap).sum(1)
            for i in np.lexsort((self.ids[at], d))[:k]:
                item = (-float(d[i]), -int(self.ids[at[i]]))
                if len(best) < k:
                    heapq.heappush(best, item)
                elif item > best[0]:
                    heapq.heapreplace(best, item)
                else:
                    break
        return sorted((-a, -b) for a, b in best)


def tree_topk(boxes: DataFrame, queries: DataFrame, k: int, leaf_size: int = 64) -> DataFrame:
    """qid, id, dist2, rnk; every partition answers every query from trees of its own."""

    def of(qids: np.ndarray, points: np.ndarray):
        def answers(held: list[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
            ids = np.concatenate([b.column(0).to_numpy(zero_copy_only=False) for b in held])
            tree = Tree(ids, np.concatenate([np.stack(_columns(b, float)[1], 1) for b in held]), leaf_size)
            for qid, q in zip(qids.tolist(), points.astype(float), strict=True):
                got = tree.nearest(q, k)
                yield pa.record_batch([pa.array([qid] * len(got), pa.int64()), pa.array([i for _, i in got], pa.int64()), pa.array(np.array([d for d, _ in got], points.dtype))], names=["qid", "id", "dist2"])

        def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
            held: list[pa.RecordBatch] = []
            for batch in batches:
                if held and sum(b.num_rows for b in held) + batch.num_rows > MOST_TREE_ROWS:
                    yield from answers(held)
                    held = []
                if batch.num_rows:
                    held.append(batch)
            if held:
                yield from answers(held)

        return run

    return _in_blocks(boxes, queries, k, of)
