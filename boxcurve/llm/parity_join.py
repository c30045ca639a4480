"""N-gram Jaccard self-join by parity sketches (exact).

Each document is the set of 64-bit hashes of its distinct word n-grams.

* Equal sets are one *node*, named by a hash of the set; copies are never joined.
* Parity sketch: the hash space is cut into ``m`` pieces; a piece holds the XOR of the
  tokens that fall in it, so equal pieces have (but for hash accidents) equal tokens and
  the XOR of two sketches is the sketch of the symmetric difference.
* Pigeonhole per size band (powers of two, of the smaller set): similarity >= t allows at
  most ``D = (1-t)/(1+t) * (a+b)`` differing tokens, so of ``m > D`` pieces at least
  ``m - D`` agree.  Pieces are ordered by what they hold and how many nodes hold it, the rarest
  first; the first agreeing piece is among the first ``D + 1`` of both sets, so only those
  are join keys, and pieces that a single node holds are none at all.  A set with
  ``D + 1`` such pieces has no partner.  Passages that many documents share make frequent
  pieces, which come last.
* Candidates: within a bucket of one key every node meets a few pivots only.  Once these
  links are verified, buckets that still hold more than one component try other pivots, and
  in the end bring together nodes of *different* components.  Two nodes of one component need
  no further check, so a group of g near copies costs about g checks, and no link between
  components is missed.
* Verification: the Hamming distance of one-bit-per-token parity sketches of ``SKETCH_WORDS``
  64-bit words bounds the symmetric difference from below; it is a condition of the last join.
  Pairs that pass are checked on the whole sets.

Nulls: a null text is an empty text; an empty text has no set and is linked with nothing;
a null id keeps its row.  Repeated rows and ties are rows of the same node.  Very long texts are read whole.
Columns other than id and text are ignored, whatever their names.  An empty table gives no rows.  Shingles, and the names of
sets, are 64-bit hashes: results are exact but for accidents of these.
"""

from __future__ import annotations

from collections.abc import Iterator
from fractions import Fraction
from functools import reduce

import numpy as np
import pyarrow as pa
from pyspark.sql import Column, DataFrame
from pyspark.sql import functions as F

from . import blocks as bl
from . import textkit as tk
from .components import connected_components
from .scratch import Scratch

#: Pieces for each one that the pigeonhole needs: more leave more room to skip frequent ones.
SLACK = 1.5
SKETCH_WORDS = 16
#: Rounds of further pivots before components meet in full.
PIVOT_ROUNDS = 1
#: Nodes of a bucket that one task takes on one side when components meet.
SIDE = 1000


def shingle_sets(chunk: tk.Chunk, k: int) -> tuple[np.ndarray, np.ndarray]:
    """Sorted distinct n-gram hashes of each text, one after another, and their counts."""
    found = tk.words(chunk)
    h = tk.word_hashes(chunk, found, lower=True)
    n = found.counts
    starts = tk.gram_starts(found, k)
    grams = tk.gram_hashes(h, k)[starts] if len(starts) else np.zeros(0, np.uint64)
    counts = np.maximum(n - k + 1, 0)
    short = np.flatnonzero((n > 0) & (n < k))
    if len(short):  # a text of fewer words is one shingle
        whole = [tk.gram_hashes(h[found.first[d] : found.first[d + 1]], int(n[d])) for d in short]
        owner = np.concatenate([np.repeat(np.arange(len(n)), counts), short])
        grams = np.concatenate([grams, *whole])[np.argsort(owner, kind="stable")]
        counts[short] = 1
    ends = np.concatenate([[0], np.cumsum(counts)])
    for a, b in zip(ends[:-1], ends[1:], strict=True):
        grams[a:b].sort()
    if len(grams):
        new = np.ones(len(grams), bool)
        new[1:] = grams[1:] != grams[:-1]
        new[ends[:-1][counts > 0]] = True
        kept = np.concatenate([[0], np.cumsum(new)])
        counts = kept[ends[1:]] - kept[ends[:-1]]
        grams = grams[new]
    return grams, counts


def node_ids(grams: np.ndarray, counts: np.ndarray) -> np.ndarray:
    """A 64-bit name of each non-empty set."""
    at = np.concatenate([[0], np.cumsum(counts)])[:-1][counts > 0]
    total = np.add.reduceat(grams, at) if len(at) else np.zeros(0, np.uint64)
    parity = np.bitwise_xor.reduceat(grams, at) if len(at) else np.zeros(0, np.uint64)
    out = np.zeros(len(counts), np.uint64)
    out[counts > 0] = tk.mix(tk.mix(total) ^ (tk.mix(parity) + counts[counts > 0].astype(np.uint64) * np.uint64(0x9E3779B97F4A7C15)))
    return out


def _differing(t: Fraction, total: np.ndarray) -> np.ndarray:
    """Most tokens in the symmetric difference of two sets with ``total`` tokens together."""
    rate = (1 - t) / (1 + t)
    return total * rate.numerator // rate.denominator


def _pieces_in_band(grams: np.ndarray, counts: np.ndarray, band: np.ndarray, needed: np.ndarray, t: Fraction) -> tuple[np.ndarray, np.ndarray, np.ndarray]:
    """Key, set and emptiness of the pieces of each set in its given size band.

    Empty pieces are listed only for sets with fewer than ``needed`` others.
    """
    top = (np.int64(2) << band) - 1  # largest size in the band
    widest = _differing(t, top + top * t.denominator // t.numerator)
    pieces = np.ceil((widest + 1) * SLACK).astype(np.int64) + 1
    owner = np.repeat(np.arange(len(counts)), counts)
    piece = ((grams >> np.uint64(32)) * pieces[owner].astype(np.uint64)) >> np.uint64(32)
    at = np.ones(len(grams), bool)
    at[1:] = (piece[1:] != piece[:-1]) | (owner[1:] != owner[:-1])
    at = np.flatnonzero(at)
    whose, which = owner[at], piece[at]
    name = lambda who, what: tk.mix((what << np.uint64(6)) + band[who].astype(np.uint64) + np.uint64(1))
    key = tk.mix(np.bitwise_xor.reduceat(grams, at) ^ name(whose, which))
    lacking = np.flatnonzero(np.bincount(whose, minlength=len(counts)) < needed)
    rest = [np.setdiff1d(np.arange(pieces[d], dtype=np.uint64), which[whose == d]) for d in lacking]
    if not rest:
        return key, whose, np.zeros(len(key), bool)
    who, what = np.repeat(lacking, [len(r) for r in rest]), np.concatenate(rest)
    return np.concatenate([key, tk.mix(name(who, what))]), np.concatenate([whose, who]), np.arange(len(key) + len(who)) >= len(key)


class Pieces:
    """Pieces of the sets of a block, each in the band of its size and, where a partner may be smaller, in the one below."""

    def __init__(self, grams: np.ndarray, counts: np.ndarray, t: Fraction):
        size = counts.astype(np.int64)
        self.key, self.list, self.empty = np.zeros(0, np.uint64), np.zeros(0, np.int64), np.zeros(0, bool)
        self.needed, self.set = np.zeros(0, np.int64), np.zeros(0, np.int64)
        some = np.flatnonzero(size > 0)
        if not len(some):
            return
        size, starts = size[some], np.concatenate([[0], np.cumsum(counts)])
        band = np.floor(np.log2(size)).astype(np.int64)
        below = (np.int64(1) << band) - 1  # largest size of the band below
        lower = np.flatnonzero((-(-size * t.numerator // t.denominator) <= below) & (band > 0))
        part = np.concatenate([grams[starts[d] : starts[d + 1]] for d in some[lower]]) if len(lower) else grams[:0]
        needed = _differing(t, size + size * t.denominator // t.numerator) + 1
        needed_below = _differing(t, size[lower] + below[lower]) + 1
        one = _pieces_in_band(grams, size, band, needed, t)
        two = _pieces_in_band(part, size[lower], band[lower] - 1, needed_below, t) if len(lower) else (self.key, self.list, self.empty)
        self.key, self.empty = np.concatenate([one[0], two[0]]), np.concatenate([one[2], two[2]])
        self.list = np.concatenate([one[1], two[1] + len(size)])
        self.needed, self.set = np.concatenate([needed, needed_below]), np.concatenate([some, some[lower]])

    def join_keys(self, held: np.ndarray) -> tuple[np.ndarray, np.ndarray, np.ndarray]:
        """Keys, their sets and ``held``, which says how many nodes hold each piece (0: this one alone)."""
        order = np.lexsort((self.key, held, self.empty, self.list))
        lists = self.list[order]
        first = np.searchsorted(lists, np.arange(len(self.needed)))
        rank = np.arange(len(order)) - first[lists]
        take = order[(rank < self.needed[lists]) & (held[order] > 0)]
        return self.key[take], self.set[self.list[take]], held[take]


def _names(k: int):
    """Rows (doc_id, n_shingles, node, block, place) of blocks."""

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        for block, ids, sizes, body in bl.rows_of(batches, ("block", "ids", "sizes", "body")):
            _, chunk = bl.unpack(sizes, body)
            grams, counts = shingle_sets(chunk, k)
            ids = np.frombuffer(ids, np.int64)
            yield pa.record_batch(
                [pa.array(ids, mask=ids == bl.NO_ID), pa.array(counts, pa.int64()), pa.array(tk.signed(node_ids(grams, counts)), pa.int64(), mask=counts == 0), pa.array([block] * len(ids), pa.int64()), pa.array(np.arange(len(ids)), pa.int32())],
                names=["doc_id", "n_shingles", "node", "block", "place"],
            )

    return run


def _chosen(sizes: bytes, body: bytes, places: list[int] | None, k: int) -> tuple[np.ndarray, np.ndarray]:
    """Sets of the texts of a block that stand for their nodes."""
    _, chunk = bl.unpack(sizes, body)
    grams, counts = shingle_sets(chunk, k)
    mine = np.zeros(len(counts), bool)
    mine[places or []] = True
    return grams[np.repeat(mine, counts)], counts[mine]


def _sender(k: int, t: Fraction, slices: int):
    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        for block, sizes, body, places in bl.rows_of(batches, ("block", "sizes", "body", "places")):
            values, count = np.unique(Pieces(*_chosen(sizes, body, places, k), t).key, return_counts=True)
            yield bl.entries(block, values, np.minimum(count, 255).astype(np.uint8), slices)

    return run


def _holders(hashes: np.ndarray, extras: list[bytes]) -> np.ndarray:
    """0 for a piece of one node, else 1 + log2 of how many nodes hold it."""
    _, group = np.unique(hashes, return_inverse=True)
    count = np.bincount(group, np.frombuffer(b"".join(extras), np.uint8))
    return np.where(count > 1, 1 + np.floor(np.log2(np.maximum(count, 1))), 0)[group]


def _chooser(k: int, t: Fraction, slices: int):
    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        for sizes, body, places, answers in bl.rows_of(batches, ("sizes", "body", "places", "answers")):
            grams, counts = _chosen(sizes, body, places, k)
            found = Pieces(grams, counts, t)
            values, place = np.unique(found.key, return_inverse=True)
            key, mine, held = found.join_keys(bl.answers_to(values, answers, slices)[place])
            # 1 + log2 of the holders: as many parts as hold about SIDE of them each
            parts = np.left_shift(1, np.maximum(held.astype(np.int64) - int(np.log2(SIDE)) - 1, 0))
            yield pa.record_batch([pa.array(tk.signed(key)), pa.array(tk.signed(node_ids(grams, counts)[mine])), pa.array(parts, pa.int64())], names=["key", "node", "parts"])

    return run


def _setter(k: int):
    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        for sizes, body, places in bl.rows_of(batches, ("sizes", "body", "places")):
            grams, counts = _chosen(sizes, body, places, k)
            # one bit a token, the parity of the tokens that share it
            wide = 64 * SKETCH_WORDS
            owner = np.repeat(np.arange(len(counts)), counts)
            bits = np.bincount(owner * wide + (grams % np.uint64(wide)).astype(np.int64), minlength=len(counts) * wide) & 1
            sketch = np.packbits(bits.astype(np.uint8), bitorder="little").view(np.int64)
            nodes = node_ids(grams, counts)
            yield pa.record_batch(
                [pa.array(tk.signed(nodes)), tk.lists(sketch, np.full(len(counts), SKETCH_WORDS), pa.int64()), tk.lists(tk.signed(grams), counts, pa.int64())],
                names=["node", "sketch", "tokens"],
            )

    return run


def _near(size_a: Column, size_b: Column, a: list[Column], b: list[Column], t: Fraction) -> Column:
    """What sizes and sketches allow."""
    n, d = t.numerator, t.denominator
    differ = reduce(lambda x, y: x + y, (F.bit_count(x.bitwiseXOR(y)) for x, y in zip(a, b, strict=True)))
    return (F.least(size_a, size_b) * d >= F.greatest(size_a, size_b) * n) & (differ * (n + d) <= (size_a + size_b) * (d - n))


def _verified(pairs: DataFrame, sets: DataFrame, t: Fraction) -> DataFrame:
    """Pairs ``(a, b)`` of nodes whose sets are similar enough."""
    n, d = t.numerator, t.denominator
    one = sets.select(F.col("node").alias("a"), F.col("sketch").alias("sa"), F.col("tokens").alias("ta"))
    two = sets.select(F.col("node").alias("b"), F.col("sketch").alias("sb"), F.col("tokens").alias("tb"))
    both = pairs.join(one, "a").join(two, "b")
    size_a, size_b = F.size("ta").cast("long"), F.size("tb").cast("long")
    words = range(SKETCH_WORDS)
    passes = _near(size_a, size_b, [F.col("sa")[i] for i in words], [F.col("sb")[i] for i in words], t)
    common = F.size(F.array_intersect("ta", "tb")).cast("long")
    return both.where(F.when(passes, common * (n + d) >= (size_a + size_b) * n).otherwise(False)).select("a", "b")


def _dealt(rows: DataFrame, one: DataFrame) -> DataFrame:
    """Rows (key, node, parts, ...) with the one row of their key in ``one`` (key, parts, ...); a frequent key is dealt out to its parts."""
    salted = rows.withColumn("salt", F.pmod(F.xxhash64("node"), F.col("parts")))
    copies = one.withColumn("salt", F.explode(F.sequence(F.lit(0).cast("bigint"), F.col("parts") - 1))).drop("parts")
    return salted.join(copies, ["key", "salt"]).drop("salt")


def _labelled(buckets: DataFrame, near: DataFrame) -> DataFrame:
    """Rows (key, node, parts, c, held) of the buckets that hold several components."""
    named = buckets.select("key", "node", "parts").join(near.withColumnRenamed("component", "c"), "node", "left").select("key", "node", "parts", F.coalesce("c", "node").alias("c"))
    split = named.groupBy("key").agg(F.min("c").alias("c0"), F.max("c").alias("c1"), F.count("*").alias("held"), F.max("parts").alias("parts")).where("c0 < c1 and held > 2")
    return _dealt(named, split.select("key", "held", "parts"))


def _across(open_: DataFrame, sets: DataFrame, t: Fraction) -> DataFrame:
    """Pairs of nodes of different components that share a bucket and whose sketches allow a link.

    One side of a bucket is dealt out to tasks of ``SIDE`` nodes, each of which meets the other side.
    """
    sketched = sets.select("node", F.size("tokens").cast("long").alias("size"), *(F.col("sketch")[i].alias(f"w{i}") for i in range(SKETCH_WORDS)))
    rows = open_.withColumn("parts", F.ceil(F.col("held") / SIDE).cast("int")).join(sketched, "node")
    side = lambda x, salt: rows.select("key", salt.alias("salt"), *(F.col(c).alias(f"{c}_{x}") for c in ("node", "c", "size", *(f"w{i}" for i in range(SKETCH_WORDS)))))
    words = lambda x: [F.col(f"w{i}_{x}") for i in range(SKETCH_WORDS)]
    met = side("a", F.pmod(F.xxhash64("node"), F.col("parts")).cast("int")).join(side("b", F.explode(F.sequence(F.lit(0), F.col("parts") - 1))), ["key", "salt"])
    return met.where((F.col("node_a") > F.col("node_b")) & (F.col("c_a") != F.col("c_b")) & _near(F.col("size_a"), F.col("size_b"), words("a"), words("b"), t)).select(F.col("node_a").alias("a"), F.col("node_b").alias("b")).distinct()


def _pairs(rows: DataFrame, *others: str) -> DataFrame:
    """Unordered pairs of the node and each of the other columns, without repeats."""
    made = rows.select(F.explode(F.array(*(F.struct(F.greatest("node", o).alias("a"), F.least("node", o).alias("b")) for o in others))).alias("p")).select("p.*")
    return made.where("a <> b").distinct()


def ngram_jaccard_components(docs: DataFrame, *, id_col: str = "doc_id", text_col: str = "text", n: int = 5, threshold: str = "0.8", scratch: Scratch | None = None) -> DataFrame:
    """One row per row of ``docs``: doc_id, n_shingles, component_id (smallest id reachable by links)."""
    spark, t = docs.sparkSession, Fraction(threshold)
    scratch = scratch or Scratch(spark, "parity")
    before = scratch.count
    texts = docs.select(F.col(id_col).cast("long").alias("doc_id"), F.col(text_col).cast("string").alias("text"))
    blocks, blocks_path = scratch.write(texts.mapInArrow(tk.lean(bl.pack), bl.BLOCK_DDL), "blocks")
    named = scratch.keep(blocks.select("block", "ids", "sizes", "body").mapInArrow(tk.lean(_names(n)), "doc_id bigint, n_shingles bigint, node bigint, block bigint, place int"), "names")
    rows = named.select("doc_id", "n_shingles", "node")
    total = named.agg(F.sum("n_shingles")).first()[0] or 0
    slices = int(max(1, total * 9 // 2 // bl.SLICE_BYTES))

    # one text stands for each node
    stands = named.where("node is not null").groupBy("node").agg(F.min(F.struct("block", "place")).alias("at")).select("node", "at.*")
    places = stands.groupBy("block").agg(F.collect_list("place").alias("places"))
    chosen, chosen_path = scratch.write(blocks.join(places, "block").select("block", "sizes", "body", "places"), "chosen")
    scratch.drop(blocks_path)
    holders = bl.answered(chosen.mapInArrow(tk.lean(_sender(n, t, slices)), bl.ENTRY_DDL), _holders)
    keys = chosen.join(holders, "block", "left").select("sizes", "body", "places", "answers").mapInArrow(tk.lean(_chooser(n, t, slices)), "key bigint, node bigint, parts bigint")
    keys = scratch.keep(keys, "keys")

    ends = keys.groupBy("key").agg(F.min("node").alias("low"), F.max("node").alias("high"), F.max("parts").alias("parts")).where("low < high")
    buckets = scratch.keep(_dealt(keys, ends).distinct(), "buckets")
    stars = scratch.keep(_pairs(buckets, "low", "high"), "stars")

    wanted = stands.join(buckets.select("node").distinct(), "node").groupBy("block").agg(F.collect_list("place").alias("places"))
    sets = chosen.drop("places").join(wanted, "block").select("sizes", "body", "places").mapInArrow(tk.lean(_setter(n)), "node bigint, sketch array<bigint>, tokens array<bigint>")
    sets = scratch.keep(sets, "sets")
    scratch.drop(chosen_path)

    links = scratch.keep(_verified(stars, sets, t), "links")
    joined = lambda links: scratch.keep(connected_components(links.select(F.col("a").alias("u"), F.col("b").alias("v")), scratch), "near")
    near = joined(links)
    for turn in range(PIVOT_ROUNDS + 1):
        open_ = scratch.keep(_labelled(buckets, near), "open")
        if not open_.take(1):
            break
        if turn < PIVOT_ROUNDS:  # one other pivot for each bucket, drawn by hash, so that the buckets of a group have many
            drawn = F.struct(F.xxhash64("node", "key", F.lit(turn)).alias("h"), "node", "c")
            pivots = open_.groupBy("key").agg(F.min(drawn).alias("p"), F.max("parts").alias("parts")).select("key", F.col("p.node").alias("pivot"), F.col("p.c").alias("pc"), "parts")
            pairs = _pairs(_dealt(open_, pivots).where("c <> pc"), "pivot")
        else:
            pairs = _across(open_, sets, t)
        fresh = scratch.keep(pairs.join(stars, ["a", "b"], "left_anti"), "pairs")
        links = links.unionAll(scratch.keep(_verified(fresh, sets, t), "links"))
        stars = stars.unionAll(fresh)
        near = joined(links)
    scratch.sweep(named, near, since=before)
    return component_ids(rows, near)


def component_ids(rows: DataFrame, near: DataFrame) -> DataFrame:
    """Smallest doc_id of each row's component; hot nodes are combined before they are joined."""
    smallest = rows.where("node is not null").groupBy("node").agg(F.min("doc_id").alias("low"))
    named = smallest.join(near, "node", "left").select("node", "low", F.coalesce("component", "node").alias("component"))
    lows = named.groupBy("component").agg(F.min("low").alias("component_id"))
    known = named.join(lows, "component").select("node", "component_id")
    return rows.join(known, "node", "left").select("doc_id", "n_shingles", F.coalesce("component_id", "doc_id").alias("component_id"))
