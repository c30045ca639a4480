"""Mixing sources to target weights by entropy balancing.

Among all rates r(d) >= 0 the mix takes those of least relative entropy to "each document
once", weighted by size, that give every constraint its tokens.  The convex dual has one
multiplier for each category and r(d) = exp(sum of the multipliers of d's categories).
Newton's method solves it.  Categories stay rows of a table, however many there are:

* With one margin (sources) the dual falls apart into one function a category, so every row takes
  its own Newton steps, in one expression.
* With more margins, up to ``DENSE`` categories together, each step is one aggregate over the
  cells (multipliers stand in it as literals) and a dense system on the driver; beyond that the margins
  take Newton steps in turn, each of them a join with its own table.

Rates become copies by systematic rounding: all documents of a source get floor(r) copies, and a share
r - floor(r) of them one more, chosen evenly along the order of size (largest first, then id), so that the words
taken stay within about one large document of the target.  Places in that order are positions of one
range exchange: no source is sorted in one task.

Nulls: a null text has size 0 and is taken 0 times; a null source is a source of its own,
last in order; a null id is a document.  Ties in size are ordered by id; repeated
rows are documents of their own.  Very long texts are counted whole.  Other columns are ignored.  Empty table: no rows.
"""

from __future__ import annotations

from collections.abc import Sequence

import numpy as np
from pyspark.sql import Column, DataFrame
from pyspark.sql import functions as F

from ..plans.positions import add_positions
from .scratch import Scratch

WORD = r"[^\x20\x09-\x0D]+"
#: Categories of several margins that step together: their multipliers are literals of one expression, their second derivatives a dense matrix on the driver.
DENSE = 200
#: Sources, and bytes of their names, that are broadcast; more are joined with a shuffle.
MOST_BROADCAST = 100_000
MOST_BROADCAST_BYTES = 16_000_000
#: Where systematic rounding starts; no simple fraction, so that no place falls on a whole number.
START = 0.381966011250105


def reshared_targets(sizes: Sequence[int], weights: Sequence[float], share: float, cap: float) -> list[float]:
    """Targets by weight; those over ``cap`` times their size stop there and the excess is reshared.  For a few sources, on the driver."""
    left, fixed = share * sum(sizes), {}
    while True:
        open_ = [i for i in range(len(sizes)) if i not in fixed]
        whole = sum(weights[i] for i in open_)
        now = {i: left * weights[i] / whole for i in open_} if whole else {}
        over = [i for i in open_ if now[i] > cap * sizes[i]]
        if not over:
            return [fixed[i] if i in fixed else now[i] for i in range(len(sizes))]
        for i in over:
            fixed[i] = cap * float(sizes[i])
            left -= fixed[i]
        left = max(left, 0.0)


def with_targets(sources: DataFrame, share: float, cap: float) -> DataFrame:
    """``sources(mass, weight)`` with ``target``, as ``reshared_targets`` has it; one aggregate a round, any number of rows."""
    over = lambda level: F.lit(level) * F.col("weight") > F.lit(float(cap)) * F.col("mass")
    whole = sources.agg(F.sum("mass").alias("mass"), F.sum("weight").alias("weight")).first()
    if not whole["weight"]:
        return sources.withColumn("target", F.lit(0.0))
    budget, level, stopped = share * whole["mass"], share * whole["mass"] / whole["weight"], 0
    while True:
        got = sources.agg(F.count_if(over(level)).alias("n"), F.sum(F.when(over(level), F.col("mass"))).alias("mass"), F.sum(F.when(~over(level), F.col("weight"))).alias("weight")).first()
        if got["n"] == stopped or not got["weight"]:
            return sources.withColumn("target", F.when(over(level), F.lit(float(cap)) * F.col("mass")).otherwise(F.lit(level) * F.col("weight")))
        stopped, level = got["n"], max(0.0, budget - cap * got["mass"]) / got["weight"]


def row_multiplier(mass: str, goal: str, rounds: int = 100) -> Column:
    """The multiplier of a category that no other margin touches: damped Newton steps from 0."""
    return F.expr(f"aggregate(sequence(1, {rounds}), 0D, (x, i) -> x + greatest(-4D, least(4D, {goal} / ({mass} * exp(x)) - 1)))")


def balance(cells: DataFrame, margins: Sequence[str], targets: dict[str, DataFrame], *, mass: str = "mass", rounds: int = 200, tolerance: float = 1e-9, scratch: Scratch | None = None, dense: int = DENSE) -> DataFrame:
    """``cells`` (one row a combination of categories, with its tokens in ``mass``) with ``rate``.

    ``targets[margin]`` has rows (category, target); a category without one, or with a target of 0, gets rate 0.
    """
    scratch = scratch or Scratch(cells.sparkSession, "balance")
    wanted = cells
    for m in margins:
        goal = targets[m].where("target > 0").select(F.col("category").alias(f"_c_{m}"), F.col("target").cast("double").alias(f"_t_{m}"))
        wanted = wanted.join(goal, F.col(m).eqNullSafe(F.col(f"_c_{m}")), "left").drop(f"_c_{m}")
    asked = " and ".join(f"_t_{m} is not null" for m in margins)
    drop = [f"_t_{m}" for m in margins]
    if len(margins) == 1:
        return wanted.withColumn("rate", F.when(F.expr(f"{asked} and {mass} > 0"), F.exp(row_multiplier(mass, drop[0]))).otherwise(0.0)).drop(*drop)
    kept = scratch.keep(wanted, "wanted")
    live = kept.where(f"{asked} and {mass} > 0")
    named = {m: live.select(m, f"_t_{m}").distinct() for m in margins}
    if sum(t.limit(dense + 1).count() for t in named.values()) <= dense:
        rate = _dense(live, margins, named, mass, rounds, tolerance)
        return kept.withColumn("rate", F.when(F.expr(f"{asked} and {mass} > 0"), F.exp(rate)).otherwise(0.0)).drop(*drop)
    return _in_turn(kept, live, margins, mass, rounds, tolerance, scratch, asked).drop(*drop)


def _dense(live: DataFrame, margins: Sequence[str], named: dict[str, DataFrame], mass: str, rounds: int, tolerance: float) -> Column:
    """Damped Newton on all multipliers at once: their sum for a row, as an expression."""
    found = [(m, r[0], r[1]) for m in margins for r in named[m].collect()]  # at most DENSE rows
    at = {m: [i for i, f in enumerate(found) if f[0] == m] for m in margins}
    goal = np.array([f[2] for f in found])

    def of(m: str, values: Sequence) -> Column:
        """The value of the row's category, from a literal map."""
        return F.coalesce(*(F.when(F.col(m).eqNullSafe(F.lit(found[i][1])), F.lit(values[i])) for i in at[m]))

    def total(x: np.ndarray) -> Column:
        out = F.lit(0.0)
        for m in margins:
            out = out + of(m, [float(v) for v in x])
        return out

    places = F.array(*(of(m, list(range(len(found)))) for m in margins))

    def sums(x: np.ndarray):
        rows = live.select((F.col(mass) * F.exp(total(x))).alias("w"), places.alias("at")).select("w", "at", F.explode("at").alias("i")).select("w", "i", F.explode("at").alias("j"))
        hessian = np.zeros((len(found), len(found)))
        for r in rows.groupBy("i", "j").agg(F.sum("w").alias("w")).collect():  # at most DENSE squared
            hessian[r["i"], r["j"]] = r["w"]
        return hessian

    def worth(hessian: np.ndarray, x: np.ndarray) -> float:
        return hessian.diagonal().sum() / len(margins) - float(goal @ x)

    x = np.zeros(len(found))
    now = sums(x)
    for _ in range(rounds):
        slope = now.diagonal() - goal
        if not len(x) or np.all(np.abs(slope) <= tolerance * np.maximum(goal, 1)):
            break
        step, size = np.clip(-np.linalg.lstsq(now + 1e-12 * np.diag(np.maximum(now.diagonal(), 1)), slope, rcond=None)[0], -4, 4), 1.0
        for _ in range(30):  # halve until the dual falls
            after = sums(x + size * step)
            if worth(after, x + size * step) <= worth(now, x) + 1e-9 * abs(worth(now, x)):
                break
            size /= 2
        x, now = x + size * step, after
    return total(x) if len(x) else F.lit(0.0)


def _in_turn(kept: DataFrame, live: DataFrame, margins: Sequence[str], mass: str, rounds: int, tolerance: float, scratch: Scratch, asked: str) -> DataFrame:
    """The margins step in turn: with the others held, a category's best multiplier is its target over its tilted tokens."""
    tables = {m: None for m in margins}

    def tilted(rows: DataFrame) -> DataFrame:
        for m in margins:
            x = tables[m]
            rows = rows.withColumn(f"_x_{m}", F.lit(0.0)) if x is None else rows.join(x, F.col(m).eqNullSafe(F.col(f"_k_{m}")), "left").drop(f"_k_{m}")
        return rows.withColumn("_x", sum((F.coalesce(f"_x_{m}", F.lit(0.0)) for m in margins), F.lit(0.0)))

    paths: dict[str, str] = {}
    for _ in range(rounds):
        far = 0.0
        for m in margins:
            now = tilted(live).groupBy(F.col(m).alias(f"_k_{m}"), f"_t_{m}", f"_x_{m}").agg(F.sum(F.col(mass) * F.exp("_x")).alias("w"))
            moved = now.withColumns({"_off": F.abs(F.col("w") / F.col(f"_t_{m}") - 1), f"_x_{m}": F.coalesce(f"_x_{m}", F.lit(0.0)) + row_multiplier("w", f"_t_{m}")})
            table, path = scratch.write(moved.select(f"_k_{m}", f"_x_{m}", "_off"), f"multipliers-{m}")
            far = max(far, table.agg(F.max("_off")).first()[0] or 0.0)
            if m in paths:
                scratch.drop(paths[m])
            tables[m], paths[m] = table.drop("_off"), path
        if far <= tolerance:
            break
    rate = F.when(F.expr(f"{asked} and {mass} > 0"), F.exp("_x")).otherwise(0.0)
    return tilted(kept).withColumn("rate", rate).drop("_x", *(f"_x_{m}" for m in margins))


def measured(docs: DataFrame, *, id_col: str, text_col: str, source_col: str) -> DataFrame:
    return docs.select(
        F.col(id_col).cast("long").alias("doc_id"), F.col(source_col).cast("string").alias("source"), F.coalesce(F.regexp_count(F.col(text_col).cast("string"), F.lit(WORD)), F.lit(0)).cast("long").alias("size")
    )


def in_order(rows: DataFrame, scratch: Scratch) -> DataFrame:
    """``rows(doc_id, source, size)`` with ``pos``: by source (null last), size from the largest, id."""
    keyed = rows.withColumns({"unnamed": F.col("source").isNull(), "less": -F.col("size"), "turn": F.monotonically_increasing_id()})  # equal rows are dealt out by turn
    return add_positions(keyed, ["unnamed", "source", "less", "doc_id", "turn"], scratch=scratch).drop("less", "turn")


def copies_of(placed: DataFrame, cap: int) -> DataFrame:
    """``placed(pos, first, size, rate)`` with ``copies``; ``first`` is the place of the source's first document."""
    at = F.col("pos") - F.col("first") + 1  # from 1 on, in its source
    share = F.col("rate") - F.floor("rate")
    extra = F.floor(at * share + F.lit(START)) - F.floor((at - 1) * share + F.lit(START))
    return placed.withColumn("copies", F.when(F.col("size") > 0, F.least(F.floor("rate") + extra, F.lit(cap))).otherwise(0).cast("long"))


def mix_sources(docs: DataFrame, *, id_col: str = "doc_id", text_col: str = "text", source_col: str = "source", weights: Sequence[float] = (5, 2, 1), share: float = 1.5, cap: int = 2, scratch: Scratch | None = None) -> DataFrame:
    """Per document: doc_id, source, size, source_size, target, rate, copies, taken.

    Sources in code point order, null last, take ``weights`` in turn; together they share ``share`` times all sizes.
    Targets are rounded to a millionth of a word.
    """
    scratch = scratch or Scratch(docs.sparkSession, "mix")
    before = scratch.count
    sizes, path = scratch.write(measured(docs, id_col=id_col, text_col=text_col, source_col=source_col), "sizes")
    ordered = scratch.keep(in_order(sizes, scratch), "ordered")
    scratch.drop(path)
    found = scratch.keep(ordered.groupBy("unnamed", "source").agg(F.sum("size").alias("mass"), F.min("pos").alias("first")), "sources")
    ranked = add_positions(found, ["first"], "turn", scratch=scratch)
    sources = scratch.keep(ranked.withColumn("weight", F.element_at(F.array(*(F.lit(float(w)) for w in weights)), (F.col("turn") % len(weights) + 1).cast("int"))), "weighted")
    aimed = with_targets(sources, share, cap)
    goals = aimed.select(F.col("source").alias("category"), "target")
    aimed = balance(aimed.withColumn("mass", F.col("mass").cast("double")), ["source"], {"source": goals}, scratch=scratch)
    key = F.coalesce(F.concat(F.lit("s"), "source"), F.lit("n"))
    plan = scratch.keep(aimed.select(key.alias("key"), "first", F.col("mass").cast("long").alias("source_size"), F.round("target", 6).alias("target"), F.least("rate", F.lit(float(cap))).alias("rate")), "plan")
    held = plan.agg(F.count("*").alias("n"), F.coalesce(F.sum(F.octet_length("key")), F.lit(0)).alias("bytes")).first()
    scratch.sweep(ordered, plan, since=before)
    small = held["n"] <= MOST_BROADCAST and held["bytes"] <= MOST_BROADCAST_BYTES
    placed = ordered.withColumn("key", key).join(F.broadcast(plan) if small else plan, "key")
    return copies_of(placed, cap).select("doc_id", "source", "size", "source_size", "target", "rate", "copies", (F.col("copies") * F.col("size")).alias("taken"))
