"""Key shortening: strip what all keys share, divide by primes while keys stay apart, again.

Keys are base-10 text of one width.  Dividing rounds up, which keeps the order; a division
is taken only if no two different keys meet and all results have one length.  Whether keys
meet is seen between neighbours of the sorted shards, so no distinct is shuffled.
"""

from __future__ import annotations

from collections.abc import Iterator
from dataclasses import dataclass

from pyspark.sql import DataFrame, Window
from pyspark.sql import functions as F

#: Digits that fit BIGINT arithmetic with room for the carry; longer keys are divided as decimals (curve keys have at most 31 digits).
MOST_DIGITS = 18


def _number(key: str, digits: int) -> str:
    return f"cast({key} as {'bigint' if digits <= MOST_DIGITS else 'decimal(38, 0)'})"


def _divided(n: str, divisor: int, digits: int) -> str:
    """SQL of a number divided and rounded up; six decimals tell every remainder of a divisor below 10^6."""
    return f"({n} + {divisor - 1}) div {divisor}" if digits <= MOST_DIGITS else f"cast(floor(({n} + {divisor - 1}) / {divisor}) as decimal(38, 0))"


def primes() -> Iterator[int]:
    found: list[int] = []
    n = 2
    while True:
        if all(n % p for p in found):
            found.append(n)
            yield n
        n += 1


@dataclass(frozen=True)
class Recipe:
    """Steps ("strip", text) and ("divide", prime) in order, the length of the input keys, and of the keys after each step."""

    width: int
    steps: tuple[tuple[str, str | int], ...] = ()
    lengths: tuple[int, ...] = ()

    def apply_query(self, key: str) -> str:
        """A key that need not be stored: beyond the stored prefix it goes to the end of the table."""
        for (action, detail), length in zip(self.steps, self.lengths, strict=True):
            if action == "strip":
                head, tail = key[: len(detail)], key[len(detail) :]
                key = tail if head == detail else ("0" if head < detail else "9") * len(tail)
            else:
                key = str(-(-int(key) // detail)).zfill(length)
        return key

    def expression(self, key: str) -> str:
        """SQL of the short key of a stored key, of built-in functions."""
        for (action, detail), digits in zip(self.steps, (self.width, *self.lengths), strict=False):
            key = f"substring({key}, {len(detail) + 1})" if action == "strip" else f"cast({_divided(_number(key, digits), detail, digits)} as string)"
        return key

    def rows(self) -> list[tuple[int, str, str, int]]:
        """(step, action, detail, length of the keys after it), the first for the input."""
        return [(0, "input", "", self.width), *((i, a, str(d), n) for i, ((a, d), n) in enumerate(zip(self.steps, self.lengths, strict=True), 1))]


def common_prefix(low: str, high: str) -> str:
    """Of a sorted set of one width: what its ends share, all share."""
    n = 0
    while n < min(len(low), len(high)) - 1 and low[n] == high[n]:
        n += 1
    return low[:n]


def strip_prefix(keys: DataFrame, key: str = "key10") -> tuple[str, DataFrame]:
    r = keys.agg(F.min(key).alias("a"), F.max(key).alias("b")).first()
    prefix = common_prefix(r["a"], r["b"]) if r["a"] is not None else ""
    return prefix, keys.withColumn(key, F.substring(key, len(prefix) + 1, 64))


def _meets(keys: DataFrame, divisor: int, digits: int) -> bool:
    """Whether two different keys of ``keys(shard, n)`` become equal when divided and rounded up."""
    w = Window.partitionBy("shard").orderBy("n")
    short = lambda c: F.expr(_divided(c, divisor, digits))
    looked = keys.withColumn("before", F.lag("n").over(w)).groupBy("shard").agg(F.count_if((F.col("before") < F.col("n")) & (short("before") == short("n"))).alias("met"), F.min("n").alias("a"), F.max("n").alias("b"))
    ends = sorted(looked.collect(), key=lambda r: r["a"])  # one row a shard
    if any(r["met"] for r in ends):
        return True
    return any(x["b"] < y["a"] and -(-int(x["b"]) // divisor) == -(-int(y["a"]) // divisor) for x, y in zip(ends, ends[1:], strict=False))


def fit(keys: DataFrame, *, key: str = "key10", max_primes: int | None = None, max_rounds: int = 20) -> Recipe:
    """The recipe for ``keys(shard, key10)``: sorted shards of keys of one width."""
    ends = keys.agg(F.min(key).alias("a"), F.max(key).alias("b")).first()
    if ends["a"] is None:
        return Recipe(0)
    low, high = ends["a"], ends["b"]
    width, steps, lengths = len(low), [], []
    now = None
    for _ in range(max_rounds):
        before = len(low)
        prefix = common_prefix(low, high)
        if prefix:
            steps.append(("strip", prefix))
            low, high = low[len(prefix) :], high[len(prefix) :]
            lengths.append(len(low))
        shown = Recipe(width, tuple(steps), tuple(lengths)).expression(key)
        now = keys.select("shard", F.expr(_number(shown, len(low))).alias("n")).cache()
        for taken, p in enumerate(primes()):
            if max_primes is not None and taken >= max_primes:
                break
            a, b = -(-int(low) // p), -(-int(high) // p)
            if len(str(a)) != len(str(b)) or low[0] == "0" or _meets(now, p, len(low)):
                break
            steps.append(("divide", p))
            fresh = now.withColumn("n", F.expr(_number(_divided("n", p, len(low)), len(str(a))))).cache()
            low, high = str(a), str(b)
            lengths.append(len(low))
            now.unpersist()
            now = fresh
        now.unpersist()
        if len(low) == before:
            break
    return Recipe(width, tuple(steps), tuple(lengths))


def apply(keys: DataFrame, recipe: Recipe, key: str = "key10", to: str = "short_key") -> DataFrame:
    return keys.withColumn(to, F.expr(recipe.expression(key)))
