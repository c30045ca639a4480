"""Box tables derived from the given tables; columns id, xmin, ymin, xmax, ymax.

Coordinates are BIGINT (days, cents, seconds, or cells after rescaling), so distances are
exact and equal on every engine.
"""

from __future__ import annotations

from pyspark.sql import Column, DataFrame, SparkSession
from pyspark.sql import functions as F

from ..plans.positions import add_positions
from .tables import load

#: Published coordinate ranges that real footprints are rescaled to.
X_RANGE = (314272, 318002)
Y_RANGE = (232467, 236056)
BOX = ("xmin", "ymin", "xmax", "ymax")


def _days(c: str) -> Column:
    return F.datediff(F.col(c).cast("date"), F.lit("1995-01-01").cast("date")).cast("long")


def _cents(c: Column) -> Column:
    return F.floor(c * 100 + 0.5).cast("long")


def rescaled(raw: DataFrame) -> DataFrame:
    """Raw integer boxes stretched to the published ranges, to the nearest integer (halves up)."""
    ends = raw.agg(F.min("xmin").alias("x0"), F.max("xmax").alias("x1"), F.min("ymin").alias("y0"), F.max("ymax").alias("y1"))

    def stretch(c: str, axis: str, to: tuple[int, int]) -> Column:
        span = f"greatest({axis}1 - {axis}0, 1)"
        return F.expr(f"{to[0]} + (2 * ({c} - {axis}0) * {to[1] - to[0]} + {span}) div (2 * {span})").alias(c)

    return raw.crossJoin(F.broadcast(ends)).select("id", stretch("xmin", "x", X_RANGE), stretch("ymin", "y", Y_RANGE), stretch("xmax", "x", X_RANGE), stretch("ymax", "y", Y_RANGE))


def order_boxes(spark: SparkSession, sf_dir: str) -> DataFrame:
    """Each order: first to last ship day, lowest to highest price of a line; rescaled."""
    lines = load(spark, sf_dir, "lineitem").select(F.col("l_orderkey").alias("id"), _days("l_shipdate").alias("x"), _cents(F.col("l_extendedprice")).alias("y"))
    return rescaled(lines.groupBy("id").agg(F.min("x").alias("xmin"), F.min("y").alias("ymin"), F.max("x").alias("xmax"), F.max("y").alias("ymax")))


def _modulo(c: str, n: int) -> Column:
    return F.expr(f"pmod({c}, {n})")


LINE_ID = ("l_orderkey", "l_linenumber", "l_partkey", "l_suppkey", "l_extendedprice", "l_shipdate")


def pseudo_boxes(spark: SparkSession, sf_dir: str, replica: int | str = 0, *carry: str, lines: DataFrame | None = None) -> DataFrame:
    """Each order line as an integer box in [200, 240] x [900, 965], by modular arithmetic on its keys.

    ``replica`` is a number, or a column of ``lines`` that numbers copies of a line.

    The id packs the rank-free identity of a line: its hash in 62 bits is taken over the six
    columns that are unique together, so no global numbering is needed.
    """
    lines = load(spark, sf_dir, "lineitem") if lines is None else lines
    q = F.col("l_quantity").cast("long")
    made = lines.select(
        *LINE_ID,
        *carry,
        F.expr(f"pmod(l_orderkey + 11 * {replica}, 41)").alias("a"),
        F.expr(f"pmod(l_partkey * 7 + 11 * {replica}, 41)").alias("b"),
        F.expr(f"pmod(l_suppkey * 13 + l_linenumber * 29 + 11 * {replica}, 66)").alias("c"),
        (F.pmod(q * 17 + F.col("l_orderkey") + F.expr(f"11 * {replica}"), F.lit(66))).alias("d"),
    )
    md5 = F.md5(F.concat_ws("|", *(F.col(c).cast("string") for c in LINE_ID[:4]), _cents(F.col("l_extendedprice")).cast("string"), _days("l_shipdate").cast("string")))
    ident = F.conv(F.substring(md5, 1, 15), 16, 10).cast("long")
    return made.select(
        (ident + F.expr(f"{replica}")).alias("id"), (F.least("a", "b") + 200).alias("xmin"), (F.least("c", "d") + 900).alias("ymin"), (F.greatest("a", "b") + 200).alias("xmax"), (F.greatest("c", "d") + 900).alias("ymax"), *carry
    )


def pseudo_ladder(spark: SparkSession, sf_dir: str, n: int) -> DataFrame:
    """Pseudo boxes with ``place``: the lines in the order of their ids, then their replicas 1, 2, ... until there are ``n`` rows; sets of fewer rows are those with lower places."""
    lines = load(spark, sf_dir, "lineitem")
    copies = -(-n // max(1, lines.count()))
    many = lines.withColumn("replica", F.explode(F.sequence(F.lit(0), F.lit(max(1, copies) - 1))))
    made = pseudo_boxes(spark, sf_dir, "replica", "replica", lines=many)
    return add_positions(made, ["replica", "id", *BOX], "place").where(F.col("place") < n).select("id", *BOX, "place")


def line_boxes(spark: SparkSession, sf_dir: str) -> DataFrame:
    """Each line with its order: order day and ship day by price after discount and after tax (whole cents)."""
    lines, orders = load(spark, sf_dir, "lineitem"), load(spark, sf_dir, "orders")
    both = lines.join(orders, lines.l_orderkey == orders.o_orderkey)
    low, high = _cents(F.col("l_extendedprice") * (1 - F.col("l_discount"))), _cents(F.col("l_extendedprice") * (1 + F.col("l_tax")))
    return both.select(
        "l_orderkey", "l_linenumber", F.least(_days("o_orderdate"), _days("l_shipdate")).alias("xmin"), F.least(low, high).alias("ymin"), F.greatest(_days("o_orderdate"), _days("l_shipdate")).alias("xmax"), F.greatest(low, high).alias("ymax")
    )


def event_points(spark: SparkSession, sf_dir: str) -> DataFrame:
    # not by way of an instant, so the session's time zone does not matter
    seconds = F.expr("timestampdiff(second, timestamp_ntz'2024-01-01 00:00:00', cast(ts as timestamp_ntz))")
    return load(spark, sf_dir, "events").select("event_id", "user_id", "ts", "event_type", "props", seconds.alias("x"), _cents(F.col("value")).alias("y"))


def session_boxes(spark: SparkSession, sf_dir: str, gap_hours: int = 6) -> DataFrame:
    """Each user's sessions (a gap of some hours ends one): seconds by value."""
    points = event_points(spark, sf_dir)
    made = points.groupBy("user_id", F.session_window("ts", f"{gap_hours} hours").alias("w")).agg(F.min("x").alias("xmin"), F.min("y").alias("ymin"), F.max("x").alias("xmax"), F.max("y").alias("ymax"), F.count("*").alias("n"))
    return made.select("user_id", *BOX, "n")


def vector_boxes(spark: SparkSession, sf_dir: str) -> DataFrame:
    """Each embedding: centre in its first two dimensions, half sizes from the next two; rescaled."""
    at = lambda i: F.col("embedding")[i].cast("double")
    milli = lambda c: F.floor(c * 1_000_000 + 0.5).cast("long")
    half_x, half_y = F.abs(at(2)) * 0.15, F.abs(at(3)) * 0.15
    raw = load(spark, sf_dir, "embeddings").select(F.col("vec_id").alias("id"), milli(at(0) - half_x).alias("xmin"), milli(at(1) - half_y).alias("ymin"), milli(at(0) + half_x).alias("xmax"), milli(at(1) + half_y).alias("ymax"))
    return rescaled(raw)


def talk_boxes(spark: SparkSession, sf_dir: str) -> DataFrame:
    """Each conversation: its turns by the lengths of their texts."""
    talk = load(spark, sf_dir, "conversations")
    return talk.groupBy(F.col("conv_id").alias("id")).agg(F.min("turn").alias("xmin"), F.min(F.length("text")).cast("long").alias("ymin"), F.max("turn").alias("xmax"), F.max(F.length("text")).cast("long").alias("ymax"))


def from_corners(df: DataFrame, corners: str, *, id_col: str = "id") -> DataFrame:
    """Footprints (arrays of corner structs x, y) to boxes."""
    return df.select(
        F.col(id_col).alias("id"),
        *(F.expr(f"{f}(transform({corners}, p -> p.{a}))").alias(f"{a}{f[-3:]}") for f, a in (("array_min", "x"), ("array_min", "y"), ("array_max", "x"), ("array_max", "y"))),
    )


def from_points(df: DataFrame, by: str, x: str, y: str) -> DataFrame:
    """Groups of points to boxes: one partial and one final aggregate."""
    return df.groupBy(F.col(by).alias("id")).agg(F.min(x).alias("xmin"), F.min(y).alias("ymin"), F.max(x).alias("xmax"), F.max(y).alias("ymax"))


def with_corners(df: DataFrame) -> DataFrame:
    """Boxes to footprints: an array of the four corners."""
    corner = lambda x, y: F.struct(F.col(x).alias("x"), F.col(y).alias("y"))
    return df.select("id", F.array(corner("xmin", "ymin"), corner("xmax", "ymin"), corner("xmax", "ymax"), corner("xmin", "ymax")).alias("corners"))


def split_valid(df: DataFrame, *, normalize: bool = False) -> tuple[DataFrame, DataFrame]:
    """Boxes that can be indexed, and the rejects: null coordinates, or inverted ones unless they are to be swapped."""
    nulls = F.col("xmin").isNull() | F.col("ymin").isNull() | F.col("xmax").isNull() | F.col("ymax").isNull()
    inverted = (F.col("xmin") > F.col("xmax")) | (F.col("ymin") > F.col("ymax"))
    if normalize:
        ok = df.where(~nulls)
        swapped = {f"{a}{e}": (F.least if e == "min" else F.greatest)(f"{a}min", f"{a}max") for a in "xy" for e in ("min", "max")}
        return ok.withColumns(swapped), df.where(nulls)
    return df.where(~nulls & ~inverted), df.where(nulls | inverted)
