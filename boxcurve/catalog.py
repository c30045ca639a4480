"""Every operator of the engine as a query of (spark, sf_dir), for the driver and as examples."""

from __future__ import annotations

from collections.abc import Callable
from functools import reduce

from pyspark.sql import DataFrame, SparkSession, Window
from pyspark.sql import functions as F

from . import workloads as wl
from .functions import codec, sqlfuncs
from .functions import measures as ms
from .functions.curves import cell_prefix, key_long, key_udf, primelog_native, zorder_native
from .operators import cost, displace, exact, index, probe, shorten, windowq
from .operators.grid import BOX, GridSpec, order_for, quantize
from .plans.scratch import Scratch
from .sources import boxes as bx
from .sources import tables
from .streaming import boxes as sb

Query = Callable[[SparkSession, str], DataFrame]
QUERIES: dict[str, Query] = {}

#: Fixed values of the examples: a region of the real-like set, one of the pseudo set.
REGION = (315000, 233000, 316500, 234500)
PSEUDO_REGION = (210, 910, 225, 940)


def query(f: Query) -> Query:
    QUERIES[f.__name__] = f
    return f


def _orders(spark: SparkSession, sf_dir: str) -> DataFrame:
    return wl.box_set(spark, sf_dir, "order")


def _pseudo(spark: SparkSession, sf_dir: str) -> DataFrame:
    return wl.box_set(spark, sf_dir, "pseudo")


# --- workloads
for _name in (
    "accuracy_grid_m1 accuracy_grid_m2 accuracy_grid_m2_vector primelog_accuracy mismatch_report distance_error codec_grid key_bytes key_bytes_ladder storage_grid displacement_grid displacement_grid_wide published_rectangle "
    "shorten_recipe shorten_roundtrip probe_short_keys adaptive_probe adaptive_displacement probe_regions probe_regions_ladder probe_regions_text short_keys_ladder key_generation"
).split():
    QUERIES[_name] = getattr(wl, _name)

for _curve in ("hilbert", "zorder", "primelog"):
    QUERIES[f"build_{_curve}"] = lambda spark, sf_dir, c=_curve: wl.built(spark, sf_dir, c)

for _curve in ("hilbert", "zorder"):
    QUERIES[f"probe_batch_{_curve}"] = lambda spark, sf_dir, c=_curve: wl.results(spark, sf_dir, c).select("qid", "id", "dist2", F.round("dist", 6).alias("dist"), "rnk")


@query
def probe_single(spark, sf_dir):
    """One probe through the fences: at most a few shards are read."""
    asked = wl.one_query(spark, sf_dir).first()
    box = tuple(asked[c] for c in probe.Q_BOX)
    return probe.topk(wl.box_index(spark, sf_dir, "order", "hilbert"), box, 10).select("id", "dist2", F.round("dist", 6).alias("dist"), "rnk")


@query
def displaced_batch(spark, sf_dir):
    found = displace.topk_batch(wl.box_index(spark, sf_dir, "order", "hilbert"), wl.q600(spark, sf_dir), 10, 10)
    return found.select("qid", "id", "dist2", "rnk")


@query
def exact_topk(spark, sf_dir):
    return wl.truth(spark, sf_dir).where(F.col("rnk") <= max(wl.KS)).join(wl.q600(spark, sf_dir).select("qid"), "qid").select("qid", "id", "dist2", "rnk")


@query
def tree_topk(spark, sf_dir):
    asked = wl.q600(spark, sf_dir)
    return exact.tree_topk(_orders(spark, sf_dir).repartition(4, "id"), asked, 10).select("qid", "id", "dist2", "rnk")


@query
def compare_p_values(spark, sf_dir):
    """Mean k-th distance by displacement for k = 10 and 20 rows."""
    hilbert, asked = wl.box_index(spark, sf_dir, "order", "hilbert"), wl.q600(spark, sf_dir)
    parts = [displace.topk_batch(hilbert, asked, 10, p).groupBy("qid").agg(F.max("dist2").alias("worst")).select(F.lit(p).alias("p"), "worst") for p in wl.SHIFTS]
    return reduce(DataFrame.unionByName, parts).groupBy("p").agg(F.sum("worst").alias("sum_worst"))


# --- keys, grids, codecs
@query
def grid_quantize(spark, sf_dir):
    return quantize(_orders(spark, sf_dir), GridSpec.identity(19)).select("id", "gx1", "gy1", "gx2", "gy2")


@query
def hilbert_keys(spark, sf_dir):
    rows = wl.box_index(spark, sf_dir, "order", "hilbert").rows
    return rows.select("id", codec.encode(19, "base10").alias("key10"))


@query
def zorder_keys(spark, sf_dir):
    rows = wl.box_index(spark, sf_dir, "order", "zorder").rows
    return rows.select("id", codec.encode(19, "base10").alias("key10"), codec.encode(19, "base2").alias("key2"), codec.encode(19, "base16").alias("key16"))


@query
def zorder_native_keys(spark, sf_dir):
    """The Z-order key of the pseudo set by built-in bit arithmetic."""
    return quantize(_pseudo(spark, sf_dir), GridSpec.identity(10)).select("id", zorder_native(10).alias("key"))


@query
def quadtree_cells(spark, sf_dir):
    """Rows in each region-quadtree cell of three levels."""
    return wl.box_index(spark, sf_dir, "pseudo", "zorder").rows.groupBy(cell_prefix(3, 10).alias("cell")).agg(F.count("*").alias("n"))


@query
def primelog_keys(spark, sf_dir):
    return _orders(spark, sf_dir).select("id", F.round(primelog_native(), 6).alias("key"))


@query
def udf_scalars(spark, sf_dir):
    """SQL: keys, codecs and decoding as registered functions."""
    sqlfuncs.register(spark)
    _pseudo(spark, sf_dir).createOrReplaceTempView("pseudo_boxes_v")
    return spark.sql(
        """select id, h as hilbert, zorder4(xmin, ymin, xmax, ymax) as zorder, round(primelog4(xmin, ymin, xmax, ymax), 6) as primelog, key10(h) as key10, key2(h) as key2,
                  d[0] as gx1, d[1] as gy1, d[2] as gx2, d[3] as gy2
           from (select *, hilbert4_decode(h) as d from (select *, hilbert4(xmin, ymin, xmax, ymax) as h from pseudo_boxes_v))"""
    )


@query
def udaf_bounding_box(spark, sf_dir):
    sqlfuncs.register(spark)
    points = bx.event_points(spark, sf_dir)
    return points.groupBy("user_id").agg(F.collect_list("x").alias("xs"), F.collect_list("y").alias("ys")).select("user_id", sqlfuncs.bounding_box_of("xs", "ys").alias("b")).select("user_id", "b.*")


@query
def udaf_overlap_share(spark, sf_dir):
    real = wl.truth(spark, sf_dir).where("rnk <= 10").join(wl.q600(spark, sf_dir).select("qid"), "qid").select("qid", "id")
    found = wl.results(spark, sf_dir).select("qid", "id", F.lit(1).alias("found"))
    both = real.withColumn("real", F.lit(1)).join(found, ["qid", "id"], "left").select("qid", F.coalesce("found", F.lit(0)).alias("found"), "real")
    return both.groupBy("qid").agg(F.round(sqlfuncs.overlap_share("found", "real"), 6).alias("share"))


@query
def udtf_displaced(spark, sf_dir):
    sqlfuncs.register(spark)
    wl.q600(spark, sf_dir).createOrReplaceTempView("q600_v")
    return spark.sql(
        "select qid, d.probe_id, round(d.xmin, 3) as xmin, round(d.ymin, 3) as ymin, round(d.xmax, 3) as xmax, round(d.ymax, 3) as ymax "
        "from q600_v, lateral displaced_boxes(cast(q_xmin as double), cast(q_ymin as double), cast(q_xmax as double), cast(q_ymax as double), 10.0D) d"
    )


@query
def udtf_key_digits(spark, sf_dir):
    sqlfuncs.register(spark)
    hilbert_keys(spark, sf_dir).createOrReplaceTempView("keys_v")
    return spark.sql("select d.place, d.digit, count(*) as n from keys_v, lateral key_digits(key10) d group by d.place, d.digit")


# --- sources and sinks
@query
def load_tables(spark, sf_dir):
    """Rows of every table."""
    parts = [tables.load(spark, sf_dir, t).agg(F.count("*").alias("n")).select(F.lit(t).alias("name"), "n") for t in tables.SCHEMAS]
    return reduce(DataFrame.unionByName, parts)


def _exported(spark, sf_dir, kind: str) -> str:
    scratch = Scratch(spark, "export")
    path = f"{scratch.root}/{kind}"
    rows = _orders(spark, sf_dir).select("id", *(F.col(c).cast("double") for c in BOX))
    bad = spark.createDataFrame([(None, 1.0, 1.0, 2.0, 2.0), (-1, None, 1.0, 2.0, 2.0)], "id bigint, xmin double, ymin double, xmax double, ymax double")
    out = rows.unionByName(bad)
    (out.write.option("header", True).csv(path) if kind == "csv" else out.write.json(path))
    return path


@query
def boxes_from_csv(spark, sf_dir):
    good, bad = tables.from_csv(spark, _exported(spark, sf_dir, "csv"))
    return good.agg(F.count("*").alias("n"), F.sum("xmin").alias("sum_xmin")).crossJoin(bad.agg(F.count("*").alias("rejects")))


@query
def boxes_from_json(spark, sf_dir):
    good, bad = tables.from_json(spark, _exported(spark, sf_dir, "json"))
    return good.agg(F.count("*").alias("n"), F.sum("xmin").alias("sum_xmin")).crossJoin(bad.agg(F.count("*").alias("rejects")))


@query
def noop_sink(spark, sf_dir):
    """Runs a batch of probes into the timing sink and says how many rows there were."""
    found = wl.results(spark, sf_dir)
    tables.to_nowhere(found)
    return found.agg(F.count("*").alias("n"))


@query
def index_write_read(spark, sf_dir):
    """An index read back from its description: the stored order."""
    one = wl.box_index(spark, sf_dir, "order", "hilbert")
    again = index.read(spark, one.path)
    return again.rows.select("id", "pos")


@query
def index_append_compact(spark, sf_dir):
    """Half of the set, the other half appended, then compacted: the same order as built at once."""
    boxes = _orders(spark, sf_dir)
    base = index.build(boxes.where("id % 2 = 0"), GridSpec.identity(19), "hilbert", shards=2)
    index.append(base, boxes.where("id % 2 = 1"), shards=2)
    return index.compact(base, shards=3).rows.select("id", "pos")


@query
def index_verify(spark, sf_dir):
    one = wl.box_index(spark, sf_dir, "order", "hilbert")
    return spark.createDataFrame([(len(index.verify(one)), one.n)], "faults bigint, n bigint")


@query
def datasource_boxindex(spark, sf_dir):
    """Rows of the pseudo index with keys in the middle half of the key range, through the fence-pruned reader."""
    from .sources.datasource import BoxIndexSource

    spark.dataSource.register(BoxIndexSource)
    one = wl.box_index(spark, sf_dir, "pseudo", "hilbert")
    low, high = 1 << 38, 3 << 38
    return spark.read.format("boxindex").option("path", one.path).option("lo", low).option("hi", high).load().select("id", key_long().alias("key"))


# --- projections and filters
@query
def project_point(spark, sf_dir):
    return _orders(spark, sf_dir).select("id", F.array(*BOX).alias("p")).select("id", F.col("p")[0].alias("p0"), F.col("p")[1].alias("p1"), F.col("p")[2].alias("p2"), F.col("p")[3].alias("p3"))


def _raw_lines(spark, sf_dir) -> DataFrame:
    """Order day to ship day without ordering them: about half are inverted."""
    lines, orders = tables.load(spark, sf_dir, "lineitem"), tables.load(spark, sf_dir, "orders")
    both = lines.join(orders, lines.l_orderkey == orders.o_orderkey)
    return both.select("l_orderkey", "l_linenumber", bx._days("o_orderdate").alias("xmin"), F.lit(0).cast("long").alias("ymin"), bx._days("l_shipdate").alias("xmax"), F.lit(1).cast("long").alias("ymax"))


@query
def filter_valid(spark, sf_dir):
    return bx.split_valid(_raw_lines(spark, sf_dir))[0].select("l_orderkey", "l_linenumber", "xmin", "xmax")


@query
def rejects(spark, sf_dir):
    return bx.split_valid(_raw_lines(spark, sf_dir))[1].select("l_orderkey", "l_linenumber", "xmin", "xmax")


@query
def line_box_summary(spark, sf_dir):
    return bx.line_boxes(spark, sf_dir).groupBy("l_linenumber").agg(F.count("*").alias("n"), F.sum("xmin").alias("sx0"), F.sum("xmax").alias("sx1"))


@query
def filter_extent(spark, sf_dir):
    return _orders(spark, sf_dir).where("xmax - xmin between 500 and 2500 and ymax - ymin >= 1000 and (xmax - xmin) * (ymax - ymin) < 5000000").select("id", ((F.col("xmax") - F.col("xmin")) * (F.col("ymax") - F.col("ymin"))).alias("area"))


@query
def filter_key_range(spark, sf_dir):
    """Stored key columns, so the range reaches the scan."""
    low, high = 300_000_000_000, 600_000_000_000
    cut = lambda k: (k >> 38, k & ((1 << 38) - 1))
    (a, b), (c, d) = cut(low), cut(high)
    rows = wl.box_index(spark, sf_dir, "pseudo", "hilbert").rows.where(F.col("key_hi").between(a, c))
    return rows.where(((F.col("key_hi") > a) | (F.col("key_lo") >= b)) & ((F.col("key_hi") < c) | (F.col("key_lo") <= d))).select("id", key_long().alias("key"))


def _window(mode: str) -> Query:
    def run(spark, sf_dir):
        return windowq.select(wl.box_index(spark, sf_dir, "order", "hilbert"), REGION, mode, 0.25).select("id", *BOX)

    return run


for _mode in windowq.MODES:
    QUERIES[f"window_{_mode}"] = _window(_mode)


# --- joins
@query
def boxes_by_nation(spark, sf_dir):
    orders, customer, nation = (tables.load(spark, sf_dir, t) for t in ("orders", "customer", "nation"))
    named = orders.join(customer, orders.o_custkey == customer.c_custkey).join(F.broadcast(nation), F.col("c_nationkey") == nation.n_nationkey).select(F.col("o_orderkey").alias("id"), "n_name")
    return _orders(spark, sf_dir).join(named, "id").groupBy("n_name").agg(F.count("*").alias("n"), F.min("xmin").alias("xmin"), F.min("ymin").alias("ymin"), F.max("xmax").alias("xmax"), F.max("ymax").alias("ymax"))


@query
def queries_broadcast(spark, sf_dir):
    """Each region against all pseudo boxes: how many it meets."""
    asked = wl.region_queries(spark)
    met = _pseudo(spark, sf_dir).join(F.broadcast(asked), (F.col("xmin") <= F.col("q_xmax")) & (F.col("xmax") >= F.col("q_xmin")) & (F.col("ymin") <= F.col("q_ymax")) & (F.col("ymax") >= F.col("q_ymin")))
    return met.groupBy("qid").agg(F.count("*").alias("n"))


@query
def asof_position(spark, sf_dir):
    """How many stored keys lie below each region's key."""
    one = wl.box_index(spark, sf_dir, "pseudo", "hilbert")
    return probe.locate(one, one.keyed(wl.region_queries(spark), probe.Q_BOX)).select("qid", "place")


@query
def rank_range_join(spark, sf_dir):
    """Position intervals joined with positions on blocks."""
    rows = wl.scans(spark, sf_dir, "hilbert").join(wl.q600(spark, sf_dir).select("qid"), "qid").where("rel >= -10 and rel < 10")
    return rows.select("qid", "id", "rel")


@query
def pairs_overlapping(spark, sf_dir):
    """Pairs of conversations whose boxes meet."""
    return windowq.overlapping_pairs(bx.talk_boxes(spark, sf_dir), 4, 400)


def _truth10(spark, sf_dir) -> DataFrame:
    return wl.truth(spark, sf_dir).where("rnk <= 10").join(wl.q600(spark, sf_dir).select("qid"), "qid").select("qid", "id", "dist2", "rnk")


@query
def matched_neighbours(spark, sf_dir):
    return wl.results(spark, sf_dir).join(_truth10(spark, sf_dir), ["qid", "id"], "left_semi").select("qid", "id", "dist2")


@query
def missed_neighbours(spark, sf_dir):
    return _truth10(spark, sf_dir).join(wl.results(spark, sf_dir), ["qid", "id"], "left_anti").select("qid", "id", "dist2")


@query
def boxes_in_time(spark, sf_dir):
    """Sessions that meet each of some time ranges: equi-join on days, then the interval test."""
    ranges = spark.createDataFrame([(1, 0, 200_000), (2, 150_000, 900_000), (3, 2_000_000, 2_100_000)], "rid int, t0 bigint, t1 bigint")
    day = lambda a, b: F.explode(F.expr(f"sequence({a} div 86400, {b} div 86400)"))
    s = bx.session_boxes(spark, sf_dir).withColumn("day", day("xmin", "xmax"))
    r = ranges.withColumn("day", day("t0", "t1"))
    met = s.join(F.broadcast(r), "day").where("xmin <= t1 and xmax >= t0 and day = greatest(xmin, t0) div 86400")
    return met.groupBy("rid").agg(F.count("*").alias("n"), F.sum("n").alias("events"))


@query
def compare_curves_outer(spark, sf_dir):
    """Who found which neighbour: both curves, one, by query."""
    h = wl.results(spark, sf_dir, "hilbert").select("qid", "id", F.lit(1).alias("h"))
    z = wl.results(spark, sf_dir, "zorder").select("qid", "id", F.lit(1).alias("z"))
    every = h.join(z, ["qid", "id"], "full_outer")
    return every.groupBy("qid").agg(F.count_if(F.col("h").isNotNull() & F.col("z").isNotNull()).alias("both"), F.count_if(F.col("z").isNull()).alias("hilbert_only"), F.count_if(F.col("h").isNull()).alias("zorder_only"))


# --- aggregations
@query
def extent_summary(spark, sf_dir):
    return _orders(spark, sf_dir).agg(F.count("*").alias("n"), F.min("xmin").alias("xmin"), F.min("ymin").alias("ymin"), F.max("xmax").alias("xmax"), F.max("ymax").alias("ymax"), F.round(F.avg(F.col("xmax") - F.col("xmin")), 6).alias("avg_width"))


@query
def distinct_keys(spark, sf_dir):
    return wl.box_index(spark, sf_dir, "pseudo", "hilbert").rows.agg(F.count("*").alias("n"), F.count_distinct(key_long()).alias("keys"))


@query
def approx_distinct_keys(spark, sf_dir):
    return wl.box_index(spark, sf_dir, "pseudo", "hilbert").rows.agg(F.count("*").alias("n"), F.approx_count_distinct(key_long()).alias("keys"))


@query
def distance_percentiles(spark, sf_dir):
    worst = wl.results(spark, sf_dir).groupBy("qid").agg(F.max("dist2").alias("d"))
    return worst.agg(*(F.round(F.expr(f"percentile(d, {p})"), 3).alias(f"p{int(p * 100)}") for p in (0.1, 0.5, 0.9)))


def _cells(spark, sf_dir) -> DataFrame:
    return wl.overlaps_m2(spark, sf_dir)


@query
def accuracy_cube(spark, sf_dir):
    return _cells(spark, sf_dir).cube("curve", "k").agg(F.grouping_id().cast("long").alias("gid"), F.count("*").alias("n"), F.count_if(F.col("overlap") >= 70).alias("hits"))


@query
def accuracy_rollup(spark, sf_dir):
    return _cells(spark, sf_dir).rollup("curve", "k", "scan_rows").agg(F.count("*").alias("n"), F.count_if(F.col("overlap") >= 80).alias("hits"))


@query
def accuracy_grouping_sets(spark, sf_dir):
    _cells(spark, sf_dir).createOrReplaceTempView("accuracy_cells_v")
    return spark.sql("select curve, k, scan_rows, count(*) as n, count_if(overlap >= 90) as hits from accuracy_cells_v group by grouping sets ((curve), (k, scan_rows), ())")


@query
def attainment_pivot(spark, sf_dir):
    rows = wl.accuracy_grid_m2(spark, sf_dir)
    wide = rows.groupBy("curve", "k", "scan_rows").pivot("threshold", list(ms.THRESHOLDS)).agg(F.max("pct"))
    return wide.select("curve", "k", "scan_rows", *(F.col(str(t)).alias(f"t{t}") for t in ms.THRESHOLDS))


@query
def filtered_agg(spark, sf_dir):
    _cells(spark, sf_dir).createOrReplaceTempView("accuracy_cells_v")
    return spark.sql("select curve, count(*) filter (where overlap >= 70) as t70, count(*) filter (where overlap >= 100) as t100, count(*) as n from accuracy_cells_v group by curve")


# --- windows
@query
def rank_in_query(spark, sf_dir):
    w = Window.partitionBy("qid").orderBy("dist2")
    return wl.results(spark, sf_dir).select("qid", "id", F.rank().over(w).alias("rank"), F.dense_rank().over(w).alias("dense"), F.row_number().over(w.orderBy("dist2", "id")).alias("rn"))


def _keyed_talk(spark, sf_dir) -> DataFrame:
    made = quantize(bx.talk_boxes(spark, sf_dir), GridSpec.identity(15))
    return made.withColumn("z", zorder_native(15)).withColumns({"key_hi": F.expr("shiftright(z, 38)"), "key_lo": F.expr(f"z & {(1 << 38) - 1}")}).drop("gx1", "gy1", "gx2", "gy2")


@query
def probe_window_frame(spark, sf_dir):
    """Every conversation's top 3 of 6 rows around it in Z-order."""
    return probe.topk_window(_keyed_talk(spark, sf_dir).drop("z"), 3, 6)


@query
def key_gaps(spark, sf_dir):
    """Distance between neighbours in key order, within shards."""
    rows = wl.box_index(spark, sf_dir, "pseudo", "hilbert").rows.select("shard", "pos", key_long().alias("key"))
    w = Window.partitionBy("shard").orderBy("pos")
    gaps = rows.withColumn("gap", F.col("key") - F.lag("key").over(w)).where("gap is not null")
    ends = rows.groupBy("shard").agg(F.min_by("key", "pos").alias("a"), F.max_by("key", "pos").alias("b"), F.min("pos").alias("p"))
    edge = ends.withColumn("gap", F.col("a") - F.lag("b").over(Window.orderBy("p"))).where("gap is not null").select("gap")
    return gaps.select("gap").unionAll(edge).agg(F.count("*").alias("n"), F.count_if(F.col("gap") == 0).alias("equal"), F.max("gap").alias("widest"), F.sum("gap").alias("total"))


@query
def fences_ntile(spark, sf_dir):
    tiles = _keyed_talk(spark, sf_dir).withColumn("tile", F.ntile(8).over(Window.orderBy("z", "id")))
    return tiles.groupBy("tile").agg(F.min("z").alias("low"), F.max("z").alias("high"), F.count("*").alias("n"))


@query
def running_extent(spark, sf_dir):
    """Each user's box over the 3 days up to each event."""
    w = Window.partitionBy("user_id").orderBy("x").rangeBetween(-3 * 86400, 0)
    return bx.event_points(spark, sf_dir).select("event_id", "user_id", F.min("x").over(w).alias("xmin"), F.min("y").over(w).alias("ymin"), F.max("y").over(w).alias("ymax"), F.count("*").over(w).alias("n"))


# --- top-k, order, sets
@query
def topk_global(spark, sf_dir):
    return wl.results(spark, sf_dir).where("id <> qid").orderBy("dist2", "qid", "id").limit(25).select("qid", "id", "dist2")


@query
def topk_per_query(spark, sf_dir):
    return wl.results(spark, sf_dir).where("rnk <= 3").select("qid", "id", "rnk")


@query
def topk_min_by(spark, sf_dir):
    return wl.results(spark, sf_dir).where("id <> qid").groupBy("qid").agg(F.min_by("id", F.struct("dist2", "id")).alias("nearest"), F.max_by("id", F.struct("dist2", "id")).alias("farthest"))


@query
def sort_by_key(spark, sf_dir):
    return wl.box_index(spark, sf_dir, "pseudo", "zorder").rows.select("id", key_long().alias("key")).orderBy(F.asc_nulls_last("key"), "id")


@query
def page_of_results(spark, sf_dir):
    return wl.results(spark, sf_dir).orderBy("dist2", "qid", "id").offset(700).limit(50).select("qid", "id", "dist2")


@query
def pool_candidates(spark, sf_dir):
    """Neighbours that the plain or the displaced probe found, once each."""
    plain = wl.results(spark, sf_dir).select("qid", "id")
    moved = displaced_batch(spark, sf_dir).select("qid", "id")
    return plain.unionByName(moved).dropDuplicates(["qid", "id"])


@query
def overlap_intersect(spark, sf_dir):
    return wl.results(spark, sf_dir).select("qid", "id").intersect(_truth10(spark, sf_dir).select("qid", "id"))


@query
def misses_except(spark, sf_dir):
    return _truth10(spark, sf_dir).select("qid", "id").exceptAll(wl.results(spark, sf_dir).select("qid", "id"))


# --- expressions
@query
def binary_text(spark, sf_dir):
    return _orders(spark, sf_dir).select("id", F.bin("xmax").alias("bits"), F.length(F.bin("xmax")).cast("long").alias("n_bits"), F.lpad(F.conv(F.col("xmin").cast("string"), 10, 16), 6, "0").alias("hex"))


@query
def common_prefix(spark, sf_dir):
    keys = wl.box_index(spark, sf_dir, "order", "hilbert").rows.select(codec.encode(19, "base10").alias("key10"))
    prefix, _ = shorten.strip_prefix(keys)
    return spark.createDataFrame([(prefix, len(prefix))], "prefix string, n int")


@query
def ceil_divide(spark, sf_dir):
    return wl.box_index(spark, sf_dir, "pseudo", "hilbert").rows.select("id", F.expr("(shiftleft(key_hi, 38) + key_lo + 6) div 7").alias("up7"))


@query
def math_set(spark, sf_dir):
    return _pseudo(spark, sf_dir).select(
        "id", F.round(F.log(F.col("xmax").cast("double")), 6).alias("ln"), F.round(F.sqrt(F.col("ymax").cast("double")), 6).alias("root"), (F.col("xmax") - F.col("xmin")).bitwiseXOR(F.col("ymax") - F.col("ymin")).alias("mixed"),
        F.shiftleft("xmin", 3).alias("up"), F.shiftright("ymin", 2).alias("down"), F.abs(F.col("xmin") - 220).alias("off"), F.least("xmin", F.lit(210)).alias("low"),
    )


@query
def date_axis(spark, sf_dir):
    orders = tables.load(spark, sf_dir, "orders")
    return orders.select("o_orderkey", bx._days("o_orderdate").alias("day"), F.year("o_orderdate").cast("long").alias("y"), F.month("o_orderdate").cast("long").alias("m"), F.expr("timestampdiff(second, timestamp_ntz'1970-01-01 00:00:00', cast(o_orderdate as timestamp_ntz))").alias("s")).groupBy("y", "m").agg(F.count("*").alias("n"), F.sum("day").alias("days"), F.max("s").alias("latest"))


@query
def corner_arrays(spark, sf_dir):
    return bx.from_corners(bx.with_corners(_orders(spark, sf_dir)), "corners")


@query
def points_to_boxes(spark, sf_dir):
    return bx.from_points(bx.event_points(spark, sf_dir), "user_id", "x", "y")


@query
def displaced_array(spark, sf_dir):
    made = displace.boxes(wl.q600(spark, sf_dir), 20)
    return made.select("qid", "probe_id", *(F.round(F.col(c).cast("double"), 3).alias(c) for c in displace.D_BOX))


@query
def json_attrs(spark, sf_dir):
    events = tables.load(spark, sf_dir, "events").select("event_type", F.from_json("props", "k int").alias("p"), F.get_json_object("props", "$.k").alias("raw"))
    return events.groupBy("event_type").agg(F.count("*").alias("n"), F.sum("p.k").alias("sum_k"), F.count("raw").alias("with_k"))


@query
def curve_map(spark, sf_dir):
    cells = quantize(_pseudo(spark, sf_dir), GridSpec.identity(10))
    both = cells.withColumns({"h": key_udf("hilbert", 10)("gx1", "gy1", "gx2", "gy2"), "z": key_udf("zorder", 10)("gx1", "gy1", "gx2", "gy2")})
    whole = lambda c: F.shiftleft(F.col(f"{c}.hi"), 38) + F.col(f"{c}.lo")
    mapped = both.select("id", F.create_map(F.lit("hilbert"), whole("h"), F.lit("zorder"), whole("z")).alias("m"))
    return mapped.select("id", F.element_at("m", "hilbert").alias("hilbert"), F.element_at("m", "zorder").alias("zorder"), F.size(F.map_keys("m")).cast("long").alias("n"))


@query
def text_attrs(spark, sf_dir):
    docs, labels = tables.load(spark, sf_dir, "documents"), tables.load(spark, sf_dir, "labels")
    return docs.join(labels, "doc_id").groupBy(F.lower("lang").alias("lang"), "quality").agg(F.count("*").alias("n"), F.sum("n_chars").alias("chars"))


@query
def page_hosts(spark, sf_dir):
    pages = tables.load(spark, sf_dir, "pages")
    return pages.groupBy(F.regexp_extract("url", "^[a-z]+://([^/]+)", 1).alias("host")).agg(F.count("*").alias("n"))


@query
def order_of_coordinates(spark, sf_dir):
    """The curve order that each set's largest coordinate needs."""
    rows = [(n, order_for(wl.box_set(spark, sf_dir, n).agg(F.max(F.greatest("xmax", "ymax"))).first()[0])) for n in ("order", "pseudo", "vector")]
    return spark.createDataFrame(rows, "box_set string, curve_order int")


@query
def jaccard_of_results(spark, sf_dir):
    stored = _orders(spark, sf_dir)
    found = wl.results(spark, sf_dir).where("rnk = 2").select("qid", "id")
    return found.join(stored, "id").join(wl.q600(spark, sf_dir), "qid").select("qid", "id", F.round(ms.jaccard_percent(), 6).alias("jaccard"))


@query
def rows_scanned(spark, sf_dir):
    return cost.rows_scanned(wl.scans(spark, sf_dir, "hilbert").join(wl.q600(spark, sf_dir).select("qid"), "qid"))


@query
def bytes_moved(spark, sf_dir):
    """Key bytes in the widest scans, Hilbert in base 10."""
    keys = hilbert_keys(spark, sf_dir)
    return cost.bytes_moved(wl.scans(spark, sf_dir, "hilbert").join(wl.q600(spark, sf_dir).select("qid"), "qid").join(keys, "id"), "key10")


@query
def sql_probe(spark, sf_dir):
    """The probe in SQL text over views: places, intervals, distances, top 5."""
    one = wl.box_index(spark, sf_dir, "pseudo", "hilbert")
    one.rows.createOrReplaceTempView("box_index_v")
    probe.locate(one, one.keyed(wl.region_queries(spark), probe.Q_BOX)).createOrReplaceTempView("placed_v")
    return spark.sql(
        """with asked as (select *, explode(sequence(greatest(place - :r, 0L) div :b, (place + :r - 1) div :b)) as block from placed_v),
                pool as (select q.qid, i.id, (i.xmin - q_xmin) * (i.xmin - q_xmin) + (i.ymin - q_ymin) * (i.ymin - q_ymin) + (i.xmax - q_xmax) * (i.xmax - q_xmax) + (i.ymax - q_ymax) * (i.ymax - q_ymax) as dist2
                         from asked q join box_index_v i on i.block = q.block where i.pos >= q.place - :r and i.pos < q.place + :r),
                best as (select *, row_number() over (partition by qid order by dist2, id) as rnk from pool)
           select qid, id, dist2, rnk from best where rnk <= :k and exists (select 1 from placed_v p where p.qid = best.qid)""",
        args={"r": 20, "k": 5, "b": index.BLOCK},
    )


# --- streams
@query
def stream_tumbling_extent(spark, sf_dir):
    scratch = Scratch(spark, "stream")
    return sb.last_batch(sb.drain(sb.tumbling_extent(sb.events_stream(spark, sf_dir)), "update", scratch, "tumbling"), "user_id", "start").select("user_id", F.expr("timestampdiff(second, timestamp_ntz'1970-01-01 00:00:00', cast(start as timestamp_ntz))").alias("start_s"), *BOX, "n")


@query
def batch_tumbling_extent(spark, sf_dir):
    return sb.tumbling_extent(bx.event_points(spark, sf_dir), late=None).select("user_id", F.expr("timestampdiff(second, timestamp_ntz'1970-01-01 00:00:00', cast(start as timestamp_ntz))").alias("start_s"), *BOX, "n")


@query
def stream_sliding_extent(spark, sf_dir):
    scratch = Scratch(spark, "stream")
    return sb.last_batch(sb.drain(sb.sliding_extent(sb.events_stream(spark, sf_dir)), "update", scratch, "sliding"), "user_id", "start").select("user_id", F.expr("timestampdiff(second, timestamp_ntz'1970-01-01 00:00:00', cast(start as timestamp_ntz))").alias("start_s"), *BOX, "n")


@query
def stream_session_boxes(spark, sf_dir):
    """Sessions that the watermark has closed by the end of the stream."""
    return sb.drain(sb.session_boxes(sb.events_stream(spark, sf_dir)), "append", Scratch(spark, "stream"), "sessions").select("user_id", F.expr("timestampdiff(second, timestamp_ntz'1970-01-01 00:00:00', cast(start as timestamp_ntz))").alias("start_s"), *BOX, "n")


@query
def batch_session_boxes(spark, sf_dir):
    return bx.session_boxes(spark, sf_dir)


@query
def stream_running_box(spark, sf_dir):
    scratch = Scratch(spark, "stream")
    return sb.last_batch(sb.drain(sb.running_box(sb.events_stream(spark, sf_dir)), "update", scratch, "running"), "user_id").select("user_id", *BOX, "n")


@query
def stream_late_rows(spark, sf_dir):
    """Rows behind the watermark, dropped and counted: the table in two files, the earlier events last."""
    scratch = Scratch(spark, "late")
    path = f"{scratch.root}/in"
    events = tables.load(spark, sf_dir, "events")
    edge = "timestamp '2024-01-16'"
    for k, part in enumerate((events.where(f"ts >= {edge}"), events.where(f"ts < {edge}"))):
        part.coalesce(1).write.mode("append").parquet(f"{path}/{k}")
    raw = spark.readStream.schema(tables.SCHEMAS["events"]).option("recursiveFileLookup", "true").option("maxFilesPerTrigger", 1).option("latestFirst", "false").parquet(path)
    counted = sb.tumbling_extent(sb.points(raw), "1 day", "2 hours")
    run = counted.writeStream.format("noop").outputMode("update").option("checkpointLocation", f"{scratch.root}/state").trigger(availableNow=True).start()
    run.awaitTermination()
    return spark.createDataFrame([(sb.late_rows(run),)], "late_rows bigint")


@query
def stream_index_append(spark, sf_dir):
    """Sessions of the stream appended as deltas, then compacted: how many boxes the index holds."""
    scratch = Scratch(spark, "append")
    root = f"{scratch.root}/deltas"
    boxes = sb.session_boxes(sb.events_stream(spark, sf_dir)).select(F.xxhash64("user_id", "start").alias("id"), *BOX)
    sb.index_appender(boxes, root, GridSpec.identity(22)).outputMode("append").option("checkpointLocation", f"{scratch.root}/state").trigger(availableNow=True).start().awaitTermination()
    got = spark.read.option("recursiveFileLookup", "true").option("pathGlobFilter", "part-*").schema("id bigint, xmin bigint, ymin bigint, xmax bigint, ymax bigint")
    rows = got.parquet(*[f"{root}/{d}/rows" for d in _folders(spark, root)])
    whole = index.build(rows, GridSpec.identity(22), "hilbert", shards=2)
    return spark.createDataFrame([(whole.n, len(index.verify(whole)))], "n bigint, faults bigint")


def _folders(spark, root: str) -> list[str]:
    jvm = spark.sparkContext._jvm
    p = jvm.org.apache.hadoop.fs.Path(root)
    return [f.getPath().getName() for f in p.getFileSystem(spark.sparkContext._jsc.hadoopConfiguration()).listStatus(p)]


@query
def stream_probe(spark, sf_dir):
    """The drawn queries as a stream against the stored index."""
    scratch = Scratch(spark, "probe")
    source = f"{scratch.root}/queries"
    wl.q600(spark, sf_dir).repartition(2, "qid").write.parquet(source)
    stream = spark.readStream.schema(wl.q600(spark, sf_dir).schema).option("maxFilesPerTrigger", 1).parquet(source)
    out, run = sb.probe_stream(stream, wl.box_index(spark, sf_dir, "order", "hilbert"), 10, 20, scratch)
    run.option("checkpointLocation", f"{scratch.root}/state").trigger(availableNow=True).start().awaitTermination()
    return spark.read.parquet(out).select("qid", "id", "dist2", "rnk")


@query
def stream_stream_interval(spark, sf_dir):
    """Two-point boxes of a click and a purchase of the same user within an hour."""
    kinds = [r[0] for r in tables.load(spark, sf_dir, "events").select("event_type").distinct().orderBy("event_type").collect()]
    a, b = (kinds + kinds)[:2] if "click" not in kinds else ("click", "purchase" if "purchase" in kinds else kinds[-1])
    return sb.drain(sb.purchase_boxes(sb.events_stream(spark, sf_dir), a, b), "append", Scratch(spark, "stream"), "pairs")
