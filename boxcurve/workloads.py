"""Experiment workloads: shared fixtures, accuracy, mismatch, storage, displacement, shortening.

Indexes and exact answers are built once for each session and folder and then read from the
shared folder, as a user of the engine would.
"""

from __future__ import annotations

from collections.abc import Callable
from functools import reduce

from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F

from .functions import codec
from .functions import measures as ms
from .functions.curves import key_long, primelog_native
from .operators import adaptive, cost, displace, exact, index, probe, shorten, textindex
from .operators.grid import BOX, GridSpec
from .plans.scratch import Scratch
from .sources import boxes as bx

#: Multiplier and modulus of the hash that draws queries; published probe rectangle; regions on the pseudo grid.
DRAW = (2654435761, 4294967296, 715827882)
PUBLISHED = (315815.56, 233211.34, 316222.28, 233565.4)
REGIONS = {1: (205, 905, 212, 915), 2: (215, 920, 225, 935), 3: (228, 940, 236, 955), 4: (202, 950, 238, 962)}
ORDERS = {"order": 19, "vector": 19, "pseudo": 10}
SETS: dict[str, Callable[[SparkSession, str], DataFrame]] = {"order": bx.order_boxes, "vector": bx.vector_boxes, "pseudo": bx.pseudo_boxes}
#: Published sizes of the pseudo sets.
LADDER = (100_000, 200_000, 400_000, 800_000, 1_200_000)
#: Published k of the probes by region.
PROBE_KS = (100, 200, 400, 800, 1600, 3200, 6400, 12800)
KS = (10, 20, 40)
SHIFT_KS = (10, 20, 40, 80, 160)
FACTORS = (1, 2, 4)
SHIFTS = (0, 5, 10, 20, 40)

_kept: dict[tuple, object] = {}


def _once(spark: SparkSession, sf_dir: str, name: tuple, make: Callable[[], object]):
    key = (spark.sparkContext.applicationId, sf_dir, *name)
    if key not in _kept:
        _kept[key] = make()
    return _kept[key]


def box_set(spark: SparkSession, sf_dir: str, name: str) -> DataFrame:
    return _once(spark, sf_dir, ("set", name), lambda: Scratch(spark, "boxes").keep(SETS[name](spark, sf_dir), name))


def box_index(spark: SparkSession, sf_dir: str, name: str, curve: str) -> index.BoxIndex:
    return _once(spark, sf_dir, ("index", name, curve), lambda: index.build(box_set(spark, sf_dir, name), GridSpec.identity(ORDERS[name]), curve, rows_per_shard=50_000))


def ladder_index(spark: SparkSession, sf_dir: str, n: int, curve: str, most: int = max(LADDER)) -> index.BoxIndex:
    """The index of the first n boxes of the pseudo ladder, which is made once for all sizes up to ``most``."""
    boxes = _once(spark, sf_dir, ("ladder", most), lambda: Scratch(spark, "boxes").keep(bx.pseudo_ladder(spark, sf_dir, most), "ladder"))
    return _once(spark, sf_dir, ("ladder index", most, n, curve), lambda: index.build(boxes.where(F.col("place") < n), GridSpec.identity(ORDERS["pseudo"]), curve, rows_per_shard=50_000))


def drawn(boxes: DataFrame, n: int, turn: int = 0) -> DataFrame:
    """qid, q_box of the n boxes whose id hashes lowest: a sample that every engine can repeat."""
    return probe.as_queries(boxes.orderBy(F.pmod(F.col("id") * DRAW[0] + turn * DRAW[2], F.lit(DRAW[1])), "id").limit(n))


def q600(spark: SparkSession, sf_dir: str, name: str = "order") -> DataFrame:
    return _once(spark, sf_dir, ("q600", name), lambda: Scratch(spark, "queries").keep(drawn(box_set(spark, sf_dir, name), 600), "q600"))


def six_batches(spark: SparkSession, sf_dir: str, name: str = "order") -> DataFrame:
    """batch 0 to 5 of 100 queries each, drawn apart."""
    made = lambda: reduce(DataFrame.unionByName, [drawn(box_set(spark, sf_dir, name), 100, b).withColumn("batch", F.lit(b)) for b in range(6)])
    return _once(spark, sf_dir, ("q100", name), lambda: Scratch(spark, "queries").keep(made(), "q100"))


def truth(spark: SparkSession, sf_dir: str, name: str = "order") -> DataFrame:
    """Exact top 160 of all drawn queries."""

    def make() -> DataFrame:
        asked = q600(spark, sf_dir, name).unionByName(six_batches(spark, sf_dir, name).drop("batch")).distinct()
        return Scratch(spark, "truth").keep(exact.brute_topk(box_set(spark, sf_dir, name), asked, max(SHIFT_KS)).select("qid", "id", "dist2", "rnk"), "truth")

    return _once(spark, sf_dir, ("truth", name), make)


def scans(spark: SparkSession, sf_dir: str, curve: str, name: str = "order") -> DataFrame:
    """All rows of the widest scan of all drawn queries, with their place; narrower scans are parts of it."""

    def make() -> DataFrame:
        asked = q600(spark, sf_dir, name).unionByName(six_batches(spark, sf_dir, name).drop("batch")).distinct()
        found = probe.candidates(box_index(spark, sf_dir, name, curve), asked, max(KS) * max(FACTORS))
        return Scratch(spark, "scan").keep(found.select("qid", "id", "rel", "dist2"), curve)

    return _once(spark, sf_dir, ("scan", curve, name), make)


def _overlaps(spark: SparkSession, sf_dir: str, curves: tuple[str, ...], asked: DataFrame, by: tuple[str, ...] = (), name: str = "order") -> DataFrame:
    """curve, k, scan_rows, overlap of each query: one join of the widest scan with the truth, then counting."""
    real = truth(spark, sf_dir, name).select("qid", "id", F.col("rnk").alias("true_rank"))
    cells = [(k, k * f) for k in KS for f in FACTORS]
    out = None
    for curve in curves:
        met = scans(spark, sf_dir, curve, name).join(real, ["qid", "id"])
        hits = met.groupBy("qid").agg(*(F.count_if((F.col("true_rank") <= k) & (F.col("rel") >= -(r // 2)) & (F.col("rel") < r - r // 2)).alias(f"h{k}_{r}") for k, r in cells))
        wide = asked.select("qid", *by).join(hits, "qid", "left")
        rows = F.explode(F.array(*(F.struct(F.lit(k).alias("k"), F.lit(r).alias("scan_rows"), (F.coalesce(f"h{k}_{r}", F.lit(0)) * 100.0 / k).alias("overlap")) for k, r in cells)))
        one = wide.select(F.lit(curve).alias("curve"), "qid", *by, rows.alias("c")).select("curve", "qid", *by, "c.*")
        out = one if out is None else out.unionByName(one)
    return out


def overlaps_m2(spark: SparkSession, sf_dir: str, curves: tuple[str, ...] = ("hilbert", "zorder"), name: str = "order") -> DataFrame:
    return _overlaps(spark, sf_dir, curves, q600(spark, sf_dir, name), (), name)


def accuracy_grid_m2(spark: SparkSession, sf_dir: str) -> DataFrame:
    """One batch of 600 queries."""
    return ms.attainment(overlaps_m2(spark, sf_dir), ["curve", "k", "scan_rows"])


def accuracy_grid_m2_vector(spark: SparkSession, sf_dir: str) -> DataFrame:
    return ms.attainment(overlaps_m2(spark, sf_dir, name="vector"), ["curve", "k", "scan_rows"])


def accuracy_grid_m1(spark: SparkSession, sf_dir: str) -> DataFrame:
    """Six batches of 100 queries, averaged."""
    each = ms.attainment(_overlaps(spark, sf_dir, ("hilbert", "zorder"), six_batches(spark, sf_dir), ("batch",)), ["curve", "k", "scan_rows", "batch"])
    return each.groupBy("curve", "k", "scan_rows", "threshold").agg(F.round(F.avg("pct"), 5).alias("pct"), F.round(F.avg("avg_overlap"), 5).alias("avg_overlap"))


def primelog_accuracy(spark: SparkSession, sf_dir: str) -> DataFrame:
    """Mean recall of each curve at each width, and as a multiple of the prime-logarithm key's."""
    means = overlaps_m2(spark, sf_dir, ("hilbert", "zorder", "primelog")).groupBy("curve", "k", "scan_rows").agg(F.avg("overlap").alias("avg_overlap"))
    return ms.relative_recall(means).select("curve", "k", "scan_rows", F.round("avg_overlap", 6).alias("avg_overlap"), "relative")


def one_query(spark: SparkSession, sf_dir: str) -> DataFrame:
    """The first drawn query."""
    return q600(spark, sf_dir).orderBy("qid").limit(1)


def results(spark: SparkSession, sf_dir: str, curve: str = "hilbert", k: int = 10, rows: int = 20) -> DataFrame:
    """qid, id, dist2, dist, rnk of the 600 queries."""
    make = lambda: Scratch(spark, "results").keep(probe.topk_batch(box_index(spark, sf_dir, "order", curve), q600(spark, sf_dir), k, rows=rows), curve)
    return _once(spark, sf_dir, ("results", curve, k, rows), make)


def mismatch_report(spark: SparkSession, sf_dir: str) -> DataFrame:
    """One query, k = 10, 10 rows: exact and approximate neighbours by rank, distances and Jaccard."""
    asked = one_query(spark, sf_dir)
    stored = box_set(spark, sf_dir, "order")
    near = probe.topk_batch(box_index(spark, sf_dir, "order", "hilbert"), asked, 10, rows=10).select("qid", "rnk", F.col("id").alias("approx_id"), F.col("dist2").alias("approx_d2"))
    real = truth(spark, sf_dir).where("rnk <= 10").join(asked.select("qid"), "qid").select("qid", "rnk", F.col("id").alias("exact_id"), F.col("dist2").alias("exact_d2"))
    box = lambda side: stored.select(F.col("id").alias(f"{side}_id"), *(F.col(c).alias(f"{side}_{c}") for c in BOX))
    lined = real.join(near, ["qid", "rnk"], "left").join(box("exact"), "exact_id").join(box("approx"), "approx_id", "left").join(asked, "qid")

    def jaccard(side: str):
        own = {c: F.col(f"{side}_{c}") for c in BOX}
        w = F.greatest(F.lit(0), F.least(own["xmax"], F.col("q_xmax")) - F.greatest(own["xmin"], F.col("q_xmin")))
        h = F.greatest(F.lit(0), F.least(own["ymax"], F.col("q_ymax")) - F.greatest(own["ymin"], F.col("q_ymin")))
        area = (own["xmax"] - own["xmin"]) * (own["ymax"] - own["ymin"])
        union = area + (F.col("q_xmax") - F.col("q_xmin")) * (F.col("q_ymax") - F.col("q_ymin")) - w * h
        return F.round(F.when(union > 0, w * h * 100.0 / union).otherwise(0.0), 6).alias(f"{side}_jaccard")

    real_d, near_d = F.sqrt("exact_d2"), F.sqrt("approx_d2")
    return lined.select(
        "rnk", "exact_id", "approx_id", F.round(real_d, 6).alias("exact_dist"), F.round(near_d, 6).alias("approx_dist"), F.round(F.when(real_d > 0, (near_d - real_d) * 100.0 / real_d).otherwise(0.0), 6).alias("dist_diff_pct"), jaccard("exact"), jaccard("approx")
    )


def distance_error(spark: SparkSession, sf_dir: str) -> DataFrame:
    """Per rank over the 600 queries: mean exact and found distance, and the gap."""
    real = truth(spark, sf_dir).where("rnk <= 10").select("qid", "rnk", F.sqrt("dist2").alias("d0"))
    met = results(spark, sf_dir).select("qid", "rnk", F.col("dist").alias("d1")).join(real, ["qid", "rnk"])
    return met.groupBy("rnk").agg(F.round(F.avg("d0"), 5).alias("exact_dist"), F.round(F.avg("d1"), 5).alias("approx_dist"), F.round(F.avg(F.col("d1") - F.col("d0")), 5).alias("gap"))


def built(spark: SparkSession, sf_dir: str, curve: str) -> DataFrame:
    """id, key, pos of the pseudo set's index."""
    rows = box_index(spark, sf_dir, "pseudo", curve).rows
    key = F.round(primelog_native(), 6) if curve == "primelog" else key_long()
    return rows.select("id", key.alias("key"), "pos")


def _codes(spark: SparkSession, sf_dir: str, name: str, curve: str, codec_name: str) -> DataFrame:
    rows = box_index(spark, sf_dir, name, curve).rows
    return rows.select(codec.encode(ORDERS[name], codec_name).alias("text"))


def codec_grid(spark: SparkSession, sf_dir: str) -> DataFrame:
    """Curve by codec on the pseudo set: key characters and bytes, and the share saved against base-2 Z-order."""
    parts = []
    for curve in ("hilbert", "zorder"):
        for c in codec.CODECS:
            parts.append(cost.key_length(_codes(spark, sf_dir, "pseudo", curve, c), "text").select(F.lit(curve).alias("curve"), F.lit(c).alias("codec"), "*"))
    every = reduce(DataFrame.unionByName, parts)
    base = every.where("curve = 'zorder' and codec = 'base2'").select(F.col("key_bytes").alias("base"))
    return every.crossJoin(F.broadcast(base)).withColumn("gain_pct", F.round((1 - F.col("key_bytes") / F.col("base")) * 100, 6)).drop("base")


def key_bytes(spark: SparkSession, sf_dir: str) -> DataFrame:
    """The two published indexes: Z-order in base 2, Hilbert in base 10, on the pseudo and the real-like set."""
    parts = []
    for name in ("pseudo", "order"):
        for curve, c in (("zorder", "base2"), ("hilbert", "base10")):
            parts.append(cost.key_length(_codes(spark, sf_dir, name, curve, c), "text").select(F.lit(name).alias("box_set"), F.lit(curve).alias("curve"), F.lit(c).alias("codec"), "n", "key_bytes"))
    return reduce(DataFrame.unionByName, parts)


def key_bytes_ladder(spark: SparkSession, sf_dir: str, sizes: tuple[int, ...] = LADDER) -> DataFrame:
    """The two published indexes on each size of the pseudo ladder."""
    parts = []
    for n in sizes:
        for curve, c in (("zorder", "base2"), ("hilbert", "base10")):
            text = ladder_index(spark, sf_dir, n, curve, max(sizes)).rows.select(codec.encode(ORDERS["pseudo"], c).alias("text"))
            parts.append(cost.key_length(text, "text").select(F.lit(curve).alias("curve"), F.lit(c).alias("codec"), "n", "key_bytes"))
    return reduce(DataFrame.unionByName, parts)


def storage_grid(spark: SparkSession, sf_dir: str, sizes: tuple[int, ...] = LADDER) -> DataFrame:
    """Bytes of stored tables (key text and box), three copies, by size of the pseudo ladder and index kind; the gain is over Z-order in base 2 at the same size."""
    out = []
    scratch = Scratch(spark, "storage")
    for size in sizes:
        for curve, c in (("zorder", "base2"), ("hilbert", "base10")):
            one = ladder_index(spark, sf_dir, size, curve, max(sizes))
            text = one.rows.select(codec.encode(ORDERS["pseudo"], c).alias("key"), "id", *BOX)
            _, path = scratch.write(text, f"{curve}-{c}-{size}")
            out.append((curve, c, one.n, cost.storage(spark, path)))
    base = {n: b for curve, _, n, b in out if curve == "zorder"}
    return spark.createDataFrame([(*r, round(100 * (1 - r[3] / base[r[2]]), 3)) for r in out], "curve string, codec string, n bigint, stored_bytes bigint, gain_pct double")


def displacement_grid(spark: SparkSession, sf_dir: str) -> DataFrame:
    """Mean overlap over the drawn queries by k, rows and displacement."""
    asked = q600(spark, sf_dir)
    return _displacement(spark, sf_dir, asked, (10, 20, 40), (2, 4))


def displacement_grid_wide(spark: SparkSession, sf_dir: str) -> DataFrame:
    """The same for all k of the published rectangle."""
    return _displacement(spark, sf_dir, q600(spark, sf_dir), SHIFT_KS, (2, 4))


def _displacement(spark: SparkSession, sf_dir: str, asked: DataFrame, ks: tuple[int, ...], factors: tuple[int, ...], real: DataFrame | None = None) -> DataFrame:
    """One scan at the largest width for each p; smaller widths are parts of it (exact, as re-ranking is by the original distance)."""
    real = (truth(spark, sf_dir) if real is None else real).select("qid", "id", F.col("rnk").alias("true_rank"))
    hilbert = box_index(spark, sf_dir, "order", "hilbert")
    parts = []
    for p in SHIFTS:
        probes = displace.boxes(asked, p) if p else displace.boxes(asked, 0).where("probe_id = 0")
        placed = probe.locate(hilbert, hilbert.keyed(probes, displace.D_BOX))
        most = max(ks) * max(factors)
        span = F.struct((F.col("place") - most // 2).alias("lo"), (F.col("place") + most - most // 2).alias("hi"), F.col("place").alias("place"))
        met = probe.scan(hilbert, placed.groupBy("qid", *probe.Q_BOX).agg(F.sort_array(F.collect_set(span)).alias("spans"))).select("qid", "id", "pos", "spans").join(real, ["qid", "id"])
        cells = [(k, k * f) for k in ks for f in factors]
        hits = met.groupBy("qid").agg(*(F.count_if((F.col("true_rank") <= k) & F.expr(f"exists(spans, s -> pos >= s.place - {r // 2} and pos < s.place + {r - r // 2})")).alias(f"h{k}_{r}") for k, r in cells))
        wide = asked.select("qid").join(hits, "qid", "left")
        rows = F.explode(F.array(*(F.struct(F.lit(k).alias("k"), F.lit(r).alias("scan_rows"), (F.coalesce(f"h{k}_{r}", F.lit(0)) * 100.0 / k).alias("overlap")) for k, r in cells)))
        parts.append(wide.select(F.lit(p).alias("p"), rows.alias("c")).select("p", "c.*"))
    every = reduce(DataFrame.unionByName, parts)
    return every.groupBy("k", "scan_rows", "p").agg(F.round(F.avg("overlap"), 6).alias("avg_overlap"))


def published_rectangle(spark: SparkSession, sf_dir: str) -> DataFrame:
    """The published query rectangle on the real-like set: k, rows, p, overlap with the exact answer."""
    asked = spark.createDataFrame([(0, *PUBLISHED)], "qid bigint, " + ", ".join(f"{c} double" for c in probe.Q_BOX))
    real = Scratch(spark, "truth").keep(exact.brute_topk(box_set(spark, sf_dir, "order"), asked, max(SHIFT_KS)), "published")
    return _displacement(spark, sf_dir, asked, SHIFT_KS, (2, 4), real).withColumnRenamed("avg_overlap", "overlap")


def _texts(spark: SparkSession, sf_dir: str, name: str = "order") -> DataFrame:
    return box_index(spark, sf_dir, name, "hilbert").rows.select("shard", "id", *BOX, "pos", codec.encode(ORDERS[name], "base10").alias("key10"))


def recipe(spark: SparkSession, sf_dir: str, name: str = "order") -> shorten.Recipe:
    return _once(spark, sf_dir, ("recipe", name), lambda: shorten.fit(_texts(spark, sf_dir, name)))


def shorten_recipe(spark: SparkSession, sf_dir: str) -> DataFrame:
    rows = [(n, *r) for n in ("order", "pseudo") for r in recipe(spark, sf_dir, n).rows()]
    return spark.createDataFrame(rows, "box_set string, step int, action string, detail string, key_len int")


def shorten_roundtrip(spark: SparkSession, sf_dir: str) -> DataFrame:
    """id, key10, short_key of the real-like set."""
    return shorten.apply(_texts(spark, sf_dir), recipe(spark, sf_dir)).select("id", "key10", "short_key")


def probe_short_keys(spark: SparkSession, sf_dir: str) -> DataFrame:
    """The 600 queries answered in the order of the short keys: the same as with full keys."""
    from pyspark.sql import Window

    short = shorten.apply(_texts(spark, sf_dir), recipe(spark, sf_dir)).withColumn("n", F.col("short_key").cast("bigint"))
    # the short keys sort as the full ones do, so the stored order is theirs as well; places follow from counts of smaller keys
    w = Window.partitionBy("shard").orderBy("n").rangeBetween(Window.unboundedPreceding, -1)
    offsets = {f["shard"]: f["first"] for f in box_index(spark, sf_dir, "order", "hilbert").fences}
    first = spark.createDataFrame(list(offsets.items()), "shard int, first bigint")
    placed = short.withColumn("smaller", F.count("*").over(w)).join(F.broadcast(first), "shard").withColumn("place", F.col("first") + F.col("smaller"))
    asked = q600(spark, sf_dir).join(placed.select(F.col("id").alias("qid"), "place"), "qid")
    spans = asked.withColumn("spans", F.expr("array(named_struct('lo', place - 10, 'hi', place + 10, 'place', place))")).drop("place")
    pool = probe.scan(box_index(spark, sf_dir, "order", "hilbert"), spans).withColumn("dist2", ms.dist2())
    return probe.ranked(pool, 10).select("qid", "id", "dist2", F.sqrt("dist2").alias("dist"), "rnk")


def adaptive_probe(spark: SparkSession, sf_dir: str) -> DataFrame:
    return adaptive.topk_width(box_index(spark, sf_dir, "order", "hilbert"), q600(spark, sf_dir), 10)


def adaptive_displacement(spark: SparkSession, sf_dir: str) -> DataFrame:
    return adaptive.topk_displacement(box_index(spark, sf_dir, "order", "hilbert"), q600(spark, sf_dir), 10)


#: The two published indexes.
TEXT_KEYS = (("zorder", "base2"), ("hilbert", "base10"))


def text_index(spark: SparkSession, sf_dir: str, base: index.BoxIndex, name: tuple, codec_name: str, short: shorten.Recipe | None = None) -> textindex.TextIndex:
    return _once(spark, sf_dir, ("text index", *name, codec_name, short is not None), lambda: textindex.build(base, codec_name, short))


def probe_regions_text(spark: SparkSession, sf_dir: str, ks: tuple[int, ...] = (100, 800)) -> DataFrame:
    """curve, codec, k, qid, id, dist2, rnk: the regions asked of tables of text keys, one for each published index of the pseudo set."""
    parts = []
    for curve, c in TEXT_KEYS:
        table = text_index(spark, sf_dir, box_index(spark, sf_dir, "pseudo", curve), ("pseudo", curve), c)
        for qid, box in REGIONS.items():
            for k in ks:
                parts.append(textindex.topk(table, box, k).select(F.lit(curve).alias("curve"), F.lit(c).alias("codec"), F.lit(k).alias("k"), F.lit(qid).cast("long").alias("qid"), "id", "dist2", "rnk"))
    return reduce(DataFrame.unionByName, parts)


def ladder_recipe(spark: SparkSession, sf_dir: str, n: int, most: int = max(LADDER)) -> shorten.Recipe:
    rows = ladder_index(spark, sf_dir, n, "hilbert", most).rows
    return _once(spark, sf_dir, ("ladder recipe", most, n), lambda: shorten.fit(rows.select("shard", codec.encode(ORDERS["pseudo"], "base10").alias("key10"))))


def short_keys_ladder(spark: SparkSession, sf_dir: str, sizes: tuple[int, ...] = LADDER) -> DataFrame:
    """n, key_bytes, short_bytes, stored_bytes, short_stored_bytes, gain_pct: what shortened keys save on each size of the pseudo ladder, in characters and in three stored copies of the tables."""
    out = []
    for n in sizes:
        one, found = ladder_index(spark, sf_dir, n, "hilbert", max(sizes)), ladder_recipe(spark, sf_dir, n, max(sizes))
        tables = [text_index(spark, sf_dir, one, ("ladder", max(sizes), n, "hilbert"), "base10", r) for r in (None, found)]
        kept = [cost.storage(spark, t.path) for t in tables]
        length = found.lengths[-1] if found.lengths else found.width
        out.append((one.n, one.n * found.width, one.n * length, *kept, round(100 * (1 - length / found.width), 3)))
    return spark.createDataFrame(out, "n bigint, key_bytes bigint, short_bytes bigint, stored_bytes bigint, short_stored_bytes bigint, gain_pct double")


def key_generation(spark: SparkSession, sf_dir: str) -> DataFrame:
    """curve, n, seconds: how long the keys of the real-like set take to be made, by curve; boxes are read, keys are thrown away."""
    boxes, spec = box_set(spark, sf_dir, "order"), GridSpec.identity(ORDERS["order"])
    n = boxes.count()
    out = []
    for curve in ("hilbert", "zorder", "primelog"):
        made = lambda c=curve: index.keyed(boxes.select("id", *BOX), spec, c).select("key_hi", "key_lo")
        cost.time_build(made)
        out.append((curve, n, cost.time_probe(made, 3)))
    return spark.createDataFrame(out, "curve string, n bigint, seconds double")


def region_queries(spark: SparkSession) -> DataFrame:
    return spark.createDataFrame([(i, *r) for i, r in REGIONS.items()], "qid bigint, " + ", ".join(f"{c} bigint" for c in probe.Q_BOX))


def probe_regions(spark: SparkSession, sf_dir: str, k: int = 100) -> DataFrame:
    return probe.topk_batch(box_index(spark, sf_dir, "pseudo", "hilbert"), region_queries(spark), k)


def probe_regions_ladder(spark: SparkSession, sf_dir: str, ks: tuple[int, ...] = PROBE_KS, sizes: tuple[int, ...] = LADDER) -> DataFrame:
    """k, qid, id, dist2, dist, rnk: each region and k on the largest set of the pseudo ladder."""
    one = ladder_index(spark, sf_dir, max(sizes), "hilbert", max(sizes))
    return reduce(DataFrame.unionByName, [probe.topk_batch(one, region_queries(spark), k).select(F.lit(k).alias("k"), "qid", "id", "dist2", "dist", "rnk") for k in ks])
