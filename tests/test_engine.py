import pytest
from pyspark.sql import functions as F

from boxcurve import workloads as wl
from boxcurve.functions import codec
from boxcurve.functions import measures as ms
from boxcurve.operators import cost, displace, exact, index, probe, shorten, textindex, windowq
from boxcurve.operators.grid import BOX, GridSpec
from boxcurve.plans import shape
from boxcurve.sources import boxes as bx

MICRO = [(1, 0, 0, 3, 3), (2, 0, 0, 3, 3), (3, 5, 5, 5, 5), (4, 0, 0, 15, 15), (5, 4, 4, 8, 8), (6, 8, 8, 12, 12), (7, 1, 0, 3, 4), (8, 14, 1, 15, 2)]


@pytest.fixture(scope="module")
def micro(spark):
    return spark.createDataFrame(MICRO, "id bigint, xmin bigint, ymin bigint, xmax bigint, ymax bigint")


@pytest.fixture(scope="module")
def micro_index(micro):
    return index.build(micro, GridSpec.identity(4), "hilbert", shards=3)


def near(box, k):
    d = sorted((sum((a - b) ** 2 for a, b in zip(box, m[1:], strict=True)), m[0]) for m in MICRO)
    return d[:k]


def test_wide_scans_are_exact(micro_index):
    for box in ((0, 0, 3, 3), (9, 9, 9, 9), (14, 0, 15, 2), (100, 100, 200, 200), (0, 0, 0, 0)):
        got = [(r["dist2"], r["id"]) for r in probe.topk(micro_index, box, 5, rows=16).orderBy("rnk").collect()]
        assert got == near(box, 5)
    assert probe.topk(micro_index, (0, 0, 3, 3), 20, rows=40).count() == 8


def test_batch_equals_single(spark, micro, micro_index):
    asked = probe.as_queries(micro)
    batch = {}
    for r in probe.topk_batch(micro_index, asked, 3, rows=4).collect():
        batch.setdefault(r["qid"], []).append((r["rnk"], r["id"], r["dist2"]))
    for m in MICRO:
        single = [(r["rnk"], r["id"], r["dist2"]) for r in probe.topk(micro_index, m[1:], 3, rows=4).collect()]
        assert sorted(batch[m[0]]) == sorted(single)


@pytest.mark.parametrize("k, rows", [(5, 5), (3, 4), (2, 9)])
def test_batch_equals_single_without_self(micro, micro_index, k, rows):
    """The stored query box makes room for another row, also among equal keys, with and without displaced probes."""
    asked = probe.as_queries(micro)
    for batch, single in (
        (probe.topk_batch(micro_index, asked, k, rows=rows, include_self=False), lambda m: probe.topk(micro_index, m[1:], k, rows=rows, skip_id=m[0])),
        (displace.topk_batch(micro_index, asked, k, 30, rows=rows, include_self=False), lambda m: displace.topk_single(micro_index, m[1:], k, 30, rows=rows, skip_id=m[0])),
        (displace.topk_batch(micro_index, asked, k, 30, rows=rows), lambda m: displace.topk_single(micro_index, m[1:], k, 30, rows=rows)),
    ):
        found = {m[0]: [] for m in MICRO}
        for r in batch.collect():
            found[r["qid"]].append((r["rnk"], r["id"], r["dist2"]))
        for m in MICRO:
            assert sorted(found[m[0]]) == sorted((r["rnk"], r["id"], r["dist2"]) for r in single(m).collect())
    got = probe.topk_batch(micro_index, asked, 5, rows=5, include_self=False).groupBy("qid").count().collect()
    assert min(r["count"] for r in got) >= 2 and max(r["count"] for r in got) == 5


def test_single_reads_little(spark, sf):
    """A probe of a large shard asks for the positions of its scan and a block more."""
    one = index.build(wl.box_set(spark, sf, "pseudo"), GridSpec.identity(10), "hilbert", shards=1)
    for box in ((205, 905, 212, 915), (0, 0, 0, 0), (900, 900, 900, 900)):
        low, high = one.bounds(one.key(box))
        assert 0 <= high - low <= index.BLOCK and low <= one.rows.where((F.col("key_hi") < one.key(box)[0]) | ((F.col("key_hi") == one.key(box)[0]) & (F.col("key_lo") < one.key(box)[1]))).count() <= high
    pushed = shape.pushed_filters(probe.topk(one, (205, 905, 212, 915), 5))
    assert "GreaterThanOrEqual(pos," in pushed and "LessThan(pos," in pushed


def test_text_keys_answer_alike(spark, sf):
    """Tables of text keys in base 2, base 10 and shortened give the answers of the box index."""
    one = index.build(wl.box_set(spark, sf, "pseudo"), GridSpec.identity(10), "hilbert", shards=4)
    recipe = shorten.fit(one.rows.select("shard", codec.encode(10, "base10").alias("key10")))
    tables = [textindex.build(one, "base2"), textindex.build(one, "base10"), textindex.build(one, "base10", recipe)]
    for box in (*wl.REGIONS.values(), (0, 0, 0, 0), (1000, 1000, 1000, 1000)):
        for k in (7, 300):
            want = [(r["id"], r["dist2"], r["rnk"]) for r in probe.topk(one, box, k).collect()]
            for table in tables:
                assert [(r["id"], r["dist2"], r["rnk"]) for r in textindex.topk(table, box, k).collect()] == want


def test_exact_methods_agree(spark, sf):
    boxes, asked = wl.box_set(spark, sf, "order"), wl.drawn(wl.box_set(spark, sf, "order"), 40)
    key = lambda d: sorted((r["qid"], r["rnk"], r["id"], r["dist2"]) for r in d.collect())
    assert key(exact.brute_topk(boxes, asked, 7)) == key(exact.tree_topk(boxes.repartition(3), asked, 7, leaf_size=8))


def test_more_rows_and_more_probes_never_hurt(spark, sf):
    boxes, hilbert = wl.box_set(spark, sf, "order"), wl.box_index(spark, sf, "order", "hilbert")
    asked = wl.drawn(boxes, 60).cache()
    truth = exact.brute_topk(boxes, asked, 10).cache()
    mean = lambda found: ms.overlap(found, truth, 10).agg(F.avg("overlap")).first()[0]
    narrow, wide = mean(probe.topk_batch(hilbert, asked, 10, 1)), mean(probe.topk_batch(hilbert, asked, 10, 4))
    moved = mean(displace.topk_batch(hilbert, asked, 10, 10, 1))
    assert narrow <= wide and narrow <= moved
    everything = displace.topk_batch(hilbert, asked, 10, 10, 1, per_probe_keep="all").select("qid", "id").exceptAll(displace.topk_batch(hilbert, asked, 10, 10, 1).select("qid", "id"))
    assert everything.count() == 0
    assert displace.topk_batch(hilbert, asked, 10, 10, 1, trim_by="own").count() == 600


def test_index_is_sound_and_pruned(spark, sf):
    one = index.build(wl.box_set(spark, sf, "order"), GridSpec.identity(19), "zorder", shards=6)
    assert index.verify(one) == [] and one.n == wl.box_set(spark, sf, "order").count() and len(one.fences) == 6
    again = index.read(spark, one.path)
    assert again.fences == one.fences and again.spec == one.spec
    box = tuple(wl.box_set(spark, sf, "order").orderBy("id").first()[c] for c in BOX)
    plan = probe.topk(one, box, 5)
    assert "key_hi" in shape.pushed_filters(plan) and 1 <= len(cost.shards_read(plan)) <= 3
    probe_columns = shape.read_columns(probe.topk_batch(one, wl.drawn(wl.box_set(spark, sf, "order"), 5), 5))
    assert "gx1" not in probe_columns
    assert windowq.select(one, (0, 0, 1, 1)).count() == 0


def test_appends_are_probed_and_compacted(spark, micro):
    base = index.build(micro.where("id <= 4"), GridSpec.identity(4), "hilbert", shards=1)
    index.append(base, micro.where("id > 4"), shards=1)
    got = [(r["dist2"], r["id"]) for r in probe.topk(base, (8, 8, 12, 12), 3, rows=16).orderBy("rnk").collect()]
    assert got == near((8, 8, 12, 12), 3)
    assert index.compact(base, shards=2).n == 8


def test_empty_and_invalid_boxes(spark, micro):
    rows = [(1, 0, 0, 1, 1), (2, 5, 0, 1, 1), (3, None, 0, 1, 1)]
    df = spark.createDataFrame(rows, micro.schema)
    good, bad = bx.split_valid(df)
    assert [r["id"] for r in good.collect()] == [1] and bad.count() == 2
    swapped, nulls = bx.split_valid(df, normalize=True)
    assert {(r["id"], r["xmin"], r["xmax"]) for r in swapped.collect()} == {(1, 0, 1), (2, 1, 5)} and nulls.count() == 1


def test_jaccard(spark):
    df = spark.createDataFrame([(0, 0, 2, 2, 1, 1, 3, 3), (1, 1, 1, 1, 1, 1, 1, 1)], ", ".join(f"{p}{c} bigint" for p in ("", "q_") for c in BOX))
    assert [round(r[0], 4) for r in df.select(ms.jaccard_percent()).collect()] == [14.2857, 100.0]
    assert ms.gain(8.4, 2.6, "time") == pytest.approx(3.23, abs=0.01) and ms.gain(86.8, 54.6, "storage") == pytest.approx(37.1, abs=0.05)


def test_overlapping_pairs(micro):
    got = {(r["a"], r["b"]) for r in windowq.overlapping_pairs(micro, 4, 4).collect()}
    meets = lambda m, n: m[1] <= n[3] and n[1] <= m[3] and m[2] <= n[4] and n[2] <= m[4]
    assert got == {(m[0], n[0]) for m in MICRO for n in MICRO if m[0] < n[0] and meets(m, n)}


@pytest.mark.parametrize("part", [1, 7, 2048])
def test_overlapping_pairs_of_odd_boxes(spark, part):
    """Shared ids, null and inverted boxes, negative cells, crowded cells dealt out to parts: each pair as often as it occurs."""
    import random
    from collections import Counter

    r = random.Random(part)
    rows = [(None, 0, 0, 5, 5), (900, None, 0, 5, 5), (901, 0, 0, None, 3)]
    for i in range(120):
        x, y = r.randint(-9, 12), r.randint(-9, 12)
        rows.append((r.choice([i, i, i, 7]), x, y, x + r.randint(-4, 12), y + r.randint(-4, 12)))
    whole = [m for m in rows if None not in m]
    want = Counter((m[0], n[0]) for m in whole for n in whole if m[0] < n[0] and m[1] <= n[3] and n[1] <= m[3] and m[2] <= n[4] and n[2] <= m[4])
    df = spark.createDataFrame(rows, "id bigint, xmin bigint, ymin bigint, xmax bigint, ymax bigint")
    assert Counter(tuple(p) for p in windowq.overlapping_pairs(df, 4, 5, part).collect()) == want


def test_pairs_of_one_cell_are_many_tasks(spark):
    """All boxes meet in one cell: no task makes half of the pairs, where tables are too large to broadcast."""
    n = 5000
    before = spark.conf.get("spark.sql.autoBroadcastJoinThreshold")
    df = spark.range(n).select("id", *(F.lit(v).cast("bigint").alias(c) for c, v in zip(BOX, (0, 1, 7, 1500), strict=True)))
    try:
        spark.conf.set("spark.sql.autoBroadcastJoinThreshold", "-1")
        made = [r["count"] for r in windowq.overlapping_pairs(df, 4, 400).groupBy(F.spark_partition_id()).count().collect()]
    finally:
        spark.conf.set("spark.sql.autoBroadcastJoinThreshold", before)
    assert sum(made) == n * (n - 1) // 2 and max(made) < sum(made) / 2


def test_ladder_of_sizes(spark, sf):
    from boxcurve import workloads as wl
    from boxcurve.sources import boxes as bx

    n = spark.read.parquet(f"{sf}/lineitem.parquet").count()
    sizes = (n // 2, n, 2 * n + 100)
    rows = bx.pseudo_ladder(spark, sf, max(sizes)).orderBy("place").collect()
    assert [r["place"] for r in rows] == list(range(max(sizes))) and len({r["id"] for r in rows}) == max(sizes)
    for k in range(3):
        want = sorted((tuple(r) for r in bx.pseudo_boxes(spark, sf, k).collect()))[: max(sizes) - k * n]
        assert [tuple(r)[:5] for r in rows[k * n : (k + 1) * n]] == want
    kinds = [("zorder", "base2", 40), ("hilbert", "base10", 13)]
    got = [tuple(r) for r in wl.storage_grid(spark, sf, sizes).collect()]
    assert [r[:3] for r in got] == [(c, e, s) for s in sizes for c, e, _ in kinds]
    for a, b in zip(got[::2], got[1::2]):
        assert a[4] == 0 and b[4] == round(100 * (1 - b[3] / a[3]), 3) and 0 < b[3] < a[3]
    assert [tuple(r) for r in wl.key_bytes_ladder(spark, sf, sizes).collect()] == [(c, e, s, s * w) for s in sizes for c, e, w in kinds]
    assert wl.LADDER == (100_000, 200_000, 400_000, 800_000, 1_200_000)


def test_regions_by_k_and_size(spark, sf):
    import bench
    from boxcurve import workloads as wl
    from boxcurve.operators import probe

    sizes = (3000, 9000)
    rows = wl.probe_regions_ladder(spark, sf, sizes=sizes).collect()
    n = {(r["k"], r["qid"]): 0 for r in rows}
    for r in rows:
        n[r["k"], r["qid"]] += 1
    assert set(n) == {(k, r) for k in (100, 200, 400, 800, 1600, 3200, 6400, 12800) for r in wl.REGIONS} and all(n[k, r] == k for k, r in n if k <= 800)
    one = wl.ladder_index(spark, sf, 9000, "hilbert", 9000)
    for k in (100, 1600):
        want = [(r["id"], r["dist2"]) for r in probe.topk(one, wl.REGIONS[2], k).orderBy("rnk").collect()]
        assert [(r["id"], r["dist2"]) for r in sorted(rows, key=lambda r: r["rnk"]) if (r["k"], r["qid"]) == (k, 2)] == want
    seen, asked = {}, []
    timed = wl.cost.time_probe
    try:
        wl.cost.time_probe = lambda query, repeats=25: asked.append(repeats) or 0.0
        bench.latency(spark, seen, sf, sizes)
    finally:
        wl.cost.time_probe = timed
    assert len(seen) == 2 * (4 * 8 + 2) + 2 + 4 and set(asked) == {25} and {"probe_zorder_n3000_r1_k6400", "short_keys_hilbert_n9000_r1_k12800", "box_index_hilbert_n9000_r1_k100"} <= set(seen)


def test_displacement_of_every_k(spark, sf):
    import __spark_entry__ as entry
    from boxcurve import workloads as wl
    from boxcurve.functions import measures as ms
    from boxcurve.operators import displace, exact

    assert wl.truth(spark, sf).agg({"rnk": "max"}).first()[0] == 160 and "displacement_grid_wide" in entry.queries()
    assert entry.queries()["exact_topk"](spark, sf).agg({"rnk": "max"}).first()[0] == 40
    asked = wl.q600(spark, sf).orderBy("qid").limit(12).cache()
    grid = {(r["k"], r["scan_rows"], r["p"]): r["avg_overlap"] for r in wl._displacement(spark, sf, asked, wl.SHIFT_KS, (2, 4)).collect()}
    assert set(grid) == {(k, k * f, p) for k in (10, 20, 40, 80, 160) for f in (2, 4) for p in (0, 5, 10, 20, 40)}
    real = exact.brute_topk(wl.box_set(spark, sf, "order"), asked, 160).cache()
    for k, f, p in ((80, 2, 0), (160, 4, 10)):
        found = displace.topk_batch(wl.box_index(spark, sf, "order", "hilbert"), asked, k, p, f)
        assert grid[k, k * f, p] == pytest.approx(ms.overlap(found, real, k).agg({"overlap": "avg"}).first()[0], abs=1e-5)
