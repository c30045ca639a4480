import numpy as np
import pytest
from hypothesis import given, settings
from hypothesis import strategies as st

from boxcurve.functions import codec, curves
from boxcurve.operators import shorten
from boxcurve.operators.exact import Tree
from boxcurve.operators.grid import order_for


def one(curve, cells, order):
    hi, lo = curves.key_of(curve, [np.array([c]) for c in cells], order)
    return curves.as_int(hi[0], lo[0])


def test_published_values():
    assert f"{318002:b}" == "1001101101000110010" and order_for(318002) == 19 and order_for(965) == 10
    assert one("hilbert", (314583, 232780, 314898, 233081), 19) == 59118266627987739590792
    assert one("hilbert", (314582, 232779, 314898, 233081), 19) == 59118266627987739594614
    assert one("zorder", (314582, 232779, 314898, 233081), 19) == 48809652754072416770277
    assert float(curves.primelog_value(314582, 232779, 314898, 233081)) == pytest.approx(268210.2335256357, abs=1e-9)


@pytest.mark.parametrize("key,cells", [(59118266407538384051197, (315178, 232872, 315541, 233208)), (59118270076213878661326, (317497, 233042, 317888, 233435))])
def test_published_keys_decode(key, cells):
    hi, lo = curves.halves(key)
    assert tuple(int(x[0]) for x in curves.hilbert_cells([hi], [lo], 19)) == cells


@pytest.mark.parametrize("curve", ["hilbert", "zorder"])
def test_all_cells_of_a_small_grid(curve):
    g = np.array(np.meshgrid(*[range(4)] * 4, indexing="ij")).reshape(4, -1)
    hi, lo = curves.key_of(curve, list(g), 2)
    assert sorted(lo) == list(range(256)) and not hi.any()
    steps = np.abs(np.diff(g[:, np.argsort(lo)], axis=1)).sum(0)
    assert (steps == 1).all() == (curve == "hilbert")


@settings(max_examples=60, deadline=None)
@given(st.integers(1, 24), st.data())
def test_decoding_undoes_encoding(order, data):
    cells = [data.draw(st.integers(0, (1 << order) - 1)) for _ in range(4)]
    for encode, decode in ((curves.hilbert_key, curves.hilbert_cells), (curves.zorder_key, curves.zorder_cells)):
        assert [int(x[0]) for x in decode(*encode([np.array([c]) for c in cells], order), order)] == cells


@settings(max_examples=60, deadline=None)
@given(st.lists(st.integers(0, (1 << 76) - 1), min_size=2, max_size=6, unique=True))
def test_codecs_sort_as_numbers(keys):
    for c in codec.CODECS:
        texts = [codec.encode_int(k, 19, c) for k in sorted(keys)]
        assert texts == sorted(texts) and len({len(t) for t in texts}) == 1


def test_codecs_in_spark(spark):
    from pyspark.sql import functions as F

    keys = [0, 1, 59118266627987739590792, (1 << 76) - 1, 1 << 38, (1 << 38) - 1]
    df = spark.createDataFrame([(i, *curves.halves(k)) for i, k in enumerate(keys)], "i int, key_hi bigint, key_lo bigint")
    rows = df.select("i", *(codec.encode(19, c).alias(c) for c in codec.CODECS)).orderBy(F.col("i")).collect()
    for r, k in zip(rows, keys, strict=True):
        for c in codec.CODECS:
            got = bytes(r[c]) if c == "binary" else r[c]
            assert got == codec.encode_int(k, 19, c)


def test_shortening_chain(spark):
    low, high = "59118266407538384051197", "59118270076213878661326"
    keys = spark.createDataFrame([(0, low), (0, high)], "shard int, key10 string")
    recipe = shorten.fit(keys, max_primes=4, max_rounds=1)
    assert recipe.steps[0] == ("strip", "591182") and [d for a, d in recipe.steps[1:]] == [2, 3, 5, 7]
    again = shorten.fit(keys, max_primes=4)
    assert [again.apply_query(x) for x in (low, high)] == ["16226373257387", "33696256565054"]
    assert [r["short_key"] for r in shorten.apply(keys, again).orderBy("key10").collect()] == ["16226373257387", "33696256565054"]
    short = {r["key10"]: r["short_key"] for r in shorten.apply(keys, recipe).collect()}
    assert short == {low: "316226373257387", high: "333696256565054"}
    assert shorten.common_prefix(short[low], short[high]) == "3"
    assert recipe.apply_query(low) == short[low] and [r[3] for r in recipe.rows()] == [23, 17, 17, 17, 16, 15]


def test_shortening_of_long_keys(spark):
    """Keys that keep more than 18 digits are divided too, exactly."""
    rng = np.random.default_rng(4)
    values = sorted({int(a) * 10**12 + int(b) for a, b in zip(rng.integers(3 * 10**10, 66 * 10**9, 400), rng.integers(0, 10**12, 400), strict=True)})
    values = [v + 10**22 * 3 for v in values]
    keys = spark.createDataFrame([(i // 150, str(v)) for i, v in enumerate(values)], "shard int, key10 string")
    recipe = shorten.fit(keys)
    assert recipe.lengths[0] > shorten.MOST_DIGITS and sum(a == "divide" for a, _ in recipe.steps) >= 3
    want = {str(v): recipe.apply_query(str(v)) for v in values}
    got = {r["key10"]: r["short_key"] for r in shorten.apply(keys, recipe).collect()}
    assert got == want and len(set(got.values())) == len(values) and sorted(got, key=got.get) == sorted(got)
    now, width = values, 23
    for (action, detail), n in zip(recipe.steps, recipe.lengths, strict=True):
        now, width = ([int(str(v).zfill(width)[len(detail) :]) for v in now], n) if action == "strip" else ([-(-v // detail) for v in now], n)
    assert [str(v).zfill(width) for v in now] == [want[str(v)] for v in values]


def test_tree_equals_all_distances():
    rng = np.random.default_rng(3)
    points = rng.integers(0, 30, (500, 4)).astype(float)
    tree = Tree(np.arange(500), points, 16)
    for q in points[:20]:
        d = ((points - q) ** 2).sum(1)
        best = np.lexsort((np.arange(500), d))[:12]
        assert tree.nearest(q, 12) == [(d[i], i) for i in best]
    assert Tree(np.arange(0), points[:0], 16).nearest(points[0], 3) == []
