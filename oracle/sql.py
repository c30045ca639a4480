"""The catalog's queries in DuckDB SQL, built from shared common table expressions.

Written apart from the Spark forms: curves are chains of arithmetic over columns, places are
counts of smaller keys, and exact answers are cross joins.
"""

from __future__ import annotations

import math

#: name -> (SQL, names that it uses).  Rendered in order of use.
PARTS: dict[str, tuple[str, tuple[str, ...]]] = {}

BOX = ("xmin", "ymin", "xmax", "ymax")
_DAY = "date_diff('day', DATE '1995-01-01', {}::DATE)"


def _part(name: str, sql: str, *uses: str) -> None:
    PARTS[name] = (sql, uses)


def render(final: str, *uses: str) -> str:
    done: list[str] = []

    def visit(name: str) -> None:
        if name not in done:
            for x in PARTS[name][1]:
                visit(x)
            done.append(name)

    for x in uses:
        visit(x)
    return "WITH " + ",\n".join(f"{n} AS MATERIALIZED ({PARTS[n][0]})" for n in done) + "\n" + final if done else final


def _cents(x: str) -> str:
    return f"floor(({x}) * 100 + 0.5)::BIGINT"


def _rescaled(raw: str) -> str:
    def stretch(c: str, axis: str, to: tuple[int, int]) -> str:
        span = f"greatest({axis}1 - {axis}0, 1)"
        return f"({to[0]} + (2 * ({c} - {axis}0) * {to[1] - to[0]} + {span}) // (2 * {span}))::BIGINT AS {c}"

    x, y = (314272, 318002), (232467, 236056)
    return (
        f"SELECT id, {stretch('xmin', 'x', x)}, {stretch('ymin', 'y', y)}, {stretch('xmax', 'x', x)}, {stretch('ymax', 'y', y)} FROM {raw}, "
        f"(SELECT min(xmin) x0, max(xmax) x1, min(ymin) y0, max(ymax) y1 FROM {raw})"
    )


# --- box sets
_part(
    "order_raw",
    f"SELECT l_orderkey id, min(x) xmin, min(y) ymin, max(x) xmax, max(y) ymax FROM (SELECT l_orderkey, {_DAY.format('l_shipdate')} x, {_cents('l_extendedprice')} y FROM lineitem) GROUP BY 1",
)
_part("order_boxes", _rescaled("order_raw"), "order_raw")
_part(
    "vector_raw",
    "SELECT vec_id id, floor((e0 - hx) * 1000000 + 0.5)::BIGINT xmin, floor((e1 - hy) * 1000000 + 0.5)::BIGINT ymin, floor((e0 + hx) * 1000000 + 0.5)::BIGINT xmax, floor((e1 + hy) * 1000000 + 0.5)::BIGINT ymax "
    "FROM (SELECT vec_id, embedding[1]::DOUBLE e0, embedding[2]::DOUBLE e1, abs(embedding[3]::DOUBLE) * 0.15::DOUBLE hx, abs(embedding[4]::DOUBLE) * 0.15::DOUBLE hy FROM embeddings)",
)
_part("vector_boxes", _rescaled("vector_raw"), "vector_raw")
_part(
    "pseudo_boxes",
    "SELECT ('0x' || substr(md5(concat_ws('|', l_orderkey, l_linenumber, l_partkey, l_suppkey, " + _cents("l_extendedprice") + ", " + _DAY.format("l_shipdate") + ")), 1, 15))::BIGINT id, "
    "least(a, b) + 200 xmin, least(c, d) + 900 ymin, greatest(a, b) + 200 xmax, greatest(c, d) + 900 ymax FROM (SELECT *, l_orderkey % 41 a, (l_partkey * 7) % 41 b, (l_suppkey * 13 + l_linenumber * 29) % 66 c, (l_quantity::BIGINT * 17 + l_orderkey) % 66 d FROM lineitem)",
)
_part("talk_boxes", "SELECT conv_id id, min(turn) xmin, min(length(text)) ymin, max(turn) xmax, max(length(text)) ymax FROM conversations GROUP BY 1")
_part("event_points", f"SELECT event_id, user_id, ts, event_type, props, (epoch_us(ts) // 1000000 - 1704067200)::BIGINT x, {_cents('value')} y FROM events")
_part(
    "session_boxes",
    "SELECT user_id, min(x) xmin, min(y) ymin, max(x) xmax, max(y) ymax, count(*) n FROM (SELECT *, sum(fresh) OVER (PARTITION BY user_id ORDER BY ts, event_id) s FROM "
    "(SELECT *, CASE WHEN epoch_us(ts) - epoch_us(lag(ts) OVER (PARTITION BY user_id ORDER BY ts, event_id)) < 21600000000 THEN 0 ELSE 1 END fresh FROM event_points)) GROUP BY user_id, s",
    "event_points",
)


# --- curves
def _chain(name: str, source: str, order: int, cells: tuple[str, ...], carry: str, curve: str, *uses: str) -> None:
    """Parts ending in ``name`` with the carried columns and ``key`` HUGEINT."""
    x = [f"x{i}" for i in range(4)]
    last = f"{name}_c"
    _part(last, f"SELECT {carry}, " + ", ".join(f"({c})::BIGINT {v}" for c, v in zip(cells, x, strict=True)) + f" FROM {source}", *uses)
    if curve == "hilbert":
        for level in range(order - 1, 0, -1):
            for i in range(4):
                q, p = 1 << level, (1 << level) - 1
                swap = f"(xor(x0, x{i}) & {p})"
                to = {v: v for v in x}
                to["x0"] = f"CASE WHEN x{i} & {q} <> 0 THEN xor(x0, {p}) ELSE xor(x0, {swap}) END"
                if i:
                    to[f"x{i}"] = f"CASE WHEN x{i} & {q} <> 0 THEN x{i} ELSE xor(x{i}, {swap}) END"
                step = f"{name}_{level}_{i}"
                _part(step, f"SELECT {carry}, " + ", ".join(f"{to[v]} {v}" for v in x) + f" FROM {last}", last)
                last = step
        gray = f"{name}_g"
        _part(gray, f"SELECT {carry}, x0, xor(x1, x0) x1, xor(xor(x2, x1), x0) x2, xor(xor(xor(x3, x2), x1), x0) x3 FROM {last}", last)
        flip = "0"
        for level in range(order - 1, 0, -1):
            flip = f"xor({flip}, CASE WHEN x3 & {1 << level} <> 0 THEN {(1 << level) - 1} ELSE 0 END)"
        flipped = f"{name}_f"
        _part(flipped, f"SELECT {carry}, " + ", ".join(f"xor({v}, f) {v}" for v in x) + f" FROM (SELECT *, {flip} f FROM {gray})", gray)
        last = flipped
    terms = " + ".join(f"(((x{i} >> {level}) & 1)::HUGEINT * {1 << (level * 4 + 3 - i)}::HUGEINT)" for level in range(order) for i in range(4))
    _part(name, f"SELECT {carry}, {terms} AS key FROM {last}", last)


_LOGS = [repr(math.log(p)) for p in (2, 3, 5, 7)]
_PRIMELOG = "((xmin::DOUBLE * {}::DOUBLE + ymin::DOUBLE * {}::DOUBLE + xmax::DOUBLE * {}::DOUBLE + ymax::DOUBLE * {}::DOUBLE) / {}::DOUBLE)".format(*_LOGS, repr(math.log(210)))

for _set, _order in (("order", 19), ("vector", 19), ("pseudo", 10)):
    for _curve in ("hilbert", "zorder"):
        _chain(f"key_{_set}_{_curve}", f"{_set}_boxes", _order, BOX, "id, xmin, ymin, xmax, ymax", _curve, f"{_set}_boxes")
    _part(f"key_{_set}_primelog", f"SELECT *, {_PRIMELOG} AS key FROM {_set}_boxes", f"{_set}_boxes")
    for _curve in ("hilbert", "zorder", "primelog"):
        _part(f"idx_{_set}_{_curve}", f"SELECT *, row_number() OVER (ORDER BY key, id) - 1 pos, min(rn) OVER (PARTITION BY key) place FROM (SELECT *, row_number() OVER (ORDER BY key, id) - 1 rn FROM key_{_set}_{_curve})", f"key_{_set}_{_curve}")
_chain("key_talk", "talk_boxes", 15, BOX, "id, xmin, ymin, xmax, ymax", "zorder", "talk_boxes")

# --- queries, truth, scans
_HASH = "(id * 2654435761 + {}::BIGINT * 715827882) % 4294967296"
for _set in ("order", "vector"):
    _part(f"q600_{_set}", f"SELECT id qid, xmin q_xmin, ymin q_ymin, xmax q_xmax, ymax q_ymax FROM {_set}_boxes ORDER BY {_HASH.format(0)}, id LIMIT 600", f"{_set}_boxes")
_part(
    "q100_order",
    " UNION ALL ".join(f"(SELECT {b} batch, id qid, xmin q_xmin, ymin q_ymin, xmax q_xmax, ymax q_ymax FROM order_boxes ORDER BY {_HASH.format(b)}, id LIMIT 100)" for b in range(6)),
    "order_boxes",
)
_part("asked_order", "SELECT * FROM q600_order UNION SELECT qid, q_xmin, q_ymin, q_xmax, q_ymax FROM q100_order", "q600_order", "q100_order")
_part("asked_vector", "SELECT * FROM q600_vector", "q600_vector")
_D2 = "((xmin - q_xmin) * (xmin - q_xmin) + (ymin - q_ymin) * (ymin - q_ymin) + (xmax - q_xmax) * (xmax - q_xmax) + (ymax - q_ymax) * (ymax - q_ymax))"
for _set in ("order", "vector"):
    _part(
        f"truth_{_set}",
        f"SELECT * FROM (SELECT qid, id, {_D2} dist2, row_number() OVER (PARTITION BY qid ORDER BY {_D2}, id) rnk FROM asked_{_set}, {_set}_boxes) WHERE rnk <= 40",
        f"asked_{_set}",
        f"{_set}_boxes",
    )
    for _curve in ("hilbert", "zorder", "primelog"):
        _part(
            f"scan_{_set}_{_curve}",
            f"SELECT q.qid, i.id, i.pos - p.place rel, {_D2.replace('(xmin', '(i.xmin').replace('(ymin', '(i.ymin').replace('(xmax', '(i.xmax').replace('(ymax', '(i.ymax')} dist2 FROM asked_{_set} q JOIN idx_{_set}_{_curve} p ON p.id = q.qid JOIN idx_{_set}_{_curve} i ON i.pos >= p.place - 80 AND i.pos < p.place + 80",
            f"asked_{_set}",
            f"idx_{_set}_{_curve}",
        )
for _curve in ("hilbert", "zorder"):
    _part(
        f"res_{_curve}",
        f"SELECT * FROM (SELECT qid, id, dist2, sqrt(dist2::DOUBLE) dist, row_number() OVER (PARTITION BY qid ORDER BY dist2, id) rnk FROM scan_order_{_curve} SEMI JOIN q600_order USING (qid) WHERE rel >= -10 AND rel < 10) WHERE rnk <= 10",
        f"scan_order_{_curve}",
        "q600_order",
    )
_part("truth10", "SELECT t.* FROM truth_order t SEMI JOIN q600_order USING (qid) WHERE rnk <= 10", "truth_order", "q600_order")

_CELLS = "(SELECT k, k * f scan_rows FROM (VALUES (10), (20), (40)) a(k), (VALUES (1), (2), (4)) b(f))"


def _overlap(set_: str, curves: tuple[str, ...], asked: str, by: str = "") -> str:
    one = []
    for c in curves:
        one.append(
            f"SELECT curve, qid{', ' + by if by else ''}, k, scan_rows, hits * 100.0::DOUBLE / k overlap FROM (SELECT '{c}' curve, q.qid{', q.' + by if by else ''}, c.k, c.scan_rows, "
            "count(t.id) FILTER (WHERE t.rnk <= c.k AND s.rel >= -(c.scan_rows // 2) AND s.rel < c.scan_rows - c.scan_rows // 2) hits "
            f"FROM {asked} q CROSS JOIN {_CELLS} c LEFT JOIN (scan_{set_}_{c} s JOIN truth_{set_} t ON s.qid = t.qid AND s.id = t.id) ON s.qid = q.qid GROUP BY ALL)"
        )
    return " UNION ALL ".join(one)


_part("over_m2", _overlap("order", ("hilbert", "zorder"), "q600_order"), "q600_order", "scan_order_hilbert", "scan_order_zorder", "truth_order")
_part("over_m2_all", _overlap("order", ("hilbert", "zorder", "primelog"), "q600_order"), "q600_order", "scan_order_hilbert", "scan_order_zorder", "scan_order_primelog", "truth_order")
_part("over_m2_vector", _overlap("vector", ("hilbert", "zorder"), "q600_vector"), "q600_vector", "scan_vector_hilbert", "scan_vector_zorder", "truth_vector")
_part("over_m1", _overlap("order", ("hilbert", "zorder"), "q100_order", "batch"), "q100_order", "scan_order_hilbert", "scan_order_zorder", "truth_order")
_ATTAIN = "avg(CASE WHEN overlap >= threshold THEN 100.0::DOUBLE ELSE 0 END) pct, avg(overlap) avg_overlap"
_STEPS = "(VALUES (70), (80), (90), (100)) th(threshold)"
_part("grid_m2", f"SELECT curve, k, scan_rows, threshold, {_ATTAIN} FROM over_m2, {_STEPS} GROUP BY ALL", "over_m2")

# --- displaced queries
_SHIFT = "(VALUES (0, 0, 0), (1, 1, 1), (2, 1, -1), (3, -1, -1), (4, -1, 1)) sh(probe_id, sx, sy)"


def _moved(queries: str, p: str) -> str:
    dx, dy = f"((q_xmax - q_xmin) * {p} / 100.0)", f"((q_ymax - q_ymin) * {p} / 100.0)"
    return f"SELECT *, q_xmin + sx * {dx} d_xmin, q_ymin + sy * {dy} d_ymin, q_xmax + sx * {dx} d_xmax, q_ymax + sy * {dy} d_ymax FROM {queries}, {_SHIFT}"


_part("moved", _moved("q600_order, (VALUES (0), (5), (10), (20), (40)) pp(p)", "p") + " WHERE p > 0 OR probe_id = 0", "q600_order")
_edge = lambda c: f"greatest(0, least({(1 << 19) - 1}, floor({c} + 0.5)))"
_chain("moved_key", "moved", 19, tuple(_edge(f"d_{c}") for c in BOX), "qid, p, probe_id", "hilbert", "moved")
_part("steps_hilbert", "SELECT key, max(pos) + 1 upto FROM idx_order_hilbert GROUP BY key", "idx_order_hilbert")
_part("moved_place", "SELECT m.qid, m.p, m.probe_id, coalesce(s.upto, 0) place FROM moved_key m ASOF LEFT JOIN steps_hilbert s ON m.key > s.key", "moved_key", "steps_hilbert")
_part(
    "moved_hits",
    "SELECT m.qid, m.p, i.id, t.rnk, i.pos - m.place rel FROM moved_place m JOIN truth_order t ON t.qid = m.qid JOIN idx_order_hilbert i ON i.id = t.id WHERE i.pos >= m.place - 80 AND i.pos < m.place + 80",
    "moved_place",
    "truth_order",
    "idx_order_hilbert",
)
_part(
    "moved_best",
    f"SELECT * FROM (SELECT *, row_number() OVER (PARTITION BY p, qid ORDER BY dist2, id) rnk FROM (SELECT DISTINCT m.p, m.qid, i.id, {_D2} dist2 FROM moved_place m JOIN q600_order q ON q.qid = m.qid JOIN idx_order_hilbert i ON i.pos >= m.place - 10 AND i.pos < m.place + 10)) WHERE rnk <= 10",
    "moved_place",
    "q600_order",
    "idx_order_hilbert",
)

# --- regions on the pseudo set
_part("regions", "SELECT * FROM (VALUES (1, 205, 905, 212, 915), (2, 215, 920, 225, 935), (3, 228, 940, 236, 955), (4, 202, 950, 238, 962)) r(qid, q_xmin, q_ymin, q_xmax, q_ymax)")
_chain("region_key", "regions", 10, tuple(f"q_{c}" for c in BOX), "qid, q_xmin, q_ymin, q_xmax, q_ymax", "hilbert", "regions")
_part("region_place", "SELECT qid, q_xmin, q_ymin, q_xmax, q_ymax, (SELECT count(*) FROM idx_pseudo_hilbert i WHERE i.key < r.key) place FROM region_key r", "region_key", "idx_pseudo_hilbert")


def _region_top(half: int, k: int) -> str:
    return f"SELECT * FROM (SELECT qid, id, {_D2} dist2, row_number() OVER (PARTITION BY qid ORDER BY {_D2}, id) rnk FROM region_place r JOIN idx_pseudo_hilbert i ON i.pos >= r.place - {half} AND i.pos < r.place + {half}) WHERE rnk <= {k}"


def _ten(width: int) -> str:
    return f"lpad(key::VARCHAR, {width}, '0')"


ORACLES: dict[str, str] = {}


def _oracle(name: str, final: str, *uses: str) -> None:
    ORACLES[name] = render(final, *uses)


for _curve in ("hilbert", "zorder"):
    _oracle(f"build_{_curve}", f"SELECT id, key::BIGINT AS key, pos FROM idx_pseudo_{_curve}", f"idx_pseudo_{_curve}")
    _oracle(f"probe_batch_{_curve}", f"SELECT qid, id, dist2, round(dist, 6) AS dist, rnk FROM res_{_curve}", f"res_{_curve}")
_oracle("build_primelog", "SELECT id, round(key, 6) AS key, pos FROM idx_pseudo_primelog", "idx_pseudo_primelog")
_oracle("probe_single", "SELECT id, dist2, round(dist, 6) AS dist, rnk FROM res_hilbert WHERE qid = (SELECT min(qid) FROM q600_order)", "res_hilbert", "q600_order")
_oracle("probe_short_keys", "SELECT qid, id, dist2, dist, rnk FROM res_hilbert", "res_hilbert")
_oracle("displaced_batch", "SELECT qid, id, dist2, rnk FROM moved_best WHERE p = 10", "moved_best")
_oracle("compare_p_values", "SELECT p, sum(w)::BIGINT AS sum_worst FROM (SELECT p, qid, max(dist2) w FROM moved_best GROUP BY 1, 2) GROUP BY 1", "moved_best")
_oracle("exact_topk", "SELECT qid, id, dist2, rnk FROM truth_order SEMI JOIN q600_order USING (qid)", "truth_order", "q600_order")
_oracle("tree_topk", "SELECT qid, id, dist2, rnk FROM truth10", "truth10")
_oracle("probe_regions", f"SELECT qid, id, dist2, sqrt(dist2::DOUBLE) AS dist, rnk FROM ({_region_top(100, 100)})", "region_place", "idx_pseudo_hilbert")
_oracle("sql_probe", f"SELECT qid, id, dist2, rnk FROM ({_region_top(20, 5)})", "region_place", "idx_pseudo_hilbert")
_oracle("asof_position", "SELECT qid, place FROM region_place", "region_place")
_oracle("accuracy_grid_m2", "SELECT curve, k, scan_rows, threshold, round(pct, 6) AS pct, round(avg_overlap, 6) AS avg_overlap FROM grid_m2", "grid_m2")
_oracle("accuracy_grid_m2_vector", f"SELECT curve, k, scan_rows, threshold, round(pct, 6) AS pct, round(avg_overlap, 6) AS avg_overlap FROM (SELECT curve, k, scan_rows, threshold, {_ATTAIN} FROM over_m2_vector, {_STEPS} GROUP BY ALL)", "over_m2_vector")
_oracle(
    "accuracy_grid_m1",
    f"SELECT curve, k, scan_rows, threshold, round(avg(pct), 5) AS pct, round(avg(avg_overlap), 5) AS avg_overlap FROM (SELECT curve, k, scan_rows, batch, threshold, round(pct, 6) pct, round(avg_overlap, 6) avg_overlap FROM (SELECT curve, k, scan_rows, batch, threshold, {_ATTAIN} FROM over_m1, {_STEPS} GROUP BY ALL)) GROUP BY ALL",
    "over_m1",
)
_oracle(
    "primelog_accuracy",
    "SELECT a.curve, a.k, a.scan_rows, round(a.m, 6) AS avg_overlap, round(a.m / b.m, 6) AS relative FROM (SELECT curve, k, scan_rows, avg(overlap) m FROM over_m2_all GROUP BY ALL) a JOIN (SELECT k, scan_rows, avg(overlap) m FROM over_m2_all WHERE curve = 'primelog' GROUP BY ALL) b ON a.k = b.k AND a.scan_rows = b.scan_rows",
    "over_m2_all",
)
_oracle(
    "displacement_grid",
    f"SELECT k, scan_rows, p, round(avg(hits * 100.0::DOUBLE / k), 6) AS avg_overlap FROM (SELECT q.qid, pp.p, c.k, c.scan_rows, count(DISTINCT h.id) FILTER (WHERE h.rnk <= c.k AND h.rel >= -(c.scan_rows // 2) AND h.rel < c.scan_rows - c.scan_rows // 2) hits "
    f"FROM q600_order q CROSS JOIN (VALUES (0), (5), (10), (20), (40)) pp(p) CROSS JOIN (SELECT * FROM {_CELLS} WHERE scan_rows > k) c LEFT JOIN moved_hits h ON h.qid = q.qid AND h.p = pp.p GROUP BY ALL) GROUP BY ALL",
    "q600_order",
    "moved_hits",
)

def _jaccard(side: str) -> str:
    w = f"greatest(0, least({side}.xmax, q.q_xmax) - greatest({side}.xmin, q.q_xmin))"
    h = f"greatest(0, least({side}.ymax, q.q_ymax) - greatest({side}.ymin, q.q_ymin))"
    u = f"(({side}.xmax - {side}.xmin) * ({side}.ymax - {side}.ymin) + (q.q_xmax - q.q_xmin) * (q.q_ymax - q.q_ymin) - {w} * {h})"
    return f"round(CASE WHEN {u} > 0 THEN {w} * {h} * 100.0::DOUBLE / {u} ELSE 0 END, 6)"


_oracle(
    "mismatch_report",
    "SELECT t.rnk, t.id AS exact_id, n.id AS approx_id, round(sqrt(t.dist2::DOUBLE), 6) AS exact_dist, round(sqrt(n.dist2::DOUBLE), 6) AS approx_dist, round(CASE WHEN t.dist2 > 0 THEN (sqrt(n.dist2::DOUBLE) - sqrt(t.dist2::DOUBLE)) * 100.0::DOUBLE / sqrt(t.dist2::DOUBLE) ELSE 0 END, 6) AS dist_diff_pct, "
    f"{_jaccard('a')} AS exact_jaccard, {_jaccard('b')} AS approx_jaccard FROM truth10 t JOIN q600_order q USING (qid) "
    "LEFT JOIN (SELECT qid, id, dist2, row_number() OVER (PARTITION BY qid ORDER BY dist2, id) rnk FROM scan_order_hilbert WHERE rel >= -5 AND rel < 5) n ON n.qid = t.qid AND n.rnk = t.rnk "
    "JOIN order_boxes a ON a.id = t.id LEFT JOIN order_boxes b ON b.id = n.id WHERE t.qid = (SELECT min(qid) FROM q600_order)",
    "truth10",
    "q600_order",
    "scan_order_hilbert",
    "order_boxes",
)
_oracle(
    "distance_error",
    "SELECT t.rnk, round(avg(sqrt(t.dist2::DOUBLE)), 5) AS exact_dist, round(avg(r.dist), 5) AS approx_dist, round(avg(r.dist - sqrt(t.dist2::DOUBLE)), 5) AS gap FROM truth10 t JOIN res_hilbert r ON r.qid = t.qid AND r.rnk = t.rnk GROUP BY 1",
    "truth10",
    "res_hilbert",
)
_oracle(
    "codec_grid",
    "SELECT curve, codec, n, w AS key_chars_min, w::DOUBLE AS key_chars_avg, w AS key_chars_max, n * w AS key_bytes, round((1 - (n * w)::DOUBLE / (n * 40)) * 100, 6) AS gain_pct FROM (SELECT count(*) n FROM pseudo_boxes), (VALUES ('hilbert'), ('zorder')) a(curve), "
    "(VALUES ('base10', 13), ('base2', 40), ('base16', 10), ('binary', 5)) b(codec, w)",
    "pseudo_boxes",
)
_oracle(
    "key_bytes",
    "SELECT box_set, curve, codec, n, n * w AS key_bytes FROM (SELECT 'pseudo' box_set, count(*) n FROM pseudo_boxes UNION ALL SELECT 'order', count(*) FROM order_boxes) JOIN (VALUES ('pseudo', 'zorder', 'base2', 40), ('pseudo', 'hilbert', 'base10', 13), ('order', 'zorder', 'base2', 76), ('order', 'hilbert', 'base10', 23)) v(box_set, curve, codec, w) USING (box_set)",
    "pseudo_boxes",
    "order_boxes",
)
_oracle("grid_quantize", "SELECT id, xmin AS gx1, ymin AS gy1, xmax AS gx2, ymax AS gy2 FROM order_boxes", "order_boxes")
_oracle("hilbert_keys", f"SELECT id, {_ten(23)} AS key10 FROM key_order_hilbert", "key_order_hilbert")
_oracle(
    "zorder_keys",
    f"SELECT id, {_ten(23)} AS key10, lpad(bin((key // 274877906944)::BIGINT), 38, '0') || lpad(bin((key % 274877906944)::BIGINT), 38, '0') AS key2, "
    "lpad(hex((key // 1099511627776)::BIGINT), 9, '0') || lpad(hex((key % 1099511627776)::BIGINT), 10, '0') AS key16 FROM key_order_zorder",
    "key_order_zorder",
)
_oracle("zorder_native_keys", "SELECT id, key::BIGINT AS key FROM key_pseudo_zorder", "key_pseudo_zorder")
_oracle("quadtree_cells", "SELECT (key // 268435456)::BIGINT AS cell, count(*) AS n FROM key_pseudo_zorder GROUP BY 1", "key_pseudo_zorder")
_oracle("primelog_keys", f"SELECT id, round({_PRIMELOG}, 6) AS key FROM order_boxes", "order_boxes")
_oracle(
    "udf_scalars",
    "SELECT h.id, h.key::BIGINT AS hilbert, z.key::BIGINT AS zorder, round(p.key, 6) AS primelog, lpad(h.key::VARCHAR, 13, '0') AS key10, lpad(bin(h.key::BIGINT), 40, '0') AS key2, h.xmin AS gx1, h.ymin AS gy1, h.xmax AS gx2, h.ymax AS gy2 FROM key_pseudo_hilbert h JOIN key_pseudo_zorder z USING (id) JOIN key_pseudo_primelog p USING (id)",
    "key_pseudo_hilbert",
    "key_pseudo_zorder",
    "key_pseudo_primelog",
)
_oracle("curve_map", "SELECT h.id, h.key::BIGINT AS hilbert, z.key::BIGINT AS zorder, 2::BIGINT AS n FROM key_pseudo_hilbert h JOIN key_pseudo_zorder z USING (id)", "key_pseudo_hilbert", "key_pseudo_zorder")
for _name in ("udaf_bounding_box", "points_to_boxes"):
    _oracle(_name, f"SELECT user_id{' AS id' if _name == 'points_to_boxes' else ''}, min(x) AS xmin, min(y) AS ymin, max(x) AS xmax, max(y) AS ymax FROM event_points GROUP BY 1", "event_points")
_oracle("udaf_overlap_share", "SELECT t.qid, round(count(r.id)::DOUBLE / count(*), 6) AS share FROM truth10 t LEFT JOIN res_hilbert r ON r.qid = t.qid AND r.id = t.id GROUP BY 1", "truth10", "res_hilbert")
for _name, _p, _extra in (("udtf_displaced", "10", ""), ("displaced_array", "20", "d_")):
    _cols = ", ".join(f"round((d_{c})::DOUBLE, 3) AS {_extra}{c}" for c in BOX)
    _oracle(_name, f"SELECT qid, probe_id, {_cols} FROM ({_moved('q600_order', _p)})", "q600_order")
_oracle("udtf_key_digits", f"SELECT (i - 1)::INT AS place, substr({_ten(23)}, i, 1)::INT AS digit, count(*) AS n FROM key_order_hilbert, (SELECT unnest(range(1, 24))::INT i) GROUP BY 1, 2", "key_order_hilbert")
ORACLES["load_tables"] = " UNION ALL ".join(
    f"SELECT '{t}' AS name, count(*) AS n FROM {t}" for t in "region nation customer supplier part orders lineitem events documents embeddings pages benchmark labels conversations".split()
)
for _name in ("boxes_from_csv", "boxes_from_json"):
    _oracle(_name, "SELECT count(*) AS n, sum(xmin)::DOUBLE AS sum_xmin, 2::BIGINT AS rejects FROM order_boxes", "order_boxes")
_oracle("noop_sink", "SELECT count(*) AS n FROM res_hilbert", "res_hilbert")
for _name in ("index_write_read", "index_append_compact"):
    _oracle(_name, "SELECT id, pos FROM idx_order_hilbert", "idx_order_hilbert")
_oracle("index_verify", "SELECT 0::BIGINT AS faults, count(*) AS n FROM order_boxes", "order_boxes")
_oracle("datasource_boxindex", f"SELECT id, key::BIGINT AS key FROM key_pseudo_hilbert WHERE key BETWEEN {1 << 38} AND {3 << 38}", "key_pseudo_hilbert")
_oracle("filter_key_range", "SELECT id, key::BIGINT AS key FROM key_pseudo_hilbert WHERE key BETWEEN 300000000000 AND 600000000000", "key_pseudo_hilbert")
_oracle("project_point", "SELECT id, xmin AS p0, ymin AS p1, xmax AS p2, ymax AS p3 FROM order_boxes", "order_boxes")
_LINES = f"SELECT l_orderkey, l_linenumber, {_DAY.format('o_orderdate')} AS xmin, {_DAY.format('l_shipdate')} AS xmax FROM lineitem JOIN orders ON l_orderkey = o_orderkey"
ORACLES["filter_valid"] = f"SELECT * FROM ({_LINES}) WHERE xmin <= xmax"
ORACLES["rejects"] = f"SELECT * FROM ({_LINES}) WHERE xmin > xmax"
ORACLES["line_box_summary"] = f"SELECT l_linenumber, count(*) AS n, sum(least(xmin, xmax))::BIGINT AS sx0, sum(greatest(xmin, xmax))::BIGINT AS sx1 FROM ({_LINES}) GROUP BY 1"
_oracle("filter_extent", "SELECT id, (xmax - xmin) * (ymax - ymin) AS area FROM order_boxes WHERE xmax - xmin BETWEEN 500 AND 2500 AND ymax - ymin >= 1000 AND (xmax - xmin) * (ymax - ymin) < 5000000", "order_boxes")
_R = (315000, 233000, 316500, 234500)
_MEETS = f"xmin <= {_R[2]} AND xmax >= {_R[0]} AND ymin <= {_R[3]} AND ymax >= {_R[1]}"
for _mode, _where in (
    ("overlaps", _MEETS),
    ("within", f"xmin >= {_R[0]} AND xmax <= {_R[2]} AND ymin >= {_R[1]} AND ymax <= {_R[3]}"),
    ("contains", f"xmin <= {_R[0]} AND xmax >= {_R[2]} AND ymin <= {_R[1]} AND ymax >= {_R[3]}"),
    ("cover_share", f"{_MEETS} AND greatest(0, least(xmax, {_R[2]}) - greatest(xmin, {_R[0]})) * greatest(0, least(ymax, {_R[3]}) - greatest(ymin, {_R[1]})) >= 0.25 * 1500 * 1500"),
):
    _oracle(f"window_{_mode}", f"SELECT id, xmin, ymin, xmax, ymax FROM order_boxes WHERE {_where}", "order_boxes")
_oracle(
    "boxes_by_nation",
    "SELECT n_name, count(*) AS n, min(xmin) AS xmin, min(ymin) AS ymin, max(xmax) AS xmax, max(ymax) AS ymax FROM order_boxes JOIN orders ON id = o_orderkey JOIN customer ON o_custkey = c_custkey JOIN nation ON c_nationkey = n_nationkey GROUP BY 1",
    "order_boxes",
)
_oracle("queries_broadcast", "SELECT qid, count(*) AS n FROM regions, pseudo_boxes WHERE xmin <= q_xmax AND xmax >= q_xmin AND ymin <= q_ymax AND ymax >= q_ymin GROUP BY 1", "regions", "pseudo_boxes")
_oracle("rank_range_join", "SELECT qid, id, rel FROM scan_order_hilbert SEMI JOIN q600_order USING (qid) WHERE rel >= -10 AND rel < 10", "scan_order_hilbert", "q600_order")
_oracle("pairs_overlapping", "SELECT a.id AS a, b.id AS b FROM talk_boxes a JOIN talk_boxes b ON a.id < b.id AND a.xmin <= b.xmax AND b.xmin <= a.xmax AND a.ymin <= b.ymax AND b.ymin <= a.ymax", "talk_boxes")
_oracle("matched_neighbours", "SELECT r.qid, r.id, r.dist2 FROM res_hilbert r JOIN truth10 t ON r.qid = t.qid AND r.id = t.id", "res_hilbert", "truth10")
_oracle("missed_neighbours", "SELECT t.qid, t.id, t.dist2 FROM truth10 t WHERE NOT EXISTS (SELECT 1 FROM res_hilbert r WHERE r.qid = t.qid AND r.id = t.id)", "res_hilbert", "truth10")
_oracle("boxes_in_time", "SELECT rid, count(*) AS n, sum(s.n)::BIGINT AS events FROM session_boxes s JOIN (VALUES (1, 0, 200000), (2, 150000, 900000), (3, 2000000, 2100000)) r(rid, t0, t1) ON xmin <= t1 AND xmax >= t0 GROUP BY 1", "session_boxes")
_oracle(
    "compare_curves_outer",
    "SELECT coalesce(h.qid, z.qid) AS qid, count(*) FILTER (WHERE h.id IS NOT NULL AND z.id IS NOT NULL) AS both, count(*) FILTER (WHERE z.id IS NULL) AS hilbert_only, count(*) FILTER (WHERE h.id IS NULL) AS zorder_only FROM res_hilbert h FULL JOIN res_zorder z ON h.qid = z.qid AND h.id = z.id GROUP BY 1",
    "res_hilbert",
    "res_zorder",
)
_oracle("extent_summary", "SELECT count(*) AS n, min(xmin) AS xmin, min(ymin) AS ymin, max(xmax) AS xmax, max(ymax) AS ymax, round(avg(xmax - xmin), 6) AS avg_width FROM order_boxes", "order_boxes")
_oracle("distinct_keys", "SELECT count(*) AS n, count(DISTINCT key) AS keys FROM key_pseudo_hilbert", "key_pseudo_hilbert")
_oracle("distance_percentiles", "SELECT round(quantile_cont(d, 0.1), 3) AS p10, round(quantile_cont(d, 0.5), 3) AS p50, round(quantile_cont(d, 0.9), 3) AS p90 FROM (SELECT max(dist2)::DOUBLE d FROM res_hilbert GROUP BY qid)", "res_hilbert")
_oracle("accuracy_cube", "SELECT curve, k, grouping(curve, k) AS gid, count(*) AS n, count(*) FILTER (WHERE overlap >= 70) AS hits FROM over_m2 GROUP BY CUBE (curve, k)", "over_m2")
_oracle("accuracy_rollup", "SELECT curve, k, scan_rows, count(*) AS n, count(*) FILTER (WHERE overlap >= 80) AS hits FROM over_m2 GROUP BY ROLLUP (curve, k, scan_rows)", "over_m2")
_oracle("accuracy_grouping_sets", "SELECT curve, k, scan_rows, count(*) AS n, count(*) FILTER (WHERE overlap >= 90) AS hits FROM over_m2 GROUP BY GROUPING SETS ((curve), (k, scan_rows), ())", "over_m2")
_oracle("attainment_pivot", "SELECT curve, k, scan_rows, " + ", ".join(f"round(max(pct) FILTER (WHERE threshold = {t}), 6) AS t{t}" for t in (70, 80, 90, 100)) + " FROM grid_m2 GROUP BY ALL", "grid_m2")
_oracle("filtered_agg", "SELECT curve, count(*) FILTER (WHERE overlap >= 70) AS t70, count(*) FILTER (WHERE overlap >= 100) AS t100, count(*) AS n FROM over_m2 GROUP BY 1", "over_m2")
_oracle("rank_in_query", "SELECT qid, id, rank() OVER (PARTITION BY qid ORDER BY dist2) AS rank, dense_rank() OVER (PARTITION BY qid ORDER BY dist2) AS dense, row_number() OVER (PARTITION BY qid ORDER BY dist2, id) AS rn FROM res_hilbert", "res_hilbert")
_part("talk_pos", "SELECT *, row_number() OVER (ORDER BY key, id) pos FROM key_talk", "key_talk")
_QD2 = _D2.replace("q_", "q.").replace("(xmin", "(i.xmin").replace("(ymin", "(i.ymin").replace("(xmax", "(i.xmax").replace("(ymax", "(i.ymax")
_oracle("probe_window_frame", f"SELECT qid, id, dist2, rnk FROM (SELECT q.id qid, i.id, {_QD2} dist2, row_number() OVER (PARTITION BY q.id ORDER BY {_QD2}, i.id) rnk FROM talk_pos q JOIN talk_pos i ON i.pos >= q.pos - 3 AND i.pos < q.pos + 3) WHERE rnk <= 3", "talk_pos")
_oracle("key_gaps", "SELECT count(*) AS n, count(*) FILTER (WHERE gap = 0) AS equal, max(gap)::BIGINT AS widest, sum(gap)::BIGINT AS total FROM (SELECT key - lag(key) OVER (ORDER BY pos) gap FROM idx_pseudo_hilbert) WHERE gap IS NOT NULL", "idx_pseudo_hilbert")
_oracle("fences_ntile", "SELECT tile, min(key)::BIGINT AS low, max(key)::BIGINT AS high, count(*) AS n FROM (SELECT *, ntile(8) OVER (ORDER BY key, id) tile FROM key_talk) GROUP BY 1", "key_talk")
_oracle(
    "running_extent",
    "SELECT event_id, user_id, min(x) OVER w AS xmin, min(y) OVER w AS ymin, max(y) OVER w AS ymax, count(*) OVER w AS n FROM event_points WINDOW w AS (PARTITION BY user_id ORDER BY x RANGE BETWEEN 259200 PRECEDING AND CURRENT ROW)",
    "event_points",
)
_oracle("topk_global", "SELECT qid, id, dist2 FROM res_hilbert WHERE id <> qid ORDER BY dist2, qid, id LIMIT 25", "res_hilbert")
_oracle("topk_per_query", "SELECT qid, id, rnk FROM res_hilbert WHERE rnk <= 3", "res_hilbert")
_oracle("topk_min_by", "SELECT qid, first(id ORDER BY dist2, id) AS nearest, last(id ORDER BY dist2, id) AS farthest FROM res_hilbert WHERE id <> qid GROUP BY 1", "res_hilbert")
_oracle("sort_by_key", "SELECT id, key::BIGINT AS key FROM key_pseudo_zorder ORDER BY key, id", "key_pseudo_zorder")
_oracle("page_of_results", "SELECT qid, id, dist2 FROM res_hilbert ORDER BY dist2, qid, id LIMIT 50 OFFSET 700", "res_hilbert")
_oracle("pool_candidates", "SELECT qid, id FROM res_hilbert UNION SELECT qid, id FROM moved_best WHERE p = 10", "res_hilbert", "moved_best")
_oracle("overlap_intersect", "SELECT qid, id FROM res_hilbert INTERSECT SELECT qid, id FROM truth10", "res_hilbert", "truth10")
_oracle("misses_except", "SELECT qid, id FROM truth10 EXCEPT SELECT qid, id FROM res_hilbert", "res_hilbert", "truth10")
_oracle("binary_text", "SELECT id, bin(xmax) AS bits, length(bin(xmax)) AS n_bits, lpad(hex(xmin), 6, '0') AS hex FROM order_boxes", "order_boxes")
_oracle(
    "common_prefix",
    "SELECT substr(a, 1, n) AS prefix, n::INT AS n FROM (SELECT a, b, (SELECT count(*) FROM range(1, 23) r(i) WHERE substr(a, 1, i::INT) = substr(b, 1, i::INT)) n FROM (SELECT min(k) a, max(k) b FROM (SELECT lpad(key::VARCHAR, 23, '0') k FROM key_order_hilbert)))",
    "key_order_hilbert",
)
_oracle("ceil_divide", "SELECT id, ((key + 6) // 7)::BIGINT AS up7 FROM key_pseudo_hilbert", "key_pseudo_hilbert")
_oracle(
    "math_set",
    "SELECT id, round(ln(xmax::DOUBLE), 6) AS ln, round(sqrt(ymax::DOUBLE), 6) AS root, xor(xmax - xmin, ymax - ymin) AS mixed, xmin * 8 AS up, ymin // 4 AS down, abs(xmin - 220) AS off, least(xmin, 210) AS low FROM pseudo_boxes",
    "pseudo_boxes",
)
ORACLES["date_axis"] = f"SELECT year(o_orderdate) AS y, month(o_orderdate) AS m, count(*) AS n, sum({_DAY.format('o_orderdate')})::BIGINT AS days, max(epoch_us(o_orderdate) // 1000000)::BIGINT AS latest FROM orders GROUP BY 1, 2"
_oracle("corner_arrays", "SELECT id, xmin, ymin, xmax, ymax FROM order_boxes", "order_boxes")
ORACLES["json_attrs"] = "SELECT event_type, count(*) AS n, sum((props->>'k')::BIGINT)::BIGINT AS sum_k, count(props->>'k') AS with_k FROM events GROUP BY 1"
ORACLES["text_attrs"] = "SELECT lower(lang) AS lang, quality, count(*) AS n, sum(n_chars)::BIGINT AS chars FROM documents JOIN labels USING (doc_id) GROUP BY 1, 2"
ORACLES["page_hosts"] = "SELECT regexp_extract(url, '^[a-z]+://([^/]+)', 1) AS host, count(*) AS n FROM pages GROUP BY 1"
_oracle(
    "order_of_coordinates",
    " UNION ALL ".join(f"SELECT '{s}' AS box_set, length(bin(max(greatest(xmax, ymax))))::INT AS curve_order FROM {s}_boxes" for s in ("order", "pseudo", "vector")),
    "order_boxes",
    "pseudo_boxes",
    "vector_boxes",
)
_UNION = "((b.xmax - b.xmin) * (b.ymax - b.ymin) + (q_xmax - q_xmin) * (q_ymax - q_ymin) - w * h)"
_oracle(
    "jaccard_of_results",
    f"SELECT qid, id, round(CASE WHEN {_UNION} > 0 THEN w * h * 100.0::DOUBLE / {_UNION} WHEN b.xmin = q_xmin AND b.ymin = q_ymin AND b.xmax = q_xmax AND b.ymax = q_ymax THEN 100 ELSE 0 END, 6) AS jaccard FROM "
    "(SELECT r.qid, r.id, q.*, o.*, greatest(0, least(o.xmax, q_xmax) - greatest(o.xmin, q_xmin)) w, greatest(0, least(o.ymax, q_ymax) - greatest(o.ymin, q_ymin)) h FROM res_hilbert r JOIN q600_order q ON q.qid = r.qid JOIN order_boxes o ON o.id = r.id WHERE r.rnk = 2) b",
    "res_hilbert",
    "q600_order",
    "order_boxes",
)
_oracle("rows_scanned", "SELECT qid, count(*) AS rows_scanned FROM scan_order_hilbert SEMI JOIN q600_order USING (qid) GROUP BY 1", "scan_order_hilbert", "q600_order")
_oracle("bytes_moved", "SELECT qid, count(*) * 23 AS key_bytes FROM scan_order_hilbert SEMI JOIN q600_order USING (qid) GROUP BY 1", "scan_order_hilbert", "q600_order")
_oracle("batch_tumbling_extent", "SELECT user_id, (x // 86400) * 86400 + 1704067200 AS start_s, min(x) AS xmin, min(y) AS ymin, max(x) AS xmax, max(y) AS ymax, count(*) AS n FROM event_points GROUP BY 1, 2", "event_points")
_oracle("batch_session_boxes", "SELECT user_id, xmin, ymin, xmax, ymax, n FROM session_boxes", "session_boxes")
_oracle("stream_running_box", "SELECT user_id, min(x) AS xmin, min(y) AS ymin, max(x) AS xmax, max(y) AS ymax, count(*) AS n FROM event_points GROUP BY 1", "event_points")
_oracle("stream_probe", "SELECT qid, id, dist2, rnk FROM res_hilbert", "res_hilbert")

# --- widths and displacements chosen for each query
_part("wide", f"SELECT f, qid, id, dist2, row_number() OVER (PARTITION BY f, qid ORDER BY dist2, id) rnk FROM scan_order_hilbert SEMI JOIN q600_order USING (qid), (VALUES (2), (4), (8), (16)) ff(f) WHERE rel >= -5 * f AND rel < 5 * f QUALIFY rnk <= 10", "scan_order_hilbert", "q600_order")
_part("wide_worst", "SELECT qid, max(dist2) FILTER (f = 2) w2, max(dist2) FILTER (f = 4) w4, max(dist2) FILTER (f = 8) w8, count(*) FILTER (f = 4) n4, count(*) FILTER (f = 8) n8 FROM wide GROUP BY qid", "wide")
_oracle(
    "adaptive_probe",
    "SELECT qid, id, dist2, rnk, f * 10 AS rows_scanned FROM wide JOIN (SELECT qid, CASE WHEN NOT (w4 < w2 OR n4 < 10) THEN 4 WHEN NOT (w8 < w4 OR n8 < 10) THEN 8 ELSE 16 END AS last FROM wide_worst) USING (qid) WHERE f = last",
    "wide",
    "wide_worst",
)
_part("pool_0", "SELECT qid, id, dist2, 0.0::DOUBLE p, rnk FROM moved_best WHERE p = 0", "moved_best")
_part("going_0", "SELECT DISTINCT qid FROM pool_0", "pool_0")
for _was, _now in ((0, 5), (5, 10), (10, 20), (20, 40)):
    _part(
        f"pool_{_now}",
        f"SELECT * FROM (SELECT *, row_number() OVER (PARTITION BY qid ORDER BY dist2, id) rnk FROM (SELECT qid, id, min(dist2) dist2, min(p) p FROM (SELECT qid, id, dist2, p FROM pool_{_was} UNION ALL SELECT qid, id, dist2, p::DOUBLE FROM moved_best SEMI JOIN going_{_was} USING (qid) WHERE p = {_now}) GROUP BY qid, id)) WHERE rnk <= 10",
        f"pool_{_was}",
        f"going_{_was}",
        "moved_best",
    )
    _part(f"going_{_now}", f"SELECT qid FROM going_{_was} JOIN (SELECT qid, max(dist2) a FROM pool_{_now} GROUP BY 1) USING (qid) JOIN (SELECT qid, max(dist2) b FROM pool_{_was} GROUP BY 1) USING (qid) WHERE a < b", f"going_{_was}", f"pool_{_was}", f"pool_{_now}")
_oracle("adaptive_displacement", "SELECT qid, id, dist2, p, rnk FROM pool_40", "pool_40")

# --- the published rectangle, and all k of the displacement grid
_PP = "(VALUES (0), (5), (10), (20), (40)) pp(p)"
_CELLS_WIDE = "(SELECT k, k * f scan_rows FROM (VALUES (10), (20), (40), (80), (160)) a(k), (VALUES (2), (4)) b(f))"
_part("one_query", "SELECT 0::BIGINT qid, 315815.56::DOUBLE q_xmin, 233211.34::DOUBLE q_ymin, 316222.28::DOUBLE q_xmax, 233565.4::DOUBLE q_ymax")
for _name, _asked in (("one", "one_query"), ("all", "q600_order")):
    _part(f"{_name}_truth", f"SELECT qid, id, row_number() OVER (PARTITION BY qid ORDER BY {_D2}, id) rnk FROM {_asked}, order_boxes QUALIFY rnk <= 160", _asked, "order_boxes")
    _part(f"{_name}_moved", _moved(f"{_asked}, {_PP}", "p") + " WHERE p > 0 OR probe_id = 0", _asked)
    _chain(f"{_name}_key", f"{_name}_moved", 19, tuple(_edge(f"d_{c}") for c in BOX), "qid, p, probe_id", "hilbert", f"{_name}_moved")
    _part(f"{_name}_place", f"SELECT m.qid, m.p, coalesce(s.upto, 0) place FROM {_name}_key m ASOF LEFT JOIN steps_hilbert s ON m.key > s.key", f"{_name}_key", "steps_hilbert")
    _part(f"{_name}_hits", f"SELECT m.qid, m.p, i.id, t.rnk, i.pos - m.place rel FROM {_name}_place m JOIN {_name}_truth t ON t.qid = m.qid JOIN idx_order_hilbert i ON i.id = t.id WHERE i.pos >= m.place - 320 AND i.pos < m.place + 320", f"{_name}_place", f"{_name}_truth", "idx_order_hilbert")
    _part(
        f"{_name}_overlap",
        "SELECT qid, p, k, scan_rows, hits * 100.0::DOUBLE / k overlap FROM (SELECT q.qid, pp.p, c.k, c.scan_rows, count(DISTINCT h.id) FILTER (WHERE h.rnk <= c.k AND h.rel >= -(c.scan_rows // 2) AND h.rel < c.scan_rows - c.scan_rows // 2) hits "
        f"FROM {_asked} q CROSS JOIN {_PP} CROSS JOIN {_CELLS_WIDE} c LEFT JOIN {_name}_hits h ON h.qid = q.qid AND h.p = pp.p GROUP BY ALL)",
        _asked,
        f"{_name}_hits",
    )
_oracle("published_rectangle", "SELECT k, scan_rows, p, round(overlap, 6) AS overlap FROM one_overlap", "one_overlap")
_oracle("displacement_grid_wide", "SELECT k, scan_rows, p, round(avg(overlap), 6) AS avg_overlap FROM all_overlap GROUP BY ALL", "all_overlap")

# --- key shortening: all distinct keys as one list, a step a turn
_WIDE = "lpad({}::VARCHAR, w, '0')"
_SHARED = f"(SELECT count(*) FROM range(1, 40) r(i) WHERE i < w AND left({_WIDE.format('list_min(ks)')}, i::INT) = left({_WIDE.format('list_max(ks)')}, i::INT))"
_PRIMES = "list_filter(range(2, 200), lambda x: len(list_filter(range(2, x), lambda y: x % y = 0)) = 0)"


def _recipe(name: str, keys: str, width: int) -> None:
    """Turns of the recipe: phase s strips a shared prefix, phase p tries the next prime."""
    _part(f"{name}_start", f"SELECT list_sort(list(DISTINCT key)) ks FROM {keys}", keys)
    _part(
        f"{name}_steps",
        f"""WITH RECURSIVE turn AS (
          SELECT 0 AS turn, 'input' AS action, '' AS detail, {width} AS w, ks, 's' AS phase, 1 AS pi, {width} AS w0 FROM {name}_start
          UNION ALL
          SELECT turn + 1,
            CASE WHEN phase = 's' AND shared > 0 THEN 'strip' WHEN phase = 'p' AND fits THEN 'divide' END,
            CASE WHEN phase = 's' THEN left({_WIDE.format('list_min(ks)')}, shared) ELSE p::VARCHAR END,
            CASE WHEN phase = 's' THEN w - shared WHEN fits THEN length(list_min(qs)::VARCHAR) ELSE w END,
            CASE WHEN phase = 's' THEN list_transform(ks, lambda x: x % ('1' || repeat('0', w - shared))::HUGEINT) WHEN fits THEN qs ELSE ks END,
            CASE WHEN phase = 's' OR fits THEN 'p' WHEN w = w0 THEN 'end' ELSE 's' END,
            CASE WHEN phase = 's' THEN 1 ELSE pi + 1 END,
            CASE WHEN phase = 's' THEN w ELSE w0 END
          FROM (SELECT *, length(list_min(qs)::VARCHAR) = length(list_max(qs)::VARCHAR) AND length(list_min(ks)::VARCHAR) = w AND len(list_distinct(qs)) = len(ks) AS fits
            FROM (SELECT *, {_SHARED} AS shared, list_transform(ks, lambda x: (x + p - 1) // p) AS qs FROM (SELECT turn.*, primes[pi] AS p FROM turn, (SELECT {_PRIMES} AS primes) WHERE phase <> 'end' AND turn < 200))))
        SELECT * FROM turn""",
        f"{name}_start",
    )


_recipe("order_short", "key_order_hilbert", 23)
_recipe("pseudo_short", "key_pseudo_hilbert", 13)
_oracle(
    "shorten_recipe",
    " UNION ALL ".join(f"SELECT '{s}' AS box_set, (row_number() OVER (ORDER BY turn) - 1)::INT AS step, action, detail, w::INT AS key_len FROM {s}_short_steps WHERE action IS NOT NULL" for s in ("order", "pseudo")),
    "order_short_steps",
    "pseudo_short_steps",
)
_oracle(
    "shorten_roundtrip",
    f"SELECT id, {_ten(23)} AS key10, lpad(short::VARCHAR, w, '0') AS short_key FROM key_order_hilbert JOIN (SELECT unnest(a.ks) AS key, unnest(b.ks) AS short, b.w FROM order_short_start a, (SELECT * FROM order_short_steps ORDER BY turn DESC LIMIT 1) b) USING (key)",
    "key_order_hilbert",
    "order_short_start",
    "order_short_steps",
)

# --- the pseudo ladder, and tables of text keys
_oracle("key_bytes_ladder", "SELECT curve, codec, n::BIGINT AS n, (n * w)::BIGINT AS key_bytes FROM (VALUES (100000), (200000), (400000), (800000), (1200000)) a(n), (VALUES ('zorder', 'base2', 40), ('hilbert', 'base10', 13)) b(curve, codec, w)")
_part("lines", "SELECT *, " + _cents("l_extendedprice") + " cents, " + _DAY.format("l_shipdate") + " ship FROM lineitem")
_part(
    "ladder_boxes",
    "SELECT id, xmin, ymin, xmax, ymax FROM (SELECT *, row_number() OVER (ORDER BY r, id, xmin, ymin, xmax, ymax) rn FROM (SELECT r, ('0x' || substr(md5(concat_ws('|', l_orderkey, l_linenumber, l_partkey, l_suppkey, cents, ship)), 1, 15))::BIGINT + r id, "
    "least(a, b) + 200 xmin, least(c, d) + 900 ymin, greatest(a, b) + 200 xmax, greatest(c, d) + 900 ymax FROM (SELECT *, (l_orderkey + 11 * r) % 41 a, (l_partkey * 7 + 11 * r) % 41 b, (l_suppkey * 13 + l_linenumber * 29 + 11 * r) % 66 c, (l_quantity::BIGINT * 17 + l_orderkey + 11 * r) % 66 d "
    "FROM lines, (SELECT unnest(range(0, ceil(1200000.0 / (SELECT count(*) FROM lineitem))::BIGINT)) r)))) WHERE rn <= 1200000",
    "lines",
)
_chain("key_ladder", "ladder_boxes", 10, BOX, "id, xmin, ymin, xmax, ymax", "hilbert", "ladder_boxes")
_part("idx_ladder", "SELECT *, row_number() OVER (ORDER BY key, id) - 1 pos FROM key_ladder", "key_ladder")
_part("ladder_place", "SELECT qid, q_xmin, q_ymin, q_xmax, q_ymax, (SELECT count(*) FROM idx_ladder i WHERE i.key < r.key) place FROM region_key r", "region_key", "idx_ladder")
_oracle(
    "probe_regions_ladder",
    f"SELECT k, qid, id, dist2, sqrt(dist2::DOUBLE) AS dist, rnk FROM (SELECT k, qid, id, {_D2} dist2, row_number() OVER (PARTITION BY k, qid ORDER BY {_D2}, id) rnk FROM ladder_place r CROSS JOIN (VALUES (100), (200), (400), (800), (1600), (3200), (6400), (12800)) kk(k) JOIN idx_ladder i ON i.pos >= r.place - k AND i.pos < r.place + k) WHERE rnk <= k",
    "ladder_place",
    "idx_ladder",
)
_chain("region_zkey", "regions", 10, tuple(f"q_{c}" for c in BOX), "qid, q_xmin, q_ymin, q_xmax, q_ymax", "zorder", "regions")
_part("region_zplace", "SELECT qid, q_xmin, q_ymin, q_xmax, q_ymax, (SELECT count(*) FROM idx_pseudo_zorder i WHERE i.key < r.key) place FROM region_zkey r", "region_zkey", "idx_pseudo_zorder")
_oracle(
    "probe_regions_text",
    " UNION ALL ".join(
        f"SELECT '{c}' AS curve, '{t}' AS codec, k, qid, id, dist2, rnk FROM (SELECT k, qid, id, {_D2} dist2, row_number() OVER (PARTITION BY k, qid ORDER BY {_D2}, id) rnk FROM {at} r CROSS JOIN (VALUES (100), (800)) kk(k) JOIN idx_pseudo_{c} i ON i.pos >= r.place - k AND i.pos < r.place + k) WHERE rnk <= k"
        for c, t, at in (("hilbert", "base10", "region_place"), ("zorder", "base2", "region_zplace"))
    ),
    "region_place",
    "region_zplace",
    "idx_pseudo_hilbert",
    "idx_pseudo_zorder",
)

# --- streams
_oracle("stream_tumbling_extent", "SELECT user_id, (x // 86400) * 86400 + 1704067200 AS start_s, min(x) AS xmin, min(y) AS ymin, max(x) AS xmax, max(y) AS ymax, count(*) AS n FROM event_points GROUP BY 1, 2", "event_points")
_oracle(
    "stream_sliding_extent",
    "SELECT user_id, (x // 86400 - d) * 86400 + 1704067200 AS start_s, min(x) AS xmin, min(y) AS ymin, max(x) AS xmax, max(y) AS ymax, count(*) AS n FROM event_points, (VALUES (0), (1)) s(d) GROUP BY 1, 2",
    "event_points",
)
# a session ends six hours after its last event; the watermark stands a day behind the latest event
_part(
    "closed_sessions",
    "SELECT user_id, min(epoch_us(ts)) // 1000000 start_s, min(x) xmin, min(y) ymin, max(x) xmax, max(y) ymax, count(*) n FROM (SELECT *, sum(fresh) OVER (PARTITION BY user_id ORDER BY ts, event_id) s FROM "
    "(SELECT *, CASE WHEN epoch_us(ts) - epoch_us(lag(ts) OVER (PARTITION BY user_id ORDER BY ts, event_id)) < 21600000000 THEN 0 ELSE 1 END fresh FROM event_points)) GROUP BY user_id, s "
    "HAVING max(epoch_us(ts)) + 21600000000 <= (SELECT max(epoch_us(ts)) FROM event_points) - 86400000000",
    "event_points",
)
_oracle("stream_session_boxes", "SELECT user_id, start_s, xmin, ymin, xmax, ymax, n FROM closed_sessions", "closed_sessions")
_oracle("stream_index_append", "SELECT count(*) AS n, 0::BIGINT AS faults FROM closed_sessions", "closed_sessions")
_part("kinds", "SELECT list_sort(list(DISTINCT event_type)) k FROM event_points", "event_points")
_part("kind_pair", "SELECT CASE WHEN list_contains(k, 'click') THEN 'click' ELSE k[1] END a, CASE WHEN list_contains(k, 'click') THEN CASE WHEN list_contains(k, 'purchase') THEN 'purchase' ELSE k[-1] END ELSE (k || k)[2] END b FROM kinds", "kinds")
_oracle(
    "stream_stream_interval",
    "SELECT a.user_id, least(a.x, b.x) AS xmin, least(a.y, b.y) AS ymin, greatest(a.x, b.x) AS xmax, greatest(a.y, b.y) AS ymax FROM kind_pair k JOIN event_points a ON a.event_type = k.a JOIN event_points b ON b.event_type = k.b AND a.user_id = b.user_id AND b.ts >= a.ts AND b.ts <= a.ts + INTERVAL 1 HOUR",
    "kind_pair",
    "event_points",
)
