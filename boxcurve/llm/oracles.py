"""SQL (DuckDB) for the operators whose results it can state on whole tables."""

from .personal_data import _PATTERNS, _SCORES, ACCEPT, BASE, CONTEXT
from .personal_data import _WORDS as _WORDS_NEAR
from .template_leaks import UNITS

_WORDS = r"regexp_extract_all({}, '[^\x20\x09-\x0D]+')"
_LOWER = "translate(coalesce(text, ''), 'ABCDEFGHIJKLMNOPQRSTUVWXYZ', 'abcdefghijklmnopqrstuvwxyz')"

JACCARD = f"""
WITH RECURSIVE words AS MATERIALIZED (SELECT doc_id, {_WORDS.format(_LOWER)} AS w FROM documents),
grams AS MATERIALIZED (
  SELECT DISTINCT doc_id, array_to_string(list_slice(w, i, i + 4), ' ') AS g
  FROM (SELECT doc_id, w, unnest(range(1, greatest(len(w) - 3, 2))) AS i FROM words WHERE len(w) > 0)),
sizes AS MATERIALIZED (SELECT doc_id, count(*) AS n FROM grams GROUP BY doc_id),
common AS MATERIALIZED (SELECT a.doc_id AS a, b.doc_id AS b, count(*) AS c FROM grams a JOIN grams b ON a.g = b.g AND a.doc_id <> b.doc_id GROUP BY 1, 2),
links AS MATERIALIZED (SELECT a, b FROM common JOIN sizes x ON x.doc_id = a JOIN sizes y ON y.doc_id = b WHERE 100 * c >= 80 * (x.n + y.n - c)),
reach AS (SELECT doc_id AS d, doc_id AS r FROM documents UNION SELECT reach.d, links.b FROM reach JOIN links ON links.a = reach.r)
SELECT d.doc_id, coalesce(s.n, 0) AS n_shingles, m.component_id
FROM documents d LEFT JOIN sizes s USING (doc_id) JOIN (SELECT d AS doc_id, min(r) AS component_id FROM reach GROUP BY d) m USING (doc_id)
"""

REPEATS = f"""
WITH words AS MATERIALIZED (SELECT doc_id, {_WORDS.format("coalesce(text, '')")} AS w FROM documents),
windows AS MATERIALIZED (SELECT doc_id, i, array_to_string(list_slice(w, i, i + 12), ' ') AS g FROM (SELECT doc_id, w, unnest(range(1, len(w) - 11)) AS i FROM words WHERE len(w) >= 13)),
firsts AS MATERIALIZED (SELECT g, min(doc_id) AS low FROM windows GROUP BY g),
hits AS MATERIALIZED (SELECT doc_id, i FROM windows JOIN firsts USING (g) WHERE low < doc_id),
gone AS MATERIALIZED (SELECT DISTINCT doc_id, p FROM (SELECT doc_id, unnest(range(i, i + 13)) AS p FROM hits)),
placed AS MATERIALIZED (SELECT doc_id, unnest(w) AS word, unnest(range(1, len(w) + 1)) AS p FROM words),
kept AS (SELECT doc_id, string_agg(word, ' ' ORDER BY p) AS t FROM placed ANTI JOIN gone USING (doc_id, p) GROUP BY doc_id),
runs AS (SELECT doc_id, string_agg((a - 1) || ':' || b, ',' ORDER BY a) AS spans FROM
  (SELECT doc_id, min(p) AS a, max(p) AS b FROM (SELECT doc_id, p, p - row_number() OVER (PARTITION BY doc_id ORDER BY p) AS k FROM gone) GROUP BY doc_id, k) GROUP BY doc_id)
SELECT w.doc_id, len(w.w) AS n_words, coalesce(g.n, 0) AS n_removed, sha256(coalesce(k.t, '')) AS kept_sha256, coalesce(r.spans, '') AS spans
FROM words w LEFT JOIN (SELECT doc_id, count(*) AS n FROM gone GROUP BY doc_id) g USING (doc_id) LEFT JOIN kept k USING (doc_id) LEFT JOIN runs r USING (doc_id)
"""

WARC = """
WITH payloads AS (SELECT page_id, octet_length(encode(coalesce(html, ''))) AS n, sha1(coalesce(html, '')) AS d FROM pages),
held AS (SELECT *, max(page_id) OVER (PARTITION BY d) AS top FROM payloads)
SELECT page_id, n AS payload_bytes, d AS payload_digest, CASE WHEN n < 1000 OR page_id = top THEN 'response' ELSE 'revisit' END AS record_type, CASE WHEN n < 1000 OR page_id = top THEN NULL ELSE top END AS refers_to FROM held
"""

MAIN_TEXT = r"""
WITH cut AS (SELECT page_id, url, regexp_extract(coalesce(html, ''), '<article[^>]*>(.*)</article>', 1, 's') AS a FROM pages),
bare AS (SELECT page_id, url, regexp_replace(regexp_replace(a, '</?(p|h1|br|div|li|ul|ol|aside)[^>]*>', ' ', 'g'), '<[^>]*>', '', 'g') AS t FROM cut),
said AS (SELECT page_id, url, trim(regexp_replace(regexp_replace(replace(replace(replace(replace(t, '&lt;', '<'), '&gt;', '>'), '&quot;', '"'), '&#39;', chr(39)), '&amp;?', '&', 'g'), '\s+', ' ', 'g')) AS text FROM bare)
SELECT page_id, url, text, length(text) AS n_chars FROM said
"""

MIX = f"""
WITH counted AS (SELECT doc_id, source, len({_WORDS.format("coalesce(text, '')")})::BIGINT AS size FROM documents),
sized AS (SELECT *, row_number() OVER (PARTITION BY source ORDER BY size DESC, doc_id NULLS FIRST) AS k FROM counted),
sources AS (SELECT source, sum(size)::BIGINT AS mass, ([5.0, 2.0, 1.0]::DOUBLE[])[(row_number() OVER (ORDER BY source NULLS LAST) - 1) % 3 + 1] AS w FROM sized GROUP BY source),
-- sources stop at their cap in the order of mass by weight: the level is that of the first which does not stop
ranked AS (SELECT *, row_number() OVER o AS rn, 1.5 * sum(mass) OVER () AS budget, sum(w) OVER () AS w_all, sum(mass) OVER o - mass AS mass_before, sum(w) OVER o - w AS w_before FROM sources WINDOW o AS (ORDER BY 2.0 * mass / w, source NULLS LAST ROWS UNBOUNDED PRECEDING)),
levels AS (SELECT *, greatest(0.0, budget - 2.0 * mass_before) / (w_all - w_before) AS level FROM ranked),
aimed AS (SELECT source, mass, least(2.0 * mass, w * coalesce((SELECT arg_min(level, rn) FROM levels x WHERE x.level * x.w <= 2.0 * x.mass), 1e300)) AS target FROM levels),
rated AS (SELECT *, CASE WHEN mass > 0 THEN least(target / mass, 2.0) ELSE 0.0 END AS rate FROM aimed),
copied AS (SELECT *, CASE WHEN size = 0 THEN 0 ELSE least(2, floor(rate) + floor(k * (rate - floor(rate)) + 0.381966011250105) - floor((k - 1) * (rate - floor(rate)) + 0.381966011250105)) END::BIGINT AS copies
  FROM sized JOIN rated ON sized.source IS NOT DISTINCT FROM rated.source)
SELECT doc_id, size, mass AS source_size, round(target, 6) AS target, copies * size AS taken, sized_source AS source, copies, round(rate, 9) AS rate FROM (SELECT * EXCLUDE (source, source_1), source AS sized_source FROM copied)
"""

_UNITS = ", ".join(f"'{u}'" for u in UNITS)
_TOKENS = r"regexp_extract_all(coalesce(text, ''), '[0-9]+(?:[.,][0-9]+)*|\p{L}+')"
_SLIDE = "list_transform(range(1, len({0}) - 4), lambda i: array_to_string(list_slice({0}, i, i + 5), ' '))"
_SPOKEN = "2 * len(list_filter(string_split(win, ' '), lambda x: x[1] = 'w')) >= 6"

LEAKS = f"""
WITH docs AS MATERIALIZED (SELECT doc_id AS id, {_TOKENS} AS tk FROM documents WHERE doc_id IS NOT NULL),
items AS MATERIALIZED (SELECT item_id AS id, any_value({_TOKENS}) AS tk FROM benchmark WHERE item_id IS NOT NULL GROUP BY item_id),
-- tokens of the template: 1 number, 2 name, 3 unit, else w and the word
formed AS MATERIALIZED (
  SELECT *, list_transform(t, lambda x, i: CASE WHEN x = '2' THEN 'w' || lower(tk[i]) ELSE x END) AS pl, list_transform(tk, lambda x: 'w' || lower(x)) AS li
  FROM (SELECT *, list_transform(tk, lambda x: CASE WHEN x < ':' THEN '1' WHEN x >= 'A' AND x < '[' AND length(x) > 1 AND substr(x, 2) = lower(substr(x, 2)) THEN '2' WHEN lower(x) IN ({_UNITS}) THEN '3' ELSE 'w' || lower(x) END) AS t
    FROM (SELECT true AS item, * FROM items UNION ALL SELECT false, * FROM docs))),
slid AS MATERIALIZED (SELECT item, id, f.form AS form, unnest(f.ws) AS win, unnest(range(0, len(f.ws))) AS place
  FROM (SELECT item, id, unnest([{{'form': 0, 'ws': {_SLIDE.format("t")}}}, {{'form': 1, 'ws': {_SLIDE.format("pl")}}}, {{'form': 2, 'ws': {_SLIDE.format("li")}}}]) AS f FROM formed WHERE len(tk) >= 6)),
worded AS (SELECT DISTINCT id FROM slid WHERE item AND form < 2 AND {_SPOKEN}),
asked AS MATERIALIZED (SELECT id AS item_id, form, place AS item_at, win FROM slid WHERE item AND ((form < 2 AND {_SPOKEN}) OR (form = 2 AND id NOT IN (SELECT id FROM worded)))),
total AS (SELECT item_id, form, count(*) AS n FROM asked GROUP BY ALL),
seen AS (SELECT DISTINCT id AS doc_id, place AS doc_at, win FROM slid WHERE NOT item),
lined AS MATERIALIZED (SELECT doc_id, item_id, form, doc_at - item_at AS shift, list(DISTINCT item_at) AS ats FROM seen JOIN asked USING (win) GROUP BY ALL),
near AS MATERIALIZED (
  SELECT doc_id, item_id, form, l.*, total.n, len(list_distinct(flatten(l.every))) / total.n AS cover
  FROM (SELECT doc_id, item_id, form, {{'every': list(ats), 'top': arg_max({{'shift': shift, 'ats': ats}}, (len(ats), -shift)), 'lines': list({{'shift': shift, 'ats': ats}})}} AS l FROM lined GROUP BY ALL) JOIN total USING (item_id, form)
  WHERE len(list_distinct(flatten(l.every))) / total.n >= 0.5),
told AS MATERIALIZED (
  SELECT near.*, i.t AS it, i.tk AS itk, list_transform(i.tk, lambda x: lower(x)) AS ilow, list_transform(d.tk, lambda x: lower(x)) AS dlow
  FROM near JOIN formed i ON i.item AND i.id = item_id JOIN formed d ON NOT d.item AND d.id = doc_id),
slots AS MATERIALIZED (SELECT *, list_transform(list_filter(list_distinct(flatten(list_transform(top.ats, lambda p: range(p, p + 6)))), lambda p: it[p + 1] IN ('1', '2', '3')), lambda p: {{'v': ilow[p + 1], 'd': CASE WHEN p + top.shift >= 0 THEN dlow[p + top.shift + 1] END}}) AS sl,
  CASE WHEN form = 0 THEN 0.0 ELSE len(list_distinct(flatten(list_transform(lines, lambda s: list_filter(s.ats, lambda p: list_slice(ilow, p + 1, p + 6) = list_slice(dlow, p + s.shift + 1, p + s.shift + 6)))))) / n END AS literal
  FROM told),
judged AS (SELECT doc_id, item_id, form, round(cover, 6) AS cover, literal, len(sl) AS n_slots, len(list_filter(sl, lambda s: s.v IS DISTINCT FROM s.d)) AS n_changed,
  len(list_distinct(sl)) = len(list_distinct(list_transform(sl, lambda s: s.v))) AND len(list_filter(sl, lambda s: s.d IS NULL)) = 0 AS consistent FROM slots),
found AS (SELECT doc_id, item_id, coalesce(max(cover) FILTER (alike), max(round(literal, 6))) AS cover, coalesce(max(n_slots) FILTER (alike), max(n_slots)) AS n_slots, coalesce(min(n_changed) FILTER (alike), min(n_changed)) AS n_changed,
  coalesce(min(n_changed) FILTER (alike) > 0, false) AS reparameterised, bool_or(alike) OR (max(literal) >= 0.5 AND max(n_changed) <= 1) AS leaks
  FROM (SELECT *, consistent AND (form = 0 OR n_changed = 0) AS alike FROM judged) GROUP BY doc_id, item_id)
SELECT doc_id, item_id, cover, n_slots, n_changed, reparameterised FROM found WHERE leaks
UNION ALL
SELECT DISTINCT d.id, i.id, 1.0, len(list_filter(i.t, lambda x: x IN ('1', '2', '3'))), 0, false FROM formed i JOIN formed d ON i.item AND NOT d.item AND len(i.tk) BETWEEN 1 AND 5 AND i.li = d.li
"""

#: Patterns without look-around; what look-around would exclude is dropped afterwards. A local phone number comes with the character before it.
_PII = {
    "email": (r"[A-Za-z0-9._%+-]+@[A-Za-z0-9-]+(?:\.[A-Za-z0-9-]+)+", "true"),
    "ip": (r"[0-9]+\.[0-9]+\.[0-9]+\.[0-9]+", "len(list_filter(string_split(m, '.'), lambda p: length(ltrim(p, '0')) > 3 OR ('0' || left(ltrim(p, '0'), 3))::INT > 255)) = 0"),
    "card": (r"[0-9](?:[ -]?[0-9])+", "length(digits) BETWEEN 16 AND 19 AND list_sum(list_transform(string_split(reverse(digits), ''), lambda c, i: CASE WHEN i % 2 = 1 THEN c::INT ELSE c::INT * 2 - CASE WHEN c::INT > 4 THEN 9 ELSE 0 END END)) % 10 = 0"),
    "phone": (r"\+[0-9][ ().0-9-]+[0-9]", "length(digits) BETWEEN 8 AND 15"),
    "iban": (r"\b[A-Z]{2}[0-9]{2}(?: ?[A-Z0-9]{4}){2,7}(?: ?[A-Z0-9]{1,3})?\b", "length(packed) BETWEEN 15 AND 34 AND list_reduce(list_transform(string_split(substr(packed, 5) || left(packed, 4), ''), lambda c: CASE WHEN c BETWEEN '0' AND '9' THEN c ELSE (ascii(c) - 55)::VARCHAR END), lambda a, c: ((a || c)::BIGINT % 97)::VARCHAR)::INT = 1"),
    "localphone": (r"(?:^|[^0-9A-Za-z_+().-])\(?[0-9]{3}\)?[ .-][0-9]{3}[ .-][0-9]{4}\b", r"NOT regexp_matches(right(g, 5), '\+[0-9]{1,3}[ .-]$')"),
    "secret": (_PATTERNS["secret"].replace("}+", "}").replace("*+", "*").replace("(?<![a-z0-9])", r"(?:\b|_)"), "true"),
}


def _pii() -> str:
    quoted = lambda x: "'" + x.replace("'", "''") + "'"
    parts = []
    for n, (kind, (pattern, valid)) in enumerate(_PII.items()):
        p = quoted(pattern)
        body = f"""SELECT doc_id, {n} AS n, '{kind}' AS kind, list_zip(string_split_regex(text, {p}), regexp_extract_all(text, {p})) AS hits FROM texts WHERE regexp_matches(text, {p})"""
        # a character that stands before the match belongs to the gap
        lead = "CASE WHEN regexp_matches(h[2], '^[0-9(]') THEN 0 ELSE 1 END" if kind == "localphone" else "CASE WHEN h[2][1] = '_' THEN 1 ELSE 0 END" if kind == "secret" else "0"
        parts.append(f"""SELECT doc_id, n, kind, i, g, m, ends, right(CASE WHEN i > 1 AND length(g) < {CONTEXT} THEN right(coalesce(pg, ''), {CONTEXT}) || pm || g ELSE g END, {CONTEXT}) AS before,
  regexp_matches(lower(right(CASE WHEN i > 1 AND length(g) < {CONTEXT} THEN right(coalesce(pg, ''), {CONTEXT}) || pm || g ELSE g END, {CONTEXT})), {quoted(_WORDS_NEAR[kind])}) AS near, {_SCORES[kind]} AS base
  FROM (SELECT *, sum(length(g) + length(m)) OVER w AS ends, lag(g) OVER w AS pg, lag(m) OVER w AS pm FROM (
    SELECT doc_id, n, kind, i, h[1] || left(h[2], {lead}) AS g, substr(h[2], 1 + {lead}) AS m FROM (SELECT doc_id, n, kind, unnest(hits) AS h, unnest(range(1, len(hits) + 1)) AS i FROM ({body})) WHERE h[2] IS NOT NULL)
    WINDOW w AS (PARTITION BY doc_id ORDER BY i))
  WHERE {valid.replace("digits", "regexp_replace(m, '[^0-9]', '', 'g')").replace("packed", "replace(m, ' ', '')")}""")
    told = "kind || ':' || (ends - length(m)) || ':' || ends"
    every = f"string_agg({told}, ',' ORDER BY n, ends)"
    counts = lambda kinds: ", ".join(f"coalesce(n_{k}, 0) AS n_{k}" for k in kinds)
    return f"""
WITH texts AS (SELECT doc_id, coalesce(text, '') AS text FROM documents),
proposed AS ({" UNION ALL ".join(parts)}),
scored AS (SELECT *, round(least(1.0, base + CASE WHEN near THEN 0.2 ELSE 0.0 END), 2) AS score FROM proposed),
kept AS (SELECT * FROM scored WHERE n < {len(BASE)} OR score > {ACCEPT}),
joined AS (SELECT doc_id, {", ".join(f"count(*) FILTER (kind = '{k}') AS n_{k}" for k in _PII)}, string_agg({told}, ',' ORDER BY n, ends) FILTER (n < {len(BASE)}) AS base_spans, {every} AS spans,
  string_agg({told} || ':' || printf('%.2f', score), ',' ORDER BY n, ends) AS scores, count(*) AS n_spans FROM kept GROUP BY doc_id)
SELECT doc_id, {counts(BASE)}, sha256(coalesce(base_spans, '')) AS base_sha256, coalesce(spans, '') AS spans, {counts(k for k in _PII if k not in BASE)}, coalesce(n_spans, 0) AS n_spans, coalesce(scores, '') AS scores
FROM texts LEFT JOIN joined USING (doc_id)
"""


ORACLES = {"op2_ngram_jaccard": JACCARD, "op3_substring_dedup": REPEATS, "op5_warc": WARC, "op6_personal_data": _pii(), "op7_decontamination": LEAKS, "op8_main_text": MAIN_TEXT, "op9_source_mix": MIX}
