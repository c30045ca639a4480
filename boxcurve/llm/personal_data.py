"""Personal data: patterns propose spans, checksums confirm them, nearby words adjust the score.

DataFrame expressions only.  Matches come from ``regexp_extract_all`` and the gaps between
them from ``split`` with the same pattern; running sums of their lengths (by doubling, so that a text
of many matches takes m log m steps) give the spans in code points.  Patterns start only where a run of their characters starts (or where the last
match ended) and do not give characters back, so a text is read once.

Kinds: email; ip (parts at most 255); card (16 to 19 digits, Luhn); phone (international,
8 to 15 digits); and, added to these, iban (mod-97), localphone (a national number that a
nearby word such as "call" confirms) and secret (a named value such as ``token = "..."``, and keys of
well-known forms).  Each span has a score; a context word within
``CONTEXT`` characters before it raises it, and added kinds need ``ACCEPT``.

Nulls: a null text is empty and has no spans; a null id keeps its row.  Repeated rows each get
a row; other columns are ignored; an empty table gives no rows.
"""

from __future__ import annotations

from pyspark.sql import Column, DataFrame
from pyspark.sql import functions as F

CONTEXT = 40
ACCEPT = 0.5
BASE = ("email", "ip", "card", "phone")
KINDS = (*BASE, "iban", "localphone", "secret")

#: A cheap test that a text may match, the pattern, the score of a valid match, context words.
_NEEDS = {
    "email": "[A-Za-z0-9._%+-]@[A-Za-z0-9-]",
    "ip": r"[0-9]\.[0-9]+\.[0-9]+\.[0-9]",
    "card": "[0-9](?:[ -]?[0-9]){15}",
    "phone": r"\+[0-9]",
    "iban": "[A-Z]{2}[0-9]{2} ?[A-Z0-9]{4}",
    "localphone": "[0-9]{3}[ .-][0-9]{4}",
    "secret": r"[=:]\s*[\"']?[A-Za-z0-9+/_.~-]{16}|AKIA|gh[pousr]_|BEGIN [A-Z ]*PRIVATE KEY|eyJ[A-Za-z0-9_-]{8}|sk-[A-Za-z0-9]{16}|xox[abprs]-",
}

_PATTERNS = {
    "email": r"(?:\G|(?<![A-Za-z0-9._%+-]))[A-Za-z0-9._%+-]++@[A-Za-z0-9-]++(?:\.[A-Za-z0-9-]++)++",
    "ip": r"(?:\G|(?<![0-9]))[0-9]++\.[0-9]++\.[0-9]++\.[0-9]++",
    "card": r"[0-9](?:[ -]?[0-9])++",
    "phone": r"\+[0-9][ ().0-9-]+[0-9]",
    "iban": r"(?<![A-Za-z0-9_])[A-Z]{2}[0-9]{2}(?: ?[A-Z0-9]{4}){2,7}(?: ?[A-Z0-9]{1,3})?(?![A-Za-z0-9_])",
    "localphone": r"(?<![0-9A-Za-z_+().-])(?<!\+[0-9]{1,3}[ .-])\(?[0-9]{3}\)?[ .-][0-9]{3}[ .-][0-9]{4}(?![0-9A-Za-z_])",
    "secret": (
        r"(?i:(?<![a-z0-9])(?:(?:api|access|auth|secret|private|client)[ _-]?)?(?:token|secret|password|passwd|pwd|passphrase|credential|apikey|key))\s{0,4}[=:]\s{0,4}[\"']?[A-Za-z0-9+/_.~-]{16,}+=*+[\"']?"
        r"|\bAKIA[0-9A-Z]{16}\b|\bgh[pousr]_[A-Za-z0-9]{36}\b|\bsk-[A-Za-z0-9]{20,}+|\bxox[abprs]-[A-Za-z0-9-]{10,}+|\beyJ[A-Za-z0-9_-]{8,}+\.[A-Za-z0-9_-]{8,}+\.[A-Za-z0-9_-]{8,}+"
        r"|-----BEGIN [A-Z ]{0,32}PRIVATE KEY-----"
    ),
}
_SCORES = {"email": 0.8, "ip": 0.6, "card": 0.9, "phone": 0.7, "iban": 0.9, "localphone": 0.4, "secret": 0.8}
_WORDS = {
    "email": r"\b(?:e-?mail|mail|contact|write|address)\b",
    "ip": r"\b(?:ip|host|server|address|login|client)\b",
    "card": r"\b(?:card|visa|mastercard|amex|credit|debit|payment)\b",
    "phone": r"\b(?:phone|telephone|tel|call|mobile|fax|contact)\b",
    "iban": r"\b(?:iban|bank|account|konto|compte|cuenta)\b",
    "localphone": r"\b(?:phone|telephone|tel|call|mobile|fax|contact|number)\b",
    "secret": r"\b(?:token|secret|password|key|credential|login)\b",
}


def _luhn(digits: str) -> str:
    return (
        f"aggregate(sequence(1, length({digits})), 0, (a, i) -> a + case when i % 2 = 1 then cast(substr({digits}, length({digits}) - i + 1, 1) as int) "
        f"else cast(substr({digits}, length({digits}) - i + 1, 1) as int) * 2 - if(cast(substr({digits}, length({digits}) - i + 1, 1) as int) > 4, 9, 0) end) % 10 = 0"
    )


def _mod97(packed: str) -> str:
    turned = f"concat(substr({packed}, 5), substr({packed}, 1, 4))"
    return f"aggregate(split({turned}, ''), 0, (a, c) -> case when c = '' then a when c between '0' and '9' then (a * 10 + cast(c as int)) % 97 else (a * 100 + ascii(c) - 55) % 97 end) = 1"


def _valid(kind: str, m: str) -> str:
    if kind == "ip":
        return f"forall(split({m}, '[.]'), p -> length(ltrim('0', p)) <= 3 and cast(concat('0', right(ltrim('0', p), 3)) as int) <= 255)"
    if kind == "card":
        digits = f"regexp_replace({m}, '[ -]', '')"
        return f"length({digits}) between 16 and 19 and {_luhn(digits)}"
    if kind == "phone":
        return f"length(regexp_replace({m}, '[^0-9]', '')) between 8 and 15"
    if kind == "iban":
        packed = f"regexp_replace({m}, ' ', '')"
        return f"length({packed}) between 15 and 34 and {_mod97(packed)}"
    return "true"


def _let(name: str, value: str, body: str, empty: str) -> str:
    """``body`` with ``value`` worked out once and named."""
    return f"aggregate(array({value}), {empty}, (_{name}, {name}) -> {body})"


def _running(array: str, join: str, least: int) -> str:
    """Running ``join(a, b)`` over an array of ints, by doubling: m log m steps, where adding to an array m times would copy it m times."""
    shifted = f"slice(concat(array_repeat({least}, shiftleft(1, k)), x), 1, size(x))"
    return f"aggregate(sequence(0, cast(ceil(log2(greatest(size({array}), 2))) as int) - 1), {array}, (x, k) -> zip_with(x, {shifted}, (a, b) -> {join}))"


def _quote(x: str) -> str:
    return "'" + x.replace("\\", "\\\\").replace("'", "\\'") + "'"


_NO_SPANS = "cast(array() as array<struct<s: int, e: int, score: double>>)"


def _spans(kind: str) -> Column:
    """Spans of one kind in column ``text``: array<struct<s, e, score>>.

    The context of a match are the ``CONTEXT`` characters before it, as far as the match before the last one.
    """
    pattern = _quote(_PATTERNS[kind])
    before = f"right(if(i > 0 and length(t.g[i]) < {CONTEXT}, concat(right(t.g[i - 1], {CONTEXT}), t.m[i - 1], t.g[i]), t.g[i]), {CONTEXT})"
    score = f"round(least(1.0D, {_SCORES[kind]}D + if(lower({before}) rlike {_quote(_WORDS[kind])}, 0.2D, 0.0D)), 2)"
    span = f"named_struct('s', e[i] - length(x), 'e', e[i], 'score', {score})"
    found = f"filter(transform(t.m, (x, i) -> if({_valid(kind, 'x')}, {span}, null)), z -> z is not null)"
    lengths = "zip_with(t.m, slice(t.g, 1, size(t.m)), (m, g) -> length(m) + length(g))"
    ends = _let("l", lengths, _running("l", "a + b", 0), "cast(array() as array<int>)")
    walked = _let("t", f"named_struct('g', split(text, {pattern}, -1), 'm', regexp_extract_all(text, {pattern}, 0))", _let("e", ends, found, _NO_SPANS), _NO_SPANS)
    if kind not in BASE:
        walked = f"filter({walked}, s -> s.score > {ACCEPT}D)"
    return F.expr(f"if(text rlike {_quote(_NEEDS[kind])}, {walked}, {_NO_SPANS})")


def find_personal_data(docs: DataFrame, *, id_col: str = "doc_id", text_col: str = "text", carry: tuple[str, ...] = ()) -> DataFrame:
    """doc_id, text, the columns to carry, and one array of spans (s, e, score) for each kind."""
    rows = docs.select(F.col(id_col).cast("long").alias("doc_id"), F.coalesce(F.col(text_col).cast("string"), F.lit("")).alias("text"), *carry)
    return rows.select("*", *(_spans(k).alias(f"pii_{k}") for k in KINDS))


def _joined(kinds: tuple[str, ...], with_score: bool = False) -> Column:
    tail = ", ':', format_number(s.score, '0.00')" if with_score else ""
    return F.array_join(F.concat(*(F.expr(f"transform(pii_{k}, s -> concat('{k}:', s.s, ':', s.e{tail}))") for k in kinds)), ",")


def digest(found: DataFrame) -> DataFrame:
    """Per document: doc_id, a count for each base kind, base_sha256, spans, a count for each other kind, n_spans (of all kinds), scores."""
    count = lambda kinds: [F.size(f"pii_{k}").cast("long").alias(f"n_{k}") for k in kinds]
    return found.select(
        "doc_id", *count(BASE), F.sha2(F.encode(_joined(BASE), "UTF-8"), 256).alias("base_sha256"), _joined(KINDS).alias("spans"), *count(k for k in KINDS if k not in BASE),
        sum((F.size(f"pii_{k}") for k in KINDS), F.lit(0)).cast("long").alias("n_spans"), _joined(KINDS, True).alias("scores"),
    )


#: Characters of the pieces that a text is cut into before parts of it are taken.
_PIECE = 256


def redacted() -> Column:
    """``text`` with each span (overlapping spans of other kinds are one) replaced by ``<KIND>``."""
    every = "array_sort(concat(" + ", ".join(f"transform(pii_{k}, s -> named_struct('s', s.s, 'e', s.e, 'k', '{k.upper()}'))" for k in KINDS) + "))"
    # a part of a text is looked up in its pieces: counting from the start of a long text for each span would not be linear
    part = lambda a, b: f"substring(array_join(slice(c, {a} div {_PIECE} + 1, ({b}) div {_PIECE} - {a} div {_PIECE} + 1), ''), {a} % {_PIECE} + 1, {b} - {a})"
    start = "if(i = 0, 0, r[i - 1])"
    kept = f"transform(p, (s, i) -> if(s.s >= {start}, concat({part(start, 's.s')}, '<', s.k, '>'), ''))"
    tail = f"array_join(slice(c, r[size(p) - 1] div {_PIECE} + 1, size(c)), '')"
    body = f"concat(array_join({kept}, ''), substring({tail}, r[size(p) - 1] % {_PIECE} + 1))"
    body = _let("r", _let("e", "transform(p, s -> s.e)", _running("e", "greatest(a, b)", 0), "cast(array() as array<int>)"), body, "''")
    body = _let("c", f"concat(regexp_extract_all(text, '(?s).{{1,{_PIECE}}}', 0), array(''))", body, "''")
    return F.expr(f"if({' + '.join(f'size(pii_{k})' for k in KINDS)} = 0, text, {_let('p', every, body, chr(39) * 2)})")
