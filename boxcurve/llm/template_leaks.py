"""Benchmark decontamination by template canonicalisation.

DataFrame expressions only.  Texts become tokens (runs of letters, numbers); numbers, names
(capitalised words) and units become typed placeholders, other words are lower-cased.  Windows of
``WINDOW`` template tokens are hashed by doubling (pairs, then pairs of pairs) and joined with the
windows of the benchmark.  A second form of the template keeps names as lower-cased words, so that
copies in capitals or in lower case are found too; by this form only unchanged values leak.  For each document and item that share enough windows the slots are
compared: where the alignment puts a value of the item over a value of the document, equal
values must meet equal values.  A consistent change is a re-parameterised question and counts
as a leak; an inconsistent one does not.  An item leaks as well when windows whose tokens are
equal but for letter case reach the cover and at most one slot differs: a copy with one number
mistyped.  Such a row has the cover of those windows and is not reparameterised.

A window of a template says something if at least half of it are words.  Items that have no such window
(tables of numbers, lists of names) are looked for by a third form, their tokens as they
are but for letter case, of which every window counts.  Items with fewer than ``WINDOW`` tokens have no window:
one leaks into a document that has the same tokens and no others.  Items without a token leak into nothing.

The benchmark is small; its windows are broadcast only while they number at most ``MOST_BROADCAST``
(counted), else the join shuffles.  Patterns never give characters back, so very long texts
of any make are read once.

Nulls: null texts are empty; rows with a null id cannot be named and are not reported.  Empty texts hold no item.
Ties between alignments go to the smallest shift.  Repeated
rows are reported once for each id and item; other columns are ignored; empty tables give no rows.
"""

from __future__ import annotations

from pyspark.sql import DataFrame
from pyspark.sql import functions as F

WINDOW = 6
MOST_BROADCAST = 500_000
#: Words that are units of measure or money.
UNITS = (
    "mm cm km kg mg lb lbs oz ft mph kmh hz ghz mb gb tb ml meter meters metre metres kilometer kilometers kilometre kilometres mile miles foot feet inch inches yard yards "
    "gram grams kilogram kilograms pound pounds ounce ounces ton tons liter liters litre litres gallon gallons second seconds minute minutes hour hours day days week weeks month months year years "
    "cent cents dollar dollars euro euros usd eur gbp percent degree degrees"
).split()


def tokens(text: str) -> str:
    return rf"regexp_extract_all(coalesce({text}, ''), '[0-9]++(?:[.,][0-9]++)*+|\\p{{L}}++', 0)"


def template(tokens: str) -> str:
    """Hash of each template token: 1 number, 2 name, 3 unit, or the hash of the lower-cased word."""
    units = ", ".join(f"'{u}'" for u in UNITS)
    return (
        f"transform({tokens}, x -> case when x < ':' then 1L when x >= 'A' and x < '[' and length(x) > 1 and substr(x, 2) = lower(substr(x, 2)) then 2L "
        f"when lower(x) in ({units}) then 3L else xxhash64(lower(x)) end)"
    )


def nameless(tokens: str, template: str) -> str:
    """The template without placeholders for names."""
    return f"transform({template}, (t, i) -> if(t = 2, xxhash64(lower({tokens}[i])), t))"


def _paired(a: str, b: str, n: str, shift: int) -> str:
    return f"zip_with(slice({a}, 1, {n}), slice({b}, {shift + 1}, {n}), (x, y) -> xxhash64(x, y))"


def with_windows(rows: DataFrame, template: str, out: str) -> DataFrame:
    """Adds ``out`` (hash of each window of the template); by doubling: 2, 4 and 4 + 2 tokens."""
    none = "cast(array() as array<bigint>)"
    one = rows.withColumn("pairs", F.expr(f"if(size({template}) >= {WINDOW}, {_paired(template, template, f'size({template}) - 1', 1)}, {none})"))
    two = one.withColumn("fours", F.expr(f"if(size(pairs) >= 3, {_paired('pairs', 'pairs', 'size(pairs) - 2', 2)}, {none})"))
    return two.withColumn(out, F.expr(f"if(size(fours) >= 3, {_paired('fours', 'pairs', 'size(fours) - 2', 4)}, {none})")).drop("pairs", "fours")


#: Forms of an item: template, template with names as words, tokens as they are.
FORMS = ((0, "template", "windows"), (1, "plain", "plain_windows"), (2, "literal", "literal_windows"))


def _prepared(table: DataFrame, id_col: str, text_col: str, literal: bool) -> DataFrame:
    rows = table.select(F.col(id_col).cast("long").alias("id"), F.col(text_col).cast("string").alias("text")).where("id is not null")
    named = rows.select("id", F.expr(tokens("text")).alias("tokens")).select("id", "tokens", F.expr(template("tokens")).alias("template"))
    both = named.withColumn("plain", F.expr(nameless("tokens", "template")))
    made = with_windows(with_windows(both, "template", "windows"), "plain", "plain_windows")
    return with_windows(made.withColumn("literal", F.expr("transform(tokens, x -> xxhash64(lower(x)))")), "literal", "literal_windows") if literal else made


def _whole_items(docs: DataFrame, items: DataFrame, id_col: str, text_col: str, small) -> DataFrame:
    """Documents that are one of the items too short for a window, word for word."""
    low = "transform({}, x -> lower(x))"
    asked = small(items.select(F.col("id").alias("item_id"), F.expr(low.format("tokens")).alias("item_words"), F.expr("size(filter(template, x -> x between 1 and 3))").cast("long").alias("n_slots")).withColumn("h", F.xxhash64("item_words")))
    texts = docs.select(F.col(id_col).cast("long").alias("doc_id"), F.expr(low.format(tokens(f"cast(`{text_col}` as string)"))).alias("words")).where(f"doc_id is not null and size(words) between 1 and {WINDOW - 1}")
    met = texts.withColumn("h", F.xxhash64("words")).join(asked, "h").where("words = item_words")
    return met.select("doc_id", "item_id", F.lit(1.0).alias("cover"), "n_slots", F.lit(0).cast("long").alias("n_changed"), F.lit(False).alias("reparameterised")).distinct()


def find_leaks(docs: DataFrame, benchmark: DataFrame, *, id_col: str = "doc_id", text_col: str = "text", item_col: str = "item_id", item_text_col: str = "text", least_cover: float = 0.5) -> DataFrame:
    """One row for each document and item that leaks into it: doc_id, item_id, cover, n_slots, n_changed, reparameterised."""
    every = _prepared(benchmark, item_col, item_text_col, True).dropDuplicates(["id"])
    spoken_in = lambda t, p: f"size(filter(slice({t}, {p} + 1, {WINDOW}), x -> x > 3 or x < 1)) * 2 >= {WINDOW}"
    says = f"size(windows) > 0 and exists(sequence(0, size(windows) - 1), p -> ({spoken_in('template', 'p')}) or ({spoken_in('plain', 'p')}))"
    kind = F.expr(f"case when size(tokens) between 1 and {WINDOW - 1} then 'short' when {says} then 'worded' else 'wordless' end")
    items = every.withColumn("kind", kind)
    kinds = {r["kind"] for r in items.select("kind").distinct().collect()}  # three at most
    wordless = "wordless" in kinds
    used = FORMS if wordless else FORMS[:2]
    forms = F.explode(F.array(*(F.struct(F.lit(k).alias("form"), F.col(t).alias("form_template"), F.col(w).alias("form_windows")) for k, t, w in used)))
    placed = items.where("kind <> 'short'").select(F.col("id").alias("item_id"), "kind", forms.alias("f")).where("(f.form = 2) = (kind = 'wordless')")
    placed = placed.select("item_id", "f.form", "f.form_template", F.posexplode_outer("f.form_windows").alias("item_at", "window"))
    spoken = placed.where(F.expr(f"form = 2 or ({spoken_in('form_template', 'item_at')})")).where("window is not null").select("item_id", "form", "item_at", "window")
    total = spoken.groupBy("item_id", "form").agg(F.count("*").alias("item_windows"))
    held = spoken.limit(MOST_BROADCAST + 1).count()
    small = (lambda d: F.broadcast(d)) if held <= MOST_BROADCAST else (lambda d: d)

    # the outer form: the optimiser would copy all of the expressions above into a filter on their size
    pairs = "zip_with(windows, plain_windows, (x, y) -> if(x = y, array(x), array(x, y)))"
    if wordless:  # a window without names and numbers is the same in all forms
        pairs = f"zip_with({pairs}, literal_windows, (x, z) -> if(array_contains(x, z), x, concat(x, array(z))))"
    seen = _prepared(docs, id_col, text_col, wordless).select(F.col("id").alias("doc_id"), F.posexplode_outer(F.expr(pairs)).alias("doc_at", "both")).select("doc_id", "doc_at", F.explode_outer("both").alias("window"))
    hits = seen.join(small(spoken), "window").select("doc_id", "item_id", "form", "item_at", (F.col("doc_at") - F.col("item_at")).alias("shift"))
    lined = hits.groupBy("doc_id", "item_id", "form", "shift").agg(F.count_distinct("item_at").alias("n"), F.sort_array(F.collect_set("item_at")).alias("item_ats"))
    # one alignment may be cut by an inserted word: the cover counts all, the slots use the best
    best = lined.groupBy("doc_id", "item_id", "form").agg(
        F.size(F.array_distinct(F.flatten(F.collect_list("item_ats")))).alias("covered"), F.max_by(F.struct("shift", "item_ats"), F.struct(F.col("n"), -F.col("shift"))).alias("top"), F.collect_list(F.when(F.col("form") > 0, F.struct("shift", "item_ats"))).alias("lines")
    )
    near = best.join(small(total), ["item_id", "form"]).withColumn("cover", F.col("covered") / F.col("item_windows")).where(F.col("cover") >= least_cover).select("doc_id", "item_id", "form", "cover", "top", "lines", "item_windows")

    originals = docs.select(F.col(id_col).cast("long").alias("doc_id"), F.col(text_col).cast("string").alias("doc_text"))
    asked = small(items.select(F.col("id").alias("item_id"), F.col("tokens").alias("item_tokens"), F.col("template").alias("item_template")))
    both = originals.join(near, "doc_id").join(asked, "item_id").withColumn("doc_tokens", F.expr(tokens("doc_text"))).drop("doc_text")
    at = f"array_distinct(flatten(transform(top.item_ats, p -> sequence(p, p + {WINDOW - 1}))))"
    slots = f"transform(filter({at}, p -> item_template[p] between 1 and 3), p -> named_struct('v', lower(item_tokens[p]), 'd', lower(get(doc_tokens, p + top.shift))))"
    # equal tokens make equal windows of the second form, so its alignments hold all of them
    same = f"transform(slice(item_tokens, p + 1, {WINDOW}), x -> lower(x)) = transform(slice(doc_tokens, p + s.shift + 1, {WINDOW}), x -> lower(x))"
    literal = f"size(array_distinct(flatten(transform(lines, s -> filter(s.item_ats, p -> {same}))))) / item_windows"
    valued = both.withColumn("slots", F.expr(slots)).withColumn("literal", F.expr(literal)).select("doc_id", "item_id", "form", "cover", "literal", "slots")
    judged = valued.select(
        "doc_id",
        "item_id",
        "form",
        F.round("cover", 6).alias("cover"),
        F.col("literal"),
        F.size("slots").cast("long").alias("n_slots"),
        F.expr("cast(size(filter(slots, s -> not (s.v <=> s.d))) as bigint)").alias("n_changed"),
        F.expr("size(array_distinct(slots)) = size(array_distinct(transform(slots, s -> s.v))) and forall(slots, s -> s.d is not null)").alias("consistent"),
    )
    alike = F.expr("consistent and (form = 0 or n_changed = 0)")
    by = lambda f, c, other: F.coalesce(f(F.when(F.col("alike"), F.col(c))), f(other)).alias(c)
    found = judged.withColumn("alike", alike).groupBy("doc_id", "item_id").agg(
        by(F.max, "cover", F.round("literal", 6)), by(F.max, "n_slots", F.col("n_slots")), by(F.min, "n_changed", F.col("n_changed")),
        F.coalesce(F.min(F.when(F.col("alike"), F.col("n_changed"))) > 0, F.lit(False)).alias("reparameterised"),
        (F.max("alike") | (F.max("literal") >= least_cover) & (F.max("n_changed") <= 1)).alias("leaks"),
    )
    leaks = found.where("leaks").drop("leaks")
    return leaks.unionByName(_whole_items(docs, items.where("kind = 'short'"), id_col, text_col, small)) if "short" in kinds else leaks
