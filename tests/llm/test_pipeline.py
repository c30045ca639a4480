import pytest
from pyspark.sql import functions as F

import corpus_pipeline as cp
from boxcurve.llm import parity_join, personal_data, template_leaks
from boxcurve.llm.scratch import Scratch


def test_stages_in_turn(spark, sf):
    docs = spark.read.parquet(f"{sf}/documents.parquet")
    names = [n for n, _ in cp.STAGES]
    assert names == ["language_id", "ngram_jaccard", "decontamination", "personal_data", "source_mix"]
    before = docs
    for name, stage in cp.STAGES[:-1]:
        after = stage(spark, before, sf).cache()
        assert after.columns == docs.columns
        kept = {r["doc_id"] for r in after.select("doc_id").collect()}
        was = {r["doc_id"] for r in before.select("doc_id").collect()}
        if name == "ngram_jaccard":  # ids of documents are unique and not null
            assert kept == {r["component_id"] for r in parity_join.ngram_jaccard_components(before).collect()}
        elif name == "decontamination":
            assert was - kept == {r["doc_id"] for r in template_leaks.find_leaks(before, spark.read.parquet(f"{sf}/benchmark.parquet")).collect()}
        elif name == "personal_data":
            assert kept == was and personal_data.digest(personal_data.find_personal_data(after)).where("n_email + n_ip + n_phone > 0").count() == 0
        else:
            assert len(kept) >= 0.95 * len(was)
        before = after
    last = cp.STAGES[-1][1](spark, before, sf)
    counts = {r["doc_id"]: r["count"] for r in last.groupBy("doc_id").count().collect()}
    assert counts and max(counts.values()) <= 2 and set(counts) <= kept


def test_odd_rows(spark, sf):
    """Nulls, empty texts, repeated ids and extra columns pass through every stage."""
    docs = spark.read.parquet(f"{sf}/documents.parquet").limit(60)
    odd = spark.createDataFrame([(9001, None, None, None, None), (9002, "", "en", None, 0), (None, "the and of the", None, "a", 3), (9003, "the of and " * 9, "en", None, None), (9003, "the of and " * 9, "en", None, None)], docs.schema)
    rows = docs.unionByName(odd).withColumns({"score": F.lit(1), "size": F.lit("x"), "copies": F.lit(2)})
    for _, stage in cp.STAGES[:-1]:
        rows = stage(spark, rows, sf)
        assert rows.columns == docs.columns
        rows = Scratch(spark, "odd").keep(rows, "stage")
    kept = [r["doc_id"] for r in rows.collect()]
    assert kept.count(9003) == 1 and kept.count(None) == 1 and not {9001, 9002} & set(kept)
    assert set(cp.STAGES[-1][1](spark, rows, sf).select("doc_id").collect()) <= {(i,) for i in kept}
    assert cp.STAGES[-1][1](spark, rows.limit(0), sf).count() == 0


def test_rows_that_share_an_id(spark, sf):
    """Different texts with one id, null ids and repeats: copies go, the rest stays, and leaks are judged by row."""
    item = spark.read.parquet(f"{sf}/benchmark.parquet").where("length(text) > 80").orderBy("item_id").first()["text"]
    base = [f"{a} {b}" for a in "the of and to in".split() for b in "man day way house water".split()]
    text = lambda k: " ".join(base[k:] + base[:k]) + f" number {'x' * k} end"
    rows = [(1, text(1)), (1, text(9)), (1, text(1)), (2, text(1)), (None, text(15)), (None, text(15)), (None, text(21)), (3, text(5) + " " + item), (3, text(6)), (4, None), (5, "")]
    docs = spark.createDataFrame([(i, t, "en", "s", None) for i, t in rows], "doc_id bigint, text string, lang string, source string, n_chars bigint")
    docs = Scratch(spark, "odd").keep(docs, "docs")
    near = Scratch(spark, "odd").keep(cp.drop_near_copies(spark, docs, sf), "near")
    key = lambda x: (x[0] is None, x[0] or 0, x[1] is None, x[1] or "")
    got = sorted(((r["doc_id"], r["text"]) for r in near.collect()), key=key)
    assert got == sorted({rows[0], rows[1], rows[4], rows[6], rows[7], rows[8], rows[9], rows[10]}, key=key)
    clean = cp.drop_leaks(spark, near, sf)
    assert sorted(((r["doc_id"], r["text"]) for r in clean.collect()), key=key) == [x for x in got if x != rows[7]]
    mixed = cp.mix(spark, Scratch(spark, "odd").keep(clean, "clean"), sf).collect()
    taken = {(r["doc_id"], r["text"], r["copy"]) for r in mixed}
    assert len(taken) == len(mixed) and {x[:2] for x in taken} <= set(got) and not {4, 5} & {x[0] for x in taken}
    words = sum(len((t or "").split()) for _, t in got if (_, t) != rows[7])
    assert 1.2 * words < sum(len(x[1].split()) for x in taken) <= 2 * words


def test_names():
    assert cp.ORACLE_SQL is None and all(callable(f) for _, f in cp.STAGES)


@pytest.fixture(autouse=True)
def _free(spark):
    yield
    spark.catalog.clearCache()
