"""The pipeline's stages: what each keeps, on the given documents and on odd ones."""

from pyspark.sql import functions as F

import corpus_pipeline as cp
from veilspark.llm.langid import held_out

from .conftest import SF


def test_stages_and_columns(spark, docs):
    names = [n for n, _ in cp.STAGES]
    assert names == ["language ID", "line dedup", "near-dedup", "suffix-array dedup", "packing"]
    rows = docs
    for name, stage in cp.STAGES:
        out = stage(spark, rows, SF)
        if name != "packing":
            assert out.columns == cp.COLUMNS
            assert set(r[0] for r in out.select("doc_id").collect()) <= set(r[0] for r in rows.select("doc_id").collect())
        else:
            assert {"doc_id", "sequence_id", "offset", "length"} <= set(out.columns)
        rows = out


def test_run_packs_what_is_left(spark):
    out = cp.run(spark, SF)
    left = out.select("doc_id").distinct().count()
    assert 0 < left <= 200
    assert out.groupBy("sequence_id").sum("length").where("`sum(length)` > 1024").isEmpty()


def test_stages_stand_odd_documents(spark, odd, none):
    assert {r.doc_id for r in cp.line_dedup(spark, odd, SF).collect()} >= {1, 4, 9, 10, 11}
    assert 5 not in {r.doc_id for r in cp.near_dedup(spark, odd, SF).collect()}
    assert {r.doc_id for r in cp.repeated_spans(spark, odd, SF).collect()} >= {1, 2, 3, 4, 7, 8}
    for stage in (cp.line_dedup, cp.near_dedup, cp.repeated_spans, cp.packing):
        assert stage(spark, none, SF).count() == 0


def test_language_id_keeps_the_wanted_language(spark, docs):
    hidden = docs.withColumn("lang", F.when(held_out(F.col("doc_id")), F.lit("en")).otherwise(F.col("lang")))  # what is not learned from says nothing
    left = {r.doc_id for r in cp.language_id(spark, hidden, SF).collect()}
    rows = docs.select("doc_id", "lang").collect()
    assert left == {r.doc_id for r in rows if r.lang == "en"} and len(left) < len(rows)
