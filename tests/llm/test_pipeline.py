"""The pipeline against a brute-force version of its stages."""

import re

import __spark_entry__
import corpus_pipeline
import numpy as np
import sentencepiece
import pytest
from pathmetric.llm.pieces import MODEL_FILE
from test_dedup_and_mixing import near_brute

SF = "/root/testdata/sf0.001"


def test_stages_against_brute_force(spark):
    docs = spark.read.parquet(f"{SF}/documents.parquet")
    kept, sizes = docs, [docs.count()]
    for name, stage in corpus_pipeline.STAGES:
        before = {r.doc_id: r for r in kept.collect()}
        out = stage(spark, kept, SF)
        rows = out.collect()
        if name == "toxicity":
            toxic = {r.doc_id for r in spark.read.parquet(f"{SF}/labels.parquet").filter("toxic = 1").collect()}
            assert all(r == before[r.doc_id] for r in rows) and len(toxic & {r.doc_id for r in rows}) < len(toxic)
        if name == "exact_dedup":
            first = {}
            for k in sorted(before):
                first.setdefault(re.sub("[\x20\x09-\x0d]+", " ", before[k].text or ""), k)
            assert sorted(r.doc_id for r in rows) == sorted(first.values())
        if name == "near_dedup":
            ids = sorted(before)
            root = near_brute([before[k].text for k in ids])[1]
            assert sorted(r.doc_id for r in rows) == [k for n, k in enumerate(ids) if root[n] == n]
        if name == "mixing":
            assert {r.doc_id for r in rows} <= set(before) and abs(len(rows) - len(before)) < 6 * np.sqrt(len(before)) + 20
        if name == "sentencepiece":
            lib = sentencepiece.SentencePieceProcessor(model_file=MODEL_FILE)
            assert all(r.piece_ids == lib.encode(r.text) for r in rows)
        else:
            assert out.columns == docs.columns
        kept = spark.createDataFrame(rows, out.schema)
        sizes.append(len(rows))
    assert sizes[-1] > 0
    whole = corpus_pipeline.run(spark, SF)
    assert whole.count() == sizes[-1]


def test_registration():
    q, s = __spark_entry__.queries(), __spark_entry__.oracle_sql()
    assert set(s) <= set(q) and "pipeline" in q
    assert {n.split("_")[0] for n in q if re.match(r"op\d+_", n)} == {f"op{k}" for k in range(1, 11)}


def test_native_operators_stay_in_the_engine(spark):
    for name in ("op4_mixing_sources", "op6_exact_dedup"):
        plan = __spark_entry__.queries()[name](spark, SF)._jdf.queryExecution().executedPlan().toString()
        assert not re.search("Python|Pandas|Arrow", plan), name


@pytest.mark.parametrize("name, stage", corpus_pipeline.STAGES)
def test_stages_on_empty_tables_and_nulls(spark, name, stage):
    docs = spark.read.parquet(f"{SF}/documents.parquet")
    assert stage(spark, docs.limit(0), SF).count() == 0
    odd = spark.createDataFrame([(-1, None, None, None, None), (-2, "", "en", None, 0), (-3, "", None, "s", None), (-4, "x" * 50_000, "en", "s", 1), (None, None, None, None, None)], docs.schema)
    both = docs.unionByName(odd)
    out = stage(spark, both, SF)
    ids = {r.doc_id for r in out.collect()}
    if name == "exact_dedup":  # null counts as empty: one of the empty texts stays
        assert len(ids & {-1, -2, -3}) == 1 and -4 in ids
    elif name != "mixing":  # whose draw may leave any row out
        assert {-1, -2, -3, -4} <= ids
    assert out.columns == docs.columns + (["piece_ids"] if name == "sentencepiece" else [])
