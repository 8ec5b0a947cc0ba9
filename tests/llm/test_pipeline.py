"""The pipeline on the smallest tables: each stage on its own input, and the whole run."""

import zlib

import numpy as np

import corpus_pipeline
from bitjoin.llm import decontamination, neardup

SF = "/root/testdata/sf0.001"


def test_stages(spark):
    docs = spark.read.parquet(f"{SF}/documents.parquet")
    columns, held = docs.columns, docs
    for name, stage in corpus_pipeline.STAGES[:3]:
        before = {r.doc_id for r in held.select("doc_id").collect()}
        kept = stage(spark, held, SF).cache()
        after = {r.doc_id for r in kept.select("doc_id").collect()}
        assert kept.columns == columns and after <= before and len(after) > 0.5 * len(before), name
        if name == "near-duplicate removal":
            assert after == {r.doc_id for r in neardup.near_duplicates(held, width=5).filter("kept").collect()}
        if name == "decontamination":
            found = decontamination.contamination(held, spark.read.parquet(f"{SF}/benchmark.parquet"))
            assert before - after == {r.doc_id for r in found.filter("contaminated").collect()}
        held = kept
    mixed = corpus_pipeline.mix(spark, held, SF).cache()
    assert mixed.columns == columns
    rows = corpus_pipeline.tokenize(spark, mixed, SF).orderBy("start").collect()
    from bitjoin import _tokenizer_assets
    from tokenizers import Tokenizer

    model, at = Tokenizer.from_file(_tokenizer_assets.path("byte_bpe_50k.json")), 0
    for doc, row in zip(mixed.orderBy("doc_id", "text").collect(), rows, strict=True):
        ids = [*model.encode(doc.text, add_special_tokens=False).ids, 2]
        assert (row.doc_id, row.start, row.n_tokens, row.ids_crc32) == (doc.doc_id, at, len(ids), zlib.crc32(np.array(ids, "<u4").tobytes()))
        at += len(ids)


def test_run_is_the_stages_one_after_another(spark):
    docs = spark.read.parquet(f"{SF}/documents.parquet")
    for _, stage in corpus_pipeline.STAGES[:-1]:
        docs = stage(spark, docs, SF).cache()
    wanted = corpus_pipeline.tokenize(spark, docs, SF)
    assert sorted(map(tuple, corpus_pipeline.run(spark, SF).collect())) == sorted(map(tuple, wanted.collect()))


def test_stages_on_odd_rows(spark):
    """Nulls, empty texts, repeated rows and columns with clashing names pass every stage."""
    docs = spark.read.parquet(f"{SF}/documents.parquet").limit(40)
    odd = spark.createDataFrame([(None, None, None, None, None), (None, "", "en", "s", 0), (3, "a b", "en", None, 3), (3, "a b", "en", None, 3), (3, "c", "de", "s", 1)], docs.schema)
    held = docs.unionByName(odd).selectExpr("*", "1 AS doc", "2 AS tag", "3 AS row", "4 AS taken", "5 AS size", "6 AS rep")
    for name, stage in corpus_pipeline.STAGES[:-1]:
        kept = stage(spark, held, SF).cache()
        assert kept.columns == held.columns and kept.count() > 0, name
        held = kept
        empty = stage(spark, held.limit(0), SF)
        assert empty.columns == held.columns and empty.count() == 0, name
    assert corpus_pipeline.tokenize(spark, held, SF).count() == held.count()
