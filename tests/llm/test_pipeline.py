from collections import defaultdict

from bitextforge import _tokenizer_assets as P
from pyspark.sql import functions as F
from tokenizers import Tokenizer

import corpus_pipeline
from bitextforge.llm import decontam, neardup, pii, quality

SF = "/root/testdata/sf0.001"


def test_stages_keep_columns_and_take_effect(spark, tmp_path):
    docs = first = spark.read.parquet(f"{SF}/documents.parquet")
    before = docs.count()
    for name, stage in corpus_pipeline.STAGES:
        out = stage(spark, docs, SF)
        if name != "best_fit_packing":
            assert out.columns == first.columns, name
        path = str(tmp_path / name)
        out.write.parquet(path)
        out = spark.read.parquet(path)
        if name == "quality_rules":
            want = {r.doc_id for r in quality.judge(docs).where("kept").collect()}
            assert {r.doc_id for r in out.collect()} == want and out.count() < before
        elif name == "near_duplicates":
            assert {r.doc_id for r in out.collect()} == {r.doc_id for r in neardup.classes(docs).where("kept").collect()}
        elif name == "decontamination":
            bad = decontam.digest(*decontam.find(docs, spark.read.parquet(f"{SF}/benchmark.parquet"))).where("contaminated")
            assert out.count() == docs.count() - bad.count()
        elif name == "personal_data":
            assert out.count() == docs.count() and not any(any(pii.base_spans(r.text).values()) for r in out.collect())
        else:
            lib = Tokenizer.from_file(P.path("byte_bpe_50k.json"))
            want = {r.doc_id: len(lib.encode(r.text, add_special_tokens=False).ids) + 1 for r in docs.collect()}
            got: dict = defaultdict(int)
            for r in out.collect():
                got[r.doc_id] += r.length
            assert got == want
        docs = out


def test_run_is_the_stages_in_a_row(spark):
    out = corpus_pipeline.run(spark, SF)
    assert out.agg(F.max(F.col("offset") + F.col("length"))).first()[0] <= 2048 and out.count() > 0
