import re

import corpus_pipeline
from subsetsum.llm import ngram_join
from subsetsum.llm.line_crf import judged

SF = "/root/testdata/sf0.001"
COLUMNS = ["doc_id", "text", "lang", "source", "n_chars"]


def test_each_stage_acts_on_what_the_last_one_kept(spark, tmp_path):
    docs = spark.read.parquet(f"{SF}/documents.parquet")
    before = {r.doc_id: r.text for r in docs.collect()}
    for k, (name, stage) in enumerate(corpus_pipeline.STAGES):
        stage(spark, docs, SF).write.parquet(f"{tmp_path}/{k}")
        out = spark.read.parquet(f"{tmp_path}/{k}")
        if name == "packing":
            assert {r.doc_id for r in out.collect()} == set(before)
            assert max(r.offset + r.length for r in out.collect()) <= 4096
            break
        assert sorted(out.columns) == sorted(COLUMNS)
        now = {r.doc_id: r.text for r in out.collect()}
        assert set(now) <= set(before) and all(r.n_chars == len(r.text) for r in out.collect())
        if name == "quality_rules":
            kept = {r.doc_id for r in judged(docs, None).where("__rules.base_failed").collect()}
            assert not kept & set(now)
            assert len(now) > 0.5 * len(before)
        if name == "line_dedup":
            assert all(set(now[d].split("\n")) <= set(before[d].split("\n")) for d in now)
        if name == "near_duplicates":
            classes = {r.doc_id: r.component_id for r in ngram_join.near_duplicates(docs).collect()}
            assert set(now) == set(classes.values())
        if name == "pii":
            assert not any(re.search(r"[\w.]+@[\w-]+\.[\w.]+", t) for t in now.values())
        docs, before = out, now


def test_run_gives_the_packed_rows(spark):
    rows = corpus_pipeline.run(spark, SF).collect()
    assert rows and {"doc_id", "piece", "start", "length", "ids_crc32", "sequence_id", "offset"} <= set(rows[0].asDict())
