"""Nulls in any column, empty and very long texts, ties, repeated rows, empty tables, clashing names."""

from subsetsum import _tokenizer_assets as files
import pytest

from subsetsum.llm import bpe_table, common, gam, line_crf, line_dedup, ngram_join, packing, pii, search, token_store, toxicity

BYTE, WORD = files.path("byte_bpe_50k.json"), files.path("word_bpe_49k.json")
CLASHES = "n int, w string, token long, h1 long, band long, score double, rank int, kind string, line string, pos int, block int, island int, rep long, component string"
LONG = "a very long text that goes on and on, word after word\n" * 4000
TEXTS = [
    (1, "plain words in a line that is long enough"), (None, "text of no one, mail x@y.org"), (3, None), (4, ""), (5, " \n\t "), (6, "z" * 200_000), (7, LONG),
    (8, "same text in two rows, and some more words"), (8, "same text in two rows, and some more words"), (9, "same text in two rows, and some more words"), (-5, "☃ é 日本語 " * 50),
]


@pytest.fixture(scope="module")
def docs(spark):
    extra = (None,) * len(CLASHES.split(", "))
    return spark.createDataFrame([(d, t, *extra) for d, t in TEXTS], f"doc_id long, text string, {CLASHES}").repartition(3)


@pytest.fixture(scope="module")
def labels(spark):
    return spark.createDataFrame([(1, 1, 0), (8, 0, 1), (None, 1, 1), (7, None, None), (-5, 1, 0)], "doc_id long, quality int, toxic int")


def runs(docs, labels):
    yield "search", lambda d: search.search(*search.build(d), d.selectExpr("doc_id as query_id", "text"), 3), None
    yield "token files", lambda d: token_store.round_trip(d, BYTE, 2), len(TEXTS)
    yield "toxicity", lambda d: toxicity.scored(d, toxicity.train(d, labels)), len(TEXTS)
    yield "quality", lambda d: gam.scored(d, gam.train(d, labels)), len(TEXTS)
    yield "pii", pii.report, len(TEXTS)
    yield "redaction", pii.redacted, len(TEXTS)
    yield "prefix join", ngram_join.near_duplicates, len(TEXTS)
    yield "word table", lambda d: bpe_table.encode_decode(d, BYTE), len(TEXTS)
    yield "lines", line_dedup.dedup_lines, len(TEXTS)
    yield "rules", lambda d: line_crf.judged(d, line_crf.fit_field(d, labels)), len(TEXTS)
    yield "packing", lambda d: packing.pack_documents(d, WORD, 1).where("piece = 0"), len(TEXTS)


def test_every_operator_on_odd_and_empty_tables(docs, labels):
    for name, run, rows in runs(docs, labels):
        got = run(docs).collect()
        assert rows is None or len(got) == rows, name
        assert run(docs.limit(0)).collect() == [], name


def test_results_of_odd_rows(docs, labels):
    classes = sorted((r.doc_id or 0, r.n_shingles, r.component_id) for r in ngram_join.near_duplicates(docs).collect())
    assert [c for c in classes if c[0] in (8, 9)] == [(8, 5, 8), (8, 5, 8), (9, 5, 8)]
    assert (3, 0, 3) in classes and (6, 1, 6) in classes
    kept = {r.doc_id for r in ngram_join.one_of_each(docs).collect()}
    assert 9 not in kept and {8, 3, 4, 5} <= kept
    found = search.search(*search.build(docs), docs.where("doc_id = 9").selectExpr("doc_id as query_id", "text"), 3).orderBy("rank").collect()
    assert [r.doc_id for r in found] == [8, 8, 9]
    lines = {(r.doc_id, r.text): r["__lines"].n_dropped for r in line_dedup.dedup_lines(docs).collect()}
    assert lines[(8, TEXTS[7][1])] == 0 and lines[(9, "")] == 1
    whole = [r for r in line_dedup.dedup_lines(docs).collect() if r.doc_id == 7]
    assert whole[0]["__lines"].n_dropped == 3999


def test_intermediate_tables_can_be_forgotten(spark, docs):
    kept = common.cut(docs.select("doc_id"))
    assert kept.count() == len(TEXTS)
    assert common.forget(spark) >= 1
    assert common.forget(spark) == 0


def test_one_of_each_drops_only_what_is_alike(spark):
    text = lambda name: " ".join(f"{name}{k}" for k in range(40))
    rows = [(None, text("a")), (None, text("b")), (None, text("b")), (None, None), (None, ""), (7, text("c")), (7, text("d")), (7, text("d")), (8, text("c")), (9, text("d") + " more"), (10, None)]
    docs = spark.createDataFrame(rows, "doc_id long, text string").repartition(3)
    got = sorted(((r.doc_id or 0, r.text or "") for r in ngram_join.one_of_each(docs).collect()))
    assert got == sorted([(0, text("a")), (0, text("b")), (0, ""), (0, ""), (7, text("c")), (7, text("d")), (10, "")])
