from subsetsum.llm.queries import QUERIES
from subsetsum.llm.search import terms


def test_every_twentieth_document_is_asked_whole(spark, sf):
    docs = {r.doc_id: r.text for r in spark.read.parquet(f"{sf}/documents.parquet").collect()}
    got = QUERIES["op1_search_documents"](spark, sf).collect()
    asked = {d for d in docs if d % 20 == 0 and terms(docs[d])}
    assert len(asked) > 2 and {r.query_id for r in got} == asked
    assert all(docs[r.doc_id] == docs[r.query_id] for r in got if r["rank"] == 1)
