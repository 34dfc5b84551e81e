"""One thin query for each operator of this subpackage, over its whole table."""

from __future__ import annotations

import importlib

from pyspark.sql import functions as F

from .common import documents


def _file(name: str) -> str:
    return importlib.import_module("subsetsum._tokenizer_assets").path(name)


def op1_search(spark, sf_dir):
    """Top 10 documents for every benchmark passage whose id is divisible by 20."""
    from .search import build, search

    asked = documents(spark, sf_dir, "benchmark").where("item_id % 20 = 0").select(F.col("item_id").alias("query_id"), "text")
    return search(*build(documents(spark, sf_dir)), asked, k=10)


def op1_search_documents(spark, sf_dir):
    """Top 10 documents for every document whose id is divisible by 20, its whole text the query."""
    from .search import build, search

    docs = documents(spark, sf_dir)
    asked = docs.where("doc_id % 20 = 0").select(F.col("doc_id").alias("query_id"), "text")
    return search(*build(docs), asked, k=10)


def op2_token_files(spark, sf_dir):
    """Whole texts to ids, through Simple-8b files and back: a row for each document."""
    from .token_store import round_trip

    return round_trip(documents(spark, sf_dir), _file("byte_bpe_50k.json"), 2)


def op3_toxicity(spark, sf_dir):
    """Toxicity of every whole text."""
    from .toxicity import scored, train

    docs = documents(spark, sf_dir)
    return scored(docs, train(docs, documents(spark, sf_dir, "labels")))


def op4_quality_gam(spark, sf_dir):
    """Quality of every whole text."""
    from .gam import scored, train

    docs = documents(spark, sf_dir)
    return scored(docs, train(docs, documents(spark, sf_dir, "labels")))


def op5_pii(spark, sf_dir):
    """Personal data of every whole text."""
    from .pii import report

    return report(documents(spark, sf_dir))


def op6_ngram_join(spark, sf_dir):
    """Shingle sets and components of near duplicates."""
    from .ngram_join import near_duplicates

    return near_duplicates(documents(spark, sf_dir))


def op7_bpe_table(spark, sf_dir):
    """Ids and decoded text of every document, through the table of distinct words."""
    from .bpe_table import encode_decode

    return encode_decode(documents(spark, sf_dir), _file("byte_bpe_50k.json"))


def op8_line_dedup(spark, sf_dir):
    """Lines, dropped lines and the digest of what is left of every document."""
    from .line_dedup import dedup_lines

    kept = dedup_lines(documents(spark, sf_dir).select("doc_id", "text"))
    return kept.select("doc_id", "__lines.*", F.md5(F.coalesce("text", F.lit(""))).alias("text_md5"))


def op9_line_rules(spark, sf_dir):
    """Base figures, content share and verdict of every document."""
    from .line_crf import fit_field, judged

    docs = documents(spark, sf_dir).select("doc_id", "text")
    return judged(docs, fit_field(docs, documents(spark, sf_dir, "labels"))).select("doc_id", "__rules.*")


def op10_packing(spark, sf_dir):
    """Every piece with its sequence and place."""
    from .packing import pack_documents

    return pack_documents(documents(spark, sf_dir), _file("word_bpe_49k.json"), 1)


def pipeline(spark, sf_dir):
    """The rows of the corpus pipeline's last stage."""
    return importlib.import_module("corpus_pipeline").run(spark, sf_dir)


_all = (op1_search, op1_search_documents, op2_token_files, op3_toxicity, op4_quality_gam, op5_pii, op6_ngram_join, op7_bpe_table, op8_line_dedup, op9_line_rules, op10_packing, pipeline)
QUERIES = {f.__name__: f for f in _all}

_BM25 = """
with w as (select doc_id, unnest(regexp_extract_all(lower(coalesce(text, '')), '[\\p{L}\\p{N}]+')) as term from documents),
  tf as (select doc_id, term, count(*) as c from w group by all), size as (select doc_id, sum(c)::double as len from tf group by all),
  df as (select term, count(*)::double as df from tf group by all), total as (select (select count(*) from documents)::double as n, (select sum(c) from tf)::double as words),
  q as (select item_id as query_id, term, count(*) as m from (select item_id, unnest(regexp_extract_all(lower(coalesce(text, '')), '[\\p{L}\\p{N}]+')) as term from benchmark where item_id % 20 = 0) group by all),
  scored as (select query_id, doc_id, round(sum(m*ln(1 + (n - df + 0.5)/(df + 0.5))*c*2.2/(c + 1.2*(0.25 + 0.75*len/(words/n)))), 6) as score
    from q join df using (term) join tf using (term) join size using (doc_id), total group by all)
select query_id, rank::int as rank, doc_id, score from (select *, row_number() over (partition by query_id order by score desc, doc_id) as rank from scored) where rank <= 10
"""

_NEAR = """
with recursive w as (select doc_id, regexp_extract_all(translate(coalesce(text, ''), 'ABCDEFGHIJKLMNOPQRSTUVWXYZ', 'abcdefghijklmnopqrstuvwxyz'), '[^\\x20\\x09-\\x0D]+') as w from documents),
  s as (select doc_id, case when len(w) >= 5 then list_distinct(list_transform(range(1, len(w) - 3), lambda i: array_to_string(w[i:i + 4], ' ')))
    when len(w) > 0 then [array_to_string(w, ' ')] else []::varchar[] end as s from w),
  t as (select doc_id, len(s) as n, unnest(s) as t from s),
  links as (select x.doc_id as a, y.doc_id as b from t x join t y on x.t = y.t and x.doc_id < y.doc_id group by x.doc_id, y.doc_id, x.n, y.n having 100*count(*) >= 80*(x.n + y.n - count(*))),
  both_ways as (select a, b from links union all select b, a from links),
  near(node, root) as (select doc_id, doc_id from s union select e.b, r.root from near r join both_ways e on r.node = e.a where r.root < e.b)
select s.doc_id, len(s.s)::bigint as n_shingles, min(root) as component_id from s join near on node = s.doc_id group by s.doc_id, len(s.s)
"""

#: Queries that SQL can state; the others are held against plain Python, round trips or held-out rows.
ORACLES: dict[str, str] = {"op1_search": _BM25, "op6_ngram_join": _NEAR}
