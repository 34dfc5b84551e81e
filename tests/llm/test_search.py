import math
import random
from collections import Counter

from subsetsum.llm import search


def brute(docs, queries, k):
    bags = [(d, Counter(search.terms(t))) for d, t in docs]
    n = len(bags)
    average = sum(sum(b.values()) for _, b in bags) / n
    df = Counter(t for _, b in bags for t in b)
    out = []
    for q, text in queries:
        scored = []
        for d, bag in bags:
            size = sum(bag.values())
            parts = sorted((search.idf(n, df[t]) * m, bag[t]) for t, m in Counter(search.terms(text)).items() if t in bag)
            s = sum(w * c * (search.K1 + 1) / (c + search.K1 * (1 - search.B + search.B * size / average)) for w, c in parts)
            if parts:
                scored.append((-round(s, search.PLACES), d))
        out += [(q, r + 1, d, -s) for r, (s, d) in enumerate(sorted(scored)[:k])]
    return out


def test_top_k_is_that_of_all_scores(spark):
    r = random.Random(8)
    vocabulary = [f"t{int(r.paretovariate(0.7)) % 400}" for _ in range(400)]
    docs = [(d * 3, " ".join(r.choices(vocabulary, k=r.randint(0, 80)))) for d in range(700)]
    docs += [(5000, None), (5001, ""), (5002, docs[5][1]), (5003, docs[5][1]), (5003, docs[5][1])]
    queries = [(q, " ".join(r.choices(vocabulary, k=r.randint(1, 25)))) for q in range(9)] + [(20, None), (21, "nowhere"), (22, docs[5][1])]
    table = spark.createDataFrame([(d, t, 1) for d, t in docs], "doc_id long, text string, term int").repartition(3)
    asked = spark.createDataFrame(queries, "query_id long, text string")
    for chars in (4000, 10**9):
        postings, shards = search.build(table, chars)
        got = sorted(tuple(x) for x in search.search(postings, shards, asked, 7, block=5).select("query_id", "rank", "doc_id", "score").collect())
        want = brute(docs, queries, 7)
        assert [(q, k, d) for q, k, d, _ in got] == [(q, k, d) for q, k, d, _ in want]
        assert all(math.isclose(a[3], b[3], abs_tol=2e-6) for a, b in zip(got, want, strict=True))


def test_nothing_to_search(spark):
    empty = spark.createDataFrame([], "doc_id long, text string")
    asked = spark.createDataFrame([(1, "a")], "query_id long, text string")
    assert search.search(*search.build(empty), asked).collect() == []
