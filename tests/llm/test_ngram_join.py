import random
import re

from subsetsum.llm import ngram_join
from subsetsum.llm.graph import components

WORD = re.compile(r"[^\x20\x09-\x0D]+")


def shingles(text):
    low = re.sub("[A-Z]", lambda m: m[0].lower(), text or "")
    w = WORD.findall(low)
    return {tuple(w[i : i + 5]) for i in range(len(w) - 4)} if len(w) >= 5 else ({tuple(w)} if w else set())


def brute(rows):
    sets = [(i, shingles(t)) for i, t in rows]
    root = {i: i for i, _ in rows}

    def find(x):
        while root[x] != x:
            x = root[x]
        return x

    for k, (i, a) in enumerate(sets):
        for j, b in sets[:k]:
            if a and b and 100 * len(a & b) >= 80 * len(a | b):
                x, y = find(i), find(j)
                root[max(x, y)] = min(x, y)
    return sorted((i, len(s), find(i)) for i, s in sets)


def texts(seed):
    r = random.Random(seed)
    vocabulary = [f"w{k}" for k in range(300)]
    passage = " ".join(r.choices(vocabulary, k=60))
    rows = ["", None, " \n", "One", "one", "a b c d", "a b  c D", "a b c d e", "é É x y z w"]
    for _ in range(12):
        base = r.choices(vocabulary, k=r.randint(5, 120))
        for _ in range(r.randint(1, 9)):
            copy = list(base)
            for _ in range(r.randint(0, max(1, len(base) // 40))):
                copy[r.randrange(len(copy))] = r.choice(vocabulary)
            rows.append(" ".join(copy) if r.random() < 0.8 else passage + " " + " ".join(copy))
    chain = r.choices(vocabulary, k=100)  # each near the next only
    for k in range(12):
        chain = chain[2:] + r.choices(vocabulary, k=2)
        rows.append(" ".join(chain))
    r.shuffle(rows)
    return [(k * 7 % 1009, t) for k, t in enumerate(rows)]


def test_matches_all_pairs(spark):
    for seed in (1, 2):
        rows = texts(seed)
        docs = spark.createDataFrame([(i, t, 1) for i, t in rows], "doc_id long, text string, n int").repartition(4)
        got = sorted(map(tuple, ngram_join.near_duplicates(docs).collect()))
        assert got == brute(rows)


def test_nothing_and_repeated_rows(spark):
    docs = spark.createDataFrame([(5, "x y z u v w"), (5, "x y z u v w"), (3, None)], "doc_id long, text string")
    assert sorted(map(tuple, ngram_join.near_duplicates(docs).collect())) == [(3, 0, 3), (5, 2, 5), (5, 2, 5)]
    assert ngram_join.one_of_each(docs).count() == 2
    assert ngram_join.near_duplicates(docs.limit(0)).collect() == []


def test_components_of_a_long_path(spark):
    edges = [(k, k + 1) for k in range(40)] + [(100, 90), (90, 95)]
    got = {r.node: r.component for r in components(spark.createDataFrame(edges, "a long, b long")).collect()}
    assert got == {k: 0 for k in range(41)} | {90: 90, 95: 90, 100: 90}
