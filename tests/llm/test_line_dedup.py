import random

from pyspark.sql import functions as F

from subsetsum.llm import common, graph, line_dedup
from subsetsum.llm.line_dedup import SHINGLE


def char_set(line):
    """Runs of characters at every place; a shorter line is a set of itself."""
    return {line[k : k + SHINGLE] for k in range(len(line) - SHINGLE + 1)} or {line}


def brute(rows):
    """(doc_id, position) of the lines to remove, by comparing all pairs of lines."""
    lines = []
    for d, t in sorted(r for r in rows if r[1] is not None):
        lines += [(d, p, x.strip(" ")) for p, x in enumerate(t.split("\n"))]
    lines = [x for x in lines if x[2]]
    sets, root = [char_set(x[2]) for x in lines], list(range(len(lines)))

    def find(k):
        while root[k] != k:
            k = root[k]
        return k

    for i in range(len(lines)):
        for j in range(i):
            if 100 * len(sets[i] & sets[j]) >= 80 * len(sets[i] | sets[j]):
                x, y = find(i), find(j)
                root[max(x, y)] = min(x, y)
    return {lines[k][:2] for k in range(len(lines)) if find(k) != k}


def corpus(seed):
    r = random.Random(seed)
    words = [f"word{k}" for k in range(400)]
    bank = [" ".join(r.choices(words, k=r.randint(4, 40))) for _ in range(25)]
    bank += ["https://example.org/" + "".join(r.choices("abcdef", k=40)) for _ in range(4)]
    bank += ["short", "a line", "", "=" * 40, "\U0001f600" * 20 + "x" * 9000, "日本語の文章がここにあります" * 3]
    rows = [(900, None), (901, ""), (902, "\n\n")]
    for d in range(60):
        text = []
        for _ in range(r.randint(1, 6)):
            line = r.choice(bank).split(" ")
            for _ in range(r.choice([0, 0, 1, 2])):
                line[r.randrange(len(line))] = r.choice(words)
            text.append(r.choice(["", " "]) + " ".join(line))
        rows.append((d, "\n".join(text)))
    return rows


def test_removes_only_duplicates_and_nearly_all(spark):
    for seed in (3, 4):
        rows = corpus(seed)
        docs = spark.createDataFrame([(d, t, "x") for d, t in rows], "doc_id long, text string, pos string").repartition(4)
        gone = {(r.doc_id, r.pos) for r in line_dedup.duplicate_lines(docs).collect()}
        due = brute(rows)
        assert gone <= due and len(gone) >= 0.98 * len(due)
        got = {r.doc_id: r.text for r in line_dedup.dedup_lines(docs).collect()}
        assert got == {d: t if t is None else "\n".join(x for p, x in enumerate(t.split("\n")) if (d, p) not in gone) for d, t in rows}


def test_repeated_rows_and_nothing(spark):
    line = "a line that is long enough to be compared with others"
    docs = spark.createDataFrame([(1, line), (1, line), (2, line + "\nkept"), (3, None)], "doc_id long, text string")
    got = sorted((r.doc_id, r.text or "", r["__lines"].n_dropped) for r in line_dedup.dedup_lines(docs).collect())
    assert got == [(1, line, 0), (1, line, 0), (2, "kept", 1), (3, "", 0)]
    assert line_dedup.dedup_lines(docs.limit(0)).collect() == []


def test_template_lines_in_long_lists_are_all_compared(spark):
    # unlike lines with the same least hashes, and in the middle of their lists pairs that are alike
    r = random.Random(11)
    common = " ".join(f"common{k}" for k in range(60))
    bases = [[f"own{r.randrange(10**6)}" for _ in range(30)] for _ in range(120)]
    rows = []
    for d, base in enumerate(bases):
        near = [f"other{r.randrange(10**6)}" if k < 3 else w for k, w in enumerate(base)]
        rows += [(2 * d, f"{common} {' '.join(base)}"), (2 * d + 1, f"{common} {' '.join(near)}")]
    docs = spark.createDataFrame(rows, "doc_id long, text string").repartition(4)
    gone = {(x.doc_id, x.pos) for x in line_dedup.duplicate_lines(docs).collect()}
    due = brute(rows)
    assert len(due) == 120
    assert gone == due


def test_hot_keys_are_salted_without_a_change(spark, monkeypatch):
    rows = corpus(6)
    docs = spark.createDataFrame(rows, "doc_id long, text string").repartition(4)
    plain = {(x.doc_id, x.pos) for x in line_dedup.duplicate_lines(docs).collect()}
    monkeypatch.setattr(common, "HOT_ROWS", 2)
    assert {(x.doc_id, x.pos) for x in line_dedup.duplicate_lines(docs).collect()} == plain == brute(rows)


def test_fuzzy_lines_of_the_table_against_all_pairs(spark):
    found = spark.read.parquet("/root/testdata/sf0.001/documents.parquet").select("doc_id", "text")
    rows = [(r.doc_id, r.text) for r in found.collect()]
    due, gone = brute(rows), {(x.doc_id, x.pos) for x in line_dedup.duplicate_lines(found).collect()}
    assert gone <= due and len(gone) >= 0.95 * len(due)


def test_lines_a_little_too_unlike_are_not_verified_pair_by_pair(spark, monkeypatch):
    # copies of one line that differ in some words each: most pairs lie below the bound, some above
    r, seen, run = random.Random(5), [], line_dedup._verified
    base, rows = [f"w{r.randrange(10**5)}" for _ in range(60)], []
    for d in range(160):
        rows.append((d, " ".join(f"x{r.randrange(10**5)}" if r.random() < 0.07 else w for w in base)))
    due = brute(rows)
    assert 20 < len(due) < 150
    docs = spark.createDataFrame(rows, "doc_id long, text string").repartition(4)
    monkeypatch.setattr(line_dedup, "_verified", lambda pairs, *a: seen.append(pairs.count()) or run(pairs, *a))
    for short in (500, 3):  # pair by pair, by shingles
        monkeypatch.setattr(line_dedup, "SHORT", short)
        gone = {(x.doc_id, x.pos) for x in line_dedup.duplicate_lines(docs).collect()}
        assert gone <= due and len(gone) >= 0.95 * len(due)
        assert sum(seen) < 1200  # of 12,720 pairs
        seen.clear()


def test_a_set_is_made_once_a_pair_and_a_text_is_split_once(spark):
    # the optimizer copies an expression to each place that names it, and to filters of its own
    docs = spark.createDataFrame(corpus(7), "doc_id long, text string")
    lines = docs.select(F.col("doc_id").alias("h1"), F.col("text").alias("line"))
    pairs = spark.createDataFrame([(1, 2)], "a long, b long")
    plan = lambda df: df._jdf.queryExecution().optimizedPlan().toString()
    assert plan(line_dedup._verified(pairs, lines, 80)).count("array_distinct") == 2  # one a side
    assert plan(line_dedup._bounded(lines)).count("array_distinct") == 1
    assert plan(line_dedup._lines(docs)).count("split(") == 1
    for line, n in ((None, None), ("", 0), ("short", 0), ("x" * 9, 0), ("x" * 30, 1), ("0123456789a", 2), ("\U0001f600" * 9 + "ab", 2)):
        got = spark.createDataFrame([(line,)], "line string").select(F.size(line_dedup._set(F.col("line"))).alias("n")).first().n
        assert got == (n if line is not None else 0)


def test_copies_of_hot_hubs_are_not_broadcast(spark, monkeypatch):
    monkeypatch.setattr(common, "HOT_ROWS", 2)
    seen, run = [], common.spread_join
    monkeypatch.setattr(line_dedup, "spread_join", lambda *a, **k: seen.append(run(*a, **k)) or seen[-1])
    base = [f"w{k}" for k in range(40)]
    lines = spark.createDataFrame([(k, " ".join([*base, f"x{k}"])) for k in range(8)], "h1 long, line string")
    pairs = spark.createDataFrame([(0, k) for k in range(1, 8)], "a long, b long")
    assert line_dedup._verified(pairs, lines, 80).count() == 7
    plan = seen[0]._jdf.queryExecution().optimizedPlan().toString()
    assert "strategy=merge" in plan


def test_components_end_without_a_round_that_moves_nothing(spark, monkeypatch):
    rounds, run = [], graph._star
    monkeypatch.setattr(graph, "_star", lambda *a: rounds.append(1) or run(*a))
    found = lambda edges: {(r.node, r.component) for r in graph.components(spark.createDataFrame(edges, "a long, b long")).collect()}
    assert found([(1, 5), (6, 1), (3, 3), (2, 9)]) == {(1, 1), (5, 1), (6, 1), (2, 2), (9, 2)} and not rounds
    r = random.Random(2)
    edges = [(k, k + 1) for k in range(40)] + [(r.randrange(100, 160), r.randrange(100, 160)) for _ in range(30)]
    root = {n: n for e in edges for n in e}
    for _ in edges:
        for a, b in edges:
            root[a] = root[b] = min(root[a], root[b])
    assert found(edges) == {(n, c) for n, c in root.items() if any(n in e and e[0] != e[1] for e in edges)}
    assert found([]) == set()


def test_shingles_are_hashed_in_utf16_whatever_the_line(spark):
    plain, wide = "0123456789ab", "\U0001f6000123456789ab"
    found = spark.createDataFrame([(0, plain), (1, wide)], "k int, line string").select("k", line_dedup._set(F.col("line")).alias("s"))
    sets = {r.k: set(r.s) for r in found.collect()}
    runs = [(line[k : k + SHINGLE],) for line in (plain, wide) for k in range(len(line) - SHINGLE + 1)]
    due = spark.createDataFrame(runs, "run string").select(F.xxhash64(F.encode("run", "UTF-16BE")).alias("t")).collect()
    assert sets[0] == {r.t for r in due[:3]} and sets[1] == {r.t for r in due[3:]} and sets[0] < sets[1]
