import random
import re
import zlib
from collections import Counter
from itertools import product

import numpy as np
import pytest

from subsetsum.llm import gam, line_crf, text_stats, toxicity

WORD = re.compile(r"[^\x20\x09-\x0D]+")
DATA = "/root/testdata/sf0.01"


def ranks(score, label):
    order = np.argsort(score, kind="stable")
    place = np.empty(len(score))
    place[order] = np.arange(len(score))
    pos = label == 1
    return (place[pos].mean() - (pos.sum() - 1) / 2) / (~pos).sum()


def plain(text):
    text = text or ""
    w = WORD.findall(text)
    triples = list(zip(w, w[1:], w[2:], strict=False))
    count, covered = Counter(triples), set()
    for k, t in enumerate(triples):
        covered |= {k, k + 1, k + 2} if count[t] > 1 else set()
    lines = [x for x in text.split("\n") if WORD.search(x)]
    return len(w), sum(map(len, w)), len(re.findall(r"[#*$%&|<>]", text)), len(lines) - len(set(lines)), len(covered)


def odd_texts(seed, n):
    r = random.Random(seed)
    parts = ["a", "b ", " ", "\n", "é", "#", "|", "ab", "\t", "x" * 70, " a b c", " ", "\r\n"]
    return ["".join(r.choices(parts, k=r.randint(0, 40))) for _ in range(n)] + [None, "", "\n\n", "word " * 60, "w " * 20000]


def test_base_figures_match_plain_counting(spark):
    texts = odd_texts(2, 400)
    docs = spark.createDataFrame([(k, t, "x") for k, t in enumerate(texts)], "doc_id long, text string, kept string").repartition(3)
    for r in line_crf.judged(docs, None).collect():
        got, want = r["__rules"], plain(texts[r.doc_id])
        assert tuple(got[:5]) == want
        assert got.base_failed == (want[0] < 50 or 100 * want[4] > 50 * want[0])
        assert got.kept == (not got.base_failed) and r.kept == "x"


def test_viterbi_and_marginals_match_enumeration():
    rng = np.random.default_rng(1)
    field = line_crf.Field(rng.normal(size=(line_crf.TRAITS, 2)), rng.normal(size=(2, 2)), rng.normal(size=2))
    lengths = np.array([3, 0, 1, 5])
    traits = np.stack([rng.integers(a, b, 9) for a, b in zip(line_crf.OFFSETS[:-1], line_crf.OFFSETS[1:], strict=True)], axis=1).astype(np.uint8)
    unary, at, found = field.potentials(traits), 0, field.decode(traits, lengths)
    node = field.marginals(traits[:9], np.array([3, 1, 5]))[0]
    row = 0
    for n in lengths:
        if not n:
            continue
        value = {}
        for path in product((0, 1), repeat=int(n)):
            value[path] = field.start[path[0]] + sum(unary[at + k, s] for k, s in enumerate(path)) + sum(field.move[a, b] for a, b in zip(path, path[1:], strict=False))
        assert tuple(found[at : at + n]) == max(value, key=value.get)
        weight = {p: np.exp(v) for p, v in value.items()}
        first = sum(w for p, w in weight.items() if p[0] == 0) / sum(weight.values())
        assert node[row, 0, 0] == pytest.approx(first)
        at, row = at + n, row + 1


def labelled(spark):
    docs = spark.read.parquet(f"{DATA}/documents.parquet")
    return docs, spark.read.parquet(f"{DATA}/labels.parquet")


def test_labeller_keeps_good_documents_and_drops_junk(spark):
    docs, labels = labelled(spark)
    rows = line_crf.judged(docs, line_crf.fit_field(docs, labels)).join(labels, "doc_id").where("not __rules.base_failed").collect()
    good = [r["__rules"].kept for r in rows if r.quality == 1]
    bad = [r["__rules"].kept for r in rows if r.quality == 0]
    assert np.mean(good) > 0.98 and np.mean(bad) < 0.1


def test_lines_of_one_text_are_told_apart(spark):
    docs, labels = labelled(spark)
    field = line_crf.fit_field(docs, labels)
    good = [r.text.split("\n") for r in docs.join(labels, "doc_id").where("quality = 1").orderBy("doc_id").limit(60).collect()]
    junk = ["BUY!! NOW!! CHEAP!! OFFER!! CLICK!! HERE!! BEST!! PRICE!! EVER!! TODAY!!", "an### offer$$$ of&&& the*** week%%% for### you$$$ and&&& all***"]
    marked = left = 0.0
    for k, lines in enumerate(good):
        lines = [x for x in lines if x.strip()]
        at = len(lines) // 2
        mixed = [*lines[:at], junk[k % 2], junk[k % 2], *lines[at:]]
        s = text_stats.scan(["\n".join(mixed)])
        states = field.decode(line_crf.line_traits(s), np.array([len(mixed)]))
        marked += int((states[at : at + 2] == line_crf.BOILERPLATE).sum())
        size, content = np.array([len(x) for x in lines]), np.delete(states, [at, at + 1]) == line_crf.CONTENT
        left += size[content].sum() / size.sum()  # by characters, as the share that decides
    assert marked >= 0.95 * 2 * len(good) and left >= 0.95 * len(good)
    share = [r.share for r in line_crf.judged(docs, field).select("__rules.content_share").toDF("share").collect()]
    assert sum(0 < x < 1 for x in share) >= 20
    assert field.move[0, 0] > field.move[0, 1] and field.move[1, 1] > field.move[1, 0]


def test_training_rows_keep_their_bound(spark):
    docs = spark.createDataFrame([(1, f"some text {k}\nand more") for k in range(50)] + [(2, "SHOUT!! " * 9)], "doc_id long, text string")
    labels = spark.createDataFrame([(1, 1, 0), (2, 0, 1), (2, 0, 1)], "doc_id long, quality int, toxic int")
    traits, lengths, good = line_crf.training_lines(docs, labels)
    assert lengths.tolist() == [2, 1] and good.tolist() == [True, False]


def test_additive_model_ranks_held_out_rows(spark):
    docs, labels = labelled(spark)
    out = gam.scored(docs, gam.train(docs, labels)).join(labels, "doc_id").collect()
    for r in out:
        assert r.held_out == (zlib.crc32(str(r.doc_id).encode()) % 4 == 2) and 0 <= r.score <= 1 and r.predicted == (r.score >= 0.7)
    held = [r for r in out if r.held_out]
    assert ranks(np.array([r.score for r in held]), np.array([r.quality for r in held])) > 0.97


def test_additive_model_learns_an_interaction():
    rng = np.random.default_rng(3)
    x = rng.random((4000, 3))
    y = ((x[:, 0] > 0.5) ^ (x[:, 1] > 0.5)).astype(float)
    model = gam.Additive().fit(x[:3000], y[:3000])
    assert (1, 0) in model.pairs
    assert ranks(model.score(x[3000:]), y[3000:]) > 0.95


def test_toxicity_finds_misspelt_words(spark):
    r = random.Random(5)
    clean = [f"{a}{b}{c}" for a in ("ba", "do", "mi", "le", "tu") for b in ("ran", "sol", "tek", "vin") for c in ("", "s", "ing", "ed")]
    bad = ["grumblefrat", "snarkwozzle", "blitherpox"]
    rows = []
    for k in range(500):
        text = r.choices(clean, k=r.randint(20, 200))
        if k % 3 == 0:
            text[r.randrange(len(text))] = r.choice(bad)
        rows.append((k, " ".join(text), int(k % 3 == 0)))
    model = toxicity.Model().fit([t for _, t, _ in rows], np.array([y for *_, y in rows], dtype=float))
    new = [" ".join(r.choices(clean, k=80)) for _ in range(60)]
    hidden = [" ".join([*t.split()[:40], w, *t.split()[40:]]) for t, w in zip(new, ["grumblefratt", "snarkwozle", "blitherrpox"] * 20, strict=True)]
    assert model.score(hidden).mean() > 0.8 and model.score(new).mean() < 0.2
    assert len(model.score([None, "", "!"])) == 3


def test_toxicity_query_shape_and_equal_words(spark):
    docs, labels = labelled(spark)
    out = toxicity.scored(docs, toxicity.train(docs, labels)).join(labels, "doc_id").collect()
    for r in out:
        assert r.held_out == (zlib.crc32(str(r.doc_id).encode()) % 5 == 0) and 0 <= r.score <= 1 and r.predicted == (r.score >= 0.5)
    assert ranks(np.array([r.score for r in out]), np.array([r.toxic for r in out])) > 0.95
    texts = [r.text for r in docs.limit(40).collect()]
    table = np.random.default_rng(0).normal(size=toxicity.BUCKETS).astype(np.float32)
    merged = toxicity.Grams(texts, merged=True)
    plain_values = np.where(toxicity.again(merged.inverse, merged.doc), 0, toxicity.Grams(texts).values(table))
    assert np.allclose(plain_values, merged.values(table), atol=1e-6)
    said = toxicity.again(np.array([1, 2, 1, 3, 1, 1]), np.array([0, 0, 0, 0, 0, 1]), window=3)
    assert said.tolist() == [False, False, True, False, True, False]


def test_toxicity_ranks_held_out_rows(spark):
    # sf0.01 has 6 held-out toxic rows only
    docs, labels = (spark.read.parquet(f"/root/testdata/sf0.1/{name}.parquet") for name in ("documents", "labels"))
    held = [r for r in toxicity.scored(docs, toxicity.train(docs, labels)).where("held_out").join(labels, "doc_id").collect() if r.toxic is not None]
    label = np.array([r.toxic for r in held])
    assert label.sum() > 40
    auc = ranks(np.array([r.score for r in held]), label)
    print("held-out AUC", auc)
    assert auc > 0.95


def test_without_labels_or_rows(spark):
    docs = spark.createDataFrame([(1, None), (2, "a text")], "doc_id long, text string")
    labels = spark.createDataFrame([], "doc_id long, quality int, toxic int")
    assert {r.score for r in toxicity.scored(docs, toxicity.train(docs, labels)).collect()} == {0.0}
    assert {round(r.score, 6) for r in gam.scored(docs, gam.train(docs, labels)).collect()} == {0.5}
    assert line_crf.fit_field(docs, labels) is None
    assert gam.scored(docs.limit(0), gam.Additive()).collect() == []
    assert text_stats.scan([]).doc_words.tolist() == []
