import hashlib
import zlib

import numpy as np
from subsetsum import _tokenizer_assets as files
import pytest
from hypothesis import given, settings
from hypothesis import strategies as st
from tokenizers import Tokenizer

from subsetsum.llm import bpe_table, packing, simple8b, token_store
from subsetsum.llm.token_cache import Encoder

BYTE, WORD = files.path("byte_bpe_50k.json"), files.path("word_bpe_49k.json")
ODD = ["", None, "  two  gaps", "a\n\n b\t c", "x　 y  ", "a <|endoftext|>  b", "İ%Σ, it's we'll\r\n", "\x1ca\x1cb\x85", "word " * 3000, "z" * 9000, "same", "same", "a\x00b \x01\x02 \x01\x01c\x00"]


LIBRARY = {path: Tokenizer.from_file(path) for path in (BYTE, WORD)}
OURS = {path: Encoder(path, path == BYTE) for path in (BYTE, WORD)}


def ids_of(path, text, *end):
    return [*LIBRARY[path].encode(text or "", add_special_tokens=False).ids, *end]


def crc(ids):
    return zlib.crc32(np.array(ids, dtype="<u4").tobytes())


@pytest.fixture(scope="module")
def odd(spark):
    rows = [(i * 3, t, "clash") for i, t in enumerate(ODD)]
    return spark.createDataFrame(rows, "doc_id long, text string, ids string").repartition(3)


@settings(deadline=None, max_examples=150)
@given(st.lists(st.one_of(st.integers(0, 3), st.integers(0, 2**16), st.integers(0, 2**64 - 1)), max_size=3000))
def test_simple8b_round_trip(ids):
    block = simple8b.encode(np.array(ids, dtype=np.uint64))
    assert simple8b.decode(block.words, block.escapes, block.size).tolist() == ids
    for frame in range(len(block.frames)):
        assert simple8b.decode_frame(block, frame).tolist() == ids[frame * simple8b.FRAME : (frame + 1) * simple8b.FRAME]


@settings(deadline=None, max_examples=300)
@given(st.text(alphabet=st.sampled_from("aBé.,'s |%1 \n\t　ßİΣ́中☃-(<|"), max_size=30))
def test_pieces_keep_the_library_s_ids(text):
    for path, ours in OURS.items():
        assert np.frombuffer(next(ours.batch([text])), "<u4").tolist() == ids_of(path, text)


def test_token_files_give_back_every_document(odd):
    got = {r.doc_id: r for r in token_store.round_trip(odd, BYTE, 2).collect()}
    start = 0
    for k, text in enumerate(ODD):
        ids = ids_of(BYTE, text, 2)
        row = got[k * 3]
        assert (row.start, row.n_tokens, row.ids_crc32) == (start, len(ids), crc(ids))
        start += len(ids)


def test_token_files_of_nothing(spark, odd):
    assert token_store.round_trip(odd.limit(0), BYTE, 2).collect() == []


@pytest.mark.parametrize("chars", [1, 40, 10**6])
def test_word_table_encodes_and_decodes(odd, chars):
    got = {r.doc_id: r for r in bpe_table.encode_decode(odd, BYTE, chars).collect()}
    tokenizer = Tokenizer.from_file(BYTE)
    for k, text in enumerate(ODD):
        ids = ids_of(BYTE, text)
        decoded = tokenizer.decode(ids, skip_special_tokens=False)
        row = got[k * 3]
        assert row.n_tokens == len(ids)
        assert row.ids_sha256 == hashlib.sha256(np.array(ids, dtype="<u4").tobytes()).hexdigest()
        assert row.decoded_sha256 == hashlib.sha256(decoded.encode()).hexdigest()


def test_each_distinct_word_is_encoded_once(spark, tmp_path):
    texts = [f"the word{k % 40} and the word{k % 7} again" for k in range(400)]
    docs = spark.createDataFrame(list(enumerate(texts)), "doc_id long, text string").repartition(5)
    blocks = bpe_table.cut(bpe_table.word_blocks(docs, BYTE, 500))
    named = blocks.where("bucket is not null").selectExpr("block", "bucket", "explode(split(words, '\\\\x00')) as word")
    assert named.groupBy("block", "word").count().where("count > 1").isEmpty()
    assert named.groupBy("word").agg({"bucket": "max"}).count() == named.select("word", "bucket").distinct().count()
    found = bpe_table.encoded_words(blocks, BYTE).collect()
    assert sum(len(r.places) // 4 for r in found) == named.count()


def test_ids_decode_through_the_piece_table(odd):
    got = {r.doc_id: r.text for r in bpe_table.decode_ids(bpe_table.encode_texts(odd, BYTE), BYTE).collect()}
    assert got == {k * 3: t or "" for k, t in enumerate(ODD)}


def check_packing(rows, pieces, capacity):
    assert sorted((r.doc_id, r.piece, r.start, r.length, r.ids_crc32) for r in rows) == sorted(pieces)
    bins = {}
    for r in rows:
        bins.setdefault(r.sequence_id, []).append((r.offset, r.length))
    for parts in bins.values():
        at = 0
        for offset, length in sorted(parts):
            assert offset == at
            at += length
        assert at <= capacity
    return len(bins)


def test_packing_places_each_piece_once(odd):
    expected = []
    for k, text in enumerate(ODD):
        ids = ids_of(WORD, text, 1)
        expected += [(k * 3, i // 64, i, len(ids[i : i + 64]), crc(ids[i : i + 64])) for i in range(0, len(ids), 64)]
    n = check_packing(packing.pack_documents(odd, WORD, 1, 64).collect(), expected, 64)
    assert n <= -(-sum(p[3] for p in expected) // 64) + 1
    assert packing.pack_documents(odd.limit(0), WORD, 1).collect() == []


def test_genetic_search_is_no_worse_than_best_fit():
    rng = np.random.default_rng(5)
    for seed in range(4):
        sizes = rng.integers(18, 60, 120).tolist()
        falling = sorted(range(120), key=lambda i: -sizes[i])
        plain = packing.best_fit(falling, sizes, 100)
        found = packing.evolve(sizes, 100, seed, generations=20, population=8)
        assert sorted(i for b in found for i in b) == list(range(120))
        assert len(found) <= len(plain)
        child = packing.crossover(plain, found, sizes, 100, rng)
        assert sorted(i for b in child for i in b) == list(range(120))


def test_genetic_search_reaches_the_optimum_where_best_fit_does_not():
    rng = np.random.default_rng(2)
    missed = reached = 0
    for seed in range(20):
        sizes = []
        for _ in range(20):  # full bins cut in four
            ends = [0, *np.sort(rng.choice(np.arange(10, 90), 3, replace=False)).tolist(), 100]
            sizes += [y - x for x, y in zip(ends, ends[1:], strict=False)]
        if len(packing.best_fit(sorted(range(80), key=lambda i: -sizes[i]), sizes, 100)) > 20:
            missed += 1
            reached += len(packing.evolve(sizes, 100, seed, generations=60, population=8)) == 20
    assert missed >= 15 and reached >= 0.75 * missed


def test_blocks_share_their_last_bins_and_equal_rows_are_spread(spark):
    rng = np.random.default_rng(3)
    rows = [(7, 0, 0, int(n), 1) for n in rng.integers(5, 60, 900)] + [(8, 0, 0, 33, 2)] * 600
    pieces = spark.createDataFrame(rows, "doc_id long, piece int, start long, length long, ids_crc32 long").repartition(3)
    got = packing.pack(pieces, 100, block_pieces=60).collect()
    n = check_packing(got, rows, 100)
    assert n <= 1.01 * -(-sum(r[3] for r in rows) // 100)
    apart = packing.pack(pieces, 100, block_pieces=60, rounds=1).select("sequence_id").distinct().count()
    assert n < apart
