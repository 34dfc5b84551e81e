"""BPE encoding and decoding through a table of distinct words.

Every whole text is split into words at gaps that no merge crosses.  Texts are taken in blocks; a block
names each of its distinct words once and its documents become places in that list.  The lists are dealt
by a hash of the word, so all places of one word meet in one task in order: there each distinct word of the
corpus is encoded once, and its ids go back to the blocks by position.  A block then lays its documents' ids
end to end and decodes them by a join of the ids with the pieces of the vocabulary, whose size is fixed.

A word crosses the network once for each block that has it, however often it occurs: a hot word is one row
a block like any other.  Nothing is collected to the driver, and no word is treated by its frequency.

Defined results: null text is empty (no ids, digest of nothing); an empty table gives no rows; repeated
rows give repeated results; a text that holds a special token's marker is one word; other columns are ignored.
"""

from __future__ import annotations

import hashlib
import json
from array import array
from collections.abc import Iterator
from pathlib import Path

import numpy as np
import pyarrow as pa
from pyspark import TaskContext
from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F

from .common import cut, cut_by
from .token_cache import Encoder, encoder, text_batches

#: Characters of a block of texts, about; a longer text is a block of its own.
BLOCK_CHARS = 32_000_000
#: Parts that the words of a block are dealt to, by hash.
BUCKETS = 4096


class _Places(dict):
    """Words in the order in which they are first met."""

    def __missing__(self, word: str) -> int:
        place = self[word] = len(self)
        return place


BLOCKS = "block long, bucket int, ids array<long>, sizes array<int>, codes binary, places array<int>, words string"


def word_blocks(docs: DataFrame, path: str, block_chars: int = BLOCK_CHARS) -> DataFrame:
    """Blocks of texts as rows of :data:`BLOCKS`: one of documents (places of their words), and the words by bucket.

    To be written before use: a block's number names the task that made it.
    """

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        coder = Encoder(path, True, limit=0)
        schema = pa.schema([("block", pa.int64()), ("bucket", pa.int32()), ("ids", pa.list_(pa.int64())), ("sizes", pa.list_(pa.int32())), ("codes", pa.binary()), ("places", pa.list_(pa.int32())), ("words", pa.string())])
        number, known, ids, sizes, codes, chars = TaskContext.get().partitionId() << 32, _Places(), [], [], [], 0

        def made() -> pa.RecordBatch:
            flat = np.concatenate([np.zeros(0, "<u4"), *codes])
            order = np.argsort(-np.bincount(flat, minlength=len(known)), kind="stable")  # frequent words get small places
            place_of = np.empty(len(known), "<u4")
            place_of[order] = np.arange(len(known))
            dealt: dict[int, tuple[list, list]] = {}
            for word, place in zip(known, place_of.tolist(), strict=True):
                places, words = dealt.setdefault(_bucket(word), ([], []))
                places.append(place)
                words.append(_escaped(word))
            rows = [(number, None, ids, sizes, _packed(place_of[flat]), None, None)]
            rows += [(number, bucket, None, None, None, places, END.join(words)) for bucket, (places, words) in dealt.items()]
            return pa.RecordBatch.from_arrays([pa.array(c, f.type) for c, f in zip(zip(*rows, strict=True), schema, strict=True)], schema=schema)

        for batch in batches:
            for at, texts in text_batches(batch.column(1)):
                for doc, text in zip(batch.column(0).slice(at, len(texts)).to_pylist(), texts, strict=True):
                    if chars and chars + len(text or "") > block_chars:
                        yield made()
                        number, known, ids, sizes, codes, chars = number + 1, _Places(), [], [], [], 0
                    found = [] if not text else [text] if coder.marker in text else coder.pieces(text)
                    codes.append(np.fromiter(map(known.__getitem__, found), "<u4", len(found)))
                    ids.append(doc)
                    sizes.append(len(found))
                    chars += len(text or "")
        if ids:
            yield made()

    return docs.select(F.col("doc_id").cast("long").alias("doc_id"), F.col("text").cast("string").alias("text")).mapInArrow(run, BLOCKS)


#: Ends a word in a list; ESCAPE stands before what takes the place of either in a word (fixed values).
END, ESCAPE = "\x00", "\x01"


def _escaped(word: str) -> str:
    return word.replace(ESCAPE, ESCAPE + ESCAPE).replace(END, ESCAPE + "\x02") if END in word or ESCAPE in word else word


def _plain(word: str) -> str:
    return word if ESCAPE not in word else "\x01".join(part.replace(ESCAPE + "\x02", END) for part in word.split(ESCAPE + ESCAPE))


def _packed(codes: np.ndarray) -> bytes:
    """Numbers as four planes of bytes, compressed."""
    return pa.compress(np.ascontiguousarray(codes.astype("<u4").view(np.uint8).reshape(-1, 4).T).tobytes(), "zstd", asbytes=True)


def _unpacked(coded: bytes, n: int) -> np.ndarray:
    planes = np.frombuffer(pa.decompress(coded, 4 * n, "zstd", asbytes=True), np.uint8).reshape(4, -1)
    return np.ascontiguousarray(planes.T).view("<u4").ravel()


def _bucket(word: str) -> int:
    import xxhash

    return xxhash.xxh32_intdigest(word.encode("utf-8", "surrogatepass")) % BUCKETS


FOUND = "block long, places binary, sizes binary, tokens binary"


def encoded_words(blocks: DataFrame, path: str) -> DataFrame:
    """Rows of :data:`FOUND`: the ids of words, by place, for the blocks that have them.

    Words are in order inside a task, so equal ones follow each other and are encoded once.
    """
    dealt = blocks.where("bucket is not null").select("block", "bucket", "places", "words").repartition("bucket")
    both = F.arrays_zip("places", F.split("words", "\\x00").alias("words"))
    named = dealt.select("block", F.explode(both).alias("x")).select("block", F.col("x.places").alias("place"), F.col("x.words").alias("word"))
    ordered = named.sortWithinPartitions("word")
    kind = _kind(path)

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        coder, last = Encoder(path, True, limit=0), {}
        for batch in batches:
            words = batch.column(2).dictionary_encode()
            table = words.dictionary.to_pylist()
            fresh = [w for w in table if w not in last]
            known = last | dict(zip(fresh, coder._encode(list(map(_plain, fresh))), strict=True))
            last = {table[-1]: known[table[-1]]} if table else last  # the next batch may go on with it
            parts = [np.frombuffer(known[w], "<u4") for w in table]
            lengths = np.array([len(p) for p in parts], dtype=np.int64)
            flat, first = np.concatenate([np.zeros(0, "<u4"), *parts]), np.cumsum(lengths) - lengths
            block, place, word = (np.asarray(x) for x in (batch.column(0), batch.column(1), words.indices))
            order = np.argsort(block, kind="stable")
            edge = np.flatnonzero(np.diff(block[order])) + 1
            out = []
            for rows in np.split(order, edge):
                of = word[rows]
                out.append((int(block[rows[0]]), place[rows].astype("<u4").tobytes(), lengths[of].astype("<u4").tobytes(), flat[_runs(first[of], lengths[of])].astype(kind).tobytes()))
            if out:
                kinds = (pa.int64(), pa.binary(), pa.binary(), pa.binary())
                yield pa.RecordBatch.from_arrays([pa.array(c, t) for c, t in zip(zip(*out, strict=True), kinds, strict=True)], names=["block", "places", "sizes", "tokens"])

    return ordered.mapInArrow(run, FOUND)


def _kind(path: str) -> str:
    """Two bytes an id where the vocabulary allows it."""
    return "<u2" if len(id_pieces(path)) <= 1 << 16 else "<u4"


def _runs(first: np.ndarray, lengths: np.ndarray) -> np.ndarray:
    """The indices of runs laid end to end."""
    ends = np.cumsum(lengths)
    return np.arange(int(ends[-1]) if len(ends) else 0) + np.repeat(first - (ends - lengths), lengths)


def id_pieces(path: str) -> list[bytes]:
    """The bytes of each id, by the byte-level alphabet (printable bytes stand for themselves)."""
    plain = [*range(33, 127), *range(161, 173), *range(174, 256)]
    letters = {chr(b): b for b in plain}
    letters |= {chr(256 + k): b for k, b in enumerate(b for b in range(256) if b not in plain)}
    model = json.loads(Path(path).read_text(encoding="utf-8"))
    table = {i: bytes(letters[c] for c in piece) for piece, i in model["model"]["vocab"].items()}
    table |= {t["id"]: t["content"].encode() for t in model["added_tokens"]}
    return [table.get(i, b"") for i in range(max(table) + 1)]


def vocabulary(spark: SparkSession, path: str) -> DataFrame:
    """(id, piece): the pieces of bytes of the vocabulary, a table of fixed size."""
    return spark.createDataFrame(list(enumerate(bytearray(p) for p in id_pieces(path))), "id int, piece binary")


def encode_decode(docs: DataFrame, path: str, block_chars: int = BLOCK_CHARS) -> DataFrame:
    """(doc_id, n_tokens, ids_sha256, decoded_sha256) of every whole text."""
    blocks = cut_by(word_blocks(docs, path, block_chars), "block")  # the documents of a block wait where its words come back to
    found = encoded_words(blocks, path)
    names = ["doc_id", "n_tokens", "ids_sha256", "decoded_sha256"]
    schema = pa.schema([("doc_id", pa.int64()), ("n_tokens", pa.int64()), ("ids_sha256", pa.string()), ("decoded_sha256", pa.string())])
    pieces, kind = id_pieces(path), _kind(path)
    widths = np.array([len(p) for p in pieces], dtype=np.int64)
    vocab, begins = np.frombuffer(b"".join(pieces), np.uint8), np.cumsum(widths) - widths

    def assembled(texts: pa.Table, words: pa.Table) -> pa.Table:
        out: list[tuple] = []
        whole = lambda name, kind: np.concatenate([np.zeros(0, kind), *(np.frombuffer(x, kind) for x in words.column(name).to_pylist())])
        place, size, tokens = whole("places", "<u4"), whole("sizes", "<u4").astype(np.int64), whole("tokens", kind).astype("<u4")
        first, length = np.zeros(len(place), np.int64), np.zeros(len(place), np.int64)
        first[place], length[place] = np.cumsum(size) - size, size
        for ids, sizes, coded in zip(*(texts.column(c).to_pylist() for c in ("ids", "sizes", "codes")), strict=True):
            codes = _unpacked(coded, sum(sizes))
            at = 0
            for doc, n in zip(ids, sizes, strict=True):
                own = codes[at : at + n]
                got = tokens[_runs(first[own], length[own])]
                text = vocab[_runs(begins[got], widths[got])].tobytes()  # the join of the ids with their pieces
                out.append((doc, len(got), hashlib.sha256(got.tobytes()).hexdigest(), hashlib.sha256(text.decode("utf-8", "replace").encode()).hexdigest()))
                at += n
        return pa.Table.from_arrays([pa.array(c, t.type) for c, t in zip(zip(*out, strict=True) if out else [[]] * 4, schema, strict=True)], names=names)

    documents = blocks.where("bucket is null").select("block", "ids", "sizes", "codes")
    return documents.groupBy("block").cogroup(found.groupBy("block")).applyInArrow(assembled, "doc_id long, n_tokens long, ids_sha256 string, decoded_sha256 string")


def encode_texts(docs: DataFrame, path: str) -> DataFrame:
    """(doc_id, ids): the ids themselves, as arrays, for use rather than for comparison."""

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        coder = encoder(path, True)
        for batch in batches:
            for at, texts in text_batches(batch.column(1)):
                ids = [array("I", b).tolist() for b in coder.batch(texts)]
                yield pa.RecordBatch.from_arrays([batch.column(0).slice(at, len(texts)), pa.array(ids, pa.list_(pa.int32()))], names=["doc_id", "ids"])

    return docs.select(F.col("doc_id").cast("long").alias("doc_id"), F.col("text").cast("string").alias("text")).mapInArrow(run, "doc_id long, ids array<int>")


def decode_ids(encoded: DataFrame, path: str) -> DataFrame:
    """(doc_id, text) from (doc_id, ids): each id joins its piece, and the pieces of a row go together by position."""
    rows = cut(encoded.select(F.monotonically_increasing_id().alias("row"), "doc_id", "ids"))
    placed = rows.select("row", F.posexplode("ids").alias("pos", "id")).join(F.broadcast(vocabulary(encoded.sparkSession, path)), "id")
    joined = placed.groupBy("row").agg(F.sort_array(F.collect_list(F.struct("pos", "piece"))).alias("all"))
    pieces = rows.select("row", "doc_id").join(joined, "row", "left").select("doc_id", F.transform("all", lambda x: x["piece"]).alias("pieces"))

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        for batch in batches:
            texts = [b"".join(all_ or ()).decode("utf-8", "replace") for all_ in batch.column(1).to_pylist()]
            yield pa.RecordBatch.from_arrays([batch.column(0), pa.array(texts, pa.string())], names=["doc_id", "text"])

    return pieces.mapInArrow(run, "doc_id long, text string")
