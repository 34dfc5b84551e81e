"""Token-id files: texts in ascending id order as Simple-8b blocks inside Parquet.

One row of a file is a block of whole documents: their ids, their numbers of token ids, the packed
words, the frames' word offsets and the escaped values, all little-endian.  ``part`` orders the files,
``seq`` the blocks within one, ``part_start`` counts the ids of the part before the block.

Defined results: null text is empty and holds only the end id; an empty table gives no rows; rows that
share a doc_id stay separate and follow each other by a hash of the text; other columns are ignored.
"""

from __future__ import annotations

import zlib
from collections.abc import Iterator

import numpy as np
import pyarrow as pa
from pyspark import TaskContext
from pyspark.sql import DataFrame, Window
from pyspark.sql import functions as F

from . import simple8b
from .common import cut, folder
from .token_cache import encoder, text_batches

BLOCK_IDS = 1 << 20
BLOCK = (
    "part int, seq int, part_start long, doc_ids array<long>, doc_tokens array<long>, n_ids long,"
    " words binary, frames binary, escapes binary"
)


def encode_blocks(docs: DataFrame, path: str, end: int) -> DataFrame:
    """Blocks in ascending doc_id order: a range exchange, a local sort, then coding in Arrow batches."""
    ordered = (
        docs.select(F.col("doc_id").cast("long").alias("doc_id"), F.col("text").cast("string").alias("text"))
        .repartitionByRange("doc_id")
        .sortWithinPartitions("doc_id", F.xxhash64("text"))
    )

    def code(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        coder, part = encoder(path, True, end), TaskContext.get().partitionId()
        ids, names, seq, total, held = [], [], 0, 0, 0

        def block() -> pa.RecordBatch:
            flat = np.frombuffer(b"".join(ids), dtype="<u4")
            b = simple8b.encode(flat)
            row = [part, seq, total, names, [len(x) // 4 for x in ids], b.size, b.words.astype("<u8").tobytes(), b.frames.astype("<i4").tobytes(), b.escapes.astype("<u8").tobytes()]
            kinds = [pa.int32(), pa.int32(), pa.int64(), pa.list_(pa.int64()), pa.list_(pa.int64()), pa.int64(), pa.binary(), pa.binary(), pa.binary()]
            return pa.RecordBatch.from_arrays([pa.array([v], k) for v, k in zip(row, kinds, strict=True)], names=[c.split()[0] for c in BLOCK.split(", ")])

        for batch in batches:
            keys = batch.column(0).to_pylist()
            for at, texts in text_batches(batch.column(1)):
                for k, coded in enumerate(coder.batch(texts)):
                    ids.append(coded)
                    names.append(keys[at + k])
                    held += len(coded) // 4
                    if held >= BLOCK_IDS:
                        yield block()
                        ids, names, seq, total, held = [], [], seq + 1, total + held, 0
        if ids:
            yield block()

    return ordered.mapInArrow(code, BLOCK)


def write_files(docs: DataFrame, target: str, path: str, end: int) -> None:
    """Write the blocks; packed words gain nothing from another compressor."""
    encode_blocks(docs, path, end).write.mode("overwrite").option("compression", "none").parquet(target)


def read_files(spark, target: str, rows) -> DataFrame:
    """Decode the files: ``rows(doc_id, start, ids)`` gives a tuple (doc_id, start, n_tokens, ids_crc32)."""
    blocks = spark.read.schema(BLOCK).parquet(target)
    parts = blocks.groupBy("part").agg(F.sum("n_ids").alias("n"))
    before = Window.orderBy("part").rowsBetween(Window.unboundedPreceding, -1)  # a row for each file
    starts = cut(parts.select("part", F.coalesce(F.sum("n").over(before), F.lit(0)).alias("before")))  # its size is known to the planner
    placed = blocks.join(starts, "part").select(
        (F.col("before") + F.col("part_start")).alias("start"), "doc_ids", "doc_tokens", "n_ids", "words", "escapes"
    )

    def read(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        for batch in batches:
            for r in range(batch.num_rows):
                start, names, sizes, n, words, escapes = (batch.column(c)[r].as_py() for c in range(6))
                ids = simple8b.decode(np.frombuffer(words, "<u8"), np.frombuffer(escapes, "<u8"), n)
                ends = np.cumsum(sizes)
                out = [rows(d, start + int(e) - s, ids[e - s : e]) for d, s, e in zip(names, sizes, ends, strict=True)]
                yield pa.RecordBatch.from_arrays(
                    [pa.array(c, pa.int64()) for c in zip(*out, strict=True)], names=["doc_id", "start", "n_tokens", "ids_crc32"]
                )

    return placed.mapInArrow(read, "doc_id long, start long, n_tokens long, ids_crc32 long")


def digest(doc_id: int, start: int, ids: np.ndarray) -> tuple:
    """What the query reports of a document read back."""
    return doc_id, start, len(ids), zlib.crc32(ids.astype("<u4").tobytes())


def round_trip(docs: DataFrame, path: str, end: int, target: str | None = None) -> DataFrame:
    """Write the files in the shared folder (or ``target``) and report each document from them."""
    spark = docs.sparkSession
    target = target or folder(spark, "token_files")
    write_files(docs, target, path, end)
    return read_files(spark, target, digest)
