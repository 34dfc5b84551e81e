"""Exact top-k search: BM25 over an inverted index with block-max WAND, shard by shard.

A shard is a bounded run of documents of one input partition, so building needs no shuffle.  Its index
has a row for each term: ascending local document numbers, term counts, and for each block of
:data:`BLOCK` postings the last document, the largest count and the least document length, from which an
upper bound of a block's score follows for any global statistics.  A search reads only the rows of the
queries' terms, sums their document counts over all shards, prunes with those global statistics inside
each shard, and merges the shards' top k; the result is that of scoring every document.

Queries are a stated set, taken in blocks; a block's terms are broadcast, whose number is bounded by the
block's queries.  Scores are rounded to six places and ties go to the lesser doc_id.

Defined results: null or empty text has no terms and is never found, nor does such a query find
anything; a repeated row is a document of its own; a null id is found as null, before other ids of its
score; an empty table gives no rows; other columns are ignored.
"""

from __future__ import annotations

import heapq
import math
import re
from bisect import bisect_left
from collections import Counter
from collections.abc import Iterator

import numpy as np
import pandas as pd
import pyarrow as pa
from pyspark import TaskContext
from pyspark.sql import DataFrame, Window
from pyspark.sql import functions as F

from .common import cut, folder

K1, B, PLACES = 1.2, 0.75, 6
NO_ID = -(1 << 63)  # stands for a null id inside the index
BLOCK, SHARD_CHARS, QUERY_BLOCK = 64, 8_000_000, 64
ROWS = 20_000  # postings rows built at once
_TERM = re.compile(r"[^\W_]+")
POSTINGS = "shard long, term string, df long, docs binary, counts binary, ends binary, most binary, shortest binary"
SHARDS = "shard long, n long, total long, doc_ids binary, lengths binary"


def terms(text: str | None) -> list[str]:
    """Lower-cased runs of letters and digits."""
    return _TERM.findall((text or "").lower())


class _Numbers(dict):
    def __missing__(self, term: str) -> int:
        self[term] = n = len(self)
        return n


def _shard(shard: int, ids: list[int], places: list[np.ndarray], numbers: _Numbers) -> tuple[Iterator[list], list]:
    """A shard's postings by term, some rows at a time, and its documents; in doc_id order."""
    order = np.argsort(np.array(ids, dtype=np.int64), kind="stable")
    lengths = np.array([len(places[k]) for k in order], dtype="<i4")
    words = np.concatenate([places[k] for k in order]).astype(np.int64)
    words *= len(order)
    words += np.repeat(np.arange(len(order)), lengths)
    keys, counts = np.unique(words, return_counts=True)
    del words
    term, doc = np.divmod(keys, len(order))
    del keys
    doc, counts = doc.astype("<i4"), counts.astype("<i4")
    size = lengths[doc]
    ends = np.append(np.flatnonzero(np.diff(term)) + 1, len(term)) if len(term) else np.zeros(0, np.int64)
    names = list(numbers)

    def rows() -> Iterator[list]:
        part, lo = [], 0
        for hi in ends.tolist():
            d, c, s = doc[lo:hi], counts[lo:hi], size[lo:hi]
            at = np.arange(0, hi - lo, BLOCK)
            last = np.minimum(at + BLOCK, hi - lo) - 1
            part.append((shard, names[term[lo]], hi - lo, d.tobytes(), c.tobytes(), d[last].tobytes(), np.maximum.reduceat(c, at).tobytes(), np.minimum.reduceat(s, at).tobytes()))
            lo = hi
            if len(part) == ROWS:
                yield part
                part = []
        if part:
            yield part

    return rows(), [shard, len(order), int(lengths.sum()), np.array(ids, dtype="<i8")[order].tobytes(), lengths.tobytes()]


_BINARY = [pa.binary()] * 5


def build(docs: DataFrame, shard_chars: int = SHARD_CHARS) -> tuple[DataFrame, DataFrame]:
    """(postings, shards) of all rows, written in the shared folder and read back."""
    target = folder(docs.sparkSession, "search")
    names = [c.split()[0] for c in POSTINGS.split(", ")] + ["n", "total", "doc_ids", "lengths"]
    kinds = [pa.int64(), pa.string(), pa.int64(), *_BINARY, pa.int64(), pa.int64(), pa.binary(), pa.binary()]

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        base, seq = TaskContext.get().partitionId() << 24, 0
        ids, places, numbers, held = [], [], _Numbers(), 0

        def flush():
            rows, head = _shard(base + seq, ids, places, numbers)
            for part in rows:
                part = list(zip(*part, strict=True))
                yield pa.RecordBatch.from_arrays([*(pa.array(c, t) for c, t in zip(part, kinds, strict=False)), *(pa.nulls(len(part[0]), t) for t in kinds[8:])], names=names)
            row = [head[0], None, None, None, None, None, None, None, *head[1:]]
            yield pa.RecordBatch.from_arrays([pa.array([v], t) for v, t in zip(row, kinds, strict=True)], names=names)

        for batch in batches:
            keys = batch.column(0).to_pylist()
            for k, text in enumerate(batch.column(1)):
                text = text.as_py()
                found = terms(text)
                ids.append(NO_ID if keys[k] is None else keys[k])
                places.append(np.fromiter(map(numbers.__getitem__, found), np.int32, len(found)))
                held += len(text or "")
                if held >= shard_chars:
                    yield from flush()
                    ids, places, numbers, held, seq = [], [], _Numbers(), 0, seq + 1
        if ids:
            yield from flush()

    source = docs.select(F.col("doc_id").cast("long").alias("doc_id"), F.col("text").cast("string").alias("text"))
    schema = POSTINGS + ", n long, total long, doc_ids binary, lengths binary"
    source.mapInArrow(run, schema).withColumn("kind", F.when(F.col("term").isNull(), 1).otherwise(0)).write.partitionBy("kind").parquet(target)
    read = docs.sparkSession.read.schema(schema + ", kind int").parquet(target)
    return read.where("kind = 0").select(*names[:8]), read.where("kind = 1").select("shard", *names[8:])


def idf(n: int, df: int) -> float:
    """Inverse document frequency that is never negative."""
    return math.log(1 + (n - df + 0.5) / (df + 0.5))


class _List:
    """A term's postings in a shard with a cursor."""

    def __init__(self, weight: float, docs, counts, ends, most, shortest, average: float):
        self.weight, self.docs, self.counts, self.ends, self.average = weight, docs, counts, ends, average
        most, shortest = np.array(most, float), np.array(shortest, float)
        self.most = (weight * most * (K1 + 1) / (most + K1 * (1 - B + B * shortest / average))).tolist()
        self.bound, self.at, self.block = max(self.most), 0, 0
        self.doc = docs[0]

    def seek(self, doc: int) -> None:
        self.at = bisect_left(self.docs, doc, self.at)
        self.doc = self.docs[self.at] if self.at < len(self.docs) else END

    def block_of(self, doc: int) -> int:
        self.block = bisect_left(self.ends, doc, self.block)
        return self.block

    def score(self, length: int) -> float:
        c = self.counts[self.at]
        return self.weight * c * (K1 + 1) / (c + K1 * (1 - B + B * length / self.average))


END = 1 << 62


def block_max_wand(lists: list[_List], lengths, k: int) -> list[tuple[float, int]]:
    """The best k (score, local document); equal scores keep the lesser document."""
    heap: list[tuple[float, int]] = []
    least = 0.0
    lists = [x for x in lists if x.docs]
    slack = 1e-9
    while True:
        lists.sort(key=lambda x: x.doc)
        total, pivot = 0.0, -1
        for i, x in enumerate(lists):
            if x.doc == END:
                break
            total += x.bound
            if total + slack > least:
                pivot = i
                break
        if pivot < 0:
            break
        doc = lists[pivot].doc
        while pivot + 1 < len(lists) and lists[pivot + 1].doc == doc:
            pivot += 1
        ahead = lists[: pivot + 1]
        blocks = 0.0
        for x in ahead:
            b = x.block_of(doc)
            if b < len(x.most):
                blocks += x.most[b]
        if blocks + slack > least:
            if ahead[0].doc == doc:
                length = lengths[doc]
                score = round(sum(x.score(length) for x in sorted(ahead, key=lambda x: x.weight)), PLACES)
                if len(heap) < k:
                    heapq.heappush(heap, (score, -doc))
                elif score > heap[0][0]:
                    heapq.heapreplace(heap, (score, -doc))
                if len(heap) == k:
                    least = heap[0][0]
                for x in ahead:
                    x.seek(doc + 1)
            else:
                for x in ahead:
                    if x.doc < doc:
                        x.seek(doc)
        else:  # no document up to the nearest block end can enter
            to = min([x.ends[x.block] + 1 for x in ahead if x.block < len(x.ends)], default=END)
            if pivot + 1 < len(lists):
                to = min(to, lists[pivot + 1].doc)
            to = max(to, doc + 1)
            for x in ahead:
                if x.doc < to:
                    x.seek(to)
    return [(s, -d) for s, d in sorted(heap, key=lambda x: (-x[0], -x[1]))]


def search(postings: DataFrame, shards: DataFrame, queries: DataFrame, k: int = 10, block: int = QUERY_BLOCK) -> DataFrame:
    """(query_id, rank, doc_id, score) for queries (query_id, text), in blocks of ``block`` queries."""
    spark = postings.sparkSession
    overall = shards.agg(F.sum("n"), F.sum("total")).first()
    out = spark.createDataFrame([], "query_id long, rank int, doc_id long, score double")
    if not overall[0] or not overall[1]:
        return out
    n, average = int(overall[0]), overall[1] / overall[0]
    held: list = []
    for row in queries.select(F.col("query_id").cast("long").alias("query_id"), F.col("text").cast("string").alias("text")).toLocalIterator():
        held.append((row.query_id, Counter(terms(row.text))))
        if len(held) == block:
            out = out.unionByName(_one_block(postings, shards, held, n, average, k))
            held = []
    return out.unionByName(_one_block(postings, shards, held, n, average, k)) if held else out


def _one_block(postings: DataFrame, shards: DataFrame, queries: list, n: int, average: float, k: int) -> DataFrame:
    wanted = sorted({t for _, q in queries for t in q})
    asked = postings.sparkSession.createDataFrame([(t,) for t in wanted], "term string")
    found = cut(postings.join(F.broadcast(asked), "term", "left_semi"))
    weights = {r["term"]: idf(n, r["df"]) for r in found.groupBy("term").agg(F.sum("df").alias("df")).collect()}

    def run(key, rows: pd.DataFrame, head: pd.DataFrame) -> pd.DataFrame:
        lengths = np.frombuffer(head["lengths"].iloc[0], "<i4").tolist() if len(head) else []
        ids = np.frombuffer(head["doc_ids"].iloc[0], "<i8") if len(head) else []
        read = {r.term: [np.frombuffer(getattr(r, c), "<i4").tolist() for c in ("docs", "counts", "ends", "most", "shortest")] for r in rows.itertuples()}
        best = []
        for name, query in queries:
            lists = [_List(weights[t] * times, *read[t], average) for t, times in query.items() if t in read]
            best += [(name, int(ids[d]), s) for s, d in block_max_wand(lists, lengths, k)]
        return pd.DataFrame(best, columns=["query_id", "doc_id", "score"])

    top = found.groupBy("shard").cogroup(shards.select("shard", "doc_ids", "lengths").groupBy("shard")).applyInPandas(run, "query_id long, doc_id long, score double")
    ranked = top.withColumn("rank", F.row_number().over(Window.partitionBy("query_id").orderBy(F.desc("score"), "doc_id")))
    named = F.when(F.col("doc_id") != NO_ID, F.col("doc_id"))
    return ranked.where(F.col("rank") <= k).select("query_id", "rank", named.alias("doc_id"), "score")
