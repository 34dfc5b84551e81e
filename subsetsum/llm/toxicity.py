"""Toxicity: bags of subword embeddings averaged into a linear softmax, trained jointly in numpy.

A word is the mean of the embeddings of its character 3- to 5-grams (with a mark at each end) and of
itself, all hashed into :data:`BUCKETS` rows, so a misspelling never seen shares most of its vector with
the word it hides.  A window of :data:`WINDOW` words is the mean of its words, where a word said again
adds nothing, and goes through a softmax over two classes; a text is as toxic as its worst window, so
length does not dilute it.  Embeddings and softmax are trained together: first on random windows, then
on each text's worst one.

As the softmax is linear, an embedding row acts on a score only through one number; scoring keeps that
table (:data:`BUCKETS` numbers) and is a pass of numpy over the bytes of the whole texts.

Training takes at most :data:`SAMPLE` labelled documents of each class (those of least hash) outside the
held-out part.  Labels, language, source and ids are never inputs.

Defined results: null text counts as empty; a text without words scores as the bias alone says;
repeated rows give repeated results; an empty table gives no rows; without labelled rows of both kinds
every score is 0.
"""

from __future__ import annotations

from collections.abc import Iterator

import numpy as np
import pyarrow as pa
from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from .gam import held_out
from .token_cache import text_batches

BUCKETS, DIMENSIONS, WINDOW, SAMPLE, SCALE = 1 << 18, 8, 16, 1500, 24.0
_WORD = np.zeros(256, dtype=bool)
_WORD[[*range(48, 58), *range(97, 123), *range(128, 256)]] = True
_PRIME = np.uint32(0x01000193)
_POWER = np.array([pow(0x5BD1E995, k, 1 << 32) for k in range(65)], dtype=np.uint32)


def _mixed(h: np.ndarray) -> np.ndarray:
    h = h ^ (h >> np.uint32(15))
    h = h * np.uint32(0x2C1B3C6D)
    return ((h ^ (h >> np.uint32(12))) & np.uint32(BUCKETS - 1)).astype(np.int32)


_NAMES = np.random.default_rng(31).integers(1, 2**63, 65, dtype=np.uint64)


def _ranges(begin: np.ndarray, lengths: np.ndarray) -> np.ndarray:
    """All places of the runs that begin here and are so long."""
    ends = np.cumsum(lengths)
    return np.arange(int(ends[-1]) if len(ends) else 0) + np.repeat(begin - (ends - lengths), lengths)


class Grams:
    """Words of a batch and the buckets of each place's n-grams; equal words only once if ``merged``."""

    def __init__(self, texts: list[str | None], merged: bool = False):
        parts = [(t or "").lower().encode("utf-8", "surrogatepass") for t in texts]
        raw = np.frombuffer(b"  ".join([b"", *parts, b""]) + b"    ", dtype=np.uint8)
        solid = _WORD[raw]
        edge = np.flatnonzero(np.diff(solid.view(np.int8)))
        first, lengths = edge[0::2] + 1, edge[1::2] - edge[0::2]
        ends = np.cumsum(np.array([len(p) + 2 for p in parts], dtype=np.int64)) + 2 if parts else np.zeros(0, np.int64)
        self.doc = np.searchsorted(ends - 1, first, side="right")
        self.docs, self.words = len(parts), len(first)
        self.inverse = None
        if merged and self.words:
            at = np.flatnonzero(solid)
            begin = np.cumsum(lengths) - lengths
            place = np.minimum(np.arange(len(at)) - np.repeat(begin, lengths), 64)
            name = np.add.reduceat((raw[at].astype(np.uint64) + np.uint64(1)) * _NAMES[place], begin)
            _, pick, self.inverse = np.unique(name, return_index=True, return_inverse=True)
            first, lengths = first[pick], lengths[pick]
        self.lengths, self._raw, self._first = lengths, raw, first
        at = _ranges(first, lengths)
        text = np.where(solid, raw, np.uint8(32))
        before, one, two, three, four = (text[at + k].astype(np.uint32) for k in range(-1, 4))
        h3 = ((before * _PRIME + one) * _PRIME + two) * _PRIME
        h4 = (h3 + three) * _PRIME
        h5 = (h4 + four) * _PRIME
        next1 = solid[at + 1]
        next2 = next1 & solid[at + 2]
        self.grams = [(np.ones(len(at), bool), _mixed(h3 ^ np.uint32(3))), (next1, _mixed(h4 ^ np.uint32(4))), (next2, _mixed(h5 ^ np.uint32(5)))]
        self.begin = np.cumsum(lengths) - lengths  # place of each word among the bytes of words
        place = np.minimum(np.arange(len(at)) - np.repeat(self.begin, lengths), 64)
        self.word = _mixed(np.add.reduceat((one + np.uint32(7)) * _POWER[place], self.begin).astype(np.uint32) if len(at) else np.zeros(0, np.uint32))
        self.solid = at

    def spelled(self) -> list[str]:
        """The words whose n-grams are held, in order."""
        raw = self._raw.tobytes()
        return [raw[f : f + n].decode("utf-8", "replace") for f, n in zip(self._first.tolist(), self.lengths.tolist(), strict=True)]

    def values(self, table: np.ndarray) -> np.ndarray:
        """The mean of a table's numbers over each word's subwords."""
        if not self.words:
            return np.zeros(0, dtype=np.float32)
        total, count = np.zeros(len(self.solid), np.float32), np.zeros(len(self.solid), np.int32)
        for fits, bucket in self.grams:
            total += np.where(fits, table[bucket], np.float32(0))
            count += fits
        found = (np.add.reduceat(total, self.begin) + table[self.word]) / (np.add.reduceat(count, self.begin) + 1)
        return found if self.inverse is None else np.where(again(self.inverse, self.doc), np.float32(0), found[self.inverse])

    def rows(self, words: np.ndarray) -> tuple[np.ndarray, np.ndarray]:
        """(place in ``words``, bucket) of every subword of the chosen words."""
        lengths = self.lengths[words]
        owner = np.repeat(np.arange(len(words)), lengths)
        at = _ranges(self.begin[words], lengths)
        found = [(np.arange(len(words)), self.word[words])] + [(owner[fits[at]], bucket[at][fits[at]]) for fits, bucket in self.grams]
        return np.concatenate([o for o, _ in found]), np.concatenate([b for _, b in found])


def again(words: np.ndarray, doc: np.ndarray, window: int = WINDOW) -> np.ndarray:
    """Which words stand among the ``window - 1`` words before them in their text: they count once."""
    out = np.zeros(len(words), dtype=bool)
    for back in range(1, min(window, len(words))):
        out[back:] |= (words[back:] == words[:-back]) & (doc[back:] == doc[:-back])
    return out


def worst_windows(values: np.ndarray, doc: np.ndarray, docs: int, window: int = WINDOW) -> tuple[np.ndarray, np.ndarray]:
    """The highest mean of ``window`` neighbouring words of each text (0 without words), and where it begins."""
    n = len(values)
    size = np.bincount(doc, minlength=docs)
    first = np.cumsum(size) - size
    total = np.concatenate([[0.0], np.cumsum(values, dtype=np.float64)])
    span = np.minimum(size[doc], window)
    begin = np.arange(n)
    fits = begin + span <= (first + size)[doc]
    mean = np.where(fits, (total[np.minimum(begin + span, n)] - total[begin]) / np.maximum(span, 1), -np.inf)
    best, place = np.zeros(docs), first.copy()
    full = np.flatnonzero(size)
    if len(full):
        best[full] = np.maximum.reduceat(mean, first[full])
        hit = np.flatnonzero(mean == best[doc])
        place[doc[hit][::-1]] = hit[::-1]
    return best, place


class Model:
    """Embeddings and softmax; ``table`` is what scoring needs of them."""

    def __init__(self, seed: int = 11):
        rng = np.random.default_rng(seed)
        self.embed = rng.uniform(-0.5, 0.5, (BUCKETS, DIMENSIONS)).astype(np.float32) / DIMENSIONS
        self.soft = np.zeros((DIMENSIONS, 2), dtype=np.float32)
        self.bias = np.zeros(2, dtype=np.float32)
        self.known = False

    @property
    def table(self) -> np.ndarray:
        return (SCALE * (self.embed @ (self.soft[:, 1] - self.soft[:, 0]))).astype(np.float32)

    def score(self, texts: list[str | None], table: np.ndarray | None = None) -> np.ndarray:
        """Probability of label 1 of whole texts."""
        if not self.known:
            return np.zeros(len(texts))
        grams = Grams(texts, merged=True)
        best, _ = worst_windows(grams.values(self.table if table is None else table), grams.doc, grams.docs)
        return 1 / (1 + np.exp(-(best + self.bias[1] - self.bias[0])))

    def fit(self, texts: list[str | None], labels: np.ndarray, rounds: int = 14, warm: int = 5, rate: float = 0.15, batch: int = 64, seed: int = 5) -> Model:
        """Adagrad on the log loss of chosen windows."""
        if len(np.unique(labels)) < 2:
            return self
        self.known = True
        rng = np.random.default_rng(seed)
        self.soft[:] = rng.normal(0, 0.1, self.soft.shape)
        grams, words, doc = _vocabulary(texts)
        n_docs, fresh = len(texts), 1.0 - again(words, doc)
        size = np.bincount(doc, minlength=n_docs)
        first = np.cumsum(size) - size
        power_e, power_s, power_b = np.full(BUCKETS, 1e-6, np.float32), np.full(self.soft.shape, 1e-6, np.float32), np.full(2, 1e-6, np.float32)
        some = np.flatnonzero(size)
        weight = np.where(labels == 1, 0.5 / max((labels == 1).mean(), 1e-6), 0.5 / max((labels == 0).mean(), 1e-6))
        for turn in range(rounds):
            if turn < warm:
                docs = np.repeat(some, 6)
                starts = first[docs] + (rng.random(len(docs)) * np.maximum(size[docs] - WINDOW + 1, 1)).astype(int)
            else:
                _, place = worst_windows(grams.values(self.table)[words] * fresh, doc, n_docs)
                clean = some[labels[some] == 0]
                docs = np.concatenate([some, clean])
                extra = first[clean] + (rng.random(len(clean)) * np.maximum(size[clean] - WINDOW + 1, 1)).astype(int)
                starts = np.concatenate([place[some], extra])
            order = rng.permutation(len(docs))
            for lo in range(0, len(order), batch):
                pick = order[lo : lo + batch]
                d, s = docs[pick], starts[pick]
                span = np.minimum(size[d], WINDOW)
                owner = np.repeat(np.arange(len(d)), span)
                places = _ranges(s, span)
                chosen = words[places]
                at, bucket = grams.rows(chosen)
                share = fresh[places][at] / np.bincount(at, minlength=len(chosen))[at] / span[owner][at]
                doc_at = owner[at]
                mean = np.zeros((len(d), DIMENSIONS))
                np.add.at(mean, doc_at, self.embed[bucket] * share[:, None])
                logit = SCALE * (mean @ self.soft) + self.bias
                p = np.exp(logit - logit.max(1, keepdims=True))
                p /= p.sum(1, keepdims=True)
                slope = (p - np.eye(2)[labels[d].astype(int)]) * weight[d][:, None] / len(d)
                g_soft, g_bias = SCALE * mean.T @ slope, slope.sum(0)
                g_mean = SCALE * slope @ self.soft.T
                rows, back = np.unique(bucket, return_inverse=True)
                g_rows = np.zeros((len(rows), DIMENSIONS))
                np.add.at(g_rows, back, g_mean[doc_at] * share[:, None])
                power_e[rows] += (g_rows**2).mean(1)
                self.embed[rows] -= (rate * g_rows / np.sqrt(power_e[rows])[:, None]).astype(np.float32)
                power_s += g_soft**2
                self.soft -= (0.3 * rate * g_soft / np.sqrt(power_s)).astype(np.float32)
                power_b += g_bias**2
                self.bias -= (0.3 * rate * g_bias / np.sqrt(power_b)).astype(np.float32)
        return self


def _vocabulary(texts: list[str | None], step: int = 100) -> tuple[Grams, np.ndarray, np.ndarray]:
    """The different words' n-grams, each place's word among them, and its text; a few texts at a time."""
    known: dict[str, int] = {}
    words, doc = [np.zeros(0, np.int32)], [np.zeros(0, np.int32)]
    for at in range(0, len(texts), step):
        part = Grams(texts[at : at + step], merged=True)
        if part.words:
            own = np.array([known.setdefault(w, len(known)) for w in part.spelled()], dtype=np.int32)
            words.append(own[part.inverse])
            doc.append((part.doc + at).astype(np.int32))
    return Grams([" ".join(known)]), np.concatenate(words), np.concatenate(doc)


def train(docs: DataFrame, labels: DataFrame, parts: int = 5, part: int = 0, sample: int = SAMPLE) -> Model:
    """Fit on a bounded sample of the labelled rows outside the held-out part."""
    rows = labels.select(F.col("doc_id").cast("long").alias("doc_id"), F.col("toxic").cast("int").alias("label")).where(F.col("label").isin(0, 1))
    rows = rows.where(~held_out("doc_id", parts, part))
    chosen = [rows.where(F.col("label") == k).orderBy(F.xxhash64("doc_id")).limit(sample) for k in (0, 1)]  # bounds what is broadcast
    text = docs.select(F.col("doc_id").cast("long").alias("doc_id"), F.col("text").cast("string").alias("text"))
    both = text.join(F.broadcast(chosen[0].unionByName(chosen[1])), "doc_id")
    both = both.groupBy("doc_id", "label").agg(F.min_by("text", F.xxhash64("text")).alias("text"))  # a row for each label, however often its doc_id comes
    found = both.orderBy("doc_id", "label").toArrow()
    return Model().fit(found.column("text").to_pylist(), np.array(found.column("label").to_pylist(), dtype=float))


def scored(docs: DataFrame, model: Model, parts: int = 5, part: int = 0) -> DataFrame:
    """(doc_id, held_out, score, predicted) of every whole text, without a shuffle."""
    small = Model.__new__(Model)
    table, small.bias, small.known = model.table, model.bias, model.known

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        for batch in batches:
            for at, texts in text_batches(batch.column(1), 2_000_000):
                yield pa.RecordBatch.from_arrays([batch.column(0).slice(at, len(texts)), pa.array(small.score(texts, table), pa.float64())], names=["doc_id", "score"])

    out = docs.select(F.col("doc_id").cast("long").alias("doc_id"), F.col("text").cast("string").alias("text")).mapInArrow(run, "doc_id long, score double")
    return out.select("doc_id", held_out("doc_id", parts, part).alias("held_out"), "score", (F.col("score") >= 0.5).cast("int").alias("predicted"))
