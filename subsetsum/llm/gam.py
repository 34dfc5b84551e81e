"""Quality classifier: a generalised additive model with pairwise interactions.

Sixteen numeric traits of the whole text are binned by quantiles.  Boosting goes round the traits in
turn, each time fitting a shallow tree of one trait to the remaining error and adding it to that
trait's lookup table; then the pairs of traits that explain most of the rest get tables of their own
the same way.  A score is a sum of table entries by bin, for a whole batch at once.

Training takes at most :data:`SAMPLE` labelled documents (those of least hash) outside the held-out
part.  Labels, language, source and ids are never traits.

Defined results: null text counts as empty and gets a score like any other; repeated rows give
repeated results; an empty table gives no rows; without labelled rows of both kinds every score is the
share of good rows, or 0.5.
"""

from __future__ import annotations

from collections.abc import Iterator

import numpy as np
import pyarrow as pa
from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from . import text_stats as ts
from .token_cache import text_batches

SAMPLE, BINS, COARSE, PAIRS = 20_000, 48, 8, 8
NAMES = (
    "characters", "words", "word_length", "symbols", "upper", "bangs", "digits", "stops", "lines", "line_length", "ended_lines", "repeats",
    "window_repeats", "distinct", "bars", "longest",
)


def text_traits(texts: list[str | None]) -> np.ndarray:
    """Texts x traits."""
    s, docs = ts.scan(texts), len(texts)
    c = np.stack([ts.per_doc(s.counts[:, k], s.line_doc, docs) for k in range(ts.CLASSES)], axis=1)
    lines = np.bincount(s.line_doc, minlength=docs)
    chars = np.maximum(c.sum(1) - c[:, ts.INNER], 1)
    words, letters = np.maximum(s.doc_words, 1), np.maximum(c[:, ts.LOW] + c[:, ts.UP], 1)
    full = np.maximum(np.bincount(s.line_doc, weights=s.line_words > 0, minlength=docs), 1)
    return np.stack(
        [
            np.log1p(chars), np.log1p(s.doc_words), (chars - c[:, ts.GAP]) / words, c[:, ts.SYMBOL] / chars, c[:, ts.UP] / letters, c[:, ts.BANG] / words,
            c[:, ts.DIGIT] / chars, c[:, ts.STOP] / words, np.log1p(lines), np.log1p(chars / full), ts.per_doc(s.line_ends, s.line_doc, docs) / full,
            ts.per_doc(s.line_repeats, s.line_doc, docs) / words, s.doc_repeat_words / words, s.doc_distinct / words, c[:, ts.PIPE] / words, np.log1p(s.doc_longest),
        ],
        axis=1,
    )


class Additive:
    """Edges of the bins, a table a trait, tables of pairs, and an intercept."""

    def __init__(self):
        self.edges: list[np.ndarray] = []
        self.coarse: list[np.ndarray] = []
        self.tables: list[np.ndarray] = []
        self.pairs: list[tuple[int, int]] = []
        self.pair_tables: list[np.ndarray] = []
        self.base = 0.0

    def _bin(self, x: np.ndarray, edges: list[np.ndarray]) -> np.ndarray:
        return np.stack([np.searchsorted(e, x[:, k], side="right") for k, e in enumerate(edges)], axis=1) if edges else np.zeros((len(x), 0), int)

    def score(self, x: np.ndarray) -> np.ndarray:
        """Probability of label 1."""
        total = np.full(len(x), self.base)
        fine, rough = self._bin(x, self.edges), self._bin(x, self.coarse)
        for k, table in enumerate(self.tables):
            total += table[fine[:, k]]
        for (a, b), table in zip(self.pairs, self.pair_tables, strict=True):
            total += table[rough[:, a], rough[:, b]]
        return 1 / (1 + np.exp(-total))

    def fit(self, x: np.ndarray, y: np.ndarray, rounds: int = 150, pair_rounds: int = 60, rate: float = 0.15, ridge: float = 2.0) -> Additive:
        """Newton boosting of the log loss, trait after trait, then pair after pair."""
        share = min(max(y.mean(), 1e-3), 1 - 1e-3) if len(y) else 0.5
        self.base = float(np.log(share / (1 - share)))
        if len(np.unique(y)) < 2:
            return self
        cut_at = lambda k, n: np.unique(np.quantile(x[:, k], np.linspace(0, 1, n + 1)[1:-1]))
        self.edges = [cut_at(k, BINS) for k in range(x.shape[1])]
        self.coarse = [cut_at(k, COARSE) for k in range(x.shape[1])]
        fine, rough = self._bin(x, self.edges), self._bin(x, self.coarse)
        self.tables = [np.zeros(len(e) + 1) for e in self.edges]
        total = np.full(len(y), self.base)
        for _ in range(rounds):
            for k, table in enumerate(self.tables):
                g, h = self._slopes(y, total)
                step = rate * _tree(np.bincount(fine[:, k], g, len(table)), np.bincount(fine[:, k], h, len(table)), 3, ridge)
                table += step
                total += step[fine[:, k]]
        g, h = self._slopes(y, total)
        gains = []
        for a in range(x.shape[1]):
            for b in range(a):
                cells = rough[:, a] * COARSE + rough[:, b]
                gains.append((float((np.bincount(cells, g) ** 2 / (np.bincount(cells, h) + ridge)).sum()), a, b))
        self.pairs = [(a, b) for _, a, b in sorted(gains, reverse=True)[:PAIRS]]
        self.pair_tables = [np.zeros((len(self.coarse[a]) + 1, len(self.coarse[b]) + 1)) for a, b in self.pairs]
        for _ in range(pair_rounds):
            for (a, b), table in zip(self.pairs, self.pair_tables, strict=True):
                g, h = self._slopes(y, total)
                cells = rough[:, a] * table.shape[1] + rough[:, b]
                step = rate * _tree2(np.bincount(cells, g, table.size).reshape(table.shape), np.bincount(cells, h, table.size).reshape(table.shape), ridge)
                table += step
                total += step[rough[:, a], rough[:, b]]
        return self

    @staticmethod
    def _slopes(y: np.ndarray, total: np.ndarray) -> tuple[np.ndarray, np.ndarray]:
        p = 1 / (1 + np.exp(-total))
        return y - p, p * (1 - p)


def _split(g: np.ndarray, h: np.ndarray, ridge: float) -> tuple[float, int]:
    """Gain and place of the best cut of a histogram."""
    gl, hl = np.cumsum(g)[:-1], np.cumsum(h)[:-1]
    gr, hr = g.sum() - gl, h.sum() - hl
    if not len(gl):
        return 0.0, 0
    gain = gl**2 / (hl + ridge) + gr**2 / (hr + ridge) - g.sum() ** 2 / (h.sum() + ridge)
    at = int(gain.argmax())
    return float(gain[at]), at + 1


def _tree(g: np.ndarray, h: np.ndarray, leaves: int, ridge: float) -> np.ndarray:
    """Leaf values by bin of a tree with at most ``leaves`` leaves on one trait."""
    parts = [(0, len(g))]
    while len(parts) < leaves:
        cuts = [(lo, hi, *_split(g[lo:hi], h[lo:hi], ridge)) for lo, hi in parts]
        lo, hi, gain, at = max(cuts, key=lambda c: c[2])
        if gain <= 1e-9:
            break
        parts.remove((lo, hi))
        parts += [(lo, lo + at), (lo + at, hi)]
    out = np.zeros(len(g))
    for lo, hi in parts:
        out[lo:hi] = g[lo:hi].sum() / (h[lo:hi].sum() + ridge)
    return out


def _tree2(g: np.ndarray, h: np.ndarray, ridge: float) -> np.ndarray:
    """A tree of two levels over a pair: cut one trait, then the other on each side."""
    best = None
    for turn in (False, True):
        a, b = (g.T, h.T) if turn else (g, h)
        _, at = _split(a.sum(1), b.sum(1), ridge)
        out, gain = np.zeros(a.shape), 0.0
        for rows in (slice(0, at), slice(at, None)):
            ga, ha = a[rows].sum(0), b[rows].sum(0)
            _, cut_at = _split(ga, ha, ridge)
            for cols in (slice(0, cut_at), slice(cut_at, None)):
                value = ga[cols].sum() / (ha[cols].sum() + ridge)
                gain += ga[cols].sum() * value
                out[rows, cols] = value
        if best is None or gain > best[0]:
            best = gain, out.T if turn else out
    return best[1]


def held_out(doc_id, parts: int, part: int):
    """Whether crc32(doc_id as text) leaves ``part`` modulo ``parts``; false without an id."""
    return F.coalesce(F.crc32(F.col(doc_id).cast("string")) % parts == part, F.lit(False))


def train(docs: DataFrame, labels: DataFrame, label: str = "quality", parts: int = 4, part: int = 2, sample: int = SAMPLE) -> Additive:
    """Fit on a bounded sample of the labelled rows outside the held-out part."""
    rows = labels.select(F.col("doc_id").cast("long").alias("doc_id"), F.col(label).cast("int").alias("label")).where(F.col("label").isNotNull())
    rows = rows.where(~held_out("doc_id", parts, part)).orderBy(F.xxhash64("doc_id"), "label").limit(sample)  # bounds what is broadcast
    both = docs.select(F.col("doc_id").cast("long").alias("doc_id"), F.col("text").cast("string").alias("text")).join(F.broadcast(rows), "doc_id")

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        for batch in batches:
            for at, texts in text_batches(batch.column(1), ts.BATCH_CHARS):
                x = text_traits(texts)
                yield pa.RecordBatch.from_arrays([batch.column(0).slice(at, len(texts)), batch.column(2).slice(at, len(texts)), pa.array(x.tolist(), pa.list_(pa.float64()))], names=["doc_id", "label", "x"])

    traits = both.select("doc_id", "text", "label").mapInArrow(run, "doc_id long, label int, x array<double>")
    # a row for each label, however often its doc_id comes
    found = traits.groupBy("doc_id", "label").agg(F.min("x").alias("x")).orderBy("doc_id", "label").toArrow()
    x = np.array(found.column("x").to_pylist(), dtype=float).reshape(-1, len(NAMES))
    return Additive().fit(x, np.array(found.column("label").to_pylist(), dtype=float))


def scored(docs: DataFrame, model: Additive, parts: int = 4, part: int = 2, cut: float = 0.7) -> DataFrame:
    """(doc_id, held_out, score, predicted) of every whole text, without a shuffle."""

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        for batch in batches:
            for at, texts in text_batches(batch.column(1), ts.BATCH_CHARS):
                yield pa.RecordBatch.from_arrays([batch.column(0).slice(at, len(texts)), pa.array(model.score(text_traits(texts)), pa.float64())], names=["doc_id", "score"])

    out = docs.select(F.col("doc_id").cast("long").alias("doc_id"), F.col("text").cast("string").alias("text")).mapInArrow(run, "doc_id long, score double")
    return out.select("doc_id", held_out("doc_id", parts, part).alias("held_out"), "score", (F.col("score") >= cut).cast("int").alias("predicted"))
