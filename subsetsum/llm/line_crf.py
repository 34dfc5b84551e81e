"""Quality rules with a line labeller: Viterbi decoding of a linear-chain random field.

Every line with a word gets nine binned traits.  A linear-chain conditional random field with the
states content and boilerplate, trained by maximum likelihood in numpy, labels the lines of a text
together; a text stays when at least :data:`LEAST_SHARE` of its word characters stand in content lines
and no base rule fails (under 50 words, or over half of them in repeated 3-word windows).

Training takes the lines of at most :data:`SAMPLE` labelled documents (those of least hash).  Labels are
known by document only, so the states of a bad document's lines are latent: lines of good documents are
content, and a line of a bad one starts as boilerplate where its traits are likelier among bad documents.
Then the field is fitted and relabels the lines of bad documents by its own Viterbi paths, in turns; each bad
document keeps one boilerplate line at least.  So normal lines within junk count as content, texts switch
states, and the transitions are learned.  Without labelled rows of both kinds only the base rules decide.

Defined results: null text has no words and fails; repeated rows give repeated results; an empty table
gives no rows; other columns pass through :func:`judged` untouched.
"""

from __future__ import annotations

from collections.abc import Iterator

import numpy as np
import pyarrow as pa
from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from . import text_stats as ts
from .token_cache import text_batches

SAMPLE, LEAST_SHARE, LEAST_WORDS, MOST_REPEATED = 3000, 0.5, 50, 50
#: Turns of fitting and relabelling.
TURNS = 3
CONTENT, BOILERPLATE = 0, 1
#: Upper edges of the bins of each trait.
EDGES = (
    (0.005, 0.03, 0.1, 0.25),  # symbols by character
    (0.08, 0.3, 0.6),  # upper case by ASCII letter
    (0.02, 0.1, 0.4),  # words that repeat the one before
    (0.05, 0.3),  # exclamation marks by word
    (0.02, 0.2),  # bars by word
    (1.5, 3.5, 8.5, 20.5),  # words
    (0.5,),  # ends a sentence
    (0.05, 0.2),  # digits by character
    (2.5, 4.5, 7.0, 10.0),  # characters by word
)
OFFSETS = np.cumsum([0, *(len(e) + 1 for e in EDGES)])
TRAITS = int(OFFSETS[-1])


def line_traits(s: ts.Stats) -> np.ndarray:
    """Lines x traits: the place of each trait's bin among all bins."""
    c = s.counts.astype(float)
    chars = np.maximum(c.sum(1) - c[:, ts.INNER], 1)
    words = np.maximum(s.line_words, 1)
    letters = np.maximum(c[:, ts.LOW] + c[:, ts.UP], 1)
    solid = chars - c[:, ts.GAP]
    values = (
        (c[:, ts.SYMBOL] + c[:, ts.PIPE]) / chars, c[:, ts.UP] / letters, s.line_repeats / words, c[:, ts.BANG] / words, c[:, ts.PIPE] / words,
        s.line_words, s.line_ends, c[:, ts.DIGIT] / chars, solid / words,
    )
    return np.stack([np.searchsorted(np.array(e), np.asarray(v, float)) + o for v, e, o in zip(values, EDGES, OFFSETS[:-1], strict=True)], axis=1).astype(np.uint8)


def _padded(lengths: np.ndarray) -> tuple[np.ndarray, np.ndarray]:
    """Where each line of flat sequences goes in a sequences x time array, and the mask."""
    longest = int(lengths.max(initial=0))
    mask = np.arange(longest)[None, :] < lengths[:, None]
    at = np.zeros(mask.shape, dtype=np.int64)
    at[mask] = np.arange(int(lengths.sum()))
    return at, mask


def _logsum(x: np.ndarray, axis: int) -> np.ndarray:
    top = x.max(axis=axis, keepdims=True)
    return (top + np.log(np.exp(x - top).sum(axis=axis, keepdims=True))).squeeze(axis)


class Field:
    """Emission weights (traits x 2), transitions (2 x 2) and start (2)."""

    def __init__(self, emit=None, move=None, start=None):
        self.emit = np.zeros((TRAITS, 2)) if emit is None else emit
        self.move = np.zeros((2, 2)) if move is None else move
        self.start = np.zeros(2) if start is None else start

    def potentials(self, traits: np.ndarray) -> np.ndarray:
        return self.emit[traits].sum(axis=1)

    def marginals(self, traits: np.ndarray, lengths: np.ndarray):
        """Forward-backward over all sequences side by side: node and edge marginals."""
        at, mask = _padded(lengths)
        unary = self.potentials(traits)[at]
        n, t = mask.shape
        alpha, beta = np.zeros((n, t, 2)), np.zeros((n, t, 2))
        alpha[:, 0] = self.start + unary[:, 0]
        for k in range(1, t):
            step = _logsum(alpha[:, k - 1, :, None] + self.move[None], 1) + unary[:, k]
            alpha[:, k] = np.where(mask[:, k, None], step, alpha[:, k - 1])
        for k in range(t - 2, -1, -1):
            step = _logsum(self.move[None] + (unary[:, k + 1] + beta[:, k + 1])[:, None, :], 2)
            beta[:, k] = np.where(mask[:, k + 1, None], step, 0.0)
        total = _logsum(alpha[:, -1], 1)
        node = np.exp(alpha + beta - total[:, None, None]) * mask[:, :, None]
        edge = np.zeros((2, 2))
        for k in range(1, t):
            joint = alpha[:, k - 1, :, None] + self.move[None] + (unary[:, k] + beta[:, k])[:, None, :] - total[:, None, None]
            edge += (np.exp(joint) * mask[:, k, None, None]).sum(0)
        return node, edge, total, at, mask

    def fit(self, traits: np.ndarray, lengths: np.ndarray, states: np.ndarray, rounds: int = 60, rate: float = 0.15, ridge: float = 1e-5) -> Field:
        """Maximum likelihood by Adam on the exact gradient."""
        first = np.cumsum(lengths) - lengths
        inner = np.ones(len(states), dtype=bool)
        inner[first] = False
        seen_move = np.zeros((2, 2))
        np.add.at(seen_move, (states[np.flatnonzero(inner) - 1], states[inner]), 1)
        seen_start = np.bincount(states[first], minlength=2).astype(float)
        seen_emit = np.stack([np.bincount(traits[states == s].ravel(), minlength=TRAITS) for s in (0, 1)], axis=1).astype(float)
        parts = [self.emit, self.move, self.start]
        mean, power = [np.zeros_like(p) for p in parts], [np.zeros_like(p) for p in parts]
        for step in range(1, rounds + 1):
            node, edge, _, at, mask = self.marginals(traits, lengths)
            flat = np.zeros((len(states), 2))
            flat[at[mask]] = node[mask]
            expect = np.stack([np.bincount(traits.ravel(), weights=np.repeat(flat[:, s], traits.shape[1]), minlength=TRAITS) for s in (0, 1)], axis=1)
            grads = [seen_emit - expect, seen_move - edge, seen_start - node[:, 0].sum(0)]
            for p, g, m, v in zip(parts, grads, mean, power, strict=True):
                g = g / len(states) - ridge * p
                m += 0.1 * (g - m)
                v += 0.01 * (g * g - v)
                p += rate * (m / (1 - 0.9**step)) / (np.sqrt(v / (1 - 0.99**step)) + 1e-8)
        return self

    def decode(self, traits: np.ndarray, lengths: np.ndarray) -> np.ndarray:
        """Viterbi: the likeliest states of each sequence, all sequences side by side, longest first."""
        out = np.zeros(len(traits), dtype=np.int64)
        live = np.flatnonzero(lengths)
        if not len(live):
            return out
        order = live[np.argsort(-lengths[live], kind="stable")]
        size, first = lengths[order], (np.cumsum(lengths) - lengths)[order]
        unary = self.potentials(traits)
        t = int(size[0])
        count = np.searchsorted(-size, -np.arange(t), side="left")  # sequences longer than k
        score = self.start + unary[first]
        back = []
        for k in range(1, t):
            m = count[k]
            ways = score[:m, :, None] + self.move[None]
            back.append(ways.argmax(1).astype(np.int8))
            score[:m] = ways.max(1) + unary[first[:m] + k]
        state = score.argmax(1)
        for k in range(t - 1, -1, -1):
            m = count[k] if k else len(order)
            out[first[:m] + k] = state[:m]
            if k:
                state[:m] = back[k - 1][np.arange(m), state[:m]]
        return out


def training_lines(docs: DataFrame, labels: DataFrame, sample: int = SAMPLE, piece: int = 64):
    """Traits, lengths and labels of a bounded sample of labelled documents, cut to runs of ``piece`` lines.

    A doc_id that is labelled twice counts once, with its lesser label.
    """
    chosen = labels.where(F.col("quality").isNotNull()).groupBy(F.col("doc_id").cast("long").alias("doc_id")).agg(F.min(F.col("quality").cast("int")).alias("quality"))
    chosen = chosen.orderBy(F.xxhash64("doc_id"), "quality").limit(sample)  # a proven bound on what is broadcast
    rows = docs.select(F.col("doc_id").cast("long").alias("doc_id"), F.col("text").cast("string").alias("text")).join(F.broadcast(chosen), "doc_id")

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        for batch in batches:
            for at, texts in text_batches(batch.column(1), ts.BATCH_CHARS):
                s = ts.scan(texts)
                full = s.line_words > 0
                traits, doc = line_traits(s)[full], s.line_doc[full]
                coded = [traits[doc == k].tobytes() for k in range(len(texts))]
                yield pa.RecordBatch.from_arrays([batch.column(0).slice(at, len(texts)), batch.column(2).slice(at, len(texts)), pa.array(coded, pa.binary())], names=["doc_id", "quality", "traits"])

    traits = rows.select("doc_id", "text", "quality").mapInArrow(run, "doc_id long, quality int, traits binary")
    # a row for each label, however often its doc_id comes
    found = traits.groupBy("doc_id", "quality").agg(F.min("traits").alias("traits")).orderBy("doc_id", "quality").toArrow()
    traits, lengths, good = [], [], []
    for quality, coded in zip(found.column("quality").to_pylist(), found.column("traits").to_pylist(), strict=True):
        block = np.frombuffer(coded, np.uint8).reshape(-1, len(EDGES))
        for at in range(0, len(block), piece):
            part = block[at : at + piece]
            traits.append(part)
            lengths.append(len(part))
            good.append(bool(quality))
    if not traits:
        return None
    return np.concatenate(traits), np.array(lengths), np.array(good)


def first_states(traits: np.ndarray, lengths: np.ndarray, good: np.ndarray) -> np.ndarray:
    """Lines of bad texts are boilerplate where their traits are likelier among bad texts than among good ones."""
    of_good = np.repeat(good, lengths)
    seen = [np.bincount(traits[of_good == kind].ravel(), minlength=TRAITS) + 1.0 for kind in (True, False)]
    odds = np.log(seen[1] / seen[1].sum()) - np.log(seen[0] / seen[0].sum())
    leaning = odds[traits].sum(axis=1)
    return _with_one(np.where(~of_good & (leaning > 0), BOILERPLATE, CONTENT), leaning, lengths, good)


def _with_one(states: np.ndarray, leaning: np.ndarray, lengths: np.ndarray, good: np.ndarray) -> np.ndarray:
    """Give each bad text its likeliest boilerplate line, if it has none."""
    first = np.cumsum(lengths) - lengths
    for k in np.flatnonzero(~good):
        part = slice(first[k], first[k] + lengths[k])
        if not (states[part] == BOILERPLATE).any():
            states[first[k] + int(leaning[part].argmax())] = BOILERPLATE
    return states


def fit_field(docs: DataFrame, labels: DataFrame) -> Field | None:
    """The field trained on the sample; nothing without labelled rows of both kinds."""
    found = training_lines(docs, labels)
    if found is None or len(np.unique(found[2])) < 2:
        return None
    return fit_latent(*found)


def counted(traits: np.ndarray, lengths: np.ndarray, states: np.ndarray) -> Field:
    """The field of the plain frequencies of traits, moves and starts: where the likelihood's climb begins."""
    first = np.cumsum(lengths) - lengths
    inner = np.ones(len(states), dtype=bool)
    inner[first] = False
    move, start = np.ones((2, 2)), np.bincount(states[first], minlength=2) + 1.0
    np.add.at(move, (states[np.flatnonzero(inner) - 1], states[inner]), 1)
    emit = np.stack([np.bincount(traits[states == s].ravel(), minlength=TRAITS) + 0.5 for s in (0, 1)], axis=1)
    bins = np.add.reduceat(emit, OFFSETS[:-1], axis=0)
    emit /= np.repeat(bins, np.diff(OFFSETS), axis=0)
    return Field(np.log(emit), np.log(move / move.sum(1, keepdims=True)), np.log(start / start.sum()))


def fit_latent(traits: np.ndarray, lengths: np.ndarray, good: np.ndarray, turns: int = TURNS) -> Field:
    """Fit, relabel the lines of bad texts by the likeliest paths, and fit again."""
    states = first_states(traits, lengths, good)
    field = counted(traits, lengths, states)
    fixed = np.repeat(good, lengths)
    for _ in range(turns):
        field.fit(traits, lengths, states, rounds=30, rate=0.1)
        unary = field.potentials(traits)
        again = np.where(fixed, CONTENT, field.decode(traits, lengths))
        again = _with_one(again, unary[:, BOILERPLATE] - unary[:, CONTENT], lengths, good)
        if (again == states).all():
            break
        states = again
    return field


REPORT = "n_words long, word_chars long, n_symbols long, n_dup_lines long, n_repeat_words long, base_failed boolean, kept boolean, content_share double"
_GAPS = " \t\x0b\x0c\r"


def report(texts: list[str | None], field: Field | None) -> list[np.ndarray]:
    """The columns of :data:`REPORT` for a batch of whole texts."""
    s, docs = ts.scan(texts), len(texts)
    c = s.counts
    solid = c.sum(1) - c[:, ts.GAP] - c[:, ts.INNER]
    word_chars = ts.per_doc(solid, s.line_doc, docs)
    symbols = ts.per_doc(c[:, ts.SYMBOL] + c[:, ts.PIPE], s.line_doc, docs)
    again = np.zeros(docs, dtype=np.int64)
    for k, text in enumerate(texts):
        if text and "\n" in text:
            full = [line for line in text.split("\n") if line.strip(_GAPS)]
            again[k] = len(full) - len(set(full))
    failed = (s.doc_words < LEAST_WORDS) | (100 * s.doc_repeat_words > MOST_REPEATED * s.doc_words)
    share = np.ones(docs)
    if field is not None:
        full = np.flatnonzero(s.line_words > 0)
        doc = s.line_doc[full]
        state = field.decode(line_traits(s)[full], np.bincount(doc, minlength=docs))
        good = np.bincount(doc, weights=solid[full] * (state == CONTENT), minlength=docs)
        share = good / np.maximum(word_chars, 1)
    kept = ~failed & (share >= LEAST_SHARE)
    return [s.doc_words, word_chars, symbols, again, s.doc_repeat_words, failed, kept, share]


def judged(docs: DataFrame, field: Field | None) -> DataFrame:
    """``docs`` with a struct ``__rules`` of :data:`REPORT`, in one pass without a shuffle."""
    schema = docs.schema
    kinds = (pa.int64(),) * 5 + (pa.bool_(), pa.bool_(), pa.float64())
    names = [c.split()[0] for c in REPORT.split(", ")]
    at_text = docs.columns.index("text")

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        for batch in batches:
            for at, texts in text_batches(batch.column(at_text).cast(pa.string()), ts.BATCH_CHARS):
                columns = [pa.array(np.asarray(v).astype(k.to_pandas_dtype()), k) for v, k in zip(report(texts, field), kinds, strict=True)]
                rules = pa.StructArray.from_arrays(columns, names=names)
                yield pa.RecordBatch.from_arrays([*(x.slice(at, len(texts)) for x in batch.columns), rules], names=[*batch.schema.names, "__rules"])

    out = ", ".join([*(f"`{f.name}` {f.dataType.simpleString()}" for f in schema.fields), f"__rules struct<{', '.join(x.replace(' ', ': ', 1) for x in REPORT.split(', '))}>"])
    return docs.mapInArrow(run, out)
