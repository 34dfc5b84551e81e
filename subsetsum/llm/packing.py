"""Best-fit packing by a grouping genetic algorithm, distributed as islands with elite migration.

A chromosome is a partition of a block's pieces into sequences (bins).  Crossover injects whole
well-filled bins of one parent into the other, drops the bins that now hold a piece twice, and puts
the displaced pieces back by best fit; mutation breaks up the least filled bins.  Blocks hold a bounded
number of pieces (dealt out by hash), each block is evolved on several islands, and after each epoch
an island hands its best chromosome to the next.  A block whose best chromosome meets the lower bound
of bins stops at once.  The least filled bins of all blocks are then packed anew together, in rounds, so
that not every block is left with a bin half full.

Defined results: null text is empty, so it is one piece of the end id; an empty table gives no rows;
repeated rows are pieces of their own; other columns are ignored.
"""

from __future__ import annotations

import zlib
from bisect import bisect_left, insort
from collections.abc import Iterator

import numpy as np
import pandas as pd
import pyarrow as pa
from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from .common import cut
from .token_cache import encoder, text_batches

CAPACITY = 4096
BLOCK_PIECES = 2000
ISLANDS, EPOCHS = 2, 2
POPULATION, GENERATIONS = 4, 6
#: Share of a block's bins, the least filled, that the next round packs anew with those of other blocks; rounds at most.
LOOSE, ROUNDS = 0.05, 8
WELL_FILLED = 0.98
NO_ID = -(1 << 63)  # stands for a null id while packing
PIECE = "doc_id long, piece int, start long, length long, ids_crc32 long"


def token_pieces(docs: DataFrame, path: str, end: int, capacity: int = CAPACITY) -> DataFrame:
    """(doc_id, piece, start, length, ids_crc32): whole documents, only longer ones cut."""

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        coder, step = encoder(path, False, end), 4 * capacity
        for batch in batches:
            keys = batch.column(0).to_pylist()
            for at, texts in text_batches(batch.column(1)):
                out = [
                    (keys[at + k], i // step, i // 4, len(ids[i : i + step]) // 4, zlib.crc32(ids[i : i + step]))
                    for k, ids in enumerate(coder.batch(texts))
                    for i in range(0, len(ids), step)
                ]
                kinds = (pa.int64(), pa.int32(), pa.int64(), pa.int64(), pa.int64())
                yield pa.RecordBatch.from_arrays([pa.array(c, t) for c, t in zip(zip(*out, strict=True), kinds, strict=True)], names=[c.split()[0] for c in PIECE.split(", ")])

    return docs.select(F.col("doc_id").cast("long").alias("doc_id"), F.col("text").cast("string").alias("text")).mapInArrow(run, PIECE)


def best_fit(order, sizes: list[int], capacity: int, bins: list[list[int]] | None = None) -> list[list[int]]:
    """Put the pieces, in the order given, each in the fullest bin that still takes it."""
    bins = [list(b) for b in bins or []]
    room = sorted((capacity - sum(sizes[i] for i in b), k) for k, b in enumerate(bins))
    for i in order:
        at = bisect_left(room, (sizes[i], -1))
        if at == len(room):
            bins.append([i])
            insort(room, (capacity - sizes[i], len(bins) - 1))
        else:
            left, k = room.pop(at)
            bins[k].append(i)
            if left > sizes[i]:
                insort(room, (left - sizes[i], k))
    return bins


def fitness(bins: list[list[int]], sizes: list[int], capacity: int) -> tuple[float, float]:
    """Fewer bins first, then unevenly filled ones, which are easier to empty."""
    return -len(bins), sum((sum(sizes[i] for i in b) / capacity) ** 2 for b in bins)


def crossover(mother, father, sizes, capacity, rng) -> list[list[int]]:
    """Inject whole well-filled bins of one parent, drop what they duplicate, best-fit the displaced."""
    filled = [b for b in father if sum(sizes[i] for i in b) >= WELL_FILLED * capacity]
    injected = [b for b in filled if rng.random() < 0.5]
    taken = {i for b in injected for i in b}
    kept, displaced = [], []
    for b in mother:
        if taken.isdisjoint(b):
            kept.append(b)
        else:
            displaced += [i for i in b if i not in taken]
    displaced.sort(key=lambda i: -sizes[i])
    return best_fit(displaced, sizes, capacity, injected + kept)


def mutate(bins, sizes, capacity, rng) -> list[list[int]]:
    """Break up the least filled bins and a few others."""
    order = sorted(range(len(bins)), key=lambda k: sum(sizes[i] for i in bins[k]))
    broken = set(order[:3]) | set(rng.integers(0, len(bins), size=max(1, len(bins) // 50)).tolist())
    loose = sorted((i for k in broken for i in bins[k]), key=lambda i: -sizes[i])
    return best_fit(loose, sizes, capacity, [b for k, b in enumerate(bins) if k not in broken])


def evolve(sizes: list[int], capacity: int, seed: int, immigrant: list[list[int]] | None = None, population: int = POPULATION, generations: int = GENERATIONS) -> list[list[int]]:
    """The best chromosome of one island after an epoch."""
    rng = np.random.default_rng(seed)
    bound = -(-sum(sizes) // capacity)
    falling = sorted(range(len(sizes)), key=lambda i: -sizes[i])
    best = best_fit(falling, sizes, capacity)
    if immigrant is not None and fitness(immigrant, sizes, capacity) > fitness(best, sizes, capacity):
        best = immigrant
    if len(best) <= bound:
        return best
    people = [best] + ([immigrant] if immigrant is not None else [])
    while len(people) < population:  # near-decreasing orders
        noise = rng.random(len(sizes))
        people.append(best_fit(sorted(range(len(sizes)), key=lambda i: -sizes[i] * (0.8 + 0.4 * noise[i])), sizes, capacity))
    for _ in range(generations):
        children = []
        for _ in range(population):
            a, b = rng.choice(len(people), size=2, replace=False)
            child = crossover(people[a], people[b], sizes, capacity, rng)
            children.append(mutate(child, sizes, capacity, rng))
        people = sorted(people + children, key=lambda c: fitness(c, sizes, capacity), reverse=True)[:population]
        if len(people[0]) <= bound:
            break
    return people[0]


def _genes(bins: list[list[int]], n: int) -> np.ndarray:
    genes = np.zeros(n, dtype="<i4")
    for k, b in enumerate(bins):
        genes[b] = k
    return genes


def _bins(genes: np.ndarray) -> list[list[int]]:
    order = np.argsort(genes, kind="stable")
    return [part.tolist() for part in np.split(order, np.flatnonzero(np.diff(genes[order])) + 1)]


def pack(pieces: DataFrame, capacity: int = CAPACITY, block_pieces: int = BLOCK_PIECES, islands: int = ISLANDS, epochs: int = EPOCHS, rounds: int = ROUNDS) -> DataFrame:
    """Add sequence_id and offset to the pieces (doc_id, piece, start, length, ids_crc32).

    After the first round the least filled bins of all blocks are packed anew together, and so on while
    they fill more than one block and a round saves a bin; each round holds a small share of the last one.
    """
    # pandas would make ids with nulls floats; a row's number tells equal rows apart and is written with it
    known = cut(pieces.withColumn("doc_id", F.coalesce("doc_id", F.lit(NO_ID))).withColumn("row", F.monotonically_increasing_id()))
    done, pool, blocks = None, known, max(1, -(-known.count() // block_pieces))
    for number in range(rounds):
        placed = cut(_packed(pool, capacity, blocks, islands, epochs, number))
        if number and placed.select("sequence_id").distinct().count() >= bins:
            placed = before  # nothing saved
            done = placed if done is None else done.unionByName(placed)
            break
        if blocks == 1 or number == rounds - 1:
            done = placed if done is None else done.unionByName(placed)
            break
        stay = placed.where("not loose")
        done = stay if done is None else done.unionByName(stay)
        before = placed.where("loose")
        pool = before.select(known.columns)
        size = before.agg(F.count(F.lit(1)).alias("n"), F.count_distinct("sequence_id").alias("bins")).first()
        bins, blocks = size["bins"], max(1, -(-size["n"] // block_pieces))
    return done.select(*pieces.columns, "sequence_id", "offset").withColumn("doc_id", F.when(F.col("doc_id") != NO_ID, F.col("doc_id")))


def _packed(pieces: DataFrame, capacity: int, blocks: int, islands: int, epochs: int, salt: int) -> DataFrame:
    """The pieces with sequence_id, offset and ``loose`` (its bin is among the least filled of its block)."""
    dealt = pieces.withColumn("block", F.pmod(F.xxhash64(F.lit(salt), "row"), F.lit(blocks)).cast("int"))
    order = ["length", "row"]
    isles = dealt.withColumn("island", F.explode(F.array(*[F.lit(i) for i in range(islands)])))
    elite = "block int, island int, n_bins int, filled double, genes binary"

    def epoch(number: int):
        def run(key, items: pd.DataFrame, elites: pd.DataFrame | None = None) -> pd.DataFrame:
            if not len(items):
                return pd.DataFrame({"block": [], "island": [], "n_bins": [], "filled": [], "genes": []})
            sizes = items.sort_values(order)["length"].tolist()
            guest = None
            if elites is not None and len(elites):
                guest = _bins(np.frombuffer(elites["genes"].iloc[0], "<i4"))
            bins = evolve(sizes, capacity, 7919 * number + 104729 * int(key[1]) + int(key[0]), guest)
            count, filled = fitness(bins, sizes, capacity)
            return pd.DataFrame({"block": [key[0]], "island": [key[1]], "n_bins": [-count], "filled": [filled], "genes": [_genes(bins, len(sizes)).tobytes()]})

        return run

    lean = isles.select("block", "island", *order)
    first = epoch(0)
    elites = lean.groupBy("block", "island").applyInPandas(lambda key, items: first(key, items), elite)
    for number in range(1, epochs):
        moved = cut(elites).withColumn("island", F.pmod(F.col("island") + 1, F.lit(islands)).cast("int"))
        elites = lean.groupBy("block", "island").cogroup(moved.groupBy("block", "island")).applyInPandas(epoch(number), elite)
    elites = cut(elites)
    best = elites.groupBy("block").agg(F.min(F.struct("n_bins", (-F.col("filled")).alias("f"), "island")).alias("b")).select("block", F.col("b.island").alias("island"))
    winners = elites.join(best, ["block", "island"], "left_semi")
    columns = [c for c in pieces.columns if c != "block"]

    def place(key, items: pd.DataFrame, winner: pd.DataFrame) -> pd.DataFrame:
        items = items.sort_values(order).reset_index(drop=True)
        genes = np.frombuffer(winner["genes"].iloc[0], "<i4").astype(np.int64) if len(items) else np.zeros(0, np.int64)
        fill = np.bincount(genes, weights=items["length"].to_numpy(float)) if len(items) else np.zeros(0)
        least = np.zeros(len(fill), dtype=bool)
        least[np.argsort(fill, kind="stable")[: max(2, round(LOOSE * len(fill)))]] = True
        items["sequence_id"] = np.int64(salt) * np.int64(1 << 58) + np.int64(key[0]) * np.int64(1 << 24) + genes
        items["loose"] = least[genes]
        items = items.sort_values(["sequence_id", *order], kind="stable")
        items["offset"] = items.groupby("sequence_id")["length"].cumsum() - items["length"]
        return items[[*columns, "sequence_id", "offset", "loose"]]

    kinds = ", ".join(f"{f.name} {f.dataType.simpleString()}" for f in pieces.schema.fields if f.name != "block")
    return dealt.groupBy("block").cogroup(winners.groupBy("block")).applyInPandas(place, f"{kinds}, sequence_id long, offset long, loose boolean")


def pack_documents(docs: DataFrame, path: str, end: int, capacity: int = CAPACITY) -> DataFrame:
    """Tokenise, cut what is longer than a sequence, and pack."""
    return pack(token_pieces(docs, path, end, capacity), capacity)
