"""Experiments over many sample paths: errors of every scheme by sample size.

A path is one set of random numbers.  Only the first items of a path, as many as the largest sample size,
bear on its estimates, so numbers are drawn in a join of items and paths whose condition keeps what may be
among them; no other draw leaves it, and no set of items has to fit a task.  How far to look is known from
the weights alone: the expected number of items kept lies :data:`SIGMAS` standard deviations above what is
needed, and a path that got fewer all the same is an error.  A path is then one sorted partition, with the
weights above its thresholds among its own items.
"""

from __future__ import annotations

import math
from collections.abc import Sequence
from decimal import Decimal

from pyspark.sql import Column, DataFrame, Window
from pyspark.sql import functions as F

from ..functions.numbers import alpha_of, key_text
from ..operators.items import WIDE, ItemSpec, wide
from ..operators.measures import relative_error

GRID = (1, 2, 3, 5, 7, 10, 15, 20, 30, 50, 70, 101, 150, 200, 300, 500, 700, 1000, 1500, 2000, 3000, 5000, 7000, 9999)
#: A path misses items of its list with a chance of exp(-SIGMAS**2 / 2) at most.
SIGMAS = 8
#: Parts of a power of two by which weights are counted, and bits of a number that order a uniform path.
_FINE, _BITS = 8, 39


def pareto(beta: float, u: Column) -> Column:
    """A Pareto weight from a uniform number, cut to millionths so that sums do not depend on order.

    The two tails whose power is a plain division have the same bits in every engine.  The heaviest tail
    goes beyond 64 bits from some 1e5 items on: its weights are decimals, of the same whole value.
    """
    plain = {0.5: F.lit(1.0) / (u * u), 1.0: F.lit(1.0) / u}
    drawn = plain.get(beta, F.pow(u, F.lit(-1.0 / beta))) * 1_000_000
    if beta >= 1:
        return F.floor(drawn).cast("bigint")
    # a double of that size is whole; its upper and lower 63 bits are exact
    upper = F.floor(drawn / F.lit(2.0**63))
    lower = F.floor(drawn - upper.cast("double") * F.lit(2.0**63))
    return (upper.cast("decimal(19,0)") * F.lit(str(2**63)).cast("decimal(19,0)") + lower.cast("decimal(19,0)")).cast(WIDE)


def _items(df: DataFrame, spec: ItemSpec, mode: str) -> DataFrame:
    name = key_text(spec.hashed) if mode == "md5" else F.xxhash64(*spec.hashed)
    weights = df.select(name.alias("key"), F.expr(spec.weight).alias("w"))
    return weights.withColumn("wd", F.col("w").cast("double"))


def _counted(items: DataFrame) -> tuple[int, float, list[tuple[float, int, float]]]:
    """Number and total of the weights, and (lower end, items, weight) by parts of a power of two, heavy ones first."""
    part = F.when(F.col("wd") > 0, F.floor(F.log2("wd") * _FINE).cast("int"))
    rows = items.groupBy(part.alias("part")).agg(F.count(F.lit(1)).alias("n"), F.sum(wide(F.col("w"), items.schema["w"].dataType)).alias("w")).collect()
    whole = lambda w: int(w) if isinstance(w, Decimal) else w
    ordered = sorted((r for r in rows if r.part is not None), key=lambda r: -r.part)  # some hundred rows, whatever the data
    return sum(r.n for r in rows), float(sum(whole(r.w) for r in rows if r.w is not None)), [(2.0 ** (r.part / _FINE), r.n, float(r.w)) for r in ordered]


def _enough(rows: int) -> float:
    """The expected number of items that leaves no path with fewer than ``rows``."""
    return rows + SIGMAS * math.sqrt(2 * rows) + SIGMAS * SIGMAS


def _threshold(parts: list[tuple[float, int, float]], rows: int) -> float:
    """A threshold that enough priorities exceed, heavier items surely and the others in proportion; 0 if there are too few."""
    need, surely, total, above = _enough(rows), 0, sum(w for _, _, w in parts), math.inf
    for end, count, weight in parts:
        top = min(above, end * 2 ** (1 / _FINE))
        if surely >= need:
            return above
        if total / (need - surely) >= top:  # no weight lies between the parts
            return min(above, total / (need - surely))
        total -= weight
        rest = need - surely - weight / top  # a weight of this part counts in proportion to its upper end
        found = top if rest <= 0 else min(top, total / rest)
        if found >= end:
            return found
        surely, above = surely + count, end
    return above if surely >= need else 0.0


def _crossed(items: DataFrame, paths: int, salt: str, mode: str, kept) -> DataFrame:
    """(path, key, w, number) of the draws for which ``kept(number)`` holds."""
    spark = items.sparkSession
    seeds = spark.range(paths).select(F.col("id").cast("int").alias("path"), F.concat(F.lit(salt), F.col("id").cast("string")).alias("salt"))
    number = alpha_of(F.col("salt"), ["key"], mode)
    tasks = 4 * spark.sparkContext.defaultParallelism
    return items.repartition(tasks).join(F.broadcast(seeds), kept(number)).select("path", "key", "w", "wd", number.alias("number"))  # a seed for each path


def _complete(ranked: DataFrame, need: int) -> DataFrame:
    """All rows, or an error where a path has fewer than it needs."""
    short = F.raise_error(F.lit("a path got too few items; are keys repeated?")).cast("boolean")
    held = ranked.withColumn("held", F.count(F.lit(1)).over(Window.partitionBy("path")))
    return held.where(F.when(F.col("held") >= need, F.lit(True)).otherwise(short)).drop("held")


def _asked(k: Column, ks: Sequence[int]) -> Column:
    if isinstance(ks, range) and ks.step == 1:
        return k.between(ks.start, ks.stop - 1)
    return k.isin([int(x) for x in ks])


def priority_errors(df: DataFrame, spec: ItemSpec, paths: int, ks: Sequence[int] = GRID, salt: str = "p", mode: str = "xx") -> DataFrame:
    """(path, k, tau, estimate, truth, e) of priority sampling, for the sizes below the number of items."""
    items = _items(df, spec, mode)
    kind = items.schema["w"].dataType
    n, truth, parts = _counted(items)
    rows = min(max(ks) + 1, n)
    least = _threshold(parts, rows)
    drawn = _crossed(items, paths, salt, mode, lambda number: F.col("wd") / number >= F.lit(least))
    # lighter ones only count
    drawn = drawn.select("path", (F.col("wd") / F.col("number")).alias("q"), F.when(F.col("wd") > least, F.col("w")).alias("w"))
    ranked = drawn.withColumn("rank", F.row_number().over(Window.partitionBy("path").orderBy(F.desc("q"))))
    top = _complete(ranked, rows).where(F.col("rank") <= rows)
    # a threshold for the size before its rank; a weight above a threshold has a rank before it: thresholds before weights of the same size
    k, none = F.col("rank") - 1, F.lit(None)
    point = F.struct(F.col("q").alias("x"), k.alias("k"), none.cast(kind).alias("w"))
    weight = F.struct(F.col("w").cast("double").alias("x"), none.cast("int").alias("k"), F.col("w").alias("w"))
    marked = top.select("path", "q", "rank", "w", (_asked(k, ks) & (k > 0)).alias("asked"), F.col("w").isNotNull().alias("heavy"))
    stacked = marked.select("path", F.explode(F.array_compact(F.array(F.when(F.col("asked"), point), F.when(F.col("heavy"), weight)))).alias("s")).select("path", "s.*")
    above = Window.partitionBy("path").orderBy(F.desc("x"), F.col("k").asc_nulls_last()).rowsBetween(Window.unboundedPreceding, 0)
    walked = stacked.select("path", "k", "x", F.sum(wide(F.col("w"), kind)).over(above).alias("above"), F.count("w").over(above).alias("n_above"))
    estimate = (F.col("k") - F.col("n_above")).cast("double") * F.col("x") + F.coalesce(F.col("above").cast("double"), F.lit(0.0))
    found = walked.where("k is not null").select("path", "k", F.col("x").alias("tau"), estimate.alias("estimate"), F.lit(truth).alias("truth"))
    return found.withColumn("e", relative_error(F.col("estimate"), F.col("truth")))


def uniform_errors(df: DataFrame, spec: ItemSpec, paths: int, ks: Sequence[int] = GRID, salt: str = "u", mode: str = "xx") -> DataFrame:
    """(path, k, estimate, truth, e) of uniform sampling without replacement, for sizes up to the number of items.

    Items are ordered by 39 bits of their number, then by key.
    """
    items = _items(df, spec, mode)
    kind = items.schema["w"].dataType
    n, truth, _ = _counted(items)
    rows = min(max(ks), n)
    code = lambda number: F.floor(number * F.lit(float(1 << _BITS))).cast("bigint")
    most = math.ceil(min(1.0, _enough(rows) / max(n, 1)) * (1 << _BITS))
    drawn = _crossed(items, paths, salt, mode, lambda number: code(number) < F.lit(most)).select("path", "key", "w", code(F.col("number")).alias("code"))
    whole = Window.partitionBy("path").orderBy("code", "key", "w")
    ranked = drawn.select("path", F.row_number().over(whole).alias("k"), F.sum(wide(F.col("w"), kind)).over(whole.rowsBetween(Window.unboundedPreceding, 0)).alias("s"))
    found = _complete(ranked, rows).where((F.col("k") <= rows) & _asked(F.col("k"), ks))
    estimate = F.col("s").cast("double") * F.lit(float(n)) / F.col("k").cast("double")
    out = found.select("path", "k", estimate.alias("estimate"), F.lit(truth).alias("truth"))
    return out.withColumn("e", relative_error(F.col("estimate"), F.col("truth")))
