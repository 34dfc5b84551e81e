"""Priority samples: of a subset, of every group, merged, compressed."""

from __future__ import annotations

import re
from collections.abc import Sequence

from pyspark.sql import Column, DataFrame, Window
from pyspark.sql import functions as F

from ..functions.numbers import level_of
from .items import ItemSpec, with_priority

#: Up to this many rows from each partition meet in the one task that merges a top list.
DIRECT = 2000
#: Columns that a selection must not look at, and further ones that count only where a table is prioritised.
RESERVED, PLACES = frozenset({"alpha", "q", "tau"}), frozenset({"rank", "layer", "scope"})


def references(df: DataFrame, where: str | Column) -> set[str]:
    """The lower-case names of the columns that a condition looks at, as the analyser resolves them."""
    plan = df.where(where)._jdf.queryExecution().analyzed()
    while plan.nodeName() != "Filter":  # a condition with a subquery may come wrapped
        plan = plan.children().head()
    found = plan.condition().references().toSeq()
    return {found.apply(k).name().lower() for k in range(found.size())}


def check_oblivious(df: DataFrame, where: str | Column | None) -> None:
    """Refuse a selection that looks at the random numbers or at what follows from them.

    A user's own column called rank, layer or scope is refused only where the table is a sample or a store.
    """
    if where is None:
        return
    names = {c.lower() for c in df.columns}
    hidden = RESERVED | (PLACES if {"w", "q"} <= names else frozenset())
    if hidden & names:
        seen = references(df, where) & hidden
    else:  # nothing to resolve such a name to yet
        text = where if isinstance(where, str) else str(where)
        seen = {x.lower() for x in re.findall(r"[A-Za-z_]\w*", re.sub(r"'[^']*'", "", text))} & RESERVED
    if seen:
        raise ValueError(f"a selection must not depend on {', '.join(sorted(seen))}")


def _order(spec: ItemSpec) -> list[Column]:
    return [F.desc("q"), *(F.asc(k) for k in spec.keys)]


def top_items(prioritised: DataFrame, spec: ItemSpec, rows: int) -> DataFrame:
    """The ``rows`` items of highest priority, ties to the lesser key.

    Small lists are one native top-n.  For large ones a first pass counts the rows of each power of two
    of q (a few hundred groups whatever the data), and only rows at or above the level that completes
    the list go to the merging task; the second scan is exact, with no retries.
    """
    if rows > DIRECT:
        levels = prioritised.where("q > 0").groupBy(level_of(F.col("q")).alias("level")).agg(F.count(F.lit(1)).alias("n"))
        held, lowest = 0, None
        for r in sorted(levels.collect(), key=lambda r: -r["level"]):  # a row for each power of two
            held, lowest = held + r["n"], r["level"]
            if held >= rows:
                break
        if lowest is not None and held >= rows:
            prioritised = prioritised.where(F.col("q") >= F.lit(2.0**lowest))
    return prioritised.orderBy(*_order(spec)).limit(rows)


def priority_sample(df: DataFrame, spec: ItemSpec, k: int, where: str | Column | None = None, seed: str | int = "s1", mode: str = "md5") -> DataFrame:
    """The k items of highest priority of a subset, with ``rank`` and the threshold ``tau``.

    ``tau`` is the next priority of the subset, or 0 when it has no more than k items (then the sample
    is the subset).  ``scope`` tells that the threshold belongs to the subset.
    """
    if k < 1:
        raise ValueError("k must be at least 1")
    check_oblivious(df, where)
    chosen = df if where is None else df.where(where)
    return _cut(top_items(with_priority(chosen, spec, seed, mode), spec, k + 1), spec, k).withColumn("scope", F.lit("subset"))


def _cut(top: DataFrame, spec: ItemSpec, k: int) -> DataFrame:
    """Rank k+1 rows, take the last one's priority as threshold, keep k."""
    whole = Window.orderBy(*_order(spec))  # k+1 rows
    ranked = top.withColumn("rank", F.row_number().over(whole))
    tau = F.max(F.when(F.col("rank") == k + 1, F.col("q"))).over(Window.partitionBy())
    return ranked.withColumn("tau", F.coalesce(tau, F.lit(0.0))).where(F.col("rank") <= k)


def global_sample(df: DataFrame, spec: ItemSpec, k: int, seed: str | int = "s1", mode: str = "md5") -> DataFrame:
    """One fixed sample of the whole table, to be asked about any subset later."""
    return priority_sample(df, spec, k, None, seed, mode).withColumn("scope", F.lit("global"))


def _needed_levels(prioritised: DataFrame, by: Sequence[str], rows: int) -> DataFrame:
    """Of each group only the levels of q, from the top, that together hold ``rows`` rows."""
    level = F.when(F.col("q") > 0, level_of(F.col("q"))).otherwise(F.lit(-2000))
    counts = prioritised.groupBy(*by, level.alias("__level")).agg(F.count(F.lit(1)).alias("__n"))
    above = Window.partitionBy(*by).orderBy(F.desc("__level")).rowsBetween(Window.unboundedPreceding, -1)
    held = counts.withColumn("__above", F.coalesce(F.sum("__n").over(above), F.lit(0))).where(F.col("__above") < rows)
    lowest = held.groupBy(*by).agg(F.min("__level").alias("__lowest")).select(*[F.col(c).alias(f"__by_{i}") for i, c in enumerate(by)], "__lowest")
    same = level >= F.col("__lowest")
    for i, c in enumerate(by):
        same = same & F.col(c).eqNullSafe(F.col(f"__by_{i}"))
    return prioritised.join(lowest, same).select(prioritised.columns)


def grouped_priority_sample(df: DataFrame, spec: ItemSpec, by: Sequence[str], k: int, seed: str | int = "s1", mode: str = "md5") -> DataFrame:
    """A priority sample of every group, with the group's own ``tau``.

    The ranking limit runs before and after the shuffle (a group limit), so a partition sends at most
    k+1 rows of a group.  Spark does so up to a threshold of the session; for larger k a pass over the
    numbers of rows by group and power of two of the priority first cuts each group to the levels it needs.
    """
    ready = with_priority(df, spec, seed, mode)
    if k + 1 > int(df.sparkSession.conf.get("spark.sql.optimizer.windowGroupLimitThreshold")):
        ready = _needed_levels(ready, by, k + 1)
    w = Window.partitionBy(*by).orderBy(*_order(spec))
    top = ready.withColumn("rank", F.row_number().over(w)).where(F.col("rank") <= k + 1)
    tau = F.max(F.when(F.col("rank") == k + 1, F.col("q"))).over(Window.partitionBy(*by))
    return top.withColumn("tau", F.coalesce(tau, F.lit(0.0))).where(F.col("rank") <= k).withColumn("scope", F.lit("subset"))


def sketch(df: DataFrame, spec: ItemSpec, k: int, seed: str | int = "s1", mode: str = "md5") -> DataFrame:
    """The k+1 items that stand for a table in later merges."""
    return top_items(with_priority(df, spec, seed, mode), spec, k + 1)


def merge_sketches(sketches: Sequence[DataFrame], spec: ItemSpec, k: int) -> DataFrame:
    """The sketch of a union: items in several sketches count once."""
    union = sketches[0]
    for other in sketches[1:]:
        union = union.unionByName(other)
    return top_items(union.dropDuplicates(list(spec.keys)), spec, k + 1)


def sample_of_sketch(top: DataFrame, spec: ItemSpec, k: int, scope: str = "global") -> DataFrame:
    """A sketch read as a sample with its threshold."""
    return _cut(top, spec, k).withColumn("scope", F.lit(scope))


def append_items(prioritised: DataFrame, more: DataFrame, spec: ItemSpec, seed: str | int = "s1", mode: str = "md5") -> DataFrame:
    """New items join a prioritised table; nothing of the old rows changes."""
    return prioritised.unionByName(with_priority(more, spec, seed, mode))


def compress(df: DataFrame, spec: ItemSpec, m: int, where: str | Column | None = None, seed: str | int = "s1", mode: str = "md5") -> DataFrame:
    """A table of m items whose weights stand for all: ``w_prime`` is the larger of weight and threshold."""
    first = priority_sample(df, spec, m, where, seed, mode)
    return first.withColumn("w_prime", F.greatest(F.col("w").cast("double"), F.col("tau"))).drop("alpha", "q", "rank", "tau", "scope", "w")


def query_compressed(table: DataFrame, spec: ItemSpec, k: int, where: str | Column | None = None, seed: str | int = "s2", mode: str = "md5") -> DataFrame:
    """A priority sample of a subset of the compressed table, with fresh numbers and its own threshold."""
    return priority_sample(table, ItemSpec(spec.keys, "w_prime", spec.text), k, where, seed, mode)
