"""One reproducible uniform number for each item, and the priority that follows from it.

The number is a hash of the item's key, so it is the same in every query, partitioning and retry, and a
predicate may be pushed below it.  ``xx`` hashes natively with 64 bits; ``md5`` gives the same bits in
any SQL engine.  Both keep 52 bits and add one half, which is exact in a double and never 0 or 1.
"""

from __future__ import annotations

from collections.abc import Sequence

from pyspark.sql import Column, SparkSession
from pyspark.sql import functions as F

STEPS = float(1 << 52)


def key_text(keys: Sequence[str | Column]) -> Column:
    """The canonical text of a key: parts joined by bars, each cast to text."""
    return F.concat_ws("|", *[(F.col(k) if isinstance(k, str) else k).cast("string") for k in keys])


def alpha(keys: Sequence[str | Column], seed: str | int = "s1", mode: str = "md5") -> Column:
    """The item's uniform number in (0, 1); different purposes take different seeds."""
    if mode == "xx":
        columns = [F.col(k) if isinstance(k, str) else k for k in keys]
        drawn = F.shiftrightunsigned(F.xxhash64(F.lit(str(seed)), *columns), 12)
    elif mode == "md5":
        digest = F.md5(F.concat(F.lit(f"{seed}|"), key_text(keys)))
        drawn = F.conv(F.substring(digest, 1, 13), 16, 10).cast("bigint")
    else:
        raise ValueError(f"no such hash: {mode}")
    return (drawn.cast("double") + F.lit(0.5)) / F.lit(STEPS)


def alpha_of(seed: Column, keys: Sequence[str | Column], mode: str = "md5") -> Column:
    """As :func:`alpha`, for a seed that is itself a column (many sample paths at once)."""
    if mode == "xx":
        drawn = F.shiftrightunsigned(F.xxhash64(seed.cast("string"), *[F.col(k) if isinstance(k, str) else k for k in keys]), 12)
        return (drawn.cast("double") + F.lit(0.5)) / F.lit(STEPS)
    digest = F.md5(F.concat_ws("|", seed.cast("string"), key_text(keys)))
    return (F.conv(F.substring(digest, 1, 13), 16, 10).cast("bigint").cast("double") + F.lit(0.5)) / F.lit(STEPS)


def priority(weight: str | Column, number: str | Column) -> Column:
    """Weight over the item's number."""
    w, a = (F.col(x) if isinstance(x, str) else x for x in (weight, number))
    return w.cast("double") / a


def level_of(value: Column) -> Column:
    """floor(log2) of a positive double, corrected where the logarithm rounds over a power of two."""
    guess = F.floor(F.log2(value)).cast("int")
    low = F.pow(F.lit(2.0), guess)
    return F.when(value < low, guess - 1).when(value >= low * 2, guess + 1).otherwise(guess)


def register_sql(spark: SparkSession) -> None:
    """SQL functions of the same names, which Catalyst inlines."""
    for statement in (
        "CREATE OR REPLACE TEMPORARY FUNCTION item_alpha(seed STRING, item STRING) RETURNS DOUBLE RETURN"
        f" (CAST(CAST(conv(substring(md5(concat(seed, '|', item)), 1, 13), 16, 10) AS BIGINT) AS DOUBLE) + 0.5D) / {STEPS!r}D",
        "CREATE OR REPLACE TEMPORARY FUNCTION item_priority(weight DOUBLE, seed STRING, item STRING) RETURNS DOUBLE RETURN"
        f" weight / ((CAST(CAST(conv(substring(md5(concat(seed, '|', item)), 1, 13), 16, 10) AS BIGINT) AS DOUBLE) + 0.5D) / {STEPS!r}D)",
        "CREATE OR REPLACE TEMPORARY FUNCTION error_envelope(k BIGINT) RETURNS DOUBLE RETURN CASE WHEN k >= 2 THEN 1 / sqrt(CAST(k - 1 AS DOUBLE)) END",
    ):
        spark.sql(statement)
