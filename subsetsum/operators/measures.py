"""Accuracy and cost measures over estimates, sample paths and weight sets."""

from __future__ import annotations

from collections.abc import Sequence

from pyspark.sql import Column, DataFrame, Window
from pyspark.sql import functions as F
from pyspark.sql import types as T

from ..functions.numbers import level_of
from .items import ItemSpec


def relative_error(estimate: Column, truth: Column) -> Column:
    """Signed: how far above the truth, as a share of it."""
    return estimate / truth - 1


def expected_relative_error(errors: DataFrame, by: Sequence[str] = ("k",)) -> DataFrame:
    """Mean absolute relative error of rows (by, e)."""
    return errors.groupBy(*by).agg(F.avg(F.abs("e")).alias("mean_error"))


def rms_by_k(errors: DataFrame, by: Sequence[str] = ("k",)) -> DataFrame:
    """Root mean square error over the paths, which estimates the relative standard deviation."""
    return errors.groupBy(*by).agg(F.sqrt(F.avg(F.col("e") * F.col("e"))).alias("rms"), F.avg("e").alias("bias"), F.count(F.lit(1)).alias("paths"))


rsd = rms_by_k


def relative_variance(errors: DataFrame, by: Sequence[str] = ("k",)) -> DataFrame:
    """The square of the relative standard deviation."""
    return errors.groupBy(*by).agg(F.avg(F.col("e") * F.col("e")).alias("rvar"))


def with_envelope(rms: DataFrame) -> DataFrame:
    """Add the envelope, and the ratio to it."""
    ceiling = F.when(F.col("k") >= 2, 1 / F.sqrt((F.col("k") - 1).cast("double")))
    return rms.withColumn("envelope", ceiling).withColumn("ratio", F.col("rms") / F.col("envelope"))


def error_slope(rms: DataFrame) -> DataFrame:
    """Slope of log error on log k: about -1/2 where the error falls as the root of k."""
    positive = rms.where("rms > 0")
    x, y = F.log(F.col("k").cast("double")), F.log("rms")
    return positive.agg(F.regr_slope(y, x).alias("slope"))


def tail_frequency(errors: DataFrame, eps: Sequence[float], by: Sequence[str] = ("k",)) -> DataFrame:
    """Shares of the paths whose error exceeds each eps, in all, below and above."""
    each = errors.withColumn("eps", F.explode(F.array(*[F.lit(float(x)) for x in eps])))
    share = lambda test: F.avg(F.when(test, 1.0).otherwise(0.0))
    found = each.groupBy(*by, "eps").agg(
        share(F.abs("e") > F.col("eps")).alias("two_sided"), share(F.col("e") < -F.col("eps")).alias("under"), share(F.col("e") > F.col("eps")).alias("over")
    )
    k = F.col("k").cast("double")
    squared = F.col("eps") * F.col("eps")
    return found.select("*", (2 * F.exp(-k * squared / 6)).alias("bound"), F.exp(-k * squared / 2).alias("bound_under"), F.exp(-k * squared / 6).alias("bound_over"))


def settling_k(path: DataFrame, share: float = 0.5, by: Sequence[str] = ()) -> DataFrame:
    """The first k from which on a path's error stays within ``share``."""
    outside = F.max(F.when(F.abs("e") > share, F.col("k")))
    return path.groupBy(*by).agg((F.coalesce(outside, F.lit(0)) + 1).alias("settled_at"))


def _weighed(df: DataFrame, spec: ItemSpec) -> DataFrame:
    """The weights; decimals whose total fits 64 bits are bigint (one aggregation tells)."""
    weighed = df.select(F.expr(spec.weight).alias("w"))
    if isinstance(weighed.schema["w"].dataType, T.DecimalType):
        total = weighed.agg(F.sum("w")).first()[0]
        if total is None or total < 1 << 63:
            return weighed.select(F.col("w").cast("bigint").alias("w"))
    return weighed


def weight_profile(df: DataFrame, spec: ItemSpec) -> DataFrame:
    """Number, total, largest, mean, median, least weight, and how many items have the least."""
    weighed = _weighed(df, spec)
    main = weighed.agg(
        F.count(F.lit(1)).alias("n"), F.sum("w").alias("total"), F.max("w").alias("largest"), (F.sum("w").cast("double") / F.count(F.lit(1))).alias("mean"),
        F.percentile(F.col("w").cast("double"), F.lit(0.5)).alias("median"), F.min("w").alias("least"),
    )
    counted = weighed.groupBy("w").agg(F.count(F.lit(1)).alias("of_least")).orderBy("w").limit(1).withColumnRenamed("w", "least")
    return main.join(counted, "least")


def log_histogram(df: DataFrame, spec: ItemSpec) -> DataFrame:
    """Items by power of two of the weight."""
    weighed = df.select(F.expr(spec.weight).cast("double").alias("w")).where("w > 0")
    return weighed.groupBy(level_of(F.col("w")).alias("bin")).agg(F.count(F.lit(1)).alias("n"))


def space_costs(df: DataFrame, spec: ItemSpec, k_max: int) -> DataFrame:
    """Lengths that each scheme has to store, and numbers it has to draw; one aggregation."""
    weighed = _weighed(df, spec)
    if not isinstance(weighed.schema["w"].dataType, T.DecimalType):
        weighed = weighed.select(F.col("w").cast("bigint").alias("w"))
    weighed = weighed.where("w > 0")
    sums = weighed.agg(F.count(F.lit(1)).alias("n"), F.sum("w").alias("total"), F.min("w").alias("least"), F.max("w").alias("largest"), F.sum(F.least("w", F.lit(k_max)).cast("bigint")).alias("capped"))
    levels = F.ceil(F.log2(F.col("largest").cast("double") / F.col("least").cast("double")))
    return sums.select(
        F.col("n").alias("priority"), F.col("n").alias("uniform"), F.col("total").alias("unit_split"), F.col("capped").alias("unit_split_capped"),
        F.floor(F.col("total").cast("double") / F.col("least").cast("double")).cast("bigint").alias("min_weight_split"),
        F.floor(F.col("total").cast("double") / F.col("least").cast("double") * F.log(F.col("n").cast("double"))).cast("bigint").alias("with_replacement"),
        (F.col("n") * k_max).alias("min_rank_numbers"), F.col("n").alias("priority_numbers"), levels.cast("int").alias("levels"),
    )


def expected_above(df: DataFrame, spec: ItemSpec, thresholds: Sequence[float]) -> DataFrame:
    """(t, heavy, expected): items at or above t, and how many priorities above t are to be expected."""
    weighed = df.select(F.expr(spec.weight).cast("double").alias("w")).withColumn("t", F.explode(F.array(*[F.lit(float(t)) for t in thresholds])))
    light = F.sum(F.when(F.col("w") < F.col("t"), F.col("w")))
    heavy = F.count(F.when(F.col("w") >= F.col("t"), 1))
    return weighed.groupBy("t").agg(heavy.alias("heavy"), (heavy + F.coalesce(light, F.lit(0.0)) / F.max("t")).alias("expected"))


def scanned(df: DataFrame, name: str):
    """Attach an observation of the rows that pass here; returns (DataFrame, Observation)."""
    from pyspark.sql import Observation

    seen = Observation(name)
    return df.observe(seen, F.count(F.lit(1)).alias("rows")), seen


def running_error(path: DataFrame, by: Sequence[str] = ()) -> DataFrame:
    """The largest error from each k on, along a path."""
    w = Window.partitionBy(*by).orderBy(F.desc("k")).rowsBetween(Window.unboundedPreceding, 0)
    return path.withColumn("worst_from_here", F.max(F.abs("e")).over(w))
