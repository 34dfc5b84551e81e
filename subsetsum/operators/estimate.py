"""Estimators: totals, counts, averages, secondary sums, signed sums, small sums.

All sums that decide an estimate run over integer weights where the caller gives integers, so a result
does not depend on the order of partitions: heavy items count with their weight, the others each with
the threshold.
"""

from __future__ import annotations

from collections.abc import Sequence

from pyspark.sql import Column, DataFrame, Window
from pyspark.sql import functions as F

from ..functions.bounds import small_sum_limit
from .items import ItemSpec, guarded_weight, wide, with_priority
from .sample import check_oblivious, grouped_priority_sample, priority_sample, top_items


def _totals(extra: Sequence[Column] = ()) -> list[Column]:
    light = F.count(F.when(F.col("w") <= F.col("tau"), 1))
    heavy = F.coalesce(F.sum(F.when(F.col("w") > F.col("tau"), F.col("w"))), F.lit(0)).cast("double")
    tau = F.coalesce(F.max("tau"), F.lit(0.0))
    n = F.count(F.lit(1))
    envelope = F.when(tau == 0, F.lit(0.0)).when(n >= 2, 1 / F.sqrt((n - 1).cast("double")))
    return [
        (light.cast("double") * tau + heavy).alias("estimate"), tau.alias("tau"), n.alias("k_used"), (n + F.when(tau > 0, 1).otherwise(0)).cast("bigint").alias("n_examined"),
        (tau == 0).alias("exact"), envelope.alias("envelope"), *extra,
    ]


def _scope(sample: DataFrame, scope: str) -> DataFrame:
    if "scope" not in sample.columns:
        return sample
    wrong = F.raise_error(F.lit(f"this estimator needs a sample of scope {scope}"))
    return sample.where(F.when(F.col("scope") == scope, F.lit(True)).otherwise(wrong.cast("boolean")))


def estimate_sum(sample: DataFrame) -> DataFrame:
    """Total weight of the sample's subset: estimate, tau, k_used, n_examined, exact, envelope."""
    return _scope(sample, "subset").agg(*_totals())


def estimate_direct(sample: DataFrame) -> DataFrame:
    """The same as one sum of the larger of weight and threshold."""
    return sample.agg(F.coalesce(F.sum(F.greatest(F.col("w").cast("double"), F.col("tau"))), F.lit(0.0)).alias("estimate"))


def estimate_from_tau(tau: float, k: int, weights: DataFrame) -> DataFrame:
    """From the threshold alone: k times the threshold and what heavy items have above it."""
    n, above = F.count(F.when(F.col("w") > tau, 1)), F.coalesce(F.sum(F.when(F.col("w") > tau, F.col("w"))), F.lit(0)).cast("double")
    return weights.agg(((F.lit(k) - n).cast("double") * F.lit(tau) + above).alias("estimate"))


def estimate_groups(df: DataFrame, spec: ItemSpec, by: Sequence[str], k: int, seed="s1", mode: str = "md5") -> DataFrame:
    """An own sample and estimate of every group."""
    return grouped_priority_sample(df, spec, by, k, seed, mode).groupBy(*by).agg(*_totals())


def estimate_subset(sample: DataFrame, where: str | Column) -> DataFrame:
    """A subset's total from one fixed sample of the whole table, with the table's threshold."""
    check_oblivious(sample, where)
    known = _scope(sample, "global")
    light = F.count(F.when(F.expr(where) if isinstance(where, str) else where, F.when(F.col("w") <= F.col("tau"), 1)))
    heavy = F.sum(F.when((F.expr(where) if isinstance(where, str) else where) & (F.col("w") > F.col("tau")), F.col("w")))
    hits = F.count(F.when(F.expr(where) if isinstance(where, str) else where, 1))
    tau = F.coalesce(F.max("tau"), F.lit(0.0))
    return known.agg((light.cast("double") * tau + F.coalesce(heavy, F.lit(0)).cast("double")).alias("estimate"), tau.alias("tau"), hits.alias("hits"))


def _each() -> list[Column]:
    light = F.count(F.when(F.col("w") <= F.col("tau"), 1))
    heavy = F.coalesce(F.sum(F.when(F.col("w") > F.col("tau"), F.col("w"))), F.lit(0)).cast("double")
    return [(light.cast("double") * F.coalesce(F.max("tau"), F.lit(0.0)) + heavy).alias("estimate"), F.count(F.lit(1)).alias("hits")]


def estimate_by_group(sample: DataFrame, by: Sequence[str], sets: str | Sequence[Sequence[str]] = "groupBy") -> DataFrame:
    """All groups from one fixed sample; groups without a hit have no row.

    ``sets``: groupBy, rollup, cube, or a list of grouping sets, each a list of columns of ``by``.
    """
    known = _scope(sample, "global")
    if not isinstance(sets, str):
        return known.groupingSets([[F.col(c) for c in one] for one in sets], *by).agg(*_each()).select(*by, "estimate", "hits")
    if sets not in ("groupBy", "rollup", "cube"):
        raise ValueError(f"no such grouping: {sets}")
    return getattr(known, sets)(*by).agg(*_each())


def estimate_count(df: DataFrame, spec: ItemSpec, k: int, where=None, via: str = "unit", seed="s1", mode: str = "md5") -> DataFrame:
    """Number of items: by unit weights, or as a secondary sum of ones in a weighted sample."""
    if via == "unit":
        return estimate_sum(priority_sample(df, ItemSpec(spec.keys, "1", spec.text), k, where, seed, mode))
    return estimate_secondary(priority_sample(df, spec, k, where, seed, mode), {"estimate": F.lit(1)})


def estimate_secondary(sample: DataFrame, sums: dict[str, Column], scale: int = 1_000_000) -> DataFrame:
    """Totals of other numbers of the sampled items, all in one pass; needs positive weights.

    Each term is cut to millionths, so that the sum does not depend on the order of rows.
    """
    blown = F.greatest(F.col("w").cast("double"), F.col("tau")) / F.col("w")
    return sample.agg(*[(F.coalesce(F.sum(F.floor(x * blown * scale).cast("bigint")), F.lit(0)).cast("double") / scale).alias(n) for n, x in sums.items()])


def estimate_group_averages(df: DataFrame, spec: ItemSpec, by: Sequence[str], k: int, seed="s1", mode: str = "md5") -> DataFrame:
    """Total, number and average weight of every group, from one sample of each; the average is not itself unbiased."""
    s = grouped_priority_sample(df, spec, by, k, seed, mode)
    blown = F.greatest(F.col("w").cast("double"), F.col("tau")) / F.col("w")
    n = F.sum(F.floor(blown * 1_000_000).cast("bigint")).cast("double") / 1_000_000
    total = _totals()[0]
    return s.groupBy(*by).agg(total.alias("total"), n.alias("n"), (total / n).alias("average"))


def estimate_avg(df: DataFrame, spec: ItemSpec, k: int, where=None, seed="s1", mode: str = "md5") -> DataFrame:
    """Average weight: estimated total over estimated number, from one sample.  Not itself unbiased."""
    s = priority_sample(df, spec, k, where, seed, mode)
    blown = F.greatest(F.col("w").cast("double"), F.col("tau")) / F.col("w")
    n = F.sum(F.floor(blown * 1_000_000).cast("bigint")).cast("double") / 1_000_000
    total = _totals()[0]
    return s.agg(total.alias("total"), n.alias("n"), (total / n).alias("average"))


def estimate_signed_sum(df: DataFrame, spec: ItemSpec, k: int, where=None, seed="s1", mode: str = "md5") -> DataFrame:
    """Positive and negated negative weights sampled apart, and the difference; errors may add up."""
    check_oblivious(df, where)
    chosen = (df if where is None else df.where(where)).withColumn("__signed", guarded_weight(spec, signed=True))
    sides = []
    for name, sign in (("positive", 1), ("negative", -1)):
        part = ItemSpec(spec.keys, f"__signed * {sign}", spec.text)
        one = estimate_sum(priority_sample(chosen.where(f"__signed * {sign} > 0"), part, k, None, seed, mode))
        sides.append(one.select(F.lit(name).alias("side"), "estimate", "tau"))
    both = sides[0].unionByName(sides[1])
    pick = lambda side, column: F.coalesce(F.max(F.when(F.col("side") == side, F.col(column))), F.lit(0.0))
    return both.agg(
        pick("positive", "estimate").alias("positive"), pick("negative", "estimate").alias("negative"), (pick("positive", "estimate") - pick("negative", "estimate")).alias("estimate"),
        pick("positive", "tau").alias("tau_positive"), pick("negative", "tau").alias("tau_negative"),
    )


def small_sum_bound(sample: DataFrame, where: str | Column, delta: float = 0.05) -> DataFrame:
    """Hits of a part in a subset's sample; without a hit, what its weight stays below (1 - delta)."""
    check_oblivious(sample, where)
    part = F.expr(where) if isinstance(where, str) else where
    hits = F.count(F.when(part, 1))
    least = F.min("q")
    return sample.agg(hits.alias("hits"), least.alias("kth_priority"), F.when(hits == 0, least * small_sum_limit(1.0, delta)).alias("limit"))


def variance_estimate(sample: DataFrame) -> DataFrame:
    """From the public literature, not the reference: an unbiased estimate of the estimate's variance."""
    light, tau = F.col("w") < F.col("tau"), F.coalesce(F.max("tau"), F.lit(0.0))
    total = F.coalesce(F.sum(F.when(light, F.col("w"))), F.lit(0)).cast("double")
    return sample.agg((tau * (F.count(F.when(light, 1)).cast("double") * tau - total)).alias("variance"))


def compare_split(df: DataFrame, spec: ItemSpec, k: int, seeds: Sequence[str] = ("s1", "s2"), mode: str = "md5") -> DataFrame:
    """One sample of 2k against the mean of two of k: estimates and items looked at."""
    one = estimate_sum(priority_sample(df, spec, 2 * k, None, seeds[0], mode)).select(F.lit("one of 2k").alias("plan"), "estimate", "n_examined")
    two = None
    for s in seeds[:2]:
        part = estimate_sum(priority_sample(df, spec, k, None, s, mode)).select("estimate", "n_examined")
        two = part if two is None else two.unionByName(part)
    mean = two.agg(((F.min("estimate") + F.max("estimate")) / 2).alias("estimate"), F.sum("n_examined").alias("n_examined"))
    return one.unionByName(mean.select(F.lit("mean of two of k").alias("plan"), "estimate", "n_examined"))


def exact(df: DataFrame, spec: ItemSpec, where=None) -> DataFrame:
    """The plain answer: total, number and average."""
    chosen = (df if where is None else df.where(where)).select(F.expr(spec.weight).alias("w"))
    return chosen.agg(F.coalesce(F.sum("w"), F.lit(0)).alias("total"), F.count(F.lit(1)).alias("n"), (F.sum("w").cast("double") / F.count(F.lit(1))).alias("average"))


def sample_path(df: DataFrame, spec: ItemSpec, seed="s1", mode: str = "md5", ks: Sequence[int] | None = None) -> DataFrame:
    """(k, tau, estimate): the estimate for every k, or those of ``ks``, from one set of numbers.

    The estimate for k depends on the k-th following priority and the fixed weights alone, so one ranking
    by priority and one ranking by weight with running totals answer all k.  With ``ks`` only the list up to
    the largest of them is ranked, and of the weights those above its last priority; for every k both
    rankings are over the whole weight set in one task: meant for experiment sets, not for 100 TB tables.
    """
    items = with_priority(df, spec, seed, mode)
    kind = items.schema["w"].dataType
    top = items if ks is None else top_items(items.select("q", *spec.keys), spec, max(ks) + 1)
    ranked = top.select("q", F.row_number().over(Window.orderBy(F.desc("q"), *spec.keys)).alias("rank"))
    taus = ranked.where("rank > 1").select((F.col("rank") - 1).alias("k"), F.col("q").alias("tau"))
    fixed = items.select("w")
    if ks is not None:
        taus = taus.where(F.col("k").isin(list(ks)))
        fixed = fixed.join(F.broadcast(top.agg(F.min("q").alias("least"))), F.col("w").cast("double") > F.col("least"))  # one row
    points = taus.select(F.col("tau").alias("x"), "k", wide(F.lit(0).cast(kind), kind).alias("w"), F.lit(0).alias("one"))
    weights = fixed.select(F.col("w").cast("double").alias("x"), F.lit(None).cast("int").alias("k"), wide(F.col("w"), kind).alias("w"), F.lit(1).alias("one"))
    above = Window.orderBy(F.desc("x"), F.col("k").asc_nulls_last()).rowsBetween(Window.unboundedPreceding, 0)
    walked = points.unionByName(weights).select("x", "k", F.sum("w").over(above).alias("heavy"), F.sum("one").over(above).alias("n_heavy")).where("k is not null")
    estimate = (F.col("k") - F.col("n_heavy")).cast("double") * F.col("x") + F.col("heavy").cast("double")
    return walked.select("k", F.col("x").alias("tau"), estimate.alias("estimate"))
