"""What priority sampling is compared with: uniform, stratified, proportional and minimum-rank schemes."""

from __future__ import annotations

from collections.abc import Sequence

from pyspark.sql import Column, DataFrame, Window
from pyspark.sql import functions as F

from ..functions.numbers import alpha, alpha_of, level_of
from .estimate import estimate_sum
from .items import ItemSpec
from .sample import priority_sample


def _numbered(df: DataFrame, spec: ItemSpec, seed, mode: str) -> DataFrame:
    return df.withColumn("w", F.expr(spec.weight)).withColumn("a", alpha(spec.hashed, seed, mode))


def uniform_prefix(df: DataFrame, spec: ItemSpec, p: float, where: str | Column | None = None, seed="u1", mode: str = "md5") -> DataFrame:
    """Items whose number is below p, scaled by 1/p: a prefix of a random permutation, in one scan."""
    chosen = df if where is None else df.where(where)
    hit = _numbered(chosen, spec, seed, mode).where(F.col("a") < p)
    return hit.agg((F.coalesce(F.sum("w"), F.lit(0)).cast("double") / F.lit(p)).alias("estimate"), F.count(F.lit(1)).alias("hits"))


def uniform_wor(df: DataFrame, spec: ItemSpec, k: int, seed="u1", mode: str = "md5") -> DataFrame:
    """The first k items of a random permutation, scaled by n/k."""
    n = df.agg(F.count(F.lit(1)).alias("n"))
    first = _numbered(df, spec, seed, mode).orderBy("a", *spec.keys).limit(k).agg(F.sum("w").alias("s"), F.count(F.lit(1)).alias("k"))
    both = first.withColumn("one", F.lit(1)).join(n.withColumn("one", F.lit(1)), "one")  # a row each
    return both.select((F.col("s").cast("double") * F.col("n").cast("double") / F.col("k").cast("double")).alias("estimate"), F.col("k").cast("bigint").alias("k"))


def uniform_stop_at_k(df: DataFrame, spec: ItemSpec, k: int, where: str | Column, seed="u1", mode: str = "md5") -> DataFrame:
    """The first k hits of a permutation scaled by where the last one stood: biased upward, as a warning."""
    n = df.agg(F.count(F.lit(1)).alias("n"))
    numbered = _numbered(df, spec, seed, mode)
    hits = numbered.where(where).orderBy("a", *spec.keys).limit(k).agg(F.sum("w").alias("s"), F.max("a").alias("last"))
    placed = numbered.select("a").withColumn("one", F.lit(1)).join(F.broadcast(hits.withColumn("one", F.lit(1))), "one")  # one row
    before = placed.where("a <= last").agg(F.count(F.lit(1)).alias("position"), F.max("s").alias("s")).withColumn("one", F.lit(1))
    both = before.join(n.withColumn("one", F.lit(1)), "one")
    return both.select((F.col("s").cast("double") * F.col("n").cast("double") / F.col("position").cast("double")).alias("estimate"), F.col("position").cast("bigint").alias("position"))


def running_uniform(df: DataFrame, spec: ItemSpec, seed="u1", mode: str = "md5", ks: Sequence[int] | None = None) -> DataFrame:
    """(k, estimate) after every row of a permutation, as on-line aggregation shows it."""
    w = Window.orderBy("a", *spec.keys)
    total = Window.partitionBy()
    rows = _numbered(df, spec, seed, mode).select(
        F.row_number().over(w).alias("k"), F.sum("w").over(w.rowsBetween(Window.unboundedPreceding, 0)).alias("s"), F.count(F.lit(1)).over(total).alias("n")
    )
    if ks is not None:
        rows = rows.where(F.col("k").isin(list(ks)))
    return rows.select("k", (F.col("s").cast("double") * F.col("n").cast("double") / F.col("k").cast("double")).alias("estimate"))


def level_stratified(df: DataFrame, spec: ItemSpec, k: int, base: int = 2, seed="u1", mode: str = "md5") -> DataFrame:
    """Per power of the base: rows, the first k of them by number, and the scaled sum."""
    numbered = _numbered(df.where(F.expr(spec.weight) > 0), spec, seed, mode)
    two = level_of(F.col("w").cast("double"))
    power = two if base == 2 else F.floor(two / F.log2(F.lit(float(base)))).cast("int")
    numbered = numbered.withColumn("level", power)
    sizes = numbered.groupBy("level").agg(F.count(F.lit(1)).alias("n"))
    ranked = numbered.withColumn("r", F.row_number().over(Window.partitionBy("level").orderBy("a", *spec.keys))).where(F.col("r") <= k)
    part = ranked.groupBy("level").agg(F.sum("w").alias("s"), F.count(F.lit(1)).alias("k"))
    return part.join(sizes, "level").select(
        "level", F.col("n").cast("bigint").alias("n"), F.col("k").cast("bigint").alias("k"),
        (F.col("s").cast("double") * F.col("n").cast("double") / F.col("k").cast("double")).alias("estimate"),
    )


def level_estimate(levels: DataFrame) -> DataFrame:
    """The strata's sum, to thousandths a level, so that their order does not matter."""
    return levels.agg((F.sum(F.floor(F.col("estimate") * 1000).cast("bigint")).cast("double") / 1000).alias("estimate"), F.count(F.lit(1)).alias("levels"))


#: Rows of one part of the weight line.
PART_ROWS = 500_000


def weight_intervals(df: DataFrame, spec: ItemSpec, parts: int | None = None) -> DataFrame:
    """(keys, w, lo, hi): consecutive stretches of the weight line, without one global window.

    Rows are dealt to ``parts`` (64, or more so that one has about :data:`PART_ROWS`) by hash; each part's
    total is summed, ``parts`` totals are laid end to end, and running sums stay inside a part.
    """
    parts = parts or max(64, -(-df.count() // PART_ROWS))
    dealt = df.withColumn("w", F.expr(spec.weight)).withColumn("part", F.floor(alpha(spec.hashed, "deal") * parts).cast("int"))
    totals = dealt.groupBy("part").agg(F.sum("w").alias("t"))
    offset = totals.withColumn("offset", F.coalesce(F.sum("t").over(Window.orderBy("part").rowsBetween(Window.unboundedPreceding, -1)), F.lit(0))).drop("t")
    inside = Window.partitionBy("part").orderBy(*spec.keys).rowsBetween(Window.unboundedPreceding, 0)
    laid = dealt.withColumn("run", F.sum("w").over(inside)).join(F.broadcast(offset), "part")
    return laid.select(*spec.keys, "w", (F.col("offset") + F.col("run") - F.col("w")).alias("lo"), (F.col("offset") + F.col("run")).alias("hi"))


def pps_with_replacement(df: DataFrame, spec: ItemSpec, m: int, seed="r1", bins: int = 1 << 12, parts: int | None = None) -> DataFrame:
    """(draw, keys, w): m draws in proportion to weight; items may come again.

    Points on the weight line meet their item's stretch through shared bins: an equi-join on the bin and
    then the exact range, never all pairs.
    """
    spans = weight_intervals(df, spec, parts).where("w > 0")
    total = spans.agg(F.max("hi").alias("total"))
    points = df.sparkSession.range(m).select(F.col("id").alias("draw"), alpha_of(F.lit(str(seed)), [F.col("id")]).alias("u"))
    one = F.broadcast(total.withColumn("one", F.lit(1)))  # one row
    scaled = points.withColumn("one", F.lit(1)).join(one, "one").withColumn("x", F.col("u") * F.col("total")).withColumn("bin", F.floor(F.col("u") * bins).cast("int")).drop("one", "total")
    held = spans.withColumn("one", F.lit(1)).join(one, "one")
    first, last = F.floor(F.col("lo") / F.col("total") * bins), F.floor(F.col("hi") / F.col("total") * bins)
    held = held.withColumn("bin", F.explode(F.sequence(first.cast("int"), F.least(last, F.lit(bins - 1)).cast("int")))).drop("one", "total")
    return scaled.join(held, "bin").where("x >= lo and x < hi").select("draw", *spec.keys, "w")


def pps_estimate(draws: DataFrame, df: DataFrame, spec: ItemSpec, m: int, where: str | Column | None = None) -> DataFrame:
    """Total weight times the share of a fixed number of draws that hit the subset (our own estimator)."""
    hits = (draws if where is None else draws.where(where)).agg(F.count(F.lit(1)).alias("hits")).withColumn("one", F.lit(1))
    total = df.agg(F.sum(F.expr(spec.weight)).alias("total")).withColumn("one", F.lit(1))
    return hits.join(total, "one").select((F.col("total").cast("double") * F.col("hits") / F.lit(float(m))).alias("estimate"), "hits")


def split_units(df: DataFrame, spec: ItemSpec, k_max: int | None, seed="v1", draw: int = 64, below: float = 1.0) -> DataFrame:
    """(keys, piece, a): items split in unit pieces, at most ``k_max`` of an item, each with a number.

    With ``k_max`` None the cap follows each weight w: w * below and 12 standard deviations more, which
    the pieces below that number do not reach (a chance under 1e-15 for an item).

    Up to ``draw`` pieces are drawn outright.  Of a heavier item only the least numbers are needed, so
    they come in ascending order by the recursion of order statistics: the next of w - j left numbers is
    one minus a power of a fresh number.  No item is ever spread over its whole weight.
    """
    pieces = df.withColumn("w", F.floor(F.expr(spec.weight)).cast("bigint")).where("w > 0")
    mean = F.col("w") * below
    slack = F.greatest(F.lit(draw).cast("bigint"), F.ceil(mean + 12 * F.sqrt(mean) + 50))  # pieces drawn outright are all made
    pieces = pieces.withColumn("take", F.least("w", F.lit(k_max) if k_max is not None else slack).cast("int"))
    key = F.concat_ws("|", *[k.cast("string") for k in spec.hashed])
    each = pieces.where(F.col("w") <= draw).withColumn("piece", F.explode(F.sequence(F.lit(1), F.col("take"))))
    small = each.select(*spec.keys, "piece", alpha_of(F.lit(str(seed)), [key, F.col("piece")]).alias("a"))
    walked = F.aggregate(
        F.sequence(F.lit(1), F.col("take")),
        F.struct(F.lit(0.0).alias("v"), F.array().cast("array<double>").alias("all")),
        lambda acc, j: _next_statistic(acc, j, seed, key),
        lambda acc: acc["all"],
    )
    large = pieces.where(F.col("w") > draw).select(*spec.keys, F.posexplode(walked).alias("at", "a")).select(*spec.keys, (F.col("at") + 1).alias("piece"), "a")
    return small.unionByName(large)


def _next_statistic(acc: Column, j: Column, seed, key: Column) -> Column:
    fresh = alpha_of(F.lit(str(seed)), [key, j])
    v = 1 - (1 - acc["v"]) * F.pow(fresh, 1 / (F.col("w") - j + 1).cast("double"))
    return F.struct(v.alias("v"), F.array_append(acc["all"], v).alias("all"))


def split_estimate(pieces: DataFrame, spec: ItemSpec, df: DataFrame, p: float) -> DataFrame:
    """Pieces whose number is below p, scaled by 1/p (needs a cap that no item reaches below p)."""
    return pieces.where(F.col("a") < p).agg((F.count(F.lit(1)).cast("double") / F.lit(p)).alias("estimate"))


def split_min_weight(df: DataFrame, spec: ItemSpec) -> DataFrame:
    """(keys, pieces, piece_weight): equal pieces of at least the least weight and below twice it."""
    weighed = df.withColumn("w", F.expr(spec.weight).cast("double")).where("w > 0")
    least = F.broadcast(weighed.agg(F.min("w").alias("least")).withColumn("one", F.lit(1)))  # one row
    cut = weighed.withColumn("one", F.lit(1)).join(least, "one")
    n = F.floor(F.col("w") / F.col("least")).cast("bigint")
    return cut.select(*spec.keys, n.alias("pieces"), (F.col("w") / n).alias("piece_weight"))


def weighted_wor(df: DataFrame, spec: ItemSpec, k: int, seed="o1", mode: str = "md5") -> DataFrame:
    """k items drawn one after the other in proportion to weight; no sum estimate is known for it."""
    numbered = _numbered(df.where(F.expr(spec.weight) > 0), spec, seed, mode)
    return numbered.withColumn("key", F.log("a") / F.col("w").cast("double")).orderBy(F.desc("key"), *spec.keys).limit(k)


def slot_reservoir(df: DataFrame, spec: ItemSpec, m: int, seed="z1") -> DataFrame:
    """(slot, item, rank, w): m independent draws in proportion to weight, kept as slots of a stream.

    Each slot holds the item of least exponential rank, so slots of two streams merge by the least rank,
    and an item may sit in many slots: the contrast to a priority sample, which never repeats one.
    """
    weighed = df.withColumn("w", F.expr(spec.weight).cast("double")).where("w > 0")
    item = F.concat_ws("|", *[k.cast("string") for k in spec.hashed])
    again = weighed.select("w", item.alias("item")).withColumn("slot", F.explode(F.sequence(F.lit(1), F.lit(m))))
    rank = -F.log(alpha_of(F.concat_ws(":", F.lit(str(seed)), F.col("slot").cast("string")), [F.col("item")])) / F.col("w")
    return merge_slots(again.select("slot", "item", rank.alias("rank"), "w"))


def merge_slots(slots: DataFrame) -> DataFrame:
    """The slots of a union of streams."""
    return slots.groupBy("slot").agg(F.min(F.struct("rank", "item", "w")).alias("b")).select("slot", "b.item", "b.rank", "b.w")


def min_rank_repeated(df: DataFrame, spec: ItemSpec, k: int, by: Sequence[str] = (), seed="x1") -> DataFrame:
    """Size estimate from k independent exponential orders: (k - 1) over the sum of the least ranks.

    The repetitions meet a map-side minimum at once, so items times k rows are never stored.
    """
    weighed = df.withColumn("w", F.expr(spec.weight).cast("double")).where("w > 0")
    again = weighed.withColumn("j", F.explode(F.sequence(F.lit(1), F.lit(k))))
    rank = -F.log(alpha_of(F.concat_ws(":", F.lit(str(seed)), F.col("j").cast("string")), spec.hashed)) / F.col("w")
    least = again.groupBy(*by, "j").agg(F.min(rank).alias("least"))
    return least.groupBy(*by).agg((F.lit(float(k - 1)) / F.sum("least")).alias("estimate"), F.count(F.lit(1)).alias("k"))


def mean_of_singletons(df: DataFrame, spec: ItemSpec, k: int, seed="s") -> DataFrame:
    """The mean of k samples of size one, whose variance is infinite: each is its second priority or its weight."""
    weighed = df.withColumn("w", F.expr(spec.weight))
    again = weighed.withColumn("j", F.explode(F.sequence(F.lit(1), F.lit(k))))
    q = F.col("w").cast("double") / alpha_of(F.concat_ws(":", F.lit(str(seed)), F.col("j").cast("string")), spec.hashed)
    ranked = again.withColumn("q", q).withColumn("r", F.row_number().over(Window.partitionBy("j").orderBy(F.desc("q"), *spec.keys))).where("r <= 2")
    one = ranked.groupBy("j").agg(F.greatest(F.max(F.when(F.col("r") == 1, F.col("w").cast("double"))), F.coalesce(F.max(F.when(F.col("r") == 2, F.col("q"))), F.lit(0.0))).alias("e"))
    return one.agg((F.sum(F.floor(F.col("e") * 1000).cast("bigint")).cast("double") / 1000 / F.lit(float(k))).alias("estimate"), F.count(F.lit(1)).alias("k"))


def compare_methods(df: DataFrame, spec: ItemSpec, where: str, k: int = 101, per_level: int = 10, repeats: int = 50) -> DataFrame:
    """(scheme, estimate, truth, error_ppm, stored, numbers): every scheme asked for one subset.

    ``stored`` is the length of what a scheme keeps in order to answer any subset, ``numbers`` the random
    numbers it draws; unit splitting has no estimate here, as :func:`split_units` makes only what is asked.
    """
    part = df.where(where)
    sizes = df.agg(F.count(F.lit(1)).alias("n"), F.sum(F.expr(spec.weight)).cast("bigint").alias("total"), F.min(F.expr(f"case when {spec.weight} > 0 then {spec.weight} end")).alias("least"))
    first = _numbered(df, spec, "u1", "md5").orderBy("a", *spec.keys).limit(k).where(where).agg(F.coalesce(F.sum("w"), F.lit(0)).cast("double").alias("s"))
    uniform = first.withColumn("one", F.lit(1)).join(sizes.withColumn("one", F.lit(1)), "one").select((F.col("s") * F.col("n").cast("double") / F.lit(float(k))).alias("x"))
    draws = pps_with_replacement(df, spec, k, parts=64).join(part.select(*spec.keys), list(spec.keys), "left_semi")
    found = {
        "priority": estimate_sum(priority_sample(df, spec, k, where)).select(F.col("estimate").alias("x")), "uniform": uniform,
        "levels": level_estimate(level_stratified(part, spec, per_level)).select(F.col("estimate").alias("x")), "with replacement": pps_estimate(draws, df, spec, k).select(F.col("estimate").alias("x")),
        "unit split": sizes.select(F.lit(None).cast("double").alias("x")), "repeated minimum rank": min_rank_repeated(part, spec, repeats).select(F.col("estimate").alias("x")),
    }
    n, total = F.col("n"), F.col("total")
    listed = F.floor(total.cast("double") / F.col("least") * F.log(n.cast("double"))).cast("bigint")
    costs = {"with replacement": (listed, F.lit(k)), "unit split": (total, total), "repeated minimum rank": (n * repeats, n * repeats)}
    truth = part.agg(F.sum(F.expr(spec.weight)).cast("bigint").alias("truth"))
    out = None
    for scheme, one in found.items():
        stored, numbers = costs.get(scheme, (n, n))
        row = one.withColumn("one", F.lit(1)).join(sizes.withColumn("one", F.lit(1)), "one").join(truth.withColumn("one", F.lit(1)), "one")
        error = F.floor((F.col("x") / F.col("truth").cast("double") - 1) * 1e6).cast("bigint")
        row = row.select(F.lit(scheme).alias("scheme"), F.floor("x").cast("bigint").alias("estimate"), "truth", error.alias("error_ppm"), stored.cast("bigint").alias("stored"), numbers.cast("bigint").alias("numbers"))
        out = row if out is None else out.unionByName(row)
    return out
