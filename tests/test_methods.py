import math

import numpy as np
import pytest
from pyspark.errors import PySparkException
from pyspark.sql import functions as F

from subsetsum.functions import bounds, numbers
from subsetsum.operators import baselines, estimate, measures, reach
from subsetsum.operators.items import ItemSpec, duplicate_keys, validated, with_priority
from subsetsum.operators.sample import append_items, compress, global_sample, grouped_priority_sample, merge_sketches, priority_sample, query_compressed, sample_of_sketch, sketch
from subsetsum.plans import experiments
from subsetsum.plans.store import PriorityStore

SPEC = ItemSpec(("id",), "weight")


@pytest.fixture(scope="module")
def items(spark):
    rng = np.random.default_rng(7)
    rows = [(int(k), int(w), int(k) % 4) for k, w in enumerate(np.floor(rng.pareto(1.2, 800) * 100 + 1))]
    return spark.createDataFrame(rows, "id long, weight long, part int").repartition(5).cache()


def by_hand(df, k, where="true"):
    rows = sorted(((-r.q, r.id, r.w) for r in with_priority(df.where(where), SPEC).collect()))
    tau = -rows[k][0] if len(rows) > k else 0.0
    return tau, [(i, w) for _, i, w in rows[:k]], sum(max(tau, w) for _, _, w in rows[:k])


@pytest.mark.parametrize(("k", "where"), [(1, "true"), (10, "part = 1"), (101, "true"), (500, "part = 2"), (2500, "true")])
def test_sample_and_estimates_by_hand(items, k, where):
    tau, kept, total = by_hand(items, k, where)
    s = priority_sample(items, SPEC, k, where)
    assert sorted((r.id, r.w) for r in s.collect()) == sorted(kept)
    row = estimate.estimate_sum(s).first()
    assert row.tau == tau and row.estimate == pytest.approx(total)
    assert row.exact == (tau == 0)
    assert estimate.estimate_direct(s).first()[0] == pytest.approx(total)
    weights = items.where(where).select(F.col("weight").alias("w"))
    if tau:
        assert estimate.estimate_from_tau(tau, k, weights).first()[0] == pytest.approx(total)


def test_large_lists_are_cut_by_level_first(items):
    big = items.select(F.explode(F.sequence(F.lit(0), F.lit(9))).alias("c"), "*").withColumn("id", F.col("id") * 10 + F.col("c"))
    tau, kept, _ = by_hand(big, 3000)
    s = priority_sample(big, SPEC, 3000)
    assert s.select("tau").first()[0] == tau and {r.id for r in s.collect()} == {i for i, _ in kept}


def test_ties_zero_weights_and_few_items(spark):
    rows = [(3, 5), (1, 5), (2, 0), (9, 100)]
    df = spark.createDataFrame(rows, "id long, weight long")
    one = estimate.estimate_sum(priority_sample(df, SPEC, 10)).first()
    assert (one.estimate, one.tau, one.exact) == (110.0, 0.0, True)
    assert estimate.estimate_sum(priority_sample(df, SPEC, 3, "id > 100")).first().estimate == 0.0
    same = with_priority(df, SPEC).withColumn("q", F.lit(1.0))
    assert [r.id for r in sample_of_sketch(same.orderBy(F.desc("q"), "id").limit(3), SPEC, 2).collect()] == [1, 2]
    with pytest.raises(ValueError, match="at least 1"):
        priority_sample(df, SPEC, 0)
    with pytest.raises(ValueError, match="must not depend"):
        priority_sample(df, SPEC, 2, "q > 3")


@pytest.mark.parametrize("rows", [[(1, None)], [(1, -2.0)], [(1, float("nan"))], [(1, float("inf"))], [(None, 1.0)]])
def test_guards(spark, rows):
    df = spark.createDataFrame(rows, "id long, weight double")
    with pytest.raises(PySparkException):
        validated(df, SPEC).collect()
    assert validated(spark.createDataFrame([(1, None)], "id long, weight double"), SPEC, nulls="drop").collect() == []
    assert validated(spark.createDataFrame([(1, -2.0)], "id long, weight double"), SPEC, signed=True).count() == 1
    assert duplicate_keys(spark.createDataFrame([(1, 1.0), (1, 2.0)], "id long, weight double"), SPEC).first().times == 2


def test_same_sample_however_the_table_is_cut(items):
    first = estimate.estimate_sum(priority_sample(items, SPEC, 50)).first()
    for n in (1, 7, 40):
        assert estimate.estimate_sum(priority_sample(items.repartition(n), SPEC, 50)).first() == first


def test_groups_merges_appends(items):
    for r in grouped_priority_sample(items, SPEC, ["part"], 20).groupBy("part").agg(F.max("tau").alias("tau")).collect():
        assert r.tau == by_hand(items, 20, f"part = {r.part}")[0]
    whole = estimate.estimate_sum(priority_sample(items, SPEC, 60)).first()
    parts = [sketch(items.where(f"part = {k}"), SPEC, 60) for k in range(4)] + [sketch(items.where("id < 300"), SPEC, 60)]
    assert estimate.estimate_sum(sample_of_sketch(merge_sketches(parts, SPEC, 60), SPEC, 60, "subset")).first() == whole
    grown = append_items(with_priority(items.where("id < 500"), SPEC), items.where("id >= 500"), SPEC)
    assert {(r.id, r.q) for r in grown.collect()} == {(r.id, r.q) for r in with_priority(items, SPEC).collect()}


def test_subset_of_everything_is_the_plain_estimate(items):
    s = global_sample(items, SPEC, 60)
    assert estimate.estimate_subset(s, "true").first().estimate == estimate.estimate_sum(priority_sample(items, SPEC, 60)).first().estimate
    parts = {r.part: r.estimate for r in estimate.estimate_by_group(s, ["part"]).collect()}
    assert sum(parts.values()) == pytest.approx(estimate.estimate_subset(s, "true").first().estimate)
    with pytest.raises(PySparkException):
        estimate.estimate_subset(priority_sample(items, SPEC, 60), "true").collect()


def unbiased(values, truth):
    values = np.array(values)
    return abs(values.mean() - truth) < 4 * values.std() / math.sqrt(len(values))


def test_unbiased_over_many_seeds(items):
    truth = items.agg(F.sum("weight")).first()[0]
    part = items.where("part = 1").agg(F.sum("weight")).first()[0]
    seeds = [f"t{k}" for k in range(40)]
    assert unbiased([estimate.estimate_sum(priority_sample(items, SPEC, 20, seed=s)).first().estimate for s in seeds], truth)
    assert unbiased([estimate.estimate_subset(global_sample(items, SPEC, 60, seed=s), "part = 1").first().estimate for s in seeds], part)
    tandem = [estimate.estimate_direct(query_compressed(compress(items, SPEC, 200, seed=s), SPEC, 40, "part = 1", seed=s + "b")).first()[0] for s in seeds]
    assert unbiased(tandem, part)
    counts = [estimate.estimate_count(items, SPEC, 40, via="secondary", seed=s).first()[0] for s in seeds]
    assert unbiased(counts, 800)


def test_stop_at_k_leans_upward(items):
    truth = items.where("part = 1").agg(F.count("*")).first()[0]
    unit = ItemSpec(("id",), "1")
    found = [baselines.uniform_stop_at_k(items, unit, 5, "part = 1", seed=f"n{k}").first().estimate for k in range(60)]
    assert np.mean(found) > truth


def test_error_stays_within_the_envelope_and_uniform_loses_on_heavy_tails(items):
    ks = (10, 50, 101)
    rms = measures.with_envelope(measures.rms_by_k(experiments.priority_errors(items, SPEC, 150, ks))).collect()
    assert all(r.ratio < 1.25 for r in rms)
    uniform = {r.k: r.rms for r in measures.rms_by_k(experiments.uniform_errors(items, SPEC, 150, ks)).collect()}
    assert all(uniform[r.k] > r.rms for r in rms)


def test_unit_weights_follow_the_closed_form(items):
    rms = measures.rms_by_k(experiments.priority_errors(items, ItemSpec(("id",), "1"), 200, (50,))).first().rms
    assert rms == pytest.approx(bounds.unit_rsd(800, 50), rel=0.2)


def test_path_is_the_estimate_of_every_k(items):
    path = {r.k: r.estimate for r in estimate.sample_path(items, SPEC).collect()}
    assert sorted(path) == list(range(1, 800))
    for k in (1, 2, 17, 400, 799):
        assert path[k] == pytest.approx(estimate.estimate_sum(priority_sample(items, SPEC, k)).first().estimate)


def test_tail_frequencies_are_bounded(items):
    errors = experiments.priority_errors(items, SPEC, 100, (20, 100))
    for r in measures.tail_frequency(errors, [0.2, 0.5, 1.0]).collect():
        assert r.two_sided <= r.bound and r.under <= r.bound_under and r.over <= r.bound_over


def test_store_reads_few_layers_and_gives_the_same_sample(spark, items, tmp_path):
    store = PriorityStore(spark, str(tmp_path / "s"), SPEC).write(items.where("id < 700"), index_by=["part"], head_rows=16)
    store.append(items.where("id >= 700"))
    for where in (None, "part = 2", "weight < 150"):
        scan = store.scan_until(20, where)
        assert estimate.estimate_sum(scan.sample).first() == estimate.estimate_sum(priority_sample(items, SPEC, 20, where)).first()
    assert store.scan_until(5).layers_read < len(store.layers())
    assert store.scan_until(10_000).hits == 800
    near = items.where("part = 3").select("id")
    got = store.scan_until(20, selector=lambda part: part.join(near, "id", "left_semi"))
    assert estimate.estimate_sum(got.sample).first() == estimate.estimate_sum(priority_sample(items, SPEC, 20, "part = 3")).first()


def test_reachable_weight_with_cycles(spark, items):
    edges = spark.createDataFrame([(1000 + k % 3, k) for k in range(90)] + [(2000, 1000), (2000, 1001), (1001, 2000)], "src long, dst long")
    found = {r.vertex: r for r in reach.reachable_weight(edges, items.where("id < 90"), SPEC, "id", 200).collect()}
    weight = {r.id: r.weight for r in items.where("id < 90").collect()}
    group = [sum(w for i, w in weight.items() if i % 3 == k) for k in range(3)]
    assert found[1000].estimate == group[0] and found[1002].estimate == group[2]
    assert found[2000].estimate == found[1001].estimate == group[0] + group[1]
    few = {r.vertex: r for r in reach.reachable_weight(edges, items.where("id < 90"), SPEC, "id", 10).collect()}
    assert few[1000].kept == 10 and few[1000].tau > 0


def test_draws_with_replacement_follow_the_weights(items):
    total = items.agg(F.sum("weight")).first()[0]
    draws = baselines.pps_with_replacement(items, SPEC, 4000)
    assert draws.count() == 4000
    share = draws.join(items, "id").where("part = 1").count() / 4000
    truth = items.where("part = 1").agg(F.sum("weight")).first()[0] / total
    assert abs(share - truth) < 0.04
    assert baselines.weight_intervals(items, SPEC).agg(F.max("hi")).first()[0] == total


def test_unit_split_has_the_right_order_statistics(items):
    pieces = baselines.split_units(items, SPEC, 20)
    want = items.select(F.sum(F.least("weight", F.lit(20)))).first()[0]
    assert pieces.count() == want
    heavy = items.where("weight > 64").withColumnRenamed("weight", "w0").join(pieces, "id").where("piece = 1")
    scaled = heavy.select((F.col("a") * (F.col("w0") + 1)).alias("x")).agg(F.avg("x")).first()[0]
    assert 0.8 < scaled < 1.2
    assert baselines.split_min_weight(items, SPEC).where("piece_weight < 1").count() == 0


def test_other_baselines(items):
    truth = items.agg(F.sum("weight")).first()[0]
    ranked = baselines.min_rank_repeated(items, SPEC, 200).first().estimate
    assert 0.7 < ranked / truth < 1.4
    assert baselines.weighted_wor(items, SPEC, 30).count() == 30
    levels = baselines.level_stratified(items, SPEC, 1000)
    assert baselines.level_estimate(levels).first().estimate == pytest.approx(truth)
    assert baselines.mean_of_singletons(items, SPEC, 20).first().k == 20


def test_bounds():
    assert bounds.choose_k(0.1) == (101, "envelope") and bounds.k_for_rsd(0.01) == 10_001
    assert bounds.choose_k(0.1, 0.05)[1] == "tail"
    assert bounds.tail_two_sided(600, 0.1) == pytest.approx(2 * math.exp(-1))
    assert bounds.tail_over_any(50, 0.5) <= bounds.tail_over(50, 0.5)
    assert bounds.tail_over(10, 2) < 1 and bounds.unit_variance(10, 10) == 0
    assert bounds.miss_bound(0.1, 500) < 0.01


def test_levels_of_powers_of_two(spark):
    values = [2.0**k for k in range(-60, 60)] + [np.nextafter(2.0**k, 0) for k in range(-60, 60)]
    df = spark.createDataFrame([(float(v),) for v in values], "v double").withColumn("l", numbers.level_of(F.col("v")))
    assert all(2.0**r.l <= r.v < 2.0 ** (r.l + 1) for r in df.collect())


def test_sql_functions_are_the_same_numbers(spark, items):
    numbers.register_sql(spark)
    items.createOrReplaceTempView("items_view")
    got = spark.sql("select id, item_priority(cast(weight as double), 's1', cast(id as string)) as q from items_view")
    assert {(r.id, r.q) for r in got.collect()} == {(r.id, r.q) for r in with_priority(items, SPEC).select("id", "q").collect()}


def test_plans_are_native_and_limited(items):
    def plan(df):
        return df._jdf.queryExecution().toString()

    assert "TakeOrderedAndProject" in plan(priority_sample(items, SPEC, 10)) and "Python" not in plan(priority_sample(items, SPEC, 10))
    name = "spark.sql.optimizer.windowGroupLimitThreshold"
    before = items.sparkSession.conf.get(name)
    assert "WindowGroupLimit" in plan(grouped_priority_sample(items, SPEC, ["part"], 900))
    assert "__lowest" in plan(grouped_priority_sample(items, SPEC, ["part"], 1500))
    assert items.sparkSession.conf.get(name) == before


def test_groups_beyond_the_group_limit(spark, monkeypatch):
    rows = [(k, 1 + k % 97, None if k % 3 == 0 else k % 3) for k in range(6000)] + [(7000, 0, 9)]
    df = spark.createDataFrame(rows, "id long, weight long, part int")
    large = estimate.estimate_groups(df, SPEC, ["part"], 1500).collect()
    plain = {p: estimate.estimate_sum(priority_sample(df, SPEC, 1500, F.col("part").eqNullSafe(p))).first() for p in (None, 1, 2, 9)}
    assert {r.part: tuple(r)[1:] for r in large} == {p: tuple(r) for p, r in plain.items()}


def test_bad_weights_and_keys_are_errors_in_every_sample(spark):
    for bad in (-3.0, None, float("nan"), float("inf")):
        df = spark.createDataFrame([(1, 5.0), (2, bad), (3, 2.0)], "id long, weight double")
        with pytest.raises(Exception, match="null weight or key|weight out of range"):
            estimate.estimate_sum(priority_sample(df, SPEC, 2)).collect()
        with pytest.raises(Exception, match="null weight or key|weight out of range"):
            estimate.estimate_groups(df.withColumn("part", F.lit(1)), SPEC, ["part"], 2).collect()
    with pytest.raises(Exception, match="null weight or key"):
        priority_sample(spark.createDataFrame([(None, 5.0)], "id long, weight double"), SPEC, 2).collect()
    with pytest.raises(Exception, match="null weight or key|weight out of range"):
        estimate.estimate_signed_sum(spark.createDataFrame([(1, None), (2, -1.0)], "id long, weight double"), SPEC, 2).collect()
    assert estimate.estimate_signed_sum(spark.createDataFrame([(1, 4.0), (2, -1.0)], "id long, weight double"), SPEC, 2).first().estimate == 3.0


def test_selections_may_not_look_at_the_numbers(spark, items, tmp_path):
    sample = priority_sample(items, SPEC, 20)
    for where in ("Q > 0", "`q` > 0", "Tau < 3", F.col("Q") > 0, "RANK < 3"):
        with pytest.raises(ValueError):
            estimate.estimate_subset(sample, where)
    with pytest.raises(ValueError):
        priority_sample(items, SPEC, 5, "Q > 0")
    store = PriorityStore(spark, str(tmp_path / "o"), SPEC).write(items, head_rows=16)
    with pytest.raises(ValueError):
        store.scan_until(5, "LAYER > 2")
    own = items.withColumn("rank", F.col("id") % 5).withColumn("layer", F.lit(1))
    assert estimate.estimate_sum(priority_sample(own, SPEC, 10, "rank = 2 and layer = 1")).count() == 1
    with pytest.raises(Exception):  # the selector is not shown the priorities
        store.scan_until(5, selector=lambda part: part.where("q > 0"))


def test_rows_by_value_and_manifest(spark, items, tmp_path):
    store = PriorityStore(spark, str(tmp_path / "v"), SPEC).write(items, head_rows=16, by_value=["part"])
    assert sum(store.manifest().rows.values()) == items.count()
    again = PriorityStore(spark, str(tmp_path / "v"), SPEC)
    assert again.layers() == store.layers() and again.read().count() == items.count()
    got = estimate.estimate_sum(again.scan_value("part", 3, 15)).first()
    assert got == estimate.estimate_sum(priority_sample(items, SPEC, 15, "part = 3")).first()
