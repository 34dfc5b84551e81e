import pytest
from pyspark.sql import functions as F

from subsetsum.functions.python_forms import estimate_aggregate, register_table_function
from subsetsum.operators import baselines, estimate
from subsetsum.operators.items import ItemSpec, with_priority
from subsetsum.operators.sample import global_sample, grouped_priority_sample
from subsetsum.plans.planner import plan_scan
from subsetsum.plans.store import PriorityStore
from subsetsum.sources import readers
from subsetsum.streaming import reservoir

SPEC = ItemSpec(("id",), "weight")


@pytest.fixture(scope="module")
def items(spark):
    return spark.range(500).selectExpr("id", "cast(1 + (id * 7919) % 997 as bigint) as weight", "cast(id % 3 as string) as part").cache()


@pytest.mark.parametrize("kind", readers.FORMATS)
def test_formats_keep_items(spark, items, tmp_path, kind):
    readers.write_items(items, str(tmp_path / kind), kind)
    back = readers.read_items(spark, str(tmp_path / kind), kind, items.schema)
    assert sorted(back.collect()) == sorted(items.collect())
    with pytest.raises(ValueError):
        readers.read_items(spark, "x", "csv")


def test_python_forms_agree_with_the_native_ones(spark, items):
    register_table_function(spark)
    with_priority(items, SPEC).select("part", "id", F.col("w").cast("double").alias("w"), "q").createOrReplaceTempView("surface_items")
    rows = spark.sql("select * from priority_rows(table(surface_items) partition by (part), 7)").collect()
    native = grouped_priority_sample(items, SPEC, ["part"], 7).collect()
    assert {(r.part, r.id, r.tau) for r in rows} == {(r.part, r.id, r.tau) for r in native}
    slow = {r.part: r.e for r in with_priority(items, SPEC).groupBy("part").agg(estimate_aggregate(7)(F.col("w").cast("double"), "q").alias("e")).collect()}
    fast = {r.part: r.estimate for r in estimate.estimate_groups(items, SPEC, ["part"], 7).collect()}
    assert slow == pytest.approx(fast)


def test_grouping_sets_add_up(items):
    s = global_sample(items, SPEC, 50)
    cube = {(r.part): r.estimate for r in estimate.estimate_by_group(s, ["part"], "cube").collect()}
    assert cube[None] == pytest.approx(sum(v for k, v in cube.items() if k is not None))
    with pytest.raises(ValueError):
        estimate.estimate_by_group(s, ["part"], "agg")


def test_planner_foresees_the_scan(spark, items, tmp_path):
    store = PriorityStore(spark, str(tmp_path / "p"), SPEC).write(items, head_rows=16)
    plan = plan_scan(store, 0.25)
    assert (plan.k, plan.rests_on) == (17, "envelope")
    assert store.scan_until(plan.k).layers_read >= plan.layers


def test_slots_of_two_streams_merge(items):
    whole = baselines.slot_reservoir(items, SPEC, 30).collect()
    halves = [baselines.slot_reservoir(items.where(f"id % 2 = {k}"), SPEC, 30) for k in (0, 1)]
    assert sorted(whole) == sorted(baselines.merge_slots(halves[0].unionByName(halves[1])).collect())


def test_events_drop_repeats_and_windows_total(spark, tmp_path):
    df = spark.range(200).selectExpr("id as event_id", "timestamp'2024-01-01' + make_interval(0, 0, 0, 0, cast(id as int)) as ts", "cast(id as double) as value")
    df.union(df.where("event_id % 4 = 0")).repartition(3).write.parquet(str(tmp_path / "in"))
    spec = ItemSpec(("event_id",), "cast(value as bigint)")
    clean = reservoir.read_events(spark, str(tmp_path / "in"), df.schema)
    totals = reservoir.exact_windows(clean, spec, "2 days")
    query = totals.writeStream.outputMode("append").format("memory").queryName("totals").trigger(availableNow=True).start()
    query.awaitTermination()
    want = {r.span.start: r.total for r in reservoir.exact_windows(df, spec, "2 days").collect()}
    got = {r.span.start: r.total for r in spark.table("totals").collect()}
    assert got and all(want[k] == v for k, v in got.items())
    sessions = reservoir.exact_windows(df.where("event_id < 10 or event_id >= 50"), spec, gap="5 hours").collect()
    assert sorted(r.n for r in sessions) == [10, 150]
