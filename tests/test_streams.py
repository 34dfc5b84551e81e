from subsetsum.operators import estimate
from subsetsum.operators.items import ItemSpec
from subsetsum.operators.sample import priority_sample
from subsetsum.streaming import reservoir

SPEC = ItemSpec(("id",), "weight")


def test_stream_equals_batch_whatever_the_cuts(spark, tmp_path):
    df = spark.range(600).selectExpr("id", "cast(1 + (id * 7919) % 997 as bigint) as weight", "id % 5 as part")
    source = str(tmp_path / "in")
    df.union(df.where("id % 9 = 0")).repartition(6).write.parquet(source)  # some rows come twice
    held = reservoir.StreamingReservoir(spark, str(tmp_path / "sample"), SPEC, 40)
    reservoir.replay(spark, source, df.schema, str(tmp_path / "run"), held.on_batch)
    batch = priority_sample(df, SPEC, 40)
    assert {(r.id, r.q) for r in held.sample().collect()} == {(r.id, r.q) for r in batch.collect()}
    truth = estimate.estimate_sum(batch).first().estimate
    assert estimate.estimate_subset(held.sample(), "true").first().estimate == truth


def test_repeated_batch_changes_nothing(spark, tmp_path):
    df = spark.range(100).selectExpr("id", "id + 1 as weight")
    held = reservoir.StreamingReservoir(spark, str(tmp_path / "s"), SPEC, 10)
    held.on_batch(df.where("id < 50"), 0)
    held.on_batch(df.where("id >= 50"), 1)
    once = sorted(map(tuple, held.sketch().collect()))
    held.on_batch(df.where("id >= 50"), 1)
    assert sorted(map(tuple, held.sketch().collect())) == once
