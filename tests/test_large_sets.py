import pytest
from pyspark.sql import functions as F

from subsetsum import queries
from subsetsum.functions import bounds
from subsetsum.operators import measures
from subsetsum.operators.items import ItemSpec
from subsetsum.plans import experiments


def test_more_items_than_an_array_holds(spark):
    n = 2_000_500
    errors = experiments.priority_errors(spark.range(n), ItemSpec(("id",), "1"), 30, (10, 101))
    rows = {r.k: r for r in measures.rms_by_k(errors).collect()}
    assert {k: r.paths for k, r in rows.items()} == {10: 30, 101: 30}
    assert all(0.6 * bounds.unit_rsd(n, k) < r.rms < 1.5 * bounds.unit_rsd(n, k) for k, r in rows.items())


def test_thresholds_keep_about_what_is_asked():
    enough = experiments._enough(100)
    for parts in ([(1.0, 10**6, 1e6)], [(2.0**40, 1, 1.1e12), (1.0, 10**5, 1e5)], [(1000.0, 5 * 10**4, 5e7), (1.0, 5 * 10**4, 5e4)]):
        t = experiments._threshold(parts, 100)
        assert enough - 1 <= sum(n * min(1.0, w / n / t) for _, n, w in parts) <= 1.2 * enough
    assert experiments._threshold([(1.0, 50, 50.0)], 50) == 0  # all are needed


@pytest.fixture(scope="module")
def folder(spark, tmp_path_factory):
    out = str(tmp_path_factory.mktemp("large"))
    spark.range(2_000_500).select(F.col("id").alias("event_id")).write.parquet(f"{out}/events.parquet")
    spark.range(2_000_500).select(F.col("id").alias("o_orderkey")).write.parquet(f"{out}/orders.parquet")
    return out


@pytest.mark.parametrize(("name", "rows"), [("a02_mean_error", 6), ("w07_error_slope", 1), ("w17_unit_weights", 2), ("w07_settling", 6)])
def test_queries_over_more_items(spark, folder, monkeypatch, name, rows):
    monkeypatch.setattr(queries, "PATHS", 3)
    assert queries.QUERIES[name](spark, folder).count() == rows
