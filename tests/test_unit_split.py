from pyspark.sql import functions as F

from subsetsum.operators import baselines as base
from subsetsum.operators.items import ItemSpec
from subsetsum.queries import QUERIES


def test_no_item_meets_the_cap(spark, tmp_path):
    spark.createDataFrame([(1, "x", "en", "s", 400_000), (2, "y", "en", "s", 30)], "doc_id long, text string, lang string, source string, n_chars long").write.parquet(f"{tmp_path}/documents.parquet")
    found = QUERIES["b06_unit_split"](spark, str(tmp_path)).first().estimate
    assert abs(found - 400_030) < 5 * 20_000  # the standard deviation is 20,000; a cap of 101 gives at most 131,000
    t = spark.range(1).select(F.lit(1).alias("id"), F.lit(400_000).alias("w0"))
    pieces = base.split_units(t, ItemSpec(("id",), "w0"), None, below=0.001)
    assert pieces.agg(F.max("a")).first()[0] > 0.001
