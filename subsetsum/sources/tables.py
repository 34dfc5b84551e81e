"""The given tables as items: keys, weights, and the expressions of the hashed key."""

from __future__ import annotations

from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F

from ..functions.numbers import alpha
from ..operators.items import ItemSpec


def table(spark: SparkSession, sf_dir: str, name: str) -> DataFrame:
    """A given table, by any path that Spark reads."""
    return spark.read.parquet(f"{sf_dir}/{name}.parquet")


def cents(column: str) -> str:
    """Exact minor units of a money column."""
    return f"cast(round({column} * 100) as bigint)"


#: A shorter key of lineitem repeats; dates and cents have one text in every engine.
LINEITEM = ItemSpec(
    ("l_orderkey", "l_partkey", "l_suppkey", "l_linenumber", "l_shipdate", "l_extendedprice"), cents("l_extendedprice"),
    ("l_orderkey", "l_partkey", "l_suppkey", "l_linenumber", "cast(l_shipdate as date)", cents("l_extendedprice")),
)
ORDERS = ItemSpec(("o_orderkey",), cents("o_totalprice"))
CUSTOMER = ItemSpec(("c_custkey",), cents("c_acctbal"))
SUPPLIER = ItemSpec(("s_suppkey",), cents("s_acctbal"))
PART = ItemSpec(("p_partkey",), cents("p_retailprice"))
EVENTS = ItemSpec(("event_id",), cents("value"))
DOCUMENTS = ItemSpec(("doc_id",), "n_chars")
PAGES = ItemSpec(("page_id",), "cast(length(html) as bigint)")
BENCHMARK = ItemSpec(("item_id",), "cast(length(text) as bigint)")


def pareto_items(spark: SparkSession, sf_dir: str, beta: float) -> tuple[DataFrame, ItemSpec]:
    """Events with a Pareto weight drawn from a salt of its own (the weight must not share the item's number)."""
    from ..plans.experiments import pareto

    drawn = table(spark, sf_dir, "events").select("event_id", alpha([F.col("event_id")], "pareto").alias("u"))
    # out of an array, so that no filter above draws the weight anew wherever it names it
    return drawn.select("event_id", F.explode(F.array(pareto(beta, F.col("u")))).alias("pw")), ItemSpec(("event_id",), "pw")


def bought_edges(spark: SparkSession, sf_dir: str) -> DataFrame:
    """region -> nation -> customer -> order -> part, as named vertices."""
    named = lambda letter, column: F.concat(F.lit(letter), F.col(column).cast("string"))
    nation, customer = table(spark, sf_dir, "nation"), table(spark, sf_dir, "customer")
    orders, lines = table(spark, sf_dir, "orders"), table(spark, sf_dir, "lineitem")
    parts = (
        nation.select(named("r", "n_regionkey").alias("src"), named("n", "n_nationkey").alias("dst")),
        customer.select(named("n", "c_nationkey").alias("src"), named("c", "c_custkey").alias("dst")),
        orders.select(named("c", "o_custkey").alias("src"), named("o", "o_orderkey").alias("dst")),
        lines.select(named("o", "l_orderkey").alias("src"), named("p", "l_partkey").alias("dst")),
    )
    edges = parts[0]
    for p in parts[1:]:
        edges = edges.unionByName(p)
    return edges
