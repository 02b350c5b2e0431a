"""The declarative query for a known schema: when each keyword can only stand on one level, containment is a chain of key joins."""

from __future__ import annotations

from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F

from keytree.functions.tokens import keywords


def customers_with_parts(spark: SparkSession, sf_dir: str, segment: str, word: str) -> DataFrame:
    """Customers (region, nation, customer keys) of a segment who ordered a part with a keyword in its name.

    Segments stand on customers only and the word on parts only, so these are the
    smallest roots at customer level of the query {segment, word} on the trade tree.
    """
    read = lambda name, *columns: spark.read.parquet(f"{sf_dir}/{name}.parquet").select(*columns)
    parts = read("part", "p_partkey", "p_name", "p_brand", "p_type").where(F.array_contains(keywords(F.concat_ws(" ", "p_name", "p_brand", "p_type")), word)).select(F.col("p_partkey").alias("l_partkey"))
    items = read("lineitem", "l_orderkey", "l_partkey").join(parts, "l_partkey", "left_semi").select(F.col("l_orderkey").alias("o_orderkey"))
    orders = read("orders", "o_orderkey", "o_custkey").join(items, "o_orderkey", "left_semi").select(F.col("o_custkey").alias("c_custkey"))
    customers = read("customer", "c_custkey", "c_nationkey", "c_mktsegment").where(F.lower("c_mktsegment") == segment).join(orders, "c_custkey", "left_semi")
    nations = read("nation", F.col("n_nationkey").alias("c_nationkey"), "n_regionkey")
    return customers.join(F.broadcast(nations), "c_nationkey").select("n_regionkey", "c_nationkey", "c_custkey")
