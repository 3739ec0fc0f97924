"""The experiments' databases, re-expressed on the given tables."""

from __future__ import annotations

from collections.abc import Callable

from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F

from rowmeet.model import TransactionDB
from rowmeet.operators import prepare

UP, DOWN = 0.2, -0.2


def table(spark: SparkSession, sf_dir: str, name: str) -> DataFrame:
    return spark.read.parquet(f"{sf_dir}/{name}.parquet")


def expression_cells(spark: SparkSession, sf_dir: str) -> DataFrame:
    """(id, position, sign) of the embeddings beyond the two thresholds."""
    return prepare.discretize(table(spark, sf_dir, "embeddings").select("vec_id", "embedding"), "vec_id", "embedding", UP, DOWN)


def expression(spark: SparkSession, sf_dir: str) -> TransactionDB:
    """Conditions as rows, over- and underexpressed genes as items: few rows, many items."""
    cells = expression_cells(spark, sf_dir)
    return TransactionDB.from_long(cells.select(F.col("position").cast("long").alias("tid"), F.concat(F.col("id").cast("string"), "sign").alias("item")))


def expression_genes(spark: SparkSession, sf_dir: str) -> TransactionDB:
    """The same the other way: genes as rows, conditions as items."""
    cells = expression_cells(spark, sf_dir)
    return TransactionDB.from_long(cells.select(F.col("id").alias("tid"), F.concat(F.col("position").cast("string"), "sign").alias("item")))


def nation_part_levels(spark: SparkSession, sf_dir: str) -> DataFrame:
    """(nation, part, sign): parts that a nation orders clearly more or less of than nations do on average (log ratio beyond 0.2)."""
    lines = table(spark, sf_dir, "lineitem").select("l_orderkey", "l_partkey", "l_quantity")
    orders = table(spark, sf_dir, "orders").select("o_orderkey", "o_custkey")
    customers = table(spark, sf_dir, "customer").select("c_custkey", "c_nationkey")
    joined = lines.join(orders, F.col("l_orderkey") == F.col("o_orderkey")).join(customers, F.col("o_custkey") == F.col("c_custkey"))
    q = joined.groupBy(F.col("c_nationkey").alias("nation"), F.col("l_partkey").alias("part")).agg(F.sum("l_quantity").alias("q"))
    means = q.groupBy("part").agg(F.count(F.lit(1)).alias("cnt"), F.sum("q").alias("tot"))
    ratio = q.join(means, "part").withColumn("a", F.col("q") * F.col("cnt"))
    sign = F.when(F.col("a") > F.col("tot") * F.exp(F.lit(UP)), "+").when(F.col("a") < F.col("tot") * F.exp(F.lit(DOWN)), "-")
    return ratio.select("nation", "part", sign.alias("sign")).where("sign IS NOT NULL")


def nation_parts(spark: SparkSession, sf_dir: str) -> TransactionDB:
    levels = nation_part_levels(spark, sf_dir)
    return TransactionDB.from_long(levels.select(F.col("nation").cast("long").alias("tid"), F.concat(F.col("part").cast("string"), "sign").alias("item")))


def document_tokens(spark: SparkSession, sf_dir: str) -> TransactionDB:
    """Documents as rows of their distinct tokens: sparse binary features."""
    docs = table(spark, sf_dir, "documents").select("doc_id", "text").where("doc_id IS NOT NULL")
    return TransactionDB.from_long(docs.select(F.col("doc_id").alias("tid"), F.explode(F.split(F.lower("text"), "[^a-z]+")).alias("item")).where("item <> ''"))


def first_documents(spark: SparkSession, sf_dir: str) -> TransactionDB:
    """The first 64 records, as the experiment takes them: a selection of rows by prepare.take_rows, for the benchmark and the query named for it."""
    docs = table(spark, sf_dir, "documents").select("doc_id", "text").where("doc_id IS NOT NULL")
    first = prepare.take_rows(TransactionDB(docs.select(F.col("doc_id").alias("tid"), F.col("text").alias("item"))), 64).cells
    return TransactionDB.from_long(first.select("tid", F.explode(F.split(F.lower("item"), "[^a-z]+")).alias("item")).where("item <> ''"))


def clicks(spark: SparkSession, sf_dir: str) -> TransactionDB:
    """Kinds of events as rows, users' days as items: a transposed click stream."""
    events = table(spark, sf_dir, "events").select("ts", "user_id", "event_type", "props")
    kind = F.concat("event_type", F.lit(":"), F.get_json_object("props", "$.k"))
    return TransactionDB.from_long(events.select(kind.alias("tid"), F.concat(F.col("user_id").cast("string"), F.lit("@"), F.date_format("ts", "yyyy-MM-dd")).alias("item")))


def brand_orders(spark: SparkSession, sf_dir: str) -> TransactionDB:
    """Brands as rows, orders as items."""
    lines = table(spark, sf_dir, "lineitem").select("l_orderkey", "l_partkey")
    parts = table(spark, sf_dir, "part").select("p_partkey", "p_brand")
    return TransactionDB.from_long(lines.join(parts, F.col("l_partkey") == F.col("p_partkey")).select(F.col("p_brand").alias("tid"), F.col("l_orderkey").cast("string").alias("item")))


def order_brands(spark: SparkSession, sf_dir: str) -> TransactionDB:
    """Orders as rows, brands as items: very many rows, few items, the shape of usual benchmarks."""
    lines = table(spark, sf_dir, "lineitem").select("l_orderkey", "l_partkey")
    parts = table(spark, sf_dir, "part").select("p_partkey", "p_brand")
    return TransactionDB.from_long(lines.join(parts, F.col("l_partkey") == F.col("p_partkey")).select(F.col("l_orderkey").alias("tid"), F.col("p_brand").alias("item")))


def customer_traits(spark: SparkSession, sf_dir: str) -> TransactionDB:
    """Customers as rows; their nation, their market segment, and whether they owe anything as items."""
    customers = table(spark, sf_dir, "customer").select("c_custkey", "c_nationkey", "c_mktsegment", "c_acctbal")
    traits = F.array(F.concat(F.lit("nation:"), F.col("c_nationkey").cast("string")), F.col("c_mktsegment"), F.when(F.col("c_acctbal") < 0, "owes"))
    return TransactionDB.from_arrays(customers.select(F.col("c_custkey").alias("tid"), traits.alias("items")))


def literal(spark: SparkSession, rows: dict[int, str]) -> TransactionDB:
    return TransactionDB.from_long(spark.createDataFrame([(k, i) for k, items in rows.items() for i in items], "tid long, item string"))


#: Fixed fixtures: a tree-building example of three rows, and five items over eight rows.
THREE_ROWS = {1: "ace", 2: "bde", 3: "abcd"}
EIGHT_ROWS = {1: "ac", 2: "bde", 3: "abc", 4: "ce", 5: "abcd", 6: "bd", 7: "bde", 8: "acde"}

Workload = Callable[[SparkSession, str], TransactionDB]
ALL: dict[str, Workload] = {
    "expr": expression, "genes": expression_genes, "nation": nation_parts, "docs": document_tokens, "first64": first_documents,
    "clicks": clicks, "brand": brand_orders, "orders": order_brands, "traits": customer_traits,
}
