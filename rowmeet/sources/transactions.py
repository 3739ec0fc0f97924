"""Reading transactions from files and matrices, and writing results."""

from __future__ import annotations

from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F
from pyspark.sql import types as T

from rowmeet.model import TransactionDB, require
from rowmeet.operators.prepare import discretize

LONG = T.StructType([T.StructField("tid", T.LongType()), T.StructField("item", T.StringType())])


def read_transactions(spark: SparkSession, path: str, format: str = "long", storage: str = "parquet", schema: T.StructType = LONG) -> TransactionDB:
    """Transactions from files.

    format: `long` (tid, item), `array` (tid, items), or `lines` (text files, one row a line, items apart by white space;
    tids number the lines in an order that only tells rows apart). storage: parquet, orc, csv or json for the first two.
    """
    if format == "lines":
        lines = spark.read.text(path).select(F.monotonically_increasing_id().alias("tid"), F.filter(F.split("value", r"\s+"), lambda x: x != "").alias("items"))
        return TransactionDB.from_arrays(lines)
    reader = spark.read if storage in ("parquet", "orc") else spark.read.schema(schema)
    table = getattr(reader.option("header", True) if storage == "csv" else reader, storage)(path)
    return TransactionDB.from_arrays(table) if format == "array" else TransactionDB.from_long(table)


def from_matrix(df: DataFrame, row: str, values: str, up: float = 0.2, down: float = -0.2) -> TransactionDB:
    """Rows of real values to transactions: position + for over, position - for under expression."""
    require(df, values, (T.ArrayType,))
    return TransactionDB.from_long(discretize(df, row, values, up, down).select(F.col("id").alias("tid"), F.concat(F.col("position").cast("string"), "sign").alias("item")))


def write_sets(sets: DataFrame, path: str, format: str = "parquet") -> None:
    """Item sets as Parquet or JSON by size, or as text lines `items (support)`."""
    if format == "text":
        sets.select(F.concat(F.concat_ws(" ", "items"), F.lit(" ("), F.col("support").cast("string"), F.lit(")")).alias("value")).write.text(path)
    else:
        getattr(sets.write.partitionBy("size"), format)(path)
