"""Helpers that the operators of this subpackage share: the shared folder, written tables, dense numbering."""

from __future__ import annotations

import json
from collections.abc import Iterable

from pyspark.sql import Column, DataFrame, SparkSession
from pyspark.sql import functions as F
from pyspark.sql.window import Window

from rowmeet.storage import shared_dir, shared_path, written

__all__ = ["apart", "ascii_lower", "bucket_rows", "group_sizes", "literal_rows", "numbered", "shared_dir", "shared_path", "shuffle_width", "written"]

UPPER = "ABCDEFGHIJKLMNOPQRSTUVWXYZ"
LOWER = UPPER.lower()


def ascii_lower(text: Column) -> Column:
    """Lower-case A-Z only; every other character, accents included, stays. Null counts as empty."""
    return F.translate(F.coalesce(text, F.lit("")), UPPER, LOWER)


def apart(docs: DataFrame) -> tuple[DataFrame, dict[str, str]]:
    """docs under the column names c0, c1, ..., which no working column has, and these by the former names."""
    names = {c: f"c{i}" for i, c in enumerate(docs.columns)}
    return docs.toDF(*names.values()), names


def literal_rows(spark: SparkSession, rows: Iterable[tuple], schema: str) -> DataFrame:
    """A small table of a checked size from one literal, without a Python worker or an RDD. schema: `name type, ...`."""
    names = [part.split()[0] for part in schema.split(",")]
    body = json.dumps([dict(zip(names, row, strict=True)) for row in rows])
    kind = ", ".join(part.strip().replace(" ", ": ", 1) for part in schema.split(","))
    return spark.range(1).select(F.explode(F.from_json(F.lit(body), f"array<struct<{kind}>>")).alias("r")).select("r.*")


def shuffle_width(spark: SparkSession) -> int:
    return int(spark.conf.get("spark.sql.shuffle.partitions"))


def bucket_rows(total: int, least: int = 100, most_buckets: int = 1 << 16) -> int:
    """Rows that a numbering bucket should hold: the offset table stays below most_buckets (plus one a group)."""
    return max(least, -(-total // most_buckets))


#: Groups that numbered() takes: their sizes are broadcast.
MOST_GROUPS = 100_000


def group_sizes(df: DataFrame, group: str) -> dict:
    """Rows by value of a column with at most MOST_GROUPS values; more raise an error."""
    found = df.groupBy(group).agg(F.count(F.lit(1)).alias("_n")).limit(MOST_GROUPS + 1).collect()
    if len(found) > MOST_GROUPS:
        raise ValueError(f"{group} has more than {MOST_GROUPS} values")
    return {r[0]: r[1] for r in found}


def numbered(df: DataFrame, group: str, sizes: dict, order: list[Column], spread: Column, name: str) -> DataFrame:
    """Number the rows of each group densely from 0 without ever gathering a group in one task.

    A group of n rows is cut into ceil(n / bucket_rows) buckets by the leading bits of a hash
    (spread), so a group with a third of all rows becomes many buckets of even size. Rows are
    numbered inside their bucket, buckets get offsets from a running sum over the small table of
    bucket counts. The number follows (bucket, order): any fixed order, the same in every run.
    df should be a written table: it is read twice. sizes: group_sizes(df, group). Both broadcast
    tables are bounded: MOST_GROUPS rows, and 2^16 buckets beside one for each group.
    """
    spark = df.sparkSession
    per = bucket_rows(sum(sizes.values()))
    kind = df.schema[group].dataType.simpleString()
    cut = literal_rows(spark, [(k, max(1, -(-n // per))) for k, n in sizes.items()], f"_key {kind}, _buckets int")
    share = F.pmod(spread, F.lit(1 << 40)) / F.lit(float(1 << 40))
    placed = df.join(F.broadcast(cut), df[group].eqNullSafe(F.col("_key"))).select(*df.columns, F.floor(share * F.col("_buckets")).cast("int").alias("_bucket"))
    counts = placed.groupBy(group, "_bucket").agg(F.count(F.lit(1)).alias("_rows"))
    before = Window.partitionBy(group).orderBy("_bucket").rowsBetween(Window.unboundedPreceding, -1)
    starts = counts.select(F.col(group).alias("_key"), F.col("_bucket").alias("_kb"), F.coalesce(F.sum("_rows").over(before), F.lit(0)).alias("_start"))
    inside = placed.withColumn("_in", F.row_number().over(Window.partitionBy(group, "_bucket").orderBy(*order)) - 1)
    found = inside.join(F.broadcast(starts), inside[group].eqNullSafe(F.col("_key")) & (F.col("_bucket") == F.col("_kb")))
    return found.select(*df.columns, (F.col("_start") + F.col("_in")).cast("long").alias(name))
