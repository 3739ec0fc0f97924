"""Preparation: frequencies, codes, orders, horizontal and vertical forms, matrices, discretisation."""

from __future__ import annotations

from pyspark.sql import Column, DataFrame
from pyspark.sql import functions as F
from pyspark.sql.window import Window

from rowmeet.model import TransactionDB
from rowmeet.storage import written


def item_base(db: TransactionDB) -> DataFrame:
    return db.incidence.select("item").distinct()


def item_frequency(db: TransactionDB) -> DataFrame:
    """(item, freq) in one pass."""
    return db.incidence.groupBy("item").agg(F.count(F.lit(1)).alias("freq"))


def approximate_shape(db: TransactionDB, error: float = 0.02) -> DataFrame:
    """(rows, items): about how many there are, in one pass with bounded memory, for planning."""
    return db.cells.agg(F.approx_count_distinct("tid", error).alias("rows"), F.approx_count_distinct("item", error).alias("items"))


def frequency_map(db: TransactionDB, min_support: int) -> DataFrame:
    """(counts): item -> frequency of the frequent items, as one map: the counters that elimination starts from. For few items."""
    often = item_frequency(db).where(F.col("freq") >= min_support)
    return often.agg(F.map_from_entries(F.sort_array(F.collect_list(F.struct("item", "freq")))).alias("counts"))


def filter_items(db: TransactionDB, min_support: int) -> TransactionDB:
    """Without infrequent items; rows stay, empty ones as well."""
    often = item_frequency(db).where(F.col("freq") >= min_support).select("item")
    kept = db.incidence.join(often, "item", "left_semi").select("tid", "item")
    return TransactionDB(kept.unionByName(db.cells.select("tid", F.lit(None).cast("string").alias("item"))).distinct())


def ordinal(df: DataFrame, keys: list[Column], name: str) -> DataFrame:
    """df with its place in the order of keys, from 0, without one task seeing all rows.

    Rows are range-partitioned and sorted; a partition's offset is the running sum of the counts of those before it,
    of which there are as many as partitions.
    """
    spark = df.sparkSession
    width = int(spark.conf.get("spark.sql.shuffle.partitions"))
    cut = written(df.repartitionByRange(width, *keys).withColumn("_part", F.spark_partition_id()), "ranges")
    counts = {r["_part"]: r["n"] for r in cut.groupBy("_part").agg(F.count(F.lit(1)).alias("n")).collect()}
    offsets, total = [], 0
    for part in sorted(counts):
        offsets.append((part, total))
        total += counts[part]
    starts = spark.createDataFrame(offsets or [(0, 0)], "_p int, _start long")
    inside = F.row_number().over(Window.partitionBy("_part").orderBy(*keys)) - 1
    found = cut.withColumn("_in", inside).join(F.broadcast(starts), F.col("_part") == F.col("_p"))
    return found.select(*df.columns, (F.col("_start") + F.col("_in")).cast("long").alias(name))


def encode_items(db: TransactionDB, min_support: int = 1, order: str = "asc_freq") -> DataFrame:
    """(item, freq, code) of frequent items. asc_freq: the rarest is 0; desc_freq: the most frequent; ties and `given` by name."""
    often = item_frequency(db).where(F.col("freq") >= min_support)
    keys = {"asc_freq": [F.col("freq"), F.col("item")], "desc_freq": [F.col("freq").desc(), F.col("item")], "given": [F.col("item")]}[order]
    return ordinal(often, keys, "code")


def horizontal(db: TransactionDB, codes: DataFrame) -> DataFrame:
    """(tid, items): sorted codes of every row that has any."""
    coded = db.incidence.join(codes.select("item", "code"), "item").select("tid", F.col("code").cast("int").alias("code"))
    return coded.groupBy("tid").agg(F.sort_array(F.collect_list("code")).alias("items"))


def order_rows(rows: DataFrame, order: str = "asc_size") -> DataFrame:
    """rows (tid, items) with ord, from 0: by size, equal sizes by their codes in descending order, then by tid."""
    size, codes = F.size("items"), F.sort_array("items", asc=False)
    keys = {"asc_size": [size, codes, F.col("tid")], "desc_size": [size.desc(), codes, F.col("tid")], "given": [F.col("tid")]}[order]
    return ordinal(rows, keys, "ord")


def number_rows(db: TransactionDB) -> DataFrame:
    """(tid, ord): rows in the order of their tids, from 0."""
    return ordinal(db.cells.select("tid").distinct(), [F.col("tid")], "ord")


def vertical(db: TransactionDB, rows: DataFrame) -> DataFrame:
    """(item, ords): the rows of every item, ascending. rows: (tid, ord)."""
    return db.incidence.join(rows, "tid").groupBy("item").agg(F.sort_array(F.collect_list("ord")).alias("ords"))


def vertical_bits(db: TransactionDB, rows: DataFrame) -> DataFrame:
    """(item, words): the rows of every item as an array of 64-bit words; words without a row are left out as (index, bits)."""
    word = F.floor(F.col("ord") / 64).cast("int")
    bit = F.call_function("shiftleft", F.lit(1).cast("long"), F.pmod("ord", F.lit(64)).cast("int"))
    words = db.incidence.join(rows, "tid").groupBy("item", word.alias("word")).agg(F.bit_or(bit).alias("bits"))
    return words.groupBy("item").agg(F.sort_array(F.collect_list(F.struct("word", "bits"))).alias("words"))


#: Stretches of rows that an item's cells are counted in.
STRETCHES = 1024


def suffix_matrix(db: TransactionDB, rows: DataFrame) -> DataFrame:
    """(tid, item, rem): for every cell, how many rows from this one on have the item. Cells that aren't there would be 0.

    Linear: rows are cut into stretches, a running count goes backwards through each item's cells of a stretch, and the
    later stretches' cells are added. So an item that all rows have is counted by many tasks.
    """
    cells = written(db.incidence.join(rows, "tid").select("tid", "item", "ord"), "ordered-cells")
    width = F.lit(max(1, -(-(cells.agg(F.max("ord")).first()[0] or 0) // STRETCHES)))
    cut = cells.withColumn("_at", F.floor(F.col("ord") / width).cast("int"))
    backwards = Window.partitionBy("item", "_at").orderBy(F.col("ord").desc()).rowsBetween(Window.unboundedPreceding, Window.currentRow)
    inside = cut.withColumn("_here", F.count(F.lit(1)).over(backwards))
    after = Window.partitionBy("item").orderBy(F.col("_at").desc()).rowsBetween(Window.unboundedPreceding, -1)
    later = cut.groupBy("item", "_at").agg(F.count(F.lit(1)).alias("_n")).select("item", "_at", F.coalesce(F.sum("_n").over(after), F.lit(0)).alias("_later"))
    return inside.join(later, ["item", "_at"]).select("tid", "item", (F.col("_here") + F.col("_later")).alias("rem"))


def discretize(df: DataFrame, key: str, values: str, up: float = 0.2, down: float = -0.2) -> DataFrame:
    """(id, position, sign): + where a value exceeds up, - where it is below down; both strictly, as doubles."""
    cells = df.select(F.col(key).alias("id"), F.posexplode(values).alias("position", "v")).withColumn("v", F.col("v").cast("double"))
    sign = F.when(F.col("v") > up, "+").when(F.col("v") < down, "-")
    return cells.select("id", "position", sign.alias("sign")).where("sign IS NOT NULL")


def transpose(db: TransactionDB) -> TransactionDB:
    """Items become rows and rows items."""
    return TransactionDB(db.incidence.select(F.col("item").alias("tid"), F.col("tid").cast("string").alias("item")))


def take_rows(db: TransactionDB, k: int) -> TransactionDB:
    """The k smallest tids: the feature, not a cap."""
    first = db.cells.select("tid").distinct().orderBy("tid").limit(k)
    return TransactionDB(db.cells.join(F.broadcast(first) if k <= 100_000 else first, "tid", "left_semi"))


def fold_rows(rows: DataFrame) -> DataFrame:
    """(items, weight): equal rows become one that counts for all."""
    weight = F.sum("weight") if "weight" in rows.columns else F.count(F.lit(1))
    return rows.groupBy("items").agg(weight.cast("long").alias("weight"))


def fold_items(db: TransactionDB, rows: DataFrame) -> DataFrame:
    """(item, leader): items with equal covers, named by the smallest of them. rows: (tid, ord)."""
    bits = written(vertical_bits(db, rows), "covers")
    leaders = bits.groupBy("words").agg(F.min("item").alias("leader"))
    return bits.join(leaders, "words").select("item", "leader")


def only_leaders(db: TransactionDB, folded: DataFrame) -> TransactionDB:
    """The database over one item of each class; rows stay."""
    leaders = folded.where("item = leader").select("item")
    kept = db.incidence.join(leaders, "item", "left_semi").select("tid", "item")
    return TransactionDB(kept)


def unfold_items(cells: DataFrame, folded: DataFrame) -> DataFrame:
    """Cells (..., item) of leaders, with all items of their classes."""
    others = folded.select(F.col("leader").alias("_l"), F.col("item").alias("_i"))
    return cells.join(others, F.col("item") == F.col("_l")).select(*[c for c in cells.columns if c != "item"], F.col("_i").alias("item"))
