"""Covers, supports, closures, perfect extensions, closed and maximal sets, and what can be rebuilt from them.

Sets are DataFrames with a column items ARRAY<STRING>, sorted and distinct. All functions are
joins and aggregations on the long incidence table; nothing is collected. Where sets meet many rows or
each other, it is by their numbers, under which they are written.
"""

from __future__ import annotations

from pyspark.sql import Column, DataFrame
from pyspark.sql import functions as F
from pyspark.sql.window import Window

from rowmeet.model import TransactionDB
from rowmeet.storage import written

#: Sets longer than this aren't expanded into their subsets: 2^n of them.
MOST_EXPANDED = 20


def key_of(column: str) -> Column:
    """A set as one string, as JSON: different sets differ in it, whatever their items hold."""
    return F.to_json(column)


def key_of_none() -> Column:
    """The key of the empty set."""
    return F.lit("[]")


def keyed(sets: DataFrame) -> DataFrame:
    """(key, items): one row a set."""
    return sets.select(key_of("items").alias("key"), "items").dropDuplicates(["key"])


def cover(sets: DataFrame, db: TransactionDB) -> DataFrame:
    """(items, tids, support): the rows that hold every set; sets without a row are left out. The empty set is held by all rows."""
    asked = numbered(sets.select("items").distinct())  # sets are long: rows meet their numbers
    cells = asked.select("set", F.size("items").alias("_k"), F.explode("items").alias("item"))
    held = cells.join(db.incidence, "item").groupBy("set", "_k", "tid").agg(F.count(F.lit(1)).alias("_n")).where(F.col("_n") == F.col("_k")).select("set", "tid")
    none = asked.where(F.size("items") == 0).select("set", F.lit(0).alias("_k"))  # one row at most
    empty = db.cells.select("tid").distinct().withColumn("_k", F.lit(0)).join(F.broadcast(none), "_k").select("set", "tid")
    rows = held.unionByName(empty).groupBy("set").agg(F.sort_array(F.collect_list("tid")).alias("tids"), F.count(F.lit(1)).alias("support"))
    return asked.join(rows, "set").select("items", "tids", "support")


def support(sets: DataFrame, db: TransactionDB) -> DataFrame:
    """(items, support), 0 where no row holds the set."""
    counts = cover(sets, db).select(key_of("items").alias("key"), "support")
    return keyed(sets).join(counts, "key", "left").select("items", F.coalesce("support", F.lit(0)).cast("long").alias("support"))


def frequent(sets: DataFrame, db: TransactionDB, min_support: float) -> DataFrame:
    return support(sets, db).where(F.col("support") >= db.threshold(min_support))


def _shared(sets: DataFrame, db: TransactionDB) -> DataFrame:
    """(key, items, support, item): items in every row of each set's cover, the set's own among them."""
    rows = cover(sets, db).select(key_of("items").alias("key"), "items", "support", F.explode("tids").alias("tid"))
    met = rows.join(db.incidence, "tid").groupBy("key", "items", "support", "item").agg(F.count(F.lit(1)).alias("_n"))
    return met.where(F.col("_n") == F.col("support")).select("key", "items", "support", "item")


def perfect_extensions(sets: DataFrame, db: TransactionDB) -> DataFrame:
    """(items, support, item): items outside a set whose addition keeps its support; sets without a row are left out."""
    return _shared(sets, db).where(~F.array_contains("items", F.col("item"))).select("items", "support", "item")


def close_items(sets: DataFrame, db: TransactionDB) -> DataFrame:
    """(items, closure, support): the intersection of all rows that hold the set."""
    found = _shared(sets, db).groupBy("key", "items", "support").agg(F.sort_array(F.collect_list("item")).alias("closure"))
    return found.select("items", "closure", "support")


def is_closed_by_support(sets: DataFrame, db: TransactionDB) -> DataFrame:
    """(items, closed): no single added item keeps the support."""
    open_ = perfect_extensions(sets, db).select(key_of("items").alias("key")).distinct().withColumn("_open", F.lit(True))
    held = support(sets, db).withColumn("key", key_of("items"))
    return held.join(open_, "key", "left").select("items", (F.col("_open").isNull() & (F.col("support") > 0)).alias("closed"))


def is_closed_by_cover(sets: DataFrame, db: TransactionDB) -> DataFrame:
    """(items, closed): the set equals the intersection of its cover."""
    found = close_items(sets, db).select(key_of("items").alias("key"), "closure")
    return keyed(sets).join(found, "key", "left").select("items", F.coalesce(F.col("closure") == F.col("items"), F.lit(False)).alias("closed"))


def galois_f(sets: DataFrame, db: TransactionDB) -> DataFrame:
    """Item sets to their row sets."""
    return cover(sets, db).select("items", "tids")


def galois_g(row_sets: DataFrame, db: TransactionDB) -> DataFrame:
    """(tids, items): row sets to the items that all their rows have; the empty row set to the item base."""
    wanted = row_sets.select(key_of("tids").alias("key"), "tids").dropDuplicates(["key"])
    rows = wanted.where(F.size("tids") > 0).select("key", "tids", F.explode("tids").alias("tid"))
    met = rows.join(db.incidence, "tid").groupBy("key", "item").agg(F.count(F.lit(1)).alias("_n"))
    shared = wanted.join(met, "key").where(F.col("_n") == F.size("tids")).groupBy("key").agg(F.sort_array(F.collect_list("item")).alias("items"))
    found = wanted.join(shared, "key", "left").select("tids", F.coalesce("items", F.array().cast("array<string>")).alias("items"))
    asked = F.broadcast(wanted.where(F.size("tids") == 0))  # one row at most: the item base is gathered only where it is asked for
    base = db.incidence.select("item").distinct().withColumn("key", key_of_none()).join(asked, "key")
    none = base.groupBy("tids").agg(F.sort_array(F.collect_list("item")).alias("items"))
    return found.where(F.size("tids") > 0).unionByName(none)


def close_rows(row_sets: DataFrame, db: TransactionDB) -> DataFrame:
    """(tids, closure): all rows that have what the given rows have in common; row sets without a common item close to all rows."""
    items = galois_g(row_sets, db)
    covers = cover(items.select("items").distinct(), db).select(key_of("items").alias("key"), F.col("tids").alias("closure"))
    return items.withColumn("key", key_of("items")).join(covers, "key").select("tids", "closure")


def closed_row_sets(closed: DataFrame, db: TransactionDB) -> DataFrame:
    """(tids, support, n_items): one closed row set for each closed item set."""
    return cover(closed.select("items"), db).select("tids", F.col("support").cast("long").alias("support"), F.size("items").cast("long").alias("n_items"))


def numbered(sets: DataFrame) -> DataFrame:
    """sets with a number (set), written."""
    return written(sets.withColumn("set", F.monotonically_increasing_id()), "numbered-sets")


def _supersets(sets: DataFrame, of: DataFrame, fits: Column) -> DataFrame:
    """Pairs (set, other) of numbered sets where other, from `of`, contains the set.

    Candidates have the set's item that the fewest of `of` have; the items that both have are counted, so no set is repeated beside
    another. fits: what else must hold, of _k and _m, the sizes of set and other.
    """
    cells = of.select(F.col("set").alias("other"), F.size("items").alias("_m"), F.explode("items").alias("item"))
    rare = cells.groupBy("item").agg(F.count(F.lit(1)).alias("_n"))
    own = sets.select("set", F.size("items").alias("_k"), F.explode("items").alias("item"))
    pick = own.join(rare, "item", "left").groupBy("set", "_k").agg(F.min(F.struct(F.coalesce("_n", F.lit(0)), "item")).alias("_p")).select("set", "_k", F.col("_p.item").alias("item"))
    pairs = pick.join(cells, "item").where(fits).select("set", "other", "_k")
    met = pairs.join(own.select("set", "item"), "set").join(cells.select("other", "item"), ["other", "item"])
    return met.groupBy("set", "other", "_k").agg(F.count(F.lit(1)).alias("_n")).where(F.col("_n") == F.col("_k")).select("set", "other")


def maximal(closed: DataFrame) -> DataFrame:
    """Of closed (or all) frequent sets, those without a frequent superset."""
    sets = numbered(closed)
    inside = _supersets(sets, sets, F.col("_m") > F.col("_k")).select("set").distinct()
    return sets.join(inside, "set", "left_anti").select(*closed.columns)


def one_item_less(sets: DataFrame) -> DataFrame:
    """Pairs (set, other) of numbered sets where other is the set and one item more."""
    return _supersets(sets, sets, F.col("_m") == F.col("_k") + 1)


def _subsets(sets: DataFrame, max_size: int | None) -> DataFrame:
    """(items, whole key): all non-empty subsets, by repeated addition of single items inside the engine."""
    guarded = sets.withColumn("items", F.when(F.size("items") > (MOST_EXPANDED if max_size is None else 10_000), F.raise_error(F.lit("SET_TOO_LONG_TO_EXPAND")).cast("array<string>")).otherwise(F.col("items")))
    start = F.array(F.array().cast("array<string>"))

    def add(done, x):  # noqa: ANN001, ANN202
        grown = F.transform(done, lambda d: F.concat(d, F.array(x)))
        if max_size is not None:
            grown = F.filter(grown, lambda d: F.size(d) <= max_size)
        return F.concat(done, grown)

    every = F.aggregate("items", start, add)
    return guarded.select(F.explode(every).alias("items"), *[c for c in sets.columns if c != "items"]).where(F.size("items") > 0)


def expand_maximal(maximal_sets: DataFrame, max_size: int | None = None) -> DataFrame:
    """All frequent sets, without supports: the subsets of the maximal ones. max_size bounds their length (a parameter of the question)."""
    return _subsets(maximal_sets.select("items"), max_size).distinct()


def expand_closed(closed: DataFrame, max_size: int | None = None) -> DataFrame:
    """All frequent sets with supports: subsets of closed ones, each with its largest support."""
    found = _subsets(closed.select("items", "support"), max_size).groupBy("items").agg(F.max("support").alias("support"))
    return found.select("items", F.size("items").alias("size"), "support")


def support_from_closed(sets: DataFrame, closed: DataFrame) -> DataFrame:
    """(items, support): the largest support of a closed superset; null for sets that aren't frequent."""
    wanted, of = numbered(sets.select("items").distinct()), numbered(closed.select("items", "support"))
    pairs = _supersets(wanted, of, F.col("_m") >= F.col("_k"))
    found = pairs.join(of.select(F.col("set").alias("other"), "support"), "other").groupBy("set").agg(F.max("support").alias("support"))
    return wanted.join(found, "set", "left").select("items", "support")


def one_smaller(sets: DataFrame) -> DataFrame:
    """(items, support) of every set with one item left out: the subsets of it that are one shorter."""
    at = F.explode(F.sequence(F.lit(1), F.size("items"))).alias("_i")
    return sets.where(F.size("items") > 1).select("items", "support", at).select(
        F.concat(F.slice("items", F.lit(1), F.col("_i") - 1), F.slice("items", F.col("_i") + 1, F.size("items"))).alias("items"), "support")


def closed_filter(found: DataFrame) -> DataFrame:
    """Of all frequent sets with supports, the closed ones: no set one item larger has the same support."""
    open_ = one_smaller(found).distinct()
    return found.join(open_, ["items", "support"], "left_anti")


def rank_in_size(sets: DataFrame) -> DataFrame:
    """Sets with their rank among those of equal size, by support, then by name."""
    by = Window.partitionBy(F.size("items")).orderBy(F.col("support").desc(), F.concat_ws("|", "items"))
    return sets.withColumn("rank", F.row_number().over(by))
