"""What users do with mined sets: selections, profiles, rules, differences, the neutral text form."""

from __future__ import annotations

from pyspark.sql import DataFrame
from pyspark.sql import functions as F
from pyspark.sql.window import Window

from rowmeet.operators.notions import numbered, one_item_less


def as_text(sets: DataFrame, *more: str) -> DataFrame:
    """(itemset, size, support): items joined by |, for comparison across engines."""
    return sets.select(F.concat_ws("|", "items").alias("itemset"), F.size("items").cast("long").alias("size"), F.col("support").cast("long").alias("support"), *more)


def top_k(sets: DataFrame, k: int, min_size: int = 1) -> DataFrame:
    """The k sets of largest support with at least min_size items; ties by size, then by name."""
    return sets.where(F.size("items") >= min_size).orderBy(F.col("support").desc(), F.size("items").desc(), F.concat_ws("|", "items")).limit(k)


def select_sets(sets: DataFrame, min_size: int | None = None, max_size: int | None = None, must: list[str] | None = None, must_not: list[str] | None = None) -> DataFrame:
    for item in must or []:
        sets = sets.where(F.array_contains("items", item))
    if must_not:
        sets = sets.where(~F.arrays_overlap("items", F.array(*[F.lit(i) for i in must_not])))
    if min_size is not None:
        sets = sets.where(F.size("items") >= min_size)
    return sets if max_size is None else sets.where(F.size("items") <= max_size)


def profile(sets: DataFrame) -> DataFrame:
    """(size, support, sets): counts by size, by support, and over all, as a cube; null stands for all."""
    return sets.select(F.size("items").cast("long").alias("size"), F.col("support").cast("long").alias("support")).cube("size", "support").agg(F.count(F.lit(1)).alias("sets"))


def diff_results(new: DataFrame, old: DataFrame) -> DataFrame:
    """(itemset, change, old_support, new_support) for sets that came, went or changed their support."""
    a = as_text(old).select("itemset", F.col("support").alias("old_support"))
    b = as_text(new).select("itemset", F.col("support").alias("new_support"))
    both = a.join(b, "itemset", "full_outer")
    change = F.when(F.col("old_support").isNull(), "new").when(F.col("new_support").isNull(), "gone").when(F.col("old_support") != F.col("new_support"), "changed")
    return both.select("itemset", change.alias("change"), "old_support", "new_support").where("change IS NOT NULL")


def in_both(one: DataFrame, two: DataFrame) -> DataFrame:
    """(items, support) that two results have alike."""
    return one.select("items", "support").intersect(two.select("items", "support"))


def only_in(one: DataFrame, two: DataFrame) -> DataFrame:
    """(items, support) of one result that the other lacks, with repeats."""
    return one.select("items", "support").exceptAll(two.select("items", "support"))


def support_steps(sets: DataFrame) -> DataFrame:
    """(support, sets, lower, higher): sets at each support, with those at the next lower and the next higher support that occur."""
    counts = sets.groupBy("support").agg(F.count(F.lit(1)).alias("sets"))
    by = Window.partitionBy(F.lit(0)).orderBy("support")  # as many rows as there are supports
    return counts.select("support", "sets", F.lag("sets").over(by).alias("lower"), F.lead("sets").over(by).alias("higher"))


def rules(closed: DataFrame, min_confidence: float, n: int) -> DataFrame:
    """Association rules with one consequent from closed sets: antecedent, consequent, support, confidence, lift.

    closed: all closed frequent sets. Every one of at least two items gives a rule for each of its items. The antecedent's closed superset of largest
    support lies within the set, as the set is closed: it is the antecedent, where that is closed itself, else the set. So antecedents, which are long, are
    made last and meet nothing.
    """
    sets = numbered(closed.select("items", "support"))
    of = sets.select(F.col("set").alias("other"), F.col("items").alias("_whole"))
    part = sets.select("set", F.col("items").alias("_part"), F.col("support").alias("_a"))
    less = one_item_less(sets).join(part, "set").join(of, "other").select(F.col("other").alias("set"), F.array_except("_whole", "_part")[0].alias("_left"), "_a")
    cells = sets.select("set", "support", F.explode("items").alias("item"))
    alone = cells.groupBy("item").agg(F.max("support").alias("_c"))
    rated = cells.join(alone, "item").join(less.withColumnRenamed("_left", "item"), ["set", "item"], "left").groupBy("set").agg(
        F.collect_list(F.struct(F.col("item").alias("consequent"), F.col("support") / F.coalesce("_a", "support"), "_c")).alias("_rated"))
    rated = rated.select("set", F.col("_rated").cast("array<struct<consequent: string, confidence: double, _c: bigint>>").alias("_rated"))
    enough = F.filter("_rated", lambda r: r["confidence"] >= min_confidence)
    found = sets.where(F.size("items") > 1).join(rated, "set").select("items", "support", F.inline(enough))
    return found.select(F.array_remove("items", F.col("consequent")).alias("antecedent"), "consequent", "support", "confidence", (F.col("confidence") * n / F.col("_c")).alias("lift"))
