"""The methods that intersection is compared with: flat repository, enumeration, pattern growth, brute force."""

from __future__ import annotations

from collections.abc import Callable, Iterator
from functools import lru_cache

import numpy as np
import pyarrow as pa
from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from rowmeet.model import TransactionDB
from rowmeet.operators import prepare
from rowmeet.operators.miners import FOUND, Coded, decode, run_split, with_measures
from rowmeet.operators.notions import closed_filter
from rowmeet.storage import written

#: Rows up to which all choices of rows are tried.
MOST_BRUTE = 16


def brute_force(db: TransactionDB, min_support: int) -> DataFrame:
    """The definition: intersections of all choices of rows. For a few rows, by SQL functions alone."""
    coded = Coded(db, min_support, fold=False)
    rows = coded.rows.select("items", F.explode(F.sequence(F.lit(1), F.col("weight"))).alias("_c")).select("items")
    n = rows.count()
    if n > MOST_BRUTE:
        raise ValueError(f"brute force is for at most {MOST_BRUTE} rows")
    if n == 0:
        return decode(rows.select("items", F.lit(0).cast("long").alias("support")), coded)
    all_rows = rows.agg(F.sort_array(F.collect_list("items")).alias("rows"))
    masks = all_rows.select("rows", F.explode(F.sequence(F.lit(1), F.lit((1 << n) - 1))).alias("mask"))
    chosen = F.filter("rows", lambda r, i: F.getbit(F.col("mask"), i) == 1)
    both = F.aggregate(chosen, chosen[0], lambda a, r: F.array_intersect(a, r))
    sets = masks.select(both.alias("items"), F.size(chosen).alias("n")).where((F.size("items") > 0) & (F.col("n") >= min_support))
    # The largest choice with a given intersection is its cover.
    return decode(sets.groupBy("items").agg(F.max("n").cast("long").alias("support")), coded)


def mine_flat(db: TransactionDB, min_support: float, kernel: bool = False) -> DataFrame:
    """Cumulative intersection without a tree: a table that grows by intersections with all rows until nothing is new.

    Each round intersects the sets of the last one with rows that share an item, and keeps what the
    repository lacks. Sets and rows meet by their numbers at each item that both have; these items are the intersection. kernel: the like-for-like variant in one task, for timing.
    """
    coded = Coded(db, min_support)
    if kernel:
        return decode(run_split(coded, "flat", "none", 1, {}), coded)
    s = coded.min_support
    number = F.monotonically_increasing_id()
    numbered = written(coded.rows.select(number.alias("row"), "items", "weight"), "flat-rows")
    cells = written(numbered.select("row", "weight", F.explode("items").alias("c")), "flat-cells")
    known = coded.rows.select("items")
    frontier = numbered.select(F.col("row").alias("set"), "items")
    while True:
        front = frontier.select("set", F.explode("items").alias("c")).join(cells.select("row", "c"), "c")
        met = front.groupBy("set", "row").agg(F.sort_array(F.collect_list("c")).alias("items")).select("items").distinct()
        frontier = written(met.join(known, "items", "left_anti").select(number.alias("set"), "items"), "flat-frontier")
        if frontier.isEmpty():
            break
        known = written(known.unionByName(frontier.select("items")), "flat-repository")
    sets = written(known.select(number.alias("set"), "items", F.size("items").alias("size")), "flat-sets")
    shared = sets.select("set", "size", F.explode("items").alias("c")).join(cells, "c").groupBy("set", "size", "row", "weight").agg(F.count(F.lit(1)).alias("_n"))
    held = shared.where(F.col("_n") == F.col("size")).groupBy("set").agg(F.sum("weight").alias("support")).where(F.col("support") >= s)
    return decode(sets.join(held, "set").select("items", "support"), coded)


def mine_closure_ext(db: TransactionDB, min_support: float, groups: int | None = None) -> DataFrame:
    """Closed sets by closure extension, each once and without a repository."""
    coded = Coded(db, min_support)
    return decode(run_split(coded, "closure_ext", "prefix_class", coded.groups(groups), {}), coded)


def mine_vertical(db: TransactionDB, min_support: float, perfect_extensions: bool = False, groups: int | None = None, max_size: int | None = None) -> DataFrame:
    """All frequent sets, depth first on covers. max_size bounds their length (a parameter of the question), here and below."""
    coded = Coded(db, min_support, fold=False)
    return decode(run_split(coded, "vertical", "prefix_class", coded.groups(groups), {"perfect_extensions": perfect_extensions, "max_size": max_size}), coded)


def mine_horizontal(db: TransactionDB, min_support: float, groups: int | None = None) -> DataFrame:
    """All frequent sets, depth first on conditional row lists."""
    coded = Coded(db, min_support, fold=False)
    return decode(run_split(coded, "horizontal", "prefix_class", coded.groups(groups), {}), coded)


def _closed_of(found: DataFrame, n: int) -> DataFrame:
    return with_measures(closed_filter(written(found.select("items", "support"), "frequent-sets")), n)


class RowSets(Coded):
    """The other side of a coded database of few rows: a code's rows are a row of it, and rows are its codes, rare ones first.

    Enumeration lists 2^n subsets of what n codes have in common, which is out of reach where rows are long and codes rare;
    the sets of rows that have a code in common are the subsets of short covers. Both sides have the same closed sets.
    """

    def __init__(self, coded: Coded) -> None:
        numbered = written(prepare.ordinal(coded.rows, [F.size("items"), F.col("items")], "ord").select(F.col("ord").cast("int").alias("ord"), "items", "weight"), "numbered-rows")
        covers = numbered.select(F.explode("items").alias("_c"), "ord").groupBy("_c").agg(F.sort_array(F.collect_list("ord")).alias("items"))
        self.rows = written(covers.groupBy("items").agg(F.lit(1).cast("long").alias("weight")), "row-sets")  # each once: what is closed depends on which there are
        self.numbered, self.least, self.min_support = numbered, coded.min_support, 1
        self.n_rows, self.n_codes, self.cells = coded.n_codes, coded.n_rows, coded.cells

    def item_sets(self, found: DataFrame) -> DataFrame:
        """(items, support) of the coded database from all row sets (items, support) that have a code in common."""
        whole = self.numbered.orderBy("ord").toArrow()  # of a checked size
        weights = whole.column("weight").to_pylist()
        heavy = F.aggregate("items", F.lit(0).cast("long"), lambda n, r: n + F.element_at(F.lit(weights), r + 1))
        closed = closed_filter(written(found.where(heavy >= self.least), "frequent-row-sets"))

        def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
            codes = [np.array(r, np.int32) for r in whole.column("items").to_pylist()]

            @lru_cache(10_000)
            def common(rows: tuple[int, ...]) -> np.ndarray:
                if len(rows) == 1:
                    return codes[rows[0]]
                held, last = common(rows[:-1]), codes[rows[-1]]
                return held[last[np.minimum(np.searchsorted(last, held), len(last) - 1)] == held]

            for batch in batches:
                sets = [tuple(rows) for rows in batch.column(0).to_pylist()]
                yield pa.RecordBatch.from_arrays([pa.array([common(rows) for rows in sets], pa.list_(pa.int32())), pa.array([sum(weights[r] for r in rows) for rows in sets], pa.int64())], names=["items", "support"])

        return closed.select("items").mapInArrow(run, FOUND)


def _closed_by(coded: Coded, frequent: Callable[[Coded], DataFrame]) -> DataFrame:
    """Closed sets by a method that finds all frequent ones, on the side of the database whose rows are the shorter; a class stands for all its items."""
    longest = coded.rows.agg(F.max(F.size("items")).alias("n")).first()["n"] or 0
    covers = coded.codes.agg(F.max("freq").alias("n")).first()["n"] or 0
    if not (coded.folded and coded.fits() and covers < longest):
        return decode(closed_filter(written(frequent(coded), "frequent-sets")), coded)
    other = RowSets(coded)
    return decode(other.item_sets(frequent(other)), coded)


def _enumerated(method: str, perfect_extensions: bool = False) -> Callable[[Coded], DataFrame]:
    return lambda coded: run_split(coded, method, "prefix_class", coded.groups(None), {"perfect_extensions": perfect_extensions})


def mine_vertical_closed(db: TransactionDB, min_support: float) -> DataFrame:
    """Vertical enumeration over item classes, then the closed filter."""
    return _closed_by(Coded(db, min_support), _enumerated("vertical"))


def mine_horizontal_closed(db: TransactionDB, min_support: float) -> DataFrame:
    return _closed_by(Coded(db, min_support), _enumerated("horizontal"))


def levelwise(rows: DataFrame, min_support: int) -> DataFrame:
    """(items, support) over coded rows (items, weight), level by level, in joins alone.

    Candidates of a level are pairs of the last one's sets that share all but the last code, without those that have an
    infrequent subset one shorter. The rows that hold a candidate are those that hold both sets of its pair: each level
    keeps the rows of its sets. Of a row, sets that share all but the last code are brought together, and each is joined with
    the candidates that it is the first set of, so a row goes on for each set it holds, not for each candidate it might hold.
    """
    cells = rows.select(F.xxhash64("items").alias("rid"), "weight", F.explode("items").alias("c"))
    held = written(cells.select(F.array("c").alias("items"), "rid", "weight"), "level-rows")

    def frequent(held: DataFrame) -> DataFrame:
        return written(held.groupBy("items").agg(F.sum("weight").alias("support")).where(F.col("support") >= min_support), "level")

    level = found = frequent(held)
    while not level.isEmpty():
        k = F.size("items")
        half = level.select("items", F.slice("items", F.lit(1), k - 1).alias("p"), F.element_at("items", -1).alias("x"))
        pairs = half.alias("a").join(half.alias("b"), (F.col("a.p") == F.col("b.p")) & (F.col("a.x") < F.col("b.x")))
        grown = pairs.select(F.concat("a.items", F.array("b.x")).alias("items"), F.col("a.items").alias("one"), F.col("b.items").alias("two"))
        parts = grown.select("items", "one", "two", F.explode(F.transform("items", lambda x, i: F.concat(F.slice("items", F.lit(1), i), F.slice("items", i + 2, F.size("items"))))).alias("part"))
        alive = parts.join(level.select(F.col("items").alias("part")), "part", "left_semi").groupBy("items", "one", "two").agg(F.count(F.lit(1)).alias("_n")).where(F.col("_n") == F.size("items"))
        # The pair's sets are the candidate without its last code and without the last but one.
        lasts = alive.groupBy("one").agg(F.collect_list(F.element_at("two", -1)).alias("lasts"))
        beside = held.groupBy("rid", "weight", F.slice("items", F.lit(1), k - 1).alias("p")).agg(F.sort_array(F.collect_list(F.element_at("items", -1))).alias("xs"))
        first = beside.select("rid", "weight", "p", "xs", F.posexplode("xs").alias("i", "x")).where(F.col("i") + 1 < F.size("xs"))
        first = first.select(F.concat("p", F.array("x")).alias("one"), "rid", "weight", F.slice("xs", F.col("i") + 2, F.size("xs")).alias("later"))
        both = first.join(lasts, "one").select("one", "rid", "weight", F.explode(F.array_intersect("later", "lasts")).alias("y"))
        held = written(both.select(F.concat("one", F.array("y")).alias("items"), "rid", "weight"), "level-rows")
        level = frequent(held)
        held = held.join(level.select("items"), "items", "left_semi")
        found = found.unionByName(level)
    return found


def mine_levelwise(db: TransactionDB, min_support: float) -> DataFrame:
    """All frequent sets by level-wise candidate joins."""
    coded = Coded(db, min_support, fold=False)
    return decode(levelwise(coded.rows, coded.min_support), coded)


def mine_levelwise_closed(db: TransactionDB, min_support: float) -> DataFrame:
    return _closed_by(Coded(db, min_support), lambda coded: levelwise(coded.rows, coded.min_support))


def _fpgrowth(rows: DataFrame, min_support: int) -> DataFrame:
    from pyspark.ml.fpm import FPGrowth

    whole = rows.select("items", F.explode(F.sequence(F.lit(1), F.col("weight"))).alias("_c")).select("items")
    n = whole.count()
    if n < min_support:
        return rows.select("items", F.lit(0).cast("long").alias("support")).limit(0)
    # Half a row below the support, so that rounding can't lift the threshold.
    model = FPGrowth(itemsCol="items", minSupport=max(0.0, (min_support - 0.5) / n)).fit(whole)
    return model.freqItemsets.select(F.sort_array("items").alias("items"), F.col("freq").alias("support")).where(F.col("support") >= min_support)


def mine_fpgrowth(db: TransactionDB, min_support: float, max_size: int | None = None) -> DataFrame:
    """All frequent sets by MLlib's parallel pattern growth, which knows no bound of the length: longer ones are left out after it."""
    coded = Coded(db, min_support, fold=False)
    found = _fpgrowth(coded.rows, coded.min_support)
    return decode(found if max_size is None else found.where(F.size("items") <= max_size), coded)


def mine_fpgrowth_closed(db: TransactionDB, min_support: float) -> DataFrame:
    """Pattern growth over item classes, restricted to closed sets."""
    return _closed_by(Coded(db, min_support), lambda coded: _fpgrowth(coded.rows, coded.min_support))


def mine_dfs(db: TransactionDB, min_support: float, perfect_extensions: bool = False) -> DataFrame:
    """The general depth-first scheme over (conditional database, prefix); with perfect extensions as a third part if wished."""
    return mine_vertical(db, min_support, perfect_extensions=True) if perfect_extensions else mine_horizontal(db, min_support)


def mine_dfs_closed(db: TransactionDB, min_support: float) -> DataFrame:
    """The depth-first scheme with perfect extensions as a third part, then the closed filter (perfect extensions alone don't give closed sets)."""
    return _closed_by(Coded(db, min_support), _enumerated("vertical", perfect_extensions=True))
