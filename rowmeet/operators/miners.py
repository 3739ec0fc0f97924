"""Mining closed frequent item sets: one facade over the kernels, and how each is split over tasks.

Common front: infrequent items go, items with equal covers fold into one (few rows), items get codes
by frequency, rows are packed and equal rows fold into one with a weight. Then subproblems are dealt to
groups, a kernel runs in each, and codes become items again. A coded database of up to BROADCAST_CELLS goes to
every task as it is, and no row is shuffled; a larger one is dealt by rows.

prefix_class: a group owns some codes and gets the rows that have any of these, whole; it reports
the sets whose lowest code it owns, so no set is reported twice and supports are complete. It takes its codes one
at a time: the rows that have the code, over the codes that enough of them have. What a task holds
follows the rows of one code, not the sets of all.
first_row: a group owns some rows (or pairs of rows) as first covering rows and needs all rows.
partition_merge: a group owns some rows; repositories of groups are merged pairwise as tables.
"""

from __future__ import annotations

from bisect import bisect_left
from collections import Counter
from collections.abc import Callable, Iterable, Iterator

import numpy as np
import pyarrow as pa
from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from rowmeet.kernels import enumerators, flat, prefix_tree, rowset
from rowmeet.model import TransactionDB, absolute_support
from rowmeet.operators import prepare
from rowmeet.plans.planner import BROADCAST_CELLS, FEW_ROWS, MOST_CELLS, MinePlan, check_split, plan
from rowmeet.storage import written

FOUND = "items array<int>, support long"
#: Cells of the coded database for which there should be a group.
GROUP_CELLS = 5_000_000
#: Sets that leave a group at once.
SETS_KEPT = 20_000
#: Rows of which row sets are enumerated where codes are owned; parts with more are cut by further codes.
PART_ROWS = 32
#: Words of all codes' lines that take as long as one cell of a code's rows in a list, and as long as a call does.
WORDS_A_CELL, WORDS_A_CALL = 30, 3000


class Coded:
    """A database ready for kernels: rows (items array<int>, weight), names (code, item), n."""

    def __init__(self, db: TransactionDB, min_support: float, item_order: str = "asc_freq", fold: bool | None = None) -> None:
        self.n = db.n()
        self.min_support = min_support if isinstance(min_support, int) else None
        if self.min_support is None:
            self.min_support = absolute_support(min_support, lambda: self.n)
        elif self.min_support < 1:
            raise ValueError("an absolute support must be 1 or more")
        kept = TransactionDB(prepare.filter_items(db, self.min_support).incidence).stored()
        self.folded = fold if fold is not None else self.n <= FEW_ROWS
        if self.folded:
            folded = written(prepare.fold_items(kept, prepare.number_rows(kept)), "item-classes")
            leaders = prepare.only_leaders(kept, folded)
            codes = prepare.encode_items(leaders, 1, item_order)
            self.names = codes.select("item", "code").join(folded.select(F.col("leader").alias("_l"), F.col("item").alias("_i")), F.col("item") == F.col("_l")).select("code", F.col("_i").alias("item"))
            kept = leaders
        else:
            codes = prepare.encode_items(kept, 1, item_order)
            self.names = codes.select("code", "item")
        self.codes = codes
        self.rows = written(prepare.fold_rows(prepare.horizontal(kept, codes)), "coded-rows")
        self.n_codes = codes.count()

        sizes = self.rows.agg(F.count(F.lit(1)).alias("n"), F.coalesce(F.sum(F.size("items").cast("long")), F.lit(0)).alias("cells")).first()
        self.n_rows, self.cells = sizes["n"], sizes["cells"]

    def fits(self) -> bool:
        """Whether one task may hold all coded rows."""
        return self.cells <= BROADCAST_CELLS

    def groups(self, asked: int | None) -> int:
        """Groups to deal to: as asked, else a few for every core, and more as the database grows, up to one for each code."""
        width = 2 * int(self.rows.sparkSession.conf.get("spark.sql.shuffle.partitions"))
        return asked or max(width, min(self.n_codes, -(-self.cells // GROUP_CELLS)))


def as_rows(table: pa.Table) -> tuple[list[tuple[tuple[int, ...], int]], list[int]]:
    """Kernel rows over dense local codes, and the global code of each."""
    items = table.column("items").to_pylist()
    known = sorted({c for row in items for c in row})
    local = {c: i for i, c in enumerate(known)}
    return [(tuple(local[c] for c in row), w) for row, w in zip(items, table.column("weight").to_pylist(), strict=True)], known


def as_table(found: list[tuple[tuple[int, ...], int]], known: list[int]) -> pa.Table:
    return as_found([([known[c] for c in s], n) for s, n in found])


def as_found(found: list[tuple[list[int], int]]) -> pa.Table:
    return pa.table({"items": pa.array([s for s, _ in found], pa.list_(pa.int32())), "support": pa.array([n for _, n in found], pa.int64())})


#: Methods that find all frequent sets, not the closed ones.
FREQUENT = ("vertical", "horizontal")
#: A kernel: (rows, number of items, support, own codes or None, own rows or None) -> closed (or all) frequent sets.
Kernel = Callable[..., list]


def by_classes(kernel: Kernel) -> Kernel:
    """The kernel of a method for closed sets over classes of items: those that the same rows of a part have are in the same sets.

    A part has few of all rows, so that many items whose covers differ have the same of these. Only for owned codes.
    """
    def run(rows: list, m: int, s: int, own: frozenset[int] | None, seeds: Iterable | None) -> list:
        if own is None or len(rows) > FEW_ROWS:
            return kernel(rows, m, s, own, seeds)
        covers = [0] * m
        for k, (codes, _) in enumerate(rows):
            bit = 1 << k
            for c in codes:
                covers[c] |= bit
        classes: dict[int, list[int]] = {}
        for c, cover in enumerate(covers):
            classes.setdefault(cover, []).append(c)
        if len(classes) == m:
            return kernel(rows, m, s, own, seeds)
        members = list(classes.values())  # by their lowest codes, one of which is the lowest of every set
        at = {codes[0]: i for i, codes in enumerate(members)}
        owned = frozenset(at[c] for c in own if c in at)
        if not owned:
            return []
        found = kernel([(tuple(at[c] for c in codes if c in at), w) for codes, w in rows], len(members), s, owned, seeds)
        return [(tuple(sorted(c for i in held for c in members[i])), n) for held, n in found]

    return run


def by_prefixes(kernel: Kernel) -> Kernel:
    """The kernel of a method for closed sets over parts of at most PART_ROWS rows. Only for owned codes.

    A part is the rows that have some codes, the lowest ones of the sets that are found there: as many as it takes for the rows to be few.
    The codes between these stay in the rows, and tell whether a set is closed. Of a part that is cut further, just the set of these
    codes alone is left to report, if no other code is in all its rows.
    """
    def run(rows: list, m: int, s: int, own: frozenset[int] | None, seeds: Iterable | None) -> list:
        if own is None or len(rows) <= PART_ROWS:
            return kernel(rows, m, s, own, seeds)
        found: list = []
        stack: list[tuple[tuple[int, ...], list, Iterable[int]]] = [((), rows, own)]  # (lowest codes, rows that have these, without them, codes to come next)
        while stack:
            prefix, held, following = stack.pop()
            of: dict[int, list[int]] = {c: [] for c in following}
            for k, (codes, _) in enumerate(held):
                for c in codes:
                    if c in of:
                        of[c].append(k)
            for c, places in of.items():
                total = sum(held[k][1] for k in places)
                if total < s:
                    continue
                counts: Counter = Counter()
                for k in places:
                    codes, w = held[k]
                    for d in codes:
                        counts[d] += w
                if any(n == total and d < c for d, n in counts.items()):
                    continue  # all sets from here on have a code that would be a lower one
                often = {d for d, n in counts.items() if n >= s}
                higher = [d for d in often if d > c]
                if not higher:
                    found.append(((*prefix, c), total))
                    continue
                part: dict[tuple[int, ...], int] = {}
                for k in places:
                    codes, w = held[k]
                    kept = tuple(d for d in codes if d in often)
                    part[kept] = part.get(kept, 0) + w
                if len(part) <= PART_ROWS:
                    known = sorted(often)
                    local = {d: i for i, d in enumerate(known)}
                    few = [(tuple(local[d] for d in codes), w) for codes, w in part.items()]
                    found += [((*prefix, *(known[i] for i in sets)), n) for sets, n in kernel(few, len(known), s, frozenset([local[c]]), None)]
                    continue
                if all(counts[d] < total for d in higher):
                    found.append(((*prefix, c), total))
                stack.append(((*prefix, c), [(tuple(d for d in codes if d != c), w) for codes, w in part.items()], higher))
        return found

    return run


def kernel_of(method: str, options: dict) -> Kernel:
    """The method's kernel; for closed sets it works on classes, except where sets are measured by their items; row sets are enumerated of few rows."""
    kernel = plain_kernel(method, options)
    if method in FREQUENT or options.get("min_size", 1) > 1:
        return kernel
    return by_prefixes(by_classes(kernel)) if method == "rowset" else by_classes(kernel)


def plain_kernel(method: str, options: dict) -> Kernel:
    if method == "cumulative":
        tree = {k: v for k, v in options.items() if k in ("eliminate", "merge", "order", "ties", "min_size")}
        return lambda rows, m, s, own, seeds: prefix_tree.mine(rows, m, s, lowest=own, **tree)
    if method == "rowset":
        rowed = {k: v for k, v in options.items() if k in ("kernel", "containment", "perfect_extensions", "eliminate", "skip_rows", "top")}
        return lambda rows, m, s, own, seeds: rowset.mine(prefix_tree.ordered(rows), m, s, seeds=seeds, lowest=own, **rowed)
    if method == "turned":
        return lambda rows, m, s, own, seeds: prefix_tree.mine_turned(rows, m, s, min(own))
    if method == "flat":
        return lambda rows, m, s, own, seeds: flat.mine(prefix_tree.ordered(rows), s)
    if method == "closure_ext":
        return lambda rows, m, s, own, seeds: enumerators.mine_closure_extension(rows, s, prefixes=own)
    if method == "vertical":
        return lambda rows, m, s, own, seeds: enumerators.mine_vertical(rows, s, perfect_extensions=options.get("perfect_extensions", False), prefixes=own, max_size=options.get("max_size"))
    if method == "horizontal":
        return lambda rows, m, s, own, seeds: enumerators.mine_horizontal(rows, s, prefixes=own)
    raise ValueError(f"no kernel {method}")


def own_seeds(g: int, groups: int, n: int, depth: int) -> Iterable[rowset.Seed]:
    """A group's first rows, or its pairs of first rows."""
    if depth == 1:
        return range(g, n, groups)
    pairs = ((p, q) for p in range(n) for q in (None, *range(p + 1, n)))
    return (pair for i, pair in enumerate(pairs) if i % groups == g)


def code_parts(table: pa.Table, g: int, groups: int, min_support: int, whole: bool) -> Iterator[tuple[list[tuple[tuple[int, ...], int]], list[int], int]]:
    """For every code of a group the rows that have it, over local codes of what these rows bring to the support; the global code
    of each; and the local one of the code itself. Rows that have become equal are one. Codes of a row ascend.

    whole: with the codes before it, which tell whether a set is closed; else from the code on, which is enough for frequent sets.
    """
    items = pa.chunked_array(table.column("items").chunks, pa.list_(pa.int32())).combine_chunks()
    cells = items.flatten().to_numpy(zero_copy_only=False)
    ends = np.cumsum(np.diff(items.offsets.to_numpy()))
    weight = table.column("weight").to_numpy()
    starts_of = ends - np.diff(items.offsets.to_numpy())
    row = np.repeat(np.arange(len(ends)), ends - starts_of)
    order = np.argsort(cells, kind="stable")
    codes, first = np.unique(cells[order], return_index=True)
    lines = row_lines(np.searchsorted(codes, cells), ends, len(codes))
    last = np.append(first[1:], len(order))
    for at in np.flatnonzero(codes % groups == g).tolist():
        c, places = int(codes[at]), order[first[at]:last[at]]
        of = row[places]
        weights = weight[of]
        if weights.sum() < min_support:
            continue
        starts, stops = starts_of[of] if whole else places, ends[of]
        total = int(weights.sum())
        if lines is not None and len(of) * total.bit_length() * (WORDS_A_CALL + lines.shape[1]) <= WORDS_A_CELL * (stops - starts).sum():
            known = held_often(lines, of, weights, total, min_support)
            known = known if whole else known[known >= at]
            there = lines[np.ix_(of, known >> 6)] >> (known & 63).astype(np.uint64) & np.uint64(1)
            parts = [np.flatnonzero(held).tolist() for held in there]
            known = codes[known].tolist()
        else:
            held = np.concatenate([cells[a:b] for a, b in zip(starts.tolist(), stops.tolist(), strict=True)])
            of = np.repeat(np.arange(len(places)), stops - starts)
            names = None
            if held.max() > 8 * len(held):  # few of very many codes
                names, held = np.unique(held, return_inverse=True)
            counts = np.bincount(held) if (weights == 1).all() else np.bincount(held, weights[of]).round()
            often = counts >= min_support
            kept = often[held]
            local, of = (np.cumsum(often) - 1)[held[kept]].tolist(), of[kept]
            bounds = np.searchsorted(of, np.arange(len(places) + 1)).tolist()
            parts = [local[a:b] for a, b in zip(bounds, bounds[1:], strict=False)]
            known = np.flatnonzero(often)
            known = (known if names is None else names[known]).tolist()
        rows: dict[tuple[int, ...], int] = {}
        for part, w in zip(parts, weights.tolist(), strict=True):
            codes_of = tuple(part)
            rows[codes_of] = rows.get(codes_of, 0) + w
        yield list(rows.items()), known, bisect_left(known, c)


def row_lines(cells: np.ndarray, ends: np.ndarray, n_codes: int) -> np.ndarray | None:
    """Every row's codes as bits; None where that takes more words than there are cells. cells: the rows' codes, one row after the other."""
    words = -(-n_codes // 64)
    if not len(cells) or words * len(ends) > len(cells):
        return None
    lines = np.zeros((len(ends), words), np.uint64)
    for line, held in zip(lines, np.split(cells, ends[:-1]), strict=True):
        flags = np.zeros(64 * words, np.uint8)
        flags[held] = 1
        line[:] = np.packbits(flags, bitorder="little").view("<u8")
    return lines


def held_often(lines: np.ndarray, rows: np.ndarray, weights: np.ndarray, total: int, least: int) -> np.ndarray:
    """The codes that rows of at least this weight have. All codes are counted at once: a digit of their counts is a line of bits."""
    digits = [np.zeros(lines.shape[1], np.uint64) for _ in range(total.bit_length())]
    passed = 0
    for k, w in zip(rows.tolist(), weights.tolist(), strict=True):
        passed += w
        for low in range(w.bit_length()):
            if w >> low & 1:
                carry = lines[k]
                for d in range(low, passed.bit_length()):
                    digits[d], carry = digits[d] ^ carry, digits[d] & carry
    more, same = np.zeros(lines.shape[1], np.uint64), ~np.zeros(lines.shape[1], np.uint64)
    for d in range(max(len(digits), least.bit_length()) - 1, -1, -1):
        digit = digits[d] if d < len(digits) else np.zeros_like(more)
        if least >> d & 1:
            same = same & digit
        else:
            more, same = more | same & digit, same & ~digit
    found = more | same
    full = np.flatnonzero(found)
    word, bit = np.nonzero(np.unpackbits(found[full].astype("<u8").view(np.uint8).reshape(len(full), 8), axis=1, bitorder="little"))
    return full[word] * 64 + bit


def mine_group(table: pa.Table, g: int, groups: int, split: str, kernel: Kernel, min_support: int, depth: int, whole: bool = True) -> Iterator[pa.Table]:
    """One group's sets, from a table of all rows that can matter to it. whole: see code_parts."""
    if split == "prefix_class":
        found: list[tuple[list[int], int]] = []
        for rows, known, own in code_parts(table, g, groups, min_support, whole):
            found += [([known[c] for c in s], n) for s, n in kernel(rows, len(known), min_support, frozenset([own]), None)]
            if len(found) >= SETS_KEPT:
                yield as_found(found)
                found = []
        yield as_found(found)
        return
    rows, known = as_rows(table)
    seeds = None
    if split == "first_row":
        rows = sorted(rows, key=lambda r: (len(r[0]), r[0]))
        seeds = own_seeds(g, groups, len(rows), depth)
    yield as_table(kernel(rows, len(known), min_support, None, seeds), known)


def run_split(coded: Coded, method: str, split: str, groups: int, options: dict) -> DataFrame:
    """(items, support) as codes."""
    s, kernel, depth, closed = coded.min_support, kernel_of(method, options), options.get("split_depth", 1), method not in FREQUENT
    spark = coded.rows.sparkSession
    groups = 1 if split == "none" else groups
    if coded.fits():
        whole = coded.rows.select("items", "weight").toArrow()  # of a checked size; goes along with the tasks

        def run_own(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
            for batch in batches:
                for g in batch.column(0).to_pylist():
                    for part in mine_group(whole, g, groups, split, kernel, s, depth, closed):
                        yield from part.to_batches()

        return spark.range(0, groups, 1, groups).mapInArrow(run_own, FOUND)
    if split != "prefix_class":
        raise ValueError(f"{split} holds the whole database in a task, and this one has {coded.cells} cells; take prefix_class or partition_merge where the method has it")
    dealt = coded.rows.select(F.explode(F.array_distinct(F.transform("items", lambda c: c % groups))).alias("g"), "items", "weight")
    most = dealt.groupBy("g").agg(F.sum(F.size("items").cast("long")).alias("n")).agg(F.max("n")).first()[0] or 0
    if most > MOST_CELLS:
        raise ValueError(f"a group would hold {most} cells; take more groups or partition_merge")
    return dealt.groupBy("g").applyInArrow(lambda key, table: pa.concat_tables(mine_group(table.select(["items", "weight"]), key[0].as_py(), groups, split, kernel, s, depth, closed)), FOUND)


def merge_repositories(repos: DataFrame) -> DataFrame:
    """Repositories (part, items, support) of two parts each become one: intersections of pairs that share an item, with summed
    supports, and all sets that were there; the maximum counts. Sets meet by their numbers at each item that both have, and these
    items are the intersection: no set is repeated for each of its items."""
    half = F.floor(F.col("part") / 2).cast("int")
    sides = written(repos.select(half.alias("part"), (F.col("part") % 2).alias("side"), F.monotonically_increasing_id().alias("id"), "items", "support"), "numbered-sets")
    cells = sides.select("part", "side", "id", "support", F.explode("items").alias("c"))
    left = cells.where("side = 0").select("part", "c", F.col("id").alias("_x"), F.col("support").alias("_s"))
    right = cells.where("side = 1").select("part", "c", F.col("id").alias("_y"), F.col("support").alias("_t"))
    met = left.join(right, ["part", "c"]).groupBy("part", "_x", "_y", (F.col("_s") + F.col("_t")).alias("support")).agg(F.sort_array(F.collect_list("c")).alias("items"))
    met = met.select("part", "items", "support")
    return sides.select("part", "items", "support").unionByName(met).groupBy("part", "items").agg(F.max("support").alias("support"))


def run_partition_merge(coded: Coded, parts: int, eliminate: bool = True) -> DataFrame:
    """One repository a part of the rows, then rounds of pairwise merges; infrequent sets go only at the end.

    For item elimination each part is told how often its items occur in all rows.
    """
    s = coded.min_support
    dealt = coded.rows.select(F.pmod(F.xxhash64("items"), F.lit(parts)).cast("int").alias("part"), "items", "weight")

    def run(key: tuple, table: pa.Table, totals: pa.Table) -> pa.Table:
        rows, known = as_rows(table)
        elsewhere = None
        if eliminate:
            whole = dict(zip(totals.column("code").to_pylist(), totals.column("n").to_pylist(), strict=True))
            elsewhere = [whole[c] for c in known]
            for codes, w in rows:
                for c in codes:
                    elsewhere[c] -= w
        tree = prefix_tree.build(prefix_tree.ordered(rows), len(known), s, eliminate=eliminate, elsewhere=elsewhere)
        found = as_table(list(tree.report(1)), known)
        return found.add_column(0, "part", pa.array([key[0].as_py()] * len(found), pa.int32()))

    cells = dealt.select("part", "weight", F.explode("items").alias("code"))
    whole = cells.groupBy("code").agg(F.sum("weight").alias("n"))
    totals = cells.select("part", "code").distinct().join(whole, "code").select(F.col("part").alias("of"), "code", "n")
    repos = written(dealt.groupBy("part").cogroup(totals.groupBy("of")).applyInArrow(run, "part int, " + FOUND), "repositories")
    while parts > 1:
        repos = written(merge_repositories(repos), "repositories")
        parts = -(-parts // 2)
    return repos.where(F.col("support") >= s).select("items", "support")


def decode(found: DataFrame, coded: Coded) -> DataFrame:
    """Codes to items (classes unfold): items, size, support, rel_support."""
    # Written, as Spark takes what a kernel finds for as small as its input and would broadcast it; sets meet the names by their numbers.
    sets = written(found.select(F.monotonically_increasing_id().alias("set"), "items", "support"), "found-sets")
    cells = sets.select("set", "support", F.explode("items").alias("code"))
    named = cells.join(coded.names.select(F.col("code").cast("int").alias("code"), "item"), "code")
    return with_measures(named.groupBy("set", "support").agg(F.sort_array(F.collect_list("item")).alias("items")).select("items", "support"), coded.n)


def with_measures(sets: DataFrame, n: int) -> DataFrame:
    return sets.select("items", F.size("items").alias("size"), F.col("support").cast("long").alias("support"), (F.col("support") / F.lit(float(max(1, n)))).alias("rel_support"))


def with_empty_set(sets: DataFrame, coded: Coded) -> DataFrame:
    """The empty set counts as closed where no item is in every row, and there are rows enough."""
    if coded.n < coded.min_support or coded.codes.where(F.col("freq") == coded.n).limit(1).count():
        return sets
    return sets.unionByName(sets.sparkSession.createDataFrame([([], 0, coded.n, 1.0)], sets.schema))


def mine_cumulative(db: TransactionDB, min_support: float, *, item_order: str = "asc_freq", row_order: str = "asc_size", ties: str = "codes", eliminate_items: bool = True,
                    merge: str = "in_place", split: str = "prefix_class", groups: int | None = None, include_empty: bool = False, fold: bool | None = None, min_size: int = 1) -> DataFrame:
    """Closed frequent sets by cumulative intersection in a prefix tree. min_size: only sets of at least so many items (then items don't fold)."""
    check_split("cumulative", split)
    coded = Coded(db, min_support, item_order, False if min_size > 1 else fold)
    groups = coded.groups(groups)
    if split == "partition_merge":
        found = run_partition_merge(coded, groups, eliminate_items).where(F.size("items") >= min_size)
    else:
        found = run_split(coded, "cumulative", split, groups, {"eliminate": eliminate_items, "merge": merge, "order": row_order, "ties": ties, "min_size": min_size})
    sets = decode(found, coded)
    return with_empty_set(sets, coded) if include_empty else sets


def mine_transposed(db: TransactionDB, min_support: float) -> DataFrame:
    """Closed frequent sets by cumulative intersection of items as sets of rows.

    The closed sets of the transposed database are the closed row sets, one for each closed item set; those of at least
    min_support rows are mined, and the items that all their rows have are the result. Groups own items: of an item's part of
    the database, the rows that have it, the later items are intersected.
    """
    coded = Coded(db, min_support)
    return decode(run_split(coded, "turned", "prefix_class", coded.groups(None), {}), coded)


def mine_rowset(db: TransactionDB, min_support: float, *, kernel: str = "table", containment: str = "cover", perfect_extensions: bool = True, eliminate_items: bool = True,
                skip_rows: bool = True, top: str = "flat", split: str | None = None, split_depth: int = 1, groups: int | None = None, include_empty: bool = False, fold: bool | None = None) -> DataFrame:
    """Closed frequent sets by depth-first enumeration of row sets.

    split: by first row where rows are few and every task may hold the database, else by owned codes. split_depth: 2 deals pairs of first rows.
    """
    if containment == "repository":
        if split not in (None, "none"):
            raise ValueError("a repository needs one sequence of subproblems: split none")
        split = "none"
    coded = Coded(db, min_support, "asc_freq", fold)
    split = check_split("rowset_table", split or ("first_row" if coded.fits() and coded.n_rows <= FEW_ROWS else "prefix_class"))
    options = {"kernel": kernel, "containment": containment, "perfect_extensions": perfect_extensions, "eliminate": eliminate_items, "skip_rows": skip_rows, "top": top, "split_depth": split_depth}
    sets = decode(run_split(coded, "rowset", split, coded.groups(groups), options), coded)
    return with_empty_set(sets, coded) if include_empty else sets


def mine_rowset_original(db: TransactionDB, min_support: float) -> DataFrame:
    """The row-set scheme as it was before: lists, a repository with a linked top level, every row looked at, no item elimination."""
    return mine_rowset(db, min_support, kernel="list", containment="repository", eliminate_items=False, skip_rows=False, top="linked")


def plan_for(db: TransactionDB, min_support: float, algorithm: str = "auto") -> MinePlan:
    """What mine would do, from the counts of rows and of frequent items."""
    s = db.threshold(min_support)
    return plan(db.n(), prepare.item_frequency(db).where(F.col("freq") >= s).count(), s, algorithm)


def mine(db: TransactionDB, min_support: float, target: str = "closed", algorithm: str = "auto", must_contain: list[str] | None = None, orientation: str = "rows", **options: object) -> DataFrame:
    """One entry for all methods. target: closed, maximal, frequent or closed_rows.

    must_contain: only sets that hold these items, by mining the rows that have them all; measures stay those of the whole database.
    orientation: rows, items (cumulative intersection of the transposed database), or auto: whichever side is the smaller.
    """
    from rowmeet.operators import baselines, notions

    n = None
    if must_contain:
        wanted = db.incidence.where(F.col("item").isin(must_contain)).groupBy("tid").agg(F.count(F.lit(1)).alias("_n")).where(F.col("_n") == len(set(must_contain))).select("tid")
        s, n = db.threshold(min_support), db.n()
        db, min_support = TransactionDB(db.cells.join(wanted, "tid", "left_semi")), s
    if orientation not in ("auto", "rows", "items"):
        raise ValueError(f"no orientation {orientation}")
    if orientation == "auto" or algorithm == "auto":
        planned = plan_for(db, min_support)
        orientation = planned.orientation if orientation == "auto" else orientation
        algorithm = ("cumulative" if orientation == "items" else planned.method) if algorithm == "auto" else algorithm
    methods = {
        "cumulative": mine_cumulative, "rowset_table": mine_rowset, "rowset_list": lambda d, s, **o: mine_rowset(d, s, kernel="list", **o), "rowset_original": mine_rowset_original,
        "flat": baselines.mine_flat, "closure_ext": baselines.mine_closure_ext, "fpgrowth": baselines.mine_fpgrowth_closed,
        "levelwise": baselines.mine_levelwise_closed, "vertical": baselines.mine_vertical_closed, "horizontal": baselines.mine_horizontal_closed,
    }
    closed = mine_transposed(db, min_support) if orientation == "items" else methods[algorithm](db, min_support, **options)
    if n is not None:
        closed = with_measures(closed.select("items", "support"), n)
    if target == "closed":
        return closed
    closed = written(closed, "closed-sets")
    if target == "maximal":
        return notions.maximal(closed)
    if target == "frequent":
        return notions.expand_closed(closed)
    if target == "closed_rows":
        return notions.cover(closed.select("items"), db)
    raise ValueError(f"no target {target}")
