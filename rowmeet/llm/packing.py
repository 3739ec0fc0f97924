"""Best-fit packing of token pieces into sequences by bin completion.

Documents become ids (vocabulary, then the end id); only those longer than a sequence are cut, into
full sequences with the remainder first. What matters for packing is a piece's length, and lengths
are whole numbers up to the capacity, so the problem of any number of documents is a histogram
of at most `capacity` counts. Bin completion runs on that histogram:

* around the largest length left, enumerate fillings of the remaining room, best fit first, and drop
  those that another one dominates (its pieces fit into the other's slots, leaving no less waste);
* a filling is applied as often as the counts allow, so one step fills many sequences;
* the waste so far plus a lower bound on the rest (total length, and pieces over half) is held
  against the incumbent; the first incumbent is best-fit decreasing, and the search stops when
  the incumbent meets the lower bound or after `nodes` steps, with the incumbent as the result. All bounds of the
  search only decide how long it looks for something better than the incumbent, which always holds every piece.

The result is a list of patterns (lengths in order, times). The k-th piece of a length is then sent
to a sequence and offset by arithmetic on k: pieces are numbered in their length by
common.numbered, so a length that a third of all pieces share is dealt over many tasks.

Scale: the driver holds one histogram and the patterns, bounded by the capacity and not by the
data; the join of pieces to slots is a broadcast of the patterns' intervals (bounded likewise, by MOST_INTERVALS).
Texts are read and encoded once; pieces are written as a narrow table in the shared folder.

Defined results: null and empty texts are one piece that holds the end id alone; an
empty table packs into nothing; rows with equal doc_id are packed as separate documents; a
null doc_id is packed like any other; pieces of equal length are told apart by a hash of id, piece and row; very long
texts become many pieces; other columns are not read.
"""

from __future__ import annotations

import math
import zlib
from bisect import bisect_right
from collections import Counter
from collections.abc import Iterator

import numpy as np
import pyarrow as pa
from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F
from pyspark.sql.window import Window

from rowmeet.llm.common import group_sizes, literal_rows, numbered, shuffle_width, written
from rowmeet.llm.tokenizing import Encoder, default_files

CAPACITY = 2048
END_ID = 0
#: Bounds of the search; beyond them the incumbent counts.
NODES = 60_000
SEARCHED = 300
FILLINGS = 12
TRIES = 400
MOST_INTERVALS = 100_000
#: Pieces that pack_in_order packs together.
WINDOW = 512

PIECES = "doc_id long, piece int, start long, length long, ids_crc32 long, salt long"


def fillings(room: int, lengths: list[int], counts: dict[int, int], limit: int | None = FILLINGS, tries: int | None = TRIES) -> list[tuple[int, ...]]:
    """Undominated fillings of a room, least waste first, then with larger pieces.

    lengths: ascending, those with counts > 0. Only fillings to which no piece left can be added count, and of these the ones that no
    other one dominates. A single piece that fills the room exactly dominates every other filling, so then there is
    only that one. tries bounds the steps of the enumeration and limit what is returned; the first filling found is
    best-fit, so there always is one. With neither bound the result is complete.
    """
    if not lengths or room < lengths[0]:
        return [()]
    if counts.get(room, 0) > 0:
        return [(room,)]
    found: list[tuple[int, tuple[int, ...]]] = []
    left_to_try = math.inf if tries is None else tries

    def full(left: int, used: dict[int, int]) -> bool:
        """Whether no piece left fits."""
        for size in lengths:
            if size > left:
                return True
            if counts[size] > used.get(size, 0):
                return False
        return True

    def extend(left: int, top: int, used: dict[int, int]) -> bool:
        """Goes through the numbers of pieces of each size below place `top`, largest first; False when the tries are over."""
        nonlocal left_to_try
        for at in range(min(top, bisect_right(lengths, left)) - 1, -1, -1):
            size = lengths[at]
            for n in range(min(left // size, counts[size]), 0, -1):
                left_to_try -= 1
                if left_to_try < 0 and found:
                    return False
                used[size] = n
                going = extend(left - n * size, at, used)
                del used[size]
                if not going:
                    return False
        if used and full(left, used):
            found.append((left, tuple(size for size, n in used.items() for _ in range(n))))
            if limit is not None and len(found) >= limit and min(found)[0] == 0:
                return False
        return True

    extend(room, len(lengths), {})
    kept: list[tuple[int, ...]] = []
    for _, chosen in sorted(set(found), key=lambda x: (x[0], [-s for s in x[1]])):
        if limit is not None and len(kept) >= limit:
            break
        if not any(dominates(other, chosen) for other in kept):
            kept.append(chosen)
    return kept


def dominates(large: tuple[int, ...], small: tuple[int, ...]) -> bool:
    """Whether the pieces of small fit into the slots that the pieces of large take. Exact up to a dozen pieces; beyond, by first fit, which may miss a case but asserts none."""
    if large == small or sum(large) < sum(small):
        return large == small
    slots = list(large)
    if len(small) > 12:
        for size in small:
            at = next((i for i, slot in enumerate(slots) if slot >= size), None)
            if at is None:
                return False
            slots[at] -= size
        return True

    def place(n: int) -> bool:
        if n == len(small):
            return True
        tried = set()
        for i, slot in enumerate(slots):
            if slot >= small[n] and slot not in tried:
                tried.add(slot)
                slots[i] -= small[n]
                if place(n + 1):
                    return True
                slots[i] += small[n]
        return False

    return place(0)


def lower_bound(counts: dict[int, int], capacity: int) -> int:
    """Sequences needed at least: by total length, and by pieces over half of which no two share one."""
    total = sum(s * n for s, n in counts.items())
    over = sum(n for s, n in counts.items() if 2 * s > capacity)
    room = sum((capacity - s) * n for s, n in counts.items() if 2 * s > capacity)
    small = sum(s * n for s, n in counts.items() if 2 * s <= capacity)
    return max(-(-total // capacity), over + max(0, -(-(small - room) // capacity)))


Patterns = list[tuple[tuple[int, ...], int]]


def complete(counts: dict[int, int], capacity: int) -> Patterns:
    """One descent: complete the largest length with its best filling, as often as counts allow."""
    left = {s: n for s, n in counts.items() if n > 0}
    lengths = sorted(left)
    result: Patterns = []
    while lengths:
        largest = lengths[-1]
        left[largest] -= 1
        inside = lengths if left[largest] else lengths[:-1]
        chosen = (largest, *fillings(capacity - largest, inside, left)[0])
        left[largest] += 1
        need = Counter(chosen)
        times = min(left[s] // n for s, n in need.items())
        result.append((chosen, times))
        for s, n in need.items():
            left[s] -= n * times
            if not left[s]:
                lengths.pop(bisect_right(lengths, s) - 1)
    return result


def best_fit_decreasing(counts: dict[int, int], capacity: int) -> Patterns:
    """Best fit on the histogram: the largest length, then again and again the largest that still fits."""
    left = {s: n for s, n in counts.items() if n > 0}
    lengths = sorted(left)
    result: Patterns = []
    while lengths:
        room, chosen = capacity, []
        need: Counter = Counter()
        at = len(lengths) - 1
        while at >= 0:
            size = lengths[at]
            if size <= room and left[size] > need[size]:
                need[size] += 1
                chosen.append(size)
                room -= size
            else:
                at = min(at - 1, bisect_right(lengths, room) - 1)
        times = min(left[s] // n for s, n in need.items())
        result.append((tuple(chosen), times))
        for s, n in need.items():
            left[s] -= n * times
            if not left[s]:
                lengths.pop(bisect_right(lengths, s) - 1)
    return result


def sequences(patterns: Patterns) -> int:
    return sum(times for _, times in patterns)


def solve(counts: dict[int, int], capacity: int = CAPACITY, nodes: int = NODES) -> Patterns:
    """Patterns that hold every piece exactly once, in as few sequences as the search finds."""
    counts = {int(s): int(n) for s, n in counts.items() if n > 0}
    if any(s < 1 or s > capacity for s in counts):
        raise ValueError("a length is outside the capacity")
    best = best_fit_decreasing(counts, capacity)
    bound = lower_bound(counts, capacity)
    if sequences(best) == bound:
        return best
    other = complete(counts, capacity)
    if sequences(other) < sequences(best):
        best = other
    budget = nodes

    def search(left: dict[int, int], made: Patterns, used: int) -> None:
        nonlocal best, budget
        if budget <= 0 or sequences(best) == bound:
            return
        lengths = sorted(s for s, n in left.items() if n)
        if not lengths:
            if used < sequences(best):
                best = list(made)
            return
        if used + lower_bound(left, capacity) >= sequences(best):
            return  # the waste so far can't be made good
        largest = lengths[-1]
        left[largest] -= 1
        options = fillings(capacity - largest, [s for s in lengths if left[s]], left)
        left[largest] += 1
        for option in options:
            if budget <= 0:
                return
            budget -= len(lengths)
            need = Counter((largest, *option))
            times = min(left[s] // n for s, n in need.items())
            for s, n in need.items():
                left[s] -= n * times
            made.append(((largest, *option), times))
            search(left, made, used + times)
            made.pop()
            for s, n in need.items():
                left[s] += n * times

    if len(counts) <= SEARCHED:
        search(dict(counts), [], 0)
        return best
    # More lengths than one search can order: what its incumbent packs without waste stays, and the
    # rest, the sequences with most waste last, is searched as a problem of its own.
    best = sorted(best, key=lambda x: sum(x[0]))
    tail: Patterns = []
    while best and len({s for chosen, _ in (*tail, best[0]) for s in chosen}) <= SEARCHED:
        tail.append(best.pop(0))
    held: Counter = Counter()
    for chosen, times in tail:
        for s in chosen:
            held[s] += times
    return best + (solve(held, capacity, nodes) if held else [])


def intervals(patterns: Patterns) -> list[tuple[int, int, int, int, int, int]]:
    """(length, first rank, ranks, slots a sequence, first sequence, offset of the first slot) for every pattern and length."""
    seen: Counter = Counter()
    base, rows = 0, []
    for chosen, times in patterns:
        offset = 0
        for size, slots in sorted(Counter(chosen).items(), reverse=True):
            rows.append((size, seen[size], times * slots, slots, base, offset))
            seen[size] += times * slots
            offset += size * slots
        base += times
    return rows


def piece_lengths(n: int, capacity: int) -> list[int]:
    """Lengths of a document's pieces: the remainder first, then full ones."""
    first = n % capacity
    return [first] * bool(first) + [capacity] * (n // capacity)


def pieces_of(docs: DataFrame, capacity: int = CAPACITY, files: tuple[str, str | None, str | None] | None = None) -> DataFrame:
    """One row a piece, written to the shared folder."""
    files = files or default_files()

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        encode = Encoder(*files)
        for batch in batches:
            rows: list[tuple] = []
            for doc_id, text in zip(batch.column(0).to_pylist(), batch.column(1).to_pylist(), strict=True):
                ids = np.array([*encode(text), END_ID], "<u4")
                body, start = memoryview(ids.tobytes()), 0
                for piece, n in enumerate(piece_lengths(len(ids), capacity)):
                    rows.append((doc_id, piece, start, n, zlib.crc32(body[4 * start : 4 * (start + n)])))
                    start += n
            columns = list(zip(*rows, strict=True)) or [[]] * 5
            kinds = [pa.int64(), pa.int32(), pa.int64(), pa.int64(), pa.int64()]
            yield pa.RecordBatch.from_arrays([pa.array(list(c), k) for c, k in zip(columns, kinds, strict=True)], names=["doc_id", "piece", "start", "length", "ids_crc32"])

    table = docs.select(F.col("doc_id").cast("long"), F.col("text").cast("string")).mapInArrow(run, PIECES.removesuffix(", salt long"))
    # The salt tells repeated rows apart and spreads equal ids; the written table fixes it.
    return written(table.withColumn("salt", F.monotonically_increasing_id()), "pieces")


def pack(docs: DataFrame, capacity: int = CAPACITY, files: tuple[str, str | None, str | None] | None = None) -> DataFrame:
    """One row a piece: doc_id, piece, start, length, ids_crc32, sequence_id, offset."""
    spark = docs.sparkSession
    pieces = pieces_of(docs, capacity, files)
    counts = group_sizes(pieces, "length")
    rows = intervals(solve(counts, capacity))
    if len(rows) > MOST_INTERVALS:
        raise ValueError("more intervals than the broadcast is meant for")
    slots = literal_rows(spark, rows or [(0, 0, 0, 1, 0, 0)], "_length long, _first long, _ranks long, _slots long, _base long, _offset long")
    # Intervals of a length, ascending: a rank finds its own by a small sorted array.
    slots = slots.groupBy("_length").agg(F.sort_array(F.collect_list(F.struct("_first", "_ranks", "_slots", "_base", "_offset"))).alias("_all"))
    place = F.xxhash64("doc_id", "piece", "salt")
    ranked = numbered(pieces, "length", counts, [place, F.col("salt")], place, "_rank")
    found = ranked.join(F.broadcast(slots), ranked["length"] == slots["_length"])
    mine = F.filter("_all", lambda x: (F.col("_rank") >= x["_first"]) & (F.col("_rank") < x["_first"] + x["_ranks"]))[0]
    found = found.withColumn("_own", mine).withColumn("_at", F.col("_rank") - F.col("_own._first"))
    return found.select(
        "doc_id", "piece", "start", "length", "ids_crc32",
        (F.col("_own._base") + F.floor(F.col("_at") / F.col("_own._slots"))).cast("long").alias("sequence_id"),
        (F.col("_own._offset") + F.pmod(F.col("_at"), F.col("_own._slots")) * F.col("length")).cast("long").alias("offset"))


def ranked(df: DataFrame, group: str, order: list[str], name: str) -> DataFrame:
    """Number the rows of each group from 0 in a given order: a range-partitioned sort, written, and an offset for each run of a partition.

    The order is followed exactly, however uneven its values; the last of `order` should tell rows apart.
    """
    cut = df.repartitionByRange(shuffle_width(df.sparkSession), group, *order).sortWithinPartitions(group, *order)
    cut = written(cut.withColumn("_at", F.monotonically_increasing_id()), "ranked")
    runs = cut.groupBy(F.shiftright("_at", 33).alias("_part"), F.col(group).alias("_of")).agg(F.count(F.lit(1)).alias("_n"), F.min("_at").alias("_first"))
    before = Window.partitionBy("_of").orderBy("_part").rowsBetween(Window.unboundedPreceding, -1)
    runs = runs.select("_part", "_of", "_first", F.coalesce(F.sum("_n").over(before), F.lit(0)).alias("_start"))
    found = cut.join(F.broadcast(runs), (F.shiftright("_at", 33) == F.col("_part")) & (F.col(group) == F.col("_of")))
    return found.select(*df.columns, (F.col("_start") + F.col("_at") - F.col("_first")).cast("long").alias(name))


def fill_window(table: pa.Table, capacity: int) -> pa.Table:
    """Packs the pieces of one window; its sequences are in the order of their tokens' mean rank."""
    table = table.sort_by("_rank")
    ranks, lengths = table.column("_rank").to_pylist(), table.column("length").to_pylist()
    waiting: dict[int, list[int]] = {}
    for n in reversed(range(len(lengths))):
        waiting.setdefault(lengths[n], []).append(n)
    made = [[waiting[size].pop() for size in chosen] for chosen, times in solve(Counter(lengths), capacity) for _ in range(times)]
    made.sort(key=lambda held: (sum(ranks[n] * lengths[n] for n in held) / sum(lengths[n] for n in held), min(held)))
    local, offset = [0] * len(lengths), [0] * len(lengths)
    for k, held in enumerate(made):
        at = 0
        for n in sorted(held):
            local[n], offset[n] = k, at
            at += lengths[n]
    table = table.append_column("local", pa.array(local, pa.int64())).append_column("offset", pa.array(offset, pa.int64()))
    return table.select(["window", "local", "doc_id", "piece", "start", "length", "ids_crc32", "offset"])


def pack_in_order(docs: DataFrame, places: DataFrame, capacity: int = CAPACITY, files: tuple[str, str | None, str | None] | None = None, window: int = WINDOW) -> DataFrame:
    """The pipeline's stage: pack()'s columns, with sequences that follow an order of the documents.

    places: doc_id and position, a row for every doc_id. Pieces in the order of position are cut into windows of `window`
    pieces, each window is packed as a problem of its own in a task, and sequences are numbered window by window. So a
    sequence holds pieces of one window only, at the price of some more sequences: rarely over one a window.
    """
    pieces = pieces_of(docs, capacity, files)
    first = places.groupBy(F.col("doc_id").alias("_id")).agg(F.min("position").alias("_position"))
    placed = pieces.join(first, pieces["doc_id"].eqNullSafe(F.col("_id"))).drop("_id").withColumn("_all", F.lit(0))
    turns = ranked(placed, "_all", ["_position", "doc_id", "piece", "salt"], "_rank").withColumn("window", F.floor(F.col("_rank") / window))
    kinds = "window long, local long, doc_id long, piece int, start long, length long, ids_crc32 long, offset long"
    found = written(turns.groupBy("window").applyInArrow(lambda t: fill_window(t, capacity), kinds), "packed-windows")
    heads = found.where("offset = 0").select("window", "local", F.lit(0).alias("_all"))
    heads = ranked(heads, "_all", ["window", "local"], "sequence_id").drop("_all")
    return found.join(heads, ["window", "local"]).select("doc_id", "piece", "start", "length", "ids_crc32", "sequence_id", "offset")


def op2_best_fit_packing(spark: SparkSession, sf_dir: str) -> DataFrame:
    return pack(spark.read.parquet(f"{sf_dir}/documents.parquet").select("doc_id", "text"))
