"""Functions for SQL users: table functions and an intersection aggregate."""

from __future__ import annotations

from collections.abc import Iterator
from itertools import combinations

import pandas as pd
from pyspark.sql import Column, Row, SparkSession
from pyspark.sql import functions as F
from pyspark.sql import types as T

from rowmeet.kernels import prefix_tree


class Subsets:
    """subsets(items, max_size): every non-empty subset of an array, up to a size."""

    def eval(self, items: list[str], max_size: int) -> Iterator[tuple]:
        items = sorted(set(items or []))
        for n in range(1, min(len(items), max_size) + 1):
            for chosen in combinations(items, n):
                yield (list(chosen),)


class ClosedSets:
    """closed_sets(TABLE(rows with one array column) [PARTITION BY ...], s): closed frequent sets of each partition's rows."""

    def __init__(self) -> None:
        self.rows: dict[tuple[str, ...], int] = {}
        self.min_support = 1

    def eval(self, row: Row, min_support: int) -> None:
        self.min_support = min_support
        key = tuple(sorted({i for i in (row[0] or []) if i is not None}))
        self.rows[key] = self.rows.get(key, 0) + 1

    def terminate(self) -> Iterator[tuple]:
        freq: dict[str, int] = {}
        for row, n in self.rows.items():
            for i in row:
                freq[i] = freq.get(i, 0) + n
        names = sorted((i for i, n in freq.items() if n >= self.min_support), key=lambda i: (freq[i], i))
        codes = {i: c for c, i in enumerate(names)}
        coded: dict[tuple[int, ...], int] = {}
        for row, n in self.rows.items():
            key = tuple(sorted(codes[i] for i in row if i in codes))
            coded[key] = coded.get(key, 0) + n
        for found, support in prefix_tree.mine(coded.items(), len(names), self.min_support):
            yield sorted(names[c] for c in found), support


@F.pandas_udf(T.ArrayType(T.StringType()))
def intersect_agg(items: pd.Series) -> object:
    """What all arrays of a group have in common, sorted; null arrays count as empty."""
    common = None
    for row in items:
        row = set() if row is None else set(row)
        common = row if common is None else common & row
    return sorted(common or [])


@F.pandas_udf(T.LongType())
def support_agg(items: pd.Series, wanted: pd.Series) -> int:
    """How many arrays of a group hold all wanted items (taken from its first row)."""
    asked = set(wanted.iloc[0]) if len(wanted) and wanted.iloc[0] is not None else set()
    return sum(row is not None and asked.issubset(row) for row in items)


def bitmap(rows: Column, n_rows: int) -> Column:
    """Row numbers (an array) as one 64-bit word, for at most 64 rows."""
    if n_rows > 64:
        raise ValueError("a word holds 64 rows")
    return F.aggregate(rows, F.lit(0).cast("long"), lambda a, k: a.bitwiseOR(F.call_function("shiftleft", F.lit(1).cast("long"), k.cast("int"))))


def register(spark: SparkSession) -> None:
    """Makes subsets, closed_sets, intersect_agg and rowmeet_support known to SQL in this session."""
    spark.udtf.register("subsets", F.udtf(Subsets, returnType="items: array<string>"))
    spark.udtf.register("closed_sets", F.udtf(ClosedSets, returnType="items: array<string>, support: bigint"))
    spark.udf.register("intersect_agg", intersect_agg)
    spark.udf.register("rowmeet_support", support_agg)
