"""Transaction databases: a bag of rows, each a set of items, as a long table (tid, item)."""

from __future__ import annotations

import math
from dataclasses import dataclass

from pyspark.sql import DataFrame
from pyspark.sql import functions as F
from pyspark.sql import types as T

from rowmeet.storage import written

#: Atomic types that can be a tid or an item.
ATOMIC = (T.StringType, T.ByteType, T.ShortType, T.IntegerType, T.LongType, T.DecimalType, T.DateType, T.TimestampType, T.TimestampNTZType, T.BooleanType)


def require(df: DataFrame, column: str, kinds: tuple) -> None:
    if column not in df.columns:
        raise ValueError(f"no column {column}")
    if not isinstance(df.schema[column].dataType, kinds):
        raise TypeError(f"column {column} has type {df.schema[column].dataType.simpleString()}")


@dataclass(frozen=True)
class TransactionDB:
    """cells: (tid, item), distinct. A null item stands for a row that may have no item; such rows count in n."""

    cells: DataFrame

    @classmethod
    def from_long(cls, df: DataFrame, tid: str = "tid", item: str = "item") -> TransactionDB:
        """From rows (tid, item). A null tid is an error when read; null items only keep their row in the count."""
        require(df, tid, ATOMIC)
        require(df, item, ATOMIC)
        key = F.when(F.col(tid).isNull(), F.raise_error(F.lit("TID_NULL")).cast(df.schema[tid].dataType)).otherwise(F.col(tid))
        return cls(df.select(key.alias("tid"), F.col(item).cast("string").alias("item")).distinct())

    @classmethod
    def from_arrays(cls, df: DataFrame, tid: str = "tid", items: str = "items") -> TransactionDB:
        require(df, items, (T.ArrayType,))
        return cls.from_long(df.select(F.col(tid).alias("tid"), F.explode_outer(items).alias("item")))

    @property
    def incidence(self) -> DataFrame:
        return self.cells.where("item IS NOT NULL")

    def stored(self) -> TransactionDB:
        """The same, written to the shared folder: for databases that are read more than once."""
        return TransactionDB(written(self.cells, "transactions"))

    def n(self) -> int:
        """Number of rows, empty ones included."""
        return self.cells.select("tid").distinct().count()

    def threshold(self, min_support: float) -> int:
        """Absolute support for a whole number from 1, or for a fraction of the rows in (0, 1]."""
        return absolute_support(min_support, self.n if isinstance(min_support, float) else None)


def absolute_support(min_support: float, n: object = None) -> int:
    if isinstance(min_support, bool):
        raise ValueError("the support must be a number")
    if isinstance(min_support, int):
        if min_support < 1:
            raise ValueError("an absolute support must be 1 or more")
        return min_support
    if not 0 < min_support <= 1:
        raise ValueError("a relative support must lie in (0, 1]")
    return max(1, math.ceil(min_support * n() - 1e-9))
