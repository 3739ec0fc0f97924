"""How a database is mined: method, split and number of groups, as one record made before any Spark plan."""

from __future__ import annotations

from dataclasses import dataclass

#: Rows up to which item covers are folded and row-set methods are considered.
FEW_ROWS = 4096
#: Cells in use up to which the coded database may be held by every task: 64 MB as 32-bit codes.
BROADCAST_CELLS = 16_000_000
#: Cells in use up to which a group of a split may be one task's.
MOST_CELLS = 64_000_000

#: Splits of each method, the default first.
SPLITS = {
    "cumulative": ("prefix_class", "partition_merge", "none"), "rowset_table": ("first_row", "prefix_class", "none"), "rowset_list": ("first_row", "prefix_class", "none"),
    "rowset_original": ("none",), "flat": ("none",), "closure_ext": ("prefix_class",), "vertical": ("prefix_class",), "horizontal": ("prefix_class",), "levelwise": ("none",), "fpgrowth": ("none",),
}


def check_split(method: str, split: str) -> str:
    if split not in SPLITS[method]:
        raise ValueError(f"{method} can't be split by {split}; there are {', '.join(SPLITS[method])}")
    return split


@dataclass(frozen=True)
class MinePlan:
    method: str
    min_support: int
    split: str
    n_rows: int
    n_items: int
    fold_items: bool
    orientation: str = "rows"


def choose(n_rows: int, n_items: int) -> str:
    """The method for a shape: intersection for few rows and many items, enumeration for the opposite."""
    return "closure_ext" if n_rows > FEW_ROWS and n_rows > n_items else "cumulative"


def orient(n_rows: int, n_items: int) -> str:
    """Which side of the incidence table serves as rows: the smaller one, where it is small enough for intersection."""
    return "items" if n_items < n_rows and n_items <= FEW_ROWS else "rows"


def plan(n_rows: int, n_items: int, min_support: int, algorithm: str = "auto") -> MinePlan:
    """The plan for a database of n_rows rows and n_items frequent items."""
    method = choose(n_rows, n_items) if algorithm == "auto" else algorithm
    if method not in SPLITS:
        raise ValueError(f"no method {method}; there are {', '.join(SPLITS)}")
    return MinePlan(method, min_support, SPLITS[method][0], n_rows, n_items, n_rows <= FEW_ROWS, orient(n_rows, n_items))
