"""Cumulative intersections in a flat repository, without a tree: the older way, for comparison."""

from __future__ import annotations

from collections.abc import Iterable

Row = tuple[tuple[int, ...], int]
Found = tuple[tuple[int, ...], int]


def mine(rows: Iterable[Row], min_support: int, stats: dict | None = None) -> list[Found]:
    """Every known set is intersected with every row; supports grow as the maximum over sources."""
    known: dict[frozenset[int], int] = {}
    done = 0
    for codes, weight in rows:
        row = frozenset(codes)
        if not row:
            continue
        met: dict[frozenset[int], int] = {row: known.get(row, 0)}
        for items, supp in known.items():
            both = items & row
            done += 1
            if both and supp > met.get(both, -1):
                met[both] = supp
        for items, supp in met.items():
            known[items] = supp + weight
    if stats is not None:
        stats |= {"intersections": done, "repo_peak": len(known)}
    return [(tuple(sorted(s)), n) for s, n in known.items() if n >= min_support]


def merge(one: dict[frozenset[int], int], two: dict[frozenset[int], int]) -> dict[frozenset[int], int]:
    """Repositories of two bags of rows to that of both: pairwise intersections with summed supports, maximum over pairs."""
    result = dict(one)
    for s, n in two.items():
        result[s] = max(result.get(s, 0), n)
    for a, x in one.items():
        for b, y in two.items():
            both = a & b
            if both and x + y > result.get(both, 0):
                result[both] = x + y
    return result
