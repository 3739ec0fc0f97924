"""Item set enumeration, the family that intersection is compared with. Pure Python, no Spark.

Covers are big integers with one bit a row; weights of rows come as a list.
"""

from __future__ import annotations

from collections.abc import Iterable, Iterator
from itertools import combinations

Row = tuple[tuple[int, ...], int]
Found = tuple[tuple[int, ...], int]


class Weigher:
    """Weight of a cover; a plain popcount where all rows weigh 1."""

    def __init__(self, weights: list[int]) -> None:
        self.plain = all(w == 1 for w in weights)
        #: For each binary digit of the weights the rows that have it.
        self.digits = [sum(1 << k for k, w in enumerate(weights) if w >> b & 1) for b in range(max(weights, default=0).bit_length())] if not self.plain else []

    def __call__(self, cover: int) -> int:
        if self.plain:
            return cover.bit_count()
        return sum((cover & rows).bit_count() << b for b, rows in enumerate(self.digits))


def vertical(rows: list[Row]) -> dict[int, int]:
    """Item -> cover."""
    found: dict[int, int] = {}
    for k, (codes, _) in enumerate(rows):
        for c in codes:
            found[c] = found.get(c, 0) | 1 << k
    return found


def subsets(items: Iterable[int]) -> Iterator[tuple[int, ...]]:
    items = tuple(items)
    for n in range(len(items) + 1):
        yield from combinations(items, n)


def mine_vertical(rows: list[Row], min_support: int, *, perfect_extensions: bool = False, prefixes: Iterable[int] | None = None, max_size: int | None = None) -> list[Found]:
    """All frequent sets, depth first on covers. prefixes: only sets whose lowest code is among these. max_size: only sets of at most so many items."""
    cover, weigh = vertical(rows), Weigher([w for _, w in rows])
    items = sorted(c for c in cover if weigh(cover[c]) >= min_support)
    found: list[Found] = []
    wanted = None if prefixes is None else set(prefixes)
    stack: list[tuple[tuple[int, ...], int, list[tuple[int, int]], tuple[int, ...]]] = []
    for n, i in enumerate(items):
        if wanted is None or i in wanted:
            stack.append(((i,), cover[i], [(j, cover[j]) for j in items[n + 1 :]], ()))
    while stack:
        prefix, rows_of, tail, same = stack.pop()
        support = weigh(rows_of)
        extend = []
        for j, c in tail:
            both = c & rows_of
            if perfect_extensions and both == rows_of:
                same = (*same, j)
            elif weigh(both) >= min_support:
                extend.append((j, both))
        for extra in subsets(same) if perfect_extensions else ((),):
            if max_size is not None and len(prefix) + len(extra) > max_size:
                break  # subsets come by size
            found.append((tuple(sorted((*prefix, *extra))), support))
        if max_size is not None and len(prefix) >= max_size:
            continue
        for n, (j, both) in enumerate(extend):
            stack.append(((*prefix, j), both, extend[n + 1 :], same))
    return found


def mine_horizontal(rows: list[Row], min_support: int, prefixes: Iterable[int] | None = None) -> list[Found]:
    """All frequent sets, depth first on conditional databases of sorted row lists: an item is split off, with it or without it."""
    found: list[Found] = []
    wanted = None if prefixes is None else set(prefixes)
    last = max(wanted, default=-1) if wanted is not None else None

    def run(database: dict[tuple[int, ...], int], prefix: tuple[int, ...]) -> None:
        while database:
            item = min(r[0] for r in database)
            if not prefix and wanted is not None and item > last:
                return
            inside: dict[tuple[int, ...], int] = {}
            rest: dict[tuple[int, ...], int] = {}
            support = 0
            for r, w in database.items():
                if r[0] == item:
                    support += w
                    if r[1:]:
                        inside[r[1:]] = inside.get(r[1:], 0) + w
                        rest[r[1:]] = rest.get(r[1:], 0) + w
                else:
                    rest[r] = rest.get(r, 0) + w
            if support >= min_support and (prefix or wanted is None or item in wanted):
                found.append(((*prefix, item), support))
                if sum(inside.values()) >= min_support:
                    run(inside, (*prefix, item))
            database = rest

    start: dict[tuple[int, ...], int] = {}
    for codes, w in rows:
        if codes:
            key = tuple(sorted(codes))
            start[key] = start.get(key, 0) + w
    run(start, ())
    return found


def mine_closure_extension(rows: list[Row], min_support: int, prefixes: Iterable[int] | None = None) -> list[Found]:
    """Closed frequent sets, each once and without a repository: extend, close, keep if nothing below the extension item changed.

    prefixes: only sets whose lowest code is among these.
    """
    cover, weigh = vertical(rows), Weigher([w for _, w in rows])
    items = sorted(c for c in cover if weigh(cover[c]) >= min_support)
    whole = (1 << len(rows)) - 1
    found: list[Found] = []
    root = tuple(i for i in items if cover[i] == whole)
    if root and weigh(whole) >= min_support and (prefixes is None or root[0] in set(prefixes)):
        found.append((root, weigh(whole)))
    wanted = None if prefixes is None else set(prefixes)
    stack: list[tuple[tuple[int, ...], int, int]] = [(root, whole, -1)]
    while stack:
        own, rows_of, core = stack.pop()
        inside = set(own)
        for i in items:
            if i <= core or i in inside or (core < 0 and wanted is not None and min(i, *own[:1] or (i,)) not in wanted):
                continue  # what grows from here keeps its lowest code
            rows_new = rows_of & cover[i]
            if weigh(rows_new) < min_support:
                continue
            closed, clean = [], True
            for j in items:
                if rows_new & ~cover[j] == 0:
                    if j < i and j not in inside:
                        clean = False
                        break
                    closed.append(j)
            if clean:
                found.append((tuple(closed), weigh(rows_new)))
                stack.append((tuple(closed), rows_new, i))
    return found


def closed_only(found: Iterable[Found]) -> list[Found]:
    """Of all frequent sets with supports, those without a superset of equal support."""
    by_support: dict[int, list[frozenset[int]]] = {}
    for s, n in found:
        by_support.setdefault(n, []).append(frozenset(s))
    result = []
    for n, sets in by_support.items():
        by_item: dict[int, list[frozenset[int]]] = {}
        for s in sets:
            for i in s:
                by_item.setdefault(i, []).append(s)
        result += [(tuple(sorted(s)), n) for s in sets if not any(s < t for t in by_item[min(s, key=lambda i: len(by_item[i]))])]
    return result


def brute_force(rows: list[Row], min_support: int) -> list[Found]:
    """Intersections of all choices of rows: the definition. For a few rows only."""
    found: set[tuple[int, ...]] = set()
    for n in range(1, len(rows) + 1):
        for chosen in combinations(rows, n):
            both = frozenset.intersection(*(frozenset(r[0]) for r in chosen))
            if both:
                found.add(tuple(sorted(both)))
    result = []
    for s in found:
        support = sum(w for codes, w in rows if set(s) <= set(codes))
        if support >= min_support:
            result.append((s, support))
    return result
