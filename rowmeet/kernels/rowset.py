"""Depth-first enumeration of row sets, with list, table and sparse table kernels. Pure Python and NumPy, no Spark.

A subproblem is (items, weight of the rows used, the rows used, next row). A set is reported when
its rows reach the support and no other row holds it; where an earlier row that was left out does, nothing below can be reported. Whether one does is seen from the covers of its items
(containment="cover", stateless, for subproblems that run apart). Or (containment="repository", one sequence of
subproblems, include before exclude) it is seen on the way: later rows that hold the set are met as the subproblem
goes through them, and for earlier ones a repository of the sets reported so far is asked.

An empty intersection only ends the include branch; rows left out may still meet later ones.
"""

from __future__ import annotations

from collections.abc import Iterable

import numpy as np

Row = tuple[tuple[int, ...], int]
Found = tuple[tuple[int, ...], int]
#: A subproblem to start from: a first row, or a first row and the second one (None: no second).
Seed = int | tuple[int, int | None]


class LookupTree:
    """Item sets in a prefix tree of linked siblings. flat: the top level is an array over all items instead."""

    def __init__(self, n_items: int, flat: bool = True) -> None:
        self.top: list[int] | None = [0] * n_items if flat else None
        # Node 0 is the root; a node's children hang on `child` and on each other's `sib`.
        self.item, self.sib, self.child, self.ends = [-1], [0], [0], [False]

    def _step(self, node: int, code: int, add: bool) -> int:
        if node == 0 and self.top is not None:
            if not self.top[code] and add:
                self.top[code] = self._new(code, 0)
            return self.top[code]
        at = self.child[node]
        while at and self.item[at] != code:
            at = self.sib[at]
        if not at and add:
            at = self.child[node] = self._new(code, self.child[node])
        return at

    def _new(self, code: int, sib: int) -> int:
        for column, value in ((self.item, code), (self.sib, sib), (self.child, 0), (self.ends, False)):
            column.append(value)
        return len(self.item) - 1

    def add(self, codes: tuple[int, ...]) -> None:
        node = 0
        for c in codes:
            node = self._step(node, c, True)
        self.ends[node] = True

    def __contains__(self, codes: tuple[int, ...]) -> bool:
        node = 0
        for c in codes:
            node = self._step(node, c, False)
            if not node:
                return False
        return self.ends[node]


def suffix_matrix(rows: list[Row], n_items: int) -> np.ndarray:
    """m[k, i]: 0 where row k lacks item i, else the weight of rows from k on that have it."""
    matrix = np.zeros((len(rows), n_items), np.int64)
    for k, (codes, weight) in enumerate(rows):
        matrix[k, list(codes)] = weight
    present = matrix > 0
    suffix = np.cumsum(matrix[::-1], axis=0)[::-1]
    return np.where(present, suffix, 0)


def covers(rows: list[Row], n_items: int) -> np.ndarray:
    """Packed rows per item: uint64 words, one line an item."""
    words = (len(rows) + 63) // 64
    bits = np.zeros((n_items, max(1, words)), np.uint64)
    for k, (codes, _) in enumerate(rows):
        bits[list(codes), k // 64] |= np.uint64(1 << (k % 64))
    return bits


def _as_int(words: np.ndarray) -> int:
    return int.from_bytes(words.tobytes(), "little")


class TableKernel:
    """Intersects by indexing the suffix-count matrix with the items at hand.

    Wide item sets go through NumPy; narrow ones, where its calls would cost more than the work, through plain rows
    of the matrix, as far as these fit.
    """

    NARROW = 40
    MOST_CELLS = 4_000_000

    def __init__(self, rows: list[Row], n_items: int) -> None:
        self.matrix = suffix_matrix(rows, n_items)
        self.plain = self.matrix.tolist() if self.matrix.size <= self.MOST_CELLS else None

    def start(self, row: int) -> np.ndarray | list[int]:
        return self._kept(np.flatnonzero(self.matrix[row]))

    def _kept(self, items: np.ndarray) -> np.ndarray | list[int]:
        return items.tolist() if self.plain is not None and len(items) <= self.NARROW else items

    def meet(self, items: np.ndarray | list[int], row: int, need: int) -> tuple[np.ndarray | list[int], bool]:
        """(items also in the row that can still reach the support, whether the row has all items)."""
        if isinstance(items, list):
            left = self.plain[row]
            there = [i for i in items if left[i]]
            return (there if need <= 1 else [i for i in there if left[i] >= need]), len(there) == len(items)
        left = self.matrix[row, items]
        there = left > 0
        return self._kept(items[there & (left >= need)]), bool(there.all())

    def codes(self, items: np.ndarray | list[int]) -> np.ndarray:
        return np.array(items, np.int64)


class SparseTableKernel:
    """The table of suffix counts by its cells that aren't 0: for each row the counts of its items. For many items of which a row has few."""

    def __init__(self, rows: list[Row], n_items: int) -> None:
        left = [0] * n_items
        self.cells: list[dict[int, int]] = []
        for codes, weight in reversed(rows):
            for c in codes:
                left[c] += weight
            self.cells.append({c: left[c] for c in codes})
        self.cells.reverse()

    def start(self, row: int) -> list[int]:
        return sorted(self.cells[row])

    def meet(self, items: list[int], row: int, need: int) -> tuple[list[int], bool]:
        left = self.cells[row]
        there = [i for i in items if i in left]
        return (there if need <= 1 else [i for i in there if left[i] >= need]), len(there) == len(items)

    def codes(self, items: list[int]) -> np.ndarray:
        return np.array(items, np.int64)


class ListKernel:
    """Intersects by walking the row lists of the items at hand, each with a cursor to its next row."""

    def __init__(self, rows: list[Row], n_items: int) -> None:
        self.lists: list[list[int]] = [[] for _ in range(n_items)]
        self.weight = [w for _, w in rows]
        self.starts: list[list[tuple[int, int]]] = []  # each row's items with the row's place in their lists
        for k, (codes, _) in enumerate(rows):
            self.starts.append([(c, len(self.lists[c])) for c in sorted(codes)])
            for c in codes:
                self.lists[c].append(k)
        self.left = []
        for rows_of in self.lists:  # weight of the rows from each list position on
            total, suffix = 0, []
            for k in reversed(rows_of):
                total += self.weight[k]
                suffix.append(total)
            self.left.append(suffix[::-1])

    def start(self, row: int) -> list[tuple[int, int]]:
        return self.starts[row]

    def meet(self, items: list[tuple[int, int]], row: int, need: int) -> tuple[list[tuple[int, int]], bool]:
        kept, whole = [], True
        for c, at in items:
            rows_of = self.lists[c]
            while at < len(rows_of) and rows_of[at] < row:
                at += 1
            if at < len(rows_of) and rows_of[at] == row:
                if self.left[c][at] >= need:
                    kept.append((c, at))
            else:
                whole = False
        return kept, whole

    def codes(self, items: list[tuple[int, int]]) -> np.ndarray:
        return np.array([c for c, _ in items], np.int64)


#: The table is kept by its cells alone where fewer than one in DENSE is in use.
DENSE = 20
KERNELS = {"table": TableKernel, "sparse": SparseTableKernel, "list": ListKernel}


def engine_of(kernel: str, rows: list[Row], n_items: int) -> TableKernel | SparseTableKernel | ListKernel:
    """The kernel by name; a table of few cells is a sparse one."""
    if kernel == "table" and DENSE * sum(len(codes) for codes, _ in rows) < len(rows) * n_items:
        kernel = "sparse"
    return KERNELS[kernel](rows, n_items)


def mine(rows: Iterable[Row], n_items: int, min_support: int, *, kernel: str = "table", containment: str = "cover", perfect_extensions: bool = True,
         eliminate: bool = True, seeds: Iterable[Seed] | None = None, lowest: frozenset[int] | None = None, skip_rows: bool = True, top: str = "flat", stats: dict | None = None) -> list[Found]:
    """Closed frequent sets of weighted rows, as (ascending codes, support).

    seeds: only sets whose first covering row (or first two) are among these. lowest: only sets whose lowest code is among
    these, and no subproblem without such a code. skip_rows: rows without any of a subproblem's items are passed over
    by a bit mask. top: flat or linked top level of the repository.
    """
    rows = list(rows)
    n = len(rows)
    if containment == "repository" and seeds is not None:
        raise ValueError("a repository isn't valid for seeds that run apart")
    engine = engine_of(kernel, rows, n_items)
    stateless = containment == "cover"
    bits = covers(rows, n_items) if stateless or skip_rows or perfect_extensions else None
    weight = [w for _, w in rows]
    later = [0] * (n + 1)
    for k in range(n - 1, -1, -1):
        later[k] = later[k + 1] + weight[k]
    found: list[Found] = []
    known = None if stateless else LookupTree(n_items, top == "flat")
    own = None if lowest is None else np.isin(np.arange(n_items), list(lowest))
    done = peak = 0

    def any_row(items: object) -> int:
        return _as_int(np.bitwise_or.reduce(bits[engine.codes(items)], axis=0)) if skip_rows else (1 << n) - 1

    def all_rows(items: object) -> int:
        return _as_int(np.bitwise_and.reduce(bits[engine.codes(items)], axis=0)) if stateless else 0

    def key_of(items: object) -> tuple[int, ...]:
        return tuple(sorted(engine.codes(items).tolist()))

    def report(items: object, used: int, heavy: int, whole: int, held: bool) -> None:
        """whole: the rows that hold the items, where known; held: a later row than those used was seen to hold them."""
        if heavy < min_support or held or (stateless and whole != used):
            return
        key = key_of(items)
        if own is not None and not own[key[0]]:
            return
        if known is None:
            found.append((key, heavy))
        elif key not in known:
            found.append((key, heavy))
            known.add(key)

    def useful(items: object) -> bool:
        return len(items) > 0 and (own is None or bool(own[engine.codes(items)].any()))

    def entered(items: object, used: int, row: int) -> int | None:
        """The rows that hold the items; None where an earlier row that was left out does, as no set from here on can be reported then."""
        if known is not None:
            return None if key_of(items) in known else 0
        whole = all_rows(items)
        return None if whole & ~used & ((1 << row) - 1) else whole

    def begin(seed: Seed) -> Iterable[tuple]:
        nonlocal done
        first, second = (seed, -1) if isinstance(seed, int) else seed
        if later[first] < min_support:
            return
        items, _ = engine.meet(engine.start(first), first, min_support if eliminate else 0)
        if not useful(items) or (whole := entered(items, 1 << first, first)) is None:
            return
        if second == -1:
            yield items, 1 << first, weight[first], first + 1, any_row(items), whole, False
        elif second is None:  # the set of the first row alone
            report(items, 1 << first, weight[first], whole, False)
        else:
            if perfect_extensions and whole & ((1 << second) - (2 << first)):
                return  # a row left out between the two holds all items
            if weight[first] + later[second] < min_support:
                return
            met, _ = engine.meet(items, second, min_support - weight[first] if eliminate else 0)
            done += 1
            used = 1 << first | 1 << second
            if useful(met) and (whole := entered(met, used, second)) is not None:
                yield met, used, weight[first] + weight[second], second + 1, any_row(met), whole, False

    for seed in range(n) if seeds is None else seeds:
        # (items, rows used, their weight, next row, rows that have any of the items, rows that have all, whether a row left out has all)
        stack = list(begin(seed))
        while stack:
            peak = max(peak, len(stack))
            items, used, heavy, row, touched, whole, held = stack.pop()
            while ahead := touched >> row:
                row += (ahead & -ahead).bit_length() - 1  # rows without any of the items have nothing to give
                if heavy + later[row] < min_support:
                    break
                met, whole_row = engine.meet(items, row, (min_support - heavy) if eliminate else 0)
                done += 1
                held |= whole_row
                with_row = used | 1 << row
                if useful(met) and (of_met := whole if len(met) == len(items) else entered(met, with_row, row)) is not None:
                    if not (whole_row and perfect_extensions):
                        stack.append((items, used, heavy, row + 1, touched, whole, held))
                    # Where the row has all items, every set of the exclude side lies within it: only the include side is left.
                    same = touched if len(met) == len(items) else any_row(met)
                    stack.append((met, with_row, heavy + weight[row], row + 1, same, of_met, False))
                    break
                if whole_row and perfect_extensions:
                    break
                row += 1
            else:
                report(items, used, heavy, whole, held)
    if stats is not None:
        stats |= {"intersections": done, "repo_peak": len(known.item) - 1 if known is not None else 0, "stack_peak": peak}
    return found
