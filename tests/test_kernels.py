"""Kernels against brute force: worked examples, known pitfalls, random databases, invariants."""

import random

import pytest
from hypothesis import given, settings
from hypothesis import strategies as st

from rowmeet.kernels import enumerators as en
from rowmeet.kernels import flat, prefix_tree, rowset
from rowmeet.plans import measure


def sets(found):
    return sorted((tuple(s), n) for s, n in found)


def letters(*rows):
    return [(tuple("abcdefg".index(c) for c in r), 1) for r in rows]


def named(found):
    return {"".join("abcdefg"[c] for c in s): n for s, n in found}


rows_strategy = st.lists(st.tuples(st.sets(st.integers(0, 5)).map(lambda s: tuple(sorted(s))), st.integers(1, 2)), max_size=8)


def all_methods(rows, m, s):
    yield "in place", prefix_tree.mine(rows, m, s)
    yield "no elimination", prefix_tree.mine(rows, m, s, eliminate=False)
    yield "two trees", prefix_tree.mine(rows, m, s, merge="two_tree")
    yield "large rows first", prefix_tree.mine(rows, m, s, order="desc_size")
    yield "ties as they come", prefix_tree.mine(rows, m, s, ties="given")
    yield "flat", flat.mine(rows, s)
    yield "closure extension", en.mine_closure_extension(rows, s)
    yield "vertical", en.closed_only(en.mine_vertical(rows, s))
    yield "horizontal", en.closed_only(en.mine_horizontal(rows, s))
    n = len(rows)
    for kernel in ("table", "sparse", "list"):
        for pext in (True, False):
            for elim in (True, False):
                options = {"kernel": kernel, "perfect_extensions": pext, "eliminate": elim}
                yield ("cover", options), rowset.mine(rows, m, s, **options)
                yield ("every row", options), rowset.mine(rows, m, s, skip_rows=False, **options)
                for top in ("flat", "linked"):
                    yield (top, options), rowset.mine(rows, m, s, containment="repository", skip_rows=False, top=top, **options)
                yield ("pairs of rows", options), [x for i in range(n) for j in (None, *range(i + 1, n)) for x in rowset.mine(rows, m, s, seeds=[(i, j)], **options)]
                yield ("owned codes", options), [x for i in range(m) for x in rowset.mine([r for r in rows if i in r[0]], m, s, lowest=frozenset([i]), **options)]
    yield "first rows", [x for i in range(n) for x in rowset.mine(rows, m, s, seeds=[i])]
    yield "prefix classes", [x for i in range(m) for x in prefix_tree.mine([r for r in rows if i in r[0]], m, s, lowest=frozenset([i]))]


@settings(max_examples=300, deadline=None)
@given(rows_strategy, st.integers(1, 6))
def test_all_methods_agree_with_brute_force(rows, s):
    want = sets(en.brute_force(rows, s))
    for name, found in all_methods(rows, 6, s):
        assert sets(found) == want, name


@settings(max_examples=150, deadline=None)
@given(rows_strategy, st.integers(1, 4))
def test_enumerators_agree_and_rebuild(rows, s):
    every = sets(en.mine_vertical(rows, s))
    assert every == sets(en.mine_vertical(rows, s, perfect_extensions=True)) == sets(en.mine_horizontal(rows, s))
    assert every == sets(x for i in range(6) for x in en.mine_vertical(rows, s, prefixes=[i]))
    closed = {frozenset(k): n for k, n in en.brute_force(rows, s)}
    for k, n in every:  # support is the maximum over closed supersets
        assert n == max(v for c, v in closed.items() if c >= set(k))


@settings(max_examples=150, deadline=None)
@given(rows_strategy, st.integers(1, 7))
def test_repositories_merge(rows, cut):
    one, two = ({frozenset(k): n for k, n in en.brute_force(part, 1)} for part in (rows[:cut], rows[cut:]))
    assert flat.merge(one, two) == {frozenset(k): n for k, n in en.brute_force(rows, 1)}


def test_elimination_with_counts_elsewhere_is_exact():
    rng = random.Random(5)
    for _ in range(300):
        rows = [(tuple(sorted(rng.sample(range(5), rng.randint(1, 5)))), 1) for _ in range(rng.randint(2, 8))]
        s, cut = rng.randint(1, 4), rng.randint(1, 7)
        total = [sum(w for r, w in rows if i in r) for i in range(5)]
        repos = []
        for part in (rows[:cut], rows[cut:]):
            elsewhere = [t - sum(w for r, w in part if i in r) for i, t in enumerate(total)]
            tree = prefix_tree.build(prefix_tree.ordered(part), 5, s, elsewhere=elsewhere)
            repos.append({frozenset(k): n for k, n in tree.report(1)})
        merged = {k: n for k, n in flat.merge(*repos).items() if n >= s}
        assert merged == {frozenset(k): n for k, n in en.brute_force(rows, s)}


def test_three_rows_of_the_tree_example():
    rows = letters("ace", "bde", "abcd")
    want = {"ace": 1, "bde": 1, "abcd": 1, "e": 2, "bd": 2, "ac": 2}
    assert named(prefix_tree.mine(rows, 5, 1, order="given")) == want
    assert named(rowset.mine(rows, 5, 2)) == {k: n for k, n in want.items() if n == 2}


EIGHT = letters("ac", "bde", "abc", "ce", "abcd", "bd", "bde", "acde")


def test_suffix_matrix_of_eight_rows():
    want = [[4, 0, 5, 0, 0], [0, 5, 0, 5, 4], [3, 4, 4, 0, 0], [0, 0, 3, 0, 3], [2, 3, 2, 4, 0], [0, 2, 0, 3, 0], [0, 1, 0, 2, 2], [1, 0, 1, 1, 1]]
    assert rowset.suffix_matrix(EIGHT, 5).tolist() == want
    assert measure.result_sizes(EIGHT, 1)["frequent"] == 25 and measure.result_sizes(EIGHT, 2) == {"frequent": 17, "closed": 11, "maximal": 4}


def test_empty_meeting_only_ends_the_include_branch():
    for kernel in ("table", "list"):
        assert named(rowset.mine(letters("ab", "c", "a"), 3, 1, kernel=kernel)) == {"ab": 1, "c": 1, "a": 2}


def test_dropping_whole_sets_would_lose_one():
    assert named(prefix_tree.mine(letters("cdef", "bef"), 6, 2)) == {"ef": 2}


def test_tree_invariants_and_exact_supports():
    rng = random.Random(1)
    for _ in range(100):
        rows = [(tuple(sorted(rng.sample(range(8), rng.randint(1, 7)))), 1) for _ in range(7)]
        tree = prefix_tree.PrefixTree()
        for n, (codes, w) in enumerate(rows, 1):
            tree.add_row(codes, w)
            path, first = {0: ()}, {}
            for node, parent, items, supp in tree.as_rows():
                assert not path[parent] or max(items) < min(path[parent])  # codes fall along a path
                assert max(items) not in first.setdefault(parent, set())  # children differ in their highest code
                first[parent].add(max(items))
                path[node] = (*path[parent], *items)
                assert supp in (0, sum(set(path[node]) <= set(r) for r, _ in rows[:n]))
            assert {frozenset(prefix_tree.as_codes(s)): c for s, c in tree.sets()} == {frozenset(k): c for k, c in en.brute_force(rows[:n], 1)}
            stack = [tree.root]
            while stack:
                node = stack.pop()
                kids = node.kids.values()
                assert node.most == max([node.supp, *(k.most for k in kids)]) and node.below == sum(1 << c for c in {c for k in kids for c in prefix_tree.as_codes(k.part | k.below)})
                stack += kids
        assert len(tree) == len(tree.as_rows())


def test_small_sets_can_be_left_out():
    rng = random.Random(2)
    for _ in range(200):
        rows = [(tuple(sorted(rng.sample(range(7), rng.randint(0, 7)))), 1) for _ in range(7)]
        s, size = rng.randint(1, 3), rng.randint(1, 4)
        assert sets(prefix_tree.mine(rows, 7, s, min_size=size)) == [x for x in sets(en.brute_force(rows, s)) if len(x[0]) >= size]


def test_earlier_rows_cut_the_row_set_search():
    """Many rows over few items: each closed set is entered once, not once for every choice of rows that leads to it."""
    rng = random.Random(3)
    rows = [(tuple(sorted(rng.sample(range(8), rng.randint(3, 7)))), 1) for _ in range(200)]
    for kernel in ("table", "list"):
        assert sets(rowset.mine(rows, 8, 20, kernel=kernel, stats=(stats := {}))) == sets(flat.mine(rows, 20)) and stats["intersections"] < 60_000


@pytest.mark.parametrize("width", [1200])
def test_wide_rows_need_no_recursion(width):
    rows = [(tuple(range(width)), 1), (tuple(range(1, width)), 1), (tuple(range(0, width, 2)), 1)]
    assert sets(prefix_tree.mine(rows, width, 2)) == sets(rowset.mine(rows, width, 2)) == sets(flat.mine(rows, 2))


def test_edges():
    for name, found in all_methods([], 6, 1):
        assert found == [], name
    for rows in ([((0, 1), 1)], [((0, 1), 1)] * 3, letters("ab", "cd"), letters("ab", "ac", "a")):
        for s in (1, 2, 3, 4):
            for name, found in all_methods(rows, 6, s):
                assert sets(found) == sets(en.brute_force(rows, s)), (name, rows, s)


def test_measures():
    times = measure.kernel_times(EIGHT, 5, [1, 2], ["cumulative", "flat", "rowset_table"])
    assert all(r["status"] == "ok" for r in times) and {r["n_sets"] for r in times if r["min_support"] == 2} == {11}
    assert set(measure.ratio(times, "cumulative", "flat")) == {1, 2}
    assert measure.crossover([{"method": m, "min_support": s, "status": "ok", "wall_ms": t} for m, s, t in (("a", 1, 1), ("b", 1, 9), ("a", 2, 5), ("b", 2, 4))], "a", "b") == 1
    assert measure.matrix_memory(EIGHT, 5) == {"matrix_bytes": 320, "sparse_bytes": 368, "list_bytes": 184}
