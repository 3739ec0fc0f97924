"""What only larger tables show: results at other sizes, and how much a task holds."""

import random
from itertools import combinations

import numpy as np
import pyarrow as pa
import pytest
from oracle import connect, same

from rowmeet.kernels import enumerators as en
from rowmeet.model import TransactionDB
from rowmeet.operators import baselines, miners, notions, results
from rowmeet.plans import catalog


def coded(rows):
    return pa.table({"items": pa.array([list(r) for r, _ in rows], pa.list_(pa.int32())), "weight": pa.array([w for _, w in rows], pa.int64())})


def mined(rows, s, method, groups=3, **options):
    kernel, whole = miners.kernel_of(method, options), method not in miners.FREQUENT
    tables = [t for g in range(groups) for t in miners.mine_group(coded(rows), g, groups, "prefix_class", kernel, s, 1, whole)]
    return sorted((tuple(r["items"]), r["support"]) for r in pa.concat_tables(tables).to_pylist())


@pytest.mark.parametrize("name", ["levelwise_orders_brand", "fpgrowth_orders_brand", "vertical_orders_brand"])
def test_sets_of_five_brands_are_not_asked_for(spark, tmp_path, name):
    spark.createDataFrame([(p, f"Brand#{p}") for p in range(5)], "p_partkey long, p_brand string").write.parquet(f"{tmp_path}/part.parquet")
    spark.createDataFrame([(o, p) for o in range(60) for p in range(5)], "l_orderkey long, l_partkey long").write.parquet(f"{tmp_path}/lineitem.parquet")
    assert same(catalog.QUERIES[name](spark, str(tmp_path)), catalog.SQL[name], connect(str(tmp_path))) == 30


def test_levelwise_sets_of_any_number_of_brands(spark, tmp_path):
    """Six brands in 60 orders, and two of them with a seventh in 59."""
    spark.createDataFrame([(p, f"Brand#{p}") for p in range(7)], "p_partkey long, p_brand string").write.parquet(f"{tmp_path}/part.parquet")
    lines = [(o, p) for o in range(60) for p in range(6)] + [(o, p) for o in range(60, 119) for p in (0, 5, 6)]
    spark.createDataFrame(lines, "l_orderkey long, l_partkey long").write.parquet(f"{tmp_path}/lineitem.parquet")
    found = catalog.QUERIES["levelwise_orders_brand"](spark, str(tmp_path))
    assert same(found, catalog.SQL["levelwise_orders_brand"], connect(str(tmp_path))) == 63
    want = {"|".join(f"Brand#{p}" for p in s): 119 if set(s) <= {0, 5} else 60 for k in range(1, 7) for s in combinations(range(6), k)}
    assert {r["itemset"]: r["support"] for r in found.collect()} == want


@pytest.mark.parametrize(("method", "options"), [
    ("cumulative", {}), ("cumulative", {"eliminate": False}), ("cumulative", {"merge": "two_tree"}), ("cumulative", {"order": "desc_size"}), ("rowset", {}), ("closure_ext", {}), ("vertical", {}), ("horizontal", {})])
def test_owned_codes_one_at_a_time(method, options):
    chance = random.Random(7)
    for _ in range(40):
        some = {tuple(sorted({chance.randrange(most) for _ in range(chance.randint(1, 8))})): chance.randint(1, 3) for most in [chance.choice([4, 9, 300])] for _ in range(6)}
        rows, s = list(some.items()), chance.randint(1, 4)
        want = en.mine_vertical(rows, s) if method in miners.FREQUENT else en.brute_force(rows, s)
        assert mined(rows, s, method, **options) == sorted(want)


def test_a_kernel_gets_the_rows_of_one_code():
    rows = [((0, 10), 1), ((0, 10, 11), 1), ((1, 10), 1), ((1, 10, 12), 1), ((10, 11, 12), 1)]
    seen = []

    def kernel(part, n, s, own, seeds):
        seen.append((len(part), n))
        return []

    list(miners.mine_group(coded(rows), 0, 1, "prefix_class", kernel, 2, 1))
    assert max(n for _, n in seen[:2]) == 2  # of the rarest codes' two rows only what both have


def test_weights_by_their_digits():
    chance = random.Random(3)
    weights = [chance.randint(1, 300) for _ in range(70)]
    weigh = en.Weigher(weights)
    for _ in range(50):
        cover = chance.getrandbits(70)
        assert weigh(cover) == sum(w for k, w in enumerate(weights) if cover >> k & 1)


def test_vertical_sets_of_bounded_size():
    rows = [((0, 1, 2, 3, 4), 2), ((0, 1, 2), 1)]
    for perfect in (False, True):
        assert sorted(s for s, _ in en.mine_vertical(rows, 2, perfect_extensions=perfect, max_size=2)) == sorted(s for k in (1, 2) for s in combinations(range(5), k))


def test_pairs_of_traits_are_read_from_customers(spark, tmp_path):
    rows = [(1, 3, "AUTO", -5.0), (2, 3, "AUTO", -1.0), (3, 4, "AUTO", 2.0), (4, 3, "WOOD", 0.0), (5, 4, None, 1.0)]
    spark.createDataFrame(rows, "c_custkey long, c_nationkey int, c_mktsegment string, c_acctbal double").write.parquet(f"{tmp_path}/customer.parquet")
    found = {r["itemset"]: r["closed"] for r in catalog.QUERIES["closed_tests_eight"](spark, str(tmp_path)).collect()}
    assert found == {"AUTO|nation:3": False, "AUTO|owes": False, "nation:3|owes": False, "AUTO|nation:4": True, "WOOD|nation:3": True}


def test_sets_meet_by_numbers(spark):
    repos = [(0, [1, 2, 3], 2), (0, [2], 3), (1, [2, 3, 4], 1), (1, [5], 1)]
    merged = miners.merge_repositories(spark.createDataFrame(repos, "part int, items array<int>, support long"))
    assert "array_intersect" not in merged._jdf.queryExecution().toString()  # no set is repeated beside another
    assert {tuple(r["items"]): r["support"] for r in merged.collect()} == {(1, 2, 3): 2, (2,): 4, (2, 3, 4): 1, (5,): 1, (2, 3): 3}


def test_turned_kernel():
    chance = random.Random(5)
    for _ in range(40):
        some = {tuple(sorted({chance.randrange(9) for _ in range(chance.randint(1, 6))})): chance.randint(1, 3) for _ in range(7)}
        rows, s = list(some.items()), chance.randint(1, 4)
        assert mined(rows, s, "turned") == sorted(en.brute_force(rows, s))


@pytest.mark.parametrize("method", ["dfs", "fpgrowth", "levelwise"])
def test_long_rows_are_enumerated_from_the_other_side(spark, method):
    """40 items in three rows: 2^40 subsets, and one closed set of them."""
    cells = [(t, f"i{i:02d}{t if i > 39 else ''}") for t in range(4) for i in range(44) if t < 3 or i < 2 or i > 39]
    cells += [(t, f"p{t}{u}") for t in range(4) for u in range(4) if t != u] + [(u, f"p{t}{u}") for t in range(4) for u in range(4) if t != u]
    db = TransactionDB.from_long(spark.createDataFrame(cells, "tid long, item string")).stored()
    run = {"dfs": baselines.mine_dfs_closed, "fpgrowth": baselines.mine_fpgrowth_closed, "levelwise": baselines.mine_levelwise_closed}[method]
    assert sorted((r["size"], r["support"]) for r in run(db, 3).collect()) == [(2, 4), (40, 3)]


def test_codes_counted_by_lines_of_bits():
    chance = random.Random(11)
    for _ in range(60):
        n = chance.choice([5, 64, 200])
        held = [sorted(chance.sample(range(n), chance.randint(1, n))) for _ in range(7)]
        lines = miners.row_lines(np.concatenate([np.array(h) for h in held]), np.cumsum([len(h) for h in held]), n)
        rows, least = np.array(sorted(chance.sample(range(7), 4))), chance.randint(1, 12)
        weights = np.array([chance.randint(1, 5) for _ in rows])
        if lines is not None:
            want = [c for c in range(n) if sum(w for k, w in zip(rows, weights, strict=True) if c in held[k]) >= least]
            assert miners.held_often(lines, rows, weights, int(weights.sum()), least).tolist() == want


def test_kernels_see_classes_of_a_part(monkeypatch):
    """300 items in the same three rows of a part are one for the kernel, whatever other rows they have."""
    seen = []
    plain = miners.plain_kernel

    def watched(method, options):
        kernel = plain(method, options)
        return lambda rows, m, s, own, seeds: seen.append(m) or kernel(rows, m, s, own, seeds)

    monkeypatch.setattr(miners, "plain_kernel", watched)
    rows = [((0, *range(1, 300)), 1), ((0, *range(1, 300)), 2), ((0, *range(1, 300), 300), 1), (tuple(range(1, 300)), 1), ((299, 300), 1)]
    found = mined(rows, 3, "cumulative")
    assert found == [(tuple(range(300)), 4), (tuple(range(1, 300)), 5), ((299,), 6)]
    assert max(seen) <= 4
    assert mined(rows, 3, "cumulative", min_size=2) == found[:2]


@pytest.mark.parametrize("kernel", ["table", "list", "sparse"])
def test_row_sets_are_enumerated_of_few_rows(monkeypatch, kernel):
    """However many rows have a code: parts are cut by further codes until their rows are few."""
    seen = []
    plain = miners.plain_kernel

    def watched(method, options):
        mine = plain(method, options)
        return lambda rows, m, s, own, seeds: (method == "rowset" and seen.append(len(rows))) or mine(rows, m, s, own, seeds)

    monkeypatch.setattr(miners, "plain_kernel", watched)
    chance = random.Random(13)
    some = {tuple(sorted({chance.randrange(14) for _ in range(chance.randint(1, 9))} | ({3} if chance.random() < 0.9 else set()))): chance.randint(1, 3) for _ in range(300)}
    for s in (1, 3, 20, 90):
        assert mined(list(some.items()), s, "rowset", kernel=kernel) == mined(list(some.items()), s, "closure_ext")
    assert max(seen) <= 32


def test_parts_of_any_size_by_brute_force(monkeypatch):
    chance = random.Random(17)
    for _ in range(60):
        monkeypatch.setattr(miners, "PART_ROWS", chance.choice([1, 2, 4]))
        some = {tuple(sorted({chance.randrange(7) for _ in range(chance.randint(1, 6))})): chance.randint(1, 3) for _ in range(8)}
        rows, s = list(some.items()), chance.randint(1, 5)
        assert mined(rows, s, "rowset") == sorted(en.brute_force(rows, s))


def test_many_rows_are_dealt_by_codes(spark, monkeypatch):
    db = TransactionDB.from_long(spark.createDataFrame([(t, f"{t * i % 7}") for t in range(9) for i in range(1 + t % 4)], "tid long, item string")).stored()
    rows = lambda: sorted((r["items"], r["support"]) for r in miners.mine_rowset(db, 2).select("items", "support").collect())
    few, splits, run = rows(), [], miners.run_split
    monkeypatch.setattr(miners, "FEW_ROWS", 3)
    monkeypatch.setattr(miners, "run_split", lambda coded, method, split, *more: splits.append(split) or run(coded, method, split, *more))
    assert rows() == few and splits == ["prefix_class"]


def plan_of(df):
    return df._jdf.queryExecution().toString()


def test_sets_meet_rows_and_sets_by_their_numbers(spark):
    """What is long, a set or an antecedent, is no key of a shuffle and isn't repeated beside another."""
    db = TransactionDB.from_long(spark.createDataFrame([(t, i) for t, items in enumerate(["abcd", "abc", "abd", "acd"]) for i in items], "tid long, item string")).stored()
    closed = miners.mine_cumulative(db, 1)
    covers, most, rules = notions.closed_row_sets(closed, db), notions.maximal(closed), results.rules(closed, 0.5, 4)
    assert "hashpartitioning(key" not in plan_of(covers) and "array_except" not in plan_of(most)
    assert "hashpartitioning(antecedent" not in plan_of(rules) and "hashpartitioning(items" not in plan_of(rules)
    assert {tuple(r["tids"]): (r["support"], r["n_items"]) for r in covers.collect()}[(0, 1, 2)] == (3, 2)
    assert ["".join(r["items"]) for r in most.collect()] == ["abcd"]
    found = {("".join(r["antecedent"]), r["consequent"]): (r["support"], r["confidence"]) for r in rules.collect()}
    assert found[("abc", "d")] == (1, 0.5) and found[("b", "a")] == (3, 1.0) and found[("a", "b")] == (3, 0.75) and found[("bc", "a")] == (2, 1.0)
    sets = spark.createDataFrame([(["b"],), (["b", "d"],), (["x"],)], "items array<string>")
    assert {tuple(r["items"]): r["support"] for r in notions.support_from_closed(sets, closed).collect()} == {("b",): 3, ("b", "d"): 2, ("x",): None}


def test_what_a_kernel_finds_is_not_broadcast(spark):
    """Its size isn't known before it is written: Spark would take it for that of the list of groups."""
    db = TransactionDB.from_long(spark.createDataFrame([(t, f"{t * i % 7}") for t in range(9) for i in range(9)], "tid long, item string")).stored()
    plan = plan_of(miners.mine_cumulative(db, 2))
    assert "MapInArrow" not in plan and "hashpartitioning(_codes" not in plan
