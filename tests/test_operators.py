"""The DataFrame layer: conventions, errors, splits, SQL functions, sources, streams."""

import random
from collections import Counter

import pytest
from pyspark.sql import functions as F

from rowmeet.functions import sqlfuncs
from rowmeet.kernels import enumerators as en
from rowmeet.model import TransactionDB
from rowmeet.operators import baselines, miners, notions, prepare, results
from rowmeet.plans import measure, planner, workloads
from rowmeet.sources import transactions
from rowmeet.streaming import repository


def found(df):
    return {"".join(r["items"]): r["support"] for r in df.collect()}


@pytest.fixture(scope="module")
def eight(spark):
    return workloads.literal(spark, workloads.EIGHT_ROWS).stored()


WANT = {"abc": 2, "ac": 4, "acd": 2, "b": 5, "bd": 4, "bde": 2, "c": 5, "ce": 2, "d": 5, "de": 3, "e": 4}


@pytest.mark.parametrize("method", ["cumulative", "rowset_table", "rowset_list", "rowset_original", "flat", "closure_ext", "fpgrowth", "levelwise", "vertical", "horizontal", "auto"])
def test_facade(eight, method):
    assert found(miners.mine(eight, 2, algorithm=method)) == WANT


def test_splits_and_targets(eight):
    for split in ("none", "prefix_class", "partition_merge"):
        assert found(miners.mine_cumulative(eight, 2, split=split, groups=3)) == WANT
    assert set(found(miners.mine(eight, 2, "maximal", "cumulative"))) == {"abc", "acd", "bde", "ce"}
    assert miners.mine(eight, 2, "frequent", "cumulative").count() == 17
    assert miners.mine(eight, 3, "closed_rows", "cumulative").count() == 7
    assert found(miners.mine(eight, 2, algorithm="cumulative", must_contain=["a"])) == {k: n for k, n in WANT.items() if "a" in k}


def test_splits_of_row_sets(eight, monkeypatch):
    for options in ({"split": "prefix_class"}, {"split": "prefix_class", "kernel": "list"}, {"split_depth": 2, "groups": 5}, {"kernel": "sparse"}, {"split": "none"}, {"containment": "repository", "top": "linked"}):
        assert found(miners.mine_rowset(eight, 2, **options)) == WANT
    for wrong in (lambda: miners.mine_cumulative(eight, 2, split="first_row"), lambda: miners.mine_rowset(eight, 2, split="partition_merge"), lambda: miners.mine_rowset(eight, 2, split="first_row", containment="repository")):
        with pytest.raises(ValueError):
            wrong()
    # A database too large for every task is dealt by rows, and one whose groups would be too large is refused.
    monkeypatch.setattr(miners, "BROADCAST_CELLS", 3)
    assert found(miners.mine_rowset(eight, 2)) == found(miners.mine_cumulative(eight, 2)) == found(miners.mine_cumulative(eight, 2, split="partition_merge", groups=3)) == WANT
    with pytest.raises(ValueError, match="prefix_class"):
        miners.mine_rowset(eight, 2, split="first_row")
    monkeypatch.setattr(miners, "MOST_CELLS", 3)
    with pytest.raises(ValueError, match="partition_merge"):
        miners.mine_cumulative(eight, 2)


def test_orientation(spark, eight):
    for orientation in ("rows", "items", "auto"):
        assert found(miners.mine(eight, 2, orientation=orientation)) == WANT
    rng = random.Random(9)
    rows = [(k, i) for k in range(30) for i in [*rng.sample("abcdefg", rng.randint(0, 6)), None]] + [(k, i) for k in (30, 31, 32) for i in "abc"]
    db = TransactionDB.from_long(spark.createDataFrame(rows, "tid long, item string")).stored()
    want = found(miners.mine(db, 4, orientation="rows"))
    assert want and found(miners.mine(db, 4, orientation="auto")) == want and miners.plan_for(db, 4).orientation == "items"
    with pytest.raises(ValueError):
        miners.mine(eight, 2, orientation="sideways")


def test_measures_stay_those_of_the_whole_database(eight):
    rows = {"".join(r["items"]): (r["support"], r["rel_support"]) for r in miners.mine(eight, 2, algorithm="cumulative", must_contain=["a", "c"]).collect()}
    assert rows["ac"] == (4, 0.5) and miners.mine(eight, 0.5, algorithm="cumulative", must_contain=["a", "c"]).count() == 1


def test_items_that_look_like_separators(spark):
    db = TransactionDB.from_long(spark.createDataFrame([(1, "a\x1fb"), (2, "a"), (2, "b"), (3, 'a","b'), (3, "|")], "tid long, item string")).stored()
    sets = spark.createDataFrame([(["a\x1fb"],), (["a", "b"],), (['a","b'],)], "items array<string>")
    assert {tuple(r["items"]): r["tids"] for r in notions.cover(sets, db).collect()} == {("a\x1fb",): [1], ("a", "b"): [2], ('a","b',): [3]}


def test_suffix_counts_over_many_stretches(spark, monkeypatch):
    monkeypatch.setattr(prepare, "STRETCHES", 7)
    rng = random.Random(4)
    cells = [(k, i) for k in range(100) for i in "abc" if i == "a" or rng.random() < 0.4]
    db = TransactionDB.from_long(spark.createDataFrame(cells, "tid long, item string")).stored()
    got = {(r["tid"], r["item"]): r["rem"] for r in prepare.suffix_matrix(db, prepare.number_rows(db)).collect()}
    assert got == {(k, i): sum(j == i and n >= k for n, j in cells) for k, i in cells}
    empty = TransactionDB.from_long(spark.createDataFrame([], "tid long, item string")).stored()
    assert prepare.suffix_matrix(empty, prepare.number_rows(empty)).count() == 0


def test_first_rows_and_approximate_counts(eight):
    assert {r["tid"] for r in prepare.take_rows(eight, 3).cells.collect()} == {1, 2, 3}
    about = prepare.approximate_shape(eight).first()
    assert (about["rows"], about["items"]) == (8, 5)
    assert prepare.frequency_map(eight, 5).first()["counts"] == {"b": 5, "c": 5, "d": 5}


def test_plans(spark, eight):
    assert miners.plan_for(eight, 2).method == "cumulative" and planner.plan(1_000_000, 25, 60).method == "closure_ext"
    assert planner.plan(64, 10_000, 3, "rowset_table").split == "first_row"
    with pytest.raises(ValueError):
        planner.plan(1, 1, 1, "nothing")


def test_thresholds(eight):
    assert found(miners.mine(eight, 0.25, algorithm="cumulative")) == WANT
    assert found(miners.mine(eight, 9, algorithm="cumulative")) == {}
    for bad in (0, -1, 0.0, 1.5):
        with pytest.raises(ValueError):
            miners.mine(eight, bad, algorithm="cumulative")


def test_empty_rows_null_items_and_repeats(spark):
    df = spark.createDataFrame([(1, "a"), (1, "a"), (1, None), (2, None), (3, "a"), (3, "b")], "tid int, item string")
    db = TransactionDB.from_long(df).stored()
    assert db.n() == 3 and found(miners.mine_cumulative(db, 1)) == {"a": 2, "ab": 1}
    assert found(miners.mine_cumulative(db, 1, include_empty=True)) == {"a": 2, "ab": 1, "": 3}
    with pytest.raises(Exception, match="TID_NULL"):
        TransactionDB.from_long(spark.createDataFrame([(None, "a")], "tid int, item string")).n()
    with pytest.raises(ValueError):
        TransactionDB.from_long(df, "nothing")
    empty = TransactionDB.from_long(df.limit(0)).stored()
    assert found(miners.mine_cumulative(empty, 1)) == {} == found(miners.mine_rowset(empty, 1)) == found(baselines.mine_flat(empty, 1))


def test_random_databases_through_spark(spark):
    rng = random.Random(7)
    for _ in range(3):
        rows = {k: rng.sample("abcdefg", rng.randint(0, 6)) for k in range(9)}
        db = TransactionDB.from_long(spark.createDataFrame([(k, i) for k, r in rows.items() for i in [*r, None]], "tid long, item string")).stored()
        want = {"".join("abcdefg"[c] for c in s): n for s, n in en.brute_force([(tuple("abcdefg".index(i) for i in sorted(r)), 1) for r in rows.values()], 2)}
        for df in (miners.mine_cumulative(db, 2), miners.mine_cumulative(db, 2, fold=False, split="partition_merge", groups=4), miners.mine_rowset(db, 2), baselines.mine_flat(db, 2)):
            assert found(df) == want


def test_transposition_is_a_bijection(eight):
    closed = miners.mine_cumulative(eight, 1)
    rows = notions.closed_row_sets(closed, eight)
    other = miners.mine_cumulative(prepare.transpose(eight).stored(), 1)
    assert {tuple(map(str, r["tids"])) for r in rows.collect()} == {tuple(r["items"]) for r in other.collect()}


def test_galois_conventions(spark, eight):
    sets = spark.createDataFrame([([],), (["a", "c"],), (["b", "z"],)], "items array<string>")
    assert {tuple(r["items"]): r["support"] for r in notions.support(sets, eight).collect()} == {(): 8, ("a", "c"): 4, ("b", "z"): 0}
    rows = spark.createDataFrame([([],), ([2, 7],), ([1, 2],)], "tids array<long>")
    assert {tuple(r["tids"]): "".join(r["items"]) for r in notions.galois_g(rows, eight).collect()} == {(): "abcde", (2, 7): "bde", (1, 2): ""}


def test_results(eight):
    closed = miners.mine_cumulative(eight, 1).cache()
    assert results.top_k(closed, 2).count() == 2 and found(results.select_sets(closed, 3, 3, ["a"], ["d"])) == {"abc": 2}
    rules = {("".join(r["antecedent"]), r["consequent"]): (r["support"], round(r["confidence"], 3)) for r in results.rules(closed, 0.8, 8).collect()}
    assert rules["a", "c"] == (4, 1.0)


def test_rules_of_very_large_sets(spark):
    items = [f"i{n:04d}" for n in range(1100)]
    closed = spark.createDataFrame([(items, 3), (items[:2], 4)], "items array<string>, support long")
    rows = results.rules(closed, 0.0, 8).collect()
    assert Counter(len(r["antecedent"]) for r in rows) == {1099: 1100, 1: 2} and {r["consequent"] for r in rows} == set(items)


def test_cluster_counters(spark):
    cost = measure.spark_counters(spark, lambda: spark.range(100_000).groupBy((F.col("id") % 1000).alias("k")).count())
    assert cost["rows"] == 1000 and cost["tasks"] > 1 and cost["shuffle_bytes"] > 1000 and cost["spill_bytes"] == 0 and cost["skew"] >= 1
    assert measure.spark_counters(spark, lambda: spark.range(10))["shuffle_bytes"] < cost["shuffle_bytes"]


def test_results_compared(eight):
    low, high = (miners.mine_cumulative(eight, s).cache() for s in (2, 4))
    assert found(results.in_both(low, high)) == found(high) == {k: n for k, n in WANT.items() if n >= 4}
    assert found(results.only_in(low, high)) == {k: n for k, n in WANT.items() if n < 4}
    assert [tuple(r) for r in results.support_steps(low).orderBy("support").collect()] == [(2, 4, None, 1), (3, 1, 4, 3), (4, 3, 1, 3), (5, 3, 3, None)]


def test_only_own_tables_are_cleared(spark, tmp_path):
    from rowmeet import storage

    other = storage.shared_dir(spark).rstrip("/") + "/rowmeet/another-application/t"
    spark.range(3).write.mode("overwrite").parquet(other)
    assert storage.shared_path(spark, "x").startswith(storage.own_dir(spark)) and storage.own_dir(spark) not in other
    assert spark.read.parquet(other).count() == 3


def test_sql_functions(spark, eight):
    sqlfuncs.register(spark)
    eight.incidence.groupBy("tid").agg(F.collect_list("item").alias("items")).select("items").createOrReplaceTempView("eight_rows")
    assert {"".join(r["items"]): r["support"] for r in spark.sql("SELECT * FROM closed_sets(TABLE(eight_rows) WITH SINGLE PARTITION, 2)").collect()} == WANT
    assert spark.sql("SELECT * FROM subsets(array('a', 'b', 'c'), 2)").count() == 6
    assert spark.sql("SELECT intersect_agg(items) AS i FROM eight_rows WHERE array_contains(items, 'a')").first()["i"] == ["a", "c"]
    assert spark.sql("SELECT rowmeet_support(items, array('a', 'c')) AS n, rowmeet_support(items, array('z')) AS none FROM eight_rows").first() == (4, 0)


def test_sources_and_sinks(spark, eight, tmp_path):
    (tmp_path / "in.txt").write_text("a c\nb d e\n a  b c\n\nc e\n")
    assert found(miners.mine_cumulative(transactions.read_transactions(spark, str(tmp_path / "in.txt"), "lines").stored(), 2)) == {"ac": 2, "b": 2, "c": 3, "e": 2}
    eight.cells.write.parquet(str(tmp_path / "cells"))
    sets = miners.mine_cumulative(transactions.read_transactions(spark, str(tmp_path / "cells")), 2)
    transactions.write_sets(sets, str(tmp_path / "out"))
    transactions.write_sets(sets, str(tmp_path / "text"), "text")
    assert spark.read.parquet(str(tmp_path / "out")).count() == 11 and spark.read.text(str(tmp_path / "text")).count() == 11
    matrix = spark.createDataFrame([(1, [0.3, -0.3, 0.19]), (2, [0.3, 0.1, -0.21])], "id int, v array<float>")
    assert sorted(tuple(r) for r in transactions.from_matrix(matrix, "id", "v").incidence.collect()) == [(1, "0+"), (1, "1-"), (2, "0+"), (2, "2-")]


def test_stream_equals_batch(spark, tmp_path):
    rows = [(k, f"2024-01-{1 + k // 6:02d} 0{k % 6}:00:00", k % 3, "click" if k % 2 else "view", 0.0, '{"k": %d}' % (k % 4)) for k in range(48)]
    events = spark.createDataFrame(rows, "event_id long, ts string, user_id long, event_type string, value double, props string").withColumn("ts", F.to_timestamp("ts"))
    for n, at in enumerate((0, 20, 31)):  # uneven batches, in order of time
        events.where((F.col("event_id") >= at) & (F.col("event_id") < (20, 31, 48)[n])).coalesce(1).write.mode("append").parquet(str(tmp_path / "in"))
    stream = spark.readStream.schema(repository.EVENTS).option("maxFilesPerTrigger", 1).parquet(str(tmp_path / "in"))
    repo = repository.Repository(spark)
    repo.follow(repository.window_rows(stream)).awaitTermination()
    final = repository.window_rows(events).where(F.col("end") <= F.lit("2024-01-07 05:00:00").cast("timestamp"))
    batch = miners.mine_cumulative(TransactionDB.from_arrays(final.select(F.monotonically_increasing_id().alias("tid"), "items")).stored(), 1)
    assert found(repo.sets()) == found(batch) and found(batch)
    before = repo.versions()
    repo.take_in(final.select("items"), before[-1])  # a repeated batch changes nothing
    assert repo.versions() == before and found(repo.sets()) == found(batch)


def test_a_repository_that_grows_too_large_is_refused_again(spark):
    rows = spark.createDataFrame([(["a", "b"],), (["b", "c"],), (["a", "c"],)], "items array<string>")
    repo = repository.Repository(spark, most_sets=3)
    for _ in range(2):  # not taken for done at a restart
        with pytest.raises(RuntimeError, match="REPOSITORY_TOO_LARGE"):
            repo.take_in(rows, 0)
        assert repo.versions() == []
    repo.take_in(rows.limit(1), 0)
    assert repo.versions() == [0]


def test_late_events_are_dropped_and_counted(spark, tmp_path):
    events = [(1, "2024-01-01 00:00:00"), (2, "2024-01-05 00:00:00"), (5, "2024-01-06 00:00:00"), (3, "2024-01-01 01:00:00"), (4, "2024-01-12 00:00:00")]
    for event, ts in events:
        one = spark.createDataFrame([(event, ts, 1, "view", 0.0, '{"k": %d}' % event)], "event_id long, ts string, user_id long, event_type string, value double, props string")
        one.withColumn("ts", F.to_timestamp("ts")).coalesce(1).write.mode("append").parquet(str(tmp_path / "in"))
    stream = spark.readStream.schema(repository.EVENTS).option("maxFilesPerTrigger", 1).parquet(str(tmp_path / "in"))
    repo = repository.Repository(spark)
    query = repo.follow(repository.window_rows(stream))
    query.awaitTermination()
    assert repository.late_rows(query) == 1 and found(repo.sets()) == {"view:1": 1, "view:2": 1, "view:5": 1}


def test_keyed_state_equals_the_repository(spark, tmp_path):
    rng = random.Random(6)
    rows = [(k, f"2024-01-0{1 + k // 20} 00:00:{k % 20:02d}", k % 7, rng.choice(["view", "click", "buy"]), 0.0, '{"k": %d}' % rng.randint(0, 2)) for k in range(60)]
    events = spark.createDataFrame(rows, "event_id long, ts string, user_id long, event_type string, value double, props string").withColumn("ts", F.to_timestamp("ts"))
    for low in (0, 25, 45):
        events.where((F.col("event_id") >= low) & (F.col("event_id") < {0: 25, 25: 45, 45: 60}[low])).coalesce(1).write.mode("append").parquet(str(tmp_path / "in"))
    stream = spark.readStream.schema(repository.EVENTS).option("maxFilesPerTrigger", 1).parquet(str(tmp_path / "in"))
    found_sets = repository.follow_keyed(repository.window_rows(stream), classes=4)
    final = repository.window_rows(events).where(F.col("end") <= F.lit("2024-01-02 00:00:19").cast("timestamp"))
    batch = miners.mine_cumulative(TransactionDB.from_arrays(final.select(F.monotonically_increasing_id().alias("tid"), "items")).stored(), 1)
    assert found(found_sets) == found(batch) and found(batch)


def test_panes_merge(spark):
    panes = [spark.createDataFrame([(sorted(s), n) for s, n in part], "items array<string>, support long") for part in ([("ab", 2)], [("bc", 1)], [("ac", 3)])]
    assert found(repository.merged(panes)) == {"ab": 2, "bc": 1, "ac": 3, "a": 5, "b": 3, "c": 4}
