"""Mixing sources to target weights by Pfair scheduling.

A source with weight w gets its block j (from 1) the window [floor((j-1)/w), ceil(j/w)): release and
deadline of a proportionate-progress schedule. In every slot the released block with the earliest
deadline runs. With weights that sum to 1 every block keeps its window, so at every slot each
source is within less than one block of its target share.

Targets are whole numbers k out of their sum, the period: weights that are given are taken as the exact fractions that
their digits say (3.3 is 33/10), brought to whole numbers. Without weights the targets are chosen here, as whole thousandths in proportion to
a power of the sources' sizes, at least one each (with more than half as many sources: parts of twice their number). Either way the schedule keeps its
bound against the targets, however long it runs: after each period every source has exactly its share. Only weights
whose period would exceed MOST_PERIOD are rounded to parts of that, by largest remainder and at least one; each period then
adds less than one block of difference from the weights as given.

The schedule is worked out for one period, by an SQL aggregate over the slots, and applied to all. A block's slot is
then arithmetic: (j-1) div k periods, and the place of block (j-1) mod k in the period. When a source has no block left
its slots stay free and are skipped when reading, so the others keep their proportions; the bound holds until then.

Rows are numbered within their source by common.numbered, over hash buckets of even size: a source
with a third of all rows is no single task's. The schedule table has at most MOST_PERIOD rows and is
broadcast; nothing else grows on the driver than the list of sources, at most MOST_SOURCES (more raise an error).

Defined results: a null source is a source of its own; sources without a given weight share the
default; repeated rows are rows like others; very long texts don't matter, as none is read; equal hashes of ids go by the other columns; rows keep all their columns; an empty table gives an
empty result.

Native: DataFrame and SQL functions only.
"""

from __future__ import annotations

from fractions import Fraction
from math import gcd, isqrt, lcm

from pyspark.sql import Column, DataFrame, SparkSession
from pyspark.sql import functions as F
from pyspark.sql.window import Window

from rowmeet.llm.common import apart, group_sizes, literal_rows, numbered, shuffle_width, written

PERIOD = 1000
BLOCK = 16
MOST_SOURCES = 2000
MOST_PERIOD = 20_000
#: Default weights are proportional to this power of a source's rows: large sources weigh less than in proportion.
POWER = 0.5


def by_largest_remainder(wanted: dict, period: int) -> dict:
    """Whole parts of the period in proportion to wanted, at least 1 each; ties to the earlier name."""
    whole = sum(wanted.values())
    exact = {s: (period - len(wanted)) * w / whole for s, w in wanted.items()}
    given = {s: 1 + int(exact[s]) for s in wanted}
    rest = period - sum(given.values())
    order = list(wanted)
    for s in sorted(order, key=lambda s: (int(exact[s]) - exact[s], order.index(s)))[:rest]:
        given[s] += 1
    return given


def shares(sizes: dict, weights: dict | None = None) -> dict:
    """Blocks in a period for every source; the period is their sum."""
    if len(sizes) > MOST_SOURCES:
        raise ValueError(f"more than {MOST_SOURCES} sources")
    order = sorted(sizes, key=lambda s: (s is not None, s))
    if not order:
        return {}
    if weights is None:
        return by_largest_remainder({s: float(sizes[s] ** POWER) for s in order}, max(PERIOD, 2 * len(order)))
    exact = {s: Fraction(str(weights.get(s, 1))) for s in order}
    if min(exact.values()) <= 0:
        raise ValueError("weights must be positive")
    scale = lcm(*(w.denominator for w in exact.values()))
    given = {s: int(w * scale) for s, w in exact.items()}
    shared = gcd(*given.values())
    given = {s: k // shared for s, k in given.items()}
    return given if sum(given.values()) <= MOST_PERIOD else by_largest_remainder(exact, MOST_PERIOD)


def schedule(spark: SparkSession, given: dict) -> DataFrame:
    """(source, place, slot) for one period: earliest deadline first among released blocks, as one SQL aggregate.

    The aggregate goes through stretches of slots, each an aggregate of its own, so that only a stretch's choices are copied as they grow.
    """
    order = sorted(given, key=lambda s: (s is not None, s))
    period = sum(given.values())
    k = F.lit([given[s] for s in order]).cast("array<bigint>")
    q = F.lit(period).cast("bigint")
    stretch = max(1, isqrt(period))

    def step(state: Column, slot: Column) -> Column:
        done, chosen = state["done"], state["chosen"]
        # Block done+1 of source i: release floor(done * q / k), deadline ceil((done + 1) * q / k), in whole numbers.
        offers = F.transform(done, lambda n, i: F.when(
            (n < F.get(k, i)) & (F.call_function("div", n * q, F.get(k, i)) <= slot),
            F.struct(F.call_function("div", (n + 1) * q + F.get(k, i) - 1, F.get(k, i)).alias("deadline"), i.cast("int").alias("i"))))
        best = F.array_min(offers)["i"]
        return F.struct(
            F.transform(done, lambda n, i: n + F.when(i == best, 1).otherwise(0).cast("bigint")).alias("done"),
            F.concat(chosen, F.array(best)).alias("chosen"))

    def stretch_step(state: Column, first: Column) -> Column:
        start = F.struct(state["done"].alias("done"), F.lit([]).cast("array<int>").alias("chosen"))
        end = F.aggregate(F.sequence(first, F.least(first + stretch, q) - 1), start, step)
        return F.aggregate(F.array(end), state, lambda before, e: F.struct(e["done"].alias("done"), F.concat(before["chosen"], F.array(e["chosen"])).alias("chosen")))

    start = F.struct(F.lit([0] * len(order)).cast("array<bigint>").alias("done"), F.lit([]).cast("array<array<int>>").alias("chosen"))
    firsts = F.sequence(F.lit(0).cast("bigint"), q - 1, F.lit(stretch).cast("bigint"))
    one = spark.range(1).select(F.flatten(F.aggregate(firsts, start, stretch_step, lambda x: x["chosen"])).alias("chosen"))
    slots = one.select(F.posexplode("chosen").alias("slot", "i"))
    place = F.row_number().over(Window.partitionBy("i").orderBy("slot")) - 1
    names = F.array(*[F.lit(s).cast("string") for s in order])
    return slots.where("i IS NOT NULL").select(F.get(names, F.col("i")).alias("source"), place.cast("long").alias("place"), F.col("slot").cast("long").alias("slot"))


def mixed(rows: DataFrame, sizes: dict, order: Column, weights: dict | None = None, block: int = BLOCK) -> DataFrame:
    """rows with block (from 1, within its source), slot and position (slot * block + place in the block).

    rows: a written table with a column `source`; order: a hash that fixes the order within a source.
    """
    spark = rows.sparkSession
    given = shares(sizes, weights)
    period = sum(given.values())
    if not given:
        return rows.select("*", *[F.lit(0).cast("long").alias(c) for c in ("block", "slot", "position")])
    ranked = numbered(rows, "source", sizes, [order, *[F.col(c) for c in rows.columns if c != "source"]], order, "_rank")
    kept = literal_rows(spark, given.items(), "_s string, _k long")
    plan = schedule(spark, given).select(F.col("source").alias("_p"), "place", F.col("slot").alias("_slot"))
    j = F.floor(F.col("_rank") / block).cast("long")
    found = ranked.join(F.broadcast(kept), F.col("source").eqNullSafe(F.col("_s"))).withColumn("_j", j)
    found = found.join(F.broadcast(plan), F.col("source").eqNullSafe(F.col("_p")) & (F.pmod("_j", "_k") == F.col("place")))
    slot = (F.floor(F.col("_j") / F.col("_k")) * period + F.col("_slot")).cast("long")
    return found.select(*rows.columns, (F.col("_j") + 1).alias("block"), slot.alias("slot"), (slot * block + F.pmod(F.col("_rank"), F.lit(block))).alias("position"))


def place_of(doc_id: Column) -> Column:
    """The hash by which rows of a source follow each other, from the id alone."""
    return F.conv(F.substring(F.md5(doc_id.cast("string")), 1, 10), 16, 10).cast("long")


def mix_documents(docs: DataFrame, weights: dict | None = None) -> DataFrame:
    """doc_id, source, block, slot and position of every document."""
    rows = written(docs.select(F.col("doc_id").cast("long"), F.col("source").cast("string")), "mix-rows")
    return mixed(rows, group_sizes(rows, "source"), F.coalesce(place_of(F.col("doc_id")), F.lit(0)), weights)


def in_mixed_order(docs: DataFrame, weights: dict | None = None) -> DataFrame:
    """The pipeline's stage: the same rows and columns, laid out by position over ordered range partitions.

    Repeated rows of one doc_id follow each other at the first of their positions.
    """
    places = mix_documents(docs, weights).groupBy(F.col("doc_id").alias("_id")).agg(F.min("position").alias("_position"))
    rows, names = apart(docs)
    full = rows.join(written(places, "mix-positions"), F.col(names["doc_id"]).cast("long").eqNullSafe(F.col("_id")))
    return full.repartitionByRange(shuffle_width(docs.sparkSession), "_position").sortWithinPartitions("_position").select(*rows.columns).toDF(*names)


def op9_mix_sources(spark: SparkSession, sf_dir: str) -> DataFrame:
    return mix_documents(spark.read.parquet(f"{sf_dir}/documents.parquet").select("doc_id", "source"))


OP9_SQL = f"""
WITH RECURSIVE sizes AS (SELECT source, count(*) AS n, greatest({PERIOD}, 2 * count(*) OVER ()) AS q FROM documents GROUP BY source),
wanted AS (SELECT source, q, (q - count(*) OVER ()) * (n ** {POWER}) / sum(n ** {POWER}) OVER () AS exact FROM sizes),
whole AS (SELECT source, q, 1 + floor(exact)::BIGINT AS k0, row_number() OVER (ORDER BY exact - floor(exact) DESC, source NULLS FIRST) AS nth FROM wanted),
given AS (SELECT source, q, k0 + CASE WHEN nth <= q - sum(k0) OVER () THEN 1 ELSE 0 END AS k FROM whole),
lists AS (SELECT list(k ORDER BY source NULLS FIRST) AS k, list(source ORDER BY source NULLS FIRST) AS names, any_value(q) AS q FROM given),
edf AS (
  SELECT -1 AS slot, list_transform(k, lambda x: 0::BIGINT) AS done, 0::BIGINT AS pick, k, q FROM lists
  UNION ALL
  SELECT slot + 1, list_transform(done, lambda n, i: n + CASE WHEN i = best THEN 1 ELSE 0 END), best, k, q
  FROM (SELECT slot, done, k, q, list_min(list_transform(
          list_filter(range(1, len(k) + 1), lambda i: done[i] < k[i] AND done[i] * q // k[i] <= slot + 1),
          lambda i: (((done[i] + 1) * q + k[i] - 1) // k[i]) * q + i)) % q AS best
        FROM edf WHERE slot < q - 1)
),
plan AS (SELECT names[pick] AS source, k[pick] AS k, q, slot, row_number() OVER (PARTITION BY pick ORDER BY slot) - 1 AS place
         FROM (SELECT e.slot, e.pick, e.k, e.q, l.names FROM edf e, lists l WHERE e.pick > 0)),
ranked AS (SELECT doc_id, source, row_number() OVER (PARTITION BY source ORDER BY ('0x' || substr(md5(doc_id::VARCHAR), 1, 10))::BIGINT, doc_id) - 1 AS rank FROM documents),
blocks AS (SELECT r.*, r.rank // {BLOCK} AS j FROM ranked r)
SELECT b.doc_id, b.source, b.j + 1 AS block, b.j // p.k * p.q + p.slot AS slot, (b.j // p.k * p.q + p.slot) * {BLOCK} + b.rank % {BLOCK} AS position
FROM blocks b JOIN plan p ON b.source IS NOT DISTINCT FROM p.source AND b.j % p.k = p.place
"""
