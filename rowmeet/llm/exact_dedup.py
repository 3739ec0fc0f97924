"""Exact duplicates by an extendible-hash index on shared files.

Texts are equal when identical after lower-casing A-Z. The digest of that text is the hash key of
an extendible-hash index: a directory of 2^depth entries, indexed by the leading key bits, points
to buckets; while a bucket holds more distinct keys than its capacity, it is split on the next bit
and the directory doubles where the bucket was as deep as the directory. Owner tasks then take
ranges of buckets, which are ranges of keys, in key order, compare the bytes of texts with equal keys, chain texts
that differ in spite of an equal key, and write their entries to index files in the shared folder. The directory
is stored beside them, so that an index can be opened again and probed with other documents.

Scale: a scan task collapses equal texts of a batch before the shuffle, so of a text with a third
of all rows each batch sends one copy; members travel as ids. The driver sees only the histogram
of key prefixes (at most 2^22 counts, more rows a bucket beyond that), never keys or fingerprints.
An owner holds the chain of one key at a time. Copies of one text in many batches meet in
one owner as one row a batch; sums over them are pre-aggregated, and the join that gives every
member its result has plain exchanges on both sides, so that AQE can split a hot key.

Defined results: a null text counts as empty; empty texts are equal to each other; of equal texts
the largest doc_id stays; repeated rows (equal doc_id and text) are equal texts like any others and
each gets a row, of which all with the largest doc_id carry kept = true; a null doc_id sorts
below all others; an empty table gives an empty result; very long texts are compared whole; other columns are not read
and may have any name.
"""

from __future__ import annotations

import hashlib
import math
from collections.abc import Iterator

import numpy as np
import pyarrow as pa
from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F

from rowmeet.llm.common import apart, ascii_lower, literal_rows, shared_path, shuffle_width, written

#: Bits of the digest that make the index key; positive as a signed long.
KEY_BITS = 60
MOST_DEPTH = 22
LEAST_CAPACITY = 1024

_FOLD = bytes(range(65)) + bytes(range(97, 123)) + bytes(range(91, 256))

REPS = "key long, digest string, body binary, member array<long>"
ENTRIES = "bucket int, key long, chain int, digest string, member array<long>"


def build_directory(prefix_counts: dict[int, int], depth: int, capacity: int) -> np.ndarray:
    """Directory entry -> bucket number, by doubling.

    prefix_counts: distinct keys by their leading `depth` bits. Starts with one bucket of depth 0
    and splits overfull buckets until each holds at most capacity keys or has the histogram's depth.
    The directory has 2^(depth of the deepest bucket) entries.
    """
    leaf = np.zeros(1 << depth, dtype=np.int64)
    for prefix, n in prefix_counts.items():
        leaf[prefix] = n
    totals = np.concatenate([[0], np.cumsum(leaf)])
    global_depth, done, todo = 0, [], [(0, 0)]  # (local depth, prefix)
    while todo:
        local, prefix = todo.pop()
        width = depth - local
        held = totals[(prefix + 1) << width] - totals[prefix << width]
        if held > capacity and local < depth:
            todo += [(local + 1, 2 * prefix + 1), (local + 1, 2 * prefix)]
            global_depth = max(global_depth, local + 1)  # the directory doubles
        else:
            done.append((local, prefix))
    directory = np.zeros(1 << global_depth, dtype=np.int32)
    for bucket, (local, prefix) in enumerate(sorted(done, key=lambda x: x[1] << (depth - x[0]))):
        span = global_depth - local
        directory[prefix << span : (prefix + 1) << span] = bucket
    return directory


def _collapse(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
    """Equal texts of a batch become one row with the ids of its members."""
    for batch in batches:
        found: dict[bytes, list] = {}
        for doc_id, text in zip(batch.column(0).to_pylist(), batch.column(1), strict=True):
            raw = text.as_buffer()
            body = (b"" if raw is None else raw.to_pybytes()).translate(_FOLD)
            found.setdefault(body, []).append(doc_id)
        digests = [hashlib.sha256(body).hexdigest() for body in found]
        yield pa.RecordBatch.from_arrays(
            [pa.array([int(d[: KEY_BITS // 4], 16) for d in digests], pa.int64()), pa.array(digests, pa.string()),
             pa.array(list(found), pa.binary()), pa.array(list(found.values()), pa.list_(pa.int64()))],
            names=["key", "digest", "body", "member"])


def _own(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
    """Rows come in key order: give each the number of its text in the key's chain, by comparing bytes."""
    key, chain = None, []
    for batch in batches:
        numbers = []
        for k, body in zip(batch.column(1).to_pylist(), batch.column(3), strict=True):
            if k != key:
                key, chain = k, []
            body = body.as_buffer()
            for number, known in enumerate(chain):
                if known.equals(body):
                    break
            else:
                number = len(chain)
                chain.append(pa.py_buffer(body.to_pybytes()))
            numbers.append(number)
        yield pa.RecordBatch.from_arrays(
            [batch.column(0), batch.column(1), pa.array(numbers, pa.int32()), batch.column(2), batch.column(4)],
            names=["bucket", "key", "chain", "digest", "member"])


def prefix_histogram(docs: DataFrame, depth: int) -> dict[int, int]:
    """Distinct keys by leading bits; at most 2^depth rows reach the driver."""
    key = F.conv(F.substring(F.sha2(ascii_lower(F.col("text")), 256), 1, KEY_BITS // 4), 16, 10).cast("long")
    keys = docs.select(key.alias("key")).distinct()
    rows = keys.groupBy(F.shiftright("key", KEY_BITS - depth).alias("prefix")).count().collect()
    return {r["prefix"]: r["count"] for r in rows}


class Index:
    """An index in the shared folder: directory (entry, bucket), and entries (bucket, key, chain, digest, member)."""

    def __init__(self, spark: SparkSession, path: str) -> None:
        self.path = path
        self.entries = spark.read.schema(ENTRIES).parquet(f"{path}/entries")
        spans = spark.read.schema("first int, last int, bucket int").parquet(f"{path}/directory")
        self.directory = spans.select(F.explode(F.sequence("first", "last")).alias("entry"), "bucket")

    def probe(self, docs: DataFrame) -> DataFrame:
        """doc_id, text_sha256, member (the smallest indexed id with an equal text, or null): documents looked up in the index.

        The directory's entry of a key's leading bits leads to the bucket, the key to its chain, the digest to the text.
        """
        bits = (self.directory.count() - 1).bit_length()
        digest = F.sha2(ascii_lower(F.col("text").cast("string")), 256)
        asked = docs.select(F.col("doc_id").cast("long"), digest.alias("text_sha256"))
        asked = asked.withColumn("_key", F.conv(F.substring("text_sha256", 1, KEY_BITS // 4), 16, 10).cast("long")).withColumn("_entry", F.shiftright("_key", KEY_BITS - bits).cast("int"))
        placed = asked.join(F.broadcast(self.directory), F.col("_entry") == F.col("entry"))  # at most 2^MOST_DEPTH entries
        held = self.entries.groupBy("bucket", "key", "digest").agg(F.min(F.array_min("member")).alias("member"))
        found = placed.join(held, (placed["bucket"] == held["bucket"]) & (F.col("_key") == F.col("key")) & (F.col("text_sha256") == F.col("digest")), "left")
        return found.select("doc_id", "text_sha256", "member")


def build_index(docs: DataFrame, capacity: int | None = None) -> Index:
    """Write directory and index files."""
    spark = docs.sparkSession
    total = docs.count()
    capacity = capacity or max(LEAST_CAPACITY, total >> 16)
    depth = min(MOST_DEPTH, max(1, math.ceil(math.log2(max(2, total / capacity))) + 3))
    directory = build_directory(prefix_histogram(docs, depth), depth, capacity)
    bits = int(math.log2(len(directory)))
    buckets = int(directory.max()) + 1
    path = shared_path(spark, "exact-index")
    spans = np.flatnonzero(np.diff(directory, prepend=-1, append=-1))  # a bucket's entries follow each other
    rows = [(int(a), int(b) - 1, int(directory[a])) for a, b in zip(spans[:-1], spans[1:], strict=True)]
    literal_rows(spark, rows, "first int, last int, bucket int").coalesce(1).write.parquet(f"{path}/directory")

    def route(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        for batch in _collapse(batches):
            own = directory[batch.column(0).to_numpy() >> (KEY_BITS - bits)]
            yield pa.RecordBatch.from_arrays([pa.array(own, pa.int32()), *batch.columns], names=["bucket", *batch.schema.names])

    reps = docs.select(F.col("doc_id").cast("long"), F.col("text").cast("string")).mapInArrow(route, "bucket int, " + REPS)
    width = shuffle_width(spark)
    # Buckets are numbered in the order of keys and hold about as many keys each: the owners' ranges are even.
    ranged = reps.repartitionById(width, F.floor(F.col("bucket") * width / buckets).cast("int"))
    ranged.sortWithinPartitions("bucket", "key").mapInArrow(_own, ENTRIES).write.parquet(f"{path}/entries")
    return Index(spark, path)


def deduplicate(docs: DataFrame, capacity: int | None = None) -> DataFrame:
    """One row for every row of docs: doc_id, keep_id, group_size, kept, text_sha256."""
    index = build_index(docs, capacity).entries
    groups = index.select("key", "chain", F.array_max("member").alias("most"), F.size("member").cast("long").alias("n")).groupBy("key", "chain").agg(
        F.max("most").alias("keep_id"), F.sum("n").alias("group_size"))
    groups = written(groups, "exact-groups")
    return (
        index.select("key", "chain", "digest", "member").join(groups, ["key", "chain"])
        .select(F.explode("member").alias("doc_id"), "keep_id", "group_size", F.col("digest").alias("text_sha256"))
        .select("doc_id", "keep_id", "group_size", F.col("doc_id").eqNullSafe(F.col("keep_id")).alias("kept"), "text_sha256")
    )


def drop_duplicates(docs: DataFrame) -> DataFrame:
    """The pipeline's stage: of equal texts one row stays, one of those with the largest doc_id; columns as they came.

    Rows are told apart by doc_id and text, so a doc_id that stands on several texts loses only the copies among them, and of
    repeated rows one stays. Ids that are null sort below all others.
    """
    found = deduplicate(docs)
    ids = found.groupBy(F.col("doc_id").alias("_id")).agg(F.count(F.lit(1)).alias("_n"), F.min("kept").alias("_kept"))
    ids = written(ids.where("NOT _kept OR _n > 1").select("_id", (F.col("_n") > 1).alias("_several")), "exact-dropped")
    rows, names = apart(docs)
    same = F.col(names["doc_id"]).cast("long").eqNullSafe(F.col("_id"))
    kept = rows.join(ids, same, "left_anti")
    several = ids.where("_several")
    if not several.isEmpty():
        of = found.where("kept").select(F.col("doc_id").alias("_of"), F.col("text_sha256").alias("_sha256")).distinct()
        again = rows.join(several, same, "left_semi").withColumn("_sha", F.sha2(ascii_lower(F.col(names["text"]).cast("string")), 256))
        again = again.join(of, F.col(names["doc_id"]).cast("long").eqNullSafe(F.col("_of")) & (F.col("_sha") == F.col("_sha256")), "left_semi")
        kept = kept.unionByName(again.dropDuplicates([names["doc_id"], "_sha"]).drop("_sha"))
    return kept.toDF(*names)


def op3_exact_dedup(spark: SparkSession, sf_dir: str) -> DataFrame:
    return deduplicate(spark.read.parquet(f"{sf_dir}/documents.parquet").select("doc_id", "text"))


OP3_SQL = """
WITH norm AS (
  SELECT doc_id, translate(coalesce(text, ''), 'ABCDEFGHIJKLMNOPQRSTUVWXYZ', 'abcdefghijklmnopqrstuvwxyz') AS body FROM documents
), grp AS (SELECT body, max(doc_id) AS keep_id, count(*) AS group_size FROM norm GROUP BY body)
SELECT n.doc_id, g.keep_id, g.group_size, n.doc_id = g.keep_id AS kept, sha256(n.body) AS text_sha256
FROM norm n JOIN grp g ON n.body = g.body
"""
