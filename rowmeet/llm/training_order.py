"""Training-order materialisation: every sequence gets a global slot by a keyed permutation, and
range partitions write shards of fixed-stride records for sequential, resumable reads.

Texts become ids (vocabulary, then the end id) and are cut into sequences of `stride` ids, the last
padded with the end id. The n sequences have ordinals 0..n-1; a keyed Feistel network on the
smallest even number of bits that holds n, walked along its cycle until it is below n, permutes
the ordinals: slot = F(ordinal). Slot s is record s mod R of shard s div R, at byte offset
(s mod R) * stride * 2 (or * 4 where the vocabulary needs it). A reader can go through shards in order and resume at any slot,
with no index.

Scale: texts are encoded once, into compressed runs of sequences in the shared folder, each with its place in its task's
output. The driver gets one number a task and turns these into offsets, so that a run knows its
ordinals. Runs are then cut by shard, compressed again, and travel once. A task assembles whole shards, of a bounded
size, in memory. A shard is written under a temporary name and moved into place, so that a
repeated or lost task leaves no half shard. It is then read back, and the checksums returned are those of what was read.

Defined results: null and empty texts are one sequence of the end id; repeated rows are sequences
of their own; a null doc_id is kept; an empty table writes no shard; other columns aren't read.
"""

from __future__ import annotations

import hashlib
import zlib
from collections.abc import Iterator

import numpy as np
import pyarrow as pa
import zstandard
from pyspark import TaskContext
from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F

from rowmeet.llm.common import shared_path, shuffle_width, written
from rowmeet.llm.tokenizing import Encoder, default_files

STRIDE = 256
END_ID = 0
MOST_RECORDS = 1 << 17
LEAST_RECORDS = 4096
RUN = 131_072
LEVEL = 9
SAMPLE = 1 << 20
KEY = "rowmeet-training-order"
_U = np.uint64


class Permutation:
    """A keyed bijection of [0, n): four Feistel rounds on 2 * half bits, walked until the value is below n."""

    def __init__(self, n: int, key: str, rounds: int = 4) -> None:
        self.n = n
        self.half = max(1, (max(1, n - 1).bit_length() + 1) // 2)
        self.keys = [_U(int.from_bytes(hashlib.sha256(f"{key}|{r}".encode()).digest()[:8], "little")) for r in range(rounds)]

    def _once(self, x: np.ndarray) -> np.ndarray:
        half, mask = _U(self.half), _U((1 << self.half) - 1)
        left, right = x >> half, x & mask
        for k in self.keys:
            mixed = (right ^ k) * _U(0x9E3779B97F4A7C15)
            mixed = (mixed ^ (mixed >> _U(29))) * _U(0xBF58476D1CE4E5B9)
            left, right = right, left ^ ((mixed ^ (mixed >> _U(32))) & mask)
        return (left << half) | right

    def __call__(self, ordinals: np.ndarray) -> np.ndarray:
        found = self._once(ordinals.astype(_U))
        while (outside := found >= _U(self.n)).any():
            found[outside] = self._once(found[outside])
        return found.astype(np.int64)


def record_kind(files: tuple[str, str | None, str | None]) -> str:
    """Two bytes an id where the vocabulary fits, else four; little-endian."""
    return "<u2" if Encoder(*files).exact.get_vocab_size() <= 1 << 16 else "<u4"


def sequences_of(n_ids: int, stride: int) -> int:
    return -(-n_ids // stride)


ENCODED = "partition int, start long, n long, doc_id array<long>, piece array<int>, n_ids array<int>, body binary"
RECORDS = "shard int, slot array<int>, doc_id array<long>, piece array<int>, n_ids array<int>, body binary"
MANIFEST = "doc_id long, piece int, slot long, shard int, byte_offset long, n_ids int, record_crc32 long"


def _lists(values: np.ndarray, lengths: np.ndarray, kind: pa.DataType) -> pa.ListArray:
    offsets = np.concatenate([[0], np.cumsum(lengths)]).astype(np.int32)
    return pa.ListArray.from_arrays(pa.array(offsets), values if isinstance(values, pa.Array) else pa.array(values, kind))


def encoded(docs: DataFrame, stride: int, files: tuple[str, str | None, str | None], kind: str) -> DataFrame:
    """Sequences in compressed runs of at most RUN, with their place in their task's output; written to the shared folder."""

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        # A run is one frame, and repeats anywhere in it are found.
        far = zstandard.ZstdCompressionParameters.from_level(LEVEL, enable_ldm=True, window_log=27)
        encode, pack, start = Encoder(*files), zstandard.ZstdCompressor(compression_params=far), 0
        owner: list = []
        piece: list[int] = []
        length: list[int] = []
        ids: list[np.ndarray] = []

        def flush() -> Iterator[pa.RecordBatch]:
            nonlocal start
            whole = np.concatenate(ids).reshape(-1, stride)
            for at in range(0, len(owner), RUN):
                n = min(RUN, len(owner) - at)
                yield pa.RecordBatch.from_arrays(
                    [pa.array([TaskContext.get().partitionId()], pa.int32()), pa.array([start + at], pa.int64()), pa.array([n], pa.int64()),
                     pa.array([owner[at : at + n]], pa.list_(pa.int64())), pa.array([piece[at : at + n]], pa.list_(pa.int32())), pa.array([length[at : at + n]], pa.list_(pa.int32())),
                     pa.array([pack.compress(whole[at : at + n].tobytes())], pa.binary())],
                    names=["partition", "start", "n", "doc_id", "piece", "n_ids", "body"])
            start += len(owner)
            for x in (owner, piece, length, ids):
                x.clear()

        for batch in batches:
            for doc_id, text in zip(batch.column(0).to_pylist(), batch.column(1).to_pylist(), strict=True):
                found = encode(text)
                found.append(END_ID)
                n = sequences_of(len(found), stride)
                own = np.full(n * stride, END_ID, kind)
                own[: len(found)] = found
                ids.append(own)
                owner += [doc_id] * n
                piece += range(n)
                length += [stride] * (n - 1) + [len(found) - (n - 1) * stride]
                if len(owner) >= RUN:
                    yield from flush()
        if owner:
            yield from flush()

    texts = docs.select(F.col("doc_id").cast("long"), F.col("text").cast("string"))
    return written(texts.mapInArrow(run, ENCODED), "encoded", compression="none")


def common_ids(runs: DataFrame, partition: int) -> bytes:
    """The first SAMPLE bytes of a partition's first run: what records are compressed against on their way, so that any choice is right."""

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        for batch in batches:
            for body in batch.column(0):
                head = zstandard.ZstdDecompressor().decompressobj().decompress(body.as_py())[:SAMPLE]
                yield pa.RecordBatch.from_pydict({"head": pa.array([head], pa.binary())})

    found = runs.where((F.col("partition") == partition) & (F.col("start") == 0)).select("body").mapInArrow(run, "head binary").collect()
    return bytes(found[0]["head"]) if found else b"\0" * 16


def materialise(docs: DataFrame, path: str, stride: int = STRIDE, key: str = KEY, files: tuple[str, str | None, str | None] | None = None, records: int | None = None) -> DataFrame:
    """Write shards below path (a folder that all executors reach); returns the manifest, one row a sequence.

    records: a shard's number of records.
    """
    spark = docs.sparkSession
    files = files or default_files()
    kind = record_kind(files)
    size = stride * np.dtype(kind).itemsize
    runs = encoded(docs, stride, files, kind)
    counts = {r["partition"]: r["n"] for r in runs.groupBy("partition").agg(F.sum("n").alias("n")).collect()}
    offsets, total = {}, 0
    for partition in sorted(counts):
        offsets[partition], total = total, total + counts[partition]
    records = records or min(MOST_RECORDS, max(LEAST_RECORDS, -(-total // shuffle_width(spark))))

    sample = common_ids(runs, min(counts, default=0))

    def place(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        permute, unpack = Permutation(max(1, total), key), zstandard.ZstdDecompressor()
        known = zstandard.ZstdCompressionDict(sample, dict_type=zstandard.DICT_TYPE_RAWCONTENT)
        settings = zstandard.ZstdCompressionParameters.from_level(LEVEL, dict_size=len(sample), window_log=22)
        known.precompute_compress(compression_params=settings)
        pack = zstandard.ZstdCompressor(dict_data=known, compression_params=settings)
        for batch in batches:
            for i in range(batch.num_rows):
                partition, start, n = (batch.column(c)[i].as_py() for c in range(3))
                at = offsets[partition] + start
                slots = permute(np.arange(at, at + n))
                order = np.argsort(slots, kind="stable")
                slots = slots[order]
                body = np.frombuffer(unpack.decompress(batch.column(6)[i].as_py()), np.uint8).reshape(n, size)[order]
                shards, first = np.unique(slots // records, return_index=True)
                edges = np.append(first, n)
                lengths = np.diff(edges)
                taken = pa.array(order)
                columns = [batch.column(c)[i].values.take(taken) for c in (3, 4, 5)]
                yield pa.RecordBatch.from_arrays(
                    [pa.array(shards, pa.int32()), _lists(slots % records, lengths, pa.int32()), *[_lists(c, lengths, c.type) for c in columns],
                     pa.array([pack.compress(body[a:b].tobytes()) for a, b in zip(edges[:-1], edges[1:], strict=True)], pa.binary())],
                    names=["shard", "slot", "doc_id", "piece", "n_ids", "body"])

    def store(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        from pyarrow import fs

        system, folder = fs.FileSystem.from_uri(path)
        system.create_dir(folder, recursive=True)
        unpack = zstandard.ZstdDecompressor(dict_data=zstandard.ZstdCompressionDict(sample, dict_type=zstandard.DICT_TYPE_RAWCONTENT))
        attempt = TaskContext.get().taskAttemptId()

        def close(shard: int, whole: np.ndarray, facts: list[np.ndarray], held: int, nulls: np.ndarray) -> pa.RecordBatch:
            n = min(records, total - shard * records)
            if held != n:
                raise RuntimeError(f"shard {shard} has {held} of {n} records")
            with system.open_output_stream(f"{folder}/.{shard}-{attempt}") as stream:
                stream.write(whole[:n].tobytes())
            system.move(f"{folder}/.{shard}-{attempt}", f"{folder}/{shard_name(shard)}")
            with system.open_input_stream(f"{folder}/{shard_name(shard)}") as back:
                crcs = [zlib.crc32(body) for body in iter(lambda: back.read(size), b"")]
            owner, piece, length = (x[:n] for x in facts)
            return pa.RecordBatch.from_arrays(
                [pa.array(owner, pa.int64(), mask=nulls[:n]), pa.array(piece, pa.int32()), pa.array(np.arange(n) + shard * records, pa.int64()), pa.array(np.full(n, shard), pa.int32()),
                 pa.array(np.arange(n) * size, pa.int64()), pa.array(length, pa.int32()), pa.array(crcs, pa.int64())],
                names=[x.split(" ")[0] for x in MANIFEST.split(", ")])

        shard = None
        for batch in batches:
            for i in range(batch.num_rows):
                own = batch.column(0)[i].as_py()
                if own != shard:
                    if shard is not None:
                        yield close(shard, whole, facts, held, nulls)
                    shard, held = own, 0
                    whole, nulls = np.zeros((records, size), np.uint8), np.zeros(records, bool)
                    facts = [np.zeros(records, np.int64) for _ in range(3)]
                at = batch.column(1)[i].values.to_numpy()
                whole[at] = np.frombuffer(unpack.decompress(batch.column(5)[i].as_py()), np.uint8).reshape(-1, size)
                owners = batch.column(2)[i].values
                nulls[at] = owners.is_null().to_numpy(zero_copy_only=False)
                for fact, column in zip(facts, (owners.fill_null(0), batch.column(3)[i].values, batch.column(4)[i].values), strict=True):
                    fact[at] = column.to_numpy()
                held += len(at)
        if shard is not None:
            yield close(shard, whole, facts, held, nulls)

    placed = runs.mapInArrow(place, RECORDS).repartition(shuffle_width(spark), "shard").sortWithinPartitions("shard")
    return written(placed.mapInArrow(store, MANIFEST), "shard-manifest", compression="zstd")


def shard_name(shard: int) -> str:
    return f"shard-{shard:08d}.bin"


def read_from(path: str, slot: int, records: int, stride: int = STRIDE, kind: str = "<u2") -> Iterator[np.ndarray]:
    """Records from a slot on, through the shards in order: the resumable reader of one process."""
    from pyarrow import fs

    system, folder = fs.FileSystem.from_uri(path)
    shard, at = divmod(slot, records)
    size = np.dtype(kind).itemsize * stride
    while system.get_file_info(f"{folder}/{shard_name(shard)}").type == fs.FileType.File:
        with system.open_input_file(f"{folder}/{shard_name(shard)}") as stream:
            stream.seek(at * size)
            while body := stream.read(size):
                yield np.frombuffer(body, kind)
        shard, at = shard + 1, 0


def op4_training_order(spark: SparkSession, sf_dir: str) -> DataFrame:
    docs = spark.read.parquet(f"{sf_dir}/documents.parquet").select("doc_id", "text")
    return materialise(docs, shared_path(spark, "shards"))
