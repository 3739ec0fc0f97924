"""Exact Jaccard self-join of word-shingle sets by PartEnum signatures, and its link components.

A text, lower-cased in A-Z only, is split into words on ASCII white space; its set holds the 64-bit
hashes of its distinct runs of `width` words (fewer words: the whole sequence as one). Two documents
link when the intersection is at least `percent` of the union.

Signatures. Sets are filed in size bands whose bounds grow by 1/similarity, so partners lie in the
same or in adjacent bands. For the interval that ends with a band, the symmetric difference of
partners is at most k. The domain of shingle hashes is cut into n1 parts of two halves, 2 n1 being
k + 1 and a slack of 1 + k/3 or more: the at most k differing elements leave more than `slack` halves
alike. A signature is the sum of mixed hashes over a half, tagged with interval and half; every
set gives the signatures of its band's interval and of the next one. A half without any of a set's
elements tells nothing; a set with at most `slack` such halves leaves them out, and still shares more
than slack less their number with any partner. No window or cap is involved.

From signatures to components, without emitting the pairs of a group. Equal sets of a batch are one class
from the start; those of several batches share all signatures. Each class points to the smallest id among those that share a signature with
it, as many candidate pairs as rows at most, of which fewer_links leaves about one a class; what hangs together by these is a family: partners
are in one family. A family of bounded size is compared set by set in one task; others go through
large_family_links, which describes each set by its difference to the family's consensus. Both are exact: every
link between different texts is verified or implied by a path of verified links.

Scale: texts are read for digests, for signatures (straight into their shuffle, kept nowhere), and once more for the
classes that are candidates, the only ones whose sets are kept. One shuffle of (signature, class) pairs, about (1-s)/(1+s) * 5.5 a shingle.
Equal sets of a batch collapse before any shuffle; members travel as id lists. Components
come from min-label rounds with pointer jumping over tables in the shared folder.

Defined results: null, empty and blank texts have no shingle, link with nothing and are their own
component; a row with a null doc_id yields its n_shingles and a null component unless it links;
repeated rows (equal doc_id) give repeated result rows in one component; empty tables give empty
results; other columns are not read.
"""

from __future__ import annotations

from collections.abc import Callable, Iterator
from itertools import islice

import numpy as np
import pyarrow as pa
import xxhash
from pyspark.sql import Column, DataFrame, SparkSession
from pyspark.sql import functions as F
from pyspark.sql import types as T
from pyspark.sql.window import Window

from rowmeet.llm.common import apart, written

#: Words whose hashes a task remembers: about 150 bytes each.
WORDS_KEPT = 100_000
#: A family with more sets or elements isn't gathered in one task.
FAMILY_SETS = 64
FAMILY_ELEMENTS = 4_000_000
#: Bits of the map of candidate documents: 8 MB.
BITMAP_BITS = 1 << 26
#: Rounds of sharing_enough.
PEELS = 1
_U = np.uint64


def _mix(x: np.ndarray) -> np.ndarray:
    """A bijective 64-bit finaliser; arithmetic is modulo 2^64."""
    x = (x ^ (x >> _U(32))) * _U(0xD6E8FEB86659FD93)
    x = (x ^ (x >> _U(32))) * _U(0xD6E8FEB86659FD93)
    return x ^ (x >> _U(32))


class _WordHashes(dict):
    """Word -> 64-bit hash, remembered for a bounded number of words."""

    def __missing__(self, word: bytes) -> int:
        if len(self) >= WORDS_KEPT:
            self.clear()
        found = self[word] = xxhash.xxh3_64_intdigest(word)
        return found


def shingles(text: bytes, width: int, known: _WordHashes) -> np.ndarray:
    """Sorted distinct shingle hashes of a text."""
    words = text.lower().split()
    if not words:
        return np.zeros(0, _U)
    hashed = np.fromiter(map(known.__getitem__, words), _U, len(words))
    n = max(1, len(words) - width + 1)
    used = min(width, len(words))
    total = np.full(n, _U(used), _U)
    for i in range(used):
        total = _mix(total * _U(0x9E3779B97F4A7C15) + hashed[i : i + n])
    return np.unique(total)


class PartEnum:
    """Signatures such that sets with 100 * intersection >= percent * union share at least one."""

    def __init__(self, percent: int) -> None:
        self.percent = percent
        self.tops = [1]
        while self.tops[-1] < 1 << 40:
            # The largest partner of a set of the size before: b <= 100 a / percent.
            self.tops.append(max(self.tops[-1] + 1, self.tops[-1] * 100 // percent))

    def band(self, size: int) -> int:
        return int(np.searchsorted(self.tops, size))

    def distance(self, interval: int) -> int:
        """The largest symmetric difference of partners of which the larger is in band `interval`."""
        return (100 - self.percent) * 2 * self.tops[interval] // (100 + self.percent)

    def cut(self, high: np.ndarray, interval: int) -> tuple[np.ndarray, np.ndarray, int]:
        """Where the halves of the domain begin in a set (by the high words of its hashes), which of them it fills, and the slack."""
        k = self.distance(interval)
        halves = 2 * ((k + 3 + k // 3) // 2) if k else 1  # n1 parts of n2 = 2 halves; one part, the whole domain, where sets must be equal
        at = np.searchsorted(high, -(-(np.arange(halves + 1, dtype=np.int64) << 32) // halves))
        return at, at[1:] > at[:-1], halves - k - 1

    def need(self, elements: np.ndarray) -> list[int]:
        """How many signatures a set shares with every partner at least, in even and in odd intervals."""
        high, found, own = (elements >> _U(32)).astype(np.int64), [1, 1], self.band(max(1, len(elements)))
        for interval in (own, own + 1):
            _, full, slack = self.cut(high, interval)
            found[interval & 1] = max(1, slack + 1 - int(np.count_nonzero(~full)))
        return found

    def __call__(self, elements: np.ndarray) -> np.ndarray:
        """Signatures of sorted distinct hashes (at least one); the lowest bit of each tells even from odd intervals."""
        own = self.band(len(elements))
        running = np.concatenate([np.zeros(1, _U), np.cumsum(_mix(elements ^ _U(0x51ED270B0A1F39C7)), dtype=_U)])
        high = (elements >> _U(32)).astype(np.int64)
        found = []
        for interval in (own, own + 1):
            at, full, slack = self.cut(high, interval)
            halves = len(full)
            sums = running[at[1:]] - running[at[:-1]]
            tag = np.arange(halves, dtype=_U) + _U((interval << 40) + (halves << 20))
            signed = (_mix(sums + _mix(tag) * _U(0x9E3779B97F4A7C15)) & ~_U(1)) | _U(interval & 1)
            found.append(signed[full] if halves - np.count_nonzero(full) <= slack else signed)
        return np.concatenate(found)


BASE = "digest string, n_shingles long, member array<long>, rep long, need array<int>"


def _distinct_sets(batch: pa.RecordBatch, width: int, known: _WordHashes) -> dict[str, tuple[np.ndarray, list]]:
    """Digest -> (set, members) of a batch of (doc_id, text); the empty set has an empty digest."""
    found: dict[str, tuple[np.ndarray, list]] = {}
    for doc_id, text in zip(batch.column(0).to_pylist(), batch.column(1), strict=True):
        raw = text.as_buffer()
        elements = shingles(b"" if raw is None else raw.to_pybytes(), width, known)
        digest = xxhash.xxh3_128_hexdigest(elements.tobytes()) if len(elements) else ""
        found.setdefault(digest, (elements, []))[1].append(doc_id)
    return found


def _least(ids: list) -> int | None:
    return min((i for i in ids if i is not None), default=None)


def base_table(docs: DataFrame, width: int, percent: int) -> DataFrame:
    """One row a distinct set and batch: digest, size, members, the smallest of them; written to the shared folder."""

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        sign, known = PartEnum(percent), _WordHashes()
        for batch in batches:
            sets = _distinct_sets(batch, width, known)
            members = [ids for _, ids in sets.values()]
            yield pa.RecordBatch.from_arrays(
                [pa.array(list(sets), pa.string()), pa.array([len(e) for e, _ in sets.values()], pa.int64()), pa.array(members, pa.list_(pa.int64())),
                 pa.array([_least(ids) for ids in members], pa.int64()), pa.array([sign.need(e) for e, _ in sets.values()], pa.list_(pa.int32()))],
                names=["digest", "n_shingles", "member", "rep", "need"])

    return written(docs.select(F.col("doc_id").cast("long"), F.col("text").cast("string")).mapInArrow(run, BASE), "shingle-base")


def signatures(docs: DataFrame, width: int, percent: int) -> DataFrame:
    """(rep, sig): the signatures of each distinct set of a batch, under the smallest id that has it."""

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        sign, known = PartEnum(percent), _WordHashes()
        for batch in batches:
            sets = _distinct_sets(batch, width, known)
            signed = ((rep, elements) for elements, ids in (sets.pop(digest) for digest in list(sets)) if len(elements) and (rep := _least(ids)) is not None)  # a set goes when it is signed
            while some := list(islice(signed, 256)):  # a batch's signatures are many times its texts: they leave as they come
                sigs = [sign(elements).view(np.int64) for _, elements in some]
                reps = [np.full(len(sig), rep, np.int64) for (rep, _), sig in zip(some, sigs, strict=True)]
                yield pa.RecordBatch.from_arrays([pa.array(np.concatenate(reps)), pa.array(np.concatenate(sigs))], names=["rep", "sig"])

    return docs.select(F.col("doc_id").cast("long"), F.col("text").cast("string")).mapInArrow(run, "rep long, sig long")


def perhaps_in(rows: DataFrame, wanted: DataFrame) -> DataFrame:
    """rows whose rep may be in wanted: all that are, and few others as long as the bitmap isn't full.

    The bitmap has BITMAP_BITS bits, whatever the data: as a table of at most BITMAP_BITS / 32768 rows of 4 KB it is
    broadcast, so that texts nobody asked for don't travel.
    """
    place = F.pmod(F.xxhash64("rep"), F.lit(BITMAP_BITS)) + 1
    bits = wanted.select(F.bitmap_bucket_number(place).alias("_bucket"), F.bitmap_bit_position(place).alias("_bit")).groupBy("_bucket").agg(F.bitmap_construct_agg("_bit").alias("_bits"))
    marked = rows.withColumn("_place", place).withColumn("_own", F.bitmap_bucket_number("_place")).withColumn("_at", F.bitmap_bit_position("_place"))
    byte = F.conv(F.hex(F.substring(F.col("_bits"), (F.floor(F.col("_at") / 8) + 1).cast("int"), F.lit(1))), 16, 10).cast("int")
    return marked.join(F.broadcast(bits), marked["_own"] == bits["_bucket"]).where(F.getbit(byte, F.pmod("_at", F.lit(8)).cast("int")) == 1).select(*rows.columns)


def sets_of(docs: DataFrame, wanted: DataFrame, width: int) -> DataFrame:
    """(rep, family, small, elements): the shingle sets of the documents in wanted (rep, family, small), from their texts."""

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        known = _WordHashes()
        for batch in batches:
            found = [shingles(t.as_buffer().to_pybytes(), width, known).view(np.int64) for t in batch.column(3)]
            offsets = np.concatenate([[0], np.cumsum([len(s) for s in found])]).astype(np.int32)
            elements = pa.ListArray.from_arrays(pa.array(offsets, pa.int32()), pa.array(np.concatenate([*found, np.zeros(0, np.int64)])))
            yield pa.RecordBatch.from_arrays([*batch.columns[:3], elements], names=["rep", "family", "small", "elements"])

    texts = docs.where(F.col("text").isNotNull()).select(F.col("doc_id").cast("long").alias("rep"), F.col("text").cast("string").alias("text"))
    return perhaps_in(texts, wanted).join(wanted, "rep").select("rep", "family", "small", "text").mapInArrow(run, "rep long, family long, small boolean, elements array<long>")


def within_family(table: pa.Table, percent: int) -> pa.Table:
    """(node, component) of one family of bounded size, by comparing its sets."""
    reps = table.column("rep").to_pylist()
    order = sorted(range(len(reps)), key=lambda i: reps[i])
    sets = [frozenset(x) for x in table.column("elements").to_pylist()]
    root = {r: r for r in reps}

    def find(x: int) -> int:
        while root[x] != x:
            root[x] = root[root[x]]
            x = root[x]
        return x

    for n, i in enumerate(order):
        for j in order[:n]:
            a, b = find(reps[j]), find(reps[i])
            if a == b or 100 * min(len(sets[i]), len(sets[j])) < percent * max(len(sets[i]), len(sets[j])):
                continue
            both = len(sets[i] & sets[j])
            if 100 * both >= percent * (len(sets[i]) + len(sets[j]) - both):
                root[max(a, b)] = min(a, b)
    nodes = sorted(root)
    return pa.table({"node": pa.array(nodes, pa.int64()), "component": pa.array([find(x) for x in nodes], pa.int64())})


def large_family_links(sets: DataFrame, percent: int) -> DataFrame:
    """Links (a, b) that connect what is linked inside families of any size, without the pairs of a family.

    Every set is described by its difference to the family's consensus, the elements that more than
    half of its sets have (fewer than twice the mean set): what it has more, and what it has less. With d the size of that
    difference and n that of the set, two sets link when f(x) + f(y) <= 2 (100 + percent) * (elements common to both
    differences), where f = (100 + percent) d - (100 - percent) n. So
    * sets with f(x) + f(m) <= 0, m being the set of least f, link with m without a look at their elements;
    * any other linked pair has a far member, f(x) + f(m) > 0, and shares at least `need` elements of the differences.
      Each set has its own need, from the partners that it can have at all: those of its own and of the adjacent size bands,
      of which the least f counts, and which differ from it by no more than sizes allow, so that the rest of its
      difference must be shared. Either an element more is shared; or only elements less, and then `need` of them. Of
      what they must share, two sets have one among the rarest d - need + 1 of both. Candidates come from joins on those alone:
      what very many sets of a family hold is among the rarest of none that has enough of its own. All candidates are verified.
    """
    up, down = 100 + percent, 100 - percent
    entries = written(sets.withColumn("uid", F.xxhash64("rep", "elements")).dropDuplicates(["uid"]).select("family", "rep", "uid", "elements"), "large-sets")
    sizes = entries.groupBy("family").agg(F.count(F.lit(1)).alias("_members"))
    seen = entries.select("family", F.explode("elements").alias("e")).groupBy("family", "e").agg(F.count(F.lit(1)).alias("_n"))
    core = seen.join(sizes, "family").where(2 * F.col("_n") > F.col("_members")).groupBy("family").agg(F.collect_list("e").alias("core"))
    core = written(sizes.select("family").join(core, "family", "left").select("family", F.coalesce("core", F.array().cast("array<long>")).alias("core")), "consensus")
    parts = entries.join(core, "family").select("family", "rep", "uid", F.size("elements").cast("long").alias("n"), F.array_except("elements", "core").alias("more"), F.array_except("core", "elements").alias("less"))
    parts = parts.withColumn("nm", F.size("more").cast("long")).withColumn("nl", F.size("less").cast("long"))
    tops = F.lit([t for t in PartEnum(percent).tops if t < 1 << 31])
    band = F.size(F.filter(tops, lambda t: t < F.col("n")))
    delta = written(parts.withColumn("f", up * (F.col("nm") + F.col("nl")) - down * F.col("n")).withColumn("band", band), "differences")

    middle = delta.groupBy("family").agg(F.min(F.struct("f", "rep")).alias("m")).select("family", F.col("m.f").alias("mf"), F.col("m.rep").alias("mrep"))
    middle = written(middle, "middles")
    placed = delta.drop("more", "less").join(middle, "family").withColumn("far", F.col("f") + F.col("mf") > 0)
    direct = placed.where("NOT far").select(F.col("mrep").alias("a"), F.col("rep").alias("b"))
    near = placed.groupBy("family", "band").agg(F.min("f").alias("_f"), F.max("n").alias("_n"), F.min(F.when(F.col("far"), F.col("f"))).alias("_far"))
    near = near.select("family", F.explode(F.array(*[F.col("band") + i for i in (-1, 0, 1)])).alias("band"), "_f", "_n", "_far")
    near = near.groupBy("family", "band").agg(F.min("_f").alias("_f"), F.max("_n").alias("_n"), F.min("_far").alias("_far"))
    least = F.when(F.col("far"), F.col("_f")).otherwise(F.col("_far"))  # a set that isn't far looks for far ones only
    apart = F.floor(down * (F.col("n") + F.least(F.floor(100 * F.col("n") / percent), F.col("_n"))) / up)
    need = F.greatest(F.lit(1), F.ceil((F.col("f") + least) / (2 * up)), F.col("nm") + F.col("nl") - apart)
    bounds = placed.join(near, ["family", "band"]).where(least.isNotNull()).select("uid", "far", need.alias("need"))
    delta_bound = written(delta.join(bounds, "uid"), "bounds")

    def candidates(kind: str, need: Column, most: Callable[[str, str], Column]) -> DataFrame:
        """Pairs that share an element of `more` or `less` that is among the rarest of both; most: elements that a pair can share at all."""
        elements = delta_bound.select("family", "uid", "n", "nm", "nl", "f", "far", need.alias("need"), F.size(kind).alias("d"), F.explode(kind).alias("e"))
        counts = elements.groupBy("family", "e").agg(F.count(F.lit(1)).alias("_n"))
        rank = F.row_number().over(Window.partitionBy("uid").orderBy("_n", "e"))
        rarest = elements.where("need <= d").join(counts, ["family", "e"]).withColumn("_r", rank).where("_r <= d - need + 1 AND _n > 1").drop("_r", "_n", "need", "d")
        rarest = written(rarest, f"rarest-{kind}")
        x, y = rarest.where("far").alias("x"), rarest.alias("y")
        fit = 100 * F.least("x.n", "y.n") >= percent * F.greatest("x.n", "y.n")
        once = (~F.col("y.far") & (F.col("x.uid") != F.col("y.uid"))) | (F.col("x.uid") < F.col("y.uid"))
        on = (F.col("x.family") == F.col("y.family")) & (F.col("x.e") == F.col("y.e")) & once & fit & (F.col("x.f") + F.col("y.f") <= 2 * up * most("x", "y"))
        return x.join(y, on).select(F.col("x.uid").alias("x"), F.col("y.uid").alias("y"))

    def common(column: str) -> Callable[[str, str], Column]:
        return lambda x, y: F.least(f"{x}.{column}", f"{y}.{column}")

    # Pairs with a common element outside the consensus; and pairs that share only lacks, as many as they need.
    pairs = candidates("more", F.greatest(F.col("need") - F.col("nl"), F.lit(1)), lambda x, y: common("nm")(x, y) + common("nl")(x, y))
    pairs = pairs.union(candidates("less", F.col("need"), common("nl")))
    pairs = written(pairs.distinct(), "large-candidates")
    left = delta.select(F.col("uid").alias("x"), F.col("rep").alias("a"), F.col("f").alias("_fx"), F.concat("more", "less").alias("_dx"))
    right = delta.select(F.col("uid").alias("y"), F.col("rep").alias("b"), F.col("f").alias("_fy"), F.concat("more", "less").alias("_dy"))
    checked = pairs.join(left, "x").join(right, "y").where(F.col("_fx") + F.col("_fy") <= 2 * up * F.size(F.array_intersect("_dx", "_dy")))
    return written(direct.union(checked.select("a", "b")), "links")


def fewer_links(links: DataFrame) -> DataFrame:
    """Links (a, b), a < b, that connect the same: of what b points to, the smallest keeps b and takes over the others.

    They are no more than before. The groups of a family have few smallest members, so that pairs of these repeat for most of
    its sets, and about one link a set is left, however many groups a set is in.
    """
    least = F.min("a").over(Window.partitionBy("b"))
    moved = links.select(least.alias("_least"), "a", "b")
    return moved.select(F.col("_least").alias("a"), F.when(F.col("a") > F.col("_least"), F.col("a")).otherwise(F.col("b")).alias("b")).distinct()


def components(links: DataFrame) -> DataFrame:
    """(node, component): the smallest node that links reach, for the nodes of links (a, b).

    Each round hooks every node's label to the smallest label around it and then follows labels one
    step further, on tables in the shared folder; the rounds are about the logarithm of the diameter.
    """
    edges = written(links.where("a <> b").select("a", "b").union(links.where("a <> b").select(F.col("b").alias("a"), F.col("a").alias("b"))).distinct(), "edges")
    label = written(edges.groupBy("a").agg(F.least(F.min("b"), F.col("a")).alias("label")).select(F.col("a").alias("node"), "label"), "labels")
    while True:
        # What the neighbours say, told to the node and to the node's present label.
        heard = edges.join(label.select(F.col("node").alias("b"), F.col("label").alias("_near")), "b").groupBy("a").agg(F.min("_near").alias("_near"))
        step = label.join(heard, label["node"] == heard["a"]).select("node", "label", F.least("label", "_near").alias("_new"))
        told = step.groupBy("label").agg(F.min("_new").alias("_best"))
        told = told.select(F.col("label").alias("_of"), "_best")
        hooked = step.join(told, step["node"] == told["_of"], "left").select("node", F.col("label").alias("_old"), F.least("_new", F.coalesce("_best", "_new")).alias("label"))
        hooked = written(hooked, "labels-hooked")
        jump = hooked.select(F.col("node").alias("_of"), F.col("label").alias("_next"))
        label_next = written(
            hooked.join(jump, hooked["label"] == jump["_of"], "left").select("node", "_old", F.least("label", F.coalesce("_next", "label")).alias("label")), "labels")
        moved = not label_next.where("label <> _old").isEmpty()
        label = label_next.select("node", "label")
        if not moved:
            return label.select("node", F.col("label").alias("component"))


def sharing_enough(groups: DataFrame, need: DataFrame) -> DataFrame:
    """Without the rows of groups (rep, sig, _size) that no link depends on.

    Partners share at least `need` signatures in an interval. So a class with fewer shared signatures there has no
    partner: it leaves, in rounds, as groups shrink. Then each class leaves its `need` - 1 largest groups (by size, then
    signature), once: of the groups that two partners share, the smallest is among those of neither, else they would
    share fewer than `need`. What texts have in common only by a passage that many hold rarely survives this.
    """
    least = need.groupBy("_r").agg(F.min(F.col("need")[0]).alias("_n0"), F.min(F.col("need")[1]).alias("_n1"))
    odd = F.col("sig").bitwiseAND(1) == 1
    rows = groups.join(least, groups["rep"] == least["_r"]).select("rep", "sig", "_size", odd.alias("_odd"), F.when(odd, F.col("_n1")).otherwise(F.col("_n0")).alias("_need"))
    own = Window.partitionBy("rep", "_odd")
    for _ in range(PEELS):
        rows = rows.where("_size > 1").withColumn("_all", F.count(F.lit(1)).over(own)).where("_all >= _need").drop("_all")
        rows = rows.withColumn("_size", F.count(F.lit(1)).over(Window.partitionBy("sig")))
    rows = rows.where("_size > 1").withColumn("_last", F.row_number().over(own.orderBy(F.col("_size").desc(), F.col("sig").desc())))
    return rows.where("_last >= _need").select("rep", "sig")


def linked_classes(docs: DataFrame, base: DataFrame, width: int, percent: int) -> DataFrame | None:
    """(node, component) of the classes' representatives that link with another class; None where none does."""
    known = base.where("n_shingles > 0 AND rep IS NOT NULL")
    size = F.count(F.lit(1)).over(Window.partitionBy("sig"))
    groups = written(signatures(docs, width, percent).withColumn("_size", size).where("_size > 1"), "signature-groups")
    groups = sharing_enough(groups, known.select(F.col("rep").alias("_r"), "need"))
    pivot = F.min("rep").over(Window.partitionBy("sig"))
    star = groups.select(pivot.alias("a"), F.col("rep").alias("b")).where("a < b")
    star = written(fewer_links(fewer_links(star)), "candidates")
    if star.isEmpty():
        return None
    family = components(star)
    sizes = known.select(F.col("rep").alias("node"), "n_shingles").groupBy("node").agg(F.max("n_shingles").alias("_n"))
    family = written(family.join(sizes, "node", "left"), "families")
    small = family.groupBy("component").agg(((F.count(F.lit(1)) <= FAMILY_SETS) & (F.sum("_n") <= FAMILY_ELEMENTS)).alias("small"))
    wanted = family.join(small, "component").select(F.col("node").alias("rep"), F.col("component").alias("family"), "small")
    sets = written(sets_of(docs, wanted, width), "candidate-sets", compression="none")
    near = sets.where("small").groupBy("family").applyInArrow(lambda t: within_family(t, percent), "node long, component long")
    large = sets.where("NOT small")
    if large.isEmpty():
        return near
    return near.unionByName(components(large_family_links(large, percent)))


def linked_rows(docs: DataFrame, width: int, percent: int) -> DataFrame:
    """One row a document: doc_id, digest (of its set), n_shingles, component_id (null where no member of the class has an id)."""
    base = base_table(docs.select("doc_id", "text"), width, percent)
    label = linked_classes(docs.select("doc_id", "text"), base, width, percent)
    classes = base.where("n_shingles > 0").select("digest", "rep")
    if label is None:
        classes = classes.withColumn("component", F.col("rep"))
    else:
        classes = classes.join(label, classes["rep"] == label["node"], "left").select("digest", F.coalesce("component", "rep").alias("component"))
    classes = classes.groupBy("digest").agg(F.min("component").alias("component_id"))
    classes = written(classes, "shingle-classes")
    members = base.select("digest", "n_shingles", "member").join(classes, "digest", "left")
    return members.select(F.explode("member").alias("doc_id"), "digest", "n_shingles", "component_id")


def linked_components(docs: DataFrame, width: int = 5, percent: int = 80) -> DataFrame:
    """One row a document: doc_id, n_shingles, component_id. width: words a shingle; percent: least Jaccard similarity."""
    found = linked_rows(docs, width, percent)
    return found.select("doc_id", "n_shingles", F.coalesce("component_id", "doc_id").alias("component_id"))


def with_digests(rows: DataFrame, text: str, width: int) -> DataFrame:
    """rows with the digest of each text's set (column _digest)."""

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        known = _WordHashes()
        for batch in batches:
            digests = []
            for value in batch.column(batch.schema.get_field_index(text)):
                raw = value.as_buffer()
                elements = shingles(b"" if raw is None else raw.to_pybytes(), width, known)
                digests.append(xxhash.xxh3_128_hexdigest(elements.tobytes()) if len(elements) else "")
            yield batch.append_column("_digest", pa.array(digests, pa.string()))

    return rows.mapInArrow(run, T.StructType([*rows.schema.fields, T.StructField("_digest", T.StringType())]))


def keep_one_of_each(docs: DataFrame, width: int = 5, percent: int = 80) -> DataFrame:
    """The pipeline's stage: of linked documents the one with the smallest doc_id stays; columns as they came.

    Where a doc_id stands on several rows, these are told apart by their texts' sets: each is judged by its own links, and of
    rows with equal sets one stays; different sets under the smallest id of their component all stay. A row with a null
    doc_id goes where it has a row with an id to link with. Documents without words are linked with nothing and all stay.
    """
    found = written(linked_rows(docs, width, percent), "shingle-rows")
    ids = found.groupBy("doc_id").agg(F.count(F.lit(1)).alias("_n"), F.min("component_id").alias("_c"))
    goes = (F.col("_n") == 1) & F.col("_c").isNotNull() & ~F.col("_c").eqNullSafe(F.col("doc_id"))
    ids = written(ids.where(goes | (F.col("_n") > 1)).select(F.col("doc_id").alias("_id"), (F.col("_n") > 1).alias("_several")), "shingle-dropped")
    rows, names = apart(docs)
    own = F.col(names["doc_id"]).cast("long")
    kept = rows.join(ids, own.eqNullSafe(F.col("_id")), "left_anti")
    several = ids.where("_several")
    if not several.isEmpty():
        again = with_digests(rows.join(several, own.eqNullSafe(F.col("_id")), "left_semi"), names["text"], width)
        of = found.where("n_shingles > 0").groupBy(F.col("doc_id").alias("_of"), F.col("digest").alias("_set")).agg(F.min("component_id").alias("_component"))
        again = again.join(of, own.eqNullSafe(F.col("_of")) & (F.col("_digest") == F.col("_set")), "left")
        empty = F.col("_digest") == ""
        again = again.where(empty | F.col("_component").eqNullSafe(own))
        first = again.where(~empty).dropDuplicates([names["doc_id"], "_digest"]).select(*rows.columns)
        kept = kept.unionByName(again.where(empty).select(*rows.columns)).unionByName(first)
    return kept.toDF(*names)


def op8_ngram_jaccard_join(spark: SparkSession, sf_dir: str) -> DataFrame:
    return linked_components(spark.read.parquet(f"{sf_dir}/documents.parquet").select("doc_id", "text"), width=3, percent=90)


OP8_SQL = r"""
WITH RECURSIVE split AS (
  SELECT doc_id, regexp_extract_all(translate(coalesce(text, ''), 'ABCDEFGHIJKLMNOPQRSTUVWXYZ', 'abcdefghijklmnopqrstuvwxyz'), '[^\x20\x09-\x0D]+') AS w FROM documents
), shingle AS (
  SELECT DISTINCT doc_id, unnest(CASE WHEN len(w) = 0 THEN [] WHEN len(w) < 3 THEN [array_to_string(w, ' ')]
    ELSE list_transform(range(1, len(w) - 1), lambda i: w[i] || ' ' || w[i + 1] || ' ' || w[i + 2]) END) AS s FROM split
), size AS (SELECT doc_id, count(*) AS n FROM shingle GROUP BY doc_id),
common AS (SELECT a.doc_id AS x, b.doc_id AS y, count(*) AS c FROM shingle a JOIN shingle b ON a.s = b.s AND a.doc_id < b.doc_id GROUP BY ALL),
link AS (SELECT x, y FROM common JOIN size p ON p.doc_id = x JOIN size q ON q.doc_id = y WHERE 100 * c >= 90 * (p.n + q.n - c)),
reach(d, r) AS (SELECT doc_id, doc_id FROM documents UNION
  SELECT reach.d, CASE WHEN link.x = reach.r THEN link.y ELSE link.x END FROM reach JOIN link ON link.x = reach.r OR link.y = reach.r)
SELECT d.doc_id, coalesce(n, 0) AS n_shingles, component_id FROM documents d LEFT JOIN size USING (doc_id)
JOIN (SELECT d AS doc_id, min(r) AS component_id FROM reach GROUP BY d) USING (doc_id)
"""
