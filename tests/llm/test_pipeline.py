"""The corpus pipeline: each stage's decisions against brute force on the small tables."""

import hashlib
import random
from collections import Counter

import corpus_pipeline as pipeline
from test_ops import check_packing, components_by_force, fold

from rowmeet.llm import language_id, mixing, packing
from rowmeet.llm.common import written


def positions_by_force(docs):
    """Earliest deadline first over one period, slot by slot, for (doc_id, source); blocks of 16 in the order of the ids' hashes."""
    sizes = Counter(source for _, source in docs)
    names = sorted(sizes, key=lambda s: (s is not None, s))
    period = max(1000, 2 * len(names))
    exact = {s: (period - len(names)) * sizes[s] ** 0.5 / sum(sizes[x] ** 0.5 for x in names) for s in names}
    blocks = {s: 1 + int(exact[s]) for s in names}
    for s in sorted(names, key=lambda s: int(exact[s]) - exact[s])[: period - sum(blocks.values())]:
        blocks[s] += 1
    taken, slots = Counter(), {s: [] for s in names}
    for slot in range(period):
        ready = [(-(-(taken[s] + 1) * period // blocks[s]), n) for n, s in enumerate(names) if taken[s] < blocks[s] and taken[s] * period // blocks[s] <= slot]
        chosen = names[min(ready)[1]]
        taken[chosen] += 1
        slots[chosen].append(slot)
    found = {}
    for s in names:
        ids = sorted((int(hashlib.md5(str(i).encode()).hexdigest()[:10], 16), i) for i, source in docs if source == s)
        for rank, (_, i) in enumerate(ids):
            rounds, place = divmod(rank // 16, blocks[s])
            found[i] = (rounds * period + slots[s][place]) * 16 + rank % 16
    return found


def test_stages_in_turn(spark, small):
    docs = spark.read.parquet(f"{small}/documents.parquet")
    content = language_id.fit(docs)
    classify = language_id.Classifier(content)
    rows = {r.doc_id: r for r in docs.collect()}
    names = [n for n, _ in pipeline.STAGES]
    assert names == ["language_id", "exact_dedup", "ngram_jaccard_join", "mix_sources", "best_fit_packing"]
    stage = dict(pipeline.STAGES)

    kept = written(stage["language_id"](spark, docs, small), "t")
    want = {i for i, r in rows.items() if not classify(r.text)[3]}
    assert kept.columns == docs.columns and {r.doc_id for r in kept.collect()} == want and len(want) > 0.97 * len(rows)

    kept = written(stage["exact_dedup"](spark, kept, small), "t")
    last = {}
    for i in sorted(want):
        last[fold(rows[i].text)] = i
    want = set(last.values())
    assert {r.doc_id for r in kept.collect()} == want

    kept = written(stage["ngram_jaccard_join"](spark, kept, small), "t")
    want = {i for i, _, c in components_by_force([(i, rows[i].text) for i in sorted(want)], 5, 80) if i == c}
    assert {r.doc_id for r in kept.collect()} == want

    mixed = stage["mix_sources"](spark, kept, small)
    place = positions_by_force([(i, rows[i].source) for i in want])
    assert place == {r.doc_id: r.position for r in mixing.mix_documents(kept).collect()}
    order = [place[r.doc_id] for r in mixed.collect()]
    assert mixed.columns == docs.columns and order == sorted(order) and len(order) == len(want)

    packed = stage["best_fit_packing"](spark, written(mixed, "t"), small).collect()
    check_packing(packed, [(i, rows[i].text) for i in want], 2048)
    whole = pipeline.run(spark, small).collect()
    key = lambda r: (r.doc_id, r.piece, r.start, r.length, r.ids_crc32)
    assert Counter(map(key, whole)) == Counter(map(key, packed))


def test_sequences_follow_the_mix(spark):
    """Sources of 3,600 and 1,200 documents have shares by square roots (0.634 and 0.366): until the small one ends, every stretch of sequences has them."""
    lengths = random.Random(5)
    rows = [(i, f"document number {i} says " + "word " * lengths.randint(5, 300), "large" if i % 4 else "small") for i in range(4800)]
    docs = spark.createDataFrame(rows, "doc_id long, text string, source string")
    packed = pipeline.pack_sequences(spark, written(pipeline.mix_sources(spark, docs, ""), "t"), "").collect()
    room = Counter()
    for r in packed:
        room[r.sequence_id] += r.length
    assert Counter(r.doc_id for r in packed) == Counter(range(4800)) and set(room) == set(range(len(room))) and max(room.values()) <= 2048
    assert len(room) <= -(-sum(room.values()) // 2048) + -(-4800 // packing.WINDOW)
    share = mixing.shares({"large": 3600, "small": 1200})["small"] / mixing.PERIOD
    ends = 1200 / share / 4800  # the part of all documents after which the small source has none left
    shares = []
    for low, high in [(n / 5 * 0.9 * ends, (n + 1) / 5 * 0.9 * ends) for n in range(5)] + [(1.1 * ends, 2)]:
        part = [r for r in packed if low <= r.sequence_id / len(room) < high]
        shares.append(sum(r.length for r in part if r.doc_id % 4 == 0) / sum(r.length for r in part))
    assert all(abs(x - share) < 0.06 for x in shares[:5]) and shares[5] < 0.05, shares
