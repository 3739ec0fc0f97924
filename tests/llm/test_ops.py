"""Operators of the llm subpackage on small fixtures: brute force, round trips, and the odd cases each docstring names."""

import hashlib
import re
import zlib
from collections import Counter, defaultdict
from fractions import Fraction
from itertools import combinations

import numpy as np
import pytest
from hypothesis import given, settings
from hypothesis import strategies as st
from oracle import connect, same
from pyspark.sql import functions as F

from rowmeet.llm import exact_dedup, language_id, licences, media, mixing, ngram_join, packing, pseudonyms, registry, tokenizing, tool_calls, training_order
from rowmeet.llm.common import shared_path

DOCS = "doc_id long, text string, lang string, source string, n_chars long, key string, digest string, rep long, family long"
LONG = " ".join(f"word{i}" for i in range(30_000))
ROWS = [
    (1, "The same text"), (2, "the SAME text"), (3, "The same texté"), (4, None), (5, ""), (6, "   "), (7, LONG), (8, LONG + " end"), (9, LONG.upper()),
    (10, "ÉTÉ"), (11, "été"), (12, "one two"), (12, "one two"), (13, "ONE two"), (None, "no id"),
]


@pytest.fixture(scope="module")
def odd(spark):
    """Nulls, blanks, very long and repeated rows, and extra columns whose names clash with the operators' own."""
    return spark.createDataFrame([(i, t, None, None if i == 7 else "s", None, "k", "d", 0, 0) for i, t in ROWS], DOCS).coalesce(3).cache()


@pytest.fixture(scope="module")
def none(odd):
    return odd.limit(0)


def fold(text):
    return (text or "").encode().translate(bytes(range(65)) + bytes(range(97, 123)) + bytes(range(91, 256)))


@pytest.mark.parametrize("name", sorted(registry.oracle_sql()))
def test_query_matches_sql(name, spark, small):
    same(registry.queries()[name](spark, small), registry.oracle_sql()[name], connect(small))


def test_tables_without_rows(spark, none, tmp_path):
    assert exact_dedup.deduplicate(none).count() == 0 == exact_dedup.drop_duplicates(none).count()
    assert ngram_join.linked_components(none).count() == 0 == packing.pack(none).count() == mixing.mix_documents(none).count()
    assert language_id.predict(none, language_id.fit(none)).count() == 0 == pseudonyms.pseudonymise(none, "k").count()
    assert media.resolve(media.store_texts(none).select("digest", "refs"), media.read_back(media.store_texts(none))).count() == 0
    assert training_order.materialise(none, f"file://{tmp_path}/none").count() == 0 == licences.scan(licences.document_files(none)).count()
    assert tool_calls.link_tool_calls(spark.createDataFrame([], MESSAGES), tool_calls.REPLY).count() == 0


# --- 1: tool calls

MESSAGES = "conv_id long, turn long, role string, text string, call_id string, tool string, arguments string, line string, status string"
SCHEMAS = {"add": {"x": ("integer", True), "y": ("number", True), "note": ("string", False)}}


def test_tool_calls(spark):
    rows = [
        (1, 0, "user", 'say "hi"\n', None, None, None), (1, 2, "assistant", None, "a", "add", '{"y": 2.5, "x": 1}'), (1, 1, "tool", "3.5", "a", None, None),
        (1, 3, "assistant", None, "b", "add", '{"x": "1", "z": 1}'), (1, 4, "assistant", None, "c", "add", "{oops"), (1, 5, "assistant", None, "d", "mul", "{}"),
        (1, 6, "assistant", None, "e", "add", "[1]"), (1, 7, "tool", "?", "zz", None, None), (1, 8, "assistant", None, "f", "add", '{"x":1,"y":1}'),
        (1, 9, "tool", "x", "a", None, None), (1, 9, "tool", "x", "a", None, None), (1, 10, "assistant", None, "a", "add", '{"x":1,"y":1}'), (2, 0, None, None, None, None, None),
        (None, 0, "tool", "q", "a", None, None), (1, 11, "assistant", None, "g", "add", None)]
    found = tool_calls.link_tool_calls(spark.createDataFrame([(*r, "clash", "clash") for r in rows], MESSAGES), SCHEMAS).collect()
    got = {(r.conv_id, r.turn): r for r in found}
    assert len(found) == len(rows)
    status = {k: r.status for k, r in got.items()}
    assert status == {
        (1, 0): "ok", (1, 2): "ok", (1, 1): "ok", (1, 3): "extra:z,missing:y,type:x", (1, 4): "invalid_json", (1, 5): "unknown_tool", (1, 6): "not_object", (1, 7): "orphan",
        (1, 8): "unanswered", (1, 9): "duplicate_result", (1, 10): "duplicate_call", (2, 0): "ok", (None, 0): "orphan", (1, 11): "invalid_json"}
    assert got[1, 2].line == '{"arguments":{"x":1,"y":2.5},"id":"a","name":"add","role":"assistant"}' and got[1, 0].line == '{"content":"say \\"hi\\"\\n","role":"user"}'
    assert got[2, 0].line == '{"content":null,"role":null}'
    order = sorted((r for r in found if r.conv_id == 1), key=lambda r: (r.major, r.minor, r.turn))
    assert [r.turn for r in order][:3] == [0, 2, 1]  # the result comes after its call, though its turn is before
    lines = tool_calls.conversation_lines(tool_calls.link_tool_calls(spark.createDataFrame([(*r, "", "") for r in rows[:3]], MESSAGES), SCHEMAS)).collect()
    assert [r.messages.count('"role"') for r in lines] == [3]


# --- 2: packing

def optimum(items, capacity):
    best = [len(items)]
    items = sorted(items, reverse=True)

    def place(i, bins):
        if len(bins) >= best[0]:
            return
        if i == len(items):
            best[0] = len(bins)
            return
        for j in {b: j for j, b in enumerate(bins)}.values():
            if bins[j] + items[i] <= capacity:
                bins[j] += items[i]
                place(i + 1, bins)
                bins[j] -= items[i]
        place(i + 1, [*bins, items[i]])

    place(0, [])
    return best[0]


@settings(max_examples=120, deadline=None)
@given(st.lists(st.integers(1, 30), min_size=1, max_size=9), st.sampled_from([30, 41, 60]))
def test_packing_is_optimal_on_small_problems(items, capacity):
    patterns = packing.solve(Counter(items), capacity)
    assert all(sum(p) <= capacity for p, _ in patterns)
    held = Counter()
    for p, times in patterns:
        for s in p:
            held[s] += times
    assert held == Counter(items) and packing.sequences(patterns) == optimum(items, capacity)


def fillings_by_force(room, counts):
    """Multisets of pieces to which no further piece can be added and that no other one dominates."""
    pieces = sorted((s for s, n in counts.items() for _ in range(n)), reverse=True)
    every = {tuple(c) for n in range(len(pieces) + 1) for c in combinations(pieces, n) if sum(c) <= room}
    whole = [c for c in every if not any(sum(c) + s <= room for s, n in (Counter(pieces) - Counter(c)).items())]

    def inside(small, slots):
        return not small or any(x >= small[0] and inside(small[1:], (*slots[:i], x - small[0], *slots[i + 1 :])) for i, x in enumerate(slots))

    return whole, lambda large, small: large == small or inside(small, large)


@settings(max_examples=150, deadline=None)
@given(st.lists(st.integers(1, 12), min_size=1, max_size=7), st.integers(1, 30))
def test_fillings_are_the_undominated_ones(pieces, room):
    counts = Counter(pieces)
    found = packing.fillings(room, sorted(counts), counts, limit=None, tries=None)
    whole, covers = fillings_by_force(room, counts)
    assert found and set(found) <= set(whole) | {()}
    assert not any(a != b and covers(a, b) for a in found for b in found)
    assert all(any(covers(f, w) for f in found) for w in whole)  # every maximal filling is in the result or dominated by one that is


def test_fillings_of_known_cases():
    found = packing.fillings(10, [2, 3, 4, 7], {2: 2, 3: 2, 4: 1, 7: 1})
    assert (7, 3) in found and not any(a != b and packing.dominates(a, b) for a in found for b in found)
    assert packing.fillings(7, [2, 3, 4, 7], {2: 2, 3: 2, 4: 1, 7: 1}) == [(7,)] and packing.fillings(1, [2], {2: 1}) == [()]
    every = packing.fillings(100, [25, 33, 34, 45], {25: 4, 33: 2, 34: 1, 45: 2})
    assert (34, 33, 33) in every and (25, 25, 25, 25) in every
    many = {3: 698_368}  # more pieces than any bound of the search: the best-fit filling stands
    assert packing.fillings(2045, [3], many) == [(3,) * 681] and packing.sequences(packing.complete(many, 2048)) == packing.sequences(packing.solve(many)) == 1024


def check_packing(rows, texts, capacity):
    encode = tokenizing.Encoder(*packing.default_files())
    room = defaultdict(list)
    seen = Counter()
    for r in rows:
        room[r.sequence_id].append((r.offset, r.length))
        seen[r.doc_id] += 1
        candidates = [[*encode.by_library(t or ""), 0] for i, t in texts if i == r.doc_id]
        assert any(zlib.crc32(np.array(ids[r.start : r.start + r.length], "<u4").tobytes()) == r.ids_crc32 for ids in candidates)
    for parts in room.values():
        at = 0
        for offset, n in sorted(parts):
            assert offset == at
            at += n
        assert at <= capacity
    assert seen == Counter({i: sum(len(packing.piece_lengths(len(encode(t)) + 1, capacity)) for j, t in texts if j == i) for i in {i for i, _ in texts}})


def test_packing_of_odd_documents(odd):
    rows = packing.pack(odd).collect()
    check_packing(rows, ROWS, 2048)
    long = sorted((r.piece, r.start, r.length) for r in rows if r.doc_id == 7)
    assert len(long) > 20 and all(n == 2048 for _, _, n in long[1:]) and [s for _, s, _ in long] == list(np.cumsum([0, *[n for _, _, n in long[:-1]]]))


def test_packing_query_by_brute_force(spark, small):
    texts = [tuple(r) for r in spark.read.parquet(f"{small}/documents.parquet").select("doc_id", "text").collect()]
    rows = packing.op2_best_fit_packing(spark, small).collect()
    check_packing(rows, texts, 2048)
    total = sum(r.length for r in rows)
    assert len({r.sequence_id for r in rows}) <= -(-total // 2048) + 2


@settings(max_examples=200, deadline=None)
@given(st.text())
def test_both_encoders_agree(text):
    encode = test_both_encoders_agree.__dict__.setdefault("encode", tokenizing.Encoder(*packing.default_files()))
    assert encode.fast is not None and encode(text) == encode.by_library(text)


def test_special_strings_follow_the_library():
    encode = tokenizing.Encoder(*packing.default_files())
    assert encode("a<|endoftext|>b") == encode.by_library("a<|endoftext|>b")


# --- 3: exact dedup

def test_exact_dedup_of_odd_documents(odd):
    groups = defaultdict(list)
    for i, t in ROWS:
        groups[fold(t)].append(i)
    want = Counter()
    for body, ids in groups.items():
        keep = max((i for i in ids if i is not None), default=None)
        for i in ids:
            want[i, keep, len(ids), i == keep, hashlib.sha256(body).hexdigest()] += 1
    for capacity in (None, 1):
        assert Counter((r.doc_id, r.keep_id, r.group_size, r.kept, r.text_sha256) for r in exact_dedup.deduplicate(odd, capacity).collect()) == want
    kept = exact_dedup.drop_duplicates(odd)
    assert kept.columns == odd.columns and {r.doc_id for r in kept.collect()} == {2, 3, 5, 6, 8, 9, 10, 11, 13, None}


def test_directory_doubles_only_where_needed():
    directory = exact_dedup.build_directory({0: 5, 1: 5, 7: 1}, 3, 6)
    assert len(directory) == 8 and len(set(directory)) == 4 and directory[0] != directory[1] and directory[4] == directory[7]
    assert exact_dedup.build_directory({0: 3}, 4, 6).tolist() == [0]


def test_index_is_stored_and_probed(spark, odd):
    index = exact_dedup.build_index(odd, 1)
    again = exact_dedup.Index(spark, index.path)
    asked = spark.createDataFrame([(1, "the same TEXT"), (2, "not there"), (3, None), (4, "été"), (None, "ONE TWO")], "doc_id long, text string")
    assert {r.doc_id: r.member for r in again.probe(asked).collect()} == {1: 1, 2: None, 3: 4, 4: 11, None: 12}
    owners = again.entries.groupBy(F.input_file_name().alias("file")).agg(F.min("key").alias("low"), F.max("key").alias("high")).orderBy("low").collect()
    assert all(a.high < b.low for a, b in zip(owners, owners[1:], strict=False))  # owner tasks hold ranges of keys


# --- 4: training order

@settings(max_examples=60, deadline=None)
@given(st.integers(1, 5000), st.text(max_size=5))
def test_permutation_is_a_bijection(n, key):
    assert sorted(training_order.Permutation(n, key)(np.arange(n)).tolist()) == list(range(n))


def test_shards_round_trip(spark, odd, tmp_path):
    path = f"file://{tmp_path}/shards"
    rows = training_order.materialise(odd, path, stride=64, records=100).collect()
    records = list(training_order.read_from(path, 0, 100, 64))
    assert len(records) == len(rows) and sorted(r.slot for r in rows) == list(range(len(rows)))
    encode = tokenizing.Encoder(*packing.default_files())
    texts = defaultdict(list)
    for i, t in ROWS:
        texts[i].append([*encode(t), 0])
    for r in rows:
        assert zlib.crc32(records[r.slot].tobytes()) == r.record_crc32 and (r.shard, r.byte_offset) == (r.slot // 100, r.slot % 100 * 128)
        assert any(records[r.slot].tolist() == (w := ids[64 * r.piece : 64 * (r.piece + 1)]) + [0] * (64 - len(w)) and len(w) == r.n_ids for ids in texts[r.doc_id])
    assert [x.tolist() for x in training_order.read_from(path, 777, 100, 64)] == [x.tolist() for x in records[777:]]


def test_training_order_query_by_brute_force(spark, small):
    """Every record of every document of the table, read back from the shards that the query wrote."""
    texts = {r.doc_id: r.text for r in spark.read.parquet(f"{small}/documents.parquet").select("doc_id", "text").collect()}
    df = training_order.op4_training_order(spark, small)
    rows = df.collect()
    encode = tokenizing.Encoder(*packing.default_files())
    width = max(r.n_ids for r in rows)
    ids = {i: [*encode.by_library(t or ""), 0] for i, t in texts.items()}
    assert sorted(r.slot for r in rows) == list(range(len(rows)))
    assert Counter(r.doc_id for r in rows) == Counter({i: -(-len(x) // width) for i, x in ids.items()})
    for r in rows:
        part = ids[r.doc_id][width * r.piece : width * (r.piece + 1)]
        assert r.n_ids == len(part) and r.record_crc32 == zlib.crc32(np.array(part + [0] * (width - len(part)), "<u2").tobytes())


# --- 5: pseudonyms

PII = [
    "card 4111 1111 1111 1111 and 4111-1111-1111-1111 or 4111111111111111, not 4111111111111112",
    "call +1 (743) 555-3824 or mail und.34@mail7.example.com from 152.143.123.131 not 999.1.1.1",
    "born 1987-02-28, not 1987-02-30; 2000/02/29; 31.12.1999; ssn 123-45-6789 not 000-45-6789", None, "", "nothing 12345 here",
]


def luhn(digits):
    d = [int(c) for c in reversed(digits)]
    return (sum(d[0::2]) + sum(sum(divmod(2 * x, 10)) for x in d[1::2])) % 10 == 0


def test_pseudonyms(spark):
    docs = spark.createDataFrame([(i, t, "x", "y") for i, t in enumerate(PII)] + [(9, PII[1], "x", "y")], "doc_id long, text string, n_card string, _found string")
    new = pseudonyms.pseudonymise(docs, "k")
    assert new.columns == ["doc_id", "text", "_found", "n_email", "n_phone", "n_ip", "n_date", "n_ssn", "n_card"]
    found = {r.doc_id: r for r in new.collect()}
    cards = re.findall(r"\d{4}[ -]?\d{4}[ -]?\d{4}[ -]?\d{4}", found[0].text)
    plain = [re.sub(r"\D", "", c) for c in cards]
    assert found[0].n_card == 3 and plain[0] == plain[1] == plain[2] != "4111111111111111" and luhn(plain[0]) and plain[3] == "4111111111111112"
    assert [re.sub(r"\d", "9", c) for c in cards] == ["9999 9999 9999 9999", "9999-9999-9999-9999", "9" * 16, "9" * 16]
    assert re.fullmatch(r"call \+1 \(\d{3}\) \d{3}-\d{4} or mail [a-z]{3}\.\d\d@mail7\.example\.com from (\d+\.){3}\d+ not 999\.1\.1\.1", found[1].text) and found[1].text != PII[1]
    assert all(int(x) < 256 for x in re.search(r"from ([\d.]+) not", found[1].text)[1].split(".")) and found[9].text == found[1].text
    assert (found[2].n_date, found[2].n_ssn) == (3, 1) and "not 1987-02-30" in found[2].text and "not 000-45-6789" in found[2].text
    assert re.search(r"born 19\d\d-", found[2].text) and re.search(r"; 20\d\d/\d\d/\d\d; \d\d\.\d\d\.19\d\d;", found[2].text)
    assert found[3].text is None and found[4].text == "" and found[5].text == PII[5] and found[5].n_card == 0
    other = {r.doc_id: r.text for r in pseudonyms.pseudonymise(docs, "other key").collect()}
    assert other[1] != found[1].text


def test_pseudonyms_are_permutations(spark):
    two = spark.range(100).select(F.lpad(F.col("id").cast("string"), 2, "0").alias("v"))
    assert two.select(pseudonyms.permuted_string(F.col("v"), "k", "x")).distinct().count() == 100
    days = spark.range(36525).select(F.date_format(F.date_add(F.lit("2000-01-01").cast("date"), F.col("id").cast("int")), "yyyy-MM-dd").alias("v"))
    numbers = spark.range(899).select(F.concat(F.lpad((F.col("id") + 1).cast("string"), 3, "0"), F.lit("-01-0001")).alias("v")).where("v NOT LIKE '666%'")
    new = numbers.select(pseudonyms.pseudonym(F.col("v"), "k").alias("n"))
    assert new.distinct().count() == 898 and new.where(pseudonyms.kind_of(F.col("n")) == "ssn").count() == 898
    new = days.select(pseudonyms.pseudonym(F.col("v"), "k").alias("n"))
    assert new.distinct().count() == 36525 and new.where("n LIKE '20__-__-__'").count() == 36525


def pseudonym_by_force(value, key):
    """What pseudonyms.pseudonym does, digit by digit."""

    def noise(kind, r, other):
        return hashlib.sha256(f"{key}|{kind}|{r}|{other}".encode()).hexdigest()

    def shift(half, hexes):
        out = []
        for i, c in enumerate(half):
            k = int(hexes[2 * (i % 32) : 2 * (i % 32) + 2], 16)
            for first, n in (("0", 10), ("a", 26), ("A", 26)):
                if ord(first) <= ord(c) < ord(first) + n:
                    c = chr((ord(c) - ord(first) + k) % n + ord(first))
                    break
            out.append(c)
        return "".join(out)

    def text(v, kind):
        if len(v) < 2:
            return shift(v, noise(kind, 0, ""))
        left, right = v[: len(v) // 2], v[len(v) // 2 :]
        for r in range(1, 7):
            left, right = right, shift(left, noise(kind, r, right))
        return left + right

    def grid(v, a, b, kind):
        left, right = divmod(v, b)
        for r in range(1, 7):
            if r % 2:
                left = (left + int(noise(kind, r, right)[:12], 16)) % a
            else:
                right = (right + int(noise(kind, r, left)[:12], 16)) % b
        return left * b + right

    def laid(digits, shape):
        it = iter(digits)
        return "".join(next(it) if c.isdigit() else c for c in shape)

    digits = re.sub(r"[^0-9]", "", value)
    if "@" in value:
        head, _, rest = value.partition("@")
        return text(head, "email") + "@" + rest
    if value.startswith("+"):
        head = re.match(r"\+\d+", value)[0]
        rest = value[len(head) :]
        return head + laid(text(re.sub(r"\D", "", rest), "phone"), rest)
    if re.fullmatch(r"\d{1,3}(\.\d{1,3}){3}", value):
        parts = [int(x) for x in value.split(".")]
        if max(parts) > 255:
            return value
        new = grid(int.from_bytes(bytes(parts)), 1 << 16, 1 << 16, "ip")
        return ".".join(map(str, new.to_bytes(4)))
    if re.fullmatch(r"\d{4}[-/]\d{2}[-/]\d{2}|\d{2}\.\d{2}\.\d{4}", value):
        import datetime

        form = "%d.%m.%Y" if value[2] == "." else value[4].join(("%Y", "%m", "%d"))
        try:
            day = datetime.datetime.strptime(value, form).date()
        except ValueError:
            return value
        first = datetime.date(day.year // 100 * 100, 1, 1)
        days = (datetime.date(first.year + 100, 1, 1) - first).days
        return (first + datetime.timedelta(grid((day - first).days, *pseudonyms.GRID[days], "date"))).strftime(form)
    if re.fullmatch(r"\d{3}-\d{2}-\d{4}", value):
        if re.search(r"^(000|666|9)|-00-|-0000$", value):
            return value
        areas = [a for a in range(1, 900) if a != 666]
        high, serial = divmod(grid((areas.index(int(digits[:3])) * 99 + int(digits[3:5]) - 1) * 9999 + int(digits[5:]) - 1, 898 * 99, 9999, "ssn"), 9999)
        return f"{areas[high // 99]:03d}-{high % 99 + 1:02d}-{serial + 1:04d}"
    if 13 <= len(digits) <= 19 and luhn(digits):
        new = text(digits[:-1], "card")
        return laid(next(new + c for c in "0123456789" if luhn(new + c)), value)
    return value


def test_pseudonym_query_by_brute_force(spark, small):
    rows = pseudonyms.op5_pii_pseudonyms(spark, small).collect()
    texts = {r.doc_id: r.text for r in spark.read.parquet(f"{small}/documents.parquet").select("doc_id", "text").collect()}
    changed = 0
    for r in rows:
        want = re.sub(pseudonyms.ANY, lambda m: pseudonym_by_force(m[0], pseudonyms.KEY), texts[r.doc_id], flags=re.ASCII)
        assert r.text == want
        changed += want != texts[r.doc_id]
    assert len(rows) == len(texts) and changed > 40
    for t in PII:
        if t:
            one = pseudonyms.pseudonymise(spark.createDataFrame([(1, t)], "doc_id long, text string"), "k").first().text
            assert one == re.sub(pseudonyms.ANY, lambda m: pseudonym_by_force(m[0], "k"), t, flags=re.ASCII)


# --- 6: media

@settings(max_examples=60, deadline=None)
@given(st.binary(max_size=1000))
def test_pictures_round_trip(raw):
    payload = media.pad(raw)
    assert len(payload) % 192 == 0 and payload and payload.startswith(raw) and media.from_png(media.to_png(payload)) == payload


def test_html_items_keep_order_and_captions():
    d = "a" * 64
    html = f"<style>x</style><p>One <b>two</b><p>three<figure><img src='sha256:{d}' alt=z><figcaption>Cap &amp; tion</figcaption></figure>four<img src='/x.png' alt='there'><script>no</script><figure><figcaption>first</figcaption><video src='sha256:{d}'></video></figure>"
    assert [(x["position"], x["kind"], x["text"], x["digest"] and x["digest"][:1], x["caption"]) for x in media.interleave(html)] == [
        (0, "text", "One two", None, None), (1, "text", "three", None, None), (2, "image", None, "a", "Cap & tion"), (3, "text", "four", None, None), (4, "image", None, None, "there"), (5, "video", None, "a", "first")]
    assert media.interleave(None) == [] == media.interleave("") and media.interleave("<p>open <figcaption>x")[0]["text"] == "open"


def test_media_of_odd_documents(odd, spark):
    store = media.store_texts(odd)
    known = media.read_back(store)
    rows = media.resolve(store.select("digest", "refs"), known).select(F.explode("refs").alias("ref"), "payload_bytes", "payload_sha256", "tail_crc32", "feature").collect()
    assert Counter(r.ref.doc_id for r in rows) == Counter(i for i, _ in ROWS)
    for r in rows:
        payloads = [media.pad((t or "").encode()) for i, t in ROWS if i == r.ref.doc_id]
        assert any((r.payload_bytes, r.payload_sha256, r.tail_crc32) == (len(p), hashlib.sha256(p).hexdigest(), zlib.crc32(p[-16:])) for p in payloads) and r.ref.caption.startswith(f"document {r.ref.doc_id}: ")
    digest = known.first()["digest"]
    pages = spark.createDataFrame([(1, f"<p>a<img src='sha256:{digest}'>"), (2, f"<img src='sha256:{'0' * 64}'>"), (3, None)], "page_id long, html string")
    items = {(r.page_id, r.position): r.feature is not None for r in media.interleaved_pages(pages, store).collect()}
    assert items == {(1, 0): False, (1, 1): True, (2, 0): False}


def test_media_query_by_brute_force(spark, small):
    """Every row of the query, from the texts alone; the stored form by another PNG reading of its parts."""
    texts = {r.doc_id: r.text or "" for r in spark.read.parquet(f"{small}/documents.parquet").select("doc_id", "text").collect()}
    rows = media.op6_media_columns(spark, small).collect()
    assert Counter(r.doc_id for r in rows) == Counter(list(texts))
    by_text, places = {}, Counter()
    for r in rows:
        text = texts[r.doc_id]
        raw = text.encode()
        payload = raw + b" " * (192 * max(1, -(-len(raw) // 192)) - len(raw))
        lines = b"".join(b"\0" + payload[i : i + 192] for i in range(0, len(payload), 192))
        parts = [(b"IHDR", len(payload) // 192), (b"IDAT", zlib.compress(lines, 1)), (b"IEND", b"")]
        parts[0] = (b"IHDR", (192).to_bytes(4) + parts[0][1].to_bytes(4) + bytes([8, 0, 0, 0, 0]))
        stored = b"\x89PNG\r\n\x1a\n" + b"".join(len(b).to_bytes(4) + k + b + zlib.crc32(k + b).to_bytes(4) for k, b in parts)
        assert (r.n_bytes, r.payload_bytes, r.payload_sha256, r.tail_crc32) == (len(raw), len(payload), hashlib.sha256(payload).hexdigest(), zlib.crc32(payload[-16:]))
        assert (r.media_bytes, r.media_sha256) == (len(stored), hashlib.sha256(stored).hexdigest())
        mean = sum(payload) * 1000 // len(payload)
        assert f";m{mean};" in r.feature and by_text.setdefault(text, r.feature) == r.feature
        shown = [" ".join(x.split()) for x in text.split("\n")]
        before = [x for x in shown[: (len(shown) + 1) // 2] if x]
        said = [x for x in shown if x]
        assert (r.position, r.n_items, r.n_texts, r.texts_crc32) == (len(before), len(said) + 1, len(said), zlib.crc32("\n".join(said).encode()))
        assert r.caption == f"document {r.doc_id}: {len(shown)} lines, {len(text.split())} words"
        places[r.position] += 1
    assert len(places) > 5


# --- 7: language

def test_language_on_held_out_rows(spark, small):
    rows = language_id_query(spark, small)
    langs = {r.doc_id: r.lang for r in spark.read.parquet(f"{small}/documents.parquet").select("doc_id", "lang").collect()}
    out = [r for r in rows if r.held_out]
    assert {r.doc_id for r in out} == {i for i in langs if zlib.crc32(str(i).encode()) % 3 == 1}
    assert sum(r.lang_pred == langs[r.doc_id] for r in out) / len(out) >= 0.95 and all(0 <= r.score <= 1 for r in rows)
    assert sum(r.rejected for r in rows) < 0.03 * len(rows)


def test_short_clean_rows_are_kept(spark, small):
    """Rejections of labelled rows with letters, by folded length."""
    docs = spark.read.parquet(f"{small}/../sf0.1/documents.parquet")
    classify = language_id.Classifier(language_id.fit(docs))
    short = [(classify(r.text), r.lang) for r in docs.where("lang IS NOT NULL AND length(text) < 60").collect() if 0 < len(language_id.fold(r.text)) < 40]
    assert len(short) > 50 and sum(x[3] for x, _ in short) <= 0.02 * len(short)
    assert sum(x[0] == lang for x, lang in short) >= 0.9 * len(short)


@settings(max_examples=200, deadline=None)
@given(st.text("abc ", min_size=1, max_size=60), st.text("abc ", min_size=1, max_size=30))
def test_longest_matches(content, text):
    content, text = content.encode() * 2, text.encode()
    want = sum(max(n for n in range(len(text) - i + 1) if text[i : i + n] in content) for i in range(len(text)))
    assert language_id.Matches(content).total(text) == want


def language_id_query(spark, small):
    return language_id.op7_language_id(spark, small).collect()


def test_language_of_odd_documents(spark, odd):
    content = {"a": b"the same text one two " * 50, "b": "été déjà vu encore ".encode() * 50}
    found = {r.doc_id: r for r in language_id.predict(odd, content).collect()}
    assert [found[i].lang_pred for i in (4, 5, 6)] == ["und"] * 3 and all(found[i].rejected for i in (4, 5, 6))
    assert found[1].lang_pred == "a" and language_id.fit(odd) == {}
    other = spark.createDataFrame([(1, "Encore ÉTÉ, déjà vu encore!", "x")], "doc_id long, text string, lang string")
    assert language_id.predict(other, content).first().lang_pred == "b"
    assert language_id.predict(odd, {}).where("lang_pred <> 'und' OR NOT rejected").count() == 0
    signs = spark.createDataFrame([(1, "½ ① 12"), (2, "½ a")], "doc_id long, text string")
    assert {r.doc_id: r.lang_pred == "und" for r in language_id.predict(signs, content).collect()} == {1: True, 2: False}


# --- 8: shingle join

def components_by_force(texts, width, percent):
    sets, parent = [], {}
    for i, t in texts:
        words = fold(t).split()
        sets.append((i, frozenset(tuple(words[j : j + width]) for j in range(max(1, len(words) - width + 1))) if words else frozenset()))
        parent.setdefault(i, i)

    def find(x):
        while parent[x] != x:
            x = parent[x]
        return x

    for n, (i, a) in enumerate(sets):
        for j, b in sets[:n]:
            if a and b and 100 * len(a & b) >= percent * len(a | b):
                x, y = find(i), find(j)
                parent[max(x, y)] = min(x, y)
    return Counter((i, len(s), find(i)) for i, s in sets)


@pytest.mark.parametrize(("width", "percent", "most"), [(3, 90, 64), (3, 90, 1), (5, 80, 1), (2, 50, 1)])
def test_components_by_brute_force(spark, monkeypatch, width, percent, most):
    monkeypatch.setattr(ngram_join, "FAMILY_SETS", most)
    rng = np.random.default_rng(width + percent)
    base = [[f"w{rng.integers(400)}" for _ in range(n)] for n in (5, 12, 30, 60, 120, 300)]
    texts = [(i, t) for i, t in ROWS if i is not None and i < 7]
    for n in range(90):
        words = list(base[n % 6])
        for _ in range(int(rng.integers(0, 1 + len(words) // 12))):
            words[int(rng.integers(len(words)))] = f"x{rng.integers(50)}"
        if rng.random() < 0.3:
            words = words[: len(words) - int(rng.integers(1, 4))]
        texts.append((100 + n, " ".join(words)))
    docs = spark.createDataFrame(texts, "doc_id long, text string")
    got = Counter((r.doc_id, r.n_shingles, r.component_id) for r in ngram_join.linked_components(docs, width, percent).collect())
    assert got == components_by_force(texts, width, percent)


@settings(max_examples=150, deadline=None)
@given(st.integers(1, 400), st.integers(0, 40), st.integers(0, 40), st.sampled_from([50, 80, 90]), st.integers(0, 1 << 30))
def test_partners_share_enough_signatures(n, out, new, percent, seed):
    rng = np.random.default_rng(seed)
    one = np.unique(rng.integers(0, 1 << 63, n, dtype=np.uint64))
    two = np.unique(np.concatenate([one[min(out, len(one)) :], rng.integers(0, 1 << 63, new, dtype=np.uint64)]))
    both = len(np.intersect1d(one, two))
    if len(two) and 100 * both >= percent * (len(one) + len(two) - both):
        sign = ngram_join.PartEnum(percent)
        a, b, need_a, need_b = sign(one), sign(two), sign.need(one), sign.need(two)
        shared = np.intersect1d(a, b)
        counts = [int((shared & np.uint64(1) == parity).sum()) for parity in (0, 1)]
        assert any(counts[p] >= max(need_a[p], need_b[p]) for p in (0, 1))


def test_odd_documents_and_stage(odd):
    found = Counter((r.doc_id, r.component_id) for r in ngram_join.linked_components(odd, 5, 80).collect())
    assert found == Counter({(1, 1): 1, (2, 1): 1, (3, 3): 1, (4, 4): 1, (5, 5): 1, (6, 6): 1, (7, 7): 1, (8, 7): 1, (9, 7): 1, (10, 10): 1, (11, 11): 1, (12, 12): 2, (13, 12): 1, (None, None): 1})
    kept = ngram_join.keep_one_of_each(odd)
    assert kept.columns == odd.columns and Counter(r.doc_id for r in kept.collect()) == Counter({1: 1, 3: 1, 4: 1, 5: 1, 6: 1, 7: 1, 10: 1, 11: 1, 12: 1, None: 1})


def test_stages_tell_rows_of_one_id_apart(spark):
    """Ids that stand on several rows or are null: each row is judged by its own text, and of repeated rows one stays."""
    rows = [(5, "alpha"), (9, "Alpha"), (5, "unique"), (None, "zz"), (20, "zz"), (7, "x"), (7, "x"), (None, "only"), (None, "only"), (8, ""), (8, None), (8, "")]
    docs = spark.createDataFrame([(i, t, "s") for i, t in rows], "doc_id long, text string, digest string")
    kept = exact_dedup.drop_duplicates(docs)
    got = Counter((r.doc_id, r.text or "") for r in kept.collect())
    assert kept.columns == docs.columns and got == Counter([(9, "Alpha"), (5, "unique"), (20, "zz"), (7, "x"), (None, "only"), (8, "")])
    kept = ngram_join.keep_one_of_each(docs)
    got = Counter((r.doc_id, r.text or "") for r in kept.collect())
    assert kept.columns == docs.columns and got == Counter([(5, "alpha"), (5, "unique"), (20, "zz"), (7, "x"), (None, "only"), (8, ""), (8, ""), (8, "")])


@pytest.mark.parametrize(("width", "percent"), [(5, 80), (3, 90)])
def test_families_of_thousands_by_brute_force(spark, width, percent):
    """A family of some thousand sets: edits of one text, texts that share a long passage, and copies of a second text within these."""
    rng = np.random.default_rng(percent)
    word = lambda: f"w{rng.integers(3000)}"
    first, second, passage = ([word() for _ in range(n)] for n in (70, 60, 40))
    texts = []
    for n in range(2400):
        words = list(first) if n % 3 else passage + (list(second) if n % 2 else [word() for _ in range(int(rng.integers(5, 60)))])
        for _ in range(int(rng.integers(0, 6))):
            words[int(rng.integers(len(words)))] = word()
        if n % 7 == 0:
            del words[-int(rng.integers(1, 8)):]
        texts.append((n, " ".join(words)))
    got = Counter((r.doc_id, r.n_shingles, r.component_id) for r in ngram_join.linked_components(spark.createDataFrame(texts, "doc_id long, text string"), width, percent).collect())
    assert got == components_by_force(texts, width, percent)


def test_a_family_gives_about_one_candidate_link_a_set(spark, monkeypatch):
    """Each set of a family is in many groups, of different smallest members; joins over links are to grow with the sets."""
    rng = np.random.default_rng(4)
    first = [f"w{i}" for i in range(150)]
    texts = []
    for n in range(300):
        words = list(first)
        for _ in range(4):
            words[int(rng.integers(len(words)))] = f"x{rng.integers(5000)}"
        texts.append((n, " ".join(words)))
    links, joined = [], ngram_join.components
    monkeypatch.setattr(ngram_join, "components", lambda rows: links.append([(r.a, r.b) for r in rows.collect()]) or joined(rows))
    docs = spark.createDataFrame(texts, "doc_id long, text string")
    got = Counter((r.doc_id, r.n_shingles, r.component_id) for r in ngram_join.linked_components(docs, 5, 80).collect())
    assert got == components_by_force(texts, 5, 80)
    assert all(a < b for a, b in links[0]) and 299 <= len(links[0]) <= 600


def test_fewer_links_connect_the_same(spark):
    chance = np.random.default_rng(8)
    for n, k in ((12, 9), (40, 35), (40, 90)):
        pairs = {tuple(sorted(map(int, chance.choice(n, 2, replace=False)))) for _ in range(k)}
        links = spark.createDataFrame(sorted(pairs), "a long, b long")
        fewer = ngram_join.fewer_links(links)
        assert fewer.where("a >= b").isEmpty() and fewer.count() <= len(pairs)
        assert sorted(map(tuple, ngram_join.components(fewer).collect())) == sorted(map(tuple, ngram_join.components(links).collect()))


# --- 9: mixing

@pytest.mark.parametrize("weights", [{"a": 5, "b": 3.3, "c": 1, None: 0.2}, {"a": 1, "b": 1, "c": 1, None: 1}, {"a": 0.9998, "b": 0.0001, "c": 0.0001, None: 0.0001}, {"a": 1 / 3}, None])
def test_schedule_deviates_by_less_than_a_block_from_the_targets(spark, weights):
    """Against the weights as given, over several periods."""
    sizes = {"a": 900, "b": 60, "c": 7, None: 3}
    given = mixing.shares(sizes, weights)
    period = sum(given.values())
    plan = [s for _, s in sorted((r.slot, r.source) for r in mixing.schedule(spark, given).collect())]
    assert len(plan) == period and Counter(plan) == Counter(given)
    want = {s: Fraction(str((weights or {}).get(s, 1))) if weights else Fraction(given[s]) for s in sizes}
    share = {s: w / sum(want.values()) for s, w in want.items()}
    rounds = 3 if period <= mixing.MOST_PERIOD // 10 or period < 3 else 1
    slack = Fraction(0) if all(Fraction(given[s], period) == share[s] for s in sizes) else Fraction(1)
    assert slack == 0 or weights == {"a": 1 / 3}  # only such weights need rounding
    done = Counter()
    for t, source in enumerate(plan * rounds, 1):
        done[source] += 1
        assert abs(done[source] - share[source] * t) < 1 + slack * -(-t // period)
    assert all(done[s] == given[s] * rounds for s in sizes)


def test_equal_weights_never_drift(spark):
    given = mixing.shares({"a": 1, "b": 1, "c": 1}, {"a": 0.1, "b": 0.1, "c": 0.1})
    assert given == {"a": 1, "b": 1, "c": 1}
    with pytest.raises(ValueError):
        mixing.shares({"a": 1}, {"a": 0})


def test_mixing_of_odd_documents(spark, odd):
    found = mixing.mix_documents(odd).collect()
    assert Counter(r.doc_id for r in found) == Counter(i for i, _ in ROWS) and len({r.position for r in found}) == len(ROWS)
    for docs in (odd, odd.withColumnsRenamed({"key": "_id", "digest": "_position", "rep": "_gone"})):
        stage = mixing.in_mixed_order(docs)
        assert stage.columns == docs.columns and Counter(r.doc_id for r in stage.collect()) == Counter(i for i, _ in ROWS)
        assert ngram_join.keep_one_of_each(docs).columns == exact_dedup.drop_duplicates(docs).columns == docs.columns


# --- 10: licences

def test_licences(spark):
    files = spark.createDataFrame([
        (1, "a/LICENSE", "Some words.\nReleased under the MIT License.\n"), (2, "a/b/c/x.txt", "nothing"), (3, "a/b/y.txt", "x\nLicensed under the Apache License,\nVersion 2.0."),
        (4, "z.txt", None), (5, "a/b/COPYING.md", "This work is licensed under the GNU General Public License, version 3"), (6, None, "Released under the MIT License."), (7, "ab/q", "license to the and of words that say nothing"),
        (8, "a/b/c/d/x.txt", ""), (8, "a/b/c/d/x.txt", ""), (9, "a/x/LICENSE.txt", "The MIT License (MIT)")], "doc_id long, path string, text string")
    found = Counter((r.doc_id, r.own_licence, r.licence, r.inherited_from) for r in licences.scan(files).collect())
    assert found == Counter({(1, "MIT", "MIT", None): 1, (2, None, "GPL-3.0", "a/b"): 1, (3, "Apache-2.0", "Apache-2.0", None): 1, (4, None, None, None): 1, (5, "GPL-3.0", "GPL-3.0", None): 1,
                             (6, "MIT", "MIT", None): 1, (7, None, None, None): 1, (8, None, "GPL-3.0", "a/b"): 2, (9, "MIT", "MIT", None): 1})


LICENCE_LINES = {
    "Licensed under CC BY-NC 4.0.": "CC-BY-NC-4.0", "This work is licensed under the GNU General Public License, version 3.": "GPL-3.0",
    "Released under the MIT License.": "MIT", "Licensed under the Apache License, Version 2.0.": "Apache-2.0"}


def test_every_licence_line_of_the_tables_has_its_name(spark, small):
    docs = spark.read.parquet(f"{small}/documents.parquet")
    matcher = licences.Matcher(licences.document_frequencies(docs))
    seen = Counter()
    for r in docs.collect():
        lines = [x for x in (r.text or "").split("\n") if re.search(r"licen[cs]|\bcc by|\bspdx", x, re.IGNORECASE)]
        assert set(lines) <= set(LICENCE_LINES)
        assert matcher.best(r.text or "")[0] in ({LICENCE_LINES[x] for x in lines} or {None})
        seen.update(lines)
    assert set(seen) == set(LICENCE_LINES)
    for line, name in LICENCE_LINES.items():
        assert matcher.best(f"Some prose. And more of it.\n{line} Then the prose of other things goes on in this line.")[0] == name


def test_short_names_and_identifiers(spark, small):
    matcher = licences.Matcher(licences.document_frequencies(spark.read.parquet(f"{small}/documents.parquet")))
    for line, name in {
        "Licensed under CC BY 4.0": "CC-BY-4.0", "CC BY-NC-SA 3.0": "CC-BY-NC-SA-3.0", "License: CC-BY-ND-4.0": "CC-BY-ND-4.0", "Licensed under CC0 1.0": "CC0-1.0",
        "# SPDX-License-Identifier: MIT": "MIT", "// SPDX-License-Identifier: GPL-2.0-only": "GPL-2.0", "SPDX-License-Identifier: BSD-2-Clause": "BSD-2-Clause",
        "SPDX-License-Identifier: CC-BY-NC-4.0": "CC-BY-NC-4.0", "Licensed under GPLv3": "GPL-3.0", "ISC License": "ISC", "Licensed under the Apache License, Version 1.1": "Apache-1.1",
        "GNU Affero General Public License, version 3": "AGPL-3.0", "SPDX-License-Identifier: Nonesuch": None, "Licensed under CC BY 7.0": None, "This work is licensed under the Nonesuch License": None,
    }.items():
        assert matcher.best(f"x y\n{line}\n\nz")[0] == name, line


def test_texts_without_a_cue_stay_below_the_threshold(spark, small):
    matcher = licences.Matcher(licences.document_frequencies(spark.read.parquet(f"{small}/documents.parquet")))
    for _, (vector, _) in matcher.templates:
        assert matcher.nearest([w for w in vector if w not in matcher.cues])[1] < matcher.threshold


def test_notices_and_lines_that_name_licences_loosely(spark, small):
    matcher = licences.Matcher(licences.document_frequencies(spark.read.parquet(f"{small}/documents.parquet")))
    for name, notice in licences.NOTICES.items():
        lines = re.findall(r"\S+(?: \S+){0,11}", " ".join(notice.split()))
        head = "\n".join(["/*", " * Copyright (c) 2020 Somebody", " *", *(f" * {x}" for x in lines), " */", "", "int main(void) { return 0; }"])
        assert matcher.best(head)[0] == name, name
    for line, name in {"GNU Lesser General Public License, version 3": "LGPL-3.0", "This work is under a Creative Commons Attribution 4.0 International License": "CC-BY-4.0"}.items():
        assert matcher.best(f"x y\n{line}\n\nz")[0] == name, line


def test_licence_query_by_brute_force(spark, small):
    """Own licences from the fixed lines that the tables hold, directories from the addresses: nothing of the operator is used."""
    docs = spark.read.parquet(f"{small}/documents.parquet").collect()
    pages = spark.read.parquet(f"{small}/pages.parquet").collect()

    def stated(text):
        return {name for line, name in LICENCE_LINES.items() if line in (text or "")}

    got = licences.op10_license_scan(spark, small).collect()
    of_doc, of_page = ({r[k]: r for r in got if r[k] is not None} for k in ("doc_id", "page_id"))
    assert len(got) == len(docs) + len(pages) == len(of_doc) + len(of_page)
    for d in docs:
        assert of_doc[d.doc_id].own_licence in (stated(d.text) or {None}) and of_doc[d.doc_id].licence == of_doc[d.doc_id].own_licence
    where, given = {}, defaultdict(set)
    for p in pages:
        where[p.page_id] = re.sub(r"^[a-z]+://|[?#].*", "", p.url).split("/")[:-1]
        assert of_page[p.page_id].own_licence in (stated(p.html) or {None})
        given["/".join(where[p.page_id])] |= stated(p.html)
    depths = Counter()
    for i, parts in where.items():
        above = next(("/".join(parts[:n]) for n in range(len(parts), 0, -1) if given.get("/".join(parts[:n]))), None)
        r = of_page[i]
        if r.own_licence is None:
            assert r.inherited_from == above and (r.licence is None if above is None else r.licence in given[above])
            depths[None if above is None else len(parts) - above.count("/") - 1] += 1
    assert sum(n for d, n in depths.items() if d == 0) > 0


def test_licences_come_from_the_nearest_ancestor(spark):
    pages = spark.createDataFrame([
        (1, "https://h.example/a/", "<p>Released under the MIT License.</p>"), (2, "http://H.example/a/b/c/d?x=1#y", "<p>text</p>"), (3, "h.example/a/b/", "<p>Licensed under the Apache License,\nVersion 2.0.</p>"),
        (4, "https://h.example/a/b/c/e/f.html", None), (5, "https://h.example/z/q", "t"), (6, None, "t"), (7, "https://h.example/a/x", "<script>Released under the MIT License.</script>")], "page_id long, url string, html string")
    files = licences.page_files(pages)
    found = {r.page_id: (r.own_licence, r.licence, r.inherited_from) for r in licences.scan(files, speaks_for=F.lit(True), keys=("doc_id", "page_id")).collect()}
    assert found == {1: ("MIT", "MIT", None), 2: (None, "Apache-2.0", "h.example/a/b"), 3: ("Apache-2.0", "Apache-2.0", None), 4: (None, "Apache-2.0", "h.example/a/b"),
                     5: (None, None, None), 6: (None, None, None), 7: (None, "MIT", "h.example/a")}


def test_shared_paths_differ(spark):
    assert shared_path(spark, "x") != shared_path(spark, "x")


def test_words_a_task_remembers_are_few():
    """About 150 bytes a word, in two workers of an executor."""
    from rowmeet.llm import ngram_join

    known = ngram_join._WordHashes()
    for i in range(250_000):
        assert known[b"%d" % i] is not None
    assert len(known) <= 100_000
