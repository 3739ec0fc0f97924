"""Language identification by compression with per-language dictionaries.

For each language a raw-content zstandard dictionary is cut from labelled text. A text is folded
(lower case, runs of non-letters become one space), cut into chunks, and every chunk is compressed
with each language's dictionary; the language with the smallest total wins. A text is rejected
when it has no letter or when the runner-up is within `margin` of the winner. Sizes are whole bytes, so where a
single byte would be more than the margin (short texts), texts that tie are compared with the dictionaries' content itself:
the lengths of the longest matches from every place of the text are summed, and if these are equal too, how often its words stand in
the content counts. Such a text is rejected only when this ties as well; its margin is that of the match lengths.

Fitting uses a bounded sample of labelled rows: about `per_lang` rows a language, chosen by a hash
of doc_id (twice per_lang rows a language are expected to reach the driver), of which about
`SLICE` folded bytes, from `SPREAD` places spread over the text, enter the dictionary until it holds `dict_bytes`. The number of labelled rows a language
is counted over all rows. Prediction reads every whole text, and nothing but the text.

Scale: one aggregation over (doc_id, lang), one filtered scan for the sample, then one map over
the texts with no shuffle. What goes to the executors is languages x dict_bytes.

Defined results: null text, empty text and text without letters are `und` with score 0 and
rejected; rows with a null doc_id or lang never teach; ties between languages go to the one with
more labelled rows, then to the smaller name; very long texts are compressed whole, chunk by chunk; with no labelled row every text is `und`; repeated rows are predicted alike; other columns
are not read.
"""

from __future__ import annotations

import re
from collections import defaultdict
from collections.abc import Iterator

import numpy as np
import pyarrow as pa
import zstandard
from pyspark.sql import Column, DataFrame, SparkSession
from pyspark.sql import functions as F

PER_LANG = 150
DICT_BYTES = 128 * 1024
SLICE = 2048
SPREAD = 4
CHUNK = 4096
MARGIN = 0.003
UNKNOWN = "und"

_NOT_LETTERS = re.compile(r"[\W\d_]+")

PREDICTION = "doc_id long, lang_pred string, score double, margin double, rejected boolean"


def held_out(doc_id: Column) -> Column:
    """True where crc32 of the id's text is 1 modulo 3: these rows never teach."""
    return F.coalesce(F.pmod(F.crc32(doc_id.cast("string").cast("binary")), F.lit(3)) == 1, F.lit(False))


def fold(text: str | None) -> bytes:
    """Lower case, letters only, runs of anything else as one space; empty where there is no letter (number signs such as a half aren't letters)."""
    folded = _NOT_LETTERS.sub(" ", (text or "").lower()).strip()
    return folded.encode("utf-8", "surrogatepass") if any(map(str.isalpha, folded)) else b""


def fit(docs: DataFrame, per_lang: int = PER_LANG, dict_bytes: int = DICT_BYTES) -> dict[str, bytes]:
    """Language -> dictionary content, from rows that aren't held out and have a language; the most frequent language first."""
    teach = docs.where(F.col("lang").isNotNull() & F.col("doc_id").isNotNull() & ~held_out(F.col("doc_id")))
    counts = {r["lang"]: r["n"] for r in teach.groupBy("lang").agg(F.count(F.lit(1)).alias("n")).collect()}
    if not counts:
        return {}
    place = F.pmod(F.xxhash64(F.col("doc_id"), F.lit("teach")), F.lit(1 << 40)) / F.lit(float(1 << 40))
    each = SLICE // SPREAD
    parts = F.array(*[F.substring(F.col("text"), F.floor(F.length("text") * F.lit(i / SPREAD)).cast("int") + 1, F.lit(2 * each)) for i in range(SPREAD)])
    below = F.create_map(*[x for lang, n in sorted(counts.items()) for x in (F.lit(lang), F.lit(min(1.0, 2.0 * per_lang / n)))])
    sample = teach.where(place < F.element_at(below, F.col("lang"))).select("lang", place.alias("place"), "doc_id", parts.alias("parts"), F.length("text").alias("n"))
    taken: dict[str, list[bytes]] = defaultdict(list)
    size: dict[str, int] = defaultdict(int)
    for r in sorted(sample.collect(), key=lambda r: (r["lang"], r["place"], r["doc_id"], r["parts"][0] or "")):
        # The first part of a short text is the whole text.
        folded = fold(r["parts"][0])[:SLICE] if (r["n"] or 0) <= 2 * each else b" ".join(fold(p)[:each] for p in r["parts"])
        if size[r["lang"]] < dict_bytes and folded:
            taken[r["lang"]].append(folded)
            size[r["lang"]] += len(folded) + 1
    # The content nearest to the text is the cheapest to refer to, so order is kept and the end is cut.
    return {lang: b" ".join(taken[lang])[:dict_bytes] for lang in sorted(taken, key=lambda x: (-counts[x], x))}


class Matches:
    """Finds the longest matches of a text with a content, by the sorted eight bytes from every place of it."""

    def __init__(self, content: bytes) -> None:
        self.content = content
        keys = self._keys(content)
        self.order = np.argsort(keys, kind="stable")
        self.keys = keys[self.order]

    @staticmethod
    def _keys(data: bytes) -> np.ndarray:
        raw = np.frombuffer(data + bytes(8), np.uint8).astype(np.uint64)
        keys = np.zeros(len(data), np.uint64)
        for k in range(8):
            keys = keys << np.uint64(8) | raw[k : k + len(data)]
        return keys

    def total(self, text: bytes) -> int:
        """The sum of the longest matches from every place of the text; no byte of either may be 0."""
        asked = self._keys(text)
        low, high = np.searchsorted(self.keys, asked, "left"), np.searchsorted(self.keys, asked, "right")
        total = longest = 0
        for i, (key, a, b) in enumerate(zip(asked.tolist(), low.tolist(), high.tolist(), strict=True)):
            longest = max(longest - 1, 0)  # what was matched from the place before
            if a == b:
                for n in (a - 1, a):
                    if 0 <= n < len(self.keys):
                        differ = key ^ int(self.keys[n])
                        longest = max(longest, min((64 - differ.bit_length()) // 8, len(text) - i))
            elif len(text) - i <= 8:
                longest = len(text) - i
            else:
                longest = max(longest, 8)
                for at in self.order[a:b].tolist():
                    while i + longest < len(text) and self.content[at : at + longest + 1] == text[i : i + longest + 1]:
                        longest += 1
            total += longest
        return total


class Classifier:
    """Compresses with every language's dictionary; small chunks keep the dictionary, not the text itself, in charge."""

    def __init__(self, content: dict[str, bytes], margin: float = MARGIN, chunk: int = CHUNK) -> None:
        self.languages = list(content)
        self.margin, self.chunk = margin, chunk
        settings = zstandard.ZstdCompressionParameters(
            strategy=zstandard.STRATEGY_GREEDY, min_match=3, search_log=5, window_log=18, hash_log=16, chain_log=16, write_content_size=0)
        self.content = [b" " + content[lang] + b" " for lang in self.languages]
        self.coders = []
        self.matches: list[Matches] | None = None  # made when a text needs them
        for lang in self.languages:
            known = zstandard.ZstdCompressionDict(content[lang], dict_type=zstandard.DICT_TYPE_RAWCONTENT)
            known.precompute_compress(compression_params=settings)
            self.coders.append(zstandard.ZstdCompressor(dict_data=known, compression_params=settings))

    def __call__(self, text: str | None) -> tuple[str, float, float, bool]:
        folded = fold(text)
        if not folded or not self.coders:
            return UNKNOWN, 0.0, 0.0, True
        chunks = [folded[i : i + self.chunk] for i in range(0, len(folded), self.chunk)]
        sizes = sorted((sum(len(coder.compress(c)) for c in chunks), rank) for rank, coder in enumerate(self.coders))
        best, lang = sizes[0][0], self.languages[sizes[0][1]]
        second = sizes[1][0] if len(sizes) > 1 else len(folded) + 16 * len(chunks)
        margin = max(0.0, (second - best) / max(second, 1))
        if margin < self.margin and second * self.margin < 1 and len(sizes) > 1:
            return self.closest(folded)
        return lang, min(1.0, 0.5 + 2.5 * margin), margin, margin < self.margin

    def closest(self, folded: bytes) -> tuple[str, float, float, bool]:
        """For texts that compress alike: matches with the content, then occurrences of the text's words in it."""
        if self.matches is None:
            self.matches = [Matches(known) for known in self.content]
        text = b" " + folded + b" "
        found = [(-matches.total(text), -sum(matches.content.count(b" " + w + b" ") for w in folded.split()) / len(matches.content), rank)
                 for rank, matches in enumerate(self.matches)]
        found.sort()
        (best, often, rank), (second, less, _) = found[:2]
        margin = (second - best) / -best if best else 0.0
        return self.languages[rank], min(1.0, 0.5 + 2.5 * margin), margin, (best, often) == (second, less)


def predict(docs: DataFrame, content: dict[str, bytes], margin: float = MARGIN) -> DataFrame:
    """One row a document: doc_id, lang_pred, score, margin, rejected."""

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        classify = Classifier(content, margin)
        for batch in batches:
            found = [classify(t) for t in batch.column(1).to_pylist()]
            lang, score, margins, rejected = (list(x) for x in zip(*found, strict=True)) if found else ([], [], [], [])
            yield pa.RecordBatch.from_arrays(
                [batch.column(0), pa.array(lang, pa.string()), pa.array(score, pa.float64()), pa.array(margins, pa.float64()), pa.array(rejected, pa.bool_())],
                names=["doc_id", "lang_pred", "score", "margin", "rejected"])

    return docs.select(F.col("doc_id").cast("long"), F.col("text").cast("string")).mapInArrow(run, PREDICTION)


def keep_identified(docs: DataFrame) -> DataFrame:
    """The pipeline's stage: documents that the classifier rejects go; columns and values as they came."""
    content = fit(docs)

    columns = docs.columns

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        classify = Classifier(content)
        for batch in batches:
            texts = batch.column(columns.index("text")).to_pylist()
            yield batch.filter(pa.array([not classify(t)[3] for t in texts], pa.bool_()))

    return docs.mapInArrow(run, docs.schema)


def op7_language_id(spark: SparkSession, sf_dir: str) -> DataFrame:
    docs = spark.read.parquet(f"{sf_dir}/documents.parquet").select("doc_id", "text", "lang")
    found = predict(docs, fit(docs))
    return found.select("doc_id", held_out(F.col("doc_id")).alias("held_out"), "lang_pred", "score", "margin", "rejected")
