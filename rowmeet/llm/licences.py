"""License scans: sparse TF-IDF cosine of lines to templates, then inheritance from the nearest ancestor directory.

Files are rows (doc_id, path, text). Every line of a file that holds a cue is a candidate
header, and so is every sentence of such a line; runs of up to `SPAN` lines (or sentences) around it count as well, so statements may be
broken or stand in prose. Cues are words of the templates, chosen so that no text without one reaches the threshold. Candidates and
templates are sparse TF-IDF vectors over the templates' words (other words count in a candidate's length
with the weight of a word never seen in the corpus); the best cosine of at least `threshold` is the file's own licence,
where the candidate has the parts of the licence's name, version included, that the template has (and all of a template of up to `WHOLE` words). Templates are fixed statements, identifiers,
short and long names of common licences; an expression of several licences has no template of its own. Document
frequencies are counted over all lines-bearing files of the corpus, not over a sample.

Blocks of lines without an empty one between them count as a whole as well, against the templates that are whole notices.

Licence files (LICENSE, LICENCE, COPYING, with any ending) give their directory a licence, and so
do statements of files named as such by `speaks_for`; of several, the best cosine counts, then the smaller path.
A file without a licence of its own inherits from the nearest directory above it that has one: directories
are joined with their ancestors' licences by path, the deepest wins, and files join their directory.

The query scans documents and web pages. A page's path is its address, host first; what a page states it states for its directory, so
pages of that directory and of all below it inherit. Documents lie under their source and speak for themselves alone.

Scale: two maps over the texts without a shuffle of them. The vocabulary is that of the templates, so counts and
vectors are bounded. Inheritance is worked out for distinct directories first; files then join
directories by an equi-join that AQE can split where a directory has a third of all files.

Defined results: null and empty texts have no licence of their own and may inherit; a null path has
no directory and inherits nothing; ties between templates go to the smaller name; repeated rows give
repeated results; very long texts are scanned whole; empty tables give empty results; other columns are not read.
"""

from __future__ import annotations

import math
import re
from collections import Counter
from collections.abc import Iterator

import pyarrow as pa
from pyspark.sql import Column, DataFrame, SparkSession
from pyspark.sql import functions as F

from rowmeet.llm.common import written

#: Short statements and first lines of well-known licences.
STATEMENTS = {
    "Apache-2.0": ["Licensed under the Apache License, Version 2.0", "Apache License Version 2.0, January 2004 http://www.apache.org/licenses/"],
    "BSD-3-Clause": ["Redistribution and use in source and binary forms, with or without modification, are permitted", "Licensed under the BSD 3-Clause License"],
    "CC-BY-4.0": ["This work is licensed under a Creative Commons Attribution 4.0 International License"],
    "GPL-3.0": ["This work is licensed under the GNU General Public License, version 3", "GNU GENERAL PUBLIC LICENSE Version 3, 29 June 2007"],
    "LGPL-3.0": ["GNU Lesser General Public License, version 3"],
    "MIT": ["Released under the MIT License", "Permission is hereby granted, free of charge, to any person obtaining a copy of this software", "The MIT License (MIT)"],
    "MPL-2.0": ["This Source Code Form is subject to the terms of the Mozilla Public License, v. 2.0", "Mozilla Public License Version 2.0"],
}
#: Notices that stand at the head of files.
NOTICES = {
    "Apache-2.0": """Licensed under the Apache License, Version 2.0 (the "License"); you may not use this file except in compliance with the License. You may obtain a copy of the License at
        http://www.apache.org/licenses/LICENSE-2.0 Unless required by applicable law or agreed to in writing, software distributed under the License is distributed on an "AS IS" BASIS,
        WITHOUT WARRANTIES OR CONDITIONS OF ANY KIND, either express or implied. See the License for the specific language governing permissions and limitations under the License.""",
    "GPL-3.0": """This program is free software: you can redistribute it and/or modify it under the terms of the GNU General Public License as published by the Free Software Foundation, either version 3 of the License,
        or (at your option) any later version. This program is distributed in the hope that it will be useful, but WITHOUT ANY WARRANTY; without even the implied warranty of MERCHANTABILITY or FITNESS FOR A
        PARTICULAR PURPOSE. See the GNU General Public License for more details.""",
    "ISC": """Permission to use, copy, modify, and/or distribute this software for any purpose with or without fee is hereby granted, provided that the above copyright notice and this permission notice appear in all copies.""",
    "MIT": """Permission is hereby granted, free of charge, to any person obtaining a copy of this software and associated documentation files (the "Software"), to deal in the Software without restriction, including
        without limitation the rights to use, copy, modify, merge, publish, distribute, sublicense, and/or sell copies of the Software, and to permit persons to whom the Software is furnished to do so, subject to
        the following conditions: The above copyright notice and this permission notice shall be included in all copies or substantial portions of the Software.""",
    "MPL-2.0": """This Source Code Form is subject to the terms of the Mozilla Public License, v. 2.0. If a copy of the MPL was not distributed with this file, You can obtain one at https://mozilla.org/MPL/2.0/.""",
    "BSD-2-Clause": """Redistribution and use in source and binary forms, with or without modification, are permitted provided that the following conditions are met: Redistributions of source code must retain the above copyright
        notice, this list of conditions and the following disclaimer. Redistributions in binary form must reproduce the above copyright notice, this list of conditions and the following disclaimer in the documentation
        and/or other materials provided with the distribution.""",
    "BSD-3-Clause": """Redistribution and use in source and binary forms, with or without modification, are permitted provided that the following conditions are met: Redistributions of source code must retain the above copyright
        notice, this list of conditions and the following disclaimer. Redistributions in binary form must reproduce the above copyright notice, this list of conditions and the following disclaimer in the documentation
        and/or other materials provided with the distribution. Neither the name of the copyright holder nor the names of its contributors may be used to endorse or promote products derived from this software without
        specific prior written permission.""",
}
#: Licences by their identifiers, with the long names that statements use.
LONG_NAMES = {
    "0BSD": ["BSD Zero Clause License"], "AFL-3.0": ["Academic Free License, version 3.0"], "Apache-1.1": ["Apache License, Version 1.1"], "Apache-2.0": ["Apache License, Version 2.0"],
    "Artistic-2.0": ["Artistic License 2.0"], "BSD-2-Clause": ["BSD 2-Clause License"], "BSD-3-Clause": ["BSD 3-Clause License"], "BSD-4-Clause": ["BSD 4-Clause License"],
    "BSL-1.0": ["Boost Software License, Version 1.0"], "CC0-1.0": ["Creative Commons Zero 1.0 Universal", "CC0 1.0 Universal Public Domain Dedication"], "CDDL-1.0": ["Common Development and Distribution License, version 1.0"],
    "EPL-1.0": ["Eclipse Public License, version 1.0"], "EPL-2.0": ["Eclipse Public License, version 2.0"], "EUPL-1.2": ["European Union Public Licence, version 1.2"],
    "ISC": ["ISC License"], "MIT": ["MIT License"], "MPL-1.1": ["Mozilla Public License, version 1.1"], "MPL-2.0": ["Mozilla Public License, version 2.0"],
    "ODbL-1.0": ["Open Database License, version 1.0"], "OFL-1.1": ["SIL Open Font License, Version 1.1"], "PSF-2.0": ["Python Software Foundation License, version 2.0"],
    "Unlicense": ["Unlicense"], "WTFPL": ["Do What The Fuck You Want To Public License"], "Zlib": ["zlib License"],
}
GNU = {"GPL": ("GNU General Public License", "1 2 3"), "LGPL": ("GNU Lesser General Public License", "2.1 3"), "AGPL": ("GNU Affero General Public License", "3"), "GFDL": ("GNU Free Documentation License", "1.1 1.2 1.3")}
CREATIVE_COMMONS = {"BY": "Attribution", "BY-NC": "Attribution-NonCommercial", "BY-NC-ND": "Attribution-NonCommercial-NoDerivatives", "BY-NC-SA": "Attribution-NonCommercial-ShareAlike",
                    "BY-ND": "Attribution-NoDerivatives", "BY-SA": "Attribution-ShareAlike"}


def templates() -> dict[str, list[str]]:
    """Licence name -> lines: the fixed statements, and statements by identifier, short name and long name."""
    found = {name: list(lines) for name, lines in STATEMENTS.items()}
    for name, notice in NOTICES.items():
        found.setdefault(name, []).append(notice)

    def add(name: str, ids: list[str], short: list[str], long: list[str]) -> None:
        said = [f"SPDX-License-Identifier: {i}" for i in ids]
        for x in dict.fromkeys(short):
            said += [f"Licensed under {x}", f"License: {x}", f"Licensed under the {x} license", f"Released under the {x} license", f"{x} license", f"This work is licensed under {x}"]
        for x in long:
            said += [f"Licensed under the {x}", f"Released under the {x}", f"This work is licensed under the {x}", *([x] if len(words(x)) > 1 else [])]
        found[name] = list(dict.fromkeys([*found.get(name, []), *said]))

    for name, long in LONG_NAMES.items():
        add(name, [name], [name], long)
    for kind, (long, versions) in GNU.items():
        for v in versions.split():
            name = f"{kind}-{v if '.' in v else v + '.0'}"
            later = [f"{long}, version {v}", f"{long} v{v}", f"{long}, version {v} or later", f"{long}, either version {v} of the License, or (at your option) any later version"]
            add(name, [name, f"{name}+", f"{name}-only", f"{name}-or-later"], [name, f"{kind} v{v}", f"{kind}v{v}", f"{kind} {v}"], later)
    for kind, long in CREATIVE_COMMONS.items():
        for v in ("1.0", "2.0", "2.5", "3.0", "4.0"):
            name = f"CC-{kind}-{v}"
            add(name, [name], [name], [f"Creative Commons {long} {v} {where} License".replace("  ", " ") for where in ("", "International", "Unported", "Generic")])
            found[name].append(name)
    return found


THRESHOLD = 0.8
SPAN = 3
WHOLE = 3
#: Words from which a block of lines is held against whole notices.
LEAST_NOTICE = 20

_WORD = re.compile(r"[^\W_]+(?:\.\d+)*")
LICENCE_FILE = r"(?i)^(licen[sc]e|copying)(\..*)?$"


def words(text: str) -> list[str]:
    return _WORD.findall(text.lower())


TEMPLATES = templates()
VOCABULARY = sorted({w for lines in TEMPLATES.values() for line in lines for w in words(line)})

_SENTENCE_END = re.compile(r"(?<=[.!?;])\s+")


def plain(said: list[str]) -> set[str]:
    """Words, with version numbers in one form: v3, 3 and 3.0 are the same."""
    return {re.sub(r"^v(?=\d)", "", w).removesuffix(".0") for w in said}


def document_frequencies(files: DataFrame) -> dict[str, int]:
    """How many files have each word of the templates, and how many files there are (under the empty word)."""
    known = frozenset(VOCABULARY)

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        seen: Counter = Counter()
        for batch in batches:
            for text in batch.column(0).to_pylist():
                seen[""] += 1
                seen.update(known.intersection(words(text or "")))
        yield pa.RecordBatch.from_pydict({"word": pa.array(list(seen), pa.string()), "n": pa.array(list(seen.values()), pa.int64())})

    found = files.select(F.col("text").cast("string")).mapInArrow(run, "word string, n long").groupBy("word").agg(F.sum("n").alias("n"))
    return {r["word"]: r["n"] for r in found.collect()}


class Matcher:
    """Cosine of lines to templates."""

    def __init__(self, frequencies: dict[str, int], templates: dict[str, list[str]] | None = None, threshold: float = THRESHOLD) -> None:
        self.total = frequencies.get("", 0)
        self.frequencies, self.threshold = frequencies, threshold
        self.unseen = self.idf("\0")
        self.templates = [(name, self.vector(words(line))) for name, lines in sorted((templates or TEMPLATES).items()) for line in lines]
        #: What a template's line has of its licence's name, versions among it, has to be said: MIT isn't ISC, 2.0 isn't 3.0.
        #: Templates of at most `WHOLE` words have to be said whole, as one word ("mit") may be most of their weight.
        self.needed = [plain(list(v)) & (plain(words(name)) if len(v) > WHOLE else plain(list(v))) for name, (v, _) in self.templates]
        self.holding: dict[str, list[tuple[int, float]]] = {}
        for n, (_, (v, _)) in enumerate(self.templates):
            for w, x in v.items():
                self.holding.setdefault(w, []).append((n, x))
        #: Only lines with one of these words are looked at. Of each template its heaviest words, until the rest together
        #: can't reach the threshold: a cosine is at most the length of the shared words' part over the whole length.
        self.cues: set[str] = set()
        for _, (v, size) in self.templates:
            rest = size * size
            for w in sorted(v, key=lambda w: (-v[w], w)):
                if rest < (threshold * size) ** 2 * (1 - 1e-9):
                    break
                self.cues.add(w)
                rest -= v[w] ** 2

    def idf(self, word: str) -> float:
        return math.log((1 + self.total) / (1 + self.frequencies.get(word, 0))) + 1

    def vector(self, said: list[str]) -> tuple[dict[str, float], float]:
        found = {w: (1 + math.log(n)) * (self.idf(w) if w in self.frequencies else self.unseen) for w, n in Counter(said).items()}
        return found, math.sqrt(sum(x * x for x in found.values()))

    def nearest(self, said: list[str]) -> tuple[str | None, float]:
        """The template of the best cosine, the smaller name on ties."""
        vector, length = self.vector(said)
        dots: dict[int, float] = {}
        for w, x in vector.items():
            for n, y in self.holding.get(w, ()):
                dots[n] = dots.get(n, 0.0) + x * y
        name, most, has = None, 0.0, plain(said)
        for n in sorted(dots):
            template, (_, size) = self.templates[n]
            if (cosine := dots[n] / (length * size)) > most + 1e-12 and self.needed[n] <= has:
                name, most = template, cosine
        return name, most

    def best(self, text: str) -> tuple[str | None, float]:
        if self.cues.isdisjoint(words(text)):
            return None, 0.0
        lines = text.split("\n")
        found = [words(line) for line in lines]
        name, most = None, 0.0
        block: list[str] = []
        for n, said in enumerate([*found, []]):
            if said and n < len(found):
                block += said
            elif block:
                if len(block) >= LEAST_NOTICE and not self.cues.isdisjoint(block):
                    template, cosine = self.nearest(block)
                    if cosine > most + 1e-12:
                        name, most = template, cosine
                block = []
        for part in [found, *([words(x) for x in _SENTENCE_END.split(line)] for line, said in zip(lines, found, strict=True) if not self.cues.isdisjoint(said))]:
            tried: set[tuple[int, int]] = set()
            for at, said in enumerate(part):
                if self.cues.isdisjoint(said):
                    continue
                for start in range(max(0, at - SPAN + 1), at + 1):
                    for end in range(at + 1, min(len(part), start + SPAN) + 1):
                        if (start, end) in tried:
                            continue
                        tried.add((start, end))
                        template, cosine = self.nearest([w for x in part[start:end] for w in x])
                        if cosine > most + 1e-12 or (cosine > most - 1e-12 and template is not None and (name is None or template < name)):
                            name, most = template, max(most, cosine)
        return (name, most) if most >= self.threshold else (None, most)


def own_licences(files: DataFrame, matcher: Matcher, keys: tuple[str, ...] = ("doc_id",)) -> DataFrame:
    """The keys, path, own_licence and similarity of every file: written to the shared folder."""
    n = len(keys)

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        for batch in batches:
            found = [matcher.best(t or "") for t in batch.column(n + 1).to_pylist()]
            yield pa.RecordBatch.from_arrays(
                [*batch.columns[: n + 1], pa.array([x[0] for x in found], pa.string()), pa.array([round(x[1], 6) for x in found], pa.float64())],
                names=[*keys, "path", "own_licence", "similarity"])

    table = files.select(*[F.col(k).cast("long") for k in keys], F.col("path").cast("string"), F.col("text").cast("string"))
    return written(table.mapInArrow(run, "".join(f"{k} long, " for k in keys) + "path string, own_licence string, similarity double"), "own-licences")


def directory(path: Column) -> Column:
    """Everything before the last slash; empty for a file at the root."""
    return F.regexp_replace(path, r"/?[^/]*$", "")


def ancestors(path: Column) -> Column:
    """A directory and all above it, down to the root (empty)."""
    parts = F.when(path == "", F.array().cast("array<string>")).otherwise(F.split(path, "/"))
    return F.transform(F.sequence(F.lit(0), F.size(parts)), lambda n: F.struct(n.alias("depth"), F.array_join(F.slice(parts, F.lit(1), n), "/").alias("above")))


def scan(files: DataFrame, speaks_for: Column | None = None, matcher: Matcher | None = None, keys: tuple[str, ...] = ("doc_id",)) -> DataFrame:
    """One row a file: its keys, path, own_licence, similarity, licence, inherited_from (a directory, or null).

    speaks_for: of keys and path, which files speak for their directory beside licence files.
    """
    matcher = matcher or Matcher(document_frequencies(files))
    own = own_licences(files, matcher, keys).withColumn("dir", directory(F.col("path")))
    name = F.regexp_extract("path", r"[^/]*$", 0)
    speaks = name.rlike(LICENCE_FILE) if speaks_for is None else name.rlike(LICENCE_FILE) | speaks_for
    best = F.min(F.struct((-F.col("similarity")).alias("s"), F.col("path"), F.col("own_licence").alias("l")))
    given = own.where(F.col("own_licence").isNotNull() & F.col("path").isNotNull() & speaks).groupBy(F.col("dir").alias("above")).agg(best.alias("_b")).select("above", F.col("_b.l").alias("from_above"))
    places = own.where("path IS NOT NULL").groupBy("dir").agg(F.count(F.lit(1)).alias("_n")).select("dir", F.explode(ancestors(F.col("dir"))).alias("_a"))
    places = places.select("dir", "_a.depth", "_a.above")
    nearest = places.join(given, "above").groupBy("dir").agg(F.max(F.struct("depth", "above", "from_above")).alias("_m"))
    nearest = written(nearest.select(F.col("dir").alias("_dir"), F.col("_m.above").alias("_from"), F.col("_m.from_above").alias("_licence")), "directory-licences")
    found = own.join(nearest, own["dir"] == nearest["_dir"], "left")
    return found.select(
        *keys, "path", "own_licence", "similarity", F.coalesce("own_licence", "_licence").alias("licence"),
        F.when(F.col("own_licence").isNull(), F.col("_from")).alias("inherited_from"))


def document_files(docs: DataFrame) -> DataFrame:
    """Documents as files below their source."""
    path = F.concat_ws("/", F.coalesce("source", F.lit("unknown")), F.concat(F.col("doc_id").cast("string"), F.lit(".txt")))
    return docs.select("doc_id", F.lit(None).cast("long").alias("page_id"), F.when(F.col("doc_id").isNotNull(), path).alias("path"), "text")


def page_text(html: Column) -> Column:
    """What a page says: without scripts, styles and comments; block elements start lines, other tags go."""
    said = F.regexp_replace(html, r"(?is)<(script|style)\b[^>]*>.*?</\1\s*>|<!--.*?-->", "\n")
    said = F.regexp_replace(said, r"(?i)</?(?:p|div|br|li|ul|ol|h[1-6]|tr|td|table|article|section|header|footer|nav|title|body|html|head|blockquote|pre)\b[^>]*>", "\n")
    return F.regexp_replace(F.regexp_replace(said, r"<[^>]*>", " "), r"\n\s*\n", "\n")


def page_files(pages: DataFrame) -> DataFrame:
    """Web pages as files: the host in lower case, then the path of the address; scheme, query and fragment don't count."""
    path = F.regexp_replace("url", r"^[A-Za-z][A-Za-z0-9+.-]*://|[?#].*$", "")
    host = F.regexp_extract(path, r"^[^/]*", 0)
    path = F.concat(F.lower(host), F.substring(path, F.length(host) + 1, F.length(path)))
    return pages.select(F.lit(None).cast("long").alias("doc_id"), "page_id", path.alias("path"), page_text(F.col("html")).alias("text"))


def op10_license_scan(spark: SparkSession, sf_dir: str) -> DataFrame:
    docs = document_files(spark.read.parquet(f"{sf_dir}/documents.parquet").select("doc_id", "source", "text"))
    pages = page_files(spark.read.parquet(f"{sf_dir}/pages.parquet").select("page_id", "url", "html"))
    return scan(docs.unionByName(pages), speaks_for=F.col("page_id").isNotNull(), keys=("doc_id", "page_id"))
