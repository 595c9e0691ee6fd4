"""License scans: sparse TF-IDF cosine of notices and licence files to templates, then nearest-ancestor inheritance.

Every line of a file, every run of lines of up to twice the longest template's terms, and the file as a whole, is a term
vector; so is each template. Of the vectors and templates whose cosine reaches the threshold, the pair with the largest
cosine times inner product names the licence: equal texts are told apart by cosine, and a whole licence beats the part
of it that stands in a shorter one. Inverse document frequencies of the template terms come from all files; terms of no template weigh as much as a term of no file. Not every line is
scored: the rarest terms of each template are chosen so that what is left of its norm lies under the threshold, and a
text without any chosen term cannot reach it. That filter is exact.

Directories take the most frequent licence (ties: the first by name) of the files that speak for them, and a file
without a licence of its own that of its nearest ancestor directory that has one. Ancestors are resolved once per
distinct directory by a join on paths, then joined back.

Defined results: equally good licences go to the last name; null and empty texts have no own licence; null paths inherit nothing; equal paths are separate files;
empty tables give no rows. Further columns are ignored.
"""

from __future__ import annotations

import math
from collections import Counter
from collections.abc import Iterator

import numpy as np
import pyarrow as pa
from pyspark.sql import Column, DataFrame
from pyspark.sql import functions as F

from jsonshape.llm.gather import sum_arrays

# Notices, headers, title blocks and short whole texts of public licences, by SPDX identifier. Sentences
# that several licences share stand in each one's whole text only, so that the rest of it decides.
_MIT_GRANT = "Permission is hereby granted, free of charge, to any person obtaining a copy of this software and associated documentation files (the \"Software\"), to deal in the Software without restriction"
_MIT_RIGHTS = ", including without limitation the rights to use, copy, modify, merge, publish, distribute, sublicense, and/or sell copies of the Software, and to permit persons to whom the Software is furnished to do so"
_MIT_NOTICE = ", subject to the following conditions: The above copyright notice and this permission notice shall be included in all copies or substantial portions of the Software."
_MIT_WARRANTY = (
    " THE SOFTWARE IS PROVIDED \"AS IS\", WITHOUT WARRANTY OF ANY KIND, EXPRESS OR IMPLIED, INCLUDING BUT NOT LIMITED TO THE WARRANTIES OF MERCHANTABILITY, FITNESS FOR A PARTICULAR PURPOSE AND NONINFRINGEMENT."
    " IN NO EVENT SHALL THE AUTHORS OR COPYRIGHT HOLDERS BE LIABLE FOR ANY CLAIM, DAMAGES OR OTHER LIABILITY, WHETHER IN AN ACTION OF CONTRACT, TORT OR OTHERWISE, ARISING FROM, OUT OF OR IN CONNECTION WITH THE SOFTWARE OR THE USE OR OTHER DEALINGS IN THE SOFTWARE."
)
_BSD_TWO = (
    "Redistribution and use in source and binary forms, with or without modification, are permitted provided that the following conditions are met:"
    " 1. Redistributions of source code must retain the above copyright notice, this list of conditions and the following disclaimer."
    " 2. Redistributions in binary form must reproduce the above copyright notice, this list of conditions and the following disclaimer in the documentation and/or other materials provided with the distribution."
)
_BSD_THIRD = " 3. Neither the name of the copyright holder nor the names of its contributors may be used to endorse or promote products derived from this software without specific prior written permission."
_BSD_WARRANTY = (
    " THIS SOFTWARE IS PROVIDED BY THE COPYRIGHT HOLDERS AND CONTRIBUTORS \"AS IS\" AND ANY EXPRESS OR IMPLIED WARRANTIES, INCLUDING, BUT NOT LIMITED TO, THE IMPLIED WARRANTIES OF MERCHANTABILITY AND FITNESS FOR A PARTICULAR PURPOSE ARE DISCLAIMED."
    " IN NO EVENT SHALL THE COPYRIGHT HOLDER OR CONTRIBUTORS BE LIABLE FOR ANY DIRECT, INDIRECT, INCIDENTAL, SPECIAL, EXEMPLARY, OR CONSEQUENTIAL DAMAGES (INCLUDING, BUT NOT LIMITED TO, PROCUREMENT OF SUBSTITUTE GOODS OR SERVICES; LOSS OF USE, DATA, OR PROFITS; OR BUSINESS INTERRUPTION)"
    " HOWEVER CAUSED AND ON ANY THEORY OF LIABILITY, WHETHER IN CONTRACT, STRICT LIABILITY, OR TORT (INCLUDING NEGLIGENCE OR OTHERWISE) ARISING IN ANY WAY OUT OF THE USE OF THIS SOFTWARE, EVEN IF ADVISED OF THE POSSIBILITY OF SUCH DAMAGE."
)
_ISC = (
    "Permission to use, copy, modify, and/or distribute this software for any purpose with or without fee is hereby granted, provided that the above copyright notice and this permission notice appear in all copies."
    " THE SOFTWARE IS PROVIDED \"AS IS\" AND THE AUTHOR DISCLAIMS ALL WARRANTIES WITH REGARD TO THIS SOFTWARE INCLUDING ALL IMPLIED WARRANTIES OF MERCHANTABILITY AND FITNESS."
    " IN NO EVENT SHALL THE AUTHOR BE LIABLE FOR ANY SPECIAL, DIRECT, INDIRECT, OR CONSEQUENTIAL DAMAGES OR ANY DAMAGES WHATSOEVER RESULTING FROM LOSS OF USE, DATA OR PROFITS, WHETHER IN AN ACTION OF CONTRACT, NEGLIGENCE OR OTHER TORTIOUS ACTION, ARISING OUT OF OR IN CONNECTION WITH THE USE OR PERFORMANCE OF THIS SOFTWARE."
)
_GNU = "This program is free software: you can redistribute it and/or modify it under the terms of the GNU {} as published by the Free Software Foundation, either version {} of the License, or (at your option) any later version."
_GNU_TITLE = "GNU {} Version {} Copyright (C) {} Free Software Foundation, Inc. Everyone is permitted to copy and distribute verbatim copies of this license document, but changing it is not allowed."
_GNU_KINDS = (("GPL", "General Public License"), ("LGPL", "Lesser General Public License"), ("AGPL", "Affero General Public License"))
_GNU_VERSIONS = (("GPL-2.0", "2", "June 1991", "1989, 1991"), ("GPL-3.0", "3", "29 June 2007", "2007"), ("LGPL-2.1", "2.1", "February 1999", "1991, 1999"), ("LGPL-3.0", "3", "29 June 2007", "2007"), ("AGPL-3.0", "3", "19 November 2007", "2007"))


def _gnu() -> Iterator[tuple[str, str]]:
    kinds = dict(_GNU_KINDS)
    for name, version, day, years in _GNU_VERSIONS:
        kind = kinds[name.split("-")[0]]
        yield name, f"Licensed under the GNU {kind}, version {version}"
        yield name, f"This work is licensed under the GNU {kind}, version {version}"
        yield name, _GNU.format(kind, version)
        yield name, _GNU_TITLE.format(kind.upper(), f"{version}, {day}", years)


TEMPLATES: tuple[tuple[str, str], ...] = (
    ("MIT", "Released under the MIT License"),
    ("MIT", "Licensed under the MIT License"),
    ("MIT", _MIT_GRANT),
    ("MIT", _MIT_GRANT + _MIT_RIGHTS + _MIT_NOTICE + _MIT_WARRANTY),
    ("Apache-2.0", "Licensed under the Apache License, Version 2.0"),
    ("Apache-2.0", "Licensed under the Apache License, Version 2.0 (the License); you may not use this file except in compliance with the License"),
    ("Apache-2.0", "Apache License Version 2.0, January 2004 http://www.apache.org/licenses/ TERMS AND CONDITIONS FOR USE, REPRODUCTION, AND DISTRIBUTION"),
    *_gnu(),
    ("BSD-2-Clause", "Licensed under the BSD 2-Clause License"),
    ("BSD-2-Clause", _BSD_TWO),
    ("BSD-2-Clause", _BSD_TWO + _BSD_WARRANTY),
    ("BSD-3-Clause", "Licensed under the BSD 3-Clause License"),
    ("BSD-3-Clause", _BSD_TWO + _BSD_THIRD),
    ("BSD-3-Clause", _BSD_TWO + _BSD_THIRD + _BSD_WARRANTY),
    ("ISC", "Licensed under the ISC License"),
    ("ISC", _ISC),
    ("MPL-2.0", "This Source Code Form is subject to the terms of the Mozilla Public License, v. 2.0"),
    ("CC-BY-4.0", "Licensed under CC BY 4.0"),
    ("CC-BY-NC-4.0", "Licensed under CC BY-NC 4.0"),
    ("CC-BY-SA-4.0", "Licensed under CC BY-SA 4.0"),
    ("CC0-1.0", "Dedicated to the public domain under CC0 1.0"),
)
_LOWER = bytes(b + 32 if 65 <= b <= 90 else b if b >= 128 or 97 <= b <= 122 or 48 <= b <= 57 else 10 if b == 10 else 32 for b in range(256))


def terms(text: str) -> list[bytes]:
    """Runs of ASCII letters and digits (lower-cased) and of bytes beyond ASCII."""
    return text.encode("utf-8", "surrogatepass").translate(_LOWER).split()


class Matcher:
    """Cosines of term lists to the templates."""

    def __init__(self, templates: tuple[tuple[str, str], ...], idf: dict[bytes, float], unseen: float, threshold: float):
        self.names, self.idf, self.unseen, self.threshold = [n for n, _ in templates], idf, unseen, threshold
        self.vectors = []
        self.chosen: set[bytes] = set()
        self.longest = 2 * max((len(terms(text)) for _, text in templates), default=0)
        for _, text in templates:
            v = {t: c * idf[t] for t, c in Counter(terms(text)).items()}
            norm = math.sqrt(sum(x * x for x in v.values()))
            self.vectors.append({t: x / norm for t, x in v.items()} if norm else {})
            left = 1.0
            for t, x in sorted(self.vectors[-1].items(), key=lambda i: (-idf[i[0]], i[0])):
                if left < threshold * threshold * (1 - 1e-9):
                    break
                self.chosen.add(t)
                left -= x * x
        self.rows: dict[bytes, np.ndarray] = {t: np.array([w.get(t, 0.0) * idf[t] for w in self.vectors]) for t in sorted({t for w in self.vectors for t in w})}

    def line(self, found: list[bytes]) -> np.ndarray:
        """Inner products of a term list with the templates."""
        out = np.zeros(len(self.names))
        for t in found:
            if t in self.rows:
                out += self.rows[t]
        return out

    def heavier(self, counts: dict[bytes, int], found: list[bytes]) -> float:
        """What a term list adds to the squared norm of the counts, which it joins."""
        more = 0.0
        for t in found:
            c = counts.get(t, 0)
            x = self.idf.get(t, self.unseen)
            more += (2 * c + 1) * x * x
            counts[t] = c + 1
        return more

    def runs(self, lines: list[list[bytes]]) -> Iterator[tuple[np.ndarray, np.ndarray]]:
        """By first line: inner products and squared norms of it and of each run of lines not too long for a template."""
        products = np.array([self.line(x) for x in lines])
        marked = np.concatenate([[0], np.cumsum([not self.chosen.isdisjoint(x) for x in lines])])
        ends = np.cumsum([len(x) for x in lines])
        for i in range(len(lines)):
            end = max(i + 1, int(np.searchsorted(ends, (ends[i - 1] if i else 0) + self.longest, side="right")))
            if marked[end] > marked[i]:
                counts: dict[bytes, int] = {}
                yield np.cumsum(products[i:end], axis=0), np.cumsum([self.heavier(counts, x) for x in lines[i:end]])

    def best(self, products: np.ndarray, squares: np.ndarray) -> tuple[float, float, str] | None:
        """Of the term lists and templates whose cosine reaches the threshold, the one with the largest cosine times
        inner product (so that a longer licence beats a part of it that another shares): that, its cosine, its name."""
        cosine = products / np.sqrt(squares)[:, None]
        worth = np.where(cosine >= self.threshold, cosine * products, 0.0)
        at, which = np.unravel_index(int(np.argmax(worth)), worth.shape)
        return (round(float(worth[at, which]), 9), float(cosine[at, which]), self.names[which]) if worth[at, which] else None

    def scan(self, text: str | None) -> tuple[str | None, float | None, bool]:
        """Licence, its cosine, and whether the whole text is a licence text."""
        low = (text or "").encode("utf-8", "surrogatepass").translate(_LOWER)
        words = low.split()
        if self.chosen.isdisjoint(words):
            return None, None, False
        whole = self.best(self.line(words)[None], np.array([self.heavier({}, words)]))
        lines = [x for line in low.split(b"\n") if (x := line.split())]
        top = max([x for x in (whole, *(self.best(*run) for run in self.runs(lines))) if x], default=None)
        return (top[2], top[1], whole is not None) if top else (None, None, False)


def scan(files: DataFrame, text: str = "text", templates: tuple[tuple[str, str], ...] = TEMPLATES, threshold: float = 0.75, keep: tuple[str, ...] = ()) -> DataFrame:
    """The `keep` columns with license, cosine, is_license_file for every row."""
    vocabulary = sorted({t for _, x in templates for t in terms(x)})
    number = {t: i for i, t in enumerate(vocabulary)}

    def frequencies(batches: Iterator[pa.RecordBatch]) -> np.ndarray:
        out, known = np.zeros(len(vocabulary) + 1), number.keys()
        for b in batches:
            for t in b.column(0):
                for w in known & set(terms(t.as_py() or "")):
                    out[number[w]] += 1
            out[-1] += b.num_rows
        return out

    df = sum_arrays(files.select(F.col(text).cast("string")), frequencies, len(vocabulary) + 1, "float64", chunks=1)
    idf = {t: math.log((1 + df[-1]) / (1 + df[i])) + 1 for t, i in number.items()}
    unseen = math.log(1 + df[-1]) + 1
    schema = ", ".join([*[f"`{c}` {files.schema[c].dataType.simpleString()}" for c in keep], "license string, cosine double, is_license_file boolean"])

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        matcher = Matcher(templates, idf, unseen, threshold)
        for b in batches:
            cols = list(zip(*[matcher.scan(t.as_py()) for t in b.column(len(keep))], strict=True)) or [[], [], []]
            found = [pa.array(c, t) for c, t in zip(cols, (pa.string(), pa.float64(), pa.bool_()), strict=True)]
            yield pa.RecordBatch.from_arrays([*b.columns[: len(keep)], *found], names=[*keep, "license", "cosine", "is_license_file"])

    return files.select(*keep, F.col(text).cast("string").alias("_text")).mapInArrow(run, schema)


def directory(path: Column) -> Column:
    return F.regexp_extract(path, "^(.*)/[^/]*$", 1)


LICENSE_NAME = r"(?i)(^|/)(licen[cs]e|copying|notice|unlicense)[^/]*$"


def inherit(scanned: DataFrame, path: str = "path", speaks: Column | None = None) -> DataFrame:
    """`scanned` with dir, origin (own, inherited, none) and levels_up; license filled from the nearest directory.

    speaks: which files speak for their directory; by default licence texts and files with a licence file's name.
    """
    if speaks is None:
        speaks = F.col("is_license_file") | F.col(path).rlike(LICENSE_NAME)
    rows = scanned.withColumn("dir", directory(F.col(path)))
    voices = rows.where(speaks & F.col("license").isNotNull()).groupBy("dir", "license").agg(F.count("*").alias("n"))
    said = voices.groupBy("dir").agg(F.min(F.struct(-F.col("n"), "license")).alias("x")).select("dir", F.col("x.license").alias("dir_license"))
    dirs = rows.where("license is null and dir is not null").select("dir").distinct()
    parts = F.split("dir", "/")
    up = dirs.select("dir", F.explode(F.transform(F.sequence(F.lit(0), F.size(parts) - 1), lambda k: F.struct(k.alias("up"), F.array_join(F.slice(parts, 1, F.size(parts) - k), "/").alias("above")))).alias("a")).select("dir", "a.up", "a.above")
    root = dirs.where("dir <> '' and dir not like '/%'").select("dir", F.size(parts).alias("up"), F.lit("").alias("above"))  # of relative paths
    near = up.union(root).join(said.withColumnRenamed("dir", "above"), "above").groupBy("dir").agg(F.min(F.struct("up", "dir_license")).alias("x"))
    near = near.select("dir", F.col("x.up").alias("levels_up"), F.col("x.dir_license").alias("near_license"))
    out = rows.join(near, "dir", "left")
    own = F.col("license").isNotNull()
    return (
        out.withColumn("origin", F.when(own, "own").when(F.col("near_license").isNotNull(), "inherited").otherwise("none"))
        .withColumn("levels_up", F.when(~own, F.col("levels_up")))
        .withColumn("license", F.coalesce("license", "near_license"))
        .drop("near_license")
    )
