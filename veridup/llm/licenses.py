"""License scans by conditional compression.

Lines that hold a licensing term, and the lines between such lines when few, make candidate blocks. A block is
compressed alone and once with each license template as a raw zstandard dictionary; the more of the template's wording
it repeats, the smaller the second size. The templates that reduce it at all are then confirmed by their exact
wording: template and block are aligned word by word, and the words missing, added or changed are counted. A template
is found where these are at most a fifth of its words; where found templates overlap, the one with fewer differences
stays, then the one that covers more words.

Long blocks are judged in windows that overlap by more than the longest notice, so the work grows with a text's length
and each notice lies whole in some window. Of findings that overlap the one with fewer differences stays. Each distinct
window is judged once by a worker, which remembers a bounded number of them, so that a notice repeated in a third of all
documents costs a look-up; nothing is shuffled.

Nulls: null and empty texts have no blocks; null doc_ids are carried. Texts of any length are scanned whole. Repeated rows
are scanned each. Templates that match equally well are ranked by the words they cover, then by name. An empty table gives an
empty result. Other columns are not read.
"""

from __future__ import annotations

import re
from collections.abc import Iterator
from difflib import SequenceMatcher

import pyarrow as pa
from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F

from .common import read

TERMS = r"licen[sc]|copyright|rights reserved|permission|redistribut|public domain|creative commons|warrant|merchantab|as is|liab|spdx|software|\bgpl"
#: A text without one of these has no candidate block at all.
LEADING_TERMS = r"licen[sc]|copyright|rights reserved|permission is hereby|redistribut|public domain|creative commons|spdx"
#: Lines without a term that may stand inside a block.
GAP = 3
TOLERANCE = 0.2
REMEMBERED = 50_000

_WARRANTY = (
    'THE SOFTWARE IS PROVIDED "AS IS", WITHOUT WARRANTY OF ANY KIND, EXPRESS OR IMPLIED, INCLUDING BUT NOT LIMITED TO THE '
    "WARRANTIES OF MERCHANTABILITY, FITNESS FOR A PARTICULAR PURPOSE AND NONINFRINGEMENT. IN NO EVENT SHALL THE AUTHORS OR "
    "COPYRIGHT HOLDERS BE LIABLE FOR ANY CLAIM, DAMAGES OR OTHER LIABILITY, WHETHER IN AN ACTION OF CONTRACT, TORT OR "
    "OTHERWISE, ARISING FROM, OUT OF OR IN CONNECTION WITH THE SOFTWARE OR THE USE OR OTHER DEALINGS IN THE SOFTWARE."
)
_BSD_CONDITIONS = (
    "Redistribution and use in source and binary forms, with or without modification, are permitted provided that the following "
    "conditions are met: Redistributions of source code must retain the above copyright notice, this list of conditions and the "
    "following disclaimer. Redistributions in binary form must reproduce the above copyright notice, this list of conditions and "
    "the following disclaimer in the documentation and/or other materials provided with the distribution."
)
#: Public license notices, by SPDX identifier and form.
TEMPLATES = {
    "Apache-2.0": "Licensed under the Apache License, Version 2.0.",
    "Apache-2.0-header": (
        'Licensed under the Apache License, Version 2.0 (the "License"); you may not use this file except in compliance with the '
        "License. You may obtain a copy of the License at http://www.apache.org/licenses/LICENSE-2.0 Unless required by applicable "
        'law or agreed to in writing, software distributed under the License is distributed on an "AS IS" BASIS, WITHOUT WARRANTIES '
        "OR CONDITIONS OF ANY KIND, either express or implied. See the License for the specific language governing permissions and "
        "limitations under the License."
    ),
    "MIT": "Released under the MIT License.",
    "MIT-text": (
        "Permission is hereby granted, free of charge, to any person obtaining a copy of this software and associated documentation "
        'files (the "Software"), to deal in the Software without restriction, including without limitation the rights to use, copy, '
        "modify, merge, publish, distribute, sublicense, and/or sell copies of the Software, and to permit persons to whom the "
        "Software is furnished to do so, subject to the following conditions: The above copyright notice and this permission notice "
        "shall be included in all copies or substantial portions of the Software. " + _WARRANTY
    ),
    "ISC-text": (
        "Permission to use, copy, modify, and/or distribute this software for any purpose with or without fee is hereby granted, "
        "provided that the above copyright notice and this permission notice appear in all copies."
    ),
    "BSD-2-Clause-text": _BSD_CONDITIONS,
    "BSD-3-Clause-text": _BSD_CONDITIONS
    + " Neither the name of the copyright holder nor the names of its contributors may be used to endorse or promote products derived from this software without specific prior written permission.",
    "BSD-3-Clause": "Released under the BSD 3-Clause License.",
    "GPL-3.0": "This work is licensed under the GNU General Public License, version 3.",
    "GPL-2.0": "This work is licensed under the GNU General Public License, version 2.",
    "LGPL-3.0": "This work is licensed under the GNU Lesser General Public License, version 3.",
    "AGPL-3.0": "This work is licensed under the GNU Affero General Public License, version 3.",
    "GPL-3.0-or-later-header": (
        "This program is free software: you can redistribute it and/or modify it under the terms of the GNU General Public License "
        "as published by the Free Software Foundation, either version 3 of the License, or (at your option) any later version. This "
        "program is distributed in the hope that it will be useful, but WITHOUT ANY WARRANTY; without even the implied warranty of "
        "MERCHANTABILITY or FITNESS FOR A PARTICULAR PURPOSE. See the GNU General Public License for more details."
    ),
    "MPL-2.0": "This Source Code Form is subject to the terms of the Mozilla Public License, v. 2.0.",
    "CC-BY-4.0": "Licensed under CC BY 4.0.",
    "CC-BY-SA-4.0": "Licensed under CC BY-SA 4.0.",
    "CC-BY-NC-4.0": "Licensed under CC BY-NC 4.0.",
    "CC-BY-ND-4.0": "Licensed under CC BY-ND 4.0.",
    "CC-BY-NC-SA-4.0": "Licensed under CC BY-NC-SA 4.0.",
    "CC0-1.0": "Dedicated to the public domain under CC0 1.0.",
    "Unlicense-text": (
        "This is free and unencumbered software released into the public domain. Anyone is free to copy, modify, publish, use, "
        "compile, sell, or distribute this software, either in source code form or as a compiled binary, for any purpose, commercial "
        "or non-commercial, and by any means."
    ),
    "all-rights-reserved": "All rights reserved.",
}

_WORD = re.compile(r"[\w+]+(?:[.\-/][\w+]+)*")


def words_of(text: str) -> list[str]:
    return _WORD.findall(text.lower())


class LicenseScanner:
    """Templates as dictionaries; remembers the findings of blocks already judged."""

    def __init__(self, templates: dict[str, str]):
        import zstandard

        self.words = {name: words_of(text) for name, text in templates.items()}
        self.alone = zstandard.ZstdCompressor(level=3)
        self.given = {name: zstandard.ZstdCompressor(level=3, dict_data=zstandard.ZstdCompressionDict(" ".join(words).encode(), dict_type=zstandard.DICT_TYPE_RAWCONTENT)) for name, words in self.words.items()}
        self.known: dict[str, list[tuple]] = {}

    def reductions(self, block: str) -> list[tuple[int, str]]:
        """Bytes that each template saves, largest first."""
        data = block.encode()
        alone = len(self.alone.compress(data))
        return sorted(((alone - len(c.compress(data)), name) for name, c in self.given.items()), key=lambda x: (-x[0], x[1]))

    def align(self, template: list[str], words: list[str]) -> tuple[int, int, int, list[str], list[str]]:
        """Matched words, begin and end in the block, words missing, words added, around the longest common run."""
        i, j, n = SequenceMatcher(None, template, words, autojunk=False).find_longest_match()
        if not n:
            return 0, 0, 0, template, []
        slack = len(template) // 5 + 1
        low, high = max(0, j - i - slack), min(len(words), j + len(template) - i + slack)
        same = [b for b in SequenceMatcher(None, template, words[low:high], autojunk=False).get_matching_blocks() if b.size]
        begin, end = low + same[0].b, low + same[-1].b + same[-1].size
        own = {k for b in same for k in range(b.a, b.a + b.size)}
        used = {low + k for b in same for k in range(b.b, b.b + b.size)}
        return len(own), begin, end, [w for k, w in enumerate(template) if k not in own], [words[k] for k in range(begin, end) if k not in used]

    def scan(self, block: str) -> list[tuple[str, int, int, int, str, str, int]]:
        """(license, bytes saved, matched words, differences, missing, added, first word) of each template found in a block."""
        words = words_of(block)
        overlap = 2 * max(map(len, self.words.values())) + 2
        if len(words) <= 4 * overlap:
            return [x[2:] for x in self.judged(words)]
        found = []
        for at in range(0, len(words) - overlap, 3 * overlap):
            found += [(rank, end + at, *rest, begin + at) for rank, end, *rest, begin in self.judged(words[at : at + 4 * overlap])]
        kept: list[tuple] = []
        for x in sorted(set(found), key=lambda x: (*x[0], x[-1])):
            if all(x[1] <= y[-1] or y[1] <= x[-1] for y in kept):
                kept.append(x)
        return [x[2:] for x in sorted(kept, key=lambda x: x[-1])]

    def judged(self, words: list[str]) -> list[tuple]:
        """(rank, end, *finding) of the templates found among some words, by their first word."""
        key = " ".join(words)
        if key in self.known:
            return self.known[key]
        found, rest = [], list(words)
        while True:
            best = None
            for saved, name in self.reductions(" ".join(rest)) if rest else ():
                template = self.words[name]
                if saved <= 0 and not found:
                    continue  # beside a found notice, whose wording the words repeat by themselves, all are confirmed
                matched, begin, end, missing, added = self.align(template, rest)
                differences = max(len(missing), len(added)) if missing and added else len(missing) + len(added)
                if matched and differences <= TOLERANCE * len(template):
                    rank = (differences / len(template), -matched, name)
                    if best is None or rank < best[0]:
                        best = rank, saved, matched, differences, missing, added, begin, end
            if not best:
                break
            rank, saved, matched, differences, missing, added, begin, end = best
            found.append((rank, end, rank[2], saved, matched, differences, " ".join(missing), " ".join(added), begin))
            rest[begin:end] = ["\0"] * (end - begin)  # a found notice is spent; what stands around may hold another
        found.sort(key=lambda x: x[-1])
        if len(self.known) >= REMEMBERED:
            self.known.clear()
        if len(key) <= 20_000:
            self.known[key] = found
        return found


def blocks_of(text: str, term: re.Pattern, gap: int = GAP) -> list[tuple[int, str]]:
    """(first line, text) of each candidate block."""
    lines = text.split("\n")
    hits = [k for k, line in enumerate(lines) if term.search(line)]
    out: list[list[int]] = []
    for k in hits:
        if out and k - out[-1][1] <= gap + 1:
            out[-1][1] = k
        else:
            out.append([k, k])
    return [(a, "\n".join(lines[a : b + 1])) for a, b in out]


FOUND = "doc_id long, line long, license string, saved_bytes long, matched_words long, differences long, exact boolean, missing string, added string"


def scan_licenses(docs: DataFrame, templates: dict[str, str] = TEMPLATES) -> DataFrame:
    """One row for each license notice found: where it begins, which it is, and how its wording differs."""

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        scanner, term = LicenseScanner(templates), re.compile(TERMS, re.IGNORECASE)
        for batch in batches:
            rows = []
            for doc_id, text in zip(batch.column(0), batch.column(1)):
                for line, block in blocks_of(text.as_py(), term):
                    for name, saved, matched, differences, missing, added, _ in scanner.scan(block):
                        rows.append((doc_id.as_py(), line, name, saved, matched, differences, differences == 0, missing, added))
            if rows:
                kinds = [pa.int64(), pa.int64(), pa.string(), pa.int64(), pa.int64(), pa.int64(), pa.bool_(), pa.string(), pa.string()]
                yield pa.RecordBatch.from_arrays([pa.array(c, k) for c, k in zip(zip(*rows), kinds)], [p.split()[0] for p in FOUND.split(", ")])

    texts = docs.select(F.col("doc_id").cast("long").alias("doc_id"), F.col("text").cast("string").alias("text"))
    return texts.where(F.col("text").rlike(f"(?i){LEADING_TERMS}")).mapInArrow(run, FOUND)


def op3_license_compression(spark: SparkSession, sf_dir: str) -> DataFrame:
    return scan_licenses(read(spark, sf_dir, "documents"))
