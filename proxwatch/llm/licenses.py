"""License notices found by patience alignment against templates.

Words that occur once in a stretch of text and once in a template anchor the alignment; the
longest increasing subsequence of anchors is kept, and the gaps between them are aligned the same way. Coverage is the
share of template words that the alignment matches.
"""

from __future__ import annotations

import bisect
import re
from collections import Counter
from collections.abc import Iterator
from dataclasses import dataclass, field

import pyarrow as pa
from pyspark.sql import DataFrame
from pyspark.sql import functions as F

WORD = re.compile(r"[\w.\-]*\w")
COVERAGE = 80  # percent of the template's words

#: Short public notices by identifier.
NOTICES = {
    "GPL-3.0": "This work is licensed under the GNU General Public License, version 3.",
    "CC-BY-NC-4.0": "Licensed under CC BY-NC 4.0.",
    "CC-BY-4.0": "Licensed under CC BY 4.0.",
    "CC-BY-SA-4.0": "This work is licensed under a Creative Commons Attribution-ShareAlike 4.0 International License.",
    "MIT": "Released under the MIT License.",
    "Apache-2.0": "Licensed under the Apache License, Version 2.0.",
    "Apache-2.0-header": 'Licensed under the Apache License, Version 2.0 (the "License"); you may not use this file except in compliance with the License. You may obtain a copy of the License at http://www.apache.org/licenses/LICENSE-2.0',
    "MIT-grant": "Permission is hereby granted, free of charge, to any person obtaining a copy of this software and associated documentation files, to deal in the Software without restriction",
    "BSD-grant": "Redistribution and use in source and binary forms, with or without modification, are permitted provided that the following conditions are met",
    "GPL-grant": "This program is free software: you can redistribute it and/or modify it under the terms of the GNU General Public License as published by the Free Software Foundation, either version 3 of the License, or (at your option) any later version.",
    "MPL-2.0": "This Source Code Form is subject to the terms of the Mozilla Public License, v. 2.0.",
    "rights-reserved": "All rights reserved.",
}

_MIT_GRANT = "Permission is hereby granted, free of charge, to any person obtaining a copy of this software and associated documentation files (the \"Software\"), to deal in the Software without restriction, including without limitation the rights to use, copy, modify, merge, publish, distribute, sublicense, and/or sell copies of the Software, and to permit persons to whom the Software is furnished to do so, subject to the following conditions:"
_MIT_WARRANTY = "THE SOFTWARE IS PROVIDED \"AS IS\", WITHOUT WARRANTY OF ANY KIND, EXPRESS OR IMPLIED, INCLUDING BUT NOT LIMITED TO THE WARRANTIES OF MERCHANTABILITY, FITNESS FOR A PARTICULAR PURPOSE AND NONINFRINGEMENT. IN NO EVENT SHALL THE AUTHORS OR COPYRIGHT HOLDERS BE LIABLE FOR ANY CLAIM, DAMAGES OR OTHER LIABILITY, WHETHER IN AN ACTION OF CONTRACT, TORT OR OTHERWISE, ARISING FROM, OUT OF OR IN CONNECTION WITH THE SOFTWARE OR THE USE OR OTHER DEALINGS IN THE SOFTWARE."
_BSD_GRANT = "Redistribution and use in source and binary forms, with or without modification, are permitted provided that the following conditions are met: 1. Redistributions of source code must retain the above copyright notice, this list of conditions and the following disclaimer. 2. Redistributions in binary form must reproduce the above copyright notice, this list of conditions and the following disclaimer in the documentation and/or other materials provided with the distribution."
_BSD_NAMES = "3. Neither the name of the copyright holder nor the names of its contributors may be used to endorse or promote products derived from this software without specific prior written permission."
_BSD_WARRANTY = "THIS SOFTWARE IS PROVIDED BY THE COPYRIGHT HOLDERS AND CONTRIBUTORS \"AS IS\" AND ANY EXPRESS OR IMPLIED WARRANTIES, INCLUDING, BUT NOT LIMITED TO, THE IMPLIED WARRANTIES OF MERCHANTABILITY AND FITNESS FOR A PARTICULAR PURPOSE ARE DISCLAIMED. IN NO EVENT SHALL THE COPYRIGHT HOLDER OR CONTRIBUTORS BE LIABLE FOR ANY DIRECT, INDIRECT, INCIDENTAL, SPECIAL, EXEMPLARY, OR CONSEQUENTIAL DAMAGES (INCLUDING, BUT NOT LIMITED TO, PROCUREMENT OF SUBSTITUTE GOODS OR SERVICES; LOSS OF USE, DATA, OR PROFITS; OR BUSINESS INTERRUPTION) HOWEVER CAUSED AND ON ANY THEORY OF LIABILITY, WHETHER IN CONTRACT, STRICT LIABILITY, OR TORT (INCLUDING NEGLIGENCE OR OTHERWISE) ARISING IN ANY WAY OUT OF THE USE OF THIS SOFTWARE, EVEN IF ADVISED OF THE POSSIBILITY OF SUCH DAMAGE."
#: Whole license texts by identifier, without the lines that name a holder.
TEXTS = {
    "MIT-text": f"{_MIT_GRANT} The above copyright notice and this permission notice shall be included in all copies or substantial portions of the Software. {_MIT_WARRANTY}",
    "BSD-2-Clause-text": f"{_BSD_GRANT} {_BSD_WARRANTY}",
    "BSD-3-Clause-text": f"{_BSD_GRANT} {_BSD_NAMES} {_BSD_WARRANTY}",
    "ISC-text": "Permission to use, copy, modify, and/or distribute this software for any purpose with or without fee is hereby granted, provided that the above copyright notice and this permission notice appear in all copies. THE SOFTWARE IS PROVIDED \"AS IS\" AND THE AUTHOR DISCLAIMS ALL WARRANTIES WITH REGARD TO THIS SOFTWARE INCLUDING ALL IMPLIED WARRANTIES OF MERCHANTABILITY AND FITNESS. IN NO EVENT SHALL THE AUTHOR BE LIABLE FOR ANY SPECIAL, DIRECT, INDIRECT, OR CONSEQUENTIAL DAMAGES OR ANY DAMAGES WHATSOEVER RESULTING FROM LOSS OF USE, DATA OR PROFITS, WHETHER IN AN ACTION OF CONTRACT, NEGLIGENCE OR OTHER TORTIOUS ACTION, ARISING OUT OF OR IN CONNECTION WITH THE USE OR PERFORMANCE OF THIS SOFTWARE.",
    "Zlib-text": "This software is provided 'as-is', without any express or implied warranty. In no event will the authors be held liable for any damages arising from the use of this software. Permission is granted to anyone to use this software for any purpose, including commercial applications, and to alter it and redistribute it freely, subject to the following restrictions: 1. The origin of this software must not be misrepresented; you must not claim that you wrote the original software. If you use this software in a product, an acknowledgment in the product documentation would be appreciated but is not required. 2. Altered source versions must be plainly marked as such, and must not be misrepresented as being the original software. 3. This notice may not be removed or altered from any source distribution.",
    "Unlicense-text": f"This is free and unencumbered software released into the public domain. Anyone is free to copy, modify, publish, use, compile, sell, or distribute this software, either in source code form or as a compiled binary, for any purpose, commercial or non-commercial, and by any means. In jurisdictions that recognize copyright laws, the author or authors of this software dedicate any and all copyright interest in the software to the public domain. We make this dedication for the benefit of the public at large and to the detriment of our heirs and successors. We intend this dedication to be an overt act of relinquishment in perpetuity of all present and future rights to this software under copyright law. {_MIT_WARRANTY}",
}


@dataclass
class Template:
    name: str
    words: list[str]
    distinct: frozenset = field(init=False)
    needed: int = field(init=False)
    marks: tuple[str, ...] = field(init=False)

    def __post_init__(self) -> None:
        self.distinct = frozenset(self.words)
        counts = Counter(self.words)
        least = -(-COVERAGE * len(self.words) // 100)
        have, self.needed = 0, 0
        for n in sorted(counts.values(), reverse=True):  # fewest distinct words that can make the coverage
            if have >= least:
                break
            have, self.needed = have + n, self.needed + 1
        # a text that reaches it holds one of these: all but needed - 1 of the distinct words, the longest
        self.marks = tuple(sorted(self.distinct, key=lambda w: (len(w), w), reverse=True)[: len(self.distinct) - self.needed + 1])


def words(text: str) -> list[str]:
    """The lower-cased words, one for each match in the text itself."""
    return [w.lower() for w in WORD.findall(text)]


def templates(notices: dict[str, str] | None = None) -> list[Template]:
    return [Template(name, words(text)) for name, text in (notices or NOTICES | TEXTS).items()]


def align(a: list[str], b: list[str]) -> list[tuple[int, int]]:
    """Matched positions (i, j), increasing in both, by patience alignment with an explicit stack of gaps."""
    out, stack = [], [(0, len(a), 0, len(b))]
    while stack:
        i0, i1, j0, j1 = stack.pop()
        while i0 < i1 and j0 < j1 and a[i0] == b[j0]:
            out.append((i0, j0))
            i0, j0 = i0 + 1, j0 + 1
        while i0 < i1 and j0 < j1 and a[i1 - 1] == b[j1 - 1]:
            i1, j1 = i1 - 1, j1 - 1
            out.append((i1, j1))
        if i0 == i1 or j0 == j1:
            continue
        in_a, in_b = Counter(a[i0:i1]), Counter(b[j0:j1])
        at = {w: j for j, w in enumerate(b[j0:j1], j0) if in_b[w] == 1 and in_a.get(w) == 1}
        pairs = [(i, at[w]) for i, w in enumerate(a[i0:i1], i0) if w in at]
        chain = increasing(pairs)
        if not chain:
            continue
        last_i, last_j = i0, j0
        for i, j in chain:
            out.append((i, j))
            stack.append((last_i, i, last_j, j))
            last_i, last_j = i + 1, j + 1
        stack.append((last_i, i1, last_j, j1))
    return sorted(out)


def increasing(pairs: list[tuple[int, int]]) -> list[tuple[int, int]]:
    """The longest subsequence whose second parts increase (patience sorting with back links)."""
    tops: list[int] = []
    ends: list[int] = []
    link = [-1] * len(pairs)
    for n, (_, j) in enumerate(pairs):
        pile = bisect.bisect_left(tops, j)
        if pile:
            link[n] = ends[pile - 1]
        if pile == len(tops):
            tops.append(j)
            ends.append(n)
        else:
            tops[pile], ends[pile] = j, n
    out, n = [], ends[-1] if ends else -1
    while n >= 0:
        out.append(pairs[n])
        n = link[n]
    return out[::-1]


def scan(text: str, wanted: list[Template], coverage: int = COVERAGE) -> list[tuple[str, int, int, int, int]]:
    """(license, matched words, template words, start, end in characters) of every notice in a text.

    A text is read in windows of two templates' length, one template's length apart, so that a whole notice
    lies in a window and repeated notices do not unmake each other's unique words.
    """
    low = text.lower()
    near = [t for t in wanted if any(m in low for m in t.marks)]
    if not near:
        return []
    spots = list(WORD.finditer(text))
    ws = [m.group().lower() for m in spots]
    where: dict[str, list[int]] = {}
    vocabulary = frozenset().union(*(t.distinct for t in near))
    for i, w in enumerate(ws):
        if w in vocabulary:
            where.setdefault(w, []).append(i)
    out = []
    for t in near:
        if sum(w in where for w in t.distinct) < t.needed:
            continue
        n = len(t.words)
        starts = sorted({max(0, i // n * n - d) for m in t.marks for i in where.get(m, ()) for d in (0, n)})
        found: list[tuple[str, int, int, int, int]] = []
        for s in starts:
            part = ws[s : s + 2 * n]
            if len(t.distinct.intersection(part)) < t.needed:
                continue
            pairs = align(part, t.words)
            if 100 * len(pairs) >= coverage * n:
                a, b = spots[s + pairs[0][0]].start(), spots[s + pairs[-1][0]].end()
                if found and a < found[-1][4]:  # the same notice in the next window
                    if len(pairs) > found[-1][1]:
                        found[-1] = (t.name, len(pairs), n, a, b)
                else:
                    found.append((t.name, len(pairs), n, a, b))
        out += found
    kept: list[tuple[str, int, int, int, int]] = []
    for hit in sorted(out, key=lambda x: (-x[1], x[2], x[3], x[0])):  # of notices that overlap, the one with most words matched
        if not any(hit[3] < k[4] and k[3] < hit[4] for k in kept):
            kept.append(hit)
    return sorted(kept, key=lambda x: x[3])


def find(docs: DataFrame, notices: dict[str, str] | None = None, coverage: int = COVERAGE) -> DataFrame:
    """doc_id, n_notices, license (of the best coverage, then of the most words, then the last by name) and every notice with its span.

    One row a document; null and empty texts have no notices, and a text of any length is scanned whole. Offsets count
    characters of the text itself. Repeated rows are scanned alike; an empty table gives an empty result; other
    columns are not read, whatever their names.
    """
    kind = docs.schema["doc_id"].dataType.simpleString()
    wanted = templates(notices)
    note = pa.struct([("license", pa.string()), ("coverage", pa.float64()), ("start", pa.int64()), ("end", pa.int64())])

    def work(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        for batch in batches:
            best, counts, notes = [], [], []
            for text in batch.column("text").to_pylist():
                hits = scan(text, wanted, coverage) if text else []
                top = max(hits, key=lambda h: (h[1] / h[2], h[1], h[0]), default=None)
                best.append(top and top[0])
                counts.append(len(hits))
                notes.append([{"license": h[0], "coverage": h[1] / h[2], "start": h[3], "end": h[4]} for h in hits])
            yield pa.RecordBatch.from_arrays([batch.column("doc_id"), pa.array(best, pa.string()), pa.array(counts, pa.int64()), pa.array(notes, pa.list_(note))], ["doc_id", "license", "n_notices", "notices"])

    return docs.select("doc_id", F.col("text")).mapInArrow(work, f"doc_id {kind}, license string, n_notices long, notices array<struct<license:string,coverage:double,start:long,end:long>>")
