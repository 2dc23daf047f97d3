"""License scans by conditional compression.

Round every word that hints at a license, over line ends, each template whose deciding words occur is compressed with a
window of about its own size as a zstandard raw dictionary; what the window saves of the template's compressed size says
how much of it the window tells, whatever text stands round it. Windows that tell enough are aligned with the template
word by word, which says exactly what they hold. A range of words that holds nearly all of it is compressed alone and with
the template as dictionary, for the gain. A range whose sentence denies it ("not licensed under ...") is none. Of ranges
that overlap, the one that holds most of its template with the fewest differences stands; what gains more goes first among
equals.
"""

from __future__ import annotations

import re
from collections.abc import Iterator
from dataclasses import dataclass
from difflib import SequenceMatcher

import pyarrow as pa
import zstandard
from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from blocktrail.llm.common import arrow_map, utf8

# Customary wordings of license notices, by SPDX identifier. A name that decides between licenses follows
# the bar: the words that must be there as they are.
NOTICES: tuple[tuple[str, str, str], ...] = (
    ("Apache-2.0", "Licensed under the Apache License, Version 2.0.", "apache 2.0"),
    ("Apache-2.0", 'Licensed under the Apache License, Version 2.0 (the "License"); you may not use this file except in compliance with the License.', "apache 2.0"),
    ("MIT", "Released under the MIT License.", "mit"),
    ("MIT", "Licensed under the MIT License.", "mit"),
    ("MIT", "Permission is hereby granted, free of charge, to any person obtaining a copy of this software and associated documentation files, to deal in the Software without restriction", "permission hereby granted free charge"),
    ("GPL-3.0", "This work is licensed under the GNU General Public License, version 3.", "gnu general public 3"),
    ("GPL-3.0", "This program is free software: you can redistribute it and/or modify it under the terms of the GNU General Public License as published by the Free Software Foundation, either version 3 of the License, or (at your option) any later version.", "gnu general public 3"),
    ("GPL-2.0", "This work is licensed under the GNU General Public License, version 2.", "gnu general public 2"),
    ("LGPL-3.0", "This work is licensed under the GNU Lesser General Public License, version 3.", "gnu lesser general public 3"),
    ("LGPL-2.1", "This work is licensed under the GNU Lesser General Public License, version 2.1.", "gnu lesser general public 2.1"),
    ("AGPL-3.0", "This work is licensed under the GNU Affero General Public License, version 3.", "gnu affero general public 3"),
    ("MPL-2.0", "This Source Code Form is subject to the terms of the Mozilla Public License, v. 2.0.", "mozilla public 2.0"),
    ("MPL-2.0", "Licensed under the Mozilla Public License, version 2.0.", "mozilla public 2.0"),
    ("BSD-3-Clause", "Licensed under the BSD 3-Clause License.", "bsd 3-clause"),
    ("BSD-2-Clause", "Licensed under the BSD 2-Clause License.", "bsd 2-clause"),
    ("BSD-3-Clause", "Redistribution and use in source and binary forms, with or without modification, are permitted provided that the following conditions are met", "redistribution source binary forms permitted"),
    ("ISC", "Licensed under the ISC License.", "isc"),
    ("CC-BY-4.0", "Licensed under CC BY 4.0.", "cc by 4.0"),
    ("CC-BY-4.0", "This work is licensed under a Creative Commons Attribution 4.0 International License.", "creative commons attribution 4.0 international"),
    ("CC-BY-SA-4.0", "Licensed under CC BY-SA 4.0.", "cc by-sa 4.0"),
    ("CC-BY-SA-4.0", "This work is licensed under a Creative Commons Attribution-ShareAlike 4.0 International License.", "creative commons attribution-sharealike 4.0"),
    ("CC-BY-NC-4.0", "Licensed under CC BY-NC 4.0.", "cc by-nc 4.0"),
    ("CC-BY-NC-4.0", "This work is licensed under a Creative Commons Attribution-NonCommercial 4.0 International License.", "creative commons attribution-noncommercial 4.0"),
    ("CC-BY-ND-4.0", "Licensed under CC BY-ND 4.0.", "cc by-nd 4.0"),
    ("CC-BY-NC-SA-4.0", "Licensed under CC BY-NC-SA 4.0.", "cc by-nc-sa 4.0"),
    ("CC0-1.0", "Released under CC0 1.0 Universal, dedicated to the public domain.", "cc0 1.0"),
    ("Unlicense", "This is free and unencumbered software released into the public domain.", "unencumbered public domain"),
    ("All-Rights-Reserved", "Copyright. All rights reserved.", "all rights reserved"),
    ("MIT", """Permission is hereby granted, free of charge, to any person obtaining a copy of this software and associated documentation files (the "Software"), to deal in the Software without restriction, including without limitation the rights to use, copy, modify, merge, publish, distribute, sublicense, and/or sell copies of the Software, and to permit persons to whom the Software is furnished to do so, subject to the following conditions:

The above copyright notice and this permission notice shall be included in all copies or substantial portions of the Software.

THE SOFTWARE IS PROVIDED "AS IS", WITHOUT WARRANTY OF ANY KIND, EXPRESS OR IMPLIED, INCLUDING BUT NOT LIMITED TO THE WARRANTIES OF MERCHANTABILITY, FITNESS FOR A PARTICULAR PURPOSE AND NONINFRINGEMENT. IN NO EVENT SHALL THE AUTHORS OR COPYRIGHT HOLDERS BE LIABLE FOR ANY CLAIM, DAMAGES OR OTHER LIABILITY, WHETHER IN AN ACTION OF CONTRACT, TORT OR OTHERWISE, ARISING FROM, OUT OF OR IN CONNECTION WITH THE SOFTWARE OR THE USE OR OTHER DEALINGS IN THE SOFTWARE.""", "permission hereby granted free charge"),
    ("ISC", """Permission to use, copy, modify, and/or distribute this software for any purpose with or without fee is hereby granted, provided that the above copyright notice and this permission notice appear in all copies.

THE SOFTWARE IS PROVIDED "AS IS" AND THE AUTHOR DISCLAIMS ALL WARRANTIES WITH REGARD TO THIS SOFTWARE INCLUDING ALL IMPLIED WARRANTIES OF MERCHANTABILITY AND FITNESS. IN NO EVENT SHALL THE AUTHOR BE LIABLE FOR ANY SPECIAL, DIRECT, INDIRECT, OR CONSEQUENTIAL DAMAGES OR ANY DAMAGES WHATSOEVER RESULTING FROM LOSS OF USE, DATA OR PROFITS, WHETHER IN AN ACTION OF CONTRACT, NEGLIGENCE OR OTHER TORTIOUS ACTION, ARISING OUT OF OR IN CONNECTION WITH THE USE OR PERFORMANCE OF THIS SOFTWARE.""", "permission distribute fee hereby granted"),
    ("BSD-2-Clause", """Redistribution and use in source and binary forms, with or without modification, are permitted provided that the following conditions are met:

1. Redistributions of source code must retain the above copyright notice, this list of conditions and the following disclaimer.

2. Redistributions in binary form must reproduce the above copyright notice, this list of conditions and the following disclaimer in the documentation and/or other materials provided with the distribution.

THIS SOFTWARE IS PROVIDED BY THE COPYRIGHT HOLDERS AND CONTRIBUTORS "AS IS" AND ANY EXPRESS OR IMPLIED WARRANTIES, INCLUDING, BUT NOT LIMITED TO, THE IMPLIED WARRANTIES OF MERCHANTABILITY AND FITNESS FOR A PARTICULAR PURPOSE ARE DISCLAIMED.""", "redistribution source binary forms retain reproduce disclaimer materials"),
    ("BSD-3-Clause", """Redistribution and use in source and binary forms, with or without modification, are permitted provided that the following conditions are met:

1. Redistributions of source code must retain the above copyright notice, this list of conditions and the following disclaimer.

2. Redistributions in binary form must reproduce the above copyright notice, this list of conditions and the following disclaimer in the documentation and/or other materials provided with the distribution.

3. Neither the name of the copyright holder nor the names of its contributors may be used to endorse or promote products derived from this software without specific prior written permission.

THIS SOFTWARE IS PROVIDED BY THE COPYRIGHT HOLDERS AND CONTRIBUTORS "AS IS" AND ANY EXPRESS OR IMPLIED WARRANTIES, INCLUDING, BUT NOT LIMITED TO, THE IMPLIED WARRANTIES OF MERCHANTABILITY AND FITNESS FOR A PARTICULAR PURPOSE ARE DISCLAIMED.""", "redistribution source binary forms retain reproduce neither endorse promote"),
    ("Zlib", """This software is provided 'as-is', without any express or implied warranty. In no event will the authors be held liable for any damages arising from the use of this software.

Permission is granted to anyone to use this software for any purpose, including commercial applications, and to alter it and redistribute it freely, subject to the following restrictions:

1. The origin of this software must not be misrepresented; you must not claim that you wrote the original software.
2. Altered source versions must be plainly marked as such, and must not be misrepresented as being the original software.
3. This notice may not be removed or altered from any source distribution.""", "permission granted anyone alter redistribute freely misrepresented"),
    ("Apache-2.0", """Licensed under the Apache License, Version 2.0 (the "License"); you may not use this file except in compliance with the License. You may obtain a copy of the License at

    http://www.apache.org/licenses/LICENSE-2.0

Unless required by applicable law or agreed to in writing, software distributed under the License is distributed on an "AS IS" BASIS, WITHOUT WARRANTIES OR CONDITIONS OF ANY KIND, either express or implied. See the License for the specific language governing permissions and limitations under the License.""", "apache 2.0"),
    ("GPL-2.0", """This program is free software; you can redistribute it and/or modify it under the terms of the GNU General Public License as published by the Free Software Foundation; either version 2 of the License, or (at your option) any later version.

This program is distributed in the hope that it will be useful, but WITHOUT ANY WARRANTY; without even the implied warranty of MERCHANTABILITY or FITNESS FOR A PARTICULAR PURPOSE. See the GNU General Public License for more details.""", "gnu general public 2"),
    ("GPL-3.0", """This program is free software: you can redistribute it and/or modify it under the terms of the GNU General Public License as published by the Free Software Foundation, either version 3 of the License, or (at your option) any later version.

This program is distributed in the hope that it will be useful, but WITHOUT ANY WARRANTY; without even the implied warranty of MERCHANTABILITY or FITNESS FOR A PARTICULAR PURPOSE. See the GNU General Public License for more details.

You should have received a copy of the GNU General Public License along with this program.""", "gnu general public 3"),
    ("LGPL-3.0", """This library is free software: you can redistribute it and/or modify it under the terms of the GNU Lesser General Public License as published by the Free Software Foundation, either version 3 of the License, or (at your option) any later version.""", "gnu lesser general public 3"),
    ("LGPL-2.1", """This library is free software; you can redistribute it and/or modify it under the terms of the GNU Lesser General Public License as published by the Free Software Foundation; either version 2.1 of the License, or (at your option) any later version.""", "gnu lesser general public 2.1"),
    ("AGPL-3.0", """This program is free software: you can redistribute it and/or modify it under the terms of the GNU Affero General Public License as published by the Free Software Foundation, either version 3 of the License, or (at your option) any later version.""", "gnu affero general public 3"),
    ("MPL-2.0", """This Source Code Form is subject to the terms of the Mozilla Public License, v. 2.0. If a copy of the MPL was not distributed with this file, You can obtain one at https://mozilla.org/MPL/2.0/.""", "mozilla public 2.0"),
    ("Unlicense", """This is free and unencumbered software released into the public domain. Anyone is free to copy, modify, publish, use, compile, sell, or distribute this software, either in source code form or as a compiled binary, for any purpose, commercial or non-commercial, and by any means.""", "unencumbered public domain"),
)
#: Words that turn a notice round when they stand in its sentence shortly before it, or between its words.
DENIALS = frozenset(b"not never no neither nor isn aren wasn longer without cannot unless except".split())
#: Words before a notice that are looked at for one.
DENIED_WITHIN = 3
#: A block must hold one of these to be compressed at all; every template holds one.
_CUE = re.compile(rb"licens|licence|permission[^a-z0-9]+(?:is|to)\b|redistribut|public[^a-z0-9]+domain|rights[^a-z0-9]+reserved|creative[^a-z0-9]+commons|\bcc(?:0|[^a-z0-9]+by)")
_STOP = re.compile(rb"[.!?;:](?=\s|$)|\n\s*\n")
_WORD = re.compile(rb"[a-z0-9]+(?:[.-][a-z0-9]+)*")
#: Share of a template's compressed size that a window must save to be aligned with it at all. Ranges that hold LEAST_WORDS
#: of a template save 0.38 of it at least (5257 measured); of 6421 other windows 35 % save less than 0.2, 48 % less than 0.3.
LEAST_TOLD = 0.25
#: Share of a template's words that a range must hold in order.
LEAST_WORDS = 0.85


@dataclass(frozen=True)
class Match:
    license: str
    first: int
    end: int
    gain: float
    missing: int
    extra: int

    @property
    def weight(self) -> int:
        """Template words held, less three for each that is missing or too many."""
        return self.end - self.first - self.extra - 3 * (self.missing + self.extra)


class Scanner:
    """Templates with their compressors; made once per task."""

    def __init__(self, notices: tuple[tuple[str, str, str], ...] = NOTICES, level: int = 3):
        self.templates = []
        for name, text, marks in notices:
            words = _WORD.findall(text.lower().encode())
            body = b" ".join(words)
            dictionary = zstandard.ZstdCompressionDict(body.ljust(8), dict_type=zstandard.DICT_TYPE_RAWCONTENT)
            self.templates.append((name, words, frozenset(marks.encode().split()), zstandard.ZstdCompressor(level=level, dict_data=dictionary)))
        self.level, self.plain = level, zstandard.ZstdCompressor(level=level)
        self.bodies = [(body := b" ".join(words), len(self.plain.compress(body))) for _, words, _, _ in self.templates]
        self._low, self._spans = b"", []

    def told(self, i: int, words: list[bytes]) -> float:
        """Share of template i that a window of words tells: what compressing it with the window as dictionary saves."""
        body, alone = self.bodies[i]
        window = zstandard.ZstdCompressionDict(b" ".join(words).ljust(8), dict_type=zstandard.DICT_TYPE_RAWCONTENT)
        return 1 - len(zstandard.ZstdCompressor(level=self.level, dict_data=window).compress(body)) / alone

    def _ranges(self, i: int, words: list[bytes], a: int, b: int) -> Iterator[Match]:
        """All ranges of words[a:b] that hold template i."""
        name, template, marks, squeeze = self.templates[i]
        if b - a < LEAST_WORDS * len(template) or not marks <= set(words[a:b]) or self.told(i, words[a:b]) < LEAST_TOLD:
            return
        spans = [m for m in SequenceMatcher(None, template, words[a:b], autojunk=False).get_matching_blocks() if m.size]
        held = sum(m.size for m in spans)
        if not spans or held < LEAST_WORDS * len(template):
            return
        first, end = a + spans[0].b, a + spans[-1].b + spans[-1].size
        extra = end - first - held
        if marks <= {w for m in spans for w in template[m.a : m.a + m.size]} and extra <= _slack(template):
            inside = {k for m in spans for k in range(a + m.b, a + m.b + m.size)}
            if any(words[k] in DENIALS for k in range(max(0, first - DENIED_WITHIN), end) if k not in inside and (k >= first or not self._sentence_ends(k, first))):
                yield from self._ranges(i, words, a, first)
                yield from self._ranges(i, words, end, b)
                return
            body = b" ".join(words[first:end])
            alone = len(self.plain.compress(body))
            yield Match(name, first, end, (alone - len(squeeze.compress(body))) / alone, len(template) - held, extra)
            yield from self._ranges(i, words, a, first)
            yield from self._ranges(i, words, end, b)

    def _sentence_ends(self, word: int, first: int) -> bool:
        """Does a sentence end between a word of the text at hand and the notice's first word?"""
        (_, a), (b, _) = self._spans[word], self._spans[first]
        return _STOP.search(self._low, a, b) is not None

    def scan(self, text: bytes) -> list[tuple[int, Match]]:
        """(line of the first word, match) for every range of the text that states a license."""
        low = text.lower()
        cues = [m.start() for m in _CUE.finditer(low)]
        if not cues:
            return []
        spans = [m.span() for m in _WORD.finditer(low)]
        words = [low[a:b] for a, b in spans]
        self._low, self._spans = low, spans
        places = sorted({_place(spans, c) for c in cues})
        near = max(len(t[1]) + _slack(t[1]) for t in self.templates)
        found: dict[tuple[int, int, int], Match] = {}
        ends = [0] * len(self.templates)
        for at in places:
            around = set(words[max(0, at - near) : at + near + 1])
            for i, (_, template, marks, _) in enumerate(self.templates):
                if at < ends[i] or not marks <= around:
                    continue
                reach = len(template) + _slack(template)
                for m in self._ranges(i, words, max(0, at - reach), at + reach + 1 if at + reach < len(words) else len(words)):
                    found[i, m.first, m.end] = m
                    if m.first <= at < m.end:
                        ends[i] = m.end
        taken = bytearray(len(words))
        out = []
        for m in sorted(found.values(), key=lambda m: (-m.weight, -m.gain, m.first)):
            if not any(taken[m.first : m.end]):
                taken[m.first : m.end] = b"\1" * (m.end - m.first)
                out.append(m)
        return [(low.count(b"\n", 0, spans[m.first][0]), m) for m in sorted(out, key=lambda m: m.first)]


def _slack(template: list[bytes]) -> int:
    """Words that may lie between those of a template."""
    return max(4, len(template) // 4)


def _place(spans: list[tuple[int, int]], at: int) -> int:
    """Index of the word at or after a byte offset."""
    low, high = 0, len(spans)
    while low < high:
        mid = (low + high) // 2
        if spans[mid][1] > at:
            high = mid
        else:
            low = mid + 1
    return low


def scan_licenses(docs: DataFrame, id_col: str = "doc_id", text_col: str = "text", notices: tuple[tuple[str, str, str], ...] = NOTICES) -> DataFrame:
    """(doc_id, line, license, gain, missing_words, extra_words): one row per range of words of a whole text that states a
    license, at the line of its first word; ranges do not overlap.

    gain is the share by which the template as dictionary shrinks the range. Null and empty texts state none; repeated
    rows give repeated rows; an empty table gives none; extra columns are ignored. Texts are independent: no shuffle.
    """
    held: dict[str, Scanner] = {}

    def rows(batch: pa.RecordBatch) -> dict:
        scanner = held.get("scanner") or held.setdefault("scanner", Scanner(notices))
        found = [(i, line, m.license, float(m.gain), m.missing, m.extra) for i, t in zip(batch.column(0).to_pylist(), batch.column(1).to_pylist()) for line, m in scanner.scan(t)]
        return {name: [f[k] for f in found] for k, name in enumerate(("doc_id", "line", "license", "gain", "missing_words", "extra_words"))}

    texts = docs.select(F.col(id_col).cast("bigint").alias("id"), utf8(text_col).alias("t"))
    return arrow_map(texts, rows, "doc_id bigint, line bigint, license string, gain double, missing_words bigint, extra_words bigint")
