"""License scans by conditional compression.

Words within a few lengths of the longest template from a license keyword are searched, for every template in windows of
its size; windows that hold too few of its words for any wording are left out unread. Each window is compressed by zstandard
without a dictionary and with the template as raw dictionary, and what that saves, as a share of what it saves on the
template itself, decides which windows are candidates of which template: those of the least share, the greatest first.
An exact check follows: a diff of words must find nearly all words of the template; what is missing and what stands between
is reported. Names and version numbers of licenses are not open to differences: each that the template has must be found,
and no other may stand between, so that version 2 is not taken for version 3, nor a lesser license for the general one.
The words from the first to the last of these, so no text around them, must reach the least share again. What remains of a
window, and of the text, is searched again by the same steps.
"""

from __future__ import annotations

import difflib
import re
from collections.abc import Iterator

import numpy as np
import pyarrow as pa
import zstandard
from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from skyreach.llm.common import compact_batches, slices

# Wordings of common notices.
TEMPLATES: list[tuple[str, str]] = [
    ("MIT", "Permission is hereby granted, free of charge, to any person obtaining a copy of this software and associated documentation files (the \"Software\"), to deal in the Software without restriction, including without limitation the rights to use, copy, modify, merge, publish, distribute, sublicense, and/or sell copies of the Software, and to permit persons to whom the Software is furnished to do so, subject to the following conditions: The above copyright notice and this permission notice shall be included in all copies or substantial portions of the Software. THE SOFTWARE IS PROVIDED \"AS IS\", WITHOUT WARRANTY OF ANY KIND, EXPRESS OR IMPLIED, INCLUDING BUT NOT LIMITED TO THE WARRANTIES OF MERCHANTABILITY, FITNESS FOR A PARTICULAR PURPOSE AND NONINFRINGEMENT."),
    ("MIT", "Released under the MIT License."),
    ("MIT", "Licensed under the MIT License."),
    ("ISC", "Permission to use, copy, modify, and/or distribute this software for any purpose with or without fee is hereby granted, provided that the above copyright notice and this permission notice appear in all copies."),
    ("BSD-2-Clause", "Redistribution and use in source and binary forms, with or without modification, are permitted provided that the following conditions are met: 1. Redistributions of source code must retain the above copyright notice, this list of conditions and the following disclaimer. 2. Redistributions in binary form must reproduce the above copyright notice, this list of conditions and the following disclaimer in the documentation and/or other materials provided with the distribution."),
    ("Apache-2.0", "Licensed under the Apache License, Version 2.0 (the \"License\"); you may not use this file except in compliance with the License. You may obtain a copy of the License at http://www.apache.org/licenses/LICENSE-2.0 Unless required by applicable law or agreed to in writing, software distributed under the License is distributed on an \"AS IS\" BASIS, WITHOUT WARRANTIES OR CONDITIONS OF ANY KIND, either express or implied."),
    ("Apache-2.0", "Licensed under the Apache License, Version 2.0."),
    ("BSD-3-Clause", "Redistribution and use in source and binary forms, with or without modification, are permitted provided that the following conditions are met: 1. Redistributions of source code must retain the above copyright notice, this list of conditions and the following disclaimer. 2. Redistributions in binary form must reproduce the above copyright notice, this list of conditions and the following disclaimer in the documentation and/or other materials provided with the distribution. 3. Neither the name of the copyright holder nor the names of its contributors may be used to endorse or promote products derived from this software without specific prior written permission."),
    ("GPL-2.0", "This program is free software; you can redistribute it and/or modify it under the terms of the GNU General Public License as published by the Free Software Foundation; either version 2 of the License, or (at your option) any later version."),
    ("GPL-2.0", "This program is free software; you can redistribute it and/or modify it under the terms of the GNU General Public License version 2 as published by the Free Software Foundation."),
    ("GPL-2.0", "This work is licensed under the GNU General Public License, version 2."),
    ("AGPL-3.0", "This program is free software: you can redistribute it and/or modify it under the terms of the GNU Affero General Public License as published by the Free Software Foundation, either version 3 of the License, or (at your option) any later version."),
    ("LGPL-2.1", "This library is free software; you can redistribute it and/or modify it under the terms of the GNU Lesser General Public License as published by the Free Software Foundation; either version 2.1 of the License, or (at your option) any later version."),
    ("LGPL-3.0", "This library is free software: you can redistribute it and/or modify it under the terms of the GNU Lesser General Public License as published by the Free Software Foundation, either version 3 of the License, or (at your option) any later version."),
    ("EPL-2.0", "This program and the accompanying materials are made available under the terms of the Eclipse Public License 2.0"),
    ("GPL-3.0", "This program is free software: you can redistribute it and/or modify it under the terms of the GNU General Public License as published by the Free Software Foundation, either version 3 of the License, or (at your option) any later version."),
    ("GPL-3.0", "This work is licensed under the GNU General Public License, version 3."),
    ("LGPL-3.0", "This library is licensed under the GNU Lesser General Public License, version 3."),
    ("MPL-2.0", "This Source Code Form is subject to the terms of the Mozilla Public License, v. 2.0."),
    ("CC-BY-4.0", "Licensed under CC BY 4.0."),
    ("CC-BY-4.0", "This work is licensed under a Creative Commons Attribution 4.0 International License."),
    ("CC-BY-NC-4.0", "Licensed under CC BY-NC 4.0."),
    ("CC-BY-SA-4.0", "Licensed under CC BY-SA 4.0."),
    ("CC0-1.0", "This work is dedicated to the public domain under CC0 1.0."),
    ("Unlicense", "This is free and unencumbered software released into the public domain."),
]
# Identifiers that a tag line may name.
TAGGED = ["0BSD", "AGPL-3.0", "Apache-2.0", "BSD-2-Clause", "BSD-3-Clause", "CC-BY-4.0", "CC-BY-NC-4.0", "CC-BY-SA-4.0", "CC0-1.0", "EPL-2.0", "GPL-2.0", "GPL-3.0", "ISC", "LGPL-2.1", "LGPL-3.0", "MIT", "MPL-2.0", "Unlicense", "Zlib"]
TEMPLATES += [(name, f"SPDX-License-Identifier: {name}{more}") for name in TAGGED for more in (("", "-only", "-or-later") if "GPL" in name else ("",))]
# Words that tell licenses apart.
NAMES = frozenset("mit isc bsd apache gnu lesser affero mozilla eclipse commons cc cc0 by by-nc by-sa by-nd by-nc-sa by-nc-nd noncommercial sharealike noderivatives neither endorse spdx-license-identifier".split())
KEYWORD = re.compile(r"licen[sc]e|copyright|permission|warrant|redistribut|public domain|cc0|spdx", re.I)
WORD = re.compile(r"[0-9a-z]+(?:[.-][0-9a-z]+)*")
NUMBER = re.compile(r"v?([0-9]+(?:\.[0-9]+)*?)(?:\.0)*")
RESULT = "doc_id long, text string, licenses array<string>, spans array<struct<start:long,stop:long,license:string,gain:double,missing:int,extra:int>>"


def words_in(low: str) -> list[tuple[str, int, int]]:
    """Words of a lower-cased text and where they stand; 2, 2.0 and v2 are one word."""
    out = []
    for m in WORD.finditer(low):
        w = m.group()
        n = NUMBER.fullmatch(w) if w[-1] <= "9" else None
        out.append((n.group(1) if n else w, m.start(), m.end()))
    return out


def _telling(words: list[str]) -> list[int]:
    """Places of license names, and of numbers that follow one or the word version, in a template."""
    after = NAMES | {"version", "v", "license"}
    tag = words[0] == "spdx-license-identifier"
    return [i for i, w in enumerate(words) if w in NAMES or tag or NUMBER.fullmatch(w) and not after.isdisjoint(words[max(0, i - 3) : i])]


class Scanner:
    """Templates prepared once per task."""

    def __init__(self, templates: list[tuple[str, str]], level: int = 3) -> None:
        self.templates = templates
        self.words = [[w for w, _, _ in words_in(t.lower())] for _, t in templates]
        self.telling = [frozenset(_telling(w)) for w in self.words]
        self.must = [frozenset(w[i] for i in at) for w, at in zip(self.words, self.telling)]
        self.number = {w: i for i, w in enumerate(sorted({w for ws in self.words for w in ws}), 1)}
        self.known = np.zeros((len(templates), len(self.number) + 1), np.int64)
        for k, ws in enumerate(self.words):
            self.known[k, [self.number[w] for w in ws]] = 1
        self.plain = zstandard.ZstdCompressor(level=level, write_content_size=False)
        self.with_template = [
            zstandard.ZstdCompressor(level=level, write_content_size=False, dict_data=zstandard.ZstdCompressionDict(t.lower().encode(), dict_type=zstandard.DICT_TYPE_RAWCONTENT))
            for _, t in templates
        ]
        self.most = [self._saved(t.lower().encode(), k) for k, (_, t) in enumerate(templates)]

    def _saved(self, raw: bytes, k: int) -> int:
        """Bytes by which the template as dictionary shortens the compressed text."""
        return len(self.plain.compress(raw)) - len(self.with_template[k].compress(raw))

    def gain(self, block: str, k: int) -> float:
        """Bytes saved by a template, as a share of what it saves on itself; text around a notice hardly changes it."""
        return self._saved(" ".join(block.lower().split()).encode(), k) / max(self.most[k], 1)

    def gains(self, block: str) -> list[tuple[float, int]]:
        """(gain, -template), best first; ties by template."""
        return sorted((self.gain(block, k), -k) for k in range(len(self.templates)))[::-1]

    def confirm(self, block: str, k: int, coverage: float) -> tuple[int, int, int, int] | None:
        """Character range of the wording in the block, words missing and words between; None if too much is missing or a telling word differs."""
        found = words_in(block.lower())
        hit = self._match([w for w, _, _ in found], k, coverage)
        return (found[hit[0]][1], found[hit[1] - 1][2], *hit[2:4]) if hit and hit[4] else None

    def _match(self, found: list[str], k: int, coverage: float) -> tuple[int, int, int, int, bool] | None:
        """As confirm, in words, and whether the telling words agree. Matches at the ends that stand further off than they are long are left out if enough stays."""
        match = difflib.SequenceMatcher(None, found, self.words[k], autojunk=False)
        same = [m for m in match.get_matching_blocks() if m.size]
        need = coverage * len(self.words[k])
        got = sum(m.size for m in same)
        for end, far in ((0, lambda: same[1].a - same[0].a - same[0].size), (-1, lambda: same[-1].a - same[-2].a - same[-2].size)):
            while len(same) > 1 and got - same[end].size >= need and far() > same[end].size:
                got -= same.pop(end).size
        if not same or got < need:
            return None
        first, last = same[0].a, same[-1].a + same[-1].size
        between = [w for x, y in zip(same, same[1:]) for w in found[x.a + x.size : y.a]]
        agree = self.telling[k] <= {i for m in same for i in range(m.b, m.b + m.size)} and NAMES.isdisjoint(between)
        return first, last, len(self.words[k]) - got, last - first - got, agree

    def _windows(self, held: np.ndarray, k: int, coverage: float) -> Iterator[tuple[int, int]]:
        """Word ranges that may hold the wording: everywhere else too few words are the template's. held: how many of the words so far are.

        A confirmed wording spans at most `most` words; ranges are twice as long and overlap by half, so one holds it whole.
        """
        n, total = len(self.words[k]), len(held) - 1
        need, most = coverage * n, int((3 - coverage) * n) + 1
        if held[-1] < need:
            return
        at = np.arange(total)
        fit = np.flatnonzero(held[np.minimum(at + most, total)] - held[at] >= need)
        for a in sorted({int(s) // most * most for s in fit}):
            yield a, min(a + 2 * most, total)

    def _compresses(self, text: str, words: list[tuple[str, int, int]], k: int, least_gain: float, coverage: float) -> float:
        """Gain of the template on the text of the words; 0 where it is below the least, or the words are too few.

        Short templates save few bytes, which the coding of the text around may hide: parts down to the template's size
        are then compressed each for itself.
        """
        n = len(self.words[k])
        if not words or len(words) < coverage * n:
            return 0.0
        for size in (len(words), int((3 - coverage) * n) + 1, n):
            size = min(size, len(words))
            for i in range(0, len(words) - size + 1, size // 8 + 1 if size < len(words) else 1):
                gain = self.gain(text[words[i][1] : words[i + size - 1][2]], k)
                if gain >= least_gain:
                    return gain
        return 0.0

    def _candidates(self, text: str, words: list[tuple[str, int, int]], least_gain: float, coverage: float) -> Iterator[tuple[int, list[tuple[int, int]]]]:
        """Templates and their windows that the template as dictionary compresses, the greatest gain first."""
        present = frozenset(w for w, _, _ in words)
        numbers = np.fromiter((self.number.get(w, 0) for w, _, _ in words), np.int64, len(words))
        found = []
        for k in range(len(self.templates)):
            if not self.must[k] <= present:
                continue
            windows = self._windows(np.concatenate([[0], np.cumsum(self.known[k][numbers])]), k, coverage)
            gains = [(g, w) for w in windows if (g := self._compresses(text, words[w[0] : w[1]], k, least_gain, coverage))]
            if gains:
                gains.sort(key=lambda e: (-e[0], e[1]))
                found.append((-gains[0][0], k, [w for _, w in gains]))
        for _, k, windows in sorted(found):
            yield k, windows

    def _hits(self, text: str, words: list[tuple[str, int, int]], least_gain: float, coverage: float) -> Iterator[tuple]:
        """Every confirmed wording among the words, of all templates; overlapping ones too."""
        plain = [w for w, _, _ in words]
        for k, windows in self._candidates(text, words, least_gain, coverage):
            todo = windows[::-1]
            most = int((3 - coverage) * len(self.words[k])) + 1
            while todo:
                a, b = todo.pop()
                if (a, b) not in windows and not self._compresses(text, words[a:b], k, least_gain, coverage):
                    continue
                hit = self._match(plain[a:b], k, coverage)
                if not hit:
                    continue
                first, last, missing, extra = a + hit[0], a + hit[1], *hit[2:4]
                close = extra <= missing + len(self.words[k])
                if b - a > most and not (close and hit[4]):  # words of several places: each place for itself
                    todo += [(i, min(i + most, b)) for i in range(a, b, most // 8 + 1)]
                    continue
                if close and hit[4] and (gain := self.gain(text[words[first][1] : words[last - 1][2]], k)) >= least_gain:
                    yield missing + missing + extra - len(self.words[k]), first - last, words[first][1], words[last - 1][2], self.templates[k][0], gain, missing, extra, first, last
                todo += [(a, first), (last, b)]  # what remains of the window

    def scan(self, text: str, least_gain: float, coverage: float) -> list[tuple[int, int, str, float, int, int]]:
        """Confirmed wordings; of overlapping ones the one of most words found, less its differences, stays.

        What the chosen ones leave of the text is searched again until nothing more is confirmed.
        """
        if not KEYWORD.search(text):
            return []
        low = text.lower()
        low = low if len(low) == len(text) else "".join(c if len(c.lower()) > 1 else c.lower() for c in text)
        words = words_in(low)
        reach = 3 * max(map(len, self.words), default=0)
        keyed, pos = [], 0
        for m in KEYWORD.finditer(text):
            while pos < len(words) and words[pos][2] <= m.start():
                pos += 1
            a, b = max(0, pos - reach), min(len(words), pos + reach)
            if keyed and a <= keyed[-1][1]:
                keyed[-1][1] = b
            else:
                keyed.append([a, b])
        taken: list[tuple] = []
        rest = [words[a:b] for a, b in keyed]
        while rest:
            left = []
            for part in rest:
                ends = []
                for f in sorted(self._hits(text, part, least_gain, coverage), key=lambda f: (f[0], f[1], f[2], f[4])):
                    if all(f[9] <= a or b <= f[8] for a, b in ends):
                        taken.append(f[2:8])
                        ends.append(f[8:10])
                edges = [0, *(x for e in sorted(ends) for x in e), len(part)]
                left += [part[a:b] for a, b in zip(edges[::2], edges[1::2]) if a < b and ends]
            rest = left
        return sorted(taken)


def scan_licenses(docs: DataFrame, doc_id: str = "doc_id", text: str = "text", templates: list[tuple[str, str]] | None = None, least_gain: float = 0.25, coverage: float = 0.9) -> DataFrame:
    """One row per row: doc_id, text, licenses (distinct, sorted), spans (code points, stop exclusive).

    Null and empty texts have none; null ids are kept; repeated rows are scanned alike; an empty table gives no rows.
    Of wordings that overlap and agree equally well the longer one, then the one further left, then the first by name
    counts. Very long texts are searched whole. Other columns are ignored, whatever their names.
    """
    chosen = templates or TEMPLATES

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        scanner = Scanner(chosen)
        for batch in slices(batches, 1):
            found = [scanner.scan(t, least_gain, coverage) if t else [] for t in batch.column(1).to_pylist()]
            spans = [[dict(zip(("start", "stop", "license", "gain", "missing", "extra"), s)) for s in f] for f in found]
            kind = pa.list_(pa.struct([("start", pa.int64()), ("stop", pa.int64()), ("license", pa.string()), ("gain", pa.float64()), ("missing", pa.int32()), ("extra", pa.int32())]))
            yield pa.RecordBatch.from_arrays([batch.column(0), batch.column(1), pa.array([sorted({s[2] for s in f}) for f in found], pa.list_(pa.string())), pa.array(spans, kind)], names=["doc_id", "text", "licenses", "spans"])

    return compact_batches(docs).select(F.col(doc_id).cast("long").alias("doc_id"), F.col(text).alias("text")).mapInArrow(run, RESULT)
