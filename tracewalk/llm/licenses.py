"""License scans by conditional compression.

The text around each mention of licensing is a candidate block, with all lines between. Every part of a block, cut so that each
notice lies whole in one, is compressed alone and with every template as a raw zstandard dictionary: a template is a candidate for
the parts that become smaller with it, the most saving ones first. Candidates alone are confirmed after that: the stretch at the best
alignments must become smaller by SAVED of the size that it has alone, and its exact wording differences must be few (words
missing or added, and none of the telling ones: names, versions, conditions). Case, white space and marks between words don't
count, and what else a block holds has no influence.

A null or empty text has no blocks. All confirmed templates are reported, unless a longer one covers their stretch; more bytes
saved come first, then the template's name. Equal blocks give equal findings. Every row gives one result row.
"""

from __future__ import annotations

import difflib
import re
from collections import Counter
from collections.abc import Iterator

import pyarrow as pa
from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from tracewalk.llm.common import steps

#: Wordings of common public notices.
TEMPLATES = {
    "Apache-2.0": "Licensed under the Apache License, Version 2.0.",
    "Apache-2.0-header": 'Licensed under the Apache License, Version 2.0 (the "License"); you may not use this file except in compliance with the License. You may obtain a copy of the License at http://www.apache.org/licenses/LICENSE-2.0 Unless required by applicable law or agreed to in writing, software distributed under the License is distributed on an "AS IS" BASIS, WITHOUT WARRANTIES OR CONDITIONS OF ANY KIND, either express or implied.',
    "MIT": "Released under the MIT License.",
    "MIT-text": 'Permission is hereby granted, free of charge, to any person obtaining a copy of this software and associated documentation files (the "Software"), to deal in the Software without restriction, including without limitation the rights to use, copy, modify, merge, publish, distribute, sublicense, and/or sell copies of the Software, and to permit persons to whom the Software is furnished to do so, subject to the following conditions: The above copyright notice and this permission notice shall be included in all copies or substantial portions of the Software.',
    "BSD-3-Clause": "Redistribution and use in source and binary forms, with or without modification, are permitted provided that the following conditions are met: Redistributions of source code must retain the above copyright notice, this list of conditions and the following disclaimer. Neither the name of the copyright holder nor the names of its contributors may be used to endorse or promote products derived from this software without specific prior written permission.",
    "BSD": "Released under the BSD License.",
    "ISC": "Permission to use, copy, modify, and/or distribute this software for any purpose with or without fee is hereby granted, provided that the above copyright notice and this permission notice appear in all copies.",
    "GPL-3.0": "This work is licensed under the GNU General Public License, version 3.",
    "GPL-2.0": "This work is licensed under the GNU General Public License, version 2.",
    "GPL-3.0-notice": "This program is free software: you can redistribute it and/or modify it under the terms of the GNU General Public License as published by the Free Software Foundation, either version 3 of the License, or (at your option) any later version.",
    "LGPL-3.0": "This work is licensed under the GNU Lesser General Public License, version 3.",
    "AGPL-3.0": "This work is licensed under the GNU Affero General Public License, version 3.",
    "MPL-2.0": "This Source Code Form is subject to the terms of the Mozilla Public License, v. 2.0.",
    "CC-BY-4.0": "Licensed under CC BY 4.0.",
    "CC-BY-SA-4.0": "Licensed under CC BY-SA 4.0.",
    "CC-BY-NC-4.0": "Licensed under CC BY-NC 4.0.",
    "CC-BY-ND-4.0": "Licensed under CC BY-ND 4.0.",
    "CC-BY-NC-SA-4.0": "Licensed under CC BY-NC-SA 4.0.",
    "CC0-1.0": "Dedicated to the public domain under CC0 1.0 Universal.",
    "Unlicense": "This is free and unencumbered software released into the public domain.",
}
#: Words that one license has and a similar one has not.
TELLING = frozenset("apache mit bsd isc gnu lesser affero gpl lgpl agpl mozilla cc cc0 by sa nc nd zero unencumbered 1 1.0 2 2.0 3 3.0 4 4.0 neither".split())
MENTIONS = ("licen", "copyright", "permission", "redistribut", "warrant", "public domain", "spdx")
JOINED, SAVED, DIFFERENT = 2, 0.25, 0.34
#: Level of the search by compression: it finds the short repeats that the level of the savings (3) passes over.
SEARCH = 12
_MENTION = re.compile("|".join(m.replace(" ", "[^a-z0-9]{1,20}") for m in MENTIONS), re.I)
_WORD = re.compile(r"[A-Za-z]+[0-9]*|[0-9]+(?:\.[0-9]+)*")


_PART = re.compile(r"\n(?:[^\S\n]*\n){%d,}" % (JOINED + 1))


def reach(templates: dict[str, str]) -> int:
    """Characters around a mention that can belong to its notice: twice the longest template, for indents and marks of comments."""
    return 2 * max(map(len, templates.values()), default=0)


def blocks(text: str, around: int = reach(TEMPLATES)) -> list[tuple[int, str]]:
    """(line of the first mention, block) of the candidates: the text around mentions, not across more than JOINED blank lines."""
    low = text.lower()
    if not any(m.split()[0] in low for m in MENTIONS):
        return []
    parts = [(m.start(), m.end()) for m in _PART.finditer(text)]
    starts, ends = [0, *(b for _, b in parts)], [*(a for a, _ in parts), len(text)]
    out: list[list[int]] = []
    k, line, at = 0, 0, 0
    for m in _MENTION.finditer(text):
        while ends[k] < m.end():
            k += 1
        line, at = line + text.count("\n", at, m.start()), m.start()
        a, b = max(starts[k], m.start() - around), min(ends[k], m.end() + around)
        if out and a < out[-1][2] and starts[k] <= out[-1][1]:
            out[-1][2] = b
        else:
            out.append([line, a, b])
    return [(i, text[a:b]) for i, a, b in out]


class LicenseScanner:
    def __init__(self, templates: dict[str, str] = TEMPLATES):
        import zstandard

        self.words = {k: [w.lower() for w in _WORD.findall(templates[k])] for k in templates}
        self.names = sorted((k for k in templates if self.words[k]), key=lambda k: (-len(self.words[k]), k))
        self.number = {k: Counter(self.words[k]) for k in self.names}
        self.telling = {k: TELLING & set(self.words[k]) for k in self.names}
        self.plain = zstandard.ZstdCompressor(level=3, write_content_size=False)
        self.given = {k: zstandard.ZstdCompressor(level=3, write_content_size=False, dict_data=zstandard.ZstdCompressionDict(" ".join(self.words[k]).encode().ljust(8), dict_type=zstandard.DICT_TYPE_RAWCONTENT)) for k in self.names}
        self.alone = zstandard.ZstdCompressor(level=SEARCH, write_content_size=False)
        self.search = {k: zstandard.ZstdCompressor(level=SEARCH, write_content_size=False, dict_data=zstandard.ZstdCompressionDict(" ".join(self.words[k]).encode().ljust(8), dict_type=zstandard.DICT_TYPE_RAWCONTENT)) for k in self.names}
        #: The longest stretch of a template; parts overlap by as much, so that each stretch lies whole in one.
        self.longest = {k: len(self.words[k]) + 2 * self.slack(k) for k in self.names}
        self.known: dict[str, list] = {}

    def slack(self, name: str) -> int:
        """Words by which an alignment may shift inside a notice."""
        return int(DIFFERENT * len(self.words[name])) + 1

    def candidates(self, have: list[str]) -> dict[str, list[tuple[int, int]]]:
        """For each template the parts of a block (word ranges) that become smaller with it as dictionary, the most saving ones first."""
        out: dict[str, list] = {}
        parts: dict[int, list] = {}
        for name in self.names:
            longest = self.longest[name]
            if longest not in parts:
                cuts = [(a, min(a + 2 * longest, len(have))) for a in range(0, max(1, len(have) - longest), longest)]
                raws = [" ".join(have[a:b]).encode() for a, b in cuts]
                parts[longest] = [(a, b, raw, len(self.alone.compress(raw))) for (a, b), raw in zip(cuts, raws, strict=True)]
            saved = [(len(self.search[name].compress(raw)) - alone, a, b) for a, b, raw, alone in parts[longest]]
            if best := [(a, b) for x, a, b in sorted(saved) if x < 0]:
                out[name] = best
        return out

    def saving(self, name: str, stretch: list[str]) -> tuple[int, float]:
        """Bytes, and share of the compressed size, that a template saves on a stretch of words."""
        raw = " ".join(stretch).encode()
        alone = len(self.plain.compress(raw))
        saved = alone - len(self.given[name].compress(raw))
        return saved, saved / alone

    def differences(self, name: str, have: list[str]) -> tuple[list[str], list[str], int, int]:
        """Template words that `have` lacks, words inside the matched stretch that the template lacks, and the stretch."""
        want = self.words[name]
        same = [m for m in difflib.SequenceMatcher(None, want, have, autojunk=False).get_matching_blocks() if m.size]
        if not same:
            return want, have, 0, 0
        used_want = {i for m in same for i in range(m.a, m.a + m.size)}
        used_have = {i for m in same for i in range(m.b, m.b + m.size)}
        first, last = same[0].b, same[-1].b + same[-1].size
        return [w for i, w in enumerate(want) if i not in used_want], [have[i] for i in range(first, last) if i not in used_have], first, last

    def stretches(self, name: str, have: list[str]) -> Iterator[tuple[int, int]]:
        """Word ranges of a part that may hold the template: alignments with enough equal words at shifts within the slack, best ones first."""
        want, votes, places = self.words[name], Counter(), {}
        for j, w in enumerate(have):
            places.setdefault(w, []).append(j)
        if not self.telling[name] <= places.keys():
            return
        slack, n = self.slack(name), len(have)
        for i, w in enumerate(want):
            votes.update(j - i for j in places.get(w, ()))
        shifts = sorted(votes)
        sums, lo, hi, enough = [], 0, 0, (1 - DIFFERENT) * len(want) - 1e-9
        total = 0
        for x in shifts:
            while hi < len(shifts) and shifts[hi] <= x + slack:
                total += votes[shifts[hi]]
                hi += 1
            while shifts[lo] < x - slack:
                total -= votes[shifts[lo]]
                lo += 1
            if total >= enough:
                sums.append((-votes[x], x))
        for _, x in sorted(sums):
            yield max(0, x), min(n, x + len(want))
            yield max(0, x - slack), min(n, x + len(want) + slack)

    def confirmed(self, name: str, have: list[str], covered: list[tuple[int, int]], at: int) -> tuple[int, int, tuple] | None:
        """The first stretch of a part (its first word is the block's `at`) with the template's wording that no longer template covers, and its finding."""
        n, seen = len(self.words[name]), set()
        for a, b in self.stretches(name, have):
            missing, added, first, last = self.differences(name, have[a:b])
            first, last = a + first, a + last
            if (first, last) in seen or any(x <= at + first and at + last <= y for x, y in covered):
                continue
            if TELLING & set(missing) or TELLING & set(added) or len(missing) > DIFFERENT * n or len(added) > DIFFERENT * n:
                continue
            seen.add((first, last))
            saved, share = self.saving(name, have[first:last])
            if share >= SAVED:
                return at + first, at + last, (-saved, name, round(share, 6), len(missing), len(added))
        return None

    def find(self, block: str) -> list[tuple[str, float, int, int]]:
        """Confirmed templates of a block: name, saving, words missing and words added."""
        if block in self.known:
            return self.known[block]
        have = [w.lower() for w in _WORD.findall(block)]
        out, covered = [], []
        for name, parts in self.candidates(have).items():
            for a, b in parts:
                if hit := self.confirmed(name, have[a:b], covered, a):
                    covered.append(hit[:2])
                    out.append(hit[2])
                    break
        found = [x[1:] for x in sorted(out)]
        if len(self.known) > 20_000:
            self.known.clear()
        if len(block) < 4000:
            self.known[block] = found
        return found


def scan(df: DataFrame, text: str = "text", key: str = "doc_id", templates: dict[str, str] = TEMPLATES) -> DataFrame:
    """key, n_blocks, licenses (sorted names, comma between) and findings of every row; narrow, no shuffle."""
    source = df.select(F.col(key).alias("__key"), F.col(text).cast("string").alias("__text"))
    finding = pa.struct([("license", pa.string()), ("line", pa.int32()), ("saving", pa.float64()), ("missing", pa.int32()), ("added", pa.int32())])

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        scanner, around = LicenseScanner(templates), reach(templates)
        for batch in steps(batches, "__text"):
            number, names, found = [], [], []
            for x in batch.column(1).to_pylist():
                some = blocks(x or "", around)
                hits = [dict(zip(("license", "line", "saving", "missing", "added"), (h[0], line, *h[1:]), strict=True)) for line, block in some for h in scanner.find(block)]
                number.append(len(some))
                names.append(",".join(sorted({h["license"] for h in hits})))
                found.append(hits)
            yield pa.RecordBatch.from_arrays([batch.column(0), pa.array(number, pa.int32()), pa.array(names, pa.string()), pa.array(found, pa.list_(finding))], names=[key, "n_blocks", "licenses", "findings"])

    return source.mapInArrow(run, f"`{key}` {df.schema[key].dataType.simpleString()}, n_blocks int, licenses string, findings array<struct<license:string,line:int,saving:double,missing:int,added:int>>")
