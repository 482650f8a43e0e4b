"""License scan: winnowed fingerprints find candidates, banded alignment measures them.

Templates and texts are lowercased and split into words. Of every `span` neighbouring 3-word
hashes the smallest is a fingerprint; an inverted index maps fingerprints to template places. Hits
near one diagonal (text place minus template place) make a candidate region, which is aligned with
the template within a band: the report has the share of the template's words matched in order and
the words of the text they span, by the template that fits best where several do. Templates are a parameter of bounded size (`MOST_WORDS`).

Null and empty texts hold nothing; every row reports on its own, so repeated rows repeat; empty
tables give an empty result; other columns are ignored.
"""

from __future__ import annotations

import numpy as np
import pyarrow as pa
from pyspark.sql import DataFrame, SparkSession

from .common import sliced, small_batches
from .suffixes import minimisers
from .wordhash import mixed, windows, words

K = 3
SPAN = 3
COVERAGE = 0.8
MOST_WORDS = 2_000_000

# Notices, headers, titles and short licence texts as they are commonly written.
TEMPLATES = {
    "MIT-line": "Released under the MIT License.",
    "MIT-line-2": "Licensed under the terms of the MIT license.",
    "MIT-line-3": "This project is licensed under the MIT License.",
    "Apache-2.0-line": "Licensed under the Apache License, Version 2.0.",
    "BSD-3-Clause-line": "Licensed under the BSD 3-Clause License.",
    "BSD-line": "Use of this source code is governed by a BSD-style license that can be found in the LICENSE file.",
    "GPL-2.0-line": "Licensed under the GNU General Public License, version 2.",
    "GPL-3.0-line": "This work is licensed under the GNU General Public License, version 3.",
    "LGPL-line": "Licensed under the GNU Lesser General Public License.",
    "AGPL-3.0-line": "Licensed under the GNU Affero General Public License, version 3.",
    "MPL-2.0-line": "Licensed under the Mozilla Public License, version 2.0.",
    "EPL-2.0-line": "This program and the accompanying materials are made available under the terms of the Eclipse Public License 2.0.",
    "BSL-1.0-line": "Distributed under the Boost Software License, Version 1.0.",
    "CC-BY-NC-4.0-line": "Licensed under CC BY-NC 4.0.",
    "CC-BY-4.0-line": "This work is licensed under a Creative Commons Attribution 4.0 International License.",
    "CC-BY-SA-4.0-line": "This work is licensed under a Creative Commons Attribution-ShareAlike 4.0 International License.",
    "CC-BY-NC-SA-4.0-line": "This work is licensed under a Creative Commons Attribution-NonCommercial-ShareAlike 4.0 International License.",
    "CC-BY-ND-4.0-line": "This work is licensed under a Creative Commons Attribution-NoDerivatives 4.0 International License.",
    "CC0-1.0-line": "To the extent possible under law, the author has waived all copyright and related or neighboring rights to this work.",
    "Public-domain-line": "This work has been released into the public domain by its author.",
    "Apache-2.0-title": "Apache License Version 2.0, January 2004",
    "GPL-2.0-title": "GNU GENERAL PUBLIC LICENSE Version 2, June 1991",
    "GPL-3.0-title": "GNU GENERAL PUBLIC LICENSE Version 3, 29 June 2007",
    "LGPL-2.1-title": "GNU LESSER GENERAL PUBLIC LICENSE Version 2.1, February 1999",
    "LGPL-3.0-title": "GNU LESSER GENERAL PUBLIC LICENSE Version 3, 29 June 2007",
    "AGPL-3.0-title": "GNU AFFERO GENERAL PUBLIC LICENSE Version 3, 19 November 2007",
    "MPL-2.0-title": "Mozilla Public License Version 2.0",
    "EPL-2.0-title": "Eclipse Public License - v 2.0",
    "MIT": "Permission is hereby granted, free of charge, to any person obtaining a copy of this software and associated documentation files (the \"Software\"), to deal in the Software without restriction, including without limitation the rights to use, copy, modify, merge, publish, distribute, sublicense, and/or sell copies of the Software, and to permit persons to whom the Software is furnished to do so, subject to the following conditions: The above copyright notice and this permission notice shall be included in all copies or substantial portions of the Software.",
    "MIT-disclaimer": "THE SOFTWARE IS PROVIDED \"AS IS\", WITHOUT WARRANTY OF ANY KIND, EXPRESS OR IMPLIED, INCLUDING BUT NOT LIMITED TO THE WARRANTIES OF MERCHANTABILITY, FITNESS FOR A PARTICULAR PURPOSE AND NONINFRINGEMENT. IN NO EVENT SHALL THE AUTHORS OR COPYRIGHT HOLDERS BE LIABLE FOR ANY CLAIM, DAMAGES OR OTHER LIABILITY, WHETHER IN AN ACTION OF CONTRACT, TORT OR OTHERWISE, ARISING FROM, OUT OF OR IN CONNECTION WITH THE SOFTWARE OR THE USE OR OTHER DEALINGS IN THE SOFTWARE.",
    "ISC": "Permission to use, copy, modify, and/or distribute this software for any purpose with or without fee is hereby granted, provided that the above copyright notice and this permission notice appear in all copies.",
    "Apache-2.0-header": "Licensed under the Apache License, Version 2.0 (the \"License\"); you may not use this file except in compliance with the License. You may obtain a copy of the License at http://www.apache.org/licenses/LICENSE-2.0",
    "BSD-2-Clause": "Redistribution and use in source and binary forms, with or without modification, are permitted provided that the following conditions are met: Redistributions of source code must retain the above copyright notice, this list of conditions and the following disclaimer.",
    "BSD-3-Clause": "Neither the name of the copyright holder nor the names of its contributors may be used to endorse or promote products derived from this software without specific prior written permission.",
    "BSD-disclaimer": "THIS SOFTWARE IS PROVIDED BY THE COPYRIGHT HOLDERS AND CONTRIBUTORS \"AS IS\" AND ANY EXPRESS OR IMPLIED WARRANTIES, INCLUDING, BUT NOT LIMITED TO, THE IMPLIED WARRANTIES OF MERCHANTABILITY AND FITNESS FOR A PARTICULAR PURPOSE ARE DISCLAIMED.",
    "GPL-2.0-header": "This program is free software; you can redistribute it and/or modify it under the terms of the GNU General Public License as published by the Free Software Foundation; either version 2 of the License, or (at your option) any later version.",
    "GPL-3.0-header": "This program is free software: you can redistribute it and/or modify it under the terms of the GNU General Public License as published by the Free Software Foundation, either version 3 of the License, or (at your option) any later version.",
    "LGPL-2.1-header": "This library is free software; you can redistribute it and/or modify it under the terms of the GNU Lesser General Public License as published by the Free Software Foundation; either version 2.1 of the License, or (at your option) any later version.",
    "LGPL-3.0-header": "This program is free software: you can redistribute it and/or modify it under the terms of the GNU Lesser General Public License as published by the Free Software Foundation, either version 3 of the License, or (at your option) any later version.",
    "AGPL-3.0-header": "This program is free software: you can redistribute it and/or modify it under the terms of the GNU Affero General Public License as published by the Free Software Foundation, either version 3 of the License, or (at your option) any later version.",
    "MPL-2.0-header": "This Source Code Form is subject to the terms of the Mozilla Public License, v. 2.0. If a copy of the MPL was not distributed with this file, You can obtain one at http://mozilla.org/MPL/2.0/.",
    "BSL-1.0": "Permission is hereby granted, free of charge, to any person or organization obtaining a copy of the software and accompanying documentation covered by this license (the \"Software\") to use, reproduce, display, distribute, execute, and transmit the Software, and to prepare derivative works of the Software, and to permit third-parties to whom the Software is furnished to do so",
    "Zlib": "This software is provided 'as-is', without any express or implied warranty. In no event will the authors be held liable for any damages arising from the use of this software. Permission is granted to anyone to use this software for any purpose, including commercial applications, and to alter it and redistribute it freely, subject to the following restrictions",
    "Unlicense": "This is free and unencumbered software released into the public domain. Anyone is free to copy, modify, publish, use, compile, sell, or distribute this software, either in source code form or as a compiled binary, for any purpose, commercial or non-commercial, and by any means.",
    "CC0-1.0": "The person who associated a work with this deed has dedicated the work to the public domain by waiving all of his or her rights to the work worldwide under copyright law, including all related and neighboring rights, to the extent allowed by law.",
    "WTFPL": "Everyone is permitted to copy and distribute verbatim or modified copies of this license document, and changing it is allowed as long as the name is changed. DO WHAT THE FUCK YOU WANT TO PUBLIC LICENSE",
}


def aligned(template: np.ndarray, text: np.ndarray, shift: int, band: int) -> tuple[int, int, int]:
    """(matched words, first, end) of the best local alignment of template with text[shift:...],
    on diagonals at most `band` from the main one; a match counts 1, a gap or mismatch -1."""
    n, width = len(template), 2 * band + 1
    score = np.zeros((n + 1, width), np.int32)
    lane = np.arange(width)
    for i in range(1, n + 1):
        j = shift + i - 1 + lane - band
        ok = (j >= 0) & (j < len(text))
        equal = ok & (text[np.clip(j, 0, max(len(text) - 1, 0))] == template[i - 1])
        row = score[i - 1] + np.where(equal, 1, -1)
        row[:-1] = np.maximum(row[:-1], score[i - 1][1:] - 1)
        row = np.where(ok, np.maximum(row, 0), 0)
        score[i] = np.maximum(np.maximum.accumulate(row + lane) - lane, 0) * ok
    i, d = (int(x) for x in np.unravel_index(np.argmax(score), score.shape))
    end = shift + i - 1 + d - band + 1
    matched, start = 0, end
    while i > 0 and score[i, d] > 0:
        j = shift + i - 1 + d - band
        if text[j] == template[i - 1] and score[i, d] == score[i - 1, d] + 1:
            matched, start, i = matched + 1, j, i - 1
        elif d + 1 < width and score[i, d] == score[i - 1, d + 1] - 1:
            i, d = i - 1, d + 1
        elif d > 0 and score[i, d] == score[i, d - 1] - 1:
            d -= 1
        elif score[i, d] == score[i - 1, d] - 1:
            i -= 1
        else:
            break
    return matched, start, end


class TemplateIndex:
    def __init__(self, templates: dict[str, str]):
        self.names = sorted(templates)
        hashes, first, *_ = words(pa.array([templates[x] for x in self.names], pa.large_string()), True)
        if len(hashes) > MOST_WORDS:
            raise ValueError(f"templates hold more than {MOST_WORDS} words")
        self.words = [hashes[a:b] for a, b in zip(first[:-1], first[1:])]
        fp, place, rows = windows(hashes, first, K)
        at = np.unique(np.concatenate([minimisers(mixed(fp, 9), rows, SPAN)[0], np.flatnonzero(np.append(True, rows[1:] != rows[:-1]))])) if len(fp) else np.zeros(0, np.int64)
        order = at[np.argsort(fp[at], kind="stable")]
        self.keys, self.template, self.place = fp[order], rows[order], place[order] - first[rows[order]]

    def scan(self, column, overlapping: bool = False) -> list[tuple]:
        """(row, template, coverage, matched, start, end), at least COVERAGE; see `_best`."""
        hashes, first, *_ = words(column, True)
        fp, place, rows = windows(hashes, first, K)
        known = np.flatnonzero(np.isin(fp, self.keys))
        picked = known[np.isin(known, minimisers(mixed(fp, 9), rows, SPAN)[0])] if len(known) else known
        short = known[np.diff(first)[rows[known]] < K + SPAN - 1] if len(known) else known
        found: dict[tuple, list] = {}
        for x in np.union1d(picked, short).tolist():
            a, b = np.searchsorted(self.keys, fp[x]), np.searchsorted(self.keys, fp[x], "right")
            for t in range(a, b):
                found.setdefault((int(rows[x]), int(self.template[t])), []).append(int(place[x] - first[rows[x]] - self.place[t]))
        out = []
        for (row, t), shifts in sorted(found.items()):
            own, text = self.words[t], hashes[first[row] : first[row + 1]]
            band, spans = max(2, len(own) // 5), []
            for s in sorted(set(shifts)):
                if spans and s - spans[-1][0] <= band:
                    continue
                matched, start, end = aligned(own, text, s, band)
                spans.append((s, matched, start, end))
            kept: list[tuple] = []
            for _, matched, start, end in sorted(spans, key=lambda x: (-x[1], x[2])):
                if matched >= COVERAGE * len(own) and not any(start < b and a < end for a, b in kept):
                    kept.append((start, end))
                    out.append((row, self.names[t], matched / len(own), matched, start, end))
        return out if overlapping else _best(out)


def _best(found: list[tuple]) -> list[tuple]:
    """Of matches that overlap in a text the one with the most matched words, then the largest coverage:
    licences share much of their wording, and a short notice has most of its words in others."""
    kept: dict[int, list] = {}
    for x in sorted(found, key=lambda x: (x[0], -x[3], -x[2], x[1], x[4])):
        own = kept.setdefault(x[0], [])
        if not any(x[4] < o[5] and o[4] < x[5] for o in own):
            own.append(x)
    return sorted((x for own in kept.values() for x in own), key=lambda x: (x[0], x[4], x[1]))


def scan_licenses(docs: DataFrame, templates: dict[str, str] = TEMPLATES, overlapping: bool = False) -> DataFrame:
    """doc_id, template, coverage, matched, start_word and end_word (exclusive) of every notice found; the
    best of overlapping ones, or all of them."""
    small_batches(docs.sparkSession)

    def run(batches):
        index = TemplateIndex(templates)
        for piece in sliced(batches, "text"):
            rows = index.scan(piece.column("text"), overlapping)
            ids = piece.column("doc_id").to_pylist()
            cols = list(zip(*rows)) or [()] * 6
            yield pa.RecordBatch.from_arrays([pa.array([ids[r] for r in cols[0]], pa.int64()), pa.array(cols[1], pa.string()), pa.array(cols[2], pa.float64()), *(pa.array(c, pa.int64()) for c in cols[3:])], ["doc_id", "template", "coverage", "matched", "start_word", "end_word"])

    return docs.select("doc_id", "text").mapInArrow(run, "doc_id bigint, template string, coverage double, matched bigint, start_word bigint, end_word bigint")


def op3_license_scan(spark: SparkSession, sf_dir: str) -> DataFrame:
    return scan_licenses(spark.read.parquet(f"{sf_dir}/documents.parquet"))
