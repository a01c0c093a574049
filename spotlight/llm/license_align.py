"""License scans by patience alignment of texts with templates.

Words unique in both sides are anchors; the longest increasing subsequence of anchor pairs
fixes them; the gaps between are aligned in the same way, and a gap without anchors by common
prefix and suffix. Coverage is the share of the template's words that were aligned. A
template can reach the threshold only if one of its trigger words occurs (a set larger than the
words it may lack), so only the surroundings of trigger words are aligned: for each place of the word in the template the
stretch of text that the template would take up there, and the same with half its length more on each side. A running count of the
words that stretch and template share leaves out the stretches that can't reach the threshold, so repeats of a trigger cost
little. Templates that differ by a name or a version
only have words that a find must align whatever its coverage; the first of them is their trigger. Of overlapping finds
the best covered is kept, and of equally covered ones that of most words.
"""

from __future__ import annotations

import re
from bisect import bisect_left
from collections import Counter, defaultdict

import numpy as np
from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from .common import tidied

# Notices and opening passages of public licenses.
TEMPLATES = {
    "mit-notice": "Released under the MIT License.",
    "mit": "Permission is hereby granted, free of charge, to any person obtaining a copy of this software and associated documentation files (the Software), to deal in the Software without restriction, including without limitation the rights to use, copy, modify, merge, publish, distribute, sublicense, and/or sell copies of the Software, and to permit persons to whom the Software is furnished to do so",
    "apache-2.0-notice": "Licensed under the Apache License, Version 2.0.",
    "apache-2.0": "you may not use this file except in compliance with the License. You may obtain a copy of the License at http://www.apache.org/licenses/LICENSE-2.0 Unless required by applicable law or agreed to in writing, software distributed under the License is distributed on an AS IS BASIS, WITHOUT WARRANTIES OR CONDITIONS OF ANY KIND, either express or implied.",
    "gpl-3.0-notice": "This work is licensed under the GNU General Public License, version 3.",
    "gpl": "This program is free software: you can redistribute it and/or modify it under the terms of the GNU General Public License as published by the Free Software Foundation",
    "lgpl": "This program is free software: you can redistribute it and/or modify it under the terms of the GNU Lesser General Public License as published by the Free Software Foundation",
    "agpl": "This program is free software: you can redistribute it and/or modify it under the terms of the GNU Affero General Public License as published by the Free Software Foundation",
    "gpl-2.0-notice": "This work is licensed under the GNU General Public License, version 2.",
    "lgpl-2.1-notice": "This work is licensed under the GNU Lesser General Public License, version 2.1.",
    "lgpl-3.0-notice": "This work is licensed under the GNU Lesser General Public License, version 3.",
    "agpl-3.0-notice": "This work is licensed under the GNU Affero General Public License, version 3.",
    "mpl-2.0-notice": "Licensed under the Mozilla Public License, Version 2.0.",
    "bsd-notice": "Released under the BSD License.",
    "bsd-2-clause-notice": "Released under the BSD 2-Clause License.",
    "bsd-3-clause-notice": "Released under the BSD 3-Clause License.",
    "cc-by-nc-4.0-notice": "Licensed under CC BY-NC 4.0.",
    "cc-by-4.0-notice": "Licensed under CC BY 4.0.",
    "cc-by-sa-4.0-notice": "Licensed under CC BY-SA 4.0.",
    "cc-by-nd-4.0-notice": "Licensed under CC BY-ND 4.0.",
    "cc-by-nc-sa-4.0-notice": "Licensed under CC BY-NC-SA 4.0.",
    "cc-by-nc-nd-4.0-notice": "Licensed under CC BY-NC-ND 4.0.",
    "bsd-2-clause": "Redistribution and use in source and binary forms, with or without modification, are permitted provided that the following conditions are met: Redistributions of source code must retain the above copyright notice, this list of conditions and the following disclaimer. Redistributions in binary form must reproduce the above copyright notice, this list of conditions and the following disclaimer in the documentation and/or other materials provided with the distribution.",
    "bsd-3-clause": "Redistribution and use in source and binary forms, with or without modification, are permitted provided that the following conditions are met: Redistributions of source code must retain the above copyright notice, this list of conditions and the following disclaimer. Redistributions in binary form must reproduce the above copyright notice, this list of conditions and the following disclaimer in the documentation and/or other materials provided with the distribution. Neither the name of the copyright holder nor the names of its contributors may be used to endorse or promote products derived from this software without specific prior written permission.",
    "isc": "Permission to use, copy, modify, and/or distribute this software for any purpose with or without fee is hereby granted, provided that the above copyright notice and this permission notice appear in all copies. THE SOFTWARE IS PROVIDED AS IS AND THE AUTHOR DISCLAIMS ALL WARRANTIES WITH REGARD TO THIS SOFTWARE INCLUDING ALL IMPLIED WARRANTIES OF MERCHANTABILITY AND FITNESS. IN NO EVENT SHALL THE AUTHOR BE LIABLE FOR ANY SPECIAL, DIRECT, INDIRECT, OR CONSEQUENTIAL DAMAGES OR ANY DAMAGES WHATSOEVER RESULTING FROM LOSS OF USE, DATA OR PROFITS, WHETHER IN AN ACTION OF CONTRACT, NEGLIGENCE OR OTHER TORTIOUS ACTION, ARISING OUT OF OR IN CONNECTION WITH THE USE OR PERFORMANCE OF THIS SOFTWARE.",
    "zlib": "This software is provided 'as-is', without any express or implied warranty. In no event will the authors be held liable for any damages arising from the use of this software. Permission is granted to anyone to use this software for any purpose, including commercial applications, and to alter it and redistribute it freely, subject to the following restrictions: The origin of this software must not be misrepresented; you must not claim that you wrote the original software. If you use this software in a product, an acknowledgment in the product documentation would be appreciated but is not required. Altered source versions must be plainly marked as such, and must not be misrepresented as being the original software. This notice may not be removed or altered from any source distribution.",
    "unlicense": "This is free and unencumbered software released into the public domain. Anyone is free to copy, modify, publish, use, compile, sell, or distribute this software, either in source code form or as a compiled binary, for any purpose, commercial or non-commercial, and by any means.",
    "mit-full": "Permission is hereby granted, free of charge, to any person obtaining a copy of this software and associated documentation files (the Software), to deal in the Software without restriction, including without limitation the rights to use, copy, modify, merge, publish, distribute, sublicense, and/or sell copies of the Software, and to permit persons to whom the Software is furnished to do so, subject to the following conditions: The above copyright notice and this permission notice shall be included in all copies or substantial portions of the Software. THE SOFTWARE IS PROVIDED AS IS, WITHOUT WARRANTY OF ANY KIND, EXPRESS OR IMPLIED, INCLUDING BUT NOT LIMITED TO THE WARRANTIES OF MERCHANTABILITY, FITNESS FOR A PARTICULAR PURPOSE AND NONINFRINGEMENT. IN NO EVENT SHALL THE AUTHORS OR COPYRIGHT HOLDERS BE LIABLE FOR ANY CLAIM, DAMAGES OR OTHER LIABILITY, WHETHER IN AN ACTION OF CONTRACT, TORT OR OTHERWISE, ARISING FROM, OUT OF OR IN CONNECTION WITH THE SOFTWARE OR THE USE OR OTHER DEALINGS IN THE SOFTWARE.",
}
# Words by which a license differs from its likes; the first is the rarest in other texts.
NEEDED = {
    "mit-notice": ("mit",),
    "apache-2.0-notice": ("apache", "2.0"),
    "apache-2.0": ("license-2.0",),
    "gpl-3.0-notice": ("gnu", "general", "3"),
    "gpl-2.0-notice": ("gnu", "general", "2"),
    "gpl": ("gnu", "general"),
    "lgpl": ("lesser",),
    "agpl": ("affero",),
    "lgpl-2.1-notice": ("lesser", "2.1"),
    "lgpl-3.0-notice": ("lesser", "3"),
    "agpl-3.0-notice": ("affero", "3"),
    "mpl-2.0-notice": ("mozilla", "2.0"),
    "bsd-notice": ("bsd",),
    "bsd-2-clause-notice": ("bsd", "2-clause"),
    "bsd-3-clause-notice": ("bsd", "3-clause"),
    "bsd-3-clause": ("neither", "endorse"),
    "bsd-2-clause": ("reproduce",),
    "mit-full": ("noninfringement", "sublicense"),
    "cc-by-4.0-notice": ("cc", "by", "4.0"),
    "cc-by-nc-4.0-notice": ("by-nc", "cc", "4.0"),
    "cc-by-sa-4.0-notice": ("by-sa", "cc", "4.0"),
    "cc-by-nd-4.0-notice": ("by-nd", "cc", "4.0"),
    "cc-by-nc-sa-4.0-notice": ("by-nc-sa", "cc", "4.0"),
    "cc-by-nc-nd-4.0-notice": ("by-nc-nd", "cc", "4.0"),
}
THRESHOLD = 0.8
WORD = re.compile(r"[^\W_]+(?:[.-][^\W_]+)*")
WHOLE = re.compile(r"^([0-9]+)\.0$")


def words(text: str) -> list[tuple[str, int, int]]:
    """Lowered words with their places; a whole version such as 3.0 counts as 3."""
    return [(WHOLE.sub(r"\1", m[0].lower()), m.start(), m.end()) for m in WORD.finditer(text)]


def rising(pairs: list[tuple[int, int]]) -> list[tuple[int, int]]:
    """Longest subsequence of pairs, given by rising first number, whose second numbers rise too."""
    tops: list[int] = []
    last: list[int] = []
    back: list[int] = []
    for k, (_, b) in enumerate(pairs):
        at = bisect_left(tops, b)
        back.append(last[at - 1] if at else -1)
        if at == len(tops):
            tops.append(b)
            last.append(k)
        else:
            tops[at], last[at] = b, k
    out, k = [], last[-1] if last else -1
    while k >= 0:
        out.append(pairs[k])
        k = back[k]
    return out[::-1]


def align(a: list[str], b: list[str]) -> list[tuple[int, int]]:
    """Aligned index pairs of the word lists a and b, both rising."""
    found: list[tuple[int, int]] = []
    todo = [(0, len(a), 0, len(b))]
    while todo:
        a0, a1, b0, b1 = todo.pop()
        while a0 < a1 and b0 < b1 and a[a0] == b[b0]:
            found.append((a0, b0))
            a0, b0 = a0 + 1, b0 + 1
        while a0 < a1 and b0 < b1 and a[a1 - 1] == b[b1 - 1]:
            a1, b1 = a1 - 1, b1 - 1
            found.append((a1, b1))
        if a0 == a1 or b0 == b1:
            continue
        in_a, in_b = Counter(a[a0:a1]), Counter(b[b0:b1])
        place = {w: k for k, w in enumerate(b[b0:b1], b0) if in_b[w] == 1}
        anchors = rising([(k, place[w]) for k, w in enumerate(a[a0:a1], a0) if w in place and in_a[w] == 1])
        if not anchors:
            continue
        found += anchors
        ends = [(a0 - 1, b0 - 1), *anchors, (a1, b1)]
        todo += [(p + 1, r, q + 1, s) for (p, q), (r, s) in zip(ends, ends[1:]) if r > p + 1 and s > q + 1]
    return sorted(found)


class Scanner:
    def __init__(self, templates: dict[str, str] = TEMPLATES, threshold: float = THRESHOLD, needed: dict[str, tuple[str, ...]] = NEEDED):
        self.threshold = threshold
        self.words = {k: [w for w, *_ in words(v)] for k, v in templates.items()}
        must = {k: [WHOLE.sub(r"\1", w) for w in needed.get(k, ())] for k in templates}
        # places of the needed words in the template; a template without such words needs none
        self.needed = {k: {self.words[k].index(w) for w in v if w in self.words[k]} for k, v in must.items()}
        spread = Counter(w for v in self.words.values() for w in set(v))
        self.triggers: dict[str, list[str]] = defaultdict(list)
        for name, own in self.words.items():
            if self.needed[name]:
                self.triggers[next(w for w in must[name] if w in own)].append(name)
                continue
            count, lack = Counter(own), int((1 - threshold) * len(own) + 1e-9)
            taken = 0
            for w in sorted(count, key=lambda w: (-len(w), spread[w], w)):
                self.triggers[w].append(name)
                taken += count[w]
                if taken > lack:
                    break
        forms = [w for t in self.triggers for w in ([t, f"{t}.0"] if t.isdigit() else [t])]
        forms.sort(key=len, reverse=True)
        # for Arrow's RE2, which has no look-around: a superset of the texts with a trigger word
        self.quick = rf"(?i)(?:^|[^\pL\pN])(?:{'|'.join(map(re.escape, forms))})(?:$|[^\pL\pN])"
        self.places = {(t, name): [k for k, w in enumerate(self.words[name]) if w == t] for t, names in self.triggers.items() for name in names}

    def possible(self, texts) -> np.ndarray:
        """Which texts of an Arrow array may hold a trigger word."""
        import pyarrow.compute as pc

        return np.array(pc.match_substring_regex(texts, self.quick).fill_null(False), bool)

    def stretches(self, plain: list[str], own: list[str], starts: list[int]):
        """(place, start, end) of the stretches of text around rising places of the template's start that share enough words with it."""
        need, have = Counter(own), Counter()
        extra, least = max(4, len(own) // 2), self.threshold * len(own) - 1e-9
        lo = hi = shared = 0
        for start in starts:
            first, last = max(0, start - extra), min(len(plain), start + len(own) + extra)
            if first >= hi:
                lo = hi = first
                have, shared = Counter(), 0
            while hi < last:
                w = plain[hi]
                if w in need:
                    have[w] += 1
                    shared += have[w] <= need[w]
                hi += 1
            while lo < first:
                w = plain[lo]
                if w in need:
                    shared -= have[w] <= need[w]
                    have[w] -= 1
                lo += 1
            if shared >= least:
                yield start, first, last

    def best_run(self, part: list[str], name: str) -> list[tuple[int, int]]:
        """The densest run of words aligned with a template; gaps much longer than it allows split runs."""
        own, runs, run = self.words[name], [], []
        for p in align(part, own):
            if run and p[0] - run[-1][0] > max(4, len(own) // 3):
                runs.append(run)
                run = []
            run.append(p)
        return max([*runs, run], key=len)

    def scan(self, text: str) -> list[tuple[str, int, int, float]]:
        """(license, start, end, coverage) in code points, by start; of overlapping finds the best is kept."""
        all_words = words(text)
        plain = [w for w, *_ in all_words]
        near: dict[str, set[int]] = defaultdict(set)
        for k, w in enumerate(plain):
            for name in self.triggers.get(w, ()):
                near[name].update(k - t for t in self.places[w, name])
        out = []
        for name, starts in near.items():
            own = self.words[name]
            for start, first, last in self.stretches(plain, own, sorted(starts)):
                # just what the template would take up, where neighbours can't blur it; else the wider stretch
                for lo, hi in ((max(0, start), min(len(plain), start + len(own))), (first, last)):
                    best = self.best_run(plain[lo:hi], name)
                    if self.needed[name] <= {p[1] for p in best} and len(best) >= self.threshold * len(own):
                        out.append((len(best) / len(own), len(best), lo + best[0][0], lo + best[-1][0], name))
                        if len(best) == len(own):
                            break
        kept: list[tuple] = []  # by place, so that only neighbours can overlap
        for find in sorted(out, key=lambda x: (-x[0], -x[1], x[2], x[4])):
            at = bisect_left(kept, find[2], key=lambda x: x[2])
            if (at == 0 or kept[at - 1][3] < find[2]) and (at == len(kept) or kept[at][2] > find[3]):
                kept.insert(at, find)
        return [(name, all_words[first][1], all_words[last][2], share) for share, _, first, last, name in kept]


def templates_from(folder: str) -> dict[str, str]:
    """Further templates: the license texts of a folder (one file each, by its name), read by the driver and sent with the scan."""
    from pathlib import Path

    return {p.name.lower().removesuffix(".txt"): p.read_text("utf-8", "replace") for p in sorted(Path(folder).iterdir()) if p.is_file()}


def scan(docs: DataFrame, id_col: str = "doc_id", text_col: str = "text", templates: dict[str, str] = TEMPLATES, threshold: float = THRESHOLD, needed: dict[str, tuple[str, ...]] = NEEDED) -> DataFrame:
    """doc_id, n_licenses, licenses (array of name, start, end, coverage) of every row.

    A null text counts as empty and has none; null and repeated ids are kept; other columns are ignored; an empty
    table gives no rows. Memory is that of one batch of rows; whole texts are read.
    """

    def run(batches):
        import pyarrow as pa

        tool = Scanner(templates, threshold, needed)
        kind = pa.list_(pa.struct([("name", pa.string()), ("start", pa.int64()), ("end", pa.int64()), ("coverage", pa.float64())]))
        for batch in batches:
            maybe = tool.possible(batch.column(1))
            found = [[{"name": n, "start": s, "end": e, "coverage": c} for n, s, e, c in tool.scan(t.as_py())] if m else [] for t, m in zip(batch.column(1), maybe)]
            yield pa.RecordBatch.from_arrays([batch.column(0), pa.array([len(x) for x in found], pa.int64()), pa.array(found, kind)], names=["doc_id", "n_licenses", "licenses"])

    schema = "doc_id long, n_licenses long, licenses array<struct<name:string,start:long,end:long,coverage:double>>"
    return docs.select(F.col(id_col).cast("long").alias("doc_id"), F.col(text_col).cast("string").alias("text")).mapInArrow(tidied(run), schema)
