"""License texts and notices by template-markup matching.

Templates mark optional regions ``<<beginOptional>>..<<endOptional>>`` and
replaceable ones ``<<var;max=N;match=RE>>``. Each compiles to a token automaton
that accepts a run of words only if all mandatory wording is there, in order.
There are two kinds: whole license texts, whose labels end in ``-text``, and short
notices that name a license. Null texts count as empty: no words, no labels,
score 0. Null ids and repeated rows are scanned like others; an empty table gives
none. Columns named like a result are refused by name; others pass through.
"""

from __future__ import annotations

import re
from collections.abc import Iterator

import pandas as pd
from pyspark.sql import Column, DataFrame
from pyspark.sql import functions as F

from stowage.llm.checks import refuse

WORD = re.compile(r"[^\x00-\x2F\x3A-\x60\x7B-\x7F]+")
#: The same before A-Z are lower-cased.
ANY_WORD = re.compile(r"[^\x00-\x2F\x3A-\x40\x5B-\x60\x7B-\x7F]+")
SEP = r"[\x00-\x2F\x3A-\x60\x7B-\x7F]+"
#: Phrases looked for everywhere, with their labels.
PHRASES = {"cc by": "cc-by", "general public license": "gpl", "all rights reserved": "reserved"}


def _under(what: str) -> tuple[str, ...]:
    return tuple(f"{verb} under the <<beginOptional>>terms of the<<endOptional>> {what}" for verb in ("licensed", "released", "distributed", "available", "modify it"))


def _gpl(version: int) -> tuple[str, ...]:
    name, by = "GNU General Public License", "<<beginOptional>>as published by the Free Software Foundation<<endOptional>>"
    number = f"<<beginOptional>>version<<endOptional>> <<var;max=1;match=v?{version}>>"
    spdx = f"SPDX-License-Identifier: GPL-{version}.0"
    return (*_under(f"{name} {by} <<beginOptional>>either<<endOptional>> {number}"), *_under(f"GNU GPL {number}"), f"under the terms of version {version} of the {name}", spdx)


def _cc(mark: str, words: str) -> tuple[str, ...]:
    version = "<<beginOptional>><<var;max=1;match=[1-4]>> 0<<endOptional>>"
    return f"<<beginOptional>>Licensed under<<endOptional>> CC {mark} {version}", f"Creative Commons Attribution-{words} {version}", f"SPDX-License-Identifier: CC-{mark}"


_BSD_CONDITIONS = """Redistribution and use in source and binary forms, with or without modification, are permitted provided that the following conditions are met:
<<beginOptional>>1.<<endOptional>> Redistributions of source code must retain the above copyright notice, this list of conditions and the following disclaimer.
<<beginOptional>>2.<<endOptional>> Redistributions in binary form must reproduce the above copyright notice, this list of conditions and the following disclaimer in the documentation and/or other materials provided with the distribution."""
_BSD_DISCLAIMER = """THIS SOFTWARE IS PROVIDED BY <<var;max=12;match=.+>> "AS IS" AND ANY EXPRESS OR IMPLIED WARRANTIES, INCLUDING, BUT NOT LIMITED TO, THE IMPLIED WARRANTIES OF MERCHANTABILITY AND FITNESS FOR A PARTICULAR PURPOSE ARE DISCLAIMED.
IN NO EVENT SHALL <<var;max=12;match=.+>> BE LIABLE FOR ANY DIRECT, INDIRECT, INCIDENTAL, SPECIAL, EXEMPLARY, OR CONSEQUENTIAL DAMAGES (INCLUDING, BUT NOT LIMITED TO, PROCUREMENT OF SUBSTITUTE GOODS OR SERVICES; LOSS OF USE, DATA, OR PROFITS; OR BUSINESS INTERRUPTION) HOWEVER CAUSED AND ON ANY THEORY OF LIABILITY, WHETHER IN CONTRACT, STRICT LIABILITY, OR TORT (INCLUDING NEGLIGENCE OR OTHERWISE) ARISING IN ANY WAY OUT OF THE USE OF THIS SOFTWARE, EVEN IF ADVISED OF THE POSSIBILITY OF SUCH DAMAGE."""

#: Whole public license texts as templates.
TEXTS = {
    "mit-text": """Permission is hereby granted, free of charge, to any person obtaining a copy of this software and associated documentation files (the "Software"), to deal in the Software without restriction, including without limitation the rights to use, copy, modify, merge, publish, distribute, sublicense, and/or sell copies of the Software, and to permit persons to whom the Software is furnished to do so, subject to the following conditions:
The above copyright notice and this permission notice <<beginOptional>>(including the next paragraph)<<endOptional>> shall be included in all copies or substantial portions of the Software.
THE SOFTWARE IS PROVIDED "AS IS", WITHOUT WARRANTY OF ANY KIND, EXPRESS OR IMPLIED, INCLUDING BUT NOT LIMITED TO THE WARRANTIES OF MERCHANTABILITY, FITNESS FOR A PARTICULAR PURPOSE AND NONINFRINGEMENT. IN NO EVENT SHALL <<var;max=8;match=.+>> BE LIABLE FOR ANY CLAIM, DAMAGES OR OTHER LIABILITY, WHETHER IN AN ACTION OF CONTRACT, TORT OR OTHERWISE, ARISING FROM, OUT OF OR IN CONNECTION WITH THE SOFTWARE OR THE USE OR OTHER DEALINGS IN THE SOFTWARE.""",
    "isc-text": """Permission to use, copy, modify, and<<beginOptional>>/or<<endOptional>> distribute this software for any purpose with or without fee is hereby granted, provided that the above copyright notice and this permission notice appear in all copies.
THE SOFTWARE IS PROVIDED "AS IS" AND <<var;max=6;match=.+>> DISCLAIMS ALL WARRANTIES WITH REGARD TO THIS SOFTWARE INCLUDING ALL IMPLIED WARRANTIES OF MERCHANTABILITY AND FITNESS. IN NO EVENT SHALL <<var;max=6;match=.+>> BE LIABLE FOR ANY SPECIAL, DIRECT, INDIRECT, OR CONSEQUENTIAL DAMAGES OR ANY DAMAGES WHATSOEVER RESULTING FROM LOSS OF USE, DATA OR PROFITS, WHETHER IN AN ACTION OF CONTRACT, NEGLIGENCE OR OTHER TORTIOUS ACTION, ARISING OUT OF OR IN CONNECTION WITH THE USE OR PERFORMANCE OF THIS SOFTWARE.""",
    "bsd-2-clause-text": f"{_BSD_CONDITIONS} {_BSD_DISCLAIMER}",
    "bsd-3-clause-text": f"""{_BSD_CONDITIONS}
<<beginOptional>>3.<<endOptional>> Neither the name of <<var;max=12;match=.+>> nor the names of its contributors may be used to endorse or promote products derived from this software without specific prior written permission. {_BSD_DISCLAIMER}""",
    "zlib-text": """This software is provided 'as-is', without any express or implied warranty. In no event will the authors be held liable for any damages arising from the use of this software.
Permission is granted to anyone to use this software for any purpose, including commercial applications, and to alter it and redistribute it freely, subject to the following restrictions:
<<beginOptional>>1.<<endOptional>> The origin of this software must not be misrepresented; you must not claim that you wrote the original software. If you use this software in a product, an acknowledgment in the product documentation would be appreciated but is not required.
<<beginOptional>>2.<<endOptional>> Altered source versions must be plainly marked as such, and must not be misrepresented as being the original software.
<<beginOptional>>3.<<endOptional>> This notice may not be removed or altered from any source distribution.""",
    "apache-2.0-text": """Licensed under the Apache License, Version 2.0 (the "License"); you may not use <<var;max=2;match=this|these>> <<var;max=1;match=files?|work|software|project>> except in compliance with the License. You may obtain a copy of the License at
<<var;max=1;match=https?>>://www.apache.org/licenses/LICENSE-2.0
Unless required by applicable law or agreed to in writing, software distributed under the License is distributed on an "AS IS" BASIS, WITHOUT WARRANTIES OR CONDITIONS OF ANY KIND, either express or implied. See the License for the specific language governing permissions and limitations under the License.""",
    "mpl-2.0-text": "This Source Code Form is subject to the terms of the Mozilla Public License, v. 2.0. If a copy of the MPL was not distributed with this file, You can obtain one at <<var;max=1;match=https?>>://mozilla.org/MPL/2.0/.",
}

#: Notices that name a license, as templates, one or several for a label.
NOTICES = {
    "apache-2.0": (*_under("Apache License <<beginOptional>>Version<<endOptional>> 2.0"), "SPDX-License-Identifier: Apache-2.0"),
    "mit": ("<<beginOptional>>Released<<endOptional>><<beginOptional>>Licensed<<endOptional>> under the MIT License", "under the terms of the MIT License", "SPDX-License-Identifier: MIT"),
    "gpl-3.0": _gpl(3),
    "gpl-2.0": _gpl(2),
    "lgpl": ("under the terms of the GNU <<var;max=1;match=Lesser|lesser|library>> General Public License", "SPDX-License-Identifier: LGPL"),
    "agpl": ("under the terms of the GNU Affero General Public License", "SPDX-License-Identifier: AGPL"),
    "mpl-2.0": ("the Mozilla Public License, <<beginOptional>>v<<endOptional>><<beginOptional>>version<<endOptional>> 2.0", "SPDX-License-Identifier: MPL-2.0"),
    "cc-by-nc": _cc("BY-NC", "NonCommercial"),
    "cc-by-sa": _cc("BY-SA", "ShareAlike"),
    "cc-by-4.0": ("Creative Commons Attribution 4.0 International<<beginOptional>> License<<endOptional>>", "CC BY 4.0", "SPDX-License-Identifier: CC-BY-4.0"),
    "bsd": (*_under("BSD <<beginOptional>><<var;max=2;match=[0-9]|clause|style>><<endOptional>> License"), "governed by a BSD-style license", "SPDX-License-Identifier: BSD"),
    "isc": (*_under("ISC License"), "SPDX-License-Identifier: ISC"),
    "proprietary": "Copyright <<var;max=6;match=.+>> All rights reserved",
}
TEMPLATES = TEXTS | NOTICES

_MARK = re.compile(r"<<(beginOptional|endOptional|var;max=(\d+);match=(.+?))>>")
_LOWER = {i: i + 32 for i in range(65, 91)}


class Automaton:
    """States are numbered; ``steps[s]`` holds (word or None, pattern or None, next), ``free[s]`` the empty moves."""

    def __init__(self, label: str, template: str):
        self.label = label
        self.steps: list[list[tuple[str | None, re.Pattern | None, int]]] = [[]]
        self.free: list[list[int]] = [[]]
        self.depth = [0]  # mandatory words passed
        self.mandatory: list[str] = []
        state, opened, at = 0, [], 0
        for m in [*_MARK.finditer(template), None]:
            for word in WORD.findall(template[at : m.start() if m else len(template)].translate(_LOWER)):
                state = self._step(state, word, None, not opened)
            if m is None:
                break
            at = m.end()
            if m.group(1) == "beginOptional":
                opened.append(state)
            elif m.group(1) == "endOptional":
                self.free[opened.pop()].append(state)
            else:
                pattern, first = re.compile(m.group(3)), state
                for i in range(int(m.group(2))):
                    state = self._step(state, None, pattern, False)
                    if i + 1 < int(m.group(2)):
                        self.free[state].append(first + int(m.group(2)))
        self.end = state

    def _step(self, state: int, word: str | None, pattern: re.Pattern | None, must: bool) -> int:
        new = len(self.steps)
        self.steps[state].append((word, pattern, new))
        self.steps.append([])
        self.free.append([])
        self.depth.append(self.depth[state] + must)
        if must:
            self.mandatory.append(word)
        return new

    def closure(self, states: set[int]) -> set[int]:
        todo, seen = list(states), set(states)
        while todo:
            for s in self.free[todo.pop()]:
                if s not in seen:
                    seen.add(s)
                    todo.append(s)
        return seen

    def firsts(self) -> set[str]:
        return {w for s in self.closure({0}) for w, _, _ in self.steps[s] if w}

    def run(self, words: list[str], at: int) -> tuple[int | None, int]:
        """End of the longest accepted run from ``at`` (or None), and the most mandatory words passed."""
        now, end, most = self.closure({0}), None, 0
        for i in range(at, len(words)):
            now = self.closure({n for s in now for w, p, n in self.steps[s] if w == words[i] or (p is not None and p.fullmatch(words[i]))})
            if not now:
                break
            most = max(most, max(self.depth[s] for s in now))
            if self.end in now:
                end = i + 1
        return end, most


def _compiled(templates: dict[str, str | tuple[str, ...]]):
    machines = [Automaton(k, t) for k, ts in templates.items() for t in ([ts] if isinstance(ts, str) else ts)]
    rare = sorted({max(m.mandatory, key=len) for m in machines})
    starts: dict[str, list[Automaton]] = {}
    for m in machines:
        for w in m.firsts():
            starts.setdefault(w, []).append(m)
    phrases = [(re.compile(r"(?ai)(?<![^\x00-\x2F\x3A-\x60\x7B-\x7F])" + SEP.join(p.split()) + r"(?![^\x00-\x2F\x3A-\x60\x7B-\x7F])"), p.split(), label) for p, label in PHRASES.items()]
    return starts, re.compile("(?ai)" + "|".join(map(re.escape, rare))), phrases


def scan(text: str | None, compiled) -> dict:
    """The digest of one text."""
    starts, hint, phrases = compiled
    text = text or ""
    out = {"n_words": 0, "n_base": 0, "first_word": None, "last_word": None, "base_labels": "", "labels": "", "score": 0.0, "matches": ""}
    likely = hint.search(text) is not None
    base = [x for x in phrases if x[0].search(text)]
    if not likely and not base:
        out["n_words"] = sum(1 for _ in ANY_WORD.finditer(text))
        return out
    words = WORD.findall(text.translate(_LOWER))
    out["n_words"] = len(words)
    places, labels = [], set()
    for _, phrase, label in base:
        n, first, at = len(phrase), phrase[0], -1
        while True:
            try:
                at = words.index(first, at + 1)
            except ValueError:
                break
            if words[at : at + n] == phrase:
                places.append(at)
                labels.add(label)
    if places:
        out |= {"n_base": len(places), "first_word": min(places), "last_word": max(places), "score": 0.5}
    out["base_labels"] = ",".join(sorted(labels))
    spans = []
    if likely:
        i = 0
        for i, w in enumerate(words):
            for machine in starts.get(w, ()):
                end, most = machine.run(words, i)
                if end is not None:
                    spans.append(f"{machine.label}:{i}-{end}")
                    labels.add(machine.label)
                    out["score"] = 1.0
                elif len(machine.mandatory) > 3:
                    out["score"] = max(out["score"], 0.9 * most / len(machine.mandatory) if most > 3 else 0.0)
    out["labels"] = ",".join(sorted(labels))
    out["matches"] = ",".join(spans)
    return out


SCHEMA = "n_words long, n_base long, first_word long, last_word long, base_labels string, labels string, score double, matches string"


def scanned(text: Column | str, templates: dict[str, str | tuple[str, ...]] | None = None) -> Column:
    """The digest of a text column as a struct."""

    @F.pandas_udf(SCHEMA)
    def digest(parts: Iterator[pd.Series]) -> Iterator[pd.DataFrame]:
        compiled = _compiled(templates or TEMPLATES)
        for texts in parts:
            rows = pd.DataFrame([scan(t, compiled) for t in texts], columns=[c.split()[0] for c in SCHEMA.split(", ")])
            yield rows.astype({"first_word": "Int64", "last_word": "Int64"})

    return digest(text)


def scan_licenses(docs: DataFrame, text: str = "text", templates: dict[str, str | tuple[str, ...]] | None = None) -> DataFrame:
    """``docs`` without the text, with the digest columns."""
    refuse(docs, *(c.split()[0] for c in SCHEMA.split(", ")), "_m")
    return docs.withColumn("_m", scanned(F.col(f"`{text}`"), templates)).drop(text).select("*", "_m.*").drop("_m")

