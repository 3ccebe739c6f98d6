"""License scans by template-markup matching.

A template is license wording with two kinds of markup: text between <<beginOptional>> and
<<endOptional>> may be there or not (regions nest), and <<var;name=x;words=a-b>> stands for
a to b words of any kind. A template compiles into a non-deterministic automaton over words,
which accepts a passage if its mandatory wording is there word by word. Beside templates,
fixed phrases give the base labels.
"""

from __future__ import annotations

import re
from collections.abc import Iterable
from dataclasses import dataclass, field

import pyarrow as pa
from pyspark.sql import Column, DataFrame
from pyspark.sql import functions as F

from ccengine.llm.text import free_name

# Phrases and labels of the base scan.
PHRASES = {
    "under the mit license": "mit",
    "apache license version 2": "apache-2",
    "cc by nc": "cc-by-nc",
}

_O, _C = "<<beginOptional>>", "<<endOptional>>"


def _opt(text: str) -> str:
    return f"{_O}{text}{_C}"


def _any(low: int, high: int) -> str:
    return f"<<var;name=any;words={low}-{high}>>"


_TERMS = f"{_opt('the terms of')} {_opt('the')}"
_HOLDER = _any(1, 8)

# The wording of public licenses, whole, with their optional and replaceable regions.
_AS_IS = f"""THIS SOFTWARE IS PROVIDED BY {_HOLDER} AS IS AND ANY EXPRESS OR IMPLIED WARRANTIES, INCLUDING, BUT NOT LIMITED TO, THE
IMPLIED WARRANTIES OF MERCHANTABILITY AND FITNESS FOR A PARTICULAR PURPOSE ARE DISCLAIMED. IN NO EVENT SHALL {_HOLDER} BE LIABLE FOR
ANY DIRECT, INDIRECT, INCIDENTAL, SPECIAL, EXEMPLARY, OR CONSEQUENTIAL DAMAGES (INCLUDING, BUT NOT LIMITED TO, PROCUREMENT OF SUBSTITUTE
GOODS OR SERVICES; LOSS OF USE, DATA, OR PROFITS; OR BUSINESS INTERRUPTION) HOWEVER CAUSED AND ON ANY THEORY OF LIABILITY, WHETHER IN
CONTRACT, STRICT LIABILITY, OR TORT (INCLUDING NEGLIGENCE OR OTHERWISE) ARISING IN ANY WAY OUT OF THE USE OF THIS SOFTWARE, EVEN IF ADVISED
OF THE POSSIBILITY OF SUCH DAMAGE."""
_BSD = f"""Redistribution and use in source and binary forms, with or without modification, are permitted provided that the following conditions
are met: {_opt('1.')} Redistributions of source code must retain the above copyright notice, this list of conditions and the following
disclaimer. {_opt('2.')} Redistributions in binary form must reproduce the above copyright notice, this list of conditions and the following
disclaimer in the documentation and/or other materials provided with the distribution."""
_GRANT = f"""Permission is hereby granted, free of charge, to any person obtaining a copy of this software and {_opt('associated')} documentation
files (the Software), to deal in the Software without restriction, including without limitation the rights to use, copy, modify, merge,
publish, distribute, sublicense, and/or sell copies of the Software, and to permit persons to whom the Software is furnished to do so"""
_NO_WARRANTY = f"""THE SOFTWARE IS PROVIDED AS IS, WITHOUT WARRANTY OF ANY KIND, EXPRESS OR IMPLIED, INCLUDING BUT NOT LIMITED TO THE WARRANTIES OF
MERCHANTABILITY, FITNESS FOR A PARTICULAR PURPOSE AND NONINFRINGEMENT. IN NO EVENT SHALL {_HOLDER} BE LIABLE FOR ANY CLAIM, DAMAGES OR OTHER
LIABILITY, WHETHER IN AN ACTION OF CONTRACT, TORT OR OTHERWISE, ARISING FROM, OUT OF OR IN CONNECTION WITH THE SOFTWARE OR THE USE OR OTHER
DEALINGS IN THE SOFTWARE."""
_ISC_WARRANTY = f"""THE SOFTWARE IS PROVIDED AS IS AND {_HOLDER} DISCLAIMS ALL WARRANTIES WITH REGARD TO THIS SOFTWARE INCLUDING ALL IMPLIED
WARRANTIES OF MERCHANTABILITY AND FITNESS. IN NO EVENT SHALL {_HOLDER} BE LIABLE FOR ANY SPECIAL, DIRECT, INDIRECT, OR CONSEQUENTIAL DAMAGES
OR ANY DAMAGES WHATSOEVER RESULTING FROM LOSS OF USE, DATA OR PROFITS, WHETHER IN AN ACTION OF CONTRACT, NEGLIGENCE OR OTHER TORTIOUS ACTION,
ARISING OUT OF OR IN CONNECTION WITH THE USE OR PERFORMANCE OF THIS SOFTWARE."""


def _gnu(kind: str, version: str, later: bool) -> str:
    """Notice of a GNU license of one version, with or without the words that admit later ones."""
    which = f"either version {version} of the License, or (at your option) any later version" if later else f"{_opt('only')} version {version} of the License"
    return f"""is free software {_opt(':')} you can redistribute it and/or modify it under the terms of the GNU {kind} General Public License
as published by the Free Software Foundation {which}"""


TEMPLATES = [
    ("mit", f"{_GRANT}, subject to the following conditions: The above copyright notice and this permission notice {_opt('(including the next paragraph)')} shall be included in all copies or substantial portions of the Software. {_NO_WARRANTY}"),
    ("mit-0", f"{_GRANT}. {_NO_WARRANTY}"),
    ("isc", f"Permission to use, copy, modify, and {_opt('/or')} distribute this software for any purpose with or without fee is hereby granted, provided that the above copyright notice and this permission notice appear in all copies. {_ISC_WARRANTY}"),
    ("0bsd", f"Permission to use, copy, modify, and {_opt('/or')} distribute this software for any purpose with or without fee is hereby granted. {_ISC_WARRANTY}"),
    ("bsd-2-clause", f"{_BSD} {_AS_IS}"),
    ("bsd-3-clause", f"{_BSD} {_opt('3.')} Neither the name of {_HOLDER} nor the names of its contributors may be used to endorse or promote products derived from this software without specific prior written permission. {_AS_IS}"),
    ("zlib", f"This software is provided as-is, without any express or implied warranty. In no event will {_HOLDER} be held liable for any damages arising from the use of this software. Permission is granted to anyone to use this software for any purpose, including commercial applications, and to alter it and redistribute it freely, subject to the following restrictions: {_opt('1.')} The origin of this software must not be misrepresented; you must not claim that you wrote the original software. If you use this software in a product, an acknowledgment in the product documentation would be appreciated but is not required. {_opt('2.')} Altered source versions must be plainly marked as such, and must not be misrepresented as being the original software. {_opt('3.')} This notice may not be removed or altered from any source distribution."),
    ("unlicense", f"This is free and unencumbered software released into the public domain. Anyone is free to copy, modify, publish, use, compile, sell, or distribute this software, either in source code form or as a compiled binary, for any purpose, commercial or non-commercial, and by any means. In jurisdictions that recognize copyright laws, the author or authors of this software dedicate any and all copyright interest in the software to the public domain. We make this dedication for the benefit of the public at large and to the detriment of our heirs and successors. We intend this dedication to be an overt act of relinquishment in perpetuity of all present and future rights to this software under copyright law. {_NO_WARRANTY}"),
    ("apache-2", f"Licensed under the Apache License, Version 2.0 (the License); you may not use this {_any(1, 3)} except in compliance with the License. You may obtain a copy of the License at {_any(3, 9)} Unless required by applicable law or agreed to in writing, software distributed under the License is distributed on an AS IS BASIS, WITHOUT WARRANTIES OR CONDITIONS OF ANY KIND, either express or implied. See the License for the specific language governing permissions and limitations under the License."),
    ("mpl-2.0", "This Source Code Form is subject to the terms of the Mozilla Public License, v. 2.0. If a copy of the MPL was not distributed with this file, You can obtain one at"),
    *[(f"{name}-{v}-{'or-later' if later else 'only'}", _gnu(kind, v, later)) for name, kind, versions in (("gpl", "", ("2", "3")), ("lgpl", "Lesser", ("2.1", "3")), ("agpl", "Affero", ("3",))) for v in versions for later in (True, False)],
    # short statements of a license
    ("mit", f"{_opt('This ' + _any(1, 4) + ' is')} released under {_TERMS} MIT License"),
    ("mit", f"licensed under {_TERMS} MIT License"),
    ("apache-2", f"licensed under {_TERMS} Apache License, Version 2{_opt('.0')}"),
    ("apache-2", f"released under {_TERMS} Apache License {_opt('Version')} 2{_opt('.0')}"),
    ("gpl", f"{_opt('released')} {_opt('licensed')} under {_opt('the terms of')} the GNU General Public License"),
    ("gpl-2", f"GNU General Public License {_opt(',')} version 2"),
    ("gpl-3", f"GNU General Public License {_opt(',')} version 3"),
    ("lgpl", f"{_opt('released')} {_opt('licensed')} under {_opt('the terms of')} the GNU Lesser General Public License"),
    ("agpl", f"{_opt('released')} {_opt('licensed')} under {_opt('the terms of')} the GNU Affero General Public License"),
    ("cc-by", f"licensed under a Creative Commons Attribution {_opt(_any(0, 4))} License"),
    ("cc-by-sa", f"licensed under a Creative Commons Attribution-ShareAlike {_opt(_any(0, 4))} License"),
    ("cc-by-nc", f"licensed under a Creative Commons Attribution-NonCommercial {_opt(_any(0, 4))} License"),
    ("cc-by-nc", f"{_opt('licensed under')} CC BY NC {_opt(_any(1, 2))}"),
    ("cc-by-nc-sa", "CC BY NC SA"),
    ("cc-by-nc-nd", "CC BY NC ND"),
    ("cc0", f"{_opt('released under')} CC0 1.0 {_opt('Universal')}"),
    ("public-domain", "dedicated to the public domain"),
    *[(label, f"SPDX-License-Identifier: {name}") for label, name in (("mit", "MIT"), ("apache-2", "Apache-2.0"), ("bsd-2-clause", "BSD-2-Clause"), ("bsd-3-clause", "BSD-3-Clause"), ("isc", "ISC"), ("mpl-2.0", "MPL-2.0"), ("gpl-2", "GPL-2.0"), ("gpl-3", "GPL-3.0"), ("cc0", "CC0-1.0"))],
]

_SPACE = bytes(c if 0x30 <= c <= 0x39 or 0x61 <= c <= 0x7A or c >= 0x80 else 0x20 for c in range(256))
_MARKUP = re.compile(r"<<(beginOptional|endOptional|var;[^>]*)>>")


def to_words(text: bytes | None) -> list[bytes]:
    """ASCII-lower-cased words of digits, letters and everything beyond ASCII."""
    return (text or b"").lower().translate(_SPACE).split()


@dataclass
class Automaton:
    """States are numbers; step[s] is (word, or None for any, next state); skip[s] are moves without a word."""

    label: str
    step: dict[int, tuple[bytes | None, int]] = field(default_factory=dict)
    skip: dict[int, list[int]] = field(default_factory=dict)
    accept: int = 0
    anchor: bytes = b""
    longest: int = 0
    close: dict[int, list[int]] = field(default_factory=dict)

    def closure(self, s: int) -> list[int]:
        """s and what it reaches without a word."""
        if s not in self.close:
            seen, todo = {s}, [s]
            while todo:
                for n in self.skip.get(todo.pop(), ()):
                    if n not in seen:
                        seen.add(n)
                        todo.append(n)
            self.close[s] = sorted(seen)
        return self.close[s]


def compile_template(label: str, source: str) -> Automaton:
    """Automaton of a template. Its anchor is the longest mandatory run of fixed words; a template without one is an error."""
    a, state, opened, run, runs = Automaton(label), 0, [], [], []
    pieces, at = [], 0
    for m in _MARKUP.finditer(source):
        pieces += [("text", source[at : m.start()]), ("mark", m[1])]
        at = m.end()
    pieces.append(("text", source[at:]))
    for kind, value in pieces:
        if kind == "text":
            for w in to_words(value.encode()):
                a.step[state] = (w, state + 1)
                state += 1
                a.longest += 1
                if not opened:
                    run.append(w)
            continue
        if run:
            runs.append(run)
            run = []
        if value == "beginOptional":
            opened.append(state)
            a.skip.setdefault(state, []).append(state + 1)  # a fresh state keeps nested openings apart
            state += 1
        elif value == "endOptional":
            a.skip.setdefault(opened.pop(), []).append(state)
        else:
            low, high = map(int, re.search(r"words=(\d+)-(\d+)", value).groups())
            end = state + high
            for i in range(high):
                a.step[state + i] = (None, state + i + 1)
                if i >= low:
                    a.skip.setdefault(state + i, []).append(end)
            a.longest += high
            state = end
    if opened:
        raise ValueError(f"an optional region of {label} is not closed")
    runs.append(run)
    best = max(runs, key=lambda r: len(b" ".join(r)))
    if not best:
        raise ValueError(f"{label} has no mandatory wording")
    a.accept, a.anchor = state, b" ".join(best)
    return a


def positions(line: bytes, phrase: bytes) -> list[int]:
    """Word numbers at which a phrase starts in a line of words that has a blank at either end."""
    out, at, count, look = [], 0, -1, b" " + phrase + b" "
    while (hit := line.find(look, at)) >= 0:
        count += line.count(b" ", at, hit + 1)
        out.append(count)
        at = hit + 1
    return out


def accepted(a: Automaton, words: list[bytes], near: list[int]) -> list[tuple[int, int]]:
    """Spans [start, end) of accepted passages, for each start the longest, around the anchor's places."""
    best: dict[int, int] = {}
    done = 0
    for p in near:
        lo, hi = max(done, p - a.longest), min(len(words), p + a.longest)
        if hi <= done:
            continue
        active: dict[int, int] = {}
        for i in range(lo, hi):
            for s in a.closure(0):
                active.setdefault(s, i)
            nxt: dict[int, int] = {}
            for s, start in active.items():
                move = a.step.get(s)
                if move and (move[0] is None or move[0] == words[i]):
                    for t in a.closure(move[1]):
                        if start < nxt.get(t, 1 << 60):
                            nxt[t] = start
            active = nxt
            if a.accept in active:
                best[active[a.accept]] = i + 1
        done = max(done, lo)
    return sorted(best.items())


def scan_text(text: bytes | None, automata: Iterable[Automaton], phrases: dict[bytes, str]) -> tuple:
    """(n_words, n_base, first, last, base labels, labels, score, matches) of a whole text."""
    words = to_words(text)
    line = b" " + b" ".join(words) + b" "
    at, base, spans, matches = [], set(), [], []
    for phrase, label in phrases.items():
        if hits := positions(line, phrase):
            base.add(label)
            at += hits
            n = phrase.count(b" ") + 1
            spans += [(h, h + n) for h in hits]
    labels = set(base)
    for a in automata:
        if a.anchor in line and (near := positions(line, a.anchor)):
            for s, e in accepted(a, words, near):
                labels.add(a.label)
                spans.append((s, e))
                matches.append({"label": a.label, "first": s, "last": e - 1})
    covered, end = 0, 0
    for s, e in sorted(spans):
        covered += max(0, e - max(s, end))
        end = max(end, e)
    score = covered / len(words) if words else 0.0
    return len(words), len(at), min(at, default=None), max(at, default=None), ",".join(sorted(base)), ",".join(sorted(labels)), score, matches


RESULT = "n_words long, n_base long, first_word long, last_word long, base_labels string, labels string, score double, matches array<struct<label:string,first:int,last:int>>"


def scan(text: Column, templates: list[tuple[str, str]] | None = None, phrases: dict[str, str] | None = None) -> Column:
    """Struct of the scan of a text column; null texts count as empty.

    matches lists accepted passages by word numbers. score is the share of the text's words
    that lie in such passages or base phrases. Labels are distinct, sorted and comma-joined.
    """
    automata = [compile_template(*t) for t in (templates if templates is not None else TEMPLATES)]
    fixed = {k.encode(): v for k, v in (phrases if phrases is not None else PHRASES).items()}
    kinds = pa.struct([("n_words", pa.int64()), ("n_base", pa.int64()), ("first_word", pa.int64()), ("last_word", pa.int64()), ("base_labels", pa.string()), ("labels", pa.string()), ("score", pa.float64()), ("matches", pa.list_(pa.struct([("label", pa.string()), ("first", pa.int32()), ("last", pa.int32())])))])

    @F.arrow_udf(RESULT)
    def run(t: pa.Array) -> pa.Array:
        rows = [scan_text(x.as_py(), automata, fixed) for x in t]
        cols = zip(*rows, strict=True) if rows else [[]] * len(kinds)
        return pa.StructArray.from_arrays([pa.array(list(c), f.type) for c, f in zip(cols, kinds, strict=True)], fields=list(kinds))

    return run(text.cast("binary"))


def scan_documents(docs: DataFrame, text: str = "text", **options) -> DataFrame:
    """docs with the struct column license (underscores before it if taken); an empty table gives an empty one."""
    return docs.withColumn(free_name(docs.columns, "license"), scan(F.col(text), **options))


def query(spark, d: str) -> DataFrame:
    """License labels of every document."""
    docs = scan_documents(spark.read.parquet(f"{d}/documents.parquet").select("doc_id", "text"))
    return docs.select("doc_id", *[F.col("license")[c].alias(c) for c in ("n_words", "n_base", "first_word", "last_word", "base_labels", "labels", "score")])
