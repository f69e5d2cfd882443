r"""License scans by template markup.

A template is a license text in which <<optional>>...<<end>> marks wording that may be missing and <<any a-b>> a place
where a to b words may stand; all else is mandatory. Templates are compiled to token automata, and a place of a text is
accepted if some automaton reads its words from there to an accepting state: mandatory wording matches exactly. Automata
start only at words that can begin a template.

Words: A-Z lowered, then runs of characters other than ASCII punctuation, blanks and controls; non-ASCII characters
belong to words. Defined results: null text is the empty text; without any place first_word and last_word are null, the
labels empty and the score 0; repeated rows give repeated results; texts of any length are scanned whole; an empty table gives no
rows; columns beside the keys are ignored.
"""

from __future__ import annotations

import re
from dataclasses import dataclass

from pyspark.sql import DataFrame

from dcmine.llm.common import with_text

#: Fixed values of the contract.
BASE_TEMPLATES = (("cc-by", "cc by"), ("gpl", "general public license"), ("reserved", "all rights reserved"))
#: Our own templates over public license wording. The first word of each is mandatory.
MORE_TEMPLATES = (
    ("apache", "apache <<optional>>software<<end>> license <<optional>>version <<any 1-2>><<end>>"),
    ("apache", "licensed under the apache license version 2 0 the license"),
    ("bsd", "redistribution and use in source and binary forms with or without modification are permitted provided that the following conditions are met"),
    ("bsd", "bsd <<any 1-2>> clause license"),
    ("cc-by-nc", "cc by nc"),
    ("cc-by-nc", "creative commons attribution noncommercial <<any 0-3>> license"),
    ("cc-by-sa", "cc by sa"),
    ("cc-by-sa", "creative commons attribution sharealike <<any 0-3>> license"),
    ("cc0", "cc0 1 0 <<optional>>universal<<end>>"),
    ("copyright", "copyright <<optional>>c<<end>> <<any 1-6>> all rights reserved"),
    ("gpl", "gnu general public license <<optional>>version <<any 1-2>> <<optional>>or <<optional>>at your option<<end>> any later version<<end>><<end>>"),
    ("lgpl", "gnu lesser general public license"),
    ("agpl", "gnu affero general public license"),
    ("mit", "mit license"),
    ("mit", "permission is hereby granted free of charge to any person obtaining a copy of this software and associated documentation files <<optional>>the software<<end>> to deal in the software without restriction"),
    ("mpl", "mozilla public license <<optional>>version <<any 1-2>><<end>>"),
)

#: Public wording of whole license texts, holders and item marks replaceable.
_BSD_HEAD = """Redistribution and use in source and binary forms, with or without modification, are permitted provided that the following
conditions are met: <<any 0-1>> Redistributions of source code must retain the above copyright notice, this list of conditions and the
following disclaimer. <<any 0-1>> Redistributions in binary form must reproduce the above copyright notice, this list of conditions and
the following disclaimer in the documentation and/or other materials provided with the distribution. """
_BSD_NAMES = """<<any 0-1>> Neither the name of <<any 1-12>> nor the names of its contributors may be used to endorse or promote products
derived from this software without specific prior written permission. """
_BSD_TAIL = """THIS SOFTWARE IS PROVIDED BY <<any 1-12>> "AS IS" AND ANY EXPRESS OR IMPLIED WARRANTIES, INCLUDING, BUT NOT LIMITED TO, THE
IMPLIED WARRANTIES OF MERCHANTABILITY AND FITNESS FOR A PARTICULAR PURPOSE ARE DISCLAIMED. IN NO EVENT SHALL <<any 1-12>> BE LIABLE FOR
ANY DIRECT, INDIRECT, INCIDENTAL, SPECIAL, EXEMPLARY, OR CONSEQUENTIAL DAMAGES (INCLUDING, BUT NOT LIMITED TO, PROCUREMENT OF SUBSTITUTE
GOODS OR SERVICES; LOSS OF USE, DATA, OR PROFITS; OR BUSINESS INTERRUPTION) HOWEVER CAUSED AND ON ANY THEORY OF LIABILITY, WHETHER IN
CONTRACT, STRICT LIABILITY, OR TORT (INCLUDING NEGLIGENCE OR OTHERWISE) ARISING IN ANY WAY OUT OF THE USE OF THIS SOFTWARE, EVEN IF
ADVISED OF THE POSSIBILITY OF SUCH DAMAGE."""
_MIT = """Permission is hereby granted, free of charge, to any person obtaining a copy of this software and associated documentation files
(the "Software"), to deal in the Software without restriction, including without limitation the rights to use, copy, modify, merge,
publish, distribute, sublicense, and/or sell copies of the Software, and to permit persons to whom the Software is furnished to do so,
subject to the following conditions: The above copyright notice and this permission notice <<optional>>(including the next
paragraph)<<end>> shall be included in all copies or substantial portions of the Software. THE SOFTWARE IS PROVIDED "AS IS", WITHOUT
WARRANTY OF ANY KIND, EXPRESS OR IMPLIED, INCLUDING BUT NOT LIMITED TO THE WARRANTIES OF MERCHANTABILITY, FITNESS FOR A PARTICULAR
PURPOSE AND NONINFRINGEMENT. IN NO EVENT SHALL <<any 1-12>> BE LIABLE FOR ANY CLAIM, DAMAGES OR OTHER LIABILITY, WHETHER IN AN ACTION OF
CONTRACT, TORT OR OTHERWISE, ARISING FROM, OUT OF OR IN CONNECTION WITH THE SOFTWARE OR THE USE OR OTHER DEALINGS IN THE SOFTWARE."""
_ISC = """Permission to use, copy, modify, <<optional>>and/or<<end>> <<optional>>and<<end>> distribute this software for any purpose with or
without fee is hereby granted, provided that the above copyright notice and this permission notice appear in all copies. THE SOFTWARE IS
PROVIDED "AS IS" AND <<any 1-12>> DISCLAIMS ALL WARRANTIES WITH REGARD TO THIS SOFTWARE INCLUDING ALL IMPLIED WARRANTIES OF
MERCHANTABILITY AND FITNESS. IN NO EVENT SHALL <<any 1-12>> BE LIABLE FOR ANY SPECIAL, DIRECT, INDIRECT, OR CONSEQUENTIAL DAMAGES OR ANY
DAMAGES WHATSOEVER RESULTING FROM LOSS OF USE, DATA OR PROFITS, WHETHER IN AN ACTION OF CONTRACT, NEGLIGENCE OR OTHER TORTIOUS ACTION,
ARISING OUT OF OR IN CONNECTION WITH THE USE OR PERFORMANCE OF THIS SOFTWARE."""
_APACHE_HEADER = """Licensed under the Apache License, Version 2.0 (the "License"); you may not use this file except in compliance with the
License. You may obtain a copy of the License at <<any 1-1>>://www.apache.org/licenses/LICENSE-2.0 Unless required by applicable law or
agreed to in writing, software distributed under the License is distributed on an "AS IS" BASIS, WITHOUT WARRANTIES OR CONDITIONS OF ANY
KIND, either express or implied. See the License for the specific language governing permissions and limitations under the License."""
FULL_TEXTS = (
    ("apache-2.0-header", _APACHE_HEADER), ("bsd-2-clause", _BSD_HEAD + _BSD_TAIL), ("bsd-3-clause", _BSD_HEAD + _BSD_NAMES + _BSD_TAIL),
    ("isc", _ISC), ("mit", _MIT),
)

_LOWER = bytes(c + 32 if 65 <= c <= 90 else c if c >= 0x80 or 48 <= c <= 57 or 97 <= c <= 122 else 32 for c in range(256))


def words_of(text: str) -> list[bytes]:
    return text.encode("utf-8", "surrogatepass").translate(_LOWER).split()


@dataclass
class Automaton:
    """States 0..n; arcs[state] = {word: next}; free[state]: next after any word; skips are already closed into `starts`."""

    label: str
    base: bool
    mandatory: int
    arcs: list[dict[bytes, int]]
    free: list[int | None]
    skip: list[set[int]]
    final: int

    def closed(self, states: set[int]) -> set[int]:
        out, queue = set(states), list(states)
        while queue:
            for s in self.skip[queue.pop()]:
                if s not in out:
                    out.add(s)
                    queue.append(s)
        return out

    def first(self) -> set[bytes]:
        return {w for s in self.closed({0}) for w in self.arcs[s]}

    def reads(self, words: list[bytes], at: int) -> int | None:
        """End of the longest accepted reading from `at`."""
        now, best, i = self.closed({0}), None, at
        while now:
            if self.final in now:
                best = i
            if i == len(words):
                break
            step = {t for s in now if (t := self.arcs[s].get(words[i])) is not None} | {t for s in now if (t := self.free[s]) is not None}
            now, i = self.closed(step), i + 1
        return best


def compile_template(label: str, markup: str, base: bool = False) -> Automaton:
    a = Automaton(label, base, 0, [{}], [None], [set()], 0)

    def state() -> int:
        a.arcs.append({})
        a.free.append(None)
        a.skip.append(set())
        return len(a.arcs) - 1

    at, open_ = 0, []
    for mark in re.findall(r"<<[^>]*>>|[^\s<]+", markup):
        if mark == "<<optional>>":
            open_.append(at)
        elif mark == "<<end>>":
            new = state()
            a.skip[at].add(new)
            a.skip[open_.pop()].add(new)
            at = new
        elif m := re.fullmatch(r"<<any (\d+)-(\d+)>>", mark):
            least, most = map(int, m.groups())
            leave = [at] if not least else []
            for i in range(most):
                new = state()
                a.free[at] = new
                at = new
                if least <= i + 1 < most:
                    leave.append(at)
            new = state()
            for s in [*leave, at]:
                a.skip[s].add(new)
            at = new
        else:
            for word in words_of(mark):
                new = state()
                a.arcs[at][word] = new
                at = new
                a.mandatory += not open_
    a.final = at
    return a


def compile_all(more: tuple[tuple[str, str], ...] = MORE_TEMPLATES + FULL_TEXTS) -> dict[bytes, list[Automaton]]:
    """Automata by the words they can begin with."""
    by_word: dict[bytes, list[Automaton]] = {}
    for a in [*(compile_template(*t, base=True) for t in BASE_TEMPLATES), *(compile_template(*t) for t in more)]:
        for w in a.first():
            by_word.setdefault(w, []).append(a)
    return by_word


def scan_text(text: str, by_word: dict[bytes, list[Automaton]]) -> tuple[int, list[tuple[int, int, Automaton]]]:
    """Number of words, and (first word, end, automaton) of all accepted places."""
    words = words_of(text)
    if by_word.keys().isdisjoint(words):
        return len(words), []
    places = [(i, end, a) for i, w in enumerate(words) if w in by_word for a in by_word[w] if (end := a.reads(words, i)) is not None]
    return len(words), places


def scan_licenses(docs: DataFrame, more: tuple[tuple[str, str], ...] = MORE_TEMPLATES + FULL_TEXTS, keys: tuple[str, ...] = ("doc_id",)) -> DataFrame:
    """keys, n_words, n_base, first_word, last_word (of base places), base_labels, labels, score, places (label:start:end). The score grows
    with the mandatory words m of the fullest accepted template: m / (m + 2)."""
    import pyarrow as pa

    ready, kinds = with_text(docs, keys)
    fields = (("n_words", pa.int64()), ("n_base", pa.int64()), ("first_word", pa.int64()), ("last_word", pa.int64()), ("base_labels", pa.string()), ("labels", pa.string()), ("score", pa.float64()), ("places", pa.string()))

    def scan(batches):
        by_word = compile_all(more)
        for batch in batches:
            rows = []
            for text in batch.column(batch.num_columns - 1):
                n, places = scan_text(text.as_py(), by_word)
                base = [p for p in places if p[2].base]
                m = max((a.mandatory for _, _, a in places), default=0)
                rows.append((
                    n, len(base), min((p[0] for p in base), default=None), max((p[0] for p in base), default=None),
                    ",".join(sorted({p[2].label for p in base})), ",".join(sorted({p[2].label for p in places})), m / (m + 2),
                    ",".join(f"{a.label}:{s}:{e}" for s, e, a in places),
                ))
            made = [pa.array(v, t) for v, (_, t) in zip(zip(*rows) if rows else [()] * len(fields), fields)]
            yield pa.RecordBatch.from_arrays([*batch.columns[:-1], *made], names=[*batch.schema.names[:-1], *(f for f, _ in fields)])

    return ready.mapInArrow(scan, f"{kinds}, n_words bigint, n_base bigint, first_word bigint, last_word bigint, base_labels string, labels string, score double, places string")
