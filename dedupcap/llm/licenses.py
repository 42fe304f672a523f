"""License scans by template-markup matching.

A template is mandatory wording with markup: ``[ ... ]`` is a region that may be left
out, but only as a whole; ``( ... | ... )`` is a region that is replaced by one of its
alternatives; ``{n}`` is one that is replaced by up to n words of any kind (a name, a
year). Regions nest. A template is compiled to an automaton over words, whose sets of
states are worked out when first met; a text is accepted where the mandatory words stand
one after another with nothing between them but what a region allows. Automata only start
at words with which a template can begin, and only in texts that hold its rarest word.

Words: A-Z lower-cased, then runs of ``[^\\x00-\\x2F\\x3A-\\x60\\x7B-\\x7F]`` (digits,
a-z and all that is not ASCII).

Edge cases: null and empty texts have no words, no labels and score 0; repeated
rows each get a row; matches may overlap and each start counts once.
"""

from __future__ import annotations

import re

from pyspark.sql import DataFrame
from pyspark.sql import types as T

from dedupcap.llm.runtime import per_document

# Phrases of the base labels.
BASE_PHRASES = {"under the mit license": "mit", "apache license version 2": "apache-2", "cc by nc": "cc-by-nc"}

# License wording, first whole licenses, then notices that refer to one.
_AS_IS = "is provided as is without warranty of any kind express or implied including but not limited to the warranties of merchantability fitness for a particular purpose and noninfringement"
_NO_CLAIM = "in no event shall the authors or copyright holders be liable for any claim damages or other liability whether in an action of contract tort or otherwise arising from out of or in connection with the software or the use or other dealings in the software"
_BSD_HEAD = "redistribution and use in source and binary forms with or without modification are permitted provided that the following conditions are met"
_BSD_SOURCE = "[1] redistributions of source code must retain the above copyright notice this list of conditions and the following disclaimer"
_BSD_BINARY = "[2] redistributions in binary form must reproduce the above copyright notice this list of conditions and the following disclaimer in the documentation and or other materials provided with the distribution"
_BSD_NAMES = "[3] neither the name of {12} nor the names of (its|any|the|{6}) contributors may be used to endorse or promote products derived from this software without specific prior written permission"
_BSD_TAIL = (
    "this software is provided by {12} as is and any express or implied warranties including but not limited to the implied warranties of merchantability and fitness for a particular purpose are disclaimed"
    " in no event shall {12} be liable for any direct indirect incidental special exemplary or consequential damages including but not limited to procurement of substitute goods or services loss of use data or"
    " profits or business interruption however caused and on any theory of liability whether in contract strict liability or tort including negligence or otherwise arising in any way out of the use of this software"
    " even if advised of the possibility of such damage"
)
_GNU = "is free software [you] [:] (you can|can) redistribute it and or modify it under the terms of the gnu"
TEMPLATES = {
    "mit": [
        "[[the] mit license [mit]] [copyright [c] {12}] permission is hereby granted free of charge to any person obtaining a copy of this software and associated documentation files the software to deal in the software without"
        " restriction including without limitation the rights to use copy modify merge publish distribute sublicense and or sell copies of the software and to permit persons to whom the software is furnished to do so"
        " subject to the following conditions the above copyright notice and this permission notice [including the next paragraph] shall be included in all copies or substantial portions of the software the software " + _AS_IS + " " + _NO_CLAIM,
        "permission is hereby granted free of charge to any person obtaining a copy of this software and associated documentation",
        "(licensed|released|distributed|available|published) under [the terms of] the mit license",
        "the mit license mit",
        "spdx license identifier mit",
    ],
    "apache-2": [
        "licensed under the apache license version 2 0 the license you may not use this file except in compliance with the license you may obtain a copy of the license at http www apache org licenses license 2 0"
        " unless required by applicable law or agreed to in writing software distributed under the license is distributed on an as is basis without warranties or conditions of any kind either express or implied"
        " see the license for the specific language governing permissions and limitations under the license",
        "licensed under [the terms of] the apache license [version] 2 [0]",
        "apache license version 2 0 january 2004 http www apache org licenses terms and conditions for use reproduction and distribution",
        "you may not use this file except in compliance with the license",
        "spdx license identifier apache 2 0",
    ],
    "bsd": [
        f"[copyright [c] {{12}}] {_BSD_HEAD} {_BSD_SOURCE} {_BSD_BINARY} [{_BSD_NAMES}] {_BSD_TAIL}",
        "redistribution and use in source and binary forms with or without modification are permitted [provided that the following conditions are met]",
        "(licensed|released|distributed|available|published) under [the terms of] (the|a) [new|modified|simplified|revised] bsd [(2|3|4) clause] license",
        "spdx license identifier bsd (2|3|4) clause",
    ],
    "isc": [
        "permission to use copy modify and or distribute this software for any purpose with or without fee is hereby granted provided that the above copyright notice and this permission notice appear in all copies"
        " the software is provided as is and {12} disclaims all warranties with regard to this software including all implied warranties of merchantability and fitness"
        " in no event shall {12} be liable for any special direct indirect or consequential damages or any damages whatsoever resulting from loss of use data or profits whether in an action of contract negligence"
        " or other tortious action arising out of or in connection with the use or performance of this software",
        "permission to use copy modify and or distribute this software for any purpose with or without fee is hereby granted",
        "spdx license identifier isc",
    ],
    "zlib": [
        "this software is provided as is without any express or implied warranty in no event will the authors be held liable for any damages arising from the use of this software"
        " permission is granted to anyone to use this software for any purpose including commercial applications and to alter it and redistribute it freely subject to the following restrictions"
        " 1 the origin of this software must not be misrepresented you must not claim that you wrote the original software if you use this software in a product an acknowledgment in the product documentation would be"
        " appreciated but is not required 2 altered source versions must be plainly marked as such and must not be misrepresented as being the original software"
        " 3 this notice may not be removed or altered from any source distribution",
        "spdx license identifier zlib",
    ],
    "unlicense": [
        "this is free and unencumbered software released into the public domain [anyone is free to copy modify publish use compile sell or distribute this software either in source code form or as a compiled binary"
        " for any purpose commercial or non commercial and by any means]",
        "spdx license identifier unlicense",
    ],
    "gpl": [
        f"{_GNU} [lesser|library|affero] general public license [version (2|2 1|3)] as published by the free software foundation [either version (2|2 1|3) [of the license] or (at your option|{{4}}) any later version]",
        "under the terms of the gnu [lesser|library|affero] general public license [version (2|2 1|3) [0]]",
        "gnu [lesser|library|affero] general public license (version (1|2|2 1|3)|v (1|2|3)|v1|v2|v3|(1|2|3) 0) [0] [or [any] later]",
        "spdx license identifier [l|a] gpl (1|2|3) (0|1) [only|or later]",
        "spdx license identifier (lgpl|agpl) (2|3) (0|1) [only|or later]",
    ],
    "mpl-2": ["[this source code form is] subject to the terms of the mozilla public license [v|version] 2 0", "spdx license identifier mpl 2 0"],
    "cc0": ["under [the] (cc0|creative commons zero) [1 0 [universal]]", "dedicated to the public domain under [the] (cc0|creative commons zero)", "spdx license identifier cc0 1 0"],
    "cc-by": ["licensed under [a|the] creative commons attribution [(share alike|sharealike)] [(1|2|2 5|3|4) 0] [international|unported|generic] license", "spdx license identifier cc by [sa] (1|2|3|4) 0", "under [the] cc by [sa] (1|2|3|4) 0"],
    "cc-by-nc": [
        "licensed under [a|the] creative commons attribution (noncommercial|non commercial) [(share alike|sharealike|noderivatives|no derivatives|noderivs)] [(1|2|2 5|3|4) 0] [international|unported|generic] license",
        "cc by nc [sa|nd] [(1|2|3|4) 0] license",
        "spdx license identifier cc by nc [sa|nd] (1|2|3|4) 0",
    ],
    "all-rights-reserved": ["copyright [c] {8} all rights reserved"],
}

_SEPARATE = bytes(b + 32 if 0x41 <= b <= 0x5A else b if 0x30 <= b <= 0x39 or 0x61 <= b <= 0x7A or b >= 0x80 else 0x20 for b in range(256))


def license_words(text: str | None) -> list[bytes]:
    return text.encode("utf-8", "surrogatepass").translate(_SEPARATE).split() if text else []


class Automaton:
    """Automaton over words of one template.

    A state has edges by word, edges that any word takes, and free ones. Sets of states
    are numbered as they are met; ``moves`` says where a set goes by word, and by any
    word that it has no edge for (None).
    """

    def __init__(self, template: str):
        self.by_word: list[dict[bytes, set[int]]] = []
        self.by_any: list[set[int]] = []
        self.free: list[set[int]] = []
        self.mandatory: list[bytes] = []
        tokens = re.findall(r"[\[\]()|]|\{\d+\}|[^\s\[\](){}|]+", template)
        start = self._state()
        self.end, used = self._choice(tokens, 0, start, True)
        if used != len(tokens):
            raise ValueError(f"markup is not closed: {template[:60]}")
        self.sets: dict[frozenset[int], int] = {}
        self.moves: list[dict[bytes | None, int]] = []
        self.accepting: list[bool] = []
        self.names: list[frozenset[int]] = []
        self.first = self._numbered({start})
        self.starts = {w for k in self.names[self.first] for w in self.by_word[k]}
        if any(self.by_any[k] for k in self.names[self.first]) or self.accepting[self.first] or not self.mandatory:
            raise ValueError(f"a template begins with a word and has a mandatory one: {template[:60]}")

    def _state(self) -> int:
        self.by_word.append({})
        self.by_any.append(set())
        self.free.append(set())
        return len(self.free) - 1

    def _choice(self, tokens: list[str], at: int, start: int, must: bool) -> tuple[int, int]:
        """Alternatives up to a closing mark: (end state, place behind them)."""
        end = self._state()
        several = self._several(tokens, at)
        while True:
            own, at = self._run(tokens, at, start, must and not several)
            self.free[own].add(end)
            if at == len(tokens) or tokens[at] in ")]":
                return end, at
            at += 1  # the bar between two alternatives

    @staticmethod
    def _several(tokens: list[str], at: int) -> bool:
        depth = 0
        for t in tokens[at:]:
            if t in ")]" and depth == 0:
                return False
            depth += (t in "([") - (t in ")]")
            if t == "|" and depth == 0:
                return True
        return False

    def _run(self, tokens: list[str], at: int, now: int, must: bool) -> tuple[int, int]:
        while at < len(tokens) and tokens[at] not in ")]|":
            t = tokens[at]
            if t in "[(":
                end, at = self._choice(tokens, at + 1, now, must and t == "(")
                if at == len(tokens):
                    raise ValueError("markup is not closed")
                if t == "[":
                    self.free[now].add(end)
                now = end
            elif t[0] == "{":
                end = self._state()
                for _ in range(int(t[1:-1])):
                    self.free[now].add(end)
                    after = self._state()
                    self.by_any[now].add(after)
                    now = after
                self.free[now].add(end)
                now = end
            else:
                after = self._state()
                self.by_word[now].setdefault(t.encode(), set()).add(after)
                if must:
                    self.mandatory.append(t.encode())
                now = after
            at += 1
        return now, at

    def _numbered(self, states: set[int]) -> int:
        """The number of a set of states, with all that follow without a word; -1 for none."""
        closed, todo = set(states), list(states)
        while todo:
            more = self.free[todo.pop()] - closed
            closed |= more
            todo += more
        if not closed:
            return -1
        name = frozenset(closed)
        if name not in self.sets:
            self.sets[name] = len(self.names)
            self.names.append(name)
            self.moves.append({})
            self.accepting.append(self.end in name)
        return self.sets[name]

    def _move(self, at: int, word: bytes) -> int:
        own = self.names[at]
        known = any(word in self.by_word[k] for k in own)
        key = word if known else None
        if key not in self.moves[at]:
            after = {x for k in own for x in self.by_any[k]} | {x for k in own for x in self.by_word[k].get(word, ())}
            self.moves[at][key] = self._numbered(after)
        return self.moves[at][key]

    def accepts(self, words: list[bytes], at: int) -> int:
        """End of the longest match that starts with the word at ``at``, or -1."""
        end, now = -1, self.first
        for i in range(at, len(words)):
            moves = self.moves[now]
            after = moves.get(words[i])
            now = self._move(now, words[i]) if after is None else after
            if now < 0:
                break
            if self.accepting[now]:
                end = i + 1
        return end


class Scanner:
    def __init__(self, phrases: dict[str, str], templates: dict[str, list[str]]):
        self.phrases = [(b" " + p.encode() + b" ", label) for p, label in phrases.items()]
        self.by_rare: dict[bytes, list[tuple[str, Automaton]]] = {}
        for label, texts in templates.items():
            for text in texts:
                automaton = Automaton(text)
                rare = max(automaton.mandatory, key=lambda w: (len(w), w))
                self.by_rare.setdefault(b" " + rare + b" ", []).append((label, automaton))

    def scan(self, text: str | None) -> tuple[int, int, int | None, int | None, str, str, float]:
        words = license_words(text)
        joined = b" " + b" ".join(words) + b" "
        starts: set[int] = set()
        n_base, base, labels, covered = 0, set(), set(), 0
        for phrase, label in self.phrases:
            at, before, word = joined.find(phrase), 0, 0
            while at >= 0:
                n_base += 1
                base.add(label)
                word += joined.count(b" ", before, at)
                before = at
                starts.add(word)
                at = joined.find(phrase, at + 1)
        by_start: dict[bytes, list[tuple[str, Automaton]]] = {}
        for word, own in self.by_rare.items():
            if word in joined:
                for label, automaton in own:
                    for first in automaton.starts:
                        by_start.setdefault(first, []).append((label, automaton))
        if by_start:
            for i, word in enumerate(words):
                for label, automaton in by_start.get(word, ()):
                    if (end := automaton.accepts(words, i)) > 0:
                        labels.add(label)
                        covered = max(covered, end - i)
        labels |= base
        score = 0.0 if not labels else min(1.0, 0.5 + 0.5 * max(covered, 3 * bool(base)) / 12)
        return len(words), n_base, min(starts, default=None), max(starts, default=None), ",".join(sorted(base)), ",".join(sorted(labels)), score


SCHEMA = T.StructType(
    [
        T.StructField("n_words", T.LongType()),
        T.StructField("n_base", T.LongType()),
        T.StructField("first_word", T.LongType()),
        T.StructField("last_word", T.LongType()),
        T.StructField("base_labels", T.StringType()),
        T.StructField("labels", T.StringType()),
        T.StructField("score", T.DoubleType()),
    ]
)


def scan_licenses(df: DataFrame, id_col: str = "doc_id", text_col: str = "text", phrases: dict[str, str] = BASE_PHRASES, templates: dict[str, list[str]] = TEMPLATES) -> DataFrame:
    """Base places, labels of phrases and templates, and a score for every row.

    The score is 0 without a label, else 0.5 plus up to 0.5 as the longest
    accepted wording grows to twelve words.
    """

    def make():
        scanner = Scanner(phrases, templates)
        return lambda texts: [list(c) for c in zip(*map(scanner.scan, texts), strict=True)] or [[] for _ in SCHEMA]

    return per_document(df, id_col, text_col, make, SCHEMA)
