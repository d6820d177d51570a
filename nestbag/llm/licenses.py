"""License scans: template markup compiled to token automata.

A template is wording with two kinds of markup: ``<<beginOptional>> ...
<<endOptional>>`` encloses words that may be missing, ``<<var;name=NAME;...>>``
is replaceable.  What may stand there is said by ``words=m..n`` (m to n words of
any kind) or by ``match="..."``: ``.{m,n}`` (up to so many characters, hence at
most half as many words, rounded up), ``.+``, ``.*``, or wordings parted by
``|``; without either it is 0 to 20 words.  ``original="..."`` is a comment.
Any other expression is refused.  Everything else is mandatory and must match
word for word.  Templates are parsed to a small tree, compiled
to an automaton over words (optional parts are epsilon moves, replaceable parts
are chains of wildcard moves) and run as a lazily built deterministic one.
"""

from __future__ import annotations

import re
from collections.abc import Iterable, Iterator
from dataclasses import dataclass, field

import pyarrow as pa
from pyspark.sql import DataFrame
from pyspark.sql import functions as F
from pyspark.sql import types as T

from nestbag.llm.arrow import as_bytes, own_name, pieces

_WORD = re.compile(rb"[0-9a-z\x80-\xff]+")
_MARKUP = re.compile(r"<<(.*?)>>", re.S)


def words_of(raw: bytes) -> list[bytes]:
    """Words of a whole text: A-Z lower-cased, runs of digits, letters and anything beyond ASCII."""
    return _WORD.findall(raw.lower())


# --- parsing ----------------------------------------------------------------


@dataclass(frozen=True)
class Literal:
    word: bytes


@dataclass(frozen=True)
class Replaceable:
    """``least`` to ``most`` words of any kind (None: no limit)."""

    name: str
    least: int
    most: int | None


@dataclass(frozen=True)
class Either:
    """One of several wordings."""

    bodies: tuple[tuple, ...]


@dataclass(frozen=True)
class Optional_:
    body: tuple


def parse_template(text: str) -> tuple:
    """The sequence of Literal, Replaceable and Optional_ parts of a template."""
    stack: list[list] = [[]]
    at = 0
    for m in [*_MARKUP.finditer(text), None]:
        stack[-1].extend(Literal(w) for w in words_of(text[at : m.start() if m else len(text)].encode()))
        if m is None:
            break
        at = m.end()
        tag = m[1].strip()
        if tag.lower() == "beginoptional":
            stack.append([])
        elif tag.lower() == "endoptional":
            if len(stack) == 1:
                raise ValueError("an optional region ends that did not begin")
            body = tuple(stack.pop())
            stack[-1].append(Optional_(body))
        elif tag.lower().startswith("var"):
            stack[-1].append(_region(tag))
        else:
            raise ValueError(f"unknown markup {tag!r}")
    if len(stack) > 1:
        raise ValueError("an optional region does not end")
    return tuple(stack[0])


_ATTRIBUTE = re.compile(r";\s*(\w+)\s*=\s*(\"[^\"]*\"|'[^']*'|[^;]*)")
_ANYTHING = re.compile(r"\(?\.(?:\{(\d+),(\d+)\}|([+*]))\)?$")


def _region(tag: str) -> "Replaceable | Either":
    """What a replaceable region allows."""
    got = {m[1].lower(): m[2].strip().strip("\"'") for m in _ATTRIBUTE.finditer(tag)}
    rest = _ATTRIBUTE.sub("", tag)[3:].strip(" ;")
    if rest:
        raise ValueError(f"unknown markup {tag!r}")
    name = got.get("name", "")
    if "match" in got and "words" not in got:
        m = _ANYTHING.match(got["match"])
        if m is not None:
            if m[3]:
                return Replaceable(name, int(m[3] == "+"), None)
            return Replaceable(name, min(int(m[1]), 1), -(-int(m[2]) // 2))
        if re.fullmatch(r"[\w\s()|,.'-]*", got["match"]) and "." not in got["match"].replace(". ", "").rstrip("."):
            return Either(tuple(tuple(Literal(w) for w in words_of(x.encode())) for x in got["match"].strip("()").split("|")))
        raise ValueError(f"the expression {got['match']!r} cannot be compiled to an automaton over words")
    least, most = (got.get("words", "0..20").split("..") * 2)[:2]
    if not (least.isdigit() and most.isdigit() and int(least) <= int(most)):
        raise ValueError(f"words={got['words']!r} is not a range")
    return Replaceable(name, int(least), int(most))


def as_regex(parts: tuple) -> str:
    """The same template as a regular expression over space-joined words, each followed by one space."""
    out = ""
    for p in parts:
        if isinstance(p, Literal):
            out += re.escape(p.word.decode()) + " "
        elif isinstance(p, Replaceable):
            out += f"(?:[^ ]+ ){{{p.least},{'' if p.most is None else p.most}}}"
        elif isinstance(p, Either):
            out += "(?:" + "|".join(as_regex(x) for x in p.bodies) + ")"
        else:
            out += f"(?:{as_regex(p.body)})?"
    return out


# --- automata ---------------------------------------------------------------


@dataclass
class Automaton:
    """States are numbers; ``moves[s]`` maps words to states, ``any_word[s]`` is the wildcard move."""

    moves: list[dict[bytes, int]] = field(default_factory=list)
    any_word: list[int | None] = field(default_factory=list)
    skips: list[set[int]] = field(default_factory=list)
    final: int = -1

    def _new(self) -> int:
        self.moves.append({})
        self.any_word.append(None)
        self.skips.append(set())
        return len(self.moves) - 1

    def _grow(self, parts: tuple, s: int) -> int:
        for p in parts:
            if isinstance(p, Literal):
                t = self._new()
                self.moves[s][p.word] = t
            elif isinstance(p, Either):
                t = self._new()
                for body in p.bodies:
                    inner = self._new()
                    self.skips[s].add(inner)
                    self.skips[self._grow(body, inner)].add(t)
            elif isinstance(p, Replaceable) and p.most is None:
                for _ in range(p.least):
                    t = self._new()
                    self.any_word[s] = t
                    s = t
                t = self._new()  # a state of its own: wording must not leave from one that loops
                loop = self._new()
                self.any_word[loop] = loop
                self.skips[s] |= {loop, t}
                self.skips[loop].add(t)
            elif isinstance(p, Replaceable):
                ends = []
                for i in range(p.most):
                    if i >= p.least:
                        ends.append(s)
                    t = self._new()
                    self.any_word[s] = t
                    s = t
                t = self._new()
                for e in [*ends, s]:
                    self.skips[e].add(t)
            else:
                inner = self._new()
                self.skips[s].add(inner)
                end = self._grow(p.body, inner)
                t = self._new()
                self.skips[s].add(t)
                self.skips[end].add(t)
            s = t
        return s

    @staticmethod
    def compile(parts: tuple) -> "Automaton":
        a = Automaton()
        a.final = a._grow(parts, a._new())
        return a

    def closure(self, states: Iterable[int]) -> frozenset[int]:
        todo, seen = list(states), set()
        while todo:
            s = todo.pop()
            if s not in seen:
                seen.add(s)
                todo.extend(self.skips[s])
        return frozenset(seen)


class Matcher:
    """Deterministic runs of one automaton; subsets and their moves are built when first needed."""

    def __init__(self, parts: tuple):
        self.nfa = Automaton.compile(parts)
        self.start = self.nfa.closure([0])
        if self.nfa.final in self.start or any(self.nfa.any_word[s] is not None for s in self.start):
            raise ValueError("a template must begin with mandatory or optional wording and not be empty")
        self.known: dict[frozenset, tuple[bool, dict]] = {}

    def _row(self, states: frozenset) -> tuple[bool, dict]:
        if states not in self.known:
            self.known[states] = (self.nfa.final in states, {})
        return self.known[states]

    def first_words(self) -> set[bytes]:
        return {w for s in self.start for w in self.nfa.moves[s]}

    def _next(self, states: frozenset, word: bytes) -> frozenset:
        wild = [t for s in states if (t := self.nfa.any_word[s]) is not None]
        hit = [t for s in states if (t := self.nfa.moves[s].get(word)) is not None]
        return self.nfa.closure(wild + hit) if wild or hit else frozenset()

    def longest(self, words: list[bytes], at: int) -> int:
        """End (exclusive) of the longest match that begins at word ``at``, or -1."""
        states, end = self.start, -1
        n = len(words)
        while True:
            final, row = self._row(states)
            if final:
                end = at
            if at == n:
                return end
            w = words[at]
            if w in row:
                states = row[w]
            else:
                named = any(w in self.nfa.moves[s] for s in states)
                key = w if named else None  # words that no move names all act alike
                if key not in row:
                    row[key] = self._next(states, w)
                states = row[key]
            if not states:
                return end
            at += 1


# --- the catalogue ----------------------------------------------------------

#: Base phrases and their labels (fixed values).
BASE_PHRASES = (("mit license", "mit"), ("apache license", "apache"), ("general public license", "gpl"))

#: Wording of notices and public licence headers, with markup (fixed values).
TEMPLATES = (
    ("notice-mit", "<<beginOptional>>this <<var;name=work;words=1..3>> is<<endOptional>> <<beginOptional>>released<<endOptional>> <<beginOptional>>licensed<<endOptional>> under the <<beginOptional>>terms of the<<endOptional>> MIT License"),
    ("notice-apache-2.0", "<<beginOptional>>released<<endOptional>> <<beginOptional>>licensed<<endOptional>> under the <<beginOptional>>terms of the<<endOptional>> Apache License <<beginOptional>>Version<<endOptional>> 2.0"),
    ("notice-gpl-3.0", "licensed under the <<beginOptional>>terms of the<<endOptional>> <<beginOptional>>GNU<<endOptional>> General Public License <<beginOptional>>as published by the Free Software Foundation either<<endOptional>> version 3"),
    ("notice-cc-by-nc-4.0", "licensed under <<beginOptional>>a<<endOptional>> <<beginOptional>>the<<endOptional>> CC BY NC 4.0 <<beginOptional>>International<<endOptional>>"),
    (
        "text-mit",
        """<<beginOptional>>MIT License<<endOptional>> <<beginOptional>>Copyright <<beginOptional>>(c)<<endOptional>> <<var;name=holder;words=1..20>><<endOptional>>
        Permission is hereby granted, free of charge, to any person obtaining a copy of <<var;name=software;words=1..8>> (the "Software"), to deal in the Software
        without restriction, including without limitation the rights to use, copy, modify, merge, publish, distribute, sublicense, and/or sell copies of the
        Software, and to permit persons to whom the Software is furnished to do so, subject to the following conditions: The above copyright notice and this
        permission notice <<beginOptional>>(including the next paragraph)<<endOptional>> shall be included in all copies or substantial portions of the Software.
        THE SOFTWARE IS PROVIDED "AS IS", WITHOUT WARRANTY OF ANY KIND, EXPRESS OR IMPLIED, INCLUDING BUT NOT LIMITED TO THE WARRANTIES OF MERCHANTABILITY,
        FITNESS FOR A PARTICULAR PURPOSE AND NONINFRINGEMENT. IN NO EVENT SHALL <<var;name=authors;words=1..12>> BE LIABLE FOR ANY CLAIM, DAMAGES OR OTHER
        LIABILITY, WHETHER IN AN ACTION OF CONTRACT, TORT OR OTHERWISE, ARISING FROM, OUT OF OR IN CONNECTION WITH THE SOFTWARE OR THE USE OR OTHER DEALINGS
        IN THE SOFTWARE.""",
    ),
    (
        "header-apache-2.0",
        """Licensed under the Apache License, Version 2.0 (the "License"); you may not use this file except in compliance with the License. You may obtain a copy
        of the License at <<beginOptional>>http<<endOptional>> <<beginOptional>>https<<endOptional>> www.apache.org/licenses/LICENSE-2.0 Unless required by applicable
        law or agreed to in writing, software distributed under the License is distributed on an "AS IS" BASIS, WITHOUT WARRANTIES OR CONDITIONS OF ANY KIND,
        either express or implied. See the License for the specific language governing permissions and limitations under the License.""",
    ),
    (
        "text-isc",
        """<<beginOptional>>ISC License<<endOptional>> <<beginOptional>>Copyright <<beginOptional>>(c)<<endOptional>> <<var;name=holder;words=1..20>><<endOptional>>
        Permission to use, copy, modify, and/or distribute this software for any purpose with or without fee is hereby granted, provided that the above
        copyright notice and this permission notice appear in all copies. THE SOFTWARE IS PROVIDED "AS IS" AND <<var;name=authors;words=1..8>> DISCLAIMS ALL
        WARRANTIES WITH REGARD TO THIS SOFTWARE INCLUDING ALL IMPLIED WARRANTIES OF MERCHANTABILITY AND FITNESS.""",
    ),
    (
        "text-bsd-3-clause",
        """Redistribution and use in source and binary forms, with or without modification, are permitted provided that the following conditions are met:
        <<beginOptional>>1.<<endOptional>> Redistributions of source code must retain the above copyright notice, this list of conditions and the following disclaimer.
        <<beginOptional>>2.<<endOptional>> Redistributions in binary form must reproduce the above copyright notice, this list of conditions and the following disclaimer
        in the documentation and/or other materials provided with the distribution. <<beginOptional>>3.<<endOptional>> Neither the name of
        <<var;name=organisation;words=1..12>> nor the names of its contributors may be used to endorse or promote products derived from this software without
        specific prior written permission.""",
    ),
    (
        "header-gpl-3.0",
        """This program is free software: you can redistribute it and/or modify it under the terms of the GNU General Public License as published by the Free
        Software Foundation, either version 3 of the License <<beginOptional>>or (at your option) any later version<<endOptional>>
        <<beginOptional>>This program is distributed in the hope that it will be useful, but WITHOUT ANY WARRANTY; without even the implied warranty of
        MERCHANTABILITY or FITNESS FOR A PARTICULAR PURPOSE. See the GNU General Public License for more details<<endOptional>>""",
    ),
)


def score_of(labels: Iterable[str]) -> float:
    """1 for a whole licence text or header, 0.9 for a notice, 0.5 for a bare phrase, 0 for nothing."""
    best = 0.0
    for x in labels:
        best = max(best, 1.0 if x.startswith(("text-", "header-")) else 0.9 if x.startswith("notice-") else 0.5)
    return best


class Catalogue:
    """All templates by the words they can begin with."""

    def __init__(self, base=BASE_PHRASES, templates=TEMPLATES):
        self.entries = [(label, True, Matcher(parse_template(t))) for t, label in base] + [(label, False, Matcher(parse_template(t))) for label, t in templates]
        self.by_word: dict[bytes, list] = {}
        for e in self.entries:
            for w in e[2].first_words():
                self.by_word.setdefault(w, []).append(e)

    def find(self, words: list[bytes]) -> list[tuple[str, bool, int, int]]:
        """(label, base, first word, end) of the longest match of each template at each place."""
        by_word, out = self.by_word, []
        for i in [i for i, w in enumerate(words) if w in by_word]:
            for label, base, matcher in by_word[words[i]]:
                if (end := matcher.longest(words, i)) >= 0:
                    out.append((label, base, i, end))
        return out


_SPAN = pa.struct([("label", pa.string()), ("base", pa.bool_()), ("first", pa.int64()), ("end", pa.int64())])


def scan_licenses(docs: DataFrame, id_col: str = "doc_id", text_col: str = "text", *, base=BASE_PHRASES, templates=TEMPLATES) -> DataFrame:
    """(id_col, n_words long, matches array<struct<label, base, first, end>>) of every row.

    ``first`` and ``end`` are word numbers from 0, end exclusive.  Matches of
    one template may overlap each other; all places are listed.  Null texts
    count as empty and have no words; null and repeated ids are kept.  Other
    columns are not read.  Where several templates match at one place all are
    listed, base phrases first.  An empty table gives an empty result.  An
    output column that would be called like ``id_col`` gets an underscore behind.
    """
    kind = docs.schema[id_col].dataType
    span = T.StructType([T.StructField("label", T.StringType()), T.StructField("base", T.BooleanType()), T.StructField("first", T.LongType()), T.StructField("end", T.LongType())])
    schema = T.StructType([T.StructField(id_col, kind), T.StructField(own_name([id_col], "n_words"), T.LongType()), T.StructField(own_name([id_col], "matches"), T.ArrayType(span))])

    def run(batches: Iterable[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        catalogue = Catalogue(base, templates)
        for batch in pieces(batches):
            counts, found = [], []
            for raw in as_bytes(batch.column(1)):
                words = words_of(raw)
                counts.append(len(words))
                found.append([{"label": a, "base": b, "first": c, "end": d} for a, b, c, d in catalogue.find(words)])
            yield pa.RecordBatch.from_arrays([batch.column(0), pa.array(counts, pa.int64()), pa.array(found, pa.list_(_SPAN))], names=schema.names)

    return docs.select(F.col(id_col).alias("c0"), F.col(text_col).alias("c1")).mapInArrow(run, schema)
