"""License notices found by token automata compiled from template markup.

A template is wording with optional regions, ``<<beginOptional>> ... <<endOptional>>``, and replaceable ones,
``<<var;name="..";match="..">>``, whose ``match`` is either alternatives of whole words (``licensed|released under``) or a
number of arbitrary words (``.{0,3}``).  The mandatory wording must stand exactly, word by word.  Each template becomes a
non-deterministic automaton over the template vocabulary, all of them together one deterministic one.
"""

from __future__ import annotations

import re
from collections.abc import Iterator
from dataclasses import dataclass, field

import numpy as np
import pyarrow as pa
from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F

from .textvec import ALNUM, LOWER, chunks, span_hashes, word_spans

WORD = re.compile(r"[^\x00-\x2F\x3A-\x60\x7B-\x7F]+")
OTHER = 0
MOST_FREE_WORDS = 40


@dataclass(frozen=True)
class Template:
    label: str
    markup: str
    base: bool = False


#: The base phrases and their labels.
BASE = (
    Template("mit", "under the mit license", True),
    Template("apache-2", "apache license version 2", True),
    Template("cc-by-nc", "cc by nc", True),
)

_THE_TERMS = '<<beginOptional>>the terms of<<endOptional>>'
_AS_IS = 'provided <<beginOptional>>by <<var;name="provider";match=".{1,6}">><<endOptional>> as is'
_GIVEN = '<<var;name="verb";match="released|licensed|distributed|available|provided|published">> under'

TEMPLATES = (
    Template("mit", f'{_GIVEN} {_THE_TERMS} the mit <<beginOptional>>x11<<endOptional>> <<var;name="spelling";match="license|licence">>'),
    Template("mit", 'permission is hereby granted free of charge to any person obtaining a copy of this software and associated documentation files <<var;name="quoted";match=".{0,3}">> to deal in the software without restriction'),
    Template("apache-2", f'{_GIVEN} {_THE_TERMS} the apache <<var;name="spelling";match="license|licence">> <<beginOptional>>version<<endOptional>> 2 <<beginOptional>>0<<endOptional>>'),
    Template("cc-by-nc", f'{_GIVEN} <<beginOptional>>the<<endOptional>> <<beginOptional>>creative commons<<endOptional>> cc by nc <<var;name="kind";match="sa|nd|.{{0,0}}">> <<var;name="version";match="4 0|3 0|2 0|2 5">>'),
    Template("gpl-3", f'{_GIVEN} {_THE_TERMS} the gnu general public <<var;name="spelling";match="license|licence">> <<beginOptional>>as published by the free software foundation either<<endOptional>> version 3'),
    Template("gpl-2", f'{_GIVEN} {_THE_TERMS} the gnu general public <<var;name="spelling";match="license|licence">> <<beginOptional>>as published by the free software foundation either<<endOptional>> version 2'),
    Template("bsd", 'redistribution and use in source and binary forms with or without modification are permitted provided that the following conditions are met'),
    # whole licences, by their public wording
    Template(
        "mit",
        "permission is hereby granted free of charge to any person obtaining a copy of this software and associated documentation files "
        '<<var;name="quoted";match=".{0,3}">> to deal in the software without restriction including without limitation the rights to use copy '
        "modify merge publish distribute sublicense and or sell copies of the software and to permit persons to whom the software is furnished "
        "to do so subject to the following conditions the above copyright notice and this permission notice "
        "<<beginOptional>>including the next paragraph<<endOptional>> shall be included in all copies or substantial portions of the software "
        f"the software is {_AS_IS} without warranty of any kind express or implied including but not limited to the warranties of "
        "merchantability fitness for a particular purpose and noninfringement in no event shall the "
        '<<var;name="holder";match=".{1,6}">> be liable for any claim damages or other liability whether in an action of contract tort or '
        "otherwise arising from out of or in connection with the software or the use or other dealings in the software",
    ),
    Template(
        "isc",
        'permission to use copy modify <<var;name="joined";match="and or|and">> distribute this software for any purpose with or without fee is '
        "hereby granted provided that the above copyright notice and this permission notice appear in all copies",
    ),
    Template(
        "bsd",
        "redistribution and use in source and binary forms with or without modification are permitted provided that the following conditions are met "
        '<<var;name="number";match=".{0,1}">> redistributions of source code must retain the above copyright notice this list of conditions and the '
        'following disclaimer <<var;name="number";match=".{0,1}">> redistributions in binary form must reproduce the above copyright notice this '
        "list of conditions and the following disclaimer in the documentation and or other materials provided with the distribution",
    ),
    Template(
        "zlib",
        f"this software is {_AS_IS} without any express or implied warranty in no event will the authors be held liable for any damages "
        "arising from the use of this software permission is granted to anyone to use this software for any purpose including commercial "
        "applications and to alter it and redistribute it freely subject to the following restrictions",
    ),
    Template("mpl-2", 'subject to the terms of the mozilla public <<var;name="spelling";match="license|licence">> v 2 0'),
    Template("copyright", 'copyright <<beginOptional>>c<<endOptional>> <<var;name="years and holder";match=".{1,8}">> all rights reserved'),
)


def words_of(text: str) -> list[str]:
    return WORD.findall("".join(chr(ord(c) + 32) if "A" <= c <= "Z" else c for c in text))


# a parsed template is a list of parts: a word, ("any", least, most), or ("one of", [parts, ...])


def parse(markup: str) -> list:
    """The parts of a template; raises ValueError for unbalanced or unknown tags."""
    stack: list[list] = [[]]
    for tag, text in re.findall(r"<<(.*?)>>|([^<]+|<)", markup, re.S):
        if text:
            stack[-1] += words_of(text)
        elif tag == "beginOptional":
            stack.append([])
        elif tag == "endOptional" and len(stack) > 1:
            inner = stack.pop()
            stack[-1].append(("one of", [inner, []]))
        elif tag.startswith("var;") and (m := re.search(r'match="([^"]*)"', tag)):
            choices = [_choice(x) for x in m[1].split("|")]
            stack[-1] += choices[0] if len(choices) == 1 else [("one of", choices)]
        else:
            raise ValueError(f"unknown or unbalanced tag <<{tag}>>")
    if len(stack) > 1:
        raise ValueError("an optional region is not closed")
    return stack[0]


def _choice(pattern: str) -> list:
    if m := re.fullmatch(r"\.\{(\d+),(\d+)\}", pattern.strip()):
        least, most = int(m[1]), int(m[2])
        if not least <= most <= MOST_FREE_WORDS:
            raise ValueError(f"a free region takes at most {MOST_FREE_WORDS} words, at least its minimum")
        return [("any", least, most)] if most else []
    if not re.fullmatch(r"[\w\s.'-]+", pattern):
        raise ValueError(f"match={pattern!r} is neither words nor .{{m,n}}")
    return words_of(pattern)


@dataclass
class _Nfa:
    moves: list = field(default_factory=list)
    skips: list = field(default_factory=list)
    accepts: dict[int, int] = field(default_factory=dict)

    def state(self) -> int:
        self.moves.append([])
        self.skips.append([])
        return len(self.moves) - 1

    def thread(self, at: int, parts: list, ids: dict[str, int]) -> int:
        for p in parts:
            if isinstance(p, str):
                to = self.state()
                self.moves[at].append((ids[p], to))
            elif p[0] == "any":
                to, x = self.state(), at
                for k in range(p[2]):
                    if k >= p[1]:
                        self.skips[x].append(to)
                    y = self.state()
                    self.moves[x].append((None, y))
                    x = y
                self.skips[x].append(to)
            else:
                to = self.state()
                for choice in p[1]:
                    self.skips[self.thread(at, choice, ids)].append(to)
            at = to
        return at


class Automaton:
    """All templates in one deterministic automaton, its states made as texts need them."""

    def __init__(self, templates: tuple[Template, ...]):
        parsed = [parse(t.markup) for t in templates]
        vocabulary = sorted({w for parts in parsed for w in _words_in(parts)})
        self.templates, self.words = templates, vocabulary
        self.ids = {w: k + 1 for k, w in enumerate(vocabulary)}
        self._nfa = _Nfa()
        begin = self._nfa.state()
        for k, parts in enumerate(parsed):
            head = self._nfa.state()
            self._nfa.skips[begin].append(head)
            if not parts:
                raise ValueError("a template needs mandatory wording")
            self._nfa.accepts[self._nfa.thread(head, parts, self.ids)] = k
        self._sets: list[frozenset] = []
        self._number: dict[frozenset, int] = {}
        self._next: list[dict[int, int]] = []
        self.accepted: list[tuple[int, ...]] = []
        self.start = self._intern({begin})
        if self.accepted[self.start]:
            raise ValueError("a template needs mandatory wording")
        flat = np.frombuffer(" ".join(vocabulary).encode(), np.uint8)
        starts, ends, _ = word_spans(flat, np.array([0, len(flat)]), np.frombuffer(bytes([b != 32 for b in range(256)]), bool))
        hashes = span_hashes(flat, starts, ends)
        order = np.argsort(hashes)
        self.hashes, self.hash_ids = hashes[order], (np.arange(len(vocabulary)) + 1)[order]
        self._maybe = np.zeros(1 << 16, bool)
        self._maybe[hashes >> np.uint64(48)] = True
        first = {t for t in range(len(vocabulary) + 1) if self.step(self.start, t) >= 0}
        self.pairs = np.zeros((len(vocabulary) + 1,) * 2, bool)
        for t in first:
            s = self.step(self.start, t)
            self.pairs[t] = True if self.accepted[s] else [self.step(s, u) >= 0 for u in range(len(vocabulary) + 1)]

    def _intern(self, states: set[int]) -> int:
        todo, full = list(states), set(states)
        while todo:
            new = set(self._nfa.skips[todo.pop()]) - full
            full |= new
            todo += new
        if (key := frozenset(full)) not in self._number:
            self._number[key] = len(self._sets)
            self._sets.append(key)
            self._next.append({})
            self.accepted.append(tuple(sorted({self._nfa.accepts[s] for s in full if s in self._nfa.accepts})))
        return self._number[key]

    def step(self, state: int, token: int) -> int:
        """The state after ``token``, -1 if no template goes on."""
        if (to := self._next[state].get(token)) is None:
            into = {y for x in self._sets[state] for want, y in self._nfa.moves[x] if want is None or want == token}
            to = self._next[state][token] = self._intern(into) if into else -1
        return to

    def tokens(self, hashes: np.ndarray) -> np.ndarray:
        """Vocabulary numbers of words by their hashes, OTHER for all the rest."""
        out = np.zeros(len(hashes), np.int64)
        near = np.flatnonzero(self._maybe[hashes >> np.uint64(48)])
        at = np.minimum(np.searchsorted(self.hashes, hashes[near]), len(self.hashes) - 1)
        good = self.hashes[at] == hashes[near]
        out[near[good]] = self.hash_ids[at[good]]
        return out

    def matches(self, tokens: np.ndarray) -> Iterator[tuple[int, int, int]]:
        """(template, start, end) for every start and template, each with its longest wording."""
        if not len(tokens):
            return
        after = np.append(tokens[1:], OTHER)
        for i in np.flatnonzero(self.pairs[tokens, after]).tolist():
            state, best, j = self.start, {}, i
            while j < len(tokens) and (state := self.step(state, int(tokens[j]))) >= 0:
                j += 1
                for k in self.accepted[state]:
                    best[k] = j
            yield from ((k, i, end) for k, end in best.items())


def _words_in(parts: list) -> Iterator[str]:
    for p in parts:
        if isinstance(p, str):
            yield p
        elif p[0] == "one of":
            for choice in p[1]:
                yield from _words_in(choice)


def scan_licenses(docs: DataFrame, templates: tuple[Template, ...] = BASE + TEMPLATES, id_col: str = "doc_id", text_col: str = "text") -> DataFrame:
    """doc_id, n_words and matches (array of label, template, base, start, end in words) of every document.

    A-Z are lower-cased; words are runs of digits, letters and non-ASCII characters.  Every start at which a template's
    mandatory wording stands gives one match, with the longest reading of its optional and replaceable regions; matches of
    different templates may overlap.  They are sorted by start, end and template.  Null and empty texts have no words and no
    matches; a null id stays null; repeated rows are scanned each.  Texts are read whole, about a megabyte at a time.
    """
    auto = Automaton(templates)
    item = pa.struct([("label", pa.string()), ("template", pa.int32()), ("base", pa.bool_()), ("start", pa.int64()), ("end", pa.int64())])

    def scan(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        for batch in batches:
            found, n_words = [[] for _ in range(batch.num_rows)], np.zeros(batch.num_rows, np.int64)
            for first, last, data, offsets in chunks(batch.column(1)):
                data = LOWER[data]
                starts, ends, text = word_spans(data, offsets, ALNUM)
                n_words[first:last] = np.bincount(text, minlength=last - first)
                head = np.concatenate([[0], np.cumsum(n_words[first:last])])
                tokens = auto.tokens(span_hashes(data, starts, ends))
                # a text without two words of the vocabulary in a row cannot start a template
                warm = np.unique(text[np.flatnonzero(auto.pairs[tokens, np.append(tokens[1:], OTHER)])]) if len(tokens) else []
                for t in warm:
                    lo, hi = head[t], head[t + 1]
                    own = tokens[lo:hi].copy()
                    for k in np.flatnonzero(own):  # equal hashes are checked against the bytes
                        if bytes(data[starts[lo + k] : ends[lo + k]]).decode() != auto.words[own[k] - 1]:
                            own[k] = OTHER
                    found[first + t] = [
                        {"label": templates[k].label, "template": k, "base": templates[k].base, "start": i, "end": j}
                        for k, i, j in sorted(auto.matches(own), key=lambda m: (m[1], m[2], m[0]))
                    ]
            yield pa.record_batch([batch.column(0), pa.array(n_words), pa.array(found, pa.list_(item))], names=["doc_id", "n_words", "matches"])

    schema = "doc_id long, n_words long, matches array<struct<label:string,template:int,base:boolean,start:long,end:long>>"
    return docs.select(F.col(id_col).cast("long").alias("doc_id"), F.col(text_col).cast("string").alias("text")).mapInArrow(scan, schema)


def op1_license_scan(spark: SparkSession, sf_dir: str) -> DataFrame:
    """The columns asked for; score is 1 where a template with its verb fits, 0.5 where only a base phrase stands, else 0."""
    found = scan_licenses(spark.read.parquet(f"{sf_dir}/documents.parquet"))
    base = F.filter("matches", lambda m: m["base"])
    names = lambda ms: F.array_join(F.array_sort(F.array_distinct(F.transform(ms, lambda m: m["label"]))), ",")
    spots = F.transform(base, lambda m: m["start"])
    return found.select(
        "doc_id", "n_words", F.size(base).cast("long").alias("n_base"), F.array_min(spots).alias("first_word"), F.array_max(spots).alias("last_word"),
        names(base).alias("base_labels"), names(F.col("matches")).alias("labels"),
        F.when(F.exists("matches", lambda m: ~m["base"]), 1.0).when(F.size("matches") > 0, 0.5).otherwise(0.0).alias("score"),
    )


def _regex(parts: list) -> str:
    """The same language over words that each end in one space, for the SQL twin."""
    out = ""
    for p in parts:
        if isinstance(p, str):
            out += p + " "
        elif p[0] == "any":
            out += f"(?:[^ ]+ ){{{p[1]},{p[2]}}}"
        else:
            out += "(?:" + "|".join(_regex(c) for c in p[1]) + ")"
    return out


def _sql() -> str:
    spot = lambda t: f"list_filter(range(n_words), lambda i: w[i + 1 : i + {len(words_of(t.markup))}] = {words_of(t.markup)!r})"
    has = lambda t: f"CASE WHEN regexp_matches(line, ' {_regex(parse(t.markup))}') THEN '{t.label}' END"
    base_has = ", ".join(f"CASE WHEN len({spot(t)}) > 0 THEN '{t.label}' END" for t in BASE)
    joined = lambda x: f"coalesce(array_to_string(list_sort(list_distinct(list_filter({x}, lambda v: v IS NOT NULL))), ','), '')"
    return f"""
WITH cut AS (SELECT doc_id, regexp_extract_all(translate(coalesce(text, ''), 'ABCDEFGHIJKLMNOPQRSTUVWXYZ', 'abcdefghijklmnopqrstuvwxyz'),
    '[^\\x00-\\x2F\\x3A-\\x60\\x7B-\\x7F]+') AS w FROM documents),
lines AS (SELECT doc_id, w, len(w)::BIGINT AS n_words, ' ' || array_to_string(w, ' ') || ' ' AS line FROM cut),
marked AS (SELECT *, list_concat({", ".join(spot(t) for t in BASE)}) AS spots, [{base_has}] AS own, [{", ".join(has(t) for t in TEMPLATES)}] AS more FROM lines)
SELECT doc_id, n_words, len(spots)::BIGINT AS n_base, list_min(spots) AS first_word, list_max(spots) AS last_word,
  {joined("own")} AS base_labels, {joined("list_concat(own, more)")} AS labels,
  CASE WHEN len(list_filter(more, lambda v: v IS NOT NULL)) > 0 THEN 1.0::DOUBLE WHEN len(spots) > 0 THEN 0.5::DOUBLE ELSE 0.0::DOUBLE END AS score
FROM marked
"""


OP1_SQL = _sql()
