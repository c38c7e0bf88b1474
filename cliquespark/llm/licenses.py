"""License scans by ordered signature rules.

A rule is a label and a regular expression over the lower-cased bytes of a text.  Rules stand in order of priority: tags, sentences of license
texts, names with versions, names, abbreviations.  Each rule's keywords come from its own forms: every form begins a word with one of them.
A scan first looks which keywords the text holds; only rules with a keyword there are run.  Detections are then resolved: one that lies inside the
interval of a detection of higher priority is suppressed.  What stands is the text's set of labels.

Besides, base phrases are counted by their words: a phrase stands wherever its words do so consecutively, whatever lies between them; they
are never suppressed.

Defined results: null is the empty text (no words, no labels, score 0); texts are scanned whole, whatever their length; ties (equal spans of
equal priority) keep the earlier rule; repeated rows are equal; an empty table gives no rows; other columns are not read.
"""

from __future__ import annotations

import re
from bisect import bisect_right
from collections.abc import Iterator
from dataclasses import dataclass
from itertools import accumulate

import numpy as np
import pyarrow as pa
from pyspark.sql import DataFrame, SparkSession

from . import common as C
from .ngram_join import LOWER

# The base phrases and their labels.
BASE = (("cc by", "cc-by"), ("general public license", "gpl"), ("all rights reserved", "reserved"))

# License families as (label, name as a regex, versions); a gap in a name is any run of non-words.
VERSIONED = (
    ("gpl", "(?:gnu )?general public licen[cs]e", ("1", "2", "3")),
    ("lgpl", "(?:gnu )?(?:lesser|library) general public licen[cs]e", ("2", "2.1", "3")),
    ("agpl", "(?:gnu )?affero general public licen[cs]e", ("1", "3")),
    ("gfdl", "(?:gnu )?free documentation licen[cs]e", ("1.1", "1.2", "1.3")),
    ("apache", "apache(?: software)? licen[cs]e", ("1.0", "1.1", "2.0")),
    ("mpl", "mozilla public licen[cs]e", ("1.0", "1.1", "2.0")),
    ("epl", "eclipse public licen[cs]e", ("1.0", "2.0")),
    ("eupl", "european union public licen[cs]e", ("1.0", "1.1", "1.2")),
    ("cddl", "common development and distribution licen[cs]e", ("1.0", "1.1")),
    ("cpl", "common public licen[cs]e", ("1.0",)),
    ("ipl", "ibm public licen[cs]e", ("1.0",)),
    ("artistic", "artistic licen[cs]e", ("1.0", "2.0")),
    ("afl", "academic free licen[cs]e", ("1.1", "1.2", "2.0", "2.1", "3.0")),
    ("osl", "open software licen[cs]e", ("1.0", "2.0", "2.1", "3.0")),
    ("ofl", "(?:sil )?open font licen[cs]e", ("1.0", "1.1")),
    ("php", "php licen[cs]e", ("3.0", "3.01")),
    ("python", "python(?: software foundation)? licen[cs]e", ("2.0", "2.0.1")),
    ("zpl", "zope public licen[cs]e", ("1.1", "2.0", "2.1")),
    ("bsl", "boost software licen[cs]e", ("1.0",)),
    ("busl", "business source licen[cs]e", ("1.1",)),
    ("odbl", "open database licen[cs]e", ("1.0",)),
    ("odc-by", "open data commons attribution licen[cs]e", ("1.0",)),
    ("cecill", "cecill(?: free software licen[cs]e)?(?: agreement)?", ("1.0", "1.1", "2.0", "2.1")),
    ("ms-pl", "microsoft public licen[cs]e", ("1.0",)),
    ("ms-rl", "microsoft reciprocal licen[cs]e", ("1.0",)),
    ("lppl", "latex project public licen[cs]e", ("1.0", "1.1", "1.2", "1.3a", "1.3c")),
    ("rpl", "reciprocal public licen[cs]e", ("1.1", "1.5")),
    ("sspl", "server side public licen[cs]e", ("1",)),
    ("apsl", "apple public source licen[cs]e", ("1.0", "1.1", "1.2", "2.0")),
    ("ecl", "educational community licen[cs]e", ("1.0", "2.0")),
    ("nposl", "non profit open software licen[cs]e", ("3.0",)),
    ("oldap", "openldap public licen[cs]e", ("2.0", "2.4", "2.7", "2.8")),
)
SHORT = ("gpl", "lgpl", "agpl", "gfdl", "mpl", "epl", "eupl", "cddl", "lppl", "odbl", "sspl", "apsl", "cecill")
PLAIN = (
    ("mit", "(?:released|licensed|distributed|available) under(?: the)?(?: terms of the)? mit(?: x11)? licen[cs]e"),
    ("mit", "mit licen[cs]e"),
    ("mit", "permission is hereby granted free of charge to any person obtaining a copy"),
    ("isc", "permission to use copy modify and or distribute this software for any purpose"),
    ("isc", "isc licen[cs]e"),
    ("bsd", "bsd(?: style)? licen[cs]e"),
    ("bsd-2-clause", "(?:bsd 2 clause|simplified bsd)(?: licen[cs]e)?"),
    ("bsd-2-clause", "freebsd(?: licen[cs]e)?"),
    ("bsd-3-clause", "(?:bsd 3 clause|new bsd|modified bsd|revised bsd)(?: licen[cs]e)?"),
    ("bsd-4-clause", "(?:bsd 4 clause|original bsd)(?: licen[cs]e)?"),
    ("bsd", "redistribution and use in source and binary forms with or without modification are permitted"),
    ("zlib", "zlib(?: libpng)? licen[cs]e"),
    ("zlib", "this software is provided as is without any express or implied warranty in no event"),
    ("unlicense", "unlicense"),
    ("wtfpl", "wtfpl"),
    ("public-domain", "(?:released |dedicated |placed )?(?:in|into|to) the public domain"),
    ("cc0", "cc0(?: 1 0)?(?: universal)?"),
    ("proprietary", "proprietary and confidential"),
    ("proprietary", "no part of this (?:publication|book|work) may be reproduced"),
    ("reserved", "all rights reserved"),
    ("copyright", "copyright(?: c)? (?:19|20)[0-9][0-9]"),
    ("perl", "(?:under )?the same terms as perl(?: itself)?"),
    ("beerware", "beer ?ware licen[cs]e"),
    ("json", "shall be used for good not evil"),
    ("openssl", "openssl licen[cs]e"),
    ("vim", "vim licen[cs]e"),
    ("ruby", "ruby licen[cs]e"),
    ("postgresql", "postgresql licen[cs]e"),
    ("ncsa", "(?:university of illinois )?ncsa(?: open source)? licen[cs]e"),
    ("x11", "x11 licen[cs]e"),
    ("w3c", "w3c software(?: notice and)? licen[cs]e"),
    ("unicode", "unicode licen[cs]e agreement"),
    ("upl", "universal permissive licen[cs]e"),
)
# Sentences of license texts and of the notices that go with them.
TEXTS = (
    ("mit", "permission is hereby granted free of charge to any person obtaining a copy of this software and associated documentation files"),
    ("mit", "the above copyright notice and this permission notice shall be included in all copies or substantial portions of the software"),
    ("isc", "permission to use copy modify and or distribute this software for any purpose with or without fee is hereby granted"),
    ("bsd-2-clause", "the views and conclusions contained in the software and documentation are those of the authors"),
    ("bsd-3-clause", "neither the names? of (?:the )?[a-z ]+ nor the names of (?:its|their|any) contributors may be used"),
    ("bsd-4-clause", "all advertising materials mentioning features or use of this software must display the following acknowledge?ment"),
    ("bsd", "redistributions of source code must retain the above copyright notice"),
    ("bsd", "redistributions in binary form must reproduce the above copyright notice"),
    ("apache-2.0", "licensed under the apache license version 2 0 the license you may not use this file except in compliance with the license"),
    ("apache-2.0", "unless required by applicable law or agreed to in writing software distributed under the license is distributed on an as is basis"),
    ("apache-1.1", "this product includes software developed by the apache software foundation"),
    ("gpl-2.0", "under the terms of the gnu general public license as published by the free software foundation either version 2"),
    ("gpl-2.0", "under the terms of the gnu general public license version 2(?: only)? as published by the free software foundation"),
    ("gpl-3.0", "under the terms of the gnu general public license as published by the free software foundation either version 3"),
    ("lgpl-2.1", "under the terms of the gnu lesser general public license as published by the free software foundation either version 2 1"),
    ("lgpl-3.0", "under the terms of the gnu lesser general public license as published by the free software foundation either version 3"),
    ("agpl-3.0", "under the terms of the gnu affero general public license as published by the free software foundation either version 3"),
    ("gfdl", "permission is granted to copy distribute and or modify this document under the terms of the gnu free documentation license"),
    ("mpl-2.0", "this source code form is subject to the terms of the mozilla public license v 2 0"),
    ("mpl-1.1", "the contents of this file are subject to the mozilla public license version 1 1"),
    ("epl-1.0", "made available under the terms of the eclipse public license v1 0"),
    ("epl-2.0", "made available under the terms of the eclipse public license v? ?2 0"),
    ("cddl", "the contents of this file are subject to the terms of the common development and distribution license"),
    ("bsl-1.0", "permission is hereby granted free of charge to any person or organization obtaining a copy of the software and accompanying documentation"),
    ("zlib", "altered source versions must be plainly marked as such and must not be misrepresented as being the original software"),
    ("unlicense", "this is free and unencumbered software released into the public domain"),
    ("cc0-1.0", "to the extent possible under law [a-z ]+ waived all copyright and related or neighboring rights"),
    ("wtfpl", "do what the fuck you want to public license"),
    ("artistic-1.0", "the intent of this document is to state the conditions under which a package may be copied"),
    ("ofl-1.1", "this font software is licensed under the sil open font license version 1 1"),
    ("python", "this license agreement is between the python software foundation"),
    ("openssl", "this product includes software developed by the openssl project"),
    ("postgresql", "permission to use copy modify and distribute this software and its documentation for any purpose without fee and without a written agreement"),
    ("ncsa", "permission is hereby granted free of charge to any person obtaining a copy of this software and associated documentation files the software to deal with the software"),
    ("x11", "except as contained in this notice the name of the x consortium shall not be used in advertising"),
    ("json", "the software shall be used for good not evil"),
    ("curl", "permission to use copy modify and distribute this software for any purpose with or without fee is hereby granted provided that the above copyright notice"),
    ("lppl", "this work may be distributed and or modified under the conditions of the latex project public license"),
    ("sspl-1", "under the terms of the server side public license version 1 as published by mongodb"),
    ("busl-1.1", "the licensor hereby grants you the right to copy modify create derivative works redistribute and make non production use of the licensed work"),
)
# Identifiers of licenses without versions, or of single versions, as tags name them.
IDENTIFIERS = ("mit", "mit-0", "isc", "0bsd", "bsd-2-clause", "bsd-3-clause", "bsd-4-clause", "bsd-3-clause-clear", "zlib", "libpng", "unlicense", "wtfpl", "cc0-1.0", "ncsa", "x11", "postgresql", "openssl", "vim", "ruby", "json",
               "curl", "ftl", "hpnd", "ijg", "icu", "intel", "w3c", "xnet", "beerware", "blueoak-1.0.0", "bsl-1.0", "upl-1.0", "unicode-dfs-2016", "psf-2.0", "mulanpsl-2.0", "elastic-2.0", "polyform-noncommercial-1.0.0", "tcl", "sleepycat", "naumen")
CC_PARTS = (("by-nc-nd", "by nc nd", "attribution noncommercial noderiv(?:ative)?s"), ("by-nc-sa", "by nc sa", "attribution noncommercial sharealike"),
            ("by-nc", "by nc", "attribution noncommercial"), ("by-nd", "by nd", "attribution noderiv(?:ative)?s"), ("by-sa", "by sa", "attribution sharealike"), ("by", "by", "attribution"))
CC_VERSIONS = ("1.0", "2.0", "2.5", "3.0", "4.0")
#: How much each kind of rule says, from a full statement with version to a bare mention.
SURE = {"tag": 1.0, "text": 1.0, "version": 0.95, "name": 0.8, "short": 0.6}
BASE_SURE = 0.5

_WORD, _GAP = rb"0-9a-z\x80-\xff", rb"[^0-9a-z\x80-\xff]+"


#: A version number ends where no further number hangs on it: 1 is not the version of 1.1.
NOT_ON = r"(?!\.[0-9])"


@dataclass(frozen=True)
class Rule:
    label: str
    keywords: tuple[bytes, ...]
    pattern: re.Pattern
    sure: float


def _regex(words: str) -> re.Pattern:
    """A space is a gap, " ?" a gap that may be missing; "[a-z ]+" stands for some words."""
    gaps = words.encode().replace(b"[a-z ]+", b"[^.;]{1,80}?").replace(b" ?", b"(?:" + _GAP + b")?").replace(b" ", _GAP)
    return re.compile(rb"(?<![" + _WORD + rb"])(?:" + gaps + rb")(?![" + _WORD + rb"])")


def forms(words: str) -> list[str]:
    """All texts that a rule's words stand for; "~" where a gap may be missing, "#" for what is not spelt out."""
    words = words.replace(NOT_ON, "").replace(" ?", "~").replace("[a-z ]+", "#").replace("[0-9]", "#").replace("[cs]", "(?:c|s)")
    token = re.compile(r"\(\?:|\)\??|\||.\??")

    def branches(at: int) -> tuple[list[str], int]:
        """The forms from `at` to the end of the group, and where that is."""
        done, now = [], [""]
        while at < len(words):
            t = token.match(words, at).group()
            at += len(t)
            if t == "(?:":
                inner, at = branches(at)
                closing = token.match(words, at).group()
                at += len(closing)
                now = [a + b for a in now for b in (["", *inner] if closing.endswith("?") else inner)]
            elif t.startswith(")"):
                at -= len(t)
                break
            elif t == "|":
                done, now = done + now, [""]
            else:
                now = [a + b for a in now for b in (["", t[0]] if len(t) > 1 else [t])]
        return done + now, at

    return branches(0)[0]


#: Words that say too little to look for where a rule has others.
COMMON = {"license", "licence", "public", "general", "software", "version", "this", "that", "with", "under", "terms", "free", "copy", "without", "permission", "copyright", "above", "notice",
          "by", "nc", "nd", "sa", "what", "want", "you", "same", "shall"}


def keywords_of(words: str) -> tuple[bytes, ...]:
    """Beginnings of words such that each form of the rule has one: the rarest-looking word that most forms share, then on with the others."""
    left = [{begin for w in form.split() if (begin := w.split("~")[0]) and "#" not in begin} for form in forms(words)]
    chosen = []
    while left:
        count: dict[str, int] = {}
        for own in left:
            for w in own:
                count[w] = count.get(w, 0) + 1
        best = max(count, key=lambda w: (count[w], w not in COMMON and not w[0].isdigit(), len(w), w))
        chosen.append(best.encode())
        left = [own for own in left if best not in own]
    return tuple(chosen)


def _number(version: str) -> str:
    whole, _, rest = version.partition(".")
    return f"(?:licen[cs]e )?(?:version |v |v)?{whole}" + (f" {rest.replace('.', ' ')}" if rest.strip("0") else "(?: 0)?") + NOT_ON


def rules() -> list[Rule]:
    """All rules in order of priority: tags, sentences, names with versions, names, abbreviations; longer families first."""
    tags, versions, names, shorts = [], [], [], []
    add = lambda to, label, words, kind: to.append(Rule(label, keywords_of(words), _regex(words), SURE[kind]))
    tag = "spdx licen[cs]e identifier "
    for label, name, numbers in sorted(VERSIONED, key=lambda f: -len(f[1])):
        for v in sorted(numbers, key=len, reverse=True):
            full = f"{label}-{v if '.' in v or label in ('sspl',) else v + '.0'}"
            plain = label.replace("-", " ")
            add(tags, full, f"{tag}{plain} {v.replace('.', ' ')}(?: 0)?{NOT_ON}(?: only| or later)?", "tag")
            add(versions, full, f"{name} {_number(v)}(?: or(?: at your option)? any later version| or later| only)?", "version")
            if label in SHORT:
                add(shorts, full, f"{label} ?{_number(v)}(?: or later| only)?", "short")
        add(names, label, name, "name")
    for part, code, name in CC_PARTS:
        for v in CC_VERSIONS:
            number = v.replace(".", " ")
            add(tags, f"cc-{part}-{v}", f"{tag}cc {code} {number}", "tag")
            add(versions, f"cc-{part}-{v}", f"cc {code} {number}", "version")
            add(versions, f"cc-{part}-{v}", f"creative commons {name} {number}", "version")
        add(names, f"cc-{part}", f"cc {code}", "name")
        add(names, f"cc-{part}", f"creative commons {name}", "name")
    for name in sorted(IDENTIFIERS, key=len, reverse=True):
        add(tags, name, tag + re.sub("[-.]", " ", name), "tag")
    for label, words in PLAIN:
        add(names, label, words, "name")
    texts = [Rule(label, keywords_of(words), _regex(words), SURE["text"]) for label, words in sorted(TEXTS, key=lambda t: -len(t[1]))]
    return [*tags, *texts, *versions, *names, *shorts]


RULES = rules()
_BASE = [(label, _regex(phrase), phrase.split()[-2 if phrase.startswith("all") else 0].encode()) for phrase, label in BASE]
_BY_KEYWORD: dict[bytes, list[int]] = {}
for _k, _r in enumerate(RULES):
    for _w in _r.keywords:
        _BY_KEYWORD.setdefault(_w, []).append(_k)
_ALL_KEYWORDS = {*_BY_KEYWORD, *(k for *_, k in _BASE)}
#: Prefilter: all keywords in one pass, the longest that begins a word; it stands for those that it begins with, too.
_KEYWORDS = re.compile(rb"(?<![" + _WORD + rb"])(?:" + b"|".join(sorted(_ALL_KEYWORDS, reverse=True)) + rb")")
_BEGINS = {k: [w for w in _ALL_KEYWORDS if k.startswith(w)] for k in _ALL_KEYWORDS}


def found_keywords(low: bytes) -> set[bytes]:
    return {w for k in set(_KEYWORDS.findall(low)) for w in _BEGINS[k]}


def candidates(found: set[bytes]) -> list[int]:
    """Rules with a keyword among those found, in order of priority."""
    return sorted({k for word in found for k in _BY_KEYWORD.get(word, ())})


def base_candidates(found: set[bytes]) -> list[tuple[str, re.Pattern, bytes]]:
    return [b for b in _BASE if b[2] in found]


_WORDS = np.zeros(256, bool)
_WORDS[[*range(0x30, 0x3A), *range(0x61, 0x7B), *range(0x80, 0x100)]] = True
_CLASS = bytes(_WORDS.astype(np.uint8))


def detections(low: bytes, found: set[bytes]) -> list[tuple[int, int, int]]:
    """(rule, start, end) of what stands after suppression, in order of priority."""
    kept: list[tuple[int, int, int]] = []
    for k in candidates(found):
        new = [m.span() for m in RULES[k].pattern.finditer(low)]
        if not new:
            continue
        # matches of one rule are disjoint: only those of rules before it can contain them
        order = sorted((a, b) for _, a, b in kept)
        starts, reach = [a for a, _ in order], list(accumulate((b for _, b in order), max))
        for s, e in new:
            at = bisect_right(starts, s)
            if not at or reach[at - 1] < e:
                kept.append((k, s, e))
    return kept


@dataclass(frozen=True)
class Scan:
    words: int
    base: list[tuple[int, str]]  # (first word, label) of each place
    spans: list[tuple[int, int, int]]

    @property
    def labels(self) -> list[str]:
        return sorted({label for _, label in self.base} | {RULES[k].label for k, *_ in self.spans})

    @property
    def score(self) -> float:
        return max([BASE_SURE * bool(self.base), *(RULES[k].sure for k, *_ in self.spans)])


def scan(text: bytes) -> Scan:
    low = text.translate(LOWER)
    kind = np.frombuffer(low.translate(_CLASS), np.uint8)
    starts = int(kind[0]) + int(np.count_nonzero(kind[1:] > kind[:-1])) if len(kind) else 0
    found = found_keywords(low)
    base = [(m.start(), label) for label, pattern, _ in base_candidates(found) for m in pattern.finditer(low)]
    if base:
        begins = np.flatnonzero(np.diff(kind, prepend=np.uint8(0)) == 1)
        base = [(int(np.searchsorted(begins, at)), label) for at, label in base]
    return Scan(starts, base, detections(low, found))


_OUT = pa.schema([("doc_id", pa.int64()), ("n_words", pa.int64()), ("n_base", pa.int64()), ("first_word", pa.int64()), ("last_word", pa.int64()), ("base_labels", pa.string()), ("labels", pa.string()), ("score", pa.float64()), ("spans", pa.string())])


def scanned(docs: DataFrame) -> DataFrame:
    """One row per document: word count, base places, labels, score, and the standing spans as label:start-end in UTF-8 bytes."""

    def work(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        for b in batches:
            found = [scan(t or b"") for t in b.column("text").cast(pa.binary()).to_pylist()]
            at = [[w for w, _ in f.base] for f in found]
            yield C.batch_of(
                _OUT, doc_id=b.column("doc_id"), n_words=[f.words for f in found], n_base=[len(w) for w in at], first_word=[min(w, default=None) for w in at], last_word=[max(w, default=None) for w in at],
                base_labels=[",".join(sorted({x for _, x in f.base})) for f in found], labels=[",".join(f.labels) for f in found], score=[f.score for f in found],
                spans=[",".join(f"{RULES[k].label}:{s}-{e}" for k, s, e in sorted(f.spans, key=lambda x: x[1:])) for f in found])

    return docs.select("doc_id", "text").mapInArrow(C.lean(work), "doc_id long, n_words long, n_base long, first_word long, last_word long, base_labels string, labels string, score double, spans string")


def op4_license_rules(spark: SparkSession, sf_dir: str) -> DataFrame:
    return scanned(C.read_table(spark, sf_dir, "documents", "doc_id", "text"))
