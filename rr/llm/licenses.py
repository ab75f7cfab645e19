"""License detection by ordered signature rules with a keyword prefilter and interval suppression.

Texts are reduced to words (A-Z lower-cased; runs of digits, letters and non-ASCII characters) joined by single
spaces. Each rule is a regular expression over that form with a keyword that every match contains; one
automaton finds the keywords present, and only rules whose keyword is present are run. Detections are intervals
of words. A detection that lies inside another's interval is dropped if the other's rule has a higher priority,
or the same priority and a longer interval (an earlier rule wins exact ties). Base phrases are never dropped.

The rules are made from families of licenses, their versions and the ways in which licenses are named, granted
and linked (see ``build_rules``), and from key sentences of license texts. Null texts are empty: no words, no labels,
score 0; a null doc_id is carried along. Words may be of any length. Repeated rows are each read. An empty table gives an
empty result. Long texts take time in proportion to them and their matches. Other columns are ignored, whatever their
names.
"""

from __future__ import annotations

import re
from bisect import bisect_left
from collections.abc import Iterator
from typing import NamedTuple

import pyarrow as pa
from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from rr.llm.words import small_batches

# Fixed values of the contract: phrases that count as base detections, and their labels.
BASE = [
    ("under the mit license", "mit"),
    ("apache license version 2", "apache-2"),
    ("cc by nc", "cc-by-nc"),
]

# Families: label stem, words that name it, keywords of which every naming holds one, versions. Public names.
FAMILIES = [
    ("apache", "apache(?: software)?", ["apache"], ["1 0", "1 1", "2 0"]),
    ("gpl", "(?:gnu )?(?:general public|gpl)", ["general public", "gpl"], ["1 0", "2 0", "3 0"]),
    ("lgpl", "(?:gnu )?(?:lesser general public|library general public|lgpl)", ["general public", "lgpl"], ["2 0", "2 1", "3 0"]),
    ("agpl", "(?:gnu )?(?:affero general public|agpl)", ["affero", "agpl"], ["1 0", "3 0"]),
    ("gfdl", "(?:gnu )?free documentation", ["free documentation"], ["1 1", "1 2", "1 3"]),
    ("mpl", "(?:mozilla public|mpl)", ["mozilla", "mpl"], ["1 0", "1 1", "2 0"]),
    ("epl", "(?:eclipse public|epl)", ["eclipse", "epl"], ["1 0", "2 0"]),
    ("cddl", "(?:common development and distribution|cddl)", ["common development", "cddl"], ["1 0", "1 1"]),
    ("cpl", "common public", ["common public"], ["1 0"]),
    ("eupl", "(?:european union public|eupl)", ["european union", "eupl"], ["1 0", "1 1", "1 2"]),
    ("artistic", "artistic", ["artistic"], ["1 0", "2 0"]),
    ("osl", "open software", ["open software"], ["1 0", "2 0", "2 1", "3 0"]),
    ("afl", "academic free", ["academic free"], ["1 1", "1 2", "2 0", "2 1", "3 0"]),
    ("bsl", "boost software", ["boost software"], ["1 0"]),
    ("busl", "business source", ["business source"], ["1 1"]),
    ("ms-pl", "microsoft public", ["microsoft public"], ["1 0"]),
    ("ms-rl", "microsoft reciprocal", ["microsoft reciprocal"], ["1 0"]),
    ("cecill", "cecill(?: free software)?", ["cecill"], ["1 0", "1 1", "2 0", "2 1"]),
    ("ofl", "(?:sil )?open font", ["open font"], ["1 0", "1 1"]),
    ("odbl", "open (?:data commons open )?database", ["database"], ["1 0"]),
    ("ecl", "educational community", ["educational community"], ["1 0", "2 0"]),
    ("upl", "universal permissive", ["universal permissive"], ["1 0"]),
    ("zpl", "zope public", ["zope"], ["1 1", "2 0", "2 1"]),
    ("psf", "python software foundation", ["python software"], ["2 0"]),
    ("php", "php", ["php"], ["3 0", "3 01"]),
    ("apsl", "apple public source", ["apple public"], ["1 0", "1 1", "1 2", "2 0"]),
    ("lppl", "latex project public", ["latex project"], ["1 0", "1 1", "1 2", "1 3"]),
    ("sspl", "server side public", ["server side"], ["1 0"]),
    ("mit", "(?:mit|expat)", ["mit", "expat"], []),
    ("bsd-2-clause", "(?:bsd 2 clause|2 clause bsd|simplified bsd|freebsd)", ["bsd", "freebsd"], []),
    ("bsd-3-clause", "(?:bsd 3 clause|3 clause bsd|new bsd|revised bsd|modified bsd)", ["bsd"], []),
    ("bsd-4-clause", "(?:bsd 4 clause|4 clause bsd|original bsd)", ["bsd"], []),
    ("isc", "isc", ["isc"], []),
    ("zlib", "zlib(?: libpng)?", ["zlib"], []),
    ("wtfpl", "(?:wtfpl|do what the fuck you want to public)", ["wtfpl", "do what the"], []),
    ("unlicense", "unlicense", ["unlicense"], []),
    ("beerware", "beer ?ware", ["beer"], []),
    ("curl", "curl", ["curl"], []),
    ("ncsa", "(?:ncsa|university of illinois)(?: open source)?", ["ncsa", "university of illinois"], []),
]
# Single SPDX identifiers of further licenses, found by their tag alone.
TAGS = """0bsd aal adsl afmparse aladdin amdplpa apafml apl-1.0 bahyph barr bittorrent-1.1 blueoak-1.0.0 borceux
caldera catosl-1.1 cnri-jython cnri-python condor-1.1 cpal-1.0 crossword cua-opl-1.0 cube d-fsl-1.0 diffmark dotseqn
dsdp dvipdfm efl-2.0 entessa erlpl-1.1 eudatagrid eurosym fair frameworx-1.0 freeimage fsfap ftl giftware gl2ps glide
glulxe gnuplot hpnd ibm-pibs icu ijg imagemagick imatix imlib2 info-zip intel interbase-1.0 ipa ipl-1.0 jasper-2.0
json latex2e leptonica libpng liliq-p-1.1 linux-openib makeindex miros motosoto mpich2 mtll mulanpsl-2.0 multics mup
naumen nbpl-1.0 netcdf newsletr ngpl nlpl nokia nosl noweb ntp ocaml oclc-2.0 ogl-uk-3.0 oset-pl-2.1 openssl postgresql
psutils qhull qpl-1.0 rdisc rpl-1.5 rpsl-1.0 ruby saxpath scea sendmail sgi-b-2.0 simpl-2.0 sissl sleepycat smlnj snia
spencer-94 sugarcrm-1.1.3 swl tcl tcp-wrappers tmate tosl unicode-dfs-2016 vim vostrom vsl-1.0 w3c watcom-1.0 wsuipa
x11 xerox xfree86-1.1 xinetd xnet xpp xskat yppl-1.1 zed zend-2.0 zimbra-1.4""".split()
CC_VERSIONS = ["1 0", "2 0", "2 5", "3 0", "4 0"]
CC_PARTS = {"by": "attribution", "sa": "share ?alike", "nc": "non ?commercial", "nd": "no ?deriv(?:ative)?s?(?: works)?"}
CC_KINDS = ["by", "by sa", "by nd", "by nc", "by nc sa", "by nc nd"]
# Key sentences of widely used license texts and notices: label, pattern over normalised words, keyword.
SENTENCES = [
    ("mit", "permission is hereby granted free of charge to any person obtaining a copy of this software and associated documentation files", "hereby granted free of charge"),
    ("mit", "the above copyright notice and this permission notice shall be included in all copies or substantial portions", "permission notice shall be included"),
    ("mit-0", "permission is hereby granted free of charge to any person obtaining a copy of this software .{1,200}? and to permit persons to whom the software is furnished to do so the software is provided", "hereby granted free of charge"),
    ("isc", "permission to use copy modify and or distribute this software for any purpose", "to use copy modify and"),
    ("0bsd", "permission to use copy modify and or distribute this software for any purpose with or without fee is hereby granted the software is provided", "to use copy modify and"),
    ("bsd-3-clause", "neither the name of .{1,80}? may be used to endorse or promote products", "endorse or promote"),
    ("bsd-4-clause", "all advertising materials mentioning features or use of this software must display the following acknowledgement", "all advertising materials"),
    ("bsd-2-clause", "redistribution and use in source and binary forms with or without modification", "source and binary forms"),
    ("apache-2.0", "you may not use this file except in compliance with the license", "except in compliance with"),
    ("apache-2.0", "unless required by applicable law or agreed to in writing software distributed under the license is distributed on an as is basis", "unless required by applicable law"),
    ("apache-2.0", "grant of patent license subject to the terms and conditions of this license each contributor hereby grants", "grant of patent license"),
    ("gpl-2.0", "gnu general public license as published by the free software foundation (?:either )?version 2(?: of the license)?", "free software foundation"),
    ("gpl-3.0", "gnu general public license as published by the free software foundation (?:either )?version 3(?: of the license)?", "free software foundation"),
    ("lgpl-2.1", "gnu lesser general public license as published by the free software foundation (?:either )?version 2 1(?: of the license)?", "free software foundation"),
    ("lgpl-2.0", "gnu library general public license as published by the free software foundation (?:either )?version 2(?: of the license)?", "free software foundation"),
    ("agpl-3.0", "gnu affero general public license as published by the free software foundation (?:either )?version 3(?: of the license)?", "free software foundation"),
    ("gpl", "everyone is permitted to copy and distribute verbatim copies of this license document", "copy and distribute verbatim"),
    ("gpl", "you should have received a copy of the gnu general public license along with this program", "you should have received a copy"),
    ("lgpl", "you should have received a copy of the gnu (?:lesser|library) general public license", "you should have received a copy"),
    ("agpl", "you should have received a copy of the gnu affero general public license", "you should have received a copy"),
    ("gfdl", "permission is granted to copy distribute and or modify this document under the terms of the gnu free documentation license", "copy distribute and or modify this document"),
    ("mpl-2.0", "this source code form is subject to the terms of the mozilla public license v 2 0", "source code form"),
    ("mpl-1.1", "the contents of this file are subject to the mozilla public license version 1 1", "contents of this file are subject"),
    ("cddl", "the contents of this file are subject to the terms of the common development and distribution license", "contents of this file are subject"),
    ("epl-2.0", "made available under the terms of the eclipse public license (?:v |version )?2 0", "made available under the terms"),
    ("epl-1.0", "made available under the terms of the eclipse public license (?:v |version )?1 0", "made available under the terms"),
    ("eupl-1.2", "licensed under the eupl version 1 2 or", "eupl"),
    ("bsl-1.0", "permission is hereby granted free of charge to any person or organization obtaining a copy of the software and accompanying documentation", "person or organization obtaining"),
    ("artistic-2.0", "everyone is permitted to copy and distribute verbatim copies of this license document but changing it is not allowed", "copy and distribute verbatim"),
    ("wtfpl", "you just do what the fuck you want to", "you just do what"),
    ("unlicense", "this is free and unencumbered software released into the public domain", "unencumbered software"),
    ("unlicense", "anyone is free to copy modify publish use compile sell or distribute this software", "anyone is free to copy"),
    ("zlib", "this software is provided as is without any express or implied warranty in no event will the authors", "in no event will the authors"),
    ("zlib", "altered source versions must be plainly marked as such", "altered source versions"),
    ("beerware", "if we meet some day and you think this stuff is worth it you can buy me a beer", "you can buy me a beer"),
    ("ofl-1.1", "this font software is licensed under the sil open font license version 1 1", "font software is licensed"),
    ("openssl", "this product includes software developed by the openssl project", "openssl project"),
    ("postgresql", "permission to use copy modify and distribute this software and its documentation for any purpose without fee and without a written agreement is hereby granted", "without a written agreement"),
    ("python-2.0", "psf is making python available to licensee on an as is basis", "psf is making python"),
    ("curl", "permission to use copy modify and distribute this software for any purpose with or without fee is hereby granted provided that the above copyright notice", "with or without fee is hereby granted"),
    ("busl-1.1", "the licensor hereby grants you the right to copy modify create derivative works redistribute and make non production use", "non production use"),
    ("sspl-1.0", "if you make the functionality of the program or a modified version available to third parties as a service", "available to third parties as a service"),
    ("cc0-1.0", "to the extent possible under law .{1,120}? waived all copyright and related or neighboring rights", "to the extent possible under law"),
    ("public-domain", "(?:released|dedicated|placed) (?:in|in ?to|to) the public domain", "public domain"),
    ("cc0-1.0", "(?:cc0|cc zero|creative commons zero)(?: 1 0)?(?: universal)?", "zero"),
    ("cc0-1.0", "cc0(?: 1 0)?(?: universal)?", "cc0"),
    ("proprietary", "this software is the confidential and proprietary information of", "confidential and proprietary"),
    ("proprietary", "all rights reserved", "all rights reserved"),
]


class Rule(NamedTuple):
    label: str
    pattern: str
    keywords: tuple[str, ...]  # every match holds one, at the start of a word
    priority: int
    confidence: float


def build_rules() -> list[Rule]:
    """Hundreds of rules. Priorities: SPDX tag 5, key sentence 4, named version 2-3, grant 1, bare name 0."""
    rules = []
    for label, pattern, keyword in SENTENCES:
        vague = pattern == "all rights reserved"
        rules.append(Rule(label, pattern, (keyword,), 0 if vague else 4, 0.3 if vague else 0.95))
    spdx = "spdx license identifier"
    later = "(?: or (?:at your option )?(?:any )?later(?: version)?)?"
    for stem, name, keys, versions in FAMILIES:
        keys, tag = tuple(keys), stem.replace("-", " ")
        for v in versions:
            label = f"{stem}-{v.replace(' ', '.')}"
            rules.append(Rule(label, rf"{spdx} {tag} {v}(?: only| or later)?", (f"{spdx} {tag} {v}",), 5, 1.0))
            rules.append(Rule(label, rf"{name}(?: public)? (?:licen[cs]e )?(?:version |v ?)?{v}{later}", keys, 3, 0.95))
            if v.endswith(" 0"):
                rules.append(Rule(label, rf"{name} licen[cs]e (?:version |v ?){v[:-2]}{later}", keys, 2, 0.9))
        if not versions:
            rules.append(Rule(stem, f"{spdx} {tag}", (f"{spdx} {tag}",), 5, 1.0))
        rules.append(Rule(stem, rf"(?:under|by) (?:the )?(?:terms of the )?{name} licen[cs]e", keys, 1, 0.85))
        rules.append(Rule(stem, rf"{name} licen[cs]ed?", keys, 0, 0.7))
    for tag in TAGS:
        whole = f"{spdx} {tag}".replace("-", " ").replace(".", " ")
        rules.append(Rule(tag, whole, (whole,), 5, 1.0))
    for kind in CC_KINDS:
        label = "cc-" + kind.replace(" ", "-")
        long = "(?: and)? ".join(CC_PARTS[p] for p in kind.split())
        for v in CC_VERSIONS:
            dotted = f"{label}-{v.replace(' ', '.')}"
            rules.append(Rule(dotted, rf"cc {kind} {v}", ("cc by",), 3, 0.95))
            rules.append(Rule(dotted, rf"creative commons {long} {v}", ("creative commons",), 3, 0.95))
            rules.append(Rule(dotted, rf"creativecommons org licenses {kind} {v}", ("creativecommons",), 4, 1.0))
        rules.append(Rule(label, rf"cc {kind}", ("cc by",), 1, 0.8))
        rules.append(Rule(label, rf"creative commons {long}", ("creative commons",), 1, 0.85))
    return rules


def make_scanner(rules: list[Rule]):
    """A function from normalised text to surviving detections (first word, end word, rule)."""
    import ahocorasick

    gate = ahocorasick.Automaton()
    by_key: dict[str, list[int]] = {}
    for i, r in enumerate(rules):
        for k in r.keywords:
            by_key.setdefault(f" {k}", []).append(i)
    for key, at in by_key.items():
        gate.add_word(key, at)
    gate.make_automaton()
    compiled = [re.compile(rf"(?<![^ ])(?:{r.pattern})(?![^ ])") for r in rules]

    def scan(text: str) -> list[tuple[int, int, Rule]]:
        wanted = sorted({i for _, at in gate.iter(f" {text}") for i in at})
        hits = [(m.start(), m.end(), i) for i in wanted for m in compiled[i].finditer(text)]
        if not hits:
            return []
        spaces = [m.start() for m in re.finditer(" ", text)]
        found = [(bisect_left(spaces, a), bisect_left(spaces, b) + 1, i) for a, b, i in hits]
        return [(a, b, rules[i]) for a, b, i in suppress(found, rules)]

    return scan


def suppress(found: list[tuple[int, int, int]], rules: list[Rule]) -> list[tuple[int, int, int]]:
    """Drop detections contained in a stronger one; intervals are swept once by start."""
    order = sorted(set(found), key=lambda d: (-rules[d[2]].priority, -(d[1] - d[0]), d[2], d[0]))
    kept: list[tuple[int, int, int]] = []
    starts: list[int] = []
    reach: list[int] = []  # the furthest end among kept intervals that start at or before

    for a, b, i in order:
        at = bisect_left(starts, a + 1)
        if at and reach[at - 1] >= b:
            continue
        kept.append((a, b, i))
        starts.insert(at, a)
        reach.insert(at, max(b, reach[at - 1] if at else b))
        for j in range(at + 1, len(reach)):
            if reach[j] >= b:
                break
            reach[j] = b
    return sorted(kept)


_WORD_BYTES = bytearray(b" " * 128 + bytes(range(128, 256)))
for _c in b"0123456789abcdefghijklmnopqrstuvwxyz":
    _WORD_BYTES[_c] = _c
for _c in range(65, 91):
    _WORD_BYTES[_c] = _c + 32
_WORD_BYTES = bytes(_WORD_BYTES)


def normalise(text: str | None) -> list[bytes]:
    """Words of a text, as UTF-8."""
    return [] if not text else text.encode("utf-8", "surrogatepass").translate(_WORD_BYTES).split()


def base_places(words: str) -> list[tuple[int, str]]:
    """First word and label of every place of a base phrase, overlaps included."""
    out = []
    padded = f" {words} "
    for phrase, label in BASE:
        at, word, counted = padded.find(f" {phrase} "), 0, 0
        while at >= 0:
            word += padded.count(" ", counted, at)
            counted = at
            out.append((word, label))
            at = padded.find(f" {phrase} ", at + 1)
    return out


def detect(docs: DataFrame, rules: list[Rule] | None = None) -> DataFrame:
    """doc_id, n_words, n_base, first_word, last_word, base_labels, labels, score and detections of each row."""
    rules = build_rules() if rules is None else rules
    small_batches(docs.sparkSession)

    def one(scan, text):
        words = normalise(text)
        joined = b" ".join(words).decode("utf-8", "surrogatepass")
        places = base_places(joined)
        found = scan(joined)
        starts = [a for a, _ in places]
        base = sorted({x for _, x in places})
        labels = sorted({*base, *(r.label for _, _, r in found)})
        score = max([1.0 if places else 0.0, *(r.confidence for _, _, r in found)])
        spans = [{"first": a, "end": b, "label": r.label, "confidence": r.confidence} for a, b, r in found]
        return len(words), len(places), min(starts, default=None), max(starts, default=None), ",".join(base), ",".join(labels), score, spans

    def run(source: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        scan = make_scanner(rules)
        kinds = [pa.int64(), pa.int64(), pa.int64(), pa.int64(), pa.string(), pa.string(), pa.float64(), pa.list_(pa.struct([("first", pa.int64()), ("end", pa.int64()), ("label", pa.string()), ("confidence", pa.float64())]))]
        for batch in source:
            for at in range(0, len(batch), 1000):
                part = batch.slice(at, 1000)
                rows = list(zip(*(one(scan, t) for t in part.column(1).to_pylist())))
                yield pa.RecordBatch.from_arrays([part.column(0), *(pa.array(x, k) for x, k in zip(rows, kinds))], ["doc_id", "n_words", "n_base", "first_word", "last_word", "base_labels", "labels", "score", "detections"])

    schema = "doc_id long, n_words long, n_base long, first_word long, last_word long, base_labels string, labels string, score double, detections array<struct<first: long, end: long, label: string, confidence: double>>"
    return docs.select(F.col("doc_id").cast("long"), F.col("text").cast("string")).mapInArrow(run, schema)
