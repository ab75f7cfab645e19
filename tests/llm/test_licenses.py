import re

from rr.llm import licenses


def brute(text):
    low = re.sub("[A-Z]", lambda m: m[0].lower(), text or "")
    words = re.findall(r"[^\x00-\x2F\x3A-\x60\x7B-\x7F]+", low)
    places = []
    for phrase, label in [("under the mit license", "mit"), ("apache license version 2", "apache-2"), ("cc by nc", "cc-by-nc")]:
        p = phrase.split()
        places += [(i, label) for i in range(len(words) - len(p) + 1) if words[i : i + len(p)] == p]
    starts = [i for i, _ in places]
    return len(words), len(places), min(starts, default=None), max(starts, default=None), ",".join(sorted({x for _, x in places}))


def check(df):
    text = {r.doc_id: r.text for r in df.collect()}
    got = licenses.detect(df).collect()
    assert len(got) == df.count()
    for r in got:
        if r.doc_id is not None:
            assert (r.n_words, r.n_base, r.first_word, r.last_word, r.base_labels) == brute(text[r.doc_id])
        assert set(filter(None, r.base_labels.split(","))) <= set(r.labels.split(",")) and 0 <= r.score <= 1


def test_base(docs, messy, nothing):
    check(docs)
    check(messy)
    assert licenses.detect(nothing).count() == 0


def test_rules():
    rules = licenses.build_rules()
    assert len(rules) > 300
    scan = licenses.make_scanner(rules)
    labels = lambda t: [r.label for _, _, r in scan(b" ".join(licenses.normalise(t)).decode())]
    assert labels("GNU Lesser General Public License, version 2.1 or later") == ["lgpl-2.1"]
    assert labels("This work is CC BY-NC-SA 4.0") == ["cc-by-nc-sa-4.0"]
    assert labels("SPDX-License-Identifier: Apache-2.0") == ["apache-2.0"]
    assert labels("permit the miscellany") == []
    slow = sorted((i, m.start()) for i, r in enumerate(rules) for m in re.finditer(rf"(?<![^ ])(?:{r.pattern})(?![^ ])", "under the mit license or the zlib license cc by 4 0"))
    assert {rules[i].label for i, _ in slow} >= set(labels("under the MIT license or the zlib license CC BY 4.0"))


def test_suppress():
    rule = lambda p: licenses.Rule("x", "", (), p, 1.0)
    rules = [rule(0), rule(5), rule(5)]
    assert licenses.suppress([(0, 9, 0), (2, 4, 1), (2, 4, 2), (1, 5, 2)], rules) == [(0, 9, 0), (1, 5, 2)]
    assert licenses.suppress([(2, 4, 0), (1, 5, 1)], rules) == [(1, 5, 1)]


def plain(text, rules):
    """Detections without the keyword gate, each compared with every other."""
    joined = b" ".join(licenses.normalise(text)).decode("utf-8", "surrogatepass")
    found = []
    for i, r in enumerate(rules):
        for m in re.finditer(rf"(?<![^ ])(?:{r.pattern})(?![^ ])", joined):
            found.append((joined.count(" ", 0, m.start()), joined.count(" ", 0, m.end()) + 1, i))
    found = sorted(set(found), key=lambda d: (-rules[d[2]].priority, -(d[1] - d[0]), d[2], d[0]))
    kept = []
    for a, b, i in found:
        if not any(x <= a and b <= y for x, y, _ in kept):
            kept.append((a, b, i))
    return sorted((a, b, rules[i].label) for a, b, i in kept)


TEXTS = [
    "SPDX-License-Identifier: MIT-0\n// SPDX-License-Identifier: GPL-2.0-only", "Permission is hereby granted, free of charge, to any person obtaining a copy of this software and associated documentation files",
    "GNU Affero General Public License as published by the Free Software Foundation, either version 3 of the License, or (at your option) any later version. You should have received a copy of the GNU General Public License",
    "Licensed under the Apache License, Version 2.0; you may not use this file except in compliance with the License. All rights reserved.",
    "creativecommons.org/licenses/by-nc-sa/4.0 CC BY-NC 3.0 cc0 1.0 Universal placed in the public domain", "bsd 2 clause license and 3-clause BSD licence under the terms of the zlib license",
]


def test_labels_are_those_of_all_rules(spark, docs, messy):
    rules = licenses.build_rules()
    rows = spark.createDataFrame(list(enumerate(TEXTS)), "doc_id long, text string")
    for df in (docs, messy.where("doc_id is not null"), rows):
        text = {r.doc_id: r.text for r in df.collect()}
        for r in licenses.detect(df).collect():
            want = plain(text[r.doc_id], rules)
            assert [(x.first, x.end, x.label) for x in r.detections] == want
            assert r.labels == ",".join(sorted({x for _, _, x in want} | set(filter(None, r.base_labels.split(",")))))
    assert all(plain(t, rules) for t in TEXTS)


def test_many_places_in_one_text():
    import time

    text = "under the mit license " * 50_000
    began = time.time()
    places = licenses.base_places(text.strip())
    assert time.time() - began < 5 and places == [(4 * i, "mit") for i in range(50_000)]
    assert len(licenses.make_scanner(licenses.build_rules())(text.strip())) == 50_000 and time.time() - began < 30
