"""The licence scan against notices as projects write them, against a plain search, and on rows made to break it."""

import pytest
from hypothesis import given, settings
from hypothesis import strategies as st

from projbin.llm import license_scan as L
from projbin.llm.common import alnum_words
from projbin.llm.licence_texts import TEMPLATES

GNU = "This program is free software{} you can redistribute it and/or modify\n * it under the terms of the GNU {} Public License as published by\n * the Free Software Foundation{} version {} of the License{}\n * but WITHOUT ANY WARRANTY"
LATER = ", or\n * (at your option) any later version."
NOTICES = {
    "gpl-2-or-later": GNU.format(";", "General", "; either", "2", LATER), "gpl-3-or-later": GNU.format(":", "General", ", either", "3", LATER), "gpl-2": GNU.format(";", "General", ",", "2", "."), "gpl-3": GNU.format(";", "General", ",", "3", "."),
    "agpl-3-or-later": GNU.format(":", "Affero General", ", either", "3", LATER), "agpl-3": GNU.format(":", "Affero General", ",", "3", "."),
    "lgpl-2.1-or-later": GNU.replace("program", "library").format(";", "Lesser General", "; either", "2.1", LATER), "lgpl-3-or-later": GNU.format(":", "Lesser General", ", either", "3", LATER),
    "mit": dict(TEMPLATES[::-1])["mit"].replace("this software", "this fine software", 1), "bsd-2": next(t for n, t in TEMPLATES if n == "bsd-2"), "bsd-3": next(t for n, t in TEMPLATES if n == "bsd-3").replace("the copyright holder nor", "Some Company nor"),
    "isc": "Permission to use, copy, modify, and/or distribute this software for any\npurpose with or without fee is hereby granted, provided that the above\ncopyright notice and this permission notice appear in all copies.",
    "apache-2": '# Licensed under the Apache License, Version 2.0 (the "License");\n# you may not use this file except in compliance with the License.\n# You may obtain a copy of the License at\n#     https://www.apache.org/licenses/LICENSE-2.0',
    "mpl-2": "This Source Code Form is subject to the terms of the Mozilla Public\nLicense, v. 2.0. If a copy of the MPL was not distributed with this\nfile, You can obtain one at https://mozilla.org/MPL/2.0/.",
    "cc-by": "licensed under CC BY 4.0", "cc-by-sa": "This text is licensed under CC BY-SA 4.0", "cc-by-nc": "Licensed under CC BY-NC 4.0.", "cc-by-nc-sa": "licensed under CC BY-NC-SA 4.0 for all", "cc-by-nd": "see https://creativecommons.org/licenses/by-nd/4.0/ for it",
    "unlicense": "This is free and unencumbered software released into the public domain.", "boost": "// Distributed under the Boost Software License, Version 1.0.", "all-rights-reserved": "(c) 2020 A Company. All rights reserved.",
}


@pytest.fixture(scope="module")
def scanner():
    return L.LicenceScanner()


@pytest.mark.parametrize("label", NOTICES)
def test_notice_gets_its_own_label_alone(scanner, label):
    words = alnum_words("Some words come before it. " + NOTICES[label] + " And some more come after.")
    assert {s[0] for s in scanner.scan(words)[1]} == {label}


def test_short_identifiers(scanner):
    for text, label in (("SPDX-License-Identifier: GPL-2.0-only", "gpl-2"), ("SPDX-License-Identifier: GPL-2.0-or-later", "gpl-2-or-later"), ("SPDX-License-Identifier: MIT", "mit"), ("SPDX-License-Identifier: Apache-2.0", "apache-2")):
        assert {s[0] for s in scanner.scan(alnum_words(f"// {text}\nint main"))[1]} == {label}


def test_rights_reserved_beside_a_licence_is_no_label(scanner):
    text = "Copyright (c) 2020, Some Company. All rights reserved. " + NOTICES["bsd-3"]
    assert {s[0] for s in scanner.scan(alnum_words(text))[1]} == {"bsd-3"}
    assert scanner.scan(alnum_words("no licence here, only words that permit nothing"))[1] == []


def test_two_licences_of_one_text(scanner):
    spans = scanner.scan(alnum_words(NOTICES["mit"] + " xx " * 30 + NOTICES["apache-2"]))[1]
    assert {s[0] for s in spans} == {"mit", "apache-2"}


def scan(templates, text):
    return L.LicenceScanner([(str(k), t) for k, t in enumerate(templates)], [], min_match=3, max_gap=8, min_cover=0.1).scan(alnum_words(text))[1]


def test_matches_of_templates_that_share_words():
    """A match ends for each template where its own words do, also inside a longer match of another."""
    assert ("0", 0, 9, 0.8) in scan(["p1 p2 c d e f g h i j", "c d e x y z u v w"], "c d e x f g h i j")


def test_repeated_clauses_are_chained():
    assert scan(["a b c d a b c e f g"], "a b c d one two a b c e f g") == [("0", 0, 12, 1.0)]


WORDS = st.lists(st.sampled_from("abcd"), max_size=14)


@settings(max_examples=200, deadline=None)
@given(st.lists(WORDS.filter(len), min_size=1, max_size=3), WORDS)
def test_matches_against_diagonals(templates, text):
    """The matches that are chained are all maximal diagonals of at least three words; chains are the best of those."""
    scanner = L.LicenceScanner([(str(k), " ".join(t)) for k, t in enumerate(templates)], [], min_match=3, max_gap=3, min_cover=0.0)
    seen = {}
    with pytest.MonkeyPatch.context() as patch:
        real = L.chains

        def noted(matches, gap):
            out = real(matches, gap)
            seen[tuple(matches)] = out
            return out

        patch.setattr(L, "chains", noted)
        scanner.scan([w.encode() for w in text])
    want = []
    for t in templates:
        own = []
        for i in range(len(text)):
            for j in range(len(t)):
                if i and j and text[i - 1] == t[j - 1] or text[i] != t[j]:
                    continue
                n = 0
                while i + n < len(text) and j + n < len(t) and text[i + n] == t[j + n]:
                    n += 1
                if n >= 3:
                    own.append((i + n, j + n, n))
        if own:
            want.append(sorted(own))
    assert {tuple(sorted(m)) for m in seen} == {tuple(m) for m in want}
    for matches, found in seen.items():
        def best(k, chain_end=None):  # most words of a chain that ends with match k
            end, own_end, n = matches[k]
            most = n
            for j in range(k):
                other, own_other, _ = matches[j]
                skip = max(0, other - (end - n), own_other - (own_end - n))
                if other < end and own_other < own_end and end - n + skip - other <= 3:
                    most = max(most, best(j) + n - skip)
            return most

        if matches:
            assert max(c for _, _, c in found) == max(best(k) for k in range(len(matches)))


def test_odd_rows(spark):
    text = NOTICES["mit"]
    rows = [(1, None, "a"), (2, "", "b"), (3, text, "c"), (3, text, "c"), (None, text, "d"), (4, (text + " filler words ") * 300, "e"), (5, "the " * 20000, "f")]
    got = L.licence_scan(spark.createDataFrame(rows, "doc_id long, text string, labels string")).collect()
    by = {r["doc_id"]: r for r in got}
    assert len(got) == 7 and by[1]["labels"] == by[2]["labels"] == by[5]["labels"] == "" and by[1]["score"] == 0.0
    assert by[3]["labels"] == by[None]["labels"] == by[4]["labels"] == "mit" and len(by[4]["spans"]) == 300
