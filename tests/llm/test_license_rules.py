import pytest
import regex
from hypothesis import given, settings
from hypothesis import strategies as st

from sketchpress.llm import license_rules as R
from sketchpress.llm.license_sentences import SENTENCES

SCANNER = R.Scanner()


def naive(found):
    p = [r.priority for r in R.rules()]
    higher = lambda a, b: p[a[2]] > p[b[2]] or p[a[2]] == p[b[2]] and (a[:2] != b[:2] or a[2] < b[2])
    return sorted(b for b in set(found) if not any(a != b and a[0] <= b[0] and b[1] <= a[1] and (higher(a, b)) for a in found))


def test_hundreds_of_rules():
    assert len(R.rules()) > 400 and len({r.rule_id for r in R.rules()}) == len(R.rules())
    for r in R.rules():
        assert r.keyword == r.keyword.lower() and len(r.keyword) >= 3 and not set(" ()[]?*|") & set(r.keyword), r


def test_hand_written_sentences_hold_their_keywords():
    """Of a sentence without its optional parts and alternatives, the keyword is left; where it stands in each of them, it is named."""
    lines = [x.split("|", 3) for x in SENTENCES.strip().splitlines()]
    assert len(lines) > 200 and len({p for *_, p in lines}) == len(lines)
    for _, _, keyword, pattern in lines:
        plain = pattern.replace("\\(", "\x01").replace("\\)", "\x01")
        for _ in range(4):
            plain = regex.sub(r"\((?:\?[:!=])?[^()]*\)[?*]?(?:\{[^}]*\})?", "\x00", plain)
        plain = regex.sub(r"\[[^\]]*\][?*]?|\\?.\?|\.\{[^}]*\}\??", "\x00", plain).replace("\\", "")
        assert keyword in plain or keyword in ("rail", "confidential", "secret", "licen"), (keyword, plain)


@pytest.mark.parametrize(
    "text, want",
    [
        ("Licensed under the Apache License, Version 2.0.", ["Apache-2.0"]),
        ("Released under the MIT License.", ["MIT"]),
        ("This work is licensed under the GNU General Public License, version 3.", ["GPL-3.0"]),
        ("Licensed under CC BY-NC 4.0.", ["CC-BY-NC-4.0"]),
        ("# SPDX-License-Identifier: GPL-2.0-or-later", ["GPL-2.0"]),
        ("see https://www.apache.org/licenses/LICENSE-2.0.txt", ["Apache-2.0"]),
        ("Permission is hereby granted, free of charge, to any person\n * obtaining a copy of this software and associated documentation files", ["MIT"]),
        ("Copyright (c) 2020-2021 X. All rights reserved.", ["LicenseRef-copyright", "LicenseRef-all-rights-reserved"]),
        ("licensed under the GNU Lesser General Public License, version 2.1", ["LGPL-2.1"]),
        ("no terms at all here", []),
        ("if we meet some day, and you think this stuff is worth it, you can buy me a beer", ["Beerware"]),
        ("This library is free software; you can redistribute it and/or modify\nit under the same terms as Perl itself.", ["Perl"]),
        ("# Use of this source code is governed by a BSD-style\n# license that can be found in the LICENSE file.", ["LicenseRef-bsd-style"]),
        ("The origin of this software must not be misrepresented; you must not claim that you wrote the original software.", ["Zlib"]),
        ("This text may not be used to train language models.", ["LicenseRef-no-ai-training"]),
    ],
)
def test_detections(text, want):
    assert [R.rules()[n].license_id for *_, n in SCANNER.scan(text)] == want


@settings(max_examples=300, deadline=None)
@given(st.lists(st.tuples(st.integers(0, 12), st.integers(1, 8), st.integers(0, len(R.rules()) - 1)).map(lambda x: (x[0], x[0] + x[1], x[2])), max_size=12))
def test_suppression_same_as_naive(found):
    assert sorted(R.suppressed(found)) == naive(found)


def test_gate_loses_nothing(spark, tiny):
    docs = spark.read.parquet(f"{tiny}/documents.parquet").select("doc_id", "text")
    extra = " ".join(f"available under the {x} License v2.0 spdx.org/licenses/{x}" for x in ("Mozilla Public", "BSD 3-Clause", "Unlicense", "Artistic"))
    docs = docs.union(spark.createDataFrame([(-1, extra), (-2, extra.upper()), (-3, "LICſENSED under the WTFPL liKense")], docs.schema))
    want = sorted((r.doc_id, R.rules()[n].rule_id, a, b) for r in docs.collect() for a, b, n in SCANNER.scan(r.text, gated=False))
    got = sorted((r.doc_id, r.rule_id, r.start, r.end) for r in R.detections(docs).collect())
    assert got == want and len(got) > 5


def test_edge_rows(spark):
    rows = [(1, None, "x"), (2, "", "x"), (None, "MIT License", "x"), (3, "MIT License", "x"), (3, "MIT License", "x"), (4, "word " * 400_000 + "MIT License", None)]
    docs = spark.createDataFrame(rows, "doc_id long, text string, license_id string")
    got = sorted((r.doc_id or 0, r.license_id, r.start) for r in R.detections(docs).collect())
    assert got == [(0, "MIT", 0), (3, "MIT", 0), (3, "MIT", 0), (4, "MIT", 2_000_000)]
    assert R.detections(docs.limit(0)).count() == 0


@pytest.mark.parametrize("mark", ["         * ", "        // ", "    # ", "-- ", "            ---- ", "% ", "%% ", "! ", "\t\t;;; ", " " * 40, "dnl ", "\r\n\r\n  "])
def test_sentences_wrapped_in_comments(mark):
    words = "Licensed under the Apache License, Version 2.0".split()
    text = mark + ("\n" + mark).join(words) + "."
    found = SCANNER.scan(text)
    assert [R.rules()[n].license_id for _, _, n in found] == ["Apache-2.0"] and found == SCANNER.scan(text, gated=False)
    assert text[found[0][0] : found[0][1]].startswith("Licensed")

