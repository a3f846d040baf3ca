from __future__ import annotations

import re

from reclink.llm import licenses

LOW = str.maketrans(licenses.UPPER, licenses.LOWER)
WORD = re.compile(r"[^\x00-\x2F\x3A-\x60\x7B-\x7F]+")
RULES = [(*r[:5], re.compile(r[5])) for r in licenses.rules()]


def brute(text):
    w = WORD.findall((text or "").translate(LOW))
    s = " " + " ".join(w) + " " if w else " "
    starts, labels = [], set()
    for phrase, label in licenses.PHRASES:
        p = phrase.split()
        at = [i for i in range(len(w) - len(p) + 1) if w[i : i + len(p)] == p]
        starts += at
        labels |= {label} if at else set()
    found = [(m.start(), m.end(), p, o, lab) for o, lab, _, _, p, x in RULES for m in x.finditer(s)]
    kept = [a for a in found if not any((b[2] > a[2] and b[0] <= a[0] and b[1] >= a[1]) or (b[:3] == a[:3] and b[3] < a[3]) for b in found)]
    score = max([0.5 if starts else 0.0, *(a[2] / 100 for a in kept)])
    return (len(w), len(starts), min(starts, default=None), max(starts, default=None), ",".join(sorted(labels)), ",".join(sorted(labels | {a[4] for a in kept})), score)


def rows(df):
    return sorted((r["doc_id"], tuple(r)[1:8]) for r in df.collect())


def test_whole_table_equals_brute_force(spark, small):
    """Brute force runs every rule on every text."""
    docs = spark.read.parquet(f"{small}/documents.parquet").select("doc_id", "text").collect()
    assert rows(licenses.op1_licenses(spark, small)) == sorted((r["doc_id"], brute(r["text"])) for r in docs)


CASES = [
    None, "", "   ", "MIT License", "mit license mit license apache LICENSE", "the GNU General Public License, version 3, or later",
    "SPDX-License-Identifier: Apache-2.0", "Licensed under the Apache License, Version 2.0 (the License)", "mit-license x mitlicense",
    "Released under the MIT License.\nReleased under the MIT license.", "http://www.apache.org/licenses/LICENSE-2.0", "all rights reserved copyright",
    "the unlicense, CC0 1.0 universal license; zero-clause BSD; Apache2; ASL 2.0; gplv3; www.unlicense.org copyleft", "creative commons attribution-sharealike 4.0 license; CC-BY-SA 4.0; MPL 2.0 license; terms of the Mozilla Public License 2.0",
    "LİCENSE mit lıcense MIT\x00LICENSE\x7fapache license", "general public license mit license " * 40, "gpl v3 licensed", "KELVIN K license MIT license",
]


def test_cases(spark):
    data = list(enumerate(CASES)) + [(3, "MIT License"), (99, "word " * 20000 + "apache license " + "x " * 500)]
    docs = spark.createDataFrame(data, "doc_id long, text string").selectExpr("*", "'a' as words", "1 as score", "2 as low", "3 as found")
    assert rows(licenses.scan(docs)) == sorted((i, brute(t)) for i, t in data)
    assert licenses.scan(docs.limit(0)).count() == 0


def test_containment_and_priority(spark):
    text = "This is licensed under the Apache License, Version 2.0. SPDX-License-Identifier: MIT"
    got = licenses.scan(spark.createDataFrame([(1, text)], "doc_id long, text string")).collect()[0]
    kept = [(d["label"], d["first_word"], d["last_word"]) for d in got["detections"]]
    assert ("apache-2.0", 2, 9) in kept and ("mit", 10, 13) in kept
    assert all(a == b or not (b[1] <= a[1] and a[2] <= b[2]) for a in kept for b in kept)


def test_hundreds_of_rules():
    assert len(licenses.rules()) > 250
    for r in licenses.rules():
        re.compile(r[5])


def spellings(parsed) -> list[str]:
    """All strings of a rule's pattern, which has no unbounded repeats."""
    out = [""]
    for op, arg in parsed:
        name = str(op)
        if name == "LITERAL":
            parts = [chr(arg)]
        elif name == "IN":
            parts = [chr(c) for _, c in arg]
        elif name == "BRANCH":
            parts = [x for branch in arg[1] for x in spellings(branch)]
        elif name == "SUBPATTERN":
            parts = spellings(arg[3])
        elif name == "MAX_REPEAT":
            assert arg[:2] == (0, 1)
            parts = ["", *spellings(arg[2])]
        else:
            assert name in ("ASSERT",)
            parts = [""]
        out = [a + b for a in out for b in parts]
    return out


def test_keywords_stand_in_all_matches():
    for _, label, held, need, _, pattern in licenses.rules():
        for s in spellings(re._parser.parse(pattern)):
            assert need in f" {s} " and any(k in f" {s} " for k in held), (label, s)


UNGATED = [
    "All rights reserved.", "BSD 3-Clause", "MPL 2.0", "EPL 2.0", "Apache 2.0", "CC BY 4.0", "CC0", "WTFPL", "released under the MIT", "mozilla.org/MPL/2.0",
    "https://www.eclipse.org/legal/epl-2.0", "creativecommons.org/publicdomain/zero/1.0", "we link zlib here", "none of it",
]


def test_rules_reach_texts_without_a_license_word(spark):
    def plain(text):
        """Every rule on every text."""
        s = " " + " ".join(WORD.findall(text.translate(LOW))) + " "
        return {lab for _, lab, _, _, _, x in licenses.rules() if re.search(x, s)}

    got = {r["doc_id"]: set(r["labels"].split(",")) - {""} for r in licenses.scan(spark.createDataFrame(list(enumerate(UNGATED)), "doc_id long, text string")).collect()}
    for i, text in enumerate(UNGATED):
        assert got[i] <= plain(text) and bool(got[i]) == bool(plain(text)) == (text != "none of it"), text
    assert got[0] == {"proprietary"}

