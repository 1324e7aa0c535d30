import random
import textwrap

from pyspark.sql import types as T

from kdiff.llm.licenses import RULES, SENTENCES, LicenseScan

SCHEMA = T.StructType([T.StructField("doc_id", T.LongType()), T.StructField("text", T.StringType()), T.StructField("ids", T.StringType())])
MIT = (
    "MIT Licence\n\nPermission is hereby granted, free of charge, to any person obtaining a copy of this software and associated documentation files (the \"Software\"), to deal in the Software without restriction, "
    "including without limitation the rights to use, copy, modify, merge, publish, distribute, sublicense, and/or sell copies of the Software, and to permit persons to whom the Software is furnished to do so, subject to the following conditions:\n"
    "The above copyright notice and this permission notice shall be included in all copies or substantial portions of the Software. Some other sentence.\n"
    "THE SOFTWARE IS PROVIDED \"AS IS\", WITHOUT WARRANTY OF ANY KIND, EXPRESS OR IMPLIED, INCLUDING BUT NOT LIMITED TO THE WARRANTIES OF MERCHANTABILITY, FITNESS FOR A PARTICULAR PURPOSE AND NONINFRINGEMENT."
)


def test_sequences_win_over_single_sentences(spark):
    rows = [
        (1, MIT, "x"), (2, "Intro.\nReleased under the MIT License.\nThe end", "x"), (3, "Licensed under CC BY-NC 4.0.", "x"), (4, None, "x"), (5, "", "x"), (6, "no such thing", "x"),
        (7, "Licensed under the Apache License, Version 2.0. You may not use this file except in compliance with the License. All rights reserved. All copyright is ours! Released under the MIT License", "x"),
        (8, "This work is licensed under the GNU General Public License, version 3.\n" * 400, "x"), (2, "Released under the MIT License.", "x"),
    ]
    got = sorted(map(tuple, LicenseScan().found(spark.createDataFrame(rows, SCHEMA)).collect()))
    assert got[0] == (1, "M6 M2 M3 M4", "MIT=M6 M2 M3 M4", "MIT", 0)
    assert got[1][1:] == got[2][1:] == ("M1", "MIT=M1", "MIT", 0)
    assert got[3] == (3, "C1", "CC-BY-NC-4.0=C1", "CC-BY-NC-4.0", 0)
    assert [g[1:] for g in got[4:7]] == [("", "", "", 0)] * 3
    assert got[7] == (7, "A1 A2 P1 M1", "Apache-2.0=A1,all-rights-reserved=P1,MIT=M1", "Apache-2.0,MIT,all-rights-reserved", 1)
    assert got[8][1].split() == ["G1"] * 400 and got[8][3] == "GPL-3.0-only"


def test_wrapped_texts_and_commented_headers(spark):
    wrap = lambda text, lead="": "\n".join(textwrap.wrap(text, 72, initial_indent=lead, subsequent_indent=lead))
    whole = lambda k: SENTENCES[k].capitalize() + "."
    mit = "\n\n".join(wrap(x) for x in MIT.replace("\n\n", "\n").split("\n"))
    titled = mit.replace("MIT Licence\n\n", "MIT Licence\nCopyright (c) 2020 Somebody\n")
    bsd = wrap(whole("B1").replace(".", ":")) + "\n\n" + "\n".join(wrap(f"{i}. {whole(k)}") for i, k in ((1, "B2"), (2, "B3"), (3, "B4"))) + "\n\n" + wrap(whole("B5"))
    gpl = "/*\n" + "\n *\n".join(wrap(x, " * ") for x in (whole("G2"), whole("G3") + " " + whole("G4"))) + "\n */\nint x;"
    apache = "\r\n".join([*(wrap(f"{whole('A6')} {whole('A2')}", "# ").split("\n")), "#", *wrap(f"{whole('A4')} {whole('A5')}", "# ").split("\n")])
    rows = [(i, t, "x") for i, t in enumerate([mit, titled, bsd, gpl, apache])]
    got = [(r.matches, r.n_unknown) for r in LicenseScan().found(spark.createDataFrame(rows, SCHEMA)).orderBy("doc_id").collect()]
    assert got[:2] == [("MIT=M6 M2 M3 M4", 0), ("MIT=M6 M2 M3 M4", 1)]
    assert got[2:] == [("BSD-3-Clause=B1 B2 B3 B4 B5", 0), ("GPL-3.0-or-later=G2 G3 G4", 0), ("Apache-2.0=A6 A2 A4 A5", 0)]


def test_rules_by_priority_and_sentences_of_any_words(spark):
    known = {"Q1": "free for everyone to share", "Q2": "ask first", "Q3": "be kind", "Q4": "licence me"}
    rules = (("X", "Q2 Q3"), ("Y", "Q1 Q2"), ("Z", "Q1"))
    rows = [(1, "Free for everyone to share!", ""), (2, "Free for everyone to share. Ask first. Be kind.", ""), (3, "Be kind. Ask first.", "")]
    got = {r.doc_id: (r.sentence_ids, r.matches) for r in LicenseScan(known, rules).found(spark.createDataFrame(rows, SCHEMA)).collect()}
    assert got == {1: ("Q1", "Z=Q1"), 2: ("Q1 Q2 Q3", "Z=Q1,X=Q2 Q3"), 3: ("Q3 Q2", "")}


def test_rules_against_a_plain_loop(spark):
    rng = random.Random(4)
    texts = [[rng.choice(list(SENTENCES)) for _ in range(rng.randrange(1, 12))] for _ in range(80)] + [r.split() for _, r in RULES]
    rows = [(i, " ".join(SENTENCES[k] + "." for k in t), "") for i, t in enumerate(texts)]
    got = {r.doc_id: r.matches for r in LicenseScan().found(spark.createDataFrame(rows, SCHEMA)).collect()}
    for i, t in enumerate(texts):
        used, found = [False] * len(t), []
        for name, rule in RULES:
            r, at = rule.split(), 0
            while at + len(r) <= len(t):
                if t[at : at + len(r)] == r and not any(used[at : at + len(r)]):
                    used[at : at + len(r)] = [True] * len(r)
                    found.append((at, f"{name}={rule}"))
                    at += len(r)
                else:
                    at += 1
        assert got[i] == ",".join(f for _, f in sorted(found)), t


def test_a_very_long_text(spark):
    body = "some words of no interest\n" * 60_000
    (row,) = LicenseScan().found(spark.createDataFrame([(1, body + MIT + "\n" + body, "")], SCHEMA)).collect()
    assert row.matches == "MIT=M6 M2 M3 M4"


def test_empty_table(spark):
    assert LicenseScan().found(spark.createDataFrame([], SCHEMA)).collect() == []
