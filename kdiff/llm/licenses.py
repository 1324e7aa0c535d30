"""Licence scan: sentences become identifiers, and runs of identifiers licences.

A text is cut into sentences, wrapped ones put together, each normalised and looked up among known licence sentences.
The identifiers in order, unknown sentences left out, are matched against ordered rules:
earlier rules win, and what one has used no later one uses again.
"""

from __future__ import annotations

from pyspark.sql import Column, DataFrame
from pyspark.sql import functions as F

#: Known sentences, normalised: lower case, runs of other characters than a-z and 0-9 as one space (fixed values).
SENTENCES = {
    "A1": "licensed under the apache license version 2 0",
    "A2": "you may not use this file except in compliance with the license",
    "A3": "you may obtain a copy of the license at http www apache org licenses license 2 0",
    "A4": "unless required by applicable law or agreed to in writing software distributed under the license is distributed on an as is basis without warranties or conditions of any kind either express or implied",
    "A5": "see the license for the specific language governing permissions and limitations under the license",
    "A6": "licensed under the apache license version 2 0 the license",
    "M1": "released under the mit license",
    "M2": "permission is hereby granted free of charge to any person obtaining a copy of this software and associated documentation files the software to deal in the software without restriction including without limitation the rights to use copy modify merge publish distribute sublicense and or sell copies of the software and to permit persons to whom the software is furnished to do so subject to the following conditions",
    "M3": "the above copyright notice and this permission notice shall be included in all copies or substantial portions of the software",
    "M4": "the software is provided as is without warranty of any kind express or implied including but not limited to the warranties of merchantability fitness for a particular purpose and noninfringement",
    "M5": "in no event shall the authors or copyright holders be liable for any claim damages or other liability whether in an action of contract tort or otherwise arising from out of or in connection with the software or the use or other dealings in the software",
    "M6": "mit license",
    "G1": "this work is licensed under the gnu general public license version 3",
    "G2": "this program is free software you can redistribute it and or modify it under the terms of the gnu general public license as published by the free software foundation either version 3 of the license or at your option any later version",
    "G3": "this program is distributed in the hope that it will be useful but without any warranty without even the implied warranty of merchantability or fitness for a particular purpose",
    "G4": "see the gnu general public license for more details",
    "G5": "this program is free software you can redistribute it and or modify it under the terms of the gnu general public license as published by the free software foundation either version 2 of the license or at your option any later version",
    "C1": "licensed under cc by nc 4 0",
    "C2": "licensed under cc by 4 0",
    "C3": "licensed under cc by sa 4 0",
    "C4": "this work is licensed under a creative commons attribution 4 0 international license",
    "C5": "this work is licensed under a creative commons attribution noncommercial 4 0 international license",
    "B1": "redistribution and use in source and binary forms with or without modification are permitted provided that the following conditions are met",
    "B2": "redistributions of source code must retain the above copyright notice this list of conditions and the following disclaimer",
    "B3": "redistributions in binary form must reproduce the above copyright notice this list of conditions and the following disclaimer in the documentation and or other materials provided with the distribution",
    "B4": "neither the name of the copyright holder nor the names of its contributors may be used to endorse or promote products derived from this software without specific prior written permission",
    "B5": "this software is provided by the copyright holders and contributors as is and any express or implied warranties including but not limited to the implied warranties of merchantability and fitness for a particular purpose are disclaimed",
    "B6": "all advertising materials mentioning features or use of this software must display the following acknowledgement",
    "I1": "permission to use copy modify and or distribute this software for any purpose with or without fee is hereby granted provided that the above copyright notice and this permission notice appear in all copies",
    "I2": "the software is provided as is and the author disclaims all warranties with regard to this software including all implied warranties of merchantability and fitness",
    "I3": "isc license",
    "L1": "this library is free software you can redistribute it and or modify it under the terms of the gnu lesser general public license as published by the free software foundation either version 2 1 of the license or at your option any later version",
    "L2": "this library is distributed in the hope that it will be useful but without any warranty without even the implied warranty of merchantability or fitness for a particular purpose",
    "L3": "see the gnu lesser general public license for more details",
    "L4": "this program is free software you can redistribute it and or modify it under the terms of the gnu lesser general public license as published by the free software foundation either version 3 of the license or at your option any later version",
    "N1": "this program is free software you can redistribute it and or modify it under the terms of the gnu affero general public license as published by the free software foundation either version 3 of the license or at your option any later version",
    "N2": "see the gnu affero general public license for more details",
    "Z1": "this source code form is subject to the terms of the mozilla public license v 2 0",
    "Z2": "if a copy of the mpl was not distributed with this file you can obtain one at http mozilla org mpl 2 0",
    "Z3": "if a copy of the mpl was not distributed with this file you can obtain one at https mozilla org mpl 2 0",
    "U1": "this is free and unencumbered software released into the public domain",
    "U2": "anyone is free to copy modify publish use compile sell or distribute this software either in source code form or as a compiled binary for any purpose commercial or non commercial and by any means",
    "S1": "boost software license version 1 0",
    "S2": "distributed under the boost software license version 1 0",
    "E1": "this program and the accompanying materials are made available under the terms of the eclipse public license 2 0 which is available at https www eclipse org legal epl 2 0",
    "X1": "this software is provided as is without any express or implied warranty",
    "X2": "in no event will the authors be held liable for any damages arising from the use of this software",
    "C6": "this work is licensed under a creative commons attribution sharealike 4 0 international license",
    "C7": "to the extent possible under law the author has waived all copyright and related or neighboring rights to this work",
    "P1": "all rights reserved",
    "P2": "this document is in the public domain",
}
#: Ordered rules: licence and its sequence of sentences. Longer texts come before the shorter ones and notices that they hold.
RULES = (
    ("MIT", "M6 M2 M3 M4 M5"), ("MIT", "M2 M3 M4 M5"), ("MIT", "M6 M2 M3 M4"), ("MIT", "M2 M3 M4"), ("ISC", "I3 I1 I2"), ("ISC", "I1 I2"), ("BSD-4-Clause", "B1 B2 B3 B6 B4 B5"), ("LGPL-2.1-or-later", "L1 L2 L3"), ("LGPL-3.0-or-later", "L4 G3 L3"),
    ("AGPL-3.0-or-later", "N1 G3 N2"), ("MPL-2.0", "Z1 Z2"), ("MPL-2.0", "Z1 Z3"), ("Unlicense", "U1 U2"), ("Zlib", "X1 X2"), ("Apache-2.0", "A6 A2 A3 A4 A5"), ("Apache-2.0", "A6 A2 A4 A5"), ("Apache-2.0", "A1 A2 A4 A5"), ("BSD-3-Clause", "B1 B2 B3 B4 B5"),
    ("BSD-2-Clause", "B1 B2 B3 B5"), ("GPL-3.0-or-later", "G2 G3 G4"), ("GPL-2.0-or-later", "G5 G3 G4"), ("GPL-3.0-or-later", "G2"), ("GPL-2.0-or-later", "G5"), ("Apache-2.0", "A1"), ("Apache-2.0", "A6"), ("MIT", "M1"),
    ("MIT", "M6"), ("GPL-3.0-only", "G1"), ("CC-BY-NC-4.0", "C1"), ("CC-BY-NC-4.0", "C5"), ("CC-BY-4.0", "C2"), ("CC-BY-4.0", "C4"), ("CC-BY-SA-4.0", "C3"), ("CC-BY-SA-4.0", "C6"), ("CC0-1.0", "C7"),
    ("LGPL-2.1-or-later", "L1"), ("LGPL-3.0-or-later", "L4"), ("AGPL-3.0-or-later", "N1"), ("MPL-2.0", "Z1"), ("Unlicense", "U1"), ("BSL-1.0", "S1"), ("BSL-1.0", "S2"), ("EPL-2.0", "E1"), ("public-domain", "P2"), ("all-rights-reserved", "P1"),
)
#: Sentences with one of these words that are not known are counted.
HINTS = "licen[cs]e|copyright|warrant|redistribut|all rights"
#: Ends of sentences: a mark before white space or the end, a colon before a line's end, a line without letters and digits, an item line.
END = r"(?:[.!?;]+(?=\s|$)|:\s*\n|\n[^A-Za-z0-9\n]*\n|\n(?=[^\S\n]*\(?[0-9A-Za-z]{1,2}[.)]\s))"


def normalised(sentence: Column) -> Column:
    return F.trim(F.regexp_replace(F.regexp_replace(F.lower(sentence), "licence", "license"), "[^a-z0-9]+", " "))


def sentences(text: Column, known, end: str = END) -> Column:
    """Normalised sentences of a text. Last lines that make a known sentence together are one, other lines one each.

    Normalising drops what leads a comment's lines.
    """
    wrapped = "(?:^|\n)(" + "|".join(s.replace(" ", "[ \n]") for s in known) + ")$"

    def joined(sentence):
        lines = F.array_join(F.filter(F.transform(F.split(sentence, "\n"), normalised), lambda s: s != ""), "\n")

        def cut(held):
            last = F.regexp_extract(held, wrapped, 1)
            before = F.split(F.substring(held, F.lit(1), F.length(held) - F.length(last)), "\n")
            return F.when(last != "", F.concat(before, F.array(F.replace(last, F.lit("\n"), F.lit(" "))))).otherwise(F.split(held, "\n"))

        return F.flatten(F.transform(F.array(lines), cut))

    return F.filter(F.flatten(F.transform(F.split(text, end), joined)), lambda s: s != "")


def gate(known) -> str:
    """A pattern that a text with a known sentence holds: hints, and of each sentence its longest word that no other gate covers."""
    words: list[str] = []
    for sentence in known:
        if not any(w in sentence.split() for w in words):
            words.append(max(sentence.split(), key=lambda w: (len(w), w)))
    return "(?i)" + "|".join([HINTS, *(w.replace("license", "licen[cs]e") for w in sorted(words))])


class LicenseScan:
    """Licences of each text; null and empty texts have none. Other columns are ignored, and repeated rows give repeated results.

    ``known`` maps identifiers (two characters) to normalised sentences, ``rules`` lists (licence, identifiers) by
    priority: an earlier rule takes its sentences wherever they stand, and what one has used no later one uses.
    A text is worked on whole, however long it is, in one row.
    """

    def __init__(self, known: dict[str, str] = SENTENCES, rules=RULES):
        self.known, self.rules = known, rules

    def matched(self, ids: Column) -> Column:
        """Rules' numbers in the text's order: each rule in turn replaces its identifiers by its number, which nothing else matches."""
        line = F.concat(F.array_join(ids, ","), F.lit(","))
        for k, (_, sequence) in enumerate(self.rules):
            line = F.replace(line, F.lit(sequence.replace(" ", ",") + ","), F.lit(f"#{k}#"))
        return F.regexp_extract_all(line, F.lit("#([0-9]+)#"), F.lit(1))

    def found(self, docs: DataFrame) -> DataFrame:
        """(doc_id, sentence_ids, matches, licenses, n_unknown) of each row: matches are 'licence=identifiers', in order."""
        text = F.coalesce(F.col("text"), F.lit(""))
        hinted = F.filter(sentences(text, self.known.values()), lambda s: s.rlike(HINTS) | s.isin(*self.known.values()))
        table = F.create_map(*(F.lit(x) for k, s in self.known.items() for x in (s, k)))
        none = F.array().cast("array<string>")
        held = docs.select("doc_id", F.when(text.rlike(gate(self.known.values())), hinted).otherwise(none).alias("s_"))
        ids = F.transform("s_", lambda s: table[s])
        held = held.select("doc_id", F.filter(ids, lambda k: k.isNotNull()).alias("ids"), F.size(F.filter(ids, lambda k: k.isNull())).cast("long").alias("n_unknown"))
        held = held.withColumn("m_", F.transform(F.when(F.size("ids") > 0, self.matched(F.col("ids"))).otherwise(none), lambda k: k.cast("int")))
        listed = lambda values: F.array(*map(F.lit, values))
        names, texts = listed([n for n, _ in self.rules]), listed([f"{n}={r}" for n, r in self.rules])
        return held.select(
            "doc_id", F.array_join("ids", " ").alias("sentence_ids"), F.array_join(F.transform("m_", lambda k: F.get(texts, k)), ",").alias("matches"),
            F.array_join(F.array_sort(F.array_distinct(F.transform("m_", lambda k: F.get(names, k)))), ",").alias("licenses"), "n_unknown",
        )
