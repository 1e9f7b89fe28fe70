"""Licence scan by sentence recognition and ordered sentence rules, in built-in functions.

A text is normalised (lower case, comment marks and bullets at line starts taken away, runs of other
characters than a-z and 0-9 as one space) and cut after . ! ? ; : before white space and at
blank lines, but not after `v.` and like abbreviations. A line end may be the end of a sentence or
a wrap inside it: both readings are recognised. A sentence that is in the table becomes its
identifier; a licence is reported when the identifiers of one of its rules come in
order, with any others between them.

Cases: a null text is empty; a sentence met again counts again; repeated rows are each
scanned; other columns are ignored; an empty table gives no rows.
"""

from __future__ import annotations

from pyspark.sql import Column, DataFrame
from pyspark.sql import functions as F

# Wording of well-known public licences and notices, normalised.
SENTENCES = {
    "A1": "licensed under the apache license version 2 0",
    "A2": "licensed under the apache license version 2 0 the license",
    "A3": "you may not use this file except in compliance with the license",
    "A4": "you may obtain a copy of the license at",
    "A5": "unless required by applicable law or agreed to in writing software distributed under the license is distributed on an as is basis without warranties or conditions of any kind either express or implied",
    "A6": "see the license for the specific language governing permissions and limitations under the license",
    "A7": "released under the apache license version 2 0",
    "A8": "this project is licensed under the apache license version 2 0",
    "M1": "released under the mit license",
    "M2": "mit license",
    "M3": "permission is hereby granted free of charge to any person obtaining a copy of this software and associated documentation files the software to deal in the software without restriction including without limitation the rights to use copy modify merge publish distribute sublicense and or sell copies of the software and to permit persons to whom the software is furnished to do so subject to the following conditions",
    "M4": "the above copyright notice and this permission notice shall be included in all copies or substantial portions of the software",
    "M5": "licensed under the mit license",
    "M6": "the software is provided as is without warranty of any kind express or implied including but not limited to the warranties of merchantability fitness for a particular purpose and noninfringement",
    "M7": "this project is licensed under the mit license",
    "G1": "this work is licensed under the gnu general public license version 3",
    "G2": "this program is free software",
    "G3": "you can redistribute it and or modify it under the terms of the gnu general public license as published by the free software foundation either version 3 of the license or at your option any later version",
    "G4": "you can redistribute it and or modify it under the terms of the gnu general public license as published by the free software foundation either version 2 of the license or at your option any later version",
    "G5": "licensed under the gnu general public license version 2",
    "G6": "licensed under the gnu lesser general public license version 3",
    "G7": "licensed under the gnu general public license version 3",
    "G8": "you can redistribute it and or modify it under the terms of the gnu affero general public license as published by the free software foundation either version 3 of the license or at your option any later version",
    "G9": "you can redistribute it and or modify it under the terms of the gnu affero general public license as published by the free software foundation version 3 of the license",
    "L1": "this library is free software",
    "L2": "you can redistribute it and or modify it under the terms of the gnu lesser general public license as published by the free software foundation either version 2 1 of the license or at your option any later version",
    "L3": "you can redistribute it and or modify it under the terms of the gnu lesser general public license as published by the free software foundation either version 3 of the license or at your option any later version",
    "B1": "redistribution and use in source and binary forms with or without modification are permitted provided that the following conditions are met",
    "B2": "redistributions of source code must retain the above copyright notice this list of conditions and the following disclaimer",
    "B3": "redistributions in binary form must reproduce the above copyright notice this list of conditions and the following disclaimer in the documentation and or other materials provided with the distribution",
    "B4": "neither the name of the copyright holder nor the names of its contributors may be used to endorse or promote products derived from this software without specific prior written permission",
    "B5": "licensed under the bsd 3 clause license",
    "B6": "licensed under the bsd 2 clause license",
    "I1": "permission to use copy modify and or distribute this software for any purpose with or without fee is hereby granted provided that the above copyright notice and this permission notice appear in all copies",
    "I2": "permission to use copy modify and or distribute this software for any purpose with or without fee is hereby granted",
    "P1": "this source code form is subject to the terms of the mozilla public license v 2 0",
    "P2": "if a copy of the mpl was not distributed with this file you can obtain one at https mozilla org mpl 2 0",
    "C1": "licensed under cc by nc 4 0",
    "C2": "licensed under cc by 4 0",
    "C3": "licensed under cc by sa 4 0",
    "C4": "this work is licensed under a creative commons attribution 4 0 international license",
    "C5": "this work is licensed under a creative commons attribution sharealike 4 0 international license",
    "C6": "this work is licensed under a creative commons attribution noncommercial 4 0 international license",
    "C7": "to the extent possible under law the author has waived all copyright and related or neighboring rights to this work",
    "U1": "this is free and unencumbered software released into the public domain under the unlicense license",
    "U2": "this is free and unencumbered software released into the public domain",
    "U3": "anyone is free to copy modify publish use compile sell or distribute this software either in source code form or as a compiled binary for any purpose commercial or non commercial and by any means",
    "Z1": "permission is granted to anyone to use this software for any purpose including commercial applications and to alter it and redistribute it freely subject to the following restrictions",
    "S1": "boost software license version 1 0",
    "S2": "distributed under the boost software license version 1 0",
    "E1": "this program and the accompanying materials are made available under the terms of the eclipse public license 2 0 which is available at https www eclipse org legal epl 2 0",
}
# The ordered rules, by SPDX identifier.
RULES = {
    "AGPL-3.0": [["G2", "G8"], ["G2", "G9"]],
    "Apache-2.0": [["A1"], ["A7"], ["A8"], ["A2", "A3", "A4"], ["A3", "A5", "A6"]],
    "BSD-2-Clause": [["B6"], ["B1", "B2", "B3"]],
    "BSD-3-Clause": [["B5"], ["B1", "B2", "B3", "B4"]],
    "BSL-1.0": [["S1"], ["S2"]],
    "CC-BY-4.0": [["C2"], ["C4"]],
    "CC-BY-NC-4.0": [["C1"], ["C6"]],
    "CC-BY-SA-4.0": [["C3"], ["C5"]],
    "CC0-1.0": [["C7"]],
    "EPL-2.0": [["E1"]],
    "GPL-2.0": [["G5"], ["G2", "G4"]],
    "GPL-3.0": [["G1"], ["G7"], ["G2", "G3"]],
    "ISC": [["I1"]],
    "LGPL-2.1": [["L1", "L2"]],
    "LGPL-3.0": [["G6"], ["L1", "L3"]],
    "MIT": [["M1"], ["M5"], ["M7"], ["M2", "M3", "M4"], ["M3", "M4"]],
    "MPL-2.0": [["P1"]],
    "Unlicense": [["U1"], ["U2", "U3"]],
    "Zlib": [["Z1"]],
}
for _name in list(RULES):  # a line of the SPDX header is a sentence of its own
    SENTENCES[f"X-{_name}"] = "spdx license identifier " + _name.lower().replace("-", " ").replace(".", " ")
    RULES[_name] = [*RULES[_name], [f"X-{_name}"]]
#: Every sentence of the table has one of these words, and no normalisation can make a word of two.
GATE = r"licen[cs]e|permission|permitted|redistribut|software|mpl|copyright"
#: What is done to the lower-cased text, in order. S S marks the end of a sentence, L L that of a line.
STEPS = (
    ("\r\n?", "\n"),
    ("spdx-license-identifier:", "spdx license identifier "),
    (r"(^|\n)[ \t]*(?:/\*+|\*+/|\*+|//+|#+|--+|;+|%+|<!--|-|dnl |rem )?[ \t]*", r"\1"),
    (r"[ \t]*(?:\*+/|-->)[ \t]*(\n|$)", r"\1"),
    (r"(^|[^a-z0-9])(v|ver|vers|no|inc|ltd|corp)\.[ \t]+", r"\1\2 "),
    (r"[.!?;:][ \t\n\f]+|\n[ \t\f]*\n[ \t\n\f]*", " S S "),
    (r"\n", " L L "),
    ("[^a-z0-9SL]+", " "),
)
_FOUND = "[SL] (" + "|".join(v.replace(" ", "(?: L L)? ") for v in sorted(SENTENCES.values(), key=len, reverse=True)) + ") [SL]"


def normalised(text: Column) -> Column:
    """The words of the text, with its sentence and line ends marked."""
    out = F.lower(text)
    for pattern, new in STEPS:
        out = F.regexp_replace(out, pattern, new.replace("\\1", "$1").replace("\\2", "$2"))
    return F.concat(F.lit("S "), F.trim(out), F.lit(" S"))


def sequence(text: Column) -> Column:
    """The identifiers of the known sentences of a text, in order."""
    table = F.create_map(*[F.lit(x) for k, v in SENTENCES.items() for x in (v, k)])
    found = F.regexp_extract_all(normalised(text), F.lit(_FOUND), F.lit(1))
    ids = F.transform(found, lambda s: F.element_at(table, F.replace(s, F.lit(" L L"), F.lit(""))))
    return F.when(F.lower(text).rlike(GATE), ids).otherwise(F.array().cast("array<string>"))


def _pattern(rule: list[str]) -> str:
    return "," + ",(?:.*,)?".join(rule) + ","


def scan(docs: DataFrame) -> DataFrame:
    """(doc_id, n_sentences, sentences, licenses) of each row."""
    found = docs.select(F.col("doc_id").cast("long").alias("doc_id"), sequence(F.coalesce("text", F.lit(""))).alias("ids"))
    found = found.select("doc_id", F.size("ids").cast("long").alias("n_sentences"), F.array_join("ids", ",").alias("sentences"))
    row = F.concat(F.lit(","), F.col("sentences"), F.lit(","))
    hits = [F.when((F.col("n_sentences") > 0) & row.rlike("|".join(map(_pattern, rules))), F.lit(name)) for name, rules in RULES.items()]
    return found.withColumn("licenses", F.concat_ws(",", *hits))


def op5_license_rules(spark, sf_dir: str) -> DataFrame:
    return scan(spark.read.parquet(f"{sf_dir}/documents.parquet").select("doc_id", "text"))


def _sql_normalised() -> str:
    out = "lower(t)"
    for pattern, new in STEPS:
        out = f"regexp_replace({out}, " + ", ".join("'" + x.replace("\n", "\\n").replace("\r", "\\r") + "'" if x != "\n" else "chr(10)" for x in (pattern, new)) + ", 'g')"
    return f"'S ' || trim({out}) || ' S'"


_HITS = ", ".join(f"CASE WHEN n_sentences > 0 AND regexp_matches(',' || sentences || ',', '{'|'.join(map(_pattern, rules))}') THEN '{name}' END" for name, rules in RULES.items())
ORACLE = f"""
WITH m AS (SELECT map_from_entries([{", ".join(f"('{v}', '{k}')" for k, v in SENTENCES.items())}]) AS ids),
d AS (SELECT doc_id, coalesce(text, '') AS t FROM documents),
s AS (SELECT doc_id, list_transform(regexp_extract_all({_sql_normalised()}, '{_FOUND}', 1), lambda x: ids[replace(x, ' L L', '')]) AS found FROM d, m),
g AS (SELECT doc_id, len(found)::BIGINT AS n_sentences, array_to_string(found, ',') AS sentences FROM s)
SELECT doc_id, n_sentences, sentences, concat_ws(',', {_HITS}) AS licenses FROM g
"""
