"""License scans (operator 10): sentence-rule recognition. DataFrame functions only.

A text's sentences are normalised and looked up by hash in a table of sentences taken from licence texts; one that isn't in it may still be a reference, which patterns
recognise. The sequence of identifiers is matched against ordered rules, with a few unknown sentences in between; what a rule has used is consumed, and a barrier stays in its
place. Sentences that speak of licences but are not known are counted.
"""

from __future__ import annotations

import re

from pyspark.sql import Column, DataFrame
from pyspark.sql import functions as F

# Words, one of which every known sentence contains (lower case), but for the references below.
TRIGGERS = ["licen", "copyright", "warrant", "redistribut", "permission", "rights", "domain", "spdx", "liab", "endorse", "gpl"]

# References that name a licence without any of these words. The SQL doesn't know them.
REFERENCES = ["bsd 3-clause", "bsd 2-clause"]

# Identifier and pattern of each known sentence, over lower-cased text whose other characters than a-z 0-9 . + - are single spaces.
# The first that is found names the sentence.
SENTENCES = [
    ("spdx-apache-2.0", r"spdx-license-identifier apache-2\.0\b"),
    ("spdx-mit", r"spdx-license-identifier mit\b"),
    ("spdx-bsd-3", r"spdx-license-identifier bsd-3-clause\b"),
    ("spdx-bsd-2", r"spdx-license-identifier bsd-2-clause\b"),
    ("spdx-gpl-3", r"spdx-license-identifier gpl-3\.0\b"),
    ("spdx-gpl-2", r"spdx-license-identifier gpl-2\.0\b"),
    ("spdx-mpl-2", r"spdx-license-identifier mpl-2\.0\b"),
    ("apache-2-ref", r"licensed under the apache license,? version 2\.0"),
    ("apache-2-not-except", r"you may not use this (file|work|software) except in compliance with the license"),
    ("apache-2-copy", r"you may obtain a copy of the license at"),
    ("apache-2-as-is", r"distributed under the license is distributed on an as is basis without warranties or conditions of any kind"),
    ("apache-2-see", r"see the license for the specific language governing permissions and limitations"),
    ("mit-ref", r"(released|licensed|available|distributed) under the (terms of the )?mit license"),
    ("mit-grant", r"permission is hereby granted free of charge to any person obtaining a copy"),
    ("mit-notice", r"the above copyright notice and this permission notice shall be included in all copies"),
    ("mit-as-is", r"the software is provided as is without warranty of any kind express or implied"),
    ("mit-liability", r"in no event shall the authors or copyright holders be liable"),
    ("isc-grant", r"permission to use copy modify and( or)? distribute this software for any purpose with or without fee is hereby granted"),
    ("lgpl-ref", r"gnu (lesser|library) general public license"),
    ("agpl-ref", r"gnu affero general public license"),
    ("gpl-3-ref", r"gnu general public license(,)?( as published by the free software foundation)? (either )?version 3"),
    ("gpl-2-ref", r"gnu general public license(,)?( as published by the free software foundation)? (either )?version 2"),
    ("gpl-any-ref", r"(gnu general public license|\bgnu gpl\b)"),
    ("gpl-warranty", r"without any warranty without even the implied warranty of"),
    ("bsd-ref-3", r"(new|3-clause|modified) bsd license|bsd 3-clause"),
    ("bsd-ref-2", r"(simplified|2-clause) bsd license|bsd 2-clause"),
    ("bsd-grant", r"redistribution and use in source and binary forms with or without modification are permitted"),
    ("bsd-source", r"redistributions of source code must retain the above copyright notice"),
    ("bsd-binary", r"redistributions in binary form must reproduce the above copyright notice"),
    ("bsd-endorse", r"(neither the name of|the name of).*may( not)? be used to endorse or promote products"),
    ("bsd-as-is", r"this software is provided by .* as is and any express or implied warranties"),
    ("mpl-2-ref", r"subject to the terms of the mozilla public license v(ersion)?\.? ?2\.0"),
    ("cc0-ref", r"cc0( 1\.0)?( universal)?\b.*(licen|public domain)|(licen|public domain).*\bcc0\b"),
    ("cc-by-nc-nd-ref", r"(licensed under|license).*(cc by-nc-nd|attribution-noncommercial-noderivatives)"),
    ("cc-by-nc-sa-ref", r"(licensed under|license).*(cc by-nc-sa|attribution-noncommercial-sharealike)"),
    ("cc-by-nc-ref", r"(licensed under|license).*(cc by-nc\b|attribution-noncommercial)"),
    ("cc-by-sa-ref", r"(licensed under|license).*(cc by-sa|attribution-sharealike)"),
    ("cc-by-nd-ref", r"(licensed under|license).*(cc by-nd|attribution-noderivatives)"),
    ("cc-by-ref", r"(licensed under|license).*(cc by\b|creative commons attribution)"),
    ("public-domain", r"(released|placed|is) (in|into|in to) the public domain"),
    ("rights-reserved", r"all rights reserved"),
    ("copyright", r"copyright( c)? [0-9]{4}"),
]

# Sentences of licence texts, as they stand there, and the identifier of each. Placeholders end a sentence.
KNOWN = [
    ("apache-2-ref", 'Licensed under the Apache License, Version 2.0 (the "License")'),
    ("apache-2-not-except", "you may not use this file except in compliance with the License"),
    ("apache-2-copy", "You may obtain a copy of the License at http://www.apache.org/licenses/LICENSE-2.0 Unless required by applicable law or agreed to in writing, software distributed under the License is distributed on an \"AS IS\" BASIS, WITHOUT WARRANTIES OR CONDITIONS OF ANY KIND, either express or implied"),
    ("apache-2-as-is", 'Unless required by applicable law or agreed to in writing, software distributed under the License is distributed on an "AS IS" BASIS, WITHOUT WARRANTIES OR CONDITIONS OF ANY KIND, either express or implied'),
    ("apache-2-see", "See the License for the specific language governing permissions and limitations under the License"),
    ("mit-grant", 'Permission is hereby granted, free of charge, to any person obtaining a copy of this software and associated documentation files (the "Software"), to deal in the Software without restriction, including without limitation the rights to use, copy, modify, merge, publish, distribute, sublicense, and/or sell copies of the Software, and to permit persons to whom the Software is furnished to do so, subject to the following conditions'),
    ("mit-notice", "The above copyright notice and this permission notice shall be included in all copies or substantial portions of the Software"),
    ("mit-as-is", 'THE SOFTWARE IS PROVIDED "AS IS", WITHOUT WARRANTY OF ANY KIND, EXPRESS OR IMPLIED, INCLUDING BUT NOT LIMITED TO THE WARRANTIES OF MERCHANTABILITY, FITNESS FOR A PARTICULAR PURPOSE AND NONINFRINGEMENT'),
    ("mit-liability", "IN NO EVENT SHALL THE AUTHORS OR COPYRIGHT HOLDERS BE LIABLE FOR ANY CLAIM, DAMAGES OR OTHER LIABILITY, WHETHER IN AN ACTION OF CONTRACT, TORT OR OTHERWISE, ARISING FROM, OUT OF OR IN CONNECTION WITH THE SOFTWARE OR THE USE OR OTHER DEALINGS IN THE SOFTWARE"),
    ("isc-grant", "Permission to use, copy, modify, and/or distribute this software for any purpose with or without fee is hereby granted, provided that the above copyright notice and this permission notice appear in all copies"),
    ("isc-as-is", 'THE SOFTWARE IS PROVIDED "AS IS" AND THE AUTHOR DISCLAIMS ALL WARRANTIES WITH REGARD TO THIS SOFTWARE INCLUDING ALL IMPLIED WARRANTIES OF MERCHANTABILITY AND FITNESS'),
    ("bsd-grant", "Redistribution and use in source and binary forms, with or without modification, are permitted provided that the following conditions are met"),
    ("bsd-source", "Redistributions of source code must retain the above copyright notice, this list of conditions and the following disclaimer"),
    ("bsd-binary", "Redistributions in binary form must reproduce the above copyright notice, this list of conditions and the following disclaimer in the documentation and/or other materials provided with the distribution"),
    ("bsd-endorse", "Neither the name of the copyright holder nor the names of its contributors may be used to endorse or promote products derived from this software without specific prior written permission"),
    ("bsd-as-is", 'THIS SOFTWARE IS PROVIDED BY THE COPYRIGHT HOLDERS AND CONTRIBUTORS "AS IS" AND ANY EXPRESS OR IMPLIED WARRANTIES, INCLUDING, BUT NOT LIMITED TO, THE IMPLIED WARRANTIES OF MERCHANTABILITY AND FITNESS FOR A PARTICULAR PURPOSE ARE DISCLAIMED'),
    ("zlib-as-is", "This software is provided 'as-is', without any express or implied warranty"),
    ("zlib-liability", "In no event will the authors be held liable for any damages arising from the use of this software"),
    ("zlib-grant", "Permission is granted to anyone to use this software for any purpose, including commercial applications, and to alter it and redistribute it freely, subject to the following restrictions"),
    ("gpl-free", "This program is free software: you can redistribute it and/or modify it under the terms of the GNU General Public License as published by the Free Software Foundation, either version 3 of the License, or (at your option) any later version"),
    ("gpl-2-free", "you can redistribute it and/or modify it under the terms of the GNU General Public License as published by the Free Software Foundation"),
    ("gpl-2-either", "either version 2 of the License, or (at your option) any later version"),
    ("gpl-warranty", "This program is distributed in the hope that it will be useful, but WITHOUT ANY WARRANTY"),
    ("gpl-implied", "without even the implied warranty of MERCHANTABILITY or FITNESS FOR A PARTICULAR PURPOSE"),
    ("gpl-details", "See the GNU General Public License for more details"),
    ("mpl-2-ref", "This Source Code Form is subject to the terms of the Mozilla Public License, v. 2.0"),
    ("unlicense-free", "This is free and unencumbered software released into the public domain"),
    ("boost-grant", 'Permission is hereby granted, free of charge, to any person or organization obtaining a copy of the software and accompanying documentation covered by this license (the "Software") to use, reproduce, display, distribute, execute, and transmit the Software, and to prepare derivative works of the Software, and to permit third-parties to whom the Software is furnished to do so, all subject to the following'),
]

# Ordered rules, a licence and the sentences that name it, in order; the first rules go first and consume their sentences.
RULES = [
    ("Apache-2.0", ["apache-2-ref", "apache-2-not-except", "apache-2-copy", "apache-2-as-is", "apache-2-see"]),
    ("MIT", ["mit-grant", "mit-notice", "mit-as-is", "mit-liability"]),
    ("BSD-3-Clause", ["bsd-grant", "bsd-source", "bsd-binary", "bsd-endorse", "bsd-as-is"]),
    ("BSD-2-Clause", ["bsd-grant", "bsd-source", "bsd-binary", "bsd-as-is"]),
    ("GPL-3.0", ["gpl-3-ref", "gpl-warranty"]),
    ("GPL-2.0", ["gpl-2-ref", "gpl-warranty"]),
    ("GPL-3.0", ["gpl-free", "gpl-warranty"]),
    ("GPL-2.0", ["gpl-2-free", "gpl-2-either", "gpl-warranty"]),
    ("ISC", ["isc-grant", "isc-as-is"]),
    ("ISC", ["isc-grant", "mit-as-is"]),
    ("Zlib", ["zlib-as-is", "zlib-liability", "zlib-grant"]),
    ("Apache-2.0", ["spdx-apache-2.0"]),
    ("MIT", ["spdx-mit"]),
    ("BSD-3-Clause", ["spdx-bsd-3"]),
    ("BSD-2-Clause", ["spdx-bsd-2"]),
    ("GPL-3.0", ["spdx-gpl-3"]),
    ("GPL-2.0", ["spdx-gpl-2"]),
    ("MPL-2.0", ["spdx-mpl-2"]),
    ("Apache-2.0", ["apache-2-ref"]),
    ("MIT", ["mit-ref"]),
    ("MIT", ["mit-grant", "mit-notice"]),
    ("ISC", ["isc-grant"]),
    ("Zlib", ["zlib-grant"]),
    ("BSL-1.0", ["boost-grant"]),
    ("Unlicense", ["unlicense-free"]),
    ("GPL-3.0", ["gpl-free"]),
    ("GPL-2.0", ["gpl-2-free", "gpl-2-either"]),
    ("LGPL", ["lgpl-ref"]),
    ("AGPL", ["agpl-ref"]),
    ("GPL-3.0", ["gpl-3-ref"]),
    ("GPL-2.0", ["gpl-2-ref"]),
    ("GPL", ["gpl-any-ref"]),
    ("BSD-3-Clause", ["bsd-ref-3"]),
    ("BSD-2-Clause", ["bsd-ref-2"]),
    ("MPL-2.0", ["mpl-2-ref"]),
    ("CC0-1.0", ["cc0-ref"]),
    ("CC-BY-NC-ND", ["cc-by-nc-nd-ref"]),
    ("CC-BY-NC-SA", ["cc-by-nc-sa-ref"]),
    ("CC-BY-NC", ["cc-by-nc-ref"]),
    ("CC-BY-SA", ["cc-by-sa-ref"]),
    ("CC-BY-ND", ["cc-by-nd-ref"]),
    ("CC-BY", ["cc-by-ref"]),
    ("Public-Domain", ["public-domain"]),
    ("All-Rights-Reserved", ["rights-reserved"]),
]

_END = r"(?:[.!?;]+[ \t\r\n]+|[.!?;]+$|\n[ \t\r]*\n)"
# An unpunctuated line also ends where the next one starts as a licence line does (the SQL's sentences go on).
_LINE_END = _END[:-1] + r"|\n[^a-z0-9\n]*(?=spdx-license-identifier|(?:released|licensed|available|distributed) under |permission is hereby granted|redistributions? (?:and use |of |in )|copyright [(0-9]|all rights reserved))"


_GAP = 2


def _triggered(text: Column) -> Column:
    out = F.lit(False)
    for t in [*TRIGGERS, *REFERENCES]:
        out = out | F.contains(text, F.lit(t))
    return out


def normalised(sentence: str) -> str:
    """What a sentence is looked up by: lower case, other characters than a-z 0-9 . + - as single blanks, no blank or dot at an end."""
    return re.sub(r"[^a-z0-9.+-]+", " ", sentence.lower()).strip(" .")


def _identifier(s: Column) -> Column:
    out = F.when(F.lit(False), F.lit(""))
    for name, pattern in SENTENCES:
        out = out.when(F.rlike(s, F.lit(pattern)), F.lit(name))
    known = F.create_map(*(v for name, text in KNOWN for v in (F.xxhash64(F.lit(normalised(text))), F.lit(name))))
    return F.coalesce(F.try_element_at(known, F.xxhash64(s)), out.otherwise(F.lit("?")))


def rule_pattern(sequence: list[str]) -> str:
    """Regular expression of a rule over ``,id,,id,``: its identifiers in order, with at most ``_GAP`` unknown sentences between neighbours."""
    return (r"(?:,\?,){0,%d}" % _GAP).join("," + re.sub(r"([.+-])", r"\\\1", x) + "," for x in sequence)


def scan_licences(docs: DataFrame) -> DataFrame:
    """``docs(doc_id, text, ...)`` -> ``doc_id, sentences, licences, n_unknown`` (long), one row per input row.

    sentences: identifiers of the text's licence sentences in their order, comma-joined, ``?`` for one that is not known. licences: the licences the rules find,
    ordered as the rules are, each once, comma-joined (both empty if none). Whole texts are read; texts without a trigger word hold no known sentence. Null or empty
    text: empty results. Null and repeated doc_ids are rows like others; other columns are ignored.
    """
    low = F.lower(F.coalesce("text", F.lit("")))
    parts = F.filter(F.split(low, _LINE_END, -1), _triggered)
    clean = F.transform(parts, lambda s: F.btrim(F.regexp_replace(s, r"[^a-z0-9.+-]+", " "), F.lit(" .")))
    ids = F.when(_triggered(low), F.transform(clean, _identifier)).otherwise(F.array().cast("array<string>"))
    out = docs.select("doc_id", ids.alias("ids"))
    out = out.select("doc_id", F.array_join("ids", ",").alias("sentences"), F.size(F.filter("ids", lambda x: x == "?")).cast("long").alias("n_unknown"))
    # the state of a text: its unconsumed identifiers, with a barrier where some were consumed, and the licences found
    rest = F.concat(F.lit(","), F.regexp_replace("sentences", ",", ",,"), F.lit(","))
    hit = F.col("sentences").rlike("[a-z]")
    state = F.struct(rest.alias("rest"), F.array().cast("array<string>").alias("found"))
    rules = F.array(*(F.struct(F.lit(name).alias("name"), F.lit(rule_pattern(seq)).alias("pattern")) for name, seq in RULES))

    def apply(acc: Column, rule: Column) -> Column:
        has = F.rlike(acc["rest"], rule["pattern"])
        return F.struct(F.when(has, F.regexp_replace(acc["rest"], rule["pattern"], F.lit(",#,"))).otherwise(acc["rest"]).alias("rest"), F.when(has, F.array_union(acc["found"], F.array(rule["name"]))).otherwise(acc["found"]).alias("found"))

    found = F.when(hit, F.array_join(F.aggregate(rules, state, apply)["found"], ",")).otherwise(F.lit(""))
    return out.select("doc_id", "sentences", found.alias("licences"), "n_unknown")


def _literal(s: str) -> str:
    return "'" + s.replace("'", "''") + "'"


def oracle() -> str:
    """The same by DuckDB: sentence table, identifier of each sentence, then the rules folded over the sequence."""
    trigger = lambda c: "(" + " OR ".join(f"contains({c}, {_literal(t)})" for t in TRIGGERS) + ")"
    known = " ".join(f"WHEN s = {_literal(normalised(text))} THEN {_literal(name)}" for name, text in KNOWN)
    cases = known + " " + " ".join(f"WHEN regexp_matches(s, {_literal(p)}) THEN {_literal(n)}" for n, p in SENTENCES)
    folds, last = [], "seqs"
    for i, (name, seq) in enumerate(RULES):
        text = _literal(rule_pattern(seq))
        folds.append(f"r{i} AS MATERIALIZED (SELECT doc_id, sentences, n_unknown, regexp_replace(rest, {text}, ',#,', 'g') AS rest, CASE WHEN regexp_matches(rest, {text}) AND NOT list_contains(found, {_literal(name)}) THEN list_append(found, {_literal(name)}) ELSE found END AS found FROM {last})")
        last = f"r{i}"
    return f"""
WITH low AS (SELECT doc_id, lower(coalesce(text, '')) AS t FROM documents),
parts AS (SELECT doc_id, list_filter(CASE WHEN {trigger('t')} THEN string_split_regex(t, {_literal(_END)}) ELSE [] END, lambda s: {trigger('s')}) AS p FROM low),
ids AS (SELECT doc_id, list_transform(list_transform(p, lambda s: trim(regexp_replace(s, '[^a-z0-9.+-]+', ' ', 'g'), ' .')), lambda s: CASE {cases} ELSE '?' END) AS ids FROM parts),
seqs AS (SELECT doc_id, array_to_string(ids, ',') AS sentences, len(list_filter(ids, lambda x: x = '?')) AS n_unknown, ',' || replace(array_to_string(ids, ','), ',', ',,') || ',' AS rest, CAST([] AS VARCHAR[]) AS found FROM ids),
{', '.join(folds)}
SELECT doc_id, coalesce(sentences, '') AS sentences, coalesce(array_to_string(found, ','), '') AS licences, n_unknown FROM {last}
"""
